"""Kernels, language ID, line dedup, token counts, packing, sharding."""

import math
import zlib

import duckdb
import numpy as np
import pytest
from pyspark.sql import functions as F
from tokenizers import Tokenizer

from cellbound.llm import bpe, common, langid, linededup, packing, sharding
from cellbound.llm.queries import vocabulary_path

PATH = vocabulary_path()


def as_bytes(texts):
    raw = [t.encode() for t in texts]
    return np.frombuffer(b"".join(raw), np.uint8), np.concatenate([[0], np.cumsum([len(r) for r in raw])]).astype(np.int64)


def test_words_and_shingles_match_python():
    texts = ["", "One two  three\tfour five SIX", " x", "a b", "one two three four five six", "é É  z"]
    w = common.split_words(*as_bytes(texts), ~common.BLANK)
    own = [x for t in texts for x in t.split()]
    low = ["".join(c.lower() if c.isascii() else c for c in x) for x in own]
    assert len(w.hash) == len(own)
    for i in range(len(own)):
        for j in range(len(own)):
            assert (w.hash[i] == w.hash[j]) == (low[i] == low[j])
    values, bounds = common.shingle_sets(*as_bytes(texts))
    assert np.diff(bounds).tolist() == [0, 2, 1, 1, 2, 1]
    ids = common.set_ids(values, bounds)
    assert ids[1] == ids[4] and len(set(ids.tolist())) == 5


def test_results_do_not_depend_on_slices(documents):
    texts = [r[0] for r in documents.select("text").limit(60).collect()]
    data, at = as_bytes(texts)
    whole = common.shingle_sets(data, at)
    parts = [common.shingle_sets(data[at[i] : at[j]], at[i : j + 1] - at[i])[0] for i, j in common.slices(at, 3000)]
    assert (np.concatenate(parts) == whole[0]).all()


# ------------------------------------------------------------------ language ID
def test_probabilities_add_up():
    counts = [("a", int.from_bytes(g.encode(), "big"), n) for g, n in (("abca", 5), ("abcb", 2), ("bcab", 9), ("   a", 4))]
    m = langid.build(counts)
    total = (2.0 ** -m.bits[0].astype(np.float64)).reshape(-1, m.size).sum(1)
    assert (total <= 1 + 1e-5).all() and (total > 0.01).all()


def test_code_length_by_hand(documents):
    """Gathers over a whole batch equal one text at a time, with spaces before the start."""
    model = langid.fit(documents)
    texts = ["Hello", "", "déjà vu", "x"]
    data, at = as_bytes(texts)
    got = model.code_lengths(data, at)
    for i, t in enumerate(texts):
        b = [int(model.symbol[x]) for x in langid.FOLD[np.frombuffer(t.encode(), np.uint8)]] if t else []
        past = [int(model.symbol[32])] * 3
        bits = np.zeros(len(model.languages))
        for s in b:
            node = model.deepest[(past[-3] * model.size + past[-2]) * model.size + past[-1]]
            bits += [model.bits[k][node * model.size + s] for k in range(len(model.languages))]
            past.append(s)
        assert np.allclose(got[i], bits, rtol=1e-5)


class PlainModel:
    """The same statistics by dictionaries: counts of each context, escapes to the shorter one, symbols seen excluded."""

    def __init__(self, texts):
        self.languages = sorted({x for x, _ in texts})
        self.counts = {}
        for lang, text in set(texts):
            past = b"   " + langid.FOLD[np.frombuffer(text.encode(), np.uint8)].tobytes() if text else b""
            for i in range(3, len(past)):
                for k in range(4):
                    own = self.counts.setdefault(past[i - k : i], {}).setdefault(lang, {})
                    own[past[i]] = own.get(past[i], 0) + 1
        self.symbols = sorted({s for x in self.counts[b""].values() for s in x}) + [None]  # None: bytes never seen
        self.known = {}

    def kept(self, context):
        return not context or sum(n for x in self.counts.get(context, {}).values() for n in x.values()) >= langid.LEAST_COUNT

    def chances(self, lang, context):
        if (lang, context) not in self.known:
            base = self.chances(lang, context[1:]) if context else dict.fromkeys(self.symbols, 1 / 256)
            own = self.counts.get(context, {}).get(lang, {})
            total, kinds = sum(own.values()), len(own)
            rest = sum(p for s, p in base.items() if s not in own)
            escape = kinds / (total + kinds) if total else 1.0
            self.known[lang, context] = {s: own[s] / (total + kinds) if s in own else escape * p / rest for s, p in base.items()}
        return self.known[lang, context]

    def bits(self, lang, text):
        past = b"   " + langid.FOLD[np.frombuffer(text.encode(), np.uint8)].tobytes()
        total = 0.0
        for i in range(3, len(past)):
            context = next(past[i - k : i] for k in (3, 2, 1, 0) if self.kept(past[i - k : i]))
            p = self.chances(lang, context)
            total -= math.log2(p.get(past[i], p[None]))
        return total


def test_code_lengths_equal_a_plain_model(spark, documents):
    rows = [(r["lang"], r["text"]) for r in documents.where("lang is not null and length(text) < 900").orderBy("doc_id").limit(60).collect()]
    train, held = rows[:40], [t for _, t in rows[40:]] + ["Hello, Wörld 42!", "x", "\u65e5\u672c"]
    model = langid.fit(spark.createDataFrame(train, "lang string, text string"))
    plain = PlainModel(train)
    assert model.languages == plain.languages and len(model.languages) > 1
    got = model.code_lengths(*as_bytes(held))
    want = [[plain.bits(x, t) for x in plain.languages] for t in held]
    assert np.allclose(got, want, rtol=1e-4)


def test_no_language_is_lost(spark):
    """One of few texts in many rows, and one whose texts are all longer than its share of the sample's bytes."""
    english = [("en", f"the {i} quick brown foxes jump over {i * 7} lazy dogs") for i in range(3000)]
    rows = spark.createDataFrame(english, "lang string, text string").unionByName(spark.range(30000).selectExpr("'xx' AS lang", "concat('zorp blag wum ', id % 20, ' fex') AS text")).unionByName(spark.range(3).selectExpr("'yy' AS lang", "repeat(concat('ypsilon ', id), 3000000) AS text"))
    model = langid.fit(rows)
    assert model.languages == ["en", "xx", "yy"]
    got = model.code_lengths(*as_bytes(["zorp fex blag", "the lazy dogs", "ypsilon ypsilon"])).argmin(1)
    assert got.tolist() == [1, 0, 2]


def test_held_out_languages(spark, sf01):
    docs = spark.read.parquet(f"{sf01}/documents.parquet")
    r = langid.language_table(docs).join(docs.select("doc_id", "lang"), "doc_id").where("held_out")
    assert r.agg(F.avg((F.col("lang") == F.col("lang_pred")).cast("int"))).first()[0] > 0.98


def test_language_of_odd_rows(odd, nothing):
    r = langid.language_table(odd)
    assert r.columns == ["doc_id", "held_out", "lang_pred", "score"] and r.count() == odd.count()
    rows = {x["doc_id"]: x for x in r.collect()}
    for i in (1, 2, 3, 4):
        assert rows[i]["lang_pred"] == "und" and rows[i]["score"] == 0
    assert rows[5]["lang_pred"] == "en"
    assert langid.language_table(nothing).count() == 0
    kept = langid.keep_identified(odd)
    assert kept.columns == odd.columns and {x["doc_id"] for x in kept.collect()} >= {5, 6, 7, 8, 9}
    assert {x["lang_pred"] for x in kept.collect()} == {"own"}


# ------------------------------------------------------------------ lines
def brute_units(text):
    """(unit, alone, ends), cut by the definition."""
    out = []
    for line in text.split("\n"):
        parts, begin = [], 0
        for i, c in enumerate(line):
            own = line[i - 1 - linededup.SENTENCE : i - 1] if i > linededup.SENTENCE else ""
            if c in " \t" and i and line[i - 1] in ".!?" and own and not any(x in ".!?" for x in own) and len(line) - i - 1 >= linededup.SENTENCE:
                parts.append(line[begin:i])
                begin = i + 1
        parts.append(line[begin:])
        out += [(p, len(parts) == 1, k == len(parts) - 1) for k, p in enumerate(parts)]
    return out


def brute_templates(unit, alone):
    w = [linededup.WILD if any(c in "0123456789" for c in x) else x for x in unit.replace("\t", " ").replace("\r", " ").replace("\f", " ").split(" ") if x]
    n, d, parts = len(w), linededup.DEPTH, linededup.PARTS
    if n < linededup.LEAST_TOKENS:
        return n, []
    some = [(n, parts, *w)]
    if alone:
        some += [(n, j, *(x if i < d or (i - d) * parts // (n - d) != j else None for i, x in enumerate(w))) for j in range(parts)]
    return n, some


def brute_lines(rows):
    """{doc_id: (cleaned text, units that went)} by the definition, for unlike ids that aren't null."""
    copies = {}
    for i, t in rows:
        copies.setdefault(t or "", []).append(i)
    has, where = {}, {}
    for t in copies:
        for at, (s, alone, _) in enumerate(brute_units(t)):
            n, some = brute_templates(s, alone)
            has[t, at] = some
            for k in some:
                where.setdefault((n, k), []).append(t)
    first = {k: min(min(copies[t]) for t in ts) for (n, k), ts in where.items() if len(set(ts)) > 1 and (sum(len(copies[t]) for t in ts) - 1) * min(n, 16) >= linededup.REPEATED}
    gone = {(t, at) for (t, at), some in has.items() if any(k in first for k in some) and not any(first.get(k) == min(copies[t]) for k in some)}
    out = {}
    for t, ids in copies.items():
        units, text = brute_units(t), ""
        for at, (s, alone, ends) in enumerate(units):
            text += ("\n" if ends and not alone else "") if (t, at) in gone else s + ("" if at == len(units) - 1 else "\n" if ends else " ")
        n = sum((t, at) in gone for at in range(len(units)))
        out |= {i: (text.rstrip(" \n") if n else t, n) for i in ids}
    return out


def lines_of(spark, rows):
    return {r["doc_id"]: (r["text"], r["n_dropped"]) for r in linededup.line_table(spark.createDataFrame(rows, "doc_id long, text string")).collect()}


def words(tag, n):
    return " ".join(f"{tag}{chr(97 + i % 26)}{chr(97 + i // 26)}" for i in range(n))


def test_recurring_lines_go_from_all_but_the_first(spark):
    passage = words("word", 60)
    rows = [(i, f"own line of text number {chr(97 + i) * 3} here\n{passage}\nerror at {i} in module alpha beta") for i in range(5)] + [(9, "clean line that nobody else has at all"), (10, None), (11, "")]
    rows += [(20, "copy of a text with two lines here\nand a second line of words there"), (21, "copy of a text with two lines here\nand a second line of words there")]
    got = lines_of(spark, rows)
    assert got == brute_lines(rows)
    assert got[0][1] == 0 and got[3][1] == 3 and passage not in got[3][0] and got[21][1] == 0


def test_lines_equal_brute_force_and_sql(spark, documents, odd, nothing):
    rows = [(r[0], r[1]) for r in documents.select("doc_id", "text").collect()]
    table = linededup.line_table(documents)
    assert {r["doc_id"]: (r["text"], r["n_dropped"]) for r in table.collect()} == brute_lines(rows)
    con = duckdb.connect()
    con.execute("CREATE VIEW documents AS SELECT * FROM '/root/testdata/sf0.001/documents.parquet'")
    assert sorted(con.sql(linededup.LINE_SQL).fetchall()) == sorted((r["doc_id"], r["n_dropped"], r["text"]) for r in table.collect())
    got = sorted(((r["doc_id"] or 0, r["n_dropped"], r["text"]) for r in linededup.line_table(odd).collect()))
    # texts 7 (twice), 8 and the one without an id differ by a tail: a line of one unit, of other lengths, so nothing recurs
    assert (1, 0, "") in got and len(got) == odd.count() and all(g[1] == 0 for g in got) and linededup.line_table(nothing).count() == 0
    kept = linededup.clean_lines(odd.withColumns({c: F.lit("own") for c in ("cb_tid", "CB_gone", "cb_clean", "cb_size", "cb_lost", "cb_lost_units", "n_dropped")}))
    assert kept.columns[-7:] == ["cb_tid", "CB_gone", "cb_clean", "cb_size", "cb_lost", "cb_lost_units", "n_dropped"] and kept.count() == odd.count()
    assert all(set(r[-7:]) == {"own"} for r in kept.collect()) and linededup.clean_lines(odd).columns == odd.columns


def test_lines_use_no_python(documents):
    text = linededup.line_table(documents)._jdf.queryExecution().executedPlan().toString()
    assert "Python" not in text and "Arrow" not in text and "Pandas" not in text


def test_one_field_varies_in_lines_of_any_length(spark):
    rows = [(i, f"error at {name} in module alpha beta") for i, name in enumerate(("adam", "berta", "carl", "dora"))]
    rows += [(10 + i, f"{words('head', 8)} {name} {words('tail', 11)}") for i, name in enumerate(("emil", "fritz", "gerda"))]
    rows += [(20 + i, f"{words('lead', 10)} {words(f'own{chr(97 + i)}', 10)}") for i in range(4)]  # half of it differs
    rows += [(30 + i, f"{words('left', 15)} {words(f'new{chr(97 + i)}', 15)}\n{words('some', 5)}") for i in range(4)]
    got = lines_of(spark, rows)
    assert got == brute_lines(rows)
    assert [got[i][1] for i in range(4)] == [0, 1, 1, 1] and [got[10 + i][1] for i in range(3)] == [0, 1, 1]
    assert all(got[20 + i] == (rows[7 + i][1], 0) for i in range(4)) and all(words("left", 15) in got[30 + i][0] for i in range(4))


def test_copies_count_and_short_units_need_more(spark):
    passage, short = words("long", 60), words("sho", 6)
    rows = [(1, f"{words('one', 20)}\n{passage}"), (2, f"{words('two', 20)}\n{passage}")]
    rows += [(i, f"{words('tre', 20)}\n{short}") for i in range(10, 15)] + [(i, f"{words('fou', 20)}\n{short}") for i in range(15, 20)]
    rows += [(30, f"{words('fiv', 20)}\n{words('pair', 6)}"), (31, f"{words('six', 20)}\n{words('pair', 6)}")]
    got = lines_of(spark, rows)
    assert got == brute_lines(rows)
    assert passage in got[1][0] and passage not in got[2][0] and words("two", 20) in got[2][0]
    assert all(short in got[i][0] for i in range(10, 15)) and not any(short in got[i][0] for i in range(15, 20))
    assert all(words("pair", 6) in got[i][0] for i in (30, 31))


def test_what_recurs_stays_somewhere(spark, documents):
    rows = [(r[0], r[1]) for r in documents.select("doc_id", "text").collect()]
    got = lines_of(spark, rows)
    left = {s for t, _ in got.values() for s, *_ in brute_units(t)}
    wild = {k for t, _ in got.values() for s, alone, _ in brute_units(t) for k in brute_templates(s, alone)[1]}
    for _, t in rows:
        for s, alone, _ in brute_units(t or ""):
            assert s in left or any(k in wild for k in brute_templates(s, alone)[1]) or s.strip() in " ".join(left)


def test_passages_inside_lines_are_found(spark):
    long, mixed = words("mid", 55) + ".", f"{words('sa', 8)}. {words('sb', 3)}. {words('sc', 9)}. {words('sd', 12)}. {words('se', 20)}."
    row = lambda i, p: (i, f"{words(f'b{chr(97 + i)}', 7 + i)}. {p} {words(f'c{chr(97 + i)}', 9 + i)}.\n{words(f'd{chr(97 + i)}', 8)}.")
    rows = [row(1, long), row(2, long), row(3, mixed), row(4, mixed)]
    got = lines_of(spark, rows)
    assert got == brute_lines(rows)
    assert long in got[1][0] and "mid" not in got[2][0] and mixed in got[3][0] and got[2][0] == row(2, "@")[1].replace("@ ", "")
    assert got[4][0] == row(4, "@")[1].replace("@ ", "")
    kept = {r["doc_id"]: r["text"] for r in linededup.clean_lines(spark.createDataFrame([*rows, (5, long)], "doc_id long, text string")).collect()}
    assert 5 not in kept and kept[4] == got[4][0]  # nothing was left of 5


# ------------------------------------------------------------------ tokens and packing
TRICKY = ["", "  ", "a<|endoftext|>b <|startoftext|>", "Ça va? ２３ x² ½ _a_b %_% I'll don't", "日本語 テスト", "é É", "ΟΔΟΣ ß İx \x1c \x85 \xa0z", "''s 's'S", "a" * 500, "%%%$$$###" * 40]


def test_counts_and_ids_equal_the_library(documents):
    v, t = bpe.vocabulary(PATH), Tokenizer.from_file(PATH)
    texts = TRICKY + [r[0] for r in documents.select("text").collect()]
    want = [e.ids for e in t.encode_batch(texts, add_special_tokens=False)]
    assert [v.count(x) for x in texts] == [len(w) for w in want]
    assert [v.encode(x) for x in texts] == [np.array(w, "<u4").tobytes() for w in want]


def test_full_memory_does_not_change_results(monkeypatch, documents):
    monkeypatch.setattr(bpe, "REMEMBERED", 5)
    v, t = bpe.Vocabulary(PATH), Tokenizer.from_file(PATH)
    for x in [r[0] for r in documents.select("text").limit(20).collect()]:
        ids = t.encode(x, add_special_tokens=False).ids
        assert v.count(x) == len(ids) and v.encode(x) == np.array(ids, "<u4").tobytes()


def test_count_table(odd, nothing):
    r = bpe.token_counts(odd.select("doc_id", "text", "n_tokens"), PATH, keep_text=False)
    rows = {x["doc_id"]: x for x in r.collect()}
    assert rows[1]["n_tokens"] == 0 and rows[1]["n_bytes"] == 0 and rows[9]["n_tokens"] == 3 and rows[5]["over_limit"] and r.count() == odd.count()
    assert bpe.token_counts(nothing, PATH).count() == 0


@pytest.mark.parametrize("limits", [(2048, 256, 2048), (64, 3, 64), (128, 100, 40), (128, 16, 0)])
@pytest.mark.parametrize("tokens", [1 << 20, 700])
def test_packer_keeps_every_token_once(limits, tokens):
    rng = np.random.default_rng(3)
    sizes = rng.integers(1, 300, 500).tolist() + [1] * 200 + [9000]
    bears = (rng.random(len(sizes)) < 0.5).tolist()
    p = packing.Packer(*limits, pool_tokens=tokens)
    out = []
    for i, n in enumerate(sizes):
        out += list(p.add(i, 0, n, bears[i]))
        assert p.tokens == sum(x[2] for x in p.waiting) <= tokens + 9000
    out += list(p.drain())
    seen, at = {}, {}
    for s in out:
        total = sum(x[2] for x in s)
        assert total <= limits[0] and len(s) <= limits[1] and sum(x[2] - 1 for x in s if bears[x[0]]) <= limits[2]
        assert total == limits[0] or total & (total - 1) == 0
        for key, start, length in s:
            assert start == at.get(key, 0) and length > 0  # in order
            at[key] = start + length
            seen[key] = seen.get(key, 0) + length
    assert [seen[i] for i in range(len(sizes))] == sizes


def test_loss_limit_changes_the_packing(spark, nothing):
    """Answers spread over sequences of instruction data; without the limit they don't."""
    turns = spark.read.parquet("/root/testdata/sf0.001/conversations.parquet")
    odd = spark.createDataFrame([(None, None, None, None), (1, 1, "assistant", ""), (1, 1, "assistant", "same words"), (1, 1, "assistant", "same words")], turns.schema)
    rows = {loss: packing.pack_turns(turns.unionByName(odd).coalesce(1), PATH, loss).collect() for loss in (packing.INSTRUCTION_LOSS, packing.CAPACITY)}
    want = sorted((r["conv_id"] or -1, r["turn"] or -1, len(Tokenizer.from_file(PATH).encode(r["text"] or "", add_special_tokens=False).ids) + 1) for r in turns.unionByName(odd).collect())
    most = {}
    for loss, pieces in rows.items():
        by = {}
        for r in pieces:
            s = by.setdefault(r["sequence_id"], [0, 0, 0])
            s[0], s[1], s[2] = s[0] + r["length"], s[1] + 1, s[2] + r["loss"]
            assert r["loss"] == (r["length"] - 1 if r["role"] == "assistant" else 0)
        assert all(n <= 2048 and n & (n - 1) == 0 and k <= packing.SEGMENTS and b <= loss for n, k, b in by.values())
        assert sum(r["length"] for r in pieces) == sum(n for *_, n in want)
        assert sorted((r["conv_id"] or -1, r["turn"] or -1, r["doc_tokens"]) for r in pieces if r["start"] == 0) == want
        most[loss] = max(b for *_, b in by.values())
    assert most[packing.CAPACITY] > packing.INSTRUCTION_LOSS >= most[packing.INSTRUCTION_LOSS]
    assert packing.pack_turns(turns.where("false"), PATH).count() == 0


def test_pieces_hold_the_ids(spark, documents, odd, nothing):
    t = Tokenizer.from_file(PATH)
    for docs in (documents, odd):
        rows = packing.pack(docs, PATH).collect()
        ids = {}
        for r in docs.select("doc_id", F.coalesce("text", F.lit("")).alias("text")).collect():
            ids.setdefault(r["doc_id"], []).append(t.encode(r["text"], add_special_tokens=False).ids + [1])
        assert sum(r["length"] for r in rows) == sum(len(x) for v in ids.values() for x in v)
        for r in rows:
            assert any(len(x) == r["doc_tokens"] and zlib.crc32(np.array(x[r["start"] : r["start"] + r["length"]], "<u4").tobytes()) == r["ids_crc32"] for x in ids[r["doc_id"]])
        by = {}
        for r in rows:
            by.setdefault(r["sequence_id"], []).append((r["offset"], r["length"]))
        for s in by.values():
            at = 0
            for offset, length in sorted(s):
                assert offset == at
                at += length
            assert at <= 2048 and at & (at - 1) == 0
    assert packing.pack(nothing, PATH).count() == 0


# ------------------------------------------------------------------ shards
def check_shards(docs, rows, n=16):
    assert len(rows) == docs.count()
    for s in {r["shard"] for r in rows}:
        assert 0 <= s < n and sorted(r["slot"] for r in rows if r["shard"] == s) == list(range(sum(r["shard"] == s for r in rows)))


def test_shards(spark, sf01, odd, nothing):
    docs = spark.read.parquet(f"{sf01}/documents.parquet")
    rows = sharding.shard_by_bytes(docs).collect()
    check_shards(docs, rows)
    size = np.bincount([r["shard"] for r in rows], [r["size"] for r in rows], 16)
    assert size.max() - size.min() <= 2 * max(r["size"] for r in rows) and abs(size - size.mean()).max() <= max(r["size"] for r in rows)
    text = {r["doc_id"]: r["text"].encode() for r in docs.select("doc_id", "text").collect()}
    assert all(r["size"] == len(text[r["doc_id"]]) + 1 and r["text_crc32"] == zlib.crc32(text[r["doc_id"]]) and r["law"] == "bytes" and r["grown_shard"] is None for r in rows)
    check_shards(odd, sharding.shard_by_bytes(odd).collect())
    assert sharding.shard_by_bytes(nothing).count() == 0


def shares(rows):
    size = np.bincount([r["shard"] for r in rows], [r["size"] for r in rows], 16)
    return np.abs(size / size.mean() - 1).max()


@pytest.mark.parametrize("hot", ["F.col('id')", "F.lit(7).cast('long')", "F.lit(None).cast('long')"])
def test_a_hot_text_is_cut(spark, hot):
    """Two fifths of all rows are one text: with ids of its own, one row repeated, or without ids."""
    same = F.col("id") % 5 < 2
    docs = spark.range(12000).select(F.when(same, eval(hot)).otherwise(F.col("id")).alias("doc_id"), F.when(same, F.lit("same words again")).otherwise(F.concat(F.lit("text number "), F.col("id"))).alias("text"))
    rows = sharding.shard_by_bytes(docs).collect()
    check_shards(docs, rows)
    assert shares(rows) < 0.01


def test_rows_of_one_key_only(spark):
    docs = spark.range(5000).select(F.lit(None).cast("long").alias("doc_id"), F.lit("x").alias("text"))
    rows = sharding.shard_by_bytes(docs).collect()
    check_shards(docs, rows)
    assert shares(rows) < 0.01


def test_splitters_order_pairs():
    rng = np.random.default_rng(1)
    keys, numbers = rng.integers(0, 6, 400), rng.integers(0, 50, 400)
    cuts = sharding.Splitters(keys[:20], numbers[:20])
    pairs = sorted({(int(k), int(r)) for k, r in zip(keys[:20], numbers[:20])})
    want = [sum(p <= (int(k), int(r)) for p in pairs) for k, r in zip(keys, numbers)]
    assert cuts.range_of(keys, numbers).tolist() == want
