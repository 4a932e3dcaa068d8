"""Near-duplicate operators, decontamination, classifiers, pipeline: against brute force, held-out labels and odd rows."""

import math
import re

import numpy as np
import pytest
from pyspark.sql import functions as F

from cellbound.llm import components as cc
from cellbound.llm import decontaminate, jaccard, pivots, quality, toxicity

WORD = re.compile(r"[^\x20\x09-\x0D]+")


def shingles(text):
    w = WORD.findall("".join(c.lower() if c.isascii() else c for c in text or ""))
    return {tuple(w[i : i + 5]) for i in range(len(w) - 4)} if len(w) > 4 else {tuple(w)} if w else set()


def find(parent, x):
    while parent[x] != x:
        x = parent[x]
    return x


def brute_components(rows):
    sets = [(i, shingles(t)) for i, t in rows]
    parent = {i: i for i, _ in sets}
    for a in range(len(sets)):
        for b in range(a):
            x, y = sets[a][1], sets[b][1]
            common = len(x & y)
            if x and 100 * common >= 80 * (len(x) + len(y) - common):
                p, q = find(parent, sets[a][0]), find(parent, sets[b][0])
                parent[max(p, q)] = min(p, q)
    return {i: (len(s), find(parent, i)) for i, s in sets}


def result(df):
    return {r["doc_id"]: (r["n_shingles"], r["component_id"]) for r in df.collect()}


def near_copies(seed, n, words, edits):
    rng = np.random.default_rng(seed)
    base = [f"w{rng.integers(0, 5000)}" for _ in range(words)]
    out = []
    for _ in range(n):
        own = list(base)
        for _ in range(int(rng.integers(0, edits + 1))):
            own[rng.integers(0, words)] = f"x{rng.integers(0, 10**6)}"
        out.append(" ".join(own))
    return out


@pytest.mark.parametrize("costly,block", [(24, 512), (2, 4)])
def test_join_equals_brute_force(spark, monkeypatch, costly, block):
    """Chains around the limit, tiny sets, a large group of near copies, shared passages, copies."""
    monkeypatch.setattr(jaccard, "COSTLY", costly)
    monkeypatch.setattr(jaccard, "BLOCK", block)
    rng = np.random.default_rng(11)
    texts = near_copies(1, 60, 80, 4) + near_copies(2, 30, 12, 1) + near_copies(3, 20, 9, 1) + near_copies(4, 12, 300, 8)
    texts += [" ".join(f"s{i}" for i in range(k, k + 40)) for k in range(0, 30, 2)]  # each near its neighbours only
    passage = " ".join(f"p{i}" for i in range(30))
    texts += [passage + " " + " ".join(f"q{rng.integers(0, 10**6)}" for _ in range(30)) for _ in range(30)]
    texts += ["a b c", "A b  c", "a b c d", "a b c d e", "a b c d e f", "", None, " ", texts[0], texts[0]]
    rows = list(enumerate(texts))
    df = spark.createDataFrame(rows, "doc_id long, text string").repartition(5)
    assert result(jaccard.component_table(df)) == brute_components(rows)


def test_join_on_documents(documents):
    rows = [(r[0], r[1]) for r in documents.select("doc_id", "text").collect()]
    want = brute_components(rows)
    assert result(jaccard.component_table(documents)) == want
    kept = jaccard.keep_one(documents)
    assert kept.columns == documents.columns and {r["doc_id"] for r in kept.collect()} == {c for _, c in want.values()}


def test_join_on_odd_rows(odd, nothing):
    r = jaccard.component_table(odd)
    assert r.count() == odd.count() and r.columns == ["doc_id", "n_shingles", "component_id"]
    got = {}
    for x in r.collect():
        got.setdefault(x["doc_id"], set()).add((x["n_shingles"], x["component_id"]))
    assert got[1] == {(0, 1)} and got[3] == {(0, 3)} and got[6] == {(got[5].copy().pop()[0], 5)} and got[7] == {(56, 7)} and got[8] == {(57, 7)} and got[10] == {(1, 9)}
    assert (56, 7) in got[None]
    kept = jaccard.keep_one(odd)
    ids = [x["doc_id"] for x in kept.collect()]
    assert kept.columns == odd.columns and sorted(i for i in ids if i is not None) == [1, 2, 3, 4, 5, 7, 9] and ids.count(None) == 1
    assert jaccard.component_table(nothing).count() == 0 and jaccard.keep_one(nothing).count() == 0


def test_one_row_of_each_group_stays(spark):
    """Repeated ids with unlike texts, linked rows without ids, and repeated rows."""
    text = lambda tag, n=40: " ".join(f"{tag}{i}" for i in range(n))
    rows = [(1, text("a")), (1, text("b")), (2, text("a")), (3, text("c")), (3, text("c")), (None, text("d")), (None, text("d") + " e"), (None, text("d")), (None, text("f")), (4, text("b") + " x"), (5, ""), (5, ""), (None, None)]
    kept = jaccard.keep_one(spark.createDataFrame(rows, "doc_id long, text string").withColumn("cb_set", F.lit("own")))
    got = sorted(((r["doc_id"] or 0, r["text"] or "") for r in kept.collect()))
    assert kept.columns == ["doc_id", "text", "cb_set"]
    left = sorted([(1, text("a")), (1, text("b")), (3, text("c")), (0, text("f")), (5, ""), (5, ""), (0, "")])
    assert [g for g in got if not g[1].startswith("d0")] == left and sum(g[1].startswith("d0") for g in got) == 1


def test_sketches_never_exceed_the_distance():
    rng = np.random.default_rng(0)
    for n in (3, 40, 900):
        x = np.unique(rng.integers(0, 1 << 63, n, dtype=np.uint64))
        y = np.unique(np.concatenate([x[: n // 2], rng.integers(0, 1 << 63, n, dtype=np.uint64)]))
        assert jaccard.sketch_distance(jaccard.sketch_of(x), jaccard.sketch_of(y)) <= len(np.setxor1d(x, y))


def test_filter_spots_follow_spark(spark):
    ids = np.array([0, 1, -5, 1 << 60, -(1 << 62)], np.int64)
    df = spark.createDataFrame([(int(i),) for i in ids], "id long")
    for width in jaccard.FILTER_BITS:
        want = [r[0] for r in df.select(F.pmod(F.xxhash64("id"), F.lit(1 << width))).collect()]
        assert jaccard.filter_spots(ids, width).tolist() == want


def test_components(spark):
    edges = [(i, i + 1) for i in range(0, 40)] + [(100, 90), (90, 80), (80, 100), (7, 7), (200, 201), (201, 200)] + [(300, i) for i in range(301, 360)]
    df = spark.createDataFrame(edges + [(None, 3), (4, None)], "a long, b long")
    got = {r["id"]: r["root"] for r in cc.components(df).collect()}
    assert got == {**{i: 0 for i in range(41)}, 80: 80, 90: 80, 100: 80, 200: 200, 201: 200, **{i: 300 for i in range(300, 360)}}
    assert cc.components(df.where("false")).count() == 0


# ------------------------------------------------------------------ embeddings
def test_pivot_index_recall_and_components(spark):
    rng = np.random.default_rng(2)
    v = rng.normal(size=(1500, 32))
    near = v[:400] + rng.normal(size=(400, 32)) * 0.12
    v = np.concatenate([v, near, v[:50], np.repeat(v[[7]], 300, 0)]).astype(np.float32)
    label = np.concatenate([np.arange(1500) % 3, np.arange(400) % 3, np.arange(50) % 3, np.full(300, 7 % 3)])
    df = spark.createDataFrame([(i, x.tolist(), int(y)) for i, (x, y) in enumerate(zip(v, label))], "vec_id long, embedding array<float>, label int").repartition(4)
    got = {r["vec_id"]: r for r in pivots.near_duplicate_table(df).collect()}
    u = v.astype(np.float64)
    u /= np.linalg.norm(u, axis=1, keepdims=True)
    ok = (u @ u.T >= 0.98) & (label[:, None] == label[None, :])
    np.fill_diagonal(ok, False)
    n = ok.sum(1)
    found = np.array([got[i]["n_links"] for i in range(len(v))])
    assert (found <= n).all() and found.sum() >= 0.9 * n.sum()
    assert all(got[i]["kept"] == (got[i]["component_id"] == i) and got[i]["component_id"] <= i for i in range(len(v)))


@pytest.mark.parametrize("dims", [16, 64])
def test_pivot_index_recall_at_the_limit(spark, dims):
    """Pairs at chosen angles up to the limit, a hub with many near it, and a chain whose ends are apart; recall by links and by components."""
    rng = np.random.default_rng(dims)
    unit = lambda m: m / np.linalg.norm(m, axis=1, keepdims=True)
    base = unit(rng.normal(size=(2500, dims)))
    away = rng.normal(size=(1000, dims))
    away = unit(away - (away * base[:1000]).sum(1, keepdims=True) * base[:1000])
    angle = np.arccos(rng.uniform(0.9801, 0.9999, (1000, 1)))
    pairs = base[:1000] * np.cos(angle) + away * np.sin(angle)
    hub = unit(base[[2000]] + rng.normal(size=(400, dims)) * 0.08 / np.sqrt(dims))
    turn = np.arange(20)[:, None] * 0.15
    chain = base[[2100]] * np.cos(turn) + away[[0]] * np.sin(turn)
    v = unit(np.concatenate([base, pairs, hub, chain]))
    df = spark.createDataFrame([(i, x.tolist(), 1) for i, x in enumerate(v)], "vec_id long, embedding array<double>, label int").repartition(4)
    got = {r["vec_id"]: r for r in pivots.near_duplicate_table(df).collect()}
    ok = v @ v.T >= 0.98
    np.fill_diagonal(ok, False)
    found = np.array([got[i]["n_links"] for i in range(len(v))])
    assert (found <= ok.sum(1)).all() and found.sum() >= 0.9 * ok.sum()
    new = found[2500:3500].sum() / ok.sum(1)[2500:3500].sum()
    assert new >= 0.9  # among the pairs alone
    parent = {i: i for i in range(len(v))}
    for a, b in zip(*np.nonzero(np.triu(ok))):
        p, q = find(parent, int(a)), find(parent, int(b))
        parent[max(p, q)] = min(p, q)
    same = np.mean([got[i]["component_id"] == find(parent, i) for i in range(len(v))])
    assert same >= 0.9


def test_description_is_in_order():
    p = np.eye(6)
    v = np.array([[0.1, 0.9, 0.3, 0.3, 0.0, 0.2], [0, 0, 0, 0, 0, 1.0]])
    assert pivots.describe(v, p, 4).tolist() == [[1, 2, 3, 5], [5, 0, 1, 2]] or pivots.describe(v, p, 3).tolist()[0] == [1, 2, 3]
    keys = pivots.keys_of(np.array([[7, 2, 9, 4, 1]]), 3)
    assert [(int(k - 1) >> 32, int(k - 1) & 0xFFFFFFFF) for k in keys[0]] == [(2, 7), (2, 9), (7, 9)]


def test_blocks_give_the_same(spark, monkeypatch):
    rng = np.random.default_rng(4)
    v = (rng.normal(size=(1, 16)) + rng.normal(size=(300, 16)) * 0.05).astype(np.float32)
    df = spark.createDataFrame([(i, x.tolist(), 1) for i, x in enumerate(v)], "vec_id long, embedding array<float>, label int")
    rows = lambda: sorted(map(tuple, pivots.near_duplicate_table(df).collect()))
    whole = rows()
    monkeypatch.setattr(pivots.links, "__defaults__", (*pivots.links.__defaults__[:-1], 16))
    assert rows() == whole


def test_odd_vectors(spark):
    rows = [(1, [1.0, 0.0], 1), (2, [1.0, 0.0], 1), (3, [1.0, 0.0], None), (4, None, 1), (5, [0.0, 0.0], 1), (6, [1.0, None], 1), (7, [float("nan"), 1.0], 1), (8, [float("inf"), 1.0], 1), (9, [2.0, 0.0], 1), (10, [1.0, 0.0, 0.0], 1), (None, [1.0, 0.0], 1), (11, [1.0, 0.0], 2), (2, [1.0, 0.0], 1)]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<float>, label int").withColumn("cid", F.lit("x")).withColumn("usable", F.lit(1))
    got = {}
    for r in pivots.near_duplicate_table(df).collect():
        got.setdefault(r["vec_id"], set()).add((r["n_links"], r["component_id"], r["kept"]))
    assert got[1] == {(4, 1, True)} and got[2] == {(4, 1, False)} and got[9] == {(4, 1, False)} and got[None] == {(4, 1, False)}
    for i in (3, 4, 5, 6, 7, 8, 10, 11):
        assert got[i] == {(0, i, True)}
    assert pivots.near_duplicate_table(df.where("false")).count() == 0


# ------------------------------------------------------------------ benchmark
def edit_distance_inside(item, text):
    prev = [0] * (len(text) + 1)
    for i, a in enumerate(item, 1):
        cur = [i]
        for j, b in enumerate(text, 1):
            cur.append(min(prev[j - 1] + (a != b), prev[j] + 1, cur[-1] + 1))
        prev = cur
    return min(prev)


def test_alignment_equals_brute_force():
    rng = np.random.default_rng(9)
    for _ in range(150):
        item = bytes(rng.choice(list(b"abc"), rng.integers(5, 30)).tolist())
        text = bytearray(item)
        for _ in range(rng.integers(0, 5)):
            text[int(rng.integers(0, len(text) + 1)) : int(rng.integers(0, len(text) + 1))] = b"x"
        text = bytes(text) + b"cab"
        e = int(rng.integers(0, 5))
        edits, a, b = decontaminate.align(np.frombuffer(item, np.uint8), np.frombuffer(text, np.uint8), e)
        want = edit_distance_inside(item, text)
        assert edits == min(want, e + 1)
        if want <= e:
            assert edit_distance_inside(item, text[a:b]) == want


def least_edits(item: bytes, text: bytes) -> int:
    """The same by rows of a table of numbers, for long strings."""
    t = np.frombuffer(text, np.uint8)
    steps = np.arange(len(t) + 1)
    prev = np.zeros(len(t) + 1, np.int64)
    for i, a in enumerate(item, 1):
        cur = np.empty(len(t) + 1, np.int64)
        cur[0] = i
        np.minimum(prev[:-1] + (t != a), prev[1:] + 1, out=cur[1:])
        prev = np.minimum.accumulate(cur - steps) + steps
    return int(prev.min())


def test_budget_is_the_stated_share():
    """A tenth of the bytes, rounded down, and a positive bound, for items of any length and shares of any size."""
    for share in (0.0, 0.05, 0.1, 0.3):
        index = decontaminate.Items(list(range(1, 200)), ["x" * n for n in range(1, 200)], share=share)
        assert index.edits.tolist() == [int(n * share + 1e-9) for n in range(1, 200)]
        assert (index.size - index.q + 1 - index.q * index.edits >= 1).all() and (index.q >= 1).all()


def edited(rng, item: str, edits: int) -> str:
    own = list(item)
    for _ in range(edits):
        kind, at = rng.integers(0, 3), int(rng.integers(0, len(own)))
        if kind == 0:
            own[at] = "#"
        elif kind == 1:
            own.insert(at, "#")
        elif len(own) > 1:
            del own[at]
    return "".join(own)


def leak_pairs(spark, docs, items):
    df = spark.createDataFrame(list(enumerate(docs)), "doc_id long, text string")
    bench = spark.createDataFrame(list(enumerate(items)), "item_id long, text string")
    rows = decontaminate.leaks(df, bench).collect()
    kept = {r["doc_id"] for r in decontaminate.keep_clean(df, bench).collect()}
    assert kept == set(range(len(docs))) - {r["doc_id"] for r in rows}
    return rows


def fold_text(t):
    return re.sub(r"[ \t-\r]+", " ", t).lower().strip()


@pytest.mark.parametrize("lengths,alphabet,docs", [(range(1, 42), "abcdefghij", 120), ((8, 60, 150, 400), "abcdefghij", 60), ((5, 12, 20, 31), "ab", 40)])
def test_leaks_equal_brute_force(spark, lengths, alphabet, docs):
    """Every item within a tenth of its bytes is found, whole or edited, and nothing else; short items, and texts full of what they hold."""
    rng = np.random.default_rng(5)
    word = lambda n: "".join(rng.choice(list(alphabet), n))
    items = ["".join(c if (i + 1) % 6 or i == n - 1 else " " for i, c in enumerate(word(n))) for n in lengths]
    texts = []
    for d in range(docs):
        item = items[d % len(items)]
        own = edited(rng, item.upper() if rng.random() < 0.3 else item, int(rng.integers(0, 2 + len(item) // 9)))
        texts.append(" ".join(word(rng.integers(2, 8)) for _ in range(rng.integers(0, 25))) + "  \n" + own + "\t" + word(5))
    want = {(d, k) for d, t in enumerate(texts) for k, item in enumerate(items) if least_edits(fold_text(item).encode(), fold_text(t).encode()) <= len(fold_text(item)) // 10}
    rows = leak_pairs(spark, texts, items)
    assert {(r["doc_id"], r["item_id"]) for r in rows} == want and len(rows) == len(want) and len(want) > 20
    for r in rows:
        text, item = fold_text(texts[r["doc_id"]]).encode(), fold_text(items[r["item_id"]]).encode()
        assert least_edits(item, text) == r["edits"] == least_edits(item, text[r["start"] : r["end"]])


def test_long_items(spark):
    """Items of 5 to 20 KB, edited up to their budget and a little beyond, at places known."""
    rng = np.random.default_rng(6)
    word = lambda: "".join(rng.choice(list("abcdefghijklmnop"), rng.integers(2, 9)))
    text = lambda n: " ".join(word() for _ in range(n))
    items = [text(900), text(1500), text(3200)]
    docs, where = [], []
    for item, edits in ((items[0], 3), (items[0], 400), (items[0], 520), (items[1], 700), (items[1], 0), (items[2], 40)):
        head = text(600)
        docs.append(head + " " + edited(rng, item, edits) + " " + text(50))
        where.append(len(head) + 1)
    rows = {(r["doc_id"], r["item_id"]): r for r in leak_pairs(spark, docs, items)}
    for d, k in ((0, 0), (1, 0), (2, 0), (3, 1), (4, 1), (5, 2)):
        edits = least_edits(items[k].encode(), docs[d].encode())
        assert ((d, k) in rows) == (edits <= len(items[k]) // 10)
        if (d, k) in rows:
            assert rows[d, k]["edits"] == edits and abs(rows[d, k]["start"] - where[d]) <= edits
    assert {k for k in rows} >= {(0, 0), (1, 0), (4, 1), (5, 2)} and all(d in (0, 1, 2) if k == 0 else d in (3, 4) if k == 1 else d == 5 for d, k in rows)


def test_bounded_pairs_change_nothing(monkeypatch):
    """Texts and items of one letter meet everywhere: worked off by documents, by items, and in windows."""
    texts = ["a" * 300, "b" + "a" * 50 + "b", "", "ab" * 200, "xyz", "a" * 9]
    items = ["a" * 40, "ab" * 12, "a" * 9, "a" * 40, "b", "zzz"]
    raw = [t.encode() for t in texts]
    data, at = np.frombuffer(b"".join(raw), np.uint8), np.concatenate([[0], np.cumsum([len(r) for r in raw])]).astype(np.int64)
    index = decontaminate.Items([0, 1, 2, 3, 4, 5], items)
    whole = decontaminate.find(index, data, at)
    assert {(d, i) for d, k, *_ in whole for i in index.names[k]} == {(d, i) for d, t in enumerate(texts) for i, x in enumerate(items) if least_edits(x.encode(), t.encode()) <= len(x) // 10}
    for most in (500, 40, 1):
        monkeypatch.setattr(decontaminate, "ENTRIES", most)
        got = decontaminate.find(index, data, at)
        assert [g[:3] for g in got] == [w[:3] for w in whole]


def test_leaks_of_odd_rows(spark, odd, nothing):
    bench = spark.createDataFrame([(1, "the quick brown fox jumps over a lazy dog near the river bank"), (2, None), (3, ""), (None, "one two three"), (4, " ".join(f"w{i}" for i in range(60)))], "item_id long, text string")
    rows = decontaminate.leaks(odd, bench).collect()
    ids = lambda k: sorted((r["doc_id"] for r in rows if r["item_id"] == k), key=lambda x: (x is None, x))
    assert ids(1) == [5, 6] and ids(4) == [7, 7, 8, None] and ids(None) == [9, 10] and not ids(2) and not ids(3)
    kept = decontaminate.keep_clean(odd, bench)
    assert kept.columns == odd.columns and sorted(r["doc_id"] or 0 for r in kept.collect()) == [0, 1, 2, 3, 4]
    assert decontaminate.leaks(nothing, bench).count() == 0 and decontaminate.leaks(odd, bench.where("false")).count() == 0


# ------------------------------------------------------------------ classifiers
def auc(score, y):
    order = np.argsort(score, kind="stable")
    rank = np.empty(len(score))
    rank[order] = np.arange(1, len(score) + 1)
    good = y == 1
    return (rank[good].sum() - good.sum() * (good.sum() + 1) / 2) / (good.sum() * (~good).sum())


@pytest.mark.parametrize("name,table,least", [("quality", quality.quality_table, 0.97), ("toxic", toxicity.toxicity_table, 0.93)])
def test_held_out_scores(spark, name, table, least):
    sf = "/root/testdata/sf0.1"
    docs, labels = spark.read.parquet(f"{sf}/documents.parquet"), spark.read.parquet(f"{sf}/labels.parquet")
    out = table(docs, labels)
    assert out.columns == ["doc_id", "held_out", "score", "predicted"] and out.count() == docs.count()
    r = out.join(labels, "doc_id").where("held_out").toPandas()
    assert auc(r["score"].to_numpy(), r[name].to_numpy()) > least
    assert ((r["score"] >= 0.3) == (r["predicted"] == 1)).all() and r["score"].between(0, 1).all()


@pytest.mark.parametrize("table", [quality.quality_table, toxicity.toxicity_table])
def test_scores_of_odd_rows(spark, odd, nothing, table):
    labels = spark.createDataFrame([(5, 1, 0), (9, 0, 1), (7, None, None), (None, 1, 1), (5, 1, 0), (77, 1, 1)], "doc_id long, quality int, toxic int").withColumn("y", F.lit(1)).withColumn("text", F.lit("q"))
    for docs, lab in ((odd, labels), (odd, labels.where("false")), (nothing, labels)):
        rows = table(docs, lab).collect()
        assert len(rows) == docs.count() and all(0 <= r["score"] <= 1 for r in rows)


def plain_statistics(t):
    """One text's statistics, word by word and character by character."""
    raw = t.encode()
    words = [w for w in re.split(rb"[ \t-\r]+", raw) if w]
    low = [bytes(c + 32 if 65 <= c <= 90 else c for c in w) for w in words]
    lines = [bytes(c + 32 if 65 <= c <= 90 else c for c in x) for x in raw.split(b"\n") if x]
    share = lambda xs: len(set(xs)) / len(xs) if xs else 1.0
    count = lambda chars: sum(c in chars for c in raw) / max(len(raw), 1)
    symbols = b"#$%&*@^~|<>=+_/\\{}[]`"
    return [np.log1p(len(raw)), np.log1p(len(words)), min(sum(map(len, words)) / max(len(words), 1), 50), share(low), sum(any(c in symbols for c in w) for w in words) / max(len(words), 1), share(lines), np.log1p(len(lines)),
            count(bytes(range(65, 91))), count(b"0123456789"), count(b".,;:!?'\"()-"), count(b"!"), count(symbols), count(bytes(range(128, 256))), count(b"\n"), count(b" \t\n\x0b\x0c\r")]


def test_statistics_equal_plain_python(documents):
    texts = ["One two  two\nTHREE! #x\n\nthree", "é", *[r[0] for r in documents.select("text").limit(30).collect() if r[0]]]
    raw = [t.encode() for t in texts]
    got = quality.statistics(np.frombuffer(b"".join(raw), np.uint8), np.concatenate([[0], np.cumsum([len(r) for r in raw])]).astype(np.int64))
    assert np.allclose(got, [plain_statistics(t) for t in texts])


def plain_isotonic(y):
    """Least squares under order by the formula of least upper and greatest lower averages."""
    n = len(y)
    return [max(min(np.mean(y[a : b + 1]) for b in range(i, n)) for a in range(i + 1)) for i in range(n)]


def plain_blocks(x, y):
    """Mean place and value of each level of that fit, values drawn a little towards the mean of all."""
    order = np.argsort(x, kind="stable")
    level = np.round(plain_isotonic(y[order]), 12)
    runs = [np.flatnonzero(level == v) for v in np.unique(level)]
    return [x[order][r].mean() for r in runs], [(y[order][r].sum() + 0.5 * y.mean()) / (len(r) + 0.5) for r in runs]


def test_ridge_equals_least_squares(spark, sf01):
    """The fit from summed normal equations, by one system of all rows instead; and the calibration by its definition."""
    docs, labels = spark.read.parquet(f"{sf01}/documents.parquet"), spark.read.parquet(f"{sf01}/labels.parquet")
    model = quality.fit(docs, labels)
    rows = quality.labelled_texts(docs, labels, "quality", 5, 0, quality.LABELLED).select("y", "text", (quality.crc_fold(F.col("doc_id"), 97) % 4 == 1).alias("tuned")).collect()
    x, y, tuned = np.array([plain_statistics(r["text"]) if r["text"] else [0.0] * 15 for r in rows]), np.array([r["y"] for r in rows], float), np.array([r["tuned"] for r in rows])
    assert np.allclose(model.mean, x.mean(0)) and np.allclose(model.scale, np.maximum(x.std(0), 1e-6))
    z = np.array([[np.sqrt(2 / 256) * np.cos(float(np.dot(np.clip((r - model.mean) / model.scale, -6, 6), model.directions[:, k])) + model.phases[k]) for k in range(256)] + [1.0] for r in x])
    errors = {}
    for ridge in quality.RIDGES:
        n = (~tuned).sum()
        w = np.linalg.lstsq(np.concatenate([z[~tuned], np.sqrt(ridge * n) * np.eye(257)]), np.concatenate([y[~tuned], np.zeros(257)]), rcond=None)[0]
        errors[((z[tuned] @ w - y[tuned]) ** 2).mean()] = w
    best = errors[min(errors)]
    assert np.allclose(model.weights, best, atol=1e-6)
    knots, values = plain_blocks(z[tuned] @ best, y[tuned])
    assert np.allclose(model.knots, knots) and np.allclose(model.values, values)
    # kernel: inner products of the features come near the Gaussian of the distance
    a, b = z[:40, :-1] @ z[:40, :-1].T, np.clip((x[:40] - model.mean) / model.scale, -6, 6)
    width = np.sqrt(2 * 15) * 0.7
    assert np.abs(a - np.exp(-((b[:, None] - b[None]) ** 2).sum(2) / (2 * width**2))).mean() < 0.1


def test_isotonic():
    rng = np.random.default_rng(4)
    for n in (5, 60):
        x, y = rng.normal(size=n), (rng.random(n) < 0.5).astype(float)
        knots, values = quality.isotonic(x, y)
        want = plain_blocks(x, y)
        assert np.allclose(knots, want[0]) and np.allclose(values, want[1])


def test_few_labels_are_used(spark):
    """Labels too few for a fold of their own still rank the documents."""
    rows = [(i, "good plain words in a sentence that goes on for a while and ends here." if i % 2 else "$$$ ### !!! BUY 99 %% ## @@ !!") for i in range(1, 26)]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    labels = spark.createDataFrame([(i, i % 2, 0) for i, _ in rows], "doc_id long, quality int, toxic int")
    got = {r["doc_id"]: r["score"] for r in quality.quality_table(docs, labels.where(quality.crc_fold(F.col("doc_id"), 97) % 4 != 1)).collect()}
    assert min(got[i] for i in got if i % 2) > 0.5 > max(got[i] for i in got if i % 2 == 0)


def test_label_model_equals_plain_python():
    """Expectation maximisation row by row and voter by voter."""
    rng = np.random.default_rng(3)
    y = rng.random(120) < 0.3
    votes = np.stack([np.where(y, rng.random(120) < p, rng.random(120) < q) for p, q in ((0.8, 0.05), (0.7, 0.1), (0.6, 0.02), (0.3, 0.3))], 1).astype(float)
    votes[:, 2] = votes[:, 1]
    known = np.where(rng.random(120) < 0.3, y.astype(int), -1)
    first = np.where(votes.sum(1) > 1, 0.8, 0.05)
    got = toxicity.fit_label_model(votes, known, first, rounds=20)
    p = [toxicity.TRUST if k == 1 else 1 - toxicity.TRUST if k == 0 else f for k, f in zip(known, first)]
    weights = [1.0] * 4
    for step in range(20):
        prior = min(max(sum(p) / 120, 1e-3), 0.5)
        rates = [[min(max((sum((q if c else 1 - q) * v[j] for q, v in zip(p, votes)) + 0.1) / (sum(q if c else 1 - q for q in p) + 1), 1e-5), 1 - 1e-5) for j in range(4)] for c in (0, 1)]
        if step in (5, 15):
            cov = [[sum((q if c else 1 - q) * (v[i] - rates[c][i]) * (v[j] - rates[c][j]) for q, v in zip(p, votes) for c in (0, 1)) for j in range(4)] for i in range(4)]
            rho = [[abs(cov[i][j]) / math.sqrt(cov[i][i] * cov[j][j]) if i != j else 0 for j in range(4)] for i in range(4)]
            weights = [1 / (1 + sum(r for r in row if r >= 0.1)) for row in rho]
        new = []
        for v, k in zip(votes, known):
            odds = math.log(prior / (1 - prior)) + sum(w * math.log(rates[1][j] / rates[0][j] if v[j] else (1 - rates[1][j]) / (1 - rates[0][j])) for j, w in enumerate(weights))
            odds += 0 if k < 0 else math.log(toxicity.TRUST / (1 - toxicity.TRUST)) * (1 if k else -1)
            new.append(1 / (1 + math.exp(-odds)))
        p = new
    assert np.allclose(got.rates, rates) and np.allclose(got.weights, weights) and np.allclose(got.posterior(votes, known), p)
    x = np.concatenate([votes, np.ones((120, 1))], 1)
    w = toxicity.fit_logistic(x, np.array(p))
    slope = [sum(r[j] * (1 / (1 + math.exp(-sum(a * b for a, b in zip(r, w)))) - q) for r, q in zip(x, p)) + (1e-3 if j == 4 else 1.0) * w[j] for j in range(5)]
    assert max(map(abs, slope)) < 1e-6  # where the penalised likelihood is greatest


def test_toxic_scores_equal_plain_python(spark, sf01):
    """Terms found word by word, patterns by their definitions, and the linear score of every document."""
    docs, labels = spark.read.parquet(f"{sf01}/documents.parquet"), spark.read.parquet(f"{sf01}/labels.parquet")
    model = toxicity.fit(docs, labels)
    got = {r["doc_id"]: r["score"] for r in toxicity.score(docs.select("doc_id", "text"), model).collect()}
    number = {w: i for i, w in enumerate(model.terms.words)}
    k = len(number)
    for r in docs.select("doc_id", "text").collect():
        raw = (r["text"] or "").encode()
        words = [bytes(c + 32 if 65 <= c <= 90 else c for c in w) for w in re.findall(rb"[A-Za-z\x80-\xff]+", raw)]
        own, hits, directed = set(), [], False
        for w in words:
            here = [w.decode()] + [w[:n].decode(errors="replace").lower() + "*" for n in toxicity.STEMS if len(w) > n]
            found = {number[x] for x in here if x in number}
            own |= found
            hits.append(bool(found))
        for i, hit in enumerate(hits):
            directed |= hit and any(words[j].decode() in toxicity.SUBJECTS for j in range(max(0, i - 2), i))
        n, size = sum(hits), max(len(raw), 1)
        dense = [math.log1p(n), min(n / max(len(words), 1) * 20, 2), math.log1p(len(words)) / 5, directed, n >= 2, sum(65 <= c <= 90 for c in raw) / size > 0.3, raw.count(b"!") / size > 0.05, n == 0 and len(words) >= 5]
        odds = sum(model.weights[t] for t in own) + sum(a * b for a, b in zip(dense, model.weights[k:-1])) + model.weights[-1]
        assert abs(got[r["doc_id"]] - 1 / (1 + math.exp(-min(max(odds, -30), 30)))) < 1e-9


def test_label_model_finds_good_voters():
    rng = np.random.default_rng(0)
    y = rng.random(4000) < 0.2
    fires = lambda p, q: np.where(y, rng.random(4000) < p, rng.random(4000) < q)
    good, weak = fires(0.8, 0.02), fires(0.3, 0.25)
    votes = np.stack([good, good, fires(0.7, 0.03), weak], 1).astype(float)
    m = toxicity.fit_label_model(votes, np.full(4000, -1), np.where(votes[:, :3].sum(1) > 0, 0.8, 0.05))
    assert m.rates[1, 0] > 0.6 and m.rates[0, 0] < 0.1
    assert m.weights[0] < 0.7 and m.weights[3] > 0.8  # a repeated voter counts less
    assert ((m.posterior(votes) > 0.5) == y).mean() > 0.93


# ------------------------------------------------------------------ pipeline
def test_pipeline_equals_brute_force(spark):
    """Every stage against brute force on its own input, and the whole run's rows."""
    pipeline = pytest.importorskip("corpus_pipeline")
    from test_texts import PATH, brute_lines
    from tokenizers import Tokenizer

    from cellbound.llm import langid

    sf = "/root/testdata/sf0.001"
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    assert [n for n, _ in pipeline.STAGES] == ["language_id", "line_dedup", "ngram_jaccard_join", "benchmark_decontamination", "packing"]
    items = [fold_text(r["text"]).encode() for r in spark.read.parquet(f"{sf}/benchmark.parquet").collect() if r["text"]]
    for name, stage in pipeline.STAGES[:-1]:
        before = {r["doc_id"]: r["text"] for r in docs.select("doc_id", "text").collect()}
        out = stage(spark, docs, sf)
        assert out.dtypes == docs.dtypes, name
        rows = pipeline.written(out, name)
        after = {r["doc_id"]: r["text"] for r in rows.select("doc_id", "text").collect()}
        assert rows.count() == len(after)
        if name == "language_id":
            scored = langid.identify(docs, langid.fit(docs.where(F.crc32(F.col("doc_id").cast("string").cast("binary")) % 5 != 0)))
            want = {r["doc_id"]: r["text"] for r in scored.collect() if r["lang_pred"] != "und" and r["score"] >= 0.5}
        elif name == "line_dedup":
            want = {i: t for i, (t, n) in brute_lines([*before.items()]).items() if not n or t.strip()}
            assert all(r["n_chars"] == len(r["text"]) for r in rows.collect())
        elif name == "ngram_jaccard_join":
            want = {i: before[i] for i, (_, c) in brute_components([*before.items()]).items() if c == i}
        else:
            want = {i: t for i, t in before.items() if not any(least_edits(x, fold_text(t).encode()) <= len(x) // 10 for x in items)}
            assert len(want) < len(before)
        assert after == want, name
        docs = rows
    t = Tokenizer.from_file(PATH)
    tokens = {i: len(t.encode(x, add_special_tokens=False).ids) + 1 for i, x in after.items()}
    pieces, at = pipeline.run(spark, sf).collect(), {}
    for r in sorted(pieces, key=lambda r: (r["doc_id"], r["start"])):
        assert r["start"] == at.get(r["doc_id"], 0) and r["doc_tokens"] == tokens[r["doc_id"]]
        at[r["doc_id"]] = r["start"] + r["length"]
    assert at == tokens
