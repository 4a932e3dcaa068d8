"""Language identification by prediction by partial matching (operator 1).

For each language a tree of byte contexts of up to three bytes gives, with escape probabilities, the probability of
the next byte. Statistics are frozen after fitting, so a context's deepest node and its code lengths are looked up in
dense arrays, and a text's exact code length under every language is a few gathers and a segmented sum.

Defined results: null text, empty text and text without any letter give ``und`` with score 0; so does every text
when nothing was learned. Equal code lengths go to the language that sorts first. Columns of the input named like an
output are replaced. Rows are scored one by one: repeated rows get equal results.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from cellbound.llm.common import as_arrow, crc_fold, map_arrow, ship, slices, spare_names, text_bytes, text_of, without

UNDETERMINED = "und"
ORDER = 3
#: Bounds of the fitted sample: about so many distinct texts, and bytes of them, of each language, chosen by hash.
TEXTS_PER_LANGUAGE, BYTES_PER_LANGUAGE = 2000, 16 << 20
#: Bounds of the model: symbols (rarer bytes share one) and context nodes (rarer contexts fall back to shorter ones).
SYMBOLS, NODES, LEAST_COUNT = 96, 40_000, 4


def fold_bytes() -> np.ndarray:
    """Bytes as the model sees them: lower case, every blank and ASCII non-letter a space."""
    table = np.full(256, 32, np.uint8)
    table[97:123] = np.arange(97, 123)
    table[65:91] = np.arange(97, 123)
    table[128:] = np.arange(128, 256)
    return table


FOLD = fold_bytes()


def contexts(data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Each byte with its three predecessors; before a text's start there are spaces."""
    b = FOLD[data]
    n = len(b)
    starts = offsets[:-1]
    starts = starts[starts < n]
    back = []
    for k in range(1, ORDER + 1):
        p = np.full(n, 32, np.uint8)
        p[k:] = b[:-k] if k < n else b[:0]
        for i in range(k):
            at = starts + i
            p[at[at < n]] = 32
        back.append(p)
    return b, *back


@dataclass
class PpmModel:
    languages: list[str]
    symbol: np.ndarray  # byte -> symbol
    size: int  # of the alphabet
    deepest: np.ndarray  # three symbols -> node
    bits: np.ndarray  # [language][node * size + symbol] code length

    def code_lengths(self, data: np.ndarray, offsets: np.ndarray) -> np.ndarray:
        """Bits of each text under each language."""
        n = len(offsets) - 1
        out = np.zeros((n, len(self.languages)))
        if not len(data):
            return out
        b, p1, p2, p3 = (self.symbol[x] for x in contexts(data, offsets))
        at = self.deepest[(p3 * self.size + p2) * self.size + p1] * self.size + b
        full = np.flatnonzero(np.diff(offsets))
        for k in range(len(self.languages)):
            out[full, k] = np.add.reduceat(self.bits[k][at], offsets[full], dtype=np.float64)
        return out


def build(counts: list[tuple[str, int, int]]) -> PpmModel:
    """The frozen model from (language, four bytes as one number with the last lowest, count)."""
    languages = sorted({x for x, _, _ in counts})
    index = {x: i for i, x in enumerate(languages)}
    lang = np.array([index[x] for x, _, _ in counts], np.int64)
    gram = np.array([g for _, g, _ in counts], np.int64)
    n = np.array([c for _, _, c in counts], np.float64)
    use = np.bincount(gram & 255, n, 256)
    top = sorted(np.argsort(-use, kind="stable")[: SYMBOLS - 1][use[np.argsort(-use, kind="stable")[: SYMBOLS - 1]] > 0].tolist())
    symbol = np.full(256, len(top), np.int64)
    symbol[top] = np.arange(len(top))
    size = len(top) + 1
    cols = [symbol[(gram >> (8 * k)) & 255] for k in range(ORDER + 1)]  # 0: the byte, 1..: its predecessors
    big = len(languages)
    probability = np.full((1, size, big), 1 / 256)
    keys = np.zeros(1, np.int64)  # nodes of the last order, as codes of their contexts
    lower = np.zeros(1, np.int64)
    tables, total = [], 0
    node_of = np.zeros(size**ORDER, np.int64)
    for order in range(ORDER + 1):
        code = np.zeros(len(gram), np.int64)
        for k in range(order, 0, -1):
            code = code * size + cols[k]
        own, inverse = np.unique(code, return_inverse=True)
        seen = np.bincount(inverse, n)
        keep = np.flatnonzero(seen >= (LEAST_COUNT if order else 0))
        if order == ORDER and len(keep) > NODES:
            keep = np.sort(keep[np.argsort(-seen[keep], kind="stable")[:NODES]])
        place = np.full(len(own), -1)
        place[keep] = np.arange(len(keep))
        at = place[inverse]
        ok = at >= 0
        c = np.bincount((at[ok] * size + cols[0][ok]) * big + lang[ok], n[ok], len(keep) * size * big).reshape(len(keep), size, big)
        if order:  # the same context less its oldest byte
            parent = np.searchsorted(keys, own[keep] % size ** (order - 1))
            parent = np.minimum(parent, len(keys) - 1)
            lower = parent
        base = probability[lower] if order else np.full((len(keep), size, big), 1 / 256)
        here = c > 0
        kinds, amount = here.sum(1, keepdims=True), c.sum(1, keepdims=True)
        escape = np.where(amount > 0, kinds / np.maximum(amount + kinds, 1), 1.0)
        rest = np.maximum((base * ~here).sum(1, keepdims=True), 1e-9)
        probability = np.where(here, c / np.maximum(amount + kinds, 1), escape * base / np.where(amount > 0, rest, base.sum(1, keepdims=True).clip(1e-9)))
        keys = own[keep]
        tables.append(probability)
        # contexts without a node keep the one of the shorter context
        width = size**order
        local = np.full(width, -1, np.int64)
        local[keys] = total + np.arange(len(keys))
        spread = np.tile(local, size ** (ORDER - order))
        node_of = np.where(spread >= 0, spread, node_of)
        total += len(keys)
    bits = -np.log2(np.concatenate(tables).clip(1e-12)).astype(np.float32)
    return PpmModel(languages, symbol, size, node_of.astype(np.int32).astype(np.int64), np.ascontiguousarray(bits.reshape(total * size, big).T))


def fit(training: DataFrame, text: str = "text", lang: str = "lang", texts_per_language: int = TEXTS_PER_LANGUAGE) -> PpmModel | None:
    """Learn from rows with text and language; None when there are none.

    The sample of each language has about ``texts_per_language`` distinct texts, those whose hash is lowest, or fewer if they
    are long; the lowest one is always among them, so no language is lost, however often its rows repeat. Grams are
    counted where the texts lie, and only sums come to the driver (bounded by the bytes of the sample).
    """
    spark = training.sparkSession
    ship(spark)
    rows = training.where(F.col(text).isNotNull() & F.col(lang).isNotNull()).select(F.col(text).alias("text"), F.col(lang).cast("string").alias("lang"))
    rows = rows.withColumn("spot", F.pmod(F.xxhash64("text"), F.lit(1 << 40)) / F.lit(float(1 << 40)))
    stat = rows.groupBy("lang").agg(F.approx_count_distinct("spot").alias("texts"), F.avg(F.octet_length("text")).alias("bytes"), F.min("spot").alias("least")).collect()
    if not stat:
        return None
    most = {r["lang"]: max(r["least"], min(texts_per_language, BYTES_PER_LANGUAGE / max(r["bytes"], 1)) / max(r["texts"], 1)) for r in stat}
    share = F.create_map(*[F.lit(x) for k, v in sorted(most.items()) for x in (k, float(v))])
    sample = rows.where(F.col("spot") <= F.element_at(share, F.col("lang"))).dropDuplicates(["lang", "text"])

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            names = batch.column("lang").to_pylist()
            data, offsets = text_bytes(batch.column("text"))
            for name in sorted(set(names)):
                grams = []
                for i in (i for i, x in enumerate(names) if x == name):
                    own = data[offsets[i] : offsets[i + 1]]
                    b, p1, p2, p3 = (x.astype(np.int64) for x in contexts(own, np.array([0, len(own)])))
                    grams.append(((p3 * 256 + p2) * 256 + p1) * 256 + b)
                values, n = np.unique(np.concatenate(grams), return_counts=True)
                yield pa.RecordBatch.from_arrays([pa.array([name] * len(values), pa.string()), pa.array(values), pa.array(n)], ["lang", "gram", "n"])

    counts = sample.select("lang", "text").mapInArrow(count, "lang string, gram long, n long").groupBy("lang", "gram").agg(F.sum("n").alias("n")).collect()
    return build(sorted((r["lang"], r["gram"], r["n"]) for r in counts)) if counts else None


def has_letters(texts: pa.Array) -> np.ndarray:
    return np.array([bool(x) and (x[0].isalpha() or any(map(str.isalpha, x))) for x in texts.to_pylist()], bool)


def identify(docs: DataFrame, model: PpmModel | None, text: str = "text", keep_text: bool = True, out: tuple[str, str] = ("lang_pred", "score")) -> DataFrame:
    """``docs`` with two columns more: the predicted language and its posterior under equal priors."""
    docs = without(docs, *out)
    shared = docs.sparkSession.sparkContext.broadcast(model)  # bounded by SYMBOLS, NODES and the number of languages
    kept = [f for f in docs.schema.fields if keep_text or f.name != text]
    schema = T.StructType([*kept, T.StructField(out[0], T.StringType()), T.StructField(out[1], T.DoubleType())])

    def run(batch: pa.RecordBatch) -> Iterator[dict]:
        m, n = shared.value, batch.num_rows
        column = batch.column(batch.schema.get_field_index(text))
        column = column.cast(pa.large_string())
        best, score = np.zeros(n, np.int64), np.zeros(n)
        ok = has_letters(column) if m else np.zeros(n, bool)
        if m:
            data, offsets = text_bytes(column)
            for i, j in slices(offsets):
                bits = m.code_lengths(data[offsets[i] : offsets[j]], offsets[i : j + 1] - offsets[i])
                best[i:j] = bits.argmin(1)
                score[i:j] = 1 / np.exp2(np.maximum(bits.min(1, keepdims=True) - bits, -1000)).sum(1)
        names = [*(m.languages if m else []), UNDETERMINED]
        pred = pa.DictionaryArray.from_arrays(np.where(ok, best, len(names) - 1), pa.array(names, pa.string())).cast(pa.string())
        yield {f.name: batch.column(batch.schema.get_field_index(f.name)) for f in kept} | {out[0]: pred, out[1]: as_arrow(np.where(ok, score, 0.0), pa.float64())}

    return map_arrow(docs, run, schema)


def language_table(documents: DataFrame) -> DataFrame:
    """The contract's rows: learned outside the held-out fifth, predicted everywhere."""
    fold = crc_fold(F.col("doc_id"), 5)
    model = fit(documents.where(fold != 0))
    rows = documents.select("doc_id", (fold == 0).alias("held_out"), text_of(documents).alias("text"))
    return identify(rows, model, keep_text=False)


def keep_identified(documents: DataFrame, least: float = 0.5) -> DataFrame:
    """Pipeline stage: ``documents`` less those without letters or whose best language stays under ``least``."""
    model = fit(documents.where(crc_fold(F.col("doc_id"), 5) != 0))
    lang, score = spare_names(documents, "lang", "score")
    scored = identify(documents, model, out=(lang, score))
    return scored.where((F.col(lang) != UNDETERMINED) & (F.col(score) >= least)).drop(lang, score)
