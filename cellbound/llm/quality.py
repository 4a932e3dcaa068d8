"""Quality scores by random Fourier features (operator 8).

Statistics of a document (lengths, shares of kinds of characters, repetition of words and lines) are standardised and
mapped to random cosines, whose inner products approximate a Gaussian kernel. Partitions of a bounded sample of
labelled rows sum their normal equations, the driver adds them and solves the ridge system, and isotonic regression on
a fold that the fit doesn't see turns raw values into probabilities.

Defined results: a null or empty text has statistics of zero and a score like any other; with no labelled rows, or labels
of one kind only, every score is the share of ones (0.5 without labels); where the fold for calibration lacks one kind, all
labelled rows serve for both; input columns named like an output are replaced.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from cellbound.llm.common import BLANK, class_table, crc_fold, map_arrow, ship, slices, split_words, text_bytes, text_of, without
from cellbound.llm.samples import labelled_texts

#: Bound of the labelled sample; number of random features; partitions that sum normal equations.
LABELLED, FEATURES, SUMS = 20_000, 256, 16
RIDGES = (1e-4, 1e-3, 1e-2, 1e-1)
THRESHOLD = 0.3

UPPER = class_table(bytes(range(65, 91)))
DIGIT = class_table(bytes(range(48, 58)))
STOP = class_table(b".,;:!?'\"()-")
SHOUT = class_table(b"!")
SYMBOL = class_table(b"#$%&*@^~|<>=+_/\\{}[]`")
WIDE = class_table(bytes(range(128, 256)))
LINE = class_table(b"\n")
KINDS = (UPPER, DIGIT, STOP, SHOUT, SYMBOL, WIDE, LINE, BLANK)
NAMES = ["ln_bytes", "ln_words", "word_length", "distinct_words", "symbol_words", "distinct_lines", "ln_lines", "upper", "digit", "stop", "shout", "symbol", "wide", "line", "blank"]


def distinct_share(hashes: np.ndarray, doc: np.ndarray, n: int) -> tuple[np.ndarray, np.ndarray]:
    """Count of hashes of each document, and the share of them that are distinct (1 for none)."""
    count = np.bincount(doc, minlength=n)
    ends = np.cumsum(count)
    share = np.ones(n)
    for i in np.flatnonzero(count > 1):
        own = np.sort(hashes[ends[i] - count[i] : ends[i]])
        share[i] = (1 + np.count_nonzero(own[1:] != own[:-1])) / count[i]
    return count, share


def statistics(data: np.ndarray, offsets: np.ndarray) -> np.ndarray:
    """One row of NAMES for each text."""
    n = len(offsets) - 1
    out = np.zeros((n, len(NAMES)))
    size = np.diff(offsets)
    if not len(data):
        return out
    w = split_words(data, offsets, ~BLANK)
    words, distinct = distinct_share(w.hash, w.doc, n)
    lines_of = split_words(data, offsets, ~LINE)
    lines, distinct_lines = distinct_share(lines_of.hash, lines_of.doc, n)
    full = np.flatnonzero(size)
    some = np.maximum(size, 1)
    marks = np.zeros(len(data) + 1, np.int64)
    np.cumsum(SYMBOL[data], out=marks[1:])
    marked = np.bincount(w.doc, marks[w.end] > marks[w.start], n)
    out[:, 0], out[:, 1] = np.log1p(size), np.log1p(words)
    out[:, 2] = np.bincount(w.doc, w.end - w.start, n) / np.maximum(words, 1)
    out[:, 3], out[:, 4] = distinct, marked / np.maximum(words, 1)
    out[:, 5], out[:, 6] = distinct_lines, np.log1p(lines)
    for k, kind in enumerate(KINDS):
        out[full, 7 + k] = np.add.reduceat(kind[data].astype(np.int64), offsets[full]) / some[full]
    out[:, 2] = np.minimum(out[:, 2], 50)
    out[size == 0] = 0
    return out


@dataclass
class KernelModel:
    mean: np.ndarray
    scale: np.ndarray
    directions: np.ndarray
    phases: np.ndarray
    weights: np.ndarray
    knots: np.ndarray
    values: np.ndarray

    def features(self, x: np.ndarray) -> np.ndarray:
        return fourier(x, self.mean, self.scale, self.directions, self.phases)

    def score(self, x: np.ndarray) -> np.ndarray:
        raw = self.features(x) @ self.weights
        level = np.interp(raw, self.knots, self.values) if len(self.knots) else np.full(len(x), 0.5)
        # steps of the isotonic fit keep the order of raw values
        return np.clip(level * 0.998 + 0.001 / (1 + np.exp(-raw * 4)) + 0.0005, 0, 1)


def fourier(x, mean, scale, directions, phases) -> np.ndarray:
    z = np.clip((x - mean) / scale, -6, 6)
    return np.concatenate([np.sqrt(2 / len(phases)) * np.cos(z @ directions + phases), np.ones((len(x), 1))], 1)


def isotonic(x: np.ndarray, y: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Knots and values of the non-decreasing least-squares fit (pool adjacent violators), at block means."""
    order = np.argsort(x, kind="stable")
    blocks: list[list[float]] = []  # sum of x, sum of y, weight
    for a, b in zip(x[order], y[order]):
        blocks.append([a, b, 1.0])
        while len(blocks) > 1 and blocks[-2][1] * blocks[-1][2] >= blocks[-1][1] * blocks[-2][2]:
            last = blocks.pop()
            blocks[-1] = [p + q for p, q in zip(blocks[-1], last)]
    got = np.array(blocks).reshape(-1, 3)
    return got[:, 0] / got[:, 2], (got[:, 1] + 0.5 * got[:, 1].sum() / got[:, 2].sum()) / (got[:, 2] + 0.5)


def with_statistics(docs: DataFrame) -> DataFrame:
    kept = [f for f in docs.schema.fields if f.name != "text"]

    def run(batch: pa.RecordBatch) -> Iterator[dict]:
        data, offsets = text_bytes(batch.column("text"))
        rows = [statistics(data[offsets[i] : offsets[j]], offsets[i : j + 1] - offsets[i]) for i, j in slices(offsets)]
        x = np.concatenate(rows) if rows else np.zeros((0, len(NAMES)))
        yield {f.name: batch.column(f.name) for f in kept} | {"x": pa.array(list(x), pa.list_(pa.float64()))}

    return map_arrow(docs, run, T.StructType([*kept, T.StructField("x", T.ArrayType(T.DoubleType()))]))


def fit(documents: DataFrame, labels: DataFrame, label: str = "quality", modulus: int = 5, held: int = 0, bound: int = LABELLED) -> KernelModel:
    ship(documents.sparkSession)
    rows = labelled_texts(documents, labels, label, modulus, held, bound)
    tuned = crc_fold(F.col("doc_id"), 97) % 4 == 1
    stat = with_statistics(rows.select("y", tuned.alias("tuned"), "text")).repartition(SUMS).persist()
    try:
        moments = stat.select("y", F.posexplode("x").alias("k", "v")).groupBy("k").agg(F.avg("v").alias("m"), F.stddev_pop("v").alias("s"), F.avg("y").alias("y")).orderBy("k").collect()
        generator = np.random.default_rng(8)
        if not moments or not 0 < moments[0]["y"] < 1:
            share = moments[0]["y"] if moments else 0.5
            one = np.zeros(len(NAMES))
            return KernelModel(one, one + 1, np.zeros((len(NAMES), 1)), np.zeros(1), np.zeros(2), np.array([0.0]), np.array([share]))
        mean, scale = np.array([r["m"] for r in moments]), np.maximum([r["s"] for r in moments], 1e-6)
        width = np.sqrt(2 * len(NAMES)) * 0.7
        directions, phases = generator.normal(0, 1 / width, (len(NAMES), FEATURES)), generator.uniform(0, 2 * np.pi, FEATURES)

        def sums(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            total = np.zeros((FEATURES + 1, FEATURES + 2))
            for batch in batches:
                if not batch.num_rows:
                    continue
                x = np.array(batch.column("x").to_pylist())
                z = fourier(x, mean, scale, directions, phases)
                total += z.T @ np.concatenate([z, batch.column("y").to_numpy()[:, None]], 1)
            yield pa.RecordBatch.from_arrays([pa.array([total.tobytes()], pa.binary())], ["total"])

        test = stat.where("tuned").select("x", "y").toPandas()
        used = stat.where(~F.col("tuned"))
        if test["y"].nunique() < 2:  # too few labels for a fold of their own
            test, used = stat.select("x", "y").toPandas(), stat
        parts = used.select("x", "y").mapInArrow(sums, "total binary").collect()
        total = sum(np.frombuffer(r["total"]).reshape(FEATURES + 1, FEATURES + 2) for r in parts)
        n = max(total[-1, -2], 1)  # of the constant feature with itself: the number of rows
    finally:
        stat.unpersist()
    z, y = fourier(np.stack(test["x"]), mean, scale, directions, phases), test["y"].to_numpy(np.float64)
    best = None
    for ridge in RIDGES:
        w = np.linalg.solve(total[:, :-1] + ridge * n * np.eye(FEATURES + 1), total[:, -1])
        error = ((z @ w - y) ** 2).mean()
        if best is None or error < best[0]:
            best = error, w
    knots, values = isotonic(z @ best[1], y)
    return KernelModel(mean, scale, directions, phases, best[1], knots, values)


def score(docs: DataFrame, model: KernelModel, keep_text: bool = True) -> DataFrame:
    """``docs`` with score and predicted."""
    docs = without(docs, "score", "predicted")
    kept = [f for f in docs.schema.fields if keep_text or f.name != "text"]
    shared = docs.sparkSession.sparkContext.broadcast(model)  # FEATURES * len(NAMES) numbers

    def run(batch: pa.RecordBatch) -> Iterator[dict]:
        data, offsets = text_bytes(batch.column(batch.schema.get_field_index("text")))
        s = [shared.value.score(statistics(data[offsets[i] : offsets[j]], offsets[i : j + 1] - offsets[i])) for i, j in slices(offsets)]
        s = np.concatenate(s) if s else np.zeros(0)
        yield {f.name: batch.column(batch.schema.get_field_index(f.name)) for f in kept} | {"score": s, "predicted": (s >= THRESHOLD).astype(np.int32)}

    return map_arrow(docs, run, T.StructType([*kept, T.StructField("score", T.DoubleType()), T.StructField("predicted", T.IntegerType())]))


def quality_table(documents: DataFrame, labels: DataFrame) -> DataFrame:
    """doc_id, held_out, score and predicted of every document."""
    model = fit(documents, labels)
    rows = documents.select("doc_id", (crc_fold(F.col("doc_id"), 5) == 0).alias("held_out"), text_of(documents).alias("text"))
    return score(rows, model, keep_text=False)
