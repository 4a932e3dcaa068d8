"""Embedding near-duplicates by a pivot-permutation index (operator 3).

A bounded sample of the vectors serves as pivots. Each vector is described by its nearest pivots in order (a prefix of the
permutation that it induces on them). Inverted lists hold, for each label and pair of pivots, the vectors that have both
among their first ``PREFIX``: with P pivots there are about P * P / 2 lists, so lists stay short while pivots are few.
Vectors of a list whose descriptions share enough pivots are candidates, and candidates are verified by cosine in double
precision. Lists are cut into blocks and every pair of blocks is worked on its own, so a list may grow without bound.

Two vectors may meet in several lists; they count in the list of the two least pivots that their prefixes share. So pairs
are never made distinct and never leave a task: a list gives out link counts of its vectors and a spanning forest.

Equal vectors of one label are one class with a multiplicity; its copies link with each other. The index is
approximate: the tests measure its recall against brute force. Defined results: null vectors, zero vectors, those with
null or non-finite components, and those of null label link with nothing; vectors of unlike length don't link; repeated
rows are copies; a null vec_id takes no part in the least id; an empty table gives no rows.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from cellbound.llm.common import ship, written
from cellbound.llm.components import components

COSINE = 0.98
#: Pivots: so many times the root of the number of classes, between the bounds (which bound the broadcast).
PIVOT_FACTOR, LEAST_PIVOTS, MOST_PIVOTS = 1.5, 128, 4096
#: Pivots in a description, how many of them candidates share at least, and how many of the first make keys of lists.
NEAREST, SHARED, PREFIX = 10, 4, 4
#: Pivots are farther apart than this cosine.
CLOSE = 0.9
BLOCK = 1024
#: Candidates that are compared at a time.
TOGETHER = 50_000
ROWS_PER_SHARD = 20_000


def classes_of(embeddings: DataFrame) -> DataFrame:
    """(cid, label, embedding, copies, least): the distinct usable vectors of each label."""
    good = embeddings.where(F.col("usable"))
    return good.groupBy("cid").agg(F.first("label").alias("label"), F.first("embedding").alias("embedding"), F.count("*").alias("copies"), F.min("vec_id").alias("least"))


def named(embeddings: DataFrame) -> DataFrame:
    """vec_id, label, embedding with whether the vector can link, and the name of its class."""
    number = embeddings.schema["embedding"].dataType.elementType
    rows = embeddings.select(F.col("vec_id").cast("long").alias("vec_id"), F.col("label").cast("string").alias("label"), "embedding")
    bad = F.exists("embedding", lambda x: x.isNull() | F.isnan(x.cast("double")) | (F.abs(x.cast("double")) == float("inf")))
    some = F.exists("embedding", lambda x: x != F.lit(0).cast(number))
    usable = F.coalesce(F.col("label").isNotNull() & ~bad & some, F.lit(False))
    return rows.withColumn("usable", usable).withColumn("cid", F.when(F.col("usable"), F.xxhash64("label", F.col("embedding").cast("array<double>"))))


def choose_pivots(classes: DataFrame, n: int) -> dict[int, np.ndarray]:
    """Unit pivots by dimension: those of least hash, less each that is close to an earlier one.

    A dense group would else be described by pivots of its own alone, in an order that tells little.
    """
    count = int(min(MOST_PIVOTS, max(LEAST_PIVOTS, PIVOT_FACTOR * n**0.5)))
    spot = F.xxhash64(F.lit("pivot"), "cid")
    ranked = classes.withColumn("d", F.size("embedding")).withColumn("rk", F.row_number().over(Window.partitionBy("d").orderBy(spot)))
    out: dict[int, list] = {}
    for r in ranked.where(F.col("rk") <= 2 * count).orderBy("d", "rk").select("d", F.col("embedding").cast("array<double>").alias("v")).collect():
        out.setdefault(r["d"], []).append(r["v"])
    return {d: apart((m := np.array(v)) / np.linalg.norm(m, axis=1, keepdims=True), count) for d, v in out.items()}


def apart(unit: np.ndarray, most: int, close: float = CLOSE) -> np.ndarray:
    """At most ``most`` of the vectors in turn, none of them within ``close`` of another."""
    kept = np.zeros((0, unit.shape[1]))
    for a in range(0, len(unit), 256):
        some = unit[a : a + 256]
        some = some[(some @ kept.T).max(1, initial=-1) < close]
        near = np.tril(some @ some.T >= close, -1)
        ok = np.ones(len(some), bool)
        for i in range(1, len(some)):
            ok[i] = not (near[i] & ok).any()
        kept = np.concatenate([kept, some[ok]])
    return kept[:most]


def describe(vectors: np.ndarray, pivots: np.ndarray, nearest: int = NEAREST) -> np.ndarray:
    """Numbers of each unit vector's nearest pivots, nearest first and ties by number; -1 fills up where pivots are few."""
    k = min(nearest, len(pivots))
    near = vectors @ pivots.T
    found = np.sort(np.argpartition(-near, k - 1, axis=1)[:, :k], 1) if k < len(pivots) else np.tile(np.arange(k), (len(vectors), 1))
    order = np.argsort(-np.take_along_axis(near, found, 1), axis=1, kind="stable")
    out = np.full((len(vectors), nearest), -1, np.int32)
    out[:, :k] = np.take_along_axis(found, order, 1)
    return out


def keys_of(words: np.ndarray, prefix: int = PREFIX) -> np.ndarray:
    """(row, key) pairs as the lists of each description: every two of its first pivots, the lesser number first, as one number.

    Where all pivots fit a description they tell nothing apart, and there is one list.
    """
    if (words < 0).any() or words.shape[1] < 2:
        return np.zeros((len(words), 1), np.int64)
    first = np.sort(words[:, :prefix].astype(np.int64), 1)
    i, j = np.triu_indices(first.shape[1], 1)
    return (first[:, i] << 32) + first[:, j] + 1


def postings(classes: DataFrame, pivots: dict[int, np.ndarray], nearest: int = NEAREST, prefix: int = PREFIX) -> DataFrame:
    """(label, d, list, cid, copies, vector, description): a row for each list that a vector is in."""
    ship(classes.sparkSession)
    held = classes.sparkSession.sparkContext.broadcast(pivots)  # at most MOST_PIVOTS vectors of each dimension

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            column = batch.column("embedding")
            length = np.array([len(x) for x in column], np.int64)
            for d in np.unique(length):
                rows = np.flatnonzero(length == d)
                v = np.array(column.take(pa.array(rows)).flatten().to_numpy(zero_copy_only=False), np.float64).reshape(len(rows), d)
                words = describe(v / np.linalg.norm(v, axis=1, keepdims=True), held.value[int(d)], nearest)
                keys = keys_of(words, prefix)
                who = np.repeat(np.arange(len(rows)), keys.shape[1])
                one = batch.take(pa.array(rows[who]))
                blobs, marks = [x.astype("<f8").tobytes() for x in v], [x.tobytes() for x in words]
                yield pa.RecordBatch.from_arrays(
                    [one.column("label"), pa.array(np.full(len(who), d), pa.int32()), pa.array(keys.ravel(), pa.int64()), one.column("cid"), one.column("copies"), pa.array([blobs[i] for i in who], pa.binary()), pa.array([marks[i] for i in who], pa.binary())],
                    ["label", "d", "list", "cid", "copies", "vector", "description"],
                )

    return classes.select("cid", "label", "embedding", "copies").mapInArrow(run, "label string, d int, list long, cid long, copies long, vector binary, description binary")


def list_links(cid, copies, vectors, words, own, same: bool, key: int, cosine: float, shared: int, prefix: int = PREFIX):
    """Links of each vector, and the root of each in a spanning forest, of one pair of blocks of one list."""
    local = np.unique(words, return_inverse=True)[1].reshape(words.shape)
    has = np.zeros((len(cid), int(local.max()) + 1), np.float32)
    np.put_along_axis(has, local, 1, 1)
    if (words < 0).any():
        has[:, 0] = 0
    i, j = np.nonzero(np.triu(has @ has.T >= shared, 1))
    if not same:
        k = own[i] != own[j]
        i, j = i[k], j[k]
    first = np.sort(words[:, :prefix], 1)
    keep = []
    for a in range(0, len(i), TOGETHER):
        x, y = i[a : a + TOGETHER], j[a : a + TOGETHER]
        if key:  # the two least of the first pivots that both have
            both = (first[x][:, :, None] == first[y][:, None, :]).any(2)
            low = both.argmax(1)
            at = np.arange(len(x))
            both[at, low] = False
            high = both.argmax(1)
            ok = (first[x][at, low] == (key - 1) >> 32) & both[at, high] & (first[x][at, high] == (key - 1) & 0xFFFFFFFF)
            x, y = x[ok], y[ok]
        ok = np.einsum("ij,ij->i", vectors[x], vectors[y]) >= cosine
        keep.append(np.stack([x[ok], y[ok]]))
    i, j = np.concatenate(keep, 1) if keep else (i, j)
    links = np.bincount(i, copies[j], len(cid)) + np.bincount(j, copies[i], len(cid))
    root = np.arange(len(cid))
    while True:
        new = root.copy()
        np.minimum.at(new, i, root[j])
        np.minimum.at(new, j, root[i])
        new = new[new]
        if (new == root).all():
            break
        root = new
    return links.astype(np.int64), root


def links(posted: DataFrame, cosine: float = COSINE, shared: int = SHARED, block: int = BLOCK) -> DataFrame:
    """(a, b, n): with b null, n more links of class a; else an edge of a spanning forest."""
    ship(posted.sparkSession)
    key = ["label", "d", "list"]
    lists = posted.groupBy(*key).agg(F.count("*").alias("members")).where(F.col("members") > 1)
    blocks = (F.floor((F.col("members") - 1) / block) + 1).cast("int")
    lists = written(lists.withColumn("blocks", blocks), "lists")
    copies = lists.agg(F.coalesce(F.sum(F.col("members") * F.col("blocks")), F.lit(0))).first()[0]  # rows that the groups below hold
    dealt = posted.join(lists, key).withColumn("own", F.pmod(F.xxhash64("cid"), F.col("blocks")).cast("int"))
    spread = dealt.withColumn("other", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)))
    x, y = F.least("own", "other"), F.greatest("own", "other")
    shards = F.pmod(F.xxhash64(*key, x, y), F.lit(max(32, copies // ROWS_PER_SHARD))).cast("int")
    spread = spread.select(shards.alias("shard"), *key, x.alias("x"), y.alias("y"), "own", "cid", "copies", "vector", "description")

    def run(table: pa.Table) -> pa.Table:
        frame = table.to_pandas()
        out: list[np.ndarray] = []
        for (_, d, name, x, y), g in frame.groupby(["label", "d", "list", "x", "y"], sort=False):
            if len(g) < 2:
                continue
            g = g.sort_values("cid", kind="stable")
            cid, copies = g["cid"].to_numpy(), g["copies"].to_numpy()
            v = np.frombuffer(b"".join(g["vector"]), "<f8").reshape(len(g), d)
            v = v / np.linalg.norm(v, axis=1, keepdims=True)
            words = np.frombuffer(b"".join(g["description"]), np.int32).reshape(len(g), -1)
            need = min(shared, int((words[0] >= 0).sum()))
            n, root = list_links(cid, copies, v, words.astype(np.int64), g["own"].to_numpy(), x == y, name, cosine, need)
            some = np.flatnonzero(n)
            out.append(np.stack([cid[some], np.zeros(len(some), np.int64), n[some], np.ones(len(some), np.int64)], 1))
            away = np.flatnonzero(root != np.arange(len(cid)))
            out.append(np.stack([cid[away], cid[root[away]], np.zeros(len(away), np.int64), np.zeros(len(away), np.int64)], 1))
        got = np.concatenate(out) if out else np.zeros((0, 4), np.int64)
        return pa.Table.from_arrays([pa.array(got[:, 0]), pa.array(got[:, 1], mask=got[:, 3] == 1), pa.array(got[:, 2])], names=["a", "b", "n"])

    return spread.groupBy("shard").applyInArrow(run, "a long, b long, n long")


def near_duplicate_table(embeddings: DataFrame) -> DataFrame:
    """vec_id, n_links, component_id and kept of every row."""
    rows = named(embeddings)
    classes = written(classes_of(rows), "classes")
    n = classes.count()
    posted = written(postings(classes, choose_pivots(classes, n)), "postings")  # read twice
    found = written(links(posted), "links")
    more = found.where(F.col("b").isNull()).groupBy(F.col("a").alias("cid")).agg(F.sum("n").alias("n"))
    roots = components(found.where(F.col("b").isNotNull()).select("a", "b")).select(F.col("id").alias("cid"), "root")
    stat = classes.select("cid", "copies", "least").join(more, "cid", "left").join(roots, "cid", "left").withColumn("root", F.coalesce("root", "cid"))
    stat = stat.join(stat.groupBy("root").agg(F.min("least").alias("component_id")), "root").select("cid", (F.coalesce("n", F.lit(0)) + F.col("copies") - 1).alias("n_links"), "component_id")
    out = rows.select("vec_id", "usable", "cid").join(stat, "cid", "left")
    component = F.when(F.col("usable"), F.col("component_id")).otherwise(F.col("vec_id"))
    return out.select("vec_id", F.coalesce("n_links", F.lit(0)).cast(T.LongType()).alias("n_links"), component.alias("component_id"), F.col("vec_id").eqNullSafe(component).alias("kept"))
