"""Two-phase search over cell codes, exact (V8-V11, MF2, G1-G7, P4-P5)."""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass, field
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from cellbound.functions.combine import AVG
from cellbound.functions.metrics import Metric
from cellbound.functions.normalise import Correspondence, Normaliser
from cellbound.operators.bounds import Work, plan
from cellbound.operators.grid import Grid, encode, learn_grid, matrix, packed, tighten
from cellbound.plans.model import ComplexQuery, RefObject, multi_object
from cellbound.plans.planner import choose_access

#: Candidates up to this many are looked up by their ids as literals, which reach the file statistics.
POINT_READS = 256
#: Candidates up to this many come to the driver; beyond, where codes rule out little, they are found again for the join.
COLLECTED = 20_000
#: Rows that the merging task holds at most.
HELD = 1_000_000
#: Candidates of a batch of queries that are sent to all tasks; more are joined by a shuffle.
BROADCAST_ROWS = 100_000
#: Scans of more tasks than this merge their candidates in two levels.
MANY_TASKS = 1024


def answer_set(distances: DataFrame, k: int, ties: str = "all", score: Correspondence | None = None, by: list[str] | None = None) -> DataFrame:
    """Objects with fewer than k strictly closer ones (A1), or exactly k with the least ids first among ties (A2)."""
    by = by or []
    if ties == "cut" and not by:
        top = distances.orderBy("distance", "object_id").limit(k)
        ranked = top.withColumn("rnk", F.rank().over(Window.orderBy("distance")).cast("long"))
    else:
        w = Window.partitionBy(*by) if by else Window
        ranked = distances.withColumn("rnk", F.rank().over(w.orderBy("distance")).cast("long")).where(F.col("rnk") <= k)
        if ties == "cut":
            ranked = ranked.withColumn("pos", F.row_number().over(w.orderBy("distance", "object_id"))).where(F.col("pos") <= k).drop("pos")
    return ranked.withColumn("score", score.apply(F.col("distance"))) if score else ranked


def safe(tau: Column) -> Column:
    """The threshold with room for the different order of additions."""
    return tau + F.abs(tau) * 1e-12 + 1e-12


def loosen(tau: float) -> float:
    return tau + abs(tau) * 1e-12 + 1e-12


def kth_upper(bounds: DataFrame, k: int) -> DataFrame:
    """One row (tau): the k-th smallest upper bound; null if there are fewer objects."""
    top = bounds.orderBy("ub").limit(k)
    return top.agg(F.when(F.count("*") == k, F.max("ub")).alias("tau"))


def any_of(column: str, values: list) -> Column:
    """``column`` is one of the values, in lists short enough to reach file statistics, page indexes and bloom filters one by one."""
    values = sorted(values)
    lists = [F.col(column).isin(values[i : i + 10]) for i in range(0, len(values), 10)]
    return reduce(lambda a, b: a | b, lists) if lists else F.lit(False)


@dataclass
class CellBoundIndex:
    """Codes and vectors of some feature types over the same objects, in one wide table with a column for each.

    ``coded`` has object_id, c_<feature> (packed codes), v_<feature> (exact vectors) and any attributes. A scan of
    the codes reads only the c_ columns of the features a query mentions; v_ columns are read for candidates alone.
    """

    coded: DataFrame
    grids: dict[str, Grid]
    measures: dict = field(default_factory=dict)
    norms: dict[str, Normaliser] = field(default_factory=dict)

    # -------------------------------------------------------------- building
    @staticmethod
    def build(features: dict[str, DataFrame], bits: int = 8, cells: str = "tight", mode: str = "exact", attributes: DataFrame | None = None, invalid: str = "error", norms: dict[str, Normaliser] | None = None) -> "CellBoundIndex":
        """From (object_id, vec) tables; objects that lack a feature are left out (MF2).

        ``invalid`` says what becomes of vectors that are missing, of another length than most, or not finite (P6): error, drop,
        or worst. ``norms`` are kept with the index.
        """
        from cellbound.sources.store import null_policy, usual_length

        wide, grids = None, {}
        for name, df in features.items():
            df = null_policy(df, usual_length(df), invalid)
            grid = learn_grid(df, bits, mode)
            grids[name] = tighten(df, grid) if cells == "tight" else grid
            one = encode(df.select("object_id", F.col("vec").alias(f"v_{name}")), grids[name], f"v_{name}", f"c_{name}")
            wide = one if wide is None else wide.join(one, "object_id")
        if attributes is not None:
            wide = wide.join(attributes, "object_id")
        return CellBoundIndex(wide, grids, {}, norms or {})

    def append(self, features: dict[str, DataFrame]) -> "CellBoundIndex":
        """With new objects, encoded by the fixed lines; outer lines and the cells they hit are widened."""
        wide, grids = None, {}
        for name, df in features.items():
            old = self.grids[name]
            grid = tighten(df, old)
            lo, hi = np.minimum(old.low, np.where(grid.low == old.low, np.inf, grid.low)), np.maximum(old.high, np.where(grid.high == old.high, -np.inf, grid.high))
            lines = old.lines.copy()
            lines[:, 0], lines[:, -1] = np.minimum(lines[:, 0], lo.min(1)), np.maximum(lines[:, -1], hi.max(1))
            grids[name] = Grid(lines, lo, hi)
            one = encode(df.select("object_id", F.col("vec").alias(f"v_{name}")), old, f"v_{name}", f"c_{name}")
            wide = one if wide is None else wide.join(one, "object_id")
        return CellBoundIndex(self.coded.unionByName(wide), grids, {}, self.norms)

    def tasks(self) -> int:
        """Tasks of a scan of the codes, asked for once."""
        if "tasks" not in self.measures:
            self.measures["tasks"] = self.coded.rdd.getNumPartitions()
        return self.measures["tasks"]

    # -------------------------------------------------------------- phase 1
    def bounds(self, query: ComplexQuery, k: int | None, optimise: bool = True, strategy: str | None = None, where: Column | None = None, limit: float = np.inf, seed: bool = False, rows: DataFrame | None = None, order_only: bool = True) -> DataFrame:
        """(object_id, lb, ub) of the objects that a batch's own k-th upper bound, and ``limit``, don't rule out.

        Each task keeps the k smallest upper bounds that it has seen. They are never below the global k-th, so what it
        drops could not be an answer; one pass gives out little more than k rows a batch.
        """
        (program, chosen), _ = plan(query, self.grids, optimise, strategy, order_only)
        self.measures["strategy"] = chosen
        names = query.features
        grids = {f: (self.grids[f].code_type, self.grids[f].dims) for f in names}
        source = self.coded if rows is None else rows
        source = source.where(where) if where is not None else source

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            best = np.zeros(0)
            for batch in batches:
                ids = batch.column(0).to_numpy()
                codes = {f: packed(batch.column(i + 1), t, d).astype(np.int64) for i, (f, (t, d)) in enumerate(grids.items())}
                tau = limit
                if k is not None and len(best) >= k:
                    tau = min(tau, loosen(best[k - 1]))
                low = program.lower(codes, Work(), tau if seed or np.isfinite(tau) else np.inf)
                keep = np.flatnonzero(low <= tau)
                ids, low = ids[keep], low[keep]
                high = program.upper({f: c[keep] for f, c in codes.items()}, Work())
                if k is not None and len(high):
                    best = np.concatenate([best, high])
                    if len(best) > k:
                        best = np.partition(best, k - 1)[:k]
                    best.sort()
                    if len(best) >= k:
                        ok = low <= loosen(best[k - 1])
                        ids, low, high = ids[ok], low[ok], high[ok]
                yield pa.RecordBatch.from_arrays([pa.array(ids), pa.array(low, pa.float64()), pa.array(high, pa.float64())], ["object_id", "lb", "ub"])

        return source.select("object_id", *[f"c_{f}" for f in names]).mapInArrow(run, "object_id long, lb double, ub double")

    def seed_threshold(self, query: ComplexQuery, where: Column | None = None, share: int = 16) -> float:
        """The k-th upper bound within a sample: never below the true one, so a lossless cap for early abort."""
        some = self.coded.where(F.pmod(F.xxhash64("object_id"), F.lit(share)) == 0)
        tau = kth_upper(self.bounds(query, query.k, where=where, rows=some), query.k).first()["tau"]
        return np.inf if tau is None else loosen(tau)

    def candidates(self, query: ComplexQuery, **more) -> DataFrame:
        """(object_id, lb, ub) with lb up to the k-th smallest upper bound (V8).

        One job: tasks hand on little more than k rows a batch, and a last task, reached through an intermediate
        level where tasks are many, merges them while it keeps what can still be an answer. Where bounds rule out little, it hands on
        what it holds beyond ``HELD`` rows, by the threshold so far: no candidate is lost, and memory stays bounded.
        """
        rows = self.bounds(query, query.k, **more)
        k = query.k

        def merge(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            ids, held, best = np.zeros(0, np.int64), np.zeros((0, 2)), np.zeros(0)
            out = lambda: pa.RecordBatch.from_arrays([pa.array(ids), pa.array(held[:, 0]), pa.array(held[:, 1])], ["object_id", "lb", "ub"])
            for batch in batches:
                high = batch.column(2).to_numpy()
                ids = np.concatenate([ids, batch.column(0).to_numpy()])
                held = np.concatenate([held, np.stack([batch.column(1).to_numpy(), high], 1)])
                best = np.sort(np.concatenate([best, high]))[:k]
                if len(best) == k:
                    keep = held[:, 0] <= loosen(best[-1])
                    ids, held = ids[keep], held[keep]
                if len(ids) > HELD:
                    yield out()
                    ids, held = ids[:0], held[:0]
            yield out()

        schema = "object_id long, lb double, ub double"
        if self.tasks() > MANY_TASKS:
            rows = rows.repartition(int(MANY_TASKS**0.5)).mapInArrow(merge, schema)
        return rows.repartition(1).mapInArrow(merge, schema)

    # -------------------------------------------------------------- phase 2
    def point_rows(self) -> DataFrame:
        """The table that has the exact vectors."""
        return self.coded

    def exact(self, query: ComplexQuery, rows: DataFrame) -> DataFrame:
        """(object_id, distance) of rows that hold the vectors, by the query's own expression on arrays."""
        names = query.features

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for batch in batches:
                if batch.num_rows:
                    d = query.arrays({f: matrix(batch.column(i + 1)) for i, f in enumerate(names)})
                    yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(d, pa.float64())], ["object_id", "distance"])

        return rows.select("object_id", *[f"v_{f}" for f in names]).mapInArrow(run, "object_id long, distance double")

    def inspect(self, query: ComplexQuery, candidates: DataFrame) -> DataFrame:
        """Exact distances of candidates; few ids become literals, more a broadcast table, and very many a semi-join."""
        ids = candidates.select("object_id")
        held = [r[0] for r in ids.limit(COLLECTED + 1).collect()]
        if len(held) <= POINT_READS:
            rows = self.coded.where(any_of("object_id", held))
        elif len(held) <= COLLECTED:
            some = self.coded.sparkSession.createDataFrame([(i,) for i in held], "object_id long")
            rows = self.coded.join(F.broadcast(some), "object_id", "left_semi")
        else:
            rows = self.coded.join(ids, "object_id", "left_semi")
        return self.exact(query, rows)

    def estimate(self, query: ComplexQuery, where: Column | None = None, share: int = 16) -> int:
        """About how many candidates the query has: as many as in a sample, where as many objects are the nearest."""
        some = self.coded.where(F.pmod(F.xxhash64("object_id"), F.lit(share)) == 0)
        return self.candidates(query, where=where, rows=some).count()

    def knn(self, query: ComplexQuery, where: Column | None = None, optimise: bool = True, strategy: str | None = None, seeded: bool | None = None, access: str = "codes") -> DataFrame:
        """(object_id, distance, rnk[, score]): the exact answer of the query.

        ``access``: codes, scan (of the exact vectors), or auto, which decides by the candidates of a sample (B6).
        """
        query.validate()
        (_, chosen), ranked = plan(query, self.grids, optimise, strategy)
        if access == "auto":
            access = "scan" if choose_access(self.estimate(ranked, where), self.coded.count()) == "scan" else "codes"
        self.measures["access"] = access
        if access == "scan":
            rows = self.point_rows()
            return scan_knn(rows if where is None else rows.where(where), query)
        seeded = seeded if seeded is not None else any(s in ("abort", "cap") for s in chosen.values())
        limit = self.seed_threshold(ranked, where) if seeded else np.inf
        found = self.inspect(query, self.candidates(ranked, optimise=optimise, strategy=strategy, where=where, limit=limit, seed=seeded))
        return answer_set(found, query.k, query.ties, query.score)

    def knn_unshared(self, query: ComplexQuery) -> DataFrame:
        """The evaluation without any optimisation (G1): one scan of codes for every term, bounds joined by object."""
        query.validate()
        terms = [t for o in query.objects for t in o.terms]
        one = lambda t: ComplexQuery((RefObject((t,)),), AVG, query.k)
        each = [self.bounds(one(t), None, optimise=False, order_only=False).select("object_id", F.lit(i).alias("i"), "lb", "ub") for i, t in enumerate(terms)]
        of = lambda c: [F.max(F.when(F.col("i") == i, F.col(c))).alias(f"{c}{i}") for i in range(len(terms))]
        joined = reduce(DataFrame.unionByName, each).groupBy("object_id").agg(*of("lb"), *of("ub"))

        def whole(c: str) -> Column:
            xs = iter([F.col(f"{c}{i}") for i in range(len(terms))])
            return query.evaluate(lambda f, v: f.columns(v), lambda _: next(xs))

        rows = joined.select("object_id", whole("lb").alias("lb"), whole("ub").alias("ub")).persist()
        left = rows.crossJoin(F.broadcast(kth_upper(rows, query.k))).where(F.col("tau").isNull() | (F.col("lb") <= safe(F.col("tau"))))
        return answer_set(self.inspect(query, left), query.k, query.ties, query.score)

    def progressive(self, query: ComplexQuery, first: int | None = None) -> tuple[DataFrame, int]:
        """Answers and the number of objects inspected, in order of lower bounds with doubling steps (V9).

        A step's candidates are a literal list on the driver; beyond POINT_READS the rest is inspected in one go.
        """
        (_, _), scaled = plan(query, self.grids)
        c = self.candidates(query)
        rows = [(r["lb"], r["object_id"]) for r in c.orderBy("lb", "object_id").limit(4 * POINT_READS).collect()]
        if len(rows) == 4 * POINT_READS:
            return self.knn(query), c.count()
        seen: list[tuple[float, int]] = []
        step, at = first or query.k, 0
        while at < len(rows):
            ids = [i for _, i in rows[at : at + step]]
            seen += [(r["distance"], r["object_id"]) for r in self.exact(scaled, self.coded.where(any_of("object_id", ids))).collect()]
            at += len(ids)
            seen.sort()
            if len(seen) >= query.k and at < len(rows) and rows[at][0] > loosen(seen[query.k - 1][0]):
                break
            step *= 2
        best = [i for _, i in seen]
        found = self.exact(query, self.coded.where(any_of("object_id", best)))
        return answer_set(found, query.k, query.ties, query.score), at

    def range_query(self, query: ComplexQuery, radius: float) -> DataFrame:
        """(object_id, distance) of all objects within the radius: the same bounds with a fixed threshold (P5)."""
        found = self.inspect(query, self.bounds(query, None, limit=loosen(radius), order_only=False))
        return found.where(F.col("distance") <= radius)

    def union_or(self, query: ComplexQuery) -> DataFrame:
        """Fuzzy-or by the union of each reference's own answers."""
        from dataclasses import replace

        parts = None
        for o in query.objects:
            one = self.candidates(replace(query, objects=(o,))).select("object_id")
            parts = one if parts is None else parts.unionByName(one)
        return answer_set(self.inspect(query, parts.distinct()), query.k, query.ties)

    def batch_candidates(self, queries: dict[int, ComplexQuery]) -> DataFrame:
        """(query_id, object_id, lb, ub): the candidates of every query, from one scan of the codes."""
        planned = {q: plan(x, self.grids) for q, x in queries.items()}
        programs, ks = {q: p[0][0] for q, p in planned.items()}, {q: x.k for q, x in queries.items()}
        wants = {q: x.features for q, x in queries.items()}
        names = list(dict.fromkeys(f for x in wants.values() for f in x))
        grids = {f: (self.grids[f].code_type, self.grids[f].dims) for f in names}

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            best = {q: np.zeros(0) for q in ks}
            for batch in batches:
                ids = batch.column(0).to_numpy()
                codes = {f: packed(batch.column(i + 1), t, d).astype(np.int64) for i, (f, (t, d)) in enumerate(grids.items())}
                for q, k in ks.items():
                    own = {f: codes[f] for f in wants[q]}
                    tau = loosen(best[q][-1]) if len(best[q]) == k else np.inf
                    low = programs[q].lower(own, Work(), tau)
                    keep = np.flatnonzero(low <= tau)
                    low, high = low[keep], programs[q].upper({f: c[keep] for f, c in own.items()}, Work())
                    best[q] = np.sort(np.concatenate([best[q], high]))[:k]
                    ok = low <= (loosen(best[q][-1]) if len(best[q]) == k else np.inf)
                    yield pa.RecordBatch.from_arrays([pa.array(np.full(int(ok.sum()), q), pa.int64()), pa.array(ids[keep][ok]), pa.array(low[ok]), pa.array(high[ok])], ["query_id", "object_id", "lb", "ub"])

        def merge(table: pa.Table) -> pa.Table:
            k = ks[table.column(0)[0].as_py()]
            high = np.sort(table.column(3).to_numpy())
            return table.filter(pa.array(table.column(2).to_numpy() <= loosen(high[k - 1]))) if len(high) >= k else table

        schema = "query_id long, object_id long, lb double, ub double"
        rows = self.coded.select("object_id", *[f"c_{f}" for f in names]).mapInArrow(run, schema)
        if self.tasks() > MANY_TASKS:
            part = F.pmod(F.xxhash64("object_id"), F.lit(int(MANY_TASKS**0.5)))
            rows = rows.groupBy("query_id", part).applyInArrow(lambda _, t: merge(t), schema)
        return rows.groupBy("query_id").applyInArrow(merge, schema)

    def knn_batch(self, queries: dict[int, ComplexQuery]) -> DataFrame:
        """(query_id, object_id, distance, rnk[, score]) of many queries from one scan of codes and point reads.

        Each query has its own k, ties and score; the score column is there if any query has one.
        """
        for x in queries.values():
            x.validate()
        names = list(dict.fromkeys(f for x in queries.values() for f in x.features))
        left = self.batch_candidates(queries).select("query_id", "object_id").persist()
        wanted = left if left.count() > BROADCAST_ROWS else F.broadcast(left)
        joined = self.point_rows().select("object_id", *[f"v_{f}" for f in names]).join(wanted, "object_id")

        def exact(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for batch in batches:
                qs = batch.column(0).to_numpy()
                out = np.zeros(len(qs))
                for q in np.unique(qs):
                    at = np.flatnonzero(qs == q)
                    x = queries[int(q)]
                    out[at] = x.arrays({f: matrix(batch.column(2 + names.index(f)).take(pa.array(at))) for f in x.features})
                yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(out)], ["query_id", "object_id", "distance"])

        found = joined.select("query_id", "object_id", *[f"v_{f}" for f in names]).mapInArrow(exact, "query_id long, object_id long, distance double")
        own = self.coded.sparkSession.createDataFrame([(q, x.k, x.ties == "cut") for q, x in queries.items()], "query_id long, k long, cut boolean")
        w = Window.partitionBy("query_id")  # of a query's candidates
        ranked = found.join(F.broadcast(own), "query_id").withColumns({"rnk": F.rank().over(w.orderBy("distance")).cast("long"), "pos": F.row_number().over(w.orderBy("distance", "object_id"))})
        ranked = ranked.where((F.col("rnk") <= F.col("k")) & (~F.col("cut") | (F.col("pos") <= F.col("k")))).drop("k", "cut", "pos")
        scores = {x.score for x in queries.values() if x.score}
        if not scores:
            return ranked
        score = F.lit(None).cast("double")
        for c in scores:
            score = F.when(F.col("query_id").isin([q for q, x in queries.items() if x.score == c]), c.apply(F.col("distance"))).otherwise(score)
        return ranked.withColumn("score", score)


def knn_join(index: CellBoundIndex, queries: DataFrame, feature: str, metric: Metric, k: int, block: int = 64) -> DataFrame:
    """(query_id, object_id, distance, rnk): the k nearest objects of every row (query_id, vec) of a table.

    Blocks of rows share a scan of the codes; the driver holds one block of the table at a time.
    """
    parts: list[DataFrame] = []
    held: dict[int, ComplexQuery] = {}
    for r in queries.select("query_id", "vec").toLocalIterator(prefetchPartitions=True):
        held[r["query_id"]] = multi_object(feature, [r["vec"]], metric, k=k)
        if len(held) == block:
            parts.append(index.knn_batch(held))
            held = {}
    if held:
        parts.append(index.knn_batch(held))
    if not parts:
        return queries.sparkSession.createDataFrame([], "query_id long, object_id long, distance double, rnk long")
    return reduce(DataFrame.unionByName, parts)


def scan_knn(coded: DataFrame, query: ComplexQuery) -> DataFrame:
    """The sequential scan over exact vectors, as one expression."""
    rows = coded.select("object_id", query.column({f: F.col(f"v_{f}") for f in query.features}).alias("distance"))
    return answer_set(rows, query.k, query.ties, query.score)
