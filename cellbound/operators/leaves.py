"""Leaf-page (tree) baselines (X6-X9): bulk-packed leaves, their regions as a table, members by leaf."""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from cellbound.operators.grid import matrix
from cellbound.operators.order import MOST, even_parts
from cellbound.operators.search import answer_set, loosen
from cellbound.plans.model import ComplexQuery, UnsupportedQuery

PAGE_BYTES = 8192

@dataclass
class LeafIndex:
    """Leaves of one feature type. ``kind``: box (least and greatest coordinates), ball (centre and radius) or box_ball.

    ``members`` has (object_id, vec, leaf_id), ``regions`` (leaf_id, lo, hi, c, n, radius); both stay on the cluster.
    """

    members: DataFrame
    regions: DataFrame
    feature: str
    kind: str

    @staticmethod
    def build(features: DataFrame, feature: str, kind: str = "box", page: int = PAGE_BYTES) -> "LeafIndex":
        """Sort-tile packing: cut by the first dimensions in turn into equal parts until a part fills a page."""
        first = features.first()
        d, n = len(first["vec"]), features.count()
        capacity = max(1, page // (8 * d + 8))
        leaves = max(1, -(-n // capacity))
        cuts = min(d, max(1, int(np.ceil(np.log2(leaves)))), 6)
        per = int(np.ceil(leaves ** (1 / cuts)))
        rows = features.withColumn("leaf_id", F.lit(0).cast("long"))
        for j in range(cuts):
            size = -(-n // per**j)  # of a group, at most
            rows = rows.withColumn("x", F.col("vec")[j])
            if size > MOST:  # the groups are looked at more than once
                rows = rows.persist()
            rows = even_parts(rows, ["leaf_id"], ["x", "object_id"], per, "part", size).withColumn("leaf_id", F.col("leaf_id") * per + F.col("part")).drop("x", "part")
        stat = rows.select("leaf_id", F.posexplode("vec").alias("j", "v")).groupBy("leaf_id", "j").agg(F.min("v").alias("lo"), F.max("v").alias("hi"), F.avg("v").alias("c"), F.count("*").alias("n"))
        in_order = lambda c: F.transform(F.array_sort(F.collect_list(F.struct("j", c))), lambda s: s[c]).alias(c)
        regions = stat.groupBy("leaf_id").agg(*map(in_order, ("lo", "hi", "c")), F.max("n").alias("n"))
        away = F.sqrt(F.aggregate(F.zip_with("vec", "c", lambda a, b: (a - b) * (a - b)), F.lit(0.0), lambda s, x: s + x))
        radius = rows.join(regions.select("leaf_id", "c"), "leaf_id").groupBy("leaf_id").agg(F.max(away).alias("radius"))
        return LeafIndex(rows, regions.join(radius, "leaf_id"), feature, kind)

    def persist(self) -> "LeafIndex":
        """Keep members and regions in memory, or on disk, between queries."""
        self.members, self.regions = self.members.persist(), self.regions.persist()
        return self

    def unpersist(self) -> None:
        self.members.unpersist()
        self.regions.unpersist()

    def _check(self, query: ComplexQuery) -> None:
        if any(t.feature != self.feature for o in query.objects for t in o.terms):
            raise UnsupportedQuery("leaves of different feature types hold different objects; one type at a time")

    def leaf_bounds(self, query: ComplexQuery) -> DataFrame:
        """(leaf_id, lb): a lower bound of the query distance for every leaf; a ball bounds L2 and its square only."""
        self._check(query)
        kind = self.kind

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for batch in batches:
                if batch.num_rows:
                    lo, hi, centre = (matrix(batch.column(i)) for i in (1, 2, 3))
                    radius = batch.column(4).to_numpy()

                    def leaf(t):
                        q = np.array(t.point)
                        w = None if t.dim_weights is None else np.array(t.dim_weights)
                        parts = t.metric.parts(np.maximum(np.maximum(lo - q, q - hi), 0), w)
                        box = t.metric.close(parts.max(1) if t.metric.name == "linf" else parts.sum(1))
                        ball = np.zeros(len(box))
                        if t.metric.name in ("l2", "l2sq") and t.dim_weights is None:
                            ball = np.maximum(np.sqrt(((centre - q) ** 2).sum(1)) - radius - 1e-12, 0)
                            ball = ball**2 if t.metric.name == "l2sq" else ball
                        return t.norm.apply({"box": box, "ball": ball, "box_ball": np.maximum(box, ball)}[kind])

                    yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(query.evaluate(lambda f, xs: f.arrays(xs), leaf), pa.float64())], ["leaf_id", "lb"])

        return self.regions.select("leaf_id", "lo", "hi", "c", "radius").mapInArrow(run, "leaf_id long, lb double")

    def knn(self, query: ComplexQuery, step: int = 32, abort: bool = False) -> tuple[DataFrame, int]:
        """(answers, leaf pages read): the nearest leaves give a threshold, and all leaves not beyond it the answer.

        With ``abort`` an object's distance is given up once part of it passes the threshold (X9).
        """
        bounds = self.leaf_bounds(query)
        near = [r[0] for r in bounds.orderBy("lb", "leaf_id").limit(step).collect()]
        expression = query.column({self.feature: F.col("vec")})
        first = self.members.where(F.col("leaf_id").isin(near)).select(expression.alias("distance"))
        top = first.orderBy("distance").limit(query.k).agg(F.count("*").alias("n"), F.max("distance").alias("kth")).first()
        tau = loosen(top["kth"]) if top["n"] == query.k else float("inf")
        wanted = bounds.where((F.col("lb") <= tau) | F.col("leaf_id").isin(near)).select("leaf_id").persist()
        rows = self.members.join(wanted, "leaf_id", "left_semi")
        found = aborted(query, self.feature, rows, tau) if abort else rows.select("object_id", expression.alias("distance"))
        return answer_set(found.where(F.col("distance") <= tau).select("object_id", "distance"), query.k, query.ties), wanted.count()

    def pages(self, query: ComplexQuery, kth: float) -> int:
        """Leaves that a best-first descent reads: those whose bound doesn't exceed the k-th distance (K9)."""
        return self.leaf_bounds(query).where(F.col("lb") <= loosen(kth)).count()


def aborted(query: ComplexQuery, feature: str, rows: DataFrame, tau: float) -> DataFrame:
    """(object_id, distance, terms): exact distances, and how many references were looked at before the partial passed ``tau``.

    Partial averages and maxima of terms that are never negative only grow; other queries are evaluated whole.
    """
    terms = [t for o in query.objects for t in o.terms]
    kind = query.combine.kind
    grows = kind in ("avg", "and") and all(len(o.terms) == 1 for o in query.objects) and all(t.norm.apply(0.0) >= 0 for t in terms)
    weights = query.combine.for_count(len(terms)) if grows else ()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            if not batch.num_rows:
                continue
            v = matrix(batch.column(1))
            if not grows:
                yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(query.arrays({feature: v}), pa.float64()), pa.array(np.full(len(v), len(terms)))], ["object_id", "distance", "terms"])
                continue
            total, looked = np.zeros(len(v)), np.full(len(v), len(terms))
            alive = np.arange(len(v))
            for i, (w, t) in enumerate(zip(weights, terms)):
                x = t.array(v[alive])
                total[alive] = total[alive] + w * x if kind == "avg" else np.maximum(total[alive], x)
                gone = total[alive] > tau
                looked[alive[gone]] = i + 1
                alive = alive[~gone]
            total[looked < len(terms)] = np.inf
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(total, pa.float64()), pa.array(looked)], ["object_id", "distance", "terms"])

    return rows.select("object_id", "vec").mapInArrow(run, "object_id long, distance double, terms long")
