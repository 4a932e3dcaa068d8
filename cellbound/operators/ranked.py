"""Rank-merging baselines over sorted sources: lockstep (X2), its real cost (X3), over indexed sources (X4), threshold and
adaptive (X5). Positions are found without one task for a source."""

from __future__ import annotations

from functools import reduce

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from cellbound.functions.combine import AVG
from cellbound.operators.order import running
from cellbound.operators.search import CellBoundIndex, answer_set
from cellbound.plans.model import ComplexQuery, RefObject


def terms_of(query: ComplexQuery) -> list:
    return [t for o in query.objects for t in o.terms]


def sources(coded: DataFrame, query: ComplexQuery) -> DataFrame:
    """(src, object_id, distance, pos): every term of the query as a ranked source; ties by id."""
    named = F.array(*[F.struct(F.lit(i).alias("src"), t.column(F.col(f"v_{t.feature}")).alias("distance")) for i, t in enumerate(terms_of(query))])
    rows = coded.select("object_id", F.explode(named).alias("x")).select("object_id", "x.src", "x.distance")
    return running(rows, ["src"], ["distance", "object_id"])


def graded(ranked: DataFrame, query: ComplexQuery) -> DataFrame:
    """(object_id, least, most, positions, distance): an object's positions in all sources, and its query distance."""
    n = sum(len(o.terms) for o in query.objects)
    own = ranked.groupBy("object_id").agg(F.array_sort(F.collect_list(F.struct("src", "pos", "distance"))).alias("x"))
    xs = iter([F.col("x")[i]["distance"] for i in range(n)])
    distance = query.evaluate(lambda c, v: c.columns(v), lambda _: next(xs))
    pos = F.transform("x", lambda s: s["pos"])
    return own.select("object_id", F.array_min(pos).alias("least"), F.array_max(pos).alias("most"), pos.alias("positions"), distance.alias("distance"))


def kth(df: DataFrame, column: str, k: int, name: str) -> DataFrame:
    return df.orderBy(column).limit(k).agg(F.max(column).alias(name))


def a0(coded: DataFrame, query: ComplexQuery) -> tuple[DataFrame, DataFrame]:
    """(answers, costs) of reading all sources in lockstep until k objects were seen in every one."""
    g = graded(sources(coded, query), query)
    n = sum(len(o.terms) for o in query.objects)
    depth = kth(g, "most", query.k, "depth")
    seen = g.join(F.broadcast(depth)).where(F.col("least") <= F.col("depth"))
    missing = F.size(F.filter("positions", lambda p: p > F.col("depth")))
    costs = seen.agg(F.max("depth").alias("reached"), F.sum(missing).alias("random_accesses"), F.count("*").alias("seen")).select(F.col("reached").alias("depth"), (F.col("reached") * n).alias("sorted_accesses"), F.col("random_accesses").cast("long"), "seen")
    return answer_set(seen.select("object_id", "distance"), query.k, query.ties), costs


def threshold(coded: DataFrame, query: ComplexQuery) -> tuple[DataFrame, DataFrame]:
    """(answers, costs) of stopping once k seen objects are no farther than the last grades combined."""
    ranked = sources(coded, query)
    g = graded(ranked, query)
    n = len(terms_of(query))
    steps = ranked.groupBy("pos").agg(F.array_sort(F.collect_list(F.struct("src", "distance"))).alias("x"))
    xs = iter([F.col("x")[i]["distance"] for i in range(n)])
    bound = query.evaluate(lambda c, v: c.columns(v), lambda _: next(xs))
    # An object counts from the depth at which it is seen and the bound has reached its distance. Bounds only grow, so the
    # first such depth is one more than the number of bounds below the distance: a running count over both, in order.
    both = steps.select(bound.alias("value"), F.lit(1).alias("kind"), F.lit(None).cast("long").alias("object_id"), F.lit(None).cast("long").alias("least"))
    both = both.unionByName(g.select(F.col("distance").alias("value"), F.lit(0).alias("kind"), "object_id", "least"))
    placed = running(both, [], ["value", "kind"], "kind", "below").where("kind = 0")
    depth = kth(placed.where(F.col("below") < steps.count()).select(F.greatest("least", F.col("below") + 1).alias("from")), "from", query.k, "depth")
    seen = g.join(F.broadcast(depth)).where(F.col("least") <= F.coalesce("depth", F.lit(1 << 60)))
    costs = seen.agg(F.max("depth").alias("depth"), F.count("*").alias("seen")).select("depth", (F.col("depth") * n).alias("sorted_accesses"), "seen")
    return answer_set(seen.select("object_id", "distance"), query.k, query.ties), costs


def indexed(index: CellBoundIndex, query: ComplexQuery, first: int | None = None) -> tuple[DataFrame, dict]:
    """The lockstep baseline over searches of the index (X4): each source gives its nearest objects by code bounds.

    A prefix twice as long is a new search of the source; random accesses are point reads.
    """
    terms, k = terms_of(query), query.k
    depth, rounds, n = first or k, 0, index.coded.count()
    while True:
        rounds += 1
        each = [index.knn(ComplexQuery((RefObject((t,)),), AVG, min(depth, n), "cut")).select("object_id", F.lit(i).alias("src")) for i, t in enumerate(terms)]
        seen = reduce(DataFrame.unionByName, each).groupBy("object_id").agg(F.count("*").alias("times")).persist()
        complete = seen.where(F.col("times") == len(terms)).count()
        if complete >= k or depth >= n:
            break
        seen.unpersist()
        depth *= 2
    amount = seen.count()
    found = index.inspect(query, seen.select("object_id"))
    return answer_set(found, k, query.ties), {"depth": min(depth, n), "rounds": rounds, "searches": rounds * len(terms), "sorted_accesses": min(depth, n) * len(terms), "random_accesses": amount * len(terms) - min(depth, n) * len(terms), "seen": amount}


def progressive(coded: DataFrame, query: ComplexQuery, first: int = 64) -> tuple[DataFrame, dict]:
    """The lockstep baseline at its real cost: prefixes of doubling depth until the stop test holds."""
    terms = [t for o in query.objects for t in o.terms]
    depth, rounds = first, 0
    n = coded.count()
    while True:
        rounds += 1
        prefixes = [coded.select("object_id", t.column(F.col(f"v_{t.feature}")).alias(f"x{i}")).orderBy(f"x{i}", "object_id").limit(depth) for i, t in enumerate(terms)]
        merged = reduce(lambda a, b: a.join(b, "object_id", "full_outer"), prefixes)
        complete = reduce(lambda a, b: a & b, [F.col(f"x{i}").isNotNull() for i in range(len(terms))])
        if depth >= n or merged.where(complete).limit(query.k).count() == query.k:
            break
        depth *= 2
    rows = coded.join(merged.select("object_id"), "object_id", "left_semi").select("object_id", query.column({f: F.col(f"v_{f}") for f in query.features}).alias("distance"))
    return answer_set(rows, query.k, query.ties), {"depth": depth, "rounds": rounds}


def adaptive(coded: DataFrame, query: ComplexQuery, batch: int = 64) -> tuple[DataFrame, dict]:
    """Threshold stopping, each round reading on in the source whose grades rise fastest for their weight.

    The driver keeps the prefixes' last grades and the best k distances only; objects are graded on the cluster.
    """
    terms = [t for o in query.objects for t in o.terms]
    outer = query.combine.for_count(len(query.objects)) if query.combine.weights or query.combine.kind == "avg" else (1.0,) * len(query.objects)
    weights = [w for w, o in zip(outer, query.objects) for _ in o.terms]
    ranked = sources(coded, query).persist()
    n = coded.count()
    depth, last, slope = [0] * len(terms), [0.0] * len(terms), [float("inf")] * len(terms)
    try:
        while True:
            i = max(range(len(terms)), key=lambda j: (depth[j] < n, slope[j] * weights[j], -depth[j]))
            depth[i] = min(n, depth[i] + batch)
            now = ranked.where((F.col("src") == i) & (F.col("pos") == depth[i])).first()["distance"]
            slope[i], last[i] = (now - last[i]) / batch, now
            seen = ranked.where(reduce(lambda a, b: a | b, [(F.col("src") == j) & (F.col("pos") <= d) for j, d in enumerate(depth)])).select("object_id").distinct()
            rows = coded.join(seen, "object_id", "left_semi").select("object_id", query.column({f: F.col(f"v_{f}") for f in query.features}).alias("distance"))
            xs = iter(last)
            bound = float(query.evaluate(lambda c, v: c.arrays(v), lambda _: np.array([next(xs)]))[0])
            best = [r["distance"] for r in rows.orderBy("distance").limit(query.k).collect()]
            if all(depth) and len(best) == query.k and best[-1] <= bound or min(depth) >= n:
                return answer_set(rows, query.k, query.ties), {"depth": depth, "sorted_accesses": sum(depth)}
    finally:
        ranked.unpersist()
