"""From judgements to queries."""

from __future__ import annotations

from dataclasses import replace

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from cellbound.functions.combine import AVG, Combiner
from cellbound.functions.metrics import L2SQ, Metric
from cellbound.plans.model import ComplexQuery, RefObject, UnsupportedQuery, multi_object


def mean_vector(rows: DataFrame) -> DataFrame:
    """(dim, m, s, n): mean and deviation of each dimension."""
    return rows.select(F.posexplode("vec").alias("dim", "v")).groupBy("dim").agg(F.avg("v").alias("m"), F.stddev_pop("v").alias("s"), F.count("*").alias("n"))


def centroid_shift(features: DataFrame, judgements: DataFrame, q: list[float], alpha: float = 1.0, beta: float = 0.75, gamma: float = 0.25) -> DataFrame:
    """(dim, value): the query point moved towards the mean of relevant and away from that of other objects."""
    own = features.join(judgements, "object_id")
    good, bad = mean_vector(own.where("rel > 0")), mean_vector(own.where("rel <= 0"))
    base = features.sparkSession.createDataFrame([*enumerate(map(float, q))], "dim int, q double")
    return base.join(good.select("dim", F.col("m").alias("g")), "dim", "left").join(bad.select("dim", F.col("m").alias("b")), "dim", "left").select("dim", (alpha * F.col("q") + beta * F.coalesce("g", F.lit(0.0)) - gamma * F.coalesce("b", F.lit(0.0))).alias("value"))


def expand(features: DataFrame, judgements: DataFrame, feature: str, metric: Metric, k: int, most: int = 1000) -> ComplexQuery:
    """Relevant objects become reference objects of any metric (X13); more than ``most`` are refused, not cut, as each is a part of the plan."""
    rows = features.join(judgements.where("rel > 0"), "object_id").orderBy("object_id").limit(most + 1).select("vec", "weight").collect()
    if len(rows) > most:
        raise UnsupportedQuery(f"over {most} reference objects; under the average of squared L2 expand_all takes any number")
    return multi_object(feature, [r["vec"] for r in rows], metric, Combiner.avg([r["weight"] for r in rows]), k)


def expand_all(features: DataFrame, judgements: DataFrame, feature: str, k: int) -> tuple[ComplexQuery, float]:
    """All relevant objects as reference objects under the weighted average of squared L2 (X13), and what to add to its distances.

    That average is the squared distance to the weighted mean plus the references' weighted spread about it, so Spark sums
    each dimension and the driver holds one point, whatever the number of references.
    """
    values = features.join(judgements.where("rel > 0"), "object_id").select("weight", F.posexplode("vec").alias("dim", "v"))
    means = values.groupBy("dim").agg((F.sum(F.col("weight") * F.col("v")) / F.sum("weight")).alias("m")).orderBy("dim")
    point = [r["m"] for r in means.collect()]
    away = F.col("v") - F.get(F.array(*map(F.lit, point)), F.col("dim")) if point else F.lit(0.0)
    spread = values.groupBy("dim").agg((F.sum(F.col("weight") * away * away) / F.sum("weight")).alias("s"))
    return multi_object(feature, [point] if point else [], L2SQ, k=k), spread.agg(F.sum("s")).first()[0]


def reweight(features: DataFrame, judgements: DataFrame) -> DataFrame:
    """(dim, weight): dimensions weigh by how closely the relevant objects agree in them, adding up to 1."""
    stat = mean_vector(features.join(judgements.where("rel > 0"), "object_id")).withColumn("inv", 1 / F.greatest("s", F.lit(1e-9)))
    return stat.join(F.broadcast(stat.agg(F.sum("inv").alias("total")))).select("dim", (F.col("inv") / F.col("total")).alias("weight"))


def without_features(query: ComplexQuery, names: set[str]) -> ComplexQuery:
    """The query less some feature types; objects that lose all terms go."""
    objects = [replace(o, terms=kept, combine=AVG if o.combine.weights else o.combine) for o in query.objects if (kept := tuple(t for t in o.terms if t.feature not in names))]
    return replace(query, objects=tuple(objects), combine=AVG if query.combine.weights else query.combine)


def with_feature(query: ComplexQuery, terms: dict[int, RefObject]) -> ComplexQuery:
    """The query with more terms for some of its objects, by position."""
    objects = [replace(o, terms=o.terms + terms[i].terms, combine=AVG if o.combine.weights else o.combine) if i in terms else o for i, o in enumerate(query.objects)]
    return replace(query, objects=tuple(objects))
