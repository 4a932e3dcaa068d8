"""Order-keeping rescaling of distances (N1-N4), and scores from final distances."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from cellbound.functions.metrics import Metric


@dataclass(frozen=True)
class Normaliser:
    """(x - shift) / scale with scale > 0."""

    shift: float = 0.0
    scale: float = 1.0

    @staticmethod
    def gaussian(mu: float, sigma: float) -> "Normaliser":
        if not sigma > 0:
            raise ValueError("sigma must be positive")
        return Normaliser(mu, sigma)

    @staticmethod
    def minmax(low: float, high: float) -> "Normaliser":
        if not high > low:
            raise ValueError("an empty range")
        return Normaliser(low, high - low)

    def apply(self, x):
        return (x - self.shift) / self.scale


IDENTITY = Normaliser()


#: Objects whose pairs are looked at, at most about twice as many.
SAMPLE = 1000


def sample_modulus(n: int, sample: int = SAMPLE) -> int:
    """Of n objects those whose id it divides are about ``sample`` (all, if there are fewer)."""
    return max(1, n // sample)


def pair_distances(features: DataFrame, metric: Metric, modulus: int | None = None) -> DataFrame:
    """Distances of pairs of the objects whose id is divisible by ``modulus``; without one, of a sample of bounded size."""
    modulus = sample_modulus(features.count()) if modulus is None else modulus
    some = features.where(F.pmod("object_id", F.lit(modulus)) == 0)
    left, right = some.select(F.col("object_id").alias("a"), F.col("vec").alias("va")), some.select(F.col("object_id").alias("b"), F.col("vec").alias("vb"))
    return left.join(right, F.col("a") < F.col("b")).select("a", "b", metric.column(F.col("va"), F.col("vb")).alias("x"))


def learn_normaliser(features: DataFrame, metric: Metric, modulus: int | None = None) -> Normaliser:
    r = pair_distances(features, metric, modulus).agg(F.avg("x"), F.stddev_pop("x")).first()
    return Normaliser.gaussian(r[0], r[1])


@dataclass(frozen=True)
class Correspondence:
    """A falling function from distance to a score in [0, 1], applied last: linear (dmax), exp (rate), reciprocal."""

    kind: str
    parameter: float = 1.0

    def apply(self, distance: Column) -> Column:
        if self.kind == "linear":
            return F.greatest(F.lit(0.0), F.least(F.lit(1.0), 1 - distance / self.parameter))
        if self.kind == "exp":
            return F.least(F.lit(1.0), F.exp(-F.lit(self.parameter) * distance))
        return 1 / (1 + F.greatest(F.lit(0.0), distance) / self.parameter)
