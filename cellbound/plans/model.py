"""The complex query: reference objects, each with feature terms, with weights and combining functions on each level."""

from __future__ import annotations

import json
from dataclasses import dataclass, field, replace

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from cellbound.functions.combine import AND, AVG, OR, Combiner
from cellbound.functions.metrics import Metric
from cellbound.functions.normalise import IDENTITY, Correspondence, Normaliser


class UnsupportedQuery(ValueError):
    """The chosen structure cannot answer this query."""


@dataclass(frozen=True)
class FeatureTerm:
    feature: str
    point: tuple[float, ...]
    metric: Metric
    weight: float = 1.0
    dim_weights: tuple[float, ...] | None = None
    norm: Normaliser = IDENTITY

    def array(self, v: np.ndarray) -> np.ndarray:
        w = None if self.dim_weights is None else np.array(self.dim_weights)
        return self.norm.apply(self.metric.array(v, np.array(self.point), w))

    def column(self, v: Column) -> Column:
        return self.norm.apply(self.metric.column(v, self.point, self.dim_weights))


@dataclass(frozen=True)
class RefObject:
    terms: tuple[FeatureTerm, ...]
    combine: Combiner = AVG
    weight: float = 1.0
    name: str = ""


@dataclass(frozen=True)
class ComplexQuery:
    objects: tuple[RefObject, ...]
    combine: Combiner = AVG
    k: int = 15
    ties: str = "all"
    score: Correspondence | None = None
    by_feature: bool = field(default=False, compare=False)  # set by restructuring

    @property
    def features(self) -> list[str]:
        return list(dict.fromkeys(t.feature for o in self.objects for t in o.terms))

    def validate(self) -> "ComplexQuery":
        if self.k < 1 or not self.objects or any(not o.terms for o in self.objects):
            raise ValueError("a query needs k >= 1, reference objects, and terms for each")
        if self.ties not in ("all", "cut"):
            raise ValueError("ties: all or cut")
        dims: dict[str, int] = {}
        for t in (t for o in self.objects for t in o.terms):
            if dims.setdefault(t.feature, len(t.point)) != len(t.point):
                raise ValueError(f"points of {t.feature} differ in length")
        return self

    def evaluate(self, combine_all, leaf):
        inner = [combine_all(o.combine, [leaf(t) for t in o.terms]) for o in self.objects]
        return combine_all(self.combine, inner)

    def arrays(self, vectors: dict[str, np.ndarray]) -> np.ndarray:
        """Exact query distances of a batch of objects."""
        return self.evaluate(lambda c, xs: c.arrays(xs), lambda t: t.array(vectors[t.feature]))

    def column(self, vectors: dict[str, Column]) -> Column:
        """The exact query distance as one expression."""
        return self.evaluate(lambda c, xs: c.columns(xs), lambda t: t.column(vectors[t.feature]))

    # -------------------------------------------------------------- exchange forms
    def to_json(self) -> str:
        term = lambda t: {"feature": t.feature, "point": t.point, "metric": t.metric.name, "s": t.metric.s, "weight": t.weight, "dim_w": t.dim_weights, "mu": t.norm.shift, "sigma": t.norm.scale}
        return json.dumps({"k": self.k, "ties": self.ties, "outer": self.combine.kind, "outer_w": self.combine.weights, "objects": [{"name": o.name, "weight": o.weight, "inner": o.combine.kind, "inner_w": o.combine.weights, "terms": [*map(term, o.terms)]} for o in self.objects]})

    @staticmethod
    def from_json(text: str) -> "ComplexQuery":
        raw = json.loads(text)
        fn = lambda kind, w: Combiner(kind, tuple(w) if w else None)
        objects = tuple(
            RefObject(tuple(FeatureTerm(t["feature"], tuple(t["point"]), Metric(t["metric"], t.get("s", 2.0)), t.get("weight", 1.0), tuple(t["dim_w"]) if t.get("dim_w") else None, Normaliser(t.get("mu", 0.0), t.get("sigma", 1.0))) for t in o["terms"]), fn(o["inner"], o.get("inner_w")), o.get("weight", 1.0), o.get("name", ""))
            for o in raw["objects"]
        )
        return ComplexQuery(objects, fn(raw["outer"], raw.get("outer_w")), raw["k"], raw.get("ties", "all")).validate()

    @staticmethod
    def from_df(terms: DataFrame, k: int) -> dict[int, "ComplexQuery"]:
        """Queries by query_id from a ``query_terms`` table (a query's terms are few; the table is read whole)."""
        out: dict[int, dict[int, list]] = {}
        for r in terms.orderBy("query_id", "qobj", "feature").collect():
            out.setdefault(r["query_id"], {}).setdefault(r["qobj"], []).append(r)
        queries = {}
        for q, objects in out.items():
            refs, weights = [], []
            for rows in objects.values():
                ts = tuple(FeatureTerm(r["feature"], tuple(r["point"]), Metric(r["metric"], r["s"] or 2.0), r["w_term"], tuple(r["dim_w"]) if r["dim_w"] else None, Normaliser(r["mu"] or 0.0, r["sigma"] or 1.0)) for r in rows)
                refs.append(RefObject(ts, _fn(rows[0]["inner_fn"], [t.weight for t in ts]), rows[0]["w_obj"]))
                weights.append(rows[0]["w_obj"])
            queries[q] = ComplexQuery(tuple(refs), _fn(next(iter(objects.values()))[0]["outer_fn"], weights), k).validate()
        return queries


def _fn(kind: str, weights: list[float]) -> Combiner:
    return {"and": AND, "or": OR}[kind] if kind in ("and", "or") else Combiner.avg(weights)


def multi_object(feature: str, points, metric: Metric, combine: Combiner = AVG, k: int = 15, **more) -> ComplexQuery:
    """Several reference objects in one feature space."""
    return ComplexQuery(tuple(RefObject((FeatureTerm(feature, tuple(map(float, p)), metric, **more),)) for p in points), combine, k).validate()


def with_k(query: ComplexQuery, k: int) -> ComplexQuery:
    return replace(query, k=k)


def explain_columns(query: ComplexQuery) -> Column:
    """Distances of all terms as an array of structs (SF10)."""
    return F.array(*[F.struct(F.lit(i).alias("qobj"), F.lit(t.feature).alias("feature"), t.column(F.col(f"v_{t.feature}")).alias("x")) for i, o in enumerate(query.objects) for t in o.terms])
