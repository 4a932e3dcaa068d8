"""Every registered query of the engine with its SQL counterpart, on the given tables."""

from __future__ import annotations

from collections.abc import Callable

import numpy as np
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from cellbound import oracles as O
from cellbound.functions import metrics as M
from cellbound.functions import sqlapi
from cellbound.functions.combine import AND, AVG, GEOMEAN, OR, Combiner
from cellbound.functions.normalise import SAMPLE, Correspondence, Normaliser, learn_normaliser, pair_distances
from cellbound.operators import feedback, grid as G, leaves, measures, ranked
from cellbound.operators.bounds import term_tables
from cellbound.operators.order import running
from cellbound.operators.radius import radius_join
from cellbound.operators.search import CellBoundIndex, answer_set, knn_join, kth_upper, safe, scan_knn
from cellbound.plans import planner
from cellbound.plans.model import ComplexQuery, FeatureTerm, RefObject, explain_columns, multi_object
from cellbound.sources.features import FEATURES, extract, sql, text_vec, text_vec_sql, user8_of
from cellbound.sources.store import storage_bytes
from cellbound.sources.tables import load, ship
from cellbound.streaming import events as E

K = 15
Query = Callable[[SparkSession, str], DataFrame]
_QUERIES: dict[str, Query] = {}
_SQL: dict[str, str] = {}


def register(name: str, oracle: str | None = None):
    def keep(f: Query) -> Query:
        _QUERIES[name] = f
        if oracle:
            _SQL[name] = oracle
        return f

    return keep


def queries() -> dict[str, Query]:
    return dict(_QUERIES)


def oracle_sql() -> dict[str, str]:
    return dict(_SQL)


# ------------------------------------------------------------------ common inputs
def r6(c: Column | str, name: str) -> Column:
    return F.round(c, 6).alias(name)


def rounded(df: DataFrame) -> DataFrame:
    return df.select("object_id", r6("distance", "distance"), F.col("rnk").cast("long").alias("rnk"))


_POINTS: dict[tuple, list] = {}


def points(spark: SparkSession, d: str, feature: str, n: int) -> list[list[float]]:
    """Vectors of the first n ids in hash order: the random ("bad") reference objects, at most 100 or so."""
    key = (spark.sparkContext.applicationId, d, feature)
    if len(_POINTS.get(key, [])) < n:
        ship(spark)
        rows = extract(feature, spark, d).orderBy(F.md5(F.col("object_id").cast("string"))).limit(max(n, 20)).collect()
        _POINTS[key] = [r["vec"] for r in rows]
    return _POINTS[key][:n]


_GRIDS: dict[tuple, G.Grid] = {}


def grid_of(spark: SparkSession, d: str, feature: str, bits: int = 8, cells: str = "tight") -> G.Grid:
    """Grids are small and kept on the driver for the session."""
    key = (spark.sparkContext.applicationId, d, feature, bits, cells)
    if key not in _GRIDS:
        ship(spark)
        rows = extract(feature, spark, d)
        base = grid_of(spark, d, feature, bits, "lines") if cells == "tight" else G.learn_grid(rows, bits)
        _GRIDS[key] = G.tighten(rows, base) if cells == "tight" else base
    return _GRIDS[key]


def index_of(spark: SparkSession, d: str, names: list[str], bits: int = 8, cells: str = "tight", attributes: DataFrame | None = None) -> CellBoundIndex:
    ship(spark)
    wide, grids = None, {}
    for name in names:
        grids[name] = grid_of(spark, d, name, bits, cells)
        one = G.encode(extract(name, spark, d).select("object_id", F.col("vec").alias(f"v_{name}")), grids[name], f"v_{name}", f"c_{name}")
        wide = one if wide is None else wide.join(one, "object_id")
    return CellBoundIndex(wide if attributes is None else wide.join(attributes, "object_id"), grids)


def vectors_of(spark: SparkSession, d: str, names: list[str]) -> DataFrame:
    wide = None
    for name in names:
        one = extract(name, spark, d).select("object_id", F.col("vec").alias(f"v_{name}"))
        wide = one if wide is None else wide.join(one, "object_id")
    return wide


def multi(spark, d, feature: str, metric: M.Metric, n: int, combine: Combiner = AVG, k: int = K, **more) -> ComplexQuery:
    return multi_object(feature, points(spark, d, feature, n), metric, combine, k, **more)


def flagship(spark: SparkSession, d: str) -> DataFrame:
    """Fifteen nearest neighbours of vector 0 under L2, through grid, codes, bounds, filter and inspection."""
    q = extract("e64", spark, d).where("object_id = 0").first()["vec"]
    return rounded(index_of(spark, d, ["e64"]).knn(multi_object("e64", [q], M.L2, k=K)))


# ------------------------------------------------------------------ 2.1 distances
W64 = [round(0.5 + (i % 4) * 0.25, 2) for i in range(64)]
_METRICS = {"dist_l1": (M.L1, None), "dist_l2": (M.L2, None), "dist_l2sq": (M.L2SQ, None), "dist_linf": (M.LINF, None), "dist_l3": (M.ls(3), None), "dist_l1_weighted": (M.L1, W64), "dist_l2_weighted": (M.L2, W64)}
for _name, (_metric, _w) in _METRICS.items():
    _d = O.dist("ls" if _metric.name == "ls" else _metric.name, w=str(_w) if _w else None, s=3)

    @register(_name, f"WITH {O.features('e64')}, {O.REFS.format(n=1)} SELECT object_id, round({_d}, 6) AS distance FROM f, refs")
    def _(spark, d, metric=_metric, w=_w):
        q = points(spark, d, "e64", 1)[0]
        return extract("e64", spark, d).select("object_id", r6(metric.column(F.col("vec"), q, w), "distance"))


@register("rank_rootless_l2", O.knn("e64", "l2"))
def _(spark, d):
    q = points(spark, d, "e64", 1)[0]
    found = answer_set(extract("e64", spark, d).select("object_id", M.l2_squared(F.col("vec"), q).alias("distance")), K)
    return found.select("object_id", r6(F.sqrt("distance"), "distance"), "rnk")


# ------------------------------------------------------------------ 2.2 combining
_THREE = ["l1", "l2", "linf"]
_W3 = (0.5, 0.3, 0.2)
_COMBINE = {
    "combine_and": (AND, "greatest(a, b, c)"), "combine_or": (OR, "least(a, b, c)"), "combine_wavg": (Combiner.avg(_W3), "0.5 * a + 0.3 * b + 0.2 * c"),
    "combine_weighted_and": (Combiner.weighted("and", _W3), "0.2 * a + 2 * 0.1 * greatest(a, b) + 3 * 0.2 * greatest(a, b, c)"),
    "combine_weighted_or": (Combiner.weighted("or", _W3), "0.2 * a + 2 * 0.1 * least(a, b) + 3 * 0.2 * least(a, b, c)"),
    "combine_custom_geomean": (GEOMEAN, "exp((ln(a) + ln(b) + ln(c)) / 3)"),
}


def three(spark, d) -> tuple[DataFrame, list[Column]]:
    q = points(spark, d, "e64", 3)
    rows = extract("e64", spark, d)
    for m, c, p in zip((M.L1, M.L2, M.LINF), "abc", q):
        rows = rows.withColumn(c, m.column(F.col("vec"), p) + 0.001)
    return rows, [F.col(c) for c in "abc"]


_SQL3 = f"WITH {O.features('e64')}, {O.REFS.format(n=3)}, p AS (SELECT object_id, vec, max(q) FILTER (WHERE qobj = 1) AS q1, max(q) FILTER (WHERE qobj = 2) AS q2, max(q) FILTER (WHERE qobj = 3) AS q3 FROM f, refs GROUP BY object_id, vec), t AS (SELECT object_id, " + ", ".join(f"{O.dist(m, q=f'q{i + 1}')} + 0.001 AS {c}" for i, (m, c) in enumerate(zip(_THREE, "abc"))) + " FROM p) SELECT object_id, round({e}, 6) AS distance FROM t"
for _name, (_fn, _e) in _COMBINE.items():

    @register(_name, _SQL3.replace("{e}", _e))
    def _(spark, d, fn=_fn):
        rows, xs = three(spark, d)
        return rows.select("object_id", r6(fn.columns(xs), "distance"))


@register("combine_nested_and_of_avg", _SQL3.replace("{e}", "greatest(0.5 * a + 0.5 * b, c)"))
def _(spark, d):
    rows, (a, b, c) = three(spark, d)
    return rows.select("object_id", r6(AND.columns([AVG.columns([a, b]), c]), "distance"))


_PAIRS = f"WITH {O.features('e64')}, sm AS (SELECT * FROM f WHERE object_id % (SELECT greatest(1, count(*) // {SAMPLE}) FROM f) = 0), pr AS (SELECT {O.dist('l2', 'a.vec', 'b.vec')} AS x FROM sm a JOIN sm b ON a.object_id < b.object_id)"


@register("norm_learn_pairs", _PAIRS + " SELECT count(*) AS pairs, round(avg(x), 6) AS mu, round(stddev_pop(x), 6) AS sigma FROM pr")
def _(spark, d):
    return pair_distances(extract("e64", spark, d), M.L2).agg(F.count("*").alias("pairs"), r6(F.avg("x"), "mu"), r6(F.stddev_pop("x"), "sigma"))


@register("norm_gaussian", _PAIRS + f", n AS (SELECT avg(x) AS mu, stddev_pop(x) AS sd FROM pr), {O.REFS.format(n=1)} SELECT object_id, round(({O.dist('l2')} - mu) / sd, 6) AS distance FROM f, refs, n")
def _(spark, d):
    rows = extract("e64", spark, d)
    norm = learn_normaliser(rows, M.L2)
    return rows.select("object_id", r6(norm.apply(M.L2.column(F.col("vec"), points(spark, d, "e64", 1)[0])), "distance"))


@register("norm_minmax", f"WITH {O.features('e64')}, {O.REFS.format(n=1)}, t AS (SELECT object_id, {O.dist('l2')} AS x FROM f, refs) SELECT object_id, round((x - (SELECT min(x) FROM t)) / ((SELECT max(x) FROM t) - (SELECT min(x) FROM t)), 6) AS distance FROM t")
def _(spark, d):
    rows = extract("e64", spark, d).select("object_id", M.L2.column(F.col("vec"), points(spark, d, "e64", 1)[0]).alias("x"))
    lo, hi = rows.agg(F.min("x"), F.max("x")).first()
    return rows.select("object_id", r6(Normaliser.minmax(lo, hi).apply(F.col("x")), "distance"))


_DOM = f"WITH {O.features('e64', 'txt32')}, q AS (SELECT v_e64 AS q1, v_txt32 AS q2 FROM f ORDER BY md5(object_id::VARCHAR) LIMIT 1), t AS (SELECT {O.dist('l2', 'v_e64', 'q1')} AS a, {O.dist('l2', 'v_txt32', 'q2')} AS b FROM f, q), st AS (SELECT avg(a) AS ma, stddev_pop(a) AS sa, avg(b) AS mb, stddev_pop(b) AS sb FROM t)"


@register("norm_or_dominance", _DOM + " SELECT round(avg(CASE WHEN b < a THEN 1.0 ELSE 0.0 END), 6) AS raw_share, round(avg(CASE WHEN (b - mb) / sb < (a - ma) / sa THEN 1.0 ELSE 0.0 END), 6) AS normalised_share FROM t, st")
def _(spark, d):
    rows = vectors_of(spark, d, ["e64", "txt32"])
    q = rows.orderBy(F.md5(F.col("object_id").cast("string"))).first()
    t = rows.select(M.L2.column(F.col("v_e64"), q["v_e64"]).alias("a"), M.L2.column(F.col("v_txt32"), q["v_txt32"]).alias("b"))
    st = t.agg(F.avg("a").alias("ma"), F.stddev_pop("a").alias("sa"), F.avg("b").alias("mb"), F.stddev_pop("b").alias("sb"))
    t = t.join(F.broadcast(st))
    one = lambda c: F.avg(F.when(c, 1.0).otherwise(0.0))
    return t.agg(r6(one(F.col("b") < F.col("a")), "raw_share"), r6(one((F.col("b") - F.col("mb")) / F.col("sb") < (F.col("a") - F.col("ma")) / F.col("sa")), "normalised_share"))


for _name, _score, _e in (("score_exp", Correspondence("exp", 0.5), "least(1.0, exp(-0.5 * {x}))"), ("score_linear", Correspondence("linear", 2.0), "greatest(0.0, least(1.0, 1 - {x} / 2.0))")):

    @register(_name, f"WITH {O.features('e64')}, {O.REFS.format(n=1)} SELECT object_id, round({_e.format(x='x')}, 6) AS score FROM (SELECT object_id, {O.dist('l2')} AS x, rank() OVER (ORDER BY {O.dist('l2')}) AS rnk FROM f, refs) t WHERE rnk <= 15")
    def _(spark, d, score=_score):
        from dataclasses import replace

        q = replace(multi(spark, d, "e64", M.L2, 1), score=score)
        return index_of(spark, d, ["e64"]).knn(q).select("object_id", r6("score", "score"))


# ------------------------------------------------------------------ answers with ties: a copied document as reference
_TIE = f"WITH {O.features('txt32')}, dup AS (SELECT min(doc_id) AS id FROM documents GROUP BY text ORDER BY count(*) DESC, min(doc_id) LIMIT 1), t AS (SELECT f.object_id, {O.dist('l2sq', 'f.vec', 'r.vec')} AS distance FROM f, f r, dup WHERE r.object_id = dup.id)"


def tie_query(spark, d, ties: str, k: int) -> DataFrame:
    from dataclasses import replace

    docs = load(spark, d, "documents")
    first = docs.groupBy("text").agg(F.count("*").alias("n"), F.min("doc_id").alias("id")).orderBy(F.desc("n"), "id").first()["id"]
    q = extract("txt32", spark, d).where(F.col("object_id") == first).first()["vec"]
    return rounded(index_of(spark, d, ["txt32"]).knn(replace(multi_object("txt32", [q], M.L2SQ, k=k), ties=ties)))


@register("knn_ties_all", f"{_TIE} {O.ranked('SELECT * FROM t', 3)}")
def _(spark, d):
    return tie_query(spark, d, "all", 3)


@register("knn_ties_cut", f"{_TIE} SELECT object_id, round(distance, 6) AS distance, rank() OVER (ORDER BY distance) AS rnk FROM (SELECT * FROM t ORDER BY distance, object_id LIMIT 3) x")
def _(spark, d):
    return tie_query(spark, d, "cut", 3)


# ------------------------------------------------------------------ 2.3 grid, codes, bounds, phases
@register("grid_lines_exact", f"WITH {O.grid('e9')} SELECT dim::INT AS dim, s::BIGINT AS s, round(line, 6) AS line FROM lines")
def _(spark, d):
    return G.grid_lines(extract("e9", spark, d), 8).select("dim", F.col("s").cast("long").alias("s"), r6("line", "line"))


_ACCURACY = 10_000


@register("grid_lines_approx", f"WITH {O.features('e9')} SELECT dim::INT AS dim, s, TRUE AS within FROM range(0, (SELECT max(len(vec)) FROM f)) d(dim), range(0, 257) s(s)")
def _(spark, d):
    # every line is a value whose ranks come within the accuracy of the exact position
    rows = extract("e9", spark, d)
    counts = G.values_by_dim(rows).groupBy("dim", "v").agg(F.count("*").alias("rows"))
    ranks = running(counts, ["dim"], ["v"], "rows", "last").withColumn("first", F.col("last") - F.col("rows") + 1)
    lines = G.grid_lines_approx(rows, 8, _ACCURACY).withColumnRenamed("line", "v").join(ranks, ["dim", "v"], "left")
    n = rows.count()
    place, slack = F.greatest(F.lit(1), F.ceil(F.col("s") * n / 256)), n // _ACCURACY + 1
    return lines.select("dim", "s", F.coalesce((F.col("first") <= place + slack) & (F.col("last") >= place - slack), F.lit(False)).alias("within"))


def coded_native(spark, d, feature: str, bits: int = 8) -> DataFrame:
    rows = extract(feature, spark, d)
    return rows.join(G.encode_native(rows, G.grid_lines(rows, bits), bits), "object_id")



@register("encode_cells", f"WITH {O.grid('e9')} SELECT object_id, array_to_string(list(code ORDER BY dim), ',') AS codes FROM cells GROUP BY object_id")
def _(spark, d):
    return coded_native(spark, d, "e9").select("object_id", F.concat_ws(",", F.col("codes").cast("array<string>")).alias("codes"))


@register("grid_population", f"WITH {O.grid('e9', 4)} SELECT dim::INT AS dim, code::INT AS code, count(*) AS n FROM cells GROUP BY dim, code")
def _(spark, d):
    return G.cell_extent(coded_native(spark, d, "e9", 4)).select("dim", "code", "n")


@register("encode_coarsened", f"WITH {O.grid('e9', 5)} SELECT object_id, array_to_string(list(code ORDER BY dim), ',') AS codes FROM cells GROUP BY object_id")
def _(spark, d):
    return coded_native(spark, d, "e9").select("object_id", F.concat_ws(",", F.transform("codes", lambda c: F.shiftright(c, 3)).cast("array<string>")).alias("codes"))


@register("cells_tight", f"WITH {O.grid('ord9', 4, True)} SELECT dim::INT AS dim, code::INT AS code, round(min(lo), 6) AS lo, round(max(hi), 6) AS hi FROM cells GROUP BY dim, code")
def _(spark, d):
    return G.cell_extent(coded_native(spark, d, "ord9", 4)).select("dim", "code", r6("lo", "lo"), r6("hi", "hi"))


for _m in ("l1", "l2", "linf"):

    @register(f"bounds_{_m}", f"WITH {O.grid('e9')}, {O.bounds(_m)} SELECT object_id, round(lb, 6) AS lb, round(ub, 6) AS ub FROM b")
    def _(spark, d, m=_m):
        q = multi(spark, d, "e9", M.Metric(m), 1)
        return index_of(spark, d, ["e9"], cells="lines").bounds(q, None).select("object_id", r6("lb", "lb"), r6("ub", "ub"))

    @register(f"knn_single_{_m}", O.knn("e64", _m))
    def _(spark, d, m=_m):
        return rounded(index_of(spark, d, ["e64"]).knn(multi(spark, d, "e64", M.Metric(m), 1)))


_TAB = "SELECT dim::INT AS dim, code::INT AS code, round({lo}, 6) AS lo, round({hi}, 6) AS hi FROM (SELECT dim, unnest(range(0, 256)) AS code, l FROM ll) t, refs GROUP BY dim, code, l"
_NEAR, _FAR = "greatest(l[code + 1] - q[dim + 1], q[dim + 1] - l[code + 2], 0)", "greatest(abs(l[code + 1] - q[dim + 1]), abs(l[code + 2] - q[dim + 1]))"


def table_rows(spark, low: np.ndarray, high: np.ndarray) -> DataFrame:
    rows = [(j, s, float(low[j, s]), float(high[j, s])) for j in range(low.shape[0]) for s in range(low.shape[1])]
    return spark.createDataFrame(rows, "dim int, code int, lo double, hi double").select("dim", "code", r6("lo", "lo"), r6("hi", "hi"))


@register("tables_single", f"WITH {O.grid('e9')}, {O.REFS.format(n=1)} " + _TAB.format(lo=f"sum({_NEAR} * {_NEAR})", hi=f"sum({_FAR} * {_FAR})"))
def _(spark, d):
    t = multi(spark, d, "e9", M.L2, 1).objects[0].terms[0]
    return table_rows(spark, *term_tables(grid_of(spark, d, "e9", cells="lines"), t))


@register("tables_avg_l1", f"WITH {O.grid('e9')}, {O.REFS.format(n=5)} " + _TAB.format(lo=f"avg({_NEAR})", hi=f"avg({_FAR})"))
def _(spark, d):
    from cellbound.operators.bounds import joint_tables

    terms = [o.terms[0] for o in multi(spark, d, "e9", M.L1, 5).objects]
    return table_rows(spark, *joint_tables(grid_of(spark, d, "e9", cells="lines"), terms, AVG))


_TAU = f"tau AS (SELECT max(ub) AS tau FROM (SELECT ub FROM b ORDER BY ub LIMIT {K}) x), kth AS (SELECT max(distance) AS kth FROM (SELECT distance FROM b ORDER BY distance LIMIT {K}) x)"
_CAND = f"SELECT (SELECT count(*) FROM b, tau WHERE lb <= {O.SAFE.format(x='tau')}) AS candidates, (SELECT count(*) FROM b, kth WHERE lb <= {O.SAFE.format(x='kth')}) AS minimal"


def one_case(spark, d, feature: str, metric: M.Metric, n: int, cells: str, bits: int = 8) -> DataFrame:
    return measures.bound_rows(extract(feature, spark, d), [(bits, n, feature, grid_of(spark, d, feature, bits, cells), multi(spark, d, feature, metric, n))])


@register("filter_candidates", f"WITH {O.grid('e64')}, {O.bounds('l2')}, {_TAU} SELECT object_id FROM b, tau WHERE lb <= {O.SAFE.format(x='tau')}")
def _(spark, d):
    return index_of(spark, d, ["e64"], cells="lines").candidates(multi(spark, d, "e64", M.L2, 1)).select("object_id")


@register("filter_candidates_tight", f"WITH {O.grid('ord9', 8, True)}, {O.bounds('l2sq', 5)}, {_TAU} SELECT object_id FROM b, tau WHERE lb <= {O.SAFE.format(x='tau')}")
def _(spark, d):
    return index_of(spark, d, ["ord9"]).candidates(multi(spark, d, "ord9", M.L2SQ, 5)).select("object_id")


@register("inspect_minimal_set", f"WITH {O.grid('e64')}, {O.bounds('l2')}, {_TAU} SELECT object_id FROM b, kth WHERE lb <= {O.SAFE.format(x='kth')}")
def _(spark, d):
    q = multi(spark, d, "e64", M.L2, 1)
    index = index_of(spark, d, ["e64"], cells="lines")
    c = index.candidates(q)
    last = index.inspect(q, c).orderBy("distance").limit(K).agg(F.max("distance").alias("kth"))
    return c.join(F.broadcast(last)).where(F.col("lb") <= safe(F.col("kth"))).select("object_id")


@register("abort_dims_depth", f"WITH {O.grid('e64')}, {O.bounds('l2sq')}, {_TAU}, pre AS (SELECT object_id, dim, sum(greatest(lo - q[dim + 1], q[dim + 1] - hi, 0) ** 2) OVER (PARTITION BY object_id ORDER BY dim) AS part FROM cells, refs), dep AS (SELECT object_id, coalesce(min(dim + 1) FILTER (WHERE part > {O.SAFE.format(x='tau')}), 64) AS depth FROM pre, tau GROUP BY object_id) SELECT object_id, depth::BIGINT AS depth FROM dep")
def _(spark, d):
    q = multi(spark, d, "e64", M.L2SQ, 1)
    grid = grid_of(spark, d, "e64", cells="lines")
    tau = kth_upper(index_of(spark, d, ["e64"], cells="lines").bounds(q, None), K)
    low, _ = term_tables(grid, q.objects[0].terms[0])
    cells = spark.createDataFrame([(j, s, float(low[j, s])) for j in range(64) for s in range(256)], "dim int, code int, part double")
    rows = coded_native(spark, d, "e64").select("object_id", F.posexplode("codes").alias("dim", "code")).join(F.broadcast(cells), ["dim", "code"])
    run = rows.withColumn("sum", F.sum("part").over(Window.partitionBy("object_id").orderBy("dim"))).join(F.broadcast(tau))
    return run.groupBy("object_id").agg(F.coalesce(F.min(F.when(F.col("sum") > safe(F.col("tau")), F.col("dim") + 1)), F.lit(64)).cast("long").alias("depth"))


@register("append_then_knn", O.knn("e64", "l2"))
def _(spark, d):
    rows = extract("e64", spark, d)
    ship(spark)
    q = multi(spark, d, "e64", M.L2, 1)
    index = CellBoundIndex.build({"e64": rows.where("object_id % 4 <> 0")}).append({"e64": rows.where("object_id % 4 = 0")})
    return rounded(index.knn(q))


@register("knn_tight_cells", O.knn("ord9", "l2sq", 5))
def _(spark, d):
    return rounded(index_of(spark, d, ["ord9"]).knn(multi(spark, d, "ord9", M.L2SQ, 5)))


# ------------------------------------------------------------------ 2.4 several features
_NORMS = {"e9": Normaliser(1.0, 0.5), "e30": Normaliser(3.0, 1.0), "e64": Normaliser(4.0, 1.5), "e45": Normaliser(2.0, 1.0), "txt32": Normaliser(0.2, 0.1), "hash560": Normaliser(1.0, 0.5), "signs96": Normaliser(0.2, 0.1)}


def pair_query(spark, d, a: str, b: str, n: int = 1, inner: Combiner = AVG, outer: Combiner = AVG, metric: M.Metric = M.L2, k: int = K) -> ComplexQuery:
    """n objects with two normalised terms each; points are those of the first ids in hash order that have both."""
    rows = vectors_of(spark, d, [a, b]).orderBy(F.md5(F.col("object_id").cast("string"))).limit(n).collect()
    return ComplexQuery(tuple(RefObject((FeatureTerm(a, tuple(r[f"v_{a}"]), metric, norm=_NORMS[a]), FeatureTerm(b, tuple(r[f"v_{b}"]), metric, norm=_NORMS[b])), inner) for r in rows), outer, k).validate()


def pair_sql(a: str, b: str, n: int, inner: str, outer: str, metric: str = "l2", k: int = K, select: str | None = None) -> str:
    x, y = (f"(({O.dist(metric, f'f.v_{c}', f'q_{c}')}) - {_NORMS[c].shift}) / {_NORMS[c].scale}" for c in (a, b))
    refs = f"refs AS (SELECT v_{a} AS q_{a}, v_{b} AS q_{b}, row_number() OVER (ORDER BY md5(object_id::VARCHAR)) AS qobj FROM f QUALIFY qobj <= {n})"
    dd = f"SELECT object_id, {outer}({inner}) AS distance FROM (SELECT f.object_id, {x} AS x, {y} AS y FROM f, refs) t GROUP BY object_id"
    return f"WITH {O.features(a, b)}, {refs} " + (select or "{r}").replace("{r}", O.ranked(dd, k))


@register("knn_fused", pair_sql("e9", "e30", 1, "0.5 * x + 0.5 * y", "max", "l2sq"))
def _(spark, d):
    # one file over concatenated vectors; scales of the terms become weights of dimensions
    q = pair_query(spark, d, "e9", "e30", metric=M.L2SQ)
    rows = vectors_of(spark, d, ["e9", "e30"]).select("object_id", F.concat("v_e9", "v_e30").alias("vec"))
    ship(spark)
    index = CellBoundIndex.build({"fused": rows})
    ts = q.objects[0].terms
    w = tuple(0.5 / t.norm.scale for t in ts for _ in t.point)
    shift = sum(0.5 * t.norm.shift / t.norm.scale for t in ts)
    one = FeatureTerm("fused", tuple(x for t in ts for x in t.point), M.L2SQ, dim_weights=w, norm=Normaliser(shift, 1.0))
    return rounded(index.knn(ComplexQuery((RefObject((one,)),), k=K)))


@register("knn_onthefly", pair_sql("e64", "txt32", 1, "0.5 * x + 0.5 * y", "max"))
def _(spark, d):
    return rounded(index_of(spark, d, ["e64", "txt32"]).knn(pair_query(spark, d, "e64", "txt32")))


_BN = f"WITH {O.grid('e9')}, {O.bounds('l2')} SELECT object_id, round((lb - 1.0) / 0.5, 6) AS lb, round((ub - 1.0) / 0.5, 6) AS ub FROM b"


@register("bounds_normalised", _BN)
def _(spark, d):
    q = multi(spark, d, "e9", M.L2, 1, norm=_NORMS["e9"])
    return index_of(spark, d, ["e9"], cells="lines").bounds(q, None).select("object_id", r6("lb", "lb"), r6("ub", "ub"))


@register("cost_storage", "SELECT (n * 9 + n * 30 + n * 64 + n * 45)::BIGINT AS per_feature, (n * 39 + n * 73 + n * 109)::BIGINT AS fused FROM (SELECT count(*) AS n FROM embeddings) x")
def _(spark, d):
    n = load(spark, d, "embeddings").count()
    cost = storage_bytes(n, [9, 30, 64, 45], 8, [[9, 30], [9, 64], [45, 64]])
    return spark.createDataFrame([(cost["per_feature"], cost["fused"])], "per_feature long, fused long")


@register("knn_pruned_terms", O.knn("e64", "l2").replace(O.dist("l2"), f"({O.dist('l2')} - 4.0) / 1.5"))
def _(spark, d):
    from dataclasses import replace

    q = pair_query(spark, d, "e64", "e9")
    q = replace(q, objects=tuple(replace(o, combine=Combiner.avg((0.95, 0.05))) for o in q.objects))
    return rounded(index_of(spark, d, ["e64", "e9"]).knn(planner.prune_terms(q, 0.1)))


# ------------------------------------------------------------------ 2.5 several objects, one feature
_MULTI = {
    "multi_plain_wavg": ("l2", "avg", AVG, "plain"), "multi_plain_and": ("l2", "max", AND, "plain"), "multi_plain_or": ("l2", "min", OR, "plain"),
    "multi_tables_avg_l1": ("l1", "avg", AVG, None), "multi_tables_avg_l2sq": ("l2sq", "avg", AVG, None), "multi_tables_and_linf": ("linf", "max", AND, None),
    "multi_abort_avg_l2": ("l2", "avg", AVG, "abort"), "multi_abort_avg_linf": ("linf", "avg", AVG, "abort"), "multi_abort_and_l1": ("l1", "max", AND, "abort"),
    "multi_abort_and_l2": ("l2", "max", AND, "abort"), "multi_abort_and_l2sq": ("l2sq", "max", AND, "abort"), "multi_cap_or_l1": ("l1", "min", OR, "cap"), "multi_cap_or_l2": ("l2", "min", OR, "cap"),
    "multi_cap_or_l2sq": ("l2sq", "min", OR, "cap"), "multi_cap_or_linf": ("linf", "min", OR, "cap"),
}
for _name, (_m, _fold, _fn, _strategy) in _MULTI.items():

    @register(_name, O.knn("e45", _m, 5, _fold))
    def _(spark, d, m=_m, fn=_fn, strategy=_strategy):
        return rounded(index_of(spark, d, ["e45"]).knn(multi(spark, d, "e45", M.Metric(m), 5, fn), strategy=strategy))


_MATRIX = "(VALUES ('avg','l1','T'),('avg','l2','B'),('avg','l2sq','T'),('avg','linf','B'),('or','l1','-'),('or','l2','-'),('or','l2sq','-'),('or','linf','-'),('and','l1','B'),('and','l2','B'),('and','l2sq','B'),('and','linf','T')) t(combine, metric, strategy)"
_ASKED = "SELECT CASE event_id % 3 WHEN 0 THEN 'avg' WHEN 1 THEN 'or' ELSE 'and' END AS combine, CASE user_id % 4 WHEN 0 THEN 'l1' WHEN 1 THEN 'l2' WHEN 2 THEN 'l2sq' ELSE 'linf' END AS metric FROM events"


@register("strategy_matrix", f"SELECT combine, metric, strategy, count(*) AS queries FROM ({_ASKED}) a JOIN {_MATRIX} USING (combine, metric) GROUP BY combine, metric, strategy")
def _(spark, d):
    # events as a log of queries, each with the function and metric that its numbers name
    one_of = lambda c, *xs: F.element_at(F.array(*map(F.lit, xs)), (F.col(c) % len(xs) + 1).cast("int"))
    asked = load(spark, d, "events").select(one_of("event_id", "avg", "or", "and").alias("combine"), one_of("user_id", "l1", "l2", "l2sq", "linf").alias("metric"))
    cells = spark.createDataFrame(planner.matrix(), "combine string, metric string, strategy string")
    return asked.join(F.broadcast(cells), ["combine", "metric"]).groupBy("combine", "metric", "strategy").agg(F.count("*").alias("queries"))


@register("multi_abort_normalised", O.knn("e45", "l2", 5, "avg").replace(O.dist("l2"), f"({O.dist('l2')} - 2.0) / 1.0"))
def _(spark, d):
    return rounded(index_of(spark, d, ["e45"]).knn(multi(spark, d, "e45", M.L2, 5, norm=_NORMS["e45"]), strategy="abort"))


@register("multi_and_l2_squared", O.knn("e45", "l2", 5, "max"))
def _(spark, d):
    return rounded(index_of(spark, d, ["e45"]).knn(multi(spark, d, "e45", M.L2, 5, AND)))


@register("multi_union_or_l2", O.knn("e45", "l2", 5, "min"))
def _(spark, d):
    return rounded(index_of(spark, d, ["e45"]).union_or(multi(spark, d, "e45", M.L2, 5, OR)))


# ------------------------------------------------------------------ 2.6 several features and objects
_AVG2, _MAX2 = "0.5 * x + 0.5 * y", "greatest(x, y)"


@register("complex_noopt", pair_sql("e30", "e9", 5, _AVG2, "avg"))
def _(spark, d):
    return rounded(index_of(spark, d, ["e30", "e9"]).knn(pair_query(spark, d, "e30", "e9", 5), optimise=False))


@register("complex_unshared", pair_sql("e30", "e9", 3, _AVG2, "max"))
def _(spark, d):
    return rounded(index_of(spark, d, ["e30", "e9"]).knn_unshared(pair_query(spark, d, "e30", "e9", 3, AVG, AND)))


@register("knn_auto_access", O.knn("e45", "l2", 3, "max"))
def _(spark, d):
    return rounded(index_of(spark, d, ["e45"]).knn(multi(spark, d, "e45", M.L2, 3, AND), access="auto"))


@register("complex_shared", pair_sql("e64", "txt32", 5, _AVG2, "max"))
def _(spark, d):
    q = pair_query(spark, d, "e64", "txt32", 5, AVG, AND)
    assert planner.shared_scans(q) == {"e64": 5, "txt32": 5}
    return rounded(index_of(spark, d, ["e64", "txt32"]).knn(q))


@register("complex_restructured_avg", pair_sql("e30", "e9", 5, _AVG2, "avg", "l2sq"))
def _(spark, d):
    q = pair_query(spark, d, "e30", "e9", 5, metric=M.L2SQ)
    return rounded(index_of(spark, d, ["e30", "e9"]).knn(planner.restructure(q)))


@register("complex_restructured_and_linf", pair_sql("e30", "e9", 5, _MAX2, "max", "linf"))
def _(spark, d):
    q = pair_query(spark, d, "e30", "e9", 5, AND, AND, M.LINF)
    return rounded(index_of(spark, d, ["e30", "e9"]).knn(planner.restructure(q)))


@register("complex_mixed", pair_sql("e30", "e9", 3, _AVG2, "max", "l1"))
def _(spark, d):
    q = pair_query(spark, d, "e30", "e9", 3, AVG, AND, M.L1)
    assert planner.restructure(q) is None
    return rounded(index_of(spark, d, ["e30", "e9"]).knn(q))


_DISJOINT = f"WITH {O.features('e64', 'txt32')}, o AS (SELECT v_e64, v_txt32, row_number() OVER (ORDER BY md5(object_id::VARCHAR)) AS i FROM f), a AS (SELECT v_e64 AS q1 FROM o WHERE i = 1), b AS (SELECT v_txt32 AS q2 FROM o WHERE i = 2) " + O.ranked(f"SELECT object_id, greatest(({O.dist('l2', 'v_e64', 'q1')} - 4.0) / 1.5, ({O.dist('l2', 'v_txt32', 'q2')} - 0.2) / 0.1) AS distance FROM f, a, b")


@register("complex_example_disjoint", _DISJOINT)
def _(spark, d):
    one, two = pair_query(spark, d, "e64", "txt32", 2).objects
    q = ComplexQuery((RefObject((one.terms[0],)), RefObject((two.terms[1],))), AND, K)
    return rounded(index_of(spark, d, ["e64", "txt32"]).knn(q))


@register("complex_full", pair_sql("e64", "txt32", 5, _AVG2, "avg", "l2sq"))
def _(spark, d):
    return rounded(index_of(spark, d, ["e64", "txt32"]).knn(pair_query(spark, d, "e64", "txt32", 5, metric=M.L2SQ)))


_BATCH = f"WITH {O.features('e45')}, {O.REFS.format(n=20)} SELECT query_id, object_id, round(distance, 6) AS distance, rnk FROM (SELECT qobj AS query_id, object_id, x AS distance, rank() OVER (PARTITION BY qobj ORDER BY x) AS rnk FROM (SELECT f.object_id, qobj, {O.dist('l2sq')} AS x FROM f, refs) t) u WHERE rnk <= 15"


@register("complex_batch", _BATCH)
def _(spark, d):
    batch = {i + 1: multi_object("e45", [p], M.L2SQ, k=K) for i, p in enumerate(points(spark, d, "e45", 20))}
    return index_of(spark, d, ["e45"]).knn_batch(batch).select("query_id", "object_id", r6("distance", "distance"), "rnk")


#: Queries of a batch that differ in everything: (metric, k, ties, references, function); scores for the third.
_MIXED = {1: ("l2sq", 3, "all", 1, AVG), 2: ("l1", 15, "all", 2, AVG), 3: ("l2", 7, "cut", 1, AVG), 4: ("linf", 1, "cut", 3, AND)}
_MIXED_SQL = " UNION ALL ".join(
    f"SELECT * FROM (WITH {O.features('txt32')}, {O.REFS.format(n=n)}, t AS (SELECT object_id, {'max' if fn is AND else 'avg'}(x) AS distance FROM (SELECT f.object_id, {O.dist(m)} AS x FROM f, refs) p GROUP BY object_id), r AS (SELECT object_id, distance, rank() OVER (ORDER BY distance) AS rnk, row_number() OVER (ORDER BY distance, object_id) AS pos FROM t) "
    f"SELECT {q}::BIGINT AS query_id, object_id, round(distance, 6) AS distance, rnk, {'round(least(1.0, exp(-0.5 * distance)), 6)' if q == 3 else 'NULL::DOUBLE'} AS score FROM r WHERE {'pos' if ties == 'cut' else 'rnk'} <= {k}) s{q}"
    for q, (m, k, ties, n, fn) in _MIXED.items()
)


@register("complex_batch_mixed", _MIXED_SQL)
def _(spark, d):
    from dataclasses import replace

    batch = {q: replace(multi(spark, d, "txt32", M.Metric(m), n, fn, k), ties=ties, score=Correspondence("exp", 0.5) if q == 3 else None) for q, (m, k, ties, n, fn) in _MIXED.items()}
    return index_of(spark, d, ["txt32"]).knn_batch(batch).select("query_id", "object_id", r6("distance", "distance"), "rnk", r6("score", "score"))


_BATCH_ALL = f"WITH {O.features('e45')}, refs AS (SELECT object_id AS qobj, vec AS q FROM f WHERE object_id % 50 = 0) SELECT query_id, object_id, round(distance, 6) AS distance, rnk FROM (SELECT qobj AS query_id, object_id, x AS distance, rank() OVER (PARTITION BY qobj ORDER BY x) AS rnk FROM (SELECT f.object_id, qobj, {O.dist('l2sq')} AS x FROM f, refs) t) u WHERE rnk <= 15"


@register("complex_batch_all", _BATCH_ALL)
def _(spark, d):
    rows = extract("e45", spark, d).where("object_id % 50 = 0").select(F.col("object_id").alias("query_id"), "vec")
    return knn_join(index_of(spark, d, ["e45"]), rows, "e45", M.L2SQ, K).select("query_id", "object_id", r6("distance", "distance"), "rnk")


# ------------------------------------------------------------------ 2.7 quality of bounds, 2.9 measures
_ERR = "round(avg(distance - lb), 6) AS mean_below, round(avg(ub - distance), 6) AS mean_above, round(max(distance - lb), 6) AS max_below, round(max(ub - distance), 6) AS max_above"


@register("bound_error", f"WITH {O.grid('e64')}, {O.bounds('l2sq')} SELECT {_ERR} FROM b")
def _(spark, d):
    ship(spark)
    return measures.bound_error(one_case(spark, d, "e64", M.L2SQ, 1, "lines"))


def by_bits(spark, d) -> DataFrame:
    ship(spark)
    fine = grid_of(spark, d, "e9", 8, "lines")
    q = multi(spark, d, "e9", M.L2SQ, 1)
    return measures.bound_rows(extract("e9", spark, d), [(b, 1, "e9", fine.coarsen(8 - b), q) for b in range(2, 9)])


def _each_bits(select: str) -> str:
    parts = []
    for b in range(2, 9):
        parts.append(f"SELECT * FROM (WITH {O.grid('e9', b)}, {O.bounds('l2sq')}, {_TAU} SELECT {b}::INT AS bits, {select}) s{b}")
    return " UNION ALL ".join(parts)


@register("bound_error_by_bits", _each_bits(f"{_ERR} FROM b"))
def _(spark, d):
    return measures.bound_error(by_bits(spark, d), "bits")


@register("candidates_by_bits", _each_bits(_CAND.removeprefix("SELECT ")))
def _(spark, d):
    return measures.candidate_counts(by_bits(spark, d), K, "bits")


@register("bound_error_by_n", " UNION ALL ".join(f"SELECT * FROM (WITH {O.grid('e9')}, {O.bounds('l2sq', n)} SELECT {n}::INT AS n, {_ERR} FROM b) s{n}" for n in (1, 2, 5, 10, 20, 50, 100)))
def _(spark, d):
    ship(spark)
    g = grid_of(spark, d, "e9", 8, "lines")
    return measures.bound_error(measures.bound_rows(extract("e9", spark, d), [(8, n, "e9", g, multi(spark, d, "e9", M.L2SQ, n)) for n in (1, 2, 5, 10, 20, 50, 100)]), "n")


_SHAPES = "SELECT 8 AS bits, len(embedding)::INT AS d, len(list_filter(embedding, lambda x: abs(x::DOUBLE) >= 0.05))::INT AS d2, (vec_id % 2)::INT AS multi FROM embeddings"


@register("recommended_bits", f"SELECT bits, d, d2, multi, (greatest(1, ceil(bits + 0.5 * log2(d2::DOUBLE / d) - 1e-9)) + multi)::INT AS recommended, count(*) AS vectors FROM ({_SHAPES}) t WHERE d2 > 0 GROUP BY bits, d, d2, multi")
def _(spark, d):
    # for each vector, by the number of its dimensions and of those that are far from zero; odd ids stand for several objects
    sqlapi.register(spark)
    far = F.size(F.filter("embedding", lambda x: F.abs(x.cast("double")) >= 0.05))
    shapes = load(spark, d, "embeddings").select(F.lit(8).alias("bits"), F.size("embedding").alias("d"), far.alias("d2"), (F.col("vec_id") % 2).cast("int").alias("multi"))
    counts = shapes.where("d2 > 0").groupBy("bits", "d", "d2", "multi").agg(F.count("*").alias("vectors"))
    return counts.withColumn("recommended", F.expr("cb_recommend_bits(bits, d, d2, multi = 1)"))


@register("measure_candidates", " UNION ALL ".join(f"SELECT * FROM (WITH {O.grid('ord9', 8, t)}, {O.bounds('l2sq', 5)}, {_TAU} SELECT '{c}' AS cells, a.* FROM ({_CAND}) a) s{c}" for c, t in (("lines", False), ("tight", True))))
def _(spark, d):
    ship(spark)
    out = None
    for c in ("lines", "tight"):
        one = measures.candidate_counts(one_case(spark, d, "ord9", M.L2SQ, 5, c), K).select(F.lit(c).alias("cells"), "candidates", "minimal")
        out = one if out is None else out.unionByName(one)
    return out


@register("measure_io", f"WITH {O.grid('e64')}, {O.bounds('l2')}, {_TAU}, c AS ({_CAND}), n AS (SELECT count(*) AS n FROM embeddings) SELECT (n * 64)::BIGINT AS codes, (candidates * 64 * 8)::BIGINT AS points, (n * 64 * 8)::BIGINT AS scan FROM c, n")
def _(spark, d):
    ship(spark)
    n = load(spark, d, "embeddings").count()
    c = index_of(spark, d, ["e64"], cells="lines").candidates(multi(spark, d, "e64", M.L2, 1)).count()
    m = measures.io_model(n, 64, 8, c)
    return spark.createDataFrame([(m["codes"], m["points"], m["scan"])], "codes long, points long, scan long")


@register("measure_cpu_model", "SELECT n::INT AS n, (o * 45 * n)::BIGINT AS plain, (o * 45 + n * 45 * 256)::BIGINT AS tables FROM (SELECT count(*) AS o FROM embeddings) x, (VALUES (1), (2), (5), (10), (20), (50), (100)) t(n)")
def _(spark, d):
    o = load(spark, d, "embeddings").count()
    return spark.createDataFrame([(n, *measures.cpu_model(o, 45, 8, n).values()) for n in (1, 2, 5, 10, 20, 50, 100)], "n int, plain long, tables long")


@register("measure_abort_depth", f"WITH {O.grid('e45')}, {O.bounds('l2', 5)}, {_TAU}, pre AS (SELECT object_id, qobj, sum(lb / 5) OVER (PARTITION BY object_id ORDER BY qobj) AS part FROM pb) SELECT object_id, coalesce(min(qobj) FILTER (WHERE part > {O.SAFE.format(x='tau')}), 5)::BIGINT AS depth FROM pre, tau GROUP BY object_id")
def _(spark, d):
    from dataclasses import replace

    q = multi(spark, d, "e45", M.L2, 5)
    index = index_of(spark, d, ["e45"], cells="lines")
    tau = kth_upper(index.bounds(q, None), K)
    parts = None
    for i, o in enumerate(q.objects):
        one = index.bounds(replace(q, objects=(o,)), None).select("object_id", F.lit(i + 1).alias("qobj"), (F.col("lb") / 5).alias("x"))
        parts = one if parts is None else parts.unionByName(one)
    run = parts.withColumn("part", F.sum("x").over(Window.partitionBy("object_id").orderBy("qobj"))).join(F.broadcast(tau))
    return run.groupBy("object_id").agg(F.coalesce(F.min(F.when(F.col("part") > safe(F.col("tau")), F.col("qobj"))), F.lit(5)).cast("long").alias("depth"))


def _sweep(feature: str, cases: list[tuple[str, int]], tight: bool = True) -> str:
    return " UNION ALL ".join(f"SELECT * FROM (WITH {O.grid(f, 8, tight)}, {O.bounds('l2sq', n)}, {_TAU} SELECT '{f}' AS feature, {n}::INT AS n, a.* FROM ({_CAND}) a) s{f}_{n}" for f, n in cases)


_NS = (1, 2, 5, 10, 20, 50, 100)


@register("sweep_n", _sweep("e45", [("e45", n) for n in _NS]))
def _(spark, d):
    ship(spark)
    g = grid_of(spark, d, "e45")
    rows = measures.bound_rows(extract("e45", spark, d), [(8, n, "e45", g, multi(spark, d, "e45", M.L2SQ, n)) for n in _NS])
    return measures.candidate_counts(rows, K, "n").select(F.lit("e45").alias("feature"), "n", "candidates", "minimal")


@register("sweep_dims", _sweep("", [(f, 5) for f in ("e9", "e30", "e45", "e64")]))
def _(spark, d):
    ship(spark)
    out = None
    for f in ("e9", "e30", "e45", "e64"):
        one = measures.candidate_counts(one_case(spark, d, f, M.L2SQ, 5, "tight"), K, "n").select(F.lit(f).alias("feature"), "n", "candidates", "minimal")
        out = one if out is None else out.unionByName(one)
    return out


@register("sweep_objects", f"WITH {O.grid('ord9', 8, True)}, {O.bounds('l2sq', 5)}, m AS (SELECT m, b.* FROM b, (VALUES (1), (2), (4), (8)) t(m) WHERE object_id % m = 0), r AS (SELECT *, row_number() OVER (PARTITION BY m ORDER BY ub) AS u, row_number() OVER (PARTITION BY m ORDER BY distance) AS t FROM m), l AS (SELECT m, max(ub) FILTER (WHERE u <= {K}) AS tau, max(distance) FILTER (WHERE t <= {K}) AS kth FROM r GROUP BY m) SELECT m::INT AS one_in, count(*) AS objects, count(*) FILTER (WHERE lb <= {O.SAFE.format(x='tau')}) AS candidates, count(*) FILTER (WHERE lb <= {O.SAFE.format(x='kth')}) AS minimal FROM m JOIN l USING (m) GROUP BY m")
def _(spark, d):
    # growth with the number of objects: every object, every second, fourth and eighth, under the same cells
    ship(spark)
    rows = one_case(spark, d, "ord9", M.L2SQ, 5, "tight").withColumn("one_in", F.explode(F.array(*map(F.lit, (1, 2, 4, 8))))).where("object_id % one_in = 0")
    found = measures.candidate_counts(rows, K, "one_in").join(rows.groupBy("one_in").agg(F.count("*").alias("objects")), "one_in")
    return found.select("one_in", "objects", "candidates", "minimal")


# ------------------------------------------------------------------ 2.8 baselines
@register("scan_knn_complex", pair_sql("e30", "e9", 3, _AVG2, "max"))
def _(spark, d):
    return rounded(scan_knn(vectors_of(spark, d, ["e30", "e9"]), pair_query(spark, d, "e30", "e9", 3, AVG, AND)))


_P = O.positions(["e45"], ["l2sq"], 5, "avg")
_DEPTH = f"dp AS (SELECT max(most) AS depth FROM (SELECT most FROM g ORDER BY most LIMIT {K}) x)"
_A0COST = "SELECT depth::BIGINT AS depth, (depth * {t})::BIGINT AS sorted_accesses, (SELECT count(*) FROM r JOIN g USING (object_id) WHERE least <= depth AND pos > depth) AS random_accesses, (SELECT count(*) FROM g WHERE least <= depth) AS seen FROM dp"


@register("a0_answers", f"WITH {_P} " + O.ranked("SELECT object_id, distance FROM g"))
def _(spark, d):
    return rounded(ranked.a0(vectors_of(spark, d, ["e45"]), multi(spark, d, "e45", M.L2SQ, 5))[0])


@register("a0_costs", f"WITH {_P}, {_DEPTH} " + _A0COST.format(t=5))
def _(spark, d):
    return ranked.a0(vectors_of(spark, d, ["e45"]), multi(spark, d, "e45", M.L2SQ, 5))[1]


@register("a0_multifeature", f"WITH {O.positions(['e30', 'e9'], ['l2', 'l2'], 1, 'avg')}, {_DEPTH} " + _A0COST.format(t=2))
def _(spark, d):
    a, b = points(spark, d, "e30", 1)[0], points(spark, d, "e9", 1)[0]
    q = ComplexQuery((RefObject((FeatureTerm("e30", tuple(a), M.L2), FeatureTerm("e9", tuple(b), M.L2))),), k=K)
    return ranked.a0(vectors_of(spark, d, ["e30", "e9"]), q)[1]


_TH = f"WITH {_P}, st AS (SELECT pos AS depth, avg(x) AS bound FROM r GROUP BY pos), fr AS (SELECT object_id, greatest(least, (SELECT min(depth) FROM st WHERE bound >= g.distance)) AS from_ FROM g), dp AS (SELECT max(from_) AS depth FROM (SELECT from_ FROM fr WHERE from_ IS NOT NULL ORDER BY from_ LIMIT {K}) x)"


@register("threshold_answers", f"WITH {_P} " + O.ranked("SELECT object_id, distance FROM g"))
def _(spark, d):
    return rounded(ranked.threshold(vectors_of(spark, d, ["e45"]), multi(spark, d, "e45", M.L2SQ, 5))[0])


@register("threshold_costs", _TH + " SELECT depth::BIGINT AS depth, (depth * 5)::BIGINT AS sorted_accesses, (SELECT count(*) FROM g WHERE least <= depth) AS seen FROM dp")
def _(spark, d):
    return ranked.threshold(vectors_of(spark, d, ["e45"]), multi(spark, d, "e45", M.L2SQ, 5))[1]


@register("adaptive_answers", O.knn("e45", "l2sq", 5))
def _(spark, d):
    return rounded(ranked.adaptive(vectors_of(spark, d, ["e45"]), multi(spark, d, "e45", M.L2SQ, 5), batch=100)[0])


for _kind, _key in (("box", "leaf_box_knn"), ("box_ball", "leaf_boxball_knn"), ("ball", "leaf_ball_knn")):

    @register(_key, O.knn("ord9", "l2sq", 2))
    def _(spark, d, kind=_kind):
        index = leaves.LeafIndex.build(extract("ord9", spark, d), "ord9", kind)
        return rounded(index.knn(multi(spark, d, "ord9", M.L2SQ, 2))[0])


@register("a0_indexed_answers", O.knn("e45", "l2sq", 2))
def _(spark, d):
    return rounded(ranked.indexed(index_of(spark, d, ["e45"]), multi(spark, d, "e45", M.L2SQ, 2))[0])


@register("leaf_boxball_abort_knn", O.knn("ord9", "l2sq", 5))
def _(spark, d):
    index = leaves.LeafIndex.build(extract("ord9", spark, d), "ord9", "box_ball")
    return rounded(index.knn(multi(spark, d, "ord9", M.L2SQ, 5), abort=True)[0])


def _packed(feature: str, dims: int) -> str:
    """CTEs up to ``boxes`` (leaf, dim, lo, hi): leaves cut evenly by the first dimensions in turn."""
    page = leaves.PAGE_BYTES // (8 * dims + 8)
    parts = [f"{O.features(feature)}, c0 AS (SELECT ceil(count(*) / {page}.0) AS leaves FROM f), c1 AS (SELECT leaves, least({dims}, greatest(1, ceil(log2(leaves))), 6)::INT AS cuts FROM c0), c AS (SELECT cuts, ceil(pow(leaves, 1.0 / cuts))::BIGINT AS per FROM c1), t0 AS (SELECT object_id, vec, 0::BIGINT AS leaf FROM f)"]
    for j in range(6):
        parts.append(f"w{j} AS (SELECT t{j}.*, cuts, per, row_number() OVER (PARTITION BY leaf ORDER BY vec[{j + 1}], object_id) - 1 AS pl, count(*) OVER (PARTITION BY leaf) AS size FROM t{j}, c), h{j} AS (SELECT *, size // per AS small, size % per AS larger, (size % per) * (size // per + 1) AS head FROM w{j}), t{j + 1} AS (SELECT object_id, vec, CASE WHEN {j} < cuts THEN leaf * per + CASE WHEN pl < head THEN pl // (small + 1) ELSE larger + (pl - head) // greatest(small, 1) END ELSE leaf END AS leaf FROM h{j})")
    return ", ".join(parts) + ", boxes AS (SELECT leaf, dim, min(v) AS lo, max(v) AS hi FROM (SELECT leaf, unnest(vec) AS v, generate_subscripts(vec, 1) AS dim FROM t6) x GROUP BY leaf, dim)"


def _visited(n: int) -> str:
    """CTEs ``kth``, and ``lv`` (leaf, lb), for n reference objects under the average of squared L2."""
    return f"{O.REFS.format(n=n)}, kth AS (SELECT max(distance) AS kth FROM (SELECT avg({O.dist('l2sq')}) AS distance FROM f, refs GROUP BY f.object_id ORDER BY 1 LIMIT {K}) x), lv AS (SELECT leaf, avg(x) AS lb FROM (SELECT leaf, qobj, sum(greatest(lo - q[dim], q[dim] - hi, 0) ** 2) AS x FROM boxes, refs GROUP BY leaf, qobj) y GROUP BY leaf)"


def leaf_case(spark, d, n: int, index: leaves.LeafIndex | None = None) -> tuple[leaves.LeafIndex, ComplexQuery, float]:
    ship(spark)
    q = multi(spark, d, "ord9", M.L2SQ, n)
    rows = extract("ord9", spark, d)
    kth = rows.select(q.column({"ord9": F.col("vec")}).alias("x")).orderBy("x").limit(K).agg(F.max("x")).first()[0]
    return index or leaves.LeafIndex.build(rows, "ord9", "box"), q, kth


@register("leaf_box_pages", " UNION ALL ".join(f"SELECT * FROM (WITH {_packed('ord9', 9)}, {_visited(n)} SELECT {n}::INT AS n, (SELECT count(*) FROM lv, kth WHERE lb <= {O.SAFE.format(x='kth')}) AS pages_read, (SELECT count(*) FROM lv) AS pages) s{n}" for n in (1, 2, 5)))
def _(spark, d):
    rows, index = [], None
    for n in (1, 2, 5):
        index, q, kth = leaf_case(spark, d, n, index)
        index.regions = index.regions.persist()  # asked six times
        rows.append((n, index.pages(q, kth), index.regions.count()))
    index.regions.unpersist()
    return spark.createDataFrame(rows, "n int, pages_read long, pages long")


@register("measure_leaf_abort", f"WITH {_packed('ord9', 9)}, {_visited(5)}, o AS (SELECT object_id, vec FROM t6 JOIN lv USING (leaf), kth WHERE lb <= {O.SAFE.format(x='kth')}), p AS (SELECT object_id, qobj, sum(x / 5) OVER (PARTITION BY object_id ORDER BY qobj) AS part FROM (SELECT object_id, qobj, {O.dist('l2sq')} AS x FROM o, refs) y), g AS (SELECT object_id, coalesce(min(qobj) FILTER (WHERE part > {O.SAFE.format(x='kth')}), 5) AS depth FROM p, kth GROUP BY object_id) SELECT count(*) AS objects, sum(depth)::BIGINT AS terms, (count(*) * 5)::BIGINT AS all_terms FROM g")
def _(spark, d):
    index, q, kth = leaf_case(spark, d, 5)
    visited = index.leaf_bounds(q).where(F.col("lb") <= safe(F.lit(kth))).select("leaf_id")
    rows = leaves.aborted(q, "ord9", index.members.join(visited, "leaf_id", "left_semi"), kth + abs(kth) * 1e-12 + 1e-12)
    return rows.agg(F.count("*").alias("objects"), F.sum("terms").alias("terms"), (F.count("*") * 5).alias("all_terms"))


# feedback: quality labels as judgements on the text features of documents
_JUDGED = f"{O.features('txt32')}, j AS (SELECT doc_id AS object_id, quality AS rel FROM labels), q0 AS (SELECT vec AS q FROM f ORDER BY md5(object_id::VARCHAR) LIMIT 1), v AS (SELECT object_id, unnest(vec) AS v, generate_subscripts(vec, 1) - 1 AS dim FROM f)"


def judged(spark, d) -> DataFrame:
    return load(spark, d, "labels").select(F.col("doc_id").alias("object_id"), F.lit("txt32").alias("feature"), F.col("quality").alias("rel"), F.lit(1.0).alias("weight"))


@register("feedback_centroid", f"WITH {_JUDGED}, m AS (SELECT dim, avg(v) FILTER (WHERE rel > 0) AS g, avg(v) FILTER (WHERE rel <= 0) AS b FROM v JOIN j USING (object_id) GROUP BY dim) SELECT dim::INT AS dim, round(1.0 * q[dim + 1] + 0.75 * coalesce(g, 0) - 0.25 * coalesce(b, 0), 6) AS value FROM m, q0")
def _(spark, d):
    return feedback.centroid_shift(extract("txt32", spark, d), judged(spark, d), points(spark, d, "txt32", 1)[0]).select("dim", r6("value", "value"))


@register("feedback_expand_knn", f"WITH {_JUDGED}, rr AS (SELECT vec AS q FROM f JOIN j USING (object_id) WHERE rel > 0) " + O.ranked(f"SELECT f.object_id, avg({O.dist('l2sq')}) AS distance FROM f, rr GROUP BY f.object_id"))
def _(spark, d):
    q, spread = feedback.expand_all(extract("txt32", spark, d), judged(spark, d), "txt32", K)
    return rounded(index_of(spark, d, ["txt32"]).knn(q).withColumn("distance", F.col("distance") + spread))


_ROUND = f"WITH {_JUDGED}, a1 AS (SELECT object_id, vec FROM (SELECT object_id, vec, rank() OVER (ORDER BY {O.dist('l2sq')}) AS rnk FROM f, q0) t WHERE rnk <= {K}), rr AS (SELECT q FROM q0 UNION ALL SELECT vec AS q FROM a1 JOIN j USING (object_id) WHERE rel > 0) "


@register("feedback_round", _ROUND + O.ranked(f"SELECT f.object_id, avg({O.dist('l2sq')}) AS distance FROM f, rr GROUP BY f.object_id"))
def _(spark, d):
    # a round: the answers are judged, and those found relevant join the first reference object
    index, start = index_of(spark, d, ["txt32"]), multi(spark, d, "txt32", M.L2SQ, 1)
    answers = index.knn(start).select("object_id")  # few
    good = feedback.expand(extract("txt32", spark, d), judged(spark, d).join(F.broadcast(answers), "object_id", "left_semi"), "txt32", M.L2SQ, K) if judged(spark, d).where("rel > 0").join(answers, "object_id").count() else None
    points_ = [start.objects[0].terms[0].point, *([o.terms[0].point for o in good.objects] if good else [])]
    return rounded(index.knn(multi_object("txt32", points_, M.L2SQ, k=K)))


@register("feedback_prune_knn", pair_sql("e64", "e9", 3, "x", "avg"))
def _(spark, d):
    q = feedback.without_features(pair_query(spark, d, "e64", "e9", 3), {"e9"})
    return rounded(CellBoundIndex(vectors_of(spark, d, ["e64", "e9"]).join(index_of(spark, d, ["e64"]).coded.select("object_id", "c_e64"), "object_id"), index_of(spark, d, ["e64"]).grids).knn(q))


@register("feedback_add_knn", pair_sql("e30", "e9", 2, _AVG2, "avg"))
def _(spark, d):
    whole = pair_query(spark, d, "e30", "e9", 2)
    less = feedback.without_features(whole, {"e9"})
    more = feedback.with_feature(less, {i: RefObject((o.terms[1],)) for i, o in enumerate(whole.objects)})
    return rounded(index_of(spark, d, ["e30", "e9"]).knn(more))


@register("feedback_reweight", f"WITH {_JUDGED}, s AS (SELECT dim, 1 / greatest(stddev_pop(v), 1e-9) AS inv FROM v JOIN j USING (object_id) WHERE rel > 0 GROUP BY dim) SELECT dim::INT AS dim, round(inv / (SELECT sum(inv) FROM s), 6) AS weight FROM s")
def _(spark, d):
    return feedback.reweight(extract("txt32", spark, d), judged(spark, d)).select("dim", r6("weight", "weight"))


# ------------------------------------------------------------------ 2.11-2.12 sources, filters
@register("scan_embeddings", "SELECT vec_id, label, round(list_sum(CAST(embedding AS DOUBLE[])), 6) AS total FROM embeddings")
def _(spark, d):
    return load(spark, d, "embeddings").select("vec_id", "label", r6(F.aggregate(F.col("embedding").cast("array<double>"), F.lit(0.0), lambda a, x: a + x), "total"))


for _f in FEATURES:

    # of the sparse ones only what isn't zero
    _some, _v = (" WHERE v <> 0", "v + 1e-9") if _f in ("signs96", "hash128", "hash560") else ("", "v")  # shares of powers of two would end in a five

    @register(f"features_{_f}", f"SELECT object_id, dim::INT AS dim, round({_v}, 5) AS v FROM (SELECT object_id, unnest(vec) AS v, generate_subscripts(vec, 1) - 1 AS dim FROM ({sql(_f)}) t) u{_some}")
    def _(spark, d, f=_f, some=_some, v=_v):
        rows = G.values_by_dim(extract(f, spark, d))
        return (rows.where("v <> 0") if some else rows).select("object_id", "dim", F.round(F.expr(v.replace("1e-9", "1e-9D")), 5).alias("v"))


@register("knn_hash560", O.knn("hash560", "l1"))
def _(spark, d):
    return rounded(index_of(spark, d, ["hash560"]).knn(multi(spark, d, "hash560", M.L1, 1)))


@register("complex_many_dims", pair_sql("hash560", "signs96", 3, _AVG2, "avg", "l1"))
def _(spark, d):
    return rounded(index_of(spark, d, ["hash560", "signs96"]).knn(pair_query(spark, d, "hash560", "signs96", 3, metric=M.L1)))


@register("agg_distinct_approx", "SELECT event_type, TRUE AS within FROM events GROUP BY event_type")
def _(spark, d):
    # the sketch's count within a tenth of the exact one
    e = load(spark, d, "events").groupBy("event_type").agg(F.approx_count_distinct("user_id", 0.02).alias("a"), F.count_distinct("user_id").alias("n"))
    return e.select("event_type", (F.abs(F.col("a") - F.col("n")) <= F.col("n") / 10).alias("within"))


@register("proj_cast_vector", "SELECT vec_id AS object_id, round(CAST(embedding[1] AS DOUBLE), 6) AS first, round(CAST(embedding[64] AS DOUBLE), 6) AS last, len(embedding)::INT AS d FROM embeddings")
def _(spark, d):
    v = F.col("embedding").cast("array<double>")
    return load(spark, d, "embeddings").select(F.col("vec_id").alias("object_id"), r6(v[0], "first"), r6(F.element_at(v, -1), "last"), F.size("embedding").alias("d"))


@register("knn_where_label", O.knn("e64", "l2", where="JOIN embeddings e ON e.vec_id = f.object_id WHERE e.label = 3").replace("FROM f, refs JOIN", "FROM refs, f JOIN"))
def _(spark, d):
    labels = load(spark, d, "embeddings").select(F.col("vec_id").alias("object_id"), "label")
    return rounded(index_of(spark, d, ["e64"], attributes=labels).knn(multi(spark, d, "e64", M.L2, 1), where=F.col("label") == 3))


@register("knn_where_lang", O.knn("txt32", "l2", where="JOIN documents e ON e.doc_id = f.object_id WHERE e.lang = 'de'").replace("FROM f, refs JOIN", "FROM refs, f JOIN"))
def _(spark, d):
    langs = load(spark, d, "documents").select(F.col("doc_id").alias("object_id"), "lang")
    return rounded(index_of(spark, d, ["txt32"], attributes=langs).knn(multi(spark, d, "txt32", M.L2, 1), where=F.col("lang") == "de"))


@register("range_l2", f"WITH {O.features('e9')}, {O.REFS.format(n=1)} SELECT object_id, round(distance, 6) AS distance FROM (SELECT object_id, {O.dist('l2')} AS distance FROM f, refs) t WHERE distance <= 0.4")
def _(spark, d):
    return index_of(spark, d, ["e9"]).range_query(multi(spark, d, "e9", M.L2, 1), 0.4).select("object_id", r6("distance", "distance"))


@register("range_and", f"WITH {O.features('e9')}, {O.REFS.format(n=3)} SELECT object_id, round(distance, 6) AS distance FROM (SELECT object_id, max({O.dist('l2')}) AS distance FROM f, refs GROUP BY object_id) t WHERE distance <= 0.6")
def _(spark, d):
    return index_of(spark, d, ["e9"]).range_query(multi(spark, d, "e9", M.L2, 3, AND), 0.6).select("object_id", r6("distance", "distance"))


@register("pred_mix", "SELECT p_partkey, CASE WHEN p_size BETWEEN 10 AND 20 THEN 'mid' ELSE 'other' END AS band, coalesce(nullif(p_brand, 'Brand#11'), 'none') AS brand FROM part WHERE p_retailprice > 1000 AND (p_brand LIKE '%3%' OR p_size IN (1, 2, 3))")
def _(spark, d):
    p = load(spark, d, "part").where((F.col("p_retailprice") > 1000) & (F.col("p_brand").like("%3%") | F.col("p_size").isin(1, 2, 3)))
    return p.select("p_partkey", F.when(F.col("p_size").between(10, 20), "mid").otherwise("other").alias("band"), F.coalesce(F.nullif(F.col("p_brand"), F.lit("Brand#11")), F.lit("none")).alias("brand"))


# ------------------------------------------------------------------ 2.13 joins
@register("knn_exclude_refs", f"WITH {O.features('e64')}, {O.REFS.format(n=5)} " + O.ranked(f"SELECT object_id, avg(x) AS distance FROM (SELECT f.object_id, {O.dist('l2')} AS x FROM f, refs WHERE f.object_id NOT IN (SELECT ref_id FROM refs)) t GROUP BY object_id"))
def _(spark, d):
    ids = extract("e64", spark, d).orderBy(F.md5(F.col("object_id").cast("string"))).limit(5).select("object_id")
    index = index_of(spark, d, ["e64"])
    return rounded(CellBoundIndex(index.coded.join(F.broadcast(ids), "object_id", "left_anti"), index.grids).knn(multi(spark, d, "e64", M.L2, 5)))


@register("a0_progressive_join", O.knn("e45", "l2sq", 2))
def _(spark, d):
    return rounded(ranked.progressive(vectors_of(spark, d, ["e45"]), multi(spark, d, "e45", M.L2SQ, 2))[0])


@register("join_customer_nation", "SELECT n_name, r_name, count(*) AS customers, round(sum(round(c_acctbal * 100)::BIGINT)::DOUBLE / 100, 2) AS balance FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY n_name, r_name")
def _(spark, d):
    c, n, r = load(spark, d, "customer"), load(spark, d, "nation"), load(spark, d, "region")
    j = c.join(F.broadcast(n.join(F.broadcast(r), n["n_regionkey"] == r["r_regionkey"])), c["c_nationkey"] == n["n_nationkey"])
    return j.groupBy("n_name", "r_name").agg(F.count("*").alias("customers"), F.round(F.sum(F.round(F.col("c_acctbal") * 100).cast("long")).cast("double") / 100, 2).alias("balance"))


_BENCH = "SELECT item_id, {v} AS q FROM benchmark"


@register("knn_join_benchmark_docs", f"WITH {O.features('txt32')}, b AS ({_BENCH.format(v=text_vec_sql('text'))}) SELECT query_id, object_id, round(distance, 6) AS distance, rnk FROM (SELECT item_id AS query_id, object_id, {O.dist('l2sq')} AS distance, rank() OVER (PARTITION BY item_id ORDER BY {O.dist('l2sq')}) AS rnk FROM f, b) t WHERE rnk <= 3")
def _(spark, d):
    rows = load(spark, d, "benchmark").select(F.col("item_id").alias("query_id"), text_vec(F.col("text")).alias("vec"))
    return knn_join(index_of(spark, d, ["txt32"]), rows, "txt32", M.L2SQ, 3).select("query_id", "object_id", r6("distance", "distance"), "rnk")


@register("dist_join_embeddings", f"WITH {O.features('e9')} SELECT a.object_id AS a, b.object_id AS b, round({O.dist('l2', 'a.vec', 'b.vec')}, 6) AS distance FROM f a JOIN f b ON a.object_id < b.object_id WHERE {O.dist('l2', 'a.vec', 'b.vec')} <= 0.18")
def _(spark, d):
    ship(spark)
    return radius_join(extract("e9", spark, d), 0.18).select("a", "b", r6("distance", "distance"))


@register("encode_by_range_join", f"WITH {O.grid('e9', 4)} SELECT object_id, dim::INT AS dim, code::INT AS code FROM cells")
def _(spark, d):
    rows = extract("e9", spark, d)
    return G.encode_by_range_join(rows, G.grid_lines(rows, 4), 4).select("object_id", "dim", "code")


@register("asof_user_profile", "SELECT event_id, (SELECT max(p.ts) FROM events p WHERE p.user_id = e.user_id AND p.event_type = 'signup' AND p.ts <= e.ts)::VARCHAR AS signup_ts FROM events e WHERE event_type = 'purchase'")
def _(spark, d):
    e = load(spark, d, "events")
    w = Window.partitionBy("user_id").orderBy("ts").rangeBetween(Window.unboundedPreceding, 0)
    last = F.last(F.when(F.col("event_type") == "signup", F.col("ts")), ignorenulls=True).over(w)
    return e.withColumn("s", last).where("event_type = 'purchase'").select("event_id", F.regexp_replace(F.col("s").cast("string"), "$", "").alias("signup_ts"))


# ------------------------------------------------------------------ 2.14-2.17
@register("dim_stats", f"WITH v AS (SELECT unnest(vec) AS v, generate_subscripts(vec, 1) - 1 AS dim FROM ({sql('e64')}) f) SELECT dim::INT AS dim, round(avg(v), 6) AS mean, round(stddev_pop(v), 6) AS sd, round(min(v), 6) AS lo, round(max(v), 6) AS hi FROM v GROUP BY dim")
def _(spark, d):
    return G.values_by_dim(extract("e64", spark, d)).groupBy("dim").agg(r6(F.avg("v"), "mean"), r6(F.stddev_pop("v"), "sd"), r6(F.min("v"), "lo"), r6(F.max("v"), "hi"))


@register("cells_distinct", f"WITH {O.grid('e9', 4)} SELECT dim::INT AS dim, count(DISTINCT code) AS cells FROM cells GROUP BY dim")
def _(spark, d):
    rows = coded_native(spark, d, "e9", 4).select(F.posexplode("codes").alias("dim", "code"))
    return rows.groupBy("dim").agg(F.countDistinct("code").alias("cells"))


_REPORT = "SELECT {g} AS event_type, {h} AS hour, count(*) AS n FROM (SELECT event_type, hour(ts)::INT AS hour FROM events) e GROUP BY {how}"


def report(spark, d) -> DataFrame:
    return load(spark, d, "events").select("event_type", F.hour("ts").alias("hour"))


@register("report_cube", _REPORT.format(g="event_type", h="hour", how="CUBE (event_type, hour)"))
def _(spark, d):
    return report(spark, d).cube("event_type", "hour").agg(F.count("*").alias("n"))


@register("report_rollup", _REPORT.format(g="event_type", h="hour", how="ROLLUP (event_type, hour)"))
def _(spark, d):
    return report(spark, d).rollup("event_type", "hour").agg(F.count("*").alias("n"))


@register("report_grouping_sets", _REPORT.format(g="event_type", h="hour", how="GROUPING SETS ((event_type), (hour), ())"))
def _(spark, d):
    return report(spark, d).groupingSets([["event_type"], ["hour"], []], "event_type", "hour").agg(F.count("*").alias("n"))


@register("label_centroids", "SELECT label, dim::INT AS dim, round(avg(v), 6) AS mean FROM (SELECT label, unnest(CAST(embedding AS DOUBLE[])) AS v, generate_subscripts(embedding, 1) - 1 AS dim FROM embeddings) t GROUP BY label, dim")
def _(spark, d):
    rows = load(spark, d, "embeddings").select("label", F.posexplode(F.col("embedding").cast("array<double>")).alias("dim", "v"))
    return rows.groupBy("label", "dim").agg(r6(F.avg("v"), "mean"))


@register("nearest_ref", f"WITH {O.features('e64')}, {O.REFS.format(n=5)} SELECT object_id, arg_min(qobj, x)::BIGINT AS nearest, round(min(x), 6) AS distance FROM (SELECT f.object_id, qobj, {O.dist('l2')} AS x FROM f, refs) t GROUP BY object_id")
def _(spark, d):
    ps = points(spark, d, "e64", 5)
    rows = extract("e64", spark, d).select("object_id", F.explode(F.array(*[F.struct(F.lit(i + 1).cast("long").alias("qobj"), M.L2.column(F.col("vec"), p).alias("x")) for i, p in enumerate(ps)])).alias("s"))
    return rows.groupBy("object_id").agg(F.min_by("s.qobj", "s.x").alias("nearest"), r6(F.min("s.x"), "distance"))


@register("topk_per_label", f"WITH {O.features('e64')}, {O.REFS.format(n=1)} SELECT label, object_id, rnk FROM (SELECT label, object_id, rank() OVER (PARTITION BY label ORDER BY {O.dist('l2')}) AS rnk FROM f JOIN embeddings e ON e.vec_id = f.object_id, refs) t WHERE rnk <= 3")
def _(spark, d):
    q = points(spark, d, "e64", 1)[0]
    rows = load(spark, d, "embeddings").select(F.col("vec_id").alias("object_id"), "label", M.L2.column(F.col("embedding").cast("array<double>"), q).alias("distance"))
    return answer_set(rows, 3, by=["label"]).select("label", "object_id", "rnk")


@register("win_rank_variants", "SELECT p_partkey, rank() OVER w AS rk, dense_rank() OVER w AS dr, row_number() OVER (ORDER BY p_size, p_partkey) AS rn, round(percent_rank() OVER w, 6) AS pr, round(cume_dist() OVER w, 6) AS cd, ntile(8) OVER (ORDER BY p_size, p_partkey)::BIGINT AS nt FROM part WINDOW w AS (ORDER BY p_size)")
def _(spark, d):
    w, u = Window.orderBy("p_size"), Window.orderBy("p_size", "p_partkey")
    return load(spark, d, "part").select("p_partkey", F.rank().over(w).cast("long").alias("rk"), F.dense_rank().over(w).cast("long").alias("dr"), F.row_number().over(u).cast("long").alias("rn"), r6(F.percent_rank().over(w), "pr"), r6(F.cume_dist().over(w), "cd"), F.ntile(8).over(u).cast("long").alias("nt"))


_SRC = f"WITH {O.features('e45')}, {O.REFS.format(n=2)}, r AS (SELECT qobj::INT AS src, object_id, x, row_number() OVER (PARTITION BY qobj ORDER BY x, object_id) AS pos FROM (SELECT f.object_id, qobj, {O.dist('l2')} AS x FROM f, refs) t)"


def two_sources(spark, d) -> DataFrame:
    return ranked.sources(vectors_of(spark, d, ["e45"]), multi(spark, d, "e45", M.L2, 2)).withColumn("src", F.col("src") + 1)


@register("source_slopes", _SRC + " SELECT src, pos, round(x - first_value(x) OVER (PARTITION BY src ORDER BY pos ROWS BETWEEN 10 PRECEDING AND CURRENT ROW), 6) AS slope FROM r")
def _(spark, d):
    w = Window.partitionBy("src").orderBy("pos").rowsBetween(-10, 0)
    return two_sources(spark, d).select("src", "pos", r6(F.col("distance") - F.first("distance").over(w), "slope"))


@register("neighbours_within", _SRC + " SELECT src, object_id, count(*) OVER (PARTITION BY src ORDER BY x RANGE BETWEEN 0.02 PRECEDING AND 0.02 FOLLOWING) AS n FROM r")
def _(spark, d):
    return two_sources(spark, d).selectExpr("src", "object_id", "count(*) OVER (PARTITION BY src ORDER BY distance RANGE BETWEEN 0.02D PRECEDING AND 0.02D FOLLOWING) AS n")


@register("inspect_stop_row", f"WITH {O.grid('e64')}, {O.bounds('l2')}, o AS (SELECT object_id, lb, row_number() OVER (ORDER BY lb, object_id) AS pos, lead(lb) OVER (ORDER BY lb, object_id) AS next_lb FROM b), {_TAU} SELECT min(pos) AS stop_at FROM o, kth WHERE next_lb > {O.SAFE.format(x='kth')}")
def _(spark, d):
    rows = one_case(spark, d, "e64", M.L2, 1, "lines")
    w = Window.orderBy("lb", "object_id")
    kth = rows.orderBy("distance").limit(K).agg(F.max("distance").alias("kth"))
    o = rows.select(F.row_number().over(w).cast("long").alias("pos"), F.lead("lb").over(w).alias("next_lb")).join(F.broadcast(kth))
    return o.where(F.col("next_lb") > safe(F.col("kth"))).agg(F.min("pos").alias("stop_at"))


@register("kth_upper_bound", f"WITH {O.grid('e64')}, {O.bounds('l2')}, {_TAU} SELECT round(tau, 6) AS tau FROM tau")
def _(spark, d):
    return kth_upper(index_of(spark, d, ["e64"], cells="lines").bounds(multi(spark, d, "e64", M.L2, 1), K), K).select(r6("tau", "tau"))


@register("knn_page2", f"WITH {O.features('e64')}, {O.REFS.format(n=1)} SELECT object_id, round({O.dist('l2')}, 6) AS distance FROM f, refs ORDER BY {O.dist('l2')}, object_id LIMIT 10 OFFSET 10")
def _(spark, d):
    rows = extract("e64", spark, d).select("object_id", M.L2.column(F.col("vec"), points(spark, d, "e64", 1)[0]).alias("x"))
    return rows.orderBy("x", "object_id").offset(10).limit(10).select("object_id", r6("x", "distance"))


@register("union_sources", _SRC + " SELECT src, object_id, pos FROM r WHERE pos <= 20")
def _(spark, d):
    v = vectors_of(spark, d, ["e45"])
    parts = [v.select(F.lit(i + 1).alias("src"), "object_id", M.L2.column(F.col("v_e45"), p).alias("x")).orderBy("x", "object_id").limit(20) for i, p in enumerate(points(spark, d, "e45", 2))]
    return parts[0].unionByName(parts[1]).select("src", "object_id", F.row_number().over(Window.partitionBy("src").orderBy("x", "object_id")).cast("long").alias("pos"))


@register("a0_intersection", _SRC + " SELECT object_id FROM r WHERE src = 1 AND pos <= 100 INTERSECT SELECT object_id FROM r WHERE src = 2 AND pos <= 100")
def _(spark, d):
    r = two_sources(spark, d).where("pos <= 100")
    return r.where("src = 1").select("object_id").intersect(r.where("src = 2").select("object_id"))


@register("false_candidates", f"WITH {O.grid('e64')}, {O.bounds('l2')}, {_TAU} SELECT object_id FROM b, tau WHERE lb <= {O.SAFE.format(x='tau')} EXCEPT ALL SELECT object_id FROM (SELECT object_id, rank() OVER (ORDER BY distance) AS rnk FROM b) t WHERE rnk <= {K}")
def _(spark, d):
    q = multi(spark, d, "e64", M.L2, 1)
    index = index_of(spark, d, ["e64"], cells="lines")
    return index.candidates(q).select("object_id").exceptAll(index.knn(q).select("object_id"))


@register("distinct_texts", "SELECT lang, count(*) AS texts FROM (SELECT DISTINCT lang, text FROM documents) t GROUP BY lang")
def _(spark, d):
    return load(spark, d, "documents").select("lang", "text").distinct().groupBy("lang").agg(F.count("*").alias("texts"))


@register("array_kit", "SELECT vec_id, len(list_filter(e, lambda x: x > 0.1)) AS big, round(list_max(e), 6) AS hi, round(list_min(e), 6) AS lo, round(list_sum(e[1:8]), 6) AS head FROM (SELECT vec_id, CAST(embedding AS DOUBLE[]) AS e FROM embeddings) t")
def _(spark, d):
    e = F.col("e")
    return load(spark, d, "embeddings").select("vec_id", F.col("embedding").cast("array<double>").alias("e")).select("vec_id", F.size(F.filter(e, lambda x: x > 0.1)).cast("long").alias("big"), r6(F.array_max(e), "hi"), r6(F.array_min(e), "lo"), r6(F.aggregate(F.slice(e, 1, 8), F.lit(0.0), lambda a, x: a + x), "head"))


@register("doc_char_map", "SELECT doc_id, ch, count(*) AS n FROM (SELECT doc_id, unnest(string_split(lower(text), '')) AS ch FROM documents) t WHERE ch IN ('a', 'e', 'i', 'o', 'u') GROUP BY doc_id, ch")
def _(spark, d):
    low = F.lower("text")
    m = F.map_from_arrays(F.array(*[F.lit(c) for c in "aeiou"]), F.array(*[(F.length(low) - F.length(F.replace(low, F.lit(c), F.lit("")))).cast("long") for c in "aeiou"]))
    return load(spark, d, "documents").select("doc_id", F.explode(F.map_filter(m, lambda k, v: v > 0)).alias("ch", "n"))


@register("props_k", "SELECT event_id, CAST(json_extract_string(props, '$.k') AS BIGINT) AS k FROM events")
def _(spark, d):
    return load(spark, d, "events").select("event_id", F.from_json("props", "k LONG")["k"].alias("k"))


@register("features_ord9_decimal", "SELECT o_orderkey AS object_id, (sum(CAST(l_extendedprice AS DECIMAL(18,4))))::VARCHAR AS extended, count(*) AS lines FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY o_orderkey")
def _(spark, d):
    o, li = load(spark, d, "orders"), load(spark, d, "lineitem")
    return li.join(o, li["l_orderkey"] == o["o_orderkey"]).groupBy(F.col("o_orderkey").alias("object_id")).agg(F.sum(F.col("l_extendedprice").cast("decimal(18,4)")).cast("string").alias("extended"), F.count("*").alias("lines"))


@register("knn_explain", pair_sql("e30", "e9", 1, _AVG2, "max").replace("SELECT object_id, round(distance, 6) AS distance, rnk FROM", "SELECT object_id, rnk FROM"))
def _(spark, d):
    q = pair_query(spark, d, "e30", "e9")
    index = index_of(spark, d, ["e30", "e9"])
    named = index.knn(q).join(index.coded, "object_id").withColumn("parts", explain_columns(q))
    return named.where(F.size("parts") == 2).select("object_id", "rnk")


@register("sql_functions", f"WITH {O.features('e64')}, {O.REFS.format(n=1)} SELECT object_id, round({O.dist('l1')}, 6) AS l1, round({O.dist('linf')}, 6) AS linf, round(({O.dist('l1')} * 3 + {O.dist('linf')}) / 4, 6) AS mean FROM f, refs")
def _(spark, d):
    sqlapi.register(spark)
    q = ", ".join(f"{x!r}D" for x in points(spark, d, "e64", 1)[0])
    rows = extract("e64", spark, d).selectExpr("object_id", f"cb_l1(vec, array({q})) AS a", f"cb_linf(vec, array({q})) AS b")
    return rows.selectExpr("object_id", "round(a, 6) AS l1", "round(b, 6) AS linf", "round(cb_avg(array(a, b), array(3D, 1D)), 6) AS mean")


@register("sql_knn_function", O.knn("e9", "l2", k=5))
def _(spark, d):
    sqlapi.register_knn(spark, extract("e9", spark, d), "e9")
    q = ", ".join(f"{x!r}D" for x in points(spark, d, "e9", 1)[0])
    return rounded(spark.sql(f"SELECT * FROM cb_knn_e9(array({q}), 5)"))


@register("udtf_cells", f"WITH {O.grid('e9', 4)} SELECT object_id, dim::INT AS dim, code::INT AS code FROM cells")
def _(spark, d):
    from cellbound.functions import udfs

    ship(spark)
    udfs.register(spark)
    coded_native(spark, d, "e9", 4).createOrReplaceTempView("cb_coded_e9")
    return spark.sql("SELECT object_id, c.dim, c.code FROM cb_coded_e9, LATERAL cb_explode_cells(codes) c")


@register("udaf_topk_per_label", f"WITH {O.features('e64')}, {O.REFS.format(n=1)} SELECT label, round(x, 6) AS distance FROM (SELECT label, {O.dist('l2')} AS x, row_number() OVER (PARTITION BY label ORDER BY {O.dist('l2')}) AS rn FROM f JOIN embeddings e ON e.vec_id = f.object_id, refs) t WHERE rn <= 3")
def _(spark, d):
    from cellbound.functions import udfs

    ship(spark)
    q = points(spark, d, "e64", 1)[0]
    rows = load(spark, d, "embeddings").select("label", M.L2.column(F.col("embedding").cast("array<double>"), q).alias("x"))
    return rows.groupBy("label").agg(udfs.least_k(3)("x").alias("xs")).select("label", F.explode("xs").alias("x")).select("label", r6("x", "distance"))


@register("udf_distance", f"WITH {O.features('e64')}, {O.REFS.format(n=1)} SELECT object_id, round({O.dist('l2')}, 6) AS distance FROM f, refs")
def _(spark, d):
    from cellbound.functions import udfs

    ship(spark)
    return extract("e64", spark, d).select("object_id", r6(udfs.distance(M.L2, points(spark, d, "e64", 1)[0])("vec"), "distance"))


# ------------------------------------------------------------------ 2.19 streaming
_HOUR = "strftime(time_bucket(INTERVAL '1 hour', ts), '%Y-%m-%d %H:%M:%S')"


@register("stream_counts", "SELECT event_type, count(*) AS n FROM events GROUP BY event_type")
def _(spark, d):
    return E.counts(spark, d)


@register("stream_tumbling", f"SELECT {_HOUR} AS w_start, event_type, count(*) AS n FROM events GROUP BY ALL")
def _(spark, d):
    return E.windowed(spark, d, "1 hour")


@register("stream_sliding", "SELECT strftime(w, '%Y-%m-%d %H:%M:%S') AS w_start, event_type, count(*) AS n FROM (SELECT event_type, unnest([time_bucket(INTERVAL '1 hour', ts), time_bucket(INTERVAL '1 hour', ts) - INTERVAL '1 hour']) AS w FROM events) t GROUP BY ALL")
def _(spark, d):
    return E.windowed(spark, d, "2 hours", "1 hour")


@register("stream_session", "WITH s AS (SELECT user_id, ts, CASE WHEN ts - lag(ts) OVER w >= INTERVAL '30 minutes' OR lag(ts) OVER w IS NULL THEN 1 ELSE 0 END AS new_ FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts)), g AS (SELECT *, sum(new_) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS sid FROM s) SELECT user_id, strftime(min(ts), '%Y-%m-%d %H:%M:%S') AS w_start, count(*) AS n FROM g GROUP BY user_id, sid")
def _(spark, d):
    return E.sessions(spark, d)


@register("stream_watermark", f"SELECT {_HOUR} AS w_start, count(*) AS n FROM events GROUP BY time_bucket(INTERVAL '1 hour', ts) HAVING time_bucket(INTERVAL '1 hour', ts) + INTERVAL '1 hour' <= (SELECT max(ts) FROM events) - INTERVAL '10 minutes'")
def _(spark, d):
    return E.closed_windows(spark, d)


@register("stream_dedup", "SELECT event_type, count(*) AS n, count(DISTINCT event_id) AS ids FROM events GROUP BY event_type")
def _(spark, d):
    return E.deduplicated(spark, d)


@register("stream_join_static", "SELECT user_id, sum(weight)::BIGINT AS weight FROM events JOIN (VALUES ('click', 1), ('purchase', 5), ('view', 2)) t(event_type, weight) USING (event_type) GROUP BY user_id")
def _(spark, d):
    return E.joined_static(spark, d, spark.createDataFrame([("click", 1), ("purchase", 5), ("view", 2)], "event_type string, weight long"))


@register("stream_interval_join", "SELECT c.user_id, c.event_id AS click_id, p.event_id AS buy_id FROM events c JOIN events p ON c.user_id = p.user_id AND c.event_type = 'click' AND p.event_type = 'purchase' AND p.ts BETWEEN c.ts AND c.ts + INTERVAL '1 hour'")
def _(spark, d):
    return E.follow_ups(spark, d)


@register("stream_standing_knn", O.ranked(f"SELECT user_id AS object_id, distance FROM (SELECT object_id AS user_id, {O.dist('l2', q='[20, 10, 15, 10, 12, 5000, 20000, 12]')} AS distance FROM ({sql('user8')}) f) t"))
def _(spark, d):
    ship(spark)
    q = multi_object("user8", [[20, 10, 15, 10, 12, 5000, 20000, 12]], M.L2, k=K)
    return rounded(E.standing(spark, d, user8_of, q))
