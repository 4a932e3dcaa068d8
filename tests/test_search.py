import itertools
from dataclasses import replace

import numpy as np
import pytest
from pyspark.sql import functions as F

from cellbound.functions import metrics as M
from cellbound.functions.combine import AND, AVG, GEOMEAN, OR, Combiner
from cellbound.functions.normalise import Correspondence, Normaliser
from cellbound.operators import leaves, ranked
from cellbound.operators.bounds import Work, plan
from cellbound.operators.grid import Grid, encode_native, grid_lines, learn_grid
from cellbound.operators.search import CellBoundIndex, answer_set, knn_join, scan_knn
from cellbound.plans.model import ComplexQuery, FeatureTerm, RefObject, UnsupportedQuery, multi_object
from cellbound.sources import store
from cellbound.sources.features import extract

METRICS = [M.L1, M.L2, M.L2SQ, M.LINF, M.ls(3)]


@pytest.fixture(scope="module")
def data(spark):
    rng = np.random.default_rng(5)
    v = rng.normal(size=(300, 6)).round(2)
    v[200:210] = v[0]  # copies
    v[:, 5] = 1.5  # a constant dimension
    w = rng.integers(0, 4, (300, 3)).astype(float)
    make = lambda x: spark.createDataFrame([(i, r.tolist()) for i, r in enumerate(x)], "object_id long, vec array<double>")
    return {"a": v, "b": w}, {"a": make(v), "b": make(w)}


@pytest.fixture(scope="module")
def index(data):
    built = CellBoundIndex.build(data[1], bits=5)
    return CellBoundIndex(built.coded.persist(), built.grids)


def truth(d, k):
    order = np.sort(d)
    tau = order[k - 1] if len(d) >= k else np.inf
    return {int(i): round(float(x), 9) for i, x in enumerate(d) if x <= tau}


def got(df):
    return {r["object_id"]: round(r["distance"], 9) for r in df.collect()}


def test_grid_by_hand(spark):
    df = spark.createDataFrame([(i, [float(x), float(y)]) for i, (x, y) in enumerate([(1, 8), (2, 7), (3, 6), (4, 5), (5, 4), (6, 3), (7, 2), (8, 1)])], "object_id long, vec array<double>")
    g = learn_grid(df, 2)
    assert g.lines.tolist() == [[1, 2, 4, 6, 8], [1, 2, 4, 6, 8]]
    codes = {r["object_id"]: list(r["codes"]) for r in encode_native(df, grid_lines(df, 2), 2).collect()}
    assert codes[0] == [0, 3] and codes[3] == [1, 2] and codes[7] == [3, 0]
    assert g.encode(np.array([[4.0, 5.0]])).tolist() == [[1, 2]]
    q = multi_object("f", [[4.0, 5.0]], M.L1)
    (program, _), _ = plan(q, {"f": g})
    c = {"f": np.array([[3, 0]])}
    assert program.lower(c, Work())[0] == (6 - 4) + (5 - 2) and program.upper(c, Work())[0] == (8 - 4) + (5 - 1)


@pytest.mark.parametrize("cells", ["lines", "tight"])
def test_bounds_enclose_distances(data, cells):
    v = data[0]["a"]
    grid = learn_grid(data[1]["a"], 4)
    if cells == "tight":
        from cellbound.operators.grid import tighten

        tight = tighten(data[1]["a"], grid)
        assert (tight.low >= grid.low).all() and (tight.high <= grid.high).all()
        grid = tight
    codes = {"a": grid.encode(v).astype(np.int64)}
    for metric, fn in itertools.product(METRICS, (AVG, AND, OR, GEOMEAN, Combiner.weighted("and", [3, 2, 1]))):
        q = multi_object("a", v[[3, 50, 99]] + 0.1, metric, fn)
        d = q.arrays({"a": v})
        for optimise in (True, False):
            (program, _), ranked_q = plan(q, {"a": grid}, optimise)
            exact = ranked_q.arrays({"a": v})
            assert (program.lower(codes, Work()) <= exact + 1e-9).all() and (program.upper(codes, Work()) >= exact - 1e-9).all()
        assert len(d) == 300


def test_coarser_bits_are_shifts_and_looser(data):
    v = data[0]["a"]
    fine = learn_grid(data[1]["a"], 6)
    q = multi_object("a", [v[7] + 0.3], M.L2)
    last = None
    for fewer in (4, 2, 0):
        g = fine.coarsen(fewer)
        assert (g.encode(v) == fine.encode(v) >> fewer).all()
        (p, _), _ = plan(q, {"a": g})
        low = p.lower({"a": g.encode(v).astype(np.int64)}, Work())
        assert last is None or (low >= last - 1e-12).all()
        last = low


@pytest.mark.parametrize("metric", METRICS, ids=lambda m: m.name)
@pytest.mark.parametrize("fn", [AVG, AND, OR], ids=lambda c: c.kind)
def test_every_strategy_gives_the_scan_answer(data, index, metric, fn):
    v = data[0]["a"]
    q = multi_object("a", v[[0, 120, 250]] + 0.05, metric, fn, k=7)
    want = truth(q.arrays({"a": v}), 7)
    assert got(index.knn(q)) == want
    for strategy in ("plain", "abort" if fn is not OR else "cap"):
        assert got(index.knn(q, strategy=strategy)) == want


def test_ties_small_k_and_outside_queries(data, index):
    v = data[0]["a"]
    q = multi_object("a", [v[0]], M.L2, k=3)
    assert len(got(index.knn(q))) == 11  # the copies
    cut = index.knn(replace(q, ties="cut")).collect()
    assert sorted(r["object_id"] for r in cut) == [0, 200, 201]
    far = multi_object("a", [v[0] + 1000], M.L1, k=1)
    assert got(index.knn(far)) == truth(far.arrays({"a": v}), 1)
    all_ = multi_object("a", [v[0]], M.L1, k=1000)
    assert len(got(index.knn(all_))) == 300
    assert got(index.knn(q, where=F.col("object_id") < 0)) == {}


def test_def_of_rank(spark):
    df = spark.createDataFrame([(1, 1.0), (2, 2.0), (3, 2.0), (4, 3.0)], "object_id long, distance double")
    assert [r["rnk"] for r in answer_set(df, 2).orderBy("object_id").collect()] == [1, 2, 2]
    assert answer_set(df, 2, "cut").count() == 2


def test_several_features_normalised(data, index):
    v = data[0]
    n = Normaliser.gaussian(3.0, 0.5)
    for inner, outer in ((AVG, AVG), (AND, AND), (AVG, AND), (AND, OR)):
        q = ComplexQuery(tuple(RefObject((FeatureTerm("a", tuple(v["a"][i]), M.L2, norm=n), FeatureTerm("b", tuple(v["b"][i]), M.L1)), inner) for i in (4, 77)), outer, 6)
        want = truth(q.arrays(v), 6)
        assert got(index.knn(q)) == want and got(index.knn(q, optimise=False)) == want and got(scan_knn(index.coded, q)) == want


def test_range_union_batch_progressive_append(data, index):
    v = data[0]["a"]
    q = multi_object("a", v[[1, 2]], M.L2, AND, 5)
    d = q.arrays({"a": v})
    assert set(got(index.range_query(q, 2.5))) == set(np.flatnonzero(d <= 2.5).tolist())
    o = multi_object("a", v[[1, 2]], M.L2, OR, 5)
    assert got(index.union_or(o)) == truth(o.arrays({"a": v}), 5)
    copies = multi_object("a", [v[0]], M.L2, k=3)
    batch = {1: q, 2: replace(o, k=2), 3: copies, 4: replace(copies, ties="cut", score=Correspondence("exp", 1.0))}
    rows = index.knn_batch(batch).collect()
    for i, x in batch.items():
        own = {r["object_id"]: round(r["distance"], 9) for r in rows if r["query_id"] == i}
        assert own == (got(index.knn(x)) if i == 4 else truth(x.arrays({"a": v}), x.k)), i
    assert len([r for r in rows if r["query_id"] == 3]) == 11 and all((r["score"] is None) == (r["query_id"] != 4) for r in rows)
    plan_ = index.batch_candidates(batch)._jdf.queryExecution().executedPlan().toString()
    assert plan_.count("InMemoryTableScan") == 1  # one scan of the codes
    assert got(index.knn_unshared(q)) == truth(d, 5)
    for access in ("scan", "auto"):
        assert got(index.knn(q, access=access)) == truth(d, 5)
    few = index.coded.sparkSession.createDataFrame([(i, v[i].tolist()) for i in (5, 6, 7)], "query_id long, vec array<double>")
    near = knn_join(index, few, "a", M.L1, 2, block=2).collect()
    for i in (5, 6, 7):
        assert {r["object_id"] for r in near if r["query_id"] == i} == set(truth(multi_object("a", [v[i]], M.L1).arrays({"a": v}), 2))
    found, inspected = index.progressive(q)
    assert got(found) == truth(d, 5) and inspected < 300
    built = CellBoundIndex.build({"a": data[1]["a"].where("object_id < 150")}, bits=4).append({"a": data[1]["a"].where("object_id >= 150")})
    assert got(built.knn(q)) == truth(d, 5)


def test_stored_index_prunes_columns(spark, data, index, tmp_path):
    store.write_index(index, str(tmp_path / "ix"))
    ix = store.read_index(spark, str(tmp_path / "ix"), ["a"])
    v = data[0]["a"]
    q = multi_object("a", v[[9, 10]], M.L2SQ, k=4)
    assert got(ix.knn(q)) == truth(q.arrays({"a": v}), 4)
    text = ix.bounds(q, q.k)._jdf.queryExecution().executedPlan().toString()
    schema = text[text.index("ReadSchema") :]
    assert "c_a" in schema and "c_b" not in schema and "v_a" not in schema


def test_point_reads_reach_the_files(spark, data, index, tmp_path):
    from cellbound.operators.search import any_of

    store.write_index(index, str(tmp_path / "ix"))
    rows = store.read_index(spark, str(tmp_path / "ix")).vectors.where(any_of("object_id", list(range(0, 300, 9))))
    text = rows._jdf.queryExecution().executedPlan().toString()
    assert rows.count() == 34 and "PushedFilters: [Or(Or(Or(In(object_id, [" in text
    assert store.read_index(spark, str(tmp_path / "ix")).vectors.where(any_of("object_id", [])).count() == 0


def test_rank_plan_limits_groups(index, data):
    q = multi_object("a", [data[0]["a"][0]], M.L2)
    plan_ = scan_knn(index.coded, q)._jdf.queryExecution().executedPlan().toString()
    assert "WindowGroupLimit" in plan_ and "CartesianProduct" not in plan_


def test_baselines_agree(data, index):
    v = data[0]["a"]
    q = multi_object("a", v[[11, 222]] + 0.01, M.L2SQ, k=5)
    want = sorted(truth(q.arrays({"a": v}), 5).values())
    for f in (ranked.a0, ranked.threshold, ranked.progressive, lambda c, x: ranked.adaptive(c, x, 50)):
        assert sorted(got(f(index.coded, q)[0]).values()) == want
    for kind in ("box", "ball", "box_ball"):
        ix = leaves.LeafIndex.build(data[1]["a"], "a", kind, page=1024)
        found, pages = ix.knn(q, step=2)
        assert sorted(got(found).values()) == want and pages <= ix.regions.count()
        stopped, read = ix.knn(q, step=2, abort=True)
        assert sorted(got(stopped).values()) == want and read == pages
        assert ix.pages(q, want[-1]) <= pages and ix.regions.agg(F.sum("n")).first()[0] == 300
    found, cost = ranked.indexed(index, q)
    assert sorted(got(found).values()) == want and cost["sorted_accesses"] == 2 * cost["depth"] and cost["random_accesses"] >= 0
    looked = leaves.aborted(q, "a", ix.members, want[-1] + 1e-9).agg(F.sum("terms")).first()[0]
    assert 300 <= looked < 600  # some objects are given up after the first of two references
    with pytest.raises(UnsupportedQuery):
        ix.leaf_bounds(multi_object("b", data[0]["b"][[1]], M.L2))
    a0_cost, th_cost = ranked.a0(index.coded, q)[1].first(), ranked.threshold(index.coded, q)[1].first()
    assert th_cost["depth"] <= a0_cost["depth"]


def test_null_policy(spark):
    df = spark.createDataFrame([(1, [1.0, 2.0]), (2, None), (3, [1.0]), (4, [1.0, float("nan")])], "object_id long, vec array<double>")
    assert store.null_policy(df, 2, "drop").count() == 1
    assert store.null_policy(df, 2, "worst").where(F.col("vec")[0] == 1e300).count() == 3
    with pytest.raises(Exception, match="invalid vector"):
        store.null_policy(df, 2, "error").collect()


def test_build_follows_the_policy(spark):
    rows = spark.createDataFrame([(i, [float(i), 1.0]) for i in range(20)] + [(90, None), (91, [1.0]), (92, [float("inf"), 0.0])], "object_id long, vec array<double>")
    q = multi_object("a", [[3.0, 1.0]], M.L1, k=2)
    assert store.usual_length(rows) == 2
    for policy in ("drop", "worst"):
        index = CellBoundIndex.build({"a": rows}, bits=3, invalid=policy)
        assert set(got(index.knn(q))) == {3, 2, 4} and index.coded.count() == (20 if policy == "drop" else 23)
    with pytest.raises(Exception, match="invalid vector"):
        CellBoundIndex.build({"a": rows}, bits=3)


def test_catalogue_keeps_normalisers(spark, data, tmp_path):
    norm = Normaliser.gaussian(2.0, 0.25)
    store.write_index(CellBoundIndex.build({"a": data[1]["a"]}, bits=3, norms={"a": norm}), str(tmp_path / "ix"))
    assert store.read_index(spark, str(tmp_path / "ix")).norms == {"a": norm}
    assert {"mu", "sigma"} <= set(store.catalogue(spark, str(tmp_path / "ix")).columns)


def test_many_candidates_keep_memory_bounded(data, index, monkeypatch):
    """Where cells rule out nothing, the merging task hands on rows instead of holding them."""
    from cellbound.operators import search

    monkeypatch.setattr(search, "HELD", 10)
    monkeypatch.setattr(search, "POINT_READS", 4)
    q = multi_object("a", data[0]["a"][[1, 2]], M.L2SQ, k=5)
    assert got(index.knn(q)) == truth(q.arrays({"a": data[0]["a"]}), 5)
    monkeypatch.setattr(search, "COLLECTED", 6)
    assert got(index.knn(q)) == truth(q.arrays({"a": data[0]["a"]}), 5)


def test_bucketed_join_has_no_exchange(spark, data):
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    try:
        store.write_bucketed(data[1]["a"].withColumnRenamed("vec", "va"), "cb_t_a", 4)
        store.write_bucketed(data[1]["b"].withColumnRenamed("vec", "vb"), "cb_t_b", 4)
        text = spark.table("cb_t_a").join(spark.table("cb_t_b"), "object_id")._jdf.queryExecution().executedPlan().toString()
        assert "SortMergeJoin" in text and "Exchange" not in text
    finally:
        spark.conf.unset("spark.sql.autoBroadcastJoinThreshold")
        spark.sql("DROP TABLE IF EXISTS cb_t_a")
        spark.sql("DROP TABLE IF EXISTS cb_t_b")


def test_widened_grid_still_encloses():
    g = Grid.of_lines(np.array([[0.0, 1.0, 2.0, 3.0, 4.0]]))
    v = np.array([[-5.0], [1.5], [9.0]])
    w = g.widen(v)
    c = w.encode(v)
    assert all(w.low[0, c[i, 0]] <= v[i, 0] <= w.high[0, c[i, 0]] for i in range(3))


def test_formats_round_trip(spark, sf, tmp_path):
    from cellbound.sources.tables import load

    nation = load(spark, sf, "nation")
    for f in ("csv", "json", "orc"):
        nation.write.format(f).save(str(tmp_path / f"nation.{f}"))
        assert load(spark, str(tmp_path), "nation", f, nation.schema).orderBy("n_nationkey").collect() == nation.orderBy("n_nationkey").collect()


def test_features_have_fixed_length(spark, sf):
    for name, d in (("e45", 45), ("txt32", 32), ("doc9", 9), ("page5", 5), ("user8", 8), ("conv6", 6), ("ord9", 9), ("signs96", 96), ("hash128", 128), ("hash560", 560), ("page32", 32), ("hour24", 24), ("week7", 7), ("cust4", 4), ("part3", 3), ("fold16", 16), ("fold8", 8)):
        assert {r[0] for r in extract(name, spark, sf).select(F.size("vec")).distinct().collect()} == {d}


def test_expansion_uses_every_relevant_object(spark):
    from cellbound.operators import feedback

    rng = np.random.default_rng(3)
    vecs, weights = rng.random((300, 4)), rng.random(300) + 0.5
    features = spark.createDataFrame([(i, v.tolist()) for i, v in enumerate(vecs)], "object_id long, vec array<double>")
    judged = spark.createDataFrame([(i, int(i % 2), float(w)) for i, w in enumerate(weights)], "object_id long, rel int, weight double")
    q, spread = feedback.expand_all(features, judged, "x", 5)
    got = {r["object_id"]: r["distance"] + spread for r in CellBoundIndex.build({"x": features}).knn(q).collect()}
    all_ = ((vecs[:, None] - vecs[None, 1::2]) ** 2).sum(2) @ weights[1::2] / weights[1::2].sum()
    assert set(got) == set(np.argsort(all_)[:5].tolist()) and all(abs(all_[i] - x) < 1e-9 for i, x in got.items())
