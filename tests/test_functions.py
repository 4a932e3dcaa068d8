import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

from cellbound.functions import metrics as M
from cellbound.functions import sqlapi
from cellbound.functions.combine import AND, AVG, GEOMEAN, OR, Combiner, ladder
from cellbound.functions.normalise import Correspondence, Normaliser
from cellbound.plans import planner
from cellbound.plans.model import ComplexQuery, FeatureTerm, RefObject, multi_object

numbers = st.floats(0, 100)


def test_example_of_three_distances():
    x = [np.array([0.2]), np.array([0.6]), np.array([0.4])]
    assert AND.arrays(x)[0] == 0.6 and OR.arrays(x)[0] == 0.2 and abs(AVG.arrays(x)[0] - 0.4) < 1e-12
    assert Normaliser.gaussian(0.5, 0.1).apply(0.2) < 0


@given(st.lists(numbers, min_size=1, max_size=6))
def test_equal_weights_give_plain_max_and_min(xs):
    arrays = [np.array([x]) for x in xs]
    for kind, plain in (("and", max), ("or", min)):
        assert abs(Combiner.weighted(kind, [1] * len(xs)).arrays(arrays)[0] - plain(xs)) < 1e-9


@given(st.lists(numbers, min_size=2, max_size=5))
def test_zero_weight_is_ignored(xs):
    w = [1.0] * (len(xs) - 1) + [0.0]
    got = Combiner.weighted("and", w).arrays([np.array([x]) for x in xs])[0]
    assert abs(got - max(xs[:-1])) < 1e-9
    assert all(c >= 0 for c, _ in ladder(w))


def test_combiners_are_monotone():
    for c in (AND, OR, AVG, GEOMEAN, Combiner.avg([1, 2, 3]), Combiner.weighted("and", [1, 2, 3]), Combiner.weighted("or", [3, 2, 1])):
        assert c.is_monotone(3)
    assert not Combiner.custom(None, lambda xs: xs[0] - xs[1]).is_monotone(2)


@settings(max_examples=30, deadline=None)
@given(st.lists(st.tuples(numbers, numbers, st.floats(0.1, 3)), min_size=1, max_size=5))
def test_array_metrics(rows):
    v, q, w = (np.array(x) for x in zip(*rows))
    g = np.abs(v - q)
    assert np.isclose(M.L1.array(v[None], q, w)[0], (w * g).sum())
    assert np.isclose(M.L2.array(v[None], q, w)[0], np.sqrt((w * g * g).sum()))
    assert np.isclose(M.LINF.array(v[None], q, w)[0], (w * g).max())
    assert np.isclose(M.ls(3).array(v[None], q)[0], (g**3).sum() ** (1 / 3))


def test_columns_agree_with_arrays_and_sql(spark):
    rng = np.random.default_rng(1)
    v, q = rng.random((20, 6)), rng.random(6)
    df = spark.createDataFrame([(i, r.tolist()) for i, r in enumerate(v)], "i int, vec array<double>")
    for m in (M.L1, M.L2, M.L2SQ, M.LINF, M.ls(3)):
        got = [r[0] for r in df.orderBy("i").select(m.column(F.col("vec"), q.tolist())).collect()]
        assert np.allclose(got, m.array(v, q))
    sqlapi.register(spark)
    lit = "array(" + ", ".join(f"{x!r}D" for x in q.tolist()) + ")"
    got = [r[0] for r in df.orderBy("i").selectExpr(f"cb_l2(vec, {lit})").collect()]
    assert np.allclose(got, M.L2.array(v, q))


def test_scores_fall_with_distance(spark):
    d = spark.createDataFrame([(float(x),) for x in range(6)], "x double")
    for c in (Correspondence("linear", 4.0), Correspondence("exp", 0.7), Correspondence("reciprocal", 2.0)):
        s = [r[0] for r in d.select(c.apply(F.col("x"))).collect()]
        assert s[0] == 1 and all(0 <= b <= a <= 1 for a, b in zip(s, s[1:]))


def test_matrix_and_bits():
    cells = {(c, m): s for c, m, s in planner.matrix()}
    assert [cells["avg", m] for m in ("l1", "l2", "l2sq", "linf")] == ["T", "B", "T", "B"]
    assert [cells["and", m] for m in ("l1", "l2", "l2sq", "linf")] == ["B", "B", "B", "T"]
    assert {cells["or", m] for m in ("l1", "l2", "l2sq", "linf")} == {"-"}
    assert planner.recommend_bits(8, 64, 256) == 9 and planner.recommend_bits(8, 64, 256, True) == 10
    assert planner.choose_access(99, 10_000) == "approximation" and planner.choose_access(500, 10_000) == "scan"


def two_by_two(inner, outer, metric=M.L2SQ):
    t = lambda f, x: FeatureTerm(f, (x, x + 1), metric)
    return ComplexQuery((RefObject((t("a", 0.0), t("b", 1.0)), inner, name="one"), RefObject((t("a", 2.0), t("b", 3.0)), inner, name="two")), outer)


@pytest.mark.parametrize("fn", [AVG, AND, OR])
def test_restructuring_keeps_distances(fn):
    q = two_by_two(fn, fn)
    r = planner.restructure(q)
    assert [o.name for o in r.objects] == ["a", "b"] and all(len(o.terms) == 2 for o in r.objects)
    v = {"a": np.random.default_rng(0).random((9, 2)), "b": np.random.default_rng(1).random((9, 2))}
    assert np.allclose(q.arrays(v), r.arrays(v))


def test_restructuring_is_refused():
    assert planner.restructure(two_by_two(AVG, AND)) is None
    assert planner.restructure(two_by_two(Combiner.weighted("and", [1, 2]), Combiner.weighted("and", [1, 2]))) is None
    mixed = two_by_two(AVG, AVG)
    other = ComplexQuery((mixed.objects[0], RefObject((FeatureTerm("a", (0.0, 0.0), M.L1),))), AVG)
    assert planner.restructure(other) is None


def test_query_round_trip(spark):
    q = two_by_two(Combiner.avg([1, 3]), AND)
    assert ComplexQuery.from_json(q.to_json()) == q
    rows = [(7, i, t.feature, list(t.point), None, "l2sq", None, 0.5, 0.5, "avg", "and", None, None) for i, o in enumerate(q.objects) for t in o.terms]
    df = spark.createDataFrame(rows, "query_id long, qobj int, feature string, point array<double>, dim_w array<double>, metric string, s double, w_term double, w_obj double, inner_fn string, outer_fn string, mu double, sigma double")
    got = ComplexQuery.from_df(df, 3)[7]
    v = {"a": np.random.default_rng(0).random((9, 2)), "b": np.random.default_rng(1).random((9, 2))}
    assert np.allclose(got.arrays(v), two_by_two(AVG, AND).arrays(v)) and got.k == 3


def test_bad_queries():
    with pytest.raises(ValueError):
        ComplexQuery(()).validate()
    with pytest.raises(ValueError):
        multi_object("a", [[1.0], [1.0, 2.0]], M.L1)
    with pytest.raises(ValueError):
        Normaliser.gaussian(0, 0)
    with pytest.raises(ValueError):
        M.ls(0.5)


def test_reference_order_follows_what_is_expected_to_add_most():
    assert planner.reference_order([0.5, 0.3, 0.2]) == [0, 1, 2]
    assert planner.reference_order([0.5, 0.3, 0.2], [1.0, 1.0, 9.0]) == [2, 0, 1]


def test_pairs_of_a_bounded_sample():
    from cellbound.functions.normalise import sample_modulus

    assert [sample_modulus(n) for n in (0, 999, 1999, 2000, 10**9)] == [1, 1, 1, 2, 10**6]
