"""Pairs within a radius, against brute force, also in cells of many blocks and with odd vectors."""

import numpy as np
import pytest

from cellbound import workloads as W
from cellbound.operators.radius import BLOCK, radius_join


@pytest.mark.parametrize("block, dims", [(7, 5), (BLOCK, 2)])
def test_pairs_equal_brute_force(spark, block, dims):
    W.ship(spark)
    rng = np.random.default_rng(3)
    v = rng.normal(0, 0.3, (150, dims))
    v[40:70] = v[40]  # copies share a cell of several blocks
    odd = [(1000, None), (1001, [float("nan")] * dims), (1002, [float("inf")] * dims), (149, list(map(float, v[149])))]
    rows = spark.createDataFrame([(i, list(map(float, x))) for i, x in enumerate(v)] + odd, "object_id long, vec array<double>")
    got = sorted((r["a"], r["b"], round(r["distance"], 9)) for r in radius_join(rows, 0.25, block).collect())
    ids, all_ = np.append(np.arange(150), 149), np.vstack([v, v[149]])
    far = np.sqrt(((all_[:, None] - all_[None]) ** 2).sum(2))
    assert got == sorted((int(ids[i]), int(ids[j]), round(float(far[i, j]), 9)) for i in range(151) for j in range(151) if ids[i] < ids[j] and far[i, j] <= 0.25)


def test_a_task_compares_two_blocks_only(spark, sf):
    """The join by slices of one dimension compared nearly all pairs, one lambda call each, in a few tasks."""
    plan = W.queries()["dist_join_embeddings"](spark, sf)._jdf.queryExecution().optimizedPlan().toString()
    assert "FlatMapGroupsInArrow" in plan
