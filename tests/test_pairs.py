"""All pairs in blocks: every pair once, whatever the groups, and in kernels rather than row by row."""

import numpy as np
import pytest

from trimclust.operators import metric, pairs
from trimclust.queries import all_queries

SCHEMA = "point_id long, features array<double>, weight double"


def _points(spark, n, whole, d=5):
    x = np.random.default_rng(n).normal(0, 50, (n, d))
    x = np.rint(x) if whole else x
    return np.arange(n) * 7 - 20, x, spark.createDataFrame([(int(i * 7 - 20), [float(v) for v in r], 1.0) for i, r in enumerate(x)], SCHEMA)


@pytest.mark.parametrize("whole", [True, False])
def test_every_pair_once(spark, monkeypatch, whole):
    monkeypatch.setattr(pairs, "GROUP", 16)
    monkeypatch.setattr(pairs, "OUT_ROWS", 100)
    ids, x, df = _points(spark, 90, whole)
    diff = x[:, None] - x[None]
    for name, full in (("sqeuclidean", (diff**2).sum(axis=2)), ("manhattan", np.abs(diff).sum(axis=2))):
        got = {(r["a"], r["b"]): r["d"] for r in pairs.distances(df, name).collect()}
        assert len(got) == 90 * 89 // 2
        assert all(got[ids[i], ids[j]] == pytest.approx(full[i, j], rel=1e-12) for i in range(90) for j in range(i + 1, 90))
    d = (diff**2).sum(axis=2) + np.diag(np.full(90, np.inf))
    want = dict(zip(ids.tolist(), np.sort(d, axis=1)[:, 9].tolist(), strict=True))
    assert {r[0]: pytest.approx(r[1], rel=1e-12) for r in pairs.kth_nearest(df, 10).collect()} == want
    assert pairs.kth_nearest(df, 90).count() == 0
    far = (diff**2).sum(axis=2).max() ** 0.5
    assert metric.spread(df) == pytest.approx((d.min() ** 0.5, far, far / d.min() ** 0.5))


def test_near_points_far_from_the_origin(spark):
    rows = [(1, [1e9 + 0.25, 1e9], 1.0), (2, [1e9, 1e9], 1.0), (3, [1e9 + 4, 1e9], 1.0)]
    assert metric.spread(spark.createDataFrame(rows, SCHEMA)) == (0.25, 4.0, 16.0)


def test_odd_points(spark):
    rows = [(1, [0.0, 0.0], 1.0), (2, [3.0, 4.0], 1.0), (3, None, 1.0), (4, [None, 1.0], 1.0), (5, [0.0, 0.0], 1.0)]
    df = spark.createDataFrame(rows, SCHEMA)
    got = {(r["a"], r["b"]): r["d"] for r in pairs.distances(df).collect()}
    assert len(got) == 10 and {k: v for k, v in got.items() if v is not None} == {(1, 2): 25.0, (1, 5): 0.0, (2, 5): 25.0}
    assert metric.spread(df) == (5.0, 5.0, 1.0)
    assert {tuple(r) for r in pairs.kth_nearest(df, 1).collect()} == {(1, 0.0), (2, 25.0), (5, 0.0)}
    assert metric.spread(df.where("point_id in (1, 5)")) == (0.0, 0.0, 0.0)
    assert pairs.distances(df.limit(0)).count() == 0 and metric.spread(df.limit(0)) == (0.0, 0.0, 0.0)


@pytest.mark.parametrize("name", ["dist_pairs", "dist_manhattan", "win_kdistance"])
def test_pairs_are_made_in_kernels(spark, sf, name):
    plan = all_queries()[name](spark, sf)._jdf.queryExecution().optimizedPlan().toString()
    assert "MapInArrow" in plan and "zip_with" not in plan and "Window" not in plan
