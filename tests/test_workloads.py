"""Comparisons ask for the printed sizes, grids and trials."""

import pytest

from trimclust.plans import compare
from trimclust.queries import all_queries

GRID = {(k, z) for k in (10, 20) for z in (25, 50, 100)}
WANT = {"compare_mixture": GRID, "compare_noise_lineitem": GRID, "compare_noise": GRID, "compare_rare": {(k, 17) for k in (5, 10, 15)}, "compare_lof": {(20, z) for z in (25, 50, 100)}}


@pytest.mark.parametrize("name", sorted(WANT))
def test_grid(spark, sf, monkeypatch, name):
    asked = []

    def run(points, truth, k, z, *, workload, trials=1, **options):
        asked.append((k, z, trials))
        rows = [(workload, "ours", k, z, t, float(z), 2.0 * t, 1.0, 1.0, 0.0) for t in range(trials)]
        return points.sparkSession.createDataFrame(rows, compare.COLUMNS)

    monkeypatch.setattr(compare, "run", run)
    got = all_queries()[name](spark, sf).where("trial is null").collect()
    assert {x[:2] for x in asked} == WANT[name] == {(r["k"], r["z"]) for r in got}
    assert all(x[2] == 10 for x in asked) and all(r["cost"] == 9.0 for r in got)


def _planted(spark, n, d):
    from trimclust.sources.workloads import mixture, mixture_truth

    x, c = mixture(spark.range(n), "id", n, 4, d, 8)
    return x, mixture_truth(x, c, 8)


@pytest.mark.parametrize("d, methods", [(2, ("ours_centroid", "trimmed_lloyd", "lof")), (12, ("ours_alternated", "trimmed_lloyd_uniform"))])
def test_tasks_give_what_the_distributed_operators_give(spark, d, methods):
    x, truth = _planted(spark, 120, d)
    x = x.withColumn("weight", 1.0 + x.point_id % 3)
    one, two = (
        {(r["trial"], r["method"]): r for r in compare.run(x, truth, 4, 8, workload="w", trials=1, methods=methods, engine=e, max_discards=20).collect()}
        for e in ("tasks", "distributed")
    )
    assert set(one) == set(two) and len(one) == 1 + len(methods)
    for key, r in one.items():
        for c in ("n_discarded", "cost", "precision", "recall"):
            assert r[c] == pytest.approx(two[key][c], rel=1e-9), (key, c)


def test_draws_of_many_ids_are_those_of_one():
    from trimclust.functions.draw import unit_value, unit_values

    ids = [0, -1, 7, 1 << 62]
    assert unit_values(ids, 3, "again0").tolist() == [unit_value(i, 3, "again0") for i in ids]
    assert unit_values([], 1).tolist() == []


def test_large_data_and_other_options_stay_distributed(spark, monkeypatch):
    from trimclust.plans import trials

    x, truth = _planted(spark, 60, 2)
    monkeypatch.setattr(trials, "MOST_BYTES", 100)
    monkeypatch.setattr(trials, "deal", lambda *a, **o: pytest.fail("dealt to tasks"))
    assert compare.run(x, truth, 4, 8, workload="w", methods=()).count() == 1
    monkeypatch.setattr(trials, "MOST_BYTES", 1 << 20)
    assert compare.run(x, truth, 4, 8, workload="w", methods=(), expand="members").count() == 1
