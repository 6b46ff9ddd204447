"""Shared scans give what trials in tasks and the distributed operators give."""

import numpy as np
import pytest

from trimclust.operators.search import Weighted
from trimclust.operators.seeding import d2_seed_local
from trimclust.plans import compare, trials, waves
from trimclust.queries import all_queries
from trimclust.sources.workloads import inject_noise, noisy_sets

SCHEMA = "point_id long, features array<double>, weight double"


def _points(spark, n=400, seed=0, copies=True, whole=True):
    rng = np.random.default_rng(seed)
    x = rng.normal(0, 4, (n, 3)) + 30 * rng.integers(0, 3, (n, 3))
    x = np.rint(x) if whole else x
    ids = rng.permutation(3 * n)[:n] - n
    w = rng.integers(1, 4, n).astype(float) if copies else np.ones(n)
    return spark.createDataFrame([(int(i), [float(v) for v in r], float(c)) for i, r, c in zip(ids, x, w, strict=True)], SCHEMA)


@pytest.mark.parametrize("copies, whole", [(False, True), (True, True), (True, False)])
def test_waves_give_what_tasks_give(spark, monkeypatch, copies, whole):
    monkeypatch.setattr(waves, "ROWS", 32)
    points = _points(spark, copies=copies, whole=whole).repartition(3)
    one, two = (
        {(r["k"], r["z"], r["trial"], r["method"]): r for part in compare.run_noisy(points, (3, 5), (4, 9), workload="w", trials=3, seed=7, engine=e) for r in part.collect()} for e in ("each", "waves")
    )
    assert set(one) == set(two) and len(one) == 2 * 2 * 3 * 4
    for name, r in one.items():
        for c in ("n_discarded", "cost", "precision", "recall"):
            assert r[c] == pytest.approx(two[name][c], rel=1e-9), (name, c)


def test_large_noisy_data_share_scans(spark, monkeypatch):
    """Before, data beyond a task ran the distributed operators trial by trial."""
    points = _points(spark, 200)
    monkeypatch.setattr(trials, "MOST_BYTES", 100)
    monkeypatch.setattr(compare, "fit", lambda *a, **o: pytest.fail("one trial at a time"))
    scans, scan = [], waves._scan
    monkeypatch.setattr(waves, "_scan", lambda *a: scans.append(1) or scan(*a))
    (got,) = compare.run_noisy(points, (3, 4), (3, 6), workload="w", trials=2)
    assert got.count() == 2 * 2 * 2 * 4 and len(scans) < 60


def test_seedings_are_those_of_one_host(spark, monkeypatch):
    monkeypatch.setattr(waves, "ROWS", 50)
    monkeypatch.setattr(waves, "TOP", 4)  # draws that can't be proven take a scan of their own
    points = _points(spark, 300)
    moved = noisy_sets(points, [5, 9], seed=3)
    got = waves.seedings(waves.packed(points, 3, moved), {(s, t): 30 for s in (0, 1) for t in (0, 1)})
    for s, z in enumerate((5, 9)):
        x, truth = inject_noise(points, z, seed=3)
        assert sorted(r[0] for r in truth.collect()) == moved[s][0].tolist()
        p = trials.gathered(x)
        for t in (0, 1):
            rows = d2_seed_local(p.ids, p.x, p.w, 30, t)
            assert got[s, t][0].tolist() == p.ids[rows].tolist() and (got[s, t][1] == p.x[rows]).all()


def test_far_copies_and_few_distinct_points(spark):
    """Ties go to lower ids and a part of a point may be left out; seeds end with the distinct points."""
    rows = [(i, [float(i % 2), 0.0], 2.0) for i in range(20)] + [(50, [9.0, 0.0], 2.0), (40, [9.0, 0.0], 2.0), (60, [-7.0, 0.0], 1.0)]
    blocks = waves.packed(spark.createDataFrame(rows, SCHEMA).repartition(4), 2, [(np.empty(0, np.int64), np.empty((0, 2)))])
    (c,) = waves.assigned(blocks, [(0, np.array([[0.0, 0.0]]), 3.0)])
    assert c.left_out().tolist() == [40, 50] and c.taken().tolist() == [2.0, 1.0]
    assert c.kept_cost() == 81 + 49 + 20 and c.means(np.zeros((1, 2))).tolist() == [[(20 + 9 - 7) / 42, 0.0]]
    assert len(waves.seedings(blocks, {(0, 0): 30})[0, 0][0]) == 4


def test_passing_over_centres_changes_nothing():
    rng = np.random.default_rng(1)
    x, c = rng.integers(0, 30, (3, 500)).astype(float), rng.integers(-5, 60, (40, 3)).astype(float)
    first, d2 = trials.cells(x.T.copy(), c)
    at, least = waves._nearest(x, x.min(axis=1), x.max(axis=1), c)
    assert (np.broadcast_to(at, 500) == first).all() and (least == d2).all()
    near = waves._possible(np.zeros(3), np.ones(3), c)
    assert 0 < len(near) < 40


@pytest.mark.parametrize("name, n", [("compare_noise_orders", 1500), ("compare_noise_events", 1000)])
def test_registered_grids_run_as_one(spark, sf, monkeypatch, name, n):
    """All cells and trials of the printed grid go to shared scans together, on all points."""
    asked = []

    def run(points, dim, moved, cases, *, workload, trials, methods, max_discards):
        asked.append((points.count(), dim, [len(ids) for ids, _ in moved], sorted(cases), trials, max_discards))
        return [(workload, "ours", k, z, t, float(z), 1.0, 1.0, 1.0, 0.0) for _, k, z in cases for t in range(trials)]

    monkeypatch.setattr(trials, "MOST_BYTES", 100)
    monkeypatch.setattr(waves, "run", run)
    assert all_queries()[name](spark, sf).count() == 6 * 11
    assert asked == [(n, 3, [25, 50, 100], sorted((s, k, z) for s, z in enumerate((25, 50, 100)) for k in (10, 20)), 10, "z")]
