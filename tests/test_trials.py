"""Trials on different points and draws of many ids give what points and single draws give."""

import numpy as np
import pytest

from trimclust.functions.draw import Draws, unit_value
from trimclust.operators.search import Weighted, taken
from trimclust.operators.seeding import d2_seed_local
from trimclust.plans import compare, trials


@pytest.mark.parametrize("seed", range(20))
def test_copies_are_taken_as_points_are(seed):
    rng = np.random.default_rng(seed)
    n = 200
    p = Weighted(rng.permutation(n), rng.integers(0, 4, (n, 2)).astype(float), rng.integers(0 if seed % 2 else 1, 4, n))
    u = trials.Distinct(p)
    assert len(u.x) <= 16 and (u.x[u.which] == p.x).all() and u.w.sum() == p.w.sum()
    d2 = ((u.x - [1.0, 1.0]) ** 2).sum(axis=1)
    for count in (0, 1, 2.5, 7, 50, 180.5, 1000):
        want = taken(d2[u.which], p.w, count)
        assert u.taken(d2, count) == pytest.approx(np.bincount(u.which, want, len(u.x)))
        assert sorted(u.ids_taken(d2, count)) == sorted(p.ids[want > 0])
    args = (p.ids, p.x, p.w, 12, seed)
    assert d2_seed_local(*args, distinct=(u.x, u.which)).tolist() == d2_seed_local(*args).tolist()


@pytest.mark.parametrize("d", [1, 3, 8, 9])
def test_cells_by_columns(d):
    rng = np.random.default_rng(d)
    x, c = rng.integers(0, 5, (5000, d)).astype(float), rng.integers(0, 5, (7, d)).astype(float)
    every = ((x[:, None] - c[None]) ** 2).sum(axis=2)
    first, d2 = trials.cells(x, c)
    assert (first == every.argmin(axis=1)).all() and (d2 == every.min(axis=1)).all()


def test_many_draws_at_once():
    ids = np.concatenate((np.arange(-1500, 1500), np.random.default_rng(0).integers(-(2**63), 2**63 - 1, 1500), [2**63 - 1, -(2**63)]))
    draws = Draws(ids)
    for rest in ((), (3, 7), (119, "again12"), ("x" * 60,)):
        assert draws.units(*rest).tolist() == [unit_value(i, *rest) for i in ids.tolist()]


def test_runs_on_the_same_points_share_them(spark, monkeypatch):
    from trimclust.sources.workloads import mixture, mixture_truth

    x, c = mixture(spark.range(150), "id", 150, 4, 2, 8)
    truth = mixture_truth(x, c, 8)
    gathered, made = trials.gathered, []
    monkeypatch.setattr(trials, "gathered", lambda p: made.append(1) or gathered(p))
    held: dict = {}
    runs = [compare.run(x, truth, k, 8, workload="w", trials=2, held=held) for k in (3, 4)]
    rows = runs[0].union(runs[1]).collect()
    assert len(made) == 1 and {(r["k"], r["trial"]) for r in rows} == {(3, 0), (3, 1), (4, 0), (4, 1)}
    alone = compare.run(x, truth, 4, 8, workload="w", trials=2).collect()
    drop = lambda r: tuple(r)[:-1]
    assert sorted(map(drop, alone)) == sorted(drop(r) for r in rows if r["k"] == 4)
