"""Searches on worked examples, against trying all centre sets, and their properties."""

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from trimclust.baselines.exact import exact_trimmed
from trimclust.errors import ParameterError, PointError, check_parameters
from trimclust.operators.search import SCOPES, Weighted, certify, cost_of, discard, discarding_search, plain_search, swap_costs, swap_discard_costs, taken, two_nearest
from trimclust.plans import theory


def line(*x, w=None):
    return Weighted(np.arange(len(x)), np.array([[float(v)] for v in x]), np.ones(len(x)) if w is None else np.array(w, float))


LINE = (0, 1, 2, 10, 11, 12, 100)


def test_worked_example():
    p = line(*LINE)
    got = {s: discarding_search(p, 2, 1, init=[0, 1], scope=s) for s in SCOPES}
    assert got["overall"].cost == 4 and got["overall"].discarded == {6: 1.0} and list(got["overall"].centre_ids) == [1, 4]
    assert got["fresh"].cost == 0 and sum(got["fresh"].discarded.values()) == 5
    assert [t["cost"] for t in got["fresh"].trace] == [303, 4, 3, 2, 1, 0]
    capped = discarding_search(p, 2, 1, init=[0, 1], scope="fresh", max_discards=2)
    assert sum(capped.discarded.values()) == 2
    strict = discarding_search(p, 2, 1, init=[0, 1], scope="fresh", discard_eps=0.9)
    assert sum(strict.discarded.values()) == 1


def test_no_outliers_is_plain_search():
    p = line(*LINE)
    a, b = discarding_search(p, 2, 0, init=[0, 1]), plain_search(p, 2, init=[0, 1])
    assert a.cost == b.cost and list(a.centre_ids) == list(b.centre_ids)


def test_equal_points_and_few_points():
    assert discarding_search(line(3, 3, 3, 3), 1, 1).cost == 0
    assert discarding_search(line(0, 1, 5, 9, 20), 3, 2, scope="overall").cost == 0


def test_partial_copies():
    p = line(0, 10, 5, w=[1, 3, 1])
    d1 = two_nearest(p, [0])[1]
    gone = taken(d1, p.w, 2)
    assert gone.tolist() == [0, 2, 0] and ((p.w - gone) * d1).sum() == 125


@pytest.mark.parametrize(("n", "k", "z", "eps"), [(5, 6, 0, 1e-4), (5, 1, 5, 1e-4), (5, 1, 0, 0.2), (5, 0, 0, 1e-4)])
def test_bad_parameters(n, k, z, eps):
    with pytest.raises(ParameterError):
        check_parameters(n, k, z, eps)


def test_no_points():
    with pytest.raises(PointError):
        check_parameters(0, 1)


points = st.lists(st.tuples(st.integers(0, 30), st.integers(0, 30)), min_size=6, max_size=12, unique=True)


@settings(max_examples=40, deadline=None)
@given(points, st.integers(1, 3), st.integers(0, 2))
def test_against_all_centre_sets(xs, k, z):
    p = Weighted(np.arange(len(xs)), np.array(xs, float), np.ones(len(xs)))
    best = exact_trimmed(p, k, z)[0]
    for scope in SCOPES:
        r = discarding_search(p, k, z, scope=scope, init="first")
        costs = [t["cost"] for t in r.trace]
        assert all(b <= a for a, b in zip(costs, costs[1:], strict=False))
        assert len(set(r.centre_ids.tolist())) == k
        assert r.cost <= 274 * best + 1e-9
        gone = [t["discarded"] for t in r.trace]
        assert all(0 <= b - a <= max(z, 1) + 1e-9 for a, b in zip(gone, gone[1:], strict=False))
        assert certify(p, r.centre_ids, r.discarded, max(z, 1), 1e-4, scope)["optimal"] or r.cost == 0 or not z
    assert plain_search(p, k, init="first").cost <= 25 * exact_trimmed(p, k, 0)[0] + 1e-9
    assert theory.relaxed_cost_check(p, k, z)[2] if k + z <= len(xs) else True


@settings(max_examples=40, deadline=None)
@given(points, st.integers(1, 3), st.integers(1, 3))
def test_swap_tables_by_definition(xs, k, z):
    p = Weighted(np.arange(len(xs)), np.array(xs, float), 1.0 + np.arange(len(xs)) % 3)
    c = list(range(k))
    gone = taken(two_nearest(p, c)[1], p.w, z)
    u = np.setdiff1d(np.arange(len(xs)), c)
    plain = swap_costs(p, c, p.w - gone, u)
    for overall in (False, True):
        table = swap_discard_costs(p, c, gone, u, z, overall)
        for i, a in enumerate(u):
            for j in range(k):
                new = [a if n == j else v for n, v in enumerate(c)]
                d = two_nearest(p, [int(v) for v in new])[1]
                assert plain[i, j] == pytest.approx(cost_of(p, [int(v) for v in new], p.w - gone))
                after = discard(d, p.w, gone, z, overall)
                assert table[i, j] == pytest.approx(((p.w - after) * d).sum())


def test_double_swaps_do_no_worse():
    rng = np.random.default_rng(0)
    p = Weighted(np.arange(24), rng.integers(0, 50, (24, 2)).astype(float), np.ones(24))
    assert plain_search(p, 4, init="first", swap_width=2).cost <= plain_search(p, 4, init="first").cost + 1e-9


def test_constants():
    d = theory.best_delta()
    assert theory.bound(d) == pytest.approx(273.70406, abs=1e-5)
    assert theory.bound(d) <= min(theory.bound(d * f) for f in (0.9, 0.99, 1.01, 1.1))
    assert theory.bound((2 * 79**0.5 - 16) / 9) == pytest.approx(427.87, abs=0.1)
    assert theory.plain_bound() == 25 and theory.plain_bound(2) == 16
    assert theory.bound(0.3) == float("inf")
    assert theory.discard_bound(1e4, 387, 10, 1e-4, 25) == 25 * theory.iteration_bound(1e4, 387, 10, 1e-4)


@settings(max_examples=60, deadline=None)
@given(st.floats(0.01, 5), st.floats(0, 10), st.floats(0, 10), st.floats(0, 10))
def test_square_inequality(delta, a, b, c):
    assert theory.split_square(delta, a, b, c) <= 1e-6


@settings(max_examples=30, deadline=None)
@given(st.lists(st.tuples(st.integers(0, 30), st.integers(0, 30)), min_size=9, max_size=14, unique=True), st.integers(0, 100))
def test_proof_objects(xs, seed):
    rng = np.random.default_rng(seed)
    p = Weighted(np.arange(len(xs)), np.array(xs, float), np.ones(len(xs)))
    k = 3
    ours, best = (sorted(rng.choice(len(xs), k, replace=False).tolist()) for _ in range(2))
    outside = np.zeros(len(xs), bool)
    outside[rng.integers(len(xs))] = True
    cap = theory.captures(p, ours, best, outside)
    assert len({j for _, j in cap}) == len(cap)
    pairs = theory.swap_pairs(k, cap)
    assert sorted(j for _, j in pairs) == list(range(k))
    assert max(np.bincount([i for i, _ in pairs])) <= 2
    mapping = theory.opposite(p, ours, best, outside)
    assert sorted(mapping.values()) == sorted(mapping)
    a, b = theory.own_square_sums(p, ours, mapping)
    assert a == pytest.approx(b)
    # a point and its image share a cell of ours only where that holds more than half of the optimal cell
    from trimclust.functions.distance import block

    mine, opt = block(p.x, p.x[ours]).argmin(axis=1), block(p.x, p.x[best]).argmin(axis=1)
    captured = {j for _, j in cap}
    for i, j in mapping.items():
        if opt[i] not in captured:
            assert mine[i] != mine[j] or i == j
    for i, j in pairs:
        bound = theory.swap_upper_bound(p, ours, i, best[j], opt == j, mapping, outside)
        after = [best[j] if n == i else v for n, v in enumerate(ours)]
        assert cost_of(p, after, np.where(outside, 0, 1)) <= bound + 1e-6
    assert theory.relaxed_triangle(p.x) <= 1e-9
