"""Local search by swaps, without and with discarding.

State: centres (rows of a weighted point set, usually a sketch) and discarded weights. A round of plain
search takes the best single swap while the cost falls by more than the required share; the discarding
search alternates plain search on what is kept with the best of: discarding further far copies under the
present centres, or any swap followed by discarding.

For all evictions of a candidate at once: with d1, d2 the distances to the nearest and second-nearest
centre, evicting v and adding u leaves a row at min(du, d2) if v is its nearest centre and at min(du, d1)
otherwise. Evaluation is by blocks of candidates, on one host or over tasks to which the sketch travels.
"""

from __future__ import annotations

from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import SparkSession

from ..errors import ParameterError, check_parameters
from ..functions.distance import block
from ..functions.draw import unit_value
from ..shipping import ship
from .seeding import d2_seed_local

SCOPES = ("fresh", "printed", "overall")


@dataclass
class Weighted:
    """Points of a search, in the order of their ids."""

    ids: np.ndarray
    x: np.ndarray
    w: np.ndarray

    def __post_init__(self):
        order = np.argsort(self.ids, kind="stable")
        self.ids, self.x, self.w = self.ids[order], self.x[order], self.w[order].astype(float)


@dataclass
class State:
    centres: list[int]
    discarded: np.ndarray
    cost: float = float("inf")
    evaluations: int = 0


@dataclass
class Result:
    centre_ids: np.ndarray
    discarded: dict[int, float]
    cost: float
    trace: list[dict] = field(default_factory=list)
    evaluations: int = 0


def two_nearest(p: Weighted, centres: list[int]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Position (in ``centres``) of the nearest centre, and both distances."""
    d = block(p.x, p.x[centres])
    order = np.lexsort((np.broadcast_to(p.ids[centres], d.shape), d), axis=1)
    row = np.arange(len(d))
    first = order[:, 0]
    second = d[row, order[:, 1]] if d.shape[1] > 1 else np.full(len(d), np.inf)
    return first, d[row, first], second


def taken(d: np.ndarray, w: np.ndarray, count: float) -> np.ndarray:
    """Copies that the ``count`` farthest take from each row (rows in id order, so ties go to lower ids)."""
    order = np.argsort(-d, kind="stable")
    before = np.cumsum(w[order]) - w[order]
    out = np.zeros(len(d))
    out[order] = np.clip(count - before, 0, w[order])
    return out


def discard(d: np.ndarray, w: np.ndarray, gone: np.ndarray, z: float, overall: bool) -> np.ndarray:
    """Weights discarded after a test: z fresh copies, or the z farthest of all copies joined to them."""
    if overall:
        return np.maximum(gone, taken(d, w, z))
    return gone + taken(d, w - gone, z)


def swap_costs(p: Weighted, centres: list[int], kept: np.ndarray, candidates: np.ndarray) -> np.ndarray:
    """Cost after each swap, candidates by centres."""
    c1, d1, d2 = two_nearest(p, centres)
    du = block(p.x[candidates], p.x)
    near = np.minimum(d1, du)
    far = np.minimum(d2, du)
    cell = np.zeros((len(p.x), len(centres)))
    cell[np.arange(len(c1)), c1] = 1
    return (near * kept).sum(axis=1)[:, None] + ((far - near) * kept) @ cell


def swap_discard_costs(p: Weighted, centres: list[int], gone: np.ndarray, candidates: np.ndarray, z: float, overall: bool, cap: float = float("inf")) -> np.ndarray:
    """Cost after each swap and the discard behind it; infinite where more than ``cap`` copies would be gone."""
    c1, d1, d2 = two_nearest(p, centres)
    du = block(p.x[candidates], p.x)
    out = np.empty((len(candidates), len(centres)))
    for i in range(len(candidates)):
        near, far = np.minimum(d1, du[i]), np.minimum(d2, du[i])
        for v in range(len(centres)):
            d = np.where(c1 == v, far, near)
            after = discard(d, p.w, gone, z, overall)
            out[i, v] = ((p.w - after) * d).sum() if after.sum() <= cap else np.inf
    return out


def _best(costs: np.ndarray, candidates: np.ndarray, centres: list[int]) -> tuple[float, int, int]:
    """(cost, candidate row, position of the evicted centre): ties to lower ids."""
    low = costs.min()
    if not np.isfinite(low):
        return np.inf, -1, -1
    at = [(candidates[i], centres[j], j) for i, j in np.argwhere(costs == low)]
    u, _, j = min(at)
    return float(low), int(u), int(j)


class Host:
    """Evaluates candidates in this process, in blocks of bounded memory."""

    def swaps(self, p, centres, kept, candidates):
        return self._blocks(lambda c: swap_costs(p, centres, kept, c), p, candidates, centres)

    def swap_discards(self, p, centres, gone, candidates, z, overall, cap):
        return self._blocks(lambda c: swap_discard_costs(p, centres, gone, c, z, overall, cap), p, candidates, centres)

    @staticmethod
    def _blocks(f, p, candidates, centres):
        size = max(1, (1 << 22) // max(1, len(p.ids)))
        found = [_best(f(c), c, centres) for c in np.array_split(candidates, -(-len(candidates) // size))] if len(candidates) else []
        return min(found, key=lambda t: (t[0], t[1], centres[t[2]]), default=(np.inf, -1, -1))


class Tasks(Host):
    """Deals candidates to Spark tasks; the sketch, whose size k and z bound, travels to each."""

    def __init__(self, spark: SparkSession, tasks: int | None = None):
        self.spark, self.tasks = spark, tasks or spark.sparkContext.defaultParallelism
        ship(spark)

    def _blocks(self, f, p, candidates, centres):
        if not len(candidates):
            return np.inf, -1, -1

        def run(batches):
            for batch in batches:
                c = batch.column(0).to_numpy()
                if len(c):
                    cost, u, v = Host._blocks(f, p, c, centres)
                    yield pa.RecordBatch.from_pydict({"cost": [cost], "u": [u], "v": [v]})

        rows = self.spark.createDataFrame([(int(c),) for c in candidates], "c long").repartition(self.tasks).mapInArrow(run, "cost double, u long, v long").collect()
        return min(((r["cost"], r["u"], r["v"]) for r in rows), key=lambda t: (t[0], t[1], centres[t[2]]))


def pair_swaps(p: Weighted, centres: list[int], kept: np.ndarray, candidates: np.ndarray) -> tuple[float, tuple, tuple]:
    """The best swap of two centres at once, by definition; for sketches only."""
    best = (np.inf, (), ())
    k = len(centres)
    d = block(p.x, p.x)
    for a in range(k):
        for b in range(a + 1, k):
            stay = [c for i, c in enumerate(centres) if i not in (a, b)]
            base = d[:, stay].min(axis=1) if stay else np.full(len(p.ids), np.inf)
            near = np.minimum(base[:, None], d[:, candidates])
            for i in range(len(candidates)):
                costs = (np.minimum(near[:, i : i + 1], near[:, i + 1 :]) * kept[:, None]).sum(axis=0)
                if len(costs) and costs.min() < best[0]:
                    j = int(costs.argmin())
                    best = (float(costs[j]), (int(candidates[i]), int(candidates[i + 1 + j])), (a, b))
    return best


def cost_of(p: Weighted, centres: list[int], kept: np.ndarray) -> float:
    return float((two_nearest(p, centres)[1] * kept).sum())


def plain_rounds(p: Weighted, state: State, eps: float, host: Host, trace: list, swap_width: int = 1, max_steps: int | None = None) -> None:
    """Swap while a round gains more than the required share. The last swap stays, however small."""
    k = len(state.centres)
    kept = p.w - state.discarded
    cost, before, steps = cost_of(p, state.centres, kept), np.inf, 0
    while before * (1 - eps / k) > cost and (max_steps is None or steps < max_steps):
        before = cost
        # points without copies left are no candidates here
        candidates = np.setdiff1d(np.flatnonzero(kept > 0), state.centres)
        best, u, v = host.swaps(p, state.centres, kept, candidates)
        state.evaluations += len(candidates) * len(p.ids)
        if swap_width == 2 and k >= 2 and len(candidates) >= 2:
            two, us, vs = pair_swaps(p, state.centres, kept, candidates)
            if two < min(best, cost):
                state.centres = [c for i, c in enumerate(state.centres) if i not in vs] + list(us)
                cost, steps = two, steps + 1
                trace.append({"phase": "swap2", "u": int(p.ids[us[0]]), "v": -1, "cost": cost, "discarded": float(state.discarded.sum())})
                continue
        if best < cost:
            trace.append({"phase": "swap", "u": int(p.ids[u]), "v": int(p.ids[state.centres[v]]), "cost": best, "discarded": float(state.discarded.sum())})
            state.centres = [u if i == v else c for i, c in enumerate(state.centres)]
            cost, steps = best, steps + 1
    state.cost = cost


def start_centres(p: Weighted, k: int, init, seed: int) -> list[int]:
    if isinstance(init, str):
        if init == "d2":
            rows = list(d2_seed_local(p.ids, p.x, p.w, k, seed))
        elif init == "first":
            rows = list(range(k))
        elif init == "hash":
            rows = sorted(range(len(p.ids)), key=lambda i: (unit_value(int(p.ids[i]), "init", seed), i))[:k]
        else:
            raise ParameterError(f"unknown start {init!r}")
        rows += [i for i in range(len(p.ids)) if i not in rows][: k - len(rows)]  # fewer distinct points than k
        return [int(r) for r in rows]
    at = {int(i): r for r, i in enumerate(p.ids)}
    return [at[int(i)] for i in init]


def plain_search(p: Weighted, k: int, *, init="d2", eps: float = 1e-4, seed: int = 0, max_steps: int | None = None, swap_width: int = 1, host: Host | None = None) -> Result:
    """Single-swap (or double-swap) local search without discarding."""
    check_parameters(len(p.ids), k, 0, eps)
    state, trace = State(start_centres(p, k, init, seed), np.zeros(len(p.ids))), []
    plain_rounds(p, state, eps, host or Host(), trace, swap_width, max_steps)
    return Result(np.sort(p.ids[state.centres]), {}, state.cost, trace, state.evaluations)


def discarding_search(
    p: Weighted, k: int, z: int, *, eps: float = 1e-4, init="d2", scope: str = "fresh", discard_eps: float | None = None,
    max_discards: float | None = None, swap_width: int = 1, max_rounds: int | None = None, seed: int = 0, host: Host | None = None,
) -> Result:
    """Local search that may discard z further copies at a time when that pays.

    ``scope``: what a discard test takes, copies not yet discarded ("fresh"), the farthest of all copies
    ("overall"), or fresh ones without a swap and all behind one ("printed").
    """
    check_parameters(len(p.ids), k, 0, eps)
    if scope not in SCOPES:
        raise ParameterError(f"unknown scope {scope!r}; there are {SCOPES}")
    if not 0 <= z < p.w.sum():
        raise ParameterError(f"z must lie between 0 and the number of copies ({p.w.sum():.0f})")
    host, trace = host or Host(), []
    need = 1 - (eps if discard_eps is None else discard_eps) / k
    cap = float("inf") if max_discards is None else float(max_discards)
    state = State(start_centres(p, k, init, seed), np.zeros(len(p.ids)))
    state.discarded = taken(two_nearest(p, state.centres)[1], p.w, z)
    state.cost = cost_of(p, state.centres, p.w - state.discarded)
    trace.append({"phase": "start", "u": -1, "v": -1, "cost": state.cost, "discarded": float(state.discarded.sum())})
    before, rounds = np.inf, 0
    while before * (1 - eps / k) > state.cost and (max_rounds is None or rounds < max_rounds):
        before, rounds = state.cost, rounds + 1
        plain_rounds(p, state, eps, host, trace, swap_width)
        if not z or state.cost <= 0:
            continue
        d1 = two_nearest(p, state.centres)[1]
        more = discard(d1, p.w, state.discarded, z, scope == "overall")
        stay = float(((p.w - more) * d1).sum()) if more.sum() <= cap else np.inf
        candidates = np.setdiff1d(np.arange(len(p.ids)), state.centres)  # discarded points may come in, too
        swap, u, v = host.swap_discards(p, state.centres, state.discarded, candidates, z, scope != "fresh", cap)
        state.evaluations += len(candidates) * len(p.ids) * k
        option = min(stay, swap)
        if not option < state.cost * need:
            continue
        if stay <= swap:
            state.discarded = more
            trace.append({"phase": "discard", "u": -1, "v": -1, "cost": stay, "discarded": float(more.sum())})
        else:
            out = int(p.ids[state.centres[v]])
            state.centres = [u if i == v else c for i, c in enumerate(state.centres)]
            d1 = two_nearest(p, state.centres)[1]
            state.discarded = discard(d1, p.w, state.discarded, z, scope != "fresh")
            trace.append({"phase": "swap+discard", "u": int(p.ids[u]), "v": out, "cost": swap, "discarded": float(state.discarded.sum())})
        state.cost = option
    gone = {int(i): float(g) for i, g in zip(p.ids, state.discarded, strict=True) if g > 0}
    return Result(np.sort(p.ids[state.centres]), gone, state.cost, trace, state.evaluations)


def certify(p: Weighted, centre_ids, discarded: dict[int, float], z: int, eps: float, scope: str = "fresh") -> dict:
    """How far a result is from any improving test: slack of the discard without a swap, and the least slack
    of any swap with its discard; both are at least zero at a local optimum."""
    at = {int(i): r for r, i in enumerate(p.ids)}
    centres = [at[int(i)] for i in sorted(centre_ids)]
    gone = np.array([discarded.get(int(i), 0.0) for i in p.ids])
    d1 = two_nearest(p, centres)[1]
    cost = float(((p.w - gone) * d1).sum())
    need = cost * (1 - eps / len(centres))
    more = discard(d1, p.w, gone, z, scope == "overall")
    slack = float(((p.w - more) * d1).sum()) - need
    candidates = np.setdiff1d(np.arange(len(p.ids)), centres)
    swap, u, v = Host().swap_discards(p, centres, gone, candidates, z, scope != "fresh", float("inf"))
    return {"cost": cost, "discard_slack": slack, "swap_slack": swap - need, "u": int(p.ids[u]) if u >= 0 else -1, "v": int(p.ids[centres[v]]) if v >= 0 else -1, "optimal": slack >= -1e-9 * max(1, cost) and swap - need >= -1e-9 * max(1, cost)}
