"""Alternating assignment and averaging, without and with trimming of the farthest copies."""

from __future__ import annotations

from dataclasses import dataclass, field

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..errors import check_parameters
from ..functions.draw import unit
from ..operators.assign import nearest
from ..operators.far import TOP_ROWS, farthest, kept
from ..operators.points import CentreSet
from ..operators.seeding import d2_seed


@dataclass
class Fit:
    centres: CentreSet
    cost: float
    trace: list[float] = field(default_factory=list)
    discarded: DataFrame | None = None


def start(points: DataFrame, k: int, init, seed: int) -> CentreSet:
    """"d2", "uniform" (least hashes of ids), or centres as given; numbered from 0."""
    if isinstance(init, CentreSet):
        return init
    if init == "d2":
        coords = d2_seed(points, k, seed).coords
    else:
        rows = points.orderBy(unit(F.col("point_id"), "uniform", seed), "point_id").limit(k).select("features").collect()
        coords = np.array([r[0] for r in rows], float)
    return CentreSet(np.arange(len(coords)), coords)


def averages(assigned: DataFrame, centres: CentreSet) -> CentreSet:
    """Weighted means of the cells, one row a centre; a cell without points keeps its centre."""
    return round_of(assigned, centres)[0]


def round_of(assigned: DataFrame, centres: CentreSet) -> tuple[CentreSet, float]:
    """Means of the cells and the cost before they move, from one aggregate of k rows."""
    dim = centres.coords.shape[1]
    sums = [F.sum(F.col("weight") * F.get("features", F.lit(i))).alias(f"s{i}") for i in range(dim)]
    rows = assigned.groupBy("centre_id").agg(F.sum("weight").alias("w"), F.sum(F.col("weight") * F.col("d2")).alias("c"), *sums).collect()
    coords = centres.coords.copy()
    at = {int(c): i for i, c in enumerate(centres.ids)}
    for r in rows:
        if r["w"]:
            coords[at[r["centre_id"]]] = [r[f"s{i}"] / r["w"] for i in range(dim)]
    return CentreSet(centres.ids, coords), float(sum(r["c"] or 0.0 for r in rows))


def lloyd(points: DataFrame, k: int, *, init="d2", max_iter: int = 50, tol: float = 1e-4, seed: int = 0) -> Fit:
    """Plain alternation; ends when a round gains less than ``tol`` of the cost."""
    return trimmed_lloyd(points, k, 0, init=init, max_iter=max_iter, tol=tol, seed=seed)


def trimmed_lloyd(points: DataFrame, k: int, z: float, *, init="d2", max_iter: int = 50, tol: float = 1e-4, seed: int = 0) -> Fit:
    """In every round the ``z`` farthest copies are left out of the averages. Points never move between
    tasks: a round is one pass with k rows of sums, and a top-k for the far copies."""
    check_parameters(points.count(), k)
    centres = start(points, k, init, seed)
    trace: list[float] = []
    gone = None
    for _ in range(max_iter + 1):
        assigned = nearest(points, centres)
        if z:
            gone = farthest(assigned, z)
            assigned = kept(assigned, gone, few=z <= TOP_ROWS)
        moved, cost = round_of(assigned, centres)
        trace.append(cost)
        if len(trace) > max_iter or cost == 0 or (len(trace) > 1 and cost >= trace[-2] * (1 - tol)):
            break
        centres = moved
    return Fit(centres, trace[-1], trace, gone)


def seeded_kmeans(points: DataFrame, k: int, *, seed: int = 0, refine: bool = True) -> Fit:
    """D-squared seeds, with alternation behind them or alone."""
    return lloyd(points, k, seed=seed, max_iter=50 if refine else 0)
