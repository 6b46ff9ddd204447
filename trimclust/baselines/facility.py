"""Facility location with outliers by Lagrangian multipliers.

Each point has a multiplier, the price it pays for being served or left out. For fixed prices the relaxed
problem falls apart: the z highest prices are left out, and a facility opens when its opening cost is less
than what the points near it would pay. The value is a lower bound of every solution's cost; prices follow
the subgradient with falling steps, and each round is rounded to a solution.
"""

from __future__ import annotations

from dataclasses import dataclass, field

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.distance import block, squared
from ..operators.points import CentreSet


@dataclass
class Facilities:
    open_ids: np.ndarray
    k: int
    cost: float
    service: float
    bound: float
    outliers: np.ndarray
    trace: list[tuple[float, float]] = field(default_factory=list)


def pairs(points: DataFrame, metric: str = "sqeuclidean") -> DataFrame:
    """(i, j, d) of all points and facilities: the quadratic table, for small sets."""
    a = points.select(F.col("point_id").alias("i"), F.col("features").alias("_f"))
    b = points.select(F.col("point_id").alias("j"), F.col("features").alias("_g"))
    d = squared(F.col("_f"), F.col("_g"))
    return a.crossJoin(F.broadcast(b)).select("i", "j", (F.sqrt(d) if metric == "euclidean" else d).alias("d"))


def reduced_values(pair: DataFrame, prices: DataFrame, open_cost: DataFrame) -> DataFrame:
    """(j, value): opening cost plus what points would pay below their price; open where negative."""
    paid = pair.join(F.broadcast(prices), "i").groupBy("j").agg(F.sum(F.least(F.lit(0.0), F.col("d") - F.col("price"))).alias("_p"))
    return paid.join(open_cost, "j").select("j", (F.col("open_cost") + F.col("_p")).alias("value"))


def lagrangian_facilities(points: DataFrame, open_cost: float | dict[int, float], z: int, *, rounds: int = 60, step: float | None = None, decay: float = 0.93, metric: str = "sqeuclidean") -> Facilities:
    """Best rounded solution and best lower bound. Distances are held once on the driver as a matrix: the
    method is quadratic by nature and meant for a few thousand points."""
    c = CentreSet.of(points)
    d = block(c.coords, c.coords)
    if metric == "euclidean":
        d = np.sqrt(d)
    n = len(c)
    f = np.array([open_cost[int(i)] for i in c.ids], float) if isinstance(open_cost, dict) else np.full(n, float(open_cost))
    off = d + np.where(np.eye(n, dtype=bool), np.inf, 0)
    price = (off.min(axis=1) if n > 1 else np.zeros(n)) + f.min() / n
    length = step if step is not None else float(np.median(off[np.isfinite(off)]) / 8 if n > 1 else 1.0)
    best, bound, trace = None, -np.inf, []
    for _ in range(rounds):
        free = np.zeros(n, bool)
        free[np.lexsort((c.ids, -price))[:z]] = True
        value = f + np.minimum(0, d - price[:, None]).sum(axis=0)
        opened = value < 0
        bound = max(bound, float(price.sum() - price[free].sum() + value[opened].sum()))
        chosen = np.flatnonzero(opened) if opened.any() else np.array([int(value.argmin())])
        got = rounded(d, f, chosen, z, c.ids)
        if best is None or got[0] < best[0]:
            best = got
        trace.append((bound, got[0]))
        covered = ((d < price[:, None]) & opened[None, :]).sum(axis=1)
        price = np.maximum(0, price + length * (1 - covered - free))
        length *= decay
    cost, service, used, out = best
    return Facilities(c.ids[used], len(used), cost, service, bound, np.sort(c.ids[out]), trace)


def rounded(d: np.ndarray, f: np.ndarray, chosen: np.ndarray, z: int, ids: np.ndarray) -> tuple[float, float, np.ndarray, np.ndarray]:
    """Serve every point from its nearest open facility, leave the z farthest out, drop idle facilities."""
    near = d[:, chosen]
    at = near.argmin(axis=1)
    cost = near[np.arange(len(d)), at]
    out = np.lexsort((ids, -cost))[:z]
    keep = np.ones(len(d), bool)
    keep[out] = False
    used = np.unique(chosen[at[keep]])
    service = float(d[np.ix_(np.flatnonzero(keep), used)].min(axis=1).sum())
    return service + float(f[used].sum()), service, used, out


def price_table(spark: SparkSession, ids: np.ndarray, price: np.ndarray) -> DataFrame:
    return spark.createDataFrame([(int(i), float(p)) for i, p in zip(ids, price, strict=True)], "i long, price double")
