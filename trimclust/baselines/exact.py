"""Optimum by trying all centre sets: for about twenty points."""

from __future__ import annotations

from itertools import combinations

import numpy as np
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..errors import ParameterError
from ..functions.distance import block, squared
from ..operators.search import Weighted, taken


def exact_trimmed(p: Weighted, k: int, z: float) -> tuple[float, tuple[int, ...], dict[int, float]]:
    """(cost, centre ids, discarded) of the best k input points with z copies left out."""
    if len(p.ids) > 24:
        raise ParameterError("trying all centre sets is for at most 24 points")
    d = block(p.x, p.x)
    best = (np.inf, (), {})
    for c in combinations(range(len(p.ids)), k):
        near = d[:, c].min(axis=1)
        gone = taken(near, p.w, z)
        cost = float(((p.w - gone) * near).sum())
        if cost < best[0]:
            best = (cost, tuple(int(p.ids[i]) for i in c), {int(i): float(g) for i, g in zip(p.ids, gone, strict=True) if g > 0})
    return best


def exact_table(points: DataFrame, z: int) -> DataFrame:
    """The same for k = 2 and unit weights, as one plan: every pair of centres with its trimmed cost."""
    a = points.select(F.col("point_id").alias("c1"), F.col("features").alias("f1"))
    b = points.select(F.col("point_id").alias("c2"), F.col("features").alias("f2"))
    sets = a.join(b, F.col("c1") < F.col("c2"))
    d = F.least(squared(F.col("features"), F.col("f1")), squared(F.col("features"), F.col("f2")))
    rows = sets.crossJoin(F.broadcast(points.select("point_id", "features"))).select("c1", "c2", "point_id", d.alias("d2"))
    rank = F.row_number().over(Window.partitionBy("c1", "c2").orderBy(F.desc("d2"), "point_id"))
    return rows.withColumn("_r", rank).where(F.col("_r") > z).groupBy("c1", "c2").agg(F.sum("d2").alias("cost"))
