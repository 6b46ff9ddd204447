"""Experiment inputs: planted mixtures, injected noise and rare classes, from the ids of given tables."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.draw import normal, unit, unit_value
from ..operators.assign import nearest
from ..operators.far import farthest
from ..operators.points import CentreSet

SIDE = 100.0


def generating_centres(k: int, d: int, seed: int) -> CentreSet:
    return CentreSet(np.arange(k), np.array([[SIDE * unit_value("centre", j, i, seed) for i in range(d)] for j in range(k)]))


def mixture(spine: DataFrame, id_col: str, n: int, k: int, d: int, z: int, seed: int = 0) -> tuple[DataFrame, CentreSet]:
    """Points (with column planted) and the centres that generated them: row r (0 to n - 1) joins centre
    r mod k with unit normal offsets, the last z rows are uniform in the cube. Coordinates are thousandths."""
    c = generating_centres(k, d, seed)
    i = F.col(id_col).cast("long")
    rows = spine.select(i.alias("point_id")).where(F.col("point_id") < n)
    total = rows.count()
    planted = F.col("point_id") >= total - z
    mean = lambda j: F.get(F.array(*(F.lit(float(v)) for v in c.coords[:, j])), (F.col("point_id") % k).cast("int"))
    x = [F.round(1000 * F.when(planted, SIDE * unit("stray", F.col("point_id"), j, seed)).otherwise(mean(j) + normal("offset", F.col("point_id"), j, seed))) for j in range(d)]
    return rows.select("point_id", F.array(*x).alias("features"), F.lit(1.0).alias("weight"), planted.alias("planted")), CentreSet(c.ids, np.round(c.coords * 1000))


def mixture_truth(points: DataFrame, centres: CentreSet, z: int) -> DataFrame:
    """True outliers: the z points farthest from the generating centres."""
    return farthest(nearest(points, centres), z).select("point_id")


def inject_noise(points: DataFrame, z: int, scale: float = 1.0, seed: int = 0, mode: str = "replace") -> tuple[DataFrame, DataFrame]:
    """Points with noise in z of them (those of least hash), and the ids of those: every dimension is shifted
    evenly by up to ``scale`` times its range. "append" keeps the originals and adds shifted copies with
    ids below zero."""
    dim = points.select(F.size("features")).first()[0]
    r = points.agg(*(e for j in range(dim) for e in ((F.max(F.get("features", F.lit(j))) - F.min(F.get("features", F.lit(j)))).alias(f"r{j}"),))).first()
    hit = points.select("point_id").orderBy(unit("noise", F.col("point_id"), seed), "point_id").limit(z)
    ids = [x[0] for x in hit.collect()]  # z ids
    chosen = F.col("point_id").isin(ids)
    moved = F.array(*(F.round(F.get("features", F.lit(j)) + float(scale * r[f"r{j}"]) * (2 * unit("shift", F.col("point_id"), j, seed) - 1)) for j in range(dim)))
    if mode == "append":
        extra = points.where(chosen).withColumn("features", moved).withColumn("point_id", -1 - F.col("point_id"))
        return points.unionByName(extra), points.sparkSession.createDataFrame([(-1 - i,) for i in ids], "point_id long")
    return points.withColumn("features", F.when(chosen, moved).otherwise(F.col("features"))), points.sparkSession.createDataFrame([(i,) for i in ids], "point_id long")


def noisy_sets(points: DataFrame, zs: list[int], scale: float = 1.0, seed: int = 0) -> list[tuple[np.ndarray, np.ndarray]]:
    """What ``inject_noise`` replaces for each number of noisy points: their ids, rising, and their coordinates. The
    points of a smaller number are the first of a larger one's, with the same shifts."""
    made, truth = inject_noise(points, max(zs), scale, seed)
    hit = [r[0] for r in truth.collect()]  # max(zs) ids, by their hashes
    at = {r["point_id"]: [float(v) for v in r["features"]] for r in made.where(F.col("point_id").isin(hit)).select("point_id", "features").collect()}
    return [(np.array(sorted(hit[:z]), np.int64), np.array([at[i] for i in sorted(hit[:z])], float)) for z in zs]


def rare_classes(points: DataFrame, whole: list[int], rare: dict[int, int]) -> tuple[DataFrame, DataFrame]:
    """Classes ``whole`` with all points, and of each rare class the first few by id, which are the truth."""
    from pyspark.sql import Window

    few = points.where(F.col("label").isin(list(rare))).withColumn("_r", F.row_number().over(Window.partitionBy("label").orderBy("point_id")))
    limit = F.coalesce(*(F.when(F.col("label") == c, n) for c, n in rare.items()))
    few = few.where(F.col("_r") <= limit).drop("_r")
    return points.where(F.col("label").isin(whole)).unionByName(few), few.select("point_id")
