"""Density clustering: cores, connected cores, borders and noise."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.distance import squared


def neighbours(points: DataFrame, radius: float) -> DataFrame:
    """(p, o, w) of points within ``radius``, each with itself. Up to three dimensions a grid of cells of
    that width keeps the join to neighbouring cells; beyond it all pairs are compared."""
    dim = points.select(F.size("features")).first()[0]
    a = points.select(F.col("point_id").alias("p"), F.col("features").alias("_f"))
    b = points.select(F.col("point_id").alias("o"), F.col("features").alias("_g"), F.col("weight").alias("w"))
    near = squared(F.col("_f"), F.col("_g")) <= radius * radius
    if dim > 3 or radius <= 0:
        return a.crossJoin(F.broadcast(b)).where(near).select("p", "o", "w")
    cell = lambda f: F.transform(f, lambda v: F.floor(v / radius))
    a = a.withColumn("_c", cell(F.col("_f")))
    shifts = F.array(*(F.lit(s) for s in (-1, 0, 1)))
    b = b.withColumn("_c", cell(F.col("_g")))
    for i in range(dim):
        b = b.withColumn("_s", F.explode(shifts)).withColumn("_c", F.transform("_c", lambda v, j: F.when(j == i, v + F.col("_s")).otherwise(v)))  # noqa: B023
    return a.join(b, "_c").where(near).select("p", "o", "w")


def dbscan(points: DataFrame, radius: float, min_pts: float, max_rounds: int = 50) -> DataFrame:
    """point_id and cluster (the least core id of the cluster, -1 for noise)."""
    near = neighbours(points, radius).persist()
    cores = near.groupBy("p").agg(F.sum("w").alias("_n")).where(F.col("_n") >= min_pts).select("p")
    cores = cores.persist()
    links = near.join(cores, "p", "left_semi").join(cores.withColumnRenamed("p", "o"), "o", "left_semi").select("p", "o").persist()
    label = cores.select("p", F.col("p").alias("c"))
    before = None
    for _ in range(max_rounds):
        least = links.join(label.withColumnRenamed("p", "o"), "o").groupBy("p").agg(F.min("c").alias("c"))
        # jump: a label's own label is at least as low
        jump = least.join(least.select(F.col("p").alias("c"), F.col("c").alias("_c2")), "c", "left").select("p", F.least("c", F.coalesce("_c2", "c")).alias("c"))
        label = jump.checkpoint() if points.sparkSession.sparkContext.getCheckpointDir() else jump.persist()
        now = tuple(label.agg(F.count(F.lit(1)), F.sum("c")).first())
        if now == before:
            break
        before = now
    border = near.join(cores, "p", "left_anti").join(label.withColumnRenamed("p", "o"), "o").groupBy("p").agg(F.min("c").alias("c"))
    all_ = label.union(border)
    return points.select(F.col("point_id").alias("p")).join(all_, "p", "left").select(F.col("p").alias("point_id"), F.coalesce("c", F.lit(-1)).alias("cluster"))
