"""Local outlier factor, then clustering of what remains."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.distance import squared
from .lloyd import Fit, seeded_kmeans


def lof_scores(points: DataFrame, min_pts: int = 10) -> DataFrame:
    """point_id and score. Neighbours are all points within the distance to the ``min_pts``-th nearest;
    densities of coinciding points are infinite, and the quotient of two infinite ones counts as 1.

    Every pair is compared (the method asks for it): for small sets."""
    a = points.select(F.col("point_id").alias("p"), F.col("features").alias("_f"))
    b = points.select(F.col("point_id").alias("o"), F.col("features").alias("_g"))
    pairs = a.crossJoin(F.broadcast(b)).where("p <> o").select("p", "o", F.sqrt(squared(F.col("_f"), F.col("_g"))).alias("d"))
    ranked = pairs.withColumn("_r", F.rank().over(Window.partitionBy("p").orderBy("d"))).where(F.col("_r") <= min_pts)
    near = ranked.select("p", "o", "d")
    kdist = near.groupBy("p").agg(F.max("d").alias("k"))
    reach = near.join(kdist.select(F.col("p").alias("o"), "k"), "o").groupBy("p").agg(F.avg(F.greatest("k", "d")).alias("_m"))
    density = reach.select("p", F.when(F.col("_m") > 0, 1 / F.col("_m")).otherwise(float("inf")).alias("q"))
    both = near.join(density.select(F.col("p").alias("o"), F.col("q").alias("_qo")), "o").join(density, "p")
    part = F.when((F.col("_qo") == float("inf")) & (F.col("q") == float("inf")), 1.0).otherwise(F.col("_qo") / F.col("q"))
    return both.groupBy("p").agg(F.avg(part).alias("score")).select(F.col("p").alias("point_id"), "score")


def lof_then_cluster(points: DataFrame, k: int, z: int, *, min_pts: int = 10, seed: int = 0, refine: bool = True) -> tuple[Fit, DataFrame]:
    """Drop the ``z`` points of highest score, cluster the rest; returns the fit and the dropped ids."""
    top = lof_scores(points, min_pts).orderBy(F.desc("score"), "point_id").limit(z).select("point_id")
    ids = [r[0] for r in top.collect()]  # z rows
    rest = points.where(~F.col("point_id").isin(ids)) if ids else points
    return seeded_kmeans(rest, k, seed=seed, refine=refine), points.sparkSession.createDataFrame([(i,) for i in ids], "point_id long")
