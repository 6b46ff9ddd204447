"""Accuracy of found outliers against true ones, and comparisons of costs."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def report(found: DataFrame, truth: DataFrame) -> DataFrame:
    """n_found, n_true, n_hit, precision, recall and f1 of point ids (one row)."""
    f, t = found.select("point_id").distinct(), truth.select("point_id").distinct()
    one = F.lit(1)
    counts = f.agg(F.count(one).alias("n_found")).crossJoin(t.agg(F.count(one).alias("n_true"))).crossJoin(f.join(t, "point_id", "left_semi").agg(F.count(one).alias("n_hit")))
    p, r = (F.when(F.col(n) > 0, F.col("n_hit") / F.col(n)).otherwise(0.0) for n in ("n_found", "n_true"))
    return counts.withColumn("precision", p).withColumn("recall", r).withColumn("f1", F.when(F.col("n_hit") > 0, 2 * p * r / (p + r)).otherwise(0.0))


def cost_gain(ours: float, theirs: float) -> float:
    """Share of the other cost that is saved."""
    return 1 - ours / theirs if theirs else 0.0


def averaged(runs: DataFrame, by: list[str], measures: list[str]) -> DataFrame:
    """Means over trials: measures are taken per trial first, then averaged."""
    return runs.groupBy(*by).agg(*(F.avg(m).alias(m) for m in measures), F.count(F.lit(1)).alias("trials"))


def confusion(found: DataFrame, labelled: DataFrame) -> DataFrame:
    """(label, kept, left_out) counts."""
    out = labelled.join(found.select("point_id").distinct().withColumn("_f", F.lit(1)), "point_id", "left")
    return out.groupBy("label").agg(F.sum(F.when(F.col("_f").isNull(), 1).otherwise(0)).alias("n_kept"), F.sum(F.coalesce("_f", F.lit(0))).alias("n_left_out"))
