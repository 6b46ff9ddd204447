"""Streams of points: scoring against a model, windows of outlier rates, and a sketch that follows."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators.assign import cell_weights, nearest
from ..operators.points import CentreSet
from ..operators.search import Weighted
from ..operators.seeding import d2_seed_local


def read_points(spark: SparkSession, path: str, schema: str, files_per_trigger: int = 1) -> DataFrame:
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", files_per_trigger).parquet(path)


def score_stream(stream: DataFrame, centres: CentreSet, radius: float) -> DataFrame:
    """Stateless: centre_id, d2 and is_outlier of every arriving point."""
    return nearest(stream, centres).withColumn("is_outlier", F.col("d2") > radius * radius)


def windowed_outlier_rate(scored: DataFrame, time_col: str, width: str, slide: str | None = None, lateness: str = "1 hour") -> DataFrame:
    """Counts of points and outliers by window; rows later than the watermark are dropped."""
    window = F.window(time_col, width, slide) if slide else F.window(time_col, width)
    return scored.withWatermark(time_col, lateness).groupBy(window.alias("w")).agg(F.count(F.lit(1)).alias("n"), F.sum(F.col("is_outlier").cast("long")).alias("n_outliers")).select(F.col("w.start").alias("start"), F.col("w.end").alias("end"), "n", "n_outliers")


def outlier_sessions(scored: DataFrame, time_col: str, gap: str, key: str, lateness: str = "1 hour") -> DataFrame:
    """Sessions of outliers of a key."""
    out = scored.where("is_outlier").withWatermark(time_col, lateness)
    return out.groupBy(F.session_window(time_col, gap).alias("w"), key).agg(F.count(F.lit(1)).alias("n")).select(key, F.col("w.start").alias("start"), F.col("w.end").alias("end"), "n")


def run_available(df: DataFrame, checkpoint: str, out: str, mode: str = "append") -> None:
    """Process what is there, then stop."""
    q = df.writeStream.outputMode(mode).format("parquet").option("checkpointLocation", checkpoint).option("path", out).trigger(availableNow=True).start()
    q.awaitTermination()


class SketchStream:
    """A weighted sketch of all batches so far: each batch is weighed on new seeds together with the old
    representatives, whose weights go on. Weights add up exactly; the quality of such a sketch of sketches
    is measured, not promised."""

    def __init__(self, size: int, seed: int = 0):
        self.size, self.seed, self.batch = size, seed, 0
        self.reps, self.weights = CentreSet(np.empty(0, np.int64), np.empty((0, 0))), np.empty(0)

    def update(self, points: DataFrame) -> None:
        """Called for each batch (foreachBatch passes the batch id as well)."""
        from ..operators.seeding import d2_seed, oversampled_seed

        if not points.head(1):
            return
        new = (oversampled_seed if self.size > 64 else d2_seed)(points, self.size, seed=self.seed + self.batch)
        sizes = {r["centre_id"]: r["weight"] for r in cell_weights(nearest(points, new)).collect()}
        w = np.array([sizes.get(int(i), 0.0) for i in new.ids])
        if len(self.reps):
            ids, x = np.concatenate((self.reps.ids, new.ids)), np.concatenate((self.reps.coords, new.coords))
            w = np.concatenate((self.weights, w))
            p = Weighted(np.arange(len(ids)), x, w)
            pick = d2_seed_local(p.ids, p.x, p.w, self.size, self.seed, tag=f"merge{self.batch}")
            from ..functions.distance import block

            to = block(x, x[pick]).argmin(axis=1)
            self.reps = CentreSet(ids[pick], x[pick])
            self.weights = np.bincount(to, w, len(pick))
        else:
            self.reps, self.weights = new, w
        self.batch += 1

    def foreach_batch(self, df: DataFrame, batch_id: int) -> None:
        self.update(df)
