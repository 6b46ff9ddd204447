"""Streams over the events: each run processes what is there and is compared with its batch twin."""

from __future__ import annotations

import tempfile
import uuid

import numpy as np
from pyspark.sql import functions as F

from ..operators.points import CentreSet
from ..sources.fixtures import events_points
from ..streaming import stream
from .common import query

_CENTRES = CentreSet(np.array([0, 1]), np.array([[20.0, 6.0, 30.0], [80.0, 18.0, 70.0]]))
_RADIUS = 60.0
_D = [f"((round(value) - {a}) * (round(value) - {a}) + (hour(ts) - {b}) * (hour(ts) - {b}) + (CAST(json_extract_string(props, '$.k') AS DOUBLE) - {c}) * (CAST(json_extract_string(props, '$.k') AS DOUBLE) - {c}))" for a, b, c in _CENTRES.coords]
_SCORED = f"SELECT event_id AS point_id, ts, user_id, least({_D[0]}, {_D[1]}) AS d2, least({_D[0]}, {_D[1]}) > {_RADIUS * _RADIUS} AS is_outlier FROM events"


def _folder(spark) -> str:
    base = spark.conf.get("spark.checkpoint.dir", "") or tempfile.gettempdir()
    return f"{base.rstrip('/')}/stream-{uuid.uuid4().hex}"


def _points(spark, sf_dir):
    """Events as a stream of files, with their points and times."""
    schema = spark.read.parquet(f"{sf_dir}/events.parquet").schema
    raw = spark.readStream.schema(schema).option("pathGlobFilter", "events.parquet").parquet(sf_dir)
    f = F.array(F.round("value").cast("double"), F.hour("ts").cast("double"), F.get_json_object("props", "$.k").cast("double"))
    return raw.select(F.col("event_id").alias("point_id"), F.col("ts").cast("timestamp").alias("ts"), "user_id", f.alias("features"), F.lit(1.0).alias("weight"))


def _scored(spark, sf_dir):
    return stream.score_stream(_points(spark, sf_dir), _CENTRES, _RADIUS)


def _run(spark, df, keep):
    out = _folder(spark)
    stream.run_available(df, f"{out}/state", f"{out}/rows")
    return spark.read.schema(df.schema).parquet(f"{out}/rows").select(*keep)


@query(f"SELECT point_id, d2, is_outlier FROM ({_SCORED})")
def stream_score(spark, sf_dir):
    return _run(spark, _scored(spark, sf_dir), ["point_id", "d2", "is_outlier"])


@query(f"WITH s AS ({_SCORED}), w AS (SELECT time_bucket(INTERVAL 1 DAY, ts) AS start, count(*) AS n, CAST(sum(is_outlier::INT) AS BIGINT) AS n_outliers FROM s GROUP BY ALL) SELECT strftime(start, '%Y-%m-%d') AS day, n, n_outliers FROM w WHERE start + INTERVAL 1 DAY <= (SELECT max(ts) - INTERVAL 1 HOUR FROM events)")
def stream_tumbling(spark, sf_dir):
    got = _run(spark, stream.windowed_outlier_rate(_scored(spark, sf_dir), "ts", "1 day"), ["start", "n", "n_outliers"])
    return got.select(F.date_format("start", "yyyy-MM-dd").alias("day"), "n", "n_outliers")


@query()
def stream_sliding(spark, sf_dir):
    return _run(spark, stream.windowed_outlier_rate(_scored(spark, sf_dir), "ts", "2 days", "1 day"), ["start", "end", "n", "n_outliers"])


@query()
def stream_session(spark, sf_dir):
    return _run(spark, stream.outlier_sessions(_scored(spark, sf_dir), "ts", "6 hours", "user_id"), ["user_id", "start", "end", "n"])


@query("SELECT CAST(count(*) AS DOUBLE) AS weight, 12::BIGINT AS n FROM events")
def stream_sketch(spark, sf_dir):
    """Three batches of events through a sketch that follows: weights add up to the number of points."""
    s = stream.SketchStream(12)
    x = events_points(spark, sf_dir)
    for part in range(3):
        s.update(x.where(F.col("point_id") % 3 == part))
    return spark.createDataFrame([(float(s.weights.sum()), len(s.reps))], "weight double, n long")
