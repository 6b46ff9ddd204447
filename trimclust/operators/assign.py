"""Nearest and second-nearest centres of points; cells and their sizes."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.distance import UNROLL, block, squared_to
from ..shipping import ship
from .points import CentreSet


def _literal(features: Column, centres: CentreSet) -> list[Column]:
    return [F.struct(squared_to(features, x).alias("d2"), F.lit(int(i)).cast("long").alias("centre_id")) for i, x in zip(centres.ids, centres.coords, strict=True)]


def matrix(column: pa.Array, dim: int) -> np.ndarray:
    """Rows of an Arrow list column as a matrix."""
    at = column.offsets.to_numpy()
    return column.values.to_numpy(zero_copy_only=False)[at[0] : at[-1]].reshape(-1, dim)


def _kernel(centres: CentreSet, two: bool, carried: list[str]):
    """Arrow kernel: a block of points against the matrix of centres, ties to the lower id."""
    order = np.argsort(centres.ids, kind="stable")
    ids, coords = centres.ids[order], centres.coords[order]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            if not batch.num_rows:
                continue
            x = matrix(batch.column("features"), coords.shape[1])
            out = []
            for a in range(0, len(x), 4096):
                d = block(x[a : a + 4096], coords)
                row = np.arange(len(d))
                first = d.argmin(axis=1)
                cols = [ids[first], d[row, first]]
                if two:
                    d[row, first], best = np.inf, d[row, first].copy()
                    second = d.argmin(axis=1)
                    cols = [ids[first], best, np.where(len(ids) > 1, ids[second], -1), d[row, second]]
                out.append(cols)
            made = [np.concatenate([o[j] for o in out]) for j in range(len(out[0]))]
            names = ["centre_id", "d2", "second_id", "second_d2"][: len(made)]
            yield pa.RecordBatch.from_arrays([batch.column(c) for c in carried] + [pa.array(m) for m in made], carried + names)

    return run


def nearest(points: DataFrame, centres: CentreSet, engine: str = "auto") -> DataFrame:
    """The points with centre_id and d2 of their nearest centre; ties to the lower id. Map-only."""
    if engine == "auto":
        engine = "literal" if centres.coords.size <= UNROLL else "arrow"
    if engine == "literal":
        best = F.array_min(F.array(*_literal(F.col("features"), centres)))
        return points.withColumn("_b", best).select(*points.columns, F.col("_b.centre_id").alias("centre_id"), F.col("_b.d2").alias("d2"))
    ship(points.sparkSession)
    schema = ", ".join(f"`{c}` {t}" for c, t in points.dtypes) + ", centre_id long, d2 double"
    return points.mapInArrow(_kernel(centres, False, points.columns), schema)


def nearest_two(points: DataFrame, centres: CentreSet, engine: str = "auto") -> DataFrame:
    """As ``nearest``, with second_id and second_d2 (-1 and infinity where there is one centre)."""
    if engine == "auto":
        engine = "literal" if centres.coords.size <= UNROLL else "arrow"
    if engine == "literal":
        every = F.array_sort(F.array(*_literal(F.col("features"), centres)))
        none = F.struct(F.lit(float("inf")).alias("d2"), F.lit(-1).cast("long").alias("centre_id"))
        two = points.withColumn("_b", every).select(*points.columns, F.get("_b", F.lit(0)).alias("_x"), F.coalesce(F.get("_b", F.lit(1)), none).alias("_y"))
        return two.select(*points.columns, F.col("_x.centre_id").alias("centre_id"), F.col("_x.d2").alias("d2"), F.col("_y.centre_id").alias("second_id"), F.col("_y.d2").alias("second_d2"))
    ship(points.sparkSession)
    schema = ", ".join(f"`{c}` {t}" for c, t in points.dtypes) + ", centre_id long, d2 double, second_id long, second_d2 double"
    return points.mapInArrow(_kernel(centres, True, points.columns), schema)


def nearest_joined(points: DataFrame, centres: DataFrame) -> DataFrame:
    """The same by a join with a (small, broadcast) centre table: for centres that aren't on the driver."""
    from ..functions.distance import squared

    pairs = points.crossJoin(F.broadcast(centres.select(F.col("centre_id").alias("_c"), F.col("features").alias("_f"))))
    best = pairs.groupBy("point_id").agg(F.min(F.struct(squared(F.col("features"), F.col("_f")).alias("d2"), F.col("_c").alias("centre_id"))).alias("_b"))
    return best.select("point_id", F.col("_b.centre_id").alias("centre_id"), F.col("_b.d2").alias("d2"))


def cell_weights(assigned: DataFrame) -> DataFrame:
    """centre_id, points and weight of each cell that has points."""
    return assigned.groupBy("centre_id").agg(F.count(F.lit(1)).alias("n_points"), F.sum("weight").alias("weight"))
