"""Weighted sketches: seeded input points, each standing for the points nearest to it."""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..errors import ParameterError
from .assign import cell_weights, nearest
from .points import CentreSet
from .seeding import d2_seed, oversampled_seed


@dataclass
class Sketch:
    """Representatives with weights; ``points`` gives the map from points to representatives."""

    reps: CentreSet
    weights: np.ndarray
    source: DataFrame

    def origin(self) -> DataFrame:
        return nearest(self.source, self.reps).select("point_id", F.col("centre_id").alias("rep_id"), "d2", "weight")

    def to_df(self) -> DataFrame:
        spark = self.source.sparkSession
        rows = [(int(i), [float(v) for v in x], float(w)) for i, x, w in zip(self.reps.ids, self.reps.coords, self.weights, strict=True)]
        return spark.createDataFrame(rows, "point_id long, features array<double>, weight double")


def sketch_size(k: int, z: int, size: str | int) -> int:
    if size == "guarantee":
        return 2 * (k + z)
    if size == "experiment":
        return k + z
    if isinstance(size, int) and size >= k:
        return size
    raise ParameterError(f"sketch size {size!r}: 'guarantee', 'experiment' or a number from k on")


def build_sketch(points: DataFrame, k: int, z: int, size: str | int = "guarantee", seed: int = 0, method: str = "d2") -> Sketch:
    """Seed and weigh. ``method``: "d2" draws seed after seed (some of them from one scan each), "oversampled"
    takes about a dozen scans whatever the number of seeds, and is another algorithm."""
    m = sketch_size(k, z, size)
    if method not in ("d2", "oversampled"):
        raise ParameterError(f"seeding {method!r}: 'd2' or 'oversampled'")
    reps = d2_seed(points, m, seed) if method == "d2" else oversampled_seed(points, m, seed=seed)
    sizes = {r["centre_id"]: r["weight"] for r in cell_weights(nearest(points, reps)).collect()}
    return Sketch(reps, np.array([sizes.get(int(i), 0.0) for i in reps.ids]), points)


def ratio(points: DataFrame, sketch: Sketch, centre_sets: list[CentreSet]) -> list[tuple[float, float, float, float]]:
    """For each centre set: full cost, sketch cost, full / sketch and sketch / full."""
    out = []
    small = sketch.to_df()
    for c in centre_sets:
        full, part = (nearest(p, c).agg(F.sum(F.col("weight") * F.col("d2"))).first()[0] for p in (points, small))
        out.append((full, part, full / part if part else float("inf"), part / full if full else float("inf")))
    return out
