"""Farthest-first centres, with outliers on a sketch."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..operators.assign import nearest
from ..operators.far import farthest, kept
from ..operators.points import CentreSet
from ..operators.seeding import first_seed


def kcenter_greedy(points: DataFrame, k: int, z: float = 0, start: str | int = "lowest") -> tuple[CentreSet, float]:
    """k centres, each the farthest of the copies that remain when the z farthest are left out; and the
    largest distance kept. One scan for each centre."""
    i, x = first_seed(points, start)
    ids, coords = [i], [x]

    def rest() -> DataFrame:
        near = nearest(points, CentreSet(np.array(ids), np.array(coords, float)))
        return kept(near, farthest(near, z)) if z else near

    while len(ids) < k:
        r = rest().where("d2 > 0").agg(F.max_by(F.struct("point_id", "features"), F.struct(F.col("d2"), -F.col("point_id"))).alias("m")).first()["m"]
        if r is None:
            break
        ids.append(r["point_id"])
        coords.append(list(r["features"]))
    return CentreSet(np.array(ids), np.array(coords, float)), float(rest().agg(F.sqrt(F.max("d2"))).first()[0] or 0.0)
