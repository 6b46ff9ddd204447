"""Spread of a point set and the axioms of its metric."""

from __future__ import annotations

import math

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.distance import expr, squared_to
from .pairs import extremes
from .seeding import first_seed


def spread(points: DataFrame, exact: bool = True) -> tuple[float, float, float]:
    """Least and largest distance between distinct points, and their quotient. The exact form compares
    all pairs; the other bounds the largest distance by twice the radius around one point (one scan)."""
    if not exact:
        _, x = first_seed(points)
        far = points.agg(F.sqrt(F.max(squared_to(F.col("features"), x)))).first()[0]
        return 0.0, 2 * far, float("inf")
    lo, hi = extremes(points)
    return (math.sqrt(lo), math.sqrt(hi), math.sqrt(hi) / math.sqrt(lo)) if lo else (0.0, 0.0, 0.0)


def violations(points: DataFrame, metric: str = "euclidean", slack: float = 1e-9) -> DataFrame:
    """Triples that break the triangle inequality (none for a metric); cubic, so for a sample."""
    p = lambda n, f: points.select(F.col("point_id").alias(n), F.col("features").alias(f))
    rows = p("a", "x").join(p("b", "y"), F.col("a") < F.col("b")).join(p("c", "z"), (F.col("c") != F.col("a")) & (F.col("c") != F.col("b")))
    d = lambda u, v: expr(F.col(u), F.col(v), metric)
    return rows.where(d("x", "y") > (d("x", "z") + d("z", "y")) * (1 + slack)).select("a", "b", "c")


def from_pairs(pairs: DataFrame) -> DataFrame:
    """A symmetric distance table from rows (a, b, d), with zeros on the diagonal: for metrics that have
    no coordinates."""
    both = pairs.select("a", "b", "d").union(pairs.select("b", "a", "d"))
    own = pairs.select(F.col("a").alias("x")).union(pairs.select("b")).distinct()
    return both.union(own.select("x", "x", F.lit(0.0)))
