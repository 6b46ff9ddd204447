"""Objectives over assigned points (columns d2, weight, centre_id)."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .far import kept


def kmeans() -> Column:
    return F.sum(F.col("weight") * F.col("d2"))


def kmedian() -> Column:
    return F.sum(F.col("weight") * F.sqrt("d2"))


def kcenter() -> Column:
    return F.sqrt(F.max("d2"))


def l2norm() -> Column:
    return F.sqrt(kmeans())


def trimmed(assigned: DataFrame, discarded: DataFrame) -> float:
    """Sum of squares over the copies that are kept."""
    return kept(assigned, discarded).agg(kmeans()).first()[0] or 0.0


def summary(assigned: DataFrame) -> DataFrame:
    return assigned.agg(kmeans().alias("kmeans"), kmedian().alias("kmedian"), kcenter().alias("kcenter"), l2norm().alias("l2norm"))
