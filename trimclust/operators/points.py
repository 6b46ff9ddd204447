"""The point table: point_id, features and weight, checked once at the boundary."""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..errors import PointError

SCHEMA = T.StructType([T.StructField("point_id", T.LongType()), T.StructField("features", T.ArrayType(T.DoubleType())), T.StructField("weight", T.DoubleType())])


@dataclass
class Facts:
    n: int
    dim: int
    weight: float


def from_array(df: DataFrame, id_col: str, vector_col: str, weight_col: str | None = None) -> DataFrame:
    """Points from an array column of any numeric type."""
    return df.select(F.col(id_col).cast("long").alias("point_id"), F.col(vector_col).cast("array<double>").alias("features"), (F.col(weight_col).cast("double") if weight_col else F.lit(1.0)).alias("weight"))


def from_columns(df: DataFrame, id_col: str, columns: list[str | Column], weight_col: str | None = None) -> DataFrame:
    """Points from numeric, boolean, date or timestamp columns (dates and times in days)."""
    kinds = dict(df.dtypes)

    def number(c):
        if isinstance(c, Column):
            return c.cast("double")
        kind = kinds[c]
        if kind == "date":
            return F.unix_date(c).cast("double")
        if kind.startswith("timestamp"):
            return F.unix_micros(F.col(c).cast("timestamp")).cast("double") / 86_400_000_000.0
        return F.col(c).cast("double")

    return df.select(F.col(id_col).cast("long").alias("point_id"), F.array(*map(number, columns)).alias("features"), (F.col(weight_col).cast("double") if weight_col else F.lit(1.0)).alias("weight"))


def from_vector(df: DataFrame, id_col: str, vector_col: str) -> DataFrame:
    """Points from a column of ML vectors."""
    from pyspark.ml.functions import vector_to_array

    return from_array(df.withColumn("_v", vector_to_array(vector_col)), id_col, "_v")


def from_map(df: DataFrame, id_col: str, map_col: str, keys: list[str]) -> DataFrame:
    """Points from a map column: one coordinate for each key, 0 where it is absent."""
    return from_columns(df, id_col, [F.coalesce(F.element_at(map_col, k), F.lit(0)) for k in keys])


def one_hot(column: str, values: list[str]) -> list[Column]:
    return [(F.col(column) == v).cast("double") for v in values]


def validate(points: DataFrame, unique: bool = True) -> Facts:
    """One aggregate over the points; raises PointError where the schema is broken."""
    bad = F.exists("features", lambda v: v.isNull() | F.isnan(v) | (F.abs(v) == float("inf")))
    r = points.agg(
        F.count(F.lit(1)).alias("n"), F.count("point_id").alias("ids"), F.min(F.size("features")).alias("lo"), F.max(F.size("features")).alias("hi"),
        F.max(F.coalesce(bad, F.lit(True))).alias("bad"), F.sum("weight").alias("w"), F.min(F.coalesce(F.col("weight"), F.lit(-1.0))).alias("least"),
    ).first()
    if not r["n"]:
        raise PointError("there are no points")
    if r["ids"] < r["n"]:
        raise PointError("a point has no id")
    if r["bad"]:
        raise PointError("a coordinate is null, not a number or infinite")
    if r["lo"] != r["hi"] or r["lo"] < 1:
        raise PointError(f"points have {r['lo']} to {r['hi']} coordinates")
    if r["least"] < 0:
        raise PointError("a weight is null or negative")
    if unique and points.groupBy("point_id").agg(F.count(F.lit(1)).alias("c")).where("c > 1").limit(1).count():
        raise PointError("a point id occurs twice")
    return Facts(r["n"], r["lo"], r["w"])


def collapse(points: DataFrame) -> DataFrame:
    """Equal points become one, with the least id and the sum of weights."""
    return points.groupBy("features").agg(F.min("point_id").alias("point_id"), F.sum("weight").alias("weight")).select("point_id", "features", "weight")


def standardise(points: DataFrame) -> DataFrame:
    """Zero mean and unit deviation in every dimension; constant dimensions become 0."""
    dim = points.select(F.size("features")).first()[0]
    return _rescaled(points, [(F.avg(F.get("features", F.lit(i))), F.stddev_pop(F.get("features", F.lit(i)))) for i in range(dim)])


def minmax(points: DataFrame) -> DataFrame:
    """Every dimension on the interval from 0 to 1."""
    dim = points.select(F.size("features")).first()[0]
    x = [F.get("features", F.lit(i)) for i in range(dim)]
    return _rescaled(points, [(F.min(v), F.max(v) - F.min(v)) for v in x])


def _rescaled(points: DataFrame, parts: list[tuple[Column, Column]]) -> DataFrame:
    r = points.agg(*(c.alias(f"{n}{i}") for i, pair in enumerate(parts) for n, c in zip("as", pair, strict=True))).first()
    new = [F.lit(0.0) if not r[f"s{i}"] else (F.get("features", F.lit(i)) - r[f"a{i}"]) / r[f"s{i}"] for i in range(len(parts))]
    return points.withColumn("features", F.array(*new))


@dataclass
class CentreSet:
    """Centres on the driver: k of them, whatever the number of points."""

    ids: np.ndarray
    coords: np.ndarray

    @classmethod
    def of(cls, df: DataFrame, id_col: str = "point_id") -> CentreSet:
        rows = df.select(id_col, "features").orderBy(id_col).collect()
        return cls(np.array([r[0] for r in rows], np.int64), np.array([r[1] for r in rows], float))

    def to_df(self, spark: SparkSession) -> DataFrame:
        return spark.createDataFrame([(int(i), [float(v) for v in x]) for i, x in zip(self.ids, self.coords, strict=True)], "centre_id long, features array<double>")

    def __len__(self) -> int:
        return len(self.ids)
