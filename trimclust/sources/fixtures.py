"""Point sets from the given tables, with integer coordinates: sums of squares are exact then, whatever
their order, so results agree between engines and partitionings."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators.points import collapse, from_columns


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def emb_q(spark: SparkSession, sf_dir: str) -> DataFrame:
    t = table(spark, sf_dir, "embeddings")
    return t.select(F.col("vec_id").alias("point_id"), F.transform("embedding", lambda x: F.round(x.cast("double") * 1000)).alias("features"), F.lit(1.0).alias("weight"), "label")


def emb_small(spark: SparkSession, sf_dir: str, rows: int = 80) -> DataFrame:
    """A small fixture for traces that SQL unrolls: eight dimensions of the first vectors."""
    t = table(spark, sf_dir, "embeddings").where(F.col("vec_id") < rows)
    return t.select(F.col("vec_id").alias("point_id"), F.transform(F.slice("embedding", 1, 8), lambda x: F.round(x.cast("double") * 100)).alias("features"), F.lit(1.0).alias("weight"), "label")


def _collapsed(df: DataFrame, columns: list) -> DataFrame:
    ided = df.select(F.lit(0).cast("long").alias("_id"), *(F.round(c).cast("double").alias(f"x{i}") for i, c in enumerate(columns)))
    grouped = ided.groupBy(*(f"x{i}" for i in range(len(columns)))).agg(F.count(F.lit(1)).cast("double").alias("weight"))
    key = F.xxhash64(*(F.col(f"x{i}") for i in range(len(columns))))
    return grouped.select(key.alias("point_id"), F.array(*(f"x{i}" for i in range(len(columns)))).alias("features"), "weight")


def line_q(spark: SparkSession, sf_dir: str) -> DataFrame:
    t = table(spark, sf_dir, "lineitem")
    return _collapsed(t, [F.col("l_quantity"), F.col("l_extendedprice") / 1000, F.col("l_discount") * 100, F.col("l_tax") * 100])


def orders_points(spark: SparkSession, sf_dir: str) -> DataFrame:
    t = table(spark, sf_dir, "orders")
    days = F.datediff("o_orderdate", F.lit("1992-01-01"))
    return from_columns(t, "o_orderkey", [F.round(F.col("o_totalprice") / 1000), F.floor(days / 30), F.substring("o_orderpriority", 1, 1).cast("int")])


def events_points(spark: SparkSession, sf_dir: str) -> DataFrame:
    t = table(spark, sf_dir, "events")
    return from_columns(t, "event_id", [F.round("value"), F.hour("ts"), F.get_json_object("props", "$.k").cast("int")])


def part_q(spark: SparkSession, sf_dir: str) -> DataFrame:
    return collapse(from_columns(table(spark, sf_dir, "part"), "p_partkey", [F.col("p_size"), F.round("p_retailprice")]))


def doc_feat(spark: SparkSession, sf_dir: str) -> DataFrame:
    words = F.split("text", r"\s+")
    t = table(spark, sf_dir, "documents").join(table(spark, sf_dir, "labels"), "doc_id", "left")
    cols = [F.floor(F.length("text") / 100), F.floor(F.size(words) / 10), F.floor(1000 * F.size(F.array_distinct(words)) / F.size(words)), F.size(F.split("text", "\n")) - 1]
    return from_columns(t, "doc_id", cols).join(t.select(F.col("doc_id").alias("point_id"), F.col("quality").alias("label")), "point_id")


def supp_open(spark: SparkSession, sf_dir: str) -> DataFrame:
    t = table(spark, sf_dir, "supplier")
    return t.select(F.col("s_suppkey").alias("point_id"), F.array(F.round(F.col("s_acctbal") / 100)).alias("features"), F.lit(1.0).alias("weight"), F.greatest(F.lit(1.0), F.round(F.abs("s_acctbal") / 100)).alias("open_cost"))
