"""Stages that turn raw documents into packed training sequences.

Every stage takes (spark, docs, sf_dir) and works on all that the stage before it kept; all but the last
return the columns of documents. ``run`` writes each stage's rows to the shared folder and reads them again.
"""

from __future__ import annotations

from trimclust import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from trimclust.llm import lines, ngram_join, packing, quality, templates
from trimclust.llm.common import row_key, sized_join, stored
from trimclust.llm.queries import TOKENIZER


def drop_low_quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the classifier rejects go."""
    model = quality.fit(docs, spark.read.parquet(f"{sf_dir}/labels.parquet"))
    return quality.keep_good(docs, model)


def drop_repeated_lines(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One line of each component stays; documents of which no line stays go, n_chars follows the text."""
    found = lines.line_dedup(docs).documents
    stays = found.where("_n_dropped = 0 or trim(text) <> ''")
    return stays.select(*(F.when(F.col("_n_dropped") > 0, F.length("text").cast("long")).otherwise(F.col(c)).alias(c) if c == "n_chars" else F.col(c) for c in docs.columns))


def drop_near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of similar ones stays."""
    return ngram_join.keep_one(docs, words=5, percent=80)


def drop_benchmark_leaks(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that hold a benchmark item, verbatim or with other parameters, go."""
    leaks = stored(templates.contaminated(docs, spark.read.parquet(f"{sf_dir}/benchmark.parquet")).select(F.col("row_key").alias("_rk")).distinct())
    keyed = docs.select(F.struct(*docs.columns).alias("_row"), row_key("doc_id", "text").alias("_rk"))
    return sized_join(keyed, leaks, "_rk", "left_anti", leaks.count()).select(*(F.col(f"_row.`{c}`").alias(c) for c in docs.columns))


def pack_sequences(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Token ids in windows of 2048."""
    return packing.pack(docs, _tokenizer_assets.path(TOKENIZER), window=2048, end_id=1)


STAGES = [
    ("quality classifier", drop_low_quality),
    ("line dedup", drop_repeated_lines),
    ("n-gram Jaccard join", drop_near_copies),
    ("benchmark decontamination", drop_benchmark_leaks),
    ("packing", pack_sequences),
]

#: The first stage trains a network, which SQL can't express; tests compare with brute force instead.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for _, stage in STAGES:
        docs = stored(stage(spark, docs, sf_dir))
    return docs
