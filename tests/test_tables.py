"""Queries read the tables that their jobs stand on."""

import math

import pytest

from trimclust.plans import theory
from trimclust.queries import all_queries


def _files(df):
    return {f.rsplit("/", 1)[1] for f in df.inputFiles()}


def test_bounds_of_a_tables_parameters(spark, sf):
    df = all_queries()["bound_table"](spark, sf)
    assert _files(df) == {"lineitem.parquet"}
    rows = df.collect()
    assert sum(r["n_rows"] for r in rows) == spark.read.parquet(f"{sf}/lineitem.parquet").count()
    for r in rows:
        assert r["plain"] == pytest.approx(theory.plain_bound(r["t"]), abs=1e-6)
        assert (r["delta"] == 0 and r["ratio"] is None) or r["ratio"] == pytest.approx(theory.bound(r["delta"]), abs=1e-5)
        assert r["best_ratio"] == 273.70406 and (r["ratio"] or math.inf) > r["best_ratio"]


def test_planted_mixture_stands_on_events(spark, sf):
    from trimclust.sources import planted

    df = all_queries()["src_planted_mixture"](spark, sf)
    assert _files(df) == {"events.parquet"} and df.columns == ["point_id", "features", "weight", "planted"]
    n = spark.read.parquet(f"{sf}/events.parquet").count()
    planted.register(spark)
    made = spark.read.format("planted_mixture").option("n", n).option("k", 5).option("d", 3).option("z", 10).load()
    got = sorted(map(tuple, df.collect()))
    assert len(got) == n and sum(r[3] for r in got) == 10
    assert got == sorted(map(tuple, made.collect()))
