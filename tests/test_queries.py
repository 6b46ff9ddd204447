"""Every query with SQL gives the rows of its SQL at the smallest scale."""

import duckdb
import pytest

from trimclust.queries import all_oracles, all_queries

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
#: Unrolled chains that take the SQL engine long, and streams, which start a query each: run by the driver.
SLOW = {"plain_search", "double_swap_best", "stream_score", "stream_tumbling"}


@pytest.fixture(scope="module")
def con(sf):
    c = duckdb.connect(config={"threads": 2, "memory_limit": "2GB"})
    for t in TABLES:
        c.execute(f"CREATE VIEW {t} AS SELECT * FROM read_parquet('{sf}/{t}.parquet')")
    yield c
    c.close()


@pytest.mark.parametrize("name", sorted(set(all_oracles()) - SLOW))
def test_sql(spark, sf, con, name):
    df = all_queries()[name](spark, sf)
    cols = ", ".join(f'"{c}"' for c in sorted(df.columns))
    want = con.execute(f"SELECT {cols} FROM ({all_oracles()[name]})").fetchall()
    got = [tuple(r) for r in df.select(*sorted(df.columns)).collect()]
    assert sorted(map(str, got)) == sorted(map(str, want))
