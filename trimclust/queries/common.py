"""Registry of queries and the SQL pieces that their oracles share."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
ORACLES: dict[str, str] = {}


def query(sql: str | None = None, name: str | None = None):
    """Register a function under its name, with the SQL of its result if SQL can express it."""

    def add(f: Query) -> Query:
        key = name or f.__name__
        QUERIES[key] = f
        if sql is not None:
            ORACLES[key] = sql
        return f

    return add


#: Centres that the small examples use.
CENTRES = (0, 7, 19)
K, Z = 3, 4

SMALL = "SELECT vec_id AS p, list_transform(embedding[1:8], lambda x: round(CAST(x AS DOUBLE) * 100)) AS f, 1.0::DOUBLE AS w, label FROM embeddings WHERE vec_id < 80"
LARGE = "SELECT vec_id AS p, list_transform(embedding, lambda x: round(CAST(x AS DOUBLE) * 1000)) AS f, 1.0::DOUBLE AS w, label FROM embeddings"


def sqd(a: str, b: str) -> str:
    """Exact for whole coordinates."""
    return f"(list_inner_product({a}, {a}) + list_inner_product({b}, {b}) - 2 * list_inner_product({a}, {b}))"


def nearest_sql(points: str = "x", centres: str = "c") -> str:
    """CTE body: p, f, w, centre, d2 of the nearest centre, ties to the lower id."""
    return f"SELECT p, f, w, label, c.id AS centre, d2 FROM (SELECT x.*, c.id, {sqd('x.f', 'c.f')} AS d2, row_number() OVER (PARTITION BY x.p ORDER BY {sqd('x.f', 'c.f')}, c.id) AS r FROM {points} x, {centres} c) c WHERE r = 1"


def with_centres(ids=CENTRES) -> str:
    """CTEs x (points), c (centres) and a (assignment)."""
    return f"x AS ({LARGE}), c AS (SELECT p AS id, f FROM x WHERE p IN {tuple(ids)}), a AS ({nearest_sql()})"
