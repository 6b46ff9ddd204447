"""Distributed union-find over links, with DataFrame operations alone.

Links are kept as (big, small). A round first hangs every node below the least neighbour of its smaller
end, then hangs the smaller ends of one node below the least of them; the number of rounds grows with the
logarithm of the longest chain. Minima are pre-aggregated before they shuffle, so a node with very many
links costs one row in each task; each round is written to the shared folder.

Few links (LOCAL at most, 16 bytes each) are joined on the driver instead: a round takes half a dozen stages,
which cost more than the work where links are few and partitions many.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import sized_join, stored

#: Links up to which the driver joins them.
LOCAL = 400_000


def _state(edges: DataFrame) -> tuple:
    r = edges.agg(F.count(F.lit(1)).alias("n"), F.sum(F.xxhash64("big", "small").cast("decimal(38,0)")).alias("h")).first()
    return r["n"], r["h"]


def joined(big: np.ndarray, small: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Nodes of the links and the least node that each reaches. In a round every root that has a link to a
    smaller one hangs below the least of them, so roots of open links at least halve."""
    nodes, at = np.unique(np.concatenate((big, small)), return_inverse=True)
    a, b = at[: len(big)], at[len(big) :]
    root = np.arange(len(nodes))
    while (apart := root[a] != root[b]).any():
        a, b = a[apart], b[apart]
        np.minimum.at(root, np.maximum(root[a], root[b]), np.minimum(root[a], root[b]))
        while ((up := root[root]) != root).any():
            root = up
    return nodes, nodes[root]


def components(links: DataFrame, a: str = "a", b: str = "b", max_rounds: int = 60) -> DataFrame:
    """(node, component): every node that has a link, with the least node that it reaches.

    Links with a null end and links of a node with itself say nothing and are passed over.
    """
    edges = stored(links.where(F.col(a) != F.col(b)).select(F.greatest(a, b).cast("long").alias("big"), F.least(a, b).cast("long").alias("small")).distinct())
    if (n := edges.count()) <= LOCAL:
        t = edges.toArrow()
        nodes, least = joined(*(t[c].to_numpy() for c in ("big", "small"))) if n else (np.empty(0, np.int64),) * 2
        return edges.sparkSession.createDataFrame(pa.table({"node": nodes, "component": least}), "node long, component long")
    before = _state(edges)
    for _ in range(max_rounds):
        if not before[0]:
            break
        both = edges.union(edges.select("small", "big"))
        least = both.groupBy(F.col("big").alias("_n")).agg(F.least(F.min("small"), F.col("_n")).alias("_m"))
        large = sized_join(edges, least, edges["small"] == F.col("_n"), "inner", before[0]).select("big", F.col("_m").alias("small")).where("big <> small").distinct()
        own = large.groupBy(F.col("big").alias("_n")).agg(F.min("small").alias("_m"))
        small = sized_join(large, own, large["big"] == F.col("_n"), "inner", before[0])
        hung = small.where("small <> _m").select(F.col("small").alias("big"), F.col("_m").alias("small"))
        edges = stored(hung.union(own.select(F.col("_n").alias("big"), F.col("_m").alias("small"))).distinct())
        now = _state(edges)
        if now == before:
            break
        before = now
    else:
        raise RuntimeError("components did not settle")
    return edges.select(F.col("big").alias("node"), F.col("small").alias("component")).union(edges.select("small", "small")).distinct()
