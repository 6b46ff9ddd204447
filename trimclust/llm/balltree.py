"""Exact inner-product top-k by ball trees, branch and bound.

Vectors are cut into shards of bounded size where they lie (no shuffle), and each shard is a ball tree:
nodes hold a centre and a radius, so centre . q + radius * |q| bounds every score below a node. Queries
come in blocks of bounded size. A block is answered in two rounds: every shard first scores each query's
most promising leaf, which gives a score that the final k-th can't fall below; with that shared score the
shards then walk their leaves in order of falling bounds and stop where the bound falls below the k-th
score so far. Bounds at the k-th score itself are still opened, since ties go to the smaller id.

Scores are integers: components become floor(scale * x) first. Vectors that are null or hold a null or
non-finite component take no part; vectors of different lengths don't meet. A query doesn't meet rows of
its own id. Rows repeated with equal ids are candidates each; query rows equal in id and vector are one
query, those of one id with different vectors are answered each. An empty table gives no rows.
"""

from __future__ import annotations

import pickle
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import ship_code, stored
from .textvec import lean

SHARD_ROWS, LEAF_ROWS, BLOCK_QUERIES = 8192, 256, 8192
_FOUND = "query_key long, query_id long, vec_id long, score long"


def build_tree(x: np.ndarray, leaf: int = LEAF_ROWS) -> dict[str, np.ndarray]:
    """Nodes of a ball tree, parents before children. Points are split at the median of the coordinate
    with the largest spread, by position, so equal points end as well."""
    order = np.arange(len(x))
    centre, radius, parent, span = [], [], [], []
    todo = [(0, len(x), -1)]
    while todo:
        a, b, up = todo.pop()
        rows = order[a:b]
        pts = x[rows]
        c = pts.mean(axis=0)
        me = len(centre)
        centre.append(c)
        radius.append(float(np.sqrt(((pts - c) ** 2).sum(axis=1).max())))
        parent.append(up)
        leafy = b - a <= leaf
        span.append((a, b) if leafy else (-1, -1))
        if not leafy:
            axis = int(np.argmax(pts.max(axis=0) - pts.min(axis=0)))
            half = (b - a) // 2
            order[a:b] = rows[np.argpartition(pts[:, axis], half)]
            todo += [(a, a + half, me), (a + half, b, me)]
    return {"order": order, "centre": np.array(centre), "radius": np.array(radius), "parent": np.array(parent), "span": np.array(span)}


def _exact_product(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Integer inner products; floats do where every partial sum is an exact double."""
    top = a.shape[1] * max(1.0, float(np.abs(a).max(initial=0))) * max(1.0, float(np.abs(b).max(initial=0)))
    if top < 2**53:
        return a @ b.T
    wide = a.astype(np.int64).astype(object) @ b.astype(np.int64).astype(object).T
    return np.clip(wide, -(2**63), 2**63 - 1)


class Best:
    """The k best (score, id) of each query, score falling, then id rising."""

    def __init__(self, ids: np.ndarray, k: int, floor: np.ndarray):
        self.ids, self.k, self.floor = ids, k, floor
        self.rows: list[list[tuple]] = [[] for _ in ids]

    def kth(self) -> np.ndarray:
        own = np.array([float(r[-1][0]) if len(r) == self.k else -np.inf for r in self.rows])
        return np.maximum(own, self.floor)

    def offer(self, q: int, scores: np.ndarray, ids: np.ndarray, kth: float) -> None:
        hit = np.flatnonzero((scores >= kth) & (ids != self.ids[q]))
        if len(hit):
            s = scores[hit]
            if len(hit) > self.k:
                by = np.lexsort((ids[hit], -s if s.dtype != object else np.array([-int(v) for v in s], object)))[: self.k]
                hit, s = hit[by], s[by]
            merged = self.rows[q] + [(int(v), int(i)) for v, i in zip(s, ids[hit], strict=True)]
            self.rows[q] = sorted(merged, key=lambda t: (-t[0], t[1]))[: self.k]


def search_tree(tree: dict[str, np.ndarray], ids: np.ndarray, x: np.ndarray, best: Best, queries: np.ndarray, leaves: int | None = None) -> None:
    """Offer to ``best`` what a tree holds; only each query's first ``leaves`` leaves, if given."""
    norm = np.sqrt((queries**2).sum(axis=1))
    bound = tree["centre"] @ queries.T + np.outer(tree["radius"], norm)
    bound += 1e-9 * (1 + np.abs(bound) + np.outer(tree["radius"], norm))
    for node in range(1, len(bound)):
        np.minimum(bound[node], bound[tree["parent"][node]], out=bound[node])
    leaf = np.flatnonzero(tree["span"][:, 0] >= 0)
    bound = bound[leaf]
    first = np.argsort(-bound, axis=0, kind="stable")
    active = np.arange(len(queries))
    for turn in range(len(leaf) if leaves is None else min(leaves, len(leaf))):
        kth = best.kth()
        active = active[bound[first[turn, active], active] >= kth[active]]
        if not len(active):
            break
        at = first[turn, active]
        for node in np.unique(at).tolist():
            a, b = tree["span"][leaf[node]]
            rows = tree["order"][a:b]
            group = active[at == node]
            scores = _exact_product(queries[group], x[rows])
            for q, s in zip(group.tolist(), scores, strict=True):
                best.offer(q, s, ids[rows], kth[q])


def _shards(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    held: dict[int, list] = {}

    def flush(dim: int) -> pa.RecordBatch:
        ids, x = np.concatenate([h[0] for h in held[dim]]), np.concatenate([h[1] for h in held[dim]])
        held[dim] = []
        blob = pickle.dumps({"ids": ids, "x": x, "tree": build_tree(x)}, protocol=5)
        return pa.RecordBatch.from_arrays([pa.array([dim], pa.int32()), pa.array([len(ids)], pa.int64()), pa.array([blob], pa.binary())], ["dim", "n", "shard"])

    for batch in batches:
        ids = batch.column("vec_id").to_numpy(zero_copy_only=False)
        items = batch.column("items")
        size = np.diff(items.offsets.to_numpy())
        flat, off = items.values.to_numpy(zero_copy_only=False), items.offsets.to_numpy()
        for dim in np.unique(size).tolist():
            rows = np.flatnonzero(size == dim)
            x = flat[(off[rows][:, None] + np.arange(dim)).reshape(-1)].reshape(len(rows), dim) if dim else np.zeros((len(rows), 0))
            for a in range(0, len(rows), SHARD_ROWS):
                held.setdefault(dim, []).append((ids[rows[a : a + SHARD_ROWS]], x[a : a + SHARD_ROWS]))
                if sum(len(h[0]) for h in held[dim]) >= SHARD_ROWS:
                    yield flush(dim)
    for dim in held:
        if held[dim]:
            yield flush(dim)


def quantised(vectors: DataFrame, scale: int = 256, id_col: str = "vec_id", vector_col: str = "embedding") -> DataFrame:
    """vec_id and items (integers as doubles) of the vectors that take part."""
    x = F.col(vector_col).cast("array<double>")
    whole = F.col(vector_col).isNotNull() & F.col(id_col).isNotNull() & F.forall(x, lambda v: v.isNotNull() & ~F.isnan(v) & (F.abs(v) < float("inf")))
    items = F.transform(x, lambda v: _floor(v * F.lit(float(scale))))
    return vectors.where(whole).select(F.col(id_col).cast("long").alias("vec_id"), items.alias("items"))


def _floor(v):
    """floor as a double, whatever the size (the built-in gives a long, which large values overflow)."""
    return F.when(F.abs(v) < 2.0**53, F.floor(F.when(F.abs(v) < 2.0**53, v).otherwise(0.0)).cast("double")).otherwise(v)


def _answer(keys: np.ndarray, ids: np.ndarray, q: np.ndarray, k: int, floor: np.ndarray, leaves: int | None):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        best = Best(ids, k, floor)
        for batch in batches:
            for dim, shard in zip(batch.column("dim").to_pylist(), batch.column("shard"), strict=True):
                if dim == q.shape[1]:
                    got = pickle.loads(shard.as_buffer())
                    search_tree(got["tree"], got["ids"], got["x"], best, q, leaves)
        rows = [(int(key), int(i), v, s) for key, i, r in zip(keys, ids, best.rows, strict=True) for s, v in r]
        cols = list(zip(*rows, strict=True)) if rows else [()] * 4
        yield pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in cols], ["query_key", "query_id", "vec_id", "score"])

    return run


def top_k(vectors: DataFrame, queries: DataFrame, k: int = 5, *, scale: int = 256, id_col: str = "vec_id", vector_col: str = "embedding", block: int = BLOCK_QUERIES) -> DataFrame:
    """query_id, rank, vec_id, score: the k highest scores of each query, ties to the smaller id."""
    spark = vectors.sparkSession
    ship_code(spark)
    shards = stored(quantised(vectors, scale, id_col, vector_col).mapInArrow(lean(_shards), "dim int, n long, shard binary"))
    asked = stored(quantised(queries, scale, id_col, vector_col).dropDuplicates().select("*", F.size("items").alias("dim"), F.xxhash64("vec_id", "items").alias("query_key")))
    out = None
    for dim, n in sorted((r["dim"], r["count"]) for r in asked.groupBy("dim").count().collect()):
        parts = -(-n // block)
        for p in range(parts):
            mine = asked.where((F.col("dim") == dim) & (F.pmod("query_key", F.lit(parts)) == p)).toArrow()
            if mine.num_rows:
                ids = mine["vec_id"].to_numpy()
                q = np.array(mine["items"].to_pylist(), float).reshape(len(ids), dim)
                found = _block(shards.where(F.col("dim") == dim), mine["query_key"].to_numpy(), ids, q, k)
                out = found if out is None else out.union(found)
    if out is None:
        return spark.createDataFrame([], "query_id long, rank int, vec_id long, score long")
    return out


def _block(shards: DataFrame, keys: np.ndarray, ids: np.ndarray, q: np.ndarray, k: int) -> DataFrame:
    best = Window.partitionBy("query_key").orderBy(F.desc("score"), "vec_id")
    probe = shards.mapInArrow(lean(_answer(keys, ids, q, k, np.full(len(ids), -np.inf), 1)), _FOUND)
    ranked = probe.withColumn("rank", F.row_number().over(best)).where(F.col("rank") == k)
    known = {r["query_key"]: r["score"] for r in ranked.select("query_key", "score").collect()}  # a block's queries at most
    floor = np.array([float(known.get(int(i), -np.inf)) for i in keys])
    found = shards.mapInArrow(lean(_answer(keys, ids, q, k, floor, None)), _FOUND)
    return found.withColumn("rank", F.row_number().over(best)).where(F.col("rank") <= k).select("query_id", F.col("rank").cast("int").alias("rank"), "vec_id", "score")
