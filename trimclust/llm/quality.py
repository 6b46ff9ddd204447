"""Quality classifier: random-indexing word vectors, pooled per document, and a small network.

Every word owns a sparse random index vector drawn from its hash; a word's vector is the sum of the index
vectors of the words around it, over all documents. Words share 2**15 rows by hash, so the table of word
vectors has a fixed size however many words there are. Each task sums its own table and hands on the rows it
touched, compressed; tables are added as a stream. A document is the mean of its words' vectors. On a
bounded sample of labelled documents (``max_train``, a parameter) numpy trains a network with one hidden
layer, and a temperature fitted on a part of the sample that training didn't see calibrates its
probabilities.

Words are runs of letters and digits or runs of other signs; a capital first letter counts as a small one.
Labels, language, source and id are never inputs of a score. Nulls: null text is an empty text, which has
a score, too; labels that are null or contradict one another are passed over. Where rows share an id and
have different texts, the text of the least hash is learned from and each row has its own score. Without any label of one
of the two kinds every score is the share of the other kind (0.5 without labels).
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import zstandard
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import ship_code, stored, text_rows
from .textvec import _VALUE, _VALUE_LOWER, lean, mix64, slices, span_hashes

ROWS, DIM, NONZERO, REACH = 1 << 15, 32, 4, 2
BLOCK = 1024
MAX_TRAIN = 20_000

_KIND = np.full(256, 2, np.uint8)
_KIND[[9, 10, 11, 12, 13, 32]] = 0
_KIND[48:58] = _KIND[65:91] = _KIND[97:123] = 1
_KIND[128:] = 1


def word_rows(data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Table rows of all words, and where each text's words begin."""
    n = len(data)
    if not n:
        return np.empty(0, np.int64), np.zeros(len(offsets), np.int64)
    kind = _KIND[data]
    edge = np.zeros(n + 1, bool)
    edge[offsets] = True
    change = np.ones(n + 1, bool)
    change[1:n] = kind[1:] != kind[:-1]
    change |= edge
    starts = np.flatnonzero(change[:n] & (kind > 0))
    ends = np.flatnonzero(change[1:] & (kind > 0)) + 1
    value = _VALUE[data]
    value[starts] = _VALUE_LOWER[data[starts]]
    return (span_hashes(value, starts, ends) % np.uint64(ROWS)).astype(np.int64), np.searchsorted(starts, offsets)


def index_vectors() -> tuple[np.ndarray, np.ndarray]:
    """Columns and signs of the sparse index vector of each table row."""
    draw = mix64(np.arange(ROWS * NONZERO, dtype=np.uint64) + np.uint64(0xC0FFEE)).reshape(ROWS, NONZERO)
    return (draw % np.uint64(DIM)).astype(np.int64), np.where(draw >> np.uint64(63), 1.0, -1.0)


def _contexts(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    column, sign = index_vectors()
    total = np.zeros(ROWS * DIM)
    for batch in batches:
        for _, _, data, offsets in slices(batch.column(0)):
            row, at = word_rows(data, offsets)
            text = np.repeat(np.arange(len(at) - 1), np.diff(at))
            for reach in range(1, REACH + 1):
                a, b = row[:-reach], row[reach:]
                same = text[:-reach] == text[reach:]
                a, b = a[same], b[same]
                for x, y in ((a, b), (b, a)):
                    np.add.at(total, (x[:, None] * DIM + column[y]).reshape(-1), sign[y].reshape(-1))
    yield from _blocks(total)


def _blocks(total: np.ndarray) -> Iterator[pa.RecordBatch]:
    table = total.reshape(-1, BLOCK, DIM)
    used = [i for i in range(len(table)) if table[i].any()]
    yield pa.RecordBatch.from_arrays([pa.array(used, pa.int32()), pa.array([_packed(table[i]) for i in used], pa.binary())], ["block", "body"])


def _packed(block: np.ndarray) -> bytes:
    """Whole numbers, the bytes of one place together (most high ones are alike), compressed."""
    raw = block.astype("<i8").reshape(-1).view(np.uint8).reshape(-1, 8)
    return zstandard.ZstdCompressor(level=1).compress(np.ascontiguousarray(raw.T).tobytes())


def _unpacked(body: bytes) -> np.ndarray:
    raw = np.frombuffer(zstandard.ZstdDecompressor().decompress(body), np.uint8).reshape(8, -1)
    return np.ascontiguousarray(raw.T).view("<i8").reshape(BLOCK, DIM)


def _added(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Sums of blocks; rows come sorted by block, one sum is held at a time."""
    now, total = None, None

    def out() -> pa.RecordBatch:
        return pa.RecordBatch.from_arrays([pa.array([now], pa.int32()), pa.array([_packed(total)], pa.binary())], ["block", "body"])

    for batch in batches:
        for block, body in zip(batch.column(0).to_pylist(), batch.column(1), strict=True):
            if block != now:
                if now is not None:
                    yield out()
                now, total = block, np.zeros((BLOCK, DIM), np.int64)
            total = total + _unpacked(body.as_buffer().to_pybytes())
    if now is not None:
        yield out()


def word_vectors(rows: DataFrame) -> np.ndarray:
    """The table of word vectors over all of ``rows`` (column text): unit rows without their common part."""
    parts = rows.select("text").mapInArrow(lean(_contexts), "block int, body binary")
    sums = parts.repartition(ROWS // BLOCK, "block").sortWithinPartitions("block").mapInArrow(lean(_added), "block int, body binary")
    table = np.zeros((ROWS // BLOCK, BLOCK, DIM))
    for r in sums.collect():  # ROWS * DIM numbers at most
        table[r["block"]] = _unpacked(bytes(r["body"]))
    table = table.reshape(ROWS, DIM)
    size = np.sqrt((table**2).sum(axis=1, keepdims=True))
    unit = table / np.maximum(size, 1e-9)
    weight = np.sqrt(size) / max(np.sqrt(size).sum(), 1e-9)
    unit = np.where(size > 0, unit - (unit * weight).sum(axis=0), 0)
    return (unit / np.maximum(np.sqrt((unit**2).sum(axis=1, keepdims=True)), 1e-9)).astype(np.float32)


def pooled(col, vectors: np.ndarray) -> np.ndarray:
    """A row of features for each text: mean word vector, its length, and whether there are words."""
    out = np.zeros((len(col), DIM + 2), np.float32)
    for lo, hi, data, offsets in slices(col):
        row, at = word_rows(data, offsets)
        n = np.diff(at)
        some = np.flatnonzero(n)
        if len(some):
            mean = np.add.reduceat(vectors[row], at[:-1][some], axis=0) / n[some, None]
            out[lo + some, :DIM] = mean
            out[lo + some, DIM] = np.sqrt((mean**2).sum(axis=1))
            out[lo + some, DIM + 1] = 1
    return out


@dataclass
class Network:
    """Two layers of weights, the scaling of inputs and the temperature of outputs."""

    shift: np.ndarray
    scale: np.ndarray
    w1: np.ndarray
    b1: np.ndarray
    w2: np.ndarray
    b2: float
    temperature: float = 1.0

    def logits(self, x: np.ndarray) -> np.ndarray:
        return np.tanh(((x - self.shift) * self.scale) @ self.w1 + self.b1) @ self.w2 + self.b2

    def probability(self, x: np.ndarray) -> np.ndarray:
        return 1 / (1 + np.exp(-np.clip(self.logits(x) / self.temperature, -30, 30)))


def _loss(logit: np.ndarray, y: np.ndarray) -> float:
    return float(np.mean(np.logaddexp(0, logit) - y * logit))


def train(x: np.ndarray, y: np.ndarray, *, hidden: int = 32, epochs: int = 60, rate: float = 5e-3, decay: float = 1e-4, seed: int = 5) -> Network:
    """Fit by Adam on four fifths of the rows (in the order given), the temperature on the others."""
    share = float(np.clip(y.mean(), 1e-3, 1 - 1e-3)) if len(y) else 0.5
    flat = Network(np.zeros(x.shape[1]), np.ones(x.shape[1]), np.zeros((x.shape[1], 1)), np.zeros(1), np.zeros(1), float(np.log(share / (1 - share))))
    apart = np.arange(len(y)) % 5 == 4
    if len(y) < 20 or len(np.unique(y[~apart])) < 2:
        return flat
    fit_x, fit_y = x[~apart].astype(float), y[~apart].astype(float)
    rng = np.random.default_rng(seed)
    shift, scale = fit_x.mean(axis=0), 1 / np.maximum(fit_x.std(axis=0), 1e-3)
    p = [rng.normal(0, x.shape[1] ** -0.5, (x.shape[1], hidden)), np.zeros(hidden), rng.normal(0, hidden**-0.5, hidden), np.array(flat.b2)]
    first, second = [np.zeros_like(v) for v in p], [np.zeros_like(v) for v in p]
    z, step, size = (fit_x - shift) * scale, 0, min(512, max(16, len(fit_y) // 8))
    for _ in range(epochs):
        for batch in np.array_split(rng.permutation(len(fit_y)), max(1, len(fit_y) // size)):
            h = np.tanh(z[batch] @ p[0] + p[1])
            d = (1 / (1 + np.exp(-np.clip(h @ p[2] + p[3], -30, 30))) - fit_y[batch]) / len(batch)
            back = np.outer(d, p[2]) * (1 - h**2)
            grads = [z[batch].T @ back + decay * p[0], back.sum(axis=0), h.T @ d + decay * p[2], d.sum()]
            step += 1
            for i, g in enumerate(grads):
                first[i] = 0.9 * first[i] + 0.1 * g
                second[i] = 0.999 * second[i] + 0.001 * g**2
                p[i] = p[i] - rate * (first[i] / (1 - 0.9**step)) / (np.sqrt(second[i] / (1 - 0.999**step)) + 1e-8)
    net = Network(shift, scale, p[0], p[1], p[2], float(p[3]))
    if apart.any():
        logit = net.logits(x[apart].astype(float))
        net.temperature = float(min(np.geomspace(0.25, 8, 61), key=lambda t: _loss(logit / t, y[apart].astype(float))))
    return net


@dataclass
class Classifier:
    vectors: np.ndarray
    network: Network

    def score(self, col) -> np.ndarray:
        out = np.empty(len(col))
        for a in range(0, len(col), 512):
            out[a : a + 512] = self.network.probability(pooled(col.slice(a, 512), self.vectors))
        return out


def held_out(id_col: str = "doc_id"):
    """Rows whose checksum of the id leaves 1 by 3: nothing is learned from their labels."""
    return F.crc32(F.coalesce(F.col(id_col).cast("string"), F.lit("")).cast("binary")) % 3 == 1


def fit(docs: DataFrame, labels: DataFrame, *, label_col: str = "quality", max_train: int = MAX_TRAIN, id_col: str = "doc_id", text_col: str = "text") -> Classifier:
    """Word vectors from all of ``docs``, the network from ``max_train`` labelled ones at most."""
    spark = docs.sparkSession
    ship_code(spark)
    rows = text_rows(docs, id_col, text_col)
    vectors = word_vectors(rows)
    known = labels.where(F.col(id_col).isNotNull() & F.col(label_col).isin(0, 1)).select(F.col(id_col).cast("long").alias("doc_id"), F.col(label_col).cast("int").alias("y"))
    known = known.groupBy("doc_id").agg(F.min("y").alias("y"), F.max("y").alias("_m")).where((F.col("y") == F.col("_m")) & ~held_out("doc_id"))
    sample = stored(known.orderBy(F.xxhash64("doc_id"), "doc_id").limit(max_train).select("doc_id", "y"))
    shared = spark.sparkContext.broadcast(vectors)

    def features(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for a in range(0, batch.num_rows, 512):
                x = pooled(batch.column("text").slice(a, 512), shared.value)
                body = [r.tobytes() for r in x]
                yield pa.RecordBatch.from_arrays([*(batch.column(c).slice(a, 512) for c in ("doc_id", "y", "h")), pa.array(body, pa.binary())], ["doc_id", "y", "h", "x"])

    # max_train rows of sixteen bytes: a bounded side; of rows with one id that of the least text hash counts
    got = rows.join(F.broadcast(sample), "doc_id").select("doc_id", "text", "y", F.xxhash64("text").alias("h")).mapInArrow(lean(features), "doc_id long, y int, h long, x binary")
    got = got.groupBy("doc_id").agg(F.min(F.struct("h", "y", "x")).alias("_r")).select("doc_id", "_r.y", "_r.x")
    t = got.orderBy(F.xxhash64("doc_id"), "doc_id").toArrow()
    x = np.frombuffer(b"".join(t["x"].to_pylist()), np.float32).reshape(-1, DIM + 2)
    return Classifier(vectors, train(x, t["y"].to_numpy().astype(float)))


def score(docs: DataFrame, model: Classifier, *, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id and score (the probability of label 1) of every row."""
    shared = docs.sparkSession.sparkContext.broadcast(model)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array(shared.value.score(batch.column("text")))], ["doc_id", "score"])

    return text_rows(docs, id_col, text_col).mapInArrow(lean(run), "doc_id long, score double")


def keep_good(docs: DataFrame, model: Classifier, *, threshold: float = 0.5, text_col: str = "text") -> DataFrame:
    """The rows of ``docs`` with a score of ``threshold`` or more, with all their columns."""
    shared = docs.sparkSession.sparkContext.broadcast(model)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            yield batch.filter(pa.array(shared.value.score(batch.column(text_col)) >= threshold))

    return docs.mapInArrow(lean(run), docs.schema)
