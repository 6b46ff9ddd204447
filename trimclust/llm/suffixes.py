"""Repeated passages by minimisers of suffixes, counted by hash.

Suffixes are kept only at minimisers: in each window of positions the word k-gram with the least hash.
The content alone selects them, so two copies of a passage keep the same ones, and every frame of
``passage`` words holds one. Suffixes are not sorted and neighbours are not compared: a count by hash of
their first k words takes the place of both, and shows which agree with another. Matches are not extended
word by word either: instead every frame of ``passage`` words that reaches over such a suffix is hashed
and counted, and frames equal to another's are repeats. Overlapping repeats of a document are joined into
spans. Counts are aggregates with partial sums: a passage that a third of all documents hold is counted
before it is shuffled.

Words are runs between white space, letters A to Z count as lower case. Nulls: a null text is an empty
text; a null id keeps its spans. Texts shorter than a passage have none. Rows that are equal in id and
text are one document and don't repeat each other; equal texts under different ids do.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import zstandard
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import row_key, ship_code, sized_join, stored, text_rows
from .textvec import lean, shingles, slices, words

PASSAGE, KGRAM = 50, 25
_FLUSH = 1 << 18
#: Frames (eight bytes each) up to which they are broadcast.
FRAME_ROWS = 1_000_000
#: Bits of the bitmap of repeated k-grams, at most (32 MB); beyond it the grams travel by a join.
MOST_BITS = 1 << 28
_FRAME = "row_key long, start int, frame long"


def minimisers(grams: np.ndarray, width: int) -> np.ndarray:
    """Positions of the least value of every window of ``width`` positions, the leftmost among equals."""
    n = len(grams)
    if n == 0:
        return np.empty(0, np.int64)
    if n <= width:
        return np.array([int(np.argmin(grams))])
    return np.unique(owners(grams, width))


def owners(grams: np.ndarray, width: int) -> np.ndarray:
    """For each window the position of its minimiser: block minima from the left and from the right."""
    n = len(grams)
    pad = -n % width
    v = np.concatenate((grams, np.full(pad, np.uint64(2**64 - 1))))
    blocks = v.reshape(-1, width)
    pos = np.arange(len(v)).reshape(-1, width)
    head = np.minimum.accumulate(blocks, axis=1)
    fresh = np.concatenate((np.ones((len(blocks), 1), bool), blocks[:, 1:] < head[:, :-1]), axis=1)
    head_at = np.maximum.accumulate(np.where(fresh, pos, -1), axis=1).reshape(-1)
    back = blocks[:, ::-1]
    tail = np.minimum.accumulate(back, axis=1)
    fresh = np.concatenate((np.ones((len(blocks), 1), bool), back[:, 1:] <= tail[:, :-1]), axis=1)
    tail_at = np.minimum.accumulate(np.where(fresh, pos[:, ::-1], len(v)), axis=1)[:, ::-1].reshape(-1)
    first, last = np.arange(n - width + 1), np.arange(width - 1, n)
    a, b = tail_at[first], head_at[last]
    return np.where(v[b] < v[a], b, a)


def _kept(k: int, width: int):
    """Per document its key and the k-gram hashes of kept suffixes."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            key = batch.column("row_key").to_numpy()
            for lo, hi, data, offsets in slices(batch.column("text")):
                h, _, _, at = words(data, offsets)
                every = shingles(h, k)
                rows, grams = [], []
                for i in range(hi - lo):
                    a, b = at[i], at[i + 1]
                    if b - a >= k + width - 1:
                        g = every[a : b - k + 1]
                        m = minimisers(g, width)
                        rows.append(np.full(len(m), key[lo + i]))
                        grams.append(g[m])
                if rows:
                    yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(rows)), pa.array(np.concatenate(grams).view(np.int64))], ["row_key", "gram"])

    return run


def _marked(grams: np.ndarray, bits: np.ndarray) -> np.ndarray:
    """Whether both marks of a gram are set in the bitmap; some that aren't there pass, too."""
    size = np.uint64(len(bits) * 8 - 1)
    a, b = grams & size, (grams >> np.uint64(29)) & size
    at = lambda p: (bits[(p >> np.uint64(3)).astype(np.int64)] >> (p & np.uint64(7)).astype(np.uint8)) & 1
    return (at(a) & at(b)).astype(bool)


def bitmap(grams: DataFrame, n: int) -> np.ndarray | None:
    """Marks of all ``grams`` in a bitmap of 16 bits each, or None where that is more than MOST_BITS: its
    size is bounded, and each task sends the whole bytes it has set."""
    size = 1 << max(16, (16 * n - 1).bit_length())
    if size > MOST_BITS:
        return None

    def mark(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        bits = np.zeros(size // 8, np.uint8)
        for batch in batches:
            g = batch.column(0).to_numpy().view(np.uint64)
            for p in (g & np.uint64(size - 1), (g >> np.uint64(29)) & np.uint64(size - 1)):
                np.bitwise_or.at(bits, (p >> np.uint64(3)).astype(np.int64), np.left_shift(1, (p & np.uint64(7)).astype(np.uint8)).astype(np.uint8))
        yield pa.RecordBatch.from_arrays([pa.array([zstandard.ZstdCompressor(level=1).compress(bits.tobytes())], pa.binary())], ["bits"])

    out = np.zeros(size // 8, np.uint8)
    for r in grams.coalesce(8).mapInArrow(lean(mark), "bits binary").toLocalIterator():  # eight bitmaps, one at a time
        out |= np.frombuffer(zstandard.ZstdDecompressor().decompress(bytes(r["bits"])), np.uint8)
    return out


def _frames(k: int, width: int, passage: int, shared=None):
    """Hashes of the frames around those kept suffixes of a text whose k-gram occurs again, which the
    bitmap tells, or else the column of its grams."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            key = batch.column("row_key").to_numpy()
            out, held = [], 0
            for lo, hi, data, offsets in slices(batch.column("text")):
                h, _, _, at = words(data, offsets)
                every = shingles(h, k)
                frame = shingles(h, passage)
                for i in range(hi - lo):
                    a, b = at[i], at[i + 1]
                    if b - a < passage:
                        continue
                    g = every[a : b - k + 1]
                    if shared is not None:
                        again = _marked(g, shared.value)
                    else:
                        again = np.isin(g, np.array(batch.column("grams")[lo + i].as_py(), np.int64).view(np.uint64))
                    start = np.flatnonzero(again[owners(g, width)])
                    out.append((np.full(len(start), key[lo + i]), start, frame[a + start]))
                    held += len(start)
                    if held >= _FLUSH:
                        yield _frame_batch(out)
                        out, held = [], 0
            if held:
                yield _frame_batch(out)

    return run


def _frame_batch(out: list) -> pa.RecordBatch:
    key, start, frame = (np.concatenate([o[j] for o in out]) for j in range(3))
    return pa.RecordBatch.from_arrays([pa.array(key), pa.array(start.astype(np.int32)), pa.array(frame.view(np.int64))], ["row_key", "start", "frame"])


def repeated_passages(docs: DataFrame, *, passage: int = PASSAGE, k: int = KGRAM, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Per document and span of repeated words: doc_id, row_key, start_word, end_word (exclusive).

    A word lies in a span if a frame of ``passage`` words around it occurs at another place, in the
    same or in another document. Every such frame is found.
    """
    spark = docs.sparkSession
    ship_code(spark)
    width = passage - k + 1
    rows = text_rows(docs, id_col, text_col).withColumn("row_key", row_key("doc_id", "text"))
    unique = rows.select("row_key", "text")
    kept = stored(unique.mapInArrow(lean(_kept(k, width)), "row_key long, gram long"))
    again = stored(kept.groupBy("gram").agg(F.count(F.lit(1)).alias("_n")).where("_n > 1").select("gram"))
    n = again.count()
    bits = bitmap(again, n)
    if bits is not None:
        made = unique.mapInArrow(lean(_frames(k, width, passage, spark.sparkContext.broadcast(bits))), _FRAME)
    else:
        by_doc = stored(sized_join(kept, again, "gram", "left_semi", n).groupBy("row_key").agg(F.collect_set("gram").alias("grams")))
        made = unique.join(by_doc, "row_key").select("row_key", "text", "grams").mapInArrow(lean(_frames(k, width, passage)), _FRAME)
    frames = stored(made)
    # least and greatest place instead of a count: a row that occurs twice is one place
    place = F.xxhash64("row_key", "start")
    twice = stored(frames.groupBy("frame").agg(F.min(place).alias("_a"), F.max(place).alias("_b")).where("_a <> _b").select("frame"))
    starts = sized_join(frames, twice, "frame", "left_semi", twice.count(), FRAME_ROWS).groupBy("row_key").agg(F.sort_array(F.collect_set("start")).alias("_s"))
    spans = starts.select("row_key", F.expr(_joined(passage)).alias("_spans"))
    found = stored(spans)
    ids = rows.select("doc_id", "row_key")
    return sized_join(ids, found, "row_key", "inner", found.count()).select("doc_id", "row_key", F.explode("_spans").alias("_x")).select("doc_id", "row_key", F.col("_x.a").cast("long").alias("start_word"), F.col("_x.b").cast("long").alias("end_word"))


def _joined(passage: int) -> str:
    """SQL that joins sorted frame starts into spans: one begins where the gap to the start before is
    wider than a frame, and ends with the frame before the next begins."""
    heads = f"filter(transform(_s, (x, i) -> struct(i as i, if(i = 0 or x - _s[i - 1] > {passage}, x, null) as a)), e -> e.a is not null)"
    return f"transform(array({heads}), h -> transform(h, (e, j) -> struct(e.a as a, _s[if(j + 1 < size(h), h[j + 1].i, size(_s)) - 1] + {passage} as b)))[0]"
