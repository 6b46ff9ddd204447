"""Packing documents into sequences by minimum bin slack.

A document's ids fill whole windows of their own first; the piece that remains (shorter than a window)
is packed with others. Only the histogram of remaining lengths reaches the driver: one count for each
length below the window, whatever the table's size. For each window a subset-sum dynamic programme over
bitsets finds the multiset of remaining lengths that comes closest to the capacity; the backtracked
multiset is used as often as its counts allow, so each step exhausts a length and the plan stays small.
Rows then find their place by their rank among rows of the same length; ranks come from counts by
(part, length), so a length that a third of all rows share is never gathered anywhere.

Nulls: a null text is an empty text (its end id alone); a null id is kept. Empty tables give no rows.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import ship_code, stored, text_rows
from .textvec import lean
from .tokens import encode_column

LENGTHS = "part int, doc_id long, doc_tokens long, full_before long, full_crcs array<long>, rest int, rest_crc long, rest_rank long"
PIECES = "doc_id long, start long, length long, ids_crc32 long, doc_tokens long, sequence_id long, offset long"


def best_fill(lengths: list[int], counts: dict[int, int], capacity: int) -> list[tuple[int, int]]:
    """The multiset of available lengths whose sum comes closest to ``capacity`` from below.

    Bit s of ``reach`` says that some multiset sums to s. One bitset is kept for each length tried,
    and backtracking reads from them how many of each the best sum takes. Lengths are tried from the
    longest down and trying ends once the capacity itself is reached, which favours few pieces.
    """
    mask, reach, steps = (1 << (capacity + 1)) - 1, 1, []
    for length in lengths:
        have = min(counts[length], capacity // length)
        if have <= 0:
            continue
        steps.append((length, have, reach))
        left, chunk = have, 1
        while left:
            take = min(chunk, left)
            reach |= (reach << (length * take)) & mask
            left, chunk = left - take, chunk * 2
        if reach >> capacity & 1:
            break
    total, used = reach.bit_length() - 1, []
    for length, have, before in reversed(steps):
        k = 0
        while not before >> total & 1:
            total -= length
            k += 1
        assert k <= have
        if k:
            used.append((length, k))
    return used[::-1]


def plan_windows(histogram: dict[int, int], window: int) -> list[tuple[int, list[tuple[int, int]]]]:
    """[(times, [(length, copies)])]: each pattern starts from the longest length that is left."""
    counts = {k: v for k, v in histogram.items() if v > 0}
    order = sorted(counts, reverse=True)
    plan = []
    while order:
        first = order[0]
        counts[first] -= 1
        rest = best_fill(order, counts, window - first) if window > first else []
        counts[first] += 1
        pattern = dict(rest)
        pattern[first] = pattern.get(first, 0) + 1
        times = min(counts[k] // m for k, m in pattern.items())
        plan.append((times, sorted(pattern.items(), reverse=True)))
        for k, m in pattern.items():
            counts[k] -= times * m
        order = [k for k in order if counts[k]]
    return plan


def plan_table(plan: list[tuple[int, list[tuple[int, int]]]]) -> dict[int, np.ndarray]:
    """By length: rows (first rank, copies in a window, first window, offset of the first copy)."""
    out: dict[int, list] = {}
    used: dict[int, int] = {}
    window = 0
    for times, pattern in plan:
        offset = 0
        for length, copies in pattern:
            out.setdefault(length, []).append((used.get(length, 0), copies, window, offset))
            used[length] = used.get(length, 0) + times * copies
            offset += length * copies
        window += times
    return {k: np.array(v, np.int64) for k, v in out.items()}


def _measure(path: str, end_id: int, window: int):
    names = ["part", "doc_id", "doc_tokens", "full_before", "full_crcs", "rest", "rest_crc", "rest_rank"]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        part, full, seen = TaskContext.get().partitionId(), 0, np.zeros(window + 1, np.int64)
        end = np.array([end_id], np.uint32)
        for batch in batches:
            keys = batch.column(0)
            for lo, hi, ids, at in encode_column(batch.column(1), path):
                rows = []
                for r in range(hi - lo):
                    whole = np.concatenate((ids[at[r] : at[r + 1]], end))
                    n_full = len(whole) // window
                    crcs = [zlib.crc32(whole[i * window : (i + 1) * window]) for i in range(n_full)]
                    rest = len(whole) - n_full * window
                    rows.append((len(whole), full, crcs, rest, zlib.crc32(whole[n_full * window :]), seen[rest]))
                    full += n_full
                    seen[rest] += 1
                cols = list(zip(*rows, strict=True))
                kinds = [pa.int64(), pa.int64(), pa.list_(pa.int64()), pa.int32(), pa.int64(), pa.int64()]
                yield pa.RecordBatch.from_arrays([pa.array(np.full(hi - lo, part, np.int32)), keys.slice(lo, hi - lo), *(pa.array(c, k) for c, k in zip(cols, kinds, strict=True))], names)

    return run


def _place(table: dict[int, np.ndarray], windows: int, window: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            get = lambda n: batch.column(n).to_numpy(zero_copy_only=False)
            row, start, length, crc, seq, offset = [], [], [], [], [], []
            n_full = np.diff(batch.column("full_crcs").offsets.to_numpy())
            total = int(n_full.sum())
            if total:
                rows = np.repeat(np.arange(len(n_full)), n_full)
                k = np.arange(total) - np.repeat(np.cumsum(n_full) - n_full, n_full)
                row.append(rows)
                start.append(k * window)
                length.append(np.full(total, window))
                crc.append(batch.column("full_crcs").flatten().to_numpy())
                seq.append(windows + (get("full_base") + get("full_before"))[rows] + k)
                offset.append(np.zeros(total, np.int64))
            rest, rank = get("rest"), get("rest_base") + get("rest_rank")
            for one in np.unique(rest[rest > 0]).tolist():
                rows = np.flatnonzero(rest == one)
                t = table[one]
                p = t[np.searchsorted(t[:, 0], rank[rows], "right") - 1]
                inside = rank[rows] - p[:, 0]
                row.append(rows)
                start.append(n_full[rows] * window)
                length.append(np.full(len(rows), one))
                crc.append(get("rest_crc")[rows])
                seq.append(p[:, 2] + inside // p[:, 1])
                offset.append(p[:, 3] + inside % p[:, 1] * one)
            if row:
                rows = np.concatenate(row)
                by = pa.array(rows)
                cols = [np.concatenate(x).astype(np.int64) for x in (start, length, crc)]
                yield pa.RecordBatch.from_arrays([batch.column("doc_id").take(by), *map(pa.array, cols), batch.column("doc_tokens").take(by), pa.array(np.concatenate(seq).astype(np.int64)), pa.array(np.concatenate(offset).astype(np.int64))], ["doc_id", "start", "length", "ids_crc32", "doc_tokens", "sequence_id", "offset"])

    return run


def pack(docs: DataFrame, tokenizer_path: str, *, window: int = 2048, end_id: int = 1, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row for each piece: doc_id, start, length, ids_crc32, doc_tokens, sequence_id, offset.

    Windows packed from remaining pieces come first in sequence_id, then those that a document fills.
    """
    spark = docs.sparkSession
    ship_code(spark)
    rows = stored(text_rows(docs, id_col, text_col).mapInArrow(lean(_measure(tokenizer_path, end_id, window), "tokens"), LENGTHS))
    by_part = rows.where("rest > 0").groupBy("part", "rest").agg(F.count(F.lit(1)).alias("_n"))
    histogram = {r["rest"]: r["n"] for r in rows.where("rest > 0").groupBy("rest").agg(F.count(F.lit(1)).alias("n")).collect()}  # fewer rows than the window has ids
    plan = plan_windows(histogram, window)
    order = Window.partitionBy("rest").orderBy("part")
    bases = by_part.select("part", "rest", (F.sum("_n").over(order) - F.col("_n")).alias("rest_base"))
    full = rows.groupBy("part").agg(F.sum(F.size("full_crcs")).alias("_f"))
    full = full.select("part", (F.sum("_f").over(Window.orderBy("part")) - F.col("_f")).alias("full_base"))
    placed = rows.join(bases, ["part", "rest"], "left").join(F.broadcast(full), "part").fillna({"rest_base": 0})
    return placed.mapInArrow(lean(_place(plan_table(plan), sum(t for t, _ in plan), window)), PIECES)


def padding(pieces: DataFrame, window: int = 2048) -> DataFrame:
    """Sequences, ids and padding ids of a packing: a sequence is padded to the window unless its
    length is a power of two."""
    seqs = pieces.groupBy("sequence_id").agg(F.sum("length").alias("n"))
    bare = F.expr("bit_count(n) = 1")
    return seqs.agg(F.count(F.lit(1)).alias("sequences"), F.sum("n").alias("tokens"), F.sum(F.when(bare, 0).otherwise(window - F.col("n"))).alias("padding"))
