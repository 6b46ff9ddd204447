"""The farthest copies of points, and what remains without them.

Copies are walked by falling distance and rising id; the last point touched gives a part of its copies.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

#: Copies up to which one top-k plan serves; beyond it the cut is found by a histogram first.
TOP_ROWS = 100_000


def farthest(assigned: DataFrame, count: float) -> DataFrame:
    """point_id, d2 and discarded_w of the ``count`` farthest copies (columns weight and d2)."""
    n = int(-(-count // 1))
    live = assigned.where("weight > 0").select("point_id", "d2", "weight")
    if n > TOP_ROWS:
        live = threshold(live, count)
    # each row holds one copy at least (or the cut is known), so the top rows hold them all
    top = live.orderBy(F.desc("d2"), "point_id").limit(n) if n <= TOP_ROWS else live
    if n > TOP_ROWS:
        return top
    before = F.sum("weight").over(Window.orderBy(F.desc("d2"), "point_id").rowsBetween(Window.unboundedPreceding, Window.currentRow)) - F.col("weight")
    taken = F.greatest(F.lit(0.0), F.least(F.col("weight"), F.lit(float(count)) - before))
    return top.withColumn("_t", taken).where("_t > 0").select("point_id", "d2", F.col("_t").alias("discarded_w"))


def threshold(live: DataFrame, count: float, rounds: int = 6, cells: int = 512) -> DataFrame:
    """As ``farthest`` for counts that no single task should sort: the cut-off distance is narrowed by
    histograms of a fixed number of cells, and only copies at the cut itself are ordered by id."""
    lo, hi = live.agg(F.min("d2"), F.max("d2")).first()
    if lo is None:
        return live.select("point_id", "d2", F.col("weight").alias("discarded_w")).limit(0)
    above = 0.0
    for _ in range(rounds):
        width = (hi - lo) / cells
        if width <= 0:
            break
        cell = F.least(F.floor((F.col("d2") - lo) / width), F.lit(cells - 1)).cast("int")
        inside = (F.col("d2") >= lo) & (F.col("d2") <= hi)
        table = {r["c"]: (r["w"], r["a"], r["b"]) for r in live.where(inside).groupBy(cell.alias("c")).agg(F.sum("weight").alias("w"), F.min("d2").alias("a"), F.max("d2").alias("b")).collect()}
        for c in sorted(table, reverse=True):
            if above + table[c][0] >= count:
                lo, hi = table[c][1], table[c][2]
                break
            above += table[c][0]
        else:
            return live.select("point_id", "d2", F.col("weight").alias("discarded_w"))
    whole = live.where(F.col("d2") > hi).select("point_id", "d2", F.col("weight").alias("discarded_w"))
    edge = live.where((F.col("d2") >= lo) & (F.col("d2") <= hi))
    before = F.sum("weight").over(Window.orderBy(F.desc("d2"), "point_id").rowsBetween(Window.unboundedPreceding, Window.currentRow)) - F.col("weight")
    taken = F.greatest(F.lit(0.0), F.least(F.col("weight"), F.lit(float(count - above)) - before))
    part = edge.withColumn("_t", taken).where("_t > 0").select("point_id", "d2", F.col("_t").alias("discarded_w"))
    return whole.union(part)


def kept(points: DataFrame, discarded: DataFrame, few: bool = False) -> DataFrame:
    """Points with the weight that remains; those without any are gone. ``few`` says that the discarded
    rows are bounded by a parameter (a top-k of it), so they are broadcast."""
    gone = discarded.select("point_id", "discarded_w")
    left = points.join(F.broadcast(gone) if few else gone, "point_id", "left").withColumn("weight", F.col("weight") - F.coalesce("discarded_w", F.lit(0.0)))
    return left.where("weight > 0").drop("discarded_w")
