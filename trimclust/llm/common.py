"""Shared folders, sized joins and code shipping for the training-data operators.

Rules every operator of this subpackage follows: only the columns an operator needs enter its plan
(extra columns never clash with its own, which start with an underscore), null text counts as empty
text, and an intermediate table is written below the cluster's ``spark.checkpoint.dir`` so that
losing an executor costs a re-read, never a result. Those that a result does not read go when the
operator is done (``swept``), and the shuffle files behind a table when it is written.
"""

from __future__ import annotations

import os
import tempfile
import threading
import uuid
from collections.abc import Callable, Iterator
from contextlib import contextmanager

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..shipping import ship

#: Rows of eight to sixty bytes that a side may have to be broadcast; beyond it the join shuffles.
BROADCAST_ROWS = 100_000
#: Bytes of a batch of rows on its way to a Python worker.
BATCH_BYTES = 4 << 20
#: Whether Spark removes an execution's shuffle files when it ends, not when the driver collects its garbage.
CLEANUP = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"
#: Part of the driver's largest heap beyond which it is collected after a table is written. What lives there is
#: small, but plans and task events are much garbage, which the JVM would let grow to the largest heap; it is
#: not collected again before the heap has grown by half.
HEAP_SHARE = 0.5
_made = threading.local()
_heap = {"after": 0}


def scratch_dir(spark: SparkSession) -> str:
    """A fresh folder below spark.checkpoint.dir; a local one only where that setting is absent."""
    base = spark.conf.get("spark.checkpoint.dir", "") or spark.sparkContext.getConf().get("spark.checkpoint.dir", "")
    if not base:
        if not spark.sparkContext.master.startswith("local["):
            raise RuntimeError("set spark.checkpoint.dir to a folder that all executors share")
        base = os.path.join(tempfile.gettempdir(), "trimclust-scratch")
    return f"{base.rstrip('/')}/trimclust-{uuid.uuid4().hex}"


def stored(df: DataFrame, path: str | None = None, *, keys: list[str] | None = None) -> DataFrame:
    """Write ``df`` to the shared folder and return the written table: lineage ends there."""
    spark = df.sparkSession
    own = path is None
    path = path or scratch_dir(spark)
    open_ = getattr(_made, "open", [])
    if own and open_:
        open_[-1].append(path)
    before = spark.conf.get(CLEANUP, None)
    spark.conf.set(CLEANUP, "true")
    try:
        (df.sortWithinPartitions(*keys) if keys else df).write.mode("overwrite").parquet(path)
    finally:
        spark.conf.unset(CLEANUP) if before is None else spark.conf.set(CLEANUP, before)
    _trim_heap(spark)
    out = spark.read.schema(df.schema).parquet(path)
    out._stored_at = path
    return out


def _trim_heap(spark: SparkSession) -> None:
    heap = spark._jvm.java.lang.Runtime.getRuntime()
    if heap.totalMemory() > max(HEAP_SHARE * heap.maxMemory(), 1.5 * _heap["after"]):
        spark._jvm.java.lang.System.gc()
        _heap["after"] = heap.totalMemory()


@contextmanager
def swept(spark: SparkSession) -> Iterator[Callable]:
    """Delete the tables that ``stored`` wrote to folders of its own in this block, but for those given to
    the function that it yields. They pass to the block around it, if there is one."""
    if not hasattr(_made, "open"):
        _made.open = []
    made, kept = [], set()
    _made.open.append(made)

    def keep(*tables: DataFrame) -> None:
        kept.update(t._stored_at for t in tables)

    try:
        yield keep
    except BaseException:
        kept.clear()
        raise
    finally:
        _made.open.pop()
        for path in made:
            if path not in kept:
                where = spark._jvm.org.apache.hadoop.fs.Path(path)
                where.getFileSystem(spark._jsc.hadoopConfiguration()).delete(where, True)
        if _made.open:
            _made.open[-1].extend(path for path in made if path in kept)


def sized_join(left: DataFrame, right: DataFrame, on, how: str, rows: int | None = None, limit: int = BROADCAST_ROWS) -> DataFrame:
    """Join that broadcasts ``right`` only after its rows were counted and found to be few."""
    rows = right.count() if rows is None else rows
    return left.join(F.broadcast(right) if rows <= limit else right.hint("merge"), on, how)


def row_key(id_col: str, text_col: str):
    """A key of a document row that is never null; rows equal in id and text share it."""
    return F.xxhash64(F.col(id_col), F.coalesce(F.col(text_col), F.lit("")))


def text_rows(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """The two columns operators read, with null text as empty text."""
    return docs.select(F.col(id_col).cast("long").alias("doc_id"), F.coalesce(F.col(text_col).cast("string"), F.lit("")).alias("text"))


def ship_code(spark: SparkSession) -> None:
    """Make this package importable by executors that were not started with it on their path, and bound
    the batches that go to their Python workers (a setting of the running session: ten thousand long
    texts at once would not fit)."""
    limit = spark.conf.get("spark.sql.execution.arrow.maxBytesPerBatch").rstrip("bB")
    if not limit.isdigit() or not 0 < int(limit) <= BATCH_BYTES:
        spark.conf.set("spark.sql.execution.arrow.maxBytesPerBatch", str(BATCH_BYTES))
    ship(spark)


__all__ = ["BROADCAST_ROWS", "row_key", "scratch_dir", "ship_code", "sized_join", "stored", "swept", "text_rows"]
