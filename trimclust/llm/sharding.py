"""Placement of rows on shards through a permutation-filled lookup table.

Every shard has its own order of preference over the slots of a table of prime size (an offset and a
stride from its name). Shards take turns and claim their next free slot until the table is full, so each
holds its share of slots and few slots change hands when a shard comes or goes. A row's key hashes to a
slot, and the table, whose size is a parameter and not the data's, is broadcast: placement is one probe.

A key that holds more rows than its share of a shard allows is split: the second part of the hash comes
from the row's id, over as many portions as the key's rows fill. There are few such keys, at most the
number of shards times the split factor, whatever the data. Null keys and ids hash as the word "null".
Rows repeated in all columns go to one place. An empty table gives no rows.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import stored


def is_prime(n: int) -> bool:
    return n > 1 and all(n % d for d in range(2, int(n**0.5) + 1))


def name_hash(text: str) -> int:
    """The first eight hexadecimal digits of md5, as both engines compute it."""
    import hashlib

    return int(hashlib.md5(text.encode()).hexdigest()[:8], 16)


def preference(name: str, slots: int) -> tuple[int, int]:
    """Offset and stride of a shard; any stride below a prime size visits all slots."""
    return name_hash(f"offset|{name}") % slots, name_hash(f"stride|{name}") % (slots - 1) + 1


def fill_table(shards: list[str], slots: int, weights: dict[str, int] | None = None) -> list[int]:
    """Owner (index of the shard) of every slot. In each round a shard claims as many slots as its
    weight (1 where none is given)."""
    if not is_prime(slots) or len(shards) > slots or not shards or len(set(shards)) < len(shards):
        raise ValueError("a table needs a prime number of slots, no fewer than its distinct shards")
    order = [preference(s, slots) for s in shards]
    turns = [max(1, (weights or {}).get(s, 1)) for s in shards]
    step = [0] * len(shards)
    owner = [-1] * slots
    free = slots
    while free:
        for i, (offset, stride) in enumerate(order):
            for _ in range(min(turns[i], free)):
                while owner[(offset + step[i] * stride) % slots] >= 0:
                    step[i] += 1
                owner[(offset + step[i] * stride) % slots] = i
                free -= 1
    return owner


def table(spark: SparkSession, shards: list[str], slots: int, weights: dict[str, int] | None = None) -> DataFrame:
    """_slot, shard_id, shard: one row for each slot."""
    rows = [(s, i, shards[i]) for s, i in enumerate(fill_table(shards, slots, weights))]
    return spark.createDataFrame(rows, "_slot long, shard_id int, shard string")


def moved(before: list[int], after: list[int], names_before: list[str], names_after: list[str]) -> float:
    """Share of slots whose shard changes between two tables of one size."""
    return sum(names_before[a] != names_after[b] for a, b in zip(before, after, strict=True)) / len(before)


def _slot(key: Column, slots: int) -> Column:
    return F.conv(F.substring(F.md5(key), 1, 8), 16, 10).cast("long") % slots


def place(df: DataFrame, shards: list[str], *, key: str, id_col: str, slots: int = 2039, split: float = 0.25, weights: dict[str, int] | None = None) -> DataFrame:
    """The rows with portion, slot, shard_id and shard (which replace columns of these names).

    ``split`` is the share of an average shard's rows from which a key is dealt in portions.
    """
    spark = df.sparkSession
    text = lambda c: F.coalesce(F.col(c).cast("string"), F.lit("null"))
    counts = df.groupBy(text(key).alias("_key")).agg(F.count(F.lit(1)).alias("_n"))
    total = df.count()
    most = max(1.0, split * total / len(shards))
    # parts sum to total / most + 1 each at most: fewer than 2 * shards / split keys, whatever the rows
    hot = stored(counts.where(F.col("_n") > most).select(F.col("_key").alias("_hot"), F.ceil(F.col("_n") / most).cast("long").alias("_parts")))
    made = ("portion", "slot", "shard_id", "shard")
    keyed = df.select(F.struct(*df.columns).alias("_row"), text(key).alias("_key"), text(id_col).alias("_rid")).join(F.broadcast(hot), F.col("_key") == F.col("_hot"), "left")
    part = F.when(F.col("_parts").isNull(), F.lit(0)).otherwise(_slot(F.concat(F.lit("row|"), "_rid"), F.col("_parts"))).cast("long")
    parted = keyed.select("_row", "_key", part.alias("_portion"))
    slot = _slot(F.concat(F.lit("key|"), "_key", F.lit("|"), F.col("_portion").cast("string")), F.lit(slots))
    lookup = table(spark, shards, slots, weights)
    placed = parted.select("_row", "_portion", slot.alias("_at")).join(F.broadcast(lookup), F.col("_at") == F.col("_slot"))
    kept = [F.col(f"_row.`{c}`").alias(c) for c in df.columns if c not in made]
    return placed.select(*kept, F.col("_portion").alias("portion"), F.col("_at").alias("slot"), "shard_id", "shard")


def write_shards(placed: DataFrame, path: str) -> None:
    """One folder for each shard; every task writes rows of few shards."""
    placed.repartition("shard", "portion").write.partitionBy("shard").mode("overwrite").parquet(path)
