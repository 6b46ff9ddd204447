"""Benchmark decontamination by templates, with SQL functions alone.

Texts become templates: numbers, units behind numbers and names (capitalised words inside a sentence)
turn into typed placeholders, the rest is lower-cased and stripped of punctuation. Windows of five
template words of the documents are hash-joined with those of the benchmark. A document holds an item if at
least ``share`` of the item's windows occur in it, and if its slots are consistent: what the document
puts where the item has one certain value must be one value, too. Then the item is there word for word or
with other parameters; a template that merely occurs with unrelated fillings is left alone.

The benchmark side is broadcast only after its windows were counted and found to be few, else the join
shuffles. Windows in which fewer than two words are literal say nothing and are passed over; items that
have no other windows, or fewer words than a window, never match. Nulls: null text is empty text; null ids
are kept. Rows repeated in id and text are judged as one document and reported once.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import row_key, sized_join, stored

WINDOW = 5
#: Units that turn into a placeholder behind a number.
UNITS = ("km", "cm", "mm", "m", "kg", "mg", "g", "lb", "lbs", "oz", "l", "ml", "mph", "percent", "miles", "mile", "hours", "hour", "minutes", "minute", "seconds", "second", "days", "day", "weeks", "week", "months", "month", "years", "year", "dollars", "dollar", "euros", "euro", "cents", "degrees")

#: Patterns in the order they apply. They use no look-around, so every engine reads them alike.
NUMBER = (r"([0-9]+([.,][0-9]+)*)", r" <num=$1> ")
UNIT = (r"(<num=[^>]*>) *(" + "|".join(UNITS) + r")([^A-Za-z])", r"$1 <unit=$2> $3")
NAME = (r"([a-z,;:] )([A-Z][a-z]+)", r"$1<name=$2> ")
STRIP = (r"[^\p{L}\p{N}<>=.]+|[.]+(\s|$)", " ")


def _replaced(x: str, rule: tuple[str, str]) -> str:
    p, r = (v.replace("\\", "\\\\").replace("'", "\\'") for v in rule)
    return f"regexp_replace({x}, '{p}', '{r}')"


def tokens(text: str) -> str:
    """SQL: template words of a text, placeholders with their values."""
    x = f"concat(coalesce({text}, ''), ' ')"
    for rule in (NUMBER, UNIT, NAME, STRIP):
        x = _replaced(x, rule)
    return f"filter(split(lower({x}), ' '), v -> v <> '')"


def windows(toks: str) -> str:
    """SQL: (position, hash) of every window with enough literal words."""
    plain = f"transform({toks}, v -> if(startswith(v, '<'), substring_index(v, '=', 1), v))"
    one = f"struct(i as pos, xxhash64({', '.join(f'p[i + {j}]' for j in range(WINDOW))}) as h, {' + '.join(f'if(startswith(p[i + {j}], chr(60)), 1, 0)' for j in range(WINDOW))} as z)"
    every = f"if(size(p) < {WINDOW}, cast(array() as array<struct<pos:int,h:bigint,z:int>>), transform(sequence(0, size(p) - {WINDOW}), i -> {one}))"
    return f"transform(array({plain}), p -> filter({every}, w -> w.z <= {WINDOW - 2}))[0]"


def _slots(df: DataFrame, key: str) -> DataFrame:
    """(key, place, value) of placeholders."""
    return df.select(key, F.posexplode("_t").alias("place", "_v")).where(F.startswith("_v", F.lit("<"))).select(key, "place", F.col("_v").alias("value"))


def _aligned(found: DataFrame, mine: DataFrame, items: DataFrame, iw: DataFrame) -> DataFrame:
    """(row_key, item_id, ivalue, dvalue): what the document puts in each slot of an item it holds.

    Windows that repeat fit in several ways: an item's window goes with the offset that most windows of
    document and item share. Items without slots have no rows.
    """
    slots = _slots(items, "item_id")
    open_items = stored(slots.select("item_id").distinct())
    n = open_items.count()
    asked = stored(sized_join(found.select("row_key", "item_id"), open_items, "item_id", "left_semi", n))
    n_asked = asked.count()
    keys = asked.select("row_key").distinct()
    held = stored(sized_join(mine, keys, "row_key", "left_semi", n_asked).select("row_key", F.expr(tokens("_x")).alias("_t")).dropDuplicates(["row_key"]))
    dw = held.select("row_key", F.explode(F.expr(windows("_t"))).alias("_w")).select("row_key", F.col("_w.pos").alias("dpos"), F.col("_w.h").alias("h"))
    met = sized_join(dw, asked, "row_key", "inner", n_asked).join(iw, ["item_id", "h"]).withColumn("_diag", F.col("dpos") - F.col("ipos"))
    strength = met.groupBy("row_key", "item_id", "_diag").agg(F.count(F.lit(1)).alias("_c"))
    best = met.join(strength, ["row_key", "item_id", "_diag"]).groupBy("row_key", "item_id", "ipos").agg(F.max_by("dpos", F.struct("_c", -F.col("dpos"))).alias("dpos"))
    # an item's slots seen from the windows around them: a document's slot lies as far into its window
    inner = slots.select("item_id", F.col("value").alias("ivalue"), "place", F.explode(F.sequence(F.lit(0), F.lit(WINDOW - 1))).alias("_k"))
    inner = inner.select("item_id", (F.col("place") - F.col("_k")).alias("ipos"), "_k", "ivalue")
    seen = best.join(inner, ["item_id", "ipos"]).select("row_key", "item_id", "ivalue", (F.col("dpos") + F.col("_k")).alias("dplace")).distinct()
    own = _slots(held, "row_key").select("row_key", F.col("place").alias("dplace"), F.col("value").alias("dvalue"))
    return seen.join(own, ["row_key", "dplace"])


def contaminated(docs: DataFrame, benchmark: DataFrame, *, share: float = 0.8, consistent: float = 0.8, id_col: str = "doc_id", text_col: str = "text", item_col: str = "item_id", item_text_col: str = "text") -> DataFrame:
    """Per document and item it holds: doc_id, item_id, n_windows, n_found, n_slots, n_consistent, kind
    ("verbatim" or "reparameterised") and row_key."""
    items = stored(benchmark.select(F.col(item_col).cast("long").alias("item_id"), F.expr(tokens(f"`{item_text_col}`")).alias("_t")))
    iw = stored(items.select("item_id", F.explode(F.expr(windows("_t"))).alias("_w")).select("item_id", F.col("_w.pos").alias("ipos"), F.col("_w.h").alias("h")))
    n_iw = iw.count()
    total = iw.groupBy("item_id").agg(F.count_distinct("h").alias("n_windows"))
    rows = docs.select(F.col(id_col).cast("long").alias("doc_id"), row_key(id_col, text_col).alias("row_key"), F.col(text_col).cast("string").alias("_x"))
    dw = rows.select("row_key", F.explode(F.array_distinct(F.expr(f"transform(transform(array({tokens('_x')}), t -> {windows('t')})[0], w -> w.h)"))).alias("h"))
    held = iw.select("item_id", "h").distinct()
    hits = sized_join(dw, held, "h", "inner", n_iw).groupBy("row_key", "item_id").agg(F.count_distinct("h").alias("n_found"))
    found = stored(sized_join(hits, total, "item_id", "inner", n_iw).where(F.col("n_found") >= share * F.col("n_windows")))
    wanted = stored(found.select("row_key").distinct())
    mine = sized_join(rows, wanted, "row_key", "left_semi", wanted.count())
    ids = stored(mine.select("doc_id", "row_key").distinct())
    pair = _aligned(found, mine, items, iw)
    per = pair.groupBy("row_key", "item_id", "ivalue").agg(F.count_distinct("dvalue").alias("_d"), F.min(F.col("ivalue") == F.col("dvalue")).alias("_same"))
    slots = per.groupBy("row_key", "item_id").agg(F.count(F.lit(1)).alias("n_slots"), F.sum((F.col("_d") == 1).cast("long")).alias("n_consistent"), F.min("_same").alias("_same"))
    out = found.join(slots, ["row_key", "item_id"], "left").fillna({"n_slots": 0, "n_consistent": 0})
    out = out.where(F.col("n_consistent") >= consistent * F.col("n_slots"))
    kind = F.when(F.coalesce("_same", F.lit(True)), "verbatim").otherwise("reparameterised")
    return out.join(ids, "row_key").select("doc_id", "item_id", "n_windows", "n_found", "n_slots", "n_consistent", kind.alias("kind"), "row_key")
