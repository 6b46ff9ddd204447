"""Similarity join on word n-gram sets by grouped prefixes.

Sets are put into one global order, common shingles last, so two sets that are similar enough share a
shingle among their first few (their prefixes). Documents with one and the same set form a class, classes
with the same prefix and size form a group, and only groups meet in the lists of prefix shingles. Group
pairs are filtered by size and position, expanded to member classes and verified on whole sets.

What is wanted is which documents hang together, so a list of m groups does not give m*m pairs. First
every group is paired with the most telling group among the heads of its lists (a star) and members with
the head of their group. Links found there join classes into components. While lists still hold many pairs
of different components, further stars with other heads follow: a large family of near copies grows
together in a few of them. What remains are pairs of a list that still lie in different components, and
all of those are compared, unless the parity bits of their sets prove that they differ in too many
shingles: no link between components is lost.

The list of common shingles only decides the order, hence speed; any list gives the same result. It is
counted over all documents, in portions: a shingle counts where a portion holds it LOCAL_MIN times. Nulls:
null text is an empty text. Texts without words have an empty set and link with nothing; a null id keeps
its row. Rows equal in all columns give equal rows.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import BROADCAST_ROWS, row_key, ship_code, sized_join, stored, swept, text_rows
from .components import components
from .textvec import distinct_sorted, lean, mix64, shingle_sets

#: Shingles that the order puts last, at most; count in a portion of a task from which it reports one.
COMMON, LOCAL_MIN = 1 << 18, 3
MEMBERS_A_TASK = 4096
#: Further stars at most, and pairs for each row of the lists up to which none is needed.
STARS, PAIRS_A_ROW = 4, 8
_CHUNK = 1 << 21


@dataclass
class NgramJoin:
    """documents: doc_id, row_key, n_shingles, class_key, component_id; links: class keys of verified
    pairs with the sizes of intersection and union (classes themselves are copies)."""

    documents: DataFrame
    links: DataFrame


def _local_counts(w: int):
    def count(held: list[np.ndarray]) -> pa.RecordBatch:
        x, n = np.unique(np.concatenate(held), return_counts=True)
        x, n = x[n >= LOCAL_MIN], n[n >= LOCAL_MIN]
        return pa.RecordBatch.from_arrays([pa.array(x.view(np.int64)), pa.array(n.astype(np.int64))], ["shingle", "n"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, size = [], 0
        for batch in batches:
            for s in shingle_sets(batch.column(0), w):
                held.append(s)
                size += len(s)
                if size >= _CHUNK:
                    yield count(held)
                    held, size = [], 0
        if size:
            yield count(held)

    return run


def common_shingles(docs: DataFrame, w: int, most: int = COMMON) -> tuple[np.ndarray, np.ndarray]:
    """Hashes (sorted) and ranks of the shingles that most documents hold, ``most`` of them at most."""
    got = docs.select("text").mapInArrow(lean(_local_counts(w)), "shingle long, n long").groupBy("shingle").agg(F.sum("n").alias("n"))
    t = got.orderBy(F.desc("n"), "shingle").limit(most).toArrow()
    x, n = t["shingle"].to_numpy().view(np.uint64), t["n"].to_numpy()
    rank = np.empty(len(x), np.int64)
    rank[np.lexsort((x, n))] = np.arange(1, len(x) + 1)
    by = np.argsort(x)
    return x[by], rank[by]


def prefix_size(n: int, percent: int) -> int:
    """Shingles of a set of n of which one at least lies in any set similar enough."""
    return n + (-percent * n) // 100 + 1


def ordered_prefix(s: np.ndarray, p: int, common: np.ndarray, rank: np.ndarray) -> np.ndarray:
    if not len(common):
        return s[:p]
    at = np.minimum(np.searchsorted(common, s), len(common) - 1)
    often = common[at] == s
    rare = s[~often]
    if len(rare) >= p:
        return rare[:p]
    last = s[often][np.argsort(rank[at[often]], kind="stable")]
    return np.concatenate((rare, last[: p - len(rare)]))


def order_key(x: np.uint64, common: np.ndarray, rank: np.ndarray) -> int:
    """Where a shingle stands in the global order: rare ones below zero by hash, common ones by rank."""
    at = int(np.searchsorted(common, x))
    return int(rank[at]) if at < len(common) and common[at] == x else (int(x) >> 1) - 2**63


def _fold(x: np.ndarray, salt: int) -> int:
    with np.errstate(over="ignore"):
        return int(mix64(np.array([mix64(x + np.uint64(salt)).sum() + np.uint64(len(x))], np.uint64)).view(np.int64)[0])


#: Longs of parity bits of a set.
PARITIES = 8
_PREFIXES = "doc_id long, row_key long, n int, class_key long, group_key long, last long, prefix array<long>, " + ", ".join(f"x{i} long" for i in range(PARITIES))


def parities(s: np.ndarray) -> np.ndarray:
    """For each of 64 * PARITIES cells whether a set has an odd number of shingles there. Two sets differ in
    at least as many shingles as their bits differ."""
    odd = np.bincount((s % np.uint64(64 * PARITIES)).astype(np.int64), minlength=64 * PARITIES) & 1
    return np.packbits(odd.astype(np.uint8), bitorder="little").view(np.int64)


def _prefixes(w: int, percent: int, order):
    names = ["doc_id", "row_key", "n", "class_key", "group_key", "last", "prefix", *(f"x{i}" for i in range(PARITIES))]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        common, rank = order.value
        for batch in batches:
            sizes, keys, groups, last, prefix = [], [], [], [], []
            bits = np.zeros((batch.num_rows, PARITIES), np.int64)
            for row, s in enumerate(shingle_sets(batch.column("text"), w)):
                bits[row] = parities(s)
                sizes.append(len(s))
                keys.append(_fold(s, 11))
                p = ordered_prefix(s, prefix_size(len(s), percent), common, rank) if len(s) else s
                groups.append(_fold(np.append(p, np.uint64(len(s))), 23))
                last.append(order_key(p[-1], common, rank) if len(p) else 0)
                prefix.append(p)
            flat = np.concatenate(prefix).view(np.int64) if prefix else np.empty(0, np.int64)
            at = np.concatenate(([0], np.cumsum([len(p) for p in prefix]))).astype(np.int32)
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), batch.column("row_key"), pa.array(sizes, pa.int32()), pa.array(keys, pa.int64()), pa.array(groups, pa.int64()), pa.array(last, pa.int64()), pa.ListArray.from_arrays(pa.array(at), pa.array(flat)), *(pa.array(b) for b in bits.T)], names)

    return run


_PORTION, _FLUSH = 512, 1 << 19
_SET_ROWS = "key long, pivot long, salt int, member boolean, n int, portion int, items array<long>"


def _sets(w: int):
    """Sets in portions of bounded size, so no batch of rows is large whatever the texts."""
    names = ["key", "pivot", "salt", "member", "n", "portion", "items"]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            of, size, portion, lists, held = [], [], [], [], 0

            def flush():
                by = pa.array(of, pa.int64())
                at = np.concatenate(([0], np.cumsum([len(x) for x in lists]))).astype(np.int32)
                return pa.RecordBatch.from_arrays([*(batch.column(c).take(by) for c in names[:4]), pa.array(size, pa.int32()), pa.array(portion, pa.int32()), pa.ListArray.from_arrays(pa.array(at), pa.array(np.concatenate(lists).view(np.int64)))], names)

            for i, s in enumerate(shingle_sets(batch.column("text"), w)):
                for j, a in enumerate(range(0, len(s), _PORTION)):
                    of.append(i)
                    size.append(len(s))
                    portion.append(j)
                    lists.append(s[a : a + _PORTION])
                held += len(s)
                if held >= _FLUSH:
                    yield flush()
                    of, size, portion, lists, held = [], [], [], [], 0
            if held:
                yield flush()

    return run


def _compare(percent: int):
    """Links of members with the head before them; rows come by pivot and salt, the head's first."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        at, parts, head, who, both, n, last = None, [], None, None, 0, 0, None
        found: list[tuple[int, int, int, int]] = []

        def close():
            if who is not None and 100 * both >= percent * (n + len(head) - both):
                found.append((who, at[0], both, n + len(head) - both))

        for batch in batches:
            items = batch.column("items")
            flat, off = items.values.to_numpy().view(np.uint64), items.offsets.to_numpy()
            for i, (key, pivot, salt, member, size, portion) in enumerate(zip(*(batch.column(c).to_pylist() for c in ("key", "pivot", "salt", "member", "n", "portion")), strict=True)):
                s = flat[off[i] : off[i + 1]]
                if not member:
                    if portion == 0:
                        close()
                        who, at, parts = None, (pivot, salt), []
                    parts.append(s.copy())
                    head = None
                    continue
                if last == (at, key, portion):
                    continue  # a row that occurs twice
                last = (at, key, portion)
                if head is None:
                    head = distinct_sorted(np.concatenate(parts))
                if portion == 0:
                    close()
                    who, both, n = key, 0, size
                both += int((head[np.minimum(np.searchsorted(head, s), len(head) - 1)] == s).sum())
            yield pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in (zip(*found, strict=True) if found else [()] * 4)], ["a", "b", "n_common", "n_union"])
            found = []
        close()
        yield pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in (zip(*found, strict=True) if found else [()] * 4)], ["a", "b", "n_common", "n_union"])

    return run


def _verify(docs: DataFrame, reps: DataFrame, pairs: DataFrame, w: int, percent: int) -> DataFrame:
    """Links among ``pairs`` (member, pivot): every pivot meets its members once, in bounded portions."""
    spread = pairs.groupBy("pivot").agg(F.ceil(F.count(F.lit(1)) / MEMBERS_A_TASK).cast("int").alias("_s"))
    n = pairs.count()
    salted = sized_join(pairs, spread, "pivot", "inner", n)
    rows = salted.select(F.col("member").alias("key"), "pivot", F.pmod(F.xxhash64("member"), F.col("_s")).cast("int").alias("salt"), F.lit(True).alias("member"))
    heads = spread.select(F.col("pivot").alias("key"), "pivot", F.explode(F.sequence(F.lit(0), F.col("_s") - 1)).alias("salt"), F.lit(False).alias("member"))
    route = stored(rows.union(heads).join(reps.select(F.col("class_key").alias("key"), "rep"), "key").select("rep", "key", "pivot", "salt", "member"))
    met = sized_join(docs, route.withColumnRenamed("rep", "row_key"), "row_key", "inner", min(route.count(), 2 * BROADCAST_ROWS))
    sets = met.select("text", "key", "pivot", "salt", "member").mapInArrow(lean(_sets(w)), _SET_ROWS)
    near = sets.repartition("pivot", "salt").sortWithinPartitions("pivot", "salt", "member", "key", "portion")
    return stored(near.mapInArrow(lean(_compare(percent)), "a long, b long, n_common long, n_union long"))


BLOCK = 64


def _verify_blocks(docs: DataFrame, reps: DataFrame, pairs: DataFrame, w: int, percent: int) -> DataFrame:
    """Links among ``pairs`` (member, pivot) of which many share an end: classes that pairs connect are
    dealt to blocks of about BLOCK, and a set travels once for each pair of blocks, not for each pair."""
    near = components(pairs, "member", "pivot")
    total = near.groupBy("component").agg(F.ceil(F.count(F.lit(1)) / BLOCK).cast("int").alias("_b"))
    node = stored(near.join(total, "component").select("node", F.col("component").alias("pivot"), F.pmod(F.xxhash64("node"), F.col("_b")).cast("int").alias("_at")))
    n = node.count()
    met = sized_join(pairs.withColumnRenamed("pivot", "other"), node.withColumnRenamed("node", "member"), "member", "inner", n).withColumnRenamed("_at", "_x")
    met = sized_join(met, node.select(F.col("node").alias("other"), F.col("_at").alias("_y")), "other", "inner", n)
    # block pairs are numbered by their two blocks
    met = stored(met.select("member", "other", "pivot", (F.least("_x", "_y").cast("long") * 1_000_003 + F.greatest("_x", "_y")).alias("salt")))
    ends = met.select(F.col("member").alias("key"), "pivot", "salt").union(met.select(F.col("other").alias("key"), "pivot", "salt")).distinct()
    route = stored(ends.join(reps.select(F.col("class_key").alias("key"), "rep"), "key").select(F.col("rep").alias("row_key"), "key", "pivot", "salt", F.lit(False).alias("member")))
    sets = sized_join(docs, route, "row_key", "inner", min(route.count(), 2 * BROADCAST_ROWS)).select("text", "key", "pivot", "salt", "member").mapInArrow(lean(_sets(w)), _SET_ROWS.replace("salt int", "salt long"))
    asked = met.select(F.col("member").alias("key"), "pivot", "salt", F.lit(True).alias("member"), F.lit(0).alias("n"), F.lit(0).alias("portion"), F.array("other").alias("items"))
    order = ["pivot", "salt", "member", "key", "portion"]
    return stored(sets.union(asked).repartition("pivot", "salt").sortWithinPartitions(*order).mapInArrow(lean(_compare_blocks(percent)), "a long, b long, n_common long, n_union long"))


def _compare_blocks(percent: int):
    """Links among the sets of a block pair; its sets come first, then the pairs asked for."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        at, sets = None, {}
        for batch in batches:
            found = []
            items = batch.column("items")
            flat, off = items.values.to_numpy().view(np.uint64), items.offsets.to_numpy()
            for i, (key, pivot, salt, asked) in enumerate(zip(*(batch.column(c).to_pylist() for c in ("key", "pivot", "salt", "member")), strict=True)):
                s = flat[off[i] : off[i + 1]]
                if at != (pivot, salt):
                    at, sets = (pivot, salt), {}
                if not asked:
                    sets.setdefault(key, []).append(s.copy())
                    continue
                other = int(s.view(np.int64)[0])
                x, y = (_whole(sets, k) for k in (key, other))
                both = int((y[np.minimum(np.searchsorted(y, x), len(y) - 1)] == x).sum())
                either = len(x) + len(y) - both
                if 100 * both >= percent * either:
                    found.append((key, other, both, either))
            yield pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in (zip(*found, strict=True) if found else [()] * 4)], ["a", "b", "n_common", "n_union"])

    return run


def _whole(sets: dict, key: int) -> np.ndarray:
    if isinstance(sets[key], list):
        sets[key] = distinct_sorted(np.concatenate(sets[key]))
    return sets[key]


def _sizes_fit(a: str, b: str, percent: int):
    return 100 * F.least(a, b) >= percent * F.greatest(a, b)


def _within_bound(met: DataFrame, percent: int) -> DataFrame:
    """Pairs (member, pivot) whose prefixes leave room for enough common shingles.

    They have those that the prefixes share up to the last one shared, and at most the shorter remainder
    behind it. And of the prefix that ends first in the global order, every shingle that the other set
    holds lies in the other prefix, too: what isn't shared there is missing for good.
    """
    pair = met.groupBy("member", "pivot").agg(F.count(F.lit(1)).alias("_c"), F.max("ia").alias("_i"), F.max("ib").alias("_j"), *(F.first(c).alias(f"_{c}") for c in ("na", "nb", "la", "lb")))
    room = F.col("_c") + F.least(F.col("_na") - F.col("_i"), F.col("_nb") - F.col("_j")) - 1
    left = [F.col("_c") + F.col(n) - (F.col(n) + F.floor(-percent * F.col(n) / 100) + 1) for n in ("_na", "_nb")]
    ends = F.when(F.col("_la") < F.col("_lb"), left[0]).when(F.col("_la") > F.col("_lb"), left[1]).otherwise(F.greatest(*left))
    return pair.where((100 + percent) * F.least(room, ends) >= percent * (F.col("_na") + F.col("_nb"))).select("member", "pivot")


def _named(hits: DataFrame, comp: DataFrame) -> DataFrame:
    """The lists with the component of each class."""
    return sized_join(hits, comp.withColumnRenamed("node", "class_key"), "class_key", "left", comp.count()).withColumn("component", F.coalesce("component", "class_key"))


def _star(hits: DataFrame, comp: DataFrame, turn: int, percent: int) -> DataFrame | None:
    """Pairs (member, pivot) of different components, one for each class, with heads drawn anew by a hash;
    None where lists hold few pairs of different components."""
    named = _named(hits.drop("head"), comp)
    # (squares of counts of each component, so no list is gathered)
    sizes = named.groupBy("shingle", "component").agg(F.count(F.lit(1)).alias("_c")).groupBy("shingle").agg(F.sum("_c").alias("_m"), F.sum(F.col("_c") * F.col("_c")).alias("_s"), F.count(F.lit(1)).alias("_k")).where("_k > 1")
    sizes = stored(sizes.select("shingle", "_m", ((F.col("_m") * F.col("_m") - F.col("_s")) / 2).alias("_p")))
    rows, pairs, lists = sizes.agg(F.sum("_m"), F.sum("_p"), F.count(F.lit(1))).first()
    if not lists or pairs <= PAIRS_A_ROW * rows:
        return None
    mine = stored(sized_join(named, sizes.select("shingle"), "shingle", "inner", lists))
    draw = F.xxhash64("class_key", F.lit(turn))
    heads = mine.groupBy("shingle").agg(*(F.min_by(c, draw).alias(to) for c, to in (("class_key", "pivot"), ("component", "_pc"), ("n", "nb"))))
    met = mine.withColumnsRenamed({"class_key": "member", "n": "na"}).join(heads, "shingle").where((F.col("component") != F.col("_pc")) & _sizes_fit("na", "nb", percent))
    tell = met.groupBy("member", "pivot").agg(F.count(F.lit(1)).alias("_c"))
    return tell.groupBy("member").agg(F.max_by("pivot", F.struct("_c", "pivot")).alias("pivot"))


def ngram_join(docs: DataFrame, *, words: int = 5, percent: int = 80, id_col: str = "doc_id", text_col: str = "text") -> NgramJoin:
    """Join documents whose shingle sets have 100 * intersection >= percent * union."""
    with swept(docs.sparkSession) as keep:
        return _ngram_join(docs, keep, words, percent, id_col, text_col)


def _ngram_join(docs: DataFrame, keep, words: int, percent: int, id_col: str, text_col: str) -> NgramJoin:
    spark = docs.sparkSession
    ship_code(spark)
    rows = text_rows(docs, id_col, text_col).withColumn("row_key", row_key("doc_id", "text"))
    order = spark.sparkContext.broadcast(common_shingles(rows, words))  # COMMON pairs of numbers at most
    found = stored(rows.select("doc_id", "row_key", "text").mapInArrow(lean(_prefixes(words, percent, order)), _PREFIXES))
    some = found.where("n > 0")
    reps = stored(some.groupBy("class_key").agg(F.min("row_key").alias("rep"), F.min("group_key").alias("group_key"), F.min("n").alias("n")))
    groups = reps.groupBy("group_key").agg(F.min("class_key").alias("head"), F.min("n").alias("n"), F.count(F.lit(1)).alias("classes"))
    prefix = some.join(reps.select(F.col("rep").alias("row_key"), "class_key"), ["row_key", "class_key"], "left_semi")
    prefix = prefix.join(groups.select(F.col("head").alias("class_key")), "class_key", "left_semi").select("class_key", "n", "last", "prefix")
    lists = prefix.select("class_key", "n", "last", F.posexplode("prefix").alias("pos", "shingle"))
    # lists are dealt once; those of two classes or more are found and their members taken where they lie
    lists = lists.repartition("shingle")
    place = F.shiftleft(F.col("pos").cast("long"), 40).bitwiseOR(F.col("class_key").bitwiseAND((1 << 40) - 1))
    heads = lists.groupBy("shingle").agg(F.count(F.lit(1)).alias("_m"), F.min_by("class_key", place).alias("head")).where("_m > 1")
    hits = stored(lists.join(heads.select("shingle", "head").hint("shuffle_hash"), "shingle").select("shingle", "class_key", "n", "last", "pos", "head"))
    tell = hits.where("class_key <> head").groupBy("class_key", "head").agg(F.count(F.lit(1)).alias("_c"))
    star = tell.groupBy("class_key").agg(F.max_by("head", F.struct("_c", "head")).alias("pivot")).select(F.col("class_key").alias("member"), "pivot")
    inside = reps.join(groups.where("classes > 1").select("group_key", F.col("head").alias("pivot")), "group_key").where("class_key <> pivot").select(F.col("class_key").alias("member"), "pivot")
    own = hits.select(F.col("class_key").alias("member"), "shingle", F.col("n").alias("na"), F.col("last").alias("la"), F.col("pos").alias("ia"))
    its = hits.select(F.col("class_key").alias("pivot"), "shingle", F.col("n").alias("nb"), F.col("last").alias("lb"), F.col("pos").alias("ib"))
    star = _within_bound(stored(star).join(own, "member").join(its, ["pivot", "shingle"]).where(_sizes_fit("na", "nb", percent)), percent)
    first = stored(star.union(inside).distinct())
    docs_by_key = rows.select("row_key", "text")
    links = _verify(docs_by_key, reps, first, words, percent)
    keep(found, links)
    comp = stored(components(links))
    tried = first.select(F.least("member", "pivot").alias("member"), F.greatest("member", "pivot").alias("pivot"))
    for turn in range(STARS):
        star = _star(hits, comp, turn, percent)
        if star is None:
            break
        star = stored(star.select(F.least("member", "pivot").alias("member"), F.greatest("member", "pivot").alias("pivot")).distinct().join(tried, ["member", "pivot"], "left_anti"))
        more = _verify(docs_by_key, reps, star, words, percent)
        tried = stored(tried.union(star))
        if more.isEmpty():
            break
        keep(more)
        links = links.union(more)
        comp = stored(components(links))

    n_comp = comp.count()
    named = _named(hits.drop("head"), comp)
    split = named.groupBy("shingle").agg(F.min("component").alias("_lo"), F.max("component").alias("_hi")).where("_lo < _hi").select("shingle")
    open_lists = stored(named.join(split, "shingle", "left_semi"))
    # shingles of a prefix that classes of other components may hold: those in open lists
    may_meet = stored(open_lists.groupBy("class_key").agg(F.count(F.lit(1)).alias("met")))
    n_open = may_meet.count()
    open_lists = sized_join(open_lists, may_meet, "class_key", "inner", n_open)
    marks = sized_join(some, may_meet.select("class_key"), "class_key", "left_semi", n_open)
    marks = stored(marks.groupBy("class_key").agg(*(F.min(f"x{i}").alias(f"x{i}") for i in range(PARITIES))))
    # the bits of a head say nothing about the other classes of its group, so such heads have none
    marks = marks.join(groups.where("classes > 1").select(F.col("head").alias("class_key")), "class_key", "left_anti")
    open_lists = sized_join(open_lists, marks, "class_key", "left", n_open)
    x, y = open_lists.alias("x"), open_lists.alias("y")
    most = lambda s: F.col(f"{s}.met") + F.col(f"{s}.n") - (F.col(f"{s}.n") + F.floor(-percent * F.col(f"{s}.n") / 100) + 1)
    room = F.when(F.col("x.last") < F.col("y.last"), most("x")).when(F.col("x.last") > F.col("y.last"), most("y")).otherwise(F.greatest(most("x"), most("y")))
    near = (F.col("x.shingle") == F.col("y.shingle")) & (F.col("x.component") < F.col("y.component")) & _sizes_fit("x.n", "y.n", percent) & ((100 + percent) * room >= percent * (F.col("x.n") + F.col("y.n")))
    apart = reduce(lambda a, b: a + b, (F.bit_count(F.col(f"x.x{i}").bitwiseXOR(F.col(f"y.x{i}"))) for i in range(PARITIES)))
    near &= F.coalesce((100 + percent) * apart <= (100 - percent) * (F.col("x.n") + F.col("y.n")), F.lit(True))
    rest = x.join(y, near).select(F.col("x.class_key").alias("member"), F.col("y.class_key").alias("pivot"), F.col("x.n").alias("na"), F.col("y.n").alias("nb"), F.col("x.pos").alias("ia"), F.col("y.pos").alias("ib"), F.col("x.last").alias("la"), F.col("y.last").alias("lb"))
    rest = _within_bound(rest, percent)
    # heads stand for their groups: expand to all classes of either
    many = reps.join(groups.where("classes > 1").select("group_key", "head"), "group_key").select("head", F.col("class_key").alias("_k"))
    for side in ("member", "pivot"):
        rest = rest.join(many.withColumnRenamed("head", side), side, "left").withColumn(side, F.coalesce("_k", side)).drop("_k")
    rest = rest.select(F.least("member", "pivot").alias("member"), F.greatest("member", "pivot").alias("pivot"))
    # classes that lie in a group but don't head it: those not linked with their head meet the heads' lists, too
    loose = reps.join(groups.where("classes > 1").select("group_key", F.col("head").alias("pivot")), "group_key").where("class_key <> pivot")
    loose = sized_join(loose, comp.withColumnRenamed("node", "class_key"), "class_key", "left", n_comp).withColumn("_c", F.coalesce("component", "class_key")).drop("component")
    heads = sized_join(loose, comp.select(F.col("node").alias("pivot"), F.col("component").alias("_pc")), "pivot", "left", n_comp).where(F.col("_c") != F.coalesce("_pc", "pivot"))
    heads = stored(heads.select("class_key", "pivot", "group_key"))
    if heads.head(1):
        rest = rest.union(_loose_pairs(heads, reps, hits, percent))
    rest = rest.distinct().join(tried, ["member", "pivot"], "left_anti")
    rest = stored(rest)
    if rest.head(1):
        more = _verify_blocks(docs_by_key, reps, rest, words, percent)
        keep(more)
        links = links.union(more)
        if more.head(1):
            comp = stored(components(links))
            n_comp = comp.count()
    out = sized_join(found.select("doc_id", "row_key", "n", "class_key"), comp.withColumnRenamed("node", "class_key"), "class_key", "left", n_comp).withColumn("_c", F.coalesce("component", "class_key"))
    # a component of one row is its own least id; the others' are few, or their join splits a large one
    least = stored(out.where("n > 0").groupBy("_c").agg(F.min("doc_id").alias("component_id"), F.count(F.lit(1)).alias("_n")).where("_n > 1").drop("_n"))
    keep(comp, least)
    done = sized_join(out, least, "_c", "left", least.count()).select("doc_id", "row_key", F.col("n").cast("long").alias("n_shingles"), "class_key", F.col("_c").alias("component_key"), F.coalesce(F.when(F.col("n") > 0, F.col("component_id")), "doc_id").alias("component_id"))
    return NgramJoin(done, links)


def keep_one(docs: DataFrame, *, words: int = 5, percent: int = 80, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """The rows of ``docs`` without all but the first of each component (by id, nulls first, then text
    hash). Texts without words all stay; of rows equal in id and text one stays."""
    with swept(docs.sparkSession) as keep:
        return _keep_one(docs, keep, words, percent, id_col, text_col)


def _keep_one(docs: DataFrame, keep, words: int, percent: int, id_col: str, text_col: str) -> DataFrame:
    found = stored(ngram_join(docs, words=words, percent=percent, id_col=id_col, text_col=text_col).documents.where("n_shingles > 0").select("doc_id", "row_key", "component_key"))
    place = F.struct(F.col("doc_id").isNotNull().alias("n"), F.col("doc_id").alias("i"), F.col("row_key").alias("k"))
    first = found.groupBy("component_key").agg(F.min(place).alias("_first"), F.count(F.lit(1)).alias("_n")).where("_n > 1")
    gone = stored(found.join(first, "component_key").where(place != F.col("_first")).select(F.col("row_key").alias("_rk")).distinct())
    keyed = docs.select(F.struct(*docs.columns).alias("_row"), row_key(id_col, text_col).alias("_rk"))
    left = sized_join(keyed, gone, "_rk", "left_anti", gone.count())
    twice = stored(found.groupBy("row_key").agg(F.count(F.lit(1)).alias("_n")).where("_n > 1").select(F.col("row_key").alias("_rk")))
    keep(gone, twice)
    n = twice.count()
    if n:
        left = sized_join(left, twice, "_rk", "left_anti", n).unionByName(sized_join(left, twice, "_rk", "left_semi", n).dropDuplicates(["_rk"]))
    return left.select(*(F.col(f"_row.`{c}`").alias(c) for c in docs.columns))


def _loose_pairs(loose: DataFrame, reps: DataFrame, hits: DataFrame, percent: int) -> DataFrame:
    """Pairs of a class that its head does not link with, with its group's other classes and with all
    classes of the groups that share a list with that group."""
    size = reps.select(F.col("class_key").alias("other"), F.col("group_key").alias("_g"), F.col("n").alias("_n"))
    own = reps.select("class_key", "n")
    near = hits.select("shingle", F.col("class_key").alias("pivot")).join(loose, "pivot").join(hits.select("shingle", F.col("class_key").alias("_o")), "shingle").select("class_key", "_o").distinct()
    near = near.join(reps.select(F.col("class_key").alias("_o"), F.col("group_key").alias("_g")), "_o").select("class_key", "_g").union(loose.select("class_key", F.col("group_key").alias("_g"))).distinct()
    pairs = near.join(size, "_g").join(own, "class_key").where((F.col("class_key") != F.col("other")) & (100 * F.least("n", "_n") >= percent * F.greatest("n", "_n")))
    return pairs.select(F.least("class_key", "other").alias("member"), F.greatest("class_key", "other").alias("pivot"))
