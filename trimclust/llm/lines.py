"""Fuzzy line deduplication by MinHash, with DataFrame and SQL functions alone.

A line's shingles are the five characters from every position on, in lower case. Every line gets twelve
band keys: the five least of its distinct shingle hashes in twelve ranges of one order or, where there are
few shingles, under twelve orders. Lines that meet in a band are first paired with one line of the band (the
one of the least hash), which is linear in the band's size. Pairs are verified by the exact Jaccard
similarity of their shingle sets, and union-find joins verified pairs. While bands still hold many pairs of
different components, further turns pair their lines with other heads, which each band draws for itself: a
large family of near copies grows together in a few of them. Then all pairs of a band that still lie in
different components are compared, too, in parts of the band, so that no pair of a band is lost where many
lines share wording. The earliest occurrence of each component stays.

Before a pair is verified, four longs of parity bits tell whether it can be similar. For short lines they
are those of the whole set: two sets differ in at least as many shingles as their bits differ. For long
lines they are those of the sixty values of the bands: at a similarity of 0.8 some 13 of them differ, with a
deviation of 5, and pairs with more than LIMIT differing bits aren't verified. What MinHash loses, and this
with it, is measured by tests/llm/test_brute.py.

An occurrence is earlier by document id (null first), then text hash, then position. Blank lines and
lines of fewer than ``min_chars`` characters always stay. Documents that are equal in id and text are one
document repeated: the same lines stay in each. Null text stays null. Nothing is collected but links up to
components.LOCAL.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import row_key, stored, swept
from .common import sized_join as _sized_join
from .components import components

SHINGLE, BANDS, ROWS = 5, 12, 5
#: A line with this many shingles or fewer takes bands of twelve orders, one with more takes ranges of one.
#: The two overlap, so lines that are similar but fall on both sides of a limit share a kind of band.
FEW_TO, MANY_FROM = 40, 30
#: Shingles from which a line is long; differing bits up to which a pair of long lines is verified.
LONG_FROM, LIMIT = 120, 30
#: The parity bits, and the shingles of a short line (-1 of a long one).
PARITIES, MARKS = ("_x0", "_x1", "_x2", "_x3"), ("_x0", "_x1", "_x2", "_x3", "_m")
#: The parity bits of whole sets in the last comparison.
WIDE = tuple(f"_w{i}" for i in range(16))
#: Members of a band in a part; occurrences beyond which a line is made one row before bands are dealt.
PART, OFTEN = 256, 64
#: Further turns at most, and pairs for each row of the open bands up to which none is needed.
TURNS, PAIRS_A_ROW = 4, 8
#: Rows that are broadcast, at most: of lines and texts a corpus that is not tiny has more, so that small and
#: large inputs have the same plan.
BROADCAST_ROWS = 10_000
#: A column that keeps a projection out of whole-stage code. There its columns would be one method, too long
#: for the JIT compiler, and run ten times as long as the functions that Spark cuts other projections into.
APART = "transform(array({0}), x -> x)[0] as {0}"


@dataclass
class LineDedup:
    """documents: the input rows with the text that stays, and _n_lines, _n_dropped; dropped: row_key,
    positions of dropped lines; links: verified pairs of line hashes with their similarity."""

    documents: DataFrame
    dropped: DataFrame
    links: DataFrame


def sized_join(left: DataFrame, right: DataFrame, on, how: str, rows: int | None = None) -> DataFrame:
    return _sized_join(left, right, on, how, rows, BROADCAST_ROWS)


def _hashes(line: str) -> str:
    """SQL of the shingle hashes of a line by position."""
    every = f"transform(sequence(1, greatest(1, length(b) - {2 * SHINGLE - 1}), 2), i -> xxhash64(substring(b, i, {2 * SHINGLE})))"
    return f"transform(array(encode(lower({line}), 'UTF-16BE')), b -> {every})[0]"


def _shingles(line: str) -> str:
    """SQL of the distinct shingle hashes of a line."""
    return f"array_distinct({_hashes(line)})"


def _ends(n: int) -> list[int]:
    """Ends of ``n`` equal ranges of hashes."""
    return [-(1 << 63) + (b << 64) // n for b in range(n)] + [(1 << 63) - 1]


def _array(ends: list[int]) -> str:
    return f"array({', '.join(f'cast({x}BD as bigint)' for x in ends)})"


def _ranged(line: str, ends: list[int]) -> str:
    """SQL of a line's distinct shingle hashes in order, with the ends of ranges between them."""
    return f"sort_array(array_union({_hashes(line)}, {_array(ends)}))"


def _places(ends: list[int]) -> list[str]:
    """SQL of the positions of the ends in _o."""
    return [f"cast(array_position(_o, cast({x}BD as bigint)) as int) as _p{i}" for i, x in enumerate(ends)]


def _parities(n: int, step: int) -> list[str]:
    """SQL of ``n`` longs of parity bits of a set, each of ``step`` ranges of _o. The ends of inner ranges are
    in every set and so don't make two sets differ."""
    part = "slice(_o, _p{0} + 1, _p{1} - _p{0} - 1)"
    return [f"aggregate({part.format(i * step, (i + 1) * step)}, 0L, (a, x) -> a ^ shiftleft(1L, cast(shiftright(x, 8) & 63 as int)))" for i in range(n)]


def _share(threshold: float) -> str:
    """SQL of the part of the sizes' sum that may differ."""
    return f"{(1 - threshold) / (1 + threshold) + 1e-9!r}D"


def _signed(lines: DataFrame, line: str) -> DataFrame:
    """``lines`` with _bands (band keys, longs) and MARKS."""
    keep = [f"`{c}`" for c in lines.columns if c not in ("_lh", line)]
    ends = _ends(BANDS)
    cut = lines.selectExpr(*keep, "_lh", f"{_ranged(line, ends)} as _o")
    cut = cut.selectExpr(*keep, APART.format("_lh"), "_o", f"size(_o) - {len(ends)} as _n", *_places(ends))
    at = [[f"get(_o, _p{b} + {r})" for r in range(ROWS)] for b in range(BANDS)]
    # ranges that hold one shingle or none say too little
    ranges = "array_compact(array(" + ", ".join(f"if(_p{b + 1} - _p{b} < 3, null, xxhash64({', '.join(at[b])}, {-1 - b}))" for b in range(BANDS)) + "))"
    orders = f"transform(sequence(1, {BANDS}), b -> xxhash64(slice(sort_array(transform(array_except(_o, {_array(ends)}), x -> xxhash64(x, b))), 1, {ROWS}), b))"
    none = "cast(array() as array<bigint>)"
    bands = f"concat(if(_n <= {FEW_TO}, {orders}, {none}), if(_n >= {MANY_FROM}, {ranges}, {none})) as _bands"
    step = BANDS // len(PARITIES)
    bits = [" ^ ".join(f"shiftleft(1L, cast({v} & 63 as int))" for b in at[i * step : (i + 1) * step] for v in b) for i in range(len(PARITIES))]
    marks = (f"if(_n >= {LONG_FROM}, {x}, {y}) as {p}" for p, x, y in zip(PARITIES, bits, _parities(len(PARITIES), step), strict=True))
    return cut.selectExpr(*keep, APART.format("_lh"), bands, *marks, f"if(_n >= {LONG_FROM}, -1, _n) as _m")


def _near(a: str, b: str, threshold: float) -> str:
    """SQL: whether the marks of two lines leave a similarity of the threshold possible."""
    apart = " + ".join(f"bit_count({p}{a} ^ {p}{b})" for p in PARITIES)
    return f"case when _m{a} < 0 and _m{b} < 0 then {apart} <= {LIMIT} when _m{a} < 0 or _m{b} < 0 then true else {apart} <= {_share(threshold)} * (_m{a} + _m{b}) end"


def _verified(pairs: DataFrame, texts: DataFrame, threshold: float) -> DataFrame:
    """(a, b, similarity): pairs of lines whose shingle sets are similar."""
    both = pairs.join(texts.select(F.col("h").alias("a"), F.col("t").alias("_ta")), "a").join(texts.select(F.col("h").alias("b"), F.col("t").alias("_tb")), "b")
    both = both.select("a", "b", F.expr(_shingles("_ta")).alias("_sa"), F.expr(_shingles("_tb")).alias("_sb"))
    same = both.select("a", "b", F.size(F.array_intersect("_sa", "_sb")).alias("_i"), (F.size("_sa") + F.size("_sb")).alias("_n"))
    return same.where(F.col("_i") >= threshold * (F.col("_n") - F.col("_i"))).select("a", "b", (F.col("_i") / (F.col("_n") - F.col("_i"))).alias("similarity"))


def _open(met: DataFrame, comp: DataFrame) -> DataFrame:
    """(_b, _lh, _c, _n): members of bands that hold lines of different components, and the band's size."""
    members = sized_join(met.select("_b", "_lh"), comp.withColumnRenamed("node", "_lh"), "_lh", "left").select("_b", "_lh", F.coalesce("component", "_lh").alias("_c"))
    bands = members.groupBy("_b").agg(F.count(F.lit(1)).alias("_n"), F.min("_c").alias("_lo"), F.max("_c").alias("_hi")).where("_lo <> _hi")
    return stored(sized_join(members, stored(bands.select("_b", "_n")), "_b", "inner"))


def _turn(members: DataFrame, turn: int) -> DataFrame | None:
    """(a, b): lines of open bands with a head of another component that each band draws; None where bands
    hold few pairs of different components."""
    # squares of the counts of components, so no band is gathered
    sizes = members.groupBy("_b", "_c").agg(F.count(F.lit(1)).alias("_k")).groupBy("_b").agg(F.sum("_k").alias("_m"), F.sum(F.col("_k") * F.col("_k")).alias("_s"))
    rows, pairs = sizes.agg(F.sum("_m"), F.sum((F.col("_m") * F.col("_m") - F.col("_s")) / 2)).first()
    if not rows or pairs <= PAIRS_A_ROW * rows:
        return None
    # (drawn by the band, too: else a line that heads one band heads most of those that it lies in)
    heads = members.groupBy("_b").agg(F.min_by(F.struct("_lh", "_c"), F.xxhash64("_lh", "_b", F.lit(turn))).alias("_head"))
    met = members.join(heads.hint("merge"), "_b").where("_c <> _head._c")
    return met.select(F.greatest("_lh", "_head._lh").alias("a"), F.least("_lh", "_head._lh").alias("b")).distinct()


def _between(members: DataFrame, texts: DataFrame, threshold: float) -> DataFrame:
    """(a, b): lines that share a band, lie in different components and may be similar.

    Members of a band are dealt into parts, and each pair of parts is a task's work. The symmetric
    difference of two sets is at least the number of bits in which their parities differ, so pairs whose
    parities differ too much need not be verified.
    """
    lines = stored(members.select(F.col("_lh").alias("h")).distinct())
    ends = _ends(len(WIDE))
    sets = sized_join(texts, lines, "h", "left_semi").select(F.col("h").alias("_lh"), F.expr(_ranged("t", ends)).alias("_o"))
    sets = sets.selectExpr("_lh", f"size(_o) - {len(ends)} as _m", "_o", *_places(ends))
    sets = stored(sets.selectExpr("_lh", "_m", *(f"{x} as {c}" for c, x in zip(WIDE, _parities(len(WIDE), 1), strict=True))))
    own = members.withColumn("_g", F.ceil(F.col("_n") / PART).cast("int")).withColumn("_i", F.expr("cast(pmod(_lh, _g) as int)")).select("*", F.explode(F.sequence(F.lit(0), F.col("_g") - 1)).alias("_j"))
    own = own.select("_b", F.least("_i", "_j").alias("_u"), F.greatest("_i", "_j").alias("_v"), "_lh", "_c", "_i")
    own = sized_join(own, sets, "_lh", "inner")
    one, two = (own.select("_b", "_u", "_v", *(F.col(c).alias(c + x) for c in ("_lh", "_c", "_i", "_m", *WIDE))) for x in "ab")
    apart = " + ".join(f"bit_count({c}a ^ {c}b)" for c in WIDE)
    where = f"_lha < _lhb and _ca <> _cb and (_u = _v or _ia <> _ib) and least(_ma, _mb) >= {threshold!r}D * greatest(_ma, _mb) and {apart} <= {_share(threshold)} * (_ma + _mb)"
    return one.hint("merge").join(two, ["_b", "_u", "_v"]).where(where).select(F.col("_lhb").alias("a"), F.col("_lha").alias("b")).distinct()


def line_dedup(docs: DataFrame, *, threshold: float = 0.8, min_chars: int = 1, id_col: str = "doc_id", text_col: str = "text") -> LineDedup:
    """Keep one line of each component of lines with similarity of ``threshold`` or more."""
    with swept(docs.sparkSession) as keep:
        return _line_dedup(docs, keep, threshold, min_chars, id_col, text_col)


def _line_dedup(docs: DataFrame, keep_table, threshold: float, min_chars: int, id_col: str, text_col: str) -> LineDedup:
    # input columns travel in a struct, whatever their names
    keyed = docs.select(F.struct(*docs.columns).alias("_row"), row_key(id_col, text_col).alias("_rk"), F.col(id_col).cast("long").alias("_id"), F.col(text_col).alias("_text"))
    # regexp splitting on one plain character takes the fast path; the position is the index
    exploded = keyed.select("_rk", "_id", F.posexplode(F.split("_text", "\n")).alias("_pos", "_line"))
    real = exploded.where((F.length(F.trim("_line")) >= max(1, min_chars))).withColumn("_lh", F.xxhash64("_line"))
    lines = stored(_signed(real, "_line"))
    at = F.struct(F.col("_id").isNotNull().alias("n"), F.col("_id").alias("i"), F.col("_rk").alias("k"), F.col("_pos").alias("p"))

    # a line that occurs very often is one row from here on, the others are few in each band
    twice = stored(lines.groupBy("_lh").agg(F.count(F.lit(1)).alias("_n")).where("_n > 1"))
    often = stored(twice.where(F.col("_n") > OFTEN).select("_lh"))
    n_often = often.count()
    banded = lines.select("_lh", "_bands")
    if n_often:
        hot = sized_join(banded, often, "_lh", "left_semi", n_often).groupBy("_lh").agg(F.first("_bands").alias("_bands"))
        banded = sized_join(banded, often, "_lh", "left_anti", n_often).union(hot)
    # bands are dealt once; those with two lines or more are found and their members taken where they lie
    in_band = banded.select(F.explode("_bands").alias("_b"), "_lh").repartition("_b")
    least = in_band.groupBy("_b").agg(F.min("_lh").alias("_least"), F.max("_lh").alias("_most")).where("_least <> _most")
    met = stored(in_band.join(least.select("_b", "_least").hint("shuffle_hash"), "_b").select("_b", "_lh", "_least").distinct())
    wanted = stored(met.select(F.col("_lh").alias("h")).distinct())
    n_wanted = wanted.count()
    marks = sized_join(lines.select("_lh", *MARKS), wanted.withColumnRenamed("h", "_lh"), "_lh", "left_semi", n_wanted)
    marks = stored(marks.groupBy("_lh").agg(*(F.min(p).alias(p) for p in MARKS)))
    one, two = (marks.select(F.col("_lh").alias(x), *(F.col(p).alias(p + x) for p in MARKS)) for x in "ab")
    pairs = met.where("_lh <> _least").select(F.col("_lh").alias("a"), F.col("_least").alias("b")).distinct()
    again = real.select(F.col("_lh").alias("h"), "_line")
    texts = stored(sized_join(again, wanted, "h", "left_semi", n_wanted).groupBy("h").agg(F.min("_line").alias("t")))

    def near(pairs: DataFrame) -> DataFrame:
        return sized_join(sized_join(pairs, one, "a", "inner", n_wanted), two, "b", "inner", n_wanted).where(_near("a", "b", threshold)).select("a", "b")

    tried = stored(near(pairs))
    links = stored(_verified(tried, texts, threshold))
    keep_table(links)
    comp = stored(components(links))
    members = _open(met, comp)
    for turn in range(TURNS):
        pairs = _turn(members, turn)
        if pairs is None:
            break
        pairs = stored(near(pairs.join(tried.hint("merge"), ["a", "b"], "left_anti")))
        more = stored(_verified(pairs, texts, threshold))
        tried = tried.union(pairs)
        if more.isEmpty():
            break
        keep_table(more)
        links = links.union(more)
        comp = stored(components(links))
        members = _open(members, comp)
    rest = _between(members, texts, threshold).join(tried.hint("merge"), ["a", "b"], "left_anti")
    rest = stored(_verified(rest, texts, threshold))
    if not rest.isEmpty():
        keep_table(rest)
        links = links.union(rest)
        comp = stored(components(links))
    n_comp = comp.count()

    # lines that occur twice or lie in a component; places are compared among their occurrences alone
    nodes = comp.select(F.col("node").alias("_lh"))
    asked = stored(twice.select("_lh").union(nodes).distinct())
    n_asked = asked.count()
    placed = stored(sized_join(lines.select("_rk", "_id", "_pos", "_lh"), asked, "_lh", "left_semi", n_asked))
    seen = placed.groupBy("_lh").agg(F.min(at).alias("_at"))
    seen = stored(sized_join(seen, comp.withColumnRenamed("node", "_lh"), "_lh", "left", n_comp))
    keep = seen.where("component is not null").groupBy("component").agg(F.min("_at").alias("_keep"))
    affected = sized_join(seen, keep, "component", "left", n_comp).select("_lh", F.coalesce("_keep", "_at").alias("_keep"))
    hit = sized_join(placed, affected, "_lh", "inner", n_asked)
    dropped = hit.where(at != F.col("_keep")).groupBy("_rk").agg(F.collect_set("_pos").alias("_drop"))
    dropped = stored(dropped)
    keep_table(dropped)
    # the text travels in the row alone
    left = sized_join(keyed.select("_row", "_rk"), dropped, "_rk", "left", dropped.count()).withColumn("_text", F.col(f"_row.`{text_col}`"))
    stays = F.expr("transform(array(split(_text, '\\n')), l -> array_join(transform(array_except(sequence(0, size(l) - 1), _drop), i -> l[i]), '\\n'))[0]")
    text = F.when(F.col("_drop").isNull(), F.col("_text")).otherwise(stays)
    n_lines = F.when(F.col("_text").isNull(), 0).otherwise(F.size(F.split("_text", "\n")))
    own = [text.alias(c) if c == text_col else F.col(f"_row.`{c}`").alias(c) for c in docs.columns if c not in ("_n_lines", "_n_dropped")]
    out = left.select(*own, n_lines.alias("_n_lines"), F.greatest(F.coalesce(F.size("_drop"), F.lit(0)), F.lit(0)).alias("_n_dropped"))
    return LineDedup(out, dropped.select(F.col("_rk").alias("row_key"), F.col("_drop").alias("positions")), links)
