"""Secret scans: fixed patterns, and a battery of randomness tests, with SQL functions alone.

Base spans come from three patterns. Further candidates are runs of token characters whose encoding is
inferred (decimal and hexadecimal digits, base32, lower-case, upper-case and mixed alphanumeric, base64); a
name and its equals sign are cut off, and segments between slashes are candidates, too. Each candidate is put
to three tests against its alphabet: chi-squared uniformity, the number of runs above and below the
alphabet's middle, and serial correlation of neighbouring characters. Under randomness each gives a normal
score; the candidate's p-value comes from the sum of their squares.

What must not be found is text that merely looks like a token, so false discoveries are controlled by
stratum of encoding and length: in each stratum the p-values above one half tell how many candidates are
random, and the acceptance limit is the smallest at which the others make up at most ``fdr`` of what is
accepted. Short tokens, for which the tests have little power, need a minimum length by encoding. The
histogram of p-values has a fixed number of cells; it is counted over all documents.

All spans are code points, end exclusive. Nulls: a null text is an empty text, a null id keeps its row.
Every row is judged by itself, so repeated rows give repeated results.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import stored, text_rows

#: The patterns of base spans, and the least length of what they must hold.
ASSIGN = r"""((?i:password|passwd|secret|token|api_?key))["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)"""
ASSIGN_MIN = 6
#: With their least lengths of 20 and 24 in the pattern: a shorter run has no match inside it either.
ACCESS = r"AKIA[A-Z0-9]{16,}"
HEX = r"[0-9a-f]{24,}"
#: Fixed order of kinds at one start.
KINDS = ("assign", "access", "hex", "random")

#: An equals sign only ends a token: what stands before one inside is a name. Segments are judged besides
#: the whole, as a slash can be part of a token or part of a path.
CANDIDATE = r"[A-Za-z0-9+/_-]{20,}=*"
SEGMENT = r"[A-Za-z0-9+_-]{20,}=*"
#: Encodings in the order they are tried: name, pattern, alphabet, least length.
ENCODINGS = (
    ("decimal", "^[0-9]+$", "0123456789", 24),
    ("hex", "^([0-9a-f]+|[0-9A-F]+)$", "0123456789abcdef", 24),
    ("base32", "^[A-Z2-7]+=*$", "abcdefghijklmnopqrstuvwxyz234567", 32),
    ("alnum", "^[a-z0-9]*[0-9][a-z0-9]*$", "0123456789abcdefghijklmnopqrstuvwxyz", 28),
    ("base64", "^(?=.*[a-z])(?=.*[A-Z])(?=.*[0-9])[A-Za-z0-9+/_-]+=*$", "ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789+/", 20),
    ("upper", "^[A-Z0-9]*[0-9][A-Z0-9]*$", "0123456789abcdefghijklmnopqrstuvwxyz", 28),
    ("mixed", "^(?=.*[a-z])(?=.*[A-Z])[A-Za-z0-9]+$", "ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789", 28),
)
CELLS = 20


def _sql(text: str) -> str:
    return "'" + text.replace("\\", "\\\\").replace("'", "\\'") + "'"


def _spans(pattern: str, kind: int, keep: str) -> str:
    """SQL: array of (s, e, k) of the pattern's matches for which ``keep`` (over m and i) holds. The
    texts between matches, from a split, give the positions."""
    p = _sql(pattern)
    place = "aggregate(sequence(0, size(m) - 1), struct(0 as at, cast(array() as array<int>) as l), (a, i) -> struct(cast(a.at + length(g[i]) + length(m[i]) as int) as at, concat(a.l, array(cast(a.at + length(g[i]) as int))) as l), a -> a.l)"
    made = f"transform(filter(sequence(0, size(m) - 1), i -> {keep}), i -> struct(l[i] as s, cast(l[i] + length(m[i]) as int) as e, {kind} as k))"
    bound = f"transform(array(regexp_extract_all(text, {p}, 0)), m -> transform(array(split(text, {p}, -1)), g -> transform(array({place}), l -> {made})[0])[0])[0]"
    return f"if(text rlike {p}, {bound}, cast(array() as array<struct<s:int,e:int,k:int>>))"


def _strip_end(x: str) -> str:
    return f"rtrim('=', {x})"


def _test(alphabet: str) -> str:
    """SQL: p-value of the battery for token t (without padding) against an alphabet."""
    size = len(alphabet)
    fold = "t" if any(c.isupper() for c in alphabet) else "lower(t)"
    fold = f"translate({fold}, '-_', '+/')" if size == 64 else fold
    chi = f"aggregate(split('{alphabet}', ''), 0D, (a, c) -> a + if(c = '', 0D, pow(n - length(replace(u, c, '')), 2))) * {size} / n - n"
    z_chi = f"(pow(greatest({chi}, 0D) / {size - 1}, 1 / 3D) - {1 - 2 / (9 * (size - 1))!r}D) / {(2 / (9 * (size - 1))) ** 0.5!r}D"
    high = f"transform(x, v -> if(v >= {size // 2}, 1, 0))"
    runs = "aggregate(sequence(1, n - 1), 1D, (a, i) -> a + if(b[i] <> b[i - 1], 1D, 0D))"
    # runs given how many characters lie on each side; one-sided tokens count as far from random
    ones = "aggregate(b, 0D, (a, v) -> a + v)"
    mean = "(2 * o * (n - o) / n + 1)"
    z_runs = f"transform(array({ones}), o -> if(o = 0 or o = n, 9D, ({runs} - {mean}) / sqrt(greatest(0.25D, ({mean} - 1) * ({mean} - 2) / (n - 1)))))[0]"
    centre = (size - 1) / 2
    var = (size * size - 1) / 12
    z_serial = f"aggregate(sequence(1, n - 1), 0D, (a, i) -> a + (x[i] - {centre}D) * (x[i - 1] - {centre}D)) / ({var!r}D * sqrt(n - 1D))"
    total = f"(pow(greatest({z_chi}, 0D), 2) + pow({z_runs}, 2) + pow({z_serial}, 2))"
    # chi-squared with three degrees of freedom, by the cube-root approximation and a logistic normal tail
    z = f"(pow({total} / 3, 1 / 3D) - {1 - 2 / 27!r}D) / {(2 / 27) ** 0.5!r}D"
    p = f"transform(array({z}), z -> 1 / (1 + exp(1.5976D * z + 0.070566D * pow(z, 3))))[0]"
    inner = f"transform(array({high}), b -> {p})[0]"
    x = f"transform(filter(split(u, ''), c -> c <> ''), c -> instr('{alphabet}', c) - 1)"
    return f"transform(array({fold}), u -> transform(array({x}), x -> {inner})[0])[0]"


def _judged() -> str:
    """SQL: encoding (index, or null), length and p-value of token w."""
    enc = "case " + " ".join(f"when w rlike {_sql(p)} and length({_strip_end('w')}) >= {least} then {i}" for i, (_, p, _, least) in enumerate(ENCODINGS)) + " end"
    p = "case q " + " ".join(f"when {i} then {_test(a)}" for i, (_, _, a, _) in enumerate(ENCODINGS)) + " end"
    return f"transform(array({enc}), q -> transform(array({_strip_end('w')}), t -> transform(array(length(t)), n -> struct(q as q, n as n, {p} as p))[0])[0])[0]"


def _length_bin(n: str) -> str:
    return f"case when {n} < 28 then 0 when {n} < 40 then 1 when {n} < 64 then 2 when {n} < 128 then 3 else 4 end"


def limits(histogram: dict[tuple[int, int], list[int]], fdr: float) -> dict[tuple[int, int], float]:
    """Acceptance limit of each stratum from its p-value counts."""
    out = {}
    for stratum, counts in histogram.items():
        half = counts[CELLS // 2 :]
        random_in_cell = sum(half) / len(half)
        limit = 1.0
        for cell in range(1, CELLS):
            accepted = sum(counts[cell:])
            expected = random_in_cell * (CELLS - cell)
            # two deviations of what chance alone puts on top of the expected number
            if accepted and accepted - expected <= fdr * accepted + 2 * expected**0.5:
                limit = cell / CELLS
                break
        out[stratum] = limit
    return out


def scan(docs: DataFrame, *, fdr: float = 0.05, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Per row: doc_id, base and spans, arrays of (s, e, k) with k the index of a kind."""
    rows = text_rows(docs, id_col, text_col)
    assign = _spans(ASSIGN, 0, f"length(regexp_extract(m[i], {_sql(ASSIGN)}, 2)) >= {ASSIGN_MIN}")
    base = f"array_sort(concat({assign}, {_spans(ACCESS, 1, 'true')}, {_spans(HEX, 2, 'true')}))"
    whole = _spans(CANDIDATE, 3, "true")
    found = f"transform(array({whole}), w -> if(exists(w, c -> instr(substring(text, c.s + 1, c.e - c.s), '/') > 0), array_union(w, {_spans(SEGMENT, 3, 'true')}), w))[0]"
    judged = f"filter(transform({found}, c -> transform(array(substring(text, c.s + 1, c.e - c.s)), w -> transform(array({_judged()}), j -> struct(c.s as s, c.e as e, j.q as q, {_length_bin('j.n')} as l, j.p as p))[0])[0]), c -> c.q is not null)"
    seen = stored(rows.select("doc_id", F.expr(base).alias("base"), F.expr(judged).alias("judged")))
    cells = seen.select(F.explode("judged").alias("j")).groupBy(F.col("j.q").alias("q"), F.col("j.l").alias("l"), F.least(F.floor(F.col("j.p") * CELLS), F.lit(CELLS - 1)).cast("int").alias("c")).agg(F.count(F.lit(1)).alias("n"))
    histogram: dict[tuple[int, int], list[int]] = {}
    for r in cells.collect():  # encodings x length bins x cells at most
        histogram.setdefault((r["q"], r["l"]), [0] * CELLS)[max(0, r["c"])] += r["n"]
    limit = limits(histogram, fdr)
    passes = " or ".join(f"(c.q = {q} and c.l = {b} and c.p >= {t!r}D)" for (q, b), t in sorted(limit.items())) or "false"
    passed = f"filter(judged, c -> ({passes}) and not exists(base, b -> b.s < c.e and c.s < b.e))"
    # of a token and its segments the widest stays
    extra = f"transform(array({passed}), l -> transform(filter(l, c -> not exists(l, d -> d.s <= c.s and c.e <= d.e and d.e - d.s > c.e - c.s)), c -> struct(c.s as s, c.e as e, 3 as k)))[0]"
    return seen.select("doc_id", "base", F.expr(f"array_sort(concat(base, {extra}))").alias("spans"))


def digest(spans: str) -> str:
    """SQL: kind:start:end of spans, joined by commas."""
    names = "array(" + ", ".join(f"'{k}'" for k in KINDS) + ")"
    return f"array_join(transform(array_sort({spans}, (a, b) -> case when a.s < b.s then -1 when a.s > b.s then 1 when a.k < b.k then -1 when a.k > b.k then 1 else a.e - b.e end), x -> concat({names}[x.k], ':', x.s, ':', x.e)), ',')"


def report(docs: DataFrame, **options) -> DataFrame:
    """Per row: doc_id, counts by kind, base_sha256 and all spans as text."""
    got = scan(docs, **options)
    count = lambda k: F.expr(f"cast(size(filter(base, x -> x.k = {k})) as bigint)")
    return got.select("doc_id", count(0).alias("n_assign"), count(1).alias("n_access"), count(2).alias("n_hex"), F.sha2(F.expr(digest("base")), 256).alias("base_sha256"), F.expr(digest("spans")).alias("spans"))
