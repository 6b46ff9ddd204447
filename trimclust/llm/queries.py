"""Queries of the training-data operators over the given tables, and their SQL."""

from __future__ import annotations

from collections.abc import Callable

from trimclust import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import balltree, lines, ngram_join, packing, quality, secrets, sharding, suffixes, templates, tokenfile

TOKENIZER = "byte_bpe_50k.json"


def _table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


SHARDS, SLOTS = [f"shard-{i:03d}" for i in range(64)], 6553


def op1_sharding(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Documents by source on 64 shards; a source with too many rows is dealt in portions."""
    docs = _table(spark, sf_dir, "documents").select("doc_id", "source", F.octet_length("text").cast("long").alias("n_bytes"))
    return sharding.place(docs, SHARDS, key="source", id_col="doc_id", slots=SLOTS).select("doc_id", "n_bytes", "portion", "slot", "shard_id", "shard")


def op2_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = _table(spark, sf_dir, "documents")
    model = quality.fit(docs, _table(spark, sf_dir, "labels"))
    scored = quality.score(docs, model)
    return scored.select("doc_id", quality.held_out().alias("held_out"), "score", (F.col("score") >= 0.5).cast("int").alias("predicted"))


def op3_token_planes(spark: SparkSession, sf_dir: str) -> DataFrame:
    return tokenfile.roundtrip(_table(spark, sf_dir, "documents"), _tokenizer_assets.path(TOKENIZER), end_id=0)


def op4_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packing.pack(_table(spark, sf_dir, "documents"), _tokenizer_assets.path(TOKENIZER), window=2048, end_id=1)


def op5_ball_tree(spark: SparkSession, sf_dir: str) -> DataFrame:
    vectors = _table(spark, sf_dir, "embeddings")
    return balltree.top_k(vectors, vectors.where("vec_id % 50 = 0"), k=5)


def op6_secret_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    return secrets.report(_table(spark, sf_dir, "documents"))


def op7_template_leaks(spark: SparkSession, sf_dir: str) -> DataFrame:
    return templates.contaminated(_table(spark, sf_dir, "documents"), _table(spark, sf_dir, "benchmark")).drop("row_key")


def op8_ngram_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = ngram_join.ngram_join(_table(spark, sf_dir, "documents"), words=3, percent=90)
    return found.documents.select("doc_id", "n_shingles", "component_id")


def op9_repeated_passages(spark: SparkSession, sf_dir: str) -> DataFrame:
    return suffixes.repeated_passages(_table(spark, sf_dir, "documents")).select("doc_id", "start_word", "end_word")


def op10_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    """What stays of each document: its lines, how many stay, and the checksum of the text that stays."""
    found = lines.line_dedup(_table(spark, sf_dir, "documents"))
    return found.documents.select("doc_id", F.col("_n_lines").cast("long").alias("n_lines"), (F.col("_n_lines") - F.col("_n_dropped")).cast("long").alias("n_kept"), F.crc32(F.col("text").cast("binary")).alias("kept_crc32"))


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {f.__name__: f for f in (op1_sharding, op2_quality, op3_token_planes, op4_packing, op5_ball_tree, op6_secret_scan, op7_template_leaks, op8_ngram_join, op9_repeated_passages, op10_line_dedup)}


#: Words and shingle sets by list functions, links by counting shared shingles, classes by reachability.
OP8_SQL = r"""
WITH RECURSIVE w AS (
  SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') AS ws FROM documents
), s AS (
  SELECT doc_id, list_distinct(CASE WHEN len(ws) >= 3 THEN list_transform(range(1, len(ws) - 1), lambda i: ws[i] || ' ' || ws[i + 1] || ' ' || ws[i + 2]) WHEN len(ws) > 0 THEN [array_to_string(ws, ' ')] ELSE [] END) AS g FROM w
), e AS (SELECT doc_id, len(g) AS n, unnest(g) AS x FROM s),
p AS (
  SELECT a.doc_id AS u, b.doc_id AS v FROM e a JOIN e b ON a.x = b.x AND a.doc_id < b.doc_id
  GROUP BY a.doc_id, b.doc_id, a.n, b.n HAVING 100 * count(*) >= 90 * (a.n + b.n - count(*))
), both_ways AS (SELECT u, v FROM p UNION ALL SELECT v, u FROM p),
reach AS (SELECT doc_id, doc_id AS r FROM s UNION SELECT reach.doc_id, v FROM reach JOIN both_ways ON r = u)
SELECT s.doc_id, CAST(len(s.g) AS BIGINT) AS n_shingles, min(r) AS component_id FROM s JOIN reach USING (doc_id) GROUP BY s.doc_id, s.g
"""

OP5_SQL = """
WITH x AS (
  SELECT vec_id, list_transform(embedding, lambda v: floor(256 * CAST(v AS DOUBLE))) AS q FROM embeddings
  WHERE embedding IS NOT NULL AND len(list_filter(embedding, lambda v: v IS NULL OR NOT isfinite(v))) = 0
), p AS (
  SELECT a.vec_id AS query_id, b.vec_id, CAST(list_inner_product(a.q, b.q) AS BIGINT) AS score
  FROM x a JOIN x b ON a.vec_id <> b.vec_id WHERE a.vec_id % 50 = 0
), r AS (SELECT *, row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id) AS k FROM p)
SELECT query_id, CAST(k AS INTEGER) AS rank, vec_id, score FROM r WHERE k <= 5
"""


#: The table is filled claim by claim from the shards' own orders; everything else is hashing and counting.
OP1_SQL = f"""
WITH RECURSIVE shards AS (
  SELECT i AS shard_id, format('shard-{{:03d}}', i) AS shard FROM range(64) t(i)
), orders AS (
  SELECT list(CAST('0x' || substr(md5('offset|' || shard), 1, 8) AS BIGINT) % {SLOTS} ORDER BY shard_id) AS off,
         list(CAST('0x' || substr(md5('stride|' || shard), 1, 8) AS BIGINT) % {SLOTS - 1} + 1 ORDER BY shard_id) AS stride FROM shards
), fill AS (
  SELECT 0 AS step, list_transform(range({SLOTS}), lambda x: -1) AS owner, -1 AS slot, -1 AS who FROM orders
  UNION ALL
  SELECT step + 1, owner[1:s] || [step % 64] || owner[s + 2:], s, step % 64 FROM (
    SELECT step, owner, list_filter(list_transform(range({SLOTS}), lambda j: (off[step % 64 + 1] + j * stride[step % 64 + 1]) % {SLOTS}), lambda p: owner[p + 1] = -1)[1] AS s
    FROM fill, orders WHERE step < {SLOTS})
), keyed AS (
  SELECT doc_id, strlen(text) AS n_bytes, coalesce(source, 'null') AS k, count(*) OVER (PARTITION BY coalesce(source, 'null')) AS n,
         greatest(1.0, 0.25 * count(*) OVER () / 64) AS most FROM documents
), parted AS (
  SELECT *, CASE WHEN n > most THEN CAST('0x' || substr(md5('row|' || coalesce(CAST(doc_id AS VARCHAR), 'null')), 1, 8) AS BIGINT) % CAST(ceil(n / most) AS BIGINT) ELSE 0 END AS portion FROM keyed
), slotted AS (
  SELECT *, CAST('0x' || substr(md5('key|' || k || '|' || CAST(portion AS VARCHAR)), 1, 8) AS BIGINT) % {SLOTS} AS place FROM parted
)
SELECT doc_id, CAST(n_bytes AS BIGINT) AS n_bytes, CAST(portion AS BIGINT) AS portion, CAST(place AS BIGINT) AS slot, CAST(who AS INTEGER) AS shard_id, shard
FROM slotted JOIN fill ON place = fill.slot JOIN shards ON who = shards.shard_id
"""

#: Every frame of 50 words spelled out; those that occur twice, joined where they touch.
OP9_SQL = r"""
WITH w AS (
  SELECT DISTINCT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') AS ws FROM documents
), f AS (
  SELECT doc_id, s, md5(array_to_string(ws[s + 1:s + 50], ' ')) AS h FROM (SELECT doc_id, ws, unnest(range(0, len(ws) - 49)) AS s FROM w)
), st AS (SELECT doc_id, s FROM f WHERE h IN (SELECT h FROM f GROUP BY h HAVING count(*) > 1)),
edge AS (SELECT doc_id, s, CASE WHEN s - lag(s) OVER o <= 50 THEN 0 ELSE 1 END AS e FROM st WINDOW o AS (PARTITION BY doc_id ORDER BY s)),
span AS (SELECT doc_id, s, sum(e) OVER (PARTITION BY doc_id ORDER BY s) AS g FROM edge)
SELECT doc_id, CAST(min(s) AS BIGINT) AS start_word, CAST(max(s) + 50 AS BIGINT) AS end_word FROM span GROUP BY doc_id, g
"""


def _sql_tokens(x: str) -> str:
    """The template words of templates.tokens in the other engine's dialect."""
    out = f"coalesce({x}, '') || ' '"
    for pattern, to in (templates.NUMBER, templates.UNIT, templates.NAME, templates.STRIP):
        out = f"regexp_replace({out}, '{pattern}', '{to.replace('$', chr(92))}', 'g')"
    return f"list_filter(string_split(lower({out}), ' '), lambda v: v <> '')"


#: Windows as text; then slots along the offset that most windows of an item and a document share.
OP7_SQL = f"""
WITH it AS (SELECT item_id, {_sql_tokens('text')} AS t FROM benchmark),
dt AS (SELECT DISTINCT doc_id, text, {_sql_tokens('text')} AS t FROM documents),
ip AS (SELECT item_id, t, list_transform(t, lambda v: CASE WHEN v[1] = '<' THEN split_part(v, '=', 1) ELSE v END) AS p FROM it),
dp AS (SELECT doc_id, text, t, list_transform(t, lambda v: CASE WHEN v[1] = '<' THEN split_part(v, '=', 1) ELSE v END) AS p FROM dt),
iw AS (SELECT * FROM (SELECT item_id, i AS ipos, p[i + 1:i + 5] AS h FROM ip, LATERAL (SELECT unnest(range(0, len(p) - 4)) AS i)) WHERE len(list_filter(h, lambda v: v[1] = '<')) <= 3),
dw AS (SELECT * FROM (SELECT doc_id, text, i AS dpos, p[i + 1:i + 5] AS h FROM dp, LATERAL (SELECT unnest(range(0, len(p) - 4)) AS i)) WHERE h IN (SELECT h FROM iw)),
total AS (SELECT item_id, count(DISTINCT h) AS n_windows FROM iw GROUP BY item_id),
found AS (
  SELECT doc_id, text, item_id, n_windows, count(DISTINCT h) AS n_found FROM dw JOIN iw USING (h) JOIN total USING (item_id)
  GROUP BY doc_id, text, item_id, n_windows HAVING count(DISTINCT h) >= 0.8 * n_windows
), met AS (SELECT doc_id, text, item_id, ipos, dpos, count(*) OVER (PARTITION BY doc_id, text, item_id, dpos - ipos) AS c FROM found JOIN dw USING (doc_id, text) JOIN iw USING (item_id, h)),
best AS (SELECT doc_id, text, item_id, ipos, dpos FROM met QUALIFY row_number() OVER (PARTITION BY doc_id, text, item_id, ipos ORDER BY c DESC, dpos) = 1),
slot AS (SELECT item_id, i AS place, t[i + 1] AS ivalue FROM ip, LATERAL (SELECT unnest(range(0, len(t))) AS i) WHERE t[i + 1][1] = '<'),
pair AS (
  SELECT DISTINCT b.doc_id, b.text, b.item_id, ivalue, d.t[b.dpos + place - b.ipos + 1] AS dvalue
  FROM best b JOIN slot s ON b.item_id = s.item_id AND place BETWEEN ipos AND ipos + 4 JOIN dt d ON b.doc_id IS NOT DISTINCT FROM d.doc_id AND b.text IS NOT DISTINCT FROM d.text
), per AS (SELECT doc_id, text, item_id, ivalue, count(*) AS d, bool_and(ivalue = dvalue) AS same FROM pair GROUP BY ALL),
sums AS (SELECT doc_id, text, item_id, count(*) AS n_slots, count(*) FILTER (d = 1) AS n_consistent, bool_and(same) AS same FROM per GROUP BY ALL)
SELECT f.doc_id, f.item_id, n_windows, n_found, coalesce(n_slots, 0) AS n_slots, coalesce(n_consistent, 0) AS n_consistent,
       CASE WHEN coalesce(same, true) THEN 'verbatim' ELSE 'reparameterised' END AS kind
FROM found f LEFT JOIN sums s ON f.doc_id IS NOT DISTINCT FROM s.doc_id AND f.text IS NOT DISTINCT FROM s.text AND f.item_id = s.item_id
WHERE coalesce(n_consistent, 0) >= 0.8 * coalesce(n_slots, 0)
"""


def oracle_sql() -> dict[str, str]:
    return {"op1_sharding": OP1_SQL, "op9_repeated_passages": OP9_SQL, "op5_ball_tree": OP5_SQL, "op7_template_leaks": OP7_SQL, "op8_ngram_join": OP8_SQL}
