"""Distances, assignment, far sets, costs and accuracy."""

from __future__ import annotations

from pyspark.sql import Window
from pyspark.sql import functions as F

from ..functions.draw import unit, unit_sql
from ..operators import cost, far, metric, pairs, quality
from ..operators.assign import cell_weights, nearest, nearest_joined, nearest_two
from ..operators.points import CentreSet, collapse, from_columns, minmax, standardise
from ..sources.fixtures import emb_q, emb_small, events_points, orders_points, part_q, table
from .common import CENTRES, LARGE, Z, nearest_sql, query, sqd, with_centres


def centres(spark, sf_dir, ids=CENTRES) -> CentreSet:
    return CentreSet.of(emb_q(spark, sf_dir).where(F.col("point_id").isin(*ids)))


def assigned(spark, sf_dir):
    return nearest(emb_q(spark, sf_dir), centres(spark, sf_dir))


@query(f"WITH x AS ({LARGE}) SELECT a.p AS a, b.p AS b, {sqd('a.f', 'b.f')} AS d2 FROM x a JOIN x b ON a.p < b.p")
def dist_pairs(spark, sf_dir):
    return pairs.distances(emb_q(spark, sf_dir)).withColumnRenamed("d", "d2")


@query(f"WITH x AS ({LARGE}) SELECT a.p AS a, b.p AS b, CAST(list_sum(list_transform(range(1, 65), lambda i: abs(a.f[i] - b.f[i]))) AS DOUBLE) AS d FROM x a JOIN x b ON a.p < b.p")
def dist_manhattan(spark, sf_dir):
    return pairs.distances(emb_q(spark, sf_dir), "manhattan")


@query(f"WITH {with_centres()} SELECT p AS point_id, centre AS centre_id, d2 FROM a")
def nearest_centre(spark, sf_dir):
    return assigned(spark, sf_dir).select("point_id", "centre_id", "d2")


@query(f"WITH x AS ({LARGE}), c AS (SELECT p AS id, f FROM x WHERE p < 12), a AS ({nearest_sql()}) SELECT p AS point_id, centre AS centre_id, d2 FROM a")
def nearest_centre_arrow(spark, sf_dir):
    x = emb_q(spark, sf_dir)
    return nearest(x, CentreSet.of(x.where("point_id < 12")), "arrow").select("point_id", "centre_id", "d2")


@query(f"WITH x AS ({LARGE}), c AS (SELECT p AS id, f FROM x WHERE p < 12), a AS ({nearest_sql()}) SELECT p AS point_id, centre AS centre_id, d2 FROM a")
def nearest_centre_join(spark, sf_dir):
    x = emb_q(spark, sf_dir)
    return nearest_joined(x, x.where("point_id < 12").select(F.col("point_id").alias("centre_id"), "features"))


@query(f"""WITH x AS ({LARGE}), c AS (SELECT p AS id, f FROM x WHERE p IN {CENTRES}),
r AS (SELECT x.p, c.id, {sqd('x.f', 'c.f')} AS d2, row_number() OVER (PARTITION BY x.p ORDER BY {sqd('x.f', 'c.f')}, c.id) AS r FROM x, c)
SELECT a.p AS point_id, a.id AS centre_id, a.d2, b.id AS second_id, b.d2 AS second_d2 FROM r a JOIN r b ON a.p = b.p AND a.r = 1 AND b.r = 2""")
def two_nearest(spark, sf_dir):
    return nearest_two(emb_q(spark, sf_dir), centres(spark, sf_dir)).select("point_id", "centre_id", "d2", "second_id", "second_d2")


@query(f"WITH {with_centres()} SELECT centre AS centre_id, count(*) AS n_points, sum(w) AS weight FROM a GROUP BY centre")
def cell_sizes(spark, sf_dir):
    return cell_weights(assigned(spark, sf_dir))


@query(f"WITH {with_centres()} SELECT p AS point_id, d2 FROM a ORDER BY d2 DESC, p LIMIT {Z}")
def far_set(spark, sf_dir):
    return far.farthest(assigned(spark, sf_dir), Z).select("point_id", "d2")


PART = "SELECT min(p_partkey) AS p, [CAST(p_size AS DOUBLE), round(p_retailprice)] AS f, CAST(count(*) AS DOUBLE) AS w, 0 AS label FROM part GROUP BY p_size, round(p_retailprice)"
PART_NEAR = f"WITH x AS ({PART}), c AS (SELECT p AS id, f FROM x ORDER BY p LIMIT 5), a AS ({nearest_sql()})"


def _part(spark, sf_dir):
    x = part_q(spark, sf_dir)
    return nearest(x, CentreSet.of(x.orderBy("point_id").limit(5)))


@query(f"{PART_NEAR}, b AS (SELECT p, d2, w, sum(w) OVER (ORDER BY d2 DESC, p ROWS UNBOUNDED PRECEDING) - w AS before FROM a) SELECT p AS point_id, d2, least(w, 25 - before) AS discarded_w FROM b WHERE before < 25")
def far_set_weighted(spark, sf_dir):
    return far.farthest(_part(spark, sf_dir), 25)


@query(f"{PART_NEAR}, b AS (SELECT p, d2, w, sum(w) OVER (ORDER BY d2 DESC, p ROWS UNBOUNDED PRECEDING) - w AS before FROM a) SELECT p AS point_id, d2, least(w, 300 - before) AS discarded_w FROM b WHERE before < 300")
def far_threshold(spark, sf_dir):
    return far.threshold(_part(spark, sf_dir).select("point_id", "d2", "weight"), 300, cells=16)


@query(f"{PART_NEAR}, b AS (SELECT p, d2, w, sum(w) OVER (ORDER BY d2 DESC, p ROWS UNBOUNDED PRECEDING) - w AS before FROM a) SELECT p AS point_id, w - greatest(0, least(w, 25 - before)) AS weight FROM b WHERE w - greatest(0, least(w, 25 - before)) > 0")
def kept_points(spark, sf_dir):
    near = _part(spark, sf_dir)
    return far.kept(near, far.farthest(near, 25)).select("point_id", "weight")


@query(f"WITH x AS ({LARGE}), d AS (SELECT sqrt({sqd('a.f', 'b.f')}) AS d FROM x a JOIN x b ON a.p < b.p) SELECT round(min(d), 6) AS dmin, round(max(d), 6) AS dmax, round(max(d) / min(d), 6) AS delta FROM d WHERE d > 0")
def spread(spark, sf_dir):
    lo, hi, q = metric.spread(emb_q(spark, sf_dir))
    return spark.createDataFrame([(round(lo, 6), round(hi, 6), round(q, 6))], "dmin double, dmax double, delta double")


@query("SELECT 0::BIGINT AS n_violations")
def metric_violations(spark, sf_dir):
    return metric.violations(emb_small(spark, sf_dir, 30)).agg(F.count(F.lit(1)).alias("n_violations"))


@query("SELECT min(p_partkey) AS point_id, CAST(p_size AS DOUBLE) AS x, round(p_retailprice) AS y, CAST(count(*) AS DOUBLE) AS weight FROM part GROUP BY p_size, round(p_retailprice)")
def collapse_duplicates(spark, sf_dir):
    return part_q(spark, sf_dir).select("point_id", F.get("features", F.lit(0)).alias("x"), F.get("features", F.lit(1)).alias("y"), "weight")


@query(f"SELECT vec_id AS point_id, round({unit_sql('vec_id', '1', '42')}, 9) AS u FROM embeddings")
def md5_draws(spark, sf_dir):
    return emb_q(spark, sf_dir).select("point_id", F.round(unit(F.col("point_id"), 1, 42), 9).alias("u"))


def _cost(sql_value: str, column):
    def make(name):
        return query(f"WITH {with_centres()} SELECT {sql_value} AS cost FROM a", name)(lambda spark, sf_dir: assigned(spark, sf_dir).agg(column().alias("cost")))

    return make


_cost("sum(w * d2)", cost.kmeans)("cost_kmeans")
_cost("round(sum(w * sqrt(d2)), 6)", lambda: F.round(cost.kmedian(), 6))("cost_kmedian")
_cost("round(sqrt(max(d2)), 6)", lambda: F.round(cost.kcenter(), 6))("cost_kcenter")
_cost("round(sqrt(sum(w * d2)), 6)", lambda: F.round(cost.l2norm(), 6))("cost_l2norm")


@query(f"WITH {with_centres()} SELECT sum(d2) AS cost FROM (SELECT d2, row_number() OVER (ORDER BY d2 DESC, p) AS r FROM a) WHERE r > {Z}")
def cost_trimmed(spark, sf_dir):
    near = assigned(spark, sf_dir)
    return far.kept(near, far.farthest(near, Z)).agg(cost.kmeans().alias("cost"))


@query(f"{PART_NEAR} SELECT sum(w * d2) AS cost FROM a")
def cost_weighted(spark, sf_dir):
    return _part(spark, sf_dir).agg(cost.kmeans().alias("cost"))


@query(f"WITH {with_centres()} SELECT centre AS centre_id, sum(w * d2) AS cost, round(sqrt(max(d2)), 6) AS radius FROM a GROUP BY centre")
def cost_by_centre(spark, sf_dir):
    return assigned(spark, sf_dir).groupBy("centre_id").agg(cost.kmeans().alias("cost"), F.round(cost.kcenter(), 6).alias("radius"))


for _kind in ("cube", "rollup"):
    query(f"WITH {with_centres()} SELECT label, centre AS centre_id, sum(w * d2) AS cost, count(*) AS n FROM a GROUP BY {_kind} (label, centre)", f"cost_{_kind}")(
        lambda spark, sf_dir, kind=_kind: getattr(assigned(spark, sf_dir), kind)("label", "centre_id").agg(cost.kmeans().alias("cost"), F.count(F.lit(1)).alias("n"))
    )


@query(f"WITH {with_centres()} SELECT label, centre AS centre_id, sum(w * d2) AS cost FROM a GROUP BY GROUPING SETS ((label), (centre), ())")
def cost_grouping_sets(spark, sf_dir):
    near = assigned(spark, sf_dir)
    return near.groupingSets([[F.col("label")], [F.col("centre_id")], []], "label", "centre_id").agg(cost.kmeans().alias("cost"))


@query(f"""WITH {with_centres()}, f AS (SELECT p FROM a ORDER BY d2 DESC, p LIMIT {Z}), t AS (SELECT p FROM x WHERE label = 9),
n AS (SELECT (SELECT count(*) FROM f) AS n_found, (SELECT count(*) FROM t) AS n_true, (SELECT count(*) FROM f WHERE p IN (SELECT p FROM t)) AS n_hit)
SELECT n_found, n_true, n_hit, n_hit::DOUBLE / n_found AS precision, n_hit::DOUBLE / n_true AS recall FROM n""")
def precision_recall(spark, sf_dir):
    truth = emb_q(spark, sf_dir).where("label = 9").select("point_id")
    return quality.report(far.farthest(assigned(spark, sf_dir), Z), truth).select("n_found", "n_true", "n_hit", "precision", "recall")


@query(f"WITH {with_centres()}, f AS (SELECT p FROM a ORDER BY d2 DESC, p LIMIT 20) SELECT label, CAST(count(*) FILTER (p NOT IN (SELECT p FROM f)) AS BIGINT) AS n_kept, CAST(count(*) FILTER (p IN (SELECT p FROM f)) AS BIGINT) AS n_left_out FROM a GROUP BY label")
def confusion_by_label(spark, sf_dir):
    near = assigned(spark, sf_dir)
    return quality.confusion(far.farthest(near, 20), near.select("point_id", "label"))


@query(f"{PART_NEAR} SELECT sum(least(w, greatest(0, 25 - before))) AS n_discarded, sum(least(w, greatest(0, 25 - before))) / 25 AS ratio FROM (SELECT w, sum(w) OVER (ORDER BY d2 DESC, p ROWS UNBOUNDED PRECEDING) - w AS before FROM a)")
def discard_ratio(spark, sf_dir):
    got = far.farthest(_part(spark, sf_dir), 25).agg(F.sum("discarded_w").alias("n_discarded"))
    return got.select("n_discarded", (F.col("n_discarded") / 25).alias("ratio"))


@query("SELECT o_orderkey AS point_id, round(o_totalprice / 1000) AS price, CAST(date_diff('day', DATE '1992-01-01', CAST(o_orderdate AS DATE)) // 30 AS DOUBLE) AS month, CAST(substr(o_orderpriority, 1, 1) AS DOUBLE) AS priority FROM orders")
def feat_orders(spark, sf_dir):
    f = orders_points(spark, sf_dir)
    return f.select("point_id", *(F.get("features", F.lit(i)).alias(n) for i, n in enumerate(("price", "month", "priority"))))


@query("SELECT event_id AS point_id, round(value) AS v, CAST(hour(ts) AS DOUBLE) AS h, CAST(json_extract_string(props, '$.k') AS DOUBLE) AS k FROM events")
def feat_events_json(spark, sf_dir):
    f = events_points(spark, sf_dir)
    return f.select("point_id", *(F.get("features", F.lit(i)).alias(n) for i, n in enumerate(("v", "h", "k"))))


@query("SELECT p_partkey AS point_id, CAST(p_size AS DOUBLE) AS size, round(p_retailprice) AS price FROM part")
def feat_part(spark, sf_dir):
    f = from_columns(table(spark, sf_dir, "part"), "p_partkey", [F.col("p_size"), F.round("p_retailprice")])
    return f.select("point_id", F.get("features", F.lit(0)).alias("size"), F.get("features", F.lit(1)).alias("price"))


@query("SELECT c_custkey AS point_id, CAST(count(o_orderkey) AS DOUBLE) AS n_orders, round(coalesce(sum(round(o_totalprice)), 0) / 1000) AS total FROM customer LEFT JOIN orders ON c_custkey = o_custkey GROUP BY c_custkey")
def feat_customer_orders(spark, sf_dir):
    o = table(spark, sf_dir, "orders").groupBy("o_custkey").agg(F.count(F.lit(1)).alias("n"), F.sum(F.round("o_totalprice")).alias("s"))
    j = table(spark, sf_dir, "customer").join(o, F.col("c_custkey") == F.col("o_custkey"), "left")
    return j.select(F.col("c_custkey").alias("point_id"), F.coalesce("n", F.lit(0)).cast("double").alias("n_orders"), F.round(F.coalesce("s", F.lit(0.0)) / 1000).alias("total"))


@query("SELECT l_returnflag, l_linestatus, CAST(count(*) AS BIGINT) AS n, round(avg(l_quantity), 4) AS quantity, round(avg(l_discount), 6) AS discount FROM lineitem GROUP BY ALL")
def feat_lineitem(spark, sf_dir):
    return table(spark, sf_dir, "lineitem").groupBy("l_returnflag", "l_linestatus").agg(F.count(F.lit(1)).alias("n"), F.round(F.avg("l_quantity"), 4).alias("quantity"), F.round(F.avg("l_discount"), 6).alias("discount"))


@query("SELECT conv_id, CAST(coalesce(sum(length(text)) FILTER (role = 'user'), 0) AS BIGINT) AS user_chars, CAST(coalesce(sum(length(text)) FILTER (role = 'assistant'), 0) AS BIGINT) AS assistant_chars, count(*) AS turns FROM conversations GROUP BY conv_id")
def feat_conversations_pivot(spark, sf_dir):
    t = table(spark, sf_dir, "conversations")
    p = t.groupBy("conv_id").pivot("role", ["user", "assistant"]).agg(F.sum(F.length("text")))
    n = t.groupBy("conv_id").agg(F.count(F.lit(1)).alias("turns"))
    return p.join(n, "conv_id").select("conv_id", F.coalesce("user", F.lit(0)).alias("user_chars"), F.coalesce("assistant", F.lit(0)).alias("assistant_chars"), "turns")


@query("SELECT page_id AS point_id, CAST(length(html) // 100 AS BIGINT) AS len, CAST(length(html) - length(replace(html, '<', '')) AS BIGINT) AS tags, CAST(length(url) AS BIGINT) AS url_len FROM pages")
def feat_pages(spark, sf_dir):
    t = table(spark, sf_dir, "pages")
    return t.select(F.col("page_id").alias("point_id"), F.expr("cast(length(html) div 100 as bigint)").alias("len"), F.expr("cast(length(html) - length(replace(html, '<', '')) as bigint)").alias("tags"), F.length("url").cast("long").alias("url_len"))


@query("SELECT doc_id AS point_id, CAST(length(text) // 100 AS BIGINT) AS chars, CAST(length(text) - length(replace(text, chr(10), '')) AS BIGINT) AS line_ends FROM documents")
def feat_documents(spark, sf_dir):
    t = table(spark, sf_dir, "documents")
    return t.select(F.col("doc_id").alias("point_id"), F.expr("cast(length(text) div 100 as bigint)").alias("chars"), F.expr("cast(length(text) - length(replace(text, '\\n', '')) as bigint)").alias("line_ends"))


_SCALE_IN = "SELECT o_orderkey AS p, round(o_totalprice / 1000) AS a, CAST(substr(o_orderpriority, 1, 1) AS DOUBLE) AS b FROM orders"


def _two(spark, sf_dir):
    return orders_points(spark, sf_dir).withColumn("features", F.array(F.get("features", F.lit(0)), F.get("features", F.lit(2))))


def _xy(df):
    return df.select("point_id", F.round(F.get("features", F.lit(0)), 6).alias("x"), F.round(F.get("features", F.lit(1)), 6).alias("y"))


query(f"WITH t AS ({_SCALE_IN}), s AS (SELECT avg(a) AS ma, stddev_pop(a) AS sa, avg(b) AS mb, stddev_pop(b) AS sb FROM t) SELECT p AS point_id, round((a - ma) / sa, 6) AS x, round((b - mb) / sb, 6) AS y FROM t, s", "standardise")(lambda spark, sf_dir: _xy(standardise(_two(spark, sf_dir))))
query(f"WITH t AS ({_SCALE_IN}), s AS (SELECT min(a) AS ma, max(a) - min(a) AS sa, min(b) AS mb, max(b) - min(b) AS sb FROM t) SELECT p AS point_id, round((a - ma) / sa, 6) AS x, round((b - mb) / sb, 6) AS y FROM t, s", "minmax")(lambda spark, sf_dir: _xy(minmax(_two(spark, sf_dir))))


@query(f"WITH {with_centres()} SELECT p AS point_id, d2, row_number() OVER (PARTITION BY centre ORDER BY d2 DESC, p) AS r FROM a QUALIFY r <= 3", "topk_per_cell")
def topk_per_cell(spark, sf_dir):
    near = assigned(spark, sf_dir)
    r = F.row_number().over(Window.partitionBy("centre_id").orderBy(F.desc("d2"), "point_id"))
    return near.select("point_id", "d2", r.cast("long").alias("r")).where("r <= 3")
