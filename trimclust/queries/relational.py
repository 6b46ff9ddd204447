"""Joins, windows, aggregates, sets and functions around the methods."""

from __future__ import annotations

from pyspark.sql import Window
from pyspark.sql import functions as F

from ..functions import sql as sqlapi
from ..operators import far
from ..operators.assign import nearest
from ..operators.pairs import kth_nearest
from ..operators.points import CentreSet
from ..operators.seeding import d2_seed
from ..sources.fixtures import emb_q, emb_small, table
from ..sources.workloads import mixture
from .common import CENTRES, LARGE, Z, nearest_sql, query, sqd, with_centres
from .methods import weighted
from .oracles import seeds_sql
from .primitives import assigned, centres

_OTHER = (3, 11, 29)


def _two_assignments(spark, sf_dir):
    x = emb_q(spark, sf_dir)
    other = CentreSet.of(x.where(F.col("point_id").isin(*_OTHER)))
    return assigned(spark, sf_dir), nearest(x, other)


@query(f"WITH {with_centres()} SELECT a.p AS point_id, c.id AS centre_id, {sqd('a.f', 'c.f')} AS d2 FROM a, c")
def join_broadcast(spark, sf_dir):
    from ..functions.distance import squared

    c = centres(spark, sf_dir).to_df(spark).select("centre_id", F.col("features").alias("_f"))
    return emb_q(spark, sf_dir).crossJoin(F.broadcast(c)).select("point_id", "centre_id", squared(F.col("features"), F.col("_f")).alias("d2"))


@query("SELECT o_orderkey, c_mktsegment, round(o_totalprice, 2) AS price FROM orders JOIN customer ON o_custkey = c_custkey")
def join_hash(spark, sf_dir):
    return table(spark, sf_dir, "orders").join(table(spark, sf_dir, "customer"), F.col("o_custkey") == F.col("c_custkey")).select("o_orderkey", "c_mktsegment", F.round("o_totalprice", 2).alias("price"))


@query(f"WITH {with_centres()} SELECT p AS point_id FROM a WHERE p IN (SELECT p FROM x WHERE label = 3)")
def join_semi(spark, sf_dir):
    return assigned(spark, sf_dir).join(emb_q(spark, sf_dir).where("label = 3").select("point_id"), "point_id", "left_semi").select("point_id")


@query(f"WITH {with_centres()} SELECT p AS point_id FROM a WHERE p NOT IN (SELECT p FROM a ORDER BY d2 DESC, p LIMIT {Z})")
def join_anti(spark, sf_dir):
    near = assigned(spark, sf_dir)
    return near.join(far.farthest(near, Z).select("point_id"), "point_id", "left_anti").select("point_id")


@query(f"WITH {with_centres()}, z AS (SELECT p FROM a ORDER BY d2 DESC, p LIMIT {Z}) SELECT a.p AS point_id, CASE WHEN z.p IS NULL THEN 1.0::DOUBLE ELSE 0.0::DOUBLE END AS weight FROM a LEFT JOIN z ON a.p = z.p")
def join_left_weights(spark, sf_dir):
    near = assigned(spark, sf_dir)
    return near.join(far.farthest(near, Z).select("point_id", "discarded_w"), "point_id", "left").select("point_id", (F.col("weight") - F.coalesce("discarded_w", F.lit(0.0))).alias("weight"))


@query(f"WITH {with_centres()}, c2 AS (SELECT p AS id, f FROM x WHERE p IN {_OTHER}), b AS ({nearest_sql('x', 'c2')}) SELECT a.centre AS one, b.centre AS two, count(*) AS n FROM a FULL JOIN b ON a.p = b.p GROUP BY a.centre, b.centre")
def join_full_compare(spark, sf_dir):
    a, b = _two_assignments(spark, sf_dir)
    j = a.select("point_id", F.col("centre_id").alias("one")).join(b.select("point_id", F.col("centre_id").alias("two")), "point_id", "full")
    return j.groupBy("one", "two").agg(F.count(F.lit(1)).alias("n"))


@query(f"WITH x AS ({LARGE}) SELECT count(*) AS n FROM x a JOIN x b ON a.p < b.p AND a.label = b.label")
def join_theta(spark, sf_dir):
    x = emb_q(spark, sf_dir).select("point_id", "label")
    y = x.select(F.col("point_id").alias("q"), F.col("label").alias("l2"))
    return x.join(y, (F.col("point_id") < F.col("q")) & (F.col("label") == F.col("l2"))).agg(F.count(F.lit(1)).alias("n"))


@query("SELECT a.c_custkey AS a, b.c_custkey AS b FROM customer a JOIN customer b ON a.c_custkey < b.c_custkey AND abs(a.c_acctbal - b.c_acctbal) <= 5")
def join_band(spark, sf_dir):
    """Range join through a grid: rows meet rows of their own and the next cells only."""
    t = table(spark, sf_dir, "customer").select(F.col("c_custkey").alias("a"), F.col("c_acctbal").alias("x"))
    l = t.withColumn("g", F.floor(F.col("x") / 5))  # noqa: E741
    r = t.select(F.col("a").alias("b"), F.col("x").alias("y"), F.explode(F.array(*(F.floor(F.col("x") / 5) + F.lit(i) for i in (-1, 0, 1)))).alias("g"))
    return l.join(r, "g").where((F.col("a") < F.col("b")) & (F.abs(F.col("x") - F.col("y")) <= 5)).select("a", "b")


@query("SELECT a.event_id, max(b.event_id) AS earlier FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts < a.ts AND a.value > 200 AND b.ts = (SELECT max(ts) FROM events c WHERE c.user_id = a.user_id AND c.ts < a.ts) GROUP BY a.event_id")
def join_asof_event(spark, sf_dir):
    """The nearest earlier event of the same user, by a running maximum instead of a range join."""
    t = table(spark, sf_dir, "events")
    w = Window.partitionBy("user_id").orderBy("ts").rangeBetween(Window.unboundedPreceding, Window.currentRow)
    per = t.groupBy("user_id", "ts").agg(F.max("event_id").alias("_e"))
    before = per.withColumn("earlier", F.lag("_e").over(Window.partitionBy("user_id").orderBy("ts"))).select("user_id", "ts", "earlier")
    del w
    return t.where("value > 200").join(before, ["user_id", "ts"]).where("earlier is not null").select("event_id", "earlier")


@query("SELECT a.event_id AS a, b.event_id AS b FROM events a JOIN events b ON a.user_id = b.user_id AND a.event_id < b.event_id AND a.value > 150 AND b.value > 150 AND b.ts BETWEEN a.ts AND a.ts + INTERVAL 1 HOUR")
def join_interval(spark, sf_dir):
    t = table(spark, sf_dir, "events").where("value > 150")
    a, b = (t.select(F.col("user_id"), F.col("event_id").alias(n), F.col("ts").alias(f"t{n}")) for n in "ab")
    return a.join(b, "user_id").where((F.col("a") < F.col("b")) & (F.col("tb") >= F.col("ta")) & (F.col("tb") <= F.col("ta") + F.expr("interval 1 hour"))).select("a", "b")


@query("SELECT c_custkey, o_orderkey FROM (SELECT c_custkey, o_orderkey, row_number() OVER (PARTITION BY c_custkey ORDER BY o_totalprice DESC, o_orderkey) AS r FROM customer JOIN orders ON c_custkey = o_custkey) WHERE r <= 2")
def join_lateral(spark, sf_dir):
    o = table(spark, sf_dir, "orders")
    r = F.row_number().over(Window.partitionBy("o_custkey").orderBy(F.desc("o_totalprice"), "o_orderkey"))
    top = o.withColumn("_r", r).where(F.col("_r") <= 2)
    return table(spark, sf_dir, "customer").join(top, F.col("c_custkey") == F.col("o_custkey")).select("c_custkey", "o_orderkey")


@query(f"WITH {with_centres()} SELECT p AS point_id, CAST(rank() OVER (ORDER BY d2 DESC) AS INTEGER) AS r FROM a")
def win_rank_far(spark, sf_dir):
    return assigned(spark, sf_dir).select("point_id", F.rank().over(Window.orderBy(F.desc("d2"))).alias("r"))


@query(f"WITH {with_centres()} SELECT p AS point_id, sum(d2) OVER (PARTITION BY centre ORDER BY d2 DESC, p ROWS UNBOUNDED PRECEDING) AS gone FROM a")
def win_running_discard(spark, sf_dir):
    w = Window.partitionBy("centre_id").orderBy(F.desc("d2"), "point_id").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    return assigned(spark, sf_dir).select("point_id", F.sum("d2").over(w).alias("gone"))


@query(f"WITH {with_centres()} SELECT p AS point_id, d2 - lag(d2) OVER (PARTITION BY centre ORDER BY d2, p) AS step FROM a")
def win_lag_gap(spark, sf_dir):
    return assigned(spark, sf_dir).select("point_id", (F.col("d2") - F.lag("d2").over(Window.partitionBy("centre_id").orderBy("d2", "point_id"))).alias("step"))


@query(f"WITH {with_centres()} SELECT p AS point_id, CAST(ntile(4) OVER (ORDER BY d2, p) AS INTEGER) AS quarter FROM a")
def win_ntile_radius(spark, sf_dir):
    return assigned(spark, sf_dir).select("point_id", F.ntile(4).over(Window.orderBy("d2", "point_id")).alias("quarter"))


@query(f"WITH x AS ({LARGE}), q AS (SELECT a.p AS p, {sqd('a.f', 'b.f')} AS d, row_number() OVER (PARTITION BY a.p ORDER BY {sqd('a.f', 'b.f')}, b.p) AS r FROM x a, x b WHERE a.p <> b.p) SELECT p AS point_id, d AS k_dist2 FROM q WHERE r = 10")
def win_kdistance(spark, sf_dir):
    return kth_nearest(emb_q(spark, sf_dir), 10).withColumnRenamed("d2", "k_dist2")


@query(f"WITH x AS ({LARGE}), c AS (SELECT p AS id, f FROM x WHERE p < 5), a AS ({nearest_sql()}) SELECT p AS point_id, d2 FROM a ORDER BY d2 DESC, p LIMIT 25")
def topk_global(spark, sf_dir):
    x = emb_q(spark, sf_dir)
    return far.farthest(nearest(x, CentreSet.of(x.where("point_id < 5"))), 25).select("point_id", "d2")


_FAR = f"f AS (SELECT p FROM a ORDER BY d2 DESC, p LIMIT 20)"


@query(f"WITH {with_centres()}, {_FAR} SELECT p AS point_id FROM f INTERSECT SELECT p FROM x WHERE label < 5")
def set_true_positive(spark, sf_dir):
    near = assigned(spark, sf_dir)
    return far.farthest(near, 20).select("point_id").intersect(near.where("label < 5").select("point_id"))


@query(f"WITH {with_centres()}, {_FAR} SELECT p AS point_id FROM a EXCEPT SELECT p FROM f")
def set_kept(spark, sf_dir):
    near = assigned(spark, sf_dir)
    return near.select("point_id").subtract(far.farthest(near, 20).select("point_id"))


@query(f"WITH {with_centres()} SELECT p AS point_id FROM a WHERE centre = 0 UNION ALL SELECT p FROM a WHERE centre <= 7")
def set_union_sketches(spark, sf_dir):
    near = assigned(spark, sf_dir)
    return near.where("centre_id = 0").select("point_id").unionByName(near.where("centre_id <= 7").select("point_id"))


@query("SELECT event_type, quantile_cont(round(value), 0.5) AS median, quantile_cont(round(value), 0.99) AS p99 FROM events GROUP BY event_type")
def agg_percentiles(spark, sf_dir):
    return table(spark, sf_dir, "events").groupBy("event_type").agg(F.percentile(F.round("value"), 0.5).alias("median"), F.percentile(F.round("value"), 0.99).alias("p99"))


@query("SELECT event_type, count(DISTINCT user_id) AS users FROM events GROUP BY event_type")
def agg_distinct(spark, sf_dir):
    return table(spark, sf_dir, "events").groupBy("event_type").agg(F.count_distinct("user_id").alias("users"))


@query()
def agg_approx_distinct(spark, sf_dir):
    return table(spark, sf_dir, "events").groupBy("event_type").agg(F.approx_count_distinct("user_id").alias("users"))


@query()
def agg_kll_cutoff(spark, sf_dir):
    x = emb_q(spark, sf_dir)
    near = nearest(x, CentreSet.of(x.where("point_id < 5")))
    return near.agg(F.percentile_approx("d2", 0.95, 1000).alias("cut"))


@query("SELECT vec_id, label, round(sqrt(vec_id), 6) AS root, round(ln(vec_id + 1), 6) AS lg, CAST(vec_id % 7 AS BIGINT) AS m FROM embeddings")
def fn_math(spark, sf_dir):
    return table(spark, sf_dir, "embeddings").select("vec_id", "label", F.round(F.sqrt("vec_id"), 6).alias("root"), F.round(F.log(F.col("vec_id") + 1), 6).alias("lg"), (F.col("vec_id") % 7).alias("m"))


@query("SELECT doc_id, CAST(length(text) AS BIGINT) AS n, lower(lang) AS l, CAST(strlen(text) AS BIGINT) AS bytes FROM documents")
def fn_string(spark, sf_dir):
    return table(spark, sf_dir, "documents").select("doc_id", F.length("text").cast("long").alias("n"), F.lower("lang").alias("l"), F.octet_length("text").cast("long").alias("bytes"))


@query(f"WITH x AS ({LARGE}) SELECT p AS point_id, list_max(f) AS hi, list_min(f) AS lo, list_sum(f) AS total FROM x")
def fn_array(spark, sf_dir):
    return emb_q(spark, sf_dir).select("point_id", F.array_max("features").alias("hi"), F.array_min("features").alias("lo"), F.aggregate("features", F.lit(0.0), lambda s, v: s + v).alias("total"))


@query("SELECT event_id, CAST(json_extract_string(props, '$.k') AS BIGINT) AS k FROM events")
def fn_json(spark, sf_dir):
    return table(spark, sf_dir, "events").select("event_id", F.get(F.map_values(F.from_json("props", "map<string,bigint>")), F.lit(0)).alias("k"))


@query("SELECT event_id, CAST(len(json_keys(props)) AS INTEGER) AS n_keys, list_contains(json_keys(props), 'k') AS has_k FROM events")
def fn_map(spark, sf_dir):
    m = F.from_json("props", "map<string,bigint>")
    return table(spark, sf_dir, "events").select("event_id", F.size(F.map_keys(m)).alias("n_keys"), F.map_contains_key(m, F.lit("k")).alias("has_k"))


@query(f"WITH {seeds_sql(8)} SELECT CAST(pos AS INTEGER) AS pos, phi - lag(phi) OVER (ORDER BY pos) AS step FROM s WHERE pos > 0")
def win_lag_trace(spark, sf_dir):
    """How much each draw lowers the potential."""
    trace: list = []
    d2_seed(emb_q(spark, sf_dir), 8, trace=trace)
    rows = spark.createDataFrame([(i, float(v)) for i, v in trace], "pos int, phi double")
    return rows.select("pos", (F.col("phi") - F.lag("phi").over(Window.orderBy("pos"))).alias("step"))


@query("SELECT o_orderkey, CAST(year(o_orderdate) AS BIGINT) AS y, CAST(date_diff('day', DATE '1992-01-01', CAST(o_orderdate AS DATE)) AS BIGINT) AS days FROM orders")
def fn_date(spark, sf_dir):
    return table(spark, sf_dir, "orders").select("o_orderkey", F.year("o_orderdate").cast("long").alias("y"), F.datediff("o_orderdate", F.lit("1992-01-01")).cast("long").alias("days"))


@query(f"WITH {with_centres()}, c3 AS (SELECT id, row_number() OVER (ORDER BY id) - 1 AS n FROM c) SELECT p AS point_id, CAST(n AS INTEGER) AS cell FROM a JOIN c3 ON centre = id")
def udf_block_assign(spark, sf_dir):
    return emb_q(spark, sf_dir).select("point_id", sqlapi.block_assign(centres(spark, sf_dir).coords)("features").alias("cell"))


@query(f"WITH {with_centres()} SELECT centre AS centre_id, sum(d2) AS cost FROM (SELECT *, row_number() OVER (PARTITION BY centre ORDER BY d2 DESC) AS r FROM a) WHERE r > 2 GROUP BY centre")
def udaf_trimmed_sum(spark, sf_dir):
    return assigned(spark, sf_dir).groupBy("centre_id").agg(sqlapi.trimmed_sum("d2", "weight", F.lit(2.0)).alias("cost"))


@query()
def udtf_trim_cluster(spark, sf_dir):
    sqlapi.register(spark)
    emb_small(spark, sf_dir).select("point_id", "features").createOrReplaceTempView("trim_points")
    return spark.sql("SELECT * FROM trim_cluster(TABLE(trim_points) WITH SINGLE PARTITION, 3, 4)")


@query(f"WITH x AS ({LARGE}) SELECT a.p AS point_id, {sqd('a.f', 'b.f')} AS d2 FROM x a, x b WHERE b.p = 0")
def sql_function_sqd(spark, sf_dir):
    sqlapi.register(spark)
    emb_q(spark, sf_dir).createOrReplaceTempView("small_points")
    return spark.sql("SELECT a.point_id, sqd(a.features, b.features) AS d2 FROM small_points a CROSS JOIN small_points b WHERE b.point_id = 0")


@query()
def src_planted_mixture(spark, sf_dir):
    """The rows of the planted_mixture source, made on the ids of a given table: every event is a point."""
    ids = table(spark, sf_dir, "events").select("event_id")
    return mixture(ids, "event_id", 1 << 62, 5, 3, 10)[0]


@query("SELECT vec_id AS point_id, label FROM embeddings ")
def src_parquet_points(spark, sf_dir):
    return table(spark, sf_dir, "embeddings").select(F.col("vec_id").alias("point_id"), "label")


@query(f"WITH x AS ({LARGE}) SELECT p AS point_id, f[1] + 0.0 AS x0 FROM x")
def src_json_roundtrip(spark, sf_dir):
    text = emb_q(spark, sf_dir).select(F.to_json(F.struct("point_id", "features")).alias("j"))
    return text.select(F.from_json("j", "point_id long, features array<double>").alias("r")).select("r.point_id", (F.get("r.features", F.lit(0)) + F.lit(0.0)).alias("x0"))


def host_points(spark, sf_dir):
    """The small fixture as arrays on the driver."""
    return weighted(emb_small(spark, sf_dir))


__all__ = ["CENTRES", "host_points"]
