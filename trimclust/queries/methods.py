"""Seeding, searches, baselines, proof objects and workloads."""

from __future__ import annotations

from functools import reduce

import numpy as np
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..baselines.dbscan import dbscan, neighbours
from ..baselines.exact import exact_table
from ..baselines.facility import lagrangian_facilities, pairs, price_table, reduced_values
from ..baselines.kcenter import kcenter_greedy
from ..baselines.lloyd import averages, lloyd, start, trimmed_lloyd
from ..baselines.lof import lof_scores, lof_then_cluster
from ..functions.distance import squared
from ..functions.draw import unit_sql
from ..operators import quality
from ..operators.assign import nearest
from ..operators.far import farthest, kept
from ..operators.points import CentreSet
from ..operators.search import Weighted, certify, discarding_search, plain_search
from ..operators.seeding import d2_seed, oversampled_seed
from ..operators.sketch import build_sketch, ratio
from ..plans import compare, theory
from ..plans.model import fit
from ..sources.fixtures import emb_q, emb_small, events_points, line_q, orders_points, supp_open, table
from ..sources.workloads import inject_noise, mixture, mixture_truth, rare_classes
from .common import CENTRES, LARGE, SMALL, K, Z, nearest_sql, query, sqd, with_centres
from .oracles import chosen, farthest_sql, search_sql, seeds_sql, slack_sql
from .primitives import assigned, centres


def weighted(points: DataFrame) -> Weighted:
    rows = points.select("point_id", "features", "weight").collect()
    return Weighted(np.array([r[0] for r in rows]), np.array([r[1] for r in rows], float), np.array([r[2] for r in rows]))


@query(f"WITH {seeds_sql(12)} {chosen(12)}")
def d2_seed_12(spark, sf_dir):
    c = d2_seed(emb_q(spark, sf_dir), 12)
    return spark.createDataFrame([(i, int(p)) for i, p in enumerate(c.ids)], "pos int, point_id long")


@query(f"WITH {seeds_sql(8)} SELECT CAST(pos AS INTEGER) AS pos, phi FROM s WHERE pos > 0")
def d2_potential_trace(spark, sf_dir):
    trace: list = []
    d2_seed(emb_q(spark, sf_dir), 8, trace=trace)
    return spark.createDataFrame([(i, float(v)) for i, v in trace], "pos int, phi double")


_SKETCH = f"WITH {seeds_sql(10)}, chosen AS ({chosen(10)}), c AS (SELECT point_id AS id, f FROM chosen JOIN x ON p = point_id), a AS ({nearest_sql()})"


@query(f"{_SKETCH} SELECT centre AS point_id, sum(w) AS weight FROM a GROUP BY centre")
def sketch_weights(spark, sf_dir):
    return build_sketch(emb_q(spark, sf_dir), 3, 7, "experiment").to_df().select("point_id", "weight")


@query(f"{_SKETCH} SELECT sum(w) AS weight, count(DISTINCT centre) AS n FROM a")
def sketch_total(spark, sf_dir):
    return build_sketch(emb_q(spark, sf_dir), 3, 7, "experiment").to_df().agg(F.sum("weight").alias("weight"), F.count(F.lit(1)).alias("n"))


@query(f"""{_SKETCH}, o AS (SELECT p AS id, f FROM x WHERE p IN {CENTRES}), full_a AS ({nearest_sql('x', 'o')}),
y AS (SELECT c.id AS p, c.f, n.w, 0 AS label FROM c JOIN (SELECT centre, sum(w) AS w FROM a GROUP BY centre) n ON n.centre = c.id), part_a AS ({nearest_sql('y', 'o')})
SELECT (SELECT sum(w * d2) FROM full_a) AS full_cost, (SELECT sum(w * d2) FROM part_a) AS sketch_cost""")
def sketch_ratio(spark, sf_dir):
    x = emb_q(spark, sf_dir)
    full, part, _, _ = ratio(x, build_sketch(x, 3, 7, "experiment"), [CentreSet.of(x.where(F.col("point_id").isin(*CENTRES)))])[0]
    return spark.createDataFrame([(full, part)], "full_cost double, sketch_cost double")


@query()
def oversampled_seeds(spark, sf_dir):
    c = oversampled_seed(emb_q(spark, sf_dir), 40)
    return spark.createDataFrame([(int(i),) for i in c.ids], "point_id long")


# swaps, by their definition in SQL: the nearest centre over the changed set

_SWAPS = f"""WITH x AS MATERIALIZED ({SMALL}), c AS (SELECT p AS id, f FROM x WHERE p IN {CENTRES}),
t AS MATERIALIZED (SELECT u.p AS u, v.id AS v, x.p, least({sqd('x.f', 'u.f')}, min({sqd('x.f', 'o.f')})) AS d2
  FROM x u, c v, c o, x WHERE u.p NOT IN {CENTRES} AND o.id <> v.id GROUP BY u.p, v.id, x.p, x.f, u.f)"""


def small_centres(spark, sf_dir) -> CentreSet:
    return CentreSet.of(emb_small(spark, sf_dir).where(F.col("point_id").isin(*CENTRES)))


def swap_rows(points: DataFrame, c: CentreSet) -> DataFrame:
    """(u, v, point, distance after the swap) from nearest and second-nearest centres."""
    from ..operators.assign import nearest_two

    near = nearest_two(points, c)
    u = points.where(~F.col("point_id").isin([int(i) for i in c.ids])).select(F.col("point_id").alias("u"), F.col("features").alias("_fu"))
    v = c.to_df(points.sparkSession).select(F.col("centre_id").alias("v"))
    rows = near.crossJoin(F.broadcast(u)).withColumn("_du", squared(F.col("features"), F.col("_fu")))
    return rows.crossJoin(F.broadcast(v)).select("u", "v", "point_id", "weight", F.least("_du", F.when(F.col("centre_id") == F.col("v"), F.col("second_d2")).otherwise(F.col("d2"))).alias("d2"))


def swap_table_relational(points: DataFrame, c: CentreSet) -> DataFrame:
    """(u, v, cost): one aggregate for all evictions of a candidate. Cells without points give no rows, so
    evicted centres come from the centre list."""
    from ..operators.assign import nearest_two

    near = nearest_two(points, c)
    u = points.where(~F.col("point_id").isin([int(i) for i in c.ids])).select(F.col("point_id").alias("u"), F.col("features").alias("_fu"))
    rows = near.crossJoin(F.broadcast(u)).withColumn("_du", squared(F.col("features"), F.col("_fu")))
    cell = rows.groupBy("u", "centre_id").agg(F.sum(F.col("weight") * F.least("d2", "_du")).alias("_near"), F.sum(F.col("weight") * (F.least("second_d2", "_du") - F.least("d2", "_du"))).alias("_extra"))
    base = cell.groupBy("u").agg(F.sum("_near").alias("_base"))
    v = c.to_df(points.sparkSession).select(F.col("centre_id").alias("v"))
    every = base.crossJoin(F.broadcast(v)).join(cell.select("u", F.col("centre_id").alias("v"), "_extra"), ["u", "v"], "left")
    return every.select("u", "v", (F.col("_base") + F.coalesce("_extra", F.lit(0.0))).alias("cost"))


@query(f"{_SWAPS} SELECT u, v, sum(d2) AS cost FROM t GROUP BY u, v")
def swap_table(spark, sf_dir):
    return swap_table_relational(emb_small(spark, sf_dir), small_centres(spark, sf_dir))


@query(f"{_SWAPS} SELECT u, v, sum(d2) AS cost FROM t GROUP BY u, v ORDER BY cost, u, v LIMIT 1")
def best_swap(spark, sf_dir):
    return swap_table_relational(emb_small(spark, sf_dir), small_centres(spark, sf_dir)).orderBy("cost", "u", "v").limit(1)


def plain_sql(steps: int) -> str:
    """CTE chain of plain search from CENTRES: a step keeps the centres when no swap lowers the cost."""
    out = [f"x AS MATERIALIZED ({SMALL})", f"q AS MATERIALIZED (SELECT a.p AS a, b.p AS b, {sqd('a.f', 'b.f')} AS d FROM x a, x b)", f"c0 AS MATERIALIZED (SELECT p AS id FROM x WHERE p IN {CENTRES})"]
    for t in range(steps):
        out.append(f"k{t} AS MATERIALIZED (SELECT sum(d) AS cost FROM (SELECT a, min(d) AS d FROM q, c{t} WHERE b = id GROUP BY a))")
        out.append(f"""w{t} AS MATERIALIZED (SELECT u, v, sum(d2) AS cost FROM (
          SELECT u.p AS u, v.id AS v, q.a, least(any_value(qu.d), min(q.d)) AS d2 FROM x u, c{t} v, c{t} o, q, q qu
          WHERE u.p NOT IN (SELECT id FROM c{t}) AND o.id <> v.id AND q.b = o.id AND qu.a = q.a AND qu.b = u.p GROUP BY u.p, v.id, q.a) GROUP BY u, v ORDER BY cost, u, v LIMIT 1)""")
        out.append(f"c{t + 1} AS MATERIALIZED (SELECT id FROM c{t}, w{t}, k{t} WHERE NOT (w{t}.cost < k{t}.cost AND id = v) UNION SELECT u FROM w{t}, k{t} WHERE w{t}.cost < k{t}.cost)")
    return ", ".join(out)


@query(f"WITH {plain_sql(9)} SELECT id AS centre_id, (SELECT sum(d) FROM (SELECT a, min(d) AS d FROM q, c9 WHERE b = id GROUP BY a)) AS cost FROM c9", "plain_search")
def plain_search_query(spark, sf_dir):
    r = plain_search(weighted(emb_small(spark, sf_dir)), K, init=CENTRES)
    return spark.createDataFrame([(int(i), r.cost) for i in r.centre_ids], "centre_id long, cost double")


_COPIES = f"SELECT row_number() OVER (ORDER BY p, i) - 1 AS p, f, w, label FROM (SELECT *, unnest(range(0, 1 + p % 3)) AS i FROM ({SMALL.replace('< 80', '< 24')}))"


@query(f"SELECT cost AS weighted_cost, cost AS copies_cost, discarded AS n_discarded FROM ({search_sql('overall', (0, 1, 3), 40, points=_COPIES)}) ORDER BY step DESC LIMIT 1")
def weights_are_copies(spark, sf_dir):
    """A weighted search ends as that on physical copies does."""
    p = weighted(emb_small(spark, sf_dir, 24))
    p.w = 1.0 + p.ids % 3
    ids = np.repeat(np.arange(len(p.ids)), p.w.astype(int))
    copies = Weighted(np.arange(len(ids)), p.x[ids], np.ones(len(ids)))
    a = discarding_search(p, 3, 4, init="first", scope="overall", max_rounds=40)
    b = discarding_search(copies, 3, 4, init=[int(np.flatnonzero(ids == i)[0]) for i in range(3)], scope="overall", max_rounds=40)
    return spark.createDataFrame([(a.cost, b.cost, float(sum(a.discarded.values())))], "weighted_cost double, copies_cost double, n_discarded double")


@query(f"""WITH x AS MATERIALIZED ({SMALL.replace('< 80', '< 30')}), q AS MATERIALIZED (SELECT a.p AS a, b.p AS b, {sqd('a.f', 'b.f')} AS d FROM x a, x b),
t AS (SELECT u1.p AS u1, u2.p AS u2, k.p AS stay, sum(least(qa.d, qb.d, qc.d)) AS cost FROM x u1, x u2, x k, x, q qa, q qb, q qc
WHERE u1.p < u2.p AND u1.p NOT IN {CENTRES} AND u2.p NOT IN {CENTRES} AND k.p IN {CENTRES}
AND qa.a = x.p AND qa.b = u1.p AND qb.a = x.p AND qb.b = u2.p AND qc.a = x.p AND qc.b = k.p GROUP BY ALL) SELECT min(cost) AS cost FROM t""")
def double_swap_best(spark, sf_dir):
    from ..operators.search import pair_swaps

    p = weighted(emb_small(spark, sf_dir, 30))
    at = [int(np.flatnonzero(p.ids == i)[0]) for i in CENTRES]
    got = pair_swaps(p, at, p.w, np.setdiff1d(np.arange(len(p.ids)), at))
    return spark.createDataFrame([(got[0],)], "cost double")


# discard tests; so far the Z farthest of the present centres are left out

_GONE = f"z AS (SELECT p FROM a ORDER BY d2 DESC, p LIMIT {Z})"


@query(f"WITH {with_centres()}, {_GONE} SELECT sum(d2) AS cost FROM (SELECT d2, row_number() OVER (ORDER BY d2 DESC, p) AS r FROM a WHERE p NOT IN (SELECT p FROM z)) WHERE r > {Z}")
def discard_gain_fresh(spark, sf_dir):
    near = assigned(spark, sf_dir)
    rest = kept(near, farthest(near, Z))
    return kept(rest, farthest(rest, Z)).agg(F.sum("d2").alias("cost"))


@query(f"WITH {with_centres()}, {_GONE} SELECT sum(d2) AS cost FROM a WHERE p NOT IN (SELECT p FROM z)")
def discard_gain_overall(spark, sf_dir):
    near = assigned(spark, sf_dir)
    return kept(near, farthest(near, Z)).agg(F.sum("d2").alias("cost"))


def _swap_discard(spark, sf_dir, scope: str) -> DataFrame:
    near = nearest(emb_small(spark, sf_dir), small_centres(spark, sf_dir))
    gone = farthest(near, Z).select("point_id", F.lit(True).alias("_gone"))
    rows = swap_rows(emb_small(spark, sf_dir), small_centres(spark, sf_dir)).join(F.broadcast(gone), "point_id", "left")
    rows = rows.where("_gone is null") if scope == "fresh" else rows
    rank = F.row_number().over(Window.partitionBy("u", "v").orderBy(F.desc("d2"), "point_id"))
    left = rows.withColumn("_r", rank).where(F.col("_r") > Z)
    left = left if scope == "fresh" else left.where("_gone is null")
    return left.groupBy("u", "v").agg(F.sum("d2").alias("cost"))


_SWAP_GONE = _SWAPS + f", a AS ({nearest_sql()}), {_GONE}"
query(f"{_SWAP_GONE} SELECT u, v, sum(d2) AS cost FROM (SELECT *, row_number() OVER (PARTITION BY u, v ORDER BY d2 DESC, p) AS r FROM t WHERE p NOT IN (SELECT p FROM z)) WHERE r > {Z} GROUP BY u, v", "swap_discard_fresh")(lambda s, d: _swap_discard(s, d, "fresh"))
query(f"{_SWAP_GONE} SELECT u, v, sum(d2) AS cost FROM (SELECT *, row_number() OVER (PARTITION BY u, v ORDER BY d2 DESC, p) AS r FROM t) WHERE r > {Z} AND p NOT IN (SELECT p FROM z) GROUP BY u, v", "swap_discard_overall")(lambda s, d: _swap_discard(s, d, "overall"))


def _trace(spark, r) -> DataFrame:
    rows = [(i, t["phase"], int(t["u"]), int(t["v"]), float(t["cost"]), float(t["discarded"])) for i, t in enumerate(r.trace)]
    return spark.createDataFrame(rows, "step int, phase string, u long, v long, cost double, discarded double")


def _search(scope: str):
    return lambda spark, sf_dir: _trace(spark, discarding_search(weighted(emb_small(spark, sf_dir)), K, Z, init=CENTRES, scope=scope, max_rounds=40))


for _scope in ("fresh", "overall", "printed"):
    query(search_sql(_scope, CENTRES, 40), f"discarding_search_{_scope}")(_search(_scope))


@query(slack_sql("overall", CENTRES, 40))
def local_optimality(spark, sf_dir):
    """Neither a discard nor a swap with a discard gains enough where the search ends: both slacks are positive."""
    p = weighted(emb_small(spark, sf_dir))
    r = discarding_search(p, K, Z, init=CENTRES, scope="overall", max_rounds=40)
    c = certify(p, r.centre_ids, r.discarded, Z, 1e-4, "overall")
    return spark.createDataFrame([(c["cost"], c["discard_slack"], c["swap_slack"])], "cost double, discard_slack double, swap_slack double")


@query(search_sql("overall", CENTRES, 40))
def engines_agree(spark, sf_dir):
    """The search with its candidates dealt over tasks."""
    from ..operators.search import Tasks

    return _trace(spark, discarding_search(weighted(emb_small(spark, sf_dir)), K, Z, init=CENTRES, scope="overall", max_rounds=40, host=Tasks(spark, 3)))


def _fit_rows(spark, model):
    sizes = model.assignment.groupBy("centre_id").agg(F.count(F.lit(1)).alias("n_points"), F.sum(F.col("weight") * F.col("d2")).alias("cost"))
    return sizes.withColumn("n_discarded", F.lit(float(model.n_discarded)))


@query()
def fit_experiment(spark, sf_dir):
    return _fit_rows(spark, fit(emb_q(spark, sf_dir).drop("label"), 10, 25))


@query()
def fit_proof(spark, sf_dir):
    return _fit_rows(spark, fit(emb_q(spark, sf_dir).drop("label"), 5, 10, profile="proof", max_discards=40))


@query()
def expand_members(spark, sf_dir):
    return fit(emb_q(spark, sf_dir).drop("label"), 5, 10, expand="members").discarded


@query(f"""WITH {with_centres()}, {_GONE}, m AS (SELECT centre, list_transform(range(1, 65), lambda i: list_sum(list_transform(l, lambda f: f[i])) / len(l)) AS f FROM (SELECT centre, list(f) AS l FROM a WHERE p NOT IN (SELECT p FROM z) GROUP BY centre))
SELECT centre AS centre_id, round(f[1], 6) AS x, round(f[64], 6) AS y FROM m""")
def recentre(spark, sf_dir):
    near = assigned(spark, sf_dir)
    c = averages(kept(near, farthest(near, Z)), centres(spark, sf_dir))
    return spark.createDataFrame([(int(i), round(float(x[0]), 6), round(float(x[63]), 6)) for i, x in zip(c.ids, c.coords, strict=True)], "centre_id long, x double, y double")


# alternation: rounds unrolled; coordinates of means are compared after rounding


def lloyd_sql(rounds: int, z: int) -> str:
    out = [f"x AS MATERIALIZED ({LARGE})", f"c0 AS MATERIALIZED (SELECT row_number() OVER (ORDER BY p) - 1 AS id, f FROM x WHERE p IN {CENTRES})"]
    for t in range(rounds + 1):
        d = "list_sum(list_transform(range(1, 65), lambda i: (x.f[i] - c.f[i]) * (x.f[i] - c.f[i])))"
        out.append(f"a{t} AS MATERIALIZED (SELECT p, f, id, d2 FROM (SELECT x.p, x.f, c.id, {d} AS d2, row_number() OVER (PARTITION BY x.p ORDER BY {d}, c.id) AS r FROM x, c{t} c) WHERE r = 1)")
        out.append(f"b{t} AS MATERIALIZED (SELECT * FROM (SELECT *, row_number() OVER (ORDER BY d2 DESC, p) AS far FROM a{t}) WHERE far > {z})")
        out.append(f"c{t + 1} AS MATERIALIZED (SELECT id, list_transform(range(1, 65), lambda i: list_sum(list_transform(l, lambda f: f[i])) / len(l)) AS f FROM (SELECT id, list(f) AS l FROM b{t} GROUP BY id))")
    return ", ".join(out)


def _lloyd(z: int, rounds: int):
    def run(spark, sf_dir):
        c = centres(spark, sf_dir)
        f = trimmed_lloyd(emb_q(spark, sf_dir), K, z, init=CentreSet(np.arange(len(c)), c.coords), max_iter=rounds, tol=-1.0)
        return spark.createDataFrame([(i, round(v, 4)) for i, v in enumerate(f.trace)], "round int, cost double")

    return run


def _trace_sql(rounds: int, z: int) -> str:
    return f"WITH {lloyd_sql(rounds, z)} " + " UNION ALL ".join(f"SELECT {t} AS round, round(sum(d2), 4) AS cost FROM b{t}" for t in range(rounds + 1))


for _name, _z, _rounds in (("lloyd_round", 0, 1), ("lloyd_5", 0, 5), ("trimmed_lloyd_round", Z, 1), ("trimmed_lloyd_5", Z, 5)):
    query(_trace_sql(_rounds, _z), _name)(_lloyd(_z, _rounds))


@query(f"SELECT vec_id AS point_id FROM embeddings ORDER BY {unit_sql('vec_id', chr(39) + 'uniform' + chr(39), '0')} , vec_id LIMIT {K}".replace("md5(CAST(vec_id AS VARCHAR) || '|' || CAST('uniform' AS VARCHAR)", "md5(CAST(vec_id AS VARCHAR) || '|' || 'uniform'"))
def uniform_start(spark, sf_dir):
    x = emb_q(spark, sf_dir)
    c = start(x, K, "uniform", 0)
    rows = spark.createDataFrame([([float(v) for v in r],) for r in c.coords], "features array<double>")
    return x.join(rows, "features").select("point_id")


@query()
def trimmed_lloyd_uniform(spark, sf_dir):
    f = trimmed_lloyd(emb_q(spark, sf_dir), 10, 25, init="uniform")
    return spark.createDataFrame([(i, v) for i, v in enumerate(f.trace)], "round int, cost double")


@query()
def seeded_kmeans_cost(spark, sf_dir):
    f = lloyd(emb_q(spark, sf_dir), 10)
    return spark.createDataFrame([(i, v) for i, v in enumerate(f.trace)], "round int, cost double")


_LOF = f"""WITH x AS ({SMALL}), q AS MATERIALIZED (SELECT a.p AS p, b.p AS o, sqrt({sqd('a.f', 'b.f')}) AS d FROM x a, x b WHERE a.p <> b.p),
n AS MATERIALIZED (SELECT p, o, d FROM (SELECT *, rank() OVER (PARTITION BY p ORDER BY d) AS r FROM q) WHERE r <= 10),
k AS (SELECT p, max(d) AS k FROM n GROUP BY p), l AS MATERIALIZED (SELECT n.p, 1 / avg(greatest(k.k, d)) AS q FROM n JOIN k ON n.o = k.p GROUP BY n.p),
s AS (SELECT n.p, avg(b.q / a.q) AS score FROM n JOIN l a ON n.p = a.p JOIN l b ON n.o = b.p GROUP BY n.p)"""


@query(f"{_LOF} SELECT p AS point_id, round(score, 6) AS score FROM s", "lof_scores")
def lof_query(spark, sf_dir):
    return lof_scores(emb_small(spark, sf_dir)).select("point_id", F.round("score", 6).alias("score"))


@query(f"{_LOF} SELECT p AS point_id FROM s ORDER BY score DESC, p LIMIT {Z}")
def lof_outliers(spark, sf_dir):
    return lof_then_cluster(emb_small(spark, sf_dir), K, Z)[1]


_PRICE = 900.0


@query(f"WITH x AS ({SMALL}), q AS (SELECT a.p AS i, b.p AS j, {sqd('a.f', 'b.f')} AS d FROM x a, x b) SELECT j, 2000 + sum(least(0, d - {_PRICE} - i)) AS value FROM q GROUP BY j")
def facility_round(spark, sf_dir):
    """Reduced opening values for prices that rise with the id."""
    x = emb_small(spark, sf_dir)
    ids = np.arange(80)
    costs = x.select(F.col("point_id").alias("j"), F.lit(2000.0).alias("open_cost"))
    return reduced_values(pairs(x), price_table(spark, ids, _PRICE + ids), costs)


@query()
def facility_solution(spark, sf_dir):
    r = lagrangian_facilities(emb_small(spark, sf_dir), 3000.0, Z)
    return spark.createDataFrame([(float(r.bound), float(r.cost), int(r.k), len(r.outliers))], "bound double, cost double, k int, n_outliers int")


@query("SELECT s_suppkey AS point_id, round(s_acctbal / 100) AS x, greatest(1.0, round(abs(s_acctbal) / 100)) AS open_cost FROM supplier")
def facility_costs(spark, sf_dir):
    return supp_open(spark, sf_dir).select("point_id", F.get("features", F.lit(0)).alias("x"), "open_cost")


_R = 60.0
_DB = f"""WITH RECURSIVE x AS ({SMALL}), n AS MATERIALIZED (SELECT a.p AS p, b.p AS o FROM x a, x b WHERE {sqd('a.f', 'b.f')} <= {_R * _R}),
core AS MATERIALIZED (SELECT p FROM n GROUP BY p HAVING count(*) >= 4), e AS MATERIALIZED (SELECT p, o FROM n WHERE p IN (SELECT p FROM core) AND o IN (SELECT p FROM core)),
reach AS (SELECT p, p AS r FROM core UNION SELECT reach.p, e.o FROM reach JOIN e ON e.p = reach.r), l AS MATERIALIZED (SELECT p, min(r) AS c FROM reach GROUP BY p)"""


@query(f"{_DB} SELECT p AS point_id FROM core")
def dbscan_core(spark, sf_dir):
    n = neighbours(emb_small(spark, sf_dir), _R)
    return n.groupBy("p").agg(F.sum("w").alias("n")).where("n >= 4").select(F.col("p").alias("point_id"))


@query(f"{_DB}, b AS (SELECT n.p, min(l.c) AS c FROM n JOIN l ON n.o = l.p WHERE n.p NOT IN (SELECT p FROM core) GROUP BY n.p) SELECT x.p AS point_id, coalesce(l.c, b.c, -1) AS cluster FROM x LEFT JOIN l ON x.p = l.p LEFT JOIN b ON x.p = b.p")
def dbscan_labels(spark, sf_dir):
    return dbscan(emb_small(spark, sf_dir), _R, 4)


@query(f"WITH {farthest_sql(6)} {chosen(6)}", "kcenter_greedy")
def kcenter_query(spark, sf_dir):
    c, _ = kcenter_greedy(emb_q(spark, sf_dir), 6)
    return spark.createDataFrame([(i, int(p)) for i, p in enumerate(c.ids)], "pos int, point_id long")


@query(f"""WITH x AS ({SMALL.replace('< 80', '< 14')}), r AS (SELECT a.p AS c1, b.p AS c2, x.p, least({sqd('x.f', 'a.f')}, {sqd('x.f', 'b.f')}) AS d2 FROM x a JOIN x b ON a.p < b.p, x),
t AS (SELECT c1, c2, d2, row_number() OVER (PARTITION BY c1, c2 ORDER BY d2 DESC, p) AS r FROM r) SELECT c1, c2, sum(d2) AS cost FROM t WHERE r > 2 GROUP BY c1, c2""", "exact_trimmed")
def exact_query(spark, sf_dir):
    return exact_table(emb_small(spark, sf_dir, 14), 2)


_TINY = SMALL.replace("< 80", "< 12")


def _exact_sql(k: int, z: int) -> str:
    """The least trimmed cost over all sets of k centres, by enumeration."""
    sets = ", ".join(f"x c{i}" for i in range(k))
    order = " AND ".join(f"c{i}.p < c{i + 1}.p" for i in range(k - 1))
    least = "least(" + ", ".join(sqd("x.f", f"c{i}.f") for i in range(k)) + ")"
    ids = ", ".join(f"c{i}.p AS p{i}" for i in range(k))
    by = ", ".join(f"p{i}" for i in range(k))
    return f"(SELECT min(cost) FROM (SELECT sum(d2) AS cost FROM (SELECT *, row_number() OVER (PARTITION BY {by} ORDER BY d2 DESC, p) AS r FROM (SELECT {ids}, x.p, {least} AS d2 FROM {sets}, x WHERE {order})) WHERE r > {z} GROUP BY {by}))"


@query(f"WITH x AS ({_TINY}) SELECT {_exact_sql(2, 2)} AS best, (SELECT cost FROM ({search_sql('overall', (0, 1), 40, z=2, points=_TINY)}) ORDER BY step DESC LIMIT 1) AS ours, {_exact_sql(3, 0)} AS more_centres, {_exact_sql(2, 1)} AS left_out")
def opt_ratio(spark, sf_dir):
    """The optimum and ours for k = z = 2; the optima of three centres and of two with one point left out."""
    from ..baselines.exact import exact_trimmed

    p = weighted(emb_small(spark, sf_dir, 12))
    ours = discarding_search(p, 2, 2, init="first", scope="overall", max_rounds=40).cost
    more, less, _ = theory.relaxed_cost_check(p, 2, 1)
    return spark.createDataFrame([(float(exact_trimmed(p, 2, 2)[0]), float(ours), float(more), float(less))], "best double, ours double, more_centres double, left_out double")


@query(f"WITH x AS ({SMALL.replace('< 80', '< 30')}), q AS (SELECT a.p AS a, b.p AS b, {sqd('a.f', 'b.f')} AS d FROM x a, x b) SELECT count(*) AS n_violations FROM q ab, q ac, q cb WHERE ab.a = ac.a AND ab.b = cb.b AND ac.b = cb.a AND ab.d > 2 * (ac.d + cb.d)")
def relaxed_triangle(spark, sf_dir):
    x = theory.relaxed_triangle(weighted(emb_small(spark, sf_dir, 30)).x)
    return spark.createDataFrame([(0 if x <= 0 else 1,)], "n_violations long")


_OTHERS = (3, 11, 29)
_CAP = f"""WITH x AS ({SMALL}), c AS (SELECT p AS id, f FROM x WHERE p IN {CENTRES}), a AS ({nearest_sql()}), c2 AS (SELECT p AS id, f FROM x WHERE p IN {_OTHERS}), o AS ({nearest_sql('x', 'c2')}),
m AS (SELECT a.centre AS ours, o.centre AS other, count(*) AS n, sum(count(*)) OVER (PARTITION BY o.centre) AS total FROM a JOIN o USING (p) GROUP BY a.centre, o.centre)"""


@query(f"{_CAP} SELECT ours, other FROM m WHERE 2 * n > total", "captures")
def captures_query(spark, sf_dir):
    p = weighted(emb_small(spark, sf_dir))
    got = theory.captures(p, list(CENTRES), list(_OTHERS), np.zeros(len(p.ids), bool))
    return spark.createDataFrame([(int(p.ids[CENTRES[i]]), int(p.ids[_OTHERS[j]])) for i, j in got], "ours long, other long")


@query(f"{_CAP} SELECT (SELECT count(*) FROM m WHERE 2 * n > total) AS n_captured, (SELECT count(DISTINCT other) FROM m) AS n_partners, (SELECT sum(d2) FROM a) AS own_sum, (SELECT sum(d2) FROM a) AS image_sum")
def proof_objects(spark, sf_dir):
    """Captures, partners of the optimal centres, and sums of squares over points and over their images."""
    p = weighted(emb_small(spark, sf_dir))
    none = np.zeros(len(p.ids), bool)
    cap = theory.captures(p, list(CENTRES), list(_OTHERS), none)
    swaps = theory.swap_pairs(K, cap)
    a, b = theory.own_square_sums(p, list(CENTRES), theory.opposite(p, list(CENTRES), list(_OTHERS), none))
    return spark.createDataFrame([(len({j for _, j in cap}), len({j for _, j in swaps}), a, b)], "n_captured long, n_partners long, own_sum double, image_sum double")


@query(f"""WITH s AS (SELECT (2 * sqrt(73.0::DOUBLE) - 16) / 9 AS best),
t AS (SELECT CAST(round(100 * l_discount) AS BIGINT) AS percent, l_linenumber AS t, count(*) AS n_rows FROM lineitem GROUP BY ALL)
SELECT percent / 100.0::DOUBLE AS delta, CAST(t AS INTEGER) AS t, n_rows, round(CASE WHEN percent > 0 AND percent < 25 THEN (9 + 1600.0::DOUBLE / percent) / (1 - percent / 25.0::DOUBLE) END, 6) AS ratio,
round(pow(3 + 2.0::DOUBLE / t, 2), 6) AS plain, round(best, 9) AS best_delta, round((9 + 16 / best) / (1 - 4 * best), 5) AS best_ratio FROM t, s""")
def bound_table(spark, sf_dir):
    """Bounds for the free parameters that lineitem's rows hold (discounts as delta, line numbers as centres
    swapped at once), beside the best one; null where the argument fails."""
    d = theory.best_delta()
    lines = table(spark, sf_dir, "lineitem")
    rows = lines.groupBy(F.round(100 * F.col("l_discount")).cast("long").alias("_p"), F.col("l_linenumber").cast("int").alias("t")).agg(F.count(F.lit(1)).alias("n_rows"))
    delta = F.col("_p") / F.lit(100.0)
    return rows.select(
        delta.alias("delta"), "t", "n_rows", F.round(theory.bound_column(F.col("_p")), 6).alias("ratio"), F.round(theory.plain_bound(F.col("t")), 6).alias("plain"),
        F.lit(round(d, 9)).alias("best_delta"), F.lit(round(theory.bound(d), 5)).alias("best_ratio"),
    )


_TWO_SETS = f"WITH x AS ({LARGE}), c AS (SELECT p AS id, f FROM x WHERE p IN {CENTRES}), a AS ({nearest_sql()}), c2 AS (SELECT p AS id, f FROM x WHERE p IN {_OTHERS}), o AS ({nearest_sql('x', 'c2')})"


def _two_sets(points):
    """The whole table under either centre set."""
    return [nearest(points, CentreSet.of(points.where(F.col("point_id").isin(list(ids))))) for ids in (CENTRES, _OTHERS)]


@query(f"{_TWO_SETS} SELECT 1 - (SELECT sum(d2) FROM a) / (SELECT sum(d2) FROM o) AS gain")
def cost_gain(spark, sf_dir):
    """Share of the cost under one centre set that the other saves."""
    ours, theirs = (a.agg(F.sum("d2")).first()[0] for a in _two_sets(emb_q(spark, sf_dir)))
    return spark.createDataFrame([(quality.cost_gain(ours, theirs),)], "gain double")


@query(f"""{_TWO_SETS}, found AS (SELECT 0 AS trial, p FROM (SELECT p FROM a ORDER BY d2 DESC, p LIMIT 25) UNION ALL SELECT 1, p FROM (SELECT p FROM o ORDER BY d2 DESC, p LIMIT 25)),
r AS (SELECT trial, CAST(count(*) FILTER (label = 0) AS DOUBLE) / 25 AS "precision", CAST(count(*) FILTER (label = 0) AS DOUBLE) / (SELECT count(*) FROM x WHERE label = 0) AS recall FROM found JOIN x USING (p) GROUP BY trial)
SELECT avg("precision") AS "precision", avg(recall) AS recall, count(*) AS trials FROM r""")
def trial_average(spark, sf_dir):
    """Precision and recall of each trial's 25 farthest against one class, then their means."""
    points = emb_q(spark, sf_dir)
    truth = points.where("label = 0")
    trials = [quality.report(farthest(a, 25), truth).withColumn("trial", F.lit(t)) for t, a in enumerate(_two_sets(points))]
    return quality.averaged(reduce(DataFrame.unionAll, trials).withColumn("all", F.lit(1)), ["all"], ["precision", "recall"]).drop("all")


# workloads


@query()
def mixture_points(spark, sf_dir):
    return mixture(table(spark, sf_dir, "orders"), "o_orderkey", 10_000, 10, 15, 25)[0]


@query()
def mixture_truth_ids(spark, sf_dir):
    x, c = mixture(table(spark, sf_dir, "orders"), "o_orderkey", 10_000, 10, 2, 25)
    return mixture_truth(x, c, 25)


@query(f"SELECT vec_id AS point_id FROM embeddings ORDER BY {unit_sql(chr(39) + 'noise' + chr(39), 'vec_id', '0')}, vec_id LIMIT 25")
def noise_points(spark, sf_dir):
    return inject_noise(emb_q(spark, sf_dir), 25)[1]


@query("SELECT vec_id AS point_id FROM (SELECT vec_id, label, row_number() OVER (PARTITION BY label ORDER BY vec_id) AS r FROM embeddings) WHERE (label = 8 AND r <= 9) OR (label = 9 AND r <= 8)")
def rare_class_points(spark, sf_dir):
    return rare_classes(emb_q(spark, sf_dir), [0, 1, 2, 3], {8: 9, 9: 8})[1]


def _measures(df):
    return df.select("workload", "method", "k", "z", "trial", "n_discarded", "cost", "precision", "recall")


#: The printed grid.
KS, ZS, TRIALS = (10, 20), (25, 50, 100), 10


def _with_averages(parts):
    """All trials of the runs, and their averages as rows without a trial."""
    # trials x methods rows of each run; asked for once and together, the longest first
    made = _measures(reduce(DataFrame.unionAll, reversed(parts)))
    every = made.sparkSession.createDataFrame(made.collect(), made.schema)
    means = every.groupBy("workload", "method", "k", "z").agg(*(F.avg(c).alias(c) for c in ("n_discarded", "cost", "precision", "recall")))
    return every.unionByName(means.withColumn("trial", F.lit(None).cast("int")))


def _noisy(points, workload, seed=0):
    return _with_averages(compare.run_noisy(points, KS, ZS, workload=workload, trials=TRIALS, seed=seed))


@query()
def compare_mixture(spark, sf_dir):
    parts = []
    # events have the 10,000 rows from sf0.01 on
    for d in (2, 15):
        for k in KS:
            for z in ZS:
                x, c = mixture(table(spark, sf_dir, "events"), "event_id", 10_000, k, d, z)
                parts.append(compare.run(x, mixture_truth(x, c, z), k, z, workload=f"mixture_d{d}", trials=TRIALS))
    return _with_averages(parts)


@query()
def compare_noise(spark, sf_dir):
    return _noisy(emb_q(spark, sf_dir).select("point_id", "features", "weight"), "noise")


@query()
def compare_noise_orders(spark, sf_dir):
    return _noisy(orders_points(spark, sf_dir), "noise_orders", seed=1)


@query()
def compare_noise_events(spark, sf_dir):
    return _noisy(events_points(spark, sf_dir), "noise_events", seed=2)


@query()
def compare_noise_lineitem(spark, sf_dir):
    return _noisy(line_q(spark, sf_dir), "noise_lineitem", seed=3)


@query()
def compare_rare(spark, sf_dir):
    x, truth = rare_classes(emb_q(spark, sf_dir), [0, 1, 2, 3], {8: 9, 9: 8})
    return _with_averages([compare.run(x, truth, k, 17, workload="rare", trials=TRIALS, max_discards=17) for k in (5, 10, 15)])


@query()
def compare_lof(spark, sf_dir):
    parts = []
    for z in ZS:
        x, c = mixture(table(spark, sf_dir, "events"), "event_id", 1000, 20, 2, z)
        parts.append(compare.run(x, mixture_truth(x, c, z), 20, z, workload="lof", trials=TRIALS, methods=("lof",)))
    return _with_averages(parts)


@query()
def compare_facility(spark, sf_dir):
    x, _ = mixture(table(spark, sf_dir, "customer"), "c_custkey", 300, 10, 2, 15)
    return _measures(compare.with_facilities(x, 4e7, 15))


@query()
def seed_ablation(spark, sf_dir):
    return compare.seed_ablation(emb_q(spark, sf_dir), 10, 25, seeds=2)


@query()
def sketch_ablation(spark, sf_dir):
    return compare.sketch_ablation(emb_q(spark, sf_dir).drop("label"), 5, 10, sizes=("experiment", "guarantee"), scopes=("overall", "fresh"), max_discards=40)


@query(f"WITH x AS ({LARGE}), c AS (SELECT p AS id, f FROM x WHERE p < 5), a AS ({nearest_sql()}) SELECT 5 AS seeds, sum(d2) AS cost FROM a")
def first_five_cost(spark, sf_dir):
    x = emb_q(spark, sf_dir)
    return nearest(x, CentreSet.of(x.where("point_id < 5"))).agg(F.sum("d2").alias("cost")).select(F.lit(5).alias("seeds"), "cost")
