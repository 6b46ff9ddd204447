"""DataFrame operators: engines and partitionings agree, schemas are checked, plans stay as they should."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from trimclust.baselines.kcenter import kcenter_greedy
from trimclust.baselines.lloyd import lloyd, trimmed_lloyd
from trimclust.errors import PointError
from trimclust.functions.draw import unit, unit_value
from trimclust.operators import far
from trimclust.operators.assign import nearest, nearest_two
from trimclust.operators.points import CentreSet, from_columns, from_map, from_vector, validate
from trimclust.operators.quality import report
from trimclust.operators.seeding import d2_seed, d2_seed_local, oversampled_seed
from trimclust.operators.search import Tasks, Weighted, discarding_search
from trimclust.operators.sketch import build_sketch, ratio
from trimclust.plans import compare
from trimclust.plans.model import fit, load
from trimclust.plans.planner import choose
from trimclust.sources.fixtures import emb_q, emb_small
from trimclust.sources.workloads import inject_noise, mixture, mixture_truth


@pytest.fixture(scope="module")
def points(spark, sf):
    return emb_small(spark, sf).drop("label").persist()


def test_literal_and_arrow_agree(points):
    c = CentreSet.of(points.where("point_id in (0, 7, 19)"))
    for f in (nearest, nearest_two):
        a, b = (sorted(map(tuple, f(points, c, e).drop("features").collect())) for e in ("literal", "arrow"))
        assert a == b


def test_one_centre_has_no_second(points):
    c = CentreSet.of(points.where("point_id = 3"))
    for e in ("literal", "arrow"):
        r = nearest_two(points, c, e).agg(F.max("second_id"), F.min("second_d2")).first()
        assert r[0] == -1 and r[1] == float("inf")


def test_seeds_do_not_depend_on_partitions(points):
    want = d2_seed(points, 8).ids.tolist()
    for n in (1, 5, 13):
        assert d2_seed(points.repartition(n), 8).ids.tolist() == want
    rows = points.collect()
    ids, x, w = (np.array([r[c] for r in rows]) for c in ("point_id", "features", "weight"))
    assert ids[d2_seed_local(ids, x.astype(float), w.astype(float), 8)].tolist() == want


def test_draws_of_one_scan_are_those_of_single_scans(points, monkeypatch):
    from trimclust.operators import seeding

    want = d2_seed(points, 40, 3, trace=[]).ids.tolist()
    assert d2_seed(points, 40, 3).ids.tolist() == want
    monkeypatch.setattr(seeding, "TOP", 2)
    assert d2_seed(points, 40, 3).ids.tolist() == want


def test_draws(spark):
    got = spark.range(50).select(unit(F.col("id"), 3, 7)).collect()
    assert [r[0] for r in got] == [unit_value(i, 3, 7) for i in range(50)]


def test_seeding_follows_squared_distance(spark):
    ids, x, w = np.arange(4), np.array([[0.0], [1.0], [2.0], [3.0]]), np.array([1.0, 1.0, 1.0, 2.0])
    picks = [d2_seed_local(ids, x, w, 2, seed)[1] for seed in range(2000)]
    want = np.array([0, 1, 4, 18]) / 23
    assert np.abs(np.bincount(picks, minlength=4) / 2000 - want).max() < 0.035


def test_fewer_distinct_points_than_seeds(spark):
    df = spark.createDataFrame([(i, [float(i % 3)], 1.0) for i in range(12)], "point_id long, features array<double>, weight double")
    assert len(d2_seed(df, 6)) == 3
    assert len(oversampled_seed(df, 6)) == 3


def test_sketch_weights_and_ratio(points):
    s = build_sketch(points, 3, 7, "guarantee", method="oversampled")
    assert s.weights.sum() == 80 and len(s.reps) == 20
    c = CentreSet.of(points.where("point_id in (1, 2, 3)"))
    full, part, a, b = ratio(points, s, [c])[0]
    assert full > 0 and a * b == pytest.approx(1)
    origin = s.origin()
    assert origin.agg(F.sum("weight")).first()[0] == 80


def test_far_histogram_equals_top(points, spark):
    c = CentreSet.of(points.where("point_id in (0, 7)"))
    near = nearest(points.withColumn("weight", (F.col("point_id") % 4).cast("double")), c).persist()
    for count in (1, 7, 30, 119, 120, 500):
        a = {(r[0], r[2]) for r in far.farthest(near, count).collect()}
        b = {(r[0], r[2]) for r in far.threshold(near.where("weight > 0").select("point_id", "d2", "weight"), count, cells=8).collect()}
        assert a == b
        assert sum(w for _, w in a) == min(count, 120)


@pytest.mark.parametrize("rows", [[], [(1, [1.0, float("nan")], 1.0)], [(1, [1.0], 1.0), (2, [1.0, 2.0], 1.0)], [(None, [1.0], 1.0)], [(1, [1.0], 1.0), (1, [2.0], 1.0)], [(1, None, 1.0)], [(1, [None], 1.0)], [(1, [1.0], -1.0)]])
def test_schema_failures(spark, rows):
    with pytest.raises(PointError):
        validate(spark.createDataFrame(rows, "point_id long, features array<double>, weight double"))


def test_point_sources(spark):
    df = spark.sql("SELECT 1L id, DATE '1970-01-03' d, TIMESTAMP '1970-01-02 12:00:00' t, true b, map('x', 2.0D) m, CAST(1.5 AS DECIMAL(5, 2)) c")
    assert from_columns(df, "id", ["d", "t", "b", "c"]).first()["features"] == [2.0, 1.5, 1.0, 1.5]
    assert from_map(df, "id", "m", ["x", "y"]).first()["features"] == [2.0, 0.0]
    from pyspark.ml.linalg import Vectors

    assert from_vector(spark.createDataFrame([(1, Vectors.dense(1.0, 2.0))], ["id", "v"]), "id", "v").first()["features"] == [1.0, 2.0]


def test_searches_over_tasks_agree(points, spark):
    rows = points.collect()
    p = Weighted(np.array([r["point_id"] for r in rows]), np.array([r["features"] for r in rows]), np.ones(len(rows)))
    a, b = (discarding_search(p, 3, 4, scope="fresh", max_discards=12, host=h) for h in (None, Tasks(spark, 3)))
    assert a.trace == b.trace


def test_lloyd_falls_and_matches_ml(points, spark):
    f = trimmed_lloyd(points, 3, 5)
    assert all(b <= a + 1e-6 for a, b in zip(f.trace, f.trace[1:], strict=False))
    from pyspark.ml.clustering import KMeans
    from pyspark.ml.functions import array_to_vector

    g = lloyd(points, 3, tol=1e-9)
    ml = KMeans(k=3, seed=1, maxIter=50).fit(points.select(array_to_vector("features").alias("features")))
    assert g.cost <= 1.2 * ml.summary.trainingCost


def test_kcenter(points):
    c, r = kcenter_greedy(points, 5)
    c2, r2 = kcenter_greedy(points, 5, z=4)
    assert len(c) == len(c2) == 5 and r2 <= r


def test_mixture_is_recovered(spark):
    spine = spark.range(600)
    x, c = mixture(spine, "id", 600, 5, 15, 20)
    truth = mixture_truth(x, c, 20)
    runs = compare.run(x, truth, 5, 20, workload="mixture")
    ours = runs.where("method = 'ours'").first()
    theirs = runs.where("method = 'trimmed_lloyd'").first()
    assert ours["recall"] >= 0.95 and ours["n_discarded"] <= 40
    assert ours["recall"] >= theirs["recall"] - 0.05


def test_noise_is_found(spark, sf):
    x, truth = inject_noise(emb_q(spark, sf).drop("label"), 20)
    m = fit(x, 5, 20)
    assert report(m.discarded, truth).first()["recall"] >= 0.9
    y, extra = inject_noise(emb_q(spark, sf).drop("label"), 5, mode="append")
    assert y.count() == 505 and extra.count() == 5


def test_model_round_trip(spark, points, tmp_path):
    m = fit(points, 3, 4, expand="members", final_centres="centroid")
    assert m.discarded.agg(F.sum("discarded_w")).first()[0] == m.n_discarded
    m.save(str(tmp_path / "model"), spark)
    again = load(str(tmp_path / "model"), spark)
    a, b = (sorted(map(tuple, x.transform(points).select("point_id", "centre_id", "is_outlier").collect())) for x in (m, again))
    assert a == b


def test_profiles(points):
    assert fit(points, 3, 4).stats["sketch_points"] == 7
    proof = fit(points, 3, 4, profile="proof", max_discards=12)
    assert proof.stats["sketch_points"] == 14 and proof.stats["scope"] == "fresh"


def test_planner():
    assert choose(10**12, 8, 10, 25, 35) .search == "local"
    big = choose(10**12, 64, 100, 10**6, 2 * 10**6)
    assert (big.assign, big.search, big.far) == ("arrow", "candidates", "histogram")


def test_plans(points, capsys, spark, sf):
    near = nearest(points, CentreSet.of(points.where("point_id in (0, 7)")))
    far.farthest(near, 5).explain()
    text = capsys.readouterr().out
    assert "TakeOrderedAndProject" in text and "SortMergeJoin" not in text
    emb_q(spark, sf).select("point_id", "features").explain()
    assert "label" not in capsys.readouterr().out.split("ReadSchema")[-1]
