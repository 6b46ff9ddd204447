"""The main method end to end: sketch, search on it, map the result back to all points."""

from __future__ import annotations

import json
import time
from dataclasses import dataclass, field

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..errors import ParameterError, check_parameters
from ..operators.assign import nearest
from ..operators.far import farthest, kept
from ..operators.points import CentreSet, validate
from ..operators.search import Host, Result, Tasks, Weighted, discarding_search
from ..operators.sketch import Sketch, build_sketch
from .planner import choose

#: Sketch size and scope of the discard tests: as experiments are run, and as quality is proven.
PROFILES = {"experiment": ("experiment", "overall"), "proof": ("guarantee", "fresh")}

#: Points up to which a search on all of them is allowed.
MOST_FULL = 200_000


@dataclass
class ClusteringModel:
    """centres (CentreSet), discarded (point_id, d2, discarded_w), assignment, trace and stats."""

    centres: CentreSet
    discarded: DataFrame
    assignment: DataFrame
    n_discarded: float
    search: Result
    sketch: Sketch | None
    stats: dict = field(default_factory=dict)

    def cost(self) -> float:
        return kept(self.assignment, self.discarded).agg(F.sum(F.col("weight") * F.col("d2"))).first()[0] or 0.0

    def transform(self, df: DataFrame, radius: float | None = None) -> DataFrame:
        """New rows with centre_id, d2 and is_outlier (farther than ``radius``, or than the nearest point
        that the fit left out). Map-only."""
        limit = radius * radius if radius is not None else self.stats.get("cut", float("inf"))
        return nearest(df, self.centres).withColumn("is_outlier", F.col("d2") >= F.lit(float(limit)))

    def save(self, path: str, spark: SparkSession) -> None:
        body = json.dumps({"ids": self.centres.ids.tolist(), "coords": self.centres.coords.tolist(), "stats": self.stats})
        spark.createDataFrame([(body,)], "value string").coalesce(1).write.mode("overwrite").text(path)


def load(path: str, spark: SparkSession) -> ClusteringModel:
    body = json.loads(spark.read.text(path, wholetext=True).first()[0])
    none = spark.createDataFrame([], "point_id long, d2 double, discarded_w double")
    return ClusteringModel(CentreSet(np.array(body["ids"]), np.array(body["coords"], float)), none, none, 0.0, Result(np.array([]), {}, 0.0), None, body["stats"])


def fit(
    points: DataFrame, k: int, z: int, *, profile: str = "experiment", sketch: str | int | None = None, scope: str | None = None, eps: float = 1e-4, seed: int = 0,
    seeding: str = "d2", engine: str = "auto", expand: str = "farthest", final_centres: str = "input", discard_eps: float | None = None, max_discards: float | None = None, swap_width: int = 1, init="d2",
) -> ClusteringModel:
    """Cluster ``points`` (point_id, features, weight) into ``k`` cells, leaving about ``z`` copies out.

    ``sketch``: "experiment" (k + z), "guarantee" (2 (k + z)), a number, or "full" for a search on all
    points. ``expand``: which points are left out, the farthest from the centres or the members of the
    representatives that the search discarded. ``final_centres``: input points or means of kept members.
    """
    if profile not in PROFILES:
        raise ParameterError(f"unknown profile {profile!r}; there are {sorted(PROFILES)}")
    size, own_scope = PROFILES[profile]
    size, scope = sketch or size, scope or own_scope
    spark, began = points.sparkSession, time.time()
    facts = validate(points)
    check_parameters(facts.n, k, z, eps)
    small = None
    if size == "full":
        if facts.n > MOST_FULL:
            raise ParameterError(f"a search on all {facts.n} points would gather them on one host; {MOST_FULL} are the most")
        c = CentreSet.of(points)
        weights = {r[0]: r[1] for r in points.select("point_id", "weight").collect()}
        p = Weighted(c.ids, c.coords, np.array([weights[int(i)] for i in c.ids]))
    else:
        small = build_sketch(points, k, z, size, seed, seeding)
        p = Weighted(small.reps.ids, small.reps.coords, small.weights)
    sketched = time.time()
    k_real = min(k, len(p.ids))
    plan = choose(facts.n, facts.dim, k, z, len(p.ids), cores=spark.sparkContext.defaultParallelism)
    host = Tasks(spark) if (engine == "candidates" or engine == "auto" and plan.search == "candidates") else Host()
    found = discarding_search(p, k_real, z, eps=eps, init=init, scope=scope, seed=seed, discard_eps=discard_eps, max_discards=max_discards, swap_width=swap_width, host=host)
    searched = time.time()
    at = {int(i): r for r, i in enumerate(p.ids)}
    centres = CentreSet(found.centre_ids, p.x[[at[int(i)] for i in found.centre_ids]])
    n_gone = sum(found.discarded.values())
    assigned = nearest(points, centres)
    gone = _members(points, small, found, assigned) if expand == "members" and small else farthest(assigned, n_gone)
    if final_centres == "centroid":
        from ..baselines.lloyd import averages

        centres = averages(kept(assigned, gone), centres)
        assigned = nearest(points, centres)
        gone = farthest(assigned, n_gone) if expand == "farthest" else gone.drop("d2").join(assigned.select("point_id", "d2"), "point_id").select("point_id", "d2", "discarded_w")
    cut = gone.agg(F.min("d2")).first()[0] if n_gone else None
    stats = {"n": facts.n, "dim": facts.dim, "k": k, "z": z, "profile": profile, "sketch_points": len(p.ids), "scope": scope, "n_discarded": n_gone, "evaluations": found.evaluations, "sketch_cost": found.cost, "cut": float("inf") if cut is None else cut, "sketch_s": sketched - began, "search_s": searched - sketched}
    return ClusteringModel(centres, gone, assigned, n_gone, found, small, stats)


def _members(points: DataFrame, sketch: Sketch, found: Result, assigned: DataFrame) -> DataFrame:
    """The points of discarded representatives, the farthest first where one is discarded in part."""
    spark = points.sparkSession
    rows = [(i, g) for i, g in found.discarded.items()]
    part = spark.createDataFrame(rows, "rep_id long, gone double") if rows else spark.createDataFrame([], "rep_id long, gone double")
    from pyspark.sql import Window

    own = sketch.origin().select("point_id", "rep_id", "weight").join(F.broadcast(part), "rep_id").join(assigned.select("point_id", "d2"), "point_id")
    before = F.sum("weight").over(Window.partitionBy("rep_id").orderBy(F.desc("d2"), "point_id").rowsBetween(Window.unboundedPreceding, Window.currentRow)) - F.col("weight")
    taken = F.greatest(F.lit(0.0), F.least(F.col("weight"), F.col("gone") - before))
    return own.withColumn("_t", taken).where("_t > 0").select("point_id", "d2", F.col("_t").alias("discarded_w"))
