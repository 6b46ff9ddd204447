"""Fair comparisons: the baseline gets as many discards as the main method made, or its number of centres."""

from __future__ import annotations

import time

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..baselines.facility import lagrangian_facilities
from ..baselines.lloyd import averages, trimmed_lloyd
from ..baselines.lof import lof_then_cluster
from ..errors import check_parameters
from ..operators.assign import nearest
from ..operators.far import TOP_ROWS, farthest, kept
from ..operators.points import validate
from ..operators.quality import report
from ..operators.seeding import d2_seed
from ..sources.workloads import inject_noise, noisy_sets
from . import trials as tasks
from . import waves
from .model import fit

COLUMNS = "workload string, method string, k int, z int, trial int, n_discarded double, cost double, precision double, recall double, seconds double"

#: Options of ``fit`` that trials dealt to tasks know.
TASK_OPTIONS = {"sketch", "scope", "eps", "discard_eps", "max_discards"}


def _row(workload, method, k, z, trial, gone, found, truth, cost, began):
    r = report(found, truth).first() if truth is not None else {"precision": None, "recall": None}
    return workload, method, int(k), int(z), int(trial), float(gone), float(cost), r["precision"], r["recall"], time.time() - began


def run(points: DataFrame, truth: DataFrame | None, k: int, z: int, *, workload: str, trials: int = 1, methods=("ours_centroid", "ours_alternated", "trimmed_lloyd"), engine: str = "auto", held: dict | None = None, **options) -> DataFrame:
    """One row for each trial and method; the others discard as many copies as ours did in that trial.
    Ours is always run; methods beside it: ours_centroid, ours_alternated, trimmed_lloyd, trimmed_lloyd_uniform, lof.
    ``engine``: "tasks" deals whole trials to tasks, "distributed" runs each over the distributed
    operators, "auto" takes tasks where the data fit one. ``held``: a dictionary that runs on the same
    points share; trials in tasks are then made when their rows are asked for."""
    spark: SparkSession = points.sparkSession
    points = points.select("point_id", "features", "weight").persist()
    if engine != "distributed":
        facts = (held or {}).get("facts") or validate(points)
        if held is not None:
            held["facts"] = facts
        if engine == "tasks" or tasks.fits(facts, methods) and set(options) <= TASK_OPTIONS:
            got = tasks.deal(points, truth, facts, k, z, COLUMNS, workload=workload, trials=trials, methods=methods, held=held, **options)
            points.unpersist()
            return got
    rows = []
    for t in range(trials):
        began = time.time()
        model = fit(points, k, z, seed=t, **options)
        z_use = max(1, round(model.n_discarded))
        rows.append(_row(workload, "ours", k, z, t, model.n_discarded, model.discarded, truth, model.cost(), began))
        for m in methods:
            began = time.time()
            if m == "ours_centroid":
                # the same result with means of what is kept as centres, and as many copies left out
                centres = averages(kept(model.assignment, model.discarded, few=z_use <= TOP_ROWS), model.centres)
                near = nearest(points, centres)
                gone = farthest(near, z_use)
                cost = kept(near, gone, few=z_use <= TOP_ROWS).agg(F.sum(F.col("weight") * F.col("d2"))).first()[0] or 0.0
                rows.append(_row(workload, m, k, z, t, z_use, gone, truth, cost, began))
            elif m == "ours_alternated":
                # alternation to its end from our centres
                got = trimmed_lloyd(points, k, z_use, init=model.centres)
                rows.append(_row(workload, m, k, z, t, z_use, got.discarded, truth, got.cost, began))
            elif m.startswith("trimmed_lloyd"):
                got = trimmed_lloyd(points, k, z_use, init="uniform" if m.endswith("uniform") else "d2", seed=t)
                rows.append(_row(workload, m, k, z, t, z_use, got.discarded, truth, got.cost, began))
            elif m == "lof":
                got, gone = lof_then_cluster(points, k, z_use, seed=t)
                rows.append(_row(workload, m, k, z, t, z_use, gone, truth, got.cost, began))
    points.unpersist()
    return spark.createDataFrame(rows, COLUMNS)


def run_noisy(points: DataFrame, ks, zs, *, workload: str, trials: int = 1, methods=("ours_centroid", "ours_alternated", "trimmed_lloyd"), seed: int = 0, engine: str = "auto", **options) -> list[DataFrame]:
    """Rows of ``run`` for every k and z with noise in z points and z discards at most. ``engine``: "waves" runs all
    trials over shared scans, "each" one grid point after another, "auto" takes waves where the data don't fit a task."""
    points = points.select("point_id", "features", "weight").persist()
    n, dim, least = points.agg(F.count(F.lit(1)), F.max(F.size("features")), F.min("weight")).first()
    if engine == "waves" or engine == "auto" and n and waves.fits(least, max(zs), methods) and set(options) <= TASK_OPTIONS and n * (8 * dim + 16) > tasks.MOST_BYTES:
        facts = validate(points)
        for k in ks:
            for z in zs:
                check_parameters(facts.n, k, z, options.get("eps", 1e-4))
        moved = noisy_sets(points, list(zs), seed=seed)
        rows = waves.run(points, facts.dim, moved, [(s, k, z) for s, z in enumerate(zs) for k in ks], workload=workload, trials=trials, methods=methods, **{"max_discards": "z"} | options)
        points.unpersist()
        return [points.sparkSession.createDataFrame(rows, COLUMNS)]
    parts = []
    for z in zs:
        x, truth = inject_noise(points, z, seed=seed)
        held: dict = {}
        parts += [run(x, truth, k, z, workload=workload, trials=trials, methods=methods, held=held, **{"max_discards": z} | options) for k in ks]
    points.unpersist()
    return parts


def with_facilities(points: DataFrame, open_cost: float, z: int, *, workload: str = "facility", trials: int = 1) -> DataFrame:
    """The facility method finds k; ours and trimmed Lloyd are run with it. Costs are sums of squares."""
    spark = points.sparkSession
    points = points.select("point_id", "features", "weight").persist()
    began = time.time()
    got = lagrangian_facilities(points, open_cost, z)
    none = spark.createDataFrame([(int(i),) for i in got.outliers], "point_id long")
    rows = [_row(workload, "facilities", got.k, z, 0, len(got.outliers), none, None, got.service, began)]
    return spark.createDataFrame(rows, COLUMNS).union(run(points, None, got.k, z, workload=workload, trials=trials))


def seed_ablation(points: DataFrame, k: int, z: int, seeds: int = 3) -> DataFrame:
    """Trimmed Lloyd from uniform and from D-squared seeds: (seed, init, cost)."""
    rows = [(s, init, float(trimmed_lloyd(points, k, z, init=init, seed=s).cost)) for s in range(seeds) for init in ("uniform", "d2")]
    return points.sparkSession.createDataFrame(rows, "seed int, init string, cost double")


def sketch_ablation(points: DataFrame, k: int, z: int, sizes=("experiment", "guarantee"), scopes=("overall", "fresh", "printed"), **options) -> DataFrame:
    rows = []
    for size in sizes:
        for scope in scopes:
            m = fit(points, k, z, sketch=size, scope=scope, **options)
            rows.append((str(size), scope, int(m.stats["sketch_points"]), float(m.n_discarded), float(m.cost()), int(m.stats["evaluations"])))
    return points.sparkSession.createDataFrame(rows, "sketch string, scope string, sketch_points int, n_discarded double, cost double, evaluations long")


def seeding_potentials(points: DataFrame, counts: list[int], seed: int = 0) -> DataFrame:
    """Cost of 1, 2, ... seeds: it falls with every seed."""
    c = d2_seed(points, max(counts), seed)
    rows = []
    for n in counts:
        from ..operators.points import CentreSet

        near = nearest(points, CentreSet(c.ids[:n], c.coords[:n]))
        rows.append((n, near.agg(F.sum(F.col("weight") * F.col("d2"))).first()[0]))
    return points.sparkSession.createDataFrame(rows, "seeds int, cost double")
