"""D-squared seeding, one draw at a time or in parallel oversampled rounds.

A draw is an exponential race: every row gets -ln(u) / (weight * d2) with u from its id, and the least
wins. Row i wins with probability proportional to weight * d2, from one aggregate without prefix sums.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.distance import block
from ..functions.draw import Draws, unit, unit_value, unit_values
from ..shipping import ship
from .assign import cell_weights, matrix, nearest
from .points import CentreSet


def first_seed(points: DataFrame, start: str | int = "lowest", seed: int = 0) -> tuple[int, list[float]]:
    """The arbitrary first point: the lowest id, the least hash of an id, or a given id."""
    if start == "lowest":
        r = points.agg(F.min(F.struct("point_id", "features")).alias("m")).first()["m"]
    elif start == "hash":
        r = points.agg(F.min_by(F.struct("point_id", "features"), F.struct(unit(F.col("point_id"), "first", seed), "point_id")).alias("m")).first()["m"]
    else:
        r = points.where(F.col("point_id") == int(start)).select("point_id", "features").first()
    return r["point_id"], list(r["features"])


#: Draws that one scan prepares, and rows it keeps for each.
DRAWS, TOP = 24, 96
_RACE = "step int, key double, point_id long, features array<double>, weight double"


def _race(centres: CentreSet, steps: list[int], seed: int):
    """Arrow kernel: for each draw the rows of the least keys under the distances known so far, and as step
    -1 the potential."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: dict[int, list[tuple]] = {t: [] for t in steps}
        phi = 0.0
        for batch in batches:
            if not batch.num_rows:
                continue
            ids, w = (batch.column(c).to_numpy(zero_copy_only=False) for c in ("point_id", "weight"))
            x = matrix(batch.column("features"), centres.coords.shape[1])
            d2 = block(x, centres.coords).min(axis=1)
            live = np.flatnonzero((d2 > 0) & (w > 0))
            mass = w[live] * d2[live]
            phi += float(mass.sum())
            for t in steps:
                key = -np.log(unit_values(ids[live].tolist(), t, seed)) / mass
                best = np.lexsort((ids[live], key))[:TOP]
                held[t] = sorted(held[t] + [(float(key[j]), int(ids[live[j]]), x[live[j]].tolist(), float(w[live[j]])) for j in best], key=lambda r: r[:2])[:TOP]
        rows = [(t, *r) for t in steps for r in held[t]] + [(-1, phi, -1, [], 0.0)]
        cols = list(zip(*rows, strict=True))
        kinds = (pa.int32(), pa.float64(), pa.int64(), pa.list_(pa.float64()), pa.float64())
        yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(cols, kinds, strict=True)], ["step", "key", "point_id", "features", "weight"])

    return run


def _prepared(points: DataFrame, centres: CentreSet, steps: list[int], seed: int) -> tuple[dict[int, list], float]:
    """The TOP rows of the least keys of each draw (DRAWS * TOP rows at most), and the potential."""
    ship(points.sparkSession)
    made = points.select("point_id", F.col("features").cast("array<double>").alias("features"), F.col("weight").cast("double").alias("weight")).mapInArrow(_race(centres, steps, seed), _RACE)
    place = F.row_number().over(Window.partitionBy("step").orderBy("key", "point_id"))
    rows = made.where("step >= 0").withColumn("_r", place).where(F.col("_r") <= TOP).drop("_r")
    phi = made.where("step < 0").groupBy("step").agg(F.sum("key").alias("key")).select("step", "key", F.lit(-1).cast("long").alias("point_id"), F.array().cast("array<double>").alias("features"), F.lit(0.0).alias("weight"))
    got: dict[int, list] = {t: [] for t in steps}
    total = 0.0
    for r in rows.union(phi).collect():
        if r["step"] < 0:
            total = r["key"]
        else:
            got[r["step"]].append((r["key"], r["point_id"], list(r["features"]), r["weight"]))
    return {t: sorted(v, key=lambda r: r[:2]) for t, v in got.items()}, total


def d2_seed(points: DataFrame, count: int, seed: int = 0, start: str | int = "lowest", trace: list | None = None) -> CentreSet:
    """``count`` seeds in order; fewer when there are fewer distinct points.

    One scan prepares DRAWS draws: for each it keeps the TOP rows whose keys are least under the distances
    so far. Distances only fall with further seeds, so keys only rise: where the least of the kept rows'
    present keys is no greater than the last kept one's old key, no other row can win, and the draw is the
    one that a scan of its own would give. Otherwise a new scan starts there. ``trace`` gets the potential
    before each draw, which takes a scan for each.
    """
    ids, coords = [], []
    i, x = first_seed(points, start, seed)
    ids.append(i)
    coords.append([float(v) for v in x])
    while len(ids) < count:
        steps = list(range(len(ids), min(count, len(ids) + (1 if trace is not None else DRAWS))))
        ready, phi = _prepared(points, CentreSet(np.array(ids), np.array(coords)), steps, seed)
        if not ready[steps[0]]:
            break
        if trace is not None:
            trace.append((len(ids), phi))
        known = len(ids)
        for t in steps:
            rows = ready[t]
            x, old, w = np.array([r[2] for r in rows], float), np.array([r[0] for r in rows]), np.array([r[3] for r in rows])
            d2 = block(x, np.array(coords)).min(axis=1)
            live = np.flatnonzero(d2 > 0)
            if not len(live):
                break
            # as in the scan, where nothing was added since
            key = old if len(ids) == known else np.array([-np.log(unit_value(int(rows[j][1]), t, seed)) / (w[j] * d2[j]) if d2[j] > 0 else np.inf for j in range(len(rows))])
            best = min(live.tolist(), key=lambda j: (key[j], rows[j][1]))
            if len(rows) == TOP and key[best] > old[-1]:
                break
            ids.append(rows[best][1])
            coords.append(rows[best][2])
    return CentreSet(np.array(ids, np.int64), np.array(coords, float))


def d2_seed_local(ids: np.ndarray, x: np.ndarray, w: np.ndarray, count: int, seed: int = 0, first: int | None = None, tag: str = "", distinct: tuple[np.ndarray, np.ndarray] | None = None) -> np.ndarray:
    """Rows chosen by the same draws on points that fit one host (a sketch or candidates). ``distinct``: the
    different points and, for each row, which of them it is."""
    order = np.argsort(ids, kind="stable")
    chosen = [int(order[0]) if first is None else int(np.flatnonzero(ids == first)[0])]
    # equal points share a distance
    unlike, which = (x, slice(None)) if distinct is None else distinct
    d2 = block(unlike, x[chosen])[:, 0]
    draws = Draws(ids)
    while len(chosen) < count:
        mass = w * d2[which]
        live = mass > 0
        if not live.any():
            break
        key = np.full(len(ids), np.inf)
        np.divide(-np.log(draws.units(len(chosen), f"{tag}{seed}")), mass, out=key, where=live)
        least = np.flatnonzero(live & (key == key.min()))
        best = least[np.argmin(ids[least])]
        chosen.append(int(best))
        d2 = np.minimum(d2, block(unlike, x[[best]])[:, 0])
    return np.array(chosen)


def oversampled_round(points: DataFrame, centres: CentreSet, factor: float, phi: float, round_: int, seed: int) -> DataFrame:
    """The rows one round keeps: each by itself with probability factor * weight * d2 / phi."""
    near = nearest(points, centres)
    p = F.least(F.lit(1.0), factor * F.col("weight") * F.col("d2") / F.lit(phi))
    return near.where((F.col("d2") > 0) & (unit(F.col("point_id"), f"round{round_}", seed) < p))


def oversampled_seed(points: DataFrame, target: int, oversample: float = 2.0, rounds: int = 5, seed: int = 0, start: str | int = "lowest") -> CentreSet:
    """``target`` seeds from a few scans: rounds of independent draws give about rounds * oversample *
    target candidates (however many points there are), which are weighted by their cells and seeded."""
    i, x = first_seed(points, start, seed)
    found = CentreSet(np.array([i], np.int64), np.array([x], float))
    tried = 0
    while tried < rounds or (len(found) < target and tried < 4 * rounds):
        phi = nearest(points, found).agg(F.sum(F.col("weight") * F.col("d2"))).first()[0] or 0.0
        if phi <= 0:
            break
        got = CentreSet.of(oversampled_round(points, found, oversample * target / rounds, phi, tried, seed).select("point_id", "features"))
        if len(got):
            # equal points may be drawn in one round: the lowest id stands for them
            got.coords = got.coords.reshape(len(got), -1)
            _, at = np.unique(got.coords, axis=0, return_index=True)
            at.sort()
            got = CentreSet(got.ids[at], got.coords[at])
            found = CentreSet(np.concatenate((found.ids, got.ids)), np.concatenate((found.coords, got.coords)))
        tried += 1
    if len(found) <= target:
        return found
    sizes = {r["centre_id"]: r["weight"] for r in cell_weights(nearest(points, found)).collect()}
    w = np.array([sizes.get(int(i), 0.0) for i in found.ids])
    pick = d2_seed_local(found.ids, found.coords, w, target, seed, first=int(found.ids[0]), tag="again")
    return CentreSet(found.ids[pick], found.coords[pick])
