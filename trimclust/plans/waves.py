"""Trials of a whole grid over shared scans, for data that no single task holds.

Point sets that differ in few rows (the same ids and weights, noise in some of them) are packed once into blocks
of near points. From there on a scan does one step of every trial at a time: it prepares draws of all seedings,
or it assigns the points to all sets of centres that trials wait for, sums their cells and keeps the farthest
copies. A draw is the hash of id, step and seed, so seedings of one seed share it over all point sets and numbers
of centres. A block has a box, and centres that are nearest to no place of it are passed over; that changes no
result. What comes back from a scan is bounded by trials, centres and discards, and is merged by tasks first.

Steps, draws and ties are those of ``trials.one_trial`` and of the distributed operators, so results are the same
up to the order of sums.
"""

from __future__ import annotations

import pickle
import time
from collections.abc import Callable, Generator, Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark import StorageLevel
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.draw import Draws
from ..operators.assign import matrix
from ..operators.search import Weighted, discarding_search
from ..operators.seeding import DRAWS, TOP
from ..operators.sketch import sketch_size
from ..shipping import ship

#: Rows of a block at most, and rows that are put in order together.
ROWS, TOGETHER = 1 << 15, 1 << 20
#: Bytes of a batch of blocks on its way to a Python worker.
BATCH_BYTES = 32 << 20
#: Rows that a set of centres may keep as its farthest: discards over the least weight.
MOST_FAR = 10_000
#: Methods beside ours that run here.
METHODS = {"ours_centroid", "ours_alternated", "trimmed_lloyd"}
BATCH_SETTING = "spark.sql.execution.arrow.maxBytesPerBatch"


@dataclass
class Block:
    """ids, weights and, for each point set, coordinates by dimension and the corners of their box."""

    ids: np.ndarray
    w: np.ndarray
    sets: list[tuple[np.ndarray, np.ndarray, np.ndarray]]


def _leaves(x: np.ndarray) -> Iterator[np.ndarray]:
    """Rows of blocks: halves at the median of the widest dimension, until they are small."""
    open_ = [np.arange(len(x))]
    while open_:
        rows = open_.pop()
        if len(rows) <= ROWS:
            yield rows
            continue
        part = x[rows]
        at = part[:, int((part.max(axis=0) - part.min(axis=0)).argmax())].argpartition(len(rows) // 2)
        open_ += [rows[at[: len(rows) // 2]], rows[at[len(rows) // 2 :]]]


def _pack(dim: int, moved: list[tuple[np.ndarray, np.ndarray]]):
    """Arrow kernel: rows of points to rows of one pickled block each."""

    def blocks(rows: list[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        t = pa.Table.from_batches(rows).combine_chunks().to_batches()[0]
        ids, w = (t.column(c).to_numpy(zero_copy_only=False) for c in ("point_id", "weight"))
        x = matrix(t.column("features"), dim)
        for leaf in _leaves(x):
            base, sets = np.ascontiguousarray(x[leaf].T), []
            for there, y in moved:
                hit = np.flatnonzero(np.isin(ids[leaf], there))
                own = base.copy() if len(hit) else base
                if len(hit):
                    own[:, hit] = y[np.searchsorted(there, ids[leaf[hit]])].T
                sets.append((own, own.min(axis=1), own.max(axis=1)))
            # sets without a moved row are one array, and pickled once
            yield pa.RecordBatch.from_arrays([pa.array([pickle.dumps((ids[leaf], w[leaf], sets), 5)], pa.binary())], ["block"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        rows, n = [], 0
        for batch in batches:
            if batch.num_rows:
                rows.append(batch)
                n += batch.num_rows
            if n >= TOGETHER:
                yield from blocks(rows)
                rows, n = [], 0
        if rows:
            yield from blocks(rows)

    return run


def _unpacked(batches: Iterator[pa.RecordBatch]) -> Iterator[Block]:
    for batch in batches:
        for b in batch.column(0):
            yield Block(*pickle.loads(b.as_buffer()))


def packed(points: DataFrame, dim: int, moved: list[tuple[np.ndarray, np.ndarray]]) -> DataFrame:
    """Blocks of ``points``, kept. ``moved``: for each point set the ids (rising) and coordinates of the points that
    lie elsewhere in it."""
    spark = points.sparkSession
    ship(spark)
    rows = points.select("point_id", F.col("weight").cast("double").alias("weight"), F.col("features").cast("array<double>").alias("features"))
    made = rows.mapInArrow(_pack(dim, moved), "block binary")
    return made.repartition(2 * spark.sparkContext.defaultParallelism).persist(StorageLevel.MEMORY_AND_DISK)


def _possible(lo: np.ndarray, hi: np.ndarray, centres: np.ndarray) -> np.ndarray:
    """Centres that can be nearest to a point of the box (with room for rounding)."""
    least = (np.maximum(0, np.maximum(lo - centres, centres - hi)) ** 2).sum(axis=1)
    most = (np.maximum(np.abs(lo - centres), np.abs(centres - hi)) ** 2).sum(axis=1).min()
    return np.flatnonzero(least <= most * (1 + 1e-9))


def _nearest(x: np.ndarray, lo: np.ndarray, hi: np.ndarray, centres: np.ndarray, places: bool = True) -> tuple[np.ndarray, np.ndarray]:
    """Positions (all of them the only possible one: an array of one) and squared distances, ties to the first."""
    own = _possible(lo, hi, centres)
    least, at = None, None
    e = np.empty(x.shape[1])
    for j in own.tolist():
        d = x[0] - centres[j, 0]
        np.multiply(d, d, out=d)
        for i in range(1, len(x)):
            np.subtract(x[i], centres[j, i], out=e)
            np.multiply(e, e, out=e)
            np.add(d, e, out=d)
        if least is None:
            least, at = d, np.full(1 if len(own) == 1 else len(d), j, np.intp)
            continue
        if places:
            np.putmask(at, d < least, j)
        np.minimum(least, d, out=least)
    return at, least


def _scan(blocks: DataFrame, kernel: Callable, merge: Callable) -> dict[int, object]:
    """What ``kernel`` (blocks to (key, part) pairs) gives in all tasks, merged by key in tasks."""
    spark = blocks.sparkSession

    def run(batches):
        for key, part in kernel(_unpacked(batches)):
            yield pa.RecordBatch.from_arrays([pa.array([key], pa.int32()), pa.array([pickle.dumps(part, 5)], pa.binary())], ["key", "part"])

    def joined(table: pa.Table) -> pa.Table:
        key = table.column("key")[0].as_py()
        return pa.table({"key": pa.array([key], pa.int32()), "part": pa.array([pickle.dumps(merge(key, [pickle.loads(p.as_buffer()) for p in table.column("part")]), 5)], pa.binary())})

    # blocks are large rows
    before = spark.conf.get(BATCH_SETTING)
    spark.conf.set(BATCH_SETTING, str(BATCH_BYTES))
    try:
        rows = blocks.mapInArrow(run, "key int, part binary").groupBy("key").applyInArrow(joined, "key int, part binary").collect()
    finally:
        spark.conf.set(BATCH_SETTING, before)
    return {r["key"]: pickle.loads(r["part"]) for r in rows}


def _least(rows: tuple, count: int) -> tuple:
    """The rows (key, id, weight, x) of the least keys, ties to lower ids."""
    order = np.lexsort((rows[1], rows[0]))[:count]
    return tuple(r[order] for r in rows)


def _joined(parts: list[tuple]) -> tuple:
    return tuple(np.concatenate(p) for p in zip(*parts, strict=True))


def _prepared(blocks: DataFrame, jobs: list[tuple[int, int, np.ndarray, list[int]]]) -> list[dict[int, tuple]]:
    """For each job (point set, seed, centres, steps) and step the TOP rows of the least keys."""
    seeds: dict[int, list[int]] = {}
    for j, (_, seed, _, _) in enumerate(jobs):
        seeds.setdefault(seed, []).append(j)

    def kernel(parts: Iterator[Block]):
        held: dict[int, tuple] = {}
        for b in parts:
            draws = Draws(b.ids)
            for seed, own in seeds.items():
                with np.errstate(divide="ignore"):
                    rate = {j: b.w * _nearest(*b.sets[jobs[j][0]], jobs[j][2], places=False)[1] for j in own}
                for step in sorted({t for j in own for t in jobs[j][3]}):
                    wait = -np.log(draws.units(step, seed))
                    for j in own:
                        if step not in jobs[j][3]:
                            continue
                        name, old = j << 16 | step, held.get(j << 16 | step)
                        # (a rate of zero never passes, and most rows are done with here)
                        if old is not None and len(old[0]) == TOP:
                            some = np.flatnonzero((wait <= old[0][-1] * rate[j]) & (rate[j] > 0))
                        else:
                            some = np.flatnonzero(rate[j] > 0)
                        if not len(some):
                            continue
                        key = wait[some] / rate[j][some]
                        if len(some) > 4 * TOP:
                            low = np.flatnonzero(key <= np.partition(key, TOP - 1)[TOP - 1])
                            some, key = some[low], key[low]
                        new = (key, b.ids[some], b.w[some], b.sets[jobs[j][0]][0][:, some].T)
                        held[name] = _least(new if old is None else _joined([old, new]), TOP)
        yield from held.items()

    got = _scan(blocks, kernel, lambda _, parts: _least(_joined(parts), TOP))
    return [{t: got.get(j << 16 | t) for t in job[3]} for j, job in enumerate(jobs)]


def seedings(blocks: DataFrame, counts: dict[tuple[int, int], int]) -> dict[tuple[int, int], tuple[np.ndarray, np.ndarray]]:
    """(ids, coordinates) in order for each (point set, seed), as ``seeding.d2_seed`` draws them."""

    def lowest(parts: Iterator[Block]):
        best = None
        for b in parts:
            i = int(b.ids.argmin())
            if best is None or b.ids[i] < best[0]:
                best = (int(b.ids[i]), [x[:, i].copy() for x, _, _ in b.sets])
        if best is not None:
            yield 0, best

    first = _scan(blocks, lowest, lambda _, parts: min(parts, key=lambda p: p[0]))[0]
    found = {name: ([first[0]], [first[1][name[0]]]) for name in counts}
    open_ = [name for name, n in counts.items() if n > 1]
    while open_:
        jobs = [(*name, np.array(found[name][1]), list(range(len(found[name][0]), min(counts[name], len(found[name][0]) + DRAWS)))) for name in open_]
        left = []
        for name, job, ready in zip(open_, jobs, _prepared(blocks, jobs), strict=True):
            if ready[job[3][0]] is None:
                continue  # no point lies off the seeds
            ids, coords = found[name]
            for step in job[3]:
                key, rows, w, x = ready[step]
                d2 = ((x[:, None] - np.array(coords)[None]) ** 2).sum(axis=2).min(axis=1)
                live = d2 > 0
                if not live.any():
                    break
                now = np.full(len(rows), np.inf)
                now[live] = -np.log(Draws(rows[live]).units(step, name[1])) / (w[live] * d2[live])
                best = int(np.lexsort((rows, now))[0])
                # keys only rise: no other row can win below the last one's old key
                if len(ids) > job[3][0] and len(rows) == TOP and now[best] > key[-1]:
                    break
                ids.append(int(rows[best]))
                coords.append(x[best])
            if len(ids) < counts[name]:
                left.append(name)
        open_ = left
    return {name: (np.array(i, np.int64), np.array(x)) for name, (i, x) in found.items()}


@dataclass
class Cells:
    """What a scan gives for a set of centres: sums of weights and weighted coordinates by cell, the cost of all
    rows but the farthest, and those by distance: d2, id, weight, cell and coordinates."""

    sums: np.ndarray
    cost: float
    far: tuple
    count: float

    def cut(self) -> Cells:
        """Keep the farthest rows that hold ``count`` copies; the others' cost is added."""
        order = np.lexsort((self.far[1], -self.far[0]))
        w = self.far[2][order]
        stay = np.cumsum(w) - w < self.count
        gone = order[~stay]
        self.cost += float((self.far[0][gone] * self.far[2][gone]).sum())
        self.far = tuple(f[order[stay]] for f in self.far)
        return self

    def taken(self) -> np.ndarray:
        w = self.far[2]
        return np.clip(self.count - (np.cumsum(w) - w), 0, w)

    def kept_cost(self) -> float:
        return self.cost + float(((self.far[2] - self.taken()) * self.far[0]).sum())

    def left_out(self) -> np.ndarray:
        return self.far[1][self.taken() > 0]

    def means(self, centres: np.ndarray) -> np.ndarray:
        """Means of what is kept; a cell without any keeps its centre."""
        left, gone = self.sums.copy(), self.taken()
        np.subtract.at(left, self.far[3], np.column_stack((gone, gone[:, None] * self.far[4])))
        live = left[:, 0] > 1e-9 * self.sums[:, 0]
        out = centres.copy()
        out[live] = left[live, 1:] / left[live, :1]
        return out


def _merged(parts: list[Cells]) -> Cells:
    return Cells(sum(p.sums for p in parts), float(sum(p.cost for p in parts)), _joined([p.far for p in parts]), parts[0].count).cut()


def assigned(blocks: DataFrame, asked: list[tuple[int, np.ndarray, float]]) -> list[Cells]:
    """Cells of each (point set, centres, copies to leave out)."""

    def kernel(parts: Iterator[Block]):
        held: dict[int, Cells] = {}
        for b in parts:
            weighted: dict[int, list] = {}
            for q, (s, centres, count) in enumerate(asked):
                x, lo, hi = b.sets[s]
                at, d2 = _nearest(x, lo, hi, centres)
                if s not in weighted:
                    weighted[s] = [b.w, *(b.w * c for c in x)]
                    weighted[s].append(np.array([c.sum() for c in weighted[s]]))
                *columns, whole = weighted[s]
                sums = np.zeros((len(centres), len(columns)))
                if len(at) == 1:
                    sums[at[0]] = whole
                    at = np.broadcast_to(at, len(d2))
                else:
                    for i, c in enumerate(columns):
                        sums[:, i] = np.bincount(at, c, len(centres))
                some = np.empty(0, np.int64)
                if count > 0:
                    old = held.get(q)
                    full = old is not None and old.far[2].sum() >= count
                    some = np.flatnonzero(d2 >= old.far[0][-1]) if full else np.arange(len(d2))
                    some = some[b.w[some] > 0]
                    most = int(-(-count // b.w[some].min())) if len(some) else 0
                    if len(some) > 4 * most:
                        some = some[d2[some] >= np.partition(d2[some], len(some) - most)[len(some) - most]]
                far = (d2[some], b.ids[some], b.w[some], at[some], x[:, some].T)
                d2[some] = 0
                new = Cells(sums, float(b.w @ d2), far, count)
                held[q] = _merged([held[q], new]) if q in held else new.cut()
        yield from held.items()

    got = _scan(blocks, kernel, lambda _, parts: _merged(parts))
    return [got[q] for q in range(len(asked))]


def _rounds(centres: np.ndarray, z: float, max_iter: int = 50, tol: float = 1e-4) -> Generator[tuple, Cells, tuple[float, np.ndarray]]:
    """Alternation with trimming: asks for cells and gives cost and ids left out, as ``trials.trimmed_rounds``."""
    before = np.inf
    for step in range(max_iter + 1):
        got = yield centres, z
        cost = got.kept_cost()
        if step == max_iter or cost == 0 or cost >= before * (1 - tol):
            break
        centres, before = got.means(centres), cost
    return cost, got.left_out()


def _ours(centres: np.ndarray, n_gone: float, averaged: bool, z_use: int) -> Generator[tuple, Cells, list]:
    got = yield centres, n_gone
    rows = [("ours", n_gone, got.kept_cost(), got.left_out())]
    if averaged:
        got = yield got.means(centres), z_use
        rows.append(("ours_centroid", z_use, got.kept_cost(), got.left_out()))
    return rows


def _baseline(method: str, centres: np.ndarray, z_use: int) -> Generator[tuple, Cells, list]:
    cost, out = yield from _rounds(centres, z_use)
    return [(method, z_use, cost, out)]


def _searched(spark, sketches: list[tuple[Weighted, int, int, int]], options: dict) -> list[tuple[np.ndarray, float]]:
    """Centre ids and number of discards for each (sketch, k, z, seed), a task each."""
    data = spark.sparkContext.broadcast(sketches)

    def run(batches):
        for batch in batches:
            for i in batch.column(0).to_pylist():
                p, k, z, seed = data.value[i]
                r = discarding_search(p, min(k, len(p.ids)), z, seed=seed, **options)
                yield pa.RecordBatch.from_arrays([pa.array([i]), pa.array([pickle.dumps((np.asarray(r.centre_ids), float(sum(r.discarded.values()))))], pa.binary())], ["i", "found"])

    rows = spark.range(0, len(sketches), 1, len(sketches)).mapInArrow(run, "i long, found binary").collect()
    data.unpersist()
    return [pickle.loads(r["found"]) for r in sorted(rows, key=lambda r: r["i"])]


def run(points: DataFrame, dim: int, moved: list[tuple[np.ndarray, np.ndarray]], cases: list[tuple[int, int, int]], *, workload: str, trials: int, methods, sketch="experiment", eps: float = 1e-4, scope: str = "overall", discard_eps=None, max_discards=None) -> list[tuple]:
    """Rows as ``compare.run`` gives them for all cases (point set, k, z). ``moved``: see ``packed``; these points are
    the true outliers. ``max_discards``: "z" for the z of each case, or a number. Seconds are equal shares of a scan's."""
    spark = points.sparkSession
    blocks, truths = packed(points, dim, moved), [ids for ids, _ in moved]
    began = time.time()
    counts: dict[tuple[int, int], int] = {}
    for s, k, z in cases:
        for t in range(trials):
            counts[s, t] = max(counts.get((s, t), 0), sketch_size(k, z, sketch))
    seeds = seedings(blocks, counts)
    todo = [(s, k, z, t) for s, k, z in cases for t in range(trials)]
    reps = []
    for s, k, z, t in todo:
        ids, x = (a[: sketch_size(k, z, sketch)] for a in seeds[s, t])
        order = np.argsort(ids)
        reps.append((ids[order], x[order]))
    sizes = assigned(blocks, [(s, x, 0.0) for (s, _, _, _), (_, x) in zip(todo, reps, strict=True)])
    groups: dict = {}
    for (s, k, z, t), (ids, x), c in zip(todo, reps, sizes, strict=True):
        groups.setdefault(z if max_discards == "z" else max_discards, []).append(((s, k, z, t), (Weighted(ids, x, c.sums[:, 0]), k, z, t)))
    found = {}
    for most, own in groups.items():
        got = _searched(spark, [p for _, p in own], {"eps": eps, "scope": scope, "discard_eps": discard_eps, "max_discards": most})
        found |= {name: (p[0].x[np.searchsorted(p[0].ids, ids)], n) for (name, p), (ids, n) in zip(own, got, strict=True)}
    share = (time.time() - began) / len(todo)
    runs = []
    for name in todo:
        s, k, z, t = name
        centres, n_gone = found[name]
        z_use = max(1, round(n_gone))
        runs.append([name, _ours(centres, n_gone, "ours_centroid" in methods, z_use), share])
        if "ours_alternated" in methods:
            runs.append([name, _baseline("ours_alternated", centres, z_use), 0.0])
        if "trimmed_lloyd" in methods:
            runs.append([name, _baseline("trimmed_lloyd", seeds[s, t][1][:k], z_use), 0.0])
    rows = []
    waiting = [(r, next(r[1])) for r in runs]
    while waiting:
        began = time.time()
        got = assigned(blocks, [(r[0][0], *ask) for r, ask in waiting])
        share, again = (time.time() - began) / len(waiting), []
        for (r, _), cells in zip(waiting, got, strict=True):
            r[2] += share
            try:
                again.append((r, r[1].send(cells)))
            except StopIteration as end:
                s, k, z, t = r[0]
                for method, n_gone, cost, out in end.value:
                    hits = len(np.intersect1d(out, truths[s]))
                    rows.append((workload, method, k, z, t, float(n_gone), float(cost), hits / len(out) if len(out) else 0.0, hits / len(truths[s]) if len(truths[s]) else 0.0, r[2] / len(end.value)))
        waiting = again
    blocks.unpersist()
    return rows


def fits(least_weight: float, z: int, methods) -> bool:
    return set(methods) <= METHODS and least_weight > 0 and z <= MOST_FAR * least_weight


__all__ = ["assigned", "fits", "packed", "run", "seedings"]
