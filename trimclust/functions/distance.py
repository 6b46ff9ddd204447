"""Distances between points as Column expressions, and the same in numpy."""

from __future__ import annotations

import numpy as np
from pyspark.sql import Column
from pyspark.sql import functions as F

METRICS = ("euclidean", "sqeuclidean", "manhattan", "cosine")
#: Products of centres and dimensions up to which expressions are unrolled: generated methods that are much longer
#: aren't compiled by the JIT (8,000 bytes) or at all (64 KB).
UNROLL = 24


def squared(a: Column, b: Column) -> Column:
    """Squared Euclidean distance of two array columns of any length."""
    return F.aggregate(F.zip_with(a, b, lambda x, y: (x - y) * (x - y)), F.lit(0.0), lambda s, v: s + v)


def squared_to(a: Column, values) -> Column:
    """Squared distance to a fixed point, unrolled: stays inside whole-stage code generation."""
    out = F.lit(0.0)
    for i, v in enumerate(values):
        d = F.get(a, F.lit(i)) - F.lit(float(v))
        out = out + d * d
    return out


def expr(a: Column, b: Column, metric: str = "euclidean") -> Column:
    """The distance itself; ``sqeuclidean`` is the square the objective sums."""
    if metric == "sqeuclidean":
        return squared(a, b)
    if metric == "euclidean":
        return F.sqrt(squared(a, b))
    if metric == "manhattan":
        return F.aggregate(F.zip_with(a, b, lambda x, y: F.abs(x - y)), F.lit(0.0), lambda s, v: s + v)
    if metric == "cosine":
        dot = lambda x, y: F.aggregate(F.zip_with(x, y, lambda p, q: p * q), F.lit(0.0), lambda s, v: s + v)
        return F.acos(F.greatest(F.lit(-1.0), F.least(F.lit(1.0), dot(a, b) / F.sqrt(dot(a, a) * dot(b, b)))))
    raise ValueError(f"unknown metric {metric}; there are {METRICS}")


def block(x: np.ndarray, c: np.ndarray) -> np.ndarray:
    """Squared distances of all rows of x to all rows of c, one centre at a time: no cancellation."""
    out = np.empty((len(x), len(c)))
    for j, row in enumerate(c):
        d = x - row
        out[:, j] = np.einsum("ij,ij->i", d, d)
    return out
