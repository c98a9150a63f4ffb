"""Distances: as Columns for plans, as NumPy blocks for kernels. All are metrics; the factors rest on the triangle inequality."""

from __future__ import annotations

import numpy as np
from pyspark.sql import Column
from pyspark.sql import functions as F


def _pairwise(a: Column, b: Column, term) -> Column:
    return F.zip_with(a, b, term)


def _total(values: Column) -> Column:
    return F.aggregate(values, F.lit(0.0), lambda acc, x: acc + x)


def squared(a: Column, b: Column) -> Column:
    """Squared Euclidean distance; exact for integer coordinates below 2**26. Not a metric: for comparisons only."""
    return _total(_pairwise(a, b, lambda x, y: (x - y) * (x - y)))


def euclidean(a: Column, b: Column) -> Column:
    return F.sqrt(squared(a, b))


def manhattan(a: Column, b: Column) -> Column:
    return _total(_pairwise(a, b, lambda x, y: F.abs(x - y)))


def chebyshev(a: Column, b: Column) -> Column:
    return F.array_max(_pairwise(a, b, lambda x, y: F.abs(x - y)))


def hamming(a: Column, b: Column) -> Column:
    return _total(_pairwise(a, b, lambda x, y: (x != y).cast("double")))


def angular(a: Column, b: Column) -> Column:
    dot = _total(_pairwise(a, b, lambda x, y: x * y))
    norms = F.sqrt(_total(_pairwise(a, a, lambda x, y: x * y)) * _total(_pairwise(b, b, lambda x, y: x * y)))
    return F.acos(F.least(F.lit(1.0), F.greatest(F.lit(-1.0), dot / norms)))


def jaccard(a: Column, b: Column) -> Column:
    """Of two arrays of distinct tokens; two empty sets have distance 0."""
    both = F.size(F.array_intersect(a, b))
    return F.when(F.size(F.array_union(a, b)) == 0, 0.0).otherwise(1 - both / F.size(F.array_union(a, b)))


COLUMNS = {f.__name__: f for f in (euclidean, manhattan, chebyshev, hamming, angular, jaccard)}


def _angles(x: np.ndarray, c: np.ndarray) -> np.ndarray:
    unit = lambda v: v / np.maximum(np.linalg.norm(v, axis=1, keepdims=True), 1e-300)
    return np.arccos(np.clip(unit(x) @ unit(c).T, -1, 1))


def paired(metric: str, x: np.ndarray, c: np.ndarray) -> np.ndarray:
    """Distances of the rows of `x` to the rows of `c`, one by one, or to the single row `c`."""
    gap = x - c
    if metric == "euclidean":
        return np.sqrt(np.einsum("ij,ij->i", gap, gap))
    if metric == "manhattan":
        return np.abs(gap).sum(1)
    if metric == "chebyshev":
        return np.abs(gap).max(1)
    if metric == "hamming":
        return (gap != 0).sum(1)
    raise ValueError(f"no such metric: {metric}; squared or cosine gaps are not metrics")


def block(metric: str, x: np.ndarray, c: np.ndarray) -> np.ndarray:
    """Distances of all rows of `x` to all rows of `c`; `matrix`: the first coordinate is an index, the rest its row of distances."""
    if metric == "matrix":
        return x[:, 1:][:, c[:, 0].astype(int)]
    if metric == "angular":
        return _angles(x, c)
    out = np.empty((len(x), len(c)))
    for j, row in enumerate(c):
        out[:, j] = paired(metric, x, row)
    return out
