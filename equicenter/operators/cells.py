"""Which centers lie within a reach of points, where centers are many: only those in the same or neighbouring cells are compared.

Cells have the reach as their side, over the first coordinates. Where a coordinate differs by at most the distance, as it
does for the metrics named here, a center within reach of a point lies at most one cell away in each of them, so the
answers are those of comparing with all. Sides are a little longer than the reach and cells few enough that rounding
moves no point by a cell."""

from __future__ import annotations

from itertools import product

import numpy as np

from equicenter.functions.metrics import block, paired

MANY = 64  # up to so many centers all are compared
METRICS = ("euclidean", "manhattan", "chebyshev")
DIMS, BITS, FARTHEST = 3, 21, 10**6  # cells stay within FARTHEST of 0, so that a key has 63 bits


def usable(metric: str, reach: float, *places: np.ndarray) -> bool:
    return metric in METRICS and 0 < reach < np.inf and all(x.ndim == 2 and x.shape[1] and float(np.abs(x[:, :DIMS]).max(initial=0)) < FARTHEST * reach for x in places)


class Cells:
    """Places by cell, in their order within one."""

    def __init__(self, places: np.ndarray, reach: float, metric: str):
        self.places, self.reach, self.metric, self.side = places, reach, metric, reach * (1 + 1e-6)
        dims = min(DIMS, places.shape[1])
        # cells that differ in the last coordinate only have neighbouring keys, so a run of three is one range
        self.runs = np.array([sum(step << BITS * (dims - 1 - j) for j, step in enumerate(steps)) for steps in product((0, -1, 1), repeat=dims - 1)], np.int64)
        keys = self.keys(places)
        self.order = np.argsort(keys, kind="stable")
        self.sorted = keys[self.order]

    def keys(self, x: np.ndarray) -> np.ndarray:
        out = np.zeros(len(x), np.int64)
        for j in range(min(DIMS, x.shape[1])):
            out = (out << BITS) + np.floor(x[:, j] / self.side).astype(np.int64) + (1 << BITS - 1)
        return out

    def earliest(self, x: np.ndarray) -> np.ndarray:
        """The first place within reach of each row, or the number of places."""
        found = np.full(len(x), len(self.places))
        cells, of = np.unique(self.keys(x), return_inverse=True)
        for run in self.runs:
            low, high = (np.searchsorted(self.sorted, cells + run + end, side)[of.ravel()] for end, side in ((-1, "left"), (1, "right")))
            rows = np.flatnonzero(high > low)
            at, end = low[rows], high[rows]
            while len(rows):
                place = self.order[at]
                hit = paired(self.metric, x[rows], self.places[place]) <= self.reach
                found[rows[hit]] = np.minimum(found[rows[hit]], place[hit])
                at = at + 1
                more = at < end
                rows, at, end = rows[more], at[more], end[more]
        return found

    def around(self, key: int) -> np.ndarray:
        """The places in a cell and its neighbours."""
        low, high = np.searchsorted(self.sorted, self.runs + (key - 1), "left"), np.searchsorted(self.sorted, self.runs + (key + 1), "right")
        return np.concatenate([self.order[a:b] for a, b in zip(low, high)])


def earliest(x: np.ndarray, centers: np.ndarray, reach: float, metric: str) -> np.ndarray:
    """The first center within reach of each row, or the number of centers."""
    if len(centers) > MANY and len(x) and usable(metric, reach, x, centers):
        return Cells(centers, reach, metric).earliest(x)
    if not len(centers):
        return np.zeros(len(x), int)
    near = block(metric, x, centers) <= reach
    return np.where(near.any(1), near.argmax(1), len(centers))


def spread_out(x: np.ndarray, reach: float, metric: str, most: int) -> list[int]:
    """Rows that are farther than `reach` from all chosen before them, in order; stops at `most` of them."""
    rows, opened = np.arange(len(x)), []
    while len(rows) and len(opened) < min(most, MANY):
        opened.append(int(rows[0]))
        rows = rows[block(metric, x[rows], x[rows[:1]])[:, 0] > reach]
    if not len(rows) or len(opened) >= most:
        return opened
    x = x[rows]
    if not usable(metric, reach, x):
        left = np.arange(len(x))
        while len(left) and len(opened) < most:
            opened.append(int(rows[left[0]]))
            left = left[block(metric, x[left], x[left[:1]])[:, 0] > reach]
        return opened
    cells, free = Cells(x, reach, metric), np.ones(len(x), bool)
    for at, key in enumerate(cells.keys(x).tolist()):
        if free[at]:
            opened.append(int(rows[at]))
            if len(opened) >= most:
                break
            near = cells.around(key)
            free[near[paired(metric, x[near], x[at]) <= reach]] = False
    return opened
