"""Weighted fair assignment: whole amounts of weighted points to centers, shares within bounds up to a small additive slack."""

from __future__ import annotations

import time
from dataclasses import dataclass, field

import numpy as np

from .fair import Merged, Report, Weighted, fractional, nearer, smallest_radius
from .rounding import residual, round_flow, round_iterative

ROUNDINGS = {"flow": round_flow, "iterative": round_iterative}


@dataclass
class Assigned:
    amount: np.ndarray  # points x centers, whole
    radius: float  # of the program
    report: Report = field(default_factory=Report)
    seconds: float = 0.0


def overlap(first: np.ndarray, second: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Two lists of lengths laid end to end from 0, of equal total: (index in first, index in second, overlap) where they meet."""
    a, b = np.cumsum(first), np.cumsum(second)
    cuts = np.unique(np.concatenate([a, b]))
    begins = np.concatenate([[0], cuts[:-1]])
    keep = cuts > begins
    begins, cuts = begins[keep], cuts[keep]
    return np.searchsorted(a, begins, side="right"), np.searchsorted(b, begins, side="right"), cuts - begins


def deal_back(amount: np.ndarray, m: Merged, weight: np.ndarray) -> np.ndarray:
    """Amounts of merged classes to their members, in fixed order."""
    out = np.zeros((len(weight), amount.shape[1]), np.int64)
    for c in range(len(amount)):
        members = np.flatnonzero(m.of == c)
        i, j, n = overlap(weight[members], amount[c])
        np.add.at(out, (members[i], j), n)
    return out


def assign(p: Weighted, radius: float | None = None, rounding: str = "flow", at_least: float = 0.0, secondary: str = "none") -> Assigned | None:
    """`radius` None: the smallest one that works. None if the given radius is too small. `secondary` "total_distance": see `nearer`."""
    began, report = time.perf_counter(), Report()
    if radius is None:
        radius, z, m = smallest_radius(p, report, at_least)
    else:
        found = fractional(p, radius, report)
        if found is None:
            return None
        z, m = found
    if secondary == "total_distance":
        z, m = nearer(p, radius) or (z, m)
    if rounding == "flow" and (p.member.sum(1) != 1).any():
        rounding = "iterative"
    whole = ROUNDINGS[rounding](residual(z, m.weight), m.member)
    amount = deal_back(whole, m, p.weight)
    assert (amount.sum(1) == p.weight).all() and (p.dist[amount > 0] <= radius).all()
    return Assigned(amount, radius, report, time.perf_counter() - began)


def excess(amount: np.ndarray, member: np.ndarray, lower: np.ndarray, upper: np.ndarray) -> float:
    """Largest number of points by which a bound is exceeded in a cluster."""
    held, total = amount.T @ member, amount.sum(0)[:, None]
    return float(np.maximum(held - upper * total, lower * total - held).max(initial=0))
