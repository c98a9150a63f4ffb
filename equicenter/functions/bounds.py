"""Share bounds: per group the least and the largest share it may have in a cluster."""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

SEPARATOR = "+"


class Infeasible(ValueError):
    """No assignment can satisfy the bounds."""


@dataclass(frozen=True)
class Bounds:
    groups: tuple[str, ...]
    lower: np.ndarray
    upper: np.ndarray

    def member(self, keys: list[str]) -> np.ndarray:
        """Rows of 0/1 per group; a key names one group, or several joined by SEPARATOR."""
        at = {g: i for i, g in enumerate(self.groups)}
        out = np.zeros((len(keys), len(self.groups)))
        for row, key in zip(out, keys):
            row[[at[g] for g in key.split(SEPARATOR)]] = 1
        return out

    def frame(self, spark) -> DataFrame:
        return spark.createDataFrame([(g, float(a), float(b)) for g, a, b in zip(self.groups, self.lower, self.upper)], "group string, lower double, upper double")


def share_counts(points: DataFrame, group: str = "group") -> dict[str, int]:
    """Counts per group key: one aggregation, as many rows as there are keys."""
    return {r["g"]: r["n"] for r in points.groupBy(F.col(group).alias("g")).agg(F.count(F.lit(1)).alias("n")).collect()}


def from_counts(counts: dict[str, int], delta: float = 0.01, mode: str = "ratio") -> Bounds:
    """Bounds around each group's share p: `ratio` p(1-delta) .. p/(1-delta), `additive` p -+ delta, `free` 0 .. 1, `cap` only the upper, `floor` only the lower of `ratio`."""
    total = sum(counts.values())
    amounts: dict[str, int] = {}
    for key, n in counts.items():
        for g in key.split(SEPARATOR):
            amounts[g] = amounts.get(g, 0) + n
    groups = tuple(sorted(amounts))
    p = np.array([amounts[g] / total for g in groups])
    if mode == "additive":
        lower, upper = np.maximum(0, p - delta), np.minimum(1, p + delta)
    elif mode in ("ratio", "cap", "floor"):
        lower, upper = p * (1 - delta), np.minimum(1, p / (1 - delta))
    elif mode == "free":
        lower, upper = 0 * p, 0 * p + 1
    else:
        raise ValueError(f"no such mode: {mode}")
    if mode == "cap":
        lower = 0 * p
    if mode == "floor":
        upper = 0 * p + 1
    return Bounds(groups, lower, upper)


def check_global(bounds: Bounds, counts: dict[str, int]) -> None:
    """A fair clustering exists at some radius only if each group's share in all points lies within its bounds."""
    total = sum(counts.values())
    for g, low, high in zip(bounds.groups, bounds.lower, bounds.upper):
        n = sum(c for key, c in counts.items() if g in key.split(SEPARATOR))
        if not low * total <= n * (1 + 1e-12) or not n * (1 - 1e-12) <= high * total:
            raise Infeasible(f"group {g}: {n} of {total} points is outside {low:.6g} .. {high:.6g}")
    unknown = {g for key in counts for g in key.split(SEPARATOR)} - set(bounds.groups)
    if unknown:
        raise Infeasible(f"groups without bounds: {sorted(unknown)}")
