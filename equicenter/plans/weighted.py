"""Weighted fair assignment on its own, DataFrames in and out: whole amounts of weighted points to given centers."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from equicenter.functions import bounds as B
from equicenter.functions.metrics import block
from equicenter.lp.assign import Assigned, assign
from equicenter.lp.fair import Weighted
from equicenter.operators import classes
from equicenter.operators.classes import TooLarge
from equicenter.operators.traversal import matrix

QUOTA = "id long, group string, center_ix int, amount long, distance double"


def weighted_fair_assign(
    points: DataFrame, centers: DataFrame, bounds: B.Bounds, *, radius: float | None = None, metric: str = "euclidean", rounding: str = "flow",
    secondary: str = "none", max_lp_vars: int = 50_000,
) -> tuple[DataFrame, Assigned]:
    """`points`: id, vec, group, weight (a row per weighted point and group); `centers`: center_ix, center_vec. -> QUOTA, positive amounts only.

    `radius` None: the smallest that works. `secondary` "total_distance": among the solutions at that radius one of small
    total distance. The program runs on the driver. With more than `max_lp_vars` pairs of points and centers the points stay where
    they are and it runs over classes of points, with the same radius (`operators.classes`; total distances are then in
    steps); only more variables than that over classes are `TooLarge`: summarise first (`operators.summary.levels`). An empty side
    gives an empty quota (points without any center are an error)."""
    spark = points.sparkSession
    n, k = points.count(), centers.count()
    if not n:
        return spark.createDataFrame([], QUOTA), Assigned(np.zeros((0, k), np.int64), 0.0)
    if not k:
        raise B.Infeasible("no centers")
    c = centers.select("center_ix", "center_vec").orderBy("center_ix").toArrow()
    ix = c["center_ix"].to_pylist()
    if n * k > max_lp_vars:
        return classes.fair_assign(points, matrix(c["center_vec"]), bounds, names=ix, radius=radius, metric=metric, rounding=rounding, secondary=secondary, max_vars=max_lp_vars)
    p = points.select("id", "vec", "group", "weight").orderBy("id", "group").toArrow()
    groups, ids = p["group"].to_pylist(), p["id"].to_pylist()
    w = Weighted(block(metric, matrix(p["vec"]), matrix(c["center_vec"])), bounds.member(groups), p["weight"].to_numpy().astype(np.int64), bounds.lower, bounds.upper)
    found = assign(w, radius, rounding, secondary=secondary)
    if found is None:
        raise B.Infeasible(f"no fair assignment within {radius}")
    rows = [(ids[a], groups[a], int(ix[b]), int(found.amount[a, b]), float(w.dist[a, b])) for a, b in zip(*np.nonzero(found.amount))]
    return spark.createDataFrame(rows, QUOTA), found


def assignment_profile(quota: DataFrame) -> DataFrame:
    """Of a quota (QUOTA): per center and group the amount, the center's total, the share, and the farthest center in use (`used_radius`)."""
    per = quota.groupBy("center_ix", "group").agg(F.sum("amount").alias("amount"), F.max("distance").alias("far"))
    total = quota.groupBy(F.col("center_ix").alias("_c")).agg(F.sum("amount").alias("total"), F.max("distance").alias("used_radius"))
    return per.join(total, F.col("center_ix") == F.col("_c")).select("center_ix", "group", "amount", "total", (F.col("amount") / F.col("total")).alias("share"), "used_radius")
