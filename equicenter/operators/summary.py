"""Group-aware summaries of logical machines, and trees of them."""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from equicenter.operators.traversal import farthest_first_block, matrix
from equicenter.plans import scratch

SUMMARY = "part int, rep_ix int, rep_id long, vec array<double>, group string, weight long"


def summarize(sidecar: DataFrame) -> DataFrame:
    """How many points of each group every local center stands for: partial counts per task, then at most machines x k x groups rows."""
    counts = sidecar.groupBy("part", "rep_ix", "group").agg(F.count(F.lit(1)).alias("weight"))
    reps = sidecar.where("is_center").select("part", "rep_ix", F.col("id").alias("rep_id"), "vec")
    return counts.join(reps, ["part", "rep_ix"]).select("part", "rep_ix", "rep_id", "vec", "group", "weight")


@dataclass
class Level:
    """A summary and, per (part, rep_ix) of the level below, where it went."""

    summary: DataFrame
    parents: DataFrame | None = None  # part, rep_ix, up_part, up_ix
    displacement: float = 0.0  # farthest that a local center of the level below lies from its own here


def shrink(below: DataFrame, k: int, fan_in: int, metric: str) -> Level:
    """One level up: `fan_in` machines merge, k new local centers among their local centers, weights summed."""

    def run(table: pa.Table) -> pa.Table:
        keys = np.stack([table["part"].to_numpy(), table["rep_ix"].to_numpy()], axis=1)
        _, first, of = np.unique(keys, axis=0, return_index=True, return_inverse=True)
        of = of.ravel()
        ids = table["rep_id"].to_numpy()
        x = matrix(table["vec"])
        t = farthest_first_block(x[first], k, metric, ids[first])
        to = t.nearest[of]
        picked = first[t.picked]
        return pa.table({
            "part": table["part"], "rep_ix": table["rep_ix"], "group": table["group"], "weight": table["weight"],
            "up_part": pa.array((keys[:, 0] // fan_in).astype(np.int32)), "up_ix": pa.array(to.astype(np.int32)),
            "up_dist": pa.array(t.distance[of]), "up_id": pa.array(ids[picked][to]), "up_vec": pa.array(list(x[picked][to]), pa.list_(pa.float64())),
        })

    schema = "part int, rep_ix int, group string, weight long, up_part int, up_ix int, up_dist double, up_id long, up_vec array<double>"
    moved = scratch.keep(below.groupBy((F.col("part") / fan_in).cast("int")).applyInArrow(run, schema), "level")
    up = moved.groupBy("up_part", "up_ix", "group").agg(F.any_value("up_id").alias("rep_id"), F.any_value("up_vec").alias("vec"), F.sum("weight").alias("weight"))
    summary = up.select(F.col("up_part").alias("part"), F.col("up_ix").alias("rep_ix"), "rep_id", "vec", "group", "weight")
    return Level(scratch.keep(summary, "summary"), moved.select("part", "rep_ix", "up_part", "up_ix").distinct(), float(moved.agg(F.max("up_dist")).first()[0] or 0))


def levels(summary: DataFrame, k: int, metric: str, max_lp_vars: int, local_k: int | None = None) -> list[Level]:
    """Merge machines until (summary rows) x k is at most `max_lp_vars`, or one machine is left."""
    out = [Level(summary)]
    while True:
        rows, parts = out[-1].summary.agg(F.count(F.lit(1)), F.count_distinct("part")).first()
        if rows * k <= max_lp_vars or parts <= 1:
            return out
        fan_in = max(2, min(parts, -(-rows * k // max_lp_vars)))
        out.append(shrink(out[-1].summary, local_k or k, fan_in, metric))


@dataclass
class Gathered:
    """A summary on the driver: bounded by max_lp_vars / k rows (or one machine's k x groups)."""

    part: np.ndarray
    rep_ix: np.ndarray
    rep_id: np.ndarray
    vec: np.ndarray
    group: list[str]
    weight: np.ndarray


def gather(summary: DataFrame) -> Gathered:
    t = summary.orderBy("part", "rep_ix", "group").toArrow()
    return Gathered(t["part"].to_numpy(), t["rep_ix"].to_numpy(), t["rep_id"].to_numpy(), matrix(t["vec"]), t["group"].to_pylist(), t["weight"].to_numpy().astype(np.int64))
