"""What a clustering method returns, and what is measured on it."""

from __future__ import annotations

import json
from dataclasses import dataclass, field

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from equicenter.functions.bounds import Bounds, SEPARATOR
from equicenter.operators.traversal import Centers


@dataclass
class FairResult:
    """`assignment`: id, group, center_ix, distance. `report`: seconds, program sizes, communication, certified factor and so on."""

    centers: Centers
    assignment: DataFrame
    report: dict = field(default_factory=dict)

    def save(self, path: str) -> None:
        """Assignment as Parquet by center, centers as Parquet, the report as one JSON line."""
        spark = self.assignment.sparkSession
        self.assignment.write.partitionBy("center_ix").parquet(f"{path}/assignment")
        self.centers.frame(spark).write.parquet(f"{path}/centers")
        spark.createDataFrame([(json.dumps(self.report, default=float),)], "value string").write.text(f"{path}/report")


def objective(assignment: DataFrame) -> float:
    return float(assignment.agg(F.max("distance")).first()[0] or 0.0)


def cluster_groups(assignment: DataFrame) -> DataFrame:
    """Points per center and group key: centers x keys rows."""
    return assignment.groupBy("center_ix", "group").agg(F.count(F.lit(1)).alias("n"))


def violations(assignment: DataFrame, bounds: Bounds) -> DataFrame:
    """Per center and group: amount, total, and by how many points a bound is exceeded; groups that are absent count too."""
    spark = assignment.sparkSession
    keyed = cluster_groups(assignment).select("center_ix", "n", F.explode(F.split("group", "\\" + SEPARATOR)).alias("group"))
    amount = keyed.groupBy("center_ix", "group").agg(F.sum("n").alias("amount"))
    total = assignment.groupBy("center_ix").agg(F.count(F.lit(1)).alias("total"))
    grid = total.crossJoin(F.broadcast(bounds.frame(spark)))  # centers x groups, both bounded by k and the groups
    out = grid.join(amount, ["center_ix", "group"], "left").withColumn("amount", F.coalesce("amount", F.lit(0)))
    over = F.greatest(F.lit(0.0), F.col("lower") * F.col("total") - F.col("amount"), F.col("amount") - F.col("upper") * F.col("total"))
    return out.withColumn("excess", over)


def share_table(assignment: DataFrame) -> DataFrame:
    """Per center and group: share in the cluster, share overall, and the gap."""
    counts = cluster_groups(assignment)
    from pyspark.sql.window import Window

    in_center, in_group = Window.partitionBy("center_ix"), Window.partitionBy("group")
    everything = counts.agg(F.sum("n").alias("all_points"))
    shares = counts.withColumns({"total": F.sum("n").over(in_center), "group_total": F.sum("n").over(in_group)}).crossJoin(F.broadcast(everything))
    return shares.select(
        "center_ix", "group", "n", (F.col("n") / F.col("total")).alias("share"), (F.col("group_total") / F.col("all_points")).alias("overall"),
        (F.col("n") / F.col("total") - F.col("group_total") / F.col("all_points")).alias("gap"))


def measure(result: FairResult, bounds: Bounds | None = None, vanilla: float | None = None) -> dict:
    """Objective, its ratio to the vanilla one (1 if both are 0), largest and summed violation, points, clusters."""
    a = result.assignment
    n, used, far, missing = a.agg(F.count(F.lit(1)), F.count_distinct("center_ix"), F.max("distance"), F.count_if(F.col("center_ix").isNull())).first()
    out = {"points": n, "clusters": used, "objective": float(far or 0), "unassigned": missing} | result.report
    if bounds is not None:
        worst, total = violations(a, bounds).agg(F.max("excess"), F.sum("excess")).first()
        out |= {"max_violation": float(worst or 0), "sum_violation": float(total or 0)}
    if vanilla is not None:
        out["normalised"] = 1.0 if vanilla == out["objective"] == 0 else out["objective"] / vanilla if vanilla else float("inf")
    return out


def collected(vec) -> np.ndarray:
    return np.array(vec, float)
