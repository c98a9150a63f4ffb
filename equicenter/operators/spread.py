"""Handing quotas out to points: half-open ranges of ranks per center, joined with points ranked within their cell."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window


def quota_ranges(quota: DataFrame, cell: list[str], order: str = "center_ix") -> DataFrame:
    """`quota`: cell columns, center_ix, amount. Adds lo, hi: ranks [lo, hi) of the cell go to the center."""
    upto = Window.partitionBy(*cell).orderBy(order).rowsBetween(Window.unboundedPreceding, Window.currentRow)
    return quota.where("amount > 0").withColumn("hi", F.sum("amount").over(upto)).withColumn("lo", F.col("hi") - F.col("amount"))


def local_rank(points: DataFrame, cell: list[str], *order: Column | str) -> DataFrame:
    """Rank from 0 within the cell; cells are bounded by a machine's points."""
    return points.withColumn("rank", F.row_number().over(Window.partitionBy(*cell).orderBy(*order)) - 1)


def distributed_rank(points: DataFrame, cell: list[str], chunk: str, *order: Column | str) -> DataFrame:
    """The same rank where cells hold a share of all points: counts per chunk, their running sums, then ranks within chunks.

    `chunk` must follow the order: every row of a smaller chunk comes before every row of a larger one."""
    counts = points.groupBy(*cell, chunk).agg(F.count(F.lit(1)).alias("_n"))
    before = Window.partitionBy(*cell).orderBy(chunk).rowsBetween(Window.unboundedPreceding, -1)
    offsets = counts.select(*cell, chunk, F.coalesce(F.sum("_n").over(before), F.lit(0)).alias("_before"))
    inside = Window.partitionBy(*cell, chunk).orderBy(*order)
    ranked = points.withColumn("_in", F.row_number().over(inside) - 1)
    return ranked.join(offsets, [*cell, chunk]).withColumn("rank", F.col("_in") + F.col("_before")).drop("_in", "_before")


def hand_out(ranked: DataFrame, ranges: DataFrame, cell: list[str]) -> DataFrame:
    """Points (cell, rank) get the center whose range holds their rank. Ranges are as many as positive quotas: bounded by the
    program's variables, so they are broadcast while small and shuffled by cell otherwise (Catalyst's choice)."""
    r = ranges.select(*(F.col(c).alias(f"_{c}") for c in cell), "center_ix", "lo", "hi")
    same = [F.col(c) == F.col(f"_{c}") for c in cell]
    match = (F.col("rank") >= F.col("lo")) & (F.col("rank") < F.col("hi"))
    for s in same:
        match = match & s
    return ranked.join(r, match).drop(*(f"_{c}" for c in cell), "lo", "hi", "rank")


def descend(upper: DataFrame, parents: DataFrame, below: DataFrame) -> DataFrame:
    """Quotas (part, rep_ix, group, center_ix, amount) of one level to the level below: children take consecutive ranges of their parent."""
    children = below.select("part", "rep_ix", "group", "weight").join(parents, ["part", "rep_ix"])
    upto = Window.partitionBy("up_part", "up_ix", "group").orderBy("part", "rep_ix").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    children = children.withColumn("c_hi", F.sum("weight").over(upto)).withColumn("c_lo", F.col("c_hi") - F.col("weight"))
    up = quota_ranges(upper, ["part", "rep_ix", "group"]).select(
        F.col("part").alias("up_part"), F.col("rep_ix").alias("up_ix"), "group", "center_ix", "lo", "hi")
    met = children.join(up, ["up_part", "up_ix", "group"]).where("lo < c_hi AND c_lo < hi")
    return met.select("part", "rep_ix", "group", "center_ix", (F.least("hi", "c_hi") - F.greatest("lo", "c_lo")).alias("amount"))
