"""Connected components of a large graph by alternating star contractions; nothing of the graph reaches the driver."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from equicenter.plans import scratch


def large_star(edges: DataFrame) -> DataFrame:
    """Every larger neighbour of u moves to the least of u and its neighbours."""
    both = edges.unionAll(edges.select(F.col("v").alias("u"), F.col("u").alias("v")))
    least = both.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m"))
    return both.where(F.col("v") > F.col("u")).join(least, "u").select(F.col("v").alias("u"), F.col("m").alias("v")).where("u <> v").distinct()


def small_star(edges: DataFrame) -> DataFrame:
    """u and its smaller neighbours move to the least of them (edges have u > v)."""
    least = edges.groupBy("u").agg(F.min("v").alias("m"))
    others = edges.join(least, "u").where("v <> m").select(F.col("v").alias("u"), F.col("m").alias("v"))
    return others.unionAll(least.select("u", F.col("m").alias("v"))).distinct()


def components(edges: DataFrame) -> DataFrame:
    """`edges`: u, v long. -> node, component (the least node it reaches); nodes without an edge are left out.

    Each round is two aggregations and two joins over the remaining edges, written to the shared folder; the number of
    rounds grows with the logarithm of the longest path."""
    u, v = F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v")
    now = scratch.keep(edges.where("u <> v").select(u, v).distinct(), "edges")
    state = lambda e: tuple(e.agg(F.count(F.lit(1)), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first())
    last = state(now)
    while last[0]:
        now = scratch.keep(small_star(large_star(now)), "edges")
        seen = state(now)
        if seen == last:
            break
        last = seen
    return now.select(F.col("u").alias("node"), F.col("v").alias("component")).unionAll(now.select(F.col("v"), F.col("v")).distinct())
