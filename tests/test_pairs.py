import numpy as np
import pytest
from pyspark.sql import functions as F

from equicenter.operators import pairs


def plain(rows):
    d2 = [(a[1] - b[1]) ** 2 + (a[2] - b[2]) ** 2 for a in rows for b in rows if a[0] < b[0]]
    return len(d2), min((d for d in d2 if d), default=None), max(d2, default=None)


def table(spark, rows):
    return spark.createDataFrame([tuple(map(int, r)) for r in rows], "id long, x0 long, x1 long")


@pytest.mark.parametrize("kind", ["spread", "line", "copies", "repeated ids", "one", "none", "same place"])
def test_extremes_equal_all_pairs(spark, kind):
    rng = np.random.default_rng(3)
    x = {"spread": rng.integers(-5000, 5000, (300, 2)), "line": np.stack([np.full(200, 7), rng.integers(0, 10**6, 200)], 1), "copies": rng.integers(-9, 9, (300, 2)) * 100,
         "repeated ids": rng.integers(0, 999, (120, 2)), "one": np.array([[3, 4]]), "none": np.empty((0, 2), int), "same place": np.array([[3, 4], [3, 4]])}[kind]
    rows = [(i % 40 if kind == "repeated ids" else i, *map(int, r)) for i, r in enumerate(x)]
    assert pairs.extremes(table(spark, rows).repartition(5)) == plain(rows)


def test_more_suppliers_than_pairs_could_be_made_of(spark):
    """400,000 points, 80 thousand million pairs, on a grid with one point beside it."""
    n = 400_000
    grid = spark.range(n).select("id", (F.col("id") % 500 * 10).alias("x0"), (F.floor(F.col("id") / 500) * 10).alias("x1"))
    far = spark.createDataFrame([(n, 4003, 4004)], "id long, x0 long, x1 long")
    assert pairs.extremes(grid.unionAll(far)) == (n * (n + 1) // 2, 9 + 16, 4990**2 + 7990**2)


def test_ladder_of_many_suppliers(spark, tmp_path):
    """20,000 suppliers at places of their own: all pairs would be 200 million."""
    from equicenter import method_queries

    s = spark.range(20_000).select(F.col("id").alias("s_suppkey"), (F.col("id") % 25).cast("int").alias("s_nationkey"), (F.floor(F.col("id") / 25) * 1.5).alias("s_acctbal"))
    s.write.parquet(f"{tmp_path}/supplier.parquet")
    assert tuple(method_queries.QUERIES["ladder_aspect_supplier"](spark, str(tmp_path)).first()) == (1, True, True)
    assert tuple(method_queries.QUERIES["aspect_ratio_supplier"](spark, str(tmp_path)).first()) == (150**2, (799 * 150) ** 2 + 240_000**2)


def test_self_join_counts_suppliers_without_balance_or_nation(spark, tmp_path):
    """As the SQL: a null coordinate has no distance, but its row is in pairs."""
    from equicenter import support_queries

    spark.createDataFrame([(1, 0, 1.0), (2, 99, 2.0), (3, None, 5.0), (4, 1, None)], "s_suppkey long, s_nationkey int, s_acctbal double").write.parquet(f"{tmp_path}/supplier.parquet")
    assert tuple(support_queries.QUERIES["self_join_pairs"](spark, str(tmp_path)).first()) == (6, 100**2 + 990_000**2)
