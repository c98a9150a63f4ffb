"""Queries that made their data up read a given table."""

from equicenter import support_queries


def customers(spark, path, rows):
    spark.createDataFrame(rows, "c_custkey long, c_nationkey int, c_acctbal double, c_mktsegment string").write.parquet(f"{path}/customer.parquet")
    return str(path)


def test_shortest_paths_between_nations_and_segments(spark, tmp_path):
    rows = [(0, 1, 4.0, "A"), (1, 1, -10.0, "A"), (2, 1, 1.0, "B"), (3, 2, 0.0, "B"), (4, 2, 999.0, "C"), (5, None, 1.0, "C")]
    got = {(r["a"], r["b"]): r["d"] for r in support_queries.QUERIES["metric_graph"](spark, customers(spark, tmp_path, rows)).collect()}
    edges = {("n1", "A"): 7, ("n1", "B"): 2, ("n2", "B"): 1, ("n2", "C"): 1000}
    nodes = sorted({x for e in edges for x in e})
    want = {(a, b): min(edges.get((a, b), 10**9), edges.get((b, a), 10**9)) for a in nodes for b in nodes if a != b}
    for m in nodes:
        want |= {(a, b): min(d, want[a, m] + want[m, b]) for (a, b), d in want.items() if m not in (a, b)}
    assert got == want and got["A", "C"] == 1010


def test_cloud_around_given_customers(spark, tmp_path):
    rows = [(i, i % 25, float(i), "A") for i in range(5003, 5023)]
    got = support_queries.QUERIES["source_skewed_cloud"](spark, customers(spark, tmp_path, rows)).first()
    assert tuple(got) == (20, 5003, 5022, 18)


def test_ladder_begins_and_ends_with_the_data(spark, tmp_path):
    spark.createDataFrame([(16.0,), (-5.0,), (60.0,), (20.0,)], "o_totalprice double").write.parquet(f"{tmp_path}/orders.parquet")
    got = support_queries.QUERIES["sql_cte_recursive"](spark, str(tmp_path)).collect()
    assert [tuple(r) for r in got] == [(0, 16.0), (1, 24.0), (2, 36.0), (3, 54.0), (4, 81.0)]
