"""SQL building blocks (DuckDB) for the traversal, the threshold pass and the features, used to check method queries."""

from __future__ import annotations

BILLING = """
  SELECT c_custkey AS id, CAST(round(c_acctbal * 100) AS BIGINT) AS x0, CAST(10000 * count(o_orderkey) AS BIGINT) AS x1,
    CAST(floor(coalesce(max(CAST(round(o_totalprice * 100) AS BIGINT)), 0) / 50) AS BIGINT) AS x2, c_mktsegment AS segment,
    CASE WHEN c_mktsegment IN ('HOUSEHOLD', 'FURNITURE') THEN 'home' ELSE 'trade' END AS grp
  FROM customer LEFT JOIN orders ON c_custkey = o_custkey GROUP BY c_custkey, c_acctbal, c_mktsegment"""
SUPPLIER = "SELECT s_suppkey AS id, CAST(round(s_acctbal * 100) AS BIGINT) AS x0, CAST(10000 * s_nationkey AS BIGINT) AS x1, 'r' || ((SELECT n_regionkey FROM nation WHERE n_nationkey = s_nationkey) % 2) AS grp FROM supplier"
PART = "SELECT p_partkey AS id, CAST(1000 * p_size AS BIGINT) AS x0, CAST(round(p_retailprice * 1000) AS BIGINT) AS x1, p_type AS grp FROM part"
EVENTS = """
  SELECT event_id AS id, CAST(round(value * 100) AS BIGINT) AS x0, CAST(500 * coalesce(CAST(json_extract_string(props, '$.k') AS BIGINT), 0) AS BIGINT) AS x1,
    CAST(2000 * hour(ts) AS BIGINT) AS x2, event_type AS grp FROM events"""


def dims(n: int) -> list[str]:
    return [f"x{i}" for i in range(n)]


def gap(xs: list[str], a: str, b: str) -> str:
    """Squared distance of two aliases or column prefixes."""
    return " + ".join(f"({a}{x} - {b}{x}) * ({a}{x} - {b}{x})" for x in xs)


def farthest_first(name: str, source: str, n: int, k: int, part: str = "0") -> str:
    """CTEs: `name` has a row per step and point: step, part, id, coordinates, grp, d2 (to the nearest of the first step + 1 centers),
    rep (which one, the earliest), c_id (the center of this step)."""
    xs = dims(n)
    cols = ", ".join(xs)
    picks = ", ".join(f"first_value({x}) OVER w AS c_{x}" for x in ["id", *xs])
    new = gap(xs, "", "c_")
    return f"""{name}_src AS ({source}),
{name} AS (
  SELECT 0 AS step, part, id, {cols}, grp, {new} AS d2, 0 AS rep, c_id FROM (
    SELECT *, {picks} FROM (SELECT *, {part} AS part FROM {name}_src) WINDOW w AS (PARTITION BY part ORDER BY id))
  UNION ALL
  SELECT step + 1, part, id, {cols}, grp, least(d2, {new}), CASE WHEN {new} < d2 THEN step + 1 ELSE rep END, c_id FROM (
    SELECT step, part, id, {cols}, grp, d2, rep, max(d2) OVER (PARTITION BY part) AS far, {picks} FROM {name}
    WHERE step < {k - 1} WINDOW w AS (PARTITION BY part ORDER BY d2 DESC, id)) WHERE far > 0)"""


def threshold(name: str, source: str, n: int, reach2: str, most: int) -> str:
    """CTEs: `name` has the points still uncovered before step's center opens: step, id, coordinates, c_id. reach2: squared reach."""
    xs = dims(n)
    cols = ", ".join(xs)
    picks = ", ".join(f"first_value({x}) OVER w AS c_{x}" for x in ["id", *xs])
    return f"""{name}_src AS ({source}),
{name} AS (
  SELECT 0 AS step, id, {cols}, c_id, {', '.join('c_' + x for x in xs)} FROM (SELECT *, {picks} FROM {name}_src WINDOW w AS (ORDER BY id))
  UNION ALL
  SELECT step + 1, id, {cols}, c_id, {', '.join('c_' + x for x in xs)} FROM (
    SELECT step, id, {cols}, {picks} FROM {name} WHERE step < {most - 1} AND {gap(xs, '', 'c_')} > {reach2} WINDOW w AS (ORDER BY id)))"""
