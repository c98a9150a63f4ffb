"""Queries of the methods, their variants, baselines, measures and workloads, with SQL where SQL can say the same."""

from __future__ import annotations

import time

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from equicenter import oracles as O
from equicenter.functions import bounds as B
from equicenter.functions import metrics
from equicenter.operators import ladder, pairs, spread, summary
from equicenter.operators import traversal as TR
from equicenter.plans import baselines, result, scratch, two_pass, two_round, weighted
from equicenter.sources import tables as T

QUERIES: dict = {}
ORACLES: dict[str, str] = {}


def query(f=None, *, name: str | None = None, sql: str | None = None):
    def add(f):
        key = name or f.__name__
        QUERIES[key] = f
        if sql:
            ORACLES[key] = sql
        return f

    return add(f) if f else add


def rows_frame(spark: SparkSession, rows: list[tuple], schema: str) -> DataFrame:
    return spark.createDataFrame(rows, schema)


def whole(x: float) -> int:
    """A squared distance of whole coordinates from its root."""
    return int(round(x * x))


# --- traversal -------------------------------------------------------------------------------------------------------

FEATURES = {
    "customer": (lambda s, d: T.fx_billing(s, d), O.BILLING, 3),
    "supplier": (lambda s, d: T.fx_tiny(s, d), O.SUPPLIER, 2),
    "part": (lambda s, d: T.fx_parts(s, d), O.PART, 2),
}


def trace(points: DataFrame, k: int) -> DataFrame:
    c = TR.farthest_first(points, k)
    return rows_frame(points.sparkSession, [(i, int(a), whole(r)) for i, (a, r) in enumerate(zip(c.ids, c.radii))], "step int, center_id long, radius2 long")


for _name, (_points, _sql, _n) in FEATURES.items():
    QUERIES[f"ff_trace_{_name}"] = lambda spark, sf_dir, points=_points: trace(points(spark, sf_dir), 10)
    ORACLES[f"ff_trace_{_name}"] = f"WITH RECURSIVE {O.farthest_first('ff', _sql, _n, 10)} SELECT step, min(c_id) AS center_id, CAST(max(d2) AS BIGINT) AS radius2 FROM ff GROUP BY step"


@query(sql=f"WITH RECURSIVE {O.farthest_first('ff', O.BILLING, 3, 5, 'id % 4')} SELECT CAST(part AS INTEGER) AS part, CAST(step AS INTEGER) AS step, min(c_id) AS center_id, CAST(max(d2) AS BIGINT) AS radius2 FROM ff GROUP BY part, step")
def ff_partitioned_customer(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Local traversals of four machines; the radius after each center from the SIDECAR's points."""
    points = TR.with_machine(T.fx_billing(spark, sf_dir), 4, F.pmod("id", F.lit(4)))

    def run(table):
        import pyarrow as pa

        x, ids = TR.matrix(table["vec"]), table["id"].to_numpy()
        t = TR.farthest_first_block(x, 5, "euclidean", ids)
        n = len(t.picked)
        return pa.table({"part": pa.array([table["part"][0].as_py()] * n, pa.int32()), "step": pa.array(range(n), pa.int32()), "center_id": pa.array(ids[t.picked]), "radius2": pa.array([whole(r) for r in t.radii], pa.int64())})

    return points.select("part", "id", "vec").groupBy("part").applyInArrow(run, "part int, step int, center_id long, radius2 long")


@query(sql=f"""WITH p AS ({O.BILLING}), c AS (SELECT row_number() OVER (ORDER BY id) - 1 AS center_ix, * FROM p WHERE id < 5)
SELECT id, CAST(center_ix AS INTEGER) AS center_ix, CAST(d2 AS BIGINT) AS d2 FROM (
  SELECT p.id, c.center_ix, {O.gap(O.dims(3), 'p.', 'c.')} AS d2, row_number() OVER (PARTITION BY p.id ORDER BY {O.gap(O.dims(3), 'p.', 'c.')}, c.center_ix) AS r FROM p, c) WHERE r = 1""")
def nearest_assign_customer(spark: SparkSession, sf_dir: str) -> DataFrame:
    points = T.fx_billing(spark, sf_dir)
    near = TR.assign_nearest(points, fixed_centers(points, 5), "euclidean")
    return near.select("id", "center_ix", F.round(F.col("distance") * F.col("distance")).cast("long").alias("d2"))


def fixed_centers(points: DataFrame, n: int) -> TR.Centers:
    """The first ids as centers: for checks that need given centers."""
    got = points.where(F.col("id") < n).orderBy("id").collect()
    return TR.Centers(np.array([r["id"] for r in got]), np.array([r["vec"] for r in got], float))


@query(sql=f"""WITH RECURSIVE {O.farthest_first('ff', O.BILLING, 3, 5, 'id % 4')}, last AS (SELECT part, max(step) AS step FROM ff GROUP BY part),
centers AS (SELECT part, step AS rep_ix, min(c_id) AS rep_id FROM ff GROUP BY part, step)
SELECT CAST(f.part AS INTEGER) AS part, CAST(f.rep AS INTEGER) AS rep_ix, c.rep_id, grp, count(*) AS weight FROM ff f JOIN last USING (part, step) JOIN centers c ON c.part = f.part AND c.rep_ix = f.rep GROUP BY f.part, f.rep, c.rep_id, grp""")
def summary_customer(spark: SparkSession, sf_dir: str) -> DataFrame:
    side = TR.partition_centers(TR.with_machine(T.fx_billing(spark, sf_dir), 4, F.pmod("id", F.lit(4))), 5)
    return summary.summarize(scratch.keep(side, "sidecar")).select("part", "rep_ix", "rep_id", F.col("group").alias("grp"), "weight")


@query(sql=f"""WITH RECURSIVE {O.farthest_first('ff', O.BILLING, 3, 5, 'id % 4')},
{O.farthest_first('gg', 'SELECT DISTINCT s.* FROM ff_src s JOIN ff ON s.id = ff.c_id', 3, 5)}, c AS (SELECT step AS center_ix, min(c_id) AS id FROM gg GROUP BY step),
d AS (SELECT p.id, min({O.gap(O.dims(3), 'p.', 'q.')}) AS d2 FROM ff_src p, c JOIN ff_src q ON q.id = c.id GROUP BY p.id)
SELECT CAST(center_ix AS INTEGER) AS center_ix, c.id AS center_id, (SELECT CAST(max(d2) AS BIGINT) FROM d) AS objective2 FROM c""")
def vanilla_two_round_customer(spark: SparkSession, sf_dir: str) -> DataFrame:
    r = baselines.vanilla_two_round(T.fx_billing(spark, sf_dir), 5, machines=4, part=F.pmod("id", F.lit(4)))
    o = whole(result.objective(r.assignment))
    return rows_frame(spark, [(i, int(c), o) for i, c in enumerate(r.centers.ids)], "center_ix int, center_id long, objective2 long")


# --- threshold pass and ladder ---------------------------------------------------------------------------------------

GUESS, LADDER, K_STREAM = 9000, (4000, 6000, 9000, 14000, 20000), 12


def stream_states(spark: SparkSession, sf_dir: str, guesses) -> tuple[DataFrame, list[ladder.State]]:
    chunked = ladder.ordered_chunks(T.fx_stream(spark, sf_dir), 8)
    return chunked, ladder.threshold_pass(chunked, np.array(guesses, float), K_STREAM)[0]


@query(sql=f"WITH RECURSIVE {O.threshold('u', O.EVENTS, 3, str(4 * GUESS * GUESS), 40)} SELECT CAST(step AS INTEGER) AS center_ix, min(c_id) AS center_id FROM u GROUP BY step")
def threshold_trace_events(spark: SparkSession, sf_dir: str) -> DataFrame:
    chunked = ladder.ordered_chunks(T.fx_stream(spark, sf_dir), 8)
    s = ladder.threshold_pass(chunked, np.array([float(GUESS)]), 40)[0][0]
    return rows_frame(spark, [(i, int(c)) for i, c in enumerate(s.ids)], "center_ix int, center_id long")


@query(sql=f"""WITH RECURSIVE {O.threshold('u', O.EVENTS, 3, str(4 * GUESS * GUESS), 40)}, c AS (SELECT step, min(c_id) AS id FROM u GROUP BY step),
e AS (SELECT p.id, p.grp, min(c.step) AS rep FROM u_src p, c JOIN u_src q ON q.id = c.id WHERE {O.gap(O.dims(3), 'p.', 'q.')} <= {4 * GUESS * GUESS} GROUP BY p.id, p.grp)
SELECT CAST(rep AS INTEGER) AS rep_ix, grp, count(*) AS weight FROM e GROUP BY rep, grp""")
def threshold_profile_events(spark: SparkSession, sf_dir: str) -> DataFrame:
    chunked = ladder.ordered_chunks(T.fx_stream(spark, sf_dir), 8)
    states = ladder.threshold_pass(chunked, np.array([float(GUESS)]), 40)[0]
    return ladder.profiles(chunked, states).select("rep_ix", F.col("group").alias("grp"), "weight")


@query(sql="WITH RECURSIVE " + ", ".join(O.threshold(f"u{i}", O.EVENTS, 3, str(4 * g * g), K_STREAM + 1) for i, g in enumerate(LADDER)) + " " + " UNION ALL ".join(
    f"SELECT CAST({g} AS DOUBLE) AS guess, least(max(step) + 1, {K_STREAM}) AS centers, max(step) + 1 <= {K_STREAM} AS alive FROM u{i}" for i, g in enumerate(LADDER)))
def ladder_alive_events(spark: SparkSession, sf_dir: str) -> DataFrame:
    _, states = stream_states(spark, sf_dir, LADDER)
    return rows_frame(spark, [(s.guess, len(s.ids), s.alive) for s in states], "guess double, centers int, alive boolean")


@query(sql="""WITH r AS (SELECT event_id AS id, event_type AS grp, row_number() OVER (PARTITION BY event_type ORDER BY event_id) - 1 AS rank, count(*) OVER (PARTITION BY event_type) AS n FROM events)
SELECT id, grp, CAST(CASE WHEN rank < n // 3 THEN 0 WHEN rank < n // 2 THEN 1 ELSE 2 END AS INTEGER) AS center_ix FROM r""")
def second_pass_ranks_events(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Budgets of a third, up to a half, and the rest of each group, handed out in order by distributed ranks."""
    points = ladder.ordered_chunks(T.fx_stream(spark, sf_dir), 8)
    n = points.groupBy("group").agg(F.count(F.lit(1)).alias("n"))
    third, half = F.floor(F.col("n") / 3), F.floor(F.col("n") / 2)
    quota = n.select("group", F.explode(F.array(F.struct(F.lit(0).alias("c"), third.alias("a")), F.struct(F.lit(1).alias("c"), (half - third).alias("a")), F.struct(F.lit(2).alias("c"), (F.col("n") - half).alias("a")))).alias("q"))
    quota = quota.select("group", F.col("q.c").alias("center_ix"), F.col("q.a").alias("amount"))
    ranked = spread.distributed_rank(points, ["group"], "chunk", "seq", "id")
    return spread.hand_out(ranked, spread.quota_ranges(quota, ["group"]), ["group"]).select("id", F.col("group").alias("grp"), "center_ix")


@query(sql=f"""WITH p AS ({O.BILLING}), r AS (SELECT id, id % 4 AS part, grp, row_number() OVER (PARTITION BY id % 4, grp ORDER BY id) - 1 AS rank, count(*) OVER (PARTITION BY id % 4, grp) AS n FROM p)
SELECT id, CAST(part AS INTEGER) AS part, grp, CAST(CASE WHEN rank < n // 2 THEN 0 ELSE 1 END AS INTEGER) AS center_ix FROM r""")
def quota_spread_customer(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Half of every cell to one center, the rest to another."""
    cell = ["part", "group"]
    points = TR.with_machine(T.fx_billing(spark, sf_dir), 4, F.pmod("id", F.lit(4)))
    n = points.groupBy(*cell).agg(F.count(F.lit(1)).alias("n"))
    half = F.floor(F.col("n") / 2)
    quota = n.select(*cell, F.lit(0).alias("center_ix"), half.alias("amount")).unionAll(n.select(*cell, F.lit(1), F.col("n") - half))
    return spread.hand_out(spread.local_rank(points, cell, "id"), spread.quota_ranges(quota, cell), cell).select("id", "part", F.col("group").alias("grp"), "center_ix")


# --- bounds and measures ---------------------------------------------------------------------------------------------

GROUPED = {
    "billing": (lambda s, d: T.fx_billing(s, d, folded=False), "SELECT c_mktsegment AS g FROM customer"),
    "profiles": (T.fx_profiles, "SELECT o_orderstatus AS g FROM orders"),
    "loans": (T.fx_loans, "SELECT l_returnflag AS g FROM lineitem"),
    "stream": (T.fx_stream, "SELECT event_type AS g FROM events"),
    "docs": (T.fx_docs, "SELECT coalesce(lang, '?') AS g FROM documents"),
}


def bounds_frame(spark: SparkSession, points: DataFrame, delta: float, mode: str) -> DataFrame:
    b = B.from_counts(B.share_counts(points), delta, mode)
    return b.frame(spark).select(F.col("group").alias("grp"), F.round("lower", 9).alias("lower"), F.round("upper", 9).alias("upper"))


for _name, (_points, _sql) in GROUPED.items():
    _p = f"WITH s AS (SELECT g, count(*) / (SELECT count(*) FROM ({_sql})) AS p FROM ({_sql}) GROUP BY g) "
    QUERIES[f"share_bounds_{_name}"] = lambda spark, sf_dir, points=_points: bounds_frame(spark, points(spark, sf_dir), 0.01, "ratio")
    ORACLES[f"share_bounds_{_name}"] = _p + "SELECT g AS grp, round(p * 0.99, 9) AS lower, round(least(1, p / 0.99), 9) AS upper FROM s"
    QUERIES[f"share_bounds_additive_{_name}"] = lambda spark, sf_dir, points=_points: bounds_frame(spark, points(spark, sf_dir), 0.1, "additive")
    ORACLES[f"share_bounds_additive_{_name}"] = _p + "SELECT g AS grp, round(greatest(0, p - 0.1), 9) AS lower, round(least(1, p + 0.1), 9) AS upper FROM s"


def feasible(spark: SparkSession, points: DataFrame) -> DataFrame:
    """Whether bounds that ask for equal shares (-+ 20 %) allow any fair clustering."""
    counts = B.share_counts(points)
    even = 1 / len(counts)
    b = B.Bounds(tuple(sorted(counts)), np.full(len(counts), 0.8 * even), np.full(len(counts), 1.2 * even))
    try:
        B.check_global(b, counts)
        ok = True
    except B.Infeasible:
        ok = False
    return rows_frame(spark, [(ok, len(counts), sum(counts.values()))], "feasible boolean, n_groups int, points long")


for _name, (_points, _sql) in GROUPED.items():
    QUERIES[f"feasible_bounds_{_name}"] = lambda spark, sf_dir, points=_points: feasible(spark, points(spark, sf_dir))
    ORACLES[f"feasible_bounds_{_name}"] = f"""WITH s AS (SELECT g, count(*) AS n FROM ({_sql}) GROUP BY g), t AS (SELECT count(*) AS k, CAST(sum(n) AS BIGINT) AS total FROM s)
SELECT bool_and(n >= 0.8 / k * total AND n <= 1.2 / k * total) AS feasible, CAST(any_value(k) AS INTEGER) AS n_groups, any_value(total) AS points FROM s, t"""


def nearest_of_first(spark: SparkSession, points: DataFrame) -> DataFrame:
    return TR.assign_nearest(points, fixed_centers(points, 5))


_NEAREST = f"""WITH p AS ({O.BILLING}), c AS (SELECT row_number() OVER (ORDER BY id) - 1 AS center_ix, * FROM p WHERE id < 5),
a AS (SELECT id, grp, center_ix FROM (SELECT p.id, p.grp, c.center_ix, row_number() OVER (PARTITION BY p.id ORDER BY {O.gap(O.dims(3), 'p.', 'c.')}, c.center_ix) AS r FROM p, c) WHERE r = 1)"""


@query(sql=_NEAREST + """, s AS (SELECT grp, count(*) / (SELECT count(*) FROM a) AS p FROM a GROUP BY grp), t AS (SELECT center_ix, count(*) AS total FROM a GROUP BY center_ix),
m AS (SELECT t.center_ix, s.grp, t.total, (SELECT count(*) FROM a WHERE a.center_ix = t.center_ix AND a.grp = s.grp) AS amount, s.p FROM t, s)
SELECT CAST(center_ix AS INTEGER) AS center_ix, grp, amount, total, round(greatest(0, p * 0.99 * total - amount, amount - least(1, p / 0.99) * total), 6) AS excess FROM m""")
def violation_nearest_customer(spark: SparkSession, sf_dir: str) -> DataFrame:
    points = T.fx_billing(spark, sf_dir)
    v = result.violations(nearest_of_first(spark, points), B.from_counts(B.share_counts(points)))
    return v.select("center_ix", F.col("group").alias("grp"), "amount", "total", F.round("excess", 6).alias("excess"))


@query(sql=_NEAREST + """, n AS (SELECT center_ix, grp, count(*) AS n FROM a GROUP BY center_ix, grp)
SELECT CAST(center_ix AS INTEGER) AS center_ix, grp, n, round(n / sum(n) OVER (PARTITION BY center_ix), 6) AS share, round(sum(n) OVER (PARTITION BY grp) / (SELECT count(*) FROM a), 6) AS overall FROM n""")
def share_table_customer(spark: SparkSession, sf_dir: str) -> DataFrame:
    points = T.fx_billing(spark, sf_dir)
    return result.share_table(nearest_of_first(spark, points)).select("center_ix", F.col("group").alias("grp"), "n", F.round("share", 6).alias("share"), F.round("overall", 6).alias("overall"))


RADIUS = 300_000


@query(sql=f"""WITH p AS ({O.BILLING}), c AS (SELECT row_number() OVER (ORDER BY id) - 1 AS center_ix, * FROM p WHERE id < 5),
s AS (SELECT p.id, p.grp, coalesce(string_agg(CAST(c.center_ix AS VARCHAR), ',' ORDER BY c.center_ix), '') AS signature FROM p LEFT JOIN c ON {O.gap(O.dims(3), 'p.', 'c.')} <= {RADIUS * RADIUS} GROUP BY p.id, p.grp)
SELECT grp, signature, count(*) AS weight FROM s GROUP BY grp, signature""")
def signature_classes_customer(spark: SparkSession, sf_dir: str) -> DataFrame:
    points = T.fx_billing(spark, sf_dir)
    s = baselines.signatures(points, fixed_centers(points, 5), RADIUS, "euclidean")
    return s.groupBy(F.col("group").alias("grp"), "signature").agg(F.count(F.lit(1)).alias("weight"))


RADII = (100_000, 200_000, 300_000, 500_000)


@query(sql=f"WITH p AS ({O.BILLING}), c AS (SELECT * FROM p WHERE id < 5) SELECT r AS radius, count(*) AS edges FROM p, c, (VALUES {', '.join(f'({r})' for r in RADII)}) v(r) WHERE {O.gap(O.dims(3), 'p.', 'c.')} <= CAST(r AS BIGINT) * r GROUP BY r")
def reach_edges_customer(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Pairs of points and given centers within each radius: the program's variables."""
    points = T.fx_billing(spark, sf_dir)
    centers = F.broadcast(points.where(F.col("id") < 5).select(F.col("vec").alias("cv")))  # five rows
    d2 = points.crossJoin(centers).select(metrics.squared(F.col("vec"), F.col("cv")).alias("d2"))
    return d2.select(F.explode(F.array(*map(F.lit, RADII))).alias("radius"), "d2").where(F.col("d2") <= F.col("radius").cast("double") * F.col("radius")).groupBy("radius").agg(F.count(F.lit(1)).alias("edges"))


@query(sql=f"""WITH RECURSIVE p AS ({O.BILLING}), c AS (SELECT * FROM p WHERE id < 5), e AS (SELECT p.id, c.id AS c FROM p, c WHERE {O.gap(O.dims(3), 'p.', 'c.')} <= 120000::BIGINT * 120000),
n AS (SELECT DISTINCT a.c AS a, b.c AS b FROM e a JOIN e b USING (id)), r AS (SELECT a, b FROM n UNION SELECT r.a, n.b FROM r JOIN n ON r.b = n.a),
l AS (SELECT a AS c, min(b) AS component FROM r GROUP BY a)
SELECT component, grp, count(DISTINCT e.id) AS n FROM e JOIN l USING (c) JOIN p USING (id) GROUP BY component, grp""")
def component_test_customer(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Group counts in the connected parts of the reach graph: each part must be within bounds by itself."""
    points = T.fx_billing(spark, sf_dir)
    got = fixed_centers(points, 5)
    sig = baselines.signatures(points, got, 120_000, "euclidean").where("signature <> ''").groupBy("group", "signature").agg(F.count(F.lit(1)).alias("n")).collect()
    label = list(range(len(got.ids)))  # at most 2^5 signatures of 5 centers
    for _ in label:
        for r in sig:
            own = [int(x) for x in r["signature"].split(",")]
            least = min(label[x] for x in own)
            for x in own:
                label[x] = least
    counts: dict[tuple[int, str], int] = {}
    for r in sig:
        key = (int(got.ids[label[int(r["signature"].split(",")[0])]]), r["group"])
        counts[key] = counts.get(key, 0) + r["n"]
    return rows_frame(spark, [(c, g, n) for (c, g), n in counts.items()], "component long, grp string, n long")


@query(sql=f"""WITH RECURSIVE {O.farthest_first('ff', O.BILLING, 3, 5, 'id % 4')}, last AS (SELECT part, max(step) AS step FROM ff GROUP BY part),
s AS (SELECT DISTINCT f.part, f.rep, f.grp FROM ff f JOIN last USING (part, step))
SELECT count(*) AS summary_rows, 5 * count(*) AS variables, count(*) + 2 * 5 * count(DISTINCT grp) AS program_rows, (SELECT count(*) FROM ff_src) * 5 AS variables_unsummarised FROM s""")
def lp_size_customer(spark: SparkSession, sf_dir: str) -> DataFrame:
    points = T.fx_billing(spark, sf_dir)
    side = TR.partition_centers(TR.with_machine(points, 4, F.pmod("id", F.lit(4))), 5)
    s = summary.summarize(scratch.keep(side, "sidecar"))
    n = points.agg((F.count(F.lit(1)) * 5).alias("variables_unsummarised"))
    return s.agg(F.count(F.lit(1)).alias("summary_rows"), (5 * F.count(F.lit(1))).alias("variables"), (F.count(F.lit(1)) + 10 * F.count_distinct("group")).alias("program_rows")).crossJoin(n)


@query(sql=f"WITH p AS ({O.SUPPLIER}) SELECT CAST(min({O.gap(O.dims(2), 'a.', 'b.')}) AS BIGINT) AS least2, CAST(max({O.gap(O.dims(2), 'a.', 'b.')}) AS BIGINT) AS most2 FROM p a, p b WHERE a.id < b.id AND {O.gap(O.dims(2), 'a.', 'b.')} > 0")
def aspect_ratio_supplier(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Least and largest positive squared distance, exact: nearest pair by a grid, farthest pair by hulls."""
    _, least, most = pairs.extremes(T.supplier_features(spark, sf_dir))
    return rows_frame(spark, [(least, most or None)], "least2 long, most2 long")


# --- whole methods ---------------------------------------------------------------------------------------------------

POINTS = {
    "billing": T.fx_billing,
    "profiles": T.fx_profiles,
    "vectors": T.fx_vectors,
    "loans": T.fx_loans,
    "stream": T.fx_stream,
    "docs": T.fx_docs,
    "turns": T.fx_turns,
    "pages": T.fx_pages,
    "parts": T.fx_parts,
    "skewed_billing": lambda s, d: T.skewed(T.fx_billing(s, d)),
    "skewed_loans": lambda s, d: T.skewed(T.fx_loans(s, d)),
}
TABLE = {"billing": "customer", "profiles": "orders", "vectors": "embeddings", "loans": "lineitem", "stream": "events", "docs": "documents", "turns": "conversations", "pages": "pages", "parts": "part", "skewed_billing": "customer", "skewed_loans": "lineitem"}
METRIC = {"vectors": "angular", "docs": "manhattan", "parts": "chebyshev"}


def ordered(points: DataFrame) -> DataFrame:
    return points if "seq" in points.columns else points.withColumn("seq", F.col("id"))


def run_method(method: str, points: DataFrame, k: int, metric: str = "euclidean", delta: float = 0.1, mode: str = "ratio", **options) -> tuple[result.FairResult, B.Bounds]:
    b = B.from_counts(B.share_counts(points), delta, mode)
    calls = {
        "two_round": lambda: two_round.fair_two_round(points, k, b, metric=metric, **options),
        "two_pass": lambda: two_pass.fair_two_pass(ordered(points), k, b, metric=metric, **options),
        "signature": lambda: baselines.fair_signature_lp(points, k, b, metric=metric, **options),
        "coreset": lambda: baselines.fair_net_coreset(ordered(points), k, b, metric=metric, **options),
        "single": lambda: baselines.fair_single(points, k, b, metric=metric, **options),
        "vanilla_two_round": lambda: baselines.vanilla_two_round(points, k, metric=metric, **options),
        "vanilla_single": lambda: baselines.vanilla_single(points, k, metric=metric, **options),
    }
    return calls[method](), b


def invariants(r: result.FairResult, b: B.Bounds, n_k: int, slack: float = 2.0) -> DataFrame:
    """One row that must hold whatever the program's solution: every id assigned once, at most k clusters, violation below the slack
    (2 for disjoint groups with the flow, 7 with iterative rounding, 4 x overlap + 3 for overlapping groups), the objective within
    the certificate (how far points lie from what stands for them, plus the program's radius), and quotas that add up to all points."""
    m = result.measure(r, b)
    ids = r.assignment.agg(F.count_distinct("id")).first()[0]
    certificate = m["objective"] <= (m["displacement"] + m["radius"]) * (1 + 1e-9) + 1e-9
    return rows_frame(
        r.assignment.sparkSession, [(m["points"], ids, m["unassigned"], m["clusters"] <= n_k, m["max_violation"] < slack, certificate, m["quota_total"] == m["points"])],
        "points long, ids long, unassigned long, clusters_ok boolean, violation_ok boolean, certificate_ok boolean, conserved boolean")


def invariants_sql(table: str) -> str:
    return f"SELECT count(*) AS points, count(*) AS ids, 0::BIGINT AS unassigned, true AS clusters_ok, true AS violation_ok, true AS certificate_ok, true AS conserved FROM {table}"


def _register_methods() -> None:
    for name, points in POINTS.items():
        metric = METRIC.get(name, "euclidean")
        for method in ("two_round", "two_pass"):
            QUERIES[f"fair_{method}_{name}"] = lambda s, d, p=points, m=method, x=metric: run_method(m, p(s, d), 5, x)[0].assignment
            QUERIES[f"fair_{method}_invariants_{name}"] = lambda s, d, p=points, m=method, x=metric: invariants(*run_method(m, p(s, d), 5, x), 5)
            ORACLES[f"fair_{method}_invariants_{name}"] = invariants_sql(TABLE[name])
    for method in ("signature", "coreset", "single"):
        for name in ("billing", "profiles", "stream"):
            if method == "single" and name != "billing":
                continue
            QUERIES[f"fair_{method}_{name}"] = lambda s, d, p=POINTS[name], m=method: run_method(m, p(s, d), 5)[0].assignment
            QUERIES[f"fair_{method}_invariants_{name}"] = lambda s, d, p=POINTS[name], m=method: invariants(*run_method(m, p(s, d), 5), 5)
            ORACLES[f"fair_{method}_invariants_{name}"] = invariants_sql(TABLE[name])
    variants = {
        "two_round_nearest": ("two_round", {"policy": "nearest"}),
        "two_round_iterative": ("two_round", {"rounding": "iterative", "max_lp_vars": 400}),
        "two_round_levels": ("two_round", {"max_lp_vars": 300, "machines": 16}),
        "two_round_one_machine": ("two_round", {"machines": 1}),
        "two_round_splits": ("two_round", {"machines": None}),
        "two_round_finer": ("two_round", {"local_centers": 20}),
        "two_pass_step": ("two_pass", {"search": False, "eps": 1.0}),
        "two_round_cap_only": ("two_round", {"mode": "cap"}),
        "two_round_floor_only": ("two_round", {"mode": "floor"}),
        "two_round_free": ("two_round", {"mode": "free"}),
        "two_round_additive": ("two_round", {"mode": "additive", "delta": 0.05}),
        "two_round_strict": ("two_round", {"delta": 0.01}),
    }
    for name, (method, options) in variants.items():
        slack = 7.0 if "iterative" in name else 2.0
        QUERIES[f"fair_{name}_billing"] = lambda s, d, m=method, o=options: run_method(m, T.fx_billing(s, d), 5, **o)[0].assignment
        QUERIES[f"fair_{name}_invariants_billing"] = lambda s, d, m=method, o=options, x=slack: invariants(*run_method(m, T.fx_billing(s, d), 5, **o), 5, x)
        ORACLES[f"fair_{name}_invariants_billing"] = invariants_sql("customer")


_register_methods()


@query
def vanilla_single_billing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return run_method("vanilla_single", T.fx_billing(spark, sf_dir), 5)[0].assignment


@query(sql=invariants_sql("lineitem"))
def fair_overlap_invariants_loans(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Points in two groups each; iterative rounding, additive slack up to 11 in the published analysis of overlap 2."""
    r, b = run_method("two_round", T.fx_loans2(spark, sf_dir), 4, machines=4, max_lp_vars=600)
    return invariants(r, b, 4, 11.0)


@query(sql=invariants_sql("documents JOIN labels USING (doc_id)"))
def fair_overlap_invariants_docs(spark: SparkSession, sf_dir: str) -> DataFrame:
    r, b = run_method("two_round", T.fx_docs_multi(spark, sf_dir), 4, machines=3, delta=0.3, max_lp_vars=600)
    return invariants(r, b, 4, 15.0)


def weighted_points(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, DataFrame, B.Bounds]:
    """Customers as weighted points, the weight one and the number of the id's last digit; the first four ids as centers."""
    points = scratch.keep(T.fx_billing(spark, sf_dir).withColumn("weight", 1 + F.pmod("id", F.lit(10))), "points")
    centers = fixed_centers(points, 4).frame(spark).select("center_ix", "center_vec")
    counts = {r["group"]: r["n"] for r in points.groupBy("group").agg(F.sum("weight").alias("n")).collect()}
    return points, centers, B.from_counts(counts, 0.1)


def weighted_row(spark: SparkSession, sf_dir: str, **options) -> DataFrame:
    points, centers, b = weighted_points(spark, sf_dir)
    quota, found = weighted.weighted_fair_assign(points, centers, b, **options)
    profile = weighted.assignment_profile(quota)
    lower, upper = dict(zip(b.groups, b.lower)), dict(zip(b.groups, b.upper))
    worst = max(max(lower[r["group"]] * r["total"] - r["amount"], r["amount"] - upper[r["group"]] * r["total"]) for r in profile.collect())  # centers x groups rows
    n, amount, far = quota.agg(F.count_distinct("id"), F.sum("amount"), F.max("distance")).first()
    return rows_frame(spark, [(n, amount, bool(worst < 2), bool(far <= found.radius))], "points long, weight long, violation_ok boolean, within_radius boolean")


for _name, _options in (("", {}), ("_total_distance", {"secondary": "total_distance"})):
    QUERIES[f"weighted_assign{_name}_customer"] = lambda s, d, o=_options: weighted_row(s, d, **o)
    ORACLES[f"weighted_assign{_name}_customer"] = "SELECT count(*) AS points, CAST(sum(1 + c_custkey % 10) AS BIGINT) AS weight, true AS violation_ok, true AS within_radius FROM customer"


@query(sql=_NEAREST + """, q AS (SELECT p.id, p.grp, a.center_ix, 1 + p.id % 10 AS amount FROM a JOIN p USING (id))
SELECT CAST(center_ix AS INTEGER) AS center_ix, grp, CAST(sum(amount) AS BIGINT) AS amount, CAST(sum(sum(amount)) OVER (PARTITION BY center_ix) AS BIGINT) AS total FROM q GROUP BY center_ix, grp""")
def assignment_profile_customer(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The profile of a given quota: every customer's weight to its nearest of five centers."""
    quota = nearest_of_first(spark, T.fx_billing(spark, sf_dir)).withColumn("amount", (1 + F.pmod("id", F.lit(10))).cast("long"))
    return weighted.assignment_profile(quota).select("center_ix", F.col("group").alias("grp"), "amount", "total")


@query(sql=invariants_sql("customer"))
def fair_two_round_guess_invariants_billing(spark: SparkSession, sf_dir: str) -> DataFrame:
    """With a radius known to be enough: the program runs once, at seven times it."""
    points = T.fx_billing(spark, sf_dir)
    far = result.objective(run_method("vanilla_single", points, 5)[0].assignment)
    return invariants(*run_method("two_round", points, 5, guess=far), 5)


@query(sql="SELECT 1::BIGINT AS guesses, true AS covers, true AS steps")
def ladder_aspect_supplier(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The ladder from the least and the largest distance: begins at 0 and half the least one, ends at the largest or above, in even steps."""
    r = aspect_ratio_supplier(spark, sf_dir).first()
    least, most = r["least2"] ** 0.5, r["most2"] ** 0.5
    g = ladder.aspect_ladder(least, most, 0.7)
    ok = g[0] == 0 and g[1] == least / 2 and g[-1] >= most > g[-2]
    return rows_frame(spark, [(1, bool(ok), bool(np.allclose(g[2:] / g[1:-1], 1.1)))], "guesses long, covers boolean, steps boolean")


LAZY = range(20, 26)


@query(sql="WITH RECURSIVE " + ", ".join(O.threshold(f"u{i}", O.EVENTS, 3, str(4 * 1.5 ** (2 * e)), K_STREAM + 1) for i, e in enumerate(LAZY)) + " " + " UNION ALL ".join(
    f"SELECT {e} AS exponent, CASE WHEN max(step) + 1 <= {K_STREAM} THEN max(step) + 1 ELSE 0 END AS centers, max(step) + 1 <= {K_STREAM} AS alive FROM u{i}" for i, e in enumerate(LAZY)))
def ladder_lazy_events(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Guesses that begin when the stream first needs them: bounded batches in order, one look."""
    lazy = ladder.LazyLadder(K_STREAM, 1.5)
    for batch in T.fx_stream(spark, sf_dir).orderBy("seq", "id").select("vec", "group").toArrow().to_batches(1000):
        lazy.update(TR.matrix(batch.column(0)), batch.column(1).to_pylist())
    trivial = lambda e: e > lazy.dead and 2 * lazy.guess(e) >= lazy.far
    return rows_frame(spark, [(e, len(lazy.open[e][0]) if e in lazy.open else int(trivial(e)), e in lazy.open or trivial(e)) for e in LAZY], "exponent int, centers int, alive boolean")


# --- experiment workloads --------------------------------------------------------------------------------------------

BENCH = "workload string, data string, method string, k int, machines int, status string, objective double, normalised double, max_violation double, lp_variables long, programs int, levels int, rows_up long, seconds_centers double, seconds_program double, seconds_spread double, seconds_total double, peak_items long"


def bench_row(workload: str, data: str, method: str, points: DataFrame, k: int, vanilla: float | None, machines: int = 10, **options) -> tuple:
    if method in ("two_round", "vanilla_two_round"):
        options["machines"] = machines
    began = time.perf_counter()
    try:
        r, b = run_method(method, points, k, METRIC.get(data, "euclidean"), **options)
        m = result.measure(r, b, vanilla)
    except baselines.DidNotFinish:
        return (workload, data, method, k, machines, "did not finish", *[None] * 10, time.perf_counter() - began, None)
    num = lambda c, f: f(m[c]) if m.get(c) is not None else None
    return (workload, data, method, k, machines, "finished", m["objective"], num("normalised", float), num("max_violation", float), num("lp_variables", int), num("programs", int), num("levels", int),
            num("rows_up", int), num("seconds_centers", float), num("seconds_program", float), num("seconds_spread", float), time.perf_counter() - began, num("peak_items", int))


def sweep(spark: SparkSession, sf_dir: str, workload: str, data: list[str], methods: list[str], ks: list[int], machines: list[int] = (10,), times: int = 1, **options) -> DataFrame:
    rows = []
    for name in data:
        points = scratch.keep(POINTS[name](spark, sf_dir) if times == 1 else T.fx_loans(spark, sf_dir, times), name)
        n = points.count()
        for k in [k for k in ks if k < n / 4]:
            v, _ = run_method("vanilla_single", points, k, METRIC.get(name, "euclidean"))
            vanilla = result.objective(v.assignment)
            rows += [bench_row(workload, name, m, points, k, vanilla, x, **(options if m in ("two_round", "two_pass") else {k_: v_ for k_, v_ in options.items() if k_ == "delta"})) for m in methods for x in machines]
    return rows_frame(spark, rows, BENCH)


@query
def bench_quality_two_round(spark: SparkSession, sf_dir: str) -> DataFrame:
    return sweep(spark, sf_dir, "quality", ["billing", "profiles"], ["vanilla_two_round", "two_round", "signature"], [5, 10])


@query
def bench_time_two_round(spark: SparkSession, sf_dir: str) -> DataFrame:
    return sweep(spark, sf_dir, "time", ["billing"], ["vanilla_two_round", "two_round", "signature", "single"], [10, 20])


@query
def bench_machines(spark: SparkSession, sf_dir: str) -> DataFrame:
    return sweep(spark, sf_dir, "machines", ["billing"], ["two_round"], [10], [5, 10, 20], max_lp_vars=10**9)


@query
def bench_quality_two_pass(spark: SparkSession, sf_dir: str) -> DataFrame:
    return sweep(spark, sf_dir, "stream quality", ["stream"], ["two_pass", "two_round", "coreset"], [5, 10])


@query
def bench_time_two_pass(spark: SparkSession, sf_dir: str) -> DataFrame:
    return sweep(spark, sf_dir, "stream time", ["stream"], ["two_pass", "vanilla_single"], [5, 10])


@query
def bench_lp_growth(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The program over all points of growing samples against the program over summaries."""
    rows = []
    for n in (200, 500, 1000):
        points = scratch.keep(T.fx_profiles(spark, sf_dir).where(F.pmod(F.xxhash64("id"), F.lit(10**6)) < F.lit(0) + n * 60).orderBy("id").limit(n), "sample")
        for method in ("single", "two_round"):
            rows.append(bench_row(f"growth {n}", "profiles", method, points, 10, None))
    return rows_frame(spark, rows, BENCH)


@query
def share_audit_vanilla(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Largest gap between a cluster's share of a group and the overall share, without fairness."""
    out = None
    for name in ("billing", "stream", "skewed_billing"):
        points = POINTS[name](spark, sf_dir)
        for method in ("vanilla_single", "vanilla_two_round"):
            r, _ = run_method(method, points, 5)
            part = result.share_table(r.assignment).agg(F.max(F.abs("gap")).alias("largest_gap"), F.avg(F.abs("gap")).alias("mean_gap")).select(F.lit(name).alias("data"), F.lit(method).alias("method"), "largest_gap", "mean_gap")
            out = part if out is None else out.unionAll(part)
    return out


@query
def bench_scale(spark: SparkSession, sf_dir: str) -> DataFrame:
    return sweep(spark, sf_dir, "scale", ["loans"], ["vanilla_two_round", "two_round"], [10])


@query
def bench_levels(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The same instance with programs capped lower and lower: more levels, larger proven factor."""
    points = scratch.keep(T.fx_profiles(spark, sf_dir), "profiles")
    rows = [bench_row(f"levels, at most {cap} variables", "profiles", "two_round", points, 10, None, 20, max_lp_vars=cap) for cap in (50_000, 2_000, 800)]
    return rows_frame(spark, rows, BENCH)


@query
def bench_eps(spark: SparkSession, sf_dir: str) -> DataFrame:
    points = scratch.keep(T.fx_stream(spark, sf_dir), "stream")
    return rows_frame(spark, [bench_row(f"eps {e}", "stream", "two_pass", points, 5, None, eps=e) for e in (0.25, 0.5, 1.0)], BENCH)


@query
def bench_stability(spark: SparkSession, sf_dir: str) -> DataFrame:
    """How much the normalised objective moves with the number of machines."""
    rows = sweep(spark, sf_dir, "machines", ["billing"], ["two_round"], [10], [5, 10, 20, 50], max_lp_vars=10**9)
    return rows.groupBy("data", "k").agg(F.count(F.lit(1)).alias("runs"), F.avg("normalised").alias("mean_normalised"), F.stddev("normalised").alias("deviation"))


@query
def bench_speedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Seconds of the reach-signature program over seconds of the two-round method, same data and k."""
    rows = sweep(spark, sf_dir, "time", ["billing", "profiles"], ["two_round", "signature"], [10])
    took = lambda m: F.max(F.when(F.col("method") == m, F.col("seconds_total")))
    return rows.groupBy("data", "k").agg(took("signature").alias("signature"), took("two_round").alias("two_round")).withColumn("speed_up", F.col("signature") / F.col("two_round"))


#: The whole grid of the experiments (the registered queries above are its small corner): what `bench.py --workloads` runs.
ALL_K = [5, 10, 20, 50, 100]
GRID = [
    ("W1-W2", ["billing", "vectors", "profiles"], ["vanilla_single", "vanilla_two_round", "two_round", "signature", "single"], ALL_K, [10], {}),
    ("W1-W2 W8", ["loans"], ["vanilla_single", "vanilla_two_round", "two_round", "signature", "single"], [10, 50], [10], {}),
    ("W3 W10", ["billing"], ["two_round"], [50], [5, 10, 20, 50], {"max_lp_vars": 10**9}),
    ("W4-W5", ["stream"], ["vanilla_single", "two_pass", "two_round", "coreset"], ALL_K, [10], {}),
    ("W8 x10", ["loans"], ["vanilla_single", "vanilla_two_round", "two_round"], [10], [10], {"times": 10}),
    ("W11", ["profiles"], ["two_round"], [100], [10], {}),
    *((f"W13 eps {e}", ["stream"], ["two_pass"], [10], [10], {"eps": e}) for e in (0.1, 0.25, 0.5, 1.0)),
]


def workloads(spark: SparkSession, sf_dir: str, only: str = ""):
    """Rows (dicts of BENCH) of the whole grid, data set by data set, at the reference's fairness parameter 0.01."""
    for name, data, methods, ks, machines, options in GRID:
        if only in name:
            for one in data:
                for k in ks:
                    for row in sweep(spark, sf_dir, name, [one], methods, [k], machines, delta=0.01, **options).collect():
                        yield row.asDict()


@query
def bench_local_centers(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Finer summaries: 1, 2, 4 and 8 times k local centers."""
    points = scratch.keep(T.fx_billing(spark, sf_dir), "billing")
    vanilla = result.objective(run_method("vanilla_single", points, 10)[0].assignment)
    return rows_frame(spark, [bench_row(f"{x} k local centers", "billing", "two_round", points, 10, vanilla, local_centers=10 * x, max_lp_vars=400_000) for x in (1, 2, 4, 8)], BENCH)


@query
def bench_bounds(spark: SparkSession, sf_dir: str) -> DataFrame:
    """What each side of the bounds costs: free, cap only, floor only, both."""
    points = scratch.keep(T.skewed(T.fx_billing(spark, sf_dir)), "skewed")
    return rows_frame(spark, [bench_row(f"bounds {m}", "skewed_billing", "two_round", points, 5, None, mode=m) for m in ("free", "cap", "floor", "ratio")], BENCH)


def method_report(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Communication, rounds, space and certified factor of both methods on one instance."""
    rows = []
    for method in ("two_round", "two_pass"):
        r, b = run_method(method, T.fx_stream(spark, sf_dir), 5)
        m = result.measure(r, b)
        certified = m["objective"] / m["lower_bound"] if m.get("lower_bound") else None
        rows.append((method, m["objective"], m["max_violation"], m.get("rows_up"), m.get("rows_down"), m.get("rounds"), m.get("space_cells"), certified))
    return rows_frame(spark, rows, "method string, objective double, max_violation double, rows_up long, rows_down long, rounds int, space_cells long, certified_factor double")


QUERIES["method_report"] = method_report
