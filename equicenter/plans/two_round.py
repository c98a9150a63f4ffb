"""The two-round distributed method: local traversals, group-aware summaries, one small program, quotas back to the points."""

from __future__ import annotations

import time

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from equicenter.functions import bounds as B
from equicenter.functions.metrics import block
from equicenter.lp.assign import assign
from equicenter.lp.fair import Weighted
from equicenter.operators import spread, summary
from equicenter.operators.traversal import Centers, farthest_first_block, partition_centers, split_centers, with_machine
from equicenter.plans import scratch
from equicenter.plans.result import FairResult

CELL = ["part", "rep_ix", "group"]


def coordinator_centers(g: summary.Gathered, k: int, metric: str) -> Centers:
    """Traversal over the distinct places of a gathered summary; weights play no part."""
    _, first = np.unique(g.rep_id, return_index=True)
    t = farthest_first_block(g.vec[first], k, metric, g.rep_id[first])
    at = first[t.picked]
    return Centers(g.rep_id[at], g.vec[at], float(t.radii[-1]), t.radii)


def validate(points: DataFrame, k: int, ordered: bool = False) -> tuple[int, int]:
    """(points, dimensions). Null ids, groups or positions in the stream, nulls or NaN in coordinates, differing dimensions, repeated
    ids, fewer than one center: an error, not a wrong answer. An empty table is no error."""
    if k < 1:
        raise ValueError(f"{k} centers")
    bad = F.col("id").isNull() | F.col("group").isNull() | F.col("vec").isNull() | F.exists("vec", lambda x: x.isNull() | F.isnan(x))
    if ordered:
        bad = bad | F.col("seq").isNull()
    n, ids, broken, low, high = points.agg(
        F.count(F.lit(1)), F.count_distinct("id"), F.count_if(bad), F.min(F.size("vec")), F.max(F.size("vec"))).first()
    if broken or low != high:
        raise ValueError(f"{broken} rows with nulls or NaN, dimensions {low} to {high}")
    if ids != n:
        raise ValueError(f"{n - ids} ids are repeated")
    return n, low or 0


ASSIGNMENT = "id long, group string, center_ix int, distance double"


def nothing(points: DataFrame, method: str, k: int) -> FairResult:
    """The result of an empty table: no center, no row."""
    return FairResult(Centers(np.empty(0, np.int64), np.empty((0, 0)), 0.0, np.empty(0)), points.sparkSession.createDataFrame([], ASSIGNMENT), {"method": method, "k": k, "radius": 0.0, "displacement": 0.0, "quota_total": 0})


def machines_for(n: int, dims: int, k: int, groups: int, max_lp_vars: int = 50_000, machine_bytes: int = 256 << 20) -> int:
    """How many logical machines: about sqrt(n / (k x groups)) balances a machine's points with the coordinator's summary, no more than
    one program holds without another level; but so many that a machine's points and the traversal's arrays stay within `machine_bytes`."""
    balanced = min(round((n / (k * max(1, groups))) ** 0.5), max_lp_vars // (k * k * max(1, groups)))
    return max(1, balanced, -(-n * (4 * 8 * dims + 128) // machine_bytes))


def weighted(g: summary.Gathered, centers: Centers, bounds: B.Bounds, metric: str) -> Weighted:
    return Weighted(block(metric, g.vec, centers.vec), bounds.member(g.group), g.weight, bounds.lower, bounds.upper)


def fair_two_round(
    points: DataFrame, k: int, bounds: B.Bounds | None = None, *, machines: int | str | None = "auto", metric: str = "euclidean", delta: float = 0.01,
    guess: float | None = None, rounding: str = "flow", policy: str = "arrival", max_lp_vars: int = 50_000, part: Column | None = None, local_centers: int | None = None,
) -> FairResult:
    """At most `k` centers, every cluster's group shares within bounds up to an additive slack below two points.

    points: id, vec, group (several groups of a point joined by "+"). `machines`: logical machines, by id hash, one shuffle; "auto": as
    `machines_for` says; None: the input's own splits, no shuffle. `guess`: a radius known to be at least the fair
    optimum, the program then runs at 7 times it; None searches the smallest radius that works. `policy`: which points of a
    cell go to the first center, by `arrival` (id) or `nearest` (distance to the local center). `local_centers`: more than k local
    centers per machine give a finer summary, hence smaller distances, for a larger program; every bound holds as with k. Within 9 times the fair
    optimum; with R summary levels added, 6R + 3 in place of 9 (R counts all levels)."""
    clock = {"began": time.perf_counter()}
    spark = points.sparkSession
    local_k = max(k, local_centers or k)
    n, dims = validate(points, k)
    if not n:
        return nothing(points, "two_round", k)
    counts = B.share_counts(points)
    if machines == "auto":
        machines = machines_for(n, dims, k, len(counts), max_lp_vars)
    bounds = bounds or B.from_counts(counts, delta)
    B.check_global(bounds, counts)
    local = split_centers(points, local_k, metric) if machines is None else partition_centers(with_machine(points, machines, part), local_k, metric)
    sidecar = scratch.keep(local, "sidecar")
    bottom = scratch.keep(summary.summarize(sidecar), "summary")
    tree = summary.levels(bottom, k, metric, max_lp_vars, local_k)
    g = summary.gather(tree[-1].summary)
    centers = coordinator_centers(g, k, metric)
    clock["centers"] = time.perf_counter()
    p = weighted(g, centers, bounds, metric)
    found = assign(p, None if guess is None else 7 * guess, rounding)
    if found is None:
        raise B.Infeasible(f"the guess {guess} is below the fair optimum")
    clock["program"] = time.perf_counter()
    u, c = np.nonzero(found.amount)
    quota = spark.createDataFrame(
        [(int(g.part[i]), int(g.rep_ix[i]), g.group[i], int(j), int(found.amount[i, j])) for i, j in zip(u, c)],
        "part int, rep_ix int, group string, center_ix int, amount long")
    for level, below in zip(tree[:0:-1], tree[-2::-1]):
        quota = scratch.keep(spread.descend(quota, level.parents, below.summary), "quota")
    rank = F.col("near_rank" if policy == "nearest" else "rank").alias("rank")
    ranked = sidecar.select("part", "rep_ix", "group", "id", "vec", rank)  # ranked where the machine's points were together
    given = spread.hand_out(ranked, spread.quota_ranges(quota, CELL), CELL)
    assignment = scratch.keep(with_distance(given, centers, metric), "assignment")
    clock["spread"] = time.perf_counter()
    rows_up = int(bottom.count())
    moved = float(sidecar.agg(F.max("rep_dist")).first()[0]) + sum(level.displacement for level in tree)
    largest = int(sidecar.groupBy("part").agg(F.count(F.lit(1)).alias("n")).agg(F.max("n")).first()[0])
    report = {
        "method": "two_round", "k": k, "machines": machines, "levels": len(tree), "radius": found.radius, "lower_bound": centers.radius / 2 if len(centers.ids) == k else 0.0,
        "programs": found.report.programs, "lp_variables": found.report.variables, "lp_rows": found.report.rows, "lp_merged_variables": found.report.merged_variables,
        "rows_up": rows_up, "rows_down": len(u), "peak_items": max(largest, len(g.weight)), "displacement": moved, "quota_total": int(found.amount.sum()), "rounds": 2 + 2 * (len(tree) - 1), "factor": 3 + 6 * len(tree),
        "seconds_centers": clock["centers"] - clock["began"], "seconds_program": clock["program"] - clock["centers"], "seconds_spread": clock["spread"] - clock["program"],
    }
    return FairResult(centers, assignment, report)


def with_distance(given: DataFrame, centers: Centers, metric: str) -> DataFrame:
    """(id, vec, group, center_ix) -> id, group, center_ix, distance to that center; k centers are broadcast."""
    import pyarrow as pa

    vec = given.sparkSession.sparkContext.broadcast(centers.vec)

    def run(batches):
        from equicenter.operators.traversal import matrix

        for batch in batches:
            x, ix = matrix(batch.column(1)), batch.column(3).to_numpy()
            d = np.zeros(len(ix))
            for c in np.unique(ix):
                rows = ix == c
                d[rows] = block(metric, x[rows], vec.value[[c]])[:, 0]
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(2), batch.column(3), pa.array(d)], names=["id", "group", "center_ix", "distance"])

    return given.select("id", "vec", "group", "center_ix").mapInArrow(run, "id long, group string, center_ix int, distance double")
