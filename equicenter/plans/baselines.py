"""What the two methods are compared with."""

from __future__ import annotations

import time
from itertools import combinations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from equicenter.functions import bounds as B
from equicenter.functions.metrics import block
from equicenter.lp.assign import assign
from equicenter.lp.fair import Weighted, smallest_radius
from equicenter.operators import classes, ladder, spread, summary
from equicenter.operators.traversal import Centers, assign_nearest, farthest_first, farthest_first_block, matrix, partition_centers, with_machine, with_nearest
from equicenter.plans import scratch
from equicenter.plans.result import FairResult
from equicenter.plans.two_round import coordinator_centers, nothing, validate, with_distance


class DidNotFinish(RuntimeError):
    """The method's program would exceed the given size."""


def vanilla_single(points: DataFrame, k: int, metric: str = "euclidean") -> FairResult:
    """The unfair traversal on all points: factor 2, the reference of all normalised objectives."""
    began = time.perf_counter()
    if not validate(points, k)[0]:
        return nothing(points, "vanilla_single", k)
    centers = farthest_first(points, k, metric)
    return FairResult(centers, assign_nearest(points, centers, metric), {"method": "vanilla_single", "k": k, "seconds_centers": time.perf_counter() - began, "radius": centers.radius})


def vanilla_two_round(points: DataFrame, k: int, *, machines: int = 10, metric: str = "euclidean", part=None) -> FairResult:
    """Local traversals, then one over their centers, then nearest centers: unfair, factor 4."""
    began = time.perf_counter()
    if not validate(points, k)[0]:
        return nothing(points, "vanilla_two_round", k)
    sidecar = partition_centers(with_machine(points, machines, part), k, metric)
    local = scratch.keep(sidecar.where("is_center").withColumn("weight", F.lit(1).cast("long")).select("part", "rep_ix", F.col("id").alias("rep_id"), "vec", "group", "weight"), "centers")
    centers = coordinator_centers(summary.gather(local), k, metric)
    return FairResult(centers, assign_nearest(points, centers, metric), {"method": "vanilla_two_round", "k": k, "machines": machines, "seconds_centers": time.perf_counter() - began})


def fair_single(points: DataFrame, k: int, bounds: B.Bounds, *, metric: str = "euclidean", max_vars: int = 2_000_000, max_merged: int = 200_000, rounding: str = "flow") -> FairResult:
    """Traversal and one program over all points. Up to `max_vars` of its n x k variables everything is on one machine; above, points
    of equal group and reach are merged where they lie, which leaves radius and bounds as they are, and only more than `max_merged`
    (or `max_vars`) merged variables are too many."""
    points = scratch.keep(points.select("id", "vec", "group"), "points")
    n, _ = validate(points, k)
    if not n:
        return nothing(points, "fair_single", k)
    began = time.perf_counter()
    centers = farthest_first(points, k, metric)
    if n * k > max_vars:
        middle = time.perf_counter()
        try:
            quota, found = classes.fair_assign(points.withColumn("weight", F.lit(1)), centers.vec, bounds, metric=metric, rounding=rounding, max_vars=min(max_vars, max_merged))
        except classes.TooLarge as large:
            raise DidNotFinish(str(large)) from large
        return FairResult(centers, quota.select("id", "group", "center_ix", "distance"), {
            "method": "fair_single", "k": k, "radius": found.radius, "displacement": 0.0, "quota_total": int(found.amount.sum()), "programs": found.report.programs, "lp_variables": found.report.variables,
            "lp_rows": found.report.rows, "seconds_centers": middle - began, "seconds_program": time.perf_counter() - middle})
    t = points.select("id", "vec", "group").orderBy("id").toArrow()  # guarded above
    groups = t["group"].to_pylist()
    p = Weighted(block(metric, matrix(t["vec"]), centers.vec), bounds.member(groups), np.ones(n, np.int64), bounds.lower, bounds.upper)
    middle = time.perf_counter()
    found = assign(p, None, rounding)
    to = found.amount.argmax(1)
    frame = points.sparkSession.createDataFrame(
        [(int(i), g, int(c), float(p.dist[r, c])) for r, (i, g, c) in enumerate(zip(t["id"].to_pylist(), groups, to))], "id long, group string, center_ix int, distance double")
    return FairResult(centers, frame, {"method": "fair_single", "k": k, "radius": found.radius, "displacement": 0.0, "quota_total": int(found.amount.sum()), "programs": found.report.programs, "lp_variables": found.report.variables,
                                       "lp_rows": found.report.rows, "seconds_centers": middle - began, "seconds_program": time.perf_counter() - middle})


def signatures(points: DataFrame, centers: Centers, radius: float, metric: str) -> DataFrame:
    """Adds `signature`: the centers within the radius, as a sorted list in text. Points of equal group and signature are interchangeable."""
    import pyarrow as pa

    vec = points.sparkSession.sparkContext.broadcast(centers.vec)

    def run(batches):
        for batch in batches:
            near = block(metric, matrix(batch.column(1)), vec.value) <= radius
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array([",".join(map(str, np.flatnonzero(r))) for r in near])], names=["id", "vec", "group", "signature"])

    return points.select("id", "vec", "group").mapInArrow(run, "id long, vec array<double>, group string, signature string")


def fair_signature_lp(points: DataFrame, k: int, bounds: B.Bounds, *, metric: str = "euclidean", max_vars: int = 200_000, rounding: str = "flow") -> FairResult:
    """The earlier two-step method: traversal centers, then a program with one point class per group and set of reachable centers,
    min(2^(k-1), n) classes at most. Each probe of the radius is one aggregation; the radius is the smallest up to one part in a
    thousand."""
    began = time.perf_counter()
    if not validate(points, k)[0]:
        return nothing(points, "fair_signature_lp", k)
    centers = farthest_first(points, k, metric)
    points = scratch.keep(with_nearest(points, centers.vec, metric).drop("center_ix"), "points")
    distances = block(metric, centers.vec, centers.vec)
    low = float(points.agg(F.max("distance")).first()[0])
    high = low + float(distances.max(initial=0))  # everything within one center's reach
    middle = time.perf_counter()
    best, tries, variables = None, 0, 0
    while best is None or (high - low > 1e-3 * high and tries < 24):
        radius = high if best is None else (low + high) / 2
        cells = signatures(points, centers, radius, metric).groupBy("group", "signature").agg(F.count(F.lit(1)).alias("weight")).orderBy("group", "signature").collect()
        if len(cells) * k > max_vars:
            raise DidNotFinish(f"{len(cells)} x {k} variables, over {max_vars}")
        tries, variables = tries + 1, max(variables, len(cells) * k)
        dist = np.full((len(cells), len(centers.ids)), 2.0)
        for row, c in zip(dist, cells):
            row[[int(x) for x in c["signature"].split(",") if x]] = 1.0
        p = Weighted(dist, bounds.member([c["group"] for c in cells]), np.array([c["weight"] for c in cells], np.int64), bounds.lower, bounds.upper)
        found = assign(p, 1.0, rounding)
        if found:
            best, high = (radius, found, cells), radius
        elif best is None:
            raise B.Infeasible("not even with every center in reach")
        else:
            low = radius
    radius, found, cells = best
    last = time.perf_counter()
    u, c = np.nonzero(found.amount)
    quota = points.sparkSession.createDataFrame([(cells[a]["group"], cells[a]["signature"], int(b), int(found.amount[a, b])) for a, b in zip(u, c)], "group string, signature string, center_ix int, amount long")
    cell = ["group", "signature"]
    chunked = signatures(points, centers, radius, metric).withColumn("chunk", F.pmod(F.xxhash64("id"), F.lit(64)).cast("int"))
    given = spread.hand_out(spread.distributed_rank(chunked, cell, "chunk", "id"), spread.quota_ranges(quota, cell), cell)
    assignment = scratch.keep(with_distance(given, centers, metric), "assignment")
    return FairResult(centers, assignment, {"method": "fair_signature_lp", "k": k, "radius": radius, "displacement": 0.0, "quota_total": int(found.amount.sum()), "programs": tries, "lp_variables": variables, "classes": len(cells),
                                            "seconds_centers": middle - began, "seconds_program": last - middle, "seconds_spread": time.perf_counter() - last})


def fair_net_coreset(points: DataFrame, k: int, bounds: B.Bounds, *, eps: float = 0.5, metric: str = "euclidean", max_net: int = 4000, rounding: str = "flow") -> FairResult:
    """The coreset streaming baseline: a net of radius eps x (a lower bound) with group counts, traversal and program on the net."""
    began = time.perf_counter()
    spark = points.sparkSession
    if "seq" not in points.columns:
        points = points.withColumn("seq", F.col("id"))
    if not validate(points, k, True)[0]:
        return nothing(points, "fair_net_coreset", k)
    rough = vanilla_two_round(points, k, metric=metric).centers
    chunked = ladder.ordered_chunks(points, 2 * spark.sparkContext.defaultParallelism)
    states, rounds = ladder.threshold_pass(chunked, np.array([eps * rough.radius / 8]), max_net, metric)
    net = states[0]
    if not net.alive:
        raise DidNotFinish(f"the net has more than {max_net} points")
    counts = sorted((r["rep_ix"], r["group"], r["weight"]) for r in ladder.profiles(chunked, states, metric).collect())
    vec = np.array(net.vec, float)
    t = farthest_first_block(vec, k, metric, np.array(net.ids))
    centers = Centers(np.array(net.ids)[t.picked], vec[t.picked], float(t.radii[-1]))
    rows = [r for r, _, _ in counts]
    p = Weighted(block(metric, vec[rows], centers.vec), bounds.member([g for _, g, _ in counts]), np.array([n for *_, n in counts], np.int64), bounds.lower, bounds.upper)
    middle = time.perf_counter()
    found = assign(p, None, rounding)
    last = time.perf_counter()
    u, c = np.nonzero(found.amount)
    quota = spark.createDataFrame([(counts[a][0], counts[a][1], int(b), int(found.amount[a, b])) for a, b in zip(u, c)], "rep_ix int, group string, center_ix int, amount long")
    cell = ["rep_ix", "group"]
    ranked = spread.distributed_rank(ladder.with_earliest(chunked, net, metric), cell, "chunk", "seq", "id")
    assignment = scratch.keep(with_distance(spread.hand_out(ranked, spread.quota_ranges(quota, cell), cell), centers, metric), "assignment")
    return FairResult(centers, assignment, {"method": "fair_net_coreset", "k": k, "radius": found.radius, "displacement": 2 * net.guess, "quota_total": int(found.amount.sum()), "net": len(vec), "rounds": rounds, "programs": found.report.programs,
                                            "lp_variables": found.report.variables, "seconds_centers": middle - began, "seconds_program": last - middle, "seconds_spread": time.perf_counter() - last})


def brute_force(x: np.ndarray, groups: list[str], k: int, bounds: B.Bounds, metric: str = "euclidean") -> tuple[float, float]:
    """(unfair optimum, fair optimum) of a handful of points by trying all center sets; the fair one with fractional amounts."""
    d, member, best = block(metric, x, x), bounds.member(groups), [np.inf, np.inf]
    for size in range(1, k + 1):
        for centers in combinations(range(len(x)), size):
            own = d[:, centers]
            best[0] = min(best[0], own.min(1).max())
            if own.min(1).max() < best[1]:
                p = Weighted(own, member, np.ones(len(x), np.int64), bounds.lower, bounds.upper)
                try:
                    best[1] = min(best[1], smallest_radius(p)[0])
                except B.Infeasible:
                    pass
    return tuple(best)
