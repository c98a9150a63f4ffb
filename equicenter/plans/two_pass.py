"""The two-pass streaming method on an ordered table: a ladder of guesses, one small program per guess, budgets handed out in order."""

from __future__ import annotations

import time

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from equicenter.functions import bounds as B
from equicenter.functions.metrics import block
from equicenter.lp.assign import Assigned, assign
from equicenter.lp.fair import Weighted
from equicenter.operators import ladder, spread
from equicenter.operators.traversal import Centers, farthest_first, farthest_first_block, with_nearest
from equicenter.plans import scratch
from equicenter.plans.result import FairResult
from equicenter.plans.two_round import nothing, validate, with_distance


def data_ladder(points: DataFrame, k: int, eps: float, metric: str, prefix: int = 5000) -> np.ndarray:
    """Guesses between half the traversal radius of a prefix of the stream (a lower bound on the optimum of all points) and
    the largest distance from its first point (an upper bound on the radius of any cluster around input points is twice that).

    A prefix of too few places gives no bound: then the traversal of all points does, and where these have k places at most, the
    optimum is 0 or at least the least distance between two of them."""
    head = points.orderBy("seq", "id").limit(prefix).select("id", "vec").collect()
    if not head:
        return np.array([0.0])
    x = np.array([r["vec"] for r in head], float)
    radii = farthest_first_block(x, k, metric, np.array([r["id"] for r in head])).radii
    low = radii[-1] / 2 if len(radii) >= k else 0.0
    far = with_nearest(points, x[:1], metric).agg(F.max("distance")).first()[0]
    if low <= 0:
        c = farthest_first(points, k, metric)
        if c.radius > 0:
            low = c.radius / 2
        else:
            apart = block(metric, c.vec, c.vec)
            least = float(apart[apart > 0].min(initial=np.inf))
            return np.append(0.0, ladder.guess_ladder(least, 2 * far, eps)) if far > 0 else np.array([0.0])
    return ladder.guess_ladder(low, max(2 * far, low), eps)


def program_of(state: ladder.State, counts: list, bounds: B.Bounds, metric: str) -> tuple[Weighted, list[tuple[int, str]]]:
    """The guess's centers as weighted copies of themselves, one per group counted there."""
    own = sorted((r["rep_ix"], r["group"], r["weight"]) for r in counts)
    vec = np.array(state.vec, float)
    between = block(metric, vec, vec)
    rows = [r for r, _, _ in own]
    return Weighted(between[rows], bounds.member([g for _, g, _ in own]), np.array([n for *_, n in own], np.int64), bounds.lower, bounds.upper), [(r, g) for r, g, _ in own]


def choose_guess(states: list[ladder.State], counts: dict[int, list], bounds: B.Bounds, metric: str, rounding: str = "flow", search: bool = False) -> tuple[int, Assigned, list]:
    """The smallest alive guess whose program works at 5 x guess. (A guess at or above the fair optimum always passes.)"""
    for i, s in enumerate(states):
        if not s.alive:
            continue
        p, cells = program_of(s, counts.get(i, []), bounds, metric)
        found = assign(p, 5 * s.guess, rounding)
        if found:
            return i, (assign(p, None, rounding) if search else found), cells
    raise B.Infeasible("no guess of the ladder works")


def fair_two_pass(
    points: DataFrame, k: int, bounds: B.Bounds | None = None, *, eps: float = 0.5, metric: str = "euclidean", delta: float = 0.01,
    guesses: np.ndarray | None = None, rounding: str = "flow", chunks: int | None = None, search: bool = True,
) -> FairResult:
    """At most `k` centers within 7 + eps of the fair optimum. points: id, vec, group, seq (order of the stream, both passes).

    `search`: use the smallest radius at which the chosen guess's program works, which never is larger than 5 x guess."""
    clock = [time.perf_counter()]
    spark = points.sparkSession
    n, _ = validate(points, k, True)
    if not n:
        return nothing(points, "two_pass", k)
    shares = B.share_counts(points)
    bounds = bounds or B.from_counts(shares, delta)
    B.check_global(bounds, shares)
    if chunks is None:
        chunks = max(2 * spark.sparkContext.defaultParallelism, n // 1_000_000)
    chunked = ladder.ordered_chunks(points, chunks)
    tries = data_ladder(chunked, k, eps, metric) if guesses is None else np.asarray(guesses, float)
    states, rounds = ladder.threshold_pass(chunked, tries, k, metric)
    counts: dict[int, list] = {}
    for r in ladder.profiles(chunked, states, metric).collect():  # guesses x k x groups at most
        counts.setdefault(r["guess_ix"], []).append(r)
    clock.append(time.perf_counter())
    i, found, cells = choose_guess(states, counts, bounds, metric, rounding, search)
    clock.append(time.perf_counter())
    s = states[i]
    u, c = np.nonzero(found.amount)
    quota = spark.createDataFrame([(cells[a][0], cells[a][1], int(b), int(found.amount[a, b])) for a, b in zip(u, c)], "rep_ix int, group string, center_ix int, amount long")
    cell = ["rep_ix", "group"]
    ranked = spread.distributed_rank(ladder.with_earliest(chunked, s, metric), cell, "chunk", "seq", "id")
    given = spread.hand_out(ranked, spread.quota_ranges(quota, cell), cell)
    centers = Centers(np.array(s.ids), np.array(s.vec, float), 2 * s.guess)
    assignment = scratch.keep(with_distance(given, centers, metric), "assignment")
    clock.append(time.perf_counter())
    alive = [x for x in states if x.alive]
    report = {
        "method": "two_pass", "k": k, "eps": eps, "guess": s.guess, "guesses": len(tries), "alive": len(alive), "radius": found.radius, "displacement": 2 * s.guess, "quota_total": int(found.amount.sum()), "rounds": rounds, "passes": 2,
        "programs": found.report.programs, "lp_variables": found.report.variables, "lp_rows": found.report.rows,
        "space_cells": sum(len(x.ids) for x in alive) + sum(map(len, counts.values())), "seconds_centers": clock[1] - clock[0],
        "seconds_program": clock[2] - clock[1], "seconds_spread": clock[3] - clock[2],
    }
    return FairResult(centers, assignment, report)
