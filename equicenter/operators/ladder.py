"""Threshold passes over an ordered stream for a ladder of radius guesses, exact and in parallel.

In stream order, a point farther than 2 x guess from all centers so far opens a center; others count at the earliest
center within 2 x guess. A guess that needs more than k centers is dropped.

Parallel form: a point covered by known centers never opens one, so only uncovered points are sequential. The stream is
range-partitioned, sorted and written once; from then on every scan reads it where it lies, batch by batch, without a
shuffle. A segment is a run of rows in order within one task, named by its first row. Each segment returns the centers
its own uncovered points would open (at most k + 1 per guess); the driver accepts them segment by segment up to the first
one that a center accepted in this round covers, sends the new centers out and repeats. At least one center per open
guess and round is accepted, so there are at most k + 1 rounds, usually few. Counting at the end with the final centers
equals counting on arrival: centers that come later than a point come later than its center.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass, field
from itertools import groupby

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from equicenter.functions.metrics import block
from equicenter.operators import cells
from equicenter.operators.traversal import matrix
from equicenter.plans import scratch


def guess_ladder(low: float, high: float, eps: float, mode: str = "total", power: int = 7) -> np.ndarray:
    """Guesses from `low` to at least `high`. `total`: step 1 + eps/power, so that power x guess stays within power + eps of the
    optimum; `step`: step 1 + eps. Guesses cannot descend to 0 in steps: with `low` 0, give the least positive distance instead and
    add the guess 0."""
    if low <= 0:
        if high > 0:
            raise ValueError("a ladder needs a positive lower bound")
        return np.array([0.0])
    step = 1 + (eps / power if mode == "total" else eps)
    n = max(0, int(np.ceil(np.log(max(high / low, 1)) / np.log(step))))
    return low * step ** np.arange(n + 1)


def aspect_ladder(least: float, most: float, eps: float) -> np.ndarray:
    """From the least and the largest positive distance of the data."""
    return np.append(0.0, guess_ladder(least / 2, most, eps))


@dataclass
class State:
    """Of one guess: centers in order of arrival, and whether it still can succeed."""

    guess: float
    seq: list[int] = field(default_factory=list)
    ids: list[int] = field(default_factory=list)
    vec: list[list[float]] = field(default_factory=list)
    alive: bool = True
    done: bool = False


def greedy(x: np.ndarray, order: np.ndarray, known: np.ndarray, reach: float, metric: str, most: int) -> list[int]:
    """Rows that open centers, in order, given known centers; stops at `most` of them."""
    if not len(x):
        return []
    rows = order[cells.earliest(x, known, reach, metric)[order] == len(known)]
    return [int(r) for r in rows[cells.spread_out(x[rows], reach, metric, most)]] if len(rows) and most > 0 else []


def ordered_chunks(points: DataFrame, chunks: int) -> DataFrame:
    """Adds `chunk`: ranges of seq of about equal size, from a sketch of its quantiles; written once, in order."""
    cuts = points.agg(F.percentile_approx("seq", [i / chunks for i in range(1, chunks)], 10 * chunks)).first()[0] if chunks > 1 else []
    at = F.lit(0)
    for c in sorted(set(cuts or [])):
        at = at + (F.col("seq") > F.lit(c)).cast("int")
    dealt = points.select("id", "vec", "group", "seq", at.alias("chunk")).repartitionByRange(chunks, "seq").sortWithinPartitions("seq", "id")
    return scratch.keep(dealt, "chunks")


OPENED = "begin_seq long, begin_id long, guess_ix int, nth int, seq long, id long, vec array<double>"


def segments(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple[bool, np.ndarray, np.ndarray, np.ndarray]]:
    """Runs of rows of one part of a file, which are in order, as (whether a new part begins, seq, id, vec). A task may read several."""
    last = None
    for batch in batches:
        seq, ids, x, part = batch.column(0).to_numpy(), batch.column(1).to_numpy(), matrix(batch.column(2)), batch.column(3).to_numpy()
        cuts = np.flatnonzero(part[1:] != part[:-1]) + 1
        for a, b in zip([0, *cuts], [*cuts, len(seq)]):
            if b > a:
                yield last is None or part[a] != last, seq[a:b], ids[a:b], x[a:b]
                last = part[a]


def threshold_pass(chunked: DataFrame, guesses: np.ndarray, k: int, metric: str = "euclidean") -> tuple[list[State], int]:
    """Centers of every guess, and the number of rounds (scans) it took."""
    return continued_pass(chunked, [State(float(g)) for g in guesses], k, metric)


def continued_pass(chunked: DataFrame, states: list[State], k: int, metric: str = "euclidean") -> tuple[list[State], int]:
    """The same, going on from states that earlier parts of the stream left."""
    spark = chunked.sparkSession
    rounds = 0
    while any(s.alive and not s.done for s in states):
        rounds += 1
        open_ = [(i, s.guess, np.array(s.vec, float), k + 1 - len(s.ids)) for i, s in enumerate(states) if s.alive and not s.done]
        given = spark.sparkContext.broadcast(open_)

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            kinds = [pa.int64(), pa.int64(), pa.int32(), pa.int32(), pa.int64(), pa.int64(), pa.list_(pa.float64())]
            own: dict[int, list] = {}
            for new, seq, ids, x in segments(batches):
                if new:
                    begin, own = (int(seq[0]), int(ids[0])), {i: [known, 0] for i, _, known, _ in given.value}  # noqa: B023
                rows = []
                for i, guess, _, most in given.value:  # noqa: B023
                    known, n = own[i]
                    opened = greedy(x, np.arange(len(x)), known, 2 * guess, metric, most - n)
                    rows += [(*begin, i, n + j, int(seq[r]), int(ids[r]), x[r].tolist()) for j, r in enumerate(opened)]
                    own[i] = [np.concatenate([known.reshape(-1, x.shape[1]), x[opened]]), n + len(opened)]
                if rows:
                    yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows), kinds)], names=[c.split()[0] for c in OPENED.split(", ")])

        part = F.xxhash64(F.input_file_name(), F.input_file_block_start()).alias("part")
        found = chunked.select("seq", "id", "vec", part).mapInArrow(run, OPENED).orderBy("guess_ix", "begin_seq", "begin_id", "nth").collect()
        for i, *_ in open_:
            accept(states[i], [r for r in found if r["guess_ix"] == i], k, metric)
    return states, rounds


def accept(s: State, rows: list, k: int, metric: str) -> None:
    """Take candidates segment by segment up to the first that is covered by one taken in this round from an earlier segment."""
    taken: list[list[float]] = []
    for _, own in groupby(rows, key=lambda r: (r["begin_seq"], r["begin_id"])):
        own = list(own)
        x = np.array([r["vec"] for r in own], float)
        before = np.array(taken, float)
        covered = np.flatnonzero(cells.earliest(x, before, 2 * s.guess, metric) < len(before))
        for r in own[: covered[0]] if len(covered) else own:
            if len(s.ids) >= k:
                s.alive = False
                return
            taken.append(r["vec"])
            s.seq.append(r["seq"])
            s.ids.append(r["id"])
            s.vec.append(r["vec"])
        if len(covered):
            return
    s.done = True


def earliest_center(x: np.ndarray, centers: np.ndarray, reach: float, metric: str) -> np.ndarray:
    rep = cells.earliest(x, centers, reach, metric)
    return np.where(rep < len(centers), rep, 0)


COUNTS = "guess_ix int, rep_ix int, group string, weight long"


def profiles(points: DataFrame, states: list[State], metric: str = "euclidean") -> DataFrame:
    """Points per (guess, earliest center, group), counted per batch before the shuffle."""
    spark = points.sparkSession
    given = spark.sparkContext.broadcast([(i, s.guess, np.array(s.vec, float)) for i, s in enumerate(states) if s.alive])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            x, group = matrix(batch.column(0)), batch.column(1).dictionary_encode()
            names, code = group.dictionary.to_pylist(), group.indices.to_numpy()
            rows = []
            for i, guess, vec in given.value:
                rep = earliest_center(x, vec, 2 * guess, metric)
                n = np.bincount(rep * len(names) + code, minlength=len(vec) * len(names))
                rows += [(i, int(j // len(names)), names[j % len(names)], int(n[j])) for j in np.flatnonzero(n)]
            cols = list(zip(*rows)) or [()] * 4
            kinds = [pa.int32(), pa.int32(), pa.string(), pa.int64()]
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(cols, kinds)], names=[c.split()[0] for c in COUNTS.split(", ")])

    return points.select("vec", "group").mapInArrow(run, COUNTS).groupBy("guess_ix", "rep_ix", "group").agg(F.sum("weight").alias("weight"))


def with_earliest(points: DataFrame, state: State, metric: str = "euclidean") -> DataFrame:
    """Adds rep_ix: the earliest center within 2 x guess."""
    spark = points.sparkSession
    vec = spark.sparkContext.broadcast(np.array(state.vec, float))
    schema = T.StructType([*points.schema.fields, T.StructField("rep_ix", T.IntegerType())])
    at, names = points.columns.index("vec"), [*points.columns, "rep_ix"]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            rep = earliest_center(matrix(batch.column(at)), vec.value, 2 * state.guess, metric) if batch.num_rows else np.empty(0)
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(rep.astype(np.int32))], names=names)

    return points.mapInArrow(run, schema)


class LazyLadder:
    """Guesses for input that can be looked at once: powers of a step in both directions, from batches of points in order.

    Up to k different places, every guess below half their least distance has each place as a center, so places and their
    counts stand for all of these. With place k + 1 the guesses below half the least distance are dead, and the others
    begin. A guess that no point was farther than twice from the first one has one center with everything counted there;
    these share one count and begin when a farther point arrives. A guess that needs more than k centers is freed, and
    all smaller ones with it."""

    def __init__(self, k: int, step: float, metric: str = "euclidean"):
        self.k, self.step, self.metric = k, step, metric
        self.places: dict[tuple, dict[str, int]] | None = {}  # None when there are more than k
        self.first: np.ndarray | None = None
        self.shared: dict[str, int] = {}
        self.far = 0.0
        self.open: dict[int, tuple[np.ndarray, dict[tuple[int, str], int]]] = {}
        self.dead = -np.inf  # exponents up to this one are given up

    def guess(self, exponent: int) -> float:
        return float(self.step) ** exponent

    def exponent(self, guess: float) -> int:
        """The least one whose guess is at least this."""
        e = int(np.ceil(np.log(guess) / np.log(self.step))) - 1
        while self.guess(e) < guess:
            e += 1
        return e

    def update(self, x: np.ndarray, groups: list[str]) -> None:
        x, groups = np.asarray(x, float), np.asarray(groups, object)
        if len(x) and self.first is None:
            self.first = x[0]
        if self.places is not None:
            for at, (row, g) in enumerate(zip(map(tuple, x), groups)):
                if row not in self.places and len(self.places) == self.k:
                    return self._begin(x[at:], groups[at:])
                own = self.places.setdefault(row, {})
                own[g] = own.get(g, 0) + 1
            return
        self._batch(x, groups)

    def _begin(self, x: np.ndarray, groups: np.ndarray) -> None:
        """One place too many: replay the known places in order of arrival, then go on."""
        known, self.places = self.places, None
        vec = np.array([*known, tuple(x[0])], float)
        apart = block(self.metric, vec, vec)
        self.dead = self.exponent(apart[apart > 0].min() / 2) - 1  # more than k centers for any smaller guess
        for row, own in known.items():
            for g, n in own.items():
                self._batch(np.array([row], float), np.array([g], object), n)
        self._batch(x, groups)

    def _batch(self, x: np.ndarray, groups: np.ndarray, times: int = 1) -> None:
        if not len(x):
            return
        to_first = block(self.metric, x, self.first[None])[:, 0]
        top = float(to_first.max())
        if top > self.far:
            low = self.dead + 1 if not self.far else max(self.dead + 1, self.exponent(self.far / 2))
            for e in range(int(low), self.exponent(top / 2) + 1):
                if 2 * self.guess(e) < top and e not in self.open:
                    self.open[e] = (self.first[None], {(0, g): n for g, n in self.shared.items()})
            self.far = top
        names, code = np.unique(groups.astype(str), return_inverse=True)
        for g, n in zip(names, np.bincount(code)):
            self.shared[str(g)] = self.shared.get(str(g), 0) + int(n) * times
        for e in sorted(self.open, reverse=True):
            if e <= self.dead:
                del self.open[e]
                continue
            centers, counts = self.open[e]
            opened = greedy(x, np.arange(len(x)), centers, 2 * self.guess(e), self.metric, self.k + 1 - len(centers))
            if len(centers) + len(opened) > self.k:
                self.dead = max(self.dead, e)
                del self.open[e]
                continue
            centers = np.concatenate([centers, x[opened]])
            rep = earliest_center(x, centers, 2 * self.guess(e), self.metric)
            n = np.bincount(rep * len(names) + code, minlength=len(centers) * len(names))
            for j in np.flatnonzero(n):
                key = (int(j // len(names)), str(names[j % len(names)]))
                counts[key] = counts.get(key, 0) + int(n[j]) * times
            self.open[e] = (centers, counts)

    def cells(self) -> int:
        """Stored centers and counters: the space used."""
        held = sum(1 + len(own) for own in self.places.values()) if self.places is not None else 0
        return 1 + len(self.shared) + held + sum(len(c) + len(n) for c, n in self.open.values())
