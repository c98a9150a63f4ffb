"""Exact figures over all pairs of points in the plane without making the pairs.

The farthest pair lies on the convex hull: every task returns the hull of its own points, the driver the hull of these. The
nearest pair of different places: every task finds that of its own points by halving, the least of these distances is the
side of a grid, and only places in the same or neighbouring cells are compared. A task's places are at least a
side apart, so a cell holds a few of each task's at most."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from equicenter.plans import scratch


def hull(x: np.ndarray) -> np.ndarray:
    """Corners of the convex hull of whole coordinates (int64), collinear points left out."""
    x = np.unique(x, axis=0)
    if len(x) < 3:
        return x
    # of places with one first coordinate only the outer two can be corners
    first = np.r_[True, x[1:, 0] != x[:-1, 0]]
    x = x[first | np.r_[first[1:], True]]

    def chain(rows: list[tuple[int, int]]) -> list[tuple[int, int]]:
        out: list[tuple[int, int]] = []
        for p in rows:
            while len(out) > 1 and (out[-1][0] - out[-2][0]) * (p[1] - out[-2][1]) <= (out[-1][1] - out[-2][1]) * (p[0] - out[-2][0]):
                out.pop()
            out.append(p)
        return out

    rows = [(int(a), int(b)) for a, b in x]
    return np.array(sorted({*chain(rows), *chain(rows[::-1])}), np.int64)


def squares(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    gap = a - b
    return (gap * gap).sum(-1)


def nearest2(x: np.ndarray, leaf: int = 64) -> int | None:
    """Least squared distance of different rows by halving; None of fewer than two. Rows must differ, whole coordinates."""
    if len(x) < 2:
        return None
    x = x[np.lexsort((x[:, 1], x[:, 0]))]
    best = int(squares(x[1:], x[:-1]).min())

    def within(rows: np.ndarray) -> None:
        """Rows in order of the second coordinate: compare along it while the gap is below the best."""
        nonlocal best
        for shift in range(1, len(rows)):
            gap = rows[shift:, 1] - rows[:-shift, 1]
            near = gap * gap < best
            if not near.any():
                return
            best = min(best, int(squares(rows[shift:][near], rows[:-shift][near]).min()))

    def halves(rows: np.ndarray) -> np.ndarray:
        """-> the rows by the second coordinate."""
        if len(rows) <= leaf:
            rows = rows[np.argsort(rows[:, 1], kind="stable")]
            within(rows)
            return rows
        middle = len(rows) // 2
        cut = rows[middle, 0]
        both = np.concatenate([halves(rows[:middle]), halves(rows[middle:])])
        both = both[np.argsort(both[:, 1], kind="stable")]
        gap = both[:, 0] - cut
        within(both[gap * gap < best])
        return both

    halves(x)
    return best


def places(points: DataFrame) -> DataFrame:
    """`points`: id, x0, x1 (whole). -> a row per place: x0, x1, the least and the largest id there."""
    full = points.where("id IS NOT NULL AND x0 IS NOT NULL AND x1 IS NOT NULL")
    return scratch.keep(full.groupBy("x0", "x1").agg(F.min("id").alias("low"), F.max("id").alias("high")), "places")


def coordinates(batch: pa.RecordBatch) -> np.ndarray:
    return np.stack([batch.column(0).to_numpy(), batch.column(1).to_numpy()], axis=1)


def count(points: DataFrame) -> tuple[int, bool]:
    """(pairs of rows with different ids, whether an id is repeated); null ids are in no pair."""
    n, squared, top = points.where("id IS NOT NULL").groupBy("id").agg(F.count(F.lit(1)).alias("n")).agg(
        F.sum(F.col("n").cast("decimal(38,0)")), F.sum(F.col("n").cast("decimal(38,0)") * F.col("n")), F.max("n")).first()
    n, squared = int(n or 0), int(squared or 0)
    return (n * n - squared) // 2, (top or 0) > 1


def farthest(at: DataFrame) -> int | None:
    """Largest squared distance of the places (0 of one place, None of none)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own = None
        for batch in batches:
            if batch.num_rows:
                x = coordinates(batch)
                own = hull(x if own is None else np.concatenate([own, x]))
        if own is not None:
            yield pa.RecordBatch.from_arrays([pa.array(own[:, 0]), pa.array(own[:, 1])], names=["x0", "x1"])

    corners = at.select("x0", "x1").mapInArrow(run, "x0 long, x1 long").toArrow()  # hulls only
    if not corners.num_rows:
        return None
    x = hull(np.stack([corners["x0"].to_numpy(), corners["x1"].to_numpy()], axis=1))
    return max(int(squares(x, p).max()) for p in x)


def nearest(at: DataFrame) -> int | None:
    """Least squared distance of two different places."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held = [coordinates(b) for b in batches if b.num_rows]
        best = nearest2(np.concatenate(held)) if held else None
        if best is not None:
            yield pa.RecordBatch.from_arrays([pa.array([best])], names=["d2"])

    bound = at.select("x0", "x1").mapInArrow(run, "d2 long").agg(F.min("d2")).first()[0]
    if bound is None:  # no task has two places
        least = [list(r) for r in at.select("x0", "x1").collect()]
        return nearest2(np.array(least, np.int64)) if least else None
    side = int(np.ceil(np.sqrt(bound)))
    cells = at.select("x0", "x1", F.floor(F.col("x0") / side).alias("c0"), F.floor(F.col("x1") / side).alias("c1"))
    near = F.explode(F.array(*(F.struct((F.col("c0") + i).alias("c0"), (F.col("c1") + j).alias("c1")) for i, j in ((0, 0), (0, 1), (1, -1), (1, 0), (1, 1)))))
    other = cells.select(F.col("x0").alias("y0"), F.col("x1").alias("y1"), near.alias("c")).select("y0", "y1", "c.c0", "c.c1")
    d2 = (F.col("x0") - F.col("y0")) * (F.col("x0") - F.col("y0")) + (F.col("x1") - F.col("y1")) * (F.col("x1") - F.col("y1"))
    met = cells.join(other, ["c0", "c1"]).select(d2.alias("d2")).where("d2 > 0").agg(F.min("d2")).first()[0]
    return min(bound, met) if met is not None else bound


def extremes(points: DataFrame) -> tuple[int, int | None, int | None]:
    """(pairs, least positive squared distance, largest squared distance) over all pairs of rows with different ids, as a self join of
    `points` (id, x0, x1) on a lesser and a larger id gives them. Repeated ids, between which there is no pair, are joined by place."""
    pairs, repeated = count(points)
    at = places(points)
    if not repeated:
        # one place: its rows are pairs at distance 0
        most = farthest(at)
        if most == 0 and at.where("low < high").isEmpty():
            most = None
        return pairs, nearest(at), most
    other = at.select(F.col("x0").alias("y0"), F.col("x1").alias("y1"), F.col("low").alias("below"), F.col("high").alias("above"))
    d2 = (F.col("x0") - F.col("y0")) * (F.col("x0") - F.col("y0")) + (F.col("x1") - F.col("y1")) * (F.col("x1") - F.col("y1"))
    met = at.join(other, F.col("low") < F.col("above")).select(d2.alias("d2"))
    return pairs, *met.agg(F.min(F.when(F.col("d2") > 0, F.col("d2"))), F.max("d2")).first()
