"""Farthest-first traversal: on a block of points, on every logical machine at once, and over a whole table."""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from equicenter.functions.metrics import block
from equicenter.plans import scratch


def matrix(column) -> np.ndarray:
    """A list column as rows of numbers."""
    n = len(column)
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    return column.flatten().to_numpy(zero_copy_only=False).astype(float).reshape(n, -1) if n else np.empty((0, 0))


@dataclass
class Traversal:
    picked: np.ndarray  # rows of the centers, in order
    nearest: np.ndarray  # which center each row is nearest to (the earliest on ties)
    distance: np.ndarray
    radii: np.ndarray  # largest distance after each center


def farthest_first_block(x: np.ndarray, k: int, metric: str = "euclidean", ids: np.ndarray | None = None) -> Traversal:
    """Start at the smallest id; then always the row farthest from all centers, smallest id on ties; end early at distance 0.

    A row whose distance is at most half of the new center's distance to the row's own center cannot come nearer, so its
    distance is not computed; in low dimension that spares most of the work."""
    n = len(x)
    ids = np.arange(n) if ids is None else ids
    by_id = np.argsort(ids, kind="stable")
    picked = [int(by_id[0])] if n else []
    nearest, distance = np.zeros(n, np.int64), block(metric, x, x[picked])[:, 0] if n else np.empty(0)
    radii = [float(distance.max(initial=0))]
    while n and len(picked) < k and radii[-1] > 0:
        far = int(by_id[np.argmax(distance[by_id])])
        to_centers = block(metric, x[picked], x[[far]])[:, 0]
        may = np.flatnonzero(distance > 0.5 * to_centers[nearest])
        new = block(metric, x[may], x[[far]])[:, 0]
        closer = new < distance[may]
        nearest[may[closer]], distance[may[closer]] = len(picked), new[closer]
        picked.append(far)
        radii.append(float(distance.max()))
    return Traversal(np.array(picked, np.int64), nearest, distance, np.array(radii))


def with_machine(points: DataFrame, machines: int, part: Column | None = None) -> DataFrame:
    """Logical machine of a point: a function of its id, so that a recomputed task finds the same one."""
    return points.withColumn("part", F.pmod(F.xxhash64("id"), F.lit(machines)).cast("int") if part is None else part.cast("int"))


SIDECAR = "part int, id long, vec array<double>, group string, rep_ix int, rep_dist double, is_center boolean, rank long, near_rank long"


def ranks(*keys: np.ndarray) -> np.ndarray:
    """Rank from 0 within equal leading two keys, by the other keys."""
    order = np.lexsort(keys[::-1])
    first = np.ones(len(order), bool)
    first[1:] = np.any([k[order][1:] != k[order][:-1] for k in keys[:2]], axis=0)
    at = np.arange(len(order))
    out = np.empty(len(order), np.int64)
    out[order] = at - np.maximum.accumulate(np.where(first, at, 0))
    return out


def sidecar_of(table: pa.Table, part: np.ndarray, k: int, metric: str) -> pa.Table:
    """A machine's traversal, and every point's rank (by id, by distance) among the machine's points of its center and group: with
    these, quotas are handed out later without bringing the machine's points together again."""
    x, ids = matrix(table["vec"]), table["id"].to_numpy()
    t = farthest_first_block(x, k, metric, ids)
    center = np.zeros(len(ids), bool)
    center[t.picked] = True
    group = table["group"].combine_chunks().dictionary_encode().indices.to_numpy()
    return pa.table({
        "part": pa.array(part.astype(np.int32)), "id": table["id"], "vec": table["vec"].cast(pa.list_(pa.float64())), "group": table["group"],
        "rep_ix": pa.array(t.nearest.astype(np.int32)), "rep_dist": pa.array(t.distance), "is_center": pa.array(center),
        "rank": pa.array(ranks(t.nearest, group, ids)), "near_rank": pa.array(ranks(t.nearest, group, t.distance, ids)),
    })


def partition_centers(points: DataFrame, k: int, metric: str = "euclidean") -> DataFrame:
    """`points` (part, id, vec, group) -> SIDECAR: every machine's own traversal, all at once. One shuffle by machine.

    A machine's points are one block in memory; choose the number of machines so that they fit."""

    def run(table: pa.Table) -> pa.Table:
        return sidecar_of(table, table["part"].to_numpy(), k, metric)

    return points.select("part", "id", "vec", "group").groupBy("part").applyInArrow(run, SIDECAR)


def split_centers(points: DataFrame, k: int, metric: str = "euclidean") -> DataFrame:
    """The same with the input's own splits as machines: no shuffle at all. Write the result before using it twice, as a split
    that is read anew after a failure must not change its number."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held = list(batches)
        table = pa.Table.from_batches(held) if held else None
        if table is not None and table.num_rows:
            part = np.full(table.num_rows, TaskContext.get().partitionId())
            yield from sidecar_of(table, part, k, metric).combine_chunks().to_batches()

    return points.select("id", "vec", "group").mapInArrow(run, SIDECAR)


@dataclass
class Centers:
    ids: np.ndarray
    vec: np.ndarray
    radius: float = float("nan")
    radii: np.ndarray | None = None

    def frame(self, spark) -> DataFrame:
        return spark.createDataFrame([(i, int(a), [float(v) for v in row]) for i, (a, row) in enumerate(zip(self.ids, self.vec))], "center_ix int, center_id long, center_vec array<double>")


NEAREST = "id long, vec array<double>, group string, center_ix int, distance double"


def with_nearest(points: DataFrame, centers: np.ndarray, metric: str, known: bool = False, offset: int = 0) -> DataFrame:
    """Nearest of the broadcast `centers` (k rows, the earliest on ties); `known`: keep center_ix and distance where they are not farther."""
    given = points.sparkSession.sparkContext.broadcast(centers)
    columns = ["id", "vec", "group"] + (["center_ix", "distance"] if known else [])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            d = block(metric, matrix(batch.column(1)), given.value)
            ix = d.argmin(1) if len(d) else np.empty(0, int)
            best = d[np.arange(len(d)), ix]
            ix = ix + offset
            if known:
                old, before = batch.column(3).to_numpy(), batch.column(4).to_numpy()
                keep = before <= best
                ix, best = np.where(keep, old, ix), np.where(keep, before, best)
            yield pa.RecordBatch.from_arrays([*batch.columns[:3], pa.array(ix.astype(np.int32)), pa.array(best)], names=[c.split()[0] for c in NEAREST.split(", ")])

    return points.select(*columns).mapInArrow(run, NEAREST)


def farthest_rows(points: DataFrame, centers: np.ndarray, metric: str, known: bool) -> DataFrame:
    """Per batch the row farthest from its nearest center (ties: smallest id), so that no other comes back from Python; `known`: a distance
    at hand counts too."""
    given = points.sparkSession.sparkContext.broadcast(centers)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            if batch.num_rows:
                best = block(metric, matrix(batch.column(1)), given.value).min(1)
                if known:
                    best = np.minimum(best, batch.column(2).to_numpy())
                ids = batch.column(0).to_numpy()
                most = np.flatnonzero(best == best.max())
                top = int(most[ids[most].argmin()])
                yield pa.RecordBatch.from_arrays([batch.column(0).slice(top, 1), batch.column(1).slice(top, 1), pa.array(best[[top]])], names=["id", "vec", "distance"])

    return points.select("id", "vec", *(["distance"] if known else [])).mapInArrow(run, "id long, vec array<double>, distance double")


def farthest_first(points: DataFrame, k: int, metric: str = "euclidean", every: int = 8) -> Centers:
    """The traversal over a whole table: per center one job that finds the farthest point (ties: smallest id).

    Nearest distances are written to the shared folder every few centers, so a job compares with `every` centers at most."""
    first = points.select(F.min_by(F.struct("id", "vec"), "id").alias("p")).first()["p"]
    if first is None:
        return Centers(np.empty(0, np.int64), np.empty((0, 0)), 0.0, np.empty(0))
    ids, vecs, radii, state, written = [first["id"]], [first["vec"]], [], points.select("id", "vec", "group"), 0
    while True:
        if len(vecs) - written >= every:
            state, written = scratch.keep(with_nearest(state, np.array(vecs[written:], float), metric, written > 0, written), "nearest"), len(vecs)
            far = state
        else:
            far = farthest_rows(state, np.array(vecs[written:], float), metric, written > 0)
        top = far.agg(F.max_by(F.struct("id", "vec", "distance"), F.struct("distance", -F.col("id"))).alias("p")).first()["p"]
        radii.append(top["distance"])
        if len(ids) >= k or top["distance"] == 0:
            return Centers(np.array(ids), np.array(vecs, float), radii[-1], np.array(radii))
        ids.append(top["id"])
        vecs.append(top["vec"])


def assign_nearest(points: DataFrame, centers: Centers, metric: str = "euclidean") -> DataFrame:
    """-> id, group, center_ix, distance."""
    return with_nearest(points, centers.vec, metric).drop("vec")


def lower_bound(radius: float) -> float:
    """k + 1 points are pairwise at least `radius` apart, so no k centers cover all points closer than half of it."""
    return radius / 2
