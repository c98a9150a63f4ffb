"""One program over all points of a table, which stay where they are: only classes of points reach the driver.

Points of equal group and equal reach are interchangeable, so classes with summed weights lose nothing. The radius is searched
among the distances themselves: every round counts the classes of several radii in one scan, and the next radii are
quantiles of the distances between the largest one that fails and the smallest one that works. Amounts of a class go back
to its points as ranges of a running sum of weights."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from equicenter.functions import bounds as B
from equicenter.functions.metrics import block
from equicenter.lp.assign import Assigned, assign
from equicenter.lp.fair import Report, Weighted, fractional
from equicenter.operators.traversal import matrix
from equicenter.plans import scratch

DISTANCES = "id long, group string, weight long, dist array<double>"
CLASSES = "try_ix int, group string, key binary, weight long"
PROBES = 15  # radii a scan


class TooLarge(ValueError):
    """More variables than one program may have."""


def distances(points: DataFrame, centers: np.ndarray, metric: str) -> DataFrame:
    """`points` (id, vec, group, weight) with their distances to all centers, written once."""
    given = points.sparkSession.sparkContext.broadcast(centers)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            if batch.num_rows:
                d = block(metric, matrix(batch.column(1)), given.value)
                dist = pa.ListArray.from_arrays(pa.array(np.arange(len(d) + 1) * d.shape[1], pa.int32()), pa.array(d.ravel()))
                yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(2), batch.column(3), dist], names=["id", "group", "weight", "dist"])

    return scratch.keep(points.select("id", "vec", "group", F.col("weight").cast("long")).mapInArrow(run, DISTANCES), "distances")


def keys(dist: np.ndarray, radius: float, grain: int = 0) -> np.ndarray:
    """A row of bytes per point: its reach, and with a grain the distances within it in steps of radius / grain."""
    reach = dist <= radius
    out = np.packbits(reach, axis=1)
    if grain:
        steps = np.where(reach, np.floor(dist * (grain / radius)), 0).astype("<u2")
        out = np.concatenate([out, np.ascontiguousarray(steps).view(np.uint8).reshape(len(dist), -1)], axis=1)
    return np.ascontiguousarray(out)


def distinct(group: pa.Array, key: np.ndarray) -> tuple[list[tuple[str, bytes]], np.ndarray]:
    """The classes of a batch and which one each row is in."""
    coded = group.dictionary_encode()
    code = coded.indices.to_numpy().astype("<i4")
    rows = np.concatenate([np.ascontiguousarray(code).view(np.uint8).reshape(-1, 4), key], axis=1)
    _, first, of = np.unique(np.ascontiguousarray(rows).view(np.dtype((np.void, rows.shape[1]))).ravel(), return_index=True, return_inverse=True)
    names = coded.dictionary.to_pylist()
    return [(names[code[i]], key[i].tobytes()) for i in first], of.ravel()


def count_classes(table: DataFrame, tries: list[tuple[float, int]], most: int) -> list[list | None]:
    """Per (radius, grain) its classes as (group, key, weight), in order; None where there are more than `most`."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            if not batch.num_rows:
                continue
            dist, weight, rows = matrix(batch.column(2)), batch.column(1).to_numpy(), []
            for i, (radius, grain) in enumerate(tries):
                found, of = distinct(batch.column(0), keys(dist, radius, grain))
                total = np.zeros(len(found), np.int64)
                np.add.at(total, of, weight)
                rows += [(i, g, key, int(n)) for (g, key), n in zip(found, total)]
            cols = list(zip(*rows))
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(cols, (pa.int32(), pa.string(), pa.binary(), pa.int64()))], names=[c.split()[0] for c in CLASSES.split(", ")])

    counted = table.select("group", "weight", "dist").mapInArrow(run, CLASSES).groupBy("try_ix", "group", "key").agg(F.sum("weight").alias("weight"))
    at = Window.partitionBy("try_ix").orderBy("group", "key")
    out: list[list | None] = [[] for _ in tries]
    for r in counted.withColumn("nth", F.row_number().over(at)).where(F.col("nth") <= most + 1).orderBy("try_ix", "nth").collect():  # bounded by the programs' sizes
        out[r["try_ix"]].append((r["group"], bytes(r["key"]), r["weight"]))
    return [None if len(x) > most else x for x in out]


def program(classes: list, bounds: B.Bounds, k: int, radius: float, grain: int = 0) -> Weighted:
    """Classes as weighted points, at distances that stand for theirs: 1 or 2 for in and out of reach, or the middle of their step."""
    n, width = len(classes), -(-k // 8)
    raw = np.frombuffer(b"".join(key for _, key, _ in classes), np.uint8).reshape(n, -1)
    reach = np.unpackbits(raw[:, :width], axis=1)[:, :k].astype(bool)
    dist = np.where(reach, 1.0, 2.0)
    if grain:
        steps = np.ascontiguousarray(raw[:, width:]).view("<u2").astype(float)
        dist = np.where(reach, np.minimum((steps + 0.5) / grain, 1.0) * radius, 2 * radius)
    return Weighted(dist, bounds.member([g for g, _, _ in classes]), np.array([w for *_, w in classes], np.int64), bounds.lower, bounds.upper)


def works(classes: list | None, bounds: B.Bounds, k: int, report: Report, max_vars: int) -> bool:
    if classes is None:
        raise TooLarge(f"over {max_vars} variables of merged points")
    p = program(classes, bounds, k, 1.0)
    return fractional(p, 1.0, report, max(1e-9, min(1e-6, 0.25 / max(1, p.weight.sum())))) is not None  # a quarter of a point in all


def search(table: DataFrame, bounds: B.Bounds, k: int, report: Report, max_vars: int) -> tuple[float, list]:
    """The smallest distance between a point and a center at which the program works, and its classes."""
    least, top = table.agg(F.max(F.array_min("dist")), F.max(F.array_max("dist"))).first()
    every = table.select(F.explode("dist").alias("d")).where(F.col("d") >= least)
    fails, best, radii = -1.0, None, {least, top}
    while True:
        between = every.where(F.col("d") > fails) if best is None else every.where((F.col("d") > fails) & (F.col("d") < best[0]))
        radii |= set(between.agg(F.percentile_approx("d", [i / (PROBES + 1) for i in range(1, PROBES + 1)], 1000)).first()[0] or [])
        if not radii:
            return best
        tries = sorted(radii)
        classes = count_classes(table, [(r, 0) for r in tries], max_vars // k)
        low, high = 0, len(tries) - 1
        while low <= high:
            mid = (low + high) // 2
            if works(classes[mid], bounds, k, report, max_vars):
                best, high = (tries[mid], classes[mid]), mid - 1
            else:
                fails, low = tries[mid], mid + 1
        if best is None:
            raise B.Infeasible("no radius allows a fair assignment to these centers")
        radii = set()


def deal(table: DataFrame, classes: list, radius: float, grain: int, amount: np.ndarray, names: list[int]) -> DataFrame:
    """The classes' amounts to their points, in order of ids: id, group, center_ix, amount, distance, positive amounts only.

    A class may hold a share of all points, so running sums are taken within buckets of ids and offset by what earlier buckets hold."""
    spark = table.sparkSession
    number = spark.sparkContext.broadcast({(g, key): i for i, (g, key, _) in enumerate(classes)})

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            if batch.num_rows:
                found, of = distinct(batch.column(1), keys(matrix(batch.column(3)), radius, grain))
                own = np.array([number.value[c] for c in found], np.int32)
                yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(own[of])], names=["id", "group", "weight", "dist", "class"])

    buckets = max(64, sum(w for *_, w in classes) // 1_000_000)
    dealt = table.mapInArrow(run, DISTANCES + ", class int").withColumn("bucket", F.pmod(F.xxhash64("id"), F.lit(int(buckets))).cast("int"))
    dealt = scratch.keep(dealt, "classes")
    before = Window.partitionBy("class").orderBy("bucket").rowsBetween(Window.unboundedPreceding, -1)
    offset = dealt.groupBy("class", "bucket").agg(F.sum("weight").alias("_n")).select("class", "bucket", F.coalesce(F.sum("_n").over(before), F.lit(0)).alias("_before"))
    upto = Window.partitionBy("class", "bucket").orderBy("id", "weight", "dist").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    ranked = dealt.withColumn("_hi", F.sum("weight").over(upto)).join(offset, ["class", "bucket"]).withColumn("_hi", F.col("_hi") + F.col("_before"))
    ends = amount.cumsum(1)
    u, c = np.nonzero(amount)
    ranges = spark.createDataFrame([(int(a), int(b), int(names[b]), int(ends[a, b] - amount[a, b]), int(ends[a, b])) for a, b in zip(u, c)], "_class int, _at int, center_ix int, lo long, hi long")
    match = (F.col("class") == F.col("_class")) & (F.col("lo") < F.col("_hi")) & (F.col("_hi") - F.col("weight") < F.col("hi"))
    share = (F.least("hi", "_hi") - F.greatest("lo", F.col("_hi") - F.col("weight"))).alias("amount")
    met = ranked.join(F.broadcast(ranges), match)  # as many ranges as the program has variables at most
    return scratch.keep(met.select("id", "group", "center_ix", share, F.element_at("dist", F.col("_at") + 1).alias("distance")), "quota")


def fair_assign(
    points: DataFrame, centers: np.ndarray, bounds: B.Bounds, *, names: list[int] | None = None, radius: float | None = None, metric: str = "euclidean",
    rounding: str = "flow", secondary: str = "none", max_vars: int = 50_000,
) -> tuple[DataFrame, Assigned]:
    """Whole amounts of `points` (id, vec, group, weight) to `centers`; `max_vars` bounds the program over classes. The amounts of the
    result's second part are those of the classes.

    `secondary` "total_distance": classes are refined by distance, in steps of radius / grain, with the finest grain (a power of two) that
    the program holds. The total distance is then within radius / grain per unit of weight of what the program on the points gives."""
    k, report = len(centers), Report()
    names = list(range(k)) if names is None else names
    table = distances(points, centers, metric)
    if radius is None:
        radius, classes = search(table, bounds, k, report, max_vars)
    else:
        classes = count_classes(table, [(radius, 0)], max_vars // k)[0]
        if not works(classes, bounds, k, report, max_vars):
            raise B.Infeasible(f"no fair assignment within {radius}")
    grain = 0
    if secondary == "total_distance" and radius > 0:
        for finer in (2**i for i in range(1, 16)):
            more = count_classes(table, [(radius, finer)], max_vars // k)[0]
            if more is None:
                break
            classes, grain = more, finer
    p = program(classes, bounds, k, radius, grain)
    found = assign(p, radius if grain else 1.0, rounding, secondary=secondary if grain else "none")
    if found is None:
        raise B.Infeasible(f"no fair assignment within {radius}")
    report.variables = max(report.variables, found.report.variables)
    report.rows = max(report.rows, found.report.rows)
    return deal(table, classes, radius, grain, found.amount, names), Assigned(found.amount, float(radius), report, found.seconds)
