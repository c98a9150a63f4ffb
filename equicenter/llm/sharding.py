"""Sharding by a minimax contiguous partition of atomic groups (DataFrame functions only).

Rows of equal text form one atomic group, ordered by the text's 64-bit hash. Of all ways to cut that order into
`shards` runs, the one whose largest run is smallest is found by binary search over the capacity; a capacity is
feasible if filling greedily needs no more than `shards` runs.

At scale the groups stay distributed. The driver sees only a histogram of the hash order (65,536 buckets at most) and,
level by level, 256-way refinements of those buckets in which a cut can fall for some capacity between the proven lower
and upper bound; buckets without a possible cut stay whole, which is exact. A group larger than an even share sets the
capacity; the order is never left.

Numbering within a shard is two-phase: rows are dealt over chunks by id hash, counted per chunk, and numbered within
their chunk behind the sum of the chunks before; a hot group never meets in one task.

Defined results: null text counts as empty (size 1 = 0 bytes + 1, checksum 0); repeated rows each get a slot; ties are
broken by id, then size; an empty table gives an empty result; other columns of the input are kept out of the result.
"""

from __future__ import annotations

from dataclasses import dataclass, field

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from equicenter.plans import scratch

FIRST_SHIFT, STEP = 48, 8


@dataclass
class Cuts:
    """Shard of a hash: the number of `starts` at or below it."""

    starts: list[int] = field(default_factory=list)
    capacity: int = 0

    def shard(self, key: Column) -> Column:
        at = F.lit(0)
        for start in self.starts:
            at = at + (key >= F.lit(start)).cast("int")
        return at.cast("int")


def runs_needed(ends: np.ndarray, capacity: int, start: int = 0) -> int:
    """Greedy check on running sums; a size over the capacity counts as infeasible."""
    n, at, base = 0, start, ends[start - 1] if start else 0
    while at < len(ends):
        to = int(np.searchsorted(ends, base + capacity, side="right"))
        if to <= at:
            return len(ends) + 1
        n, at, base = n + 1, to, ends[to - 1]
    return n


def smallest_capacity(sizes: np.ndarray, shards: int) -> int:
    ends = np.cumsum(sizes)
    if not len(ends):
        return 0
    low, high = max(int(sizes.max()), -(-int(ends[-1]) // shards)), int(ends[-1])
    while low < high:
        mid = (low + high) // 2
        low, high = (low, mid) if runs_needed(ends, mid) <= shards else (mid + 1, high)
    return low


def cut(sizes: np.ndarray, shards: int) -> tuple[list[int], int]:
    """First index of each run but the first, and the capacity. Within the smallest capacity each cut lies as near to an
    even share of what is left as the rest stays feasible."""
    capacity, ends, starts, at, base = smallest_capacity(sizes, shards), np.cumsum(sizes), [], 0, 0
    for left in range(shards, 1, -1):
        if at >= len(ends):
            break
        most = int(np.searchsorted(ends, base + capacity, side="right"))
        even = base + (int(ends[-1]) - base) / left
        to = min(most, max(at + 1, int(np.searchsorted(ends, even))))
        best = min((x for x in (to, to + 1) if at < x <= most), key=lambda x: abs(ends[x - 1] - even), default=most)
        while best < most and runs_needed(ends, capacity, best) > left - 1:
            best += 1
        starts.append(best)
        at, base = best, int(ends[best - 1])
    return [x for x in starts if x < len(ends)], capacity


def segments_with_cuts(sizes: np.ndarray, counts: np.ndarray, shards: int, largest: int) -> np.ndarray:
    """Which segments of several groups may hold a cut for some capacity that can still be the smallest."""
    ends = np.cumsum(sizes)
    total = int(ends[-1])
    low, high = max(largest, -(-total // shards)), smallest_capacity(sizes, shards)
    heavy = (counts > 1) & (sizes * 4 > low)
    if heavy.any():
        return heavy
    begins, may = ends - sizes, np.zeros(len(sizes), bool)
    reach = 0
    for j in range(1, shards):
        to = int(np.searchsorted(ends, reach + low, side="right"))
        reach = max(reach, int(ends[to - 1]) if to else 0)
        may |= (ends > reach) & (begins <= min(total, j * high))
    return may & (counts > 1)


def plan(groups: DataFrame, shards: int) -> Cuts:
    """`groups`: key long (unique), size long."""
    out = Cuts()
    largest = groups.agg(F.max("size")).first()[0] or 0

    def histogram(frame: DataFrame, shift: int) -> list[tuple[int, int, int, int]]:
        rows = frame.groupBy(F.shiftright("key", shift).alias("b")).agg(F.sum("size").alias("s"), F.count(F.lit(1)).alias("n")).collect()
        return [(r["b"] << shift, shift, r["s"], r["n"]) for r in rows]

    segments = sorted(histogram(groups, FIRST_SHIFT))
    while segments:
        sizes, counts = (np.array([s[i] for s in segments], dtype=np.int64) for i in (2, 3))
        may = segments_with_cuts(sizes, counts, shards, largest)
        todo = [s for s, m in zip(segments, may) if m and s[1] > 0]
        if not todo:
            starts, out.capacity = cut(sizes, shards)
            out.starts = [segments[i][0] for i in starts]
            break
        shift = max(s[1] for s in todo)
        now = {s[0]: s for s in todo if s[1] == shift}
        wanted = groups.sparkSession.createDataFrame([(k >> shift,) for k in now], "w long")
        part = groups.join(F.broadcast(wanted), F.shiftright("key", shift) == F.col("w"), "left_semi")  # 65,536 rows at most
        segments = sorted([s for s in segments if s[0] not in now or s[1] != shift] + histogram(part, max(0, shift - STEP)))
    return out


def chunks_for(rows: int) -> int:
    """Chunks per shard for the numbering: 256, or one per 100,000 rows of a shard, 65,536 at most."""
    return min(65536, max(256, rows // 1_600_000))


def shard_documents(docs: DataFrame, shards: int = 16) -> DataFrame:
    """-> doc_id, size, text_crc32, shard, slot."""
    raw = F.coalesce(F.col("text"), F.lit(""))
    base = scratch.keep(
        docs.select(
            "doc_id",
            (F.octet_length(raw) + 1).cast("long").alias("size"),
            F.crc32(raw.cast("binary")).alias("text_crc32"),
            F.xxhash64(raw).alias("key"),
        ),
        "shard-rows",
    )
    groups = scratch.keep(base.groupBy("key").agg(F.sum("size").alias("size"), F.count(F.lit(1)).alias("n")), "shard-groups")
    cuts = plan(groups.select("key", "size"), shards)
    k = chunks_for(groups.agg(F.sum("n")).first()[0] or 0)
    dealt = base.select("doc_id", "size", "text_crc32", cuts.shard(F.col("key")).alias("shard"), F.pmod(F.xxhash64("doc_id"), F.lit(k)).cast("int").alias("chunk"))
    per_chunk = dealt.groupBy("shard", "chunk").agg(F.count(F.lit(1)).alias("n"))
    before = Window.partitionBy("shard").orderBy("chunk").rowsBetween(Window.unboundedPreceding, -1)
    offsets = per_chunk.select("shard", "chunk", F.coalesce(F.sum("n").over(before), F.lit(0)).alias("first"))
    inside = Window.partitionBy("shard", "chunk").orderBy("doc_id", "size", "text_crc32")
    ranked = dealt.withColumn("rank", F.row_number().over(inside) - 1)
    return ranked.join(offsets, ["shard", "chunk"]).select("doc_id", "size", "text_crc32", "shard", (F.col("first") + F.col("rank")).alias("slot"))
