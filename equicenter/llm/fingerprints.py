"""Document fingerprints: 64-bit SimHash of weighted terms, and permuted block tables to look them up.

Terms are single words and pairs of words, hashed with 64-bit hashes. Every occurrence votes with the weight of its
kind: for a bit that is set in the term's hash, against it otherwise; the sign of the sum is the bit. Single words weigh
little, because frequent ones are common to all texts of a language.

Lookup: 64 bits are cut into `blocks` blocks. Fingerprints within a radius r agree on at least blocks - r of them, so
for every choice of blocks - r blocks there is one table keyed by these blocks; equal keys are candidates, verified by
counting differing bits. Equal fingerprints are one row of each table. No pairs within a group of copies are made.

Defined results: null and blank texts have fingerprint 0; repeated rows each get a row, ordered by text among themselves;
null ids come before all others; an empty table gives an empty result. Long texts are read whole.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator
from itertools import combinations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.pandas.types import to_arrow_schema
from pyspark.sql.types import StructType

from equicenter.plans import scratch

from .simhash_dedup import bit_counts, hexed, packed, shingle_hashes, words

#: Weight of a term of one and of two words; multiples of a power of two, so that sums are exact in any order.
WEIGHTS = {1: 0.25, 2: 1.0}


def votes(ws: list[bytes], seen: int = 0) -> np.ndarray:
    """Of all terms that end behind the first `seen` words."""
    out = np.zeros(64)
    for n, weight in WEIGHTS.items():
        part = ws[max(0, seen - n + 1) :]
        if len(part) >= n:
            hashes = shingle_hashes(part, n)
            out += weight * (2 * bit_counts(hashes) - len(hashes))
    return out


def fingerprint(text: str | None) -> int:
    return packed(votes(words(text)) > 0)


def two_fingerprints(a: str, b: str, shared: int) -> tuple[int, int]:
    """Of two texts whose first `shared` characters are the same; terms in these are hashed once."""
    both = words(a[:shared])[:-1]  # the last one may go on behind
    first = votes(both)
    return tuple(packed(first + votes(words(x), len(both)) > 0) for x in (a, b))


def fingerprints(docs: DataFrame) -> DataFrame:
    """-> doc_id, fp."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            fps = [fingerprint(x.as_py()) for x in batch.column(1)]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(fps, pa.int64())], names=["doc_id", "fp"])

    return docs.select("doc_id", "text").mapInArrow(run, "doc_id long, fp long")


def block_masks(radius: int, blocks: int) -> list[int]:
    edges = [64 * i // blocks for i in range(blocks + 1)]
    parts = [((1 << b) - 1) ^ ((1 << a) - 1) for a, b in zip(edges, edges[1:])]
    masks = [sum(parts[i] for i in chosen) for chosen in combinations(range(blocks), blocks - radius)]
    return [m - (1 << 64) if m >> 63 else m for m in masks]


def within(queries: DataFrame, stored: DataFrame, radius: int = 3, blocks: int = 6) -> DataFrame:
    """Pairs of distinct fingerprints (query_fp, fp, distance) within `radius`; both frames have a column fp."""
    masks = block_masks(radius, blocks)

    def tables(frame: DataFrame, name: str) -> DataFrame:
        keyed = F.posexplode(F.array(*(F.col("fp").bitwiseAND(F.lit(m)) for m in masks))).alias("table", "key")
        return frame.select("fp").distinct().select(F.col("fp").alias(name), keyed)

    distance = F.bit_count(F.col("query_fp").bitwiseXOR(F.col("fp"))).alias("distance")
    pairs = tables(queries, "query_fp").join(tables(stored, "fp"), ["table", "key"]).select("query_fp", "fp", distance)
    return pairs.where(F.col("distance") <= radius).distinct()


def near_counts(fps: DataFrame, queries: DataFrame, radius: int = 3, blocks: int = 6) -> DataFrame:
    """`fps`, `queries`: fp. -> query_fp, n: rows of `fps` within the radius of each fingerprint asked for, itself included."""
    counts = scratch.keep(fps.groupBy("fp").agg(F.count(F.lit(1)).alias("n")), "fingerprint-counts")
    asked = scratch.keep(queries.select("fp").distinct(), "fingerprint-queries")
    return within(asked, counts, radius, blocks).join(counts, "fp").groupBy("query_fp").agg(F.sum("n").alias("n"))


def likeness(a, b):
    return 1 - F.bit_count(a.bitwiseXOR(b)) / F.lit(64.0)


def with_next(docs: DataFrame, rows, schema: str, rows_per_range: int = 2000, most_ranges: int = 4096) -> DataFrame:
    """`rows` maps an iterator of (doc_id, text, next text, whether the next one is a guest) to rows; next is the next doc_id, after the last the first.

    Ids are cut into ranges; the first document of a range is also sent to the range before it, as a guest. Within a range
    documents come sorted, one after the other, so a task holds two texts at a time. The driver sees one id per range."""
    spark = docs.sparkSession
    first_id = np.iinfo(np.int64).min  # stands for null in the order
    ids = docs.select(F.coalesce("doc_id", F.lit(first_id)).alias("d"))
    ranges = max(1, min(most_ranges, ids.count() // rows_per_range))
    cuts = np.array(sorted(set(ids.agg(F.percentile_approx("d", [i / ranges for i in range(1, ranges)], 10 * ranges)).first()[0] or [])) if ranges > 1 else [], dtype=np.int64)

    def ranges_of(d: np.ndarray) -> np.ndarray:
        return np.searchsorted(cuts, d, side="right").astype(np.int32)

    def firsts(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            d = batch.column(0).to_numpy(zero_copy_only=False)
            order = np.lexsort((d, ranges_of(d)))
            b, d = ranges_of(d)[order], d[order]
            new = np.flatnonzero(np.diff(b, prepend=-1))
            yield pa.RecordBatch.from_arrays([pa.array(b[new]), pa.array(d[new])], names=["b", "d"])

    found = sorted(tuple(r) for r in ids.mapInArrow(firsts, "b int, d long").groupBy("b").agg(F.min("d")).collect())
    guests = np.array([d for _, d in found], dtype=np.int64)
    to = np.roll(np.array([b for b, _ in found], dtype=np.int32), 1)  # the first range's guest goes to the last range

    def deal(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            d = batch.column(0).fill_null(first_id).to_numpy(zero_copy_only=False)
            is_guest = np.flatnonzero(np.isin(d, guests)).astype(np.int64)
            rows = pa.array(np.concatenate([np.arange(len(d)), is_guest]))
            b = np.concatenate([ranges_of(d), to[np.searchsorted(guests, d[is_guest])] if len(guests) else []]).astype(np.int32)
            flag = np.concatenate([np.zeros(len(d), np.int32), np.ones(len(is_guest), np.int32)])
            yield pa.RecordBatch.from_arrays([pa.array(b), pa.array(flag), batch.column(0).take(rows), batch.column(1).take(rows)], names=["b", "guest", "d", "text"])

    dealt = docs.select("doc_id", F.coalesce("text", F.lit("")).alias("text")).mapInArrow(deal, "b int, guest int, d long, text string")
    dealt = dealt.repartition(max(scratch.partitions(spark), min(len(guests), 4 * scratch.partitions(spark))), "b").sortWithinPartitions("b", "guest", "d", "text")
    kinds = to_arrow_schema(StructType.fromDDL(schema))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        def pairs():
            held = None
            for batch in batches:
                for b, guest, d, text in zip(*(c.to_pylist() for c in batch.columns)):
                    if held and held[0] == b:
                        yield held[1], held[2], text, bool(guest)
                    held = None if guest else (b, d, text)

        out = []
        for row in rows(pairs()):
            out.append(row)
            if len(out) == 1000:
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*out), kinds.types)], schema=kinds)
                out = []
        if out:
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*out), kinds.types)], schema=kinds)

    return dealt.mapInArrow(run, schema)


def edited(text: str, following: str) -> str:
    """The last quarter of the code points replaced by the first as many of the following text."""
    k = len(text) // 4
    return text[: len(text) - k] + following[:k]


def edit_study(docs: DataFrame, every: int = 100, radius: int = 3) -> DataFrame:
    """-> doc_id, n_chars, edited_sha256, fingerprint, edited_fingerprint, near_edited, near_next, n_within.

    n_within: for ids divisible by `every`, the other documents whose fingerprint lies within `radius` bits, found by the
    block tables among all documents; null for other ids."""

    def rows(pairs):
        waiting = None
        for doc_id, text, following, last in pairs:
            changed = edited(text, following)
            fp, changed_fp = two_fingerprints(text, changed, len(text) - len(text) // 4)
            if waiting:
                yield *waiting, fp
            waiting = doc_id, len(text), hashlib.sha256(changed.encode()).hexdigest(), fp, changed_fp
            if last:
                yield *waiting, fingerprint(following)
                waiting = None

    found = with_next(docs, rows, "doc_id long, n_chars long, edited_sha256 string, fp long, edited_fp long, next_fp long")
    found = scratch.keep(found, "fingerprint-study")
    is_query = F.coalesce(F.col("doc_id") % every == 0, F.lit(False))
    near = near_counts(found.select("fp"), found.where(is_query).select("fp"), radius)
    asked = found.where(is_query).join(near, F.col("fp") == F.col("query_fp")).drop("query_fp").withColumn("n_within", F.col("n") - 1).drop("n")
    found = found.where(~is_query).withColumn("n_within", F.lit(None).cast("long")).unionByName(asked)
    return found.select(
        "doc_id", "n_chars", "edited_sha256",
        hexed(F.col("fp")).alias("fingerprint"), hexed(F.col("edited_fp")).alias("edited_fingerprint"),
        likeness(F.col("fp"), F.col("edited_fp")).alias("near_edited"), likeness(F.col("fp"), F.col("next_fp")).alias("near_next"), "n_within",
    )
