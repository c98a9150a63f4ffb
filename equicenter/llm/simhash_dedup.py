"""SimHash near-dedup by meet-in-the-middle ball hashing.

Two fingerprints within an even radius r share a point within r/2 of both. So every distinct fingerprint emits all its
variants within r/2 bits; fingerprints that meet at a variant are pairwise within r, hence each is linked to the least
one there (a star, not all pairs; a variant gathers no more fingerprints than a ball holds). Links are deduplicated,
verified by counting differing bits, and contracted to components.

Copies share one fingerprint, so only distinct fingerprints are expanded; a group of copies of any size is one row by
then. Documents are labelled with a skew-splittable join on the fingerprint.

Defined results: null and blank texts have fingerprint 0, linked like any other; words are split at ASCII white space;
fewer words than a shingle give one shingle of all words; repeated rows each get a row; an empty table gives an empty
result; a component is named by its least doc_id (null ids are passed over while there is another).
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import partial
from itertools import combinations

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from equicenter.plans import scratch

from .components import components

SEED = 42
_hash = partial(xxhash.xxh64_intdigest, seed=SEED)


def words(text: str | None) -> list[bytes]:
    """Lower-cased (A-Z only) words between ASCII white space, as UTF-8."""
    return (text or "").encode().lower().split()


def shingle_hashes(ws: list[bytes], n: int) -> np.ndarray:
    if not ws:
        return np.empty(0, np.uint64)
    if len(ws) < n:
        return np.array([_hash(b" ".join(ws))], np.uint64)
    return np.fromiter(map(_hash, map(b" ".join, zip(*(ws[i:] for i in range(n))))), np.uint64, len(ws) - n + 1)


def bit_counts(hashes: np.ndarray) -> np.ndarray:
    """How many hashes have each of the 64 bits set, lowest first."""
    out = np.zeros(64, np.int64)
    for at in range(0, len(hashes), 8192):
        part = np.ascontiguousarray(hashes[at : at + 8192]).astype("<u8", copy=False).view(np.uint8).reshape(-1, 8)
        out += np.unpackbits(part, axis=1, bitorder="little").sum(axis=0, dtype=np.int64)
    return out


def packed(bits: np.ndarray) -> int:
    """Signed 64-bit number of 64 booleans, lowest bit first."""
    return int(np.packbits(bits, bitorder="little").view("<i8")[0])


def majority(hashes: np.ndarray) -> int:
    return packed(2 * bit_counts(hashes) > len(hashes)) if len(hashes) else 0


def fingerprints(docs: DataFrame, shingle: int = 3) -> DataFrame:
    """-> doc_id, fp (signed long)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            fps = [majority(shingle_hashes(words(x.as_py()), shingle)) for x in batch.column(1)]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(fps, pa.int64())], names=["doc_id", "fp"])

    return docs.select("doc_id", "text").mapInArrow(run, "doc_id long, fp long")


def ball(fp: Column, radius: int) -> Column:
    """Array of all numbers within `radius` bits of `fp`."""
    masks = [sum(1 << b for b in bits) for n in range(radius + 1) for bits in combinations(range(64), n)]
    signed = [m - (1 << 64) if m >> 63 else m for m in masks]
    return F.transform(F.array(*map(F.lit, signed)), lambda m: fp.bitwiseXOR(m))


def links(distinct: DataFrame, radius: int = 2) -> DataFrame:
    """`distinct`: fp (unique). -> u, v: edges that connect all fingerprints within `radius` of each other."""
    if radius % 2:
        raise ValueError("the radius must be even")
    meeting = distinct.select("fp", F.explode(ball(F.col("fp"), radius // 2)).alias("variant"))
    least = F.min("fp").over(Window.partitionBy("variant"))
    return (
        meeting.select("fp", least.alias("least")).where("fp <> least")
        .select(F.col("fp").alias("u"), F.col("least").alias("v")).distinct()
        .where(F.bit_count(F.col("u").bitwiseXOR(F.col("v"))) <= radius)
    )


def hexed(fp: Column) -> Column:
    return F.lower(F.lpad(F.hex(fp), 16, "0"))


def near_groups(docs: DataFrame, *, shingle: int = 3, radius: int = 2) -> DataFrame:
    """-> doc_id, fp, component_id."""
    fps = scratch.keep(fingerprints(docs, shingle), "simhash")
    classes = scratch.keep(fps.groupBy("fp").agg(F.min("doc_id").alias("least_id")), "simhash-classes")
    found = components(links(classes.select("fp"), radius))
    label = F.coalesce("component", "fp")
    named = scratch.keep(classes.join(found.withColumnRenamed("node", "fp"), "fp", "left").select("fp", "least_id", label.alias("component")), "simhash-labels")
    ids = named.groupBy("component").agg(F.min("least_id").alias("component_id"))
    return fps.join(named.join(ids, "component").select("fp", "component_id"), "fp").select("doc_id", "fp", "component_id")


def keep_one(docs: DataFrame, **options) -> DataFrame:
    """The documents without those whose group has a document with a smaller doc_id."""
    # renamed, so that the same source on both sides is not ambiguous
    goes = near_groups(docs, **options).where("doc_id <> component_id").select(F.col("doc_id").alias("_ec_id"))
    return docs.join(scratch.keep(goes, "simhash-goes"), F.col("doc_id") == F.col("_ec_id"), "left_anti")
