"""Best-fit packing with swap-based local search.

Documents are tokenised, closed with an end id, and cut into pieces of at most `capacity` tokens (only longer ones; the
first piece takes the remainder). Lengths are whole numbers up to the capacity, so the packing problem is a histogram
of at most `capacity` entries, whatever the number of documents. On it the driver

1. fills bins best-fit, longest piece first, each bin pattern as often as the counts allow (a pattern ends when one of
   its lengths runs out, so patterns number in the order of the capacity);
2. searches locally between underfull bins: moves, one-for-one, two-for-one and one-for-two exchanges that raise the sum
   of squared fills, until bins empty and no exchange helps, or the number of bins meets a proven lower bound.

Pieces then take places by their rank among pieces of the same length. Ranks are two-phase (chunk counts, then numbering
within a chunk), so a length shared by a third of all pieces is dealt over many tasks. A place is found by one binary
search in the plan, whose size follows the capacity and not the data.

Defined results: null text counts as empty and yields the end id alone; repeated rows are packed each; an empty table
gives an empty result. Ties between equal lengths go by id, piece and checksum.
"""

from __future__ import annotations

import base64
import json
import re
import zlib
from collections import Counter
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from equicenter.plans import scratch

from .memory import frugal

PIECES = "doc_id long, piece int, start long, length long, ids_crc32 long"
#: Runs of white space (Unicode's property) that the pattern matcher would need a stack entry per character for.
LONG_BLANK = re.compile(r"[\t-\r \x85\xa0\u1680\u2000-\u200a\u2028\u2029\u202f\u205f\u3000]{50000,}")


@lru_cache(maxsize=2)
def encoder(vocabulary: str):
    """text -> ids. `vocabulary`: name of a byte-level BPE file of _tokenizer_assets, without its ending.

    The rank file holds the same vocabulary as the JSON file and its ids are the same; special tokens of the JSON file
    found in a text count as such, as with the tokenizers library's defaults. Long runs of white space are cut out where
    the pre-tokeniser would cut them - before their last character, or whole at the end of the text - and merged directly."""
    from equicenter import _tokenizer_assets
    import tiktoken

    with open(_tokenizer_assets.path(f"{vocabulary}.json"), "rb") as f:
        special = {t["content"]: t["id"] for t in json.load(f)["added_tokens"] if t.get("special")}
    with open(_tokenizer_assets.path(f"{vocabulary}.tiktoken"), "rb") as f:
        ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, f)}
    bpe = tiktoken.Encoding(vocabulary, pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens=special)
    plain = (lambda text: bpe.encode(text, allowed_special="all")) if special else bpe.encode_ordinary

    def encode(text: str) -> list[int]:
        ids, done = [], 0
        for run in LONG_BLANK.finditer(text) if len(text) >= 50000 else ():
            end = run.end() - (run.end() < len(text))
            ids += plain(text[done : run.start()])
            ids += bpe._core_bpe.encode_single_piece(text[run.start() : end].encode())
            done = end
        return ids + plain(text[done:]) if done else plain(text)

    return encode


def cut_pieces(ids: list[int], capacity: int) -> list[tuple[int, list[int]]]:
    """(start, ids) of each piece; the first takes what does not fill whole pieces."""
    first = len(ids) % capacity or min(capacity, len(ids))
    starts = [0, *range(first, len(ids), capacity)]
    return [(a, ids[a:b]) for a, b in zip(starts, [*starts[1:], len(ids)])]


def tokenized_pieces(docs: DataFrame, *, capacity: int = 1024, end_id: int = 2, vocabulary: str = "byte_bpe_50k", with_ids: bool = False) -> DataFrame:
    """-> doc_id, piece, start, length, ids_crc32 and, if asked for, ids."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encode = encoder(vocabulary)
        for batch in batches:
            for at in range(0, batch.num_rows, 500):
                part, out = batch.slice(at, 500), []
                for doc_id, text in zip(part.column(0).to_pylist(), part.column(1).to_pylist()):
                    for k, (start, ids) in enumerate(cut_pieces([*encode(text or ""), end_id], capacity)):
                        out.append((doc_id, k, start, len(ids), zlib.crc32(np.array(ids, "<u4").tobytes()), ids if with_ids else None))
                cols = list(zip(*out)) or [()] * 6
                kinds = (pa.int64(), pa.int32(), pa.int64(), pa.int64(), pa.int64(), pa.list_(pa.int32()))[: 6 if with_ids else 5]
                yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(cols, kinds)], names=names)

    schema = PIECES + (", ids array<int>" if with_ids else "")
    names = [x.split()[0] for x in schema.split(", ")]
    return docs.select("doc_id", "text").mapInArrow(frugal(run), schema)


# --- the plan on the histogram -------------------------------------------------------------------------------------


def lower_bound(counts: dict[int, int], capacity: int) -> int:
    """No packing has fewer bins: total length, and for each small size s the pieces too long to share with any piece over s."""
    total = sum(k * n for k, n in counts.items())
    best = -(-total // capacity)
    sizes = sorted(counts)
    for s in [0, *(x for x in sizes if 2 * x <= capacity)]:
        big = sum(n for k, n in counts.items() if k > capacity - s)
        mid = {k: n for k, n in counts.items() if capacity - s >= k > capacity / 2}
        small = sum(k * n for k, n in counts.items() if capacity / 2 >= k >= max(s, 1))
        room = sum((capacity - k) * n for k, n in mid.items())
        best = max(best, big + sum(mid.values()) + max(0, -(-(small - room) // capacity)))
    return best


def best_fit(counts: dict[int, int], capacity: int) -> Counter:
    """Pattern (lengths, longest first) -> how often."""
    left, out = dict(counts), Counter()
    while left:
        lengths = np.array(sorted(left))
        taken: Counter = Counter()
        room, at = capacity, len(lengths)
        pattern = []
        while True:
            at = min(at, int(np.searchsorted(lengths, room, side="right")))
            while at and taken[int(lengths[at - 1])] >= left[int(lengths[at - 1])]:
                at -= 1
            if not at:
                break
            x = int(lengths[at - 1])
            pattern.append(x)
            taken[x] += 1
            room -= x
        times = min(left[x] // n for x, n in taken.items())
        out[tuple(pattern)] += times
        for x, n in taken.items():
            left[x] -= n * times
            if not left[x]:
                del left[x]
    return out


def best_transfer(a: tuple, b: tuple, least: int, most: int) -> tuple[int, tuple, tuple] | None:
    """The exchange that brings most net length, in [least, most], from `a` to `b`: (net, from a, from b)."""
    best = None
    ones = sorted(set(a))
    twos = sorted({(x, y) for i, x in enumerate(a) for y in a[i + 1 :]})
    give = [(x, (x,)) for x in ones] + [(x + y, (x, y)) for x, y in twos]
    back = [(0, ())] + [(y, (y,)) for y in sorted(set(b))]
    for x, xs in give:
        for y, ys in back:
            if least <= x - y <= most and (best is None or x - y > best[0]) and not (len(xs) == 2 and not ys):
                best = (x - y, xs, ys)
    for x in ones:  # one for two
        for i, y in enumerate(b):
            for z in b[i + 1 :]:
                if least <= x - y - z <= most and (best is None or x - y - z > best[0]):
                    best = (x - y - z, (x,), (y, z))
    return best


def exchanged(pattern: tuple, out: tuple, into: tuple) -> tuple:
    items = list(pattern)
    for x in out:
        items.remove(x)
    return tuple(sorted([*items, *into], reverse=True))


def local_search(bins: Counter, capacity: int, floor: int) -> Counter:
    """Raise the sum of squared fills between underfull bins. Every exchange is improving, so the search ends by itself."""
    bins = Counter(bins)
    total = sum(bins.values())
    settled: set = set()
    while total > floor:
        under = sorted((sum(p), p) for p, n in bins.items() if n and sum(p) < capacity)
        found = None
        for i, (fill_a, a) in enumerate(under):
            for fill_b, b in reversed(under[i:]):
                if (a, b) in settled or (a == b and bins[a] < 2):
                    continue
                step = best_transfer(a, b, max(1, fill_a - fill_b + 1), capacity - fill_b)
                if step:
                    found = (a, b, step)
                    break
                settled.add((a, b))
            if found:
                break
        if not found:
            break
        a, b, (_, xs, ys) = found
        times = bins[a] // 2 if a == b else min(bins[a], bins[b])
        for p in (a, b):
            bins[p] -= times
            if not bins[p]:
                del bins[p]
        for p in (exchanged(a, xs, ys), exchanged(b, ys, xs)):
            if p:
                bins[p] += times
            else:
                total -= times
    return +bins


def places(bins: Counter) -> dict[str, np.ndarray]:
    """For ranks within a length: which run of ranks goes to which sequences at which offset. Sorted by (length, from)."""
    runs, used, first = [], Counter(), 0
    for pattern, times in sorted(bins.items(), reverse=True):
        offset = 0
        for x, n in sorted(Counter(pattern).items(), reverse=True):
            runs.append((x, used[x], first, times, offset))
            used[x] += n * times
            offset += n * x
        first += times
    runs.sort()
    cols = np.array(runs, dtype=np.int64).reshape(-1, 5).T
    return dict(zip(("length", "lo", "first", "times", "offset"), cols))


def placed(frame: DataFrame, plan: dict[str, np.ndarray], columns: list[str]) -> DataFrame:
    """Add sequence_id and offset to rows that have length and rank (from 0 within the length)."""
    known = frame.sparkSession.sparkContext.broadcast(plan)
    at = [columns.index("length"), columns.index("rank")]
    kept = [i for i, c in enumerate(columns) if c != "rank"]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        p = known.value
        by_length = {int(x): (int(np.searchsorted(p["length"], x)), int(np.searchsorted(p["length"], x, side="right"))) for x in np.unique(p["length"])}
        for batch in batches:
            length, rank = (batch.column(i).to_numpy(zero_copy_only=False) for i in at)
            which = np.empty(len(length), np.int64)
            for x in np.unique(length):
                lo, hi = by_length[int(x)]
                rows = length == x
                which[rows] = lo + np.searchsorted(p["lo"][lo:hi], rank[rows], side="right") - 1
            inside = rank - p["lo"][which]
            sequence = p["first"][which] + inside % p["times"][which]
            offset = p["offset"][which] + inside // p["times"][which] * length
            yield pa.RecordBatch.from_arrays([*(batch.column(i) for i in kept), pa.array(sequence), pa.array(offset)], names=names)

    names = [*(columns[i] for i in kept), "sequence_id", "offset"]
    schema = frame.select(columns).drop("rank").schema.add("sequence_id", "long").add("offset", "long")
    return frame.select(columns).mapInArrow(frugal(run), schema)


def pack(pieces: DataFrame, capacity: int = 1024) -> DataFrame:
    """`pieces` (doc_id, piece, length, ids_crc32 and others) with sequence_id and offset."""
    histogram = {r["length"]: r["n"] for r in pieces.groupBy("length").agg(F.count(F.lit(1)).alias("n")).collect()}
    bins = local_search(best_fit(histogram, capacity), capacity, lower_bound(histogram, capacity))
    k = min(4096, max(64, sum(histogram.values()) // 100_000))
    dealt = pieces.withColumn("_ec_chunk", F.pmod(F.xxhash64("doc_id", "piece"), F.lit(k)).cast("int"))
    per_chunk = dealt.groupBy("length", "_ec_chunk").agg(F.count(F.lit(1)).alias("n"))
    before = Window.partitionBy("length").orderBy("_ec_chunk").rowsBetween(Window.unboundedPreceding, -1)
    offsets = per_chunk.select("length", "_ec_chunk", F.coalesce(F.sum("n").over(before), F.lit(0)).alias("_ec_first"))
    inside = Window.partitionBy("length", "_ec_chunk").orderBy("doc_id", "piece", "ids_crc32")
    ranked = dealt.withColumn("_ec_in", F.row_number().over(inside) - 1).join(offsets, ["length", "_ec_chunk"])
    columns = [*pieces.columns, "rank"]
    return placed(ranked.withColumn("rank", (F.col("_ec_in") + F.col("_ec_first")).cast("long")), places(bins), columns)


def pack_documents(docs: DataFrame, *, capacity: int = 1024, end_id: int = 2, vocabulary: str = "byte_bpe_50k", with_ids: bool = False) -> DataFrame:
    """-> doc_id, piece, start, length, ids_crc32, [ids,] sequence_id, offset."""
    pieces = scratch.keep(tokenized_pieces(docs, capacity=capacity, end_id=end_id, vocabulary=vocabulary, with_ids=with_ids), "pieces")
    return pack(pieces, capacity)
