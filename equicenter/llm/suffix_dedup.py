"""Suffix-array dedup: find every string of `LENGTH` bytes that starts at two places, by merging Burrows-Wheeler transforms.

The same merge also finds the repeated strings of `SHORT` bytes, about the shortest passage of 50 words; they are counted
and not removed.

Which suffixes must be compared. Each window of SHORT bytes is owned by the least hash of the K-byte strings in it; equal
windows have the same least hash. Runs of windows with the same least hash are cut out as contexts (with what follows, up
to LENGTH bytes from each window), and contexts are dealt by that hash. Hashes that own windows at one place only are left out, which is exact. Equal contexts are one
context with a weight, equal texts one text with a weight, both before anything wide is shuffled.

Per group of hashes (a bounded run of bytes in a task):

* symbols are hashed blocks of BLOCK bytes, one starting at every byte; a suffix at i continues at i + BLOCK. With
  LENGTH = 4 BLOCK a match is 4 equal symbols, and sorting needs 4 steps instead of 400 (any order of symbols will do);
* contexts are split into shards; each shard's suffixes are sorted once, as deep as a match is long, giving its transform
  (the symbol before each suffix) and its last-to-first mapping;
* shards are merged by interleave refinement: an interleave that is right for h symbols becomes one for h + 1 by dealing
  the shards' transforms, in the order of the interleave, stably to buckets of their symbols. No suffix is sorted again;
* where a bucket boundary first appears in step h, neighbours share h - 1 symbols: the common prefixes. Blocks without
  boundary after 3 (SHORT) and 4 steps (LENGTH) are the repeated intervals; windows in one of weight 2 or more are repeated.

A hash with a single context needs no merge: its windows repeat if its weight is 2 or more. Contexts of one hash with more
than `CROWD_BYTES` together (a huge family of near copies, each edited elsewhere) are dealt anew before they are merged:
equal windows have their least hash at the same offset, so windows are split by ranges of that offset, and a range is
keyed by the bytes that all its windows have in common. Ranges narrow until what meets under a key is small; at a range of
one offset the key is the window itself.

Defined results: null text counts as empty; matches never cross documents; texts under LENGTH bytes lose nothing;
repeated rows are documents each (so equal texts of LENGTH bytes or more are removed whole); an empty table gives an
empty result. Texts are identified by two 64-bit hashes, blocks of bytes by one.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from equicenter.plans import scratch

LENGTH, SHORT, K, BLOCK = 400, 300, 32, 100
DEPTH, SHALLOW = LENGTH // BLOCK, SHORT // BLOCK
WIDTH = SHORT - K + 1
PIECE = 1 << 19
LONGEST_RUN = 1024
GROUP_BYTES, SHARD_BYTES = 1 << 20, 1 << 18
CROWD_BYTES, OFFSET_RANGES = 1 << 20, (64, 16, 4, 1)
_BASE = 0x9E3779B97F4A7C15


def block_hashes(raw: np.ndarray, length: int) -> np.ndarray:
    """64-bit polynomial hashes of all strings of `length` bytes, mixed."""
    mask = (1 << 64) - 1
    power, size, part = _BASE, 1, raw.astype(np.uint64) + np.uint64(1)
    out, done = None, 0
    bits = length
    while True:
        if bits & 1:
            if out is None:
                out = part.copy()
            else:  # what is done so far stands before this part
                out = out[: len(out) - size] * np.uint64(power) + part[done : done + len(out) - size]
            done += size
        bits >>= 1
        if not bits:
            break
        part = part[:-size] * np.uint64(power) + part[size:]
        power, size = power * power & mask, size * 2
    out ^= out >> np.uint64(32)
    out *= np.uint64(0xD6E8FEB86659FD93)
    out ^= out >> np.uint64(32)
    return out


def sliding_min(x: np.ndarray, width: int) -> np.ndarray:
    n = len(x) - width + 1
    rows = -(-len(x) // width)
    padded = np.full(rows * width, np.iinfo(np.uint64).max, np.uint64)
    padded[: len(x)] = x
    table = padded.reshape(rows, width)
    ahead = np.minimum.accumulate(table, axis=1).ravel()
    back = np.minimum.accumulate(table[:, ::-1], axis=1)[:, ::-1].ravel()
    return np.minimum(back[:n], ahead[width - 1 : width - 1 + n])


def owners_of(raw: np.ndarray) -> np.ndarray:
    """Of each window: its least hash and, in the last 20 bits, the first place of it."""
    hashes = block_hashes(raw, K)
    return sliding_min((hashes >> np.uint64(20) << np.uint64(20)) | np.arange(len(hashes), dtype=np.uint64), WIDTH)


def owned_runs(raw: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """(least hash, first window, windows, places of the least hash) of each run of windows."""
    found = []
    for base in range(0, len(raw) - SHORT + 1, PIECE):
        least = owners_of(raw[base : base + PIECE + SHORT - 1])
        h = (least >> np.uint64(20)).astype(np.int64)
        first = np.flatnonzero(np.diff(h, prepend=-1))
        n = np.diff(np.append(first, len(h)))
        long = np.flatnonzero(n > LONGEST_RUN)
        if len(long):
            first = np.unique(np.concatenate([first, *(np.arange(first[i], first[i] + n[i], LONGEST_RUN) for i in long)]))
            n = np.diff(np.append(first, len(h)))
        places = np.add.reduceat(np.append(1, least[1:] != least[:-1]), first)
        inside = np.flatnonzero(np.diff(h, prepend=-1)[first] == 0)  # a run cut short goes on with a place seen before
        places[inside] += 1
        found.append((h[first], first + base, n, places))
    return tuple(np.concatenate(x) for x in zip(*found)) if found else (np.empty(0, np.int64),) * 4


# --- transforms and their merge --------------------------------------------------------------------------------------


def stable_order(keys: np.ndarray) -> np.ndarray:
    """Stable order of non-negative whole numbers: one sort of key and place packed into 64 bits."""
    bits = max(1, int(len(keys)).bit_length())
    packed = (keys.astype(np.int64) << bits) | np.arange(len(keys))
    packed.sort()
    return packed & ((1 << bits) - 1)


def ranked(keys: np.ndarray) -> np.ndarray:
    """Dense ranks from 0."""
    bits = max(1, int(len(keys)).bit_length())
    packed = (keys << bits) | np.arange(len(keys))
    packed.sort()
    new = np.diff(packed >> bits, prepend=-1) != 0
    out = np.empty(len(keys), np.int64)
    out[packed & ((1 << bits) - 1)] = np.cumsum(new) - 1
    return out


@dataclass
class Transform:
    """Of a shard: in the order of its suffixes, their places, the symbol before each (-1: none), and where that one's suffix is in the order."""

    places: np.ndarray
    before: np.ndarray
    mapping: np.ndarray
    ends: int  # suffixes without a symbol, they come first


def transform(symbol: np.ndarray, begin: np.ndarray) -> Transform:
    """`symbol`: of the block at each byte, -1 where the context ends before the block does; `begin`: no block stands BLOCK bytes earlier.

    Suffixes are sorted by their first DEPTH symbols, as far as matches are looked for, by doubling."""
    rank, step = ranked(symbol + 1), BLOCK  # the ends, of which there are some in every context, have rank 0
    while step < LENGTH:
        further = np.zeros(len(rank), np.int64)
        further[:-step] = np.where(rank[:-step] > 0, rank[step:], 0)
        rank, step = ranked(rank << int(len(rank)).bit_length() | further), step * 2
    places = stable_order(rank)
    inverse = np.empty(len(places), np.int64)
    inverse[places] = np.arange(len(places))
    earlier = places - BLOCK
    none = begin[places]
    return Transform(places, np.where(none, -1, symbol[earlier]), np.where(none, -1, inverse[earlier]), int((symbol < 0).sum()))


def merge(shards: list[Transform], depth: int = DEPTH) -> tuple[np.ndarray, np.ndarray]:
    """(elements in merged order, shared symbols of each with the one before - capped at depth). Elements number the shards' suffixes one shard after the other."""
    base = np.cumsum([0, *(len(s.places) for s in shards)])
    before = np.concatenate([s.before for s in shards]).astype(np.int32)
    mapping = np.concatenate([s.mapping + b for s, b in zip(shards, base)]).astype(np.int32)
    ends = np.concatenate([np.arange(b, b + s.ends) for s, b in zip(shards, base)])
    order = np.arange(base[-1], dtype=np.int32)
    block = np.zeros(len(order), np.int32)
    shared = np.full(len(order), depth)
    if len(order):
        shared[0] = 0
    for h in range(1, depth + 1):
        symbol = before[order]
        has = np.flatnonzero(symbol >= 0)
        dealt = has[stable_order(symbol[has])]
        s, b = symbol[dealt], block[dealt]
        new = np.zeros(len(order), bool)
        new[len(ends)] = True
        new[len(ends) + 1 :] = (s[1:] != s[:-1]) | (b[1:] != b[:-1])
        order = np.concatenate([ends, mapping[order[dealt]]]).astype(np.int32)
        block = np.cumsum(new, dtype=np.int32)
        shared[new & (shared == depth)] = h - 1
    return order, shared


def repeated_windows(contexts: list[bytes], windows: list[int], weights: list[int], shard_bytes: int = SHARD_BYTES) -> list[tuple[np.ndarray, np.ndarray]]:
    """For each context, which of its windows repeat with LENGTH and with SHORT bytes (booleans)."""
    lengths = np.array([len(c) + 1 for c in contexts])  # a byte more each, for the suffix that is empty
    first = np.cumsum(lengths) - lengths
    raw = np.frombuffer(b"\0".join(contexts) + b"\0", np.uint8)
    left = np.repeat(first + lengths - 1, lengths) - np.arange(len(raw))
    own = np.arange(len(raw)) - np.repeat(first, lengths) < np.repeat(windows, lengths)
    symbol = np.full(len(raw), -1)
    whole = np.flatnonzero(left >= BLOCK)
    _, symbol[whole] = np.unique(block_hashes(raw, BLOCK)[whole], return_inverse=True)
    begin = np.arange(len(raw)) - np.repeat(first, lengths) < BLOCK
    cuts = [0, *(np.flatnonzero(np.diff((first + lengths) // shard_bytes)) + 1), len(contexts)]
    edges = [int(first[c]) if c < len(contexts) else len(raw) for c in cuts]
    shards = [transform(symbol[a:b], begin[a:b]) for a, b in zip(edges, edges[1:])]
    order, shared = merge(shards)
    place = np.concatenate([s.places + a for s, a in zip(shards, edges)])[order]
    weighed = np.where(own, np.repeat(weights, lengths), 0)[place]
    masks = []
    for depth, size in ((DEPTH, LENGTH), (SHALLOW, SHORT)):
        interval, weight = np.cumsum(shared < depth) - 1, np.where(left[place] >= size, weighed, 0)
        mask = np.zeros(len(raw), bool)
        mask[place] = (np.bincount(interval, weight)[interval] >= 2) & (weight > 0)
        masks.append(mask)
    return [tuple(m[a : a + n] for m in masks) for a, n in zip(first, windows)]


def ranges(mask: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    edges = np.flatnonzero(np.diff(np.concatenate([[0], mask.view(np.int8), [0]])))
    return edges[::2], edges[1::2]


# --- on tables -------------------------------------------------------------------------------------------------------


def as_bytes(text) -> np.ndarray:
    return np.frombuffer((text.as_py() or "").encode(), np.uint8)


def _batch(columns: list[list[np.ndarray]], names: list[str], kinds: list[pa.DataType]) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array(np.concatenate(c), k) if c else pa.array([], k) for c, k in zip(columns, kinds)], names=names)


def owners(texts: DataFrame) -> DataFrame:
    """`texts`: k1, k2, text. -> k1, k2, h, places: least hashes of each text and at how many places they own windows."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            out = [[], [], [], []]
            for a, b, text in zip(batch.column(0).to_numpy(), batch.column(1).to_numpy(), batch.column(2)):
                h, _, _, places = owned_runs(as_bytes(text))
                if len(h):
                    h, at = np.unique(h, return_inverse=True)
                    for o, x in zip(out, (np.full(len(h), a), np.full(len(h), b), h, np.bincount(at, places).astype(np.int64))):
                        o.append(x)
            yield _batch(out, ["k1", "k2", "h", "places"], [pa.int64()] * 4)

    return texts.select("k1", "k2", "text").mapInArrow(run, "k1 long, k2 long, h long, places long")


CONTEXTS = "k1 long, k2 long, start long, h long, c long, weight long, several boolean, windows long, bytes binary"
WHAT = ["h", "c", "weight", "several", "windows", "bytes"]


class Cut:
    """Gathers contexts: where each stands, and what it is; equal ones are summed within a task before they leave it."""

    def __init__(self):
        self.known: dict[tuple[int, int], list] = {}
        self.held = 0

    def add(self, h: int, piece: bytes, windows: int, weight: int, several: bool) -> int:
        c = xxhash.xxh64_intdigest(piece, seed=windows) - (1 << 63)
        own = self.known.setdefault((h, c), [0, several, windows, piece])
        self.held += len(piece) if not own[0] else 0
        own[0] += weight
        return c

    def rows(self, stand: list, end: bool) -> pa.RecordBatch:
        full = [(*s, None, None, None, None) for s in stand]
        if end or self.held > 64 << 20:
            full += [(None, None, None, h, c, *w) for (h, c), w in self.known.items()]
            self.known, self.held = {}, 0
        cols = zip(*full) if full else [()] * 9
        kinds = [pa.int64()] * 6 + [pa.bool_(), pa.int64(), pa.binary()]
        return pa.RecordBatch.from_arrays([pa.array(x, k) for x, k in zip(cols, kinds)], names=[x.split()[0] for x in CONTEXTS.split(", ")])


def contexts(texts: DataFrame) -> DataFrame:
    """`texts`: k1, k2, text, copies, hs. -> two kinds of rows: where a context stands (k1 ... c), and what it is (WHAT)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        cut = Cut()
        for batch in batches:
            stand = []
            for a, b, text, copies, hs in zip(*(batch.column(i) for i in range(5))):
                raw = as_bytes(text)
                data = raw.tobytes()
                h, first, n, places = owned_runs(raw)
                wanted = np.isin(h, np.array(hs.as_py()))
                for x, s, m, p in zip(h[wanted].tolist(), first[wanted].tolist(), n[wanted].tolist(), places[wanted].tolist()):
                    stand.append((a.as_py(), b.as_py(), s, x, cut.add(x, data[s : s + m + LENGTH - 1], m, copies.as_py(), p > 1)))
            yield cut.rows(stand, False)
        yield cut.rows([], True)

    return texts.select("k1", "k2", "text", "copies", "hs").mapInArrow(run, CONTEXTS)


def dealt_anew(what: DataFrame, offsets: int) -> DataFrame:
    """Contexts of crowded hashes cut into contexts of windows whose least hash has an offset in the same range of `offsets`, under
    keys of the bytes that the range has in common. Rows as of `contexts`, with h and c of the context they are cut from as k1, k2."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        cut = Cut()
        for batch in batches:
            stand = []
            for h, c, weight, _, windows, piece in zip(*(x.to_pylist() for x in batch.columns)):
                place = (owners_of(np.frombuffer(piece, np.uint8)[: windows + SHORT - 1]) & np.uint64((1 << 20) - 1)).astype(np.int64)
                low = (place - np.arange(windows)) // offsets * offsets
                new = np.flatnonzero((np.diff(low, prepend=-1) != 0) | (np.diff(place, prepend=-1) != 0))
                for s, e in zip(new.tolist(), [*new[1:].tolist(), windows]):
                    p, a = int(place[s]), int(low[s])
                    core = piece[p - a : p - min(a + offsets, WIDTH) + 1 + SHORT]
                    key = xxhash.xxh64_intdigest(core, seed=a) - (1 << 63)
                    stand.append((h, c, s, key, cut.add(key, piece[s : e + LENGTH - 1], e - s, weight, False)))
            yield cut.rows(stand, False)
        yield cut.rows([], True)

    return what.select(*WHAT).mapInArrow(run, CONTEXTS)


FOUND = "h long, c long, lo long, hi long, long boolean"


def repeats(what: DataFrame) -> DataFrame:
    """`what`: WHAT, sorted by (h, c) within partitions that hold whole hashes. -> h, c, lo, hi, long: repeated windows of LENGTH (long)
    and of SHORT bytes."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        def solved(group: list[list]) -> Iterator[tuple]:
            alone = np.diff(np.flatnonzero(np.diff([g[0] for g in group], prepend=-1, append=-1)))
            alone = np.repeat(alone == 1, alone)
            todo = [g for g, one in zip(group, alone) if not one or g[3]]
            for g, one in zip(group, alone):
                if one and not g[3] and g[2] >= 2:
                    yield g[0], g[1], 0, g[4], False
                    if len(g[5]) >= LENGTH:
                        yield g[0], g[1], 0, len(g[5]) - LENGTH + 1, True
            if todo:
                for g, masks in zip(todo, repeated_windows([g[5] for g in todo], [g[4] for g in todo], [g[2] for g in todo])):
                    for mask, is_long in zip(masks, (True, False)):
                        for lo, hi in zip(*(x.tolist() for x in ranges(mask))):
                            yield g[0], g[1], lo, hi, is_long

        def out(rows: list[tuple]) -> pa.RecordBatch:
            return pa.RecordBatch.from_arrays([pa.array([r[i] for r in rows], pa.int64() if i < 4 else pa.bool_()) for i in range(5)], names=["h", "c", "lo", "hi", "long"])

        group, held = [], 0
        for batch in batches:
            for h, c, weight, several, windows, piece in zip(*(batch.column(i).to_pylist() for i in range(6))):
                if group and group[-1][:2] == [h, c]:
                    group[-1][2] += weight
                    continue
                if held > GROUP_BYTES and group[-1][0] != h:
                    yield out(list(solved(group)))
                    group, held = [], 0
                group.append([h, c, weight, several, windows, piece])
                held += len(piece)
        if group:
            yield out(list(solved(group)))

    return what.mapInArrow(run, FOUND)


def all_repeats(what: DataFrame, least_parts: int, offset_ranges: tuple = OFFSET_RANGES) -> DataFrame:
    """`repeats` of all contexts; hashes with more than CROWD_BYTES of different contexts are dealt anew first."""
    sizes = what.select("h", "c", F.octet_length("bytes").cast("long").alias("n")).distinct().groupBy("h").agg(F.sum("n").alias("n"))
    crowded = scratch.keep(sizes.where(F.col("n") > CROWD_BYTES).select(F.col("h").alias("_h")), "repeat-crowded") if offset_ranges else None
    some = crowded is not None and not crowded.isEmpty()
    calm = what.join(crowded, F.col("h") == F.col("_h"), "left_anti") if some else what
    size = calm.agg(F.sum(F.octet_length("bytes"))).first()[0] or 0
    found = repeats(calm.select(*WHAT).repartition(max(least_parts, size // (32 << 20)), "h").sortWithinPartitions("h", "c"))
    if not some:
        return found
    pieces = scratch.keep(dealt_anew(what.join(crowded, F.col("h") == F.col("_h"), "left_semi"), offset_ranges[0]), "repeat-anew")
    below = all_repeats(pieces.where(F.col("weight").isNotNull()).select(*WHAT), least_parts, offset_ranges[1:])
    below = below.select(F.col("h").alias("_h"), F.col("c").alias("_c"), "lo", "hi", "long")
    stand = pieces.where(F.col("k1").isNotNull()).select("k1", "k2", "start", "h", "c").distinct()  # a context may come from several tasks
    back = stand.join(below, (F.col("h") == F.col("_h")) & (F.col("c") == F.col("_c")))
    return found.unionAll(back.select(F.col("k1").alias("h"), F.col("k2").alias("c"), (F.col("start") + F.col("lo")).alias("lo"), (F.col("start") + F.col("hi")).alias("hi"), "long"))


def cut_out(texts: DataFrame) -> DataFrame:
    """`texts`: k1, k2, text, spans (of first and end window, long or not). -> k1, k2, n_removed, n_spans, kept_sha256, n_repeated, removed (byte spans)."""
    schema = "k1 long, k2 long, n_removed long, n_spans long, kept_sha256 string, n_repeated long, removed array<struct<start:long,end:long>>"

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        kinds = [pa.int64()] * 4 + [pa.string(), pa.int64(), pa.list_(pa.struct([("start", pa.int64()), ("end", pa.int64())]))]
        names = [x.split()[0] for x in schema.split(", ")]
        for batch in batches:
            rows = []
            for a, b, text, spans in zip(*(batch.column(i) for i in range(4))):
                raw = as_bytes(text)
                gone, again = np.zeros(len(raw), bool), np.zeros(len(raw), bool)
                for s in spans.as_py():
                    if s["long"]:
                        gone[s["lo"] : s["hi"] + LENGTH - 1] = True
                    else:
                        again[s["lo"] : s["hi"] + SHORT - 1] = True
                lo, hi = (x.tolist() for x in ranges(gone))
                rows.append((a.as_py(), b.as_py(), int(gone.sum()), len(lo), hashlib.sha256(raw[~gone].tobytes()).hexdigest(), int(again.sum()), [{"start": x, "end": y} for x, y in zip(lo, hi)]))
            yield pa.RecordBatch.from_arrays([pa.array([r[i] for r in rows], k) for i, k in enumerate(kinds)], names=names)

    return texts.select("k1", "k2", "text", "spans").mapInArrow(run, schema)


def remove_repeats(docs: DataFrame, with_spans: bool = False) -> DataFrame:
    """-> doc_id, n_bytes, n_removed, n_spans, kept_sha256, n_repeated (bytes covered by SHORT-byte strings that also start elsewhere)
    and, if asked for, removed (byte spans)."""
    text = F.coalesce("text", F.lit(""))
    keyed = docs.select("doc_id", text.alias("text"), F.xxhash64(text).alias("k1"), F.xxhash64(F.lit(7), text).alias("k2"))
    rows = scratch.keep(keyed.select("doc_id", "k1", "k2", F.octet_length("text").cast("long").alias("n_bytes"), F.sha2(F.col("text").cast("binary"), 256).alias("own_sha256")), "repeat-rows")
    copies = scratch.keep(rows.groupBy("k1", "k2").agg(F.count(F.lit(1)).alias("copies"), F.min("doc_id").alias("rep"), F.first("n_bytes").alias("n_bytes")), "repeat-texts")
    owned = scratch.keep(owners(keyed.where(F.octet_length("text") >= SHORT)), "repeat-owners")
    twice = owned.groupBy("h").agg(F.sum("places").alias("n")).where("n >= 2").select(F.col("h").alias("_h"))
    flagged = owned.join(twice, F.col("h") == F.col("_h"), "left_semi").groupBy("k1", "k2").agg(F.collect_set("h").alias("hs"))
    flagged = flagged.join(copies.select("k1", "k2", "copies", "rep"), ["k1", "k2"])
    # one document stands for all with its text; a text that is met twice under one id weighs 2 or more anyway
    texts = keyed.join(flagged, ["k1", "k2"]).where(F.col("doc_id").eqNullSafe(F.col("rep"))).select("k1", "k2", "text", "copies", "hs")
    texts = scratch.keep(texts, "repeat-flagged")
    pieces = scratch.keep(contexts(texts), "repeat-contexts")
    what = pieces.where(F.col("weight").isNotNull()).select(*WHAT)
    found = all_repeats(what, scratch.partitions(docs.sparkSession))
    stand = pieces.where(F.col("k1").isNotNull()).select("k1", "k2", "start", F.col("h").alias("_h"), F.col("c").alias("_c"))
    spans = stand.join(found, (F.col("h") == F.col("_h")) & (F.col("c") == F.col("_c")))
    spans = spans.groupBy("k1", "k2").agg(F.collect_list(F.struct((F.col("start") + F.col("lo")).alias("lo"), (F.col("start") + F.col("hi")).alias("hi"), "long")).alias("spans"))
    single = texts.where("copies = 1").select("k1", "k2", "text").join(spans, ["k1", "k2"])
    lost = cut_out(single)
    zero, n = F.lit(0).cast("long"), F.col("n_bytes")
    all_of = F.array(F.struct(zero.alias("start"), n.alias("end")))
    whole = copies.where(f"copies > 1 AND n_bytes >= {SHORT}").select(
        "k1", "k2", F.when(n >= LENGTH, n).otherwise(zero).alias("n_removed"), F.when(n >= LENGTH, F.lit(1)).otherwise(0).cast("long").alias("n_spans"),
        F.when(n >= LENGTH, F.lit(hashlib.sha256(b"").hexdigest())).alias("kept_sha256"), n.alias("n_repeated"),
        F.when(n >= LENGTH, all_of).otherwise(F.filter(all_of, lambda x: F.lit(False))).alias("removed"))
    result = scratch.keep(lost.unionByName(whole), "repeat-results")
    out = rows.join(result, ["k1", "k2"], "left")
    return out.select(
        "doc_id", "n_bytes", F.coalesce("n_removed", zero).alias("n_removed"), F.coalesce("n_spans", zero).alias("n_spans"),
        F.coalesce("kept_sha256", "own_sha256").alias("kept_sha256"), F.coalesce("n_repeated", zero).alias("n_repeated"), *(["removed"] if with_spans else []))
