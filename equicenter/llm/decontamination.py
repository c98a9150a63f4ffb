"""Benchmark decontamination by q-gram filtering in diagonal bands and banded alignment.

An item of m characters (lower-cased, runs of anything but letters and digits read as one space) counts as contained in
a document if some region of it is within e = floor(`budget` * m) edits. Such a region shares at least m - q + 1 - q * e
q-grams with the item, all on diagonals at most e apart (q-gram lemma). So shared q-grams are counted in overlapping
bands of diagonals, bands that reach the bound are kept, and each is verified by an alignment restricted to the band.
For short items e is lowered until the bound is at least 1; items shorter than q must stand in the text as whole words.

The benchmark goes to the tasks in blocks of bounded size (`block_bytes` of normalised text); each block is one pass over
all documents, without a shuffle. Whole texts are scanned in runs of about 1 MB, with numpy. A phrase that many items
share is counted once for all of them, and such items are aligned together along their common beginnings, so neither
memory nor time grows with the items that share it.

Defined results: null or empty documents and items match nothing; repeated items each match; repeated documents each get
rows; an empty table on either side gives an empty result.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .memory import frugal

Q, BUDGET, BLOCK_BYTES, RUN_BYTES = 8, 0.1, 4 << 20, 1 << 20
# ASCII letters and digits and all bytes of other characters stay
_SPACES = bytes(c if c >= 128 or chr(c).isalnum() else 32 for c in range(256))
_BITS, _COARSE = 22, 1 << 10
#: Places of a q-gram in a block beyond which it is counted by families of items; shared q-grams handled at a time.
HEAVY, MOST_HITS, MOST_ROWS = 256, 1 << 21, 20_000
RESULT = "doc_id long, item_id long, edits int, item_chars int, region_end int"


def normalise(text: str | None) -> bytes:
    return b" ".join((text or "").lower().encode().translate(_SPACES).split())


def qgrams(raw: np.ndarray) -> np.ndarray:
    """All 8-byte strings as numbers, without copying."""
    raw = np.ascontiguousarray(raw)
    return np.ndarray((max(0, len(raw) - Q + 1),), "<u8", raw, 0, (1,))


def _slot(grams: np.ndarray) -> np.ndarray:
    return (grams * np.uint64(0x9E3779B97F4A7C15)) >> np.uint64(64 - _BITS)


def edit_budget(m: int, budget: float) -> int:
    return max(0, min(int(budget * m), (m - Q) // Q))


class Trie:
    """Items of one length in order of their bytes, with the places where beginnings part."""

    def __init__(self, items: np.ndarray, raw: list[np.ndarray]):
        rows = np.stack([raw[k] for k in items])
        order = np.argsort(rows.view(f"S{rows.shape[1]}").ravel(), kind="stable")
        self.items, self.rows = items[order], rows[order]
        differ = self.rows[1:] != self.rows[:-1]
        alike = np.where(differ.any(1), differ.argmax(1), rows.shape[1])  # characters shared with the row before
        level = np.argsort(alike, kind="stable")
        self.parting = np.split(level + 1, np.searchsorted(alike[level], np.arange(1, rows.shape[1] + 1)))

    def matches(self, text: np.ndarray, low: int, band: int, most: int) -> list[tuple[int, int, int]]:
        """(item, edits, end) of all items with at most `most` edits to a region of the text within `band` diagonals from `low`.

        Items that begin alike share their rows of the alignment, and a beginning that already costs too much ends all that
        have it. `MOST_ROWS` beginnings advance together, the others wait."""
        m, steps, out = self.rows.shape[1], np.arange(band), []
        far = m + band + 1
        inside, window = np.zeros(m + band + 1, bool), np.zeros(m + band, np.uint8)
        a, b = max(0, low), min(len(text), low + m + band)
        if b > a:
            window[a - low : b - low] = text[a:b]
        inside[max(0, -low) : max(0, min(len(inside), len(text) - low + 1))] = True
        todo = [(0, np.array([0]), np.array([len(self.rows)]), np.where(inside[:band], 0, far)[None])]
        while todo:
            i, begin, end, row = todo.pop()
            if len(begin) > MOST_ROWS:
                todo += [(i, begin[at : at + MOST_ROWS], end[at : at + MOST_ROWS], row[at : at + MOST_ROWS]) for at in range(0, len(begin), MOST_ROWS)]
                continue
            if i == m:
                at = row.argmin(1)
                out += [(int(self.items[r]), int(row[g, k]), m + low + int(k)) for g, k in enumerate(at) for r in range(begin[g], end[g])]
                continue
            x, y = np.searchsorted(self.parting[i], begin + 1), np.searchsorted(self.parting[i], end)
            n = y - x
            of = np.repeat(np.arange(len(begin)), n)
            new = self.parting[i][np.repeat(x - np.cumsum(n) + n, n) + np.arange(n.sum())]
            starts, parent = np.concatenate([begin, new]), np.concatenate([np.arange(len(begin)), of])
            order = np.argsort(starts)
            starts, parent = starts[order], parent[order]
            last = np.append(starts[1:], len(self.rows))
            end = np.minimum(np.where(last > starts, last, len(self.rows)), end[parent])
            before = row[parent]
            reads = inside[i : i + band] & inside[i + 1 : i + 1 + band]
            now = np.where(reads, before + (window[i : i + band] != self.rows[starts, i][:, None]), far)
            now[:, :-1] = np.minimum(now[:, :-1], before[:, 1:] + 1)
            now = np.minimum.accumulate(now - steps, axis=1) + steps
            now = np.where(inside[i + 1 : i + 1 + band], now, far)
            alive = now.min(1) <= most
            if alive.any():
                todo.append((i + 1, starts[alive], end[alive], now[alive]))
        return out


class Index:
    """Where each q-gram stands in a block of items.

    A q-gram with more than `HEAVY` places is part of a phrase that many items share. Items of equal length that have the
    same heavy q-grams at the same places form a family; the heavy q-grams are kept once for the family, the others for
    each item. What an item shares with a text is what its family and it share together, so a phrase of any number of
    items costs one hit. Families stand first, each followed by its items, in one numbering of `entities`."""

    def __init__(self, items: list[tuple[int, bytes]], budget: float):
        self.ids = [i for i, _ in items]
        self.raw = [np.frombuffer(t, np.uint8) for _, t in items]
        self.short: dict[int, dict[bytes, list[int]]] = {}
        m = np.array([len(t) for t in self.raw], np.int64)
        for k in np.flatnonzero((m > 0) & (m < Q)).tolist():
            word = self.raw[k].tobytes()
            self.short.setdefault(word.count(b" ") + 1, {}).setdefault(word, []).append(k)
        self.edits = np.array([edit_budget(x, budget) for x in m], np.int64)
        self.need = m - Q + 1 - Q * self.edits
        long = np.flatnonzero(m >= Q)
        grams = np.concatenate([np.empty(0, np.uint64), *(qgrams(self.raw[k]) for k in long)])
        n = np.maximum(m - Q + 1, 0)
        item = np.repeat(np.arange(len(items)), n)
        at = np.arange(len(grams)) - np.repeat(np.cumsum(n) - n, n)
        self.grams, which, count = np.unique(grams, return_inverse=True, return_counts=True)
        heavy = count[which] > HEAVY
        family = self._families(item[heavy], which[heavy], at[heavy], m)
        order = np.argsort(family, kind="stable")  # families with their items; items without one come first, as families of their own
        alone = int((family < 0).sum())
        first = np.flatnonzero(np.diff(family[order[alone:]], prepend=-1)) + alone
        self.entity = np.empty(len(items), np.int64)  # of an item
        self.entity[order] = np.arange(len(items)) + np.searchsorted(first, np.arange(len(items)), side="right")
        self.family = np.full(len(items), -1)  # entity of its family
        heads = first + np.arange(len(first))
        self.family[order[alone:]] = heads[np.cumsum(np.diff(family[order[alone:]], prepend=-1) != 0) - 1] if len(first) else -1
        self.entities = len(items) + len(first)
        self.item = np.full(self.entities, -1)
        self.item[self.entity] = np.arange(len(items))
        self.head = np.arange(self.entities)
        self.head[self.entity] = np.where(self.family >= 0, self.family, self.entity)
        some = order[np.flatnonzero(np.diff(family[order], prepend=-1) != 0)[-len(first) :]] if len(first) else np.empty(0, np.int64)
        self.length_of = {int(h): int(m[k]) for h, k in zip(heads, some)}
        in_family = np.flatnonzero(family >= 0)
        self.tries = {int(x): Trie(in_family[m[in_family] == x], self.raw) for x in np.unique(m[in_family])}
        self.edits_of, self.need_of = np.empty(self.entities, np.int64), np.empty(self.entities, np.int64)
        for of, own in ((self.edits_of, self.edits), (self.need_of, self.need)):
            of[self.entity], of[heads] = own, own[some]
        light = ~heavy
        owner = np.concatenate([self.entity[item[light]], self.family[item[heavy]]])
        key, where = np.concatenate([which[light], which[heavy]]), np.concatenate([at[light], at[heavy]])
        postings = np.unique(np.stack([key * self.entities + owner, where], axis=1), axis=0) if len(key) else np.empty((0, 2), np.int64)
        self.key, self.at = postings[:, 0], postings[:, 1]
        self.maybe = np.zeros(1 << _BITS, bool)
        self.maybe[_slot(self.grams)] = True
        self.far = int(m.max(initial=0)) + 1

    def _families(self, item: np.ndarray, gram: np.ndarray, at: np.ndarray, m: np.ndarray) -> np.ndarray:
        family, known = np.full(len(self.raw), -1), {}
        cuts = np.flatnonzero(np.diff(item, prepend=-1))
        for a, b in zip(cuts, np.append(cuts[1:], len(item))):
            k = int(item[a])
            family[k] = known.setdefault((int(m[k]), gram[a:b].tobytes(), at[a:b].tobytes()), len(known))
        return family

    def found(self, raw: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(place in `raw`, number of the q-gram) of every q-gram that some item has."""
        if len(raw) < Q or not len(self.grams):
            return (np.empty(0, np.int64),) * 2
        grams = qgrams(raw)
        place = np.flatnonzero(self.maybe[_slot(grams)])
        gram = np.searchsorted(self.grams, grams[place])
        real = self.grams[np.minimum(gram, len(self.grams) - 1)] == grams[place]
        return place[real], gram[real]

    def ranges(self, gram: np.ndarray, low: int, high: int) -> tuple[np.ndarray, np.ndarray]:
        """For each q-gram, its run of postings of the entities [low, high)."""
        return np.searchsorted(self.key, gram * self.entities + low), np.searchsorted(self.key, gram * self.entities + high)

    def slices(self, raw: np.ndarray, starts: np.ndarray) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray]]:
        """(place, entity, place in the item) of shared q-grams, whole documents and whole families at a time, `MOST_HITS` or one
        document and family at a time."""
        place, gram = self.found(raw)
        ends = np.append(starts[1:], len(raw))

        def expand(part: slice, low: int, high: int):
            a, b = self.ranges(gram[part], low, high)
            n = b - a
            rows = np.repeat(a - np.cumsum(n) + n, n) + np.arange(n.sum())
            return np.repeat(place[part], n), self.key[rows] % max(1, self.entities), self.at[rows]

        todo = [(0, len(starts), 0, self.entities)] if len(place) else []
        while todo:
            d0, d1, low, high = todo.pop()
            part = slice(*np.searchsorted(place, [starts[d0], ends[d1 - 1]]))
            a, b = self.ranges(gram[part], low, high)
            total = int((b - a).sum())
            if not total:
                continue
            heads = np.unique(self.head[low:high]) if total > MOST_HITS and d1 - d0 == 1 else ()
            if total > MOST_HITS and d1 - d0 > 1:
                mid = (d0 + d1) // 2
                todo += [(d0, mid, low, high), (mid, d1, low, high)]
            elif len(heads) > 1:
                mid = int(heads[len(heads) // 2])
                todo += [(d0, d1, low, mid), (d0, d1, mid, high)]
            else:
                yield expand(part, low, high)

    def bands(self, place: np.ndarray, entity: np.ndarray, at: np.ndarray, starts: np.ndarray) -> set[tuple[int, int, int, int]]:
        """(entity, document, first diagonal, diagonals) of bands with enough shared q-grams of different places in the item. A family
        stands for all its items; an item that needs hits of its own stands for itself."""
        out: set = set()
        # a band lies in two neighbouring coarse runs of diagonals; where a family has too few hits there no band has enough
        diagonal = place - at + self.far
        head = self.head[entity]
        spread = int(diagonal.max()) // _COARSE + 3
        coarse = head * spread + diagonal // _COARSE + 1
        seen, of, n = np.unique(coarse, return_inverse=True, return_counts=True)
        beside = lambda d: np.where(seen[np.minimum(x := np.searchsorted(seen, seen + d), len(seen) - 1)] == seen + d, n[np.minimum(x, len(seen) - 1)], 0)
        keep = (n + np.maximum(beside(-1), beside(1)))[of] >= self.need_of[entity]
        diagonal, entity, head, at, place = (x[keep] for x in (diagonal, entity, head, at, place))
        if not len(place):
            return out
        width = 2 * (self.edits_of[entity] + 1)
        doc = np.searchsorted(starts, place, side="right") - 1
        for shift in (0, 1):
            moved = diagonal + shift * (width // 2)
            order = np.lexsort((at, moved // width, entity))
            e, band, a = entity[order], (moved // width)[order], at[order]
            first = (np.diff(e, prepend=-1) != 0) | (np.diff(band, prepend=-1) != 0)
            cut = np.flatnonzero(first)
            shared = np.add.reduceat((first | (np.diff(a, prepend=-1) != 0)).astype(np.int64), cut)
            e, band, h = e[cut], band[cut], head[order][cut]
            spot = band + h * (int(band.max()) + 1)  # the same for a family and its items
            is_head = (h == e) & (self.item[e] < 0)
            heads = np.flatnonzero(is_head)
            heads = heads[np.argsort(spot[heads])]
            x = np.minimum(np.searchsorted(spot[heads], spot), max(0, len(heads) - 1))
            with_family = (spot[heads[x]] == spot) & ~is_head if len(heads) else np.zeros(len(e), bool)
            from_family = np.where(with_family, shared[heads[x]] if len(heads) else 0, 0)
            need = self.need_of[e]
            enough = (shared + from_family >= need) & (from_family < need)  # else the family stands for the item
            for i in np.flatnonzero(enough):
                rows = [order[cut[i] : cut[i + 1] if i + 1 < len(cut) else len(order)]]
                if with_family[i]:
                    f = heads[x[i]]
                    rows.append(order[cut[f] : cut[f + 1] if f + 1 < len(cut) else len(order)])
                w = int(width[rows[0][0]])
                low = int(band[i]) * w - shift * (w // 2) - self.far
                out |= {(int(e[i]), int(d), low, w) for d in np.unique(doc[np.concatenate(rows)])}
        return out


def banded_distances(items: list[np.ndarray], texts: list[np.ndarray], lows: list[int], bands: list[int]) -> list[tuple[int, int]]:
    """For each (item, text, first diagonal, diagonals): least edits between the item and a region of the text within the band, and
    where the region ends. All alignments advance together, one item character at a time."""
    count, band = len(items), max(bands)
    m = np.array([len(x) for x in items])
    rows, steps = int(m.max()), np.arange(band)
    far = rows + band + 1
    # what each diagonal reads at step i is window[:, i + diagonal]
    window = np.zeros((count, rows + band), np.uint8)
    inside = np.zeros((count, rows + band + 1), bool)  # places that a region may begin or end at
    pattern = np.zeros((count, rows), np.uint8)
    for w, ok, p, x, t, low in zip(window, inside, pattern, items, texts, lows):
        a, b = max(0, low), min(len(t), low + rows + band)
        if b > a:
            w[a - low : b - low] = t[a:b]
        ok[max(0, -low) : max(0, min(len(ok), len(t) - low + 1))] = True
        p[: len(x)] = x
    within = steps < np.array(bands)[:, None]
    row = np.where(within & inside[:, :band], 0, far)
    best = np.full((count, 2), far)
    for i in range(rows):
        reads = inside[:, i : i + band] & inside[:, i + 1 : i + 1 + band]
        new = np.where(reads, row + (window[:, i : i + band] != pattern[:, i : i + 1]), far)
        new[:, :-1] = np.minimum(new[:, :-1], row[:, 1:] + 1)
        new = np.minimum.accumulate(new - steps, axis=1) + steps
        row = np.where(within & inside[:, i + 1 : i + 1 + band], new, far)
        for c in np.flatnonzero(m == i + 1):
            k = int(row[c].argmin())
            best[c] = row[c, k], i + 1 + lows[c] + k
    return [tuple(map(int, x)) for x in best]


def short_words(index: Index, texts: list[bytes]) -> Iterator[tuple[int, int, int]]:
    """(text, item, end) of items shorter than a q-gram that stand in a text as whole words."""
    for doc, text in enumerate(texts):
        ws = text.split(b" ") if index.short else []
        for n, known in index.short.items():
            here = known.keys() & (set(ws) if n == 1 else set(map(b" ".join, zip(*(ws[i:] for i in range(n))))))
            for word in here:
                end = (b" " + text + b" ").find(b" " + word + b" ") + len(word)
                for it in known[word]:
                    yield doc, it, end


def search(index: Index, texts: list[bytes]) -> list[tuple[int, int, int, int, int]]:
    """(text, item, edits, item length, end of the region) of every match; the best region per text and item."""
    sep = b"\n"
    raw = np.frombuffer(sep.join(texts) + sep, np.uint8)
    lengths = np.array([len(t) for t in texts], np.int64)
    starts = np.cumsum(lengths + 1) - lengths - 1
    view = lambda doc: raw[starts[doc] : starts[doc] + lengths[doc]]
    best: dict[tuple[int, int], tuple[int, int]] = {}

    def keep(doc: int, it: int, edits: int, end: int) -> None:
        best[doc, it] = min(best.get((doc, it), (edits, end)), (edits, end))

    for hits in index.slices(raw, starts):
        todo, shared = [], set()
        for entity, doc, low, width in sorted(index.bands(*hits, starts)):
            begin, edits = int(starts[doc]), int(index.edits_of[entity])
            it = int(index.item[entity])
            if it < 0:
                shared.add((index.length_of[entity], doc, low - begin - edits, width + 2 * edits, edits))
                continue
            exact = texts[doc].find(index.raw[it].tobytes(), max(0, low - begin - edits), max(0, low - begin + width + edits) + len(index.raw[it]))
            if exact >= 0:
                keep(doc, it, 0, exact + len(index.raw[it]))
            else:
                todo.append((it, doc, low - begin - edits, width + 2 * edits))
        for length, doc, low, band, edits in sorted(shared):
            for it, n, end in index.tries[length].matches(view(doc), low, band, edits):
                keep(doc, it, n, end)
        todo.sort(key=lambda x: len(index.raw[x[0]]))
        while todo:  # together they fill a table of bounded size
            cells = max(1, 4_000_000 // (len(index.raw[todo[-1][0]]) + todo[-1][3]))
            part, todo = todo[-min(256, cells) :], todo[: -min(256, cells)]
            found = banded_distances([index.raw[it] for it, *_ in part], [view(doc) for _, doc, _, _ in part], [x[2] for x in part], [x[3] for x in part])
            for (it, doc, _, _), f in zip(part, found):
                if f[0] <= index.edits[it]:
                    keep(doc, it, *f)
    for doc, it, end in short_words(index, texts):
        keep(doc, it, 0, end)
    return [(doc, it, e, len(index.raw[it]), end) for (doc, it), (e, end) in sorted(best.items())]


def blocks(benchmark: DataFrame, block_bytes: int = BLOCK_BYTES) -> Iterator[list[tuple[int, bytes]]]:
    """Items in runs of bounded size; the driver holds one run."""
    block, held = [], 0
    for row in benchmark.select("item_id", "text").where(F.col("text").isNotNull()).orderBy("item_id", "text").toLocalIterator():
        text = normalise(row["text"])
        if text:
            if block and held + len(text) > block_bytes:
                yield block
                block, held = [], 0
            block.append((row["item_id"], text))
            held += len(text)
    if block:
        yield block


def runs(column: pa.Array) -> Iterator[tuple[int, list[bytes]]]:
    """(first row, normalised texts) of runs of about RUN_BYTES."""
    texts, held, first = [], 0, 0
    for i, text in enumerate(column):
        texts.append(normalise(text.as_py()))
        held += len(texts[-1])
        if held >= RUN_BYTES:
            yield first, texts
            texts, held, first = [], 0, i + 1
    if texts:
        yield first, texts


def matches(docs: DataFrame, items: list[tuple[int, bytes]], budget: float = BUDGET) -> DataFrame:
    known = docs.sparkSession.sparkContext.broadcast(items)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        index = Index(known.value, budget)

        def report(ids: list, texts: list[bytes]) -> pa.RecordBatch:
            rows = [(ids[doc], index.ids[it], e, m, end) for doc, it, e, m, end in search(index, texts)]
            kinds = (pa.int64(), pa.int64(), pa.int32(), pa.int32(), pa.int32())
            return pa.RecordBatch.from_arrays([pa.array([r[i] for r in rows], k) for i, k in enumerate(kinds)], names=[x.split()[0] for x in RESULT.split(", ")])

        for batch in batches:
            ids = batch.column(0).to_pylist()
            for first, texts in runs(batch.column(1)):
                yield report(ids[first : first + len(texts)], texts)

    return docs.select("doc_id", "text").mapInArrow(run, RESULT)


def contaminated(docs: DataFrame, benchmark: DataFrame, budget: float = BUDGET, block_bytes: int = BLOCK_BYTES) -> DataFrame:
    """One row per document and item it contains: RESULT columns."""
    parts = [matches(docs, block, budget) for block in blocks(benchmark, block_bytes)]
    out = docs.sparkSession.createDataFrame([], RESULT) if not parts else parts[0]
    for part in parts[1:]:
        out = out.unionAll(part)
    return out


def drop_contaminated(docs: DataFrame, benchmark: DataFrame, budget: float = BUDGET, block_bytes: int = BLOCK_BYTES) -> DataFrame:
    """The documents that contain no benchmark item: one filtering pass per block, without a shuffle."""
    at = docs.columns.index("text")
    for items in blocks(benchmark, block_bytes):
        known = docs.sparkSession.sparkContext.broadcast(items)

        def run(batches: Iterator[pa.RecordBatch], known=known) -> Iterator[pa.RecordBatch]:
            index = Index(known.value, budget)
            for batch in batches:
                for first, texts in runs(batch.column(at)):
                    clean = np.ones(len(texts), bool)
                    clean[[doc for doc, *_ in search(index, texts)]] = False
                    yield batch.slice(first, len(texts)).filter(pa.array(clean))

        docs = docs.mapInArrow(frugal(run), docs.schema)
    return docs
