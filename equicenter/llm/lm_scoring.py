"""Language-model scoring: a log-bilinear neural model in numpy, trained with noise-contrastive estimation.

Tokens are lower-cased (A-Z) words and one end per text. The model predicts a token's class from the classes of the four
tokens before: the context vector is the sum of their vectors, scaled per position; a class scores by its inner product
with it plus a bias. Each of the `TOPS` most frequent words and the end are classes of their own; all other words fall
into `GROUPS` classes by their first two bytes, and have within their class the probability (c + 0.5) / (n + 0.5 (v + 1)),
c, n, v: the word's, the class's tokens and the class's words in training; unseen words share one count of 0.5. So the
probabilities of all tokens sum to 1, and batched matrix products over 256 classes give them.

Scale. Word counts cover the whole training corpus: counted per task, summed by word, kept as a table. Training is
data-parallel: from common values (fitted on a bounded sample: `WARM_DOCUMENTS` texts of `WARM_BYTES` at most) every task runs one pass of NCE over
all its tokens, and parameters are averaged by token count - 8,500 numbers per task, summed before they are gathered.
Lookups: the words of the highest counts, `DICT_WORDS` as words and `HASH_WORDS` as hashes at most, go to every task
(about 30 MB, whatever the corpus), as far as they are seen twice or more; all other words' counts are joined by 64-bit
hash, one row per text and word.

Defined results: null text is empty (one token, the end); repeated rows each get a row; without training rows all counts
are zero and the base is uniform over the unseen token; an empty table gives an empty result; words are taken whole.
"""

from __future__ import annotations

import zlib
from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass
from itertools import chain, repeat

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from equicenter.plans import scratch

from .language_id import fold
from .simhash_dedup import _hash, words

TOPS, GROUPS, DIM, ORDER = 207, 48, 16, 4
CLASSES = 1 + TOPS + GROUPS  # class 0 is the end, also what stands before a text
DICT_WORDS, HASH_WORDS, WARM_DOCUMENTS, WARM_BYTES, NOISE = 60_000, 2_000_000, 400, 1 << 16, 32
FLUSH = 200_000
LN10 = np.log(10)


def group_of(word: bytes) -> int:
    return zlib.crc32(word[:2]) % GROUPS


def count_words(docs: DataFrame) -> DataFrame:
    """-> word, n over whole texts; the end is left out."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        seen: Counter = Counter()

        def batch_of() -> pa.RecordBatch:
            return pa.RecordBatch.from_arrays([pa.array(list(seen.keys()), pa.binary()).cast(pa.string()), pa.array(list(seen.values()), pa.int64())], names=["word", "n"])

        for batch in batches:
            for text in batch.column(0):
                seen.update(words(text.as_py()))
                if len(seen) >= FLUSH:
                    yield batch_of()
                    seen.clear()
        if seen:
            yield batch_of()

    return docs.select("text").mapInArrow(run, "word string, n long").groupBy("word").agg(F.sum("n").alias("n"))


@dataclass
class Vocabulary:
    index: dict[bytes, int]  # the DICT_WORDS most frequent
    hashes: np.ndarray  # of further words, sorted
    counts: np.ndarray  # of the words in `index`, then of `hashes`
    tokens: int
    distinct: int
    ends: int
    group_tokens: np.ndarray
    group_words: np.ndarray
    class_counts: np.ndarray

    def base(self, c):
        return np.log10((c + 0.5) / (self.tokens + 0.5 * (self.distinct + 1)))

    def prepare(self) -> None:
        """Per word of `index`: class, and log10 of its probability within it."""
        names = list(self.index)
        self.classes = np.array([1 + i if i < TOPS else 1 + TOPS + group_of(w) for i, w in enumerate(names)], np.int64)
        self.dict_size = len(names)
        self.group_log = np.log10(self.group_tokens + 0.5 * (self.group_words + 1))


def vocabulary(docs: DataFrame) -> tuple[Vocabulary, DataFrame]:
    """Of training `docs`: what goes to every task, and the table of all counts (word, n, h)."""
    counts = scratch.keep(count_words(docs).withColumn("h", F.xxhash64("word")), "word-counts")
    level = F.floor(F.log2("n") * 4).cast("int")
    histogram = counts.groupBy(level.alias("level")).agg(F.count(F.lit(1)).alias("n")).collect()

    def least_level(most: int) -> int:
        total, at = 0, 10**6
        for row in sorted(histogram, key=lambda r: -r["level"]):
            total += row["n"]
            if total > most:
                break
            at = row["level"]
        return at

    top_level, hash_level = least_level(DICT_WORDS), max(least_level(HASH_WORDS), 4)  # level 4: at least two
    tops = sorted(((r["n"], r["word"].encode()) for r in counts.where(level >= top_level).select("word", "n").collect()), key=lambda x: (-x[0], x[1]))
    further = counts.where((level >= hash_level) & (level < top_level)).select("h", "n").toArrow()
    h, n = (further.column(c).to_numpy() for c in ("h", "n"))
    order = np.argsort(h)
    most = [w.decode() for _, w in tops[:TOPS]]
    grouped = counts.where(~F.col("word").isin(most)) if most else counts
    group = F.pmod(F.crc32(F.substring(F.col("word").cast("binary"), 1, 2)), F.lit(GROUPS)).cast("int")
    groups = grouped.groupBy(group.alias("g")).agg(F.sum("n").alias("n"), F.count(F.lit(1)).alias("v")).collect()
    group_tokens, group_words = np.zeros(GROUPS), np.zeros(GROUPS)
    for r in groups:
        group_tokens[r["g"]], group_words[r["g"]] = r["n"], r["v"]
    ends = docs.count()
    tokens = int(group_tokens.sum()) + sum(c for c, _ in tops[:TOPS]) + ends
    distinct = int(group_words.sum()) + len(most) + (ends > 0)
    class_counts = np.concatenate([[ends], [c for c, _ in tops[:TOPS]], np.zeros(TOPS - len(most)), group_tokens])
    v = Vocabulary({w: i for i, (_, w) in enumerate(tops)}, h[order], np.concatenate([[c for c, _ in tops], n[order]]).astype(np.float64), tokens, distinct, ends, group_tokens, group_words, class_counts)
    return v, counts


@dataclass
class Encoded:
    """A run of texts: classes of all tokens with ORDER pads (class 0) before each text, where the tokens stand, which text they are of."""

    classes: np.ndarray
    places: np.ndarray
    text: np.ndarray
    known_count: np.ndarray  # c of each token, -1 if it must be looked up in the table
    groups: np.ndarray  # group of each token, -1 for classes of one word
    rare: list[tuple[int, int, int]]  # text, hash, how often


def encode(v: Vocabulary, texts: list[str | None], counted: bool = True) -> Encoded:
    """`counted` False: classes and places only, as training needs them."""
    split = [words(text) for text in texts]
    lengths = np.fromiter(map(len, split), np.int64, len(split))
    every = list(chain.from_iterable(split))
    ids = np.fromiter(map(v.index.get, every, repeat(-1)), np.int64, len(every))
    miss = np.flatnonzero(ids < 0)
    found = [every[k] for k in miss.tolist()]
    total = len(ids) + len(texts)
    text = np.repeat(np.arange(len(texts)), lengths + 1)
    at_word = np.ones(total, bool)
    at_word[np.cumsum(lengths + 1) - 1] = False  # the ends
    own_class = v.classes[ids] if v.dict_size else np.empty(len(ids), np.int64)
    own_class[miss] = 1 + TOPS + np.fromiter(map(zlib.crc32, [w[:2] for w in found]), np.int64, len(found)) % GROUPS
    classes = np.zeros(total, np.int64)
    classes[at_word] = own_class
    places = np.arange(total) + ORDER * (text + 1)
    padded = np.zeros(total + ORDER * len(texts), np.int64)
    padded[places] = classes
    if not counted:
        return Encoded(padded, places, text, np.empty(0), np.empty(0, np.int64), [])
    rare: Counter = Counter()
    own_count = v.counts[ids] if len(v.counts) else np.empty(len(ids))
    if len(miss):
        hashes = np.fromiter(map(_hash, found), np.uint64, len(found)).view(np.int64)
        slot = np.minimum(np.searchsorted(v.hashes, hashes), max(0, len(v.hashes) - 1))
        hit = v.hashes[slot] == hashes if len(v.hashes) else np.zeros(len(miss), bool)
        own_count[miss] = -1.0
        own_count[miss[hit]] = v.counts[v.dict_size + slot[hit]]
        owner = text[at_word][miss[~hit]]
        rare = Counter(zip(owner.tolist(), hashes[~hit].tolist()))
    count, group = np.full(total, float(v.ends)), np.full(total, -1)
    count[at_word], group[at_word] = own_count, np.where(own_class > TOPS, own_class - 1 - TOPS, -1)
    return Encoded(padded, places, text, count, group, [(t, h, n) for (t, h), n in rare.items()])


class Net:
    """Parameters of the log-bilinear model: context vectors, scales per position, class vectors, biases."""

    def __init__(self, class_counts: np.ndarray, flat: np.ndarray | None = None):
        p = (class_counts + 0.5) / (class_counts + 0.5).sum()
        self.noise, self.log_noise = p, np.log(NOISE * p).astype(np.float32)
        rng = np.random.default_rng(3)
        shapes = [(CLASSES, DIM), (ORDER, DIM), (CLASSES, DIM), (CLASSES,)]
        if flat is None:
            start = [rng.normal(0, 0.1, shapes[0]), np.ones(shapes[1]) / ORDER, rng.normal(0, 0.1, shapes[2]), np.log(p)]
        else:
            start = [x.reshape(s) for x, s in zip(np.split(flat, np.cumsum([np.prod(s) for s in shapes])[:-1].astype(int)), shapes)]
        self.context, self.scale, self.target, self.bias = (x.astype(np.float32) for x in start)
        self.squares = [np.full(x.shape, 1.0, np.float32) for x in self.parameters()]

    def parameters(self) -> list[np.ndarray]:
        return [self.context, self.scale, self.target, self.bias]

    def flat(self) -> np.ndarray:
        return np.concatenate([x.ravel() for x in self.parameters()]).astype(np.float64)

    def before(self, e_classes: np.ndarray, places: np.ndarray) -> list[np.ndarray]:
        return [e_classes[places - 1 - j] for j in range(ORDER)]

    def hidden(self, before: list[np.ndarray]) -> np.ndarray:
        scaled = self.context * self.scale[:, None]  # per position
        out = scaled[0][before[0]]
        for j in range(1, ORDER):
            out += scaled[j][before[j]]
        return out

    def learn(self, classes: np.ndarray, places: np.ndarray, rng: np.random.Generator, batch: int = 2048, rate: float = 0.1) -> None:
        """One pass of noise-contrastive estimation with AdaGrad; each batch shares its noise samples."""
        for at in range(0, len(places), batch):
            where = places[at : at + batch]
            target, before = classes[where], self.before(classes, where)
            noise = rng.choice(CLASSES, NOISE, p=self.noise)
            h = self.hidden(before)
            tv, nv = self.target[target], self.target[noise]
            real = np.einsum("ij,ij->i", h, tv) + (self.bias - self.log_noise)[target]
            fake = h @ nv.T + (self.bias - self.log_noise)[noise]
            with np.errstate(over="ignore"):  # 1 / inf is the 0 wanted
                up = 1 / (1 + np.exp(real))  # how far the real token is from being told apart
                down = -1 / (1 + np.exp(-fake))
            gh = up[:, None] * tv + down @ nv
            g_target = summed(target, up[:, None] * h)
            np.add.at(g_target, noise, down.T @ h)
            g_bias = np.bincount(target, up, CLASSES) + np.bincount(noise, down.sum(0), CLASSES)
            at_class = np.stack([summed(b, gh) for b in before])  # per position and class
            g_context = (at_class * self.scale[:, None]).sum(0)
            g_scale = (at_class * self.context).sum(1)
            for x, g, sq in zip(self.parameters(), (g_context, g_scale, g_target, g_bias), self.squares):
                g = (g / len(where)).astype(np.float32)
                sq += g * g * 100
                x += rate * g * 10 / np.sqrt(sq)

    def log10(self, classes: np.ndarray, places: np.ndarray, rows: int = 1024) -> np.ndarray:
        """Normalised log10 probability of each token's class. `rows` at once, whose scores stay in a core's cache."""
        out = np.empty(len(places))
        targets = np.concatenate([self.target, self.bias[:, None]], axis=1).T.copy()
        for at in range(0, len(places), rows):
            where = places[at : at + rows]
            h = np.ones((len(where), DIM + 1), np.float32)
            h[:, :DIM] = self.hidden(self.before(classes, where))
            scores = h @ targets
            own = scores[np.arange(len(where)), classes[where]]
            with np.errstate(over="ignore"):
                total = np.exp(scores).sum(1)
            far = np.flatnonzero(~((total > 1e-30) & (total < 1e30)))  # beyond single precision: from the largest score on
            log_total = np.log(np.where(total > 0, total, 1))
            if len(far):
                top = scores[far].max(1)
                log_total[far] = top + np.log(np.exp(scores[far] - top[:, None]).sum(1))
            out[at : at + rows] = (own - log_total) / LN10
        return out


def summed(index: np.ndarray, rows: np.ndarray) -> np.ndarray:
    """Sums of the rows by class."""
    at = (index[:, None] * DIM + np.arange(DIM)).ravel()
    return np.bincount(at, rows.ravel(), CLASSES * DIM).reshape(CLASSES, DIM)


def runs(batches: Iterator[pa.RecordBatch], most_bytes: int = 1 << 20) -> Iterator[tuple[list, list]]:
    """(ids, texts) of about `most_bytes` at a time; a longer text comes alone."""
    for batch in batches:
        ids, texts, held = [], [], 0
        for doc_id, text in zip(batch.column(0).to_pylist(), batch.column(1)):
            text = text.as_py()
            if ids and held + len(text or "") > most_bytes:
                yield ids, texts
                ids, texts, held = [], [], 0
            ids.append(doc_id)
            texts.append(text)
            held += len(text or "")
        if ids:
            yield ids, texts


def train(docs: DataFrame, v: Vocabulary, known) -> Net:
    """Warm start on a bounded sample, then one averaged data-parallel pass over all training tokens."""
    brief = docs.where(F.octet_length(F.coalesce("text", F.lit(""))) <= WARM_BYTES)  # for the start only; training is on all
    first = brief.select(F.col("doc_id").alias("d")).orderBy(F.xxhash64("doc_id"), "doc_id").limit(WARM_DOCUMENTS)
    sample = brief.join(F.broadcast(first), F.col("doc_id") == F.col("d"), "left_semi").select("doc_id", "text").limit(WARM_DOCUMENTS).collect()
    net, rng = Net(v.class_counts), np.random.default_rng(11)
    e = encode(v, [r["text"] for r in sorted(sample, key=lambda r: (str(r["doc_id"]), r["text"] or ""))], counted=False)
    for _ in range(max(3, min(60, 300_000 // max(1, len(e.places))))):  # a small sample is gone over more often
        net.learn(e.classes, e.places, rng, batch=256)
    start = docs.sparkSession.sparkContext.broadcast(net.flat())

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        v = known.value
        if not hasattr(v, "dict_size"):
            v.prepare()
        net, rng, n = Net(v.class_counts, start.value), np.random.default_rng(5), 0
        for _, texts in runs(batches):
            e = encode(v, texts, counted=False)
            net.learn(e.classes, e.places, rng)
            n += len(e.places)
        flat = net.flat()
        if n:
            yield pa.RecordBatch.from_arrays([pa.array(np.arange(len(flat), dtype=np.int32)), pa.array(flat * n), pa.array(np.full(len(flat), float(n)))], names=["i", "x", "n"])

    sums = docs.select("doc_id", "text").mapInArrow(run, "i int, x double, n double").groupBy("i").agg((F.sum("x") / F.sum("n")).alias("x")).collect()
    flat = net.flat()
    for r in sums:
        flat[r["i"]] = r["x"]
    return Net(v.class_counts, flat)


SCORED = "key long, doc_id long, n_tokens long, n_known double, base double, score double, h long, times double"


def score_parts(docs: DataFrame, known, net: Net) -> DataFrame:
    """Per text one row with what tasks know themselves (h null), and one per rare word with its hash."""
    model = docs.sparkSession.sparkContext.broadcast(net.flat())
    names = [x.split()[0] for x in SCORED.split(", ")]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        v = known.value
        if not hasattr(v, "dict_size"):
            v.prepare()
        net = Net(v.class_counts, model.value)
        total = np.log10(v.tokens + 0.5 * (v.distinct + 1))
        for ids, texts in runs(batches):
            e = encode(v, texts)
            n = len(texts)
            here = e.known_count >= 0
            logc = np.where(here, np.log10(np.maximum(e.known_count, 0) + 0.5), 0)
            per = lambda x: np.bincount(e.text, x, n)
            in_class = np.where(e.groups >= 0, logc - v.group_log[e.groups], 0)
            base, score = per(logc - total), per(net.log10(e.classes, e.places) + in_class)
            keys = np.array([_hash(f"{d}\n{t or ''}".encode()) for d, t in zip(ids, texts)], np.uint64).view(np.int64)
            t, h, times = np.array(e.rare, np.int64).reshape(-1, 3).T
            blank = pa.nulls(len(t), pa.float64())
            cols = [
                pa.array(np.concatenate([keys, keys[t]])),
                pa.concat_arrays([pa.array(ids, pa.int64()), pa.nulls(len(t), pa.int64())]),
                pa.concat_arrays([pa.array(np.bincount(e.text, minlength=n)), pa.nulls(len(t), pa.int64())]),
                pa.concat_arrays([pa.array(per((e.known_count > 0).astype(float))), blank]),
                pa.concat_arrays([pa.array(base), blank]),
                pa.concat_arrays([pa.array(score), blank]),
                pa.concat_arrays([pa.nulls(n, pa.int64()), pa.array(h)]),
                pa.concat_arrays([pa.nulls(n, pa.float64()), pa.array(times.astype(np.float64))]),
            ]
            yield pa.RecordBatch.from_arrays(cols, names=names)

    return docs.select("doc_id", "text").mapInArrow(run, SCORED)


def score(docs: DataFrame, folds: int = 5, held_out_fold: int = 1) -> DataFrame:
    """-> doc_id, held_out, n_tokens, n_known, train_tokens, base_score, score."""
    spark = docs.sparkSession
    held_out = F.coalesce(fold(F.col("doc_id"), folds) == held_out_fold, F.lit(False))
    training = docs.where(~held_out).select("doc_id", "text")
    v, counts = vocabulary(training)
    known = spark.sparkContext.broadcast(v)
    v.prepare()
    net = train(training, v, known)
    parts = score_parts(docs, known, net)
    rare = parts.join(counts.select(F.col("h").alias("_h"), "n"), F.col("h") == F.col("_h"), "left")
    c = F.coalesce("n", F.lit(0))
    rare = rare.select(
        "key", "doc_id", "n_tokens", "base", "score", "h",
        F.coalesce("n_known", F.when(c > 0, F.col("times")).otherwise(0.0)).alias("n_known"),
        F.when(F.col("h").isNotNull(), F.col("times") * F.log10(c + 0.5)).alias("more"),
    )
    whole = rare.groupBy("key").agg(
        F.max("doc_id").alias("doc_id"), F.max("n_tokens").alias("n_tokens"), F.max("base").alias("base"), F.max("score").alias("score"),
        F.count_if(F.col("h").isNull()).alias("copies"), F.sum("n_known").alias("n_known"), F.sum("more").alias("more"),
    )  # equal rows share a key: their sums are shared out again
    each = F.coalesce("more", F.lit(0.0)) / F.col("copies")
    return whole.select(
        "doc_id", F.coalesce(fold(F.col("doc_id"), folds) == held_out_fold, F.lit(False)).alias("held_out"), "n_tokens",
        F.round(F.col("n_known") / F.col("copies")).cast("long").alias("n_known"), F.lit(v.tokens).cast("long").alias("train_tokens"),
        (F.col("base") + each).alias("base_score"), (F.col("score") + each).alias("score"),
        F.explode(F.sequence(F.lit(1).cast("long"), "copies")).alias("_c"),
    ).drop("_c")
