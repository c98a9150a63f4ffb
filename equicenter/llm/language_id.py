"""Language identification with error-correcting output codes.

Every language gets a codeword; one binary classifier per bit (logistic regression on hashed byte 2- and 3-gram
frequencies of the whole text) predicts it. Decoding weighs each bit's logistic loss by how well the bit was learned and
chooses the codeword with the least total loss; a text whose two best codewords lie close is flagged as ambiguous.

Fitting uses a bounded sample: at most `sample_rows` labelled rows in all (or one of each language, if there are more
languages), shared evenly by the languages, those with the smallest hashes of id and text; equal rows count once. Their feature vectors (8 KB each) are all the driver sees. Prediction covers every row and its whole
text, one pass, no shuffle.

Defined results: null text or text without a letter -> `und`, score 0; without any labelled row everything is `und`;
with a single language that one is chosen, score 1; ties go to the language first in the alphabet; null labels are not
learned from; repeated rows each get a row; an empty table gives an empty result.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from .memory import frugal

DIM = 4096
SAMPLE_ROWS = 4000
RESULT = "doc_id long, lang_pred string, score double, runner_up string, ambiguous boolean"


def features(text: str) -> np.ndarray:
    """Square roots of the relative frequencies of hashed 2- and 3-grams of bytes (unit length)."""
    raw = np.frombuffer(f" {text.lower()} ".encode(), np.uint8)
    counts = np.zeros(DIM, np.int64)
    for at in range(0, len(raw), 1 << 20):
        b = raw[at : at + (1 << 20) + 2].astype(np.uint32)
        two = b[:-1] | (b[1:] << np.uint32(8))
        grams = [two, two[:-1] | (b[2:] << np.uint32(16)) | np.uint32(1 << 24)]
        for g in grams:
            counts += np.bincount((g * np.uint32(2654435761)) >> np.uint32(20), minlength=DIM)
    return np.sqrt(counts / max(1, counts.sum())).astype(np.float32)


def has_letter(text: str | None) -> bool:
    return text is not None and any(map(str.isalpha, text))


def codewords(n: int) -> np.ndarray:
    """n rows of +1/-1. Up to seven languages: all ways to split them in two; more: the best of many random codes."""
    if not n:
        return np.empty((0, 1), np.float32)
    if n <= 7:
        bits = [[1] + [1 if m >> j & 1 else -1 for j in range(n - 1)] for m in range(max(1, 2 ** (n - 1) - 1))]
        return np.array(bits, np.float32).T.reshape(n, -1)
    rng, width = np.random.default_rng(7), int(np.ceil(10 * np.log2(n)))
    codes = (rng.choice([-1.0, 1.0], (n, width)).astype(np.float32) for _ in range(200))
    usable = (c for c in codes if (abs(c.sum(0)) < n).all())
    return max(usable, key=lambda c: ((width - c @ c.T) / 2 + width * np.eye(n)).min())


@dataclass
class Model:
    languages: list[str]
    code: np.ndarray
    weights: np.ndarray
    bias: np.ndarray
    trust: np.ndarray  # of each bit

    def losses(self, x: np.ndarray) -> np.ndarray:
        """rows x languages: mean trusted logistic loss."""
        margins = x @ self.weights + self.bias
        per_bit = np.logaddexp(0, -margins[:, None, :] * self.code[None, :, :])
        return (per_bit * self.trust).sum(2) / self.trust.sum()


def fit(x: np.ndarray, labels: list[str], rounds: int = 150, rate: float = 30.0, decay: float = 1e-5) -> Model:
    languages = sorted(set(labels))
    code = codewords(len(languages))
    y = code[np.searchsorted(languages, labels)] if languages else code[:0]
    w, b, speed = np.zeros((DIM, code.shape[1]), np.float32), np.zeros(code.shape[1], np.float32), 0
    if len(languages) > 1:
        share = np.array([labels.count(lang) for lang in languages])[np.searchsorted(languages, labels)]
        weight = (1 / share / len(languages)).astype(np.float32)[:, None]  # languages count alike
        for _ in range(rounds):
            pull = weight * y / (1 + np.exp(np.clip(y * (x @ w + b), -30, 30)))
            speed = 0.9 * speed + x.T @ pull - decay * w
            w = w + rate * speed * 0.1
            b = b + 0.1 * pull.sum(0)
    right = (np.sign(x @ w + b) == y).mean(0) if len(labels) else np.ones(code.shape[1])
    return Model(languages, code, w, b, np.maximum(right - 0.5, 1e-3))


def sample(docs: DataFrame, rows: int) -> tuple[np.ndarray, list[str]]:
    """Features and labels of at most `rows` labelled documents with a letter, evenly by language."""
    labelled = docs.where(F.col("lang").isNotNull() & F.col("text").isNotNull())
    counts = labelled.groupBy(F.col("lang").alias("_lang")).agg(F.count(F.lit(1)).alias("_n"))
    n = max(1, rows // max(1, counts.count()))
    # about four times as many as needed have a hash below this, so few rows of a language meet for their order
    share = F.least(F.lit(1.0), 4.0 * n / F.col("_n"))
    labelled = labelled.select("doc_id", "lang", "text", F.xxhash64("doc_id", "text").alias("_h"))
    few = labelled.select("lang", "_h").join(F.broadcast(counts), F.col("lang") == F.col("_lang"))  # a row per language
    few = few.where(F.col("_h").cast("double") <= (2 * share - 1) * F.lit(2.0**63)).select("lang", "_h").distinct()
    few = few.withColumn("r", F.row_number().over(Window.partitionBy("lang").orderBy("_h"))).where(F.col("r") <= n).select(F.col("lang").alias("_l"), F.col("_h").alias("_k"))
    chosen = labelled.join(F.broadcast(few), (F.col("_h") == F.col("_k")) & (F.col("lang") == F.col("_l")), "left_semi")  # bounded as above
    chosen = chosen.groupBy("lang", "_h").agg(F.first("text").alias("text")).select(F.col("_h").alias("doc_id"), "lang", "text")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            found = [(d, lang, features(t).astype(np.float16).tobytes()) for d, lang, t in zip(*(c.to_pylist() for c in batch.columns)) if has_letter(t)]
            d, lang, x = zip(*found) if found else ((), (), ())
            yield pa.RecordBatch.from_arrays([pa.array(d, pa.int64()), pa.array(lang, pa.string()), pa.array(x, pa.binary())], names=["d", "lang", "x"])

    got = sorted(tuple(r) for r in chosen.mapInArrow(run, "d long, lang string, x binary").collect())
    x = np.frombuffer(b"".join(bytes(r[2]) for r in got), np.float16).astype(np.float32).reshape(-1, DIM)
    return x, [r[1] for r in got]


def train(docs: DataFrame, sample_rows: int = SAMPLE_ROWS) -> Model:
    """`docs`: doc_id, text, lang of the rows to learn from."""
    return fit(*sample(docs, sample_rows))


def decide(m: Model, texts: list[str | None], ambiguous_below: float) -> tuple[list[str], np.ndarray, list[str], np.ndarray]:
    """Language, score, runner-up and whether the two lie close, of every text."""
    names, und = [*m.languages, "und"], len(m.languages)
    best, second = np.full(len(texts), und), np.full(len(texts), und)
    score, close = np.zeros(len(texts)), np.zeros(len(texts), bool)
    rows = [i for i, t in enumerate(texts) if und and has_letter(t)]
    if rows:
        loss = m.losses(np.stack([features(texts[i]) for i in rows]))
        order = np.argsort(loss, axis=1, kind="stable")
        p = np.exp(-m.code.shape[1] * (loss - loss.min(1, keepdims=True)))
        best[rows], score[rows] = order[:, 0], (p / p.sum(1, keepdims=True)).max(1)
        if und > 1:
            second[rows] = order[:, 1]
            two = np.sort(loss, axis=1)[:, :2]
            close[rows] = two[:, 1] - two[:, 0] < ambiguous_below
    return [names[i] for i in best], score, [names[i] for i in second], close


def predict(docs: DataFrame, model: Model, ambiguous_below: float = 0.05) -> DataFrame:
    """-> RESULT columns, for every row of `docs` (doc_id, text). `ambiguous_below`: gap of mean loss between the two best."""
    known = docs.sparkSession.sparkContext.broadcast(model)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for at in range(0, batch.num_rows, 1000):
                part = batch.slice(at, 1000)
                cols = [part.column(0), *map(pa.array, decide(known.value, part.column(1).to_pylist(), ambiguous_below))]
                yield pa.RecordBatch.from_arrays(cols, names=["doc_id", "lang_pred", "score", "runner_up", "ambiguous"])

    return docs.select("doc_id", "text").mapInArrow(frugal(run), RESULT)


def fold(doc_id: Column, folds: int) -> Column:
    """crc32 of the id's text, modulo `folds`."""
    return F.pmod(F.crc32(doc_id.cast("string").cast("binary")), F.lit(folds))


def identify(docs: DataFrame, folds: int = 3, held_out_fold: int = 1, **options) -> DataFrame:
    """Learn from the labelled rows outside the held-out fold, predict all: RESULT columns and held_out."""
    held_out = F.coalesce(fold(F.col("doc_id"), folds) == held_out_fold, F.lit(False))
    model = train(docs.where(~held_out).select("doc_id", "text", "lang"), **options)
    return predict(docs, model).withColumn("held_out", held_out)


def keep_identified(docs: DataFrame, folds: int = 3, held_out_fold: int = 1, ambiguous_below: float = 0.05, **options) -> DataFrame:
    """The documents whose language can be told: `und` and ambiguous ones go. Decided row by row in one pass, without a shuffle."""
    held_out = F.coalesce(fold(F.col("doc_id"), folds) == held_out_fold, F.lit(False))
    known = docs.sparkSession.sparkContext.broadcast(train(docs.where(~held_out).select("doc_id", "text", "lang"), **options))
    at = docs.columns.index("text")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for first in range(0, batch.num_rows, 1000):
                part = batch.slice(first, 1000)
                lang, _, _, close = decide(known.value, part.column(at).to_pylist(), ambiguous_below)
                yield part.filter(pa.array((np.array(lang) != "und") & ~close))

    return docs.mapInArrow(frugal(run), docs.schema)
