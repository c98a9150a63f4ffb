import math
import random
import zlib
from collections import Counter

import numpy as np
import pytest

from equicenter.llm import lm_scoring as L


def corpus(n=240):
    rng = random.Random(3)
    a, b = [f"a{i}" for i in range(40)], [f"b{i}" for i in range(40)]
    texts = [" ".join(rng.choices(rng.choice([a, b]), k=rng.randrange(1, 60))) for _ in range(n)]
    texts[5], texts[6], texts[7] = None, "", "ONLY once é"
    return list(enumerate(texts)) + [(3, texts[3])] * 2 + [(None, "a1 b2")]


def scored(spark, rows):
    return L.score(spark.createDataFrame([(*r, 0) for r in rows], "doc_id long, text string, n int")).collect()


@pytest.mark.parametrize("small", [False, True])
def test_base_counts_and_gain(spark, monkeypatch, small):
    if small:  # most words take the join
        monkeypatch.setattr(L, "DICT_WORDS", 10)
        monkeypatch.setattr(L, "HASH_WORDS", 20)
    rows = corpus()
    held = lambda d: d is not None and zlib.crc32(str(d).encode()) % 5 == 1
    c, ends = Counter(), 0
    for d, x in rows:
        if not held(d):
            c.update((x or "").encode().lower().split())
            ends += 1
    n, v = sum(c.values()) + ends, len(c) + 1
    want = sorted(
        (str(d), held(d), len(ws) + 1, 1 + sum(c[w] > 0 for w in ws), n, round(sum(math.log10((k + 0.5) / (n + 0.5 * (v + 1))) for k in [*(c[w] for w in ws), ends]), 6))
        for d, ws in ((d, (x or "").encode().lower().split()) for d, x in rows))
    out = scored(spark, rows)
    assert sorted((str(r["doc_id"]), r["held_out"], r["n_tokens"], r["n_known"], r["train_tokens"], round(r["base_score"], 6)) for r in out) == want
    test = [r for r in out if r["held_out"]]
    assert sum(r["score"] for r in test) > sum(r["base_score"] for r in test) * 0.97
    assert all(r["score"] < 0 for r in out)


def test_class_probabilities_are_normalised():
    counts = np.random.default_rng(1).integers(0, 100, L.CLASSES).astype(float)
    net = L.Net(counts)
    classes = np.array([0] * L.ORDER + [3])
    total = 0.0
    for c in range(L.CLASSES):
        classes[-1] = c
        total += 10 ** net.log10(classes, np.array([L.ORDER]))[0]
    assert abs(total - 1) < 1e-4


def test_training_lowers_perplexity():
    rng = np.random.default_rng(2)
    seq = np.concatenate([np.zeros(4, int), np.tile([5, 9, 5, 11], 2000)])
    places = np.arange(4, len(seq))
    counts = np.bincount(seq, minlength=L.CLASSES).astype(float)
    net = L.Net(counts)
    before = net.log10(seq, places).mean()
    net.learn(seq, places, rng, batch=256)
    assert net.log10(seq, places).mean() > before + 0.2


def test_edges(spark):
    assert scored(spark, [(1, None)])[0]["n_tokens"] == 1
    assert L.score(spark.createDataFrame([], "doc_id long, text string")).count() == 0


def test_scores_against_plain_recomputation(spark, monkeypatch):
    """Counts, classes, softmax over classes and shares within classes, with dictionaries and loops."""
    nets = []
    real = L.train
    monkeypatch.setattr(L, "train", lambda *a: nets.append(real(*a)) or nets[-1])
    rng = random.Random(3)
    vocabulary = [f"{rng.choice('abcdefgh')}{rng.choice('xyz')}{i}" for i in range(500)]
    texts = [" ".join(rng.choices(vocabulary, weights=range(500, 0, -1), k=rng.randrange(0, 60))) for _ in range(60)] + [None, "never seen Words", "A " * 300]
    out = {r["doc_id"]: r for r in L.score(spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")).collect()}
    split = lambda x: (x or "").lower().split()
    training = [x for i, x in enumerate(texts) if zlib.crc32(str(i).encode()) % 5 != 1]
    counts = Counter(w for x in training for w in split(x))
    tops = [w for w, _ in sorted(counts.items(), key=lambda c: (-c[1], c[0]))[: L.TOPS]]
    group = lambda w: 1 + L.TOPS + zlib.crc32(w.encode()[:2]) % L.GROUPS
    of = lambda w: 1 + tops.index(w) if w in tops else group(w)
    tokens, words = Counter(), Counter()
    for w, n in counts.items():
        if w not in tops:
            tokens[group(w)] += n
            words[group(w)] += 1
    net = nets[0]
    assert set(out) == set(range(len(texts)))
    for i, x in enumerate(texts):
        classes, total = [0] * L.ORDER, 0.0
        for w in [*split(x), None]:
            h = sum(net.context[classes[-1 - j]].astype(float) * net.scale[j] for j in range(L.ORDER))
            logits = [float(t @ h + b) for t, b in zip(net.target.astype(float), net.bias)]
            most = max(logits)
            c = 0 if w is None else of(w)
            total += (logits[c] - most - math.log(sum(math.exp(z - most) for z in logits))) / math.log(10)
            if c > L.TOPS:
                total += math.log10((counts[w] + 0.5) / (tokens[c] + 0.5 * (words[c] + 1)))
            classes.append(c)
        assert abs(out[i]["score"] - total) < 1e-3 * max(1, abs(total))
        assert out[i]["n_tokens"] == len(split(x)) + 1
