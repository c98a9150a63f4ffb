import hashlib
import random
from collections import Counter

import numpy as np
import pytest

from equicenter.llm import suffix_dedup as S


def covered(raw, n):
    seen, out = Counter(t[i : i + n] for t in raw for i in range(len(t) - n + 1)), []
    for t in raw:
        mask = np.zeros(len(t), bool)
        for i in range(len(t) - n + 1):
            if seen[t[i : i + n]] > 1:
                mask[i : i + n] = True
        out.append(mask)
    return out


def brute(texts):
    raw = [(t or "").encode() for t in texts]
    out = []
    for t, gone, again in zip(raw, covered(raw, 400), covered(raw, 300)):
        kept = np.frombuffer(t, np.uint8)[~gone].tobytes()
        out.append((len(t), int(gone.sum()), len(S.ranges(gone)[0]), hashlib.sha256(kept).hexdigest(), int(again.sum())))
    return out


@pytest.mark.parametrize("crowd", [1 << 20, 2000, 0])
def test_table_against_brute_force(spark, monkeypatch, crowd):
    monkeypatch.setattr(S, "CROWD_BYTES", crowd)
    rng = random.Random(4)
    words = ["".join(rng.choices("abcdeé", k=rng.randrange(1, 8))) for _ in range(400)]
    text = lambda n: " ".join(rng.choices(words, k=n))
    base = [text(300) for _ in range(12)]
    texts = base + [b[:600] + "#" + b[600:] for b in base[:6]] + base[:2] * 3 + ["a" * 900, "ab" * 500, "x" * 399, "x" * 399, None, "", base[0][:399] + "!", text(50) + base[3][100:500] + text(60), base[4] * 3, "q" * 350, "q" * 350, text(40) + base[5][40:390] + text(40)]
    rows = [(i, t, 0) for i, t in enumerate(texts)] + [(0, texts[0], 0), (None, base[7], 0)]
    out = S.remove_repeats(spark.createDataFrame(rows, "doc_id long, text string, h int"), with_spans=True).collect()
    want = sorted((str(d), *x) for (d, *_), x in zip(rows, brute([t for _, t, _ in rows])))
    assert sorted((str(r["doc_id"]), r["n_bytes"], r["n_removed"], r["n_spans"], r["kept_sha256"], r["n_repeated"]) for r in out) == want
    assert all(sum(s["end"] - s["start"] for s in r["removed"] or []) == r["n_removed"] for r in out)


def test_merge_derives_common_prefixes():
    rng = random.Random(5)
    contexts = [bytes(rng.choices(b"ab", k=450)) for _ in range(3)]
    contexts += [contexts[0][:430] + b"z" * 20, contexts[1][17:] + b"y" * 30, b"a" * 500]
    windows = [len(c) - 299 for c in contexts]
    full = S.repeated_windows(contexts, windows, [1] * len(contexts), shard_bytes=10**6)
    split = S.repeated_windows(contexts, windows, [1] * len(contexts), shard_bytes=500)
    for size, which in ((400, 0), (300, 1)):
        seen = Counter(c[i : i + size] for c in contexts for i in range(len(c) - size + 1))
        for c, a, b in zip(contexts, full, split):
            want = [i + size <= len(c) and seen[c[i : i + size]] > 1 for i in range(len(c) - 299)]
            assert a[which].tolist() == b[which].tolist() == want


def test_interleave_and_shared_symbols():
    """Order and common prefixes of a merge of two shards equal those of sorting all suffixes."""
    rng = np.random.default_rng(3)
    raw = [rng.integers(0, 2, n) for n in (700, 800)]
    shards, seqs = [], []
    for x in raw:
        symbol = np.append(x, np.full(S.BLOCK, -1))
        begin = np.arange(len(symbol)) < S.BLOCK
        t = S.transform(symbol, begin)
        shards.append(t)
        seqs += [[int(symbol[j]) for j in range(p, len(symbol), S.BLOCK)][: S.DEPTH] for p in t.places]
    order, shared = S.merge(shards)
    keys = [seqs[e] for e in order]
    assert keys == sorted(seqs)
    for a, b, n in zip(keys, keys[1:], shared[1:]):
        same = 0
        while same < S.DEPTH and a[same : same + 1] == b[same : same + 1] and a[same : same + 1] and a[same] >= 0:
            same += 1
        assert n == same or (a == b and a[-1] < 0)


def test_hashes_and_sliding_minimum():
    raw = np.frombuffer(bytes(random.Random(1).choices(range(3), k=2000)), np.uint8)
    for n in (7, 32, 50):
        h, seen = S.block_hashes(raw, n), {}
        assert len(h) == len(raw) - n + 1 and all(seen.setdefault(raw[i : i + n].tobytes(), h[i]) == h[i] for i in range(len(h)))
    x = np.random.default_rng(0).integers(0, 2**63, 3000).astype(np.uint64)
    assert (S.sliding_min(x, 369) == np.array([x[i : i + 369].min() for i in range(len(x) - 368)])).all()


def test_every_window_is_owned_once():
    raw = np.frombuffer(("word " * 300 + "other text here " * 80).encode(), np.uint8)
    _, first, n, _ = S.owned_runs(raw)
    assert sorted(w for a, m in zip(first, n) for w in range(a, a + m)) == list(range(len(raw) - 299))


def test_empty(spark):
    assert S.remove_repeats(spark.createDataFrame([], "doc_id long, text string")).count() == 0


def test_very_long_texts(spark):
    rng = random.Random(6)
    passage = " ".join(f"w{rng.randrange(10**6)}" for _ in range(80))
    long = " ".join(f"v{rng.randrange(10**9)}" for _ in range(150_000))
    docs = [(1, long + passage), (2, passage + "x"), (3, " " * 10**6), (4, "ab" * 600_000)]
    got = {r["doc_id"]: r for r in S.remove_repeats(spark.createDataFrame(docs, "doc_id long, text string")).collect()}
    assert [got[i]["n_removed"] for i in (1, 2, 3, 4)] == [len(passage), len(passage), 10**6, 1_200_000]


def test_a_large_family_of_edited_copies(spark, monkeypatch):
    monkeypatch.setattr(S, "CROWD_BYTES", 20_000)
    rng = random.Random(7)
    base = "".join(rng.choices("abcdefgh ", k=1500))
    texts = []
    for _ in range(120):
        x = list(base)
        for _ in range(2):
            x[rng.randrange(len(x))] = rng.choice("XYZ")
        texts.append("".join(x))
    out = S.remove_repeats(spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")).orderBy("doc_id").collect()
    assert [(r["n_bytes"], r["n_removed"], r["n_spans"], r["kept_sha256"], r["n_repeated"]) for r in out] == brute(texts)
