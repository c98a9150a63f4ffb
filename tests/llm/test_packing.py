import random
import zlib
from collections import Counter

import numpy as np
from equicenter import _tokenizer_assets
from tokenizers import Tokenizer

from equicenter.llm import packing as P


def check(spark, texts, capacity=1024):
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string").withColumn("rank", __import__("pyspark").sql.functions.lit(1))
    out = P.pack_documents(df, capacity=capacity).collect()
    tok = Tokenizer.from_file(_tokenizer_assets.path("byte_bpe_50k.json"))
    pieces = {}
    for r in out:
        pieces.setdefault(r["doc_id"], []).append(r)
    for i, text in enumerate(texts):
        ids = tok.encode(text or "", add_special_tokens=False).ids + [2]
        own = sorted(pieces[i], key=lambda r: r["piece"])
        assert [r["piece"] for r in own] == list(range(len(own))) and own[0]["start"] == 0
        assert sum(r["length"] for r in own) == len(ids) and len(own) == -(-len(ids) // capacity)
        for r in own:
            assert zlib.crc32(np.array(ids[r["start"] : r["start"] + r["length"]], "<u4").tobytes()) == r["ids_crc32"]
        assert all(r["length"] == capacity for r in own[1:])
    bins = {}
    for r in out:
        bins.setdefault(r["sequence_id"], []).append((r["offset"], r["length"]))
    for places in bins.values():
        at = 0
        for offset, length in sorted(places):
            assert offset == at
            at += length
        assert at <= capacity
    return len(bins), [r["length"] for r in out]


def test_packs_whole_texts_gaplessly(spark):
    rng = random.Random(1)
    texts = [" ".join(rng.choices(["alpha", "beta", "ünï", "<|endoftext|>", "\n"], k=rng.randrange(1, 900))) for _ in range(60)] + [None, "", "same text"] + ["same text"] * 40
    n, lengths = check(spark, texts)
    assert n <= P.lower_bound(Counter(lengths), 1024) + 1
    check(spark, texts[:20], capacity=64)


def test_very_long_texts(spark):
    rng = random.Random(3)
    texts = ["\n" * 10**6, " " * 10**6, "ab" * 500_000, "a" + " " * 60_000 + "b" + "\t" * 60_000 + "'s c\u3000", "".join(rng.choices(" \n\t\xa0\x1c", k=200_000)) + "<|endoftext|>" + " " * 70_000, "word " * 100_000]
    check(spark, texts)


def test_ten_million_blanks():
    encode = P.encoder("byte_bpe_50k")
    assert encode(" " * 10**7) == encode(" ") * 10**7
    assert encode("\n" * 10**7 + "x") == encode("\n" * (10**7 - 1)) + encode("\nx")


def test_empty_table(spark):
    assert P.pack_documents(spark.createDataFrame([], "doc_id long, text string")).count() == 0


def test_local_search_beats_best_fit():
    # best fit leaves 6+... apart: 7 = 4 + 3 exchanges empty a bin
    counts = {6: 2, 5: 2, 4: 2, 3: 2, 2: 1}
    first = P.best_fit(counts, 10)
    after = P.local_search(first, 10, P.lower_bound(counts, 10))
    squares = lambda bins: sum(n * sum(p) ** 2 for p, n in bins.items())
    assert squares(after) >= squares(first) and sum(after.values()) <= sum(first.values())
    for bins in (first, after):
        total = Counter()
        for p, n in bins.items():
            assert sum(p) <= 10
            for x in p:
                total[x] += n
        assert total == counts


def test_random_histograms_stay_whole_and_near_the_bound():
    rng = random.Random(2)
    for _ in range(30):
        counts = Counter(rng.randrange(1, 65) for _ in range(rng.randrange(1, 400)))
        bound = P.lower_bound(counts, 64)
        first = P.best_fit(counts, 64)
        bins = P.local_search(first, 64, bound)
        total = Counter()
        for p, n in bins.items():
            assert sum(p) <= 64 and n > 0
            for x in p:
                total[x] += n
        assert total == counts and bound <= sum(bins.values()) <= sum(first.values())
        assert sum(bins.values()) <= bound * 1.05 + 1


def test_exchanges():
    assert P.best_transfer((5,), (4,), 1, 9) == (5, (5,), ())
    assert P.best_transfer((7, 6), (6, 2), 1, 2)[0] == 1
    assert P.best_transfer((4, 3), (5,), 2, 2) == (2, (4, 3), (5,))
    assert P.best_transfer((9,), (4, 3), 2, 2) == (2, (9,), (4, 3))
    assert P.exchanged((5, 3, 3), (3,), (7,)) == (7, 5, 3)


def test_local_search_goes_on_until_nothing_improves(monkeypatch):
    # one unit at a time, so that a bin takes 25,001 exchanges to empty
    monkeypatch.setattr(P, "best_transfer", lambda a, b, least, most: (1, (1,), ()) if least <= 1 <= most else None)
    monkeypatch.setattr(P, "exchanged", lambda p, out, into: tuple(x for x in [sum(p) - sum(out) + sum(into)] if x))
    assert P.local_search(Counter({(25_001,): 1, (25_002,): 1}), 60_000, 1) == Counter({(50_003,): 1})
