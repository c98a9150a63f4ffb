import itertools
import random
import zlib

import numpy as np
from pyspark.sql import functions as F

from equicenter.llm import sharding as S


def best(sizes, shards):
    """Least largest run over all ways to cut."""
    n, least = len(sizes), None
    for cuts in itertools.combinations(range(1, n), min(shards, n) - 1):
        worst = max(sum(sizes[a:b]) for a, b in zip((0, *cuts), (*cuts, n)))
        least = worst if least is None else min(least, worst)
    return least


def test_capacity_is_minimax():
    rng = random.Random(1)
    for _ in range(40):
        sizes = np.array([rng.randrange(1, 50) for _ in range(rng.randrange(1, 10))])
        shards = rng.randrange(1, 5)
        starts, capacity = S.cut(sizes, shards)
        assert capacity == best(list(sizes), shards)
        runs = np.split(sizes, starts)
        assert len(runs) <= shards and max(r.sum() for r in runs) <= capacity


def laws(spark, texts, shards=16):
    df = spark.createDataFrame([(i, t, 1) for i, t in enumerate(texts)], "doc_id long, text string, key int")
    out = {r["doc_id"]: r for r in S.shard_documents(df, shards).collect()}
    assert set(out) == set(range(len(texts)))
    where = {}
    for i, t in enumerate(texts):
        raw = (t or "").encode()
        assert out[i]["size"] == len(raw) + 1 and out[i]["text_crc32"] == zlib.crc32(raw)
        assert where.setdefault(t or "", out[i]["shard"]) == out[i]["shard"]
    load = [0] * shards
    for s in range(shards):
        own = [r for r in out.values() if r["shard"] == s]
        assert sorted(r["slot"] for r in own) == list(range(len(own)))
        load[s] = sum(r["size"] for r in own)
    return load


def test_even_loads(spark):
    rng = random.Random(2)
    load = laws(spark, ["x" * rng.randrange(0, 60) + str(rng.random()) for _ in range(3000)] + [None, "", "é"] * 3)
    assert max(load) - min(load) <= 0.02 * sum(load) / 16


def test_hot_group_sets_the_capacity_and_the_order_holds(spark):
    rng = random.Random(3)
    load = laws(spark, ["hot text"] * 800 + ["x" * rng.randrange(1, 30) + str(i) for i in range(800)])
    assert max(load) == 800 * 9
    df = spark.createDataFrame([("hot text",)] * 800 + [(f"t{i}",) for i in range(800)], "text string").withColumn("doc_id", F.monotonically_increasing_id())
    found = S.shard_documents(df).join(df, "doc_id").select("shard", F.xxhash64("text").alias("key")).distinct().orderBy("key").collect()
    assert [r["shard"] for r in found] == sorted(r["shard"] for r in found)


def test_coarse_plan_equals_exact_plan(spark):
    rng = random.Random(4)
    rows = [(rng.getrandbits(64) - 2**63, rng.randrange(1, 1000)) for _ in range(4000)]
    cuts = S.plan(spark.createDataFrame(rows, "key long, size long"), 16)
    sizes = np.array([n for _, n in sorted(rows)])
    assert cuts.capacity == S.smallest_capacity(sizes, 16)


def test_empty_few_and_repeated(spark):
    assert S.shard_documents(spark.createDataFrame([], "doc_id long, text string")).count() == 0
    out = S.shard_documents(spark.createDataFrame([(1, "a"), (1, "a"), (None, None)], "doc_id long, text string"))
    assert out.count() == 3 and out.select(F.countDistinct("shard", "slot")).first()[0] == 3


def test_very_long_texts(spark):
    load = laws(spark, ["a" * 10**6, " " * 10**6, *(f"text {i}" for i in range(100))])
    assert max(load) == 10**6 + 1
