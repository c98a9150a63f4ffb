import random
import re

import xxhash

from equicenter.llm import simhash_dedup as S
from equicenter.llm.components import components


def brute(texts, radius=2):
    fps = []
    for x in texts:
        w = re.findall(r"[^\x20\x09-\x0D]+", re.sub("[A-Z]", lambda m: m[0].lower(), x or ""))
        sh = [" ".join(w[i : i + 3]) for i in range(len(w) - 2)] if len(w) >= 3 else [" ".join(w)] if w else []
        hs = [xxhash.xxh64_intdigest(z.encode(), seed=42) for z in sh]
        fps.append(sum(1 << b for b in range(64) if 2 * sum(v >> b & 1 for v in hs) > len(hs)))
    comp = list(range(len(fps)))
    changed = True
    while changed:
        changed = False
        for i in range(len(fps)):
            for j in range(len(fps)):
                if (fps[i] ^ fps[j]).bit_count() <= radius and comp[j] < comp[i]:
                    comp[i], changed = comp[j], True
    return fps, comp


def test_against_brute_force(spark):
    rng = random.Random(5)
    words = [f"w{i}" for i in range(50)] + ["É", "ABC", "x\x1cy"]
    base = [" ".join(rng.choices(words, k=rng.randrange(0, 400))) for _ in range(25)]
    texts = base + [b + " tail" for b in base] + ["A b\tC"] * 30 + [None, "", " \n", "one", "one two"] + [" ".join(b.split()[:-1]) for b in base]
    df = spark.createDataFrame([(i, x, 0) for i, x in enumerate(texts)], "doc_id long, text string, fp int")
    out = sorted(S.near_groups(df).collect())
    fps, comp = brute(texts)
    assert [r["fp"] & (2**64 - 1) for r in out] == fps and [r["component_id"] for r in out] == comp
    assert len(set(comp)) < len(set(fps))
    kept = {r["doc_id"] for r in S.keep_one(df).collect()}
    assert kept == set(comp) and S.keep_one(df).columns == df.columns


def test_ball_hashing_finds_every_pair_within_the_radius(spark):
    rng = random.Random(6)
    fps = {rng.getrandbits(64) - 2**63 for _ in range(40)}
    for f in list(fps)[:20]:
        g = f
        for b in rng.sample(range(63), rng.randrange(1, 4)):
            g ^= 1 << b
        fps.add(g)
    chain = 12345
    for b in range(0, 60, 2):  # each two bits from the one before: one component
        fps.add(chain)
        chain ^= 3 << b
    df = spark.createDataFrame([(f,) for f in fps], "fp long")
    found = {r["node"]: r["component"] for r in components(S.links(df)).collect()}
    label = {f: f for f in fps}
    for _ in range(40):
        for f in fps:
            label[f] = min(label[g] for g in fps if ((f ^ g) & (2**64 - 1)).bit_count() <= 2)
    assert {f: found.get(f, f) for f in fps} == label


def test_components_of_paths_and_stars(spark):
    edges = [(i, i + 1) for i in range(60)] + [(100, 100 + i) for i in range(1, 50)] + [(7, 7), (300, 200), (200, 250)]
    found = {r["node"]: r["component"] for r in components(spark.createDataFrame(edges, "u long, v long")).collect()}
    assert found == {**{i: 0 for i in range(61)}, **{100 + i: 100 for i in range(50)}, 300: 200, 250: 200, 200: 200}
    assert components(spark.createDataFrame([], "u long, v long")).count() == 0


def test_empty_nulls_and_repeats(spark):
    df = spark.createDataFrame([(1, "a b c d"), (1, "a b c d"), (None, "a b c d"), (2, None)], "doc_id long, text string")
    out = S.near_groups(df).collect()
    assert len(out) == 4 and {r["component_id"] for r in out} == {1, 2}
    assert S.near_groups(df.limit(0)).count() == 0
    assert S.keep_one(df).count() == 4
