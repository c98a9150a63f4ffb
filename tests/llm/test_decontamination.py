import random
import tracemalloc

import numpy as np

from equicenter.llm import decontamination as D


def distance(item, text):
    """Edits between the item and its best region, by the full table."""
    row = [0] * (len(text) + 1)
    for i, a in enumerate(item):
        new = [i + 1]
        for j, b in enumerate(text):
            new.append(min(row[j] + (a != b), row[j + 1] + 1, new[j] + 1))
        row = new
    return min(row)


def mutate(rng, s, n):
    s = list(s)
    for _ in range(n):
        i = rng.randrange(len(s))
        s[i : i + 1] = rng.choice([[], [rng.choice("abcdefgh")], [s[i], rng.choice("abcdefgh")]])
    return "".join(s)


def test_against_full_alignment(spark):
    rng = random.Random(7)
    words = ["".join(rng.choices("abcdefgh", k=rng.randrange(2, 7))) for _ in range(60)]
    text = lambda n: " ".join(rng.choices(words, k=n))
    items = [(i, text(rng.randrange(3, 40))) for i in range(12)] + [(50, None), (51, ""), (52, "ab"), (53, text(20))]
    docs = []
    for i in range(60):
        inside = mutate(rng, rng.choice(items[:12])[1], rng.randrange(0, 14)) if i % 2 else ""
        docs.append((i, f"{text(rng.randrange(0, 30))} {inside.upper()}!! {text(rng.randrange(0, 30))}"))
    docs += [(100, None), (101, ""), (102, items[0][1]), (103, "x" + items[1][1][1:] + " " + items[0][1]), (104, items[2][1]), (104, items[2][1])]
    df = spark.createDataFrame([(*d, 0) for d in docs], "doc_id long, text string, item_id int")
    got = D.contaminated(df, spark.createDataFrame(items, "item_id long, text string"))
    found = {(r["doc_id"], r["item_id"]): r["edits"] for r in got.collect()}
    want = {}
    for d, x in docs:
        raw = D.normalise(x)
        for i, t in items:
            item = D.normalise(t)
            if not item:
                continue
            if len(item) < D.Q:
                if b" " + item + b" " in b" " + raw + b" ":
                    want[d, i] = 0
            elif raw and (n := distance(item, raw)) <= D.edit_budget(len(item), D.BUDGET):
                want[d, i] = n
    assert found == want and len(found) > 25 and max(found.values()) > 2
    clean = D.drop_contaminated(df, spark.createDataFrame(items, "item_id long, text string"))
    assert {r["doc_id"] for r in clean.collect()} == {d for d, _ in docs} - {d for d, _ in found} and clean.columns == df.columns


def test_blocks_of_the_benchmark_cover_all_items(spark):
    items = [(i, f"benchmark item number {i} has its own words {i * 7919} and so on") for i in range(40)]
    docs = [(i, f"before {t} after") for i, t in items]
    frames = spark.createDataFrame(docs, "doc_id long, text string"), spark.createDataFrame(items, "item_id long, text string")
    assert len(list(D.blocks(frames[1], 300))) > 5
    pairs = lambda n: {(r["doc_id"], r["item_id"], r["edits"]) for r in D.contaminated(*frames, block_bytes=n).collect()}
    assert pairs(300) == pairs(1 << 20) >= {(i, i, 0) for i in range(40)}


def test_batched_alignment_on_one_band():
    rng = random.Random(1)
    items = [np.frombuffer("".join(rng.choices("abc", k=n)).encode(), np.uint8) for n in (20, 35, 9)]
    texts = [np.frombuffer("".join(rng.choices("abc", k=50)).encode(), np.uint8) for _ in range(3)]
    found = D.banded_distances(items, texts, [-40, -40, -40], [100, 100, 100])
    assert [f[0] for f in found] == [distance(i.tobytes(), t.tobytes()) for i, t in zip(items, texts)]


def test_empty_sides(spark):
    docs, items = spark.createDataFrame([(1, "a b")], "doc_id long, text string"), spark.createDataFrame([(1, "some benchmark text")], "item_id long, text string")
    assert D.contaminated(docs, items.limit(0)).count() == 0 and D.contaminated(docs.limit(0), items).count() == 0
    assert D.drop_contaminated(docs, items).count() == 1


def test_families_of_items_against_full_alignment(monkeypatch):
    """Phrases shared by many items, tiny bounds everywhere: the same matches as comparing everything with everything."""
    rng = random.Random(5)
    for _ in range(12):
        for name, values in (("HEAVY", [1, 2, 5, 256]), ("MOST_HITS", [10, 200, 1 << 21]), ("MOST_ROWS", [1, 3, 20_000])):
            monkeypatch.setattr(D, name, rng.choice(values))
        words = ["".join(rng.choices("abcdefgh", k=rng.randrange(2, 7))) for _ in range(30)]
        text = lambda n: " ".join(rng.choices(words, k=n))  # noqa: E731,B023
        phrases, number = [text(5), text(8)], lambda: rng.randrange(100, 10000)
        shapes = [lambda: f"{phrases[0]} {number()}", lambda: f"{number()} {phrases[1]} {text(1)}", lambda: f"{phrases[0]} {text(2)} {phrases[1]}", lambda: text(rng.randrange(3, 20)), lambda: rng.choice(["ab", "a b", "hi"])]  # noqa: B023
        items = [D.normalise(rng.choices(shapes, [6, 3, 2, 4, 1])[0]()) for _ in range(20)]
        items += items[:3]
        texts = []
        for _ in range(20):
            inside = mutate(rng, max(rng.sample(items, 3), key=len).decode() + "  ", rng.randrange(5)) if rng.random() < 0.7 else rng.choice(phrases)
            texts.append(D.normalise(f"{text(rng.randrange(10))} {inside} {text(rng.randrange(10))} {rng.choice(phrases)} {number()} {rng.choice(['', 'ab', 'a b'])}"))
        want = {}
        for d, raw in enumerate(texts):
            for k, item in enumerate(items):
                if len(item) < D.Q:
                    if b" " + item + b" " in b" " + raw + b" ":
                        want[d, k] = 0
                elif (n := distance(item, raw)) <= D.edit_budget(len(item), D.BUDGET):
                    want[d, k] = n
        assert {(d, k): e for d, k, e, _, _ in D.search(D.Index(list(enumerate(items)), D.BUDGET), texts)} == want


def test_a_phrase_of_very_many_items_costs_little_memory():
    rng = random.Random(2)
    items = [(i, D.normalise(f"what is the value of {rng.randrange(10**7):07d}")) for i in range(50_000)]
    texts = [b"what is the value of " * 3 + b"abc"] * 30 + [b"so " + items[77][1] + b" then"]
    tracemalloc.start()
    index = D.Index(items, D.BUDGET)
    found = D.search(index, texts)
    most = tracemalloc.get_traced_memory()[1]
    tracemalloc.stop()
    assert (30, 77, 0) in {f[:3] for f in found} and {f[0] for f in found} == {30}
    assert all(distance(items[k][1], texts[30]) == e for _, k, e, _, _ in found)
    assert most < 400 << 20


def test_very_long_texts(spark):
    rng = random.Random(4)
    item = "a benchmark question of some length that nobody else asks " + "with digits 12345"
    long = " ".join(f"w{rng.randrange(10**6)}" for _ in range(200_000))
    docs = [(1, long + " " + item + " " + long), (2, long), (3, " " * 10**6), (4, "a" * 10**7), (5, "\n" * 10**6 + item)]
    got = D.contaminated(spark.createDataFrame(docs, "doc_id long, text string"), spark.createDataFrame([(9, item)], "item_id long, text string"))
    assert sorted((r["doc_id"], r["item_id"], r["edits"]) for r in got.collect()) == [(1, 9, 0), (5, 9, 0)]
