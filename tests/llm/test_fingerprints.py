import hashlib
import random

from equicenter.llm import fingerprints as P


def test_edit_study(spark):
    rng = random.Random(2)
    texts = [" ".join(rng.choices([f"w{j}" for j in range(200)], k=rng.randrange(0, 300))) for _ in range(60)]
    texts[3], texts[4], texts[10] = None, "é" * 9, texts[11]
    order = list(range(60))
    rng.shuffle(order)
    df = spark.createDataFrame([(i * 3, texts[i], 0) for i in order], "doc_id long, text string, b int")
    out = {r["doc_id"]: r for r in P.edit_study(df).collect()}
    assert len(out) == 60
    for i in range(60):
        x, nxt, r = texts[i] or "", texts[(i + 1) % 60] or "", out[i * 3]
        k = len(x) // 4
        e = x[: len(x) - k] + nxt[:k]
        hexed = lambda t: f"{P.fingerprint(t) & (2**64 - 1):016x}"
        assert (r["n_chars"], r["edited_sha256"]) == (len(x), hashlib.sha256(e.encode()).hexdigest())
        assert (r["fingerprint"], r["edited_fingerprint"]) == (hexed(x), hexed(e))
        same = lambda a, b: 1 - ((P.fingerprint(a) ^ P.fingerprint(b)) & (2**64 - 1)).bit_count() / 64
        assert r["near_edited"] == same(x, e) and r["near_next"] == same(x, nxt)
    assert out[30]["fingerprint"] == out[33]["fingerprint"]


def test_ranges_and_guests(spark):
    docs = spark.createDataFrame([(i, f"text {i}") for i in range(500)], "doc_id long, text string")
    rows = P.with_next(docs, lambda pairs: ((d, following) for d, _, following, _ in pairs), "doc_id long, following string", rows_per_range=40).collect()
    assert sorted((r["doc_id"], r["following"]) for r in rows) == [(i, f"text {(i + 1) % 500}") for i in range(500)]


def test_lookup_finds_all_within_the_radius(spark):
    rng = random.Random(3)
    stored = [rng.getrandbits(64) - 2**63 for _ in range(60)]
    queries = []
    for f in stored[:30]:
        for b in rng.sample(range(63), rng.randrange(0, 5)):
            f ^= 1 << b
        queries.append(f)
    frame = lambda xs: spark.createDataFrame([(x,) for x in xs], "fp long")
    found = {(r["query_fp"], r["fp"], r["distance"]) for r in P.within(frame(queries), frame(stored + stored), 3).collect()}
    gap = lambda a, b: ((a ^ b) & (2**64 - 1)).bit_count()
    assert found == {(q, f, gap(q, f)) for q in queries for f in stored if gap(q, f) <= 3}


def test_small_tables(spark):
    one = P.edit_study(spark.createDataFrame([(7, "a b c d e f g h")], "doc_id long, text string")).collect()[0]
    assert one["near_next"] == 1.0
    assert P.edit_study(spark.createDataFrame([], "doc_id long, text string")).count() == 0
    twice = P.edit_study(spark.createDataFrame([(1, "a b"), (1, "a b"), (2, "c")], "doc_id long, text string"))
    assert twice.count() == 3


def test_lookup_in_the_study(spark):
    rng = random.Random(9)
    base = [rng.choice("abcdefghij") + str(rng.randrange(99)) for _ in range(400)]
    texts = []
    for i in range(40):
        w = base[:]
        for _ in range(i // 8):
            w[rng.randrange(400)] = "z"
        texts.append(" ".join(w))
    rows = [(i * 50, x) for i, x in enumerate(texts)] + [(None, texts[0])]
    fps = [P.fingerprint(x) for _, x in rows]
    out = P.edit_study(spark.createDataFrame(rows, "doc_id long, text string")).collect()
    for r in out:
        if r["doc_id"] is None or r["doc_id"] % 100:
            assert r["n_within"] is None
        else:
            own = fps[r["doc_id"] // 50]
            assert r["n_within"] == sum(((own ^ f) & (2**64 - 1)).bit_count() <= 3 for f in fps) - 1
    assert len(out) == 41 and max(r["n_within"] or 0 for r in out) > 5


def test_null_ids_and_very_long_texts(spark):
    rows = [(None, "b"), (None, "a"), (None, "c")]
    for more in ([], [(3, "d " * 500_000), (4, " " * 10**6), (5, "e" * 10**6)]):
        out = P.edit_study(spark.createDataFrame(rows + more, "doc_id long, text string")).collect()
        assert len(out) == len(rows + more)
    same = {r["doc_id"]: r for r in out}
    assert same[5]["n_chars"] == 10**6 and same[4]["fingerprint"] == "0" * 16
