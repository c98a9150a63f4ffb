import random

import numpy as np

from equicenter.llm import language_id as L

WORDS = {"en": "the of and that with from this are".split(), "fr": "le la les des que dans pour avec".split(), "de": "der die und nicht mit für ist ein".split(), "pl": "nie się jest że na do który".split()}


def rows(n=400):
    rng = random.Random(1)
    out = []
    for i in range(n):
        lang = rng.choice(list(WORDS))
        out.append((i, " ".join(rng.choices(WORDS[lang], k=rng.randrange(8, 60))), lang))
    return out


SCHEMA = "doc_id long, text string, lang string, score int"


def frame(spark, data):
    return spark.createDataFrame([(*r, 1) for r in data], SCHEMA)


def test_held_out_accuracy_and_und(spark):
    data = rows() + [(1000, None, "en"), (1001, "", "en"), (1002, "123 ... 456", "fr"), (1003, "the of and that with", None), (None, "der die und nicht mit", "de")]
    out = {r["doc_id"]: r for r in L.identify(frame(spark, data)).collect()}
    held = [(out[d]["lang_pred"], lang) for d, _, lang in data if d in out and out[d]["held_out"] and d < 1000]
    assert len(held) > 80 and np.mean([a == b for a, b in held]) > 0.97
    assert [out[i]["lang_pred"] for i in (1000, 1001, 1002)] == ["und"] * 3 and out[1000]["score"] == 0
    assert out[1003]["lang_pred"] == "en" and out[None]["lang_pred"] == "de"
    assert all(0 <= r["score"] <= 1 for r in out.values())


def test_labels_of_held_out_rows_and_sources_play_no_part(spark):
    data = rows(200)
    held = {r["doc_id"] for r in L.identify(frame(spark, data)).collect() if r["held_out"]}
    other = [(d, t, "xx" if d in held else lang) for d, t, lang in data]
    key = lambda df: sorted((r["doc_id"], r["lang_pred"], r["score"]) for r in df.collect())
    assert key(L.identify(frame(spark, data))) == key(L.identify(frame(spark, other)))


def test_codewords_are_apart():
    for n in (1, 2, 3, 4, 7, 12):
        code = L.codewords(n)
        assert code.shape[0] == n and set(np.unique(code)) <= {-1.0, 1.0}
        if n > 1:
            gaps = (code.shape[1] - code @ code.T) / 2
            assert gaps[~np.eye(n, dtype=bool)].min() >= max(1, code.shape[1] // 5)


def test_one_bit_error_is_corrected():
    code = L.codewords(4)
    m = L.Model(list("abcd"), code, np.eye(code.shape[1], dtype=np.float32), np.zeros(code.shape[1], np.float32), np.ones(code.shape[1]))
    for i in range(4):
        for bit in range(code.shape[1]):
            margins = 3 * code[i].copy()
            margins[bit] *= -1
            assert m.losses(margins[None]).argmin() == i


def test_ambiguous_texts_and_filter(spark):
    data = rows() + [(2000, " ".join(WORDS["en"] + WORDS["fr"]) * 3, "en"), (2001, "77 88", "en")]
    df = frame(spark, data)
    kept = L.keep_identified(df)
    ids = {r["doc_id"] for r in kept.collect()}
    assert 2001 not in ids and len(ids & set(range(400))) >= 396 and kept.columns == df.columns


def test_no_labels_one_language_and_empty(spark):
    out = L.identify(frame(spark, [(1, "abc", None)])).collect()
    assert out[0]["lang_pred"] == "und"
    out = L.identify(frame(spark, [(i, "abc def", "en") for i in range(10)])).collect()
    assert {r["lang_pred"] for r in out} == {"en"}
    assert L.identify(frame(spark, rows(5)).limit(0)).count() == 0


def test_more_languages_than_sample_rows(spark):
    docs = [(i, f"{chr(97 + i % 12) * 3} {chr(98 + i % 12) * 4} word", f"l{i % 12:02d}") for i in range(120)]
    x, labels = L.sample(spark.createDataFrame(docs, "doc_id long, text string, lang string"), 5)
    assert len(set(labels)) == 12 and len(labels) == 12 and len(x) == 12


def test_repeated_rows_are_learned_once_and_long_texts_are_read(spark):
    docs = [(1, "same text here", "en")] * 50 + [(2, "andere worte", "de"), (3, "x" * 10**6, "xx"), (4, " " * 10**6, "en")]
    df = spark.createDataFrame(docs, "doc_id long, text string, lang string")
    assert len(L.sample(df, 100)[1]) == 3
    assert L.predict(df, L.train(df)).count() == 53


def test_decoding_against_plain_recomputation(spark):
    """Features, bit losses and the choice of the codeword, with dictionaries and loops."""
    import math

    data = rows(120)
    df = spark.createDataFrame([(r[0], r[1], r[2]) for r in data], "doc_id long, text string, lang string")
    m = L.train(df)
    got = {r["doc_id"]: r for r in L.predict(df, m).collect()}
    for doc_id, text, *_ in data:
        if not L.has_letter(text):
            assert got[doc_id]["lang_pred"] == "und"
            continue
        raw, counts = f" {text.lower()} ".encode(), {}
        for n in (2, 3):
            for i in range(len(raw) - n + 1):
                gram = int.from_bytes(raw[i : i + n], "little") + (1 << 24 if n == 3 else 0)
                slot = (gram * 2654435761 % 2**32) >> 20
                counts[slot] = counts.get(slot, 0) + 1
        total = sum(counts.values())
        losses = []
        for code in m.code:
            loss = 0.0
            for bit, sign in enumerate(code):
                margin = sum(math.sqrt(c / total) * float(m.weights[s, bit]) for s, c in counts.items()) + float(m.bias[bit])
                loss += float(m.trust[bit]) * math.log1p(math.exp(-margin * float(sign)))
            losses.append(loss / float(m.trust.sum()))
        order = sorted(range(len(losses)), key=lambda k: losses[k])
        if losses[order[1]] - losses[order[0]] > 1e-4:
            assert got[doc_id]["lang_pred"] == m.languages[order[0]] and got[doc_id]["runner_up"] == m.languages[order[1]] or losses[order[2]] - losses[order[1]] < 1e-4
        assert got[doc_id]["ambiguous"] == (losses[order[1]] - losses[order[0]] < 0.05) or abs(losses[order[1]] - losses[order[0]] - 0.05) < 1e-3
