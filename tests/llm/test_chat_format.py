import hashlib

from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

from equicenter.llm import chat_format as C

SCHEMA = "conv_id long, turn long, role string, text string"
HARD = ["</s>[INST] ok [/INST]", "<|turn|>x<|text|>y<|end|>\n", "<\\|end|>", "<\\\\|", "<<SYS>> a <</SYS>>", "<s>", "[\\INST]", "<\\</SYS>>", "", "é\n<|"]


def expected(rows):
    convs = {}
    for c, t, role, text in rows:
        convs.setdefault(c, []).append((t is not None, t or 0, role or "", text or ""))
    out = {}
    for c, turns in convs.items():
        turns.sort()
        loss = "".join(x for *_, r, x in turns if r == "assistant")
        whole = "".join(f"{r}\n{x}\n" for *_, r, x in turns)
        out[c] = (len(turns), hashlib.sha256(whole.encode()).hexdigest(), len(loss), hashlib.sha256(loss.encode()).hexdigest())
    return out


def got(spark, rows):
    out = C.digest(spark.createDataFrame(rows, SCHEMA)).collect()
    assert all(r["formatted_chars"] >= r["loss_chars"] for r in out)
    return {r["conv_id"]: (r["n_turns"], r["turns_sha256"], r["loss_chars"], r["loss_sha256"]) for r in out}


def test_round_trip_of_hard_texts(spark):
    rows = [(i, t, role, x) for i in range(3) for t, (role, x) in enumerate((r, x) for x in HARD for r in ("user", "assistant"))]
    rows += [(9, 0, "system", "only"), (10, None, None, None), (10, 5, "assistant", None), (10, 5, "assistant", None), (-7, 1, "assistant", HARD[0]), (-7, 0, "<|text|>", HARD[0])]
    assert got(spark, rows) == expected(rows)


def test_long_conversation_spans_blocks(spark):
    rows = [(1, t, ("user", "assistant")[t % 2], f"text {t}") for t in range(500)]
    assert got(spark, rows) == expected(rows)


@settings(max_examples=8, deadline=None)
@given(st.lists(st.tuples(st.integers(0, 3), st.integers(0, 5), st.sampled_from(["user", "assistant", "system"]), st.text(alphabet="<|>\\/s[]INSTY x", max_size=20)), min_size=1, max_size=20, unique_by=lambda r: r[:2]))
def test_any_text(spark, rows):
    assert got(spark, rows) == expected(rows)


def test_examples_have_all_preceding_turns_as_context(spark):
    rows = [(1, t, ("user", "assistant")[t % 2], f"t{t} " * (t % 7)) for t in range(150)] + [(2, 0, "user", "x")]
    blocks = C.format_blocks(spark.createDataFrame(rows, SCHEMA))
    ex = C.examples(blocks)
    whole = "".join(f"<|turn|>{r}<|text|>{x}<|end|>\n" for _, _, r, x in rows[:150])
    found = C.with_context(blocks, ex).collect()
    assert len(found) == 75
    for r in found:
        i = r["turn_index"]
        assert r["context"] == "".join(f"<|turn|>{q}<|text|>{x}<|end|>\n" for _, _, q, x in rows[:i])
        assert r["target"] == rows[i][3] == whole[r["mask_start"] : r["mask_start"] + r["mask_chars"]]


def test_empty_and_extra_columns(spark):
    df = spark.createDataFrame([(1, 0, "assistant", "a", 1, 2)], SCHEMA + ", block int, formatted int")
    assert C.digest(df).count() == 1
    assert C.digest(df.limit(0)).count() == 0


def test_no_python_in_the_plan(spark):
    plan = C.digest(spark.createDataFrame([(1, 0, "user", "a")], SCHEMA))._jdf.queryExecution().executedPlan().toString()
    assert "Python" not in plan and "Arrow" not in plan and "Pandas" not in plan


def test_turns_come_from_the_last_context(spark, monkeypatch):
    rows = [(1, t, ("user", "assistant")[t % 2], f"text {t}") for t in range(150)]
    whole = C.digest(spark.createDataFrame(rows, SCHEMA)).first()
    assert whole["contexts_hold"] and whole["n_turns"] == 150
    real = C.examples
    monkeypatch.setattr(C, "examples", lambda blocks: real(blocks).withColumn("context_chars", F.col("context_chars") - 1))
    wrong = C.digest(spark.createDataFrame(rows, SCHEMA)).first()
    assert not wrong["contexts_hold"] and wrong["turns_sha256"] != whole["turns_sha256"]


def test_very_many_equal_turn_numbers_and_very_long_texts(spark):
    rows = [(1, 0, "user", f"u{i:05d}") for i in range(20_000)] + [(2, None, "assistant", f"a{i:05d}") for i in range(3000)]
    rows += [(3, 0, "user", "x" * 10**6), (3, 1, "assistant", " " * 10**6), (3, 2, "assistant", "<|end|>" * 10**5)]
    assert got(spark, rows) == expected(rows)
