from collections import Counter


import corpus_pipeline
from equicenter.llm import decontamination

from test_similar_sets import kept_by_brute_force


def test_stages_take_effect(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    columns = docs.columns
    planted = spark.createDataFrame([(10**6, "12 34", "en", "s", 5)], docs.schema)
    now = docs.unionByName(planted)
    names = [n for n, _ in corpus_pipeline.STAGES]
    assert names == ["language_id", "line_dedup", "simhash_near_dedup", "benchmark_decontamination", "best_fit_packing"]
    for name, stage in corpus_pipeline.STAGES:
        before = {r["doc_id"]: r for r in now.collect()}
        after_df = stage(spark, now, sf)
        after = after_df.collect()
        ids = [r["doc_id"] for r in after]
        if name != "best_fit_packing":
            assert after_df.columns == columns and len(ids) == len(set(ids))
        if name == "language_id":
            assert 10**6 not in ids and len(ids) == len(before) - 1
        elif name == "line_dedup":
            assert set(ids) == set(before)
            lines = Counter((r["source"], x) for r in before.values() for x in set((r["text"] or "").split("\n")) if x.strip())
            total = Counter(r["source"] for r in before.values())
            bad = {k for k, n in lines.items() if n >= 3 and n > 0.1 * total[k[0]]}
            for r in after:
                own = before[r["doc_id"]]
                kept = [x for x in own["text"].split("\n") if (own["source"], x) not in bad]
                assert r["text"] == "\n".join(kept) and r["n_chars"] == len(r["text"])
        elif name == "simhash_near_dedup":
            rows = [(d, r["text"]) for d, r in before.items()]
            assert set(ids) == {rows[i][0] for i in kept_by_brute_force(rows)[0]}
        elif name == "benchmark_decontamination":
            items = [decontamination.normalise(r["text"]) for r in spark.read.parquet(f"{sf}/benchmark.parquet").collect()]
            leaks = {d for d, r in before.items() if any(i in decontamination.normalise(r["text"]) for i in items)}
            assert leaks and set(ids) == set(before) - leaks
        else:
            assert set(ids) == set(before)
        now = spark.createDataFrame(after, after_df.schema)



def test_run_writes_and_rereads_every_stage(spark, sf):
    out = corpus_pipeline.run(spark, sf)
    assert {"doc_id", "piece", "sequence_id", "offset"} <= set(out.columns) and out.count() > 100


def test_stages_on_hard_tables(spark, sf):
    """Nulls, blanks, repeated rows and ids, a very long text, and empty tables."""
    schema = spark.read.parquet(f"{sf}/documents.parquet").schema
    prose = [r["text"] for r in spark.read.parquet(f"{sf}/documents.parquet").where("lang = 'en'").limit(30).collect()]
    rows = [(i, x, "en", f"s{i}", len(x)) for i, x in enumerate(prose)]
    rows += [rows[0], (0, prose[1] + " other", "en", "s0", 9), (None, prose[2], None, None, None), (None, None, None, None, None), (90, "", "en", "", 0), (91, " " * 10**6, None, "s", 10**6), (92, "word " * 10**5, "en", "s", 1)]
    for given in (rows, []):
        now = spark.createDataFrame(given, schema)
        for name, stage in corpus_pipeline.STAGES:
            out = stage(spark, now, sf)
            got = out.collect()
            if name != "best_fit_packing":
                assert out.columns == [f.name for f in schema] and len(got) <= now.count()
            if name == "language_id":
                assert len(got) > 20 if given else not got
            if name == "simhash_near_dedup" and given:
                assert len([r for r in got if r["doc_id"] == 0]) <= 2
            now = spark.createDataFrame(got, out.schema)
        assert bool(got) == bool(given)


def test_stages_hold_few_rows_at_once(spark, tmp_path, monkeypatch):
    """Executors and their Python workers exchange at most 1000 rows at once while the pipeline runs; the session's setting is kept."""
    from equicenter.llm import memory

    def sizes(spark, docs, sf_dir):
        def run(batches):
            for b in batches:
                yield b.slice(0, 1).set_column(0, "doc_id", [b.num_rows])

        return docs.coalesce(1).mapInArrow(memory.frugal(run), docs.schema)

    spark.range(5000).selectExpr("id AS doc_id", "'x' AS text").write.parquet(f"{tmp_path}/documents.parquet")
    before = spark.conf.get(memory.BATCH)
    monkeypatch.setattr(corpus_pipeline, "STAGES", [("sizes", sizes)])
    got = [r["doc_id"] for r in corpus_pipeline.run(spark, str(tmp_path)).collect()]
    assert sum(got) == 5000 and max(got) <= 1000 and spark.conf.get(memory.BATCH) == before
