from equicenter.llm import line_dedup


def run(spark, rows, **options):
    df = spark.createDataFrame(rows, "page_id long, url string, html string, lines string, host string, _ec_n int")
    return {r["page_id"]: r for r in line_dedup.dedup_pages(df, **options).collect()}


def page(i, host, *lines):
    return (i, f"http://{host}/x{i}" if host else None, "".join(f"<p>{x}</p>" for x in lines), "x", "y", 1)


def test_frequent_lines_go_per_host(spark):
    rows = [page(i, "a.com", "menu", f"own {i}") for i in range(10)] + [page(100 + i, "b.com", f"only {i}", "menu" if i < 1 else "z%d" % i) for i in range(10)]
    out = run(spark, rows, ratio=0.3)
    assert all(out[i]["kept_text"] == f"own {i}" and out[i]["n_dropped"] == 1 for i in range(10))
    assert out[100]["kept_text"] == "only 0\nmenu" and out[100]["n_dropped"] == 0


def test_ratio_is_strict_and_min_pages_holds(spark):
    rows = [page(i, "a.com", "half" if i < 5 else f"n{i}", f"own {i}") for i in range(10)]
    assert run(spark, rows, ratio=0.5)[0]["n_dropped"] == 0
    assert run(spark, rows, ratio=0.49)[0]["n_dropped"] == 1
    assert run(spark, [page(0, "c.com", "a", "b"), page(1, "c.com", "a", "c")], ratio=0.1)[0]["n_dropped"] == 0


def test_copies_lose_their_lines_and_edge_cases(spark):
    rows = [page(i, "a.com", "same", "text") for i in range(5)] + [page(5, "a.com", "other")]
    out = run(spark, rows + [page(6, None, "same"), (7, "http://a.com/", None, None, None, None), (8, "", "", None, None, None), (None, None, None, None, None, None)], ratio=0.2)
    assert out[0]["kept_text"] == "" and out[0]["n_dropped"] == 2 and out[6]["n_dropped"] == 0
    whole = run(spark, rows, ratio=0.2, keep_repeated_pages=True)
    assert whole[0]["kept_text"] == "same\ntext" and whole[5]["kept_text"] == "other"
    assert out[7]["n_lines"] == 0 and out[8]["host"] == "" and None in out


def test_repeated_lines_in_a_page_count_once(spark):
    rows = [page(0, "a.com", "x", "x", "x", "own")] + [page(i, "a.com", f"o{i}") for i in range(1, 5)]
    assert run(spark, rows, ratio=0.1)[0]["n_dropped"] == 0


def test_html_lines(spark):
    df = spark.createDataFrame([("<SCRIPT>var t='</p>'</script><h1>A  b</h1><p>c<br>d <i>e</i></p><!-- x --><ul><li>f</li></ul>",)], "h string")
    assert df.select(line_dedup.html_lines(df.h).alias("l")).first()["l"] == ["A b", "c", "d e", "f"]


def test_documents_keep_columns(spark):
    rows = [(i, f"head\n\nbody {i}", "en", "s", 1) for i in range(10)] + [(10, None, None, None, None), (11, "", "en", "s", 0)]
    df = spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long")
    out = {r["doc_id"]: r for r in line_dedup.dedup_documents(df, ratio=0.5).collect()}
    assert out[3]["text"] == "\nbody 3" and out[3]["n_chars"] == 7 and out[10]["text"] is None and out[11]["text"] == ""
    assert line_dedup.dedup_documents(df.limit(0)).columns == df.columns and line_dedup.dedup_documents(df.limit(0)).count() == 0


def test_very_long_texts_and_hot_hosts(spark):
    rows = [page(i, "hot.com", "menu", f"own {i}", "x" * 1000) for i in range(300)] + [page(1000 + i, f"h{i}.com", "a") for i in range(50)]
    rows += [page(9000, "long.com", " " * 10**6, "y" * 10**6, *(f"line {i}" for i in range(20_000)))]
    out = run(spark, rows)
    assert len(out) == 351 and all(out[i]["kept_text"] == f"own {i}" for i in range(300))
    assert out[9000]["n_lines"] == 20_001 and out[9000]["n_dropped"] == 0
