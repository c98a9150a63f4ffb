"""Line dedup by site-relative frequency.

For each host: the share of the host's pages that contain a line. Lines whose share exceeds `ratio` (and which stand on
at least `min_pages` pages) are boilerplate and go from every page of that host.

Plan: lines are reduced to 64-bit hashes before the only wide aggregation (partial aggregation per task, so a hot host
or line arrives as one row per task). A host has at most (mean lines per page / ratio) boilerplate lines, so the set
that is joined back is one short array per host. Pages are joined on host and a salt: hosts with more than a
200th of all pages (fewer than 200, hence a list in the plan) are dealt over as many keys as their share of two keys per
shuffle partition, all others over one.

Defined results: null text -> no lines, kept as null; null or empty host -> nothing is dropped; blank lines are never
boilerplate; repeated rows count as pages each; a page all of whose lines are boilerplate keeps none of them
(`keep_repeated_pages` keeps such a page whole).
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from equicenter.plans import scratch

# Element names that end a line of text in HTML.
BLOCK_TAGS = "p|div|br|hr|li|ul|ol|dl|dt|dd|nav|h[1-6]|article|aside|section|header|footer|main|title|table|tr|td|th|head|body|html|form|pre|blockquote|!doctype"
HOST = r"^[A-Za-z][A-Za-z0-9+.-]*://(?:[^/?#@]*@)?([^/?#:]+)"
DROPPED_ELEMENTS = (r"(?is)<script\b.*?</script\s*>", r"(?is)<style\b.*?</style\s*>", r"(?s)<!--.*?-->")


def host_of(url: Column) -> Column:
    return F.lower(F.regexp_extract(F.coalesce(url, F.lit("")), HOST, 1))


def html_lines(html: Column) -> Column:
    """Non-blank lines of the visible text, single spaces between words."""
    for pattern in DROPPED_ELEMENTS:
        html = F.regexp_replace(html, pattern, "")
    html = F.regexp_replace(html, rf"(?i)</?(?:{BLOCK_TAGS})\b[^>]*>", "\n")
    html = F.regexp_replace(F.regexp_replace(html, r"<[^>]*>", ""), r"[ \t\r]+", " ")
    return F.filter(F.transform(F.split(html, "\n", -1), lambda x: F.trim(x)), lambda x: x != "")


HOT_SHARE = 200


def boilerplate(pages: DataFrame, totals: DataFrame, host: Column, lines: Column, ratio: float, min_pages: int) -> DataFrame:
    """One row per host that has any: (_ec_host, _ec_bad: array of line hashes). `totals`: _ec_host, _ec_total."""
    # an array_distinct of hashes keeps one row per line and page
    hashed = F.array_distinct(F.transform(F.filter(lines, lambda x: F.trim(x) != ""), lambda x: F.xxhash64(x)))
    per_line = (
        pages.select(host.alias("_ec_host"), F.explode(hashed).alias("_ec_line"))
        .where(F.col("_ec_host") != "")
        .groupBy("_ec_host", "_ec_line").agg(F.count(F.lit(1)).alias("_ec_n"))
        .where(F.col("_ec_n") >= min_pages)
    )
    return (
        per_line.join(totals, "_ec_host")
        .where(F.col("_ec_n") > F.lit(ratio) * F.col("_ec_total"))
        .groupBy("_ec_host").agg(F.collect_list("_ec_line").alias("_ec_bad"))
    )


def mark_boilerplate(
    pages: DataFrame, host: Column, lines: Column, *, ratio: float = 0.1, min_pages: int = 3, keep_repeated_pages: bool = False
) -> DataFrame:
    """`pages` with _ec_host, _ec_lines (array), _ec_kept (array of the lines that stay)."""
    host = F.coalesce(host, F.lit(""))
    totals = scratch.keep(pages.select(host.alias("_ec_host")).groupBy("_ec_host").agg(F.count(F.lit(1)).alias("_ec_total")), "host-totals")
    n = totals.agg(F.sum("_ec_total")).first()[0] or 0
    hot = totals.where(F.col("_ec_total") * HOT_SHARE > n).collect()  # fewer than HOT_SHARE rows
    many = 2 * scratch.partitions(pages.sparkSession)
    keys = F.create_map(*(F.lit(x) for r in hot for x in (r["_ec_host"], max(1, -(-r["_ec_total"] * many // n))))) if hot else None
    bad = boilerplate(pages, totals, host, lines, ratio, min_pages)
    salts_of = lambda c: F.coalesce(F.try_element_at(keys, c), F.lit(1)) if hot else F.lit(1)
    whole_row = [c for c, kind in pages.dtypes if not kind.startswith("map")]
    salt = F.pmod(F.xxhash64(*whole_row), salts_of(host).cast("long")).cast("int")
    salts = F.sequence(F.lit(0), salts_of(F.col("_ec_host")).cast("int") - 1)
    with_lines = pages.withColumns({"_ec_host": host, "_ec_lines": lines, "_ec_salt": salt})
    out = with_lines.join(bad.withColumn("_ec_salt", F.explode(salts)), ["_ec_host", "_ec_salt"], "left").drop("_ec_salt")
    stays = lambda x: (F.trim(x) == "") | ~F.array_contains("_ec_bad", F.xxhash64(x))
    kept = F.when(F.col("_ec_bad").isNull(), F.col("_ec_lines")).otherwise(F.filter("_ec_lines", stays))
    out = out.withColumn("_ec_kept", kept)
    if keep_repeated_pages:
        some = F.exists("_ec_kept", lambda x: F.trim(x) != "")
        out = out.withColumn("_ec_kept", F.when(some, F.col("_ec_kept")).otherwise(F.col("_ec_lines")))
    return out.drop("_ec_bad")


def dedup_pages(pages: DataFrame, **options) -> DataFrame:
    """Raw web pages (page_id, url, html) -> page_id, host, n_lines, n_dropped, kept_text."""
    marked = mark_boilerplate(pages, host_of(F.col("url")), html_lines(F.col("html")), **options)
    return marked.select(
        "page_id",
        F.col("_ec_host").alias("host"),
        F.coalesce(F.size("_ec_lines"), F.lit(0)).cast("long").alias("n_lines"),
        F.coalesce(F.size("_ec_lines") - F.size("_ec_kept"), F.lit(0)).cast("long").alias("n_dropped"),
        F.array_join("_ec_kept", "\n").alias("kept_text"),
    )


def dedup_documents(docs: DataFrame, **options) -> DataFrame:
    """Documents with the boilerplate lines of their source gone; the columns stay as they are."""
    columns = docs.columns
    marked = mark_boilerplate(docs, F.col("source"), F.split("text", "\n", -1), **options)
    text = F.array_join("_ec_kept", "\n")
    return marked.withColumns({"text": text, "n_chars": F.length(text).cast("long")}).select(*columns)
