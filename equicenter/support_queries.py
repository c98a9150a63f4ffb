"""Queries of the operators around the methods: scans, joins, aggregates, windows, sets, metrics, scalar families, each with its SQL."""

from __future__ import annotations

import uuid

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from equicenter import oracles as O
from equicenter.functions import metrics
from equicenter.operators import pairs, spread
from equicenter.operators import traversal as TR
from equicenter.plans import scratch
from equicenter.sources import tables as T
from equicenter.sources.tables import table

QUERIES: dict = {}
ORACLES: dict[str, str] = {}


def query(sql: str | None = None):
    def add(f):
        QUERIES[f.__name__] = f
        if sql:
            ORACLES[f.__name__] = sql
        return f

    return add


# --- sources, features -----------------------------------------------------------------------------------------------


@query("SELECT l_orderkey, l_quantity, l_returnflag FROM lineitem WHERE l_returnflag = 'R' AND l_quantity >= 25")
def scan_prune_filter(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "lineitem").where((F.col("l_returnflag") == "R") & (F.col("l_quantity") >= 25)).select("l_orderkey", "l_quantity", "l_returnflag")


@query("SELECT f AS format, count(*) AS n, CAST(sum(s_suppkey) AS BIGINT) AS keys FROM supplier, (VALUES ('csv'), ('json'), ('orc'), ('parquet')) v(f) GROUP BY f")
def roundtrip_csv_json_orc(spark: SparkSession, sf_dir: str) -> DataFrame:
    supplier = table(spark, sf_dir, "supplier")
    out = None
    for fmt in ("csv", "json", "orc", "parquet"):
        path = f"{scratch.root(spark)}/equicenter/roundtrip-{uuid.uuid4().hex}"
        supplier.write.format(fmt).save(path)
        part = spark.read.schema(supplier.schema).format(fmt).load(path).agg(F.lit(fmt).alias("format"), F.count(F.lit(1)).alias("n"), F.sum("s_suppkey").alias("keys"))
        out = part if out is None else out.unionAll(part)
    return out


@query("SELECT count(*) AS n, min(c_custkey) AS first_id, max(c_custkey) AS last_id, count(*) FILTER (WHERE c_custkey % 10 < 9) AS prevailing FROM customer")
def source_skewed_cloud(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Customers as points with skewed groups: every point moved by a row of the synthetic source (a Python data source), the group
    that prevails on its side of the cloud for nine ids in ten."""
    from equicenter.sources import clouds

    cloud = clouds.moved(T.customer_places(spark, sf_dir), rows=5000)
    prevails = F.col("group") == F.when(F.col("vec")[0] >= F.col("middle"), "a").otherwise("b")
    return cloud.agg(F.count(F.lit(1)).alias("n"), F.min("id").alias("first_id"), F.max("id").alias("last_id"), F.count_if(prevails).alias("prevailing"))


@query(O.BILLING)
def features_billing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return T.billing_features(spark, sf_dir).withColumn("grp", F.when(F.col("segment").isin("HOUSEHOLD", "FURNITURE"), "home").otherwise("trade"))


@query("""SELECT o_orderkey AS id, CAST(date_diff('day', DATE '1995-01-01', CAST(o_orderdate AS DATE)) * 100 AS BIGINT) AS x0, CAST(floor(o_totalprice / 2) AS BIGINT) AS x1,
  CAST(substring(o_orderpriority, 1, 1) AS BIGINT) * 50000 AS x2, o_orderstatus AS status FROM orders""")
def features_profiles(spark: SparkSession, sf_dir: str) -> DataFrame:
    return T.profile_features(spark, sf_dir)


@query("""SELECT CAST(l_quantity * 2000 AS BIGINT) AS x0, CAST(floor(l_extendedprice) AS BIGINT) AS x1, CAST(round(l_discount * 1000000) AS BIGINT) AS x2,
  CAST(round(l_tax * 1000000) AS BIGINT) AS x3, l_returnflag AS flag, l_linestatus AS status FROM lineitem""")
def features_loans(spark: SparkSession, sf_dir: str) -> DataFrame:
    return T.loan_features(spark, sf_dir).drop("id")


@query(O.EVENTS)
def features_stream(spark: SparkSession, sf_dir: str) -> DataFrame:
    return T.stream_features(spark, sf_dir).withColumnRenamed("type", "grp")


@query("""SELECT doc_id AS id, CAST(length(coalesce(text, '')) AS BIGINT) AS x0, CAST(len(string_split(coalesce(text, ''), ' ')) AS BIGINT) AS x1,
  CAST(len(string_split(coalesce(text, ''), chr(10))) AS BIGINT) AS x2, coalesce(lang, '?') AS lang FROM documents""")
def features_docs(spark: SparkSession, sf_dir: str) -> DataFrame:
    return T.document_features(spark, sf_dir)


@query("""SELECT page_id AS id, lower(regexp_extract(url, '^[a-z]+://([^/]+)', 1)) AS host, CAST(length(html) AS BIGINT) AS n_chars,
  CAST(len(regexp_extract_all(html, '<[a-z]')) AS BIGINT) AS tags, CAST(len(regexp_extract_all(html, '<a ')) AS BIGINT) AS links FROM pages""")
def features_pages(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "pages").select(
        F.col("page_id").alias("id"), F.lower(F.parse_url("url", F.lit("HOST"))).alias("host"), F.length("html").cast("long").alias("n_chars"),
        F.regexp_count("html", F.lit("<[a-z]")).cast("long").alias("tags"), F.regexp_count("html", F.lit("<a ")).cast("long").alias("links"))


@query("""WITH s AS (SELECT avg(p_size) AS ms, stddev_samp(p_size) AS ss, avg(p_retailprice) AS mp, stddev_samp(p_retailprice) AS sp FROM part)
SELECT p_partkey, round((p_size - ms) / ss, 6) AS z_size, round((p_retailprice - mp) / sp, 6) AS z_price FROM part, s""")
def standardize_zscore(spark: SparkSession, sf_dir: str) -> DataFrame:
    p = table(spark, sf_dir, "part")
    s = p.agg(F.avg("p_size").alias("ms"), F.stddev("p_size").alias("ss"), F.avg("p_retailprice").alias("mp"), F.stddev("p_retailprice").alias("sp"))
    z = lambda c, m, d: F.round((F.col(c) - F.col(m)) / F.col(d), 6)
    return p.crossJoin(F.broadcast(s)).select("p_partkey", z("p_size", "ms", "ss").alias("z_size"), z("p_retailprice", "mp", "sp").alias("z_price"))  # one row


@query("""WITH s AS (SELECT min(p_size) AS a, max(p_size) AS b FROM part) SELECT p_partkey, round((p_size - a) / CAST(b - a AS DOUBLE), 6) AS unit_size FROM part, s""")
def standardize_minmax(spark: SparkSession, sf_dir: str) -> DataFrame:
    p = table(spark, sf_dir, "part")
    s = p.agg(F.min("p_size").alias("a"), F.max("p_size").alias("b"))
    return p.crossJoin(F.broadcast(s)).select("p_partkey", F.round((F.col("p_size") - F.col("a")) / (F.col("b") - F.col("a")), 6).alias("unit_size"))  # one row


# --- group counts ----------------------------------------------------------------------------------------------------


@query("SELECT c_mktsegment AS grp, count(*) AS n, round(count(*) / sum(count(*)) OVER (), 9) AS share FROM customer GROUP BY c_mktsegment")
def group_shares(spark: SparkSession, sf_dir: str) -> DataFrame:
    n = table(spark, sf_dir, "customer").groupBy(F.col("c_mktsegment").alias("grp")).agg(F.count(F.lit(1)).alias("n"))
    return n.crossJoin(F.broadcast(n.agg(F.sum("n").alias("total")))).select("grp", "n", F.round(F.col("n") / F.col("total"), 9).alias("share"))  # one row


_FLAGS = "SELECT l_returnflag AS flag, l_linestatus AS status, count(*) AS n, CAST({id} AS BIGINT) AS gid FROM lineitem GROUP BY {by}"


@query(_FLAGS.format(id="grouping(l_returnflag, l_linestatus)", by="CUBE (l_returnflag, l_linestatus)"))
def group_shares_cube(spark: SparkSession, sf_dir: str) -> DataFrame:
    li = table(spark, sf_dir, "lineitem").select(F.col("l_returnflag").alias("flag"), F.col("l_linestatus").alias("status"))
    return li.cube("flag", "status").agg(F.count(F.lit(1)).alias("n"), F.grouping_id().cast("long").alias("gid"))


@query(_FLAGS.format(id="grouping(l_returnflag, l_linestatus)", by="ROLLUP (l_returnflag, l_linestatus)"))
def group_shares_rollup(spark: SparkSession, sf_dir: str) -> DataFrame:
    li = table(spark, sf_dir, "lineitem").select(F.col("l_returnflag").alias("flag"), F.col("l_linestatus").alias("status"))
    return li.rollup("flag", "status").agg(F.count(F.lit(1)).alias("n"), F.grouping_id().cast("long").alias("gid"))


@query(_FLAGS.format(id="grouping(l_returnflag, l_linestatus)", by="GROUPING SETS ((l_returnflag), (l_linestatus), ())"))
def group_shares_grouping_sets(spark: SparkSession, sf_dir: str) -> DataFrame:
    li = table(spark, sf_dir, "lineitem").select(F.col("l_returnflag").alias("flag"), F.col("l_linestatus").alias("status"))
    flag, status = F.col("flag"), F.col("status")
    return li.groupingSets([[flag], [status], []], flag, status).agg(F.count(F.lit(1)).alias("n"), F.grouping_id().cast("long").alias("gid"))


@query("""SELECT r_name AS region, count(*) FILTER (WHERE c_mktsegment = 'HOUSEHOLD') AS household, count(*) FILTER (WHERE c_mktsegment = 'MACHINERY') AS machinery
FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY r_name""")
def group_pivot(spark: SparkSession, sf_dir: str) -> DataFrame:
    n, r = table(spark, sf_dir, "nation"), table(spark, sf_dir, "region")
    c = table(spark, sf_dir, "customer").join(F.broadcast(n.join(r, F.col("n_regionkey") == F.col("r_regionkey"))), F.col("c_nationkey") == F.col("n_nationkey"))  # 25 nations
    p = c.groupBy(F.col("r_name").alias("region")).pivot("c_mktsegment", ["HOUSEHOLD", "MACHINERY"]).agg(F.count(F.lit(1)))
    return p.select("region", F.coalesce("HOUSEHOLD", F.lit(0)).alias("household"), F.coalesce("MACHINERY", F.lit(0)).alias("machinery"))


@query("SELECT least(l_returnflag, l_linestatus) || '+' || greatest(l_returnflag, l_linestatus) AS membership, count(*) AS weight FROM lineitem GROUP BY 1")
def membership_classes(spark: SparkSession, sf_dir: str) -> DataFrame:
    key = F.concat_ws("+", F.array_sort(F.array("l_returnflag", "l_linestatus"))).alias("membership")
    return table(spark, sf_dir, "lineitem").groupBy(key).agg(F.count(F.lit(1)).alias("weight"))


@query("""SELECT coalesce(lang, '?') || '+q' || quality || '+t' || toxic AS membership, count(*) AS weight FROM documents JOIN labels USING (doc_id) GROUP BY 1""")
def membership_classes_docs(spark: SparkSession, sf_dir: str) -> DataFrame:
    return T.fx_docs_multi(spark, sf_dir).groupBy(F.col("group").alias("membership")).agg(F.count(F.lit(1)).alias("weight"))


# --- joins -----------------------------------------------------------------------------------------------------------

_SEGMENT_TOTALS = "SELECT c_mktsegment AS segment, count(*) AS n, round(sum(o_totalprice), 2) AS total FROM orders JOIN customer ON o_custkey = c_custkey GROUP BY c_mktsegment"


def segment_totals(spark: SparkSession, sf_dir: str, hint: str) -> DataFrame:
    c = table(spark, sf_dir, "customer").select("c_custkey", "c_mktsegment").hint(hint)
    return table(spark, sf_dir, "orders").join(c, F.col("o_custkey") == F.col("c_custkey")).groupBy(F.col("c_mktsegment").alias("segment")).agg(
        F.count(F.lit(1)).alias("n"), F.round(F.sum("o_totalprice"), 2).alias("total"))


@query(_SEGMENT_TOTALS)
def join_inner_bcast(spark: SparkSession, sf_dir: str) -> DataFrame:
    return segment_totals(spark, sf_dir, "broadcast")


@query(_SEGMENT_TOTALS)
def join_inner_merge(spark: SparkSession, sf_dir: str) -> DataFrame:
    return segment_totals(spark, sf_dir, "merge")


@query(_SEGMENT_TOTALS)
def join_inner_shuffle_hash(spark: SparkSession, sf_dir: str) -> DataFrame:
    return segment_totals(spark, sf_dir, "shuffle_hash")


@query("""WITH a AS (SELECT event_id % 7 AS center_ix, event_type AS grp FROM events), g AS (SELECT DISTINCT event_type AS grp FROM events)
SELECT CAST(c.center_ix AS BIGINT) AS center_ix, g.grp, (SELECT count(*) FROM a WHERE a.center_ix = c.center_ix AND a.grp = g.grp) AS n FROM (SELECT DISTINCT center_ix FROM a) c, g""")
def join_left_zero_fill(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = table(spark, sf_dir, "events")
    a = e.groupBy((F.col("event_id") % 7).alias("center_ix"), F.col("event_type").alias("grp")).agg(F.count(F.lit(1)).alias("n"))
    grid = a.select("center_ix").distinct().crossJoin(F.broadcast(e.select(F.col("event_type").alias("grp")).distinct()))  # as many rows as groups
    return grid.join(a, ["center_ix", "grp"], "left").select("center_ix", "grp", F.coalesce("n", F.lit(0)).alias("n"))


@query("""WITH a AS (SELECT user_id, count(*) AS n FROM events WHERE event_id % 2 = 0 GROUP BY 1), b AS (SELECT user_id, count(*) AS n FROM events WHERE event_id % 2 = 1 GROUP BY 1)
SELECT user_id, coalesce(a.n, 0) AS n_first, coalesce(b.n, 0) AS n_second FROM a FULL JOIN b USING (user_id)""")
def join_full_outer_profiles(spark: SparkSession, sf_dir: str) -> DataFrame:
    half = lambda r, c: table(spark, sf_dir, "events").where(f"event_id % 2 = {r}").groupBy("user_id").agg(F.count(F.lit(1)).alias(c))
    return half(0, "n_first").join(half(1, "n_second"), "user_id", "full").fillna(0)


@query("SELECT c_custkey FROM customer WHERE c_custkey IN (SELECT o_custkey FROM orders WHERE o_orderstatus = 'F')")
def join_semi(spark: SparkSession, sf_dir: str) -> DataFrame:
    o = table(spark, sf_dir, "orders").where("o_orderstatus = 'F'")
    return table(spark, sf_dir, "customer").join(o, F.col("c_custkey") == F.col("o_custkey"), "left_semi").select("c_custkey")


@query("SELECT doc_id FROM documents WHERE doc_id NOT IN (SELECT doc_id FROM labels)")
def join_anti(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "documents").join(table(spark, sf_dir, "labels"), "doc_id", "left_anti").select("doc_id")


@query(f"WITH p AS ({O.SUPPLIER}) SELECT a.id AS a, b.id AS b FROM p a, p b WHERE a.id < b.id AND {O.gap(O.dims(2), 'a.', 'b.')} <= 100000::BIGINT * 100000")
def join_theta_reach(spark: SparkSession, sf_dir: str) -> DataFrame:
    p = T.fx_tiny(spark, sf_dir)
    q = p.select(F.col("id").alias("b"), F.col("vec").alias("w"))
    return p.join(q, (F.col("id") < F.col("b")) & (metrics.squared(F.col("vec"), F.col("w")) <= 1e10)).select(F.col("id").alias("a"), "b")


@query("""WITH r AS (SELECT event_id, event_type, row_number() OVER (PARTITION BY event_type ORDER BY event_id) - 1 AS rank FROM events)
SELECT event_id, CAST(CASE WHEN rank < 100 THEN 0 WHEN rank < 250 THEN 1 ELSE 2 END AS INTEGER) AS center_ix FROM r WHERE rank < 1000""")
def join_range_quota(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = table(spark, sf_dir, "events").withColumn("rank", F.row_number().over(Window.partitionBy("event_type").orderBy("event_id")) - 1)
    ranges = spark.sql("SELECT * FROM VALUES (0, 0, 100), (1, 100, 250), (2, 250, 1000) AS t(center_ix, lo, hi)")
    return e.join(F.broadcast(ranges), (F.col("rank") >= F.col("lo")) & (F.col("rank") < F.col("hi"))).select("event_id", "center_ix")  # three rows


@query("""SELECT p.event_id, (SELECT max(v.event_id) FROM events v WHERE v.user_id = p.user_id AND v.event_type = 'view' AND v.event_id <= p.event_id) AS last_view FROM events p WHERE p.event_type = 'purchase'""")
def join_asof_events(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Latest view of the same user at or before a purchase: one window over the user's events, no join."""
    e = table(spark, sf_dir, "events").where(F.col("event_type").isin("view", "purchase"))
    seen = F.last(F.when(F.col("event_type") == "view", F.col("event_id")), ignorenulls=True).over(Window.partitionBy("user_id").orderBy("event_id"))
    return e.withColumn("last_view", seen).where("event_type = 'purchase'").select("event_id", "last_view")


@query("""SELECT c.event_id AS click, e.event_id AS error FROM events c JOIN events e ON c.user_id = e.user_id WHERE c.event_type = 'click' AND e.event_type = 'error' AND e.ts > c.ts AND e.ts <= c.ts + INTERVAL 1 HOUR""")
def join_interval_events(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Errors within an hour after a click of the same user, joined on user and hour bucket."""
    e = table(spark, sf_dir, "events").withColumn("hour", F.floor(F.unix_timestamp(F.col("ts").cast("timestamp")) / 3600))
    click = e.where("event_type = 'click'").select(F.col("event_id").alias("click"), "user_id", F.col("ts").alias("cts"), F.explode(F.array("hour", F.col("hour") + 1)).alias("hour"))
    error = e.where("event_type = 'error'").select(F.col("event_id").alias("error"), "user_id", "ts", "hour")
    return click.join(error, ["user_id", "hour"]).where((F.col("ts") > F.col("cts")) & (F.col("ts") <= F.col("cts") + F.expr("INTERVAL 1 HOUR"))).select("click", "error")


@query(f"WITH p AS ({O.SUPPLIER}) SELECT count(*) AS pairs, CAST(max({O.gap(O.dims(2), 'a.', 'b.')}) AS BIGINT) AS most2 FROM p a, p b WHERE a.id < b.id")
def self_join_pairs(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Pairs of suppliers, counted by their ids, and the largest distance between two, by hulls: what the self join gives."""
    n, _, most = pairs.extremes(T.supplier_features(spark, sf_dir))
    return spark.createDataFrame([(n, most)], "pairs long, most2 long")


# --- aggregates ------------------------------------------------------------------------------------------------------


@query("SELECT l_returnflag AS flag, count(*) AS n, round(sum(l_quantity), 2) AS quantity, max(l_extendedprice) AS top, min(l_tax) AS low FROM lineitem GROUP BY 1")
def agg_partial_final(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "lineitem").groupBy(F.col("l_returnflag").alias("flag")).agg(F.count(F.lit(1)).alias("n"), F.round(F.sum("l_quantity"), 2).alias("quantity"), F.max("l_extendedprice").alias("top"), F.min("l_tax").alias("low"))


@query("SELECT l_linestatus AS status, count(DISTINCT l_partkey) AS parts, count(DISTINCT l_suppkey) AS suppliers FROM lineitem GROUP BY 1")
def agg_distinct(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "lineitem").groupBy(F.col("l_linestatus").alias("status")).agg(F.count_distinct("l_partkey").alias("parts"), F.count_distinct("l_suppkey").alias("suppliers"))


@query("SELECT l_linestatus AS status, count(*) FILTER (WHERE l_discount > 0.05) AS discounted, CAST(sum(CASE WHEN l_tax = 0 THEN 1 ELSE 0 END) AS BIGINT) AS untaxed FROM lineitem GROUP BY 1")
def agg_conditional(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "lineitem").groupBy(F.col("l_linestatus").alias("status")).agg(F.count_if(F.col("l_discount") > 0.05).alias("discounted"), F.sum(F.when(F.col("l_tax") == 0, 1).otherwise(0)).alias("untaxed"))


@query(f"WITH p AS ({O.BILLING}), c AS (SELECT * FROM p WHERE id = 0) SELECT p.id AS farthest, CAST({O.gap(O.dims(3), 'p.', 'c.')} AS BIGINT) AS d2 FROM p, c ORDER BY 2 DESC, 1 LIMIT 1")
def agg_argmax_farthest(spark: SparkSession, sf_dir: str) -> DataFrame:
    p = T.fx_billing(spark, sf_dir)
    c = F.broadcast(p.where("id = 0").select(F.col("vec").alias("c")))  # one row
    d2 = p.crossJoin(c).select("id", metrics.squared(F.col("vec"), F.col("c")).cast("long").alias("d2"))
    return d2.agg(F.max_by("id", F.struct("d2", -F.col("id"))).alias("farthest"), F.max("d2").alias("d2"))


@query()
def agg_approx_distinct(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "events").agg(F.approx_count_distinct("user_id").alias("users"))


@query()
def agg_approx_percentile(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "events").select(F.percentile_approx("value", [0.25, 0.5, 0.75], 1000).alias("q"))


@query("SELECT o_orderstatus AS status, bool_and(o_totalprice > 1000) AS all_large, bool_or(o_totalprice > 400000) AS any_huge FROM orders GROUP BY 1")
def agg_bool_any_all(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "orders").groupBy(F.col("o_orderstatus").alias("status")).agg(F.bool_and(F.col("o_totalprice") > 1000).alias("all_large"), F.bool_or(F.col("o_totalprice") > 400000).alias("any_huge"))


@query("SELECT user_id, event_type AS grp, count(*) AS n FROM events GROUP BY 1, 2")
def agg_profile_map(spark: SparkSession, sf_dir: str) -> DataFrame:
    n = table(spark, sf_dir, "events").groupBy("user_id", "event_type").agg(F.count(F.lit(1)).alias("n"))
    maps = n.groupBy("user_id").agg(F.map_from_entries(F.collect_list(F.struct("event_type", "n"))).alias("profile"))
    return maps.select("user_id", F.explode("profile").alias("grp", "n"))


# --- windows ---------------------------------------------------------------------------------------------------------


@query("""SELECT o_orderkey, row_number() OVER w AS rn, rank() OVER w AS rk, dense_rank() OVER w AS dr, ntile(7) OVER w AS part, round(percent_rank() OVER w, 9) AS pr, round(cume_dist() OVER w, 9) AS cd
FROM orders WINDOW w AS (PARTITION BY o_orderstatus ORDER BY o_totalprice DESC, o_orderkey)""")
def win_rank_family(spark: SparkSession, sf_dir: str) -> DataFrame:
    w = Window.partitionBy("o_orderstatus").orderBy(F.desc("o_totalprice"), "o_orderkey")
    return table(spark, sf_dir, "orders").select(
        "o_orderkey", F.row_number().over(w).cast("long").alias("rn"), F.rank().over(w).cast("long").alias("rk"), F.dense_rank().over(w).cast("long").alias("dr"), F.ntile(7).over(w).cast("long").alias("part"),
        F.round(F.percent_rank().over(w), 9).alias("pr"), F.round(F.cume_dist().over(w), 9).alias("cd"))


@query("SELECT c_mktsegment AS grp, c_nationkey AS center_ix, CAST(sum(n) OVER w - n AS BIGINT) AS lo, CAST(sum(n) OVER w AS BIGINT) AS hi FROM (SELECT c_mktsegment, c_nationkey, count(*) AS n FROM customer GROUP BY 1, 2) WINDOW w AS (PARTITION BY c_mktsegment ORDER BY c_nationkey)")
def win_running_quota(spark: SparkSession, sf_dir: str) -> DataFrame:
    q = table(spark, sf_dir, "customer").groupBy(F.col("c_mktsegment").alias("grp"), F.col("c_nationkey").alias("center_ix")).agg(F.count(F.lit(1)).alias("amount"))
    return spread.quota_ranges(q, ["grp"]).select("grp", "center_ix", "lo", "hi")


@query("SELECT event_id, count(*) OVER (PARTITION BY event_type ORDER BY epoch(date_trunc('second', ts)) RANGE BETWEEN 3600 PRECEDING AND CURRENT ROW) AS in_hour FROM events")
def win_range_frame(spark: SparkSession, sf_dir: str) -> DataFrame:
    s = F.unix_timestamp(F.col("ts").cast("timestamp"))
    w = Window.partitionBy("event_type").orderBy("s").rangeBetween(-3600, 0)
    return table(spark, sf_dir, "events").withColumn("s", s).select("event_id", F.count(F.lit(1)).over(w).alias("in_hour"))


@query("SELECT event_id, lag(event_id) OVER w AS before, lead(event_id) OVER w AS after, event_id - lag(event_id) OVER w AS gap FROM events WINDOW w AS (PARTITION BY user_id ORDER BY event_id)")
def win_lag_lead_gap(spark: SparkSession, sf_dir: str) -> DataFrame:
    w = Window.partitionBy("user_id").orderBy("event_id")
    before, after = F.lag("event_id").over(w), F.lead("event_id").over(w)
    return table(spark, sf_dir, "events").select("event_id", before.alias("before"), after.alias("after"), (F.col("event_id") - before).alias("gap"))


@query("SELECT event_id AS id, event_type AS grp, row_number() OVER (PARTITION BY event_type ORDER BY event_id) - 1 AS rank FROM events")
def win_chunk_offsets(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The two-phase rank equals the plain one."""
    from equicenter.operators.ladder import ordered_chunks

    points = ordered_chunks(T.fx_stream(spark, sf_dir), 8)
    return spread.distributed_rank(points, ["group"], "chunk", "seq").select("id", F.col("group").alias("grp"), F.col("rank").cast("long").alias("rank"))


_NEAREST = f"""WITH p AS ({O.BILLING}), c AS (SELECT row_number() OVER (ORDER BY id) - 1 AS center_ix, * FROM p WHERE id < 5),
a AS (SELECT p.id, c.center_ix, {O.gap(O.dims(3), 'p.', 'c.')} AS d2, row_number() OVER (PARTITION BY p.id ORDER BY {O.gap(O.dims(3), 'p.', 'c.')}, c.center_ix) AS r FROM p, c)
"""


@query(_NEAREST + "SELECT id, CAST(center_ix AS INTEGER) AS center_ix, CAST(nth AS INTEGER) AS nth FROM (SELECT id, center_ix, row_number() OVER (PARTITION BY center_ix ORDER BY d2 DESC, id) AS nth FROM a WHERE r = 1) WHERE nth <= 3")
def topk_farthest_per_cluster(spark: SparkSession, sf_dir: str) -> DataFrame:
    from equicenter.method_queries import fixed_centers

    points = T.fx_billing(spark, sf_dir)
    near = TR.assign_nearest(points, fixed_centers(points, 5))
    return near.withColumn("nth", F.row_number().over(Window.partitionBy("center_ix").orderBy(F.desc("distance"), "id"))).where("nth <= 3").select("id", "center_ix", "nth")


@query("SELECT p_partkey, p_retailprice FROM part ORDER BY p_retailprice DESC, p_partkey LIMIT 20 OFFSET 10")
def sort_limit_offset(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "part").orderBy(F.desc("p_retailprice"), "p_partkey").offset(10).limit(20).select("p_partkey", "p_retailprice")


# --- sets, samples, parts --------------------------------------------------------------------------------------------


@query("SELECT c_nationkey AS nation FROM customer UNION SELECT s_nationkey FROM supplier")
def set_union_distinct(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "customer").select(F.col("c_nationkey").alias("nation")).union(table(spark, sf_dir, "supplier").select("s_nationkey")).distinct()


@query("SELECT c_custkey AS k FROM customer WHERE c_mktsegment = 'HOUSEHOLD' INTERSECT SELECT o_custkey FROM orders")
def set_intersect(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "customer").where("c_mktsegment = 'HOUSEHOLD'").select(F.col("c_custkey").alias("k")).intersect(table(spark, sf_dir, "orders").select("o_custkey"))


@query("SELECT o_custkey AS k FROM orders EXCEPT ALL SELECT c_custkey FROM customer")
def set_except_all(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "orders").select(F.col("o_custkey").alias("k")).exceptAll(table(spark, sf_dir, "customer").select("c_custkey"))


@query(f"WITH p AS ({O.PART}) SELECT x0, x1, count(*) AS weight, min(id) AS rep_id FROM p GROUP BY x0, x1")
def dedup_colocated(spark: SparkSession, sf_dir: str) -> DataFrame:
    return T.part_features(spark, sf_dir).groupBy("x0", "x1").agg(F.count(F.lit(1)).alias("weight"), F.min("id").alias("rep_id"))


@query()
def sample_stratified(spark: SparkSession, sf_dir: str) -> DataFrame:
    return T.fx_loans(spark, sf_dir).sampleBy("group", {"A": 0.1, "N": 0.1, "R": 0.1}, seed=7).groupBy("group").agg(F.count(F.lit(1)).alias("n"))


@query("SELECT part, count(*) AS n, min(c_custkey) AS first_id FROM (SELECT c_custkey, CAST(ntile(10) OVER (ORDER BY c_custkey) AS INTEGER) AS part FROM customer) GROUP BY part")
def part_equal_ntile(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "customer").select("c_custkey", F.ntile(10).over(Window.orderBy("c_custkey")).alias("part")).groupBy("part").agg(F.count(F.lit(1)).alias("n"), F.min("c_custkey").alias("first_id"))


@query("SELECT CAST(c_custkey % 10 AS INTEGER) AS part, count(*) AS n FROM customer GROUP BY 1")
def part_mod(spark: SparkSession, sf_dir: str) -> DataFrame:
    points = TR.with_machine(T.fx_billing(spark, sf_dir), 10, F.pmod("id", F.lit(10)))
    return points.groupBy("part").agg(F.count(F.lit(1)).alias("n"))


# --- metrics ---------------------------------------------------------------------------------------------------------


@query("""WITH c AS (SELECT embedding AS e FROM embeddings WHERE vec_id = 0)
SELECT vec_id, round(sqrt(list_sum([(CAST(v[i] AS DOUBLE) - CAST(w[i] AS DOUBLE)) ** 2 FOR i IN range(1, 65)])), 4) AS d FROM (SELECT vec_id, embedding AS v, e AS w FROM embeddings, c)""")
def hof_distance(spark: SparkSession, sf_dir: str) -> DataFrame:
    p = T.fx_vectors(spark, sf_dir)
    c = F.broadcast(p.where("id = 0").select(F.col("vec").alias("c")))  # one row
    return p.crossJoin(c).select(F.col("id").alias("vec_id"), F.round(metrics.euclidean(F.col("vec"), F.col("c")), 4).alias("d"))


@query(f"""WITH p AS ({O.BILLING}), c AS (SELECT row_number() OVER (ORDER BY id) - 1 AS center_ix, * FROM p WHERE id < 4)
SELECT p.id, coalesce(string_agg(CAST(c.center_ix AS VARCHAR), ',' ORDER BY c.center_ix), '') AS signature FROM p LEFT JOIN c ON {O.gap(O.dims(3), 'p.', 'c.')} <= 250000::BIGINT * 250000 GROUP BY p.id""")
def hof_reach_signature(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The reach set of a point with array functions only."""
    p = T.fx_billing(spark, sf_dir)
    c = F.broadcast(p.where("id < 4").agg(F.transform(F.array_sort(F.collect_list(F.struct("id", "vec"))), lambda x: x["vec"]).alias("cs")))  # one row
    near = F.filter(F.transform("cs", lambda c, i: F.when(metrics.squared(F.col("vec"), c) <= 250_000.0**2, i)), lambda i: i.isNotNull())
    return p.crossJoin(c).select("id", F.array_join(near.cast("array<string>"), ",").alias("signature"))


@query(f"WITH p AS ({O.PART}), c AS (SELECT * FROM p WHERE id = 0) SELECT p.id, CAST(abs(p.x0 - c.x0) + abs(p.x1 - c.x1) AS BIGINT) AS d FROM p, c")
def metric_manhattan(spark: SparkSession, sf_dir: str) -> DataFrame:
    return to_first(T.fx_parts(spark, sf_dir), metrics.manhattan)


@query(f"WITH p AS ({O.PART}), c AS (SELECT * FROM p WHERE id = 0) SELECT p.id, CAST(greatest(abs(p.x0 - c.x0), abs(p.x1 - c.x1)) AS BIGINT) AS d FROM p, c")
def metric_chebyshev(spark: SparkSession, sf_dir: str) -> DataFrame:
    return to_first(T.fx_parts(spark, sf_dir), metrics.chebyshev)


@query(f"WITH p AS ({O.PART}), c AS (SELECT * FROM p WHERE id = 0) SELECT p.id, CAST((p.x0 <> c.x0)::INT + (p.x1 <> c.x1)::INT AS BIGINT) AS d FROM p, c")
def metric_hamming(spark: SparkSession, sf_dir: str) -> DataFrame:
    return to_first(T.fx_parts(spark, sf_dir), metrics.hamming)


def to_first(p: DataFrame, metric) -> DataFrame:
    c = F.broadcast(p.where("id = 0").select(F.col("vec").alias("c")))  # one row
    return p.crossJoin(c).select("id", metric(F.col("vec"), F.col("c")).cast("long").alias("d"))


@query("""WITH c AS (SELECT embedding AS e FROM embeddings WHERE vec_id = 1)
SELECT vec_id, round(acos(least(1, list_sum([CAST(v[i] AS DOUBLE) * CAST(w[i] AS DOUBLE) FOR i IN range(1, 65)]) / sqrt(list_sum([CAST(v[i] AS DOUBLE) ** 2 FOR i IN range(1, 65)]) * list_sum([CAST(w[i] AS DOUBLE) ** 2 FOR i IN range(1, 65)])))), 4) AS d
FROM (SELECT vec_id, embedding AS v, e AS w FROM embeddings, c) WHERE vec_id <> 1""")
def metric_angular(spark: SparkSession, sf_dir: str) -> DataFrame:
    p = T.fx_vectors(spark, sf_dir)
    c = F.broadcast(p.where("id = 1").select(F.col("vec").alias("c")))  # one row
    return p.where("id <> 1").crossJoin(c).select(F.col("id").alias("vec_id"), F.round(metrics.angular(F.col("vec"), F.col("c")), 4).alias("d"))


@query("""WITH t AS (SELECT item_id, list_distinct(string_split(lower(text), ' ')) AS ws FROM benchmark)
SELECT a.item_id AS a, b.item_id AS b, round(1 - len(list_intersect(a.ws, b.ws)) / (len(a.ws) + len(b.ws) - len(list_intersect(a.ws, b.ws))), 6) AS d FROM t a, t b WHERE a.item_id < b.item_id""")
def metric_jaccard(spark: SparkSession, sf_dir: str) -> DataFrame:
    t = table(spark, sf_dir, "benchmark").select("item_id", F.array_distinct(F.split(F.lower("text"), " ", -1)).alias("ws"))
    b = t.select(F.col("item_id").alias("b"), F.col("ws").alias("vs"))
    return t.join(b, F.col("item_id") < F.col("b")).select(F.col("item_id").alias("a"), "b", F.round(metrics.jaccard(F.col("ws"), F.col("vs")), 6).alias("d"))


@query("WITH c AS (SELECT p_name AS n FROM part WHERE p_partkey = 0) SELECT p_partkey, CAST(levenshtein(p_name, n) AS INTEGER) AS d FROM part, c")
def metric_levenshtein(spark: SparkSession, sf_dir: str) -> DataFrame:
    p = table(spark, sf_dir, "part")
    c = F.broadcast(p.where("p_partkey = 0").select(F.col("p_name").alias("n")))  # one row
    return p.crossJoin(c).select("p_partkey", F.levenshtein("p_name", "n").alias("d"))


_DOUBLINGS = 5  # paths of up to 32 edges; 25 nations and 5 segments have 29 at most
_ROUNDS = ", ".join(
    f"d{i + 1} AS (SELECT a, b, min(d) AS d FROM (SELECT a, b, d FROM d{i} UNION ALL SELECT x.a, y.b, x.d + y.d FROM d{i} x JOIN d{i} y ON x.b = y.a WHERE x.a <> y.b) GROUP BY a, b)" for i in range(_DOUBLINGS))


@query(f"""WITH w AS (SELECT 'n' || c_nationkey AS a, c_mktsegment AS b, CAST(1 + abs(sum(CAST(round(c_acctbal) AS BIGINT))) % 1000 AS BIGINT) AS d FROM customer WHERE c_nationkey IS NOT NULL AND c_mktsegment IS NOT NULL AND c_acctbal IS NOT NULL GROUP BY 1, 2),
d0 AS (SELECT a, b, d FROM w UNION ALL SELECT b, a, d FROM w), {_ROUNDS} SELECT a, b, d FROM d{_DOUBLINGS}""")
def metric_graph(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Shortest paths between the nations and market segments of customers (an edge's length: 1 and the summed balance modulo 1000):
    joins of paths with paths, a least distance per pair kept in every round, until no distance changes."""
    whole = F.round("c_acctbal").cast("long")
    c = table(spark, sf_dir, "customer").where("c_nationkey IS NOT NULL AND c_mktsegment IS NOT NULL AND c_acctbal IS NOT NULL")
    w = c.groupBy(F.concat(F.lit("n"), F.col("c_nationkey").cast("string")).alias("a"), F.col("c_mktsegment").alias("b")).agg((1 + F.abs(F.sum(whole)) % 1000).cast("long").alias("d"))
    d = scratch.keep(w.unionAll(w.select("b", "a", "d")), "paths")
    while True:  # nations x segments edges, whatever the number of customers
        more = d.select(F.col("a").alias("b"), F.col("b").alias("c"), F.col("d").alias("e"))
        longer = d.join(more, "b").where("a <> c").select("a", F.col("c").alias("b"), (F.col("d") + F.col("e")).alias("d"))
        after = scratch.keep(d.unionAll(longer).groupBy("a", "b").agg(F.min("d").alias("d")), "paths")
        if after.exceptAll(d).isEmpty():
            return after
        d = after


# --- scalar families -------------------------------------------------------------------------------------------------


@query(r"""SELECT doc_id, md5(regexp_replace(lower(text), '[^a-z ]', '', 'g')) AS clean_md5, CAST(length(text) AS INTEGER) AS n, substring(text, 1, 5) AS head FROM documents""")
def str_clean(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "documents").select("doc_id", F.md5(F.regexp_replace(F.lower("text"), "[^a-z ]", "")).alias("clean_md5"), F.length("text").alias("n"), F.substring("text", 1, 5).alias("head"))


@query("SELECT o_orderkey, CAST(year(o_orderdate) AS INTEGER) AS y, CAST(month(o_orderdate) AS INTEGER) AS m, CAST(dayofweek(o_orderdate) + 1 AS INTEGER) AS dow, CAST(date_diff('day', DATE '1992-01-01', CAST(o_orderdate AS DATE)) AS INTEGER) AS days FROM orders")
def date_parts(spark: SparkSession, sf_dir: str) -> DataFrame:
    d = F.to_date("o_orderdate")
    return table(spark, sf_dir, "orders").select("o_orderkey", F.year(d).alias("y"), F.month(d).alias("m"), F.dayofweek(d).alias("dow"), F.datediff(d, F.lit("1992-01-01").cast("date")).alias("days"))


@query("SELECT l_orderkey, l_linenumber, l_partkey, l_suppkey, CAST(floor(l_extendedprice / 7) AS BIGINT) AS whole, round(l_extendedprice / 7 - floor(l_extendedprice / 7), 6) AS part FROM lineitem")
def math_floor_residual(spark: SparkSession, sf_dir: str) -> DataFrame:
    x = F.col("l_extendedprice") / 7
    return table(spark, sf_dir, "lineitem").select("l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", F.floor(x).alias("whole"), F.round(x - F.floor(x), 6).alias("part"))


@query("SELECT vec_id, round(list_max(embedding), 5) AS top, round(list_min(embedding), 5) AS low, CAST(len([x FOR x IN embedding IF x > 0]) AS INTEGER) AS positive, round(list_sum(embedding[1:4]), 4) AS head FROM embeddings")
def array_ops(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = F.col("embedding").cast("array<double>")
    return table(spark, sf_dir, "embeddings").select(
        "vec_id", F.round(F.array_max(e), 5).alias("top"), F.round(F.array_min(e), 5).alias("low"), F.size(F.filter(e, lambda x: x > 0)).alias("positive"),
        F.round(F.aggregate(F.slice(e, 1, 4), F.lit(0.0), lambda a, x: a + x), 4).alias("head"))


@query("SELECT c_nationkey AS nation, c_mktsegment AS segment, 2 * count(*) AS n FROM customer GROUP BY 1, 2")
def map_ops(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Profiles of two halves merged as maps (each half is the whole, so counts double)."""
    n = table(spark, sf_dir, "customer").groupBy("c_nationkey", "c_mktsegment").agg(F.count(F.lit(1)).alias("n"))
    m = n.groupBy(F.col("c_nationkey").alias("nation")).agg(F.map_from_entries(F.collect_list(F.struct("c_mktsegment", "n"))).alias("p"))
    merged = F.map_zip_with("p", "p", lambda k, a, b: F.coalesce(a, F.lit(0)) + F.coalesce(b, F.lit(0)))
    return m.select("nation", F.explode(merged).alias("segment", "n"))


@query("SELECT event_id, CAST(json_extract_string(props, '$.k') AS BIGINT) AS k FROM events")
def json_ops(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "events").select("event_id", F.from_json("props", "k long")["k"].alias("k"))


# --- SQL front end ---------------------------------------------------------------------------------------------------


def views(spark: SparkSession, sf_dir: str, *names: str) -> None:
    for n in names:
        table(spark, sf_dir, n).createOrReplaceTempView(n)


@query("SELECT c_custkey FROM customer WHERE c_acctbal > (SELECT avg(c_acctbal) FROM customer)")
def sql_subquery_scalar(spark: SparkSession, sf_dir: str) -> DataFrame:
    views(spark, sf_dir, "customer")
    return spark.sql("SELECT c_custkey FROM customer WHERE c_acctbal > (SELECT avg(c_acctbal) FROM customer)")


@query("SELECT c_custkey FROM customer c WHERE EXISTS (SELECT 1 FROM orders o WHERE o.o_custkey = c.c_custkey AND o.o_totalprice > 300000)")
def sql_exists(spark: SparkSession, sf_dir: str) -> DataFrame:
    views(spark, sf_dir, "customer", "orders")
    return spark.sql("SELECT c_custkey FROM customer c WHERE EXISTS (SELECT 1 FROM orders o WHERE o.o_custkey = c.c_custkey AND o.o_totalprice > 300000)")


_LADDER = """WITH RECURSIVE l(i, g, top) AS (SELECT 0, CAST(min(o_totalprice) AS DOUBLE), CAST(max(o_totalprice) AS DOUBLE) FROM orders WHERE o_totalprice > 0
UNION ALL SELECT i + 1, CAST(g * 1.5 AS DOUBLE), top FROM l WHERE g < top) SELECT i, round(g, 6) AS guess FROM l"""


@query(_LADDER)
def sql_cte_recursive(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A ladder of guesses from the least positive order value to the largest or above, as a recursive query."""
    views(spark, sf_dir, "orders")
    return spark.sql(_LADDER)


@query(f"WITH p AS ({O.PART}), c AS (SELECT * FROM p WHERE id = 0) SELECT p.id, round(sqrt({O.gap(O.dims(2), 'p.', 'c.')}), 4) AS d FROM p, c")
def sql_function_l2(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A distance as a SQL function, used from SQL."""
    from equicenter.functions.sql import register

    register(spark)
    T.fx_parts(spark, sf_dir).createOrReplaceTempView("points")
    return spark.sql("SELECT p.id, round(l2(p.vec, c.vec), 4) AS d FROM points p, (SELECT vec FROM points WHERE id = 0) c")


# --- Python surface --------------------------------------------------------------------------------------------------


@query(_NEAREST + "SELECT id, CAST(center_ix AS INTEGER) AS center_ix FROM a WHERE r = 1")
def udf_nearest_center(spark: SparkSession, sf_dir: str) -> DataFrame:
    from equicenter.functions.sql import nearest_center
    from equicenter.method_queries import fixed_centers

    points = T.fx_billing(spark, sf_dir)
    return points.select("id", nearest_center(fixed_centers(points, 5).vec)("vec").alias("center_ix"))


@query(f"WITH RECURSIVE {O.farthest_first('ff', O.BILLING, 3, 5, 'id % 4')} SELECT CAST(part AS INTEGER) AS part, CAST(max(d2) AS BIGINT) AS radius2 FROM ff JOIN (SELECT part, max(step) AS step FROM ff GROUP BY part) USING (part, step) GROUP BY part")
def udaf_local_radius(spark: SparkSession, sf_dir: str) -> DataFrame:
    from equicenter.functions.sql import local_radius

    points = TR.with_machine(T.fx_billing(spark, sf_dir), 4, F.pmod("id", F.lit(4)))
    return points.groupBy("part").agg(local_radius(5)("id", "vec").alias("r")).select("part", F.round(F.col("r") * F.col("r")).cast("long").alias("radius2"))


@query(f"WITH RECURSIVE {O.farthest_first('ff', O.BILLING, 3, 5, 'id % 4')} SELECT CAST(part AS INTEGER) AS part, CAST(step AS INTEGER) AS step, min(c_id) AS center_id FROM ff GROUP BY part, step")
def udtf_local_centers(spark: SparkSession, sf_dir: str) -> DataFrame:
    from equicenter.functions.sql import register

    register(spark)
    TR.with_machine(T.fx_billing(spark, sf_dir), 4, F.pmod("id", F.lit(4))).select("part", "id", "vec").createOrReplaceTempView("machine_points")
    return spark.sql("SELECT part, step, center_id FROM local_centers(TABLE(SELECT part, id, vec, 5 AS k FROM machine_points) PARTITION BY part)")


@query(f"""WITH p AS ({O.BILLING}), r AS (SELECT id, row_number() OVER (PARTITION BY id % 4, grp ORDER BY id) - 1 AS rank, count(*) OVER (PARTITION BY id % 4, grp) AS n FROM p)
SELECT id, CAST(CASE WHEN rank < n // 2 THEN 0 ELSE 1 END AS INTEGER) AS center_ix FROM r""")
def cogroup_spread(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Points and quotas of a machine brought together and handed out in Python; equals the window form."""
    points = TR.with_machine(T.fx_billing(spark, sf_dir), 4, F.pmod("id", F.lit(4))).select("part", "id", "group")
    n = points.groupBy("part", "group").agg(F.count(F.lit(1)).alias("n"))
    half = F.floor(F.col("n") / 2)
    quota = n.select("part", "group", F.lit(0).alias("center_ix"), half.alias("amount")).unionAll(n.select("part", "group", F.lit(1), F.col("n") - half))

    quota = quota.select(F.col("part").alias("q_part"), F.col("group").alias("q_group"), "center_ix", "amount")

    def hand(p: pd.DataFrame, q: pd.DataFrame) -> pd.DataFrame:
        out = []
        for g, rows in p.sort_values("id").groupby("group"):
            own = q[q["q_group"] == g].sort_values("center_ix")
            out.append(pd.DataFrame({"id": rows["id"].to_numpy(), "center_ix": own["center_ix"].repeat(own["amount"]).to_numpy()}))
        return pd.concat(out) if out else pd.DataFrame({"id": [], "center_ix": []})

    return points.groupBy("part").cogroup(quota.groupBy("q_part")).applyInPandas(hand, "id long, center_ix int")
