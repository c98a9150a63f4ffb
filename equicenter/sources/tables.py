"""Points of the experiment workloads, built from the given tables: id, vec (whole numbers), group, and seq where order matters."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def vector(*columns: Column) -> Column:
    return F.array(*(c.cast("double") for c in columns))


def cents(c: str) -> Column:
    return F.round(F.col(c).cast("double") * 100).cast("long")


def billing_features(spark: SparkSession, sf_dir: str) -> DataFrame:
    """id, x0 balance in cents, x1 10,000 x orders, x2 half the largest order in hundredths; segment."""
    largest = table(spark, sf_dir, "orders").groupBy("o_custkey").agg(F.count(F.lit(1)).alias("n"), F.max(cents("o_totalprice")).alias("top"))
    c = table(spark, sf_dir, "customer").select("c_custkey", "c_acctbal", "c_mktsegment")
    return c.join(largest, F.col("c_custkey") == F.col("o_custkey"), "left").select(
        F.col("c_custkey").cast("long").alias("id"), cents("c_acctbal").alias("x0"),
        (F.coalesce("n", F.lit(0)) * 10_000).cast("long").alias("x1"), F.floor(F.coalesce("top", F.lit(0)) / 50).cast("long").alias("x2"),
        F.col("c_mktsegment").alias("segment"))


def customer_places(spark: SparkSession, sf_dir: str) -> DataFrame:
    """id, vec (balance in cents, 10,000 x nation) and the middle of all balances; unknown values count as 0."""
    c = table(spark, sf_dir, "customer").select(F.col("c_custkey").cast("long").alias("id"), F.coalesce(cents("c_acctbal"), F.lit(0)).alias("x0"), F.coalesce(F.col("c_nationkey") * 10_000, F.lit(0)).alias("x1"))
    return c.select("id", vector(F.col("x0"), F.col("x1")).alias("vec")).crossJoin(F.broadcast(c.agg(F.coalesce(F.avg("x0"), F.lit(0.0)).alias("middle"))))  # one row


def points_of(features: DataFrame, group: Column, *extra: str) -> DataFrame:
    xs = [F.col(c) for c in features.columns if c[0] == "x" and c[1:].isdigit()]
    return features.select("id", vector(*xs).alias("vec"), group.alias("group"), *extra)


def fx_billing(spark: SparkSession, sf_dir: str, folded: bool = True) -> DataFrame:
    home = F.when(F.col("segment").isin("HOUSEHOLD", "FURNITURE"), "home").otherwise("trade")
    return points_of(billing_features(spark, sf_dir), home if folded else F.col("segment"))


def fx_vectors(spark: SparkSession, sf_dir: str, groups: int = 2) -> DataFrame:
    e = table(spark, sf_dir, "embeddings")
    return e.select(F.col("vec_id").cast("long").alias("id"), F.col("embedding").cast("array<double>").alias("vec"), F.concat(F.lit("g"), (F.col("label") % groups).cast("string")).alias("group"))


def profile_features(spark: SparkSession, sf_dir: str) -> DataFrame:
    o = table(spark, sf_dir, "orders")
    return o.select(
        F.col("o_orderkey").cast("long").alias("id"), (F.datediff(F.to_date("o_orderdate"), F.lit("1995-01-01").cast("date")) * 100).cast("long").alias("x0"),
        F.floor(F.col("o_totalprice").cast("double") / 2).cast("long").alias("x1"), (F.substring("o_orderpriority", 1, 1).cast("long") * 50_000).alias("x2"),
        F.col("o_orderstatus").alias("status"))


def fx_profiles(spark: SparkSession, sf_dir: str, folded: bool = False) -> DataFrame:
    return points_of(profile_features(spark, sf_dir), F.when(F.col("status") == "F", "F").otherwise("rest") if folded else F.col("status"))


def loan_features(spark: SparkSession, sf_dir: str, times: int = 1) -> DataFrame:
    """`times`: that many copies of each row, each with an id of its own."""
    li = table(spark, sf_dir, "lineitem")
    columns = [F.coalesce(F.col(c).cast("string"), F.lit("")) for c in li.columns]
    if times > 1:
        li = li.crossJoin(li.sparkSession.range(times).withColumnRenamed("id", "_copy"))  # a fixed number of copies, asked for
        columns.append(F.col("_copy").cast("string"))
    return li.select(
        F.xxhash64(*columns).alias("id"), (F.col("l_quantity").cast("double") * 2000).cast("long").alias("x0"), F.floor(F.col("l_extendedprice").cast("double")).cast("long").alias("x1"),
        F.round(F.col("l_discount").cast("double") * 1_000_000).cast("long").alias("x2"), F.round(F.col("l_tax").cast("double") * 1_000_000).cast("long").alias("x3"),
        F.col("l_returnflag").alias("flag"), F.col("l_linestatus").alias("status"))


def fx_loans(spark: SparkSession, sf_dir: str, times: int = 1) -> DataFrame:
    return points_of(loan_features(spark, sf_dir, times), F.col("flag"))


def fx_loans2(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every point in two groups: flag and status."""
    return points_of(loan_features(spark, sf_dir), F.concat_ws("+", F.concat(F.lit("flag"), "flag"), F.concat(F.lit("status"), "status")))


def stream_features(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = table(spark, sf_dir, "events")
    k = F.from_json("props", "k long")["k"]
    return e.select(
        F.col("event_id").cast("long").alias("id"), cents("value").alias("x0"), (F.coalesce(k, F.lit(0)) * 500).alias("x1"),
        (F.hour("ts") * 2000).cast("long").alias("x2"), F.col("event_type").alias("type"))


def fx_stream(spark: SparkSession, sf_dir: str) -> DataFrame:
    return points_of(stream_features(spark, sf_dir), F.col("type")).withColumn("seq", F.col("id"))


def document_features(spark: SparkSession, sf_dir: str) -> DataFrame:
    d = table(spark, sf_dir, "documents")
    t = F.coalesce("text", F.lit(""))
    return d.select(
        F.col("doc_id").cast("long").alias("id"), F.length(t).cast("long").alias("x0"), F.size(F.split(t, " ", -1)).cast("long").alias("x1"),
        F.size(F.split(t, "\n", -1)).cast("long").alias("x2"), F.coalesce("lang", F.lit("?")).alias("lang"))


def fx_docs(spark: SparkSession, sf_dir: str) -> DataFrame:
    return points_of(document_features(spark, sf_dir), F.col("lang"))


def fx_docs_multi(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every point in three groups: language, quality, toxicity."""
    labels = table(spark, sf_dir, "labels").select(F.col("doc_id").alias("id"), "quality", "toxic")
    joined = document_features(spark, sf_dir).join(labels, "id")
    return points_of(joined, F.concat_ws("+", "lang", F.concat(F.lit("q"), F.col("quality").cast("string")), F.concat(F.lit("t"), F.col("toxic").cast("string"))))


def fx_pages(spark: SparkSession, sf_dir: str) -> DataFrame:
    p = table(spark, sf_dir, "pages")
    lang = F.regexp_extract("url", r"^[a-z]+://[^/]+/([a-z]{2})/", 1)
    return p.select(
        F.col("page_id").cast("long").alias("id"),
        vector(F.length("html"), F.regexp_count("html", F.lit("<[a-z]")) * 10, F.regexp_count("html", F.lit("<a ")) * 100).alias("vec"), F.when(lang == "", "?").otherwise(lang).alias("group"))


def fx_turns(spark: SparkSession, sf_dir: str) -> DataFrame:
    c = table(spark, sf_dir, "conversations")
    return c.select(F.xxhash64("conv_id", "turn").alias("id"), vector(F.length(F.coalesce("text", F.lit(""))), F.col("turn") * 100).alias("vec"), F.col("role").alias("group"))


def part_features(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "part").select(
        F.col("p_partkey").cast("long").alias("id"), (F.col("p_size") * 1000).cast("long").alias("x0"), F.round(F.col("p_retailprice").cast("double") * 1000).cast("long").alias("x1"),
        F.col("p_type").alias("type"), F.col("p_brand").alias("brand"))


def fx_parts(spark: SparkSession, sf_dir: str, by: str = "type") -> DataFrame:
    return points_of(part_features(spark, sf_dir), F.col(by))


def supplier_features(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "supplier").select(F.col("s_suppkey").cast("long").alias("id"), cents("s_acctbal").alias("x0"), (F.col("s_nationkey") * 10_000).cast("long").alias("x1"), "s_nationkey")


def fx_tiny(spark: SparkSession, sf_dir: str) -> DataFrame:
    nation = table(spark, sf_dir, "nation").select(F.col("n_nationkey").alias("s_nationkey"), "n_regionkey")
    s = supplier_features(spark, sf_dir).join(F.broadcast(nation), "s_nationkey")  # 25 nations
    return points_of(s, F.concat(F.lit("r"), (F.col("n_regionkey") % 2).cast("string")))


def skewed(points: DataFrame) -> DataFrame:
    """Group correlated with position: 'a' where the first coordinate is above its median, except for one id in ten."""
    middle = points.agg(F.percentile_approx(F.col("vec")[0], 0.5, 10_000).alias("_m"))
    above = (F.col("vec")[0] > F.col("_m")) != (F.pmod("id", F.lit(10)) == 0)
    return points.crossJoin(F.broadcast(middle)).withColumn("group", F.when(above, "a").otherwise("b")).drop("_m")  # one row


def numbered(points: DataFrame, *order: str) -> DataFrame:
    """Equal parts by position in an order (small tables and tests: one window over all rows)."""
    return points.withColumn("nth", F.row_number().over(Window.orderBy(*order)) - 1)
