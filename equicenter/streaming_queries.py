"""Queries of the streaming operators over the event table, drained with availableNow."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from equicenter import oracles as O
from equicenter.functions import bounds as B
from equicenter.method_queries import invariants, invariants_sql
from equicenter.operators import ladder
from equicenter.plans import two_pass
from equicenter.sources import tables as T
from equicenter.streaming import live

QUERIES: dict = {}
ORACLES: dict[str, str] = {}
GUESSES, K = (6000.0, 9000.0, 14000.0), 30


def query(sql: str | None = None):
    def add(f):
        QUERIES[f.__name__] = f
        if sql:
            ORACLES[f.__name__] = sql
        return f

    return add


def seconds(c: str):
    return F.unix_timestamp(c).alias(c.replace(".", "_"))


@query("SELECT CAST(epoch(time_bucket(INTERVAL 6 HOUR, ts)) AS BIGINT) AS w_start, event_type, count(*) AS n FROM events GROUP BY 1, 2")
def stream_tumbling(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = live.drained(live.group_windows(live.events(spark, sf_dir), "6 hours"), "complete", "tumbling")
    return out.select(seconds("w.start"), "event_type", "n")


@query("""SELECT CAST(epoch(time_bucket(INTERVAL 3 HOUR, ts) - o * INTERVAL 3 HOUR) AS BIGINT) AS w_start, event_type, count(*) AS n FROM events, (VALUES (0), (1)) v(o) GROUP BY 1, 2""")
def stream_sliding(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = live.drained(live.group_windows(live.events(spark, sf_dir), "6 hours", "3 hours"), "complete", "sliding")
    return out.select(seconds("w.start"), "event_type", "n")


@query("""WITH g AS (SELECT user_id, ts, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts) < INTERVAL 12 HOUR THEN 0 ELSE 1 END AS new FROM events),
s AS (SELECT user_id, ts, sum(new) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS nth FROM g)
SELECT user_id, CAST(epoch(date_trunc('second', min(ts))) AS BIGINT) AS w_start, count(*) AS n FROM s GROUP BY user_id, nth""")
def stream_session(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = live.drained(live.sessions(live.events(spark, sf_dir), "12 hours"), "complete", "session")
    return out.select("user_id", seconds("w.start"), "n")


@query()
def stream_watermark_late(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Events replayed in an order where a third comes last: how many windows survive a one-hour watermark."""
    e = spark.read.parquet(f"{sf_dir}/events.parquet")
    path = live.folder(spark, "late")
    for i in (1, 2, 0):
        e.where(f"event_id % 3 = {i}").coalesce(1).write.mode("append").parquet(path)
    stream = spark.readStream.schema(e.schema).option("maxFilesPerTrigger", 1).parquet(path).withColumn("ts", F.col("ts").cast("timestamp"))
    return live.drained(live.group_windows(stream, "6 hours"), "append", "late").agg(F.count(F.lit(1)).alias("windows"), F.sum("n").alias("events"))


@query("SELECT user_id, event_type, count(*) AS n FROM (SELECT DISTINCT user_id, event_type FROM events) GROUP BY 1, 2")
def stream_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    stream = live.events(spark, sf_dir).dropDuplicates(["user_id", "event_type"]).select("user_id", "event_type")
    return live.drained(stream, "append", "dedup").groupBy("user_id", "event_type").agg(F.count(F.lit(1)).alias("n"))


@query("""WITH s AS (SELECT event_type, count(*) / (SELECT count(*) FROM events) AS p FROM events GROUP BY 1)
SELECT event_type, count(*) AS n, round(any_value(p) * 0.99, 9) AS lower FROM events JOIN s USING (event_type) GROUP BY 1""")
def stream_static_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Stream joined with the (tiny) table of share bounds."""
    b = B.from_counts(B.share_counts(T.fx_stream(spark, sf_dir))).frame(spark).withColumnRenamed("group", "event_type")
    stream = live.events(spark, sf_dir).join(F.broadcast(b), "event_type").select("event_type", "lower")  # as many rows as groups
    return live.drained(stream, "append", "static").groupBy("event_type").agg(F.count(F.lit(1)).alias("n"), F.round(F.max("lower"), 9).alias("lower"))


def point_stream(spark: SparkSession, sf_dir: str, files: int = 4) -> DataFrame:
    """The stream points, written as files in order and read one file per trigger."""
    p = T.fx_stream(spark, sf_dir)
    path = live.folder(spark, "points")
    cuts = [r for r in p.agg(F.percentile_approx("seq", [i / files for i in range(1, files)], 1000)).first()[0]]
    for low, high in zip([-1, *cuts], [*cuts, 1 << 62]):
        p.where((F.col("seq") > low) & (F.col("seq") <= high)).coalesce(1).write.mode("append").parquet(path)
    return spark.readStream.schema(p.schema).option("maxFilesPerTrigger", 1).parquet(path)


@query("WITH RECURSIVE " + ", ".join(O.threshold(f"u{i}", O.EVENTS, 3, str(int(4 * g * g)), K + 1) for i, g in enumerate(GUESSES)) + " " + " UNION ALL ".join(
    f"SELECT CAST({g} AS DOUBLE) AS guess, CAST(step AS INTEGER) AS center_ix, min(c_id) AS center_id FROM u{i} WHERE step < {K} GROUP BY step" for i, g in enumerate(GUESSES)))
def stream_pass_equals_batch(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The live pass over micro-batches opens the centers of the sequential pass."""
    states, _ = live.run_live(point_stream(spark, sf_dir), GUESSES, K).result()
    return spark.createDataFrame([(s.guess, i, int(c)) for s in states for i, c in enumerate(s.ids)], "guess double, center_ix int, center_id long")


@query("WITH RECURSIVE " + ", ".join(O.threshold(f"u{i}", O.EVENTS, 3, str(int(4 * g * g)), K + 1) for i, g in enumerate(GUESSES)) + " " + " UNION ALL ".join(
    f"SELECT CAST({g} AS DOUBLE) AS guess, CAST(least(max(step) + 1, {K}) AS INTEGER) AS centers, max(step) + 1 <= {K} AS alive, (SELECT count(*) FROM events) AS points FROM u{i}" for i, g in enumerate(GUESSES)))
def stream_keyed_state_ladder(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = live.drained(live.keyed_ladder(point_stream(spark, sf_dir, 3), GUESSES, K), "update", "keyed")
    return out.groupBy("guess").agg(F.max("centers").alias("centers"), F.bool_and("alive").alias("alive"), F.max("points").alias("points"))


@query(invariants_sql("events"))
def stream_fair_two_pass_invariants(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Pass one live, the program, pass two over the accepted points."""
    from equicenter.operators import spread
    from equicenter.operators.traversal import Centers
    from equicenter.plans.result import FairResult
    from equicenter.plans.two_round import with_distance
    import numpy as np

    run = live.run_live(point_stream(spark, sf_dir), ladder.guess_ladder(8000, 80000, 0.5, "step"), 12)
    states, counts = run.result()
    points = run.points()
    b = B.from_counts(B.share_counts(points), 0.1)
    i, found, cells = two_pass.choose_guess(states, counts, b, "euclidean", search=True)
    u, c = np.nonzero(found.amount)
    quota = spark.createDataFrame([(cells[a][0], cells[a][1], int(x), int(found.amount[a, x])) for a, x in zip(u, c)], "rep_ix int, group string, center_ix int, amount long")
    cell = ["rep_ix", "group"]
    chunked = ladder.ordered_chunks(points, 8)
    ranked = spread.distributed_rank(ladder.with_earliest(chunked, states[i]), cell, "chunk", "seq", "id")
    centers = Centers(np.array(states[i].ids), np.array(states[i].vec, float))
    given = with_distance(spread.hand_out(ranked, spread.quota_ranges(quota, cell), cell), centers, "euclidean")
    report = {"displacement": 2 * states[i].guess, "radius": found.radius, "quota_total": int(found.amount.sum())}
    return invariants(FairResult(centers, given, report), b, 12)
