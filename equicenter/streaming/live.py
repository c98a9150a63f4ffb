"""Structured Streaming: the live threshold pass, group shares over event time, and helpers that run a query over what is there."""

from __future__ import annotations

import uuid
from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from equicenter.operators import ladder
from equicenter.plans import scratch


def folder(spark: SparkSession, name: str) -> str:
    return f"{scratch.root(spark)}/equicenter/{name}-{uuid.uuid4().hex}"


def events(spark: SparkSession, sf_dir: str, files_per_batch: int = 1) -> DataFrame:
    """The event table as a stream; timestamps with a zone, as watermarks need them."""
    schema = spark.read.parquet(f"{sf_dir}/events.parquet").schema
    stream = spark.readStream.schema(schema).option("maxFilesPerTrigger", files_per_batch).parquet(f"{sf_dir}/events.parque[t]")
    return stream.withColumn("ts", F.col("ts").cast("timestamp"))


def drained(stream: DataFrame, mode: str, name: str) -> DataFrame:
    """Run a streaming query over all that is there. `complete`: the last result; `append`, `update`: all batches together.

    Batches are written under their own number, so that a batch run again replaces itself."""
    spark = stream.sparkSession
    out = folder(spark, name)
    seen: list[int] = []

    def write(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(f"{out}/batch={number}")
        seen.append(number)

    query = stream.writeStream.outputMode(mode).foreachBatch(write).option("checkpointLocation", folder(spark, "progress")).trigger(availableNow=True).start()
    query.awaitTermination()
    if not seen:
        return spark.createDataFrame([], stream.schema)
    batches = seen[-1:] if mode == "complete" else sorted(set(seen))
    return spark.read.schema(stream.schema).parquet(*(f"{out}/batch={n}" for n in batches))


def group_windows(stream: DataFrame, width: str, slide: str | None = None, late: str = "1 hour") -> DataFrame:
    """Counts per event-time window and group."""
    return stream.withWatermark("ts", late).groupBy(F.window("ts", width, slide).alias("w"), "event_type").agg(F.count(F.lit(1)).alias("n"))


def sessions(stream: DataFrame, gap: str, late: str = "1 hour") -> DataFrame:
    return stream.withWatermark("ts", late).groupBy(F.session_window("ts", gap).alias("w"), "user_id").agg(F.count(F.lit(1)).alias("n"))


class LivePass:
    """Pass one as a stream: every micro-batch runs the threshold rounds against the state of the batch before.

    The state of a batch (centers, counts and liveness of every guess) is written under the batch's number and read back by the
    next one, so a new driver over the same folder goes on where the last one stopped, and a batch that is run again starts from
    its predecessor's state and replaces itself. The driver holds one state. Accepted points are written too: pass two sees exactly
    the points that pass one counted, whatever arrived since."""

    RECORD = "guess_ix int, guess double, alive boolean, seq array<long>, ids array<long>, vec array<array<double>>, counts array<struct<rep_ix:int,group:string,weight:long>>"

    def __init__(self, spark: SparkSession, guesses, k: int, metric: str = "euclidean", path: str | None = None):
        self.spark, self.k, self.metric = spark, k, metric
        self.path = path or folder(spark, "live")
        if not self._batches():
            self._write(-1, [ladder.State(float(g)) for g in guesses], {})

    def _batches(self) -> list[int]:
        """Numbers of the batches whose state is complete."""
        jvm = self.spark.sparkContext._jvm
        at = jvm.org.apache.hadoop.fs.Path(f"{self.path}/state")
        fs = at.getFileSystem(self.spark.sparkContext._jsc.hadoopConfiguration())
        found = [f.getPath() for f in fs.listStatus(at)] if fs.exists(at) else []
        return sorted(int(p.getName().split("=")[1]) for p in found if fs.exists(jvm.org.apache.hadoop.fs.Path(p, "_SUCCESS")))

    def _write(self, number: int, states: list[ladder.State], counts: dict) -> None:
        own: dict[int, list] = {}
        for (i, rep, g), n in sorted(counts.items()):
            own.setdefault(i, []).append((rep, g, n))
        rows = [(i, s.guess, s.alive, [int(x) for x in s.seq], [int(x) for x in s.ids], [[float(v) for v in row] for row in s.vec], own.get(i, [])) for i, s in enumerate(states)]
        self.spark.createDataFrame(rows, self.RECORD).coalesce(1).write.mode("overwrite").parquet(f"{self.path}/state/batch={number}")

    def _read(self, number: int) -> tuple[list[ladder.State], dict]:
        rows = self.spark.read.schema(self.RECORD).parquet(f"{self.path}/state/batch={number}").orderBy("guess_ix").collect()
        states = [ladder.State(r["guess"], list(r["seq"]), list(r["ids"]), [list(v) for v in r["vec"]], r["alive"]) for r in rows]
        return states, {(r["guess_ix"], c["rep_ix"], c["group"]): c["weight"] for r in rows for c in r["counts"]}

    def __call__(self, batch: DataFrame, number: int) -> None:
        states, counts = self._read(max(n for n in self._batches() if n < number))
        chunks = 2 * self.spark.sparkContext.defaultParallelism
        points = ladder.ordered_chunks(batch, chunks)
        states, _ = ladder.continued_pass(points, states, self.k, self.metric)
        for r in ladder.profiles(points, states, self.metric).collect() if points.take(1) else []:
            key = (r["guess_ix"], r["rep_ix"], r["group"])
            counts[key] = counts.get(key, 0) + r["weight"]
        points.drop("chunk").write.mode("overwrite").parquet(f"{self.path}/points/batch={number}")
        self._write(number, states, counts)

    def result(self) -> tuple[list[ladder.State], dict[int, list[dict]]]:
        states, counts = self._read(self._batches()[-1])
        by_guess: dict[int, list[dict]] = {}
        for (i, rep, g), n in sorted(counts.items()):
            by_guess.setdefault(i, []).append({"rep_ix": rep, "group": g, "weight": n})
        return states, by_guess

    def points(self) -> DataFrame:
        return self.spark.read.parquet(*(f"{self.path}/points/batch={n}" for n in self._batches() if n >= 0))


def run_live(stream: DataFrame, guesses, k: int, metric: str = "euclidean", path: str | None = None) -> LivePass:
    """`stream`: id, vec, group, seq. With a `path`, state and progress are kept there and a later call goes on from them."""
    live = LivePass(stream.sparkSession, guesses, k, metric, path)
    stream.writeStream.foreachBatch(live).option("checkpointLocation", f"{live.path}/progress").trigger(availableNow=True).start().awaitTermination()
    return live


STATE = T.StructType([T.StructField("ids", T.ArrayType(T.LongType())), T.StructField("vec", T.ArrayType(T.ArrayType(T.DoubleType()))), T.StructField("covered", T.LongType()), T.StructField("profile", T.ArrayType(T.StructType([T.StructField("rep", T.IntegerType()), T.StructField("group", T.StringType()), T.StructField("n", T.LongType())])))])
KEYED = "guess double, centers int, alive boolean, points long, profiled long, profile_cells int"


def keyed_ladder(stream: DataFrame, guesses, k: int, metric: str = "euclidean") -> DataFrame:
    """The ladder with engine-managed state: one key per guess, centers and group profiles in the state, points in order within each
    trigger. A dead guess keeps no profile."""
    from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

    exploded = stream.select("id", "vec", "group", "seq", F.explode(F.array(*(F.lit(float(g)) for g in guesses))).alias("guess"))

    def update(key: tuple, frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        ids, vec, covered, profile = state.get if state.exists else ([], [], 0, [])
        counts = {(r[0], r[1]): r[2] for r in profile}
        ids, vec = list(ids), [list(v) for v in vec]
        rows = pd.concat(list(frames)).sort_values(["seq", "id"])
        x = np.stack(rows["vec"].to_numpy()).astype(float)
        opened = ladder.greedy(x, np.arange(len(x)), np.array(vec, float), 2 * key[0], metric, k + 1 - len(ids))
        ids += [int(rows["id"].iloc[i]) for i in opened]
        vec += [x[i].tolist() for i in opened]
        covered += len(x)
        if len(ids) <= k:
            for rep, g in zip(ladder.earliest_center(x, np.array(vec, float), 2 * key[0], metric), rows["group"]):
                counts[int(rep), g] = counts.get((int(rep), g), 0) + 1
        else:
            counts = {}
        state.update((ids, vec, covered, [(r, g, n) for (r, g), n in counts.items()]))
        yield pd.DataFrame({"guess": [key[0]], "centers": [min(len(ids), k)], "alive": [len(ids) <= k], "points": [covered], "profiled": [sum(counts.values())], "profile_cells": [len(counts)]})

    return exploded.groupBy("guess").applyInPandasWithState(update, KEYED, STATE, "update", GroupStateTimeout.NoTimeout)

