"""Event streams: activity windows, co-occurrence edges, and standing patterns over arriving edges."""

from __future__ import annotations

import uuid
from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from sgmatch.plans.query import QueryGraph
from sgmatch.session import shared_folder


def timed_events(events: DataFrame, delay: str | None = None) -> DataFrame:
    e = events.withColumn("ts", F.col("ts").cast("timestamp"))
    return e.withWatermark("ts", delay) if delay else e


def tumbling(events: DataFrame) -> DataFrame:
    return timed_events(events).groupBy("user_id", F.window("ts", "1 hour").alias("w")).agg(F.count("*").alias("n")).select("user_id", F.unix_seconds("w.start").alias("start_s"), "n")


def sliding(events: DataFrame) -> DataFrame:
    return timed_events(events).groupBy("user_id", F.window("ts", "1 hour", "15 minutes").alias("w")).agg(F.count("*").alias("n")).select("user_id", F.unix_seconds("w.start").alias("start_s"), "n")


def sessions(events: DataFrame) -> DataFrame:
    return timed_events(events).groupBy("user_id", F.session_window("ts", "30 minutes").alias("w")).agg(F.count("*").alias("n")).select("user_id", F.unix_micros("w.start").alias("start_us"), "n")


def edge_stream(events: DataFrame, seconds: int = 60, delay: str | None = "10 minutes") -> DataFrame:
    """Co-occurrence edges by an interval join of the stream with itself, keyed by time cell."""
    e = timed_events(events, delay).withColumn("s", F.unix_seconds("ts"))
    left = e.select("user_id", "ts", F.floor(F.col("s") / seconds).alias("cell"))
    cell = F.floor(F.col("s") / seconds)
    right = e.select(F.col("user_id").alias("other"), F.col("ts").alias("ts2"), F.explode(F.array(cell - 1, cell, cell + 1)).alias("cell2"))
    near = (F.col("cell") == F.col("cell2")) & (F.col("user_id") < F.col("other")) & (F.col("ts2") >= F.col("ts") - F.expr(f"interval {seconds} seconds")) & (F.col("ts2") <= F.col("ts") + F.expr(f"interval {seconds} seconds"))
    return left.join(right, near).select(F.col("user_id").alias("src"), F.col("other").alias("dst"), "ts")


def deduplicated(events: DataFrame, delay: str = "10 minutes") -> DataFrame:
    return timed_events(events, delay).dropDuplicatesWithinWatermark(["event_id"])


def new_matches(old: DataFrame, new: DataFrame, vertices: DataFrame, q: QueryGraph) -> DataFrame:
    """Matches that use a new edge, each once: for every query edge, that one new, those before it old, those after either."""
    arcs = lambda e: e.select(F.col("src").alias("a"), F.col("dst").alias("b")).union(e.select("dst", "src"))
    fresh = new.select("src", "dst").distinct().join(old.select("src", "dst"), ["src", "dst"], "left_anti")
    sides = {"old": arcs(old), "new": arcs(fresh), "all": arcs(old.select("src", "dst").union(fresh))}
    label = vertices.select("vid", "vlabel")
    out = None
    for pick in range(len(q.edges)):
        order, done, front = [pick, *(i for i in range(len(q.edges)) if i != pick)], [], None
        left = list(order)
        while left:
            i = next(i for i in left if front is None or set(q.edges[i]) & set(done))
            left.remove(i)
            a, b = q.edges[i]
            step = sides["new" if i == pick else "old" if i < pick else "all"].select(F.col("a").alias(f"m{a}"), F.col("b").alias(f"m{b}"))
            for v in (a, b):
                if v not in done:
                    step = step.join(label.where(F.col("vlabel") == q.labels[v]).select(F.col("vid").alias(f"m{v}")), f"m{v}", "left_semi")
            shared = [f"m{v}" for v in (a, b) if v in done]
            front = step if front is None else front.join(step, shared)
            for v in (a, b):
                if v not in done:
                    if done:
                        front = front.where(" and ".join(f"m{v} <> m{w}" for w in done if w != v))
                    done.append(v)
        part = front.select(*(f"m{i}" for i in range(q.n)))
        out = part if out is None else out.union(part)
    return out


class StandingPattern:
    """For ``foreachBatch``: keeps the known edges and the emitted matches as Parquet in the shared folder. A batch that
    is run again after a failure overwrites its own folder, so each match is emitted once."""

    def __init__(self, vertices: DataFrame, q: QueryGraph, folder: str):
        self.vertices, self.q, self.folder = vertices, q, folder

    def __call__(self, batch: DataFrame, epoch: int) -> None:
        spark = batch.sparkSession
        e = batch.select(F.least("src", "dst").alias("src"), F.greatest("src", "dst").alias("dst")).where("src <> dst").distinct()
        old = spark.createDataFrame([], "src long, dst long")
        for i in self._epochs(spark):
            if i < epoch:
                old = old.union(spark.read.parquet(f"{self.folder}/edges/epoch={i}").select("src", "dst"))
        new_matches(old, e, self.vertices, self.q).write.mode("overwrite").parquet(f"{self.folder}/matches/epoch={epoch}")
        e.write.mode("overwrite").parquet(f"{self.folder}/edges/epoch={epoch}")

    def _epochs(self, spark) -> list[int]:
        jvm = spark.sparkContext._jvm
        at = jvm.org.apache.hadoop.fs.Path(f"{self.folder}/edges")
        fs = at.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration())
        return sorted(int(x.getPath().getName().split("=")[1]) for x in fs.listStatus(at)) if fs.exists(at) else []


# ---- streams that run


def read_events(spark: SparkSession, sf_dir: str, files_per_trigger: int = 1) -> DataFrame:
    """The events table as a stream of files; its schema is that of the table."""
    path = f"{sf_dir}/events.parquet"
    return spark.readStream.schema(spark.read.parquet(path).schema).option("maxFilesPerTrigger", files_per_trigger).parquet(f"{path}*")


def drain(stream: DataFrame, mode: str = "append", each=None) -> DataFrame:
    """Runs a stream over all that its source holds, and ends. Output and checkpoint are in the shared folder, each batch
    in a folder of its own that a retry writes again. Append: all batches; complete: the last one."""
    spark = stream.sparkSession
    folder = f"{shared_folder(spark)}/stream-{uuid.uuid4().hex}"

    def write(batch: DataFrame, epoch: int) -> None:
        batch.withColumn("_epoch", F.lit(epoch)).write.mode("overwrite").parquet(f"{folder}/out/batch-{epoch}")

    stream.writeStream.outputMode(mode).option("checkpointLocation", f"{folder}/state").foreachBatch(each or write).trigger(availableNow=True).start().awaitTermination()
    schema = stream.withColumn("_epoch", F.lit(0)).schema
    jvm = spark.sparkContext._jvm
    at = jvm.org.apache.hadoop.fs.Path(f"{folder}/out")
    fs = at.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration())
    made = [x.getPath().toString() for x in fs.listStatus(at)] if fs.exists(at) else []
    if not made:
        return spark.createDataFrame([], schema).drop("_epoch")
    out = spark.read.schema(schema).parquet(*made)
    if mode == "complete":
        out = out.where(F.col("_epoch") == out.agg(F.max("_epoch")).first()[0])
    return out.drop("_epoch")


BURST = "user_id long, n_bursts long, longest long"


def bursts(events: DataFrame, gap_s: int = 60, delay: str = "10 minutes") -> DataFrame:
    """(user_id, n_bursts, longest): maximal runs of a user's events at most ``gap_s`` apart, kept as state per user and
    emitted whenever they change. The state is the open run's end and length, the count and the longest: of fixed size."""

    def step(key: tuple, parts: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        last, length, n, longest = state.get if state.exists else (None, 0, 0, 0)
        times = sorted(t for part in parts for t in part["us"].tolist())
        for t in times:
            if last is not None and t - last <= gap_s * 1_000_000:
                length += 1
            else:
                n, length = n + 1, 1
            last = t if last is None else max(last, t)
            longest = max(longest, length)
        state.update((last, length, n, longest))
        yield pd.DataFrame({"user_id": [key[0]], "n_bursts": [n], "longest": [longest]})

    rows = timed_events(events, delay).select("user_id", F.unix_micros("ts").alias("us"))
    return rows.groupBy("user_id").applyInPandasWithState(step, BURST, "last long, length long, n long, longest long", "update", GroupStateTimeout.NoTimeout)
