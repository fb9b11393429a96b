"""Graphs of windows over an event stream, live degrees, and queries on each snapshot."""

from __future__ import annotations

import time
import uuid
from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from ..session import scratch_dir, ship

LATE = "1 hour"


def raw_events(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A file stream over ``events``, be it one file or a folder of files."""
    ship(spark)
    path = f"{sf_dir}/events.parquet"
    schema = spark.read.parquet(path).schema
    place = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    folder = place.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).getFileStatus(place).isDirectory()
    reader = spark.readStream.schema(schema)
    return reader.parquet(path) if folder else reader.option("pathGlobFilter", "events.parquet").parquet(sf_dir)


def event_stream(spark: SparkSession, sf_dir: str, late: str = LATE) -> DataFrame:
    """The events as a stream with event time ``at``, the watermark set; a second copy of an event inside it goes."""
    return raw_events(spark, sf_dir).withColumn("at", F.col("ts").cast("timestamp")).withWatermark("at", late).dropDuplicatesWithinWatermark(["event_id"])


def in_slices(spark: SparkSession, sf_dir: str, slice_of) -> DataFrame:
    """The events as a stream that brings one slice a micro-batch, in the order of the column ``slice_of``."""
    events = spark.read.parquet(f"{sf_dir}/events.parquet").withColumn("_slice", slice_of)
    schema = events.drop("_slice").schema
    base = f"{scratch_dir(spark)}/slices-{uuid.uuid4().hex}"
    for (number,) in sorted(events.select("_slice").distinct().collect()):
        # one file a slice, the earlier the older: a file stream takes them by age
        events.where(events["_slice"] == number).drop("_slice").coalesce(1).write.mode("append").parquet(base)
        time.sleep(0.02)
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", 1).parquet(base)


def late_rows(df: DataFrame, name: str) -> int:
    """Run a stream to its end and sum the rows that its stateful operators left out as late."""
    base = f"{scratch_dir(df.sparkSession)}/{name}-{uuid.uuid4().hex}"
    query = df.writeStream.format("noop").option("checkpointLocation", f"{base}/state").trigger(availableNow=True).start()
    query.awaitTermination()
    if query.exception():
        raise query.exception()
    return sum(int(op["numRowsDroppedByWatermark"]) for p in query.recentProgress for op in p["stateOperators"])


def run_to_end(df: DataFrame, name: str, mode: str = "append") -> DataFrame:
    """All input that is there now, through a Parquet sink in the shared folder."""
    spark = df.sparkSession
    base = f"{scratch_dir(spark)}/{name}-{uuid.uuid4().hex}"
    query = df.writeStream.format("parquet").outputMode(mode).option("path", f"{base}/out").option("checkpointLocation", f"{base}/state").trigger(availableNow=True).start()
    query.awaitTermination()
    if query.exception():
        raise query.exception()
    return spark.read.schema(df.schema).parquet(f"{base}/out")


def tumbling_activity(events: DataFrame, width: str = "1 day", slide: str | None = None) -> DataFrame:
    """(start, end, user_id, n) of each window that the watermark has closed."""
    w = F.window("at", width, slide) if slide else F.window("at", width)
    return events.groupBy(w.alias("w"), "user_id").agg(F.count("*").alias("n")).select(F.col("w.start").alias("start"), F.col("w.end").alias("end"), "user_id", "n")


def sessions(events: DataFrame, gap: str = "6 hours") -> DataFrame:
    """(user_id, start, end, n) of each closed session."""
    return events.groupBy(F.session_window("at", gap).alias("w"), "user_id").agg(F.count("*").alias("n")).select("user_id", F.col("w.start").alias("start"), F.col("w.end").alias("end"), "n")


def copresence(activity: DataFrame) -> DataFrame:
    """(start, src, dst, weight): users active in one window; the weight is the smaller of their counts."""
    a = activity.select("start", F.col("user_id").alias("src"), F.col("n").alias("n1"))
    b = activity.select("start", F.col("user_id").alias("dst"), F.col("n").alias("n2"))
    return a.join(b, "start").where("src < dst").select("start", "src", "dst", F.least("n1", "n2").alias("weight"))


def interval_edges(left: DataFrame, right: DataFrame, seconds: int = 10) -> DataFrame:
    """Stream-stream join: events of different users at most ``seconds`` apart, state bounded by the watermarks."""
    # the engine wants an equality: events meet in buckets of that width, one side in its own and both neighbours
    bucket = F.floor(F.unix_seconds("at") / seconds)
    a = left.select(F.col("user_id").alias("src"), F.col("at").alias("at1"), bucket.alias("k"))
    b = right.select(F.col("user_id").alias("dst"), F.col("at").alias("at2"), F.explode(F.array(bucket - 1, bucket, bucket + 1)).alias("k"))
    near = F.expr(f"at2 >= at1 - interval {seconds} seconds and at2 <= at1 + interval {seconds} seconds")
    return a.join(b.withColumnRenamed("k", "k2"), (F.col("k") == F.col("k2")) & near & (F.col("src") < F.col("dst")))


def live_degrees(edges: DataFrame, idle_ms: int | None = None) -> DataFrame:
    """(node, degree) updates from an edge stream, with state per node; with ``idle_ms`` a node that rests so long is forgotten.

    A stream with that time-out has always another batch to run, so it is for queries that are not meant to end.
    """

    def update(key: tuple, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        if state.hasTimedOut:
            state.remove()
            return
        n = (state.get[0] if state.exists else 0) + sum(len(b) for b in batches)
        state.update((n,))
        if idle_ms is not None:
            state.setTimeoutDuration(idle_ms)
        yield pd.DataFrame({"node": [key[0]], "degree": [n]})

    ends = edges.select(F.explode(F.array("src", "dst")).alias("node"))
    return ends.groupBy("node").applyInPandasWithState(update, "node bigint, degree bigint", "n bigint", "update", GroupStateTimeout.NoTimeout if idle_ms is None else GroupStateTimeout.ProcessingTimeTimeout)


def on_each_snapshot(events: DataFrame, query: Callable[[DataFrame, int], DataFrame], name: str, mode: str = "append") -> DataFrame:
    """Run ``query`` on each micro-batch and gather what it returns."""
    spark = events.sparkSession
    base = f"{scratch_dir(spark)}/{name}-{uuid.uuid4().hex}"

    def step(batch: DataFrame, number: int) -> None:
        query(batch, number).write.mode("overwrite").parquet(f"{base}/out/batch={number}")

    run = events.writeStream.outputMode(mode).foreachBatch(step).option("checkpointLocation", f"{base}/state").trigger(availableNow=True).start()
    run.awaitTermination()
    if run.exception():
        raise run.exception()
    return spark.read.parquet(f"{base}/out")

