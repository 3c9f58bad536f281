"""Streaming surface: session graphs, windowed label counts, late and repeated events, incremental supports."""

from __future__ import annotations

import uuid
from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..plans.databases import band
from ..storage import shared_dir
from ..taxonomy import Taxonomy

EVENTS = "event_id long, ts timestamp, user_id long, event_type string, value double, props string"


def events(spark: SparkSession, path: str, max_files: int | None = None, late: str = "1 hour") -> DataFrame:
    """A stream of event files with a watermark; timestamps become zoned, as watermarks need."""
    schema = spark.read.parquet(path).schema
    reader = spark.readStream.schema(schema)
    if max_files:
        reader = reader.option("maxFilesPerTrigger", max_files)
    # a stream watches folders: a single file is watched as that name in its folder
    target = spark._jvm.org.apache.hadoop.fs.Path(path)
    if target.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).getFileStatus(target).isFile():
        reader, path = reader.option("pathGlobFilter", target.getName()), target.getParent().toString()
    rows = reader.parquet(path).withColumn("ts", F.col("ts").cast("timestamp"))
    return rows.withWatermark("ts", late)


def distinct_events(stream: DataFrame) -> DataFrame:
    """Each event id once, as long as its repeat comes within the watermark."""
    return stream.dropDuplicatesWithinWatermark(["event_id"])


def leaf(stream: DataFrame) -> DataFrame:
    return stream.withColumn("name", F.concat_ws("|", "event_type", band(F.col("value"))))


def label_counts(stream: DataFrame, tax: Taxonomy, window: str, slide: str | None = None) -> DataFrame:
    """Counts of generalised labels per tumbling or sliding window: a stream-static join with the closure."""
    up = tax.closure().join(tax.labels.select(F.col("label_id").alias("label"), F.col("name").alias("leaf")), "label").join(
        tax.labels.select(F.col("label_id").alias("anc"), F.col("name").alias("general")), "anc"
    ).select("leaf", "general")
    named = leaf(stream).join(F.broadcast(up), F.col("name") == F.col("leaf"))
    return named.groupBy(F.window("ts", window, slide), "general").agg(F.count(F.lit(1)).alias("n")).select(F.col("window.start").alias("start"), "general", "n")


def session_graphs(stream: DataFrame, gap: str = "12 hours") -> DataFrame:
    """(user_id, session_start, n_events, path): the ordered leaf labels of each session."""
    grouped = leaf(stream).groupBy("user_id", F.session_window("ts", gap).alias("w")).agg(F.collect_list(F.struct("ts", "event_id", "name")).alias("steps"))
    return grouped.select("user_id", F.col("w.start").alias("session_start"), F.size("steps").alias("n_events"), F.transform(F.array_sort("steps"), lambda s: s["name"]).alias("path"))


def error_sessions(stream: DataFrame, gap_s: int = 43_200) -> DataFrame:
    """Custom keyed state: per user, the number of events of the running session and of errors in it, as they arrive.

    A timer in event time drops the state of a user whose session the watermark has closed: later events open a new one.
    """

    def step(key, frames: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
        if state.hasTimedOut:
            state.remove()
            return
        last, n, errors = state.get if state.exists else (None, 0, 0)
        # a user's rows come in any number of frames and any order: their times and kinds are gathered, then sorted
        gathered = [(frame["us"].to_numpy(), frame["error"].to_numpy()) for frame in frames]
        times, wrong = (np.concatenate(x) for x in zip(*gathered, strict=True))
        order = np.argsort(times, kind="stable")
        times, wrong = times[order], wrong[order]
        opens = np.flatnonzero(np.diff(times, prepend=times[0] if last is None else last) > gap_s * 1_000_000)
        if len(opens):
            n, errors, times, wrong = 0, 0, times[opens[-1] :], wrong[opens[-1] :]
        last = int(times[-1]) if last is None else max(last, int(times[-1]))
        n, errors = n + len(times), errors + int(np.count_nonzero(wrong))
        state.update((last, n, errors))
        state.setTimeoutTimestamp(max(last // 1000 + gap_s * 1000, state.getCurrentWatermarkMs()) + 1)
        yield pd.DataFrame({"user_id": [key[0]], "n_events": [n], "errors": [errors]})

    told = stream.select("user_id", "ts", F.unix_micros("ts").alias("us"), F.coalesce(F.col("event_type") == "error", F.lit(False)).alias("error"))
    return told.groupBy("user_id").applyInPandasWithState(step, "user_id long, n_events long, errors long", "last long, n long, errors long", "update", "EventTimeTimeout")


def view_to_purchase(stream: DataFrame, within: str = "2 hours") -> DataFrame:
    """Pairs of a view and a purchase of one user within the given time: an interval join with a watermark on both sides."""
    views = stream.where("event_type = 'view'").select(F.col("user_id").alias("vu"), F.col("ts").alias("view_ts"), F.col("event_id").alias("view_id"))
    buys = stream.where("event_type = 'purchase'").select(F.col("user_id").alias("bu"), F.col("ts").alias("buy_ts"), F.col("event_id").alias("buy_id"))
    return views.join(buys, F.expr(f"vu = bu AND buy_ts >= view_ts AND buy_ts <= view_ts + INTERVAL {within}")).select(F.col("vu").alias("user_id"), "view_id", "buy_id")


def run_once(stream: DataFrame, mode: str = "append") -> DataFrame:
    """Drain what has arrived into files of the shared folder and return them as a table (of the last state for 'update')."""
    spark = stream.sparkSession
    folder = f"{shared_dir(spark)}/stream-{uuid.uuid4().hex}"
    writer = stream.writeStream.option("checkpointLocation", f"{folder}/progress").trigger(availableNow=True)
    if mode == "append":
        query = writer.outputMode("append").format("parquet").option("path", f"{folder}/out").start()
    else:
        query = writer.outputMode(mode).foreachBatch(lambda batch, k: batch.write.mode("overwrite").parquet(f"{folder}/out/batch={k}")).start()
    query.awaitTermination()
    return spark.read.schema(stream.schema).parquet(f"{folder}/out" if mode == "append" else f"{folder}/out/batch=*")


def maintain(new_graphs: DataFrame, patterns: DataFrame, folder: str) -> object:
    """Keep one-edge supports current: each micro-batch counts the known patterns in its new, complete graphs.

    new_graphs: a stream of (graph_id, a, b) leaf-label edges; patterns: (a, b, ga, gb), each known pattern with the leaf
    pairs below it.  Graphs of different batches are disjoint, so counts add; a repeated batch overwrites its own file.
    """

    def step(batch: DataFrame, k: int) -> None:
        hit = batch.join(F.broadcast(patterns), ["a", "b"]).select("graph_id", "ga", "gb").distinct()
        hit.groupBy("ga", "gb").agg(F.count(F.lit(1)).alias("support_cnt")).write.mode("overwrite").parquet(f"{folder}/batch={k}")

    return new_graphs.writeStream.option("checkpointLocation", f"{folder}-progress").trigger(availableNow=True).foreachBatch(step).start()


def maintained(spark: SparkSession, folder: str) -> DataFrame:
    """Current supports, summed over the batches."""
    return spark.read.schema("ga string, gb string, support_cnt long").parquet(f"{folder}/batch=*").groupBy("ga", "gb").agg(F.sum("support_cnt").alias("support_cnt"))


def needs_remining(n_then: int, n_now: int, share: float = 0.1) -> bool:
    """Classes that are new cannot be found by counting known ones: mine again after this much growth."""
    return n_now > n_then * (1 + share)
