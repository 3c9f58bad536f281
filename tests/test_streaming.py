from pyspark.sql import functions as F

from graphlattice.plans import databases as db
from graphlattice.plans.catalogue import QUERIES
from graphlattice.streaming import stream

SF = "/root/testdata/sf0.001"


def test_stream_sessions_are_a_subset_of_batch_sessions(spark):
    batch = {(r["user_id"], r["path"]) for r in QUERIES["session_graphs"](spark, SF).collect()}
    closed = {(r["user_id"], r["path"]) for r in QUERIES["stream_session_graphs"](spark, SF).collect()}
    assert closed and closed <= batch


def test_late_rows_are_dropped(spark, tmp_path):
    schema = "event_id long, ts timestamp, user_id long, event_type string, value double, props string"
    path = str(tmp_path / "in")
    rows = lambda *r: spark.createDataFrame([(i, None, 1, "view", 1.0, "") for i, _ in r], schema).drop("ts").join(spark.createDataFrame(list(r), "event_id long, t string"), "event_id").select("event_id", F.to_timestamp("t").alias("ts"), "user_id", "event_type", "value", "props")
    rows((1, "2024-01-01 00:10:00")).write.parquet(path)
    tax = db.session_taxonomy(spark)
    counts = stream.label_counts(stream.events(spark, path, 1), tax, "1 hour")
    progress, out = str(tmp_path / "p"), str(tmp_path / "o")

    def drain():
        query = counts.writeStream.outputMode("append").format("parquet").option("path", out).option("checkpointLocation", progress).trigger(availableNow=True).start()
        query.awaitTermination()
        return query

    drain()
    rows((2, "2024-01-01 06:00:00")).write.mode("append").parquet(path)
    drain()
    rows((3, "2024-01-01 00:20:00")).write.mode("append").parquet(path)  # hours behind the watermark
    query = drain()
    assert sum(op["numRowsDroppedByWatermark"] for p in query.recentProgress for op in p["stateOperators"]) > 0
    first = spark.read.parquet(out).where("general = 'view'").orderBy("start").first()
    assert first["n"] == 1


def test_incremental_supports_add_up(spark, tmp_path):
    edges = str(tmp_path / "edges")
    patterns = spark.createDataFrame([("x", "y", "X", "Y"), ("z", "y", "X", "Y")], "a string, b string, ga string, gb string")
    for part in ([(1, "x", "y"), (1, "z", "y")], [(2, "z", "y"), (3, "q", "y")]):
        spark.createDataFrame(part, "graph_id long, a string, b string").coalesce(1).write.mode("append").parquet(edges)
    source = spark.readStream.schema("graph_id long, a string, b string").option("maxFilesPerTrigger", 1).parquet(edges)
    stream.maintain(source, patterns, str(tmp_path / "support")).awaitTermination()
    assert [tuple(r) for r in stream.maintained(spark, str(tmp_path / "support")).collect()] == [("X", "Y", 2)]
    assert stream.needs_remining(100, 120) and not stream.needs_remining(100, 105)
