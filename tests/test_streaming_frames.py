from pyspark.sql import functions as F

from graphlattice.streaming import stream


def test_a_users_rows_in_many_frames_and_any_order(spark, tmp_path):
    """Frames hold few rows, out of order across them; the last session begins one microsecond beyond the gap."""
    gap, n = 43_200_000_000, 500
    times = [k * 60_000_000 for k in range(n)]
    times += [times[-1] + gap + 1 + k * 60_000_000 for k in range(7)]
    exact = [k * gap for k in range(40)]  # exactly one gap apart: a single session
    rows = [(u, us, "error" if k % 3 == 0 else "view") for u, list_ in ((1, times), (2, exact)) for k, us in enumerate(list_)]
    frame = spark.createDataFrame(rows, "user_id long, us long, event_type string").select(
        F.monotonically_increasing_id().alias("event_id"), F.timestamp_micros(F.col("us") + 1_700_000_000_123_457).alias("ts"), "user_id", "event_type", F.lit(1.0).alias("value"), F.lit("").alias("props")
    )
    path = str(tmp_path / "events")
    frame.orderBy(F.xxhash64("ts")).coalesce(1).write.parquet(path)
    key = "spark.sql.execution.arrow.maxRecordsPerBatch"
    before = spark.conf.get(key)
    spark.conf.set(key, 10)
    try:
        got = stream.run_once(stream.error_sessions(stream.events(spark, path)), "update")
        assert {tuple(r) for r in got.collect()} == {(1, 7, sum(k % 3 == 0 for k in range(n, n + 7))), (2, 40, 14)}
    finally:
        spark.conf.set(key, before)
