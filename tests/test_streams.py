"""Streams: late rows, and a stream that equals the batch."""

import time

from treegrow.streaming import streams


def test_late_row_is_dropped(spark, tmp_path):
    """Three files; the last holds a row older than the watermark that held in the batch before it."""
    files = [[(1, "2024-01-05 00:00:00")], [(2, "2024-01-05 03:00:00")], [(3, "2024-01-01 00:00:00"), (4, "2024-01-09 12:00:00")]]
    for k, rows in enumerate(files):
        df = spark.createDataFrame([(i, t, 1, "view", 1.0, "{}") for i, t in rows], streams.EVENTS.replace("ts timestamp", "ts string"))
        df.selectExpr("event_id", "cast(ts as timestamp) ts", "user_id", "event_type", "value", "props").coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))
        time.sleep(1.1)
    src = spark.readStream.schema(streams.EVENTS).option("maxFilesPerTrigger", 1).parquet(str(tmp_path / "in"))
    got = {r["start"]: r["n"] for r in streams.run(streams.tumbling(src)).collect()}
    assert got == {1704412800: 2}


def test_stream_equals_batch(spark, sf):
    got = streams.run(streams.score(streams.source(spark, sf)))
    want = streams.score(spark.read.parquet(f"{sf}/events.parquet"))
    assert got.exceptAll(want).count() == want.exceptAll(got).count() == 0
