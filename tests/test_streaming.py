"""Streams against their batch twins, late rows and repeated ids."""

import datetime as dt

from pyspark.sql import functions as F

from gridsqueeze.streaming import online

START = dt.datetime(2024, 1, 1)
SCHEMA = "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string"


def event(i, minutes, user=1, kind="a"):
    return (i, START + dt.timedelta(minutes=minutes), user, kind, float(i), "{}")


def replay(spark, tmp_path, rows, build, mode="append"):
    """The rows that a stream over one file of events has put out at its end."""
    out = []
    spark.createDataFrame(rows, SCHEMA).coalesce(1).write.parquet(str(tmp_path / "in"))
    df = build(online.read_events(spark, str(tmp_path / "in")))
    q = df.writeStream.outputMode(mode).option("checkpointLocation", str(tmp_path / "state")).trigger(availableNow=True).foreachBatch(lambda b, i: out.extend(b.collect())).start()
    q.awaitTermination()
    return out


def test_repeated_ids_count_once(spark, tmp_path):
    out = replay(spark, tmp_path, [event(1, 0), event(1, 1), event(2, 2)], online.dedup)
    assert sorted(r["event_id"] for r in out) == [1, 2]


def test_interval_join(spark, tmp_path):
    rows = [event(1, 0), event(2, 30, kind="b"), event(3, 200, kind="b"), event(4, 10, user=2, kind="b")]
    out = replay(spark, tmp_path, rows, lambda e: online.pair(e.where("event_type = 'a'"), e.where("event_type = 'b'")))
    assert [(r["e1"], r["e2"]) for r in out] == [(1, 2)]


def test_snapshots_close_with_the_watermark(spark, tmp_path):
    rows = [event(1, 0), event(2, 30), event(3, 65), event(4, 600)]
    out = replay(spark, tmp_path, rows, online.snapshots)
    batch = online.snapshots(spark.createDataFrame(rows, SCHEMA).withColumn("ts", F.col("ts").cast("timestamp"))).collect()
    assert sorted(r["n"] for r in out) == [1, 2] and len(batch) == 3


def test_drift(spark):
    b = spark.createDataFrame([("x", 100, 100), ("y", 100, 10)], "field_id string, n_cells long, bytes_payload long")
    assert [r["field_id"] for r in online.drift(b, 30.0).collect()] == ["x"]
