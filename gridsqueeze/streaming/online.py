"""The online stage: arriving events become snapshots, snapshots are compressed as they close."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from gridsqueeze.model import GridSpec, Plan

EVENTS = "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string"


def read_events(spark: SparkSession, path: str, per_trigger: int | None = None) -> DataFrame:
    """A stream of event files. Event time is cast to TIMESTAMP: watermarks don't take NTZ."""
    r = spark.readStream.schema(EVENTS)
    if per_trigger:
        r = r.option("maxFilesPerTrigger", per_trigger)
    return r.parquet(path).withColumn("ts", F.col("ts").cast("timestamp"))


def batch_events(spark: SparkSession, sf_dir: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir.rstrip('/')}/events.parquet").withColumn("ts", F.col("ts").cast("timestamp"))


def micros(c):
    """Values as integers of 1e-6, so that sums don't depend on order."""
    return F.round(c * 1e6).cast("long")


def snapshots(df: DataFrame, every: str = "1 hour", lateness: str = "2 hours") -> DataFrame:
    """Tumbling windows per event type: count and sum. Rows later than the watermark are dropped by a stream, none by a batch."""
    w = df.withWatermark("ts", lateness) if df.isStreaming else df
    return w.groupBy(F.window("ts", every), "event_type").agg(F.count(F.lit(1)).alias("n"), F.sum(micros(F.col("value"))).alias("total"))


def smooth(df: DataFrame, size: str = "6 hours", step: str = "1 hour", lateness: str = "2 hours") -> DataFrame:
    """Sliding windows per event type."""
    w = df.withWatermark("ts", lateness) if df.isStreaming else df
    return w.groupBy(F.window("ts", size, step), "event_type").agg(F.count(F.lit(1)).alias("n"), F.sum(micros(F.col("value"))).alias("total"))


def sessions(df: DataFrame, gap: str = "30 minutes", lateness: str = "2 hours") -> DataFrame:
    """Session windows per user."""
    w = df.withWatermark("ts", lateness) if df.isStreaming else df
    return w.groupBy(F.session_window("ts", gap), "user_id").agg(F.count(F.lit(1)).alias("n"))


def dedup(df: DataFrame, lateness: str = "2 hours") -> DataFrame:
    """Each event_id once within the watermark (a batch: once)."""
    return df.withWatermark("ts", lateness).dropDuplicatesWithinWatermark(["event_id"]) if df.isStreaming else df.dropDuplicates(["event_id"])


def pair(left: DataFrame, right: DataFrame, within: str = "1 hour", lateness: str = "2 hours") -> DataFrame:
    """Events of two streams by user within a time distance of each other; the watermarks bound the state."""
    a = left.select(F.col("user_id").alias("u1"), F.col("ts").alias("t1"), F.col("event_id").alias("e1"))
    b = right.select(F.col("user_id").alias("u2"), F.col("ts").alias("t2"), F.col("event_id").alias("e2"))
    if left.isStreaming:
        a, b = a.withWatermark("t1", lateness), b.withWatermark("t2", lateness)
    return a.join(b, (F.col("u1") == F.col("u2")) & (F.col("t2") >= F.col("t1") - F.expr(f"INTERVAL {within}")) & (F.col("t2") <= F.col("t1") + F.expr(f"INTERVAL {within}")))


def template(df: DataFrame, period_hours: int = 24) -> DataFrame:
    """Running sum and count per event type and phase of the period (update mode); equals the batch template after a full replay."""
    phase = F.pmod(F.floor(F.unix_timestamp("ts") / 3600), F.lit(period_hours))
    return df.groupBy("event_type", phase.cast("int").alias("phase")).agg(F.count(F.lit(1)).alias("n"), F.sum(micros(F.col("value"))).alias("total"))


def encode_batch(spec: GridSpec, plan: Plan, eb: float, path: str, types: Sequence[str]):
    """A foreachBatch function for snapshots in append mode: the windows that a batch closes become a slice of cells, the slice a block in the container.

    Rows of the slice are hours (modulo the first axis), columns the event types in the order of `types`;
    another type fails the batch. A batch id that was written already is not written again, so a
    replayed batch changes nothing.
    """
    from gridsqueeze.operators.cells import densify
    from gridsqueeze.plans import codec
    from gridsqueeze.sources import container

    def write(batch: DataFrame, batch_id: int) -> None:
        hour = F.pmod(F.floor(F.unix_timestamp(F.col("window.start")) / 3600), F.lit(spec.shape[0])).cast("int")
        place = F.array_position(F.lit(list(types)), F.col("event_type")).cast("int") - 1
        rank = F.when(place >= 0, place).otherwise(F.raise_error(F.concat(F.lit("unknown event type "), F.coalesce(F.col("event_type"), F.lit("null")))).cast("int"))
        rows = batch.groupBy(hour.alias("i0"), rank.alias("i1")).agg((F.sum("total") / F.sum("n") / 1e6).alias("value"), F.count(F.lit(1)).alias("k"))
        if rows.isEmpty():
            return
        cells = densify(rows, spec.shape, ["value", "k"]).select(F.lit(f"batch{batch_id}").alias("field_id"), "i0", "i1", "i2", "i3", "value", F.when(F.col("k").isNull(), 0).otherwise(1).alias("mask"))
        container.write(codec.compress(codec.tile_cells(cells, spec), spec, plan, eb), f"{path.rstrip('/')}/batch={batch_id}", mode="ignore")

    return write


def drift(blocks: DataFrame, planned_ratio: float, tolerance: float = 0.2) -> DataFrame:
    """Fields whose ratio has fallen more than the tolerance below what was planned: time to tune again."""
    g = blocks.groupBy("field_id").agg((4 * F.sum("n_cells") / F.sum("bytes_payload")).alias("ratio"))
    return g.where(F.col("ratio") < (1 - tolerance) * planned_ratio)
