"""Compress-and-transfer cost over many cores."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def simulate(tasks: DataFrame, bandwidth: float, latency: float = 0.0) -> DataFrame:
    """Per (cores, codec): compression as long as its slowest task, transfer of all bytes, total, and saving against the slowest codec's total.

    tasks: rows (cores, codec, secs, bytes), one per core.
    """
    g = tasks.groupBy("cores", "codec").agg(F.max("secs").alias("compress_s"), F.sum("bytes").alias("bytes"))
    g = g.withColumn("transfer_s", F.col("bytes") / bandwidth + latency)
    return totals(g)


def totals(g: DataFrame) -> DataFrame:
    from pyspark.sql.window import Window

    g = g.withColumn("total_s", F.col("compress_s") + F.col("transfer_s"))
    return g.withColumn("saving", 1 - F.col("total_s") / F.max("total_s").over(Window.partitionBy("cores")))
