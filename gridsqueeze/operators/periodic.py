"""Periodic components: sampled series, spectra, period, template and residual."""

from __future__ import annotations

from collections.abc import Sequence

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from gridsqueeze.operators.cells import r6


def sample_rows(cells: DataFrame, pos: Sequence[str], time: str, length: int, rows: int = 10, least: float = 0.5) -> DataFrame:
    """At most `rows` whole series (series, t, value) along time, spread by a rule over the positions; gaps hold the series' mean.

    Only positions with at least the given share of valid cells are taken.
    """
    ok = cells.groupBy("field_id", *pos).agg(F.count("value").alias("ok"), F.avg("value").alias("mean")).where(F.col("ok") >= least * length)
    rank = F.row_number().over(Window.partitionBy("field_id").orderBy(F.pmod(sum((F.col(p) * m for p, m in zip(pos, (7, 13, 29), strict=False)), F.lit(0)), F.lit(31)), *pos))
    pick = ok.withColumn("series", rank).where(F.col("series") <= rows)
    return cells.join(F.broadcast(pick), ["field_id", *pos]).select("series", F.col(time).alias("t"), F.coalesce("value", "mean").alias("value"))


def spectrum(series: DataFrame) -> DataFrame:
    """Amplitudes (series, freq, amp) by the fast Fourier transform, a series per group."""

    def fft(pdf: pd.DataFrame) -> pd.DataFrame:
        v = pdf.sort_values("t")["value"].to_numpy()
        amp = np.abs(np.fft.rfft(v))
        return pd.DataFrame({"series": pdf["series"].iloc[0], "freq": np.arange(len(amp)), "amp": amp})

    return series.groupBy("series").applyInPandas(fft, f"series {dict(series.dtypes)['series']}, freq int, amp double")


def spectrum_sql(series: DataFrame, length: int) -> DataFrame:
    """The same amplitudes by sums of products with cosines and sines, without Python; for short series."""
    f = series.withColumn("freq", F.explode(F.sequence(F.lit(0), F.lit(length // 2))))
    angle = 2 * F.pi() * F.pmod(F.col("freq") * F.col("t"), F.lit(length)) / length
    return f.groupBy("series", "freq").agg(F.sqrt(F.pow(F.sum(F.col("value") * F.cos(angle)), 2) + F.pow(F.sum(F.col("value") * F.sin(angle)), 2)).alias("amp"))


def detect(spec: DataFrame, length: int, peak_ratio: float = 0.5, snr: float = 4.0) -> DataFrame:
    """One row (freq, period): the smallest frequency with a high peak in the mean spectrum; period 0 if there is none.

    High is at least peak_ratio of the largest and snr times the median amplitude; frequency 1
    would be a single period and means none.
    """
    mean = spec.where("freq > 0").groupBy("freq").agg(F.avg("amp").alias("amp"))
    level = mean.agg(F.max("amp").alias("top"), F.percentile("amp", F.lit(0.5)).alias("mid"))
    high = mean.crossJoin(F.broadcast(level)).where((F.col("amp") >= peak_ratio * F.col("top")) & (F.col("amp") >= snr * F.col("mid")))
    f = high.agg(F.coalesce(F.min("freq"), F.lit(0)).cast("int").alias("freq"))
    return f.select("freq", F.when(F.col("freq") > 1, F.round(F.lit(float(length)) / F.col("freq"))).otherwise(0).cast("int").alias("period"))


def template(cells: DataFrame, pos: Sequence[str], time: str, period: int) -> DataFrame:
    """Mean over periods of valid cells, per position and phase: a partial and a final hash aggregate.

    Sums are of millionths, as integers, so that the mean doesn't depend on the order of rows.
    """
    return cells.where("value is not null").groupBy("field_id", *pos, (F.col(time) % period).alias("phase")).agg((F.sum(F.round(F.col("value") * 1e6).cast("long")) / F.count(F.lit(1)) / F.lit(1e6)).alias("mean"), F.count(F.lit(1)).alias("n"))


def residual(cells: DataFrame, tmpl: DataFrame, pos: Sequence[str], time: str, period: int) -> DataFrame:
    """cells minus their template, an equi-join on position and phase; the join planner picks broadcast or shuffle by size."""
    c = cells.withColumn("phase", F.col(time) % period)
    return c.join(tmpl.drop("n"), ["field_id", *pos, "phase"], "left").withColumn("value", F.col("value") - F.col("mean"))


def merge(rest: DataFrame) -> DataFrame:
    """The cells again from a residual that still has its template's column."""
    return rest.withColumn("value", F.col("value") + F.col("mean")).drop("mean", "phase")


def rounded(df: DataFrame, *cols: str) -> DataFrame:
    return df.withColumns({c: r6(F.col(c)) for c in cols})
