"""Accuracy and cost measures over pairs (a original, b decoded)."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

KEY = ["field_id", "i0", "i1", "i2", "i3"]


def pair(cells: DataFrame, decoded: DataFrame) -> DataFrame:
    """Valid cells with both values."""
    return cells.where("mask <> 0").select(*KEY, F.col("value").alias("a")).join(decoded.select(*KEY, F.col("value").alias("b")), KEY)


def errors(pairs: DataFrame, eb: float | Column, *by: str) -> DataFrame:
    """rmse, psnr, greatest error and cells outside the bound, in one aggregate."""
    d = F.col("a") - F.col("b")
    return (
        pairs.groupBy(*by)
        .agg(F.count(F.lit(1)).alias("n"), F.max("a").alias("hi"), F.min("a").alias("lo"), F.sqrt(F.avg(d * d)).alias("rmse"), F.max(F.abs(d)).alias("max_abs_err"), F.count_if(F.abs(d) > eb).alias("violations"))
        .withColumn("psnr", 20 * F.log10(F.try_divide(F.col("hi") - F.col("lo"), F.col("rmse"))))
    )


def ssim(pairs: DataFrame, shape: tuple[int, int], span: Column, win: int = 8, step: int = 4, normalised: bool = False) -> DataFrame:
    """Mean structural similarity over windows of the first two axes, per remaining axes' slice.

    Each cell is sent to the windows that hold it, at most (win / step) squared of them.
    Windows with fewer than two valid cells are left out. normalised: both sides are first scaled
    by the least valid value and the span of the original, so an offset of the field doesn't raise the measure.
    """
    if normalised:
        lo, size = F.min("a").alias("lo"), span.alias("size")
        scaled = pairs.join(F.broadcast(pairs.groupBy("field_id").agg(lo, size)), "field_id")  # a row per field
        one = lambda c: F.try_divide(F.col(c) - F.col("lo"), F.col("size")).alias(c)
        return ssim(scaled.select(*KEY, one("a"), one("b")), shape, F.lit(1.0), win, step)

    def starts(i: str, n: int) -> Column:
        last = max(0, (n - win) // step)
        lo = F.greatest(F.lit(0), F.ceil((F.col(i) - (win - 1)) / step))
        hi = F.least(F.lit(last), F.floor(F.col(i) / step))
        return F.explode(F.when(lo <= hi, F.sequence(lo.cast("int"), hi.cast("int"))).otherwise(F.array().cast("array<int>")))

    w = pairs.withColumn("w0", starts("i0", shape[0])).withColumn("w1", starts("i1", shape[1]))
    m = w.groupBy("field_id", "i2", "i3", "w0", "w1").agg(F.avg("a").alias("ma"), F.avg("b").alias("mb"), F.var_pop("a").alias("va"), F.var_pop("b").alias("vb"), F.covar_pop("a", "b").alias("cab"), F.count(F.lit(1)).alias("n")).where("n >= 2")
    r = pairs.groupBy("field_id").agg(span.alias("span"))
    m = m.join(F.broadcast(r), "field_id")
    c1, c2 = F.pow(0.01 * F.col("span"), F.lit(2)), F.pow(0.03 * F.col("span"), F.lit(2))
    s = (2 * F.col("ma") * F.col("mb") + c1) * (2 * F.col("cab") + c2) / ((F.col("ma") * F.col("ma") + F.col("mb") * F.col("mb") + c1) * (F.col("va") + F.col("vb") + c2))
    return m.groupBy("field_id").agg(F.avg(s).alias("ssim"), F.count(F.lit(1)).alias("windows"))


def wasserstein(pairs: DataFrame) -> DataFrame:
    """Mean distance of equally ranked values, per field."""
    rank = lambda c: pairs.select("field_id", c, F.row_number().over(Window.partitionBy("field_id").orderBy(c)).alias("r"))
    return rank("a").join(rank("b"), ["field_id", "r"]).groupBy("field_id").agg(F.avg(F.abs(F.col("a") - F.col("b"))).alias("wasserstein"))


def at_quality(curve: DataFrame, want: float, x: str = "psnr", y: str = "bit_rate") -> DataFrame:
    """Per codec the y at which x reaches `want`, between the two points around it."""
    w = Window.partitionBy("codec").orderBy(x)
    rows = curve.withColumns({"x1": F.lead(x).over(w), "y1": F.lead(y).over(w)}).where((F.col(x) <= want) & (F.col("x1") > want))
    return rows.select("codec", (F.col(y) + (F.lit(want) - F.col(x)) * (F.col("y1") - F.col(y)) / (F.col("x1") - F.col(x))).alias(y))
