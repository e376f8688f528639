"""Quantisation bins: histograms, classes of positions, entropy; all set-based."""

from __future__ import annotations

from collections.abc import Sequence
from functools import reduce

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from gridsqueeze.functions import entropy


def to_bin(err: Column, eb: float | Column) -> Column:
    """The bin of width 2 eb that holds err."""
    return F.floor(err / (2 * (F.lit(eb) if isinstance(eb, float) else eb)) + 0.5).cast("int")


def from_bin(p: Column, b: Column, eb: float) -> Column:
    return p + 2 * eb * b


def resolve_bound(cells: DataFrame, mode: str, amount: float) -> DataFrame:
    """One row (eb, lo, hi) per field: abs as given, rel times the valid range, psnr from the range by uniform bin errors."""
    span = F.col("hi") - F.col("lo")
    eb = {"abs": F.lit(amount), "rel": span * amount, "psnr": span * F.lit(float(np.sqrt(3.0) * 10 ** (-amount / 20)))}[mode]
    return cells.where("mask <> 0").groupBy("field_id").agg(F.min("value").alias("lo"), F.max("value").alias("hi")).withColumn("eb", eb)


def lag_bins(cells: DataFrame, axis: str, eb: float) -> DataFrame:
    """Open-loop bins of the difference from the previous valid cell on the axis; the first of each line against 0."""
    w = Window.partitionBy("field_id", *[a for a in ("i0", "i1", "i2", "i3") if a != axis]).orderBy(axis)
    err = F.col("value") - F.coalesce(F.lag("value").over(w), F.lit(0.0))
    return cells.where("value is not null").withColumn("bin", to_bin(err, eb))


def histogram(bins: DataFrame, *by: str) -> DataFrame:
    return bins.groupBy(*by, "bin").agg(F.count(F.lit(1)).alias("n"))


def modes(bins: DataFrame, pos: Sequence[str] = ("i0", "i1")) -> DataFrame:
    """Modal bin, its count, the position's count and the share. Ties: smaller magnitude, then smaller bin."""
    n = histogram(bins, *pos)
    first = Window.partitionBy(*pos).orderBy(F.desc("n"), F.abs("bin"), "bin")
    total = F.sum("n").over(Window.partitionBy(*pos))
    return n.withColumns({"rank": F.row_number().over(first), "total": total}).where("rank = 1").select(*pos, F.col("bin").alias("mode"), "n", "total", (F.col("n") / F.col("total")).alias("share"))


def modes_lateral(bins: DataFrame, pos: Sequence[str] = ("i0", "i1")) -> DataFrame:
    """modes() as a lateral join: for each position the first of its bins."""
    h = histogram(bins, *pos)
    totals = h.groupBy(*pos).agg(F.sum("n").alias("total"))
    own = reduce(lambda a, b: a & b, [F.col(f"h.{c}") == F.col(f"t.{c}").outer() for c in pos])
    top = h.alias("h").where(own).orderBy(F.desc("h.n"), F.abs("h.bin"), "h.bin").limit(1).select(F.col("h.bin").alias("mode"), F.col("h.n").alias("n"))
    return totals.alias("t").lateralJoin(top).select(*[F.col(f"t.{c}") for c in pos], "mode", "n", "total", (F.col("n") / F.col("total")).alias("share"))


def marks(mode_rows: DataFrame, lam: float = 0.4, j: int = 1, k: int = 1) -> DataFrame:
    """Shift and dispersion class of each position."""
    disp = F.lit(k)
    for i in range(k - 1, -1, -1):
        disp = F.when(F.col("share") > lam / 2**i, i).otherwise(disp)
    return mode_rows.withColumns({"shift": F.when(F.abs("mode") <= j, F.col("mode")).otherwise(0), "disp": disp})


def shifted(bins: DataFrame, marked: DataFrame, pos: Sequence[str] = ("i0", "i1")) -> DataFrame:
    """Bins with their position's mark: bin - shift, and the class whose tree codes it."""
    return bins.join(marked.select(*pos, "shift", "disp"), list(pos)).withColumn("bin", F.col("bin") - F.col("shift"))


def entropy_bits(hist: DataFrame, *by: str) -> DataFrame:
    """Shannon bits of (bin, n) rows, per class if named."""
    total = F.sum("n").over(Window.partitionBy(*[F.col(c) for c in by]) if by else Window.partitionBy(F.lit(0)))
    rows = hist.withColumn("t", total)
    return rows.groupBy(*by).agg(F.sum(-F.col("n") * F.log2(F.col("n") / F.col("t"))).alias("bits"), F.sum("n").alias("n"), F.count(F.lit(1)).alias("symbols"))


def huffman_bits(hist: DataFrame, *by: str) -> DataFrame:
    """Bits under one Huffman tree per class; a class has at most 65538 symbols, so its tree is built in one task."""

    def tree(pdf: pd.DataFrame) -> pd.DataFrame:
        head = {c: [pdf[c].iloc[0]] for c in by}
        return pd.DataFrame({**head, "bits": [entropy.huffman_bits(np.sort(pdf["n"].to_numpy()))], "symbols": [len(pdf)]})

    kinds = dict(hist.dtypes)
    schema = ", ".join([*(f"{c} {kinds[c]}" for c in by), "bits long", "symbols long"])
    return hist.groupBy(*(by or [F.lit(0).alias("all")])).applyInPandas(tree, schema)


def lambda_grid(counts: DataFrame) -> DataFrame:
    """Over rows (n0, n1, n2) of counts of three last nodes, each taken for the first: the greatest share of it at which it isn't above both others where these merge last, and how often that is."""
    turns = F.array(*[F.struct(F.col(f"n{i}").alias("a"), F.col(f"n{(i + 1) % 3}").alias("b"), F.col(f"n{(i + 2) % 3}").alias("c")) for i in range(3)])
    g = counts.where("n0 > 0 AND n1 > 0 AND n2 > 0").select(F.explode(turns).alias("t")).select("t.a", "t.b", "t.c")
    merged = (F.col("b") < 2 * F.col("c")) & (F.col("c") < 2 * F.col("b")) & ((F.col("a") <= F.col("b")) | (F.col("a") <= F.col("c")))
    return g.agg(F.max(F.when(merged, F.col("a") / (F.col("a") + F.col("b") + F.col("c")))).alias("case1_violated_at"), F.count_if(merged).alias("case1_violations"), F.count(F.lit(1)).alias("triples"))
