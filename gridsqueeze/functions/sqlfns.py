"""SQL functions of the engine, for sessions that work in SQL."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from gridsqueeze.functions import entropy
from gridsqueeze.functions.kernel import WEIGHTS, passes


class _Plans:
    def eval(self, n: int, period: int):
        from gridsqueeze.plans.tune import enumerate_plans

        for i, p in enumerate(enumerate_plans(n, period)):
            yield i, p.sequence, p.fusion, p.fitting, p.period, p.classify


class _Passes:
    def eval(self, shape: list[int]):
        for i, (s, axis) in enumerate(passes(tuple(shape))):
            yield i, s, axis


class _Decode:
    def eval(self, block, horizontal: list[int], time_axis: int | None):
        import numpy as np

        from gridsqueeze.plans.codec import decode_block

        x, valid = decode_block(block.asDict(), tuple(horizontal), time_axis)
        origin = block["origin"]
        for at in np.ndindex(*x.shape):
            place = [int(o + i) for o, i in zip(origin, at)] + [0] * (4 - x.ndim)
            yield block["field_id"], *place, float(x[at]) if valid[at] else None


def register(spark: SparkSession) -> None:
    """gs_predict, gs_bin, gs_psnr (native expressions), gs_huffman_bits, gs_entropy (aggregates), gs_plans, gs_passes, gs_decode (table functions).

    gs_psnr takes aggregates: gs_psnr(min(a), max(a), avg(pow(a - b, 2))); null without an error.
    gs_decode(block, axes of a position, time axis) gives the cells of a block (all of its columns as a struct), masked ones as null.
    """
    weights = ", ".join(f"array({', '.join(f'{float(x) + 0.0}D' for x in WEIGHTS[:, i])})" for i in range(4))
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION gs_bin(err DOUBLE, eb DOUBLE) RETURNS INT RETURN CAST(floor(err / (2 * eb) + 0.5) AS INT)")
    parts = " + ".join(f"element_at(element_at(array({weights}), {i + 1}), nibble + 1) * coalesce(d{i}, 0D)" for i in range(4))
    spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION gs_predict(d0 DOUBLE, d1 DOUBLE, d2 DOUBLE, d3 DOUBLE, nibble INT) RETURNS DOUBLE RETURN {parts}")

    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION gs_psnr(lo DOUBLE, hi DOUBLE, mse DOUBLE) RETURNS DOUBLE RETURN CASE WHEN mse > 0 THEN 20 * log10((hi - lo) / sqrt(mse)) END")

    @F.pandas_udf(T.LongType())
    def gs_huffman_bits(b: pd.Series) -> int:
        return entropy.huffman_bits(np.sort(b.value_counts().to_numpy()))

    @F.pandas_udf(T.DoubleType())
    def gs_entropy(b: pd.Series) -> float:
        return entropy.shannon_bits(b.value_counts().to_numpy())

    spark.udf.register("gs_huffman_bits", gs_huffman_bits)
    spark.udf.register("gs_entropy", gs_entropy)
    spark.udtf.register("gs_plans", F.udtf(_Plans, returnType="plan_no int, perm string, fusion string, fitting string, period int, classify boolean"))
    spark.udtf.register("gs_decode", F.udtf(_Decode, returnType="field_id string, i0 int, i1 int, i2 int, i3 int, value double"))
    spark.udtf.register("gs_passes", F.udtf(_Passes, returnType="step int, stride int, axis int"))
