"""Choosing a pipeline: sample, try every combination on the executors, keep the smallest."""

from __future__ import annotations

from collections.abc import Iterator
from itertools import permutations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from gridsqueeze.functions import tilecodec
from gridsqueeze.model import GridSpec, Plan, compositions
from gridsqueeze.operators import bins, cells as grid, periodic

#: The sample that every executor gets; a larger one means the rate is too high for the field.
MAX_SAMPLE = 1 << 23


def layouts(n: int) -> list[tuple[tuple[int, ...], tuple[int, ...]]]:
    return [(p, f) for p in permutations(range(n)) for f in compositions(n)]


def enumerate_plans(n: int, period: int = 0, mask: bool = True) -> list[Plan]:
    """Every combination of period, classes, axis order, fusion and fitting."""
    return [Plan(p, f, fit, per, cls, mask) for per in ([0, period] if period else [0]) for cls in (False, True) for p, f in layouts(n) for fit in ("linear", "cubic")]


def hints(amount: float, spec: GridSpec) -> tuple[bool, tuple[int, ...]]:
    """Rules of thumb that spare trials: (whether classes are worth trying at this relative bound, the axes whose slices should make a position's series).

    Below a relative bound of 1e-3 bins spread too far for classes to pay. Series over time are
    steadier than series over height, so time comes first where there is one.
    """
    series = [a for a in range(spec.n) if a not in spec.horizontal]
    return amount >= 1e-3, tuple(sorted(series, key=lambda a: (a != spec.time_axis, a)))


def by_variation(steps: list[float]) -> tuple[int, ...]:
    """The axis order with the roughest first: the last axis predicts most cells."""
    return tuple(int(i) for i in np.argsort(-np.asarray(steps), kind="stable"))


def find_period(cells: DataFrame, spec: GridSpec, rows: int = 10) -> int:
    """The period of the time axis from sampled rows; 0 without a time axis or a clear peak. One row comes to the driver."""
    t = spec.time_axis
    if t is None:
        return 0
    axes = [f"i{i}" for i in range(spec.n)]
    series = periodic.sample_rows(cells, [a for i, a in enumerate(axes) if i != t], axes[t], spec.shape[t], rows)
    got = periodic.detect(periodic.spectrum(series), spec.shape[t]).first()
    return int(got["period"]) if got else 0


def sampled(cells: DataFrame, spec: GridSpec, rate: float, keep_time: bool, least: int = 4) -> tuple[np.ndarray, np.ndarray, float]:
    """(values, validity, effective rate) of the sample. With keep_time the time axis stays whole, for templates.

    The block predicates are pushed to the scan; what comes to the driver is the sample, at
    most MAX_SAMPLE cells, from where it is broadcast.
    """
    shape = list(spec.shape)
    t = spec.time_axis
    if keep_time and t is not None:
        # as if time had length one: its share goes to the other axes
        flat = cells.withColumnRenamed(f"i{t}", "keep").withColumn(f"i{t}", F.lit(0))
        shape[t] = 1
        rows, new = grid.sample_blocks(flat, shape, rate, least)
        new = tuple(spec.shape[t] if i == t else n for i, n in enumerate(new))
        rows = rows.drop(f"i{t}").withColumnRenamed("keep", f"i{t}")
    else:
        rows, new = grid.sample_blocks(cells, shape, rate, least)
    size = int(np.prod(new))
    if size > MAX_SAMPLE:
        raise ValueError(f"the sample has {size} cells; at most {MAX_SAMPLE}: lower the rate")
    got = rows.select(*[f"i{i}" for i in range(spec.n)], "value", (F.col("mask") != 0).alias("m")).toPandas()
    x, v = np.zeros(new, np.float32), np.zeros(new, bool)
    at = tuple(got[f"i{i}"].to_numpy() for i in range(spec.n))
    x[at] = np.nan_to_num(got["value"].to_numpy(float)).astype(np.float32)
    v[at] = got["m"].to_numpy(bool)
    return x, v, size / float(np.prod(spec.shape))


def trials(spark: SparkSession, samples: dict[bool, tuple[np.ndarray, np.ndarray, float]], plans: list[Plan], eb: float, spec: GridSpec) -> DataFrame:
    """Rows (plan_no, plan, period, bits, est_bits): every plan tried on its sample.

    The sample is broadcast, the plans are spread over tasks. est_bits scales a sample to the
    field by its rate; template bits of a periodic plan aren't scaled by time.
    """
    shared = spark.sparkContext.broadcast(samples)
    rows = [(i, p.to_json(), p.period) for i, p in enumerate(plans)]
    df = spark.createDataFrame(rows, "plan_no int, plan string, period int").repartition(max(1, min(len(rows), 4 * spark.sparkContext.defaultParallelism)), "plan_no")
    horizontal, t = spec.horizontal, spec.time_axis

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            bits, est = [], []
            for plan in map(Plan.from_json, b.column("plan").to_pylist()):
                x, v, rate = shared.value[plan.period > 0]
                got = tilecodec.encode_tile(x, v, eb, plan, horizontal, t, size_only=True).bits
                bits.append(got)
                est.append(got / rate)
            yield pa.RecordBatch.from_arrays([*b.columns, pa.array(bits, pa.int64()), pa.array(est, pa.float64())], [*b.schema.names, "bits", "est_bits"])

    return df.mapInArrow(run, "plan_no int, plan string, period int, bits long, est_bits double")


def bound_of(cells: DataFrame, mode: str, amount: float) -> float:
    row = bins.resolve_bound(cells, mode, amount).first()
    return float(row["eb"]) if row and row["eb"] is not None else 0.0


def search(cells: DataFrame, spec: GridSpec, mode: str = "rel", amount: float = 1e-3, rate: float = 0.01, period: int | None = None, plans: list[Plan] | None = None) -> tuple[Plan, DataFrame]:
    """(best plan, trials): exhaustive on the sample; ties go to the plan that comes first."""
    eb = bound_of(cells, mode, amount)
    period = find_period(cells, spec) if period is None else period
    plans = enumerate_plans(spec.n, period) if plans is None else plans
    samples = {False: sampled(cells, spec, rate, False)}
    if any(p.period for p in plans):
        samples[True] = sampled(cells, spec, rate, True)
    done = trials(cells.sparkSession, samples, plans, eb, spec)
    best = done.orderBy("est_bits", "plan_no").limit(1).first()
    return Plan.from_json(best["plan"]), done


def search_template(cells: DataFrame, spec: GridSpec, plan: Plan, mode: str = "rel", amount: float = 1e-3, rate: float = 0.01) -> tuple[Plan, DataFrame]:
    """(plan with the best layout, fitting and classes of its template, trials): the template is tuned apart from the residual.

    The first trial is the plan itself, whose template shares the residual's settings; it wins ties.
    A plan without period is returned as it is, with that one trial.
    """
    of = [Plan(p, f, fit, 0, cls, plan.use_mask) for cls in (False, True) for p, f in layouts(spec.n) for fit in ("linear", "cubic")] if plan.period else []
    plans = [plan.with_(template=None), *(plan.with_(template=t) for t in of)]
    samples = {plan.period > 0: sampled(cells, spec, rate, plan.period > 0)}
    done = trials(cells.sparkSession, samples, plans, bound_of(cells, mode, amount), spec)
    best = done.orderBy("est_bits", "plan_no").limit(1).first()
    return Plan.from_json(best["plan"]), done


def greedy(cells: DataFrame, spec: GridSpec, mode: str = "rel", amount: float = 1e-3, rate: float = 0.01, period: int | None = None) -> tuple[Plan, int]:
    """(plan, plans tried): one decision at a time, starting from the roughest-first order."""
    steps = [r["mean_abs_step"] for r in grid.variation(cells, spec.n).orderBy("axis").collect()]
    period = find_period(cells, spec) if period is None else period
    start = Plan(by_variation(steps + [0.0] * (spec.n - len(steps))), (1,) * spec.n)
    tried = 0
    for options in (
        lambda p: [p.with_(fuse=f) for f in compositions(spec.n)],
        lambda p: [p.with_(fitting=f) for f in ("linear", "cubic")],
        lambda p: [p, p.with_(period=period)] if period else [p],
        lambda p: [p.with_(classify=c) for c in (False, True)],
    ):
        tries = options(start)
        tried += len(tries)
        if len(tries) > 1:
            start = search(cells, spec, mode, amount, rate, 0, tries)[0]
    return start, tried


def gain(best: float, ratio: float) -> float:
    """Of a ratio over another; floats or columns, as in loss."""
    return best / ratio - 1


def loss(ratio: float, best: float) -> float:
    return 1 - ratio / best


PLAN_ROW = "model_id string, valid_from int, plan string"


def save(spark: SparkSession, path: str, model_id: str, valid_from: int, plan: Plan) -> None:
    """Appends a version of a model's plan."""
    spark.createDataFrame([(model_id, valid_from, plan.to_json())], PLAN_ROW).coalesce(1).write.mode("append").parquet(path)


def load(spark: SparkSession, path: str, model_id: str) -> Plan:
    """The newest plan of a model."""
    row = spark.read.parquet(path).where(F.col("model_id") == model_id).agg(F.max_by("plan", "valid_from").alias("plan")).first()
    if row is None or row["plan"] is None:
        raise KeyError(model_id)
    return Plan.from_json(row["plan"])


def plan_asof(snapshots: DataFrame, plans: DataFrame) -> DataFrame:
    """Each snapshot (model_id, t) with the newest plan that isn't later: a union and one window, no range join."""
    from pyspark.sql.window import Window

    both = plans.select("model_id", F.col("valid_from").alias("t"), F.lit(0).alias("kind"), "plan").unionByName(snapshots.select("model_id", "t", F.lit(1).alias("kind"), F.lit(None).cast("string").alias("plan")))
    w = Window.partitionBy("model_id").orderBy("t", "kind").rowsBetween(Window.unboundedPreceding, 0)
    return both.withColumn("plan", F.last("plan", ignorenulls=True).over(w)).where("kind = 1").select("model_id", "t", "plan")
