"""Cells: fixtures from the given tables, grids, masks, smoothness, layout and open-loop prediction.

A cell row is (field_id, i0, i1, i2, i3, value, mask); mask 0 means missing, and value is then null.
"""

from __future__ import annotations

from collections.abc import Sequence
from functools import reduce

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from gridsqueeze.functions.kernel import WEIGHTS
from gridsqueeze.model import AXES, GridSpec

SENTINEL = float(2.0**122)


def r6(c: Column) -> Column:
    """Rounded half up to six decimals, the same in every engine."""
    return F.floor(c * F.lit(1e6) + F.lit(0.5)) / F.lit(1e6)


def table(spark: SparkSession, sf_dir: str, name: str, *cols: str) -> DataFrame:
    """The named columns of a table; only they are read."""
    df = spark.read.parquet(f"{sf_dir.rstrip('/')}/{name}.parquet")
    return df.select(*cols) if cols else df


# ---- fixtures ----

SPECS = {
    "trade_ssh": GridSpec(("customer_nation", "supplier_nation", "month"), (25, 25, 72), ("lat", "lon", "time")),
    "qdt_atm": GridSpec(("quantity", "discount", "tax"), (50, 11, 9), ("height", "lat", "lon")),
    "qdt_price": GridSpec(("quantity", "discount", "tax"), (50, 11, 9), ("height", "lat", "lon")),
    "topo_qdt": GridSpec(("discount", "tax", "quantity"), (11, 9, 50), ("lat", "lon", "height")),
    "soil4d": GridSpec(("customer_nation", "supplier_nation", "quarter", "line"), (25, 25, 24, 7), ("lat", "lon", "time", "height")),
    "brand_tsfc": GridSpec(("brand", "size", "month"), (25, 50, 72), ("lat", "lon", "time")),
    "const_grid": GridSpec(("a", "b", "c"), (8, 8, 8), ("lat", "lon", "height")),
}
PERIODS = {"trade_ssh": 12, "soil4d": 4, "brand_tsfc": 12}


def month_index(d: Column) -> Column:
    return (F.year(d) - 1995) * 12 + F.month(d) - 1


def quarter_index(d: Column) -> Column:
    return (F.year(d) - 1995) * 4 + F.quarter(d) - 1


def sums(groups: list[Column], df: DataFrame) -> DataFrame:
    """Order-independent integer sums per cell: rows, cents of price, quantity."""
    return df.groupBy(*groups).agg(
        F.count(F.lit(1)).alias("n"),
        F.sum(F.round(F.col("l_extendedprice") * 100).cast("long")).alias("cents"),
        F.sum(F.col("l_quantity").cast("long")).alias("units"),
    )


def trade(spark: SparkSession, sf_dir: str, groups: list[Column]) -> DataFrame:
    """lineitem with its orders, customers and suppliers, grouped; the dimensions are left to the join planner."""
    t = lambda *a: table(spark, sf_dir, *a)
    lines = t("lineitem", "l_orderkey", "l_suppkey", "l_linenumber", "l_quantity", "l_extendedprice", "l_shipdate")
    joined = (
        lines.join(t("orders", "o_orderkey", "o_custkey"), F.col("l_orderkey") == F.col("o_orderkey"))
        .join(t("customer", "c_custkey", "c_nationkey"), F.col("o_custkey") == F.col("c_custkey"))
        .join(t("supplier", "s_suppkey", "s_nationkey"), F.col("l_suppkey") == F.col("s_suppkey"))
    )
    return sums(groups, joined)


def densify(sparse: DataFrame, shape: Sequence[int], cols: Sequence[str]) -> DataFrame:
    """Every cell of the grid once: the product of the axes, left-joined with the rows there are."""
    spark = sparse.sparkSession
    axes = [spark.range(n).select(F.col("id").cast("int").alias(AXES[i])) for i, n in enumerate(shape)]
    grid = reduce(lambda a, b: a.crossJoin(F.broadcast(b)), axes)
    for a in AXES[len(shape) :]:
        grid = grid.withColumn(a, F.lit(0))
    return grid.join(sparse.select(*[AXES[i] for i in range(len(shape))], *cols), [AXES[i] for i in range(len(shape))], "left").select(*AXES, *cols)


def _price() -> Column:
    return F.col("cents") / F.col("n") / F.lit(100.0)


def _qdt(spark: SparkSession, sf_dir: str, order: Sequence[str]) -> DataFrame:
    lines = table(spark, sf_dir, "lineitem", "l_quantity", "l_discount", "l_tax", "l_extendedprice")
    of = {"q": F.col("l_quantity").cast("int") - 1, "a": F.round(F.col("l_discount") * 100).cast("int"), "b": F.round(F.col("l_tax") * 100).cast("int")}
    rows = lines.groupBy(*[of[x].alias(AXES[i]) for i, x in enumerate(order)]).agg(
        F.count(F.lit(1)).alias("n"),
        F.sum(F.round(F.col("l_extendedprice") * 100).cast("long")).alias("cents"),
        F.sum((F.col("l_quantity").cast("long")) * (100 - F.round(F.col("l_discount") * 100).cast("long")) * (100 + F.round(F.col("l_tax") * 100).cast("long"))).alias("net"),
    )
    return densify(rows, [{"q": 50, "a": 11, "b": 9}[x] for x in order], ["n", "cents", "net"])


def fixture(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """The cells of a fixture (definitions: FIXTURES.md)."""
    i0, i1, i2, i3, n = (F.col(c) for c in (*AXES, "n"))
    if name == "trade_ssh":
        g = trade(spark, sf_dir, [F.col("c_nationkey").alias("i0"), F.col("s_nationkey").alias("i1"), month_index(F.col("l_shipdate")).alias("i2")])
        df = densify(g, (25, 25, 72), ["n", "cents"])
        mask = F.when((i0 % 5 == i1 % 5) | n.isNull(), 0).when(F.abs(i0 - i1) == 1, -1).otherwise(i0 % 5 + 1)
        value = 10 * F.sin(2 * F.pi() * i2 / 12 + 0.2 * i0) + 3 * F.cos(0.25 * i1) + (_price() - 53000) / 100000
    elif name == "soil4d":
        g = trade(spark, sf_dir, [F.col("c_nationkey").alias("i0"), F.col("s_nationkey").alias("i1"), quarter_index(F.col("l_shipdate")).alias("i2"), (F.col("l_linenumber") - 1).alias("i3")])
        df = densify(g, (25, 25, 24, 7), ["n", "units"])
        mask = F.when(n.isNull() | ((i0 + i1) % 10 < 7), 0).otherwise(1)
        value = 5 * F.sin(2 * F.pi() * i2 / 4 + 0.1 * i0) + 0.5 * i3 + 0.2 * F.cos(0.3 * i1) + F.col("units") / n / 500
    elif name == "brand_tsfc":
        lines = table(spark, sf_dir, "lineitem", "l_partkey", "l_quantity", "l_extendedprice", "l_shipdate")
        parts = table(spark, sf_dir, "part", "p_partkey", "p_brand", "p_size")
        g = sums([(F.regexp_extract("p_brand", r"(\d+)", 1).cast("int") - 1).alias("i0"), (F.col("p_size") - 1).alias("i1"), month_index(F.col("l_shipdate")).alias("i2")], lines.join(parts, F.col("l_partkey") == F.col("p_partkey")))
        df = densify(g, (25, 50, 72), ["n", "cents"])
        mask = F.when(n.isNull() | ((2 * i0 + i1) % 9 == 0), 0).otherwise(1)
        value = 8 * F.sin(2 * F.pi() * i2 / 12 + 0.15 * i0) + 0.05 * i1 + (_price() - 53000) / 200000
    elif name in ("qdt_atm", "qdt_price"):
        df = _qdt(spark, sf_dir, "qab")
        mask = F.when(n.isNull(), 0).otherwise(1)
        value = F.col("net") / n / F.lit(10000.0) if name == "qdt_atm" else _price()
    elif name == "topo_qdt":
        df = _qdt(spark, sf_dir, "abq")
        mask = F.when(n.isNull(), 0).otherwise(1)
        wave = 7 * i2 + 3 * i0 + 5 * i1
        value = 0.02 * i2 * ((i0 + i1) % 3 - 1) + F.when(i0 % 2 == 1, 0.0137 * ((wave * (i2 + 13)) % 11 - 5)).otherwise(0.0011 * (wave % 3)) + (_price() - 53000) / 53000 * 0.0003
    elif name == "const_grid":
        df = densify(spark.range(0).select(*[F.col("id").cast("int").alias(a) for a in AXES[:3]], F.lit(1).alias("n")), (8, 8, 8), ["n"])
        mask, value = F.lit(1), F.lit(7.25)
    else:
        raise ValueError(f"no fixture is called {name}")
    return df.select(F.lit(name).alias("field_id"), *AXES, F.when(mask != 0, r6(value)).alias("value"), mask.cast("int").alias("mask"))


def trade_units(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A second field on the grid of trade_ssh: the mean quantity of a line, under the same mask."""
    g = trade(spark, sf_dir, [F.col("c_nationkey").alias("i0"), F.col("s_nationkey").alias("i1"), month_index(F.col("l_shipdate")).alias("i2")])
    i0, i1, n = F.col("i0"), F.col("i1"), F.col("n")
    mask = F.when((i0 % 5 == i1 % 5) | n.isNull(), 0).when(F.abs(i0 - i1) == 1, -1).otherwise(i0 % 5 + 1)
    return densify(g, (25, 25, 72), ["n", "units"]).select(F.lit("trade_units").alias("field_id"), *AXES, F.when(mask != 0, r6(F.col("units") / n)).alias("value"), mask.cast("int").alias("mask"))


def hour_type(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Mean event value by hour since 2024-01-01 and event type, as a sparse series per type."""
    e = table(spark, sf_dir, "events", "ts", "event_type", "value")
    hour = F.floor((F.unix_micros(F.col("ts").cast("timestamp")) - 1704067200000000) / 3600000000).cast("int")
    return e.groupBy(F.col("event_type").alias("series"), hour.alias("t")).agg(r6(F.avg("value")).alias("value"))


def user_hour(spark: SparkSession, sf_dir: str, dense: bool = True) -> tuple[DataFrame, GridSpec]:
    """(cells, spec) of mean event value by user, in order of user_id, and hour since 2024-01-01: about 91 % of the cells are missing, and not dense leaves these out."""
    e = table(spark, sf_dir, "events", "ts", "user_id", "value")
    hour = F.floor((F.unix_micros(F.col("ts").cast("timestamp")) - 1704067200000000) / 3600000000).cast("int")
    users = e.select("user_id").distinct()
    rank = users.withColumn("i0", (F.row_number().over(Window.orderBy("user_id")) - 1).cast("int"))  # a small dimension
    size = e.agg(F.count_distinct("user_id").alias("u"), F.max(hour).alias("h")).first()
    spec = GridSpec(("user", "hour"), (int(size["u"] or 1), max(720, int(size["h"] or 0) + 1)), ("lat", "time"))
    rows = e.groupBy("user_id", hour.alias("i1")).agg(F.avg("value").alias("value")).join(rank, "user_id").select("i0", "i1", "value")
    df = densify(rows, spec.shape, ["value"]) if dense else rows.where("value IS NOT NULL").withColumns({a: F.lit(0) for a in AXES[2:]})
    return df.select(F.lit("user_hour").alias("field_id"), *AXES, r6(F.col("value")).alias("value"), F.when(F.col("value").isNull(), 0).otherwise(1).alias("mask")), spec


def vec_grid(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Cells (field_id, i0..i3, value, mask): elements of the embeddings by vector and position, incompressible numbers."""
    e = table(spark, sf_dir, "embeddings", "vec_id", "embedding")
    flat = e.select(F.col("vec_id").cast("int").alias("i0"), F.posexplode("embedding").alias("i1", "value"))
    return flat.select(F.lit("vec_grid").alias("field_id"), "i0", "i1", F.lit(0).alias("i2"), F.lit(0).alias("i3"), F.col("value").cast("double").alias("value"), F.lit(1).alias("mask"))


def day_nation(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Sparse cells of order totals (in 1e5) by day since 1995-01-01 and nation of the customer."""
    o = table(spark, sf_dir, "orders", "o_custkey", "o_totalprice", "o_orderdate").join(table(spark, sf_dir, "customer", "c_custkey", "c_nationkey"), F.col("o_custkey") == F.col("c_custkey"))
    g = o.groupBy(F.date_diff(F.col("o_orderdate").cast("date"), F.lit("1995-01-01").cast("date")).alias("i0"), F.col("c_nationkey").cast("int").alias("i1")).agg(F.sum(F.round(F.col("o_totalprice") * 100).cast("long")).alias("cents"))
    return g.select(F.lit("day_nation").alias("field_id"), "i0", "i1", F.lit(0).alias("i2"), F.lit(0).alias("i3"), r6(F.col("cents") / 1e7).alias("value"), F.lit(1).alias("mask"))


# ---- masks ----


def attach_mask(cells: DataFrame, mask: DataFrame, on: Sequence[str]) -> DataFrame:
    """cells with the mask of a map over some of their axes; where the map has no row a cell is missing."""
    m = mask.select(*on, F.col("mask").alias("given"))
    return cells.drop("mask").join(m, list(on), "left").withColumn("mask", F.coalesce("given", F.lit(0))).drop("given").withColumn("value", F.when(F.col("mask") != 0, F.col("value")))


def mask_from_sentinel(cells: DataFrame, limit: float = 1e30) -> DataFrame:
    """Huge, NaN, infinite and null values become missing."""
    bad = F.col("value").isNull() | F.isnan("value") | (F.abs("value") > limit)
    return cells.withColumn("mask", F.when(bad, 0).otherwise(1)).withColumn("value", F.when(~bad, F.col("value")))


def restore_mask(cells: DataFrame, fill: float = SENTINEL) -> DataFrame:
    return cells.withColumn("value", F.when(F.col("mask") != 0, F.col("value")).otherwise(F.lit(fill)))


def mask_stats(cells: DataFrame) -> DataFrame:
    """Cells, least and greatest value per mask class."""
    return cells.groupBy("mask").agg(F.count(F.lit(1)).alias("n"), F.min("value").alias("lo"), F.max("value").alias("hi"))


# ---- smoothness and layout ----


def variation(cells: DataFrame, n_axes: int) -> DataFrame:
    """Mean absolute difference of valid neighbours, per axis."""
    out = None
    for k in range(n_axes):
        w = Window.partitionBy("field_id", *[a for a in AXES if a != AXES[k]]).orderBy(AXES[k])
        rows = cells.where(F.col("value").isNotNull()).select("field_id", F.abs(F.col("value") - F.lag("value").over(w)).alias("step"), (F.col(AXES[k]) - F.lag(AXES[k]).over(w)).alias("gap"))
        one = rows.where("gap = 1").groupBy("field_id").agg(F.avg("step").alias("mean_abs_step"), F.count(F.lit(1)).alias("pairs")).select("field_id", F.lit(k).alias("axis"), "mean_abs_step", "pairs")
        out = one if out is None else out.unionByName(one)
    return out


def permute(cells: DataFrame, perm: Sequence[int]) -> DataFrame:
    """Index columns in a new axis order: new axis k is old axis perm[k]."""
    return cells.select("field_id", *[F.col(AXES[p]).alias(AXES[k]) for k, p in enumerate(perm)], *[F.col(a) for a in AXES[len(perm) :]], "value", "mask")


def fuse(cells: DataFrame, shape: Sequence[int], groups: Sequence[int]) -> DataFrame:
    """Adjacent axes merged into one, row-major, so that storage order stays."""
    cols, at = [], 0
    for g in groups:
        c = F.col(AXES[at])
        for a in range(at + 1, at + g):
            c = c * shape[a] + F.col(AXES[a])
        cols.append(c)
        at += g
    cols += [F.lit(0)] * (4 - len(cols))
    return cells.select("field_id", *[c.cast("int").alias(AXES[i]) for i, c in enumerate(cols)], "value", "mask")


def unfuse(cells: DataFrame, shape: Sequence[int], groups: Sequence[int]) -> DataFrame:
    """The inverse of fuse."""
    cols, at = [], 0
    for k, g in enumerate(groups):
        rest, part = F.col(AXES[k]), []
        for a in range(at + g - 1, at - 1, -1):
            part.append(rest % shape[a] if a > at else rest)
            rest = F.floor(rest / shape[a])
        cols += part[::-1]
        at += g
    cols += [F.lit(0)] * (4 - len(cols))
    return cells.select("field_id", *[c.cast("int").alias(AXES[i]) for i, c in enumerate(cols)], "value", "mask")


def traversal(cells: DataFrame, shape: Sequence[int]) -> DataFrame:
    """cells with the stride and axis of the pass that predicts them; both 0 and -1 at the origin.

    The stride is the lowest set bit over all indices, the axis the last whose index has that bit.
    """
    low = [F.when(F.col(a) == 0, F.lit(1 << 30)).otherwise(F.col(a).bitwiseAND(-F.col(a))) for a in AXES[: len(shape)]]
    stride = F.least(*low) if len(low) > 1 else low[0]
    axis = F.lit(-1)
    for k, c in enumerate(low):
        axis = F.when(c == stride, F.lit(k)).otherwise(axis)
    origin = stride == (1 << 30)
    return cells.withColumns({"stride": F.when(origin, 0).otherwise(stride), "axis": F.when(origin, -1).otherwise(axis)})


# ---- open-loop prediction ----


def weights_rows(spark: SparkSession) -> DataFrame:
    """The 16-row weight table."""
    return spark.createDataFrame([(n, *map(float, WEIGHTS[n] + 0.0)) for n in range(16)], "nibble int, p0 double, p1 double, p2 double, p3 double")


def predict_pass(cells: DataFrame, axis: int, s: int, fitting: str = "cubic", masked: bool = True) -> DataFrame:
    """For the cells at odd multiples of s on the axis: prediction from the original neighbours at -3s, -s, s, 3s.

    Neighbours are exact-offset RANGE frames, missing ones null; weights are looked up by the
    validity nibble in a literal array, so the whole pass stays in generated code.
    """
    w = Window.partitionBy("field_id", *[a for a in AXES if a != AXES[axis]]).orderBy(AXES[axis])
    df = cells
    for i, off in enumerate((-3, -1, 1, 3)):
        df = df.withColumn(f"d{i}", F.first("value").over(w.rangeBetween(off * s, off * s)))
    use = (0, 1, 2, 3) if fitting == "cubic" else (1, 2)
    v = {i: F.col(f"d{i}").isNotNull().cast("int") for i in use}
    nibble = sum((v[i] * (8 >> i) for i in use), F.lit(0))
    if not masked:
        nibble = F.lit(15 if fitting == "cubic" else 6)
    df = df.withColumn("nibble", nibble)
    p = sum((F.element_at(F.lit([float(x) + 0.0 for x in WEIGHTS[:, i]]), F.col("nibble") + 1) * F.coalesce(F.col(f"d{i}"), F.lit(0.0)) for i in use), F.lit(0.0))
    return df.withColumn("pred", p).where((F.col(AXES[axis]) % (2 * s)) == s)


def open_loop(cells: DataFrame, shape: Sequence[int], fitting: str = "cubic") -> DataFrame:
    """Predictions of every cell but the origin from original values, one window pass per (stride, axis). For estimates and tests."""
    out, top, s = None, max(shape), 1
    while s * 2 < top:
        s *= 2
    while s >= 1:
        for axis in range(len(shape)):
            if s >= shape[axis]:
                continue
            known = reduce(lambda a, b: a & b, [(F.col(AXES[j]) % (s if j <= axis else 2 * s)) == 0 for j in range(len(shape))])
            one = predict_pass(cells.where(known), axis, s, fitting).select("field_id", *AXES, "value", "mask", "nibble", "pred", F.lit(s).alias("stride"), F.lit(axis).alias("axis"))
            out = one if out is None else out.unionByName(one)
        s //= 2
    return out


def sample_blocks(cells: DataFrame, shape: Sequence[int], rate: float, least: int = 1) -> tuple[DataFrame, tuple[int, ...]]:
    """(cells of 2**n blocks centred at 1/3 and 2/3 of each axis with indices joined, shape of the sample).

    Where two blocks of an axis would overlap, or at rate 1, the axis is kept whole.
    """
    n, new = len(shape), []
    df = cells
    for a in range(n):
        side = max(least, int(0.5 * rate ** (1 / n) * shape[a] + 0.5), 1)
        lo = [int(shape[a] / 3) - side // 2, int(2 * shape[a] / 3) - side // 2]
        if rate >= 1 or lo[0] + side > lo[1] or lo[0] < 0 or lo[1] + side > shape[a]:
            new.append(shape[a])
            continue
        c = F.col(AXES[a])
        df = df.where(c.between(lo[0], lo[0] + side - 1) | c.between(lo[1], lo[1] + side - 1))
        df = df.withColumn(AXES[a], F.when(c < lo[1], c - lo[0]).otherwise(c - lo[1] + side).cast("int"))
        new.append(2 * side)
    return df, tuple(new)
