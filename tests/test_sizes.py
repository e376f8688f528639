"""Fields larger than a tile, and bounds for a ratio where the ratio jumps."""

from pyspark.sql import functions as F


def test_sparse_cells_give_the_tiles_of_the_dense_grid(spark):
    import pytest

    from gridsqueeze.model import GridSpec
    from gridsqueeze.plans import codec

    spec = GridSpec(("user", "hour"), (7, 5), ("lat", "time"))
    dense = spark.range(35).select(F.lit("f").alias("field_id"), F.floor(F.col("id") / 5).cast("int").alias("i0"), (F.col("id") % 5).cast("int").alias("i1"), F.lit(0).alias("i2"), F.lit(0).alias("i3"), F.when((F.col("id") % 3 == 0) & (F.col("id") < 14), F.col("id").cast("double")).alias("value"))
    dense = dense.withColumn("mask", F.when(F.col("value").isNull(), 0).otherwise(1))
    tiles = lambda df: sorted(map(repr, df.collect()))
    for side in ((7, 5), (3, 5), (2, 2)):  # the last tiles of the latter two have no valid cell
        assert tiles(codec.tile_sparse(dense.where("mask <> 0"), spec, side)) == tiles(codec.tile_cells(dense, spec, side))
    assert codec.tile_side(GridSpec(("user", "hour"), (90000, 720), ("lat", "time"))) == [704, 720]
    with pytest.raises(Exception, match="more than once"):
        codec.tile_sparse(dense.unionAll(dense), spec).collect()


def test_user_hour_beyond_one_tile(spark, tmp_path):
    """3000 users by 720 hours are more cells than a tile may hold."""
    import duckdb

    from gridsqueeze.entry import ORACLES, QUERIES

    e = spark.range(9000).select((F.col("id") % 3000).alias("user_id"), F.timestamp_micros(1704067200000000 + (F.col("id") * 7919 % 720) * 3600000000).cast("timestamp_ntz").alias("ts"), ((F.col("id") * 37 % 101) / 7).alias("value"))
    e.coalesce(1).write.parquet(f"{tmp_path}/events.parquet")
    con = duckdb.connect()
    con.execute(f"CREATE VIEW events AS SELECT * FROM '{tmp_path}/events.parquet/*.parquet'")
    got, want = QUERIES["w16_user_hour"](spark, str(tmp_path)).toPandas(), con.execute(ORACLES["w16_user_hour"]).df()
    assert got.n[0] > 1 << 21 and got[sorted(got)].values.tolist() == want[sorted(want)].values.tolist()


def test_bound_for_a_ratio_that_jumps(spark):
    """Little noise on a smooth field: the search by brackets alone ended below a jump, at a ratio of 23.65 where 25 was asked for."""
    from gridsqueeze.operators.cells import SPECS
    from gridsqueeze.plans import workloads

    n = F.col("id")
    grid = spark.range(45000).select(F.lit("f").alias("field_id"), F.floor(n / 1800).cast("int").alias("i0"), (F.floor(n / 72) % 25).cast("int").alias("i1"), (n % 72).cast("int").alias("i2"), F.lit(0).alias("i3"), F.lit(1).alias("mask"), (F.pmod(F.xxhash64("id"), F.lit(2001)) / 1000 - 1).alias("noise"))
    cells = grid.withColumn("value", 10 * F.sin(2 * F.pi() * F.col("i2") / 12 + 0.2 * F.col("i0")) + 3 * F.cos(0.25 * F.col("i1")) + 0.02 * F.col("noise")).drop("noise").cache()
    for amount, ratio in workloads.bound_at(cells, SPECS["trade_ssh"], workloads.default_plan("trade_ssh"), ("gridsqueeze",), 25.0, "ratio").values():
        assert 24.5 <= ratio <= 25 and 1e-3 < amount < 1e-2


def test_gaps_near_the_aim_are_tried_first():
    from gridsqueeze.plans.workloads import around

    assert around({0.0: 10.0, 1.0: 24.0, 2.0: 26.0, 3.0: 60.0}, 25.0, 2) == [0.5, 1.5]
    assert around({0.0: 24.5}, 25.0, 3) == []
