"""Registered queries against DuckDB on the smallest tables, and the shape of their plans."""

import pytest

from gridsqueeze.entry import ORACLES, QUERIES

#: One of each family; the driver compares all of them.
SAMPLE = """mask_attach mask_stats masked_cubic boundary_predict weights_product traversal_plan axis_share open_loop_error closed_loop_small axis_variation
fuse_cells layout_inverse spectrum spectrum_native template residual quantize pos_mode bin_shift multi_huffman_bits class_entropy block_sample plan_enum plan_asof
ablation_math transfer_model codec_roundtrip container_roundtrip slab value_skip tile_stats psnr ssim wasserstein equal_quality join_interval join_anti agg_rollup
win_session set_except fn_math fn_json fn_sql_predict stream_template stream_snapshots
classmap_codec pos_mode_lateral lambda_sweep tile_sides ssim_normalised fn_sql_psnr fn_sql_decode file_formats drop_empty ablation_classes_on""".split()


def rows(frame):
    frame = frame[sorted(frame.columns)]
    return list(frame.columns), sorted(map(repr, frame.astype(object).where(frame.notna(), None).values.tolist()))


@pytest.mark.parametrize("name", SAMPLE)
def test_matches_sql(spark, sf_dir, duck, name):
    assert rows(QUERIES[name](spark, sf_dir).toPandas()) == rows(duck.execute(ORACLES[name]).df())


def test_closed_loop_runs_over_the_whole_field(spark, sf_dir):
    from gridsqueeze.operators.cells import fixture

    got = QUERIES["closed_loop"](spark, sf_dir).toPandas()
    assert got.n.sum() == fixture(spark, sf_dir, "qdt_atm").where("value IS NOT NULL").count() > 512 and got.bin.is_unique


def test_rate_distortion_covers_all_fields_and_bounds(spark, sf_dir):
    from gridsqueeze.plans import workloads

    got = QUERIES["w01_rate_distortion_full"](spark, sf_dir).toPandas()
    assert got.groupby("field_id").eb.nunique().to_dict() == {f: len(workloads.BOUNDS) for f in workloads.FIELDS}
    assert len(got) == len(workloads.FIELDS) * len(workloads.BOUNDS) * len(workloads.CODECS)
    assert got.ssim.between(-1, 1).all()


def test_tuning_experiments_run_all_rates(spark, sf_dir):
    from gridsqueeze.queries import RATES

    cost, loss = (QUERIES[k](spark, sf_dir).toPandas() for k in ("w03_tuning_cost_full", "w05_loss_full"))
    assert {(f, r): p for f, r, p in zip(cost.field_id, cost.rate, cost.plans)} == {(f, r): n for f, n in (("trade_ssh", 192), ("qdt_atm", 96)) for r in RATES}
    assert len(loss) == 6 and (loss.loss >= 0).all()


def plan_of(df) -> str:
    return df._jdf.queryExecution().executedPlan().toString()


def test_scan_reads_only_what_is_asked(spark, sf_dir):
    p = plan_of(QUERIES["scan_prune"](spark, sf_dir))
    assert "ReadSchema: struct<l_quantity:double>" in p and "PushedFilters: [IsNotNull(l_quantity), GreaterThanOrEqual(l_quantity,25.0)]" in p


def test_compression_of_tiles_is_narrow(spark, sf_dir):
    from gridsqueeze.model import Plan
    from gridsqueeze.operators.cells import SPECS, fixture
    from gridsqueeze.plans import codec

    tiles = spark.createDataFrame([("f", 0, [0, 0, 0], [1, 1, 2], [1.0, 2.0], [True, True])], "field_id string, tile int, origin array<int>, shape array<int>, vals array<float>, valid array<boolean>")
    p = plan_of(codec.decompress(codec.compress(tiles, SPECS["qdt_atm"], Plan.natural(3), 0.1), SPECS["qdt_atm"]))
    assert "Exchange" not in p and p.count("MapInArrow") == 2


def test_prediction_stays_native(spark, sf_dir):
    p = plan_of(QUERIES["masked_cubic"](spark, sf_dir))
    assert "Python" not in p and "Pandas" not in p and "CartesianProduct" not in p


def test_slab_prunes_tiles_in_the_scan(spark, sf_dir):
    spark.conf.set("spark.sql.maxMetadataStringLength", "4000")
    p = plan_of(QUERIES["slab"](spark, sf_dir))
    assert "LessThanOrEqual(o0,5)" in p and "GreaterThanOrEqual(e2,30)" in p


def test_edges(spark):
    from gridsqueeze.model import GridSpec, Plan
    from gridsqueeze.plans import codec

    schema = "field_id string, i0 int, i1 int, i2 int, i3 int, value double, mask int"
    for cells, shape in (([("f", 0, 0, 0, 0, 5.0, 1)], (1,)), ([("f", i, 0, 0, 0, None, 0) for i in range(4)], (4,)), ([("f", i, 0, 0, 0, float("nan") if i else 1.0, 1) for i in range(3)], (3,)), ([("f", i, j, 0, 0, 7.25, 1) for i in range(3) for j in range(2)], (3, 2))):
        spec = GridSpec(tuple("abcd"[: len(shape)]), shape)
        df = spark.createDataFrame(cells, schema)
        for mode, amount in (("rel", 1e-3), ("abs", 0.5)):
            z = codec.Compressor(spec, Plan.natural(len(shape), classify=True), mode, amount)
            tiles = codec.tile_cells(df, spec).selectExpr("*", "CAST(0.5 AS DOUBLE) AS eb")
            r = codec.report(codec.compress(tiles, spec, z.plan), tiles, spec).collect()[0]
            assert r["violations"] == 0 and r["mask_mismatch"] == 0 and r["n_cells"] == len(cells)
    empty = spark.createDataFrame([], schema)
    assert codec.compress(codec.tile_cells(empty, GridSpec(("a",), (4,))), GridSpec(("a",), (4,)), Plan.natural(1), 0.1).count() == 0


def test_raw_files_and_data_source(spark, tmp_path):
    import numpy as np

    from gridsqueeze.model import GridSpec, Plan
    from gridsqueeze.plans import codec
    from gridsqueeze.sources import container

    x = np.linspace(0, 1, 24, dtype=np.float32)
    x[5] = 2.0**122
    (tmp_path / "a.f32").write_bytes(x.tobytes())
    spec = GridSpec(("x", "t"), (6, 4))
    tiles = container.read_raw(spark, str(tmp_path / "a.f32"), (6, 4))
    container.write(codec.compress(tiles, spec, Plan.natural(2), 0.01), str(tmp_path / "c"))
    container.register(spark)
    df = spark.read.format("gridsqueeze").option("axes", "x,t").option("shape", "6,4").load(f"file://{tmp_path}/c")
    got = {(r["i0"], r["i1"]): r for r in df.where("i0 >= 1 AND i0 <= 2").collect()}
    assert len(got) == 8 and got[1, 1]["value"] is None and abs(got[2, 0]["value"] - x[8]) <= 0.0101


def test_distances_of_names():
    from gridsqueeze.model import is_time_name

    assert all(map(is_time_name, ("time", "month", "t", "Hour_of_day"))) and not any(map(is_time_name, ("lat", "height", "station")))


def test_lambda_property():
    """The one most frequent symbol gets a one-bit code if it has more than 0.4 of the weight (of two that tie only one can)."""
    import numpy as np

    from gridsqueeze.functions.entropy import code_lengths

    rng = np.random.default_rng(5)
    for _ in range(400):
        n = rng.integers(1, 1000, rng.integers(3, 10))
        n[0] = int(n[1:].sum() * 0.4 / 0.6) + 2
        if n[0] > n[1:].max():
            assert code_lengths(n)[0] == 1


def test_tuning_directions(spark, sf_dir):
    from gridsqueeze.operators.cells import SPECS, fixture
    from gridsqueeze.plans import tune

    c = fixture(spark, sf_dir, "qdt_atm").cache()
    plan, done = tune.search(c, SPECS["qdt_atm"], "rel", 1e-2, 1.0, 0)
    assert done.count() == 96 and plan in tune.enumerate_plans(3)
    assert tune.by_variation([1.0, 0.3, 2.0]) == (2, 0, 1)
    assert len(tune.enumerate_plans(4, 12)) == 1536 and round(tune.loss(27.458, 28.394), 3) == 0.033


def test_bound_at_meets_psnr_and_ratio(spark, sf_dir):
    from gridsqueeze.operators.cells import SPECS, fixture
    from gridsqueeze.plans import workloads

    c, spec, plan = fixture(spark, sf_dir, "qdt_atm").cache(), SPECS["qdt_atm"], workloads.default_plan("qdt_atm")
    for amount, psnr in workloads.bound_at(c, spec, plan, ("gridsqueeze", "interp_base+fill"), 60.0).values():
        assert 60 <= psnr < 60.5 and 1e-4 < amount < 1e-1
    for amount, ratio in workloads.bound_at(c, spec, plan, ("gridsqueeze", "interp_base+fill"), 8.0, "ratio").values():
        assert 7.8 < ratio <= 8


def test_blocks_with_a_shared_map_need_it(spark, sf_dir):
    from gridsqueeze.operators.cells import SPECS, fixture
    from gridsqueeze.plans import codec, workloads

    spec, plan = SPECS["topo_qdt"], workloads.default_plan("topo_qdt")
    tiles = codec.bounds(fixture(spark, sf_dir, "topo_qdt"), codec.tile_cells(fixture(spark, sf_dir, "topo_qdt"), spec, (5, 4, 50)), "rel", 1e-3)
    rows = codec.learn_map(tiles, spec, plan)
    assert rows.count() == rows.select("pos").distinct().count() == spec.shape[0] * spec.shape[1]
    shared = codec.class_map(rows, spec)
    blocks = codec.compress(tiles, spec, plan, shared=shared).cache()
    cell = lambda t: {(r["tile"], i): v for r in t.select("tile", "vals").collect() for i, v in enumerate(r["vals"])}
    assert cell(codec.decompress(blocks, spec, shared=shared)) == cell(codec.decompress(codec.compress(tiles, spec, plan), spec))
    with pytest.raises(Exception, match="shared class map"):
        codec.decompress(blocks, spec).collect()
    assert codec.class_map(rows.limit(0), spec).shift.sum() == 0


def test_hints():
    from gridsqueeze.model import GridSpec
    from gridsqueeze.plans.tune import hints

    spec = GridSpec(("height", "time", "lat", "lon"), (4, 5, 6, 7), ("height", "time", "lat", "lon"))
    assert hints(1e-4, spec) == (False, (1, 0)) and hints(1e-2, spec) == (True, (1, 0))


def test_small_blocks_look_rougher(spark, sf_dir):
    """The same cells predicted as one block and as small ones: more of a small block lies at an edge, and errors grow."""
    import numpy as np

    from gridsqueeze.functions import tilecodec
    from gridsqueeze.model import Plan

    a, b = np.meshgrid(np.arange(64), np.arange(64), indexing="ij")
    x = (10 * np.sin(a / 9) * np.cos(b / 7)).astype(np.float32)
    bits = lambda parts: sum(tilecodec.encode_tile(p, None, 1e-3, Plan.natural(2), (0,), size_only=True).bits for p in parts)
    small = [x[i : i + 8, j : j + 8].copy() for i in range(0, 64, 8) for j in range(0, 64, 8)]
    assert bits(small) > 1.2 * bits([x])
