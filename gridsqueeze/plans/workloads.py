"""The experiments, on the fixtures. Every function returns the full table of its figures."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from gridsqueeze.model import GridSpec, Plan
from gridsqueeze.operators import bins, cells as grid, periodic, quality
from gridsqueeze.plans import codec, transfer, tune

FIELDS = ("trade_ssh", "qdt_atm", "topo_qdt", "soil4d", "brand_tsfc", "qdt_price")
CODECS = ("gridsqueeze", "interp_base", "interp_tuned", "block_transform", "wavelet", "neighbour")
BOUNDS = (1e-1, 1e-2, 1e-3, 1e-4, 1e-5)


def default_plan(name: str) -> Plan:
    """The plan that tuning finds on the larger fixtures, so that experiments needn't tune again."""
    spec, period = grid.SPECS[name], grid.PERIODS.get(name, 0)
    order = {"trade_ssh": (2, 0, 1), "brand_tsfc": (2, 0, 1), "soil4d": (2, 3, 0, 1), "qdt_atm": (0, 1, 2)}.get(name, tuple(range(spec.n)))
    return Plan(order, (1,) * spec.n, "linear", period, name == "topo_qdt")


def spanned(cells: DataFrame, spec: GridSpec) -> DataFrame:
    """Tiles with the value range of their field as column span: one row a field, joined back."""
    span = bins.resolve_bound(cells, "abs", 1.0).select("field_id", (F.col("hi") - F.col("lo")).alias("span"))
    return codec.tile_cells(cells, spec).join(span, "field_id")


def bounded(cells: DataFrame, spec: GridSpec, plan: Plan, name: str, amount: float) -> DataFrame:
    """Blocks of one codec at a relative bound."""
    return codec.compress(spanned(cells, spec).withColumn("eb", F.col("span") * amount), spec, plan, codec=name)


def measured(cells: DataFrame, spec: GridSpec, plan: Plan, codecs: Sequence[str], amounts: Sequence[float]) -> DataFrame:
    """totals() of every codec at every relative bound: a tile is read once and stays where it is."""
    return codec.totals(codec.assess(spanned(cells, spec), spec, [("", c, plan, a) for c in codecs for a in amounts]))


def measured_with_ssim(cells: DataFrame, spec: GridSpec, plan: Plan, codecs: Sequence[str], amounts: Sequence[float]) -> DataFrame:
    tiles = spanned(cells, spec)
    ways = cells.sparkSession.createDataFrame([(c, plan.to_json(), float(a)) for c in codecs for a in amounts], "codec string, plan string, amount double")
    each = tiles.crossJoin(F.broadcast(ways)).withColumn("eb", F.col("amount") * F.col("span"))  # ways is a list of the caller's
    blocks = codec.compress(each, spec, None)
    key = F.concat_ws("|", "field_id", "codec", F.col("eb").cast("string"))
    names = each.select("field_id", "codec", "eb", key.alias("key")).distinct()
    back = codec.untile(codec.decompress(blocks, spec, ["codec", "eb"]).withColumn("field_id", key), spec.n)
    source = cells.join(F.broadcast(names.select("field_id", "key")), "field_id").withColumn("field_id", F.col("key"))
    alike = quality.ssim(quality.pair(source, back), spec.shape[:2], F.max("a") - F.min("a")).select(F.col("field_id").alias("key"), "ssim")
    return measured(cells, spec, plan, codecs, amounts).withColumn("key", key).join(alike, "key", "left").drop("key")


def rate_distortion(spark: SparkSession, sf_dir: str, fields: Sequence[str] = FIELDS, codecs: Sequence[str] = CODECS, amounts: Sequence[float] = BOUNDS, ssim: bool = False) -> DataFrame:
    """Ratio, bit rate, psnr, bound and, if asked for, ssim of every codec on every field at every relative bound."""
    out = None
    for name in fields:
        one = (measured_with_ssim if ssim else measured)(grid.fixture(spark, sf_dir, name), grid.SPECS[name], default_plan(name), codecs, amounts)
        out = one if out is None else out.unionByName(one)
    return out


def with_gain(df: DataFrame, *by: str) -> DataFrame:
    """The ratio of each codec over the method's own at the same field and bound."""
    own = F.max(F.when(F.col("codec") == "gridsqueeze", F.col("ratio"))).over(Window.partitionBy(*by))
    return df.withColumn("gain", own / F.col("ratio") - 1)


def extreme(spark: SparkSession, sf_dir: str) -> DataFrame:
    return with_gain(rate_distortion(spark, sf_dir, ("soil4d",), (*CODECS, "interp_base+fill", "neighbour+fill"), (0.1,)), "field_id", "eb")


def toggles(plan: Plan) -> dict[str, Plan]:
    n = len(plan.perm)
    return {
        "optimum": plan,
        "mask off": plan.with_(use_mask=False),
        "layout off": plan.with_(perm=tuple(range(n)), fuse=(1,) * n),
        "classes off" if plan.classify else "classes on": plan.with_(classify=not plan.classify),
        "period off": plan.with_(period=0),
        "random layout": plan.with_(perm=(0, 2, 1, *range(3, n)), fuse=(2, *(1,) * (n - 2))) if n > 2 else plan.with_(perm=tuple(range(n))[::-1]),
    }


def ablation(spark: SparkSession, sf_dir: str, name: str, amount: float = 1e-3, plan: Plan | None = None, field: tuple[DataFrame, GridSpec] | None = None) -> DataFrame:
    """Each strategy switched by itself: bytes, ratio, gain of the optimum and time increment. field: (valid cells, spec) in place of a fixture, in as many tiles as it takes."""
    cells, spec = (grid.fixture(spark, sf_dir, name), grid.SPECS[name]) if field is None else field
    plan = plan or default_plan(name)
    tiles = codec.tile_cells(cells, spec) if field is None else codec.tile_sparse(cells, spec)
    tried = codec.assess(codec.bounds(cells, tiles, "rel", amount), spec, [(k, "gridsqueeze", p, None) for k, p in toggles(plan).items()])
    g = tried.groupBy(F.col("way").alias("strategy")).agg(F.sum("n_cells").alias("n"), F.sum("n_valid").alias("n_valid"), F.sum("bytes_payload").alias("bytes_out"), F.sum("csecs").alias("secs"), F.sum("violations").alias("violations"))
    g = g.withColumn("ratio", 4 * F.col("n") / F.col("bytes_out"))
    best = lambda c: F.max(F.when(F.col("strategy") == "optimum", F.col(c))).over(Window.partitionBy(F.lit(0)))
    return g.withColumns({"gain": best("ratio") / F.col("ratio") - 1, "time_gain": best("secs") / F.col("secs") - 1})


def layout_surface(spark: SparkSession, sf_dir: str, name: str = "qdt_atm", amount: float = 1e-3) -> DataFrame:
    """Bits per cell of every axis order and fusion."""
    cells, spec = grid.fixture(spark, sf_dir, name), grid.SPECS[name]
    plans = [Plan(p, f, "cubic") for p, f in tune.layouts(spec.n)]
    tried = codec.assess(codec.bounds(cells, codec.tile_cells(cells, spec), "rel", amount), spec, [(f"{p.sequence}|{p.fusion}", "gridsqueeze", p, None) for p in plans], decode=False)
    label = F.split("way", r"\|")
    return tried.groupBy(label[0].alias("perm"), label[1].alias("fusion")).agg((F.sum("bits") / F.sum("n_cells")).alias("bit_rate"), F.sum("n_valid").alias("n_valid"))


def rate_sweep(spark: SparkSession, sf_dir: str, name: str, rates: Sequence[float] = (1.0, 0.3, 0.1, 0.03, 0.01), amount: float = 1e-3) -> DataFrame:
    """Per sampling rate: the plans tried, the plan chosen, seconds, its true bits on the whole field, and the loss."""
    import time

    cells, spec = grid.fixture(spark, sf_dir, name).cache(), grid.SPECS[name]
    rows, period = [], grid.PERIODS.get(name, 0)
    for rate in rates:
        began = time.perf_counter()
        plan, done = tune.search(cells, spec, "rel", amount, rate, period)
        rows.append((float(rate), done.count(), plan.label(), plan.to_json(), time.perf_counter() - began))
    ways = spark.createDataFrame(rows, "rate double, plans int, label string, plan string, secs double")
    tiles = codec.bounds(cells, codec.tile_cells(cells, spec), "rel", amount).crossJoin(F.broadcast(ways.select("plan").distinct())).withColumn("codec", F.lit("gridsqueeze"))
    true = codec.compress(tiles, spec, None, size_only=True).groupBy("plan").agg(F.sum("bits").alias("true_bits"), F.sum("n_cells").alias("cells"))
    w = Window.partitionBy(F.lit(0))
    return ways.join(true, "plan").withColumn("ratio", 32 * F.col("cells") / F.col("true_bits")).withColumn("loss", 1 - F.col("ratio") / F.max("ratio").over(w)).drop("plan")


def rank_agreement(spark: SparkSession, sf_dir: str, name: str, rates: Sequence[float] = (0.3, 0.1), amount: float = 1e-3) -> DataFrame:
    """Per rate the correlation of the plans' ranks on the sample with their exact ranks."""
    cells, spec = grid.fixture(spark, sf_dir, name).cache(), grid.SPECS[name]
    period = grid.PERIODS.get(name, 0)
    rank = lambda df, c: df.select("plan_no", F.rank().over(Window.partitionBy(F.lit(0)).orderBy("est_bits")).alias(c))
    exact = rank(tune.search(cells, spec, "rel", amount, 1.0, period)[1], "exact").cache()
    out = None
    for rate in rates:
        one = rank(tune.search(cells, spec, "rel", amount, rate, period)[1], "est").join(exact, "plan_no").agg(F.count(F.lit(1)).alias("plans"), F.corr("est", "exact").alias("rank_corr")).withColumn("rate", F.lit(float(rate)))
        out = one if out is None else out.unionByName(one)
    return out


def transfer_run(spark: SparkSession, sf_dir: str, cores: Sequence[int] = (256, 512, 1024), bandwidth: float = 1e8, amount: float = 2.4e-6, name: str = "trade_ssh") -> DataFrame:
    """The field once per core, three codecs: slowest compression, transfer of all bytes, total, saving."""
    cells, spec = grid.fixture(spark, sf_dir, name), grid.SPECS[name]
    tried = codec.assess(spanned(cells, spec), spec, [("", c, default_plan(name), amount) for c in ("gridsqueeze", "interp_base", "block_transform")])
    one = tried.groupBy("codec").agg(F.sum("csecs").alias("secs"), F.sum("bytes_payload").alias("bytes"))
    n = spark.createDataFrame([(c,) for c in cores], "cores int").withColumn("core", F.explode(F.sequence(F.lit(1), F.col("cores"))))
    return transfer.simulate(n.crossJoin(F.broadcast(one)), bandwidth)


def bound_at(cells: DataFrame, spec: GridSpec, plan: Plan, codecs: Sequence[str], want: float, by: str = "psnr", low: float = -7.0, high: float = 0.0, points: int = 8, rounds: int = 4, near: float = 0.005, more: int = 6) -> dict[str, tuple[float, float | None]]:
    """Per codec the greatest relative bound that still gives the psnr asked for, or the one whose ratio comes nearest to the ratio asked for from below, and what it gives.

    Each round tries a few bounds between 10**low and 10**high for all codecs in one pass over the
    tiles, and the next round looks between the best one and its larger neighbour. A codec that
    misses the aim at every bound keeps 10**low. A psnr without any error is None.
    A ratio rises with the bound in jumps up and down, and where the rounds end may lie below a jump. So codecs
    whose ratio isn't within `near` of the aim then get up to `more` rounds of bounds on either side
    of all those tried that lie nearest to the aim.
    """
    span = {c: (low, high) for c in codecs}
    best: dict[str, tuple[float, float]] = {}
    seen: dict[str, dict[float, float]] = {c: {} for c in codecs}

    def attempt(tries: dict[str, list[float]]) -> None:
        ways = [(f"{c}|{i}", c, plan, 10.0**x) for c, xs in tries.items() for i, x in enumerate(xs)]
        m = codec.assess(spanned(cells, spec), spec, ways).groupBy("way").agg(
            F.sum("sse").alias("sse"), F.sum("n_valid").alias("n"), (F.max("hi") - F.min("lo")).alias("span"), (4 * F.sum("n_cells") / F.sum("bytes_payload")).alias("ratio")
        )
        psnr = F.when(F.col("sse") > 0, 20 * F.log10(F.col("span") / F.sqrt(F.col("sse") / F.col("n")))).otherwise(F.lit(float("inf")))
        got = {r["way"]: r[by] for r in m.withColumn("psnr", psnr).collect()}  # a row per trial
        for c, xs in tries.items():
            seen[c].update((x, got[f"{c}|{i}"]) for i, x in enumerate(xs))

    for _ in range(rounds):
        tries = {c: [lo + (hi - lo) * i / (points + 1) for i in range(points + 2)] for c, (lo, hi) in span.items()}
        attempt(tries)
        for c, xs in tries.items():
            held = [i for i, x in enumerate(xs) if (seen[c][x] >= want if by == "psnr" else seen[c][x] <= want)]
            at = max(held, default=0)
            best[c] = (xs[at], seen[c][xs[at]])
            span[c] = (xs[at], xs[min(at + 1, len(xs) - 1)])
    for k in range(more + 1 if by == "ratio" else 0):
        for c in codecs:
            below = {x: r for x, r in seen[c].items() if r <= want}
            if below:
                x = max(below, key=lambda x: (below[x], x))
                best[c] = (x, below[x])
        far = [c for c in codecs if not 0 <= want - best[c][1] <= near * want]
        if k == more or not far:
            break
        attempt({c: around(seen[c], want, points) for c in far})
    return {c: (10.0**x, None if reached == float("inf") else reached) for c, (x, reached) in best.items()}


def around(seen: dict[float, float], want: float, points: int) -> list[float]:
    """Bounds not tried yet (as logarithms): the middles of the gaps between neighbouring trials that lie nearest to the aim.

    A gap's distance is that of its nearer end, and narrow gaps come later: each halving doubles it.
    """
    xs = sorted(seen)
    gaps = [(min(abs(seen[a] - want), abs(seen[b] - want)) / (b - a), (a + b) / 2) for a, b in zip(xs, xs[1:])]
    return [x for _, x in sorted(gaps)[:points]]


def slice_errors(spark: SparkSession, sf_dir: str, want: float = 25.0, at: int = 36, name: str = "trade_ssh", codecs: Sequence[str] = ("gridsqueeze", "interp_base+fill")) -> DataFrame:
    """One time slice per codec at equal ratio (codecs that see the sentinel can't reach it on a masked field at any bound): the ratio reached, source, decoded and absolute error of each valid cell."""
    cells, spec = grid.fixture(spark, sf_dir, name).cache(), grid.SPECS[name]
    out = None
    for c, (amount, ratio) in bound_at(cells, spec, default_plan(name), codecs, want, "ratio").items():
        back = codec.untile(codec.decompress(bounded(cells, spec, default_plan(name), c, amount), spec), spec.n)
        one = quality.pair(cells, back).where(F.col("i2") == at).select(F.lit(c).alias("codec"), F.lit(ratio).alias("ratio"), "i0", "i1", "a", "b", F.abs(F.col("a") - F.col("b")).alias("err"))
        out = one if out is None else out.unionByName(one)
    return out


def transfer_measured(spark: SparkSession, sf_dir: str, cores: Sequence[int] = (256, 512, 1024), bandwidth: float = 1e8, want: float = 117.0, name: str = "trade_ssh", codecs: Sequence[str] = ("gridsqueeze", "interp_base", "block_transform")) -> DataFrame:
    """As transfer_run, but at the bound that gives each codec the psnr asked for, every core's encoding timed by itself, and plan and class map shared."""
    cells, spec = grid.fixture(spark, sf_dir, name).cache(), grid.SPECS[name]
    plan = default_plan(name).with_(classify=True)
    found = bound_at(cells, spec, plan, codecs, want)
    tiles = spanned(cells, spec)  # one tile, of at most MAX_TILE cells
    shared = codec.class_map(codec.learn_map(tiles.withColumn("eb", F.col("span") * found["gridsqueeze"][0]), spec, plan), spec)
    ways = spark.createDataFrame([(c, plan.to_json(), a, q) for c, (a, q) in found.items()], "codec string, plan string, amount double, psnr double")  # psnr null: no error at all
    work = tiles.drop("tile").crossJoin(F.broadcast(ways.drop("psnr"))).withColumn("eb", F.col("span") * F.col("amount"))
    copies = spark.range(0, max(cores), 1, spark.sparkContext.defaultParallelism * 4).select(F.col("id").cast("int").alias("tile")).crossJoin(F.broadcast(work))
    # kept, so that the times of one run serve every number of cores
    runs = codec.compress(copies, spec, None, shared=shared).select("tile", "codec", "secs", F.col("bytes_payload").alias("bytes")).persist()
    n = spark.createDataFrame([(c,) for c in cores], "cores int")
    return transfer.simulate(runs.join(F.broadcast(n), F.col("tile") < F.col("cores")), bandwidth).join(F.broadcast(ways.select("codec", "psnr")), "codec")


def tile_study(spark: SparkSession, sf_dir: str, name: str = "trade_ssh", sides: Sequence[tuple[int, ...] | None] = (None, (25, 25, 24), (13, 13, 72), (9, 9, 24), (5, 5, 12)), amount: float = 1e-3) -> DataFrame:
    """What cutting a field into tiles costs: tiles, ratio and loss against the field as one tile (side None)."""
    cells, spec = grid.fixture(spark, sf_dir, name), grid.SPECS[name]
    out = None
    for side in sides:
        tiles = codec.bounds(cells, codec.tile_cells(cells, spec, side), "rel", amount)
        label = "x".join(map(str, side)) if side else "whole"
        one = codec.assess(tiles, spec, [(label, "gridsqueeze", default_plan(name), None)])
        out = one if out is None else out.unionByName(one)
    g = out.groupBy(F.col("way").alias("side")).agg(F.count(F.lit(1)).alias("tiles"), F.sum("n_valid").alias("n_valid"), F.sum("violations").alias("violations"), (4 * F.sum("n_cells") / F.sum("bytes_payload")).alias("ratio"))
    whole = F.max(F.when(F.col("side") == "whole", F.col("ratio"))).over(Window.partitionBy(F.lit(0)))  # a row per side
    return g.withColumn("loss", 1 - F.col("ratio") / whole)


def reuse_all(spark: SparkSession, sf_dir: str, amount: float = 1e-3, months: int = 24) -> DataFrame:
    """Plan and class map from the first months, used on the later ones and on a second field: each way's ratio."""
    names, roles = grid.SPECS["trade_ssh"].names, grid.SPECS["trade_ssh"].roles
    cells = grid.fixture(spark, sf_dir, "trade_ssh").cache()
    early, first = cells.where(F.col("i2") < months), GridSpec(names, (25, 25, months), roles)
    plan = tune.search(early, first, "rel", amount, 0.3, 12)[0]
    marked = plan.with_(classify=True)
    shared = codec.class_map(codec.learn_map(codec.bounds(early, codec.tile_cells(early, first), "rel", amount), first, marked), first)
    later = GridSpec(names, (25, 25, 72 - months), roles)
    out = None
    for field in (cells, grid.trade_units(spark, sf_dir)):
        late = field.where(F.col("i2") >= months).withColumn("i2", F.col("i2") - months).cache()
        own = tune.search(late, later, "rel", amount, 0.3, 12)[0]
        ways = [("own plan", own), ("reused plan", plan), ("reused plan, own classes", marked), ("reused plan and classes", marked)]
        m = codec.assess(codec.bounds(late, codec.tile_cells(late, later), "rel", amount), later, [(w, "gridsqueeze", p, None) for w, p in ways], maps={ways[-1][0]: shared})
        one = m.groupBy("field_id", "way").agg(F.sum("n_valid").alias("n_valid"), F.sum("violations").alias("violations"), (4 * F.sum("n_cells") / F.sum("bytes_payload")).alias("ratio"))
        out = one if out is None else out.unionByName(one)
    return out


def reuse(spark: SparkSession, sf_dir: str, amount: float = 1e-3) -> DataFrame:
    """Tuned on the first half of the months, used on the second: ratio of the reused and of the own plan."""
    cells = grid.fixture(spark, sf_dir, "trade_ssh").cache()
    half = GridSpec(grid.SPECS["trade_ssh"].names, (25, 25, 36), grid.SPECS["trade_ssh"].roles)
    early, late = cells.where("i2 < 36"), cells.where("i2 >= 36").withColumn("i2", F.col("i2") - 36)
    plans = {"reused": tune.search(early, half, "rel", amount, 0.3, 12)[0], "own": tune.search(late, half, "rel", amount, 0.3, 12)[0]}
    ways = spark.createDataFrame([(k, p.to_json()) for k, p in plans.items()], "origin_of_plan string, plan string")
    tiles = codec.bounds(late, codec.tile_cells(late, half), "rel", amount).crossJoin(F.broadcast(ways.select("plan").distinct())).withColumn("codec", F.lit("gridsqueeze"))
    b = codec.compress(tiles, half, None).groupBy("plan").agg(F.sum("n_valid").alias("n_valid"), (4 * F.sum("n_cells") / F.sum("bytes_payload")).alias("ratio"))
    return ways.join(b, "plan").drop("plan")


def mask_gain(spark: SparkSession, sf_dir: str, fields: Sequence[str] = ("trade_ssh", "soil4d", "brand_tsfc"), amount: float = 1e-3) -> DataFrame:
    out = None
    for name in fields:
        a = ablation(spark, sf_dir, name, amount).where(F.col("strategy").isin("optimum", "mask off"))
        one = a.groupBy().agg(F.max("n").alias("n"), F.max("n_valid").alias("n_valid"), F.max(F.when(F.col("strategy") == "mask off", F.col("gain"))).alias("gain")).withColumn("field_id", F.lit(name))
        out = one if out is None else out.unionByName(one)
    return out.withColumn("invalid_share", 1 - F.col("n_valid") / F.col("n"))


def extreme_mask(spark: SparkSession, sf_dir: str, amount: float = 1e-3) -> DataFrame:
    """What the mask gains on user_hour, where nine in ten cells are missing."""
    cells, spec = grid.user_hour(spark, sf_dir, dense=False)
    a = ablation(spark, sf_dir, "user_hour", amount, Plan.natural(2), (cells, spec))
    g = a.agg(F.max("n").alias("n"), F.max("n_valid").alias("n_valid"), F.max(F.when(F.col("strategy") == "mask off", F.col("gain"))).alias("gain"), F.sum("violations").alias("violations"))
    return g.select(F.lit("user_hour").alias("field_id"), "n", "n_valid", "gain", "violations", (1 - F.col("n_valid") / F.col("n")).alias("invalid_share"))


def equal_quality(curves: DataFrame, by: str, field: str) -> DataFrame:
    """Per quality (by: psnr or ssim) that the method reached: the bit rate of each codec whose curve spans it, and the method's gain.

    Between two points of a curve the bit rate is interpolated; a curve that doesn't reach a quality has no row for it.
    """
    one = curves.where((F.col("field_id") == field) & F.col(by).isNotNull()).select("codec", F.col(by).alias("x"), F.col("bit_rate").alias("y"))
    w = Window.partitionBy("codec").orderBy("x")
    parts = one.withColumns({"x1": F.lead("x").over(w), "y1": F.lead("y").over(w)}).where("x1 > x")
    own = one.where(F.col("codec") == "gridsqueeze").select(F.col("x").alias("quality"), F.col("y").alias("own"))  # a row per bound
    at = F.col("y") + (F.col("quality") - F.col("x")) * (F.col("y1") - F.col("y")) / (F.col("x1") - F.col("x"))
    met = parts.join(F.broadcast(own), (F.col("x") <= F.col("quality")) & (F.col("quality") < F.col("x1")))
    return met.select("codec", "quality", at.alias("bit_rate"), (at / F.col("own") - 1).alias("gain"))



def class_sweep(spark: SparkSession, sf_dir: str, lams: Sequence[float] = (0.2, 0.3, 0.38, 0.4, 0.5, 0.6), jk: Sequence[tuple[int, int]] = tuple((j, k) for j in range(4) for k in range(4))) -> DataFrame:
    """Entropy bits with marks for every (j, k) at lambda 0.4 and every lambda at j = k = 1."""
    b = bins.lag_bins(grid.fixture(spark, sf_dir, "topo_qdt"), "i2", 0.01).select("i0", "i1", "bin").cache()
    m = bins.modes(b).cache()
    positions, out = m.count(), None
    for j, k, lam in [(j, k, 0.4) for j, k in jk] + [(1, 1, x) for x in lams if x != 0.4]:
        import math

        h = bins.histogram(bins.shifted(b, bins.marks(m, lam, j, k)), "disp")
        one = bins.entropy_bits(h, "disp").agg(F.sum("bits").alias("bits"), F.sum("n").alias("n")).select(F.lit(j).alias("j"), F.lit(k).alias("k"), F.lit(lam).alias("lam"), (F.col("bits") + positions * math.log2((2 * j + 1) * (k + 1))).alias("bits"), "n")
        out = one if out is None else out.unionByName(one)
    return out


def periods(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Detected periods of the fixtures with a time axis, of a sawtooth and of event counts by hour."""
    t = periodic.sample_rows(grid.fixture(spark, sf_dir, "trade_ssh"), ["i0", "i1"], "i2", 72, least=0.5)
    rows = [("trade_ssh", t, 72)]
    p = grid.table(spark, sf_dir, "part", "p_partkey", "p_retailprice")
    n = p.agg(F.count(F.lit(1)), F.min("p_partkey")).first()
    rows.append(("part_saw", p.select(F.lit(1).alias("series"), (F.col("p_partkey") - n[1]).cast("int").alias("t"), F.col("p_retailprice").alias("value")), int(n[0])))
    h = grid.hour_type(spark, sf_dir)
    full = h.select("series").distinct().crossJoin(spark.range(720).select(F.col("id").cast("int").alias("t")))
    mean = F.avg("value").over(Window.partitionBy("series"))
    rows.append(("hour_type", full.join(h, ["series", "t"], "left").select("series", "t", F.coalesce("value", mean, F.lit(0.0)).alias("value")), 720))
    out = None
    for name, series, length in rows:
        one = periodic.detect(periodic.spectrum(series), length).select(F.lit(name).alias("fixture"), "freq", "period")
        out = one if out is None else out.unionByName(one)
    return out
