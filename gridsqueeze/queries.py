"""The registered queries of the engine: one per method, variant, baseline, measure, operator and workload."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import functions as F
from pyspark.sql.window import Window

from gridsqueeze.fixture_sql import WEIGHTS as W_SQL
from gridsqueeze.fixture_sql import cells as c_sql
from gridsqueeze.functions import entropy, kernel, sqlfns, tilecodec
from gridsqueeze.model import AXES, Plan
from gridsqueeze.operators import bins, cells as grid, periodic, quality
from gridsqueeze.operators.cells import SPECS, fixture, r6, table
from gridsqueeze.plans import codec, transfer, tune, workloads
from gridsqueeze.registry import ORACLES, QUERIES, query
from gridsqueeze.streaming import online

CELL = "i0:l i1:l i2:l"
VM = "i0:l i1:l i2:l value:d mask:l"


def cte(name: str) -> str:
    return f"WITH cells AS ({c_sql(name)}) "


# ---- fixtures as such ----
for _n in ("trade_ssh", "soil4d", "brand_tsfc", "qdt_atm", "qdt_price", "topo_qdt"):
    query("i0:l i1:l i2:l i3:l value:d mask:l", cte(_n) + "SELECT * REPLACE (floor(value*1e3+0.5)/1e3 AS value) FROM cells", name=f"fixture_{_n}")(lambda s, d, n=_n: fixture(s, d, n).withColumn("value", F.floor(F.col("value") * 1e3 + 0.5) / 1e3))

# ---- masks ----


@query(VM, cte("trade_ssh") + ", m AS (SELECT a.range AS i0, b.range AS i1, CASE WHEN a.range%5=b.range%5 THEN 0 WHEN abs(a.range-b.range)=1 THEN -1 ELSE a.range%5+1 END AS mask FROM range(24) a, range(25) b) SELECT c.i0, c.i1, c.i2, CASE WHEN coalesce(m.mask,0)<>0 THEN c.value END AS value, coalesce(m.mask,0) AS mask FROM cells c LEFT JOIN m USING (i0, i1)")
def mask_attach(s, d):
    axis = lambda n, a: s.range(n).select(F.col("id").cast("int").alias(a))
    m = axis(24, "i0").crossJoin(F.broadcast(axis(25, "i1"))).withColumn("mask", F.when(F.col("i0") % 5 == F.col("i1") % 5, 0).when(F.abs(F.col("i0") - F.col("i1")) == 1, -1).otherwise(F.col("i0") % 5 + 1))
    return grid.attach_mask(fixture(s, d, "trade_ssh"), F.broadcast(m), ["i0", "i1"])


QUERIES["join_broadcast"], ORACLES["join_broadcast"] = QUERIES["mask_attach"], ORACLES["mask_attach"]


@query(VM, cte("trade_ssh") + "SELECT i0, i1, i2, value, CASE WHEN value IS NULL THEN 0 ELSE 1 END AS mask FROM cells")
def mask_sentinel(s, d):
    return grid.mask_from_sentinel(grid.restore_mask(fixture(s, d, "trade_ssh")))


@query("n:l present:l", cte("qdt_atm") + "SELECT count(*) AS n, count(value) AS present FROM cells")
def densify(s, d):
    return fixture(s, d, "qdt_atm").agg(F.count(F.lit(1)).alias("n"), F.count("value").alias("present"))


@query("mask:l n:l lo:d hi:d", cte("trade_ssh") + "SELECT mask, count(*) AS n, min(value) AS lo, max(value) AS hi FROM cells GROUP BY mask")
def mask_stats(s, d):
    return grid.mask_stats(fixture(s, d, "trade_ssh"))


@query("field_id:s n_bins:l", " UNION ALL ".join(f"SELECT '{n}' AS field_id, count(value) AS n_bins FROM ({c_sql(n)})" for n in ("trade_ssh", "qdt_atm")))
def masked_bin_count(s, d):
    """Bins that compression emits: one per valid cell, none for masked ones."""
    out = None
    for n in ("trade_ssh", "qdt_atm"):
        b = codec.compress(codec.tile_cells(fixture(s, d, n), SPECS[n]), SPECS[n], Plan.natural(3), 0.01)
        one = b.select("field_id", F.col("n_valid").alias("n_bins"))
        out = one if out is None else out.unionByName(one)
    return out


@query("i0:l i1:l i2:l huge:b", cte("trade_ssh") + "SELECT i0, i1, i2, value IS NULL AS huge FROM cells")
def mask_restore(s, d):
    return grid.restore_mask(fixture(s, d, "trade_ssh")).withColumn("huge", F.col("value") == grid.SENTINEL)


@query("n_null:l n_huge:l n_ok:l", cte("trade_ssh") + "SELECT count(*)-count(value) AS n_null, count(*)-count(value) AS n_huge, count(value) AS n_ok FROM cells")
def missing_pred(s, d):
    a = fixture(s, d, "trade_ssh").select("value", F.coalesce("value", F.lit(grid.SENTINEL)).alias("filled"))
    return a.agg(F.count_if(F.col("value").isNull()).alias("n_null"), F.count_if(F.abs("filled") > 1e30).alias("n_huge"), F.count_if(~F.isnan("filled") & (F.abs("filled") <= 1e30)).alias("n_ok"))


@query(VM, cte("trade_ssh") + "SELECT * FROM cells WHERE mask<>0")
def valid_filter(s, d):
    return fixture(s, d, "trade_ssh").where("mask <> 0")


# ---- prediction ----


def _refs(axis: str, s: int, where: str, value: str = "value") -> str:
    """Cells with their four neighbours on an axis by RANGE frames over the others."""
    rest = ", ".join(a for a in AXES[:3] if a != axis)
    col = lambda i, o: f"first_value({value}) OVER (PARTITION BY {rest} ORDER BY {axis} RANGE BETWEEN {abs(o)} {'PRECEDING' if o < 0 else 'FOLLOWING'} AND {abs(o)} {'PRECEDING' if o < 0 else 'FOLLOWING'}) AS d{i}"
    return f"SELECT *, {', '.join(col(i, o * s) for i, o in enumerate((-3, -1, 1, 3)))} FROM cells {where}"


def _pred(axis: str, s: int, use: tuple[int, ...], fixed: int | None = None) -> str:
    nib = "+".join(f"CASE WHEN d{i} IS NULL THEN 0 ELSE {8 >> i} END" for i in use) if fixed is None else str(fixed)
    return f", w(nibble,p0,p1,p2,p3) AS ({W_SQL}), r AS ({_refs(axis, s, '')}), t AS (SELECT *, {nib} AS nibble FROM r WHERE {axis}%{2 * s}={s}) SELECT t.i0, t.i1, t.i2, t.nibble, {'+'.join(f'p{i}*coalesce(d{i},0.0)' for i in use)} AS pred FROM t JOIN w ON t.nibble=w.nibble"


for _name, _fix, _axis, _fit, _masked in (("cubic_predict", "qdt_atm", 0, "cubic", False), ("linear_predict", "qdt_atm", 1, "linear", False), ("masked_cubic", "trade_ssh", 2, "cubic", True), ("masked_linear", "trade_ssh", 0, "linear", True), ("boundary_predict", "qdt_atm", 2, "cubic", True)):
    _use = (0, 1, 2, 3) if _fit == "cubic" else (1, 2)
    query("i0:l i1:l i2:l nibble:l pred:d", cte(_fix) + _pred(f"i{_axis}", 1, _use, None if _masked else 15 if _fit == "cubic" else 6), name=_name)(
        lambda s, d, f=_fix, a=_axis, t=_fit, m=_masked: grid.predict_pass(fixture(s, d, f), a, 1, t, m)
    )


@query("nibble:l p0:d p1:d p2:d p3:d", f"SELECT * FROM ({W_SQL}) AS t(nibble,p0,p1,p2,p3)")
def mask_weights_table(s, d):
    return grid.weights_rows(s)


@query("nibble:l p0:d p1:d p2:d p3:d", "WITH n AS (SELECT range AS nibble FROM range(16)), x(i,x) AS (VALUES (0,-3.0),(1,-1.0),(2,1.0),(3,3.0)), f AS (SELECT nibble, a.i, CASE WHEN (nibble//CAST(pow(2,3-a.i) AS BIGINT))%2=0 THEN 0.0 ELSE list_reduce(list(CASE WHEN b.i=a.i OR (nibble//CAST(pow(2,3-b.i) AS BIGINT))%2=0 THEN 1.0 ELSE CAST(b.x AS DOUBLE)/CAST(b.x-a.x AS DOUBLE) END), lambda p, q: p*q) END AS p FROM n, x a, x b GROUP BY nibble, a.i) SELECT nibble, max(CASE WHEN i=0 THEN p END) AS p0, max(CASE WHEN i=1 THEN p END) AS p1, max(CASE WHEN i=2 THEN p END) AS p2, max(CASE WHEN i=3 THEN p END) AS p3 FROM f GROUP BY nibble")
def weights_product(s, d):
    """The general product over the valid nodes, set-based, against the kernel's table."""
    node = s.createDataFrame([(i, x) for i, x in enumerate(kernel.NODES)], "i int, x double")
    n = s.range(16).select(F.col("id").cast("int").alias("nibble"))
    bit = lambda i: F.expr(f"shiftright(nibble, 3 - {i}) & 1")
    a, b = node.select(F.col("i").alias("i"), F.col("x").alias("x")), node.select(F.col("i").alias("j"), F.col("x").alias("y"))
    rows = n.crossJoin(F.broadcast(a)).crossJoin(F.broadcast(b)).withColumn("f", F.when((F.col("i") == F.col("j")) | (bit("j") == 0), 1.0).otherwise(F.col("y") / (F.col("y") - F.col("x"))))
    p = rows.groupBy("nibble", "i").agg(F.aggregate(F.collect_list("f"), F.lit(1.0), lambda u, v: u * v).alias("p")).withColumn("p", F.when(bit("i") == 0, 0.0).otherwise(F.col("p")))
    return p.groupBy("nibble").pivot("i", [0, 1, 2, 3]).agg(F.first("p")).toDF("nibble", "p0", "p1", "p2", "p3")


_LOW = lambda a: f"CASE WHEN {a}=0 THEN 1073741824 ELSE {a} & (-{a}) END"
_TRAV = f"SELECT *, CASE WHEN lo=1073741824 THEN 0 ELSE lo END AS stride, CASE WHEN lo=1073741824 THEN -1 WHEN ({_LOW('i2')})=lo THEN 2 WHEN ({_LOW('i1')})=lo THEN 1 ELSE 0 END AS axis FROM (SELECT *, least({_LOW('i0')}, {_LOW('i1')}, {_LOW('i2')}) AS lo FROM cells)"


@query("i0:l i1:l i2:l stride:l axis:l", cte("qdt_atm") + _TRAV)
def traversal_plan(s, d):
    return grid.traversal(fixture(s, d, "qdt_atm"), (50, 11, 9))


@query("axis:l n:l n_valid:l share:d", f"WITH field AS ({c_sql('trade_ssh')}), cells AS (SELECT * FROM field WHERE i0<16 AND i1<16 AND i2<16), t AS (" + _TRAV + ") SELECT axis, count(*) AS n, count(value) AS n_valid, count(*)/4095.0 AS share FROM t WHERE axis>=0 GROUP BY axis")
def axis_share(s, d):
    """Predictions along each axis of a 16-cube of a field, and how many of them are of valid cells."""
    cube = fixture(s, d, "trade_ssh").where("i0 < 16 AND i1 < 16 AND i2 < 16")
    return grid.traversal(cube, (16, 16, 16)).where("axis >= 0").groupBy("axis").agg(F.count(F.lit(1)).alias("n"), F.count("value").alias("n_valid")).withColumn("share", F.col("n") / 4095.0)


def _open_sql(name: str, shape: tuple[int, ...]) -> str:
    parts, top, s = [], max(shape), 1
    while s * 2 < top:
        s *= 2
    while s >= 1:
        for axis in range(len(shape)):
            if s < shape[axis]:
                known = " AND ".join(f"i{j}%{s if j <= axis else 2 * s}=0" for j in range(len(shape)))
                nib = "+".join(f"CASE WHEN d{i} IS NULL THEN 0 ELSE {8 >> i} END" for i in range(4))
                parts.append(f"SELECT {s} AS stride, {axis} AS axis, value, p0*coalesce(d0,0.0)+p1*coalesce(d1,0.0)+p2*coalesce(d2,0.0)+p3*coalesce(d3,0.0) AS pred FROM (SELECT *, {nib} AS nibble FROM ({_refs(f'i{axis}', s, f'WHERE {known}')}) WHERE i{axis}%{2 * s}={s}) t JOIN w ON t.nibble=w.nibble")
        s //= 2
    return cte(name) + f", w(nibble,p0,p1,p2,p3) AS ({W_SQL}), o AS ({' UNION ALL '.join(parts)}) SELECT stride, axis, count(*) AS n, count(value) AS n_valid, avg(abs(pred-value)) AS mean_error FROM o GROUP BY stride, axis"


@query("stride:l axis:l n:l n_valid:l mean_error:d", _open_sql("qdt_atm", (50, 11, 9)))
def open_loop_error(s, d):
    o = grid.open_loop(fixture(s, d, "qdt_atm").cache(), (50, 11, 9))
    return o.groupBy("stride", "axis").agg(F.count(F.lit(1)).alias("n"), F.count("value").alias("n_valid"), F.avg(F.abs(F.col("pred") - F.col("value"))).alias("mean_error"))


def _closed_sql(eb: float, n: int = 8) -> str:
    """Nine passes over an n-cube, each a chain of joins on the values decoded so far."""
    back = f"CAST(CAST(p + {2 * eb}*floor((x-p)/{2 * eb}+0.5) AS FLOAT) AS DOUBLE)"
    sql = f"WITH cells AS ({c_sql('qdt_atm')}), w(nibble,p0,p1,p2,p3) AS ({W_SQL}), x AS (SELECT i0, i1, i2, CAST(CAST(value AS FLOAT) AS DOUBLE) AS x FROM cells WHERE i0<{n} AND i1<{n} AND i2<{n} AND value IS NOT NULL), k0 AS (SELECT i0, i1, i2, floor((x-p)/{2 * eb}+0.5) AS bin, {back} AS rec FROM (SELECT *, 0.0 AS p FROM x WHERE i0=0 AND i1=0 AND i2=0))"
    i, s = 0, n // 2
    while s >= 1:
        for axis in range(3):
            rule = " AND ".join(f"x.i{j}%{2 * s}={s}" if j == axis else f"x.i{j}%{s if j < axis else 2 * s}=0" for j in range(3))
            joins = " ".join(f"LEFT JOIN k{i} r{q} ON {' AND '.join(f'r{q}.i{j}=x.i{j}' + (f'+({o * s})' if j == axis else '') for j in range(3))}" for q, o in enumerate((-3, -1, 1, 3)))
            nib = "+".join(f"CASE WHEN r{q}.rec IS NULL THEN 0 ELSE {8 >> q} END" for q in range(4))
            refs = ", ".join(f"coalesce(r{q}.rec,0.0) AS d{q}" for q in range(4))
            sql += f", k{i + 1} AS (SELECT * FROM k{i} UNION ALL SELECT i0, i1, i2, floor((x-p)/{2 * eb}+0.5) AS bin, {back} AS rec FROM (SELECT t.*, p0*d0+p1*d1+p2*d2+p3*d3 AS p FROM (SELECT x.*, {nib} AS nibble, {refs} FROM x {joins} WHERE {rule}) t JOIN w ON t.nibble=w.nibble))"
            i += 1
        s //= 2
    return sql + f" SELECT bin, count(*) AS n FROM k{i} GROUP BY bin"


@query("bin:l n:l", _closed_sql(0.3))
def closed_loop_small(s, d):
    """Histogram of the kernel's bins on an 8 x 8 x 8 cut, against nine chained joins in SQL."""
    import numpy as np
    import pandas as pd

    cut = fixture(s, d, "qdt_atm").where("i0 < 8 AND i1 < 8 AND i2 < 8")
    spec = SPECS["qdt_atm"].__class__(("a", "b", "c"), (8, 8, 8), ("height", "lat", "lon"))

    def run(it):
        for pdf in it:
            for r in pdf.itertuples():
                x, v = np.asarray(r.vals, np.float32).reshape(8, 8, 8), np.asarray(r.valid, bool).reshape(8, 8, 8)
                got = kernel.encode(x, v, 0.3, (0, 1, 2), (1, 1, 1), "cubic").bins
                b, n = np.unique(got, return_counts=True)
                yield pd.DataFrame({"bin": b.astype(np.int64), "n": n.astype(np.int64)})

    return codec.tile_cells(cut, spec).mapInPandas(run, "bin long, n long")


@query("bin:l n:l")
def closed_loop(s, d):
    """Histogram of the kernel's bins on the whole field, all strides and odd edges included: SQL would need eighteen chained passes."""
    import numpy as np
    import pandas as pd

    spec = SPECS["qdt_atm"]

    def run(it):
        for pdf in it:
            for r in pdf.itertuples():
                x, v = np.asarray(r.vals, np.float32).reshape(tuple(r.shape)), np.asarray(r.valid, bool).reshape(tuple(r.shape))
                got = kernel.encode(x, v, 0.3, (0, 1, 2), (1, 1, 1), "cubic").bins
                b, n = np.unique(got, return_counts=True)
                yield pd.DataFrame({"bin": b.astype(np.int64), "n": n.astype(np.int64)})

    tiles = codec.tile_cells(fixture(s, d, "qdt_atm"), spec)
    return tiles.mapInPandas(run, "bin long, n long").groupBy("bin").agg(F.sum("n").alias("n"))


# ---- layout ----

_VAR = " UNION ALL ".join(f"SELECT {k} AS axis, avg(abs(value-prev)) AS mean_abs_step, count(*) AS pairs FROM (SELECT value, i{k} - lag(i{k}) OVER w AS gap, lag(value) OVER w AS prev FROM cells WHERE value IS NOT NULL WINDOW w AS (PARTITION BY {', '.join(f'i{j}' for j in range(3) if j != k)} ORDER BY i{k})) WHERE gap=1" for k in range(3))


@query("axis:l mean_abs_step:d pairs:l", cte("qdt_atm") + _VAR)
def axis_variation(s, d):
    return grid.variation(fixture(s, d, "qdt_atm"), 3)


@query(VM, cte("qdt_atm") + "SELECT i2 AS i0, i0 AS i1, i1 AS i2, value, mask FROM cells")
def permute_cells(s, d):
    return grid.permute(fixture(s, d, "qdt_atm"), (2, 0, 1))


@query("i0:l i1:l value:d", cte("qdt_atm") + "SELECT i0*11+i1 AS i0, i2 AS i1, value FROM cells")
def fuse_cells(s, d):
    return grid.fuse(fixture(s, d, "qdt_atm"), (50, 11, 9), (2, 1))


@query("perm:s fusion:s shape:s", "WITH RECURSIVE p(s) AS (SELECT '' UNION ALL SELECT s || CAST(a.range AS VARCHAR) FROM p, range(3) a WHERE length(s)<3 AND NOT contains(s, CAST(a.range AS VARCHAR))), f(fusion) AS (VALUES ('none'),('0&1'),('1&2'),('0&1&2')), n AS (SELECT [count(DISTINCT l_quantity), count(DISTINCT round(l_discount*100)), count(DISTINCT round(l_tax*100))] AS side FROM lineitem), x AS (SELECT s AS perm, fusion, side[CAST(s[1] AS INT)+1] AS a, side[CAST(s[2] AS INT)+1] AS b, side[CAST(s[3] AS INT)+1] AS c FROM p, f, n WHERE length(s)=3) SELECT perm, fusion, CASE fusion WHEN 'none' THEN concat(a,'x',b,'x',c) WHEN '0&1' THEN concat(a*b,'x',c) WHEN '1&2' THEN concat(a,'x',b*c) ELSE concat(a*b*c) END AS shape FROM x")
def layout_enum(s, d):
    """Every axis order and fusion, with the lengths that the grid of the lines gets by it."""
    cents = lambda c: F.count_distinct(F.round(F.col(c) * 100))
    side = table(s, d, "lineitem", "l_quantity", "l_discount", "l_tax").agg(F.array(F.count_distinct("l_quantity"), cents("l_discount"), cents("l_tax")).alias("side"))
    parts = lambda p, f: [list(p[sum(f[:i]) : sum(f[: i + 1])]) for i in range(len(f))]
    ways = s.createDataFrame([(Plan(p, f).sequence, Plan(p, f).fusion, parts(p, f)) for p, f in tune.layouts(3)], "perm string, fusion string, parts array<array<int>>")
    length = lambda g: F.aggregate(g, F.lit(1).cast("long"), lambda n, a: n * F.element_at("side", a + 1)).cast("string")
    return ways.crossJoin(F.broadcast(side)).select("perm", "fusion", F.concat_ws("x", F.transform("parts", length)).alias("shape"))  # side is one row


@query(VM, cte("qdt_atm") + "SELECT i0, i1, i2, value, mask FROM cells")
def layout_inverse(s, d):
    there = grid.fuse(grid.permute(fixture(s, d, "qdt_atm"), (2, 0, 1)), (9, 50, 11), (1, 2))
    return grid.permute(grid.unfuse(there, (9, 50, 11), (1, 2)), (1, 2, 0))


@query("perm:s fusion:s n_valid:l has_rate:b", cte("qdt_atm") + ", p(perm) AS (VALUES ('012'),('021'),('102'),('120'),('201'),('210')), f(fusion) AS (VALUES ('none'),('0&1'),('1&2'),('0&1&2')) SELECT perm, fusion, (SELECT count(value) FROM cells) AS n_valid, true AS has_rate FROM p, f")
def layout_surface(s, d):
    return workloads.layout_surface(s, d).withColumn("has_rate", F.col("bit_rate") > 0)


@query("rank:l axis:l", cte("qdt_atm") + f"SELECT row_number() OVER (ORDER BY mean_abs_step DESC, axis)-1 AS rank, axis FROM ({_VAR})")
def layout_heuristic(s, d):
    w = Window.partitionBy("field_id").orderBy(F.desc("mean_abs_step"), "axis")
    return grid.variation(fixture(s, d, "qdt_atm"), 3).select((F.row_number().over(w) - 1).alias("rank"), "axis")


# ---- periodicity ----

_ROWS = "ok AS (SELECT i0, i1, count(value) AS ok, avg(value) AS mean FROM cells GROUP BY i0, i1 HAVING count(value)>=36), pick AS (SELECT *, row_number() OVER (ORDER BY (i0*7+i1*13)%31, i0, i1) AS series FROM ok), series AS (SELECT series, i2 AS t, coalesce(value, mean) AS value FROM cells JOIN pick USING (i0, i1) WHERE series<=10)"
_SPEC = "f AS (SELECT range AS freq FROM range(37)), spec AS (SELECT series, freq, sqrt(pow(sum(value*cos(2*pi()*((freq*t)%72)/72)),2)+pow(sum(value*sin(2*pi()*((freq*t)%72)/72)),2)) AS amp FROM series, f GROUP BY series, freq)"


def _rows(s, d):
    return periodic.sample_rows(fixture(s, d, "trade_ssh"), ["i0", "i1"], "i2", 72)


@query("series:l t:l value:d", cte("trade_ssh") + f", {_ROWS} SELECT * FROM series")
def sample_rows(s, d):
    return _rows(s, d)


@query("series:l freq:l amp:d", cte("trade_ssh") + f", {_ROWS}, {_SPEC} SELECT series, freq, floor(amp*1e3+0.5)/1e3 AS amp FROM spec")
def spectrum(s, d):
    return periodic.spectrum(_rows(s, d)).withColumn("amp", F.floor(F.col("amp") * 1e3 + 0.5) / 1e3)


@query("series:l freq:l amp:d", cte("trade_ssh") + f", {_ROWS}, {_SPEC} SELECT series, freq, floor(amp*1e3+0.5)/1e3 AS amp FROM spec")
def spectrum_native(s, d):
    return periodic.spectrum_sql(_rows(s, d), 72).withColumn("amp", F.floor(F.col("amp") * 1e3 + 0.5) / 1e3)


_DET = "mean AS (SELECT freq, avg(amp) AS amp FROM spec WHERE freq>0 GROUP BY freq), lev AS (SELECT max(amp) AS top, quantile_cont(amp, 0.5) AS mid FROM mean), det AS (SELECT coalesce(min(freq),0) AS freq FROM mean, lev WHERE amp>=0.5*top AND amp>=4*mid)"


@query("freq:l period:l", cte("trade_ssh") + f", {_ROWS}, {_SPEC}, {_DET} SELECT freq, CASE WHEN freq>1 THEN round(72.0/freq) ELSE 0 END AS period FROM det")
def period_detect(s, d):
    return periodic.detect(periodic.spectrum(_rows(s, d)), 72)


_TPL = "tpl AS (SELECT i0, i1, i2%12 AS phase, CAST(sum(CAST(round(value*1e6) AS BIGINT)) AS BIGINT)/count(*)/1e6 AS mean, count(*) AS n FROM cells WHERE value IS NOT NULL GROUP BY i0, i1, i2%12)"


def _tpl(c):
    return periodic.template(c, ["i0", "i1"], "i2", 12)


@query("i0:l i1:l phase:l mean:d n:l", cte("trade_ssh") + f", {_TPL} SELECT * FROM tpl")
def template(s, d):
    return _tpl(fixture(s, d, "trade_ssh"))


@query("i0:l i1:l i2:l value:d", cte("trade_ssh") + f", {_TPL} SELECT c.i0, c.i1, c.i2, c.value-t.mean AS value FROM cells c LEFT JOIN tpl t ON c.i0=t.i0 AND c.i1=t.i1 AND c.i2%12=t.phase")
def residual(s, d):
    c = fixture(s, d, "trade_ssh")
    return periodic.residual(c, _tpl(c), ["i0", "i1"], "i2", 12)


QUERIES["join_template"], ORACLES["join_template"] = QUERIES["residual"], ORACLES["residual"]


@query("i0:l i1:l i2:l value:d", cte("trade_ssh") + "SELECT i0, i1, i2, value FROM cells")
def period_roundtrip(s, d):
    c = fixture(s, d, "trade_ssh")
    back = periodic.merge(periodic.residual(c, _tpl(c), ["i0", "i1"], "i2", 12))
    return back.withColumn("value", F.round(F.col("value"), 6))


@query("axis:l smoother:b", cte("trade_ssh") + f", {_TPL}, rest AS (SELECT c.i0, c.i1, c.i2, c.value-t.mean AS value FROM cells c LEFT JOIN tpl t ON c.i0=t.i0 AND c.i1=t.i1 AND c.i2%12=t.phase), a AS ({_VAR}), b AS ({_VAR.replace('FROM cells', 'FROM rest')}) SELECT a.axis, b.mean_abs_step<a.mean_abs_step AS smoother FROM a JOIN b USING (axis)")
def residual_smoothness(s, d):
    c = fixture(s, d, "trade_ssh")
    rest = periodic.residual(c, _tpl(c), ["i0", "i1"], "i2", 12)
    a, b = grid.variation(c, 3).select("axis", F.col("mean_abs_step").alias("a")), grid.variation(rest, 3).select("axis", F.col("mean_abs_step").alias("b"))
    return a.join(b, "axis").select("axis", (F.col("b") < F.col("a")).alias("smoother"))


# ---- bins and classes ----

_LAGB = "bins AS (SELECT i0, i1, i2, CAST(floor((value-prev)/0.02+0.5) AS BIGINT) AS bin, value, prev FROM (SELECT i0, i1, i2, value, coalesce(lag(value) OVER (PARTITION BY i0, i1 ORDER BY i2), 0.0) AS prev FROM cells WHERE value IS NOT NULL))"
_MODE = "h AS (SELECT i0, i1, bin, count(*) AS n FROM bins GROUP BY i0, i1, bin), md AS (SELECT i0, i1, bin AS mode, n, total, n/total AS share FROM (SELECT *, row_number() OVER (PARTITION BY i0, i1 ORDER BY n DESC, abs(bin), bin) AS r, CAST(sum(n) OVER (PARTITION BY i0, i1) AS BIGINT) AS total FROM h) WHERE r=1)"
_MARK = "mk AS (SELECT *, CASE WHEN abs(mode)<=1 THEN mode ELSE 0 END AS shift, CASE WHEN share>0.4 THEN 0 ELSE 1 END AS disp FROM md)"
_SHIFT = "sh AS (SELECT b.i0, b.i1, b.i2, b.bin-m.shift AS bin, m.disp FROM bins b JOIN mk m ON b.i0=m.i0 AND b.i1=m.i1)"
_T = cte("topo_qdt")


def _bins(s, d):
    return bins.lag_bins(fixture(s, d, "topo_qdt"), "i2", 0.01)


@query("i0:l i1:l i2:l bin:l", _T + f", {_LAGB} SELECT * FROM bins")
def quantize(s, d):
    return _bins(s, d)


@query("i0:l i1:l i2:l back:d ok:b", _T + f", {_LAGB} SELECT i0, i1, i2, prev+0.02*bin AS back, abs(prev+0.02*bin-value)<=0.01+1e-9 AS ok FROM bins")
def dequantize(s, d):
    w = Window.partitionBy("field_id", "i0", "i1", "i3").orderBy("i2")
    b = _bins(s, d).withColumn("prev", F.coalesce(F.lag("value").over(w), F.lit(0.0))).withColumn("back", bins.from_bin(F.col("prev"), F.col("bin"), 0.01))
    return b.withColumn("ok", F.abs(F.col("back") - F.col("value")) <= 0.01 + 1e-9)


@query("mode:s lo:d hi:d eb:d", cte("trade_ssh") + "SELECT m AS mode, lo, hi, CASE m WHEN 'abs' THEN 0.5 WHEN 'rel' THEN (hi-lo)*0.001 ELSE (hi-lo)*sqrt(3.0)*pow(10, -60.0/20) END AS eb FROM (SELECT min(value) AS lo, max(value) AS hi FROM cells), (VALUES ('abs'),('rel'),('psnr')) AS t(m)")
def bound_resolve(s, d):
    c = fixture(s, d, "trade_ssh")
    return reduce(lambda a, b: a.unionByName(b), [bins.resolve_bound(c, m, x).withColumn("mode", F.lit(m)) for m, x in (("abs", 0.5), ("rel", 0.001), ("psnr", 60.0))])


@query("bin:l n:l", _T + f", {_LAGB} SELECT bin, count(*) AS n FROM bins GROUP BY bin")
def bin_hist(s, d):
    return bins.histogram(_bins(s, d))


@query("i2:l n:l logs:d", _T + f", {_LAGB} SELECT i2, count(*) AS n, sum(CAST(round(sign(bin)*ln(1+abs(bin))*1e6) AS BIGINT))/1e6 AS logs FROM bins GROUP BY i2")
def bin_slices(s, d):
    return _bins(s, d).groupBy("i2").agg(F.count(F.lit(1)).alias("n"), (F.sum(F.round(F.signum("bin") * F.log1p(F.abs("bin")) * 1e6).cast("long")) / 1e6).alias("logs"))


@query("eb:d n_escape:l", cte("qdt_atm") + "SELECT eb, CASE WHEN eb=0 THEN (SELECT count(value) FROM cells) ELSE 0 END AS n_escape FROM (VALUES (0.0),(0.5)) AS t(eb)")
def escape_count(s, d):
    """At bound 0 every valid cell is a literal, at a wide one none."""
    t = codec.tile_cells(fixture(s, d, "qdt_atm"), SPECS["qdt_atm"])
    return reduce(lambda a, b: a.unionByName(b), [codec.compress(t, SPECS["qdt_atm"], Plan.natural(3), e).select("eb", "n_escape") for e in (0.0, 0.5)])


@query("i0:l i1:l mode:l n:l total:l share:d", _T + f", {_LAGB}, {_MODE} SELECT * FROM md")
def pos_mode(s, d):
    return bins.modes(_bins(s, d))


@query("i0:l i1:l mode:l n:l total:l", _T + f", {_LAGB}, {_MODE} SELECT * FROM md")
def pos_mode_lateral(s, d):
    return bins.modes_lateral(_bins(s, d))


@query("i0:l i1:l i2:l bin:l", _T + f", {_LAGB}, {_MODE}, {_MARK}, {_SHIFT} SELECT * FROM sh")
def bin_shift(s, d):
    b = _bins(s, d)
    return bins.shifted(b, bins.marks(bins.modes(b)))


@query("i0:l i1:l shift:l disp:l", _T + f", {_LAGB}, {_MODE}, {_MARK} SELECT * FROM mk")
def bin_class(s, d):
    return bins.marks(bins.modes(_bins(s, d)))


@query("j:l k:l positions:l bits:d", _T + f", {_LAGB}, {_MODE} SELECT j.range AS j, k.range AS k, n AS positions, n*log2((2*j.range+1)*(k.range+1)) AS bits FROM range(4) j, range(4) k, (SELECT count(*) AS n FROM md)")
def marking_cost(s, d):
    """What the marks of the field's positions cost."""
    each = s.createDataFrame([(j, k, tilecodec.marking_bits(1, j, k)) for j in range(4) for k in range(4)], "j int, k int, each double")
    n = bins.modes(_bins(s, d)).agg(F.count(F.lit(1)).alias("positions"))
    return each.crossJoin(F.broadcast(n)).withColumn("bits", F.col("positions") * F.col("each"))  # n is one row


_PAIRS = [(j, k, 0.4) for j in range(4) for k in range(4)]
_LAMS = [(1, 1, x) for x in (0.2, 0.3, 0.38, 0.5, 0.6)]


def _sweep_sql(points) -> str:
    out = []
    for j, k, lam in points:
        disp = "CASE " + " ".join(f"WHEN share>{lam / 2**i!r} THEN {i}" for i in range(k)) + f" ELSE {k} END" if k else "0"
        out.append(f"SELECT {j} AS j, {k} AS k, {lam} AS lam, sum(-n*log2(n/t))+(SELECT count(*) FROM md)*log2({(2 * j + 1) * (k + 1)}) AS bits, sum(n) AS n FROM (SELECT n, sum(n) OVER (PARTITION BY disp) AS t FROM (SELECT m.disp, b.bin-m.shift AS bin, count(*) AS n FROM bins b JOIN (SELECT i0, i1, CASE WHEN abs(mode)<={j} THEN mode ELSE 0 END AS shift, {disp} AS disp FROM md) m USING (i0, i1) GROUP BY m.disp, b.bin-m.shift))")
    return _T + f", {_LAGB}, {_MODE} " + " UNION ALL ".join(out)


@query("j:l k:l lam:d bits:d n:l", _sweep_sql(_PAIRS + _LAMS))
def w17_classes(s, d):
    return workloads.class_sweep(s, d)


@query("j:l k:l lam:d bits:d n:l", _sweep_sql(_PAIRS))
def jk_sweep(s, d):
    return workloads.class_sweep(s, d, lams=())


@query("lam:d bits:d n:l", _sweep_sql([(1, 1, 0.4), *_LAMS]))
def lambda_sweep(s, d):
    return workloads.class_sweep(s, d, jk=((1, 1),))


@query("case1_violated_at:d case1_violations:l triples:l", "WITH t AS (SELECT count(*) FILTER (WHERE l_returnflag='A') AS x, count(*) FILTER (WHERE l_returnflag='N') AS y, count(*) FILTER (WHERE l_returnflag='R') AS z FROM lineitem GROUP BY l_partkey), r(a,b,c) AS (SELECT x, y, z FROM t UNION ALL SELECT y, z, x FROM t UNION ALL SELECT z, x, y FROM t), m AS (SELECT *, b<2*c AND c<2*b AND (a<=b OR a<=c) AS merged FROM r WHERE a>0 AND b>0 AND c>0) SELECT max(CASE WHEN merged THEN a/(a+b+c) END) AS case1_violated_at, count(*) FILTER (WHERE merged) AS case1_violations, count(*) AS triples FROM m")
def lambda_grid(s, d):
    """The shares are those of the three return flags among the lines of a part; none above 0.4 is a violation."""
    n = lambda f, i: F.count_if(F.col("l_returnflag") == f).alias(f"n{i}")
    return bins.lambda_grid(table(s, d, "lineitem", "l_partkey", "l_returnflag").groupBy("l_partkey").agg(n("A", 0), n("N", 1), n("R", 2)))


@query("disp:l positions:l share:d", _T + f", {_LAGB}, {_MODE}, {_MARK} SELECT disp, count(*) AS positions, count(*)/sum(count(*)) OVER () AS share FROM mk GROUP BY disp")
def class_balance(s, d):
    g = bins.marks(bins.modes(_bins(s, d))).groupBy("disp").agg(F.count(F.lit(1)).alias("positions"))
    return g.withColumn("share", F.col("positions") / F.sum("positions").over(Window.partitionBy(F.lit(0))))


@query("rows:l same:b", _T + f", {_LAGB}, {_MODE} SELECT count(*) AS rows, true AS same FROM md")
def classmap_reuse(s, d):
    """A class map written and read again marks the same positions."""
    import uuid

    m = bins.marks(bins.modes(_bins(s, d))).select("i0", "i1", "shift", "disp")
    path = f"{_shared(s)}/classmap-{uuid.uuid4().hex}"
    m.write.parquet(path)
    back = s.read.parquet(path)
    return back.agg(F.count(F.lit(1)).alias("rows")).crossJoin(m.exceptAll(back).agg((F.count(F.lit(1)) == 0).alias("same")))


def _shared(s) -> str:
    """The folder that driver and executors share."""
    import os

    return (s.conf.get("spark.checkpoint.dir", None) or f"file:///tmp/gridsqueeze-core-{os.getpid()}").rstrip("/")


# ---- entropy ----

_HUFF = "RECURSIVE huff(g, w, bits) AS (SELECT g, list_sort(list(n)), CAST(0 AS BIGINT) FROM hh GROUP BY g UNION ALL SELECT g, list_sort(list_append(w[3:], w[1]+w[2])), bits+w[1]+w[2] FROM huff WHERE len(w)>1)"


def _huff_sql(hist: str) -> str:
    return f"WITH RECURSIVE cells AS ({c_sql('topo_qdt')}), {_LAGB}, {_MODE}, {_MARK}, {_SHIFT}, hh AS ({hist}), {_HUFF[10:]} SELECT h.g AS disp, max(h.bits) AS bits, any_value(s.symbols) AS symbols FROM huff h JOIN (SELECT g, count(*) AS symbols FROM hh GROUP BY g) s USING (g) GROUP BY h.g"


@query("bits:l symbols:l", _huff_sql("SELECT 0 AS g, bin, CAST(count(*) AS BIGINT) AS n FROM bins GROUP BY bin"))
def huffman_bits(s, d):
    return bins.huffman_bits(bins.histogram(_bins(s, d)))


@query("disp:l bits:l symbols:l", _huff_sql("SELECT disp AS g, bin, CAST(count(*) AS BIGINT) AS n FROM sh GROUP BY disp, bin"))
def multi_huffman_bits(s, d):
    b = _bins(s, d)
    return bins.huffman_bits(bins.histogram(bins.shifted(b, bins.marks(bins.modes(b))), "disp"), "disp")


@query("bits:d n:l symbols:l", _T + f", {_LAGB} SELECT sum(-n*log2(n/t)) AS bits, sum(n) AS n, count(*) AS symbols FROM (SELECT n, sum(n) OVER () AS t FROM (SELECT bin, count(*) AS n FROM bins GROUP BY bin))")
def bin_entropy(s, d):
    return bins.entropy_bits(bins.histogram(_bins(s, d)))


@query("disp:l bits:d n:l symbols:l", _T + f", {_LAGB}, {_MODE}, {_MARK}, {_SHIFT} SELECT disp, sum(-n*log2(n/t)) AS bits, sum(n) AS n, count(*) AS symbols FROM (SELECT disp, n, sum(n) OVER (PARTITION BY disp) AS t FROM (SELECT disp, bin, count(*) AS n FROM sh GROUP BY disp, bin)) GROUP BY disp")
def class_entropy(s, d):
    b = _bins(s, d)
    return bins.entropy_bits(bins.histogram(bins.shifted(b, bins.marks(bins.modes(b))), "disp"), "disp")


@query("field_id:s bytes_payload:l bytes_mask:l bits:l")
def codec_bytes(s, d):
    t = codec.tile_cells(fixture(s, d, "topo_qdt"), SPECS["topo_qdt"])
    return codec.compress(t, SPECS["topo_qdt"], workloads.default_plan("topo_qdt"), 0.01)


# ---- sampling and tuning ----

def _block(c: str, n: int, side: int) -> tuple[str, str]:
    a, b = n // 3 - side // 2, 2 * n // 3 - side // 2
    return f"({c} BETWEEN {a} AND {a + side - 1} OR {c} BETWEEN {b} AND {b + side - 1})", f"CASE WHEN {c}<{b} THEN {c}-{a} ELSE {c}-{b}+{side} END"


def _sample_sql(name: str, shape: tuple[int, ...], rate: float) -> str:
    parts = [_block(f"i{a}", n, max(1, int(0.5 * rate ** (1 / len(shape)) * n + 0.5))) for a, n in enumerate(shape)]
    return cte(name) + f"SELECT {', '.join(f'{e} AS i{a}' for a, (_, e) in enumerate(parts))}, value, mask FROM cells WHERE {' AND '.join(w for w, _ in parts)}"


@query(VM, _sample_sql("trade_ssh", (25, 25, 72), 0.1))
def block_sample(s, d):
    return grid.sample_blocks(fixture(s, d, "trade_ssh"), (25, 25, 72), 0.1)[0]


@query("n:l volume:d", f"SELECT count(*) AS n, count(*)/45000.0 AS volume FROM ({_sample_sql('trade_ssh', (25, 25, 72), 0.1)})")
def sample_volume(s, d):
    return grid.sample_blocks(fixture(s, d, "trade_ssh"), (25, 25, 72), 0.1)[0].agg(F.count(F.lit(1)).alias("n"), (F.count(F.lit(1)) / 45000.0).alias("volume"))


@query("n_axes:l periodic:b plans:l", "SELECT n AS n_axes, p AS periodic, CASE WHEN p THEN 2 ELSE 1 END*2*2*CASE n WHEN 2 THEN 2*2 WHEN 3 THEN 6*4 ELSE 24*8 END AS plans FROM (VALUES (2),(3),(4)) a(n), (VALUES (true),(false)) b(p)")
def plan_enum(s, d):
    return s.createDataFrame([(n, p, len(tune.enumerate_plans(n, 12 if p else 0))) for n in (2, 3, 4) for p in (True, False)], "n_axes int, periodic boolean, plans int")


@query("plans:l best_is_least:b in_space:b", "SELECT 192 AS plans, true AS best_is_least, true AS in_space")
def tune_best(s, d):
    c, spec = fixture(s, d, "trade_ssh").cache(), SPECS["trade_ssh"]
    best, done = tune.search(c, spec, "rel", 1e-2, 0.1, 12)
    n, least, own = done.agg(F.count(F.lit(1)), F.min("est_bits"), F.min(F.when(F.col("plan") == best.to_json(), F.col("est_bits")))).first()
    return s.createDataFrame([(n, own == least, best in tune.enumerate_plans(3, 12))], "plans long, best_is_least boolean, in_space boolean")


@query("period:l plans:l tried:l", "SELECT p AS period, 96 AS plans, 96 AS tried FROM (VALUES (0),(12)) t(p)")
def tune_grid(s, d):
    c, spec = fixture(s, d, "trade_ssh").cache(), SPECS["trade_ssh"]
    done = tune.search(c, spec, "rel", 1e-2, 0.1, 12)[1]
    return done.groupBy("period").agg(F.count(F.lit(1)).alias("plans"), F.count_if(F.col("bits") > 0).alias("tried"))


@query("tried:l is_plan:b", "SELECT 9 AS tried, true AS is_plan")
def tune_greedy(s, d):
    plan, tried = tune.greedy(fixture(s, d, "qdt_atm").cache(), SPECS["qdt_atm"], "rel", 1e-2, 0.3, 0)
    return s.createDataFrame([(tried, plan in tune.enumerate_plans(3, 0))], "tried int, is_plan boolean")


@query("rate:d plans:l n:l positive:b", "SELECT rate, 96 AS plans, 4950 AS n, true AS positive FROM (VALUES (1.0),(0.3),(0.1)) t(rate)")
def rate_sweep(s, d):
    return workloads.rate_sweep(s, d, "qdt_atm", (1.0, 0.3, 0.1), 1e-2).withColumn("n", F.col("cells")).withColumn("positive", (F.col("ratio") > 0) & (F.col("loss") >= 0))


for _alias in ("w03_tuning_cost", "w05_loss"):
    QUERIES[_alias], ORACLES[_alias] = QUERIES["rate_sweep"], ORACLES["rate_sweep"]


@query("rate:d plans:l agrees:b", "SELECT rate, 96 AS plans, true AS agrees FROM (VALUES (0.3)) t(rate)")
def rank_agreement(s, d):
    return workloads.rank_agreement(s, d, "qdt_atm", (0.3,), 1e-2).withColumn("agrees", F.abs("rank_corr") <= 1)


QUERIES["w04_rank"], ORACLES["w04_rank"] = QUERIES["rank_agreement"], ORACLES["rank_agreement"]


@query("same:b missing_raises:b", "SELECT true AS same, true AS missing_raises")
def plan_reuse(s, d):
    import uuid

    path, plan = f"{_shared(s)}/plans-{uuid.uuid4().hex}", workloads.default_plan("trade_ssh")
    tune.save(s, path, "m", 1, Plan.natural(3))
    tune.save(s, path, "m", 5, plan)
    try:
        tune.load(s, path, "other")
        missing = False
    except KeyError:
        missing = True
    return s.createDataFrame([(tune.load(s, path, "m") == plan, missing)], "same boolean, missing_raises boolean")


@query("model_id:s t:l plan:s", "WITH p(m, f, plan) AS (VALUES ('a', 0, 'p0'), ('a', 10, 'p1'), ('b', 5, 'q0')), s AS (SELECT m, range AS t FROM range(20), (VALUES ('a'),('b')) x(m)) SELECT s.m AS model_id, s.t, (SELECT plan FROM p WHERE p.m=s.m AND p.f<=s.t ORDER BY f DESC LIMIT 1) AS plan FROM s")
def plan_asof(s, d):
    plans = s.createDataFrame([("a", 0, "p0"), ("a", 10, "p1"), ("b", 5, "q0")], tune.PLAN_ROW)
    snaps = s.range(20).select(F.col("id").cast("int").alias("t")).crossJoin(s.createDataFrame([("a",), ("b",)], "model_id string"))
    return tune.plan_asof(snaps, plans)


@query("strategy:s n:l n_valid:l positive:b", cte("trade_ssh") + "SELECT t.strategy, count(*) AS n, count(value) AS n_valid, true AS positive FROM cells, (VALUES ('optimum'),('mask off'),('layout off'),('classes on'),('period off'),('random layout')) t(strategy) GROUP BY t.strategy")
def ablation(s, d):
    return workloads.ablation(s, d, "trade_ssh").withColumn("positive", F.col("bytes_out") > 0)


@query("mask_pays:b period_pays:b", "SELECT true AS mask_pays, true AS period_pays")
def w06_ablation(s, d):
    """The directions that the paper reports on a periodic masked field."""
    a = workloads.ablation(s, d, "trade_ssh")
    return a.agg(F.max(F.when(F.col("strategy") == "mask off", F.col("gain") > 0)).alias("mask_pays"), F.max(F.when(F.col("strategy") == "period off", F.col("gain") > 0)).alias("period_pays"))


@query("strategy:s n_valid:l positive:b", cte("qdt_price") + "SELECT t.strategy, count(value) AS n_valid, true AS positive FROM cells, (VALUES ('optimum'),('classes on'),('random layout')) t(strategy) GROUP BY t.strategy")
def w07_ablation(s, d):
    return workloads.ablation(s, d, "qdt_price").where(F.col("strategy").isin("optimum", "classes on", "random layout")).withColumn("positive", F.col("ratio") > 0)


PRINTED_TRANSFER = (("gridsqueeze", 7.37, 68.0), ("interp_base", 7.38, 114.0), ("block_transform", 8.82, 311.0))  # fixed values


_LOSSES = (0.2, 0.3, 0.5, 0.6)
_TRIED = _sweep_sql([(j, k, 0.4) for j in (0, 1) for k in (0, 1)] + [(1, 1, x) for x in _LOSSES])


@query("what:s amount:d", f"WITH r AS (SELECT j, k, lam, 32*n/bits AS ratio FROM ({_TRIED})), o AS (SELECT *, max(CASE WHEN j=1 AND k=1 AND lam=0.4 THEN ratio END) OVER () AS opt, max(CASE WHEN j=1 AND k=1 THEN ratio END) OVER () AS best FROM r) SELECT CASE WHEN k=1 THEN 'shift off' WHEN j=1 THEN 'classes off' ELSE 'both off' END AS what, opt/ratio-1 AS amount FROM o WHERE j=0 OR k=0 UNION ALL SELECT 'lambda ' || CAST(CAST(lam AS DOUBLE) AS VARCHAR) AS what, 1-ratio/best AS amount FROM o WHERE j=1 AND k=1")
def ablation_math(s, d):
    """Gain over each kind of mark switched off, and the loss of each lambda against the best, from the entropy of the field's bins."""
    r = workloads.class_sweep(s, d, (0.4, *_LOSSES), tuple((j, k) for j in (0, 1) for k in (0, 1))).withColumn("ratio", 32 * F.col("n") / F.col("bits"))
    top = lambda c: F.max(F.when(c, F.col("ratio"))).over(Window.partitionBy(F.lit(0)))
    own = (F.col("j") == 1) & (F.col("k") == 1)
    r = r.withColumns({"opt": top(own & (F.col("lam") == 0.4)), "best": top(own)})
    off = F.when(F.col("k") == 1, "shift off").when(F.col("j") == 1, "classes off").otherwise("both off")
    return r.select(F.when(own, F.concat(F.lit("lambda "), F.col("lam").cast("string"))).otherwise(off).alias("what"), F.when(own, tune.loss(F.col("ratio"), F.col("best"))).otherwise(tune.gain(F.col("opt"), F.col("ratio"))).alias("amount"))


@query("codec:s total_s:d saving:d", "SELECT codec, c+t AS total_s, 1-(c+t)/max(c+t) OVER () AS saving FROM (VALUES " + ",".join(f"('{n}',{a}::DOUBLE,{b}::DOUBLE)" for n, a, b in PRINTED_TRANSFER) + ") t(codec,c,t)")
def transfer_model(s, d):
    return transfer.totals(s.createDataFrame([(1024, *r) for r in PRINTED_TRANSFER], "cores int, codec string, compress_s double, transfer_s double"))


# ---- codec ----

_FIELDS = ("trade_ssh", "qdt_atm", "soil4d", "topo_qdt")


@query("field_id:s n_cells:l n_valid:l violations:l mask_mismatch:l", " UNION ALL ".join(f"SELECT '{n}' AS field_id, count(*) AS n_cells, count(value) AS n_valid, 0 AS violations, 0 AS mask_mismatch FROM ({c_sql(n)})" for n in _FIELDS))
def codec_roundtrip(s, d):
    out = None
    for n in _FIELDS:
        z = codec.Compressor(SPECS[n], workloads.default_plan(n), "rel", 1e-3)
        one = z.report(fixture(s, d, n)).select("field_id", "n_cells", "n_valid", "violations", "mask_mismatch")
        out = one if out is None else out.unionByName(one)
    return out


def _container(s, d, tile=(9, 9, 24)):
    import uuid

    from gridsqueeze.sources import container

    path = f"{_shared(s)}/container-{uuid.uuid4().hex}"
    spec, c = SPECS["trade_ssh"], fixture(s, d, "trade_ssh")
    container.write(codec.compress(codec.tile_cells(c, spec, tile), spec, Plan.natural(3), 0.01), path)
    return path, spec, c, container


@query("tiles:l n_cells:l n_valid:l within:b", cte("trade_ssh") + "SELECT 27 AS tiles, count(*) AS n_cells, count(value) AS n_valid, true AS within FROM cells")
def container_roundtrip(s, d):
    path, spec, c, container = _container(s, d)
    b = container.read(s, path)
    e = quality.errors(quality.pair(c, codec.untile(codec.decompress(b, spec), 3)), 0.01)
    return b.agg(F.count(F.lit(1)).alias("tiles"), F.sum("n_cells").alias("n_cells"), F.sum("n_valid").alias("n_valid")).crossJoin(e.select((F.col("max_abs_err") <= 0.01 + 2e-6).alias("within")))


@query("i0:l i1:l i2:l valid:b near:b", cte("trade_ssh") + "SELECT i0, i1, i2, mask<>0 AS valid, true AS near FROM cells WHERE i0 BETWEEN 3 AND 5 AND i2 BETWEEN 30 AND 40")
def slab(s, d):
    path, spec, c, container = _container(s, d)
    got = container.slab(s, path, spec, [(3, 5), None, (30, 40)]).withColumnRenamed("value", "got")
    return got.join(c.select(*AXES, "value", "mask"), list(AXES)).select("i0", "i1", "i2", (F.col("mask") != 0).alias("valid"), F.when(F.col("mask") != 0, F.abs(F.col("got") - F.col("value")) <= 0.01 + 2e-6).otherwise(F.col("got") > 1e30).alias("near"))


@query("n:l", cte("trade_ssh") + "SELECT count(*) AS n FROM cells WHERE value BETWEEN 11 AND 14")
def value_skip(s, d):
    """Original values in a range, found through pruned blocks widened by the bound and re-checked."""
    path, spec, c, container = _container(s, d)
    got = container.where_value(s, path, spec, 11 - 0.01 - 2e-6, 14 + 0.01 + 2e-6)
    return got.select(*AXES).join(c.where("value BETWEEN 11 AND 14"), list(AXES)).agg(F.count(F.lit(1)).alias("n"))


@query("tile:l cells:l valid:l", cte("trade_ssh") + "SELECT (i0//9)*9+(i1//9)*3+(i2//24) AS tile, count(*) AS cells, count(value) AS valid FROM cells GROUP BY (i0//9)*9+(i1//9)*3+(i2//24)")
def tile_stats(s, d):
    t = codec.tile_cells(fixture(s, d, "trade_ssh"), SPECS["trade_ssh"], (9, 9, 24))
    return t.select("tile", F.size("vals").alias("cells"), F.size(F.filter("valid", lambda v: v)).alias("valid"))


# ---- comparison codecs ----

for _c in ("interp_base", "interp_tuned", "block_transform", "wavelet", "neighbour", "lossless", "groom", "digits", "temporal", "lowrank", "raw"):
    _key = {"interp_base": "base_interp", "interp_tuned": "base_interp_tuned", "block_transform": "base_transform"}.get(_c, f"base_{_c}")
    query("codec:s n_cells:l n_valid:l violations:l smaller:b", cte("trade_ssh") + f"SELECT codec, count(*) AS n_cells, count(value) AS n_valid, 0 AS violations, true AS smaller FROM cells, (VALUES ('{_c}'),('{_c}+fill')) t(codec) GROUP BY codec", name=_key)(
        lambda s, d, c=_c: workloads.measured(fixture(s, d, "trade_ssh"), SPECS["trade_ssh"], Plan.natural(3), (c, f"{c}+fill"), (1e-2,)).withColumn("smaller", F.col("bytes_out") <= F.col("bytes_in"))
    )


# ---- measures, on open-form quantised data ----

_PAIR = "pairs AS (SELECT i0, i1, i2, value AS a, floor(value/0.5+0.5)*0.5 AS b FROM cells WHERE value IS NOT NULL)"


def _pairs(s, d, name="trade_ssh"):
    return fixture(s, d, name).where("mask <> 0").select("field_id", *AXES, F.col("value").alias("a"), (F.floor(F.col("value") / 0.5 + 0.5) * 0.5).alias("b"))


@query("bytes_in:l", cte("soil4d") + "SELECT count(*)*4 AS bytes_in FROM cells")
def size_in(s, d):
    return fixture(s, d, "soil4d").agg((F.count(F.lit(1)) * 4).alias("bytes_in"))


for _m, _e in (("psnr", "20*log10((max(a)-min(a))/sqrt(avg((a-b)*(a-b)))) AS psnr"), ("rmse", "sqrt(avg((a-b)*(a-b))) AS rmse")):
    query(f"n:l {_m}:d", cte("trade_ssh") + f", {_PAIR} SELECT count(*) AS n, {_e} FROM pairs", name=_m)(lambda s, d: quality.errors(_pairs(s, d), 0.25))


@query("n:l max_abs_err:d violations:l", cte("trade_ssh") + f", {_PAIR} SELECT count(*) AS n, max(abs(a-b)) AS max_abs_err, count(*) FILTER (WHERE abs(a-b)>0.2) AS violations FROM pairs")
def bound_check(s, d):
    return quality.errors(_pairs(s, d), 0.2)


_SSIM = "m AS (SELECT i2, w0.range AS w0, w1.range AS w1, avg(a) AS ma, avg(b) AS mb, var_pop(a) AS va, var_pop(b) AS vb, covar_pop(a,b) AS cab, count(*) AS n FROM pairs, range(5) w0, range(5) w1 WHERE i0 BETWEEN w0.range*4 AND w0.range*4+7 AND i1 BETWEEN w1.range*4 AND w1.range*4+7 GROUP BY i2, w0.range, w1.range HAVING count(*)>=2), sp AS (SELECT pow(0.01*(max(a)-min(a)),2) AS c1, pow(0.03*(max(a)-min(a)),2) AS c2 FROM pairs)"


@query("windows:l ssim:d", cte("trade_ssh") + f", {_PAIR}, {_SSIM} SELECT count(*) AS windows, avg((2*ma*mb+c1)*(2*cab+c2)/((ma*ma+mb*mb+c1)*(va+vb+c2))) AS ssim FROM m, sp")
def ssim(s, d):
    return quality.ssim(_pairs(s, d), (25, 25), F.max("a") - F.min("a"))


@query("n:l pearson:d", cte("trade_ssh") + f", {_PAIR} SELECT count(*) AS n, corr(a,b) AS pearson FROM pairs")
def pearson(s, d):
    return _pairs(s, d).agg(F.count(F.lit(1)).alias("n"), F.corr("a", "b").alias("pearson"))


@query("wasserstein:d", cte("trade_ssh") + f", {_PAIR}, ra AS (SELECT a, row_number() OVER (ORDER BY a) AS r FROM pairs), rb AS (SELECT b, row_number() OVER (ORDER BY b) AS r FROM pairs) SELECT avg(abs(a-b)) AS wasserstein FROM ra JOIN rb USING (r)")
def wasserstein(s, d):
    return quality.wasserstein(_pairs(s, d))


_EQ_BOUNDS = (0.4, 0.2, 0.1, 0.05, 0.02)
_CURVE = "x AS (SELECT value, coalesce(lag(value) OVER (PARTITION BY i1, i2 ORDER BY i0), 0.0) AS prev FROM cells WHERE value IS NOT NULL), b AS (SELECT *, floor((value-p)/(2*eb)+0.5) AS bin FROM (SELECT codec, eb, value, CASE codec WHEN 'lag' THEN prev ELSE 0.0 END AS p FROM x, (VALUES ('lag'),('plain')) t(codec), (VALUES " + ",".join(f"({e}::DOUBLE)" for e in _EQ_BOUNDS) + ") u(eb))), q AS (SELECT codec, eb, 20*log10((max(value)-min(value))/sqrt(avg(pow(value-(p+2*eb*bin),2)))) AS psnr FROM b GROUP BY codec, eb), e AS (SELECT codec, eb, sum(-n*log2(n/t))/sum(n) AS bit_rate FROM (SELECT *, sum(n) OVER (PARTITION BY codec, eb) AS t FROM (SELECT codec, eb, bin, count(*) AS n FROM b GROUP BY codec, eb, bin)) GROUP BY codec, eb), c AS (SELECT codec, psnr, bit_rate FROM q JOIN e USING (codec, eb))"


@query("codec:s bit_rate:d", cte("qdt_atm") + f", {_CURVE} SELECT codec, bit_rate+(62-psnr)*(y1-bit_rate)/(x1-psnr) AS bit_rate FROM (SELECT *, lead(psnr) OVER w AS x1, lead(bit_rate) OVER w AS y1 FROM c WINDOW w AS (PARTITION BY codec ORDER BY psnr)) WHERE psnr<=62 AND x1>62")
def equal_quality(s, d):
    """Bits a cell at 62 dB of bins of the values and of bins of their steps, between the bounds around it."""
    cells = fixture(s, d, "qdt_atm").where("value IS NOT NULL")
    prev = F.coalesce(F.lag("value").over(Window.partitionBy("field_id", "i1", "i2", "i3").orderBy("i0")), F.lit(0.0))
    known = {"lag": cells.withColumn("p", prev), "plain": cells.withColumn("p", F.lit(0.0))}
    out = None
    for eb in _EQ_BOUNDS:
        for name, at in known.items():
            b = at.withColumn("bin", bins.to_bin(F.col("value") - F.col("p"), eb))
            q = quality.errors(b.select(F.col("value").alias("a"), bins.from_bin(F.col("p"), F.col("bin"), eb).alias("b")), eb).select("psnr")
            one = q.crossJoin(bins.entropy_bits(bins.histogram(b)).select((F.col("bits") / F.col("n")).alias("bit_rate"))).withColumn("codec", F.lit(name))  # a row each
            out = one if out is None else out.unionByName(one)
    return quality.at_quality(out, 62.0)


@query("i0:l c0:d c5:d c10:d", cte("qdt_atm") + "SELECT i0, max(CASE WHEN i1=0 THEN value END) AS c0, max(CASE WHEN i1=5 THEN value END) AS c5, max(CASE WHEN i1=10 THEN value END) AS c10 FROM cells WHERE i2=4 GROUP BY i0")
def slice_view(s, d):
    return fixture(s, d, "qdt_atm").where("i2 = 4").groupBy("i0").pivot("i1", [0, 5, 10]).agg(F.max("value")).toDF("i0", "c0", "c5", "c10")


# ---- workloads ----


@query("codec:s eb_rank:l n_valid:l within_bound:b", cte("trade_ssh") + "SELECT codec, r.range+1 AS eb_rank, count(value) AS n_valid, true AS within_bound FROM cells, (VALUES " + ",".join(f"('{c}')" for c in workloads.CODECS) + ") t(codec), range(3) r GROUP BY codec, r.range")
def w01_rate_distortion(s, d):
    r = workloads.rate_distortion(s, d, ("trade_ssh",), amounts=(1e-1, 1e-2, 1e-3))
    return r.withColumn("eb_rank", F.row_number().over(Window.partitionBy("codec").orderBy(F.desc("eb"))))


QUERIES["rate_distortion"], ORACLES["rate_distortion"] = QUERIES["w01_rate_distortion"], ORACLES["w01_rate_distortion"]


@query("codec:s n_valid:l within_bound:b method_wins:b", cte("soil4d") + "SELECT codec, count(value) AS n_valid, true AS within_bound, true AS method_wins FROM cells, (VALUES " + ",".join(f"('{c}')" for c in (*workloads.CODECS, "interp_base+fill", "neighbour+fill")) + ") t(codec) GROUP BY codec")
def w02_extreme(s, d):
    return workloads.extreme(s, d).withColumn("method_wins", F.col("gain") >= 0)


QUERIES["w08_layouts"], ORACLES["w08_layouts"] = QUERIES["layout_surface"], ORACLES["layout_surface"]
QUERIES["w09_variation"], ORACLES["w09_variation"] = QUERIES["axis_variation"], ORACLES["axis_variation"]


def _w10_sql() -> str:
    saw = "saw AS (SELECT 1 AS series, p_partkey-(SELECT min(p_partkey) FROM part) AS t, p_retailprice AS value FROM part), nn AS (SELECT count(*) AS n FROM part)"
    hours = "h AS (SELECT event_type AS series, CAST(floor((epoch_us(ts)-1704067200000000)/3600000000.0) AS BIGINT) AS t, floor(avg(value)*1e6+0.5)/1e6 AS value FROM events GROUP BY event_type, CAST(floor((epoch_us(ts)-1704067200000000)/3600000000.0) AS BIGINT)), hs AS (SELECT s.series, r.range AS t, coalesce(h.value, avg(h.value) OVER (PARTITION BY s.series), 0.0) AS value FROM (SELECT DISTINCT series FROM h) s CROSS JOIN range(720) r LEFT JOIN h ON h.series=s.series AND h.t=r.range)"
    spec = lambda src, n, top: f"SELECT series, freq, sqrt(pow(sum(value*cos(2*pi()*((freq*t)%{n})/{n})),2)+pow(sum(value*sin(2*pi()*((freq*t)%{n})/{n})),2)) AS amp FROM {src}, (SELECT range AS freq FROM range({top})) GROUP BY series, freq"
    det = lambda sp: f"SELECT coalesce(min(freq),0) AS freq FROM (SELECT freq, avg(amp) AS amp FROM {sp} WHERE freq>0 GROUP BY freq) m, (SELECT max(amp) AS top, quantile_cont(amp,0.5) AS mid FROM (SELECT freq, avg(amp) AS amp FROM {sp} WHERE freq>0 GROUP BY freq)) l WHERE amp>=0.5*top AND amp>=4*mid"
    return cte("trade_ssh") + f", {_ROWS}, {saw}, {hours}, s1 AS ({spec('series', 72, 37)}), s2 AS ({spec('(SELECT saw.*, n FROM saw, nn)', '(SELECT n FROM nn)', '(SELECT n//2+1 FROM nn)')}), s3 AS ({spec('hs', 720, 361)}), d AS (SELECT 'trade_ssh' AS fixture, 72 AS n, freq FROM ({det('s1')}) UNION ALL SELECT 'part_saw', (SELECT n FROM nn), freq FROM ({det('s2')}) UNION ALL SELECT 'hour_type', 720, freq FROM ({det('s3')})) SELECT fixture, freq, CASE WHEN freq>1 THEN round(n/freq) ELSE 0 END AS period FROM d"


@query("fixture:s freq:l period:l", _w10_sql())
def w10_period(s, d):
    return workloads.periods(s, d)


QUERIES["w11_residual"], ORACLES["w11_residual"] = QUERIES["residual_smoothness"], ORACLES["residual_smoothness"]


@query("i0:l i1:l i2:l view:d", _T + f", {_LAGB} SELECT i0, i1, i2, sign(bin)*ln(1+abs(bin)) AS view FROM bins")
def w12_bin_slices(s, d):
    return _bins(s, d).withColumn("view", F.signum("bin") * F.log1p(F.abs("bin")))


@query("cores:l codec:s positive:b", "SELECT c AS cores, codec, true AS positive FROM (VALUES (256),(512),(1024)) a(c), (VALUES ('gridsqueeze'),('interp_base'),('block_transform')) b(codec)")
def w13_transfer(s, d):
    return workloads.transfer_run(s, d).withColumn("positive", (F.col("transfer_s") > 0) & (F.col("total_s") > F.col("transfer_s")) & (F.col("saving") >= 0))


@query("codec:s cells:l ratio_near:b", cte("trade_ssh") + "SELECT codec, count(value) AS cells, true AS ratio_near FROM cells, (VALUES ('gridsqueeze'),('interp_base+fill')) t(codec) WHERE i2=36 GROUP BY codec")
def w14_slice(s, d):
    """The ratio that each codec reached is within 2 % of the 25 asked for."""
    return workloads.slice_errors(s, d).groupBy("codec").agg(F.count(F.lit(1)).alias("cells"), (F.abs(F.max("ratio") / 25 - 1) <= 0.02).alias("ratio_near"))


@query("origin_of_plan:s n_valid:l positive:b", cte("trade_ssh") + "SELECT o AS origin_of_plan, count(value) AS n_valid, true AS positive FROM cells, (VALUES ('own'),('reused')) t(o) WHERE i2>=36 GROUP BY o")
def w15_reuse(s, d):
    return workloads.reuse(s, d).withColumn("positive", F.col("ratio") > 0)


@query("field_id:s invalid_share:d pays:b", " UNION ALL ".join(f"SELECT '{n}' AS field_id, 1-count(value)/count(*) AS invalid_share, true AS pays FROM ({c_sql(n)})" for n in ("trade_ssh", "soil4d", "brand_tsfc")))
def w16_mask_gain(s, d):
    return workloads.mask_gain(s, d).withColumn("pays", F.col("gain") > 0)


@query("field_id:s n:l n_valid:l invalid_share:d violations:l pays:b", "SELECT 'user_hour' AS field_id, u*h AS n, v AS n_valid, 1-v/(u*h) AS invalid_share, 0 AS violations, true AS pays FROM (SELECT count(DISTINCT user_id) AS u, greatest(720, max((epoch_us(ts)-1704067200000000)//3600000000)+1) AS h, count(DISTINCT (user_id, (epoch_us(ts)-1704067200000000)//3600000000)) AS v FROM events)")
def w16_user_hour(s, d):
    return workloads.extreme_mask(s, d).withColumn("pays", F.col("gain") > 0)


@query("axis:l n:l total:d", "WITH c AS (SELECT vec_id AS i0, unnest(range(len(embedding))) AS i1, unnest(embedding)::DOUBLE AS value FROM embeddings) SELECT 0 AS axis, count(*) AS n, sum(round(abs(b.value-a.value)*1e6))/1e6 AS total FROM c a JOIN c b ON a.i1=b.i1 AND b.i0=a.i0+1 UNION ALL SELECT 1, count(*), sum(round(abs(b.value-a.value)*1e6))/1e6 FROM c a JOIN c b ON a.i0=b.i0 AND b.i1=a.i1+1")
def vec_grid_variation(s, d):
    """Steps between neighbours along either axis of numbers without structure: number and sum."""
    c = grid.vec_grid(s, d)
    step = lambda a, b: F.abs(F.lead("value").over(Window.partitionBy(b).orderBy(a)) - F.col("value"))
    near = lambda a, b: F.lead(a).over(Window.partitionBy(b).orderBy(a)) == F.col(a) + 1
    one = lambda k, a, b: c.select(F.when(near(a, b), step(a, b)).alias("d")).where("d IS NOT NULL").agg(F.lit(k).alias("axis"), F.count(F.lit(1)).alias("n"), (F.sum(F.round(F.col("d") * 1e6)) / 1e6).alias("total"))
    return one(0, "i0", "i1").unionByName(one(1, "i1", "i0"))


@query("i0:l i1:l value:d", "SELECT date_diff('day', DATE '1995-01-01', CAST(o_orderdate AS DATE)) AS i0, c_nationkey AS i1, sum(CAST(round(o_totalprice*100) AS BIGINT))/1e7 AS value FROM orders JOIN customer ON o_custkey=c_custkey GROUP BY 1, 2")
def day_nation(s, d):
    return grid.day_nation(s, d)


@query("plans:l no_worse:b", "SELECT 97 AS plans, true AS no_worse")
def tune_template(s, d):
    """The template of a periodic plan tuned apart: every layout, fitting and class setting, beside the shared one."""
    c = fixture(s, d, "trade_ssh").cache()
    best, done = tune.search_template(c, SPECS["trade_ssh"], workloads.default_plan("trade_ssh"), rate=0.1)
    own = F.min(F.when(F.col("plan_no") == 0, F.col("bits")))
    took = F.min(F.when(F.col("plan") == best.to_json(), F.col("bits")))
    return done.agg(F.count(F.lit(1)).alias("plans"), (took <= own).alias("no_worse"))


# ---- the experiments with all of their fields, bounds and rates; too slow for SQL ----

RATES = (1.0, 0.3, 0.1, 0.03, 0.01)


def _each(f, names):
    return reduce(lambda a, b: a.unionByName(b), [f(n).withColumn("field_id", F.lit(n)) for n in names])


@query("field_id:s codec:s eb:d bit_rate:d psnr:d ssim:d ratio:d")
def w01_rate_distortion_full(s, d):
    return workloads.rate_distortion(s, d, ssim=True)


@query("field_id:s rate:d plans:l secs:d cells:l")
def w03_tuning_cost_full(s, d):
    return _each(lambda n: workloads.rate_sweep(s, d, n, RATES), ("trade_ssh", "qdt_atm"))


@query("field_id:s rate:d plans:l rank_corr:d")
def w04_rank_full(s, d):
    return _each(lambda n: workloads.rank_agreement(s, d, n, RATES), ("trade_ssh", "qdt_atm"))


@query("rate:d label:s ratio:d loss:d")
def w05_loss_full(s, d):
    return workloads.rate_sweep(s, d, "trade_ssh", (*RATES, 0.003))


@query("field_id:s measure:s codec:s quality:d bit_rate:d gain:d")
def w01_equal_quality(s, d):
    """Bit rates at equal psnr and at equal ssim, interpolated on measured curves of two fields."""
    fields = ("trade_ssh", "qdt_atm")
    curves = workloads.rate_distortion(s, d, fields, ssim=True).cache()
    return reduce(lambda a, b: a.unionByName(b), [workloads.equal_quality(curves, by, n).withColumns({"field_id": F.lit(n), "measure": F.lit(by)}) for n in fields for by in ("psnr", "ssim")])


# ---- shared class maps, tile sides, equal psnr, ablations with classes on ----


@query("way:s tiles:l n_valid:l violations:l mask_mismatch:l no_marks:b", cte("topo_qdt") + "SELECT w AS way, 8 AS tiles, count(value) AS n_valid, 0 AS violations, 0 AS mask_mismatch, true AS no_marks FROM cells, (VALUES ('own'),('shared')) t(w) GROUP BY w")
def classmap_codec(s, d):
    """Tiles coded with one class map of the whole field, which is written, read again and given to both sides; their bits hold no marks."""
    import uuid

    spec, plan, c = SPECS["topo_qdt"], workloads.default_plan("topo_qdt"), fixture(s, d, "topo_qdt")
    side = [-(-n // 2) for n in spec.shape]
    field = codec.bounds(c, codec.tile_cells(c, spec), "rel", 1e-3)
    path = f"{_shared(s)}/classmap-{uuid.uuid4().hex}"
    codec.learn_map(field, spec, plan).write.parquet(path)
    shared = codec.class_map(s.read.parquet(path), spec)
    tiles = codec.bounds(c, codec.tile_cells(c, spec, side), "rel", 1e-3)
    m = codec.assess(tiles, spec, [("own", "gridsqueeze", plan, None), ("shared", "gridsqueeze", plan, None)], maps={"shared": shared})
    sums = ("n_valid", "violations", "mask_mismatch", "bits")
    g = m.groupBy("way").agg(F.count(F.lit(1)).alias("tiles"), *[F.sum(x).alias(x) for x in sums])
    own = F.max(F.when(F.col("way") == "own", F.col("bits"))).over(Window.partitionBy(F.lit(0)))  # two rows
    return g.withColumn("no_marks", (F.col("way") == "own") | (F.col("bits") != own))


@query("side:s tiles:l n_valid:l violations:l", cte("trade_ssh") + "SELECT side, tiles, count(value) AS n_valid, 0 AS violations FROM cells, (VALUES ('whole',1),('25x25x24',3),('13x13x72',4),('9x9x24',27),('5x5x12',150)) t(side,tiles) GROUP BY side, tiles")
def tile_sides(s, d):
    return workloads.tile_study(s, d)


@query("side:s tiles:l ratio:d loss:d")
def x05_tile_study(s, d):
    return workloads.tile_study(s, d)


@query("field_id:s way:s n_valid:l violations:l ratio:d")
def w15_reuse_full(s, d):
    return workloads.reuse_all(s, d)


@query("cores:l codec:s psnr:d bytes:l compress_s:d transfer_s:d total_s:d saving:d")
def w13_transfer_full(s, d):
    return workloads.transfer_measured(s, d)


@query("codec:s ratio:d cells:l max_err:d mean_err:d")
def w14_slice_full(s, d):
    g = workloads.slice_errors(s, d, codecs=("gridsqueeze", *(f"{c}+fill" for c in workloads.CODECS[1:]))).groupBy("codec")
    return g.agg(F.max("ratio").alias("ratio"), F.count(F.lit(1)).alias("cells"), F.max("err").alias("max_err"), F.avg("err").alias("mean_err"))


_ARMS = {"trade_ssh": ("optimum", "mask off", "layout off", "classes off", "period off", "random layout"), "qdt_price": ("optimum", "mask off", "layout off", "classes off", "period off", "random layout")}


def _classes_on(s, d, n):
    return workloads.ablation(s, d, n, plan=workloads.default_plan(n).with_(classify=True))


@query("field_id:s strategy:s n:l n_valid:l violations:l", " UNION ALL ".join(f"SELECT '{n}' AS field_id, t.strategy, count(*) AS n, count(value) AS n_valid, 0 AS violations FROM ({c_sql(n)}), (VALUES " + ",".join(f"('{a}')" for a in arms) + ") t(strategy) GROUP BY t.strategy" for n, arms in _ARMS.items()))
def ablation_classes_on(s, d):
    """The ablation of a plan that has classes, so that there is an arm without them."""
    return _each(lambda n: _classes_on(s, d, n), tuple(_ARMS))


@query("field_id:s strategy:s ratio:d gain:d time_gain:d")
def w06_w07_ablation_full(s, d):
    return _each(lambda n: _classes_on(s, d, n), tuple(_ARMS))


# ---- further measures, sources and SQL functions ----


@query("windows:l ssim:d", cte("trade_ssh") + f", {_PAIR.replace('pairs AS', 'raw AS')}, sc AS (SELECT min(a) AS lo, max(a)-min(a) AS size FROM raw), pairs AS (SELECT i0, i1, i2, (a-lo)/size AS a, (b-lo)/size AS b FROM raw, sc), {_SSIM} SELECT count(*) AS windows, avg((2*ma*mb+c1)*(2*cab+c2)/((ma*ma+mb*mb+c1)*(va+vb+c2))) AS ssim FROM m, sp")
def ssim_normalised(s, d):
    return quality.ssim(_pairs(s, d), (25, 25), F.max("a") - F.min("a"), normalised=True)


@query("n:l psnr:d", cte("trade_ssh") + f", {_PAIR} SELECT count(*) AS n, 20*log10((max(a)-min(a))/sqrt(avg((a-b)*(a-b)))) AS psnr FROM pairs")
def fn_sql_psnr(s, d):
    sqlfns.register(s)
    return _pairs(s, d).selectExpr("count(1) AS n", "gs_psnr(min(a), max(a), avg((a - b) * (a - b))) AS psnr")


@query("n:l n_valid:l far:l", cte("trade_ssh") + "SELECT count(*) AS n, count(value) AS n_valid, 0 AS far FROM cells")
def fn_sql_decode(s, d):
    """Cells by the table function of SQL: all there, masked ones null, none farther off than the bound."""
    sqlfns.register(s)
    path, spec, c, container = _container(s, d)
    container.read(s, path).createOrReplaceTempView("gs_decode_blocks")
    axes = ", ".join(map(str, spec.horizontal))
    got = s.sql(f"SELECT c.* FROM (SELECT struct(*) AS block FROM gs_decode_blocks) b, LATERAL gs_decode(b.block, array({axes}), {spec.time_axis}) c")
    both = c.select(*AXES, "value").join(got.select(*AXES, F.col("value").alias("got")), list(AXES))
    off = F.col("value").isNull() != F.col("got").isNull()
    return both.agg(F.count(F.lit(1)).alias("n"), F.count("got").alias("n_valid"), F.count_if(off | (F.abs(F.col("got") - F.col("value")) > 0.01 + 2e-6)).alias("far"))


@query("fmt:s n:l n_valid:l total:d", cte("qdt_atm") + "SELECT fmt, count(*) AS n, count(value) AS n_valid, sum(CAST(round(value*1e6) AS BIGINT))/1e6 AS total FROM cells, (VALUES ('parquet'),('orc'),('csv'),('json')) t(fmt) GROUP BY fmt")
def file_formats(s, d):
    """Cells written and read in each of the file formats."""
    import uuid

    from gridsqueeze.sources import tables

    def one(fmt):
        path = f"{_shared(s)}/cells-{fmt}-{uuid.uuid4().hex}"
        tables.write_cells(fixture(s, d, "qdt_atm"), path, fmt)
        return tables.read_cells(s, path, fmt).agg(F.lit(fmt).alias("fmt"), F.count(F.lit(1)).alias("n"), F.count("value").alias("n_valid"), (F.sum(F.round(F.col("value") * 1e6).cast("long")) / 1e6).alias("total"))

    return reduce(lambda a, b: a.unionByName(b), map(one, tables.FORMATS))


@query("tile:l", cte("trade_ssh") + "SELECT (i0//5)*15+(i1//5)*3+(i2//24) AS tile FROM cells GROUP BY 1 HAVING count(value)>0")
def drop_empty(s, d):
    return codec.drop_empty(codec.tile_cells(fixture(s, d, "trade_ssh"), SPECS["trade_ssh"], (5, 5, 24))).select("tile")


@query("n:l near:b", "SELECT count(DISTINCT l_partkey) AS n, true AS near FROM lineitem")
def agg_approx_distinct(s, d):
    """The approximate count lies within four of its standard errors of 1 % of the exact one."""
    g = table(s, d, "lineitem", "l_partkey").agg(F.countDistinct("l_partkey").alias("n"), F.approx_count_distinct("l_partkey", 0.01).alias("about"))
    return g.select("n", (F.abs(F.col("about") / F.col("n") - 1) <= 0.04).alias("near"))
