"""Queries for the operators around the methods: scans, joins, aggregates, windows, sets, functions, streams."""

from __future__ import annotations

from pyspark.sql import functions as F
from pyspark.sql.window import Window

from gridsqueeze.fixture_sql import cells as c_sql
from gridsqueeze.functions import sqlfns
from gridsqueeze.operators import cells as grid
from gridsqueeze.operators.cells import SPECS, fixture, month_index, quarter_index, table
from gridsqueeze.plans import codec
from gridsqueeze.queries import _LAGB, _T, CELL, VM, _bins, _pred, _shared, cte
from gridsqueeze.registry import ORACLES, QUERIES, query
from gridsqueeze.streaming import online

DENSE = "i0:l i1:l i2:l value:d"


@query("l_quantity:d n:l", "SELECT l_quantity, count(*) AS n FROM lineitem WHERE l_quantity>=25 GROUP BY l_quantity")
def scan_prune(s, d):
    return table(s, d, "lineitem", "l_quantity").where("l_quantity >= 25").groupBy("l_quantity").agg(F.count(F.lit(1)).alias("n"))


@query("q:l a:l b:l m:l qt:l n:l", "SELECT CAST(l_quantity AS INT)-1 AS q, CAST(round(100*l_discount) AS INT) AS a, CAST(round(100*l_tax) AS INT) AS b, (year(l_shipdate)-1995)*12+month(l_shipdate)-1 AS m, (year(l_shipdate)-1995)*4+quarter(l_shipdate)-1 AS qt, count(*) AS n FROM lineitem GROUP BY 1,2,3,4,5")
def grid_index(s, d):
    t = table(s, d, "lineitem", "l_quantity", "l_discount", "l_tax", "l_shipdate")
    return t.groupBy((F.col("l_quantity").cast("int") - 1).alias("q"), F.round(F.col("l_discount") * 100).cast("int").alias("a"), F.round(F.col("l_tax") * 100).cast("int").alias("b"), month_index(F.col("l_shipdate")).alias("m"), quarter_index(F.col("l_shipdate")).alias("qt")).agg(F.count(F.lit(1)).alias("n"))


@query(VM, cte("qdt_atm") + "SELECT * FROM cells WHERE i0 BETWEEN 10 AND 12 AND i1=3")
def slab_filter(s, d):
    return fixture(s, d, "qdt_atm").where("i0 BETWEEN 10 AND 12 AND i1 = 3")


# ---- joins ----


@query("i0:l i1:l i2:l n:l", "SELECT c_nationkey AS i0, s_nationkey AS i1, (year(l_shipdate)-1995)*12+month(l_shipdate)-1 AS i2, count(*) AS n FROM lineitem JOIN orders ON l_orderkey=o_orderkey JOIN customer ON o_custkey=c_custkey JOIN supplier ON l_suppkey=s_suppkey GROUP BY 1,2,3")
def join_star(s, d):
    return grid.trade(s, d, [F.col("c_nationkey").alias("i0"), F.col("s_nationkey").alias("i1"), month_index(F.col("l_shipdate")).alias("i2")])


@query("r:s n:s same:b", "SELECT r_name AS r, n_name AS n, r_regionkey=n_regionkey AS same FROM region, nation")
def join_cross(s, d):
    return table(s, d, "nation", "n_name", "n_regionkey").crossJoin(F.broadcast(table(s, d, "region", "r_name", "r_regionkey"))).select(F.col("r_name").alias("r"), F.col("n_name").alias("n"), (F.col("r_regionkey") == F.col("n_regionkey")).alias("same"))


@query("w:l n:l total:d", cte("qdt_atm") + "SELECT w.range AS w, count(value) AS n, sum(CAST(round(value*1e6) AS BIGINT))/1e6 AS total FROM cells, range(11) w WHERE i0 BETWEEN w.range*4 AND w.range*4+7 GROUP BY w.range")
def join_range(s, d):
    """Cells to overlapping windows, as an equi-join on exploded window numbers."""
    lo, hi = F.greatest(F.lit(0), F.ceil((F.col("i0") - 7) / 4)), F.least(F.lit(10), F.floor(F.col("i0") / 4))
    c = fixture(s, d, "qdt_atm").withColumn("w", F.explode(F.when(lo <= hi, F.sequence(lo.cast("int"), hi.cast("int"))).otherwise(F.array().cast("array<int>"))))
    return c.groupBy("w").agg(F.count("value").alias("n"), (F.sum(F.round(F.col("value") * 1e6).cast("long")) / 1e6).alias("total"))


@query("e1:l e2:l", "SELECT a.event_id AS e1, b.event_id AS e2 FROM events a JOIN events b ON a.user_id=b.user_id AND a.event_type='click' AND b.event_type='purchase' AND b.ts>=a.ts-INTERVAL 1 HOUR AND b.ts<=a.ts+INTERVAL 1 HOUR")
def join_interval(s, d):
    e = online.batch_events(s, d)
    return online.pair(e.where("event_type = 'click'"), e.where("event_type = 'purchase'"))


@query(CELL, cte("qdt_atm") + "SELECT i0, i1, i2 FROM cells WHERE (i1, i2) IN (SELECT i1, i2 FROM cells WHERE i0=0 AND value>1.0)")
def join_semi(s, d):
    c = fixture(s, d, "qdt_atm")
    return c.join(c.where("i0 = 0 AND value > 1.0").select("i1", "i2"), ["i1", "i2"], "left_semi")


@query(CELL, cte("trade_ssh") + "SELECT i0, i1, i2 FROM cells WHERE value IS NULL AND i0%5<>i1%5")
def join_anti(s, d):
    """Grid points that no row of the star join reaches, structural gaps aside."""
    g = grid.trade(s, d, [F.col("c_nationkey").alias("i0"), F.col("s_nationkey").alias("i1"), month_index(F.col("l_shipdate")).alias("i2")])
    r = lambda n, a: s.range(n).select(F.col("id").cast("int").alias(a))
    full = r(25, "i0").crossJoin(F.broadcast(r(25, "i1"))).crossJoin(F.broadcast(r(72, "i2"))).where("i0 % 5 <> i1 % 5")
    return full.join(g, ["i0", "i1", "i2"], "left_anti")


@query("i1:l i2:l a:d b:d", cte("qdt_atm") + "SELECT coalesce(x.i1,y.i1) AS i1, coalesce(x.i2,y.i2) AS i2, x.value AS a, y.value AS b FROM (SELECT * FROM cells WHERE i0=5 AND i1<8) x FULL OUTER JOIN (SELECT * FROM cells WHERE i0=6 AND i1>3) y ON x.i1=y.i1 AND x.i2=y.i2")
def join_full(s, d):
    c = fixture(s, d, "qdt_atm")
    x, y = c.where("i0 = 5 AND i1 < 8").select("i1", "i2", F.col("value").alias("a")), c.where("i0 = 6 AND i1 > 3").select("i1", "i2", F.col("value").alias("b"))
    return x.join(y, ["i1", "i2"], "full_outer")


@query("i0:l i1:l i2:l d1:d d2:d", cte("qdt_atm") + "SELECT c.i0, c.i1, c.i2, p.value AS d1, q.value AS d2 FROM cells c LEFT JOIN cells p ON p.i0=c.i0-1 AND p.i1=c.i1 AND p.i2=c.i2 LEFT JOIN cells q ON q.i0=c.i0+1 AND q.i1=c.i1 AND q.i2=c.i2")
def join_self(s, d):
    c = fixture(s, d, "qdt_atm")
    at = lambda off, name: c.select((F.col("i0") - off).alias("i0"), "i1", "i2", F.col("value").alias(name))
    return c.join(at(-1, "d1"), ["i0", "i1", "i2"], "left").join(at(1, "d2"), ["i0", "i1", "i2"], "left")


# ---- aggregates ----


@query("i0:l n:l total:d", cte("trade_ssh") + "SELECT i0, count(value) AS n, sum(CAST(round(value*1e6) AS BIGINT))/1e6 AS total FROM cells GROUP BY i0")
def agg_cells(s, d):
    return fixture(s, d, "trade_ssh").groupBy("i0").agg(F.count("value").alias("n"), (F.sum(F.round(F.col("value") * 1e6).cast("long")) / 1e6).alias("total"))


@query("i1:l m:d sd:d vp:d cv:d co:d", cte("qdt_atm") + "SELECT i1, avg(value) AS m, stddev_pop(value) AS sd, var_pop(value) AS vp, covar_pop(value, i0) AS cv, corr(value, i0) AS co FROM cells WHERE value IS NOT NULL GROUP BY i1")
def agg_moments(s, d):
    c = fixture(s, d, "qdt_atm").where("value is not null").withColumn("x", F.col("i0").cast("double"))
    return c.groupBy("i1").agg(F.avg("value").alias("m"), F.stddev_pop("value").alias("sd"), F.var_pop("value").alias("vp"), F.covar_pop("value", "x").alias("cv"), F.corr("value", "x").alias("co"))


@query("i0:l place:l top:d", cte("trade_ssh") + "SELECT i0, arg_max(i1*72+i2, (value, -(i1*72+i2))) AS place, max(value) AS top FROM cells WHERE value IS NOT NULL GROUP BY i0")
def agg_maxby(s, d):
    c = fixture(s, d, "trade_ssh").where("value is not null").withColumn("p", F.col("i1") * 72 + F.col("i2"))
    return c.groupBy("i0").agg(F.max_by("p", F.struct("value", -F.col("p"))).alias("place"), F.max("value").alias("top"))


@query("symbols:l", _T + f", {_LAGB} SELECT count(DISTINCT bin) AS symbols FROM bins")
def agg_distinct(s, d):
    return _bins(s, d).agg(F.countDistinct("bin").alias("symbols"))


@query("i1:l q50:d q90:d", cte("qdt_atm") + "SELECT i1, quantile_cont(value, 0.5) AS q50, quantile_cont(value, 0.9) AS q90 FROM cells WHERE value IS NOT NULL GROUP BY i1")
def agg_quantile(s, d):
    return fixture(s, d, "qdt_atm").where("value is not null").groupBy("i1").agg(F.percentile("value", F.lit(0.5)).alias("q50"), F.percentile("value", F.lit(0.9)).alias("q90"))


for _k in ("rollup", "cube"):
    query("i0:l mask:l g:l n:l", cte("trade_ssh") + f"SELECT coalesce(i0,-9) AS i0, coalesce(mask,-9) AS mask, grouping(i0)*2+grouping(mask) AS g, count(*) AS n FROM cells GROUP BY {_k}(i0, mask)", name=f"agg_{_k}")(lambda s, d, k=_k: getattr(fixture(s, d, "trade_ssh"), k)("i0", "mask").agg(F.grouping_id().alias("g"), F.count(F.lit(1)).alias("n")).na.fill(-9, ["i0", "mask"]))

# ---- windows, sorts, sets ----


@query("i0:l i1:l i2:l off:l", _T + f", {_LAGB} SELECT i0, i1, i2, coalesce(sum(len) OVER (PARTITION BY i0, i1 ORDER BY i2 ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS off FROM (SELECT *, 1+2*least(abs(bin), 15) AS len FROM bins)")
def bit_offsets(s, d):
    w = Window.partitionBy("i0", "i1").orderBy("i2").rowsBetween(Window.unboundedPreceding, -1)
    b = _bins(s, d).withColumn("len", 1 + 2 * F.least(F.abs("bin"), F.lit(15)))
    return b.withColumn("off", F.coalesce(F.sum("len").over(w), F.lit(0)))


@query("i0:l rn:l rk:l dr:l nt:l", "SELECT i0, row_number() OVER w AS rn, rank() OVER (ORDER BY n DESC) AS rk, dense_rank() OVER (ORDER BY n DESC) AS dr, ntile(4) OVER w AS nt FROM (SELECT c_nationkey AS i0, count(*) AS n FROM customer GROUP BY c_nationkey) WINDOW w AS (ORDER BY n DESC, i0)")
def win_rank(s, d):
    c = table(s, d, "customer", "c_nationkey").groupBy(F.col("c_nationkey").alias("i0")).agg(F.count(F.lit(1)).alias("n"))
    one = Window.partitionBy(F.lit(0))
    return c.select("i0", F.row_number().over(one.orderBy(F.desc("n"), "i0")).alias("rn"), F.rank().over(one.orderBy(F.desc("n"))).alias("rk"), F.dense_rank().over(one.orderBy(F.desc("n"))).alias("dr"), F.ntile(4).over(one.orderBy(F.desc("n"), "i0")).alias("nt"))


@query("i0:l mask:l share:d", cte("trade_ssh") + "SELECT i0, mask, n/sum(n) OVER (PARTITION BY i0) AS share FROM (SELECT i0, mask, count(*) AS n FROM cells GROUP BY i0, mask)")
def win_share(s, d):
    g = fixture(s, d, "trade_ssh").groupBy("i0", "mask").agg(F.count(F.lit(1)).alias("n"))
    return g.withColumn("share", F.col("n") / F.sum("n").over(Window.partitionBy("i0")))


@query("start:l event_type:s n:l total:l", "SELECT epoch_us(date_trunc('hour', ts))//1000000 AS start, event_type, count(*) AS n, sum(CAST(round(value*1e6) AS BIGINT)) AS total FROM events GROUP BY 1, 2")
def win_tumbling(s, d):
    return online.snapshots(online.batch_events(s, d)).withColumn("start", F.unix_timestamp("window.start"))


@query("start:l event_type:s n:l total:l", "SELECT epoch_us(date_trunc('hour', ts))//1000000-3600*o.range AS start, event_type, count(*) AS n, sum(CAST(round(value*1e6) AS BIGINT)) AS total FROM events, range(6) o GROUP BY 1, 2")
def win_sliding(s, d):
    return online.smooth(online.batch_events(s, d)).withColumn("start", F.unix_timestamp("window.start"))


@query("user_id:l start:l n:l", "SELECT user_id, min(t)//1000000 AS start, count(*) AS n FROM (SELECT user_id, t, sum(new) OVER (PARTITION BY user_id ORDER BY t ROWS UNBOUNDED PRECEDING) AS g FROM (SELECT user_id, epoch_us(ts) AS t, CASE WHEN epoch_us(ts)-lag(epoch_us(ts)) OVER (PARTITION BY user_id ORDER BY ts)<1800000000 THEN 0 ELSE 1 END AS new FROM events)) GROUP BY user_id, g")
def win_session(s, d):
    return online.sessions(online.batch_events(s, d)).withColumn("start", F.unix_timestamp("session_window.start"))


@query("p:s c:l", "SELECT o_orderpriority AS p, count(*) AS c FROM orders GROUP BY 1 ORDER BY c DESC, p LIMIT 3")
def topk_plans(s, d):
    return table(s, d, "orders", "o_orderpriority").groupBy(F.col("o_orderpriority").alias("p")).agg(F.count(F.lit(1)).alias("c")).orderBy(F.desc("c"), "p").limit(3)


@query("i0:l i1:l i2:l value:d", cte("trade_ssh") + "SELECT i0, i1, i2, value FROM cells WHERE value IS NOT NULL ORDER BY value DESC, i0, i1, i2 LIMIT 10")
def topk_freq(s, d):
    return fixture(s, d, "trade_ssh").where("value is not null").orderBy(F.desc("value"), "i0", "i1", "i2").limit(10)


@query("tile:l first:d last:d", cte("qdt_atm") + "SELECT i0//10 AS tile, arg_min(value, (i0, i1, i2)) AS first, arg_max(value, (i0, i1, i2)) AS last FROM cells WHERE value IS NOT NULL GROUP BY i0//10")
def emit_order(s, d):
    """Valid values of a tile in row-major order: the first and the last of it."""
    spec = SPECS["qdt_atm"]
    t = codec.tile_cells(fixture(s, d, "qdt_atm"), spec, (10, 11, 9))
    ok = F.transform(F.filter(F.arrays_zip("vals", "valid"), lambda x: x["valid"]), lambda x: x["vals"])
    return t.select("tile", F.round(F.element_at(ok, 1).cast("double"), 4).alias("first"), F.round(F.element_at(ok, -1).cast("double"), 4).alias("last"))


ORACLES["emit_order"] = ORACLES["emit_order"].replace("CAST(first AS DOUBLE)", "CAST(round(CAST(CAST(first AS FLOAT) AS DOUBLE), 4) AS DOUBLE)").replace("CAST(last AS DOUBLE)", "CAST(round(CAST(CAST(last AS FLOAT) AS DOUBLE), 4) AS DOUBLE)")

_SET = "a AS (SELECT i0, i1, i2 FROM cells WHERE value IS NOT NULL AND i2%12<6), b AS (SELECT i0, i1, i2 FROM cells WHERE value IS NOT NULL AND i2%4=0)"


def _ab(s, d):
    c = fixture(s, d, "trade_ssh").where("value is not null").select("i0", "i1", "i2")
    return c.where("i2 % 12 < 6"), c.where("i2 % 4 = 0")


for _k, _sql, _f in (("union", "SELECT * FROM a UNION ALL SELECT * FROM b", lambda a, b: a.unionByName(b)), ("intersect", "SELECT * FROM a INTERSECT SELECT * FROM b", lambda a, b: a.intersect(b)), ("except", "SELECT * FROM a EXCEPT ALL SELECT * FROM b", lambda a, b: a.exceptAll(b)), ("distinct", "SELECT DISTINCT i0, i1, 0 AS i2 FROM a", lambda a, b: a.select("i0", "i1", F.lit(0).alias("i2")).dropDuplicates())):
    query(CELL, cte("trade_ssh") + f", {_SET} {_sql}", name=f"set_{_k}")(lambda s, d, f=_f: f(*_ab(s, d)))

# ---- functions ----

@query("i0:l i1:l i2:l a:d b:d c:d e:d f:d g:d h:d i:d", cte("qdt_price") + ", x AS (SELECT i0, i1, i2, (value-53000)/1000 AS v FROM cells WHERE value IS NOT NULL) SELECT i0, i1, i2, floor(v) AS a, abs(v) AS b, sqrt(abs(v)) AS c, log2(1+abs(v)) AS e, ln(1+abs(v)) AS f, sin(v)+cos(v) AS g, sign(v) AS h, ((i0-50)%7+7)%7+greatest(v,1.0)+least(v,-1.0) AS i FROM x")
def fn_math(s, d):
    """Functions of the mean price of a cell, in thousands from the middle."""
    v = F.col("v")
    x = fixture(s, d, "qdt_price").where("value IS NOT NULL").withColumn("v", (F.col("value") - 53000) / 1000)
    return x.select("i0", "i1", "i2", F.floor(v).alias("a"), F.abs(v).alias("b"), F.sqrt(F.abs(v)).alias("c"), F.log2(1 + F.abs(v)).alias("e"), F.log1p(F.abs(v)).alias("f"), (F.sin(v) + F.cos(v)).alias("g"), F.signum(v).alias("h"), (F.pmod(F.col("i0") - 50, F.lit(7)) + F.greatest(v, F.lit(1.0)) + F.least(v, F.lit(-1.0))).alias("i"))


@query("k:l n:l a:l b:l c:l e:s", "SELECT k, count(*) AS n, (k<<3)|(k>>1) AS a, bit_count(k) AS b, xor(k,21)&63 AS c, printf('%X', k) AS e FROM (SELECT ((CAST(l_quantity AS BIGINT)-1)<<8)|(CAST(round(100*l_discount) AS BIGINT)<<4)|CAST(round(100*l_tax) AS BIGINT) AS k FROM lineitem) GROUP BY k")
def fn_bits(s, d):
    """Grid indices of lines packed into one number, and its bits."""
    cents = lambda c: F.round(F.col(c) * 100).cast("long")
    k = F.col("k")
    packed = F.shiftleft(F.col("l_quantity").cast("long") - 1, 8).bitwiseOR(F.shiftleft(cents("l_discount"), 4)).bitwiseOR(cents("l_tax"))
    cells = table(s, d, "lineitem", "l_quantity", "l_discount", "l_tax").groupBy(packed.alias("k")).agg(F.count(F.lit(1)).alias("n"))
    return cells.select("k", "n", F.shiftleft(k, 3).bitwiseOR(F.shiftright(k, 1)).alias("a"), F.bit_count(k).alias("b"), k.bitwiseXOR(F.lit(21)).bitwiseAND(F.lit(63)).alias("c"), F.hex(k).alias("e"))


@query("m:l y:l q:l n:l", "SELECT epoch_us(date_trunc('month', o_orderdate))//1000000 AS m, year(o_orderdate) AS y, quarter(o_orderdate) AS q, count(*) AS n FROM orders GROUP BY 1,2,3")
def fn_date(s, d):
    o = F.col("o_orderdate")
    return table(s, d, "orders", "o_orderdate").groupBy(F.unix_timestamp(F.date_trunc("month", o.cast("timestamp"))).alias("m"), F.year(o).alias("y"), F.quarter(o).alias("q")).agg(F.count(F.lit(1)).alias("n"))


@query("brand:l label:s n:l", "SELECT CAST(regexp_extract(p_brand, '(\\d+)', 1) AS INT) AS brand, lpad(regexp_extract(p_brand, '(\\d+)', 1), 3, '0') || '&' || substr(p_brand, 1, 5) AS label, count(*) AS n FROM part GROUP BY 1, 2")
def fn_string(s, d):
    b = F.regexp_extract("p_brand", r"(\d+)", 1)
    return table(s, d, "part", "p_brand").groupBy(b.cast("int").alias("brand"), F.concat_ws("&", F.lpad(b, 3, "0"), F.substring("p_brand", 1, 5)).alias("label")).agg(F.count(F.lit(1)).alias("n"))


@query("vec_id:l dot:d n_pos:l third:d", "SELECT vec_id, list_sum(list_transform(embedding, lambda x: CAST(x AS DOUBLE)*x)) AS dot, len(list_filter(embedding, lambda x: x>0)) AS n_pos, embedding[3] AS third FROM embeddings")
def fn_array(s, d):
    e = table(s, d, "embeddings", "vec_id", "embedding")
    return e.select("vec_id", F.aggregate("embedding", F.lit(0.0), lambda u, v: u + v.cast("double") * v.cast("double")).alias("dot"), F.size(F.filter("embedding", lambda x: x > 0)).alias("n_pos"), F.element_at("embedding", 3).alias("third"))


ORACLES["fn_array"] = ORACLES["fn_array"].replace("floor(CAST(dot AS DOUBLE)*1e6+0.5)/1e6", "round(CAST(dot AS DOUBLE), 5)")
QUERIES["fn_array"] = lambda s, d, f=QUERIES["fn_array"]: f(s, d).withColumn("dot", F.round("dot", 5))


@query("flag:s k:l twice:l big:l", "SELECT flag, k, 2*n AS twice, CASE WHEN 50*n>sum(n) OVER (PARTITION BY flag) THEN n ELSE -1 END AS big FROM (SELECT l_returnflag AS flag, CAST(l_quantity AS BIGINT) AS k, count(*) AS n FROM lineitem GROUP BY 1, 2)")
def fn_map(s, d):
    """Per return flag a map of counts by quantity: doubled, and without those up to a fiftieth of the flag's lines."""
    n = table(s, d, "lineitem", "l_returnflag", "l_quantity").groupBy(F.col("l_returnflag").alias("flag"), F.col("l_quantity").cast("long").alias("k")).agg(F.count(F.lit(1)).alias("n"))
    held = n.groupBy("flag").agg(F.collect_list(F.struct("k", "n")).alias("c"), F.sum("n").alias("total"))  # at most 50 quantities
    held = held.select("flag", "total", F.map_from_arrays(F.col("c.k"), F.col("c.n")).alias("m"))
    rows = held.select("flag", F.explode(F.transform_values("m", lambda k, v: v * 2)).alias("k", "twice"), F.map_filter("m", lambda k, v: v * 50 > F.col("total")).alias("f"))
    return rows.select("flag", "k", "twice", F.coalesce(F.try_element_at("f", F.col("k")), F.lit(-1)).alias("big"))


@query("k:l n:l", "SELECT CAST(json_extract_string(props, '$.k') AS BIGINT) AS k, count(*) AS n FROM events GROUP BY 1")
def fn_json(s, d):
    return table(s, d, "events", "props").groupBy(F.get_json_object("props", "$.k").cast("long").alias("k")).agg(F.count(F.lit(1)).alias("n"))


@query("buckets:l n:l")
def fn_hash(s, d):
    t = table(s, d, "part", "p_partkey").select(F.pmod(F.xxhash64("p_partkey"), F.lit(16)).alias("b"), F.crc32(F.col("p_partkey").cast("string").cast("binary")).alias("c"))
    return t.agg(F.countDistinct("b").alias("buckets"), F.count("c").alias("n"))


# ---- SQL functions ----


@query("bits:l entropy:d b:l", _T + f", {_LAGB}, h AS (SELECT bin, count(*) AS n FROM bins GROUP BY bin) SELECT (SELECT max(bits) FROM (WITH RECURSIVE hf(w, bits) AS (SELECT list_sort(list(CAST(n AS BIGINT))), CAST(0 AS BIGINT) FROM h UNION ALL SELECT list_sort(list_append(w[3:], w[1]+w[2])), bits+w[1]+w[2] FROM hf WHERE len(w)>1) SELECT bits FROM hf)) AS bits, (SELECT sum(-n*log2(n/t)) FROM (SELECT n, sum(n) OVER () AS t FROM h)) AS entropy, 3 AS b")
def fn_sql_aggregates(s, d):
    sqlfns.register(s)
    _bins(s, d).createOrReplaceTempView("gs_bins")
    return s.sql("SELECT gs_huffman_bits(bin) AS bits, gs_entropy(bin) AS entropy, gs_bin(0.3D, 0.05D) AS b FROM gs_bins")


@query("i0:l i1:l i2:l nibble:l pred:d", cte("trade_ssh") + _pred("i2", 1, (0, 1, 2, 3)))
def fn_sql_predict(s, d):
    """gs_predict on a field: every second month from the months around it."""
    sqlfns.register(s)
    grid.predict_pass(fixture(s, d, "trade_ssh"), 2, 1).drop("pred").createOrReplaceTempView("gs_refs")
    return s.sql("SELECT i0, i1, i2, nibble, gs_predict(d0, d1, d2, d3, nibble) AS pred FROM gs_refs")


_SIDES = "SELECT count(DISTINCT l_quantity) AS q, count(DISTINCT round(l_discount*100)) AS a, count(DISTINCT round(l_tax*100)) AS b, max((year(l_shipdate)-1995)*12+month(l_shipdate))-min((year(l_shipdate)-1995)*12+month(l_shipdate))+1 AS months FROM lineitem"


@query("cells:l plans:l passes:l", f"SELECT q*a*b AS cells, 2*2*(CASE WHEN months>=24 THEN 2 ELSE 1 END)*factorial(CAST(n AS INT))*pow(2, n-1) AS plans, (SELECT count(*) FROM range(31) t WHERE (1<<t.range)<q)+(SELECT count(*) FROM range(31) t WHERE (1<<t.range)<a)+(SELECT count(*) FROM range(31) t WHERE (1<<t.range)<b) AS passes FROM (SELECT *, CASE WHEN q>1 THEN 1 ELSE 0 END+CASE WHEN a>1 THEN 1 ELSE 0 END+CASE WHEN b>1 THEN 1 ELSE 0 END AS n FROM ({_SIDES}))")
def fn_sql_tables(s, d):
    """Plans and passes of the grid that the lines span: sides and months are counted, and the table functions take them as they come."""
    sqlfns.register(s)
    table(s, d, "lineitem", "l_quantity", "l_discount", "l_tax", "l_shipdate").createOrReplaceTempView("gs_lines")
    s.sql(f"SELECT array(CAST(q AS INT), CAST(a AS INT), CAST(b AS INT)) AS shape, CAST(months AS INT) AS months FROM ({_SIDES.replace('FROM lineitem', 'FROM gs_lines')})").createOrReplaceTempView("gs_sides")
    plans = "SELECT count(*) AS plans FROM gs_sides g, LATERAL gs_plans(size(filter(g.shape, x -> x > 1)), CASE WHEN g.months >= 24 THEN 12 ELSE 0 END)"
    passes = "SELECT max(g.shape[0] * g.shape[1] * g.shape[2]) AS cells, count(*) AS passes FROM gs_sides g, LATERAL gs_passes(g.shape)"
    return s.sql(f"SELECT cells, plans, passes FROM ({plans}) CROSS JOIN ({passes})")


# ---- streams, replayed to the end ----


def _replay(s, d, build, mode: str = "complete"):
    """The result of a streaming query over the events table, run once to its end.

    The stream's files and its result are in the shared folder.
    """
    import uuid

    base = f"{_shared(s)}/stream-{uuid.uuid4().hex}"
    online.batch_events(s, d).withColumn("ts", F.col("ts").cast("timestamp_ntz")).repartitionByRange(4, "ts").write.parquet(f"{base}/in")
    out = f"{base}/out"

    def keep(batch, n):
        batch.write.mode("overwrite").parquet(out)

    q = build(online.read_events(s, f"{base}/in")).writeStream.outputMode(mode).option("checkpointLocation", f"{base}/state").trigger(availableNow=True).foreachBatch(keep).start()
    q.awaitTermination()
    return s.read.parquet(out)


@query("event_type:s phase:l n:l total:l", "SELECT event_type, (epoch_us(ts)//3600000000)%24 AS phase, count(*) AS n, sum(CAST(round(value*1e6) AS BIGINT)) AS total FROM events GROUP BY 1, 2")
def stream_template(s, d):
    return _replay(s, d, online.template)


@query("start:l event_type:s n:l total:l", "SELECT epoch_us(date_trunc('hour', ts))//1000000 AS start, event_type, count(*) AS n, sum(CAST(round(value*1e6) AS BIGINT)) AS total FROM events GROUP BY 1, 2")
def stream_snapshots(s, d):
    return _replay(s, d, online.snapshots).withColumn("start", F.unix_timestamp("window.start"))


_CLOSED = "SELECT (epoch_us(date_trunc('hour', ts))//3600000000)%720 AS i0, event_type, count(*) AS n FROM events WHERE date_trunc('hour', ts) + INTERVAL 1 HOUR <= (SELECT max(ts) - INTERVAL 2 HOUR FROM events) GROUP BY 1, 2"


@query("i0:l event_type:s n:l near:b", f"SELECT i0, event_type, sum(n) AS n, true AS near FROM ({_CLOSED}) GROUP BY i0, event_type")
def stream_encode(s, d):
    """Every closed window's cell out of the blocks that the stream wrote: which there are, their counts, and whether the mean is within the bound."""
    import uuid

    from gridsqueeze.model import GridSpec, Plan
    from gridsqueeze.sources import container

    base, eb = f"{_shared(s)}/online-{uuid.uuid4().hex}", 0.01
    spec = GridSpec(("hour", "type"), (720, 5), ("time", "lat"))
    events = online.batch_events(s, d)
    types = [r[0] for r in events.select("event_type").distinct().orderBy("event_type").collect()]  # a dimension of as many rows as the grid has columns
    events.withColumn("ts", F.col("ts").cast("timestamp_ntz")).coalesce(1).write.parquet(f"{base}/in")
    q = online.snapshots(online.read_events(s, f"{base}/in")).writeStream.outputMode("append").option("checkpointLocation", f"{base}/state").trigger(availableNow=True).foreachBatch(online.encode_batch(spec, Plan.natural(2), eb, f"{base}/out", types)).start()
    q.awaitTermination()
    blocks = container.read(s, f"{base}/out/batch=*")
    got = codec.untile(codec.decompress(blocks, spec), 2).where(F.col("value") < 1e30)
    got = got.select("i0", F.element_at(F.lit(types), F.col("i1") + 1).alias("event_type"), "value")
    hour = F.pmod(F.floor(F.unix_timestamp("window.start") / 3600), F.lit(720)).cast("int")
    true = online.snapshots(events).groupBy(hour.alias("i0"), "event_type").agg(F.sum("n").alias("n"), (F.sum("total") / F.sum("n") / 1e6).alias("mean"))
    return got.join(true, ["i0", "event_type"], "left").select("i0", "event_type", "n", (F.abs(F.col("value") - F.col("mean")) <= eb + 1e-4).alias("near"))
