"""Compression and decompression of tiles as Spark stages.

Cells become tiles with one shuffle; tiles become blocks, and blocks become tiles again, in
narrow Arrow stages. A production source delivers tiles directly and shuffles nothing. The
positions' classes and the Huffman trees are per tile, so no step waits for the whole field.
"""

from __future__ import annotations

import time
from collections.abc import Iterator, Mapping, Sequence

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from gridsqueeze.functions import entropy, tilecodec
from gridsqueeze.functions.tilecodec import SENTINEL, ClassMap
from gridsqueeze.model import AXES, BLOCK, GridSpec, Plan

#: Cells of the largest tile: a worker holds a few copies of it.
MAX_TILE = 1 << 21


def tile_cells(cells: DataFrame, spec: GridSpec, tile: Sequence[int] | None = None) -> DataFrame:
    """Tiles (field_id, tile, origin, shape, vals, valid) of a dense grid of cells; tile None: the field is one tile.

    The one shuffle of compression: a tile's cells are gathered and put in row-major order.
    """
    side = [min(n, t) for n, t in zip(spec.shape, tile or spec.shape, strict=True)]
    if int(np.prod(side)) > MAX_TILE:
        raise ValueError(f"a tile of {side} is larger than {MAX_TILE} cells; give a smaller tile")
    count = [-(-n // s) for n, s in zip(spec.shape, side, strict=True)]
    ids: Column = F.lit(0)
    offset: Column = F.lit(0)
    for a in range(spec.n):
        c = F.col(AXES[a])
        ids = ids * count[a] + F.floor(c / side[a])
        extent = F.least(F.lit(side[a]), F.lit(spec.shape[a]) - F.floor(c / side[a]) * side[a])
        offset = offset * extent + c % side[a]
    rows = cells.select("field_id", ids.cast("int").alias("tile"), F.struct(offset.cast("int").alias("o"), F.coalesce(F.col("value"), F.lit(0.0)).cast("float").alias("v"), (F.col("mask") != 0).alias("m")).alias("c"))
    got = rows.groupBy("field_id", "tile").agg(F.array_sort(F.collect_list("c")).alias("c"))
    origin, shape, rest = [], [], F.col("tile")
    for a in range(spec.n - 1, -1, -1):
        o = (rest % count[a]) * side[a] if a else rest * side[a]
        origin.insert(0, o.cast("int"))
        shape.insert(0, F.least(F.lit(side[a]), F.lit(spec.shape[a]) - o).cast("int"))
        rest = F.floor(rest / count[a])
    return got.select("field_id", "tile", F.array(*origin).alias("origin"), F.array(*shape).alias("shape"), F.col("c.v").alias("vals"), F.col("c.m").alias("valid"))


def tile_side(spec: GridSpec, most: int = MAX_TILE // 4) -> list[int]:
    """Sides of tiles of at most `most` cells: the longest axis other than time is halved until they fit, time only when the others are 1."""
    side = list(spec.shape)
    while int(np.prod(side)) > most:
        cut = max(range(spec.n), key=lambda a: (a != spec.time_axis and side[a] > 1, side[a]))
        side[cut] = -(-side[cut] // 2)
    return side


def tile_sparse(rows: DataFrame, spec: GridSpec, tile: Sequence[int] | None = None) -> DataFrame:
    """The tiles that tile_cells makes of a dense grid, from its valid cells alone: only these are shuffled, the rest is filled in the tile.

    Every tile of a field that has a row is there, also those without one. A cell that occurs twice raises.
    """
    side = [min(n, t) for n, t in zip(spec.shape, tile or tile_side(spec), strict=True)]
    if int(np.prod(side)) > MAX_TILE:
        raise ValueError(f"a tile of {side} is larger than {MAX_TILE} cells; give a smaller tile")
    count = [-(-n // s) for n, s in zip(spec.shape, side, strict=True)]
    ids: Column = F.lit(0)
    offset: Column = F.lit(0)
    for a in range(spec.n):
        c = F.col(AXES[a])
        ids = ids * count[a] + F.floor(c / side[a])
        offset = offset * F.least(F.lit(side[a]), F.lit(spec.shape[a]) - F.floor(c / side[a]) * side[a]) + c % side[a]
    held = rows.where("mask <> 0").select("field_id", ids.cast("int").alias("tile"), offset.cast("int").alias("o"), F.col("value").cast("float").alias("v"))
    held = held.groupBy("field_id", "tile").agg(F.collect_list(F.struct("o", "v")).alias("c")).select("field_id", "tile", F.col("c.o").alias("o"), F.col("c.v").alias("v"))
    every = rows.select("field_id").distinct().crossJoin(rows.sparkSession.range(int(np.prod(count))).select(F.col("id").cast("int").alias("tile")))

    def fill(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for r in range(len(b)):
                at = np.unravel_index(b.column("tile")[r].as_py(), count)
                origin = [int(i) * s for i, s in zip(at, side, strict=True)]
                shape = [min(s, n - o) for s, n, o in zip(side, spec.shape, origin, strict=True)]
                vals, valid = np.zeros(int(np.prod(shape)), np.float32), np.zeros(int(np.prod(shape)), bool)
                if b.column("o")[r].is_valid:
                    o = b.column("o")[r].values.to_numpy(zero_copy_only=False)
                    vals[o], valid[o] = b.column("v")[r].values.to_numpy(zero_copy_only=False), True
                    if int(valid.sum()) != len(o):
                        raise ValueError("a cell occurs more than once")
                cols = [b.column("field_id").slice(r, 1), b.column("tile").slice(r, 1), pa.array([origin], pa.list_(pa.int32())), pa.array([shape], pa.list_(pa.int32())), pa.array([vals], pa.list_(pa.float32())), pa.array([valid], pa.list_(pa.bool_()))]
                yield pa.RecordBatch.from_arrays(cols, ["field_id", "tile", "origin", "shape", "vals", "valid"])

    return every.join(held, ["field_id", "tile"], "left").mapInArrow(fill, "field_id string, tile int, origin array<int>, shape array<int>, vals array<float>, valid array<boolean>")


def untile(tiles: DataFrame, n: int) -> DataFrame:
    """Cells (field_id, i0..i3, value) of tiles; narrow."""
    flat = tiles.select("field_id", "origin", "shape", F.posexplode("vals").alias("o", "value"))
    cols, rest = [], F.col("o")
    for a in range(n - 1, -1, -1):
        at = rest % F.col("shape")[a] if a else rest
        cols.insert(0, (at + F.col("origin")[a]).cast("int").alias(AXES[a]))
        rest = F.floor(rest / F.col("shape")[a])
    cols += [F.lit(0).alias(AXES[a]) for a in range(n, 4)]
    return flat.select("field_id", *cols, F.col("value").cast("double").alias("value"))


BLOCK_SCHEMA = BLOCK.replace("shape array<int>", "origin array<int>, shape array<int>") + ", secs double, bits long"


def _each(batches: Iterator[pa.RecordBatch]) -> Iterator[dict]:
    for b in batches:
        cols = {n: b.column(i) for i, n in enumerate(b.schema.names)}
        for r in range(len(b)):
            row = {}
            for n, c in cols.items():
                v = c[r]
                row[n] = v.values.to_numpy(zero_copy_only=False) if n in ("vals", "valid") and v.is_valid else v.as_py()
            yield row


def resolve(mode: str, amount: float, x: np.ndarray, valid: np.ndarray | None) -> float:
    """The absolute bound of one tile (mode abs or tile_rel)."""
    if mode == "abs":
        return amount
    ok = x if valid is None else x[valid]
    return float(amount * (ok.max() - ok.min())) if ok.size else 0.0


def encode_block(row: dict, bound: float, how: Plan | None, name: str, horizontal: tuple[int, ...], time_axis: int | None, size_only: bool = False, shared: ClassMap | None = None) -> dict:
    """The block of one tile (a row of tile_cells as a dict)."""
    began = time.perf_counter()
    shape = tuple(row["shape"])
    x = np.asarray(row["vals"], np.float32).reshape(shape)
    valid = np.asarray(row["valid"], bool).reshape(shape) & np.isfinite(x)
    ok = x[valid]
    mask = b"" if valid.all() else entropy.squeeze(np.packbits(valid.ravel()).tobytes())
    if name == "gridsqueeze":
        marks = shared.at(row["origin"], shape, horizontal) if shared else None
        e = tilecodec.encode_tile(np.where(valid, x, 0), valid, bound, how, horizontal, time_axis, size_only, marks)
        payload, bits, escapes = e.payload, e.bits, e.n_escape
    else:
        base, _, filled = name.partition("+")
        fill = np.float32(ok.mean() if filled and ok.size else SENTINEL)
        payload = tilecodec.encode_baseline(base, np.where(valid, x, fill).astype(np.float32), bound)[0]
        bits, escapes = 8 * len(payload), 0
    return {
        "field_id": row["field_id"], "tile": row["tile"], "codec": name, "plan": how.to_json() if how else None, "origin": row["origin"], "shape": list(shape), "eb": bound, "n_cells": x.size,
        "n_valid": int(valid.sum()), "vmin": float(ok.min()) if ok.size else None, "vmax": float(ok.max()) if ok.size else None, "n_escape": escapes, "bytes_payload": len(payload),
        "bytes_mask": len(mask), "payload": payload, "mask": mask, "crc": tilecodec.checksum(payload), "secs": time.perf_counter() - began, "bits": bits,
    }


def compress(tiles: DataFrame, spec: GridSpec, plan: Plan | None, eb: float | None = None, codec: str = "gridsqueeze", size_only: bool = False, shared: ClassMap | None = None) -> DataFrame:
    """Blocks of tiles. The bound is `eb`, or the tiles' own column eb; the plan is `plan`, or their own column plan (JSON).

    codec may name a comparison codec, which sees masked cells as the sentinel, or with "+fill" as the mean.
    NaN and infinite cells are treated as missing. Empty tables give no blocks; a tile without
    a valid cell is a block of its mask alone. With a shared class map (see `learn_map`) blocks hold no
    marks, and decompress needs the same map. Narrow: no shuffle.
    """
    horizontal, time_axis = spec.horizontal, spec.time_axis
    has_eb, has_plan, has_codec = (c in tiles.columns for c in ("eb", "plan", "codec"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for row in _each(batches):
            bound = float(row["eb"]) if has_eb else float(eb)
            how = Plan.from_json(row["plan"]) if has_plan else plan
            block = encode_block(row, bound, how, row["codec"] if has_codec else codec, horizontal, time_axis, size_only, shared)
            yield pa.RecordBatch.from_arrays([pa.array([block[n]], t) for n, t in zip(_BLOCK_NAMES, _BLOCK_TYPES, strict=True)], _BLOCK_NAMES)

    return tiles.mapInArrow(run, BLOCK_SCHEMA)


_BLOCK_NAMES = [f.split()[0] for f in BLOCK_SCHEMA.split(", ")]
_BLOCK_TYPES = [
    pa.string(), pa.int32(), pa.string(), pa.string(), pa.list_(pa.int32()), pa.list_(pa.int32()), pa.float64(), pa.int64(), pa.int64(),
    pa.float64(), pa.float64(), pa.int64(), pa.int64(), pa.int64(), pa.binary(), pa.binary(), pa.int64(), pa.float64(), pa.int64(),
]


def decode_block(row: dict, horizontal: tuple[int, ...], time_axis: int | None, shared: ClassMap | None = None) -> tuple[np.ndarray, np.ndarray]:
    """(values, validity) of a block. A payload that doesn't match its checksum raises."""
    if tilecodec.checksum(row["payload"]) != row["crc"]:
        raise ValueError(f"block {row['field_id']}/{row['tile']} is damaged")
    shape = tuple(row["shape"])
    n = int(np.prod(shape))
    valid = np.ones(n, bool) if not row["mask"] else np.unpackbits(np.frombuffer(entropy.expand(row["mask"]), np.uint8), count=n).astype(bool)
    valid = valid.reshape(shape)
    if row["codec"] == "gridsqueeze":
        x = tilecodec.decode_tile(row["payload"], shape, valid, row["eb"], Plan.from_json(row["plan"]), horizontal, time_axis, shared.at(row["origin"], shape, horizontal) if shared else None)
    else:
        x = tilecodec.decode_baseline(row["codec"].partition("+")[0], row["payload"], shape, row["eb"])
    return np.where(valid, x, np.float32(SENTINEL)).astype(np.float32), valid


def decompress(blocks: DataFrame, spec: GridSpec, keep: Sequence[str] = (), shared: ClassMap | None = None) -> DataFrame:
    """Tiles (field_id, tile, origin, shape, vals, valid, secs and the columns to keep) of blocks; masked cells hold the sentinel. Narrow."""
    horizontal, time_axis = spec.horizontal, spec.time_axis
    kinds = dict(blocks.dtypes)
    schema = "field_id string, tile int, origin array<int>, shape array<int>, vals array<float>, valid array<boolean>, secs double" + "".join(f", {c} {kinds[c]}" for c in keep)
    need = ["field_id", "tile", "codec", "plan", "origin", "shape", "eb", "payload", "mask", "crc", *(c for c in keep if c not in ("codec", "eb", "plan"))]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            kinds_of = {n: b.schema.field(n).type for n in b.schema.names}
            for row in b.to_pylist():
                began = time.perf_counter()
                x, valid = decode_block(row, horizontal, time_axis, shared)
                cols = [pa.array([row["field_id"]], pa.string()), pa.array([row["tile"]], pa.int32()), pa.array([row["origin"]], pa.list_(pa.int32())), pa.array([row["shape"]], pa.list_(pa.int32())), pa.array([x.ravel()], pa.list_(pa.float32())), pa.array([valid.ravel()], pa.list_(pa.bool_())), pa.array([time.perf_counter() - began], pa.float64())]
                cols += [pa.array([row[c]], kinds_of[c]) for c in keep]
                yield pa.RecordBatch.from_arrays(cols, ["field_id", "tile", "origin", "shape", "vals", "valid", "secs", *keep])

    return blocks.select(*need).mapInArrow(run, schema)


def bounds(cells: DataFrame, tiles: DataFrame, mode: str, amount: float) -> DataFrame:
    """tiles with the absolute bound of their field as column eb: a one-row-per-field aggregate, broadcast."""
    from gridsqueeze.operators.bins import resolve_bound

    return tiles.join(F.broadcast(resolve_bound(cells, mode, amount).select("field_id", "eb")), "field_id")


MEASURES = "field_id string, tile int, way string, codec string, eb double, n_cells long, n_valid long, bytes_payload long, bytes_mask long, n_escape long, bits long, csecs double, dsecs double, sse double, worst double, violations long, mask_mismatch long, lo double, hi double"
_MEASURE_NAMES = [f.split()[0] for f in MEASURES.split(", ")]
_KINDS = {"string": pa.string(), "int": pa.int32(), "double": pa.float64(), "long": pa.int64()}
_MEASURE_TYPES = [_KINDS[f.split()[1]] for f in MEASURES.split(", ")]


def measure(row: dict, block: dict, horizontal: tuple[int, ...], time_axis: int | None, shared: ClassMap | None = None) -> dict:
    """The figures of one block against its tile, from the decoded block."""
    began = time.perf_counter()
    y, kept = decode_block(block, horizontal, time_axis, shared)
    took = time.perf_counter() - began
    x = np.asarray(row["vals"], np.float32).reshape(y.shape).astype(np.float64)
    ok = np.asarray(row["valid"], bool).reshape(y.shape) & np.isfinite(x)
    d = np.abs(x - y.astype(np.float64))[ok]
    return {
        "csecs": block["secs"], "dsecs": took, "sse": float((d**2).sum()), "worst": float(d.max()) if d.size else 0.0, "violations": int((d > block["eb"]).sum()),
        "mask_mismatch": int((kept != ok).sum() + (y[~ok] != SENTINEL).sum()), "lo": float(x[ok].min()) if d.size else None, "hi": float(x[ok].max()) if d.size else None,
    }


def assess(tiles: DataFrame, spec: GridSpec, ways: Sequence[tuple[str, str, Plan, float | None]], decode: bool = True, maps: Mapping[str, ClassMap] | None = None) -> DataFrame:
    """Rows (MEASURES) of each tile under each way (label, codec, plan, amount): encoded, decoded and measured in one narrow pass.

    The bound is the amount times the tile's column span, or without an amount its column eb. A tile is
    read once whatever the number of ways, and only numbers leave the task. Without decode the errors are null.
    maps gives ways (by label) a shared class map.
    """
    horizontal, time_axis, maps = spec.horizontal, spec.time_axis, dict(maps or {})

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for row in _each(batches):
            out = []
            for way, codec, plan, amount in ways:
                bound = float(row["eb"]) if amount is None else float(amount) * float(row["span"] or 0.0)
                block = encode_block(row, bound, plan, codec, horizontal, time_axis, size_only=not decode and codec == "gridsqueeze", shared=maps.get(way))
                figures = measure(row, block, horizontal, time_axis, maps.get(way)) if decode else {"csecs": block["secs"]}
                out.append({**block, **figures, "way": way})
            yield pa.RecordBatch.from_arrays([pa.array([r.get(n) for r in out], t) for n, t in zip(_MEASURE_NAMES, _MEASURE_TYPES, strict=True)], _MEASURE_NAMES)

    return tiles.mapInArrow(run, MEASURES)


MARK_ROW = "pos long, shift int, disp int"


def learn_map(tiles: DataFrame, spec: GridSpec, plan: Plan) -> DataFrame:
    """A class map (MARK_ROW) of the grid's horizontal positions, learnt from tiles with a column eb; read one with `class_map`.

    Each tile marks its positions by its own bins. Where tiles share a position (they differ in time
    or height), the mark that most of them gave it holds; ties: the smaller shift, then the smaller class.
    """
    horizontal, time_axis, size = spec.horizontal, spec.time_axis, spec.shape
    how = plan.with_(classify=True)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for row in _each(batches):
            shape = tuple(row["shape"])
            x = np.asarray(row["vals"], np.float32).reshape(shape)
            valid = np.asarray(row["valid"], bool).reshape(shape) & np.isfinite(x)
            shift, disp = tilecodec.encode_tile(np.where(valid, x, 0), valid, float(row["eb"]), how, horizontal, time_axis, size_only=True).marks
            at = np.zeros((), np.int64)
            for a in horizontal:
                at = at[..., None] * size[a] + row["origin"][a] + np.arange(shape[a])
            yield pa.RecordBatch.from_arrays([pa.array(at.ravel()), pa.array(shift.astype(np.int32)), pa.array(disp.astype(np.int32))], ["pos", "shift", "disp"])

    votes = tiles.mapInArrow(run, MARK_ROW).groupBy("pos", "shift", "disp").agg(F.count(F.lit(1)).alias("n"))
    first = F.struct(F.col("n"), -F.abs("shift"), -F.col("shift"), -F.col("disp"))
    return votes.groupBy("pos").agg(F.max_by(F.struct("shift", "disp"), first).alias("m")).select("pos", "m.shift", "m.disp")


def class_map(rows: DataFrame, spec: GridSpec) -> ClassMap:
    """The map of MARK_ROW rows, at most MAX_TILE positions; positions without a row have no shift and class 0."""
    shape = tuple(spec.shape[a] for a in spec.horizontal)
    n = int(np.prod(shape))
    if n > MAX_TILE:
        raise ValueError(f"a class map of {n} positions is larger than {MAX_TILE}")
    got = rows.toArrow()
    shift, disp, pos = np.zeros(n, np.int64), np.zeros(n, np.int64), got["pos"].to_numpy()
    shift[pos], disp[pos] = got["shift"].to_numpy(), got["disp"].to_numpy()
    return ClassMap(shape, shift, disp)


def drop_empty(blocks: DataFrame) -> DataFrame:
    """Blocks or tiles without those that hold no valid cell: a filter, so a scan of a container prunes by n_valid."""
    return blocks.where("n_valid > 0") if "n_valid" in blocks.columns else blocks.where(F.exists("valid", lambda v: v))


def totals(m: DataFrame) -> DataFrame:
    """Per field, codec and bound: sizes, ratio (without and with the mask), bit rate, rmse, psnr, greatest error, violations, seconds."""
    g = m.groupBy("field_id", "codec", "eb").agg(
        F.sum("n_cells").alias("n_cells"), F.sum("n_valid").alias("n_valid"), (4 * F.sum("n_cells")).alias("bytes_in"), F.sum("bytes_payload").alias("bytes_out"), F.sum("bytes_mask").alias("bytes_mask"),
        F.sum("n_escape").alias("n_escape"), F.sum("csecs").alias("secs"), F.sum("dsecs").alias("decode_secs"), F.sqrt(F.try_divide(F.sum("sse"), F.sum("n_valid"))).alias("rmse"), F.max("worst").alias("max_abs_err"),
        F.sum("violations").alias("violations"), F.sum("mask_mismatch").alias("mask_mismatch"), (F.max("hi") - F.min("lo")).alias("span"),
    )
    return g.withColumns({
        "ratio": F.try_divide(F.col("bytes_in"), F.col("bytes_out")), "ratio_with_mask": F.try_divide(F.col("bytes_in"), F.col("bytes_out") + F.col("bytes_mask")), "bit_rate": F.try_divide(32 * F.col("bytes_out"), F.col("bytes_in")),
        "psnr": F.when(F.col("rmse") > 0, 20 * F.log10(F.try_divide(F.col("span"), F.col("rmse")))), "within_bound": F.col("violations") == 0,
    })


def report(blocks: DataFrame, tiles: DataFrame, spec: GridSpec) -> DataFrame:
    """totals() of stored blocks against the tiles they were made from: one join that brings a tile and its blocks together.

    A tile that occurs more than once in `tiles` has to be the same each time.
    """
    horizontal, time_axis = spec.horizontal, spec.time_axis
    once = tiles.select("field_id", "tile", "vals", "valid").groupBy("field_id", "tile").agg(F.first("vals").alias("vals"), F.first("valid").alias("valid"))
    both = blocks.withColumn("way", F.lit(None).cast("string")).join(once, ["field_id", "tile"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for row in _each(batches):
            got = {**row, **measure(row, row, horizontal, time_axis)}
            yield pa.RecordBatch.from_arrays([pa.array([got[n]], t) for n, t in zip(_MEASURE_NAMES, _MEASURE_TYPES, strict=True)], _MEASURE_NAMES)

    return totals(both.mapInArrow(run, MEASURES))


class Compressor:
    """One model's compressor: tune once, then compress and decompress any of its fields."""

    def __init__(self, spec: GridSpec, plan: Plan, mode: str = "rel", amount: float = 1e-3, tile: Sequence[int] | None = None):
        self.spec, self.plan, self.mode, self.amount, self.tile = spec, plan, mode, amount, tile

    @classmethod
    def fit(cls, cells: DataFrame, spec: GridSpec, mode: str = "rel", amount: float = 1e-3, rate: float = 0.01, tile: Sequence[int] | None = None, period: int | None = None) -> Compressor:
        from gridsqueeze.plans.tune import search

        return cls(spec, search(cells, spec, mode, amount, rate, period)[0], mode, amount, tile)

    def tiles(self, cells: DataFrame) -> DataFrame:
        return bounds(cells, tile_cells(cells, self.spec, self.tile), self.mode, self.amount)

    def compress(self, cells: DataFrame) -> DataFrame:
        return compress(self.tiles(cells), self.spec, self.plan)

    def decompress(self, blocks: DataFrame) -> DataFrame:
        return untile(decompress(blocks, self.spec), self.spec.n)

    def report(self, cells: DataFrame) -> DataFrame:
        return totals(assess(self.tiles(cells), self.spec, [("", "gridsqueeze", self.plan, None)]))
