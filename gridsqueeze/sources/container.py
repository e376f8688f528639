"""The container: a parquet table of blocks, pruned by field, tile origin and value range."""

from __future__ import annotations

from collections.abc import Sequence

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, GreaterThanOrEqual, InputPartition, LessThanOrEqual

from gridsqueeze.model import AXES, GridSpec
from gridsqueeze.plans import codec


def write(blocks: DataFrame, path: str, mode: str = "append") -> None:
    """Blocks by field; payloads are compressed already, so parquet doesn't try again."""
    n = F.size("origin")
    flat = blocks.withColumns({f"o{a}": F.when(n > a, F.col("origin")[a]) for a in range(4)} | {f"e{a}": F.when(n > a, F.col("origin")[a] + F.col("shape")[a] - 1) for a in range(4)})
    flat.write.mode(mode).option("compression", "none").partitionBy("field_id").parquet(path)


def read(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.parquet(path)


def slab(spark: SparkSession, path: str, spec: GridSpec, ranges: Sequence[tuple[int, int] | None], field_id: str | None = None) -> DataFrame:
    """Cells of an index box. Tiles outside it are pruned in the scan, before anything is decoded."""
    b = read(spark, path)
    if field_id is not None:
        b = b.where(F.col("field_id") == field_id)
    for a, r in enumerate(ranges):
        if r is not None:
            b = b.where((F.col(f"o{a}") <= r[1]) & (F.col(f"e{a}") >= r[0]))
    cells = codec.untile(codec.decompress(b, spec), spec.n)
    for a, r in enumerate(ranges):
        if r is not None:
            cells = cells.where(F.col(AXES[a]).between(*r))
    return cells


def where_value(spark: SparkSession, path: str, spec: GridSpec, lo: float, hi: float) -> DataFrame:
    """Valid cells whose decoded value is in [lo, hi]; tiles whose range can't reach it are never decoded."""
    b = read(spark, path).where((F.col("vmin") - F.col("eb") <= hi) & (F.col("vmax") + F.col("eb") >= lo))
    return codec.untile(codec.decompress(b, spec), spec.n).where(F.col("value").between(lo, hi) & (F.abs("value") < codec.SENTINEL))


class _Part(InputPartition):
    def __init__(self, file: str):
        self.file = file


class ContainerReader(DataSourceReader):
    """Decodes in the reader; ranges on i0..i3 and value prune blocks first."""

    def __init__(self, options):
        self.root = options["path"]
        self.spec = GridSpec(tuple(options["axes"].split(",")), tuple(map(int, options["shape"].split(","))), tuple(x for x in options.get("roles", "").split(",") if x))
        self.low: dict[str, float] = {}
        self.high: dict[str, float] = {}

    def pushFilters(self, filters):
        for f in filters:
            if isinstance(f, GreaterThanOrEqual) and len(f.attribute) == 1:
                self.low[f.attribute[0]] = max(f.value, self.low.get(f.attribute[0], f.value))
            elif isinstance(f, LessThanOrEqual) and len(f.attribute) == 1:
                self.high[f.attribute[0]] = min(f.value, self.high.get(f.attribute[0], f.value))
            yield f  # blocks are pruned here, cells by Spark

    def partitions(self):
        from pyarrow import fs

        system, path = fs.FileSystem.from_uri(self.root if ":" in self.root else f"file://{self.root}")
        return [_Part(x.path) for x in system.get_file_info(fs.FileSelector(path, recursive=True)) if x.is_file and x.path.endswith(".parquet")] or [_Part("")]

    def read(self, part):
        if not part.file:
            return
        import pyarrow.parquet as pq
        from pyarrow import fs

        system, _ = fs.FileSystem.from_uri(self.root if ":" in self.root else f"file://{self.root}")
        field = next((x[9:] for x in part.file.split("/") if x.startswith("field_id=")), "")
        with system.open_input_file(part.file) as f:
            for row in pq.ParquetFile(f).read().to_pylist():
                reach = {f"i{a}": (row["origin"][a], row["origin"][a] + row["shape"][a] - 1) for a in range(self.spec.n)}
                if row["vmin"] is not None:
                    reach["value"] = (row["vmin"] - row["eb"], row["vmax"] + row["eb"])
                if any(k in reach and reach[k][1] < v for k, v in self.low.items()) or any(k in reach and reach[k][0] > v for k, v in self.high.items()):
                    continue
                x, valid = codec.decode_block(row | {"field_id": field}, self.spec.horizontal, self.spec.time_axis)
                at = np.indices(x.shape).reshape(x.ndim, -1) + np.array(row["origin"])[:, None]
                cols = [pa.array([field] * x.size, pa.string())]
                cols += [pa.array(at[a] if a < x.ndim else np.zeros(x.size, int), pa.int32()) for a in range(4)]
                cols += [pa.array(x.ravel().astype(float), pa.float64(), mask=~valid.ravel()), pa.array(valid.ravel().astype(int), pa.int32())]
                yield pa.RecordBatch.from_arrays(cols, ["field_id", *AXES, "value", "mask"])


class ContainerSource(DataSource):
    """spark.read.format("gridsqueeze").option("axes", "lat,lon,t").option("shape", "25,25,72").load(path): cells."""

    @classmethod
    def name(cls):
        return "gridsqueeze"

    def schema(self):
        return "field_id string, i0 int, i1 int, i2 int, i3 int, value double, mask int"

    def reader(self, schema):
        return ContainerReader(self.options)


def register(spark: SparkSession) -> None:
    spark.dataSource.register(ContainerSource)
    spark.conf.set("spark.sql.python.filterPushdown.enabled", "true")


def read_raw(spark: SparkSession, path: str, shape: Sequence[int], field_id: str = "raw") -> DataFrame:
    """Tiles of files of float32 values in row-major order, a tile per file; sentinels and NaN are missing. No shuffle."""
    shape = list(map(int, shape))

    def run(batches):
        for b in batches:
            for i in range(len(b)):
                x = np.frombuffer(b.column("content")[i].as_py(), np.float32)
                if x.size != int(np.prod(shape)):
                    raise ValueError(f"{b.column('path')[i]}: {x.size} values, not {shape}")
                ok = np.isfinite(x) & (np.abs(x) < 1e30)
                cols = [pa.array([field_id]), pa.array([i], pa.int32()), pa.array([[0] * len(shape)], pa.list_(pa.int32())), pa.array([shape], pa.list_(pa.int32())), pa.array([np.where(ok, x, 0)], pa.list_(pa.float32())), pa.array([ok], pa.list_(pa.bool_()))]
                yield pa.RecordBatch.from_arrays(cols, ["field_id", "tile", "origin", "shape", "vals", "valid"])

    files = spark.read.format("binaryFile").load(path).select("path", "content")
    return files.mapInArrow(run, "field_id string, tile int, origin array<int>, shape array<int>, vals array<float>, valid array<boolean>")
