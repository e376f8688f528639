"""Tables of cells in Spark's own file formats."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from gridsqueeze.model import CELL

FORMATS = ("parquet", "orc", "csv", "json")


def write_cells(cells: DataFrame, path: str, fmt: str, mode: str = "errorifexists") -> None:
    """Cells as files of one of FORMATS. Missing values stay missing in each of them."""
    _known(fmt)
    cells.select(*[f.split()[0] for f in CELL.split(", ")]).write.format(fmt).mode(mode).save(path)


def read_cells(spark: SparkSession, path: str, fmt: str) -> DataFrame:
    """Cells of a folder of files; the schema is given, so no file is read to infer it, and a malformed row raises."""
    _known(fmt)
    reader = spark.read.schema(CELL).format(fmt)
    return (reader.option("mode", "FAILFAST") if fmt in ("csv", "json") else reader).load(path)


def _known(fmt: str) -> None:
    if fmt not in FORMATS:
        raise ValueError(f"no format is called {fmt}; use one of {', '.join(FORMATS)}")
