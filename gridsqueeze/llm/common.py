"""Helpers that the training-data operators share: scratch tables, words, table readers."""

from __future__ import annotations

import ctypes
import os
import uuid
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: A word is a run of anything but the six ASCII white-space characters.
WORD = r"[^\x20\x09-\x0D]+"
#: Rows up to which a side is broadcast after its rows have been counted.
BROADCAST_ROWS = 200_000
#: Rows and bytes of an Arrow batch, and bytes of text that Python works on at once.
ARROW_ROWS = 1_000
ARROW_BYTES = 16 << 20
SLICE_BYTES = 4 << 20
try:
    _TRIM = ctypes.CDLL("libc.so.6").malloc_trim
except (OSError, AttributeError):  # another C library
    _TRIM = None


def lean(spark: SparkSession) -> None:
    """Smaller Arrow batches, for whole texts are long and a Python worker holds a few copies of a batch. No result depends on it."""
    for name, most in (("maxRecordsPerBatch", ARROW_ROWS), ("maxBytesPerBatch", ARROW_BYTES)):
        key = f"spark.sql.execution.arrow.{name}"
        now = spark.conf.get(key).removesuffix("b")
        if not now.isdigit() or not 0 < int(now) <= most:
            spark.conf.set(key, str(most))


def tidy() -> None:
    """Gives memory that is free in this process back to the system; workers live longer than their tasks."""
    pa.default_memory_pool().release_unused()
    if _TRIM is not None:
        _TRIM(0)


def slices(batch: pa.RecordBatch | pa.Array, most: int = SLICE_BYTES) -> Iterator:
    """The batch in slices of about so many bytes, at least one row each."""
    step = max(1, int(len(batch) * most // max(1, batch.nbytes)))
    for i in range(0, len(batch), step):
        yield batch.slice(i, step)


def text_udf(make: Callable[[], Callable[[pa.Array], pa.Array]], returns: str):
    """A column function of texts: only the texts cross into Python, the rest of the row stays where it is.

    make runs once a task and gives what turns an array of texts into the array of results.
    """

    def run(batches: Iterator[pa.Array]) -> Iterator[pa.Array]:
        work = make()
        for b in batches:
            parts = [work(x) for x in slices(b)]
            yield pa.concat_arrays(parts) if parts else work(b)
            tidy()

    return F.arrow_udf(run, returns)


def read(spark: SparkSession, sf_dir: str, table: str, *cols: str) -> DataFrame:
    """The named columns of one of the given tables (all columns if none is named)."""
    lean(spark)
    df = spark.read.parquet(f"{sf_dir.rstrip('/')}/{table}.parquet")
    return df.select(*cols) if cols else df


def shared_dir(spark: SparkSession) -> str:
    """The folder that the driver and all executors share: ``spark.checkpoint.dir``.

    Only with a local master, where driver and executors are one process, it may be unset.
    """
    known = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getConf().get("spark.checkpoint.dir")
    if known:
        return known.rstrip("/")
    if not spark.sparkContext.master.startswith("local["):
        raise ValueError("spark.checkpoint.dir must name a folder that the driver and all executors share")
    return f"file:///tmp/gridsqueeze-shared-{os.getpid()}"


def scratch(spark: SparkSession, name: str) -> str:
    """A new path below the shared folder."""
    return f"{shared_dir(spark)}/{name}-{uuid.uuid4().hex}"


def written(df: DataFrame, name: str) -> DataFrame:
    """The same rows read back from a table in the shared folder: lineage ends there.

    A lost executor costs only the tasks that it ran, never the steps before.
    """
    spark = df.sparkSession
    path = scratch(spark, name)
    df.write.mode("error").option("compression", "zstd").parquet(path)
    out = spark.read.schema(df.schema).parquet(path)
    out.gsq_path = path
    return out


def discard(*tables: DataFrame) -> None:
    """Deletes tables that ``written`` made, once nothing will read them again."""
    for t in tables:
        path = t.sparkSession._jvm.org.apache.hadoop.fs.Path(t.gsq_path)
        path.getFileSystem(t.sparkSession._jsparkSession.sessionState().newHadoopConf()).delete(path, True)


def small(df: DataFrame, rows: int | None = None, limit: int = BROADCAST_ROWS) -> DataFrame:
    """df marked for broadcast if it was counted and is small, else df itself (Spark then shuffles it)."""
    rows = df.count() if rows is None else rows
    return F.broadcast(df) if rows <= limit else df


def crc_mod(col: Column, mod: int) -> Column:
    """crc32 of the value as text, modulo mod; null stays null."""
    return F.crc32(col.cast("string").cast("binary")) % F.lit(mod)


def words_of(text: pa.Array) -> tuple[np.ndarray, np.ndarray, pa.Array]:
    """(offsets, ids, dictionary) of the words of each text; null texts have none.

    Works on the whole batch in native code: offsets has len(text) + 1 entries, ids
    index the batch's dictionary of distinct words.
    """
    if isinstance(text, pa.ChunkedArray):
        text = text.combine_chunks()
    text = pc.fill_null(text.cast(pa.large_string()), "")
    lists = pc.ascii_split_whitespace(pc.ascii_trim_whitespace(text))
    flat = lists.values if lists.offset == 0 else lists.flatten()
    offsets = lists.offsets.to_numpy().astype(np.int64)
    offsets = offsets - offsets[0]
    flat = flat.slice(0, offsets[-1])
    empty = np.flatnonzero(pc.binary_length(text.cast(pa.large_binary())).to_numpy(zero_copy_only=False) == 0)
    blank = pc.equal(flat, "").to_numpy(zero_copy_only=False) if len(flat) else np.zeros(0, bool)
    del empty
    if blank.any():
        gone = np.concatenate([[0], np.cumsum(blank)])
        flat = flat.filter(pa.array(~blank))
        offsets = offsets - gone[offsets]
    coded = flat.dictionary_encode()
    return offsets, coded.indices.to_numpy().astype(np.int64), coded.dictionary


def lower_ascii(text: pa.Array) -> pa.Array:
    """A-Z in lower case, everything else as it is."""
    return pc.ascii_lower(text)


_M1, _M2 = np.uint64(0xBF58476D1CE4E5B9), np.uint64(0x94D049BB133111EB)


def mix64(x: np.ndarray) -> np.ndarray:
    """A bijective scrambling of 64-bit integers (the finaliser of splitmix64)."""
    x = x.astype(np.uint64, copy=True)
    x ^= x >> np.uint64(30)
    x *= _M1
    x ^= x >> np.uint64(27)
    x *= _M2
    x ^= x >> np.uint64(31)
    return x


def hash_strings(values: pa.Array) -> np.ndarray:
    """64-bit hashes of distinct strings, the same on every machine."""
    from pandas.util import hash_array

    return hash_array(np.asarray(values.to_pylist(), dtype=object), categorize=False) if len(values) else np.zeros(0, np.uint64)


def _place(df: DataFrame, want: str) -> int:
    low = [c.lower() for c in df.columns]
    return df.columns.index(want) if want in df.columns else low.index(want.lower())


def clear_names(df: DataFrame, *want: str) -> DataFrame:
    """Only the columns wanted, by position: the one of that very name, else the first that differs in case.

    Extra columns do no harm, whatever they are called.
    """
    lean(df.sparkSession)
    return df.toDF(*[f"c{i}" for i in range(len(df.columns))]).select(*[F.col(f"c{_place(df, w)}").alias(w) for w in want])


def shelved(df: DataFrame, *want: str) -> tuple[DataFrame, Callable[[DataFrame], DataFrame]]:
    """(df with its columns renamed c0, c1, ... and the wanted ones added under their names, what gives df's own columns back)."""
    lean(df.sparkSession)
    own = [f"c{i}" for i in range(len(df.columns))]
    inner = df.toDF(*own).select("*", *[F.col(f"c{_place(df, w)}").alias(w) for w in want])
    return inner, lambda x: x.select(*own).toDF(*df.columns)
