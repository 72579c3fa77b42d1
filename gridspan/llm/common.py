"""Helpers that every operator of this subpackage shares.

Scratch tables go to the folder that all executors share (``spark.checkpoint.dir``); they cut
lineage, so that a lost executor costs a re-read and not a re-run of everything before it.
"""

from __future__ import annotations

import atexit
import ctypes
import tempfile
import uuid
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.utils import AnalysisException

#: ASCII white space of all contracts: space and 0x09-0x0D.
SPACE = "\\x20\\x09-\\x0D"
#: Rows of text are handed to NumPy kernels in slices of about this many bytes.
SLICE_BYTES = 1 << 20

_fallback: dict[str, str] = {}


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share; a temporary one only where none is set (tests)."""
    found = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getConf().get("spark.checkpoint.dir", None)
    if found:
        return found.rstrip("/")
    if not spark.sparkContext.master.startswith("local"):
        raise RuntimeError("set spark.checkpoint.dir to a folder that driver and executors share")
    if "dir" not in _fallback:
        held = tempfile.TemporaryDirectory(prefix="gridspan-")
        atexit.register(held.cleanup)
        _fallback["dir"] = f"file://{held.name}"
    return _fallback["dir"]


def scratch(spark: SparkSession, name: str) -> str:
    return f"{shared_dir(spark)}/gridspan/{name}-{uuid.uuid4().hex[:12]}"


def materialize(df: DataFrame, name: str) -> DataFrame:
    """Write df as Parquet to the shared folder and read it back."""
    path = scratch(df.sparkSession, name)
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def remove(spark: SparkSession, *frames: DataFrame) -> None:
    """Delete the scratch tables behind frames made by materialize, once nothing reads them any more."""
    for df in frames:
        for path in {f.rsplit("/", 1)[0] for f in df.inputFiles()}:
            if "/gridspan/" in path:
                p = spark._jvm.org.apache.hadoop.fs.Path(path)
                p.getFileSystem(spark._jsc.hadoopConfiguration()).delete(p, True)


def stored(df: DataFrame) -> DataFrame:
    """df itself if it comes straight from Parquet files, else a copy of it in the shared folder."""
    try:
        df.select("_metadata.row_index")
        return df
    except AnalysisException:
        return materialize(df, "rows")


def with_row_id(df: DataFrame, name: str = "_row") -> DataFrame:
    """Add a stable identity of each stored row (file and position), also where doc_id repeats or is null."""
    place = F.concat_ws(":", F.conv(F.hex(F.xxhash64("_metadata.file_path")), 16, 36), F.col("_metadata.row_index").cast("string"))
    return stored(df).select("*", place.alias(name))


def finished(spark: SparkSession, *frames: DataFrame) -> None:
    """Delete scratch tables that nothing reads any more, and let Spark's cleaner drop the shuffle files behind them."""
    remove(spark, *frames)
    spark._jvm.System.gc()


def give_back() -> None:
    """Return memory that NumPy and Arrow have freed to the system: idle workers hold little beside the executor's heap."""
    pa.default_memory_pool().release_unused()
    try:
        ctypes.CDLL(None).malloc_trim(0)
    except (AttributeError, OSError):  # a C library without it
        pass


def trimmed(kernel: Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]) -> Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]:
    """The kernel, after whose end the worker gives freed memory back."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        try:
            yield from kernel(batches)
        finally:
            give_back()

    return run


#: Rows of an Arrow batch of whole texts: bounds what JVM and worker hold of them at once.
BATCH_ROWS = 1000


def small_batches(spark: SparkSession) -> None:
    spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", str(BATCH_ROWS))


def documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    small_batches(spark)
    return spark.read.parquet(f"{sf_dir}/documents.parquet")


def in_training(column: str, folds: int, held: int) -> Column:
    """True for rows whose crc32(doc_id as text) mod folds is not held; null ids are never trained on."""
    return F.crc32(F.col(column).cast("string")) % folds != held


def is_held_out(column: str, folds: int, held: int) -> Column:
    return F.coalesce(F.crc32(F.col(column).cast("string")) % folds == held, F.lit(False))


def text_slices(column: pa.Array, most: int = SLICE_BYTES) -> Iterator[tuple[int, int, np.ndarray, np.ndarray]]:
    """Cut an Arrow string column in slices of whole rows: (first row, end row, bytes, row offsets).

    A slice holds about ``most`` bytes, or one longer row. Null texts are empty.
    """
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    column = column.cast(pa.large_binary()).fill_null(b"")
    n = len(column)
    if not n:
        return
    offsets = np.frombuffer(column.buffers()[1], np.int64)[column.offset : column.offset + n + 1]
    raw = column.buffers()[2]
    data = np.frombuffer(raw, np.uint8) if raw is not None and raw.size else np.zeros(0, np.uint8)
    lo = 0
    while lo < n:
        hi = max(lo + 1, int(np.searchsorted(offsets, offsets[lo] + most, "right")) - 1)
        hi = min(hi, n)
        yield lo, hi, data[offsets[lo] : offsets[hi]], offsets[lo : hi + 1] - offsets[lo]
        lo = hi


IS_SPACE = np.zeros(256, bool)
IS_SPACE[[32, 9, 10, 11, 12, 13]] = True


def word_bounds(data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Starts and ends of all maximal runs without white space; a run never crosses rows."""
    if not len(data):
        return np.zeros(0, np.int64), np.zeros(0, np.int64)
    solid = ~IS_SPACE[data]
    cut = np.zeros(len(data) + 1, bool)
    cut[offsets] = True
    first, last = solid.copy(), solid.copy()
    first[1:] &= ~solid[:-1] | cut[1:-1]
    last[:-1] &= ~solid[1:] | cut[1:-1]
    return np.flatnonzero(first), np.flatnonzero(last) + 1


def word_counts(column: pa.Array) -> np.ndarray:
    """Number of words of each row."""
    out = [np.zeros(0, np.int64)]
    for lo, hi, data, offsets in text_slices(column):
        starts, _ = word_bounds(data, offsets)
        out.append(np.diff(np.searchsorted(starts, offsets)))
    return np.concatenate(out)


def mix64(x: np.ndarray) -> np.ndarray:
    """A bijective scramble of unsigned 64-bit numbers."""
    x = x ^ (x >> np.uint64(30))
    x = x * np.uint64(0xBF58476D1CE4E5B9)
    x = x ^ (x >> np.uint64(27))
    x = x * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))
