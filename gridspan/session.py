"""Session helpers: settings for iterative products, scratch tables, and graphs kept per session."""

from __future__ import annotations

import atexit
import contextlib
import tempfile
import uuid
from collections.abc import Callable, Iterator

from pyspark.sql import DataFrame, SparkSession

_temporary: dict[str, str] = {}
_kept: dict[tuple, DataFrame] = {}

#: Inside product loops: joins and sums rely on the partitioning that a hash of the part gives. Cells of whole arrays go to
#: Python a few at a time, since a buffer of the JVM stays as large as its largest batch.
LOOP_CONF = {
    "spark.sql.execution.arrow.maxBytesPerBatch": str(1 << 22),
    "spark.sql.adaptive.enabled": "false",
    "spark.sql.requireAllClusterKeysForCoPartition": "false",
    "spark.sql.requireAllClusterKeysForDistribution": "false",
}


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share; a temporary one only where none is set (tests)."""
    found = spark.conf.get("spark.checkpoint.dir", None)
    if found:
        return found.rstrip("/")
    if not spark.sparkContext.master.startswith("local"):
        raise RuntimeError("set spark.checkpoint.dir to a folder that driver and executors share")
    if "dir" not in _temporary:
        held = tempfile.TemporaryDirectory(prefix="gridspan-")
        atexit.register(held.cleanup)
        _temporary["dir"] = f"file://{held.name}"
    return _temporary["dir"]


def materialize(df: DataFrame, name: str = "step") -> DataFrame:
    """Cut lineage by a table in the shared folder, which survives lost executors."""
    path = f"{shared_dir(df.sparkSession)}/gridspan/{name}-{uuid.uuid4().hex[:12]}"
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def discard(df: DataFrame) -> None:
    """Delete the table behind a materialized frame."""
    spark = df.sparkSession
    for path in {f.rsplit("/", 1)[0] for f in df.inputFiles()}:
        if "/gridspan/" in path:
            p = spark._jvm.org.apache.hadoop.fs.Path(path)
            p.getFileSystem(spark._jsc.hadoopConfiguration()).delete(p, True)


def kept(spark: SparkSession, key: tuple, build: Callable[[], DataFrame]) -> DataFrame:
    """A frame that is built once per session and then read from the shared folder."""
    return keep(spark, key, lambda: materialize(build(), "-".join(str(k).rsplit("/", 1)[-1] for k in key)))


def keep(spark: SparkSession, key: tuple, build: Callable[[], DataFrame]) -> DataFrame:
    """The same for a frame that is a table in the shared folder already."""
    full = (spark.sparkContext.applicationId, *key)
    if full not in _kept:
        _kept[full] = build()
    return _kept[full]


def in_force(spark: SparkSession, conf: dict[str, str]) -> bool:
    return all(spark.conf.get(k, None) == v for k, v in conf.items())


@contextlib.contextmanager
def settings(spark: SparkSession, conf: dict[str, str]) -> Iterator[None]:
    before = {k: spark.conf.get(k, None) for k in conf}
    for k, v in conf.items():
        spark.conf.set(k, v)
    try:
        yield
    finally:
        for k, v in before.items():
            spark.conf.unset(k) if v is None else spark.conf.set(k, v)
