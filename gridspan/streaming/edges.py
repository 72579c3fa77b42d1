"""Arriving edges: placement by a stream-static join, windowed imbalance, late rows, loads in state."""

from __future__ import annotations

import uuid
from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.mixing import bin_of, mix
from ..operators.layout import GridShape, grid_part
from ..session import settings, shared_dir

ROCKSDB = {"spark.sql.streaming.stateStore.providerClass": "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider"}


def event_stream(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The events table as a stream of its files."""
    schema = spark.read.parquet(f"{sf_dir}/events.parquet").schema
    return spark.readStream.schema(schema).option("pathGlobFilter", "events.parquet").parquet(sf_dir).withColumn("ts", F.col("ts").cast("timestamp"))


def feature_number(p: int = 1 << 20):
    """A vertex id for an event's feature that needs no table: a hash beyond the users' ids."""
    return F.lit(1 << 31).cast("long") + F.pmod(F.crc32(F.concat_ws(":", "event_type", F.get_json_object("props", "$.k"))), F.lit(p))


def edges_of(events: DataFrame) -> DataFrame:
    """ts, i (user), j (feature) of each event."""
    return events.select("ts", F.col("user_id").alias("i"), feature_number().alias("j"))


def place_stream(edges: DataFrame, parts: DataFrame, grid: GridShape) -> DataFrame:
    """Part of each edge: the grid rule needs the parts of both ends only. Unseen vertices get a mixed part."""
    a, b = parts.select("i", F.col("part").alias("ri")), parts.select(F.col("i").alias("j"), F.col("part").alias("rj"))
    met = edges.join(a, "i", "left").join(b, "j", "left")
    known = lambda c, v: F.coalesce(F.col(c), bin_of(mix(F.col(v), 42), grid.p))
    return met.select("ts", "i", "j", grid_part(known("ri", "i"), known("rj", "j"), grid).alias("part"))


def windowed_imbalance(placed: DataFrame, p: int, length: str = "1 day", slide: str | None = None, late: str = "1 day") -> DataFrame:
    """start, edges, imbalance of each window: counts per part are packed in one map, so one state row a window."""
    span = F.window("ts", length, slide) if slide else F.window("ts", length)
    counts = [F.count_if(F.col("part") == q) for q in range(p)]
    per = placed.withWatermark("ts", late).groupBy(span.alias("w")).agg(F.count(F.lit(1)).alias("edges"), F.array(*counts).alias("n"))
    return per.select(F.col("w.start").alias("start"), "edges", F.round(F.array_max("n") * p / F.col("edges"), 6).alias("imbalance"))


def session_activity(events: DataFrame, gap: str = "30 minutes", late: str = "1 day") -> DataFrame:
    """user_id, start, edges of each burst of a user."""
    return events.withWatermark("ts", late).groupBy("user_id", F.session_window("ts", gap).alias("s")).agg(F.count(F.lit(1)).alias("edges")).select("user_id", F.col("s.start").alias("start"), "edges")


def drop_late(edges: DataFrame, late: str = "1 day") -> DataFrame:
    """Edges once per key, and none later than the watermark."""
    return edges.withWatermark("ts", late).dropDuplicatesWithinWatermark(["i", "j"])


def vertex_loads(edges: DataFrame) -> DataFrame:
    """i, degree so far, kept in state without expiry; emitted whenever it changes."""

    def count(key: tuple, frames: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
        total = (state.get[0] if state.exists else 0) + sum(len(f) for f in frames)
        state.update((total,))
        yield pd.DataFrame({"i": [key[0]], "degree": [total]})

    return edges.groupBy("i").applyInPandasWithState(count, "i long, degree long", "n long", "update", "NoTimeout")


def run_to_end(stream: DataFrame, mode: str = "append") -> DataFrame:
    """Run a stream until its input is used up; all rows it has written."""
    spark = stream.sparkSession
    base = f"{shared_dir(spark)}/gridspan/stream-{uuid.uuid4().hex[:12]}"

    def store(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(f"{base}/out/batch={number}")

    with settings(spark, ROCKSDB):
        stream.writeStream.outputMode(mode).option("checkpointLocation", f"{base}/checkpoint").foreachBatch(store).trigger(availableNow=True).start().awaitTermination()
    return spark.read.option("basePath", f"{base}/out").parquet(f"{base}/out").drop("batch") if mode != "update" else spark.read.option("basePath", f"{base}/out").parquet(f"{base}/out")
