"""Queries on streams, each against its batch twin in SQL."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.mixing import mix_sql
from ..operators.layout import GridShape
from ..operators.parts import random_parts
from ..streaming import edges as T
from .registry import query, with_ctes

GRID = GridShape(2, 2)


def _parts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A stored map that knows the even users only; all other vertices get a mixed part on arrival."""
    users = spark.read.parquet(f"{sf_dir}/events.parquet").select(F.col("user_id").alias("i")).distinct().where("i % 2 = 0")
    return random_parts(users, GRID.p, 42)


_EDGES = "edges AS (SELECT ts, user_id AS i, event_type, props FROM events)"


@query("stream_place", with_ctes(_EDGES, select=f"SELECT CAST(((({mix_sql('i', 42)}) * 4) >> 31) % 2 AS INTEGER) AS row_coordinate, count(*) AS n FROM edges GROUP BY 1"))
def stream_place(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Edges placed on arrival, counted by the grid row that their user fixes."""
    placed = T.place_stream(T.edges_of(T.event_stream(spark, sf_dir)), _parts(spark, sf_dir), GRID)
    return T.run_to_end(placed).groupBy((F.col("part") % GRID.p_r).alias("row_coordinate")).agg(F.count(F.lit(1)).alias("n"))


_ROW = f"CAST(((({mix_sql('i', 42)}) * {GRID.p}) >> 31) % {GRID.p_r} AS INTEGER)"


@query(
    "stream_imbalance",
    with_ctes(
        _EDGES,
        f"c AS (SELECT date_trunc('day', ts) AS start, {_ROW} AS q, count(*) AS n FROM edges GROUP BY 1, 2)",
        select=f"SELECT start, CAST(sum(n) AS BIGINT) AS edges, round(max(n) * {GRID.p_r} / sum(n), 6) AS imbalance FROM c GROUP BY start",
    ),
)
def stream_imbalance(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Edges of each day and their imbalance over grid rows, from the windowed state in complete mode."""
    placed = T.place_stream(T.edges_of(T.event_stream(spark, sf_dir)), _parts(spark, sf_dir), GRID)
    rows = placed.withColumn("part", F.col("part") % GRID.p_r)
    return T.run_to_end(T.windowed_imbalance(rows, GRID.p_r), "complete").select(F.col("start").cast("timestamp_ntz").alias("start"), "edges", "imbalance")


@query(
    "session_edges",
    with_ctes(
        "e AS (SELECT user_id, ts, lag(ts) OVER (PARTITION BY user_id ORDER BY ts) AS before FROM events)",
        "s AS (SELECT *, sum(CASE WHEN before IS NULL OR ts - before >= INTERVAL 30 MINUTE THEN 1 ELSE 0 END) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS k FROM e)",
        select="SELECT user_id, min(ts) AS start, count(*) AS edges FROM s GROUP BY user_id, k",
    ),
)
def session_edges(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Bursts of a user's events (batch form of the streaming function)."""
    return T.session_activity(spark.read.parquet(f"{sf_dir}/events.parquet")).select("user_id", F.col("start").cast("timestamp_ntz").alias("start"), "edges")


@query("stream_degrees", "SELECT user_id AS i, count(*) AS degree FROM events GROUP BY user_id")
def stream_degrees(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Loads per vertex in state; the last one of each vertex counts."""
    out = T.run_to_end(T.vertex_loads(T.edges_of(T.event_stream(spark, sf_dir))), "update")
    return out.groupBy("i").agg(F.max_by("degree", "batch").alias("degree"))


@query("stream_late", "SELECT count(*) AS pairs FROM (SELECT DISTINCT user_id, event_type || ':' || json_extract_string(props, '$.k') FROM events)")
def stream_late(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Each edge once within the watermark; in one batch nothing is late yet, so all distinct pairs stay."""
    edges = T.event_stream(spark, sf_dir).select("ts", F.col("user_id").alias("i"), F.concat_ws(":", "event_type", F.get_json_object("props", "$.k")).alias("j"))
    return T.run_to_end(T.drop_late(edges, "3650 days")).agg(F.count(F.lit(1)).alias("pairs"))
