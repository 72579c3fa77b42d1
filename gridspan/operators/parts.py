"""Vertex partitioners that need no structure, maps from outside, stored maps."""

from __future__ import annotations

from collections.abc import Callable

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.mixing import bin_of, mix, mix_sql
from .packed import mixed


def block_of(i: Column, n: int, p: int) -> Column:
    return F.least(F.floor(i * F.lit(p) / F.lit(max(n, 1))), F.lit(p - 1)).cast("int")


def part_rule(method: str, n: int, p: int) -> Callable[[Column], Column] | None:
    """The part as a function of the vertex id, for the partitioners that need nothing else; None for others."""
    rules = {
        "block": lambda i: F.least(F.call_function("div", i * p, F.lit(max(n, 1)).cast("long")), F.lit(p - 1)).cast("int"),
        "random": lambda i: bin_of(mix(i, 42), p),
        "cyclic": lambda i: (i % p).cast("int"),
    }
    return rules.get(method)


def part_array(parts: DataFrame, n: int) -> np.ndarray:
    """The parts of the vertices 0..n-1 as one array on the driver."""
    table = parts.select("i", F.col("part").cast("int").alias("part")).toArrow()
    out = np.full(n, -1, np.int32)
    out[table["i"].to_numpy()] = table["part"].to_numpy()
    return out


def numbered_parts(method: str, n: int, p: int) -> np.ndarray | None:
    """The same parts of the vertices 0..n-1 as an array; None for partitioners that need more than the id."""
    i = np.arange(n)
    if method == "block":
        return np.minimum(i * p // max(n, 1), p - 1).astype(np.int32)
    return (mixed(i, 42) * p >> 31).astype(np.int32) if method == "random" else None


def lookup_rule(spark: SparkSession, parts: np.ndarray) -> Callable[[Column], Column]:
    """The part of an id by an array that every executor gets once."""
    sent = spark.sparkContext.broadcast(parts.astype(np.int8) if len(parts) and parts.max() < 128 else parts)

    def look(i: pa.Array) -> pa.Array:
        return pa.array(sent.value[i.to_numpy()].astype(np.int32))

    return F.arrow_udf(look, "int")


def block_parts(vertices: DataFrame, n: int, p: int) -> DataFrame:
    """About n / p consecutive rows per part; integer arithmetic, no shuffle."""
    return vertices.select("i", F.least(F.expr(f"(i * {p}) div {max(n, 1)}"), F.lit(p - 1)).cast("int").alias("part"))


def random_parts(vertices: DataFrame, p: int, seed: int = 42) -> DataFrame:
    """Each row to a part by a portable mix of its id: reproducible, independent of tasks."""
    return vertices.select("i", bin_of(mix(F.col("i"), seed), p).alias("part"))


def cyclic_parts(vertices: DataFrame, p: int) -> DataFrame:
    return vertices.select("i", (F.col("i") % p).cast("int").alias("part"))


def external_parts(vertices: DataFrame, given: DataFrame, p: int) -> DataFrame:
    """A map from outside, checked: total, unique, 0 <= part < p."""
    given = given.select("i", F.col("part").cast("int").alias("part"))
    if given.where(F.col("part").isNull() | (F.col("part") < 0) | (F.col("part") >= p)).limit(1).count():
        raise ValueError("a part lies outside 0..p-1")
    if given.groupBy("i").count().where("count > 1").limit(1).count():
        raise ValueError("a vertex has two parts")
    if vertices.select("i").join(given, "i", "left_anti").limit(1).count():
        raise ValueError("a vertex has no part")
    return given.join(vertices.select("i"), "i", "left_semi")


def save_parts(parts: DataFrame, path: str, graph: str, method: str, p: int) -> None:
    """One folder per (graph, method, p), so that a read is pruned to it."""
    parts.withColumns({"graph": F.lit(graph), "method": F.lit(method), "p": F.lit(p)}).write.mode("append").partitionBy("graph", "method", "p").parquet(path)


def load_parts(spark: SparkSession, path: str, graph: str, method: str, p: int) -> DataFrame:
    return spark.read.parquet(path).where((F.col("graph") == graph) & (F.col("method") == method) & (F.col("p") == p)).select("i", "part")


def block_sql(n: str, p: int) -> str:
    return f"CAST(least((i * {p}) // ({n}), {p - 1}) AS INTEGER)"


def random_sql(p: int, seed: int = 42) -> str:
    return f"CAST(({mix_sql('i', seed)} * {p}) >> 31 AS INTEGER)"


def cyclic_sql(p: int) -> str:
    return f"CAST(i % {p} AS INTEGER)"
