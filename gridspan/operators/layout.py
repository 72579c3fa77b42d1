"""Edge rules and layouts: who holds each nonzero, and who owns each vector entry.

A rule takes the coordinates of the row's and the column's vertex in a grid of parts. The row
layout is the grid rule on a p x 1 grid, the column layout on a 1 x p grid.
"""

from __future__ import annotations

from collections.abc import Callable, Iterable
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.mixing import bin_of, mix_pair, mix_pair_sql
from .matrix import block_histogram
from .parts import random_parts


@dataclass(frozen=True)
class GridShape:
    """p_r x p_c parts, numbered down the columns."""

    p_r: int
    p_c: int

    @property
    def p(self) -> int:
        return self.p_r * self.p_c

    @property
    def message_bound(self) -> int:
        return self.p_r + self.p_c - 2


@dataclass(frozen=True)
class Layout:
    """placed: i, j, v, part; owners: i, owner; p parts on a grid (None where a rule has none); the owner by its id where a rule gives it."""

    placed: DataFrame
    owners: DataFrame
    p: int
    grid: GridShape | None = None
    name: str = ""
    owner: Callable[[Column], Column] | None = None


def row_coordinate(part: Column, grid: GridShape, swapped: bool = False) -> Column:
    return (F.floor(part / grid.p_c) if swapped else part % grid.p_r).cast("int")


def column_coordinate(part: Column, grid: GridShape, swapped: bool = False) -> Column:
    return (part % grid.p_c if swapped else F.floor(part / grid.p_r)).cast("int")


def grid_part(row_part: Column, column_part: Column, grid: GridShape, swapped: bool = False) -> Column:
    """Part of a nonzero: the row coordinate of its row's part, the column coordinate of its column's part."""
    return (row_coordinate(row_part, grid, swapped) + column_coordinate(column_part, grid, swapped) * grid.p_r).cast("int")


def with_ends(entries: DataFrame, parts: DataFrame, rule: Callable[[Column], Column] | None = None) -> DataFrame:
    """Entries with ri and rj, the parts of both ends: two joins on plain keys, or none where a rule gives the part of an id."""
    if rule is not None:
        return entries.select("i", "j", "v", rule(F.col("i")).alias("ri"), rule(F.col("j")).alias("rj"))
    a = parts.select("i", F.col("part").alias("ri"))
    b = parts.select(F.col("i").alias("j"), F.col("part").alias("rj"))
    return entries.join(a, "i").join(b, "j").select("i", "j", "v", "ri", "rj")


def grid_layout(entries: DataFrame, parts: DataFrame, grid: GridShape, swapped: bool = False, name: str = "grid", rule: Callable[[Column], Column] | None = None) -> Layout:
    placed = with_ends(entries, parts, rule).select("i", "j", "v", grid_part(F.col("ri"), F.col("rj"), grid, swapped).alias("part"))
    own = grid_part(F.col("part"), F.col("part"), grid, swapped) if swapped else F.col("part")
    return Layout(placed, parts.select("i", own.alias("owner")), grid.p, grid, name, None if swapped else rule)


def row_layout(entries: DataFrame, parts: DataFrame, p: int, name: str = "row", rule: Callable[[Column], Column] | None = None) -> Layout:
    """Each nonzero with its row; one join, or none by a rule."""
    placed = entries.join(parts, "i").select("i", "j", "v", "part") if rule is None else entries.select("i", "j", "v", rule(F.col("i")).alias("part"))
    return Layout(placed, parts.select("i", F.col("part").alias("owner")), p, GridShape(p, 1), name, rule)


def column_layout(entries: DataFrame, parts: DataFrame, p: int, name: str = "column", rule: Callable[[Column], Column] | None = None) -> Layout:
    placed = entries.join(parts.withColumnRenamed("i", "j"), "j").select("i", "j", "v", "part") if rule is None else entries.select("i", "j", "v", rule(F.col("j")).alias("part"))
    return Layout(placed, parts.select("i", F.col("part").alias("owner")), p, GridShape(1, p), name)


def plain_block_layout(entries: DataFrame, vertices: DataFrame, n: int, grid: GridShape) -> tuple[Layout, DataFrame]:
    """Consecutive rows by consecutive columns; x lives along the columns, so y's owners differ from x's.

    Returns the layout (owners: of y, by rows dealt over their grid row) and the owners of x.
    """

    def stripe(c: str, k: int) -> Column:
        return F.least(F.expr(f"({c} * {k}) div {max(n, 1)}"), F.lit(k - 1)).cast("int")

    fine = F.least(F.expr(f"(i * {grid.p}) div {max(n, 1)}"), F.lit(grid.p - 1)).cast("int")
    placed = entries.select("i", "j", "v", (stripe("i", grid.p_r) + stripe("j", grid.p_c) * grid.p_r).cast("int").alias("part"))
    own_y = vertices.select("i", (F.floor(fine / grid.p_c) + (fine % grid.p_c) * grid.p_r).cast("int").alias("owner"))
    own_x = vertices.select("i", ((fine % grid.p_r) + F.floor(fine / grid.p_r) * grid.p_r).cast("int").alias("owner"))
    return Layout(placed, own_y, grid.p, grid, "plain_block"), own_x


def cyclic_grid_layout(entries: DataFrame, vertices: DataFrame, grid: GridShape) -> Layout:
    placed = entries.select("i", "j", "v", ((F.col("i") % grid.p_r) + (F.col("j") % grid.p_c) * grid.p_r).cast("int").alias("part"))
    own = ((F.col("i") % grid.p_r) + (F.col("i") % grid.p_c) * grid.p_r).cast("int")
    return Layout(placed, vertices.select("i", own.alias("owner")), grid.p, grid, "grid_cyclic")


def edge_random_layout(entries: DataFrame, vertices: DataFrame, p: int, seed: int = 42) -> Layout:
    """Each nonzero to any part: the general case, whose messages no grid bounds."""
    placed = entries.select("i", "j", "v", bin_of(mix_pair(F.col("i"), F.col("j"), seed), p).alias("part"))
    return Layout(placed, random_parts(vertices, p, seed).withColumnRenamed("part", "owner"), p, None, "edge_random")


def candidates(p: int) -> list[tuple[GridShape, bool]]:
    """All factorisations of p, plain and with interchanged coordinates."""
    return [(GridShape(r, p // r), s) for r in range(1, p + 1) if p % r == 0 for s in (False, True)]


def grid_scores(entries: DataFrame, parts: DataFrame, p: int, choices: Iterable[tuple[GridShape, bool]] | None = None) -> DataFrame:
    """p_r, p_c, swapped, nnz_imbalance of each candidate: all follow from one p x p histogram."""
    spark = entries.sparkSession
    choices = list(choices) if choices is not None else candidates(p)
    table = spark.createDataFrame([(g.p_r, g.p_c, s) for g, s in choices], "p_r INT, p_c INT, swapped BOOLEAN")
    cells = block_histogram(entries, parts)
    row = F.when(F.col("swapped"), F.floor(F.col("a") / F.col("p_c"))).otherwise(F.col("a") % F.col("p_r"))
    column = F.when(F.col("swapped"), F.col("b") % F.col("p_c")).otherwise(F.floor(F.col("b") / F.col("p_r")))
    load = cells.join(F.broadcast(table), F.lit(True)).groupBy("p_r", "p_c", "swapped", (row + column * F.col("p_r")).cast("long").alias("part")).agg(F.sum("nnz").alias("nnz"))
    return load.groupBy("p_r", "p_c", "swapped").agg(F.round(F.max("nnz") * p / F.sum("nnz"), 6).alias("nnz_imbalance"))


def best_grid(entries: DataFrame, parts: DataFrame, p: int, bound: int | None = None) -> tuple[GridShape, bool]:
    """The candidate of least imbalance whose message bound is small enough; ties to the squarest grid."""
    rows = grid_scores(entries, parts, p).collect()  # one row per factorisation of p
    fine = [r for r in rows if bound is None or r["p_r"] + r["p_c"] - 2 <= bound] or rows
    best = min(fine, key=lambda r: (r["nnz_imbalance"], r["p_r"] + r["p_c"], r["swapped"], r["p_r"]))
    return GridShape(best["p_r"], best["p_c"]), best["swapped"]


def placed_sql(rule: str, p_r: int, p_c: int, seed: int = 42) -> str:
    """CTEs parts(i, part), entries(i, j) to placed(i, j, part) and owners(i, owner)."""
    if rule == "edge_random":
        return f"placed AS (SELECT i, j, CAST(({mix_pair_sql('i', 'j', seed)} * {p_r * p_c}) >> 31 AS INTEGER) AS part FROM entries), owners AS (SELECT i, part AS owner FROM parts)"
    if rule == "cyclic":
        return f"placed AS (SELECT i, j, CAST(i % {p_r} + (j % {p_c}) * {p_r} AS INTEGER) AS part FROM entries), owners AS (SELECT i, CAST(i % {p_r} + (i % {p_c}) * {p_r} AS INTEGER) AS owner FROM parts)"
    row, column = (f"a.part // {p_c}", f"b.part % {p_c}") if rule == "swapped" else (f"a.part % {p_r}", f"b.part // {p_r}")
    own = row.replace("a.", "") + f" + ({column.replace('b.', '')}) * {p_r}" if rule == "swapped" else "part"
    return f"""placed AS MATERIALIZED (SELECT e.i, e.j, CAST(({row}) + ({column}) * {p_r} AS INTEGER) AS part FROM entries e JOIN parts a ON e.i = a.i JOIN parts b ON e.j = b.i),
owners AS (SELECT i, CAST({own} AS INTEGER) AS owner FROM parts)"""
