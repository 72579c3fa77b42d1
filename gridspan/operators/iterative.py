"""Iterations on products: power method, PageRank, conjugate gradients."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..session import discard, materialize

Product = Callable[[DataFrame], DataFrame]


def operator_of(entries: DataFrame) -> Product:
    """y = A x by join and sum; ``spmv.multiply_placed`` gives the same over a frozen layout."""

    def apply(x: DataFrame) -> DataFrame:
        return entries.join(x.withColumnRenamed("i", "j"), "j").groupBy("i").agg(F.sum(F.col("v") * F.col("x")).alias("x"))

    return apply


def placed_operator(matrix) -> Product:
    from .spmv import multiply_placed

    return lambda x: multiply_placed(matrix, x)


def aligned(x: DataFrame, y: DataFrame) -> DataFrame:
    """x with y's values beside it, 0 where y has none."""
    return x.join(y.withColumnRenamed("x", "y"), "i", "left").select("i", "x", F.coalesce("y", F.lit(0.0)).alias("y"))


def power_iteration(apply: Product, start: DataFrame, tol: float = 1e-6, most: int = 200) -> tuple[float, DataFrame, int]:
    """(dominant eigenvalue, unit vector, products): Rayleigh quotients until their change is small."""
    norm = start.agg(F.sqrt(F.sum(F.col("x") ** 2))).first()[0]
    x, value = start.select("i", (F.col("x") / norm).alias("x")), 0.0
    for k in range(most):
        met = materialize(aligned(x, apply(x)), "power")
        dot, norm = met.agg(F.sum(F.col("x") * F.col("y")), F.sqrt(F.sum(F.col("y") ** 2))).first()
        x = met.select("i", (F.col("y") / norm).alias("x"))
        if k and abs(dot - value) <= tol * max(1.0, abs(dot)):
            return dot, x, k + 1
        value = dot
    return value, x, most


def link_matrix(entries: DataFrame) -> DataFrame:
    """Entries (j, i, 1 / d_i) of the matrix that spreads each vertex's rank over its links; a layout can be made of it."""
    out = entries.groupBy("i").agg(F.count(F.lit(1)).alias("d"))
    return entries.select("i", "j").join(out, "i").select(F.col("j").alias("i"), F.col("i").alias("j"), (F.lit(1.0) / F.col("d")).alias("v"))


def pagerank(entries: DataFrame, vertices: DataFrame, n: int, damping: float = 0.85, steps: int = 5, tol: float | None = None, spread: Product | None = None) -> DataFrame:
    """i, rank: fixed steps, or until the sum of changes is below tol. Mass of vertices without links is spread evenly.

    ``spread`` is the product with ``link_matrix``, for instance over a frozen layout; without it links are joined anew in each step.
    """
    out = entries.groupBy("i").agg(F.count(F.lit(1)).alias("d"))
    links = materialize(entries.select("i", "j").join(out, "i"), "links") if spread is None else None
    r = materialize(vertices.select("i").join(out, "i", "left").select("i", F.isnull("d").alias("dangling"), F.lit(1.0 / n).alias("rank")), "rank")
    while True:
        lost = r.agg(F.coalesce(F.sum(F.when(F.col("dangling"), F.col("rank"))), F.lit(0.0))).first()[0]
        if spread is None:
            came = links.join(r.select("i", "rank"), "i").groupBy(F.col("j").alias("i")).agg(F.sum(F.col("rank") / F.col("d")).alias("came"))
        else:
            came = spread(r.select("i", F.col("rank").alias("x"))).withColumnRenamed("x", "came")
        fresh = r.join(came, "i", "left").select("i", "dangling", (F.lit((1 - damping) / n + damping * lost / n) + damping * F.coalesce("came", F.lit(0.0))).alias("rank"), F.col("rank").alias("old"))
        fresh = materialize(fresh, "rank")
        change = fresh.agg(F.sum(F.abs(F.col("rank") - F.col("old")))).first()[0] if tol is not None else None
        discard(r)
        r = fresh.drop("old")
        steps -= 1
        if (tol is None and steps <= 0) or (tol is not None and (change <= tol or steps < -200)):
            return r.select("i", "rank")


def conjugate_gradient(apply: Product, b: DataFrame, tol: float = 1e-8, most: int = 200) -> tuple[DataFrame, float, int]:
    """(solution, residual norm, steps) of A x = b for a symmetric positive definite operator; b: i, x."""
    s = materialize(b.select("i", F.lit(0.0).alias("x"), F.col("x").alias("r"), F.col("x").alias("d")), "cg")
    rr = s.agg(F.sum(F.col("r") ** 2)).first()[0] or 0.0
    goal, k = tol * tol * rr, 0
    while rr > goal and k < most:
        y = apply(s.select("i", F.col("d").alias("x"))).withColumnRenamed("x", "y")
        met = materialize(s.join(y, "i", "left").fillna(0.0, ["y"]), "cg")
        alpha = rr / met.agg(F.sum(F.col("d") * F.col("y"))).first()[0]
        met = met.select("i", (F.col("x") + alpha * F.col("d")).alias("x"), (F.col("r") - alpha * F.col("y")).alias("r"), "d")
        fresh = met.agg(F.sum(F.col("r") ** 2)).first()[0]
        s = materialize(met.select("i", "x", "r", (F.col("r") + fresh / rr * F.col("d")).alias("d")), "cg")
        rr, k = fresh, k + 1
    return s.select("i", "x"), rr**0.5, k
