"""Structured rows of the experiment tables, run tables of our own, and eigensolves with known spectra.

Measures of structured layouts follow from a partitioner that SQL can't express, and seconds from
the machine: these queries have no SQL twin. Tests recompute the measures from the part maps.
"""

from __future__ import annotations

from collections.abc import Callable
from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators import eigen as E
from ..operators import iterative as I
from ..operators import matrix as X
from ..plans.study import Graph, eigen_study, layout_measures, reuse_study, spmv_study
from .layouts import main
from .registry import query
from .studies import WEAK_STEPS, _rmat

STRUCTURED = ("graph", "hyper", "multi")


@query("w_layout_structured")
def w_layout_structured(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The structured rows beside ``w_layout_measures``: document-token graph, 16 parts."""
    return layout_measures(main(spark, sf_dir), 16, STRUCTURED)


@query("w_strong_structured")
def w_strong_structured(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The structured rows beside ``w_strong_measures``."""
    return reduce(DataFrame.unionByName, [layout_measures(_rmat(spark, 10), p, ("graph",)) for p in (4, 16, 64)])


@query("w_weak_structured")
def w_weak_structured(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The structured rows beside ``w_weak_measures``: graph and parts grow by four together."""
    return reduce(DataFrame.unionByName, [layout_measures(_rmat(spark, scale), p, ("graph",)).select(F.lit(scale).alias("scale"), "*") for scale, p in WEAK_STEPS])


@query("w_eigen_structured")
def w_eigen_structured(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The structured rows beside ``w_eigen_measures``: one and two constraints."""
    return layout_measures(Graph.named(spark, sf_dir, "part_part"), 4, ("graph", "multi"))


@query("w_spmv_runs")
def w_spmv_runs(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Seconds of 100 products by layout, graph and part count, from the median of three."""
    graphs = [(main(spark, sf_dir), (16,)), (Graph.named(spark, sf_dir, "part_part"), (4,)), (_rmat(spark, 10), (4, 16, 64))]
    return reduce(DataFrame.unionByName, [spmv_study(g, ps) for g, ps in graphs])


@query("w_eigen_runs")
def w_eigen_runs(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Ten pairs at 1e-3 over four grid layouts: seconds, seconds in products and their share, balance."""
    return eigen_study(Graph.named(spark, sf_dir, "host_target"), (4,), repeats=1, rules=("grid",))


@query("w_reuse")
def w_reuse(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Products after which partitioning once has paid for itself, from measured seconds."""
    return reuse_study(Graph.named(spark, sf_dir, "part_part"), 4)


def path_graph(spark: SparkSession, n: int) -> tuple[DataFrame, DataFrame]:
    """(entries, vertices) of a path."""
    forth = spark.range(n - 1).select(F.col("id").alias("i"), (F.col("id") + 1).alias("j"), F.lit(1.0).alias("v"))
    e = forth.unionByName(forth.select(F.col("j").alias("i"), F.col("i").alias("j"), "v"))
    return e, spark.range(n).select(F.col("id").alias("i"))


def cube_graph(spark: SparkSession, d: int) -> tuple[DataFrame, DataFrame]:
    """(entries, vertices) of the d-dimensional cube: its spectrum has repeated values."""
    v = spark.range(1 << d).select(F.col("id").alias("i"))
    return v.select("i", F.explode(F.array(*[F.col("i").bitwiseXOR(F.lit(1 << k)) for k in range(d)])).alias("j"), F.lit(1.0).alias("v")), v


PATH, CUBE = 12, 4
_PATH_SQL = f"SELECT CAST(row_number() OVER (ORDER BY k DESC) AS INTEGER) AS rank, round(1 - cos(pi() * k / {PATH - 1}), 4) AS value FROM range({PATH}) AS r(k) QUALIFY rank <= {{most}}"
_CUBE_SQL = f"SELECT CAST(row_number() OVER (ORDER BY bit_count(k) DESC) AS INTEGER) AS rank, round(2 * bit_count(k) / {CUBE}, 4) AS value FROM range({1 << CUBE}) AS r(k) QUALIFY rank <= {{most}}"


def _ranked(spark: SparkSession, values) -> DataFrame:
    return spark.createDataFrame([(k + 1, round(float(x), 4) + 0.0) for k, x in enumerate(values)], "rank INT, value DOUBLE")


def _register(name: str, sql: str, make: Callable, solve: Callable, kind: str = "sym") -> None:
    @query(name, sql)
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        entries, vertices = make(spark)
        return _ranked(spark, solve(I.operator_of(X.laplacian(entries, kind)), vertices))


_path, _cube = (lambda spark: path_graph(spark, PATH)), (lambda spark: cube_graph(spark, CUBE))
_register("eigen_path", _PATH_SQL.format(most=4), _path, lambda a, v: E.krylov_schur(a, v, k=4, tol=1e-8, max_basis=PATH).values)
_register("eigen_path_rw", _PATH_SQL.format(most=3), _path, lambda a, v: E.krylov_schur(a, v, k=3, tol=1e-8, max_basis=PATH, symmetric=False).values, "rw")
_register("eigen_cube_block", _CUBE_SQL.format(most=3), _cube, lambda a, v: E.block_krylov(a, v, k=3, block=2, tol=1e-8, max_basis=10).values)
_register("eigen_path_lobpcg", _PATH_SQL.format(most=2), _path, lambda a, v: E.lobpcg(a, v, k=2, tol=1e-5, most=30).values)
_register("power_cube", _CUBE_SQL.format(most=1), _cube, lambda a, v: [I.power_iteration(a, v.select("i", E.start_vector(v).alias("x")), tol=1e-8, most=60)[0]])
