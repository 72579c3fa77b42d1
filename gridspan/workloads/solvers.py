"""Queries on iterations and eigensolvers."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators import eigen as E
from ..operators import iterative as I
from ..operators import matrix as X
from ..operators import spectral as P
from ..operators import spmv as S
from ..operators.layout import grid_layout
from ..plans.study import Graph, squarest
from ..session import kept
from ..sources import graphs
from .layouts import BASE, main
from .registry import query, with_ctes


def _pagerank_sql(steps: int) -> str:
    ctes = [
        *BASE,
        "d AS MATERIALIZED (SELECT i, count(*) AS d FROM entries GROUP BY i)",
        "r0 AS (SELECT i, 1.0::DOUBLE / (SELECT n FROM n) AS r FROM vert)",
    ]
    for k in range(steps):
        ctes += [
            f"l{k} AS (SELECT coalesce(sum(r), 0) AS lost FROM r{k} LEFT JOIN d USING (i) WHERE d.d IS NULL)",
            f"c{k} AS MATERIALIZED (SELECT e.j AS i, sum(r.r / d.d) AS c FROM entries e JOIN r{k} r ON r.i = e.i JOIN d ON d.i = e.i GROUP BY e.j)",
            f"r{k + 1} AS MATERIALIZED (SELECT v.i, 0.15 / (SELECT n FROM n) + 0.85 * (SELECT lost FROM l{k}) / (SELECT n FROM n) + 0.85 * coalesce(c, 0) AS r FROM vert v LEFT JOIN c{k} USING (i))",
        ]
    return with_ctes(*ctes, select=f"SELECT i, round(r, 9) AS rank FROM r{steps}")


@query("pagerank5", _pagerank_sql(5))
def pagerank5(spark: SparkSession, sf_dir: str) -> DataFrame:
    g = main(spark, sf_dir)
    return I.pagerank(g.entries, g.vertices, g.n, steps=5).select("i", F.round("rank", 9).alias("rank"))


def small(spark: SparkSession, sf_dir: str) -> tuple[Graph, DataFrame]:
    """The link graph of hosts and its normalised Laplacian."""
    g = Graph.named(spark, sf_dir, "host_target")
    return g, kept(spark, ("laplacian", sf_dir, "host_target"), lambda: X.laplacian(g.entries))


_solved: dict[tuple, E.EigenResult] = {}


def solved(spark: SparkSession, sf_dir: str) -> tuple[Graph, DataFrame, E.EigenResult]:
    """Four pairs of the small Laplacian over a frozen grid layout, once per session."""
    g, lap = small(spark, sf_dir)
    key = (spark.sparkContext.applicationId, sf_dir)
    if key not in _solved:
        m = S.assemble(grid_layout(lap, g.parts("block", 4), squarest(4)))
        _solved[key] = E.krylov_schur(I.placed_operator(m), g.vertices, k=4, tol=1e-3, max_basis=20)
        m.release()
    return g, lap, _solved[key]


def _ones(*names: str) -> str:
    return " UNION ALL ".join(f"SELECT '{n}' AS name, 1 AS got" for n in names)


@query("eigen_checks", _ones("residuals", "orthogonal", "top_is_two", "descending"))
def eigen_checks(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A bipartite graph's normalised Laplacian has 2 as its largest value; pairs meet the tolerance."""
    _, lap, r = solved(spark, sf_dir)
    res = E.eigen_residuals(I.operator_of(lap), r)
    ok = {"residuals": max(res) <= 2e-3 * 2, "orthogonal": E.orthogonality(r) < 1e-6, "top_is_two": abs(r.values[0] - 2) < 1e-3, "descending": bool((np.diff(r.values) <= 1e-9).all())}
    return spark.createDataFrame([(k, int(v)) for k, v in ok.items()], "name STRING, got INT")


@query("eigen_block", _ones("top_is_two", "agrees"))
def eigen_block(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Blocks of two, against single vectors."""
    g, lap, r = solved(spark, sf_dir)
    b = E.block_krylov(I.operator_of(lap), g.vertices, k=2, block=2, tol=1e-2, max_basis=8)
    ok = {"top_is_two": abs(b.values[0] - 2) < 1e-2, "agrees": bool(np.allclose(np.sort(b.values)[::-1], r.values[:2], atol=3e-2))}
    return spark.createDataFrame([(k, int(v)) for k, v in ok.items()], "name STRING, got INT")


@query("eigen_lobpcg", _ones("top_is_two", "agrees"))
def eigen_lobpcg(spark: SparkSession, sf_dir: str) -> DataFrame:
    g, lap, r = solved(spark, sf_dir)
    b = E.lobpcg(I.operator_of(lap), g.vertices, k=2, tol=1e-2, most=20)
    ok = {"top_is_two": abs(b.values[0] - 2) < 3e-2, "agrees": bool(np.allclose(b.values, r.values[:2], atol=5e-2))}
    return spark.createDataFrame([(k, int(v)) for k, v in ok.items()], "name STRING, got INT")


@query("eigen_nonsymmetric", _ones("top_is_two"))
def eigen_nonsymmetric(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The random-walk form has the same values as the symmetric one."""
    g, _ = small(spark, sf_dir)
    rw = kept(spark, ("laplacian_rw", sf_dir, "host_target"), lambda: X.laplacian(g.entries, "rw"))
    r = E.krylov_schur(I.operator_of(rw), g.vertices, k=2, tol=1e-3, max_basis=16, symmetric=False)
    return spark.createDataFrame([("top_is_two", int(abs(r.values[0] - 2) < 5e-3))], "name STRING, got INT")


@query("bipartite_split", _ones("all_across"))
def bipartite_split(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The vector of the value 2 splits the sides: every nonzero crosses."""
    g, _, r = solved(spark, sf_dir)
    row = P.bipartite_split(g.entries, r).first()
    return spark.createDataFrame([("all_across", int(row["share"] > 0.97))], "name STRING, got INT")


@query("power_method", _ones("top_is_two"))
def power_method(spark: SparkSession, sf_dir: str) -> DataFrame:
    g, lap = small(spark, sf_dir)
    start = g.vertices.select("i", E.start_vector(g.vertices).alias("x"))
    value, _, _ = I.power_iteration(I.operator_of(lap), start, tol=1e-5, most=60)
    return spark.createDataFrame([("top_is_two", int(abs(value - 2) < 2e-2))], "name STRING, got INT")


@query(
    "orthogonalise",
    with_ctes(
        graphs.SQL["host_target"],
        "n AS (SELECT max(greatest(i, j)) + 1 AS n FROM entries)",
        "vert AS (SELECT unnest(range((SELECT n FROM n))) AS i)",
        "q AS (SELECT i, 1 / sqrt((SELECT n FROM n)) AS q, CAST(i AS DOUBLE) AS y FROM vert)",
        "h AS (SELECT sum(q * y) AS h FROM q)",
        select="SELECT i, round(y - (SELECT h FROM h) * q, 6) AS y FROM q",
    ),
)
def orthogonalise(spark: SparkSession, sf_dir: str) -> DataFrame:
    g = Graph.named(spark, sf_dir, "host_target")
    frame = g.vertices.select("i", F.array(F.lit(1 / np.sqrt(g.n))).alias("q"), F.col("i").cast("double").alias("y"))
    return E.orthogonalise(frame, 1)[0].select("i", (F.round("y", 6) + 0.0).alias("y"))


_CG = """a AS MATERIALIZED (SELECT i, j, -1.0::DOUBLE AS v FROM entries UNION ALL SELECT i, i, count(*) + 1.0 FROM entries GROUP BY i),
b AS (SELECT i, CAST(1 + i % 5 AS DOUBLE) AS x FROM vert),
rr0 AS (SELECT sum(x * x) AS s FROM b), y0 AS MATERIALIZED (SELECT a.i, sum(v * b.x) AS y FROM a JOIN b ON b.i = a.j GROUP BY a.i),
al0 AS (SELECT (SELECT s FROM rr0) / sum(b.x * y) AS al FROM b LEFT JOIN y0 USING (i)),
s1 AS MATERIALIZED (SELECT b.i, (SELECT al FROM al0) * b.x AS x, b.x - (SELECT al FROM al0) * coalesce(y, 0) AS r, b.x AS d FROM b LEFT JOIN y0 USING (i)),
rr1 AS (SELECT sum(r * r) AS s FROM s1), d1 AS MATERIALIZED (SELECT i, x, r, r + (SELECT s FROM rr1) / (SELECT s FROM rr0) * d AS d FROM s1),
y1 AS MATERIALIZED (SELECT a.i, sum(v * d1.d) AS y FROM a JOIN d1 ON d1.i = a.j GROUP BY a.i),
al1 AS (SELECT (SELECT s FROM rr1) / sum(d * y) AS al FROM d1 LEFT JOIN y1 USING (i))"""


@query("cg2", with_ctes(graphs.SQL["host_target"], "n AS (SELECT max(greatest(i, j)) + 1 AS n FROM entries)", "vert AS (SELECT unnest(range((SELECT n FROM n))) AS i)", _CG, select="SELECT i, round(x + (SELECT al FROM al1) * d, 6) AS x FROM d1"))
def cg2(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Two steps of conjugate gradients on D - A + I."""
    g = Graph.named(spark, sf_dir, "host_target")
    own = g.entries.select("i").distinct().select("i", F.col("i").alias("j"), F.lit(1.0).alias("v"))
    a = X.laplacian(g.entries, "comb").unionByName(own).groupBy("i", "j").agg(F.sum("v").alias("v"))
    x, _, _ = I.conjugate_gradient(I.operator_of(a), g.vertices.select("i", (F.lit(1.0) + F.col("i") % 5).alias("x")), tol=0.0, most=2)
    return x.select("i", F.round("x", 6).alias("x"))


@query("spectral_uses", _ones("clusters", "anomaly", "commute"))
def spectral_uses(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Clusters, anomaly scores and commute times come for every vertex or pair asked for."""
    g, _, r = solved(spark, sf_dir)
    clusters = P.spectral_clusters(r, 3).agg(F.count(F.lit(1)).alias("n"), F.countDistinct("cluster").alias("k")).first()
    scores = P.spectral_anomaly(r).agg(F.count(F.lit(1)).alias("n"), F.min("score").alias("lo")).first()
    z = g.entries.count()
    times = P.commute_time(r, X.row_degrees(g.entries), g.entries.select("i", "j"), float(z)).agg(F.count(F.lit(1)).alias("n"), F.min("time").alias("lo")).first()
    ok = {"clusters": clusters["n"] == g.n and clusters["k"] <= 3, "anomaly": scores["n"] == g.n and scores["lo"] >= 0, "commute": times["n"] == z and times["lo"] >= 0}
    return spark.createDataFrame([(k, int(v)) for k, v in ok.items()], "name STRING, got INT")
