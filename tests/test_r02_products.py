"""Tests of products on packed rows, and of graphs that are built in them."""

from __future__ import annotations

import numpy as np
import pytest
from pyspark.sql import functions as F

from gridspan.operators import packed as K
from gridspan.operators import packed_product as P
from gridspan.operators import parts as R
from gridspan.operators import spmv as S
from gridspan.operators.layout import GridShape
from gridspan.operators.matrix import vertices
from gridspan.plans import study
from gridspan.plans.study import Graph
from gridspan.session import LOOP_CONF, settings
from gridspan.sources import generators, graphs


@pytest.fixture(scope="module")
def odd(spark):
    """Loops, repeated entries, values other than 1 and vertices without entries."""
    e = generators.rmat(spark, 8, 4).select("i", "j", (1 + (F.col("i") + F.col("j")) % 3).cast("double").alias("v"))
    return Graph(spark, "test:odd", e.unionByName(e.where("i < 9")).cache(), 260)


@pytest.fixture(scope="module")
def plain(spark):
    e = generators.rmat(spark, 8, 4).where("i <> j").select("i", "j").distinct().withColumn("v", F.lit(1.0)).cache()
    return Graph(spark, "test:plain", e, 260, True)


def _exchanges(plan) -> int:
    """Of the plan that runs; what is kept beneath a scan of memory is not part of it."""
    below = plan.children()
    return int("ShuffleExchange" in plan.getClass().getSimpleName()) + sum(_exchanges(below.apply(k)) for k in range(below.size()))


def _product(m, x):
    with settings(m.placed.sparkSession, LOOP_CONF):
        piece = P.pieces(m, x).persist()
        y = P.product_packed(m, piece)
        return {r["i"]: r["x"] for r in P.entries_of(m, y).collect()}, _exchanges(y._jdf.queryExecution().executedPlan())


@pytest.mark.parametrize("grid", [GridShape(4, 1), GridShape(2, 2), GridShape(4, 4)])
@pytest.mark.parametrize("name", ["odd", "plain"])
def test_packed_product_is_the_naive_one_and_moves_no_nonzeros(request, monkeypatch, grid, name):
    """Each nonzero was a row of the JVM: 31.7 million of them took 4 s a product."""
    g = request.getfixturevalue(name)
    for k, v in (("GROUP", 100), ("DEAL", 70)):
        monkeypatch.setattr(P, k, v)
    want = {r["i"]: r["x"] for r in S.multiply_naive(g.entries, S.integer_vector(g.vertices)).collect()}
    for method in ("block", "random"):
        m = P.assemble_packed(g.packed or g.entries, g.part_array(method, grid.p), grid.p, grid)
        assert m.groups.max() > 1
        found, exchanges = _product(m, S.integer_array(g.n))
        assert found == want and exchanges == 2  # entries of x to the parts, partial sums to the owners
        m.release()


def test_pairs_of_groups_are_those_of_a_join(spark, monkeypatch):
    """Parts that share an order were joined row by row: 144 million pairs at 60 times sf0.1."""
    for k, v in (("CELL", 64), ("BLOCK", 300), ("DEAL", 100)):
        monkeypatch.setattr(K, k, v)
    lines = [(g * 10**11 - 5, (g * 7 + k * k) % 90) for g in range(60) for k in range(g % 9)] + [(7, k) for k in range(40)] + [(7, 3)]
    frame = spark.createDataFrame(lines, "g LONG, i LONG").repartition(3)
    src, dst, v = K.arrays(K.Packed(K.pack_groups(frame, 5000), 90))
    want = {(a, b) for g, a in lines for h, b in lines if g == h and a != b}
    assert sorted(zip(src.tolist(), dst.tolist(), strict=True)) == sorted(want) and (v == 1).all()


def test_part_part_by_rows_is_the_join(spark, sf_dir, tmp_path):
    assert graphs.packed_rows(spark, sf_dir, "part_part") is not None
    want = {(r["i"], r["j"], r["v"]) for r in graphs.part_part(spark, sf_dir).collect()}
    g = Graph.named(spark, sf_dir, "part_part")
    found = [(r["i"], r["j"], r["v"]) for r in g.entries.collect()]
    assert set(found) == want and len(found) == len(want) and g.n == 1 + max(i for i, _, _ in want)
    assert {(r["i"], r["nnz"]) for r in g.vertices.collect()} == {(r["i"], r["nnz"]) for r in vertices(g.entries, g.n).collect()}
    # nulls meet nothing, and numbers that the driver can't hold go by the join
    some = "l_orderkey LONG, l_partkey LONG"
    spark.createDataFrame([(1, 2), (1, 5), (1, None), (None, 5), (None, 2)], some).write.parquet(f"{tmp_path}/a/lineitem.parquet")
    spark.createDataFrame([(1, 2), (1, 2**40)], some).write.parquet(f"{tmp_path}/b/lineitem.parquet")
    assert sorted((r["i"], r["j"]) for r in graphs.entries(spark, f"{tmp_path}/a", "part_part").collect()) == [(2, 5), (5, 2)]
    assert graphs.packed_rows(spark, f"{tmp_path}/b", "part_part") is None
    assert sorted((r["i"], r["j"]) for r in graphs.entries(spark, f"{tmp_path}/b", "part_part").collect()) == [(2, 2**40), (2**40, 2)]


def test_parts_by_number_are_the_parts(spark):
    v = spark.range(1000).select(F.col("id").alias("i"))
    for p in (4, 16, 64):
        assert (R.numbered_parts("block", 1000, p) == R.part_array(R.block_parts(v, 1000, p), 1000)).all()
        assert (R.numbered_parts("random", 1000, p) == R.part_array(R.random_parts(v, p), 1000)).all()
    assert R.numbered_parts("graph", 1000, 4) is None


def test_integer_array_is_the_integer_vector(spark):
    x = {r["i"]: r["x"] for r in S.integer_vector(spark.range(500).select(F.col("id").alias("i"))).collect()}
    assert x == dict(enumerate(S.integer_array(500).tolist()))


def test_run_table_takes_packed_rows(plain, monkeypatch):
    monkeypatch.setattr(study, "assemble", None)  # nonzeros row by row
    rows = study.spmv_study(plain, (4,), times=1).collect()
    assert len(rows) == 6 and all(r["seconds"] > 0 for r in rows)


def test_reuse_partitions_once(plain, monkeypatch):
    """The map was made once for the seconds, and again for the layout."""
    made = []
    real = study.graph_parts
    monkeypatch.setattr(study, "graph_parts", lambda *a, **b: made.append(1) or real(*a, **b))
    g = Graph(plain.spark, "test:reuse", plain.entries, 260, True)
    assert study.reuse_study(g, 4, times=1).count() == 1 and len(made) == 1
    assert np.bincount(g.part_array("graph", 4), minlength=4).sum() == 260
