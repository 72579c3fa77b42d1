"""Tests of what the second review asked for."""

from __future__ import annotations

import os
from collections import Counter

import duckdb
import numpy as np
import pytest
from pyspark.sql import functions as F

from gridspan.operators import layout as L
from gridspan.operators import measures as M
from gridspan.plans.study import Graph, squarest
from gridspan.sources import generators, graphs
from gridspan.sources import nearest as N
from gridspan.workloads import QUERIES, SQL


def _cosine_ranking(rows, k):
    """Every pair, as a plain loop: score by sums from left to right, rounded; ties to the smaller id."""
    fine = [(i, [float(np.float32(x)) for x in e]) for i, e in rows if e is not None and all(x is not None and np.isfinite(x) for x in e) and any(e)]
    unit = {}
    for i, e in fine:
        s = 0.0
        for x in e:
            s += x * x
        unit[i] = [x / s**0.5 for x in e]
    out = set()
    for i, u in unit.items():
        score = []
        for j, w in unit.items():
            if i != j:
                s = 0.0
                for a, b in zip(u, w, strict=True):
                    s += a * b
                score.append((-round(s, 9), j))
        out |= {(i, j, r + 1) for r, (_, j) in enumerate(sorted(score)[:k])}
    return out


def test_nearest_is_exact_with_copies_and_ties(spark, monkeypatch):
    rng = np.random.default_rng(3)
    base = rng.integers(-3, 4, (60, 6)).astype(float).tolist()  # few values, so that many scores tie
    rows = [(7 * k % 211, base[k % 60]) for k in range(150)] + [(300 + k, base[0]) for k in range(40)]
    rows += [(400, [0.0] * 6), (401, None), (402, [1.0, None, 0.0, 0.0, 0.0, 0.0]), (403, [float("inf")] + [1.0] * 5), (404, [2 * x for x in base[0]])]
    for name, value in (("TILE", 16), ("BLOCK", 64), ("PACK", 24)):
        monkeypatch.setattr(N, name, value)
    got = N.nearest(spark.createDataFrame(rows, "vec_id LONG, embedding ARRAY<FLOAT>"), 8)
    assert {tuple(r) for r in got.collect()} == _cosine_ranking(rows, 8)


def test_nearest_plan_makes_no_pairs(spark, sf_dir):
    """Vectors met each other as joined rows before, one row a pair."""
    plan = N.nearest(spark.read.parquet(f"{sf_dir}/embeddings.parquet"), 8)._jdf.queryExecution().optimizedPlan().toString()
    assert plan.count("Join") == 1 and "MapInArrow" in plan


def test_nearest_of_few(spark):
    few = spark.createDataFrame([(5, [1.0, 0.0]), (2, [1.0, 0.0])], "vec_id LONG, embedding ARRAY<FLOAT>")
    assert {tuple(r) for r in N.nearest(few, 8).collect()} == {(5, 2, 1), (2, 5, 1)}
    assert N.nearest(few.where("vec_id < 0"), 8).count() == 0
    assert few.where(F.col("vec_id") == 5).transform(N.nearest, 8).count() == 0


READERS = ("blocks_profile", "break_even", "join_anti", "mesh_profile", "performance_profile", "pivot_runs", "reduction_eigen", "reduction_excluding", "reduction_summary", "reduction_table", "rmat_profile", "strong_scaling")


def _typed(row):
    return tuple(round(float(x), 6) if isinstance(x, float) or hasattr(x, "as_tuple") else x for x in row)


@pytest.mark.parametrize("name", READERS)
def test_query_reads_a_given_table(spark, sf_dir, name):
    """Its result is that of its SQL, and follows from rows that Spark reads."""
    con = duckdb.connect()
    for t in ("orders", "lineitem", "customer"):
        path = f"{sf_dir}/{t}.parquet"
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM read_parquet('{path + '/*.parquet' if os.path.isdir(path) else path}')")
    got = QUERIES[name](spark, sf_dir)
    assert got.inputFiles()
    rows = [_typed(r) for r in got.collect()]
    assert rows and Counter(rows) == Counter(_typed(r) for r in con.execute(SQL[name]).fetchall())


@pytest.mark.parametrize("rule,method", [("row", "block"), ("row", "random"), ("grid", "block"), ("grid", "random"), ("edge", "random")])
def test_measures_by_masks_and_rules(spark, rule, method):
    """Joins give the same layout as rules on ids; routes counted one by one give the same measures as masks. 64 parts use the sign bit."""
    e = generators.rmat_directed(spark, 8, 4).where("i % 3 <> 1").distinct().withColumn("v", F.lit(1.0)).cache()  # not symmetric
    g = Graph(spark, f"test:{rule}{method}", e, 256)
    for p in (16, 64):
        fast = L.edge_random_layout(e, g.vertices, p) if rule == "edge" else g.layout(rule, method, p)
        slow = fast if rule == "edge" else (L.row_layout if rule == "row" else lambda *a: L.grid_layout(a[0], a[1], squarest(p)))(e, g.parts(method, p), p)
        assert "Join" not in fast.placed._jdf.queryExecution().optimizedPlan().toString()
        assert Counter(map(tuple, fast.placed.select("i", "j", "part").collect())) == Counter(map(tuple, slow.placed.select("i", "j", "part").collect()))
        want = M.max_messages(slow).first().asDict() | M.total_volume(slow).first().asDict()
        assert {k: v for k, v in M.measures(fast).first().asDict().items() if k in want} == want


def test_pairs_are_kept_once(spark, sf_dir):
    """The graph of documents and tokens was kept in both directions."""
    e = graphs.entries(spark, sf_dir, "doc_token")
    kept = spark.read.parquet(*{f.rsplit("/", 1)[0] for f in e.inputFiles()})
    assert kept.columns == ["i", "j"] and 2 * kept.count() == e.count()


def test_coarsest_graph_comes_as_arrays(spark, monkeypatch):
    """The driver held every edge of the coarsest graph as a row object; ties followed the order of tasks."""
    from gridspan.operators import graph_parts as G

    e = generators.rmat(spark, 8, 4).cache()
    v = Graph(spark, "test:coarse", e, 256).vertices
    w = G.vertex_weights(v, "multi")
    monkeypatch.setattr("pyspark.sql.classic.dataframe.DataFrame.toPandas", None)
    ids, weight, src, dst, value = G._arrays(w, e, 2)
    assert ids.tolist() == list(range(256)) and weight.shape == (256, 2) and len(src) == len(dst) == len(value) == e.count()
    assert set(zip(ids[src].tolist(), ids[dst].tolist(), strict=True)) == {(r["i"], r["j"]) for r in e.collect()}
    first, again = ({tuple(r) for r in G._coarsest(x, w, 4, [90.0, 2.0 * e.count() / 4]).collect()} for x in (e, e.repartition(7, "j")))
    assert first == again and len(first) == 256
