"""Tests of packed graphs: one pass reads the entries where joins moved them before."""

from __future__ import annotations

from collections import Counter

import numpy as np
import pytest
from pyspark.sql import functions as F

from gridspan.functions.mixing import mix
from gridspan.operators import graph_parts as G
from gridspan.operators import measures as M
from gridspan.operators import packed as K
from gridspan.operators import spmv as S
from gridspan.plans.study import Graph, layout_measures
from gridspan.sources import generators


@pytest.fixture(scope="module")
def scale_free(spark):
    e = generators.rmat(spark, 8, 4).where("i <> j").distinct().cache()
    return Graph(spark, "test:packed", e, 260, True)  # the last vertices have no entries


def _small_cells(monkeypatch):
    for name, value in (("CELL", 64), ("BLOCK", 300), ("DEAL", 100)):
        monkeypatch.setattr(K, name, value)


def _links(edges, label):
    links = Counter()
    for i, j in edges:
        links[i, label[j]] += 1
    return links


def test_mixed_is_mix(spark):
    some = np.array([0, 1, 77, 2**31 - 1, 2**31 + 5, 2**40 + 3])
    rows = spark.createDataFrame([(int(x),) for x in some], "i LONG").select("i", mix(F.col("i"), 9).alias("m")).collect()
    assert {r["i"]: r["m"] for r in rows} == dict(zip(some.tolist(), K.mixed(some, 9).tolist(), strict=True))


def test_pack_keeps_every_entry_once(spark, monkeypatch):
    _small_cells(monkeypatch)
    pairs = [(10 * i, 10 * j) for i in range(40) for j in range(i % 7)] + [(0, 10), (0, 10), (30, 30)]
    e = spark.createDataFrame(pairs, "i LONG, j LONG").repartition(3)
    ids = np.arange(0, 400, 10)
    for loops in (False, True):
        src, dst, v = K.arrays(K.pack(e, ids, loops))
        want = {p for p in pairs if loops or p[0] != p[1]}
        assert sorted(zip(ids[src].tolist(), ids[dst].tolist(), strict=True)) == sorted(want) and (v == 1).all()
    assert K.entry_count(K.pack(e.where("i < 0"), ids)) == 0


def test_contract_adds_parallel_entries(scale_free, monkeypatch):
    _small_cells(monkeypatch)
    edges = [(r["i"], r["j"]) for r in scale_free.entries.collect()]
    up = np.arange(260) % 11
    src, dst, v = K.arrays(K.contract(K.pack(scale_free.entries, np.arange(260)), up, 11))
    want = Counter((int(up[i]), int(up[j])) for i, j in edges if up[i] != up[j])
    assert dict(zip(zip(src.tolist(), dst.tolist(), strict=True), v.tolist(), strict=True)) == want


def test_best_labels_against_a_loop(scale_free):
    g = scale_free.packed
    edges = [(r["i"], r["j"]) for r in scale_free.entries.collect()]
    label = (np.arange(260) * 7 % 5).astype(np.int32)
    links = _links(edges, label.tolist())
    want = {}
    for i in {i for i, _ in edges}:
        other = [(n, -t) for (k, t), n in links.items() if k == i and t != label[i]]
        if other:
            n, t = max(other)
            want[i] = (-t, n - links[i, int(label[i])])
    few = lambda cell: (cell[0], *K.best_of_few(K.links_to(cell, label, 5), label[cell[0]].astype(np.int64), np.ones(5, bool)))
    for kernel in (lambda cell: K.best_of_many(cell, label), few):
        rows, target, gain = K.proposed(g, kernel)
        assert {int(i): (int(t), x) for i, t, x in zip(rows, target, gain, strict=True) if t >= 0} == want


def test_admitted_stays_within_limits():
    rows, target, gain = np.arange(6), np.array([0, 0, 0, 1, 1, 1]), np.array([1.0, 5.0, 3.0, 2.0, 2.0, 9.0])
    w, used = np.array([[1.0], [4.0], [3.0], [1.0], [1.0], [9.0]]), np.array([[1.0], [2.0]])
    assert sorted(K.admitted(rows, target, gain, w, used, np.array([8.0])).tolist()) == [1, 2]
    assert sorted(K.admitted(rows, target, gain, w, used, np.array([8.0]), passes=3).tolist()) == [1, 2, 3, 4]


@pytest.mark.parametrize("rule", ["row", "grid"])
def test_measures_of_packed_rows_are_those_of_joins(spark, scale_free, monkeypatch, rule):
    """Structured layouts were joined with their entries for every measure."""
    joined = Graph(spark, "test:joined", scale_free.entries, 260)
    assert joined.packed is None and scale_free.packed is not None
    for p in (4, 16, 64):
        a, b = (layout_measures(g, p, rules=(rule,)).collect() for g in (scale_free, joined))
        assert a == b and [x.schema for x in (layout_measures(scale_free, p), layout_measures(joined, p))][0].simpleString()


def test_structured_layout_has_no_join_and_the_same_entries(scale_free):
    lay = scale_free.layout("grid", "graph", 4)
    assert "Join" not in lay.placed._jdf.queryExecution().optimizedPlan().toString()
    part = {r["i"]: r["part"] for r in scale_free.parts("graph", 4).collect()}
    assert all(r["part"] == part[r["i"]] % 2 + part[r["j"]] // 2 * 2 for r in lay.placed.collect())
    x = S.integer_vector(scale_free.vertices)
    fast, slow = ({r["i"]: r["x"] for r in y.collect()} for y in (S.multiply(lay, x), S.multiply_naive(scale_free.entries, x)))
    assert fast == slow


def test_connectivity_and_cut(spark, scale_free):
    label = np.arange(260) % 5
    parts = spark.createDataFrame([(i, int(q)) for i, q in enumerate(label)], "i LONG, part INT")
    assert K.connectivity(scale_free.packed, label, 5) == M.connectivity_volume(scale_free.entries, parts).first()[0]
    assert K.cut(scale_free.packed, label, 5) == M.edge_cut(scale_free.entries, parts).first()["cut"]


def test_nets_of_a_symmetric_graph_need_no_second_packing(scale_free):
    """Refined from the same start, with nets packed by themselves and with the graph's own rows."""
    start = scale_free.parts("graph", 4)
    a, b = (G.hypergraph_parts(scale_free.vertices, scale_free.entries, 4, start=start, graph=g).collect() for g in (None, scale_free.packed))
    assert Counter(a) == Counter(b) and len(a) == 260


def test_two_constraints_hold(spark):
    """Many light vertices around few heavy ones: parts full of one weight left no room for the other."""
    rng = np.random.default_rng(5)
    docs, tokens = 200, 3000
    pairs = {(i, docs + int(t)) for i in range(docs) for t in np.minimum((tokens * rng.random(40) ** 3).astype(int), tokens - 1)}
    e = spark.createDataFrame([x for i, j in pairs for x in ((i, j, 1.0), (j, i, 1.0))], "i LONG, j LONG, v DOUBLE")
    g = Graph(spark, "test:two", e, docs + tokens, True)
    w = g.parts("multi", 8).join(g.vertices, "i").groupBy("part").agg(F.count("i").alias("rows"), F.sum("nnz").alias("nnz")).collect()
    for c in ("rows", "nnz"):
        assert max(r[c] for r in w) * 8 / sum(r[c] for r in w) <= 1.12


def test_without_packing_the_scheme_goes_on_by_joins(spark, scale_free, monkeypatch):
    monkeypatch.setattr(K, "HELD", 100)
    parts = G.graph_parts(scale_free.vertices, scale_free.entries, 4)
    assert parts.count() == 260 and scale_free.packed is None
