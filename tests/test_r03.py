"""Tests for the findings of the third review."""

from __future__ import annotations

import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from gridspan.operators import layout as L
from gridspan.operators import packed_product as P
from gridspan.operators import spmv as S
from gridspan.plans.order_runs import order_runs
from gridspan.plans.published import LAYOUTS
from gridspan.plans.study import Graph
from gridspan.sources import generators
from gridspan.workloads import QUERIES


def test_pivot_has_every_layout(spark, sf_dir):
    """Two of the six layouts had no column, so that a third of the runs went missing."""
    wide = QUERIES["pivot_runs"](spark, sf_dir)
    assert wide.columns == ["graph", "p", *LAYOUTS]
    back = wide.unpivot(["graph", "p"], list(LAYOUTS), "layout", "seconds").where("seconds is not null")
    runs = order_runs(spark, sf_dir, LAYOUTS).select("graph", "p", "layout", "seconds")
    assert runs.count() == back.count() and not runs.exceptAll(back).count()
    assert not wide.where(F.coalesce(*LAYOUTS).isNull()).count()


@pytest.fixture(scope="module")
def odd(spark):
    """Loops, repeated entries, values other than 1 and vertices without entries; not symmetric."""
    e = generators.rmat_directed(spark, 8, 4).select("i", "j", (1 + (F.col("i") + F.col("j")) % 3).cast("double").alias("v"))
    return Graph(spark, "test:r03", e.unionByName(e.where("i < 9")).cache(), 260)


def _values(df):
    return {r["i"]: r["x"] for r in df.collect()}


def _counted(path):
    """A kernel that notes how many nonzeros it takes."""

    def kernel(left: pa.Table, right: pa.Table) -> pa.Table:
        with open(path, "a") as f:
            f.write(f"{left.num_rows}\n")
        return S.csr_kernel(left, right)

    return kernel


@pytest.mark.parametrize("packed", [True, False])
def test_blocked_product_takes_bounded_groups(odd, packed, monkeypatch, tmp_path):
    """A kernel took all nonzeros of a part as rows: 3,026 MB of an executor on 0.51 GB."""
    monkeypatch.setattr(S, "GROUPED", 20)
    monkeypatch.setattr(P, "GROUP", 100)
    x = S.integer_vector(odd.vertices)
    want = _values(S.multiply_naive(odd.entries, x))
    if packed:
        monkeypatch.setattr(S, "assemble", None)  # nonzeros row by row
        for rule, method in (("grid", "random"), ("row", "block")):
            assert _values(S.multiply(odd.layout(rule, method, 4), x, "blocked")) == want
        return
    monkeypatch.setattr(S, "csr_kernel", _counted(f"{tmp_path}/sizes"))
    lay = L.grid_layout(odd.entries, odd.parts("random", 4), L.GridShape(2, 2), swapped=True)
    assert _values(S.multiply(lay, x, "blocked")) == want
    sizes = [int(n) for n in open(f"{tmp_path}/sizes")]
    assert sum(sizes) == odd.entries.count() and max(sizes) < sum(sizes) / 8  # 4 parts


def test_blocked_product_of_odd_shapes(odd, spark):
    """Transposed, by a layout without a rule, of a vector with gaps, and of entries without an end."""
    x = S.integer_vector(odd.vertices)
    back = odd.entries.select(F.col("j").alias("i"), F.col("i").alias("j"), "v")
    lay = odd.layout("grid", "random", 4)
    assert _values(S.multiply(lay, x, "blocked", transpose=True)) == _values(S.multiply_naive(back, x))
    assert _values(S.multiply(L.column_layout(odd.entries, odd.parts("random", 4), 4), x, "blocked")) == _values(S.multiply_naive(odd.entries, x))
    some = x.where("i % 5 <> 2")
    found = _values(S.multiply(lay, some, "blocked"))
    assert {i: y for i, y in found.items() if y} == _values(S.multiply_naive(odd.entries, some))  # rows without a given entry sum up to 0
    none = odd.entries.limit(0)
    assert S.multiply(L.grid_layout(none, odd.parts("random", 4), L.GridShape(2, 2), rule=odd.rule("random", 4)), x, "blocked").count() == 0


def test_nonzeros_are_exchanged_once(odd):
    """They were merged by groups between two exchanges before they lay at their parts."""
    m = P.assemble_packed(odd.entries, odd.part_array("random", 4), 4, L.GridShape(2, 2))
    plan = m.placed._jdf.queryExecution().optimizedPlan().toString()
    assert plan.count("Exchange") == 1 and "FlatMapGroupsInArrow" not in plan
    m.release()
