"""The study: layouts by name over graphs and part counts, their measures, product and solve times."""

from __future__ import annotations

import time
from collections.abc import Callable
from dataclasses import dataclass

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators import packed
from ..operators.graph_parts import graph_parts, hypergraph_parts
from ..operators.layout import GridShape, Layout, grid_layout, row_layout
from ..operators.matrix import laplacian, vertices
from ..operators.measures import measures, nonzero_imbalance, vector_imbalance
from ..operators.packed_product import assemble_packed, pieces, product_packed
from ..operators.parts import block_parts, lookup_rule, numbered_parts, part_array, part_rule, random_parts
from ..operators.spmv import assemble, integer_array, integer_vector, multiply_naive, product
from ..session import LOOP_CONF, keep, kept, settings
from ..sources import graphs

#: partitioner of each family name.
PARTITIONERS = ("block", "random", "graph", "hyper", "multi")
SQUARES = {4: GridShape(2, 2), 16: GridShape(4, 4), 64: GridShape(8, 8)}


@dataclass
class Graph:
    """Entries, all vertices and their number; ``symmetric``: each entry is there in both directions, once; ``rows``: the entries where they are packed already."""

    spark: SparkSession
    key: str
    entries: DataFrame
    n: int
    symmetric: bool = False
    rows: packed.Packed | None = None

    @classmethod
    def named(cls, spark: SparkSession, sf_dir: str, name: str) -> Graph:
        return cls(spark, f"{sf_dir}:{name}", graphs.entries(spark, sf_dir, name), graphs.vertex_count(spark, sf_dir, name), name not in graphs.DIRECTED, graphs.packed_rows(spark, sf_dir, name))

    @property
    def vertices(self) -> DataFrame:
        return kept(self.spark, ("vertices", self.key.replace("/", "_")), lambda: vertices(self.entries, self.n, packed.degrees(self.rows) if self.rows is not None else None))

    def _keep(self, what: tuple, build):
        return keep(self.spark, (*what, self.key.replace("/", "_")), build)

    @property
    def packed(self) -> packed.Packed | None:
        """The entries as packed rows, once per session; None if they aren't symmetric, have loops or repeated entries, or too many vertices."""

        def build() -> packed.Packed | None:
            g = packed.pack(self.entries, np.arange(self.n))
            return g if packed.entry_count(g) == self.entries.count() else None

        if self.rows is not None:
            return self.rows
        return self._keep(("packed",), build) if self.symmetric and self.n <= packed.HELD else None

    @property
    def unit(self) -> bool:
        """All values are 1."""
        return self._keep(("unit",), lambda: not self.entries.where(~F.col("v").eqNullSafe(F.lit(1.0))).limit(1).count())

    def part_array(self, method: str, p: int) -> np.ndarray:
        """The 1D map as an array on the driver, for graphs of at most ``packed.HELD`` vertices."""
        by_number = numbered_parts(method, self.n, p)
        return self._keep(("array", method, p), lambda: part_array(self.parts(method, p), self.n)) if by_number is None else by_number

    def rule(self, method: str, p: int):
        """The part as a function of the id: by arithmetic, or by the array of a structured map."""
        rule = part_rule(method, self.n, p)
        if rule is None and self.n <= packed.HELD:
            rule = self._keep(("rule", method, p), lambda: lookup_rule(self.spark, self.part_array(method, p)))
        return rule

    def parts_key(self, method: str, p: int) -> tuple:
        return ("parts", self.key.replace("/", "_"), method, p)

    def parts(self, method: str, p: int) -> DataFrame:
        """The 1D map of a partitioner by name; structured ones are computed once and reused by every analysis."""
        if method == "block":
            return block_parts(self.vertices, self.n, p)
        if method == "random":
            return random_parts(self.vertices, p)
        key = self.parts_key(method, p)
        if method == "graph":
            return kept(self.spark, key, lambda: graph_parts(self.vertices, self.entries, p, graph=self.packed))
        if method == "multi":
            return kept(self.spark, key, lambda: graph_parts(self.vertices, self.entries, p, weights="multi", tol=[0.1, 0.1], graph=self.packed))
        if method == "hyper":
            return kept(self.spark, key, lambda: hypergraph_parts(self.vertices, self.entries, p, start=self.parts("graph", p), graph=self.packed))
        raise ValueError(f"unknown partitioner {method}")

    def layout(self, rule: str, method: str, p: int, grid: GridShape | None = None) -> Layout:
        name = f"{rule}_{method}"
        if rule == "row":
            return row_layout(self.entries, self.parts(method, p), p, name, self.rule(method, p))
        return grid_layout(self.entries, self.parts(method, p), grid or SQUARES.get(p) or squarest(p), name=name, rule=self.rule(method, p))


def squarest(p: int) -> GridShape:
    r = max(d for d in range(1, int(p**0.5) + 1) if p % d == 0)
    return GridShape(p // r, r)


@dataclass(frozen=True)
class Traffic:
    """What the measures of a layout follow from: nonzeros per part, and entries sent per (source, target) of each phase."""

    nonzeros: np.ndarray
    owned: np.ndarray
    expand: np.ndarray
    fold: np.ndarray

    @property
    def sent(self) -> np.ndarray:
        return (self.expand > 0).sum(axis=1) + (self.fold > 0).sum(axis=1)

    @property
    def received(self) -> np.ndarray:
        return (self.expand > 0).sum(axis=0) + (self.fold > 0).sum(axis=0)


def traffic(graph: Graph, rule: str, method: str, p: int) -> Traffic:
    """One pass over the packed rows. Part a of a vertex keeps its entries with column part b at (row coordinate of a, column
    coordinate of b); in a symmetric graph the rows that hold a column are its own columns."""
    grid = GridShape(p, 1) if rule == "row" else SQUARES.get(p) or squarest(p)
    part = graph.part_array(method, p)
    rc, cc = np.arange(p) % grid.p_r, np.arange(p) // grid.p_r
    cells, rows, columns = packed.met(graph.packed, part, rc, cc)
    a, b = np.nonzero(cells)
    expand, fold = np.zeros((p, p), np.int64), np.zeros((p, p), np.int64)
    for q in range(p):
        expand[q, np.arange(grid.p_r) + cc[q] * grid.p_r] += rows[q]
        fold[rc[q] + np.arange(grid.p_c) * grid.p_r, q] += columns[q]
    for m in (expand, fold):
        np.fill_diagonal(m, 0)
    nonzeros = np.bincount(rc[a] + cc[b] * grid.p_r, cells[a, b], p).astype(np.int64)
    return Traffic(nonzeros, np.bincount(part, minlength=p), expand, fold)


def packed_measures(graph: Graph, rule: str, method: str, p: int) -> DataFrame:
    """The row of ``measures`` by one pass over the packed rows."""
    m = traffic(graph, rule, method, p)

    def imbalance(x: np.ndarray) -> float:
        return float(x.max() * p / x.sum()) if x.sum() else 1.0

    row = (f"{rule}_{method}", p, imbalance(m.nonzeros), imbalance(m.owned), int(m.sent.max()), int(m.received.max()), int(m.expand.sum()), int(m.fold.sum()), int(m.expand.sum() + m.fold.sum()))
    out = graph.spark.createDataFrame([row], "layout STRING, p INT, nnz_imbalance DOUBLE, vector_imbalance DOUBLE, max_sent LONG, max_received LONG, volume_expand LONG, volume_fold LONG, volume LONG")
    return out.withColumns({c: F.round(c, 6) for c in ("nnz_imbalance", "vector_imbalance")})


def layout_measures(graph: Graph, p: int, methods: tuple[str, ...] = ("block", "random"), rules: tuple[str, ...] = ("row", "grid")) -> DataFrame:
    """One row of measures per layout."""
    out = None
    fast = packed.held(graph.n, p) and graph.packed is not None
    for rule in rules:
        for method in methods:
            row = packed_measures(graph, rule, method, p) if fast else measures(graph.layout(rule, method, p))
            out = row if out is None else out.unionByName(row)
    return out


def time_spmv(graph: Graph, rule: str, method: str, p: int, times: int = 5) -> float:
    """Median seconds of one product over a frozen layout; partitioning and distribution are left out.

    Nonzeros lie in packed rows where the graph has them, else row by row.
    """
    if rule != "naive" and packed.held(graph.n, p) and graph.packed is not None and graph.unit:
        m = assemble_packed(graph.packed, graph.part_array(method, p), p, GridShape(p, 1) if rule == "row" else SQUARES.get(p) or squarest(p))
        x = pieces(m, integer_array(graph.n)).persist()
        x.count()
        taken = _median(graph, lambda: product_packed(m, x), times, LOOP_CONF)
        x.unpersist()
        m.release()
        return taken
    x = integer_vector(graph.vertices).persist()
    x.count()
    if rule == "naive":
        run = lambda: multiply_naive(graph.entries, x)
        m = None
    else:
        m = assemble(graph.layout(rule, method, p))
        m.placed.count(), m.routes.count(), m.owners.count()
        run = lambda: product(m, x)
    taken = _median(graph, run, times, {} if m is None else LOOP_CONF)
    x.unpersist()
    if m is not None:
        m.release()
    return taken


def _median(graph: Graph, run: Callable[[], DataFrame], times: int, conf: dict[str, str]) -> float:
    taken = []
    for _ in range(times):
        began = time.time()
        with settings(graph.spark, conf):
            run().write.format("noop").mode("overwrite").save()
        taken.append(time.time() - began)
    return sorted(taken)[len(taken) // 2]


def spmv_study(graph: Graph, ps: tuple[int, ...] = (4, 16), methods: tuple[str, ...] = ("block", "random", "graph"), times: int = 3) -> DataFrame:
    """graph, p, layout, seconds of 100 products (extrapolated from the median of ``times``)."""
    rows = [(graph.key.rsplit(":", 1)[-1], p, f"{rule}_{m}", 100 * time_spmv(graph, rule, m, p, times)) for p in ps for rule in ("row", "grid") for m in methods]
    return graph.spark.createDataFrame(rows, "graph STRING, p INT, layout STRING, seconds DOUBLE")


def eigen_study(graph: Graph, ps: tuple[int, ...] = (4,), methods: tuple[str, ...] = ("block", "random", "graph", "multi"), k: int = 10, tol: float = 1e-3, repeats: int = 2, rules: tuple[str, ...] = ("row", "grid")) -> DataFrame:
    """graph, p, layout, mean seconds of solves, seconds in products, their share, and the balance of nonzeros and vector entries."""
    from ..operators.eigen import repeat_solve
    from ..operators.iterative import placed_operator

    lap = Graph(graph.spark, f"{graph.key}.lap", kept(graph.spark, ("laplacian", graph.key.replace("/", "_")), lambda: laplacian(graph.entries)), graph.n)
    rows = []
    for p in ps:
        for rule in rules:
            for method in methods:
                parts = graph.parts(method, p)
                layout = row_layout(lap.entries, parts, p) if rule == "row" else grid_layout(lap.entries, parts, squarest(p))
                m = assemble(layout)
                mean, runs = repeat_solve(placed_operator(m), graph.vertices, repeats, k=k, tol=tol)
                inside = sum(r.seconds_spmv for r in runs) / len(runs)
                balance = (float(f(layout).first()[0]) for f in (nonzero_imbalance, vector_imbalance))
                rows.append((graph.key.rsplit(":", 1)[-1], p, f"{rule}_{method}", runs[0].n_spmv, mean, inside, inside / mean, *balance))
                m.release()
    return graph.spark.createDataFrame(rows, "graph STRING, p INT, layout STRING, n_spmv INT, seconds DOUBLE, seconds_spmv DOUBLE, spmv_share DOUBLE, nnz_imbalance DOUBLE, vector_imbalance DOUBLE")


def reuse_study(graph: Graph, p: int, method: str = "graph", times: int = 3) -> DataFrame:
    """graph, p, seconds of partitioning once, of a product over block rows and over the structured grid, and the products that pay for it."""
    from .published import break_even

    vertices, rows = graph.vertices, graph.packed
    began = time.time()
    fresh = graph_parts(vertices, graph.entries, p, graph=rows) if method == "graph" else hypergraph_parts(vertices, graph.entries, p, graph=rows)
    fresh.write.format("noop").mode("overwrite").save()
    t_part = time.time() - began
    if method == "graph":
        keep(graph.spark, graph.parts_key(method, p), lambda: fresh)  # what the layout takes: the same map, not made again
    measured = [(f"{graph.key.rsplit(':', 1)[-1]}, p={p}", t_part, time_spmv(graph, "row", "block", p, times), time_spmv(graph, "grid", method, p, times))]
    return break_even(graph.spark.createDataFrame(measured, "name STRING, t_part DOUBLE, t_base DOUBLE, t_ours DOUBLE"))


def shuffle_cost(layout: Layout) -> DataFrame:
    """Rows that the two shuffles of a product carry (local copies included) and non-empty foreign blocks."""
    expand = layout.placed.select("part", F.col("j").alias("i")).distinct().join(layout.owners, "i")
    fold = layout.placed.select("part", "i").distinct().join(layout.owners, "i")
    both = expand.select(F.lit("expand").alias("phase"), F.col("owner").alias("src"), F.col("part").alias("dst")).unionByName(fold.select(F.lit("fold").alias("phase"), F.col("part").alias("src"), F.col("owner").alias("dst")))
    per = both.groupBy("phase", "src", "dst").agg(F.count(F.lit(1)).alias("n"))
    return per.groupBy("phase").agg(F.sum("n").alias("rows"), F.count(F.lit(1)).alias("blocks"), F.count_if(F.expr("src <> dst")).alias("foreign_blocks"))
