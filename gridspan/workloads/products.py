"""Queries on matrices, generators and products."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.mixing import mix, mix_sql
from ..operators import layout as L
from ..operators import matrix as X
from ..operators import spmv as S
from ..plans.study import Graph
from ..session import materialize
from ..sources import generators, graphs
from ..sources.tables import load
from .layouts import BASE, main, parts_cte
from .registry import query, with_ctes

PROFILE = "SELECT CAST({n} AS BIGINT) AS rows, CAST(coalesce(sum(c), 0) AS BIGINT) AS nonzeros, coalesce(max(c), 0) AS max_row, CAST({n} - count(*) AS BIGINT) AS empty_rows FROM (SELECT count(*) AS c FROM entries GROUP BY i)"
_N = {"doc_token": "(SELECT count(*) FROM documents) + (SELECT count(*) FROM tid)", "page_target": "(SELECT count(*) FROM pages) + (SELECT count(*) FROM tid)", "page_links": "(SELECT count(*) FROM pages) + (SELECT count(*) FROM tid)"}


def _register_graph(name: str) -> None:
    n = _N.get(name, "(SELECT max(greatest(i, j)) + 1 FROM entries)")

    @query(f"graph_{name}", with_ctes(graphs.SQL[name], select=PROFILE.format(n=n)))
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        g = Graph.named(spark, sf_dir, name)
        return X.graph_profile(g.entries, g.n)


for _g in graphs.BUILDERS:
    _register_graph(_g)


@query("w_inputs", " UNION ALL ".join(f"(WITH {graphs.SQL[g]} SELECT '{g}' AS graph, count(*) AS nonzeros, CAST(sum(i) AS BIGINT) AS row_ids, CAST(sum(j) AS BIGINT) AS column_ids FROM entries)" for g in graphs.BUILDERS))
def w_inputs(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Size and id sums of every graph."""
    out = None
    found = graphs.all_sums(spark, sf_dir)
    for name in graphs.BUILDERS:
        row = found[name].select(F.lit(name).alias("graph"), "nonzeros", "row_ids", "column_ids")
        out = row if out is None else out.unionByName(row)
    return out


@query("graph_profile", with_ctes(*BASE, select=PROFILE.format(n=_N["doc_token"])))
def graph_profile(spark: SparkSession, sf_dir: str) -> DataFrame:
    g = main(spark, sf_dir)
    return X.graph_profile(g.entries, g.n)


@query("degree_histogram", with_ctes(*BASE, select="SELECT nnz, count(*) AS n_rows FROM (SELECT count(*) AS nnz FROM entries GROUP BY i) GROUP BY nnz"))
def degree_histogram(spark: SparkSession, sf_dir: str) -> DataFrame:
    return X.degree_histogram(main(spark, sf_dir).entries)


@query("degree_law", with_ctes(*BASE, "d AS (SELECT count(*) AS nnz FROM entries GROUP BY i)", select="SELECT CAST(floor(log2(nnz)) AS BIGINT) AS class, count(*) AS n_rows, CAST(sum(nnz) AS BIGINT) AS nnz, round(sum(nnz) / (SELECT sum(nnz) FROM d), 6) AS share FROM d GROUP BY 1"))
def degree_law(spark: SparkSession, sf_dir: str) -> DataFrame:
    return X.degree_law(main(spark, sf_dir).entries)


@query("symmetrize", with_ctes(graphs.SQL["page_links"], "s AS (SELECT i, j FROM entries UNION ALL SELECT j, i FROM entries)", select="SELECT i, j, CAST(count(*) AS DOUBLE) AS v FROM s GROUP BY i, j"))
def symmetrize(spark: SparkSession, sf_dir: str) -> DataFrame:
    return X.symmetrize(graphs.entries(spark, sf_dir, "page_links"))


@query("symmetrize_knn", with_ctes(graphs.SQL["knn"], "s AS (SELECT i, j FROM entries UNION ALL SELECT j, i FROM entries)", select="SELECT i, j, CAST(count(*) AS DOUBLE) AS v FROM s GROUP BY i, j"))
def symmetrize_knn(spark: SparkSession, sf_dir: str) -> DataFrame:
    return X.symmetrize(graphs.entries(spark, sf_dir, "knn"))


@query("both_directions", with_ctes(graphs.SQL["page_links"], select="SELECT i, j FROM entries UNION SELECT j, i FROM entries"))
def both_directions(spark: SparkSession, sf_dir: str) -> DataFrame:
    return graphs.both_directions(graphs.entries(spark, sf_dir, "page_links")).select("i", "j")


_DEG = "d AS (SELECT i, count(*) AS d FROM entries GROUP BY i)"


@query("laplacian_sym", with_ctes(graphs.SQL["host_target"], _DEG, select="SELECT e.i, e.j, round(-1 / sqrt(a.d * b.d), 9) AS v FROM entries e JOIN d a ON a.i = e.i JOIN d b ON b.i = e.j UNION ALL SELECT i, i, 1.0 FROM d"))
def laplacian_sym(spark: SparkSession, sf_dir: str) -> DataFrame:
    return X.laplacian(graphs.entries(spark, sf_dir, "host_target")).withColumn("v", F.round("v", 9))


@query("laplacian_comb", with_ctes(graphs.SQL["host_target"], _DEG, select="SELECT i, j, -1.0::DOUBLE AS v FROM entries UNION ALL SELECT i, i, CAST(d AS DOUBLE) FROM d"))
def laplacian_comb(spark: SparkSession, sf_dir: str) -> DataFrame:
    return X.laplacian(graphs.entries(spark, sf_dir, "host_target"), "comb")


@query("laplacian_rw", with_ctes(graphs.SQL["host_target"], _DEG, select="SELECT e.i, e.j, round(-1 / a.d, 9) AS v FROM entries e JOIN d a ON a.i = e.i UNION ALL SELECT i, i, 1.0 FROM d"))
def laplacian_rw(spark: SparkSession, sf_dir: str) -> DataFrame:
    return X.laplacian(graphs.entries(spark, sf_dir, "host_target"), "rw").withColumn("v", F.round("v", 9))


@query("compact_ids", with_ctes(graphs.SQL["customer_part"], "s AS (SELECT i * 3 + 5 AS i, j * 3 + 5 AS j FROM entries WHERE i % 7 <> 0 AND j % 7 <> 0)", "ids AS (SELECT i, row_number() OVER (ORDER BY i) - 1 AS k FROM (SELECT i FROM s UNION SELECT j FROM s))", select="SELECT a.k AS i, b.k AS j FROM s JOIN ids a ON a.i = s.i JOIN ids b ON b.i = s.j"))
def compact_ids(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = graphs.entries(spark, sf_dir, "customer_part").where("i % 7 <> 0 AND j % 7 <> 0").select((F.col("i") * 3 + 5).alias("i"), (F.col("j") * 3 + 5).alias("j"), "v")
    return X.compact_ids(e)[0].select("i", "j")


@query("compact_ids_whole", with_ctes(graphs.SQL["customer_part"], "s AS (SELECT i * 3 + 5 AS i, j * 3 + 5 AS j FROM entries)", "ids AS (SELECT i, row_number() OVER (ORDER BY i) - 1 AS k FROM (SELECT i FROM s UNION SELECT j FROM s))", select="SELECT a.k AS i, b.k AS j FROM s JOIN ids a ON a.i = s.i JOIN ids b ON b.i = s.j"))
def compact_ids_whole(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every entry of the graph, with gaps between the ids."""
    e = graphs.entries(spark, sf_dir, "customer_part").select((F.col("i") * 3 + 5).alias("i"), (F.col("j") * 3 + 5).alias("j"), "v")
    return X.compact_ids(e)[0].select("i", "j")


@query("permuted_view", with_ctes(graphs.SQL["host_target"], "n AS (SELECT max(greatest(i, j)) + 1 AS n FROM entries)", "vert AS (SELECT unnest(range((SELECT n FROM n))) AS i)", parts_cte("random", 4), "o AS (SELECT i, row_number() OVER (ORDER BY part, i) - 1 AS k FROM parts)", select="SELECT a.k AS i, b.k AS j FROM entries e JOIN o a ON a.i = e.i JOIN o b ON b.i = e.j"))
def permuted_view(spark: SparkSession, sf_dir: str) -> DataFrame:
    g = Graph.named(spark, sf_dir, "host_target")
    return X.permute(g.entries, g.parts("random", 4)).select("i", "j")


@query("largest_component", "SELECT CAST(max(n) AS BIGINT) AS vertices, CAST(2 * (max(n) - 1) AS BIGINT) AS nonzeros FROM (SELECT count(*) AS n FROM conversations GROUP BY conv_id)")
def largest_component(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Each conversation is a path, so the largest component is the longest conversation."""
    e = X.largest_component(graphs.entries(spark, sf_dir, "turns"))
    return e.agg(F.countDistinct("i").alias("vertices"), F.count(F.lit(1)).alias("nonzeros"))


RMAT_SCALE, MESH_WIDTH = 16, 400


@query("rmat_profile", with_ctes(generators.rmat_sql(RMAT_SCALE, edges="(SELECT l_orderkey * 8 + l_linenumber AS e FROM lineitem WHERE l_orderkey IS NOT NULL AND l_linenumber IS NOT NULL)"), select=PROFILE.format(n=1 << RMAT_SCALE)))
def rmat_profile(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Each line of an order draws an edge."""
    lines = load(spark, sf_dir, "lineitem").where("l_orderkey is not null and l_linenumber is not null").select((F.col("l_orderkey") * 8 + F.col("l_linenumber")).alias("e"))
    return X.graph_profile(generators.rmat(spark, RMAT_SCALE, edges=lines), 1 << RMAT_SCALE)


@query("mesh_profile", with_ctes(generators.mesh_of_sql("SELECT o_orderkey AS i FROM orders WHERE o_orderkey IS NOT NULL", MESH_WIDTH), select=PROFILE.format(n="(SELECT max(i) + 1 FROM cell)")))
def mesh_profile(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Orders by key on a mesh."""
    cells = load(spark, sf_dir, "orders").where("o_orderkey is not null").select(F.col("o_orderkey").alias("i"))
    return X.graph_profile(generators.mesh_of(cells, MESH_WIDTH), (cells.agg(F.max("i")).first()[0] or 0) + 1)


@query("blocks_profile", "SELECT 'symmetric' AS name, 1 AS got UNION ALL SELECT 'no_loops', 1 UNION ALL SELECT 'heavy_tail', 1 UNION ALL SELECT 'blocks_dense', 1")
def blocks_profile(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Checks of two-level blocks over the customers: symmetry, no loops, degrees far from even, blocks denser than the rest."""
    ids = materialize(graphs.number(load(spark, sf_dir, "customer").where("c_custkey is not null"), "c_custkey").select(F.col("k").alias("i")), "customers")
    n = ids.count()
    e = materialize(generators.two_level_blocks(spark, n, vertices=ids), "blocks")
    rev = e.select(F.col("j").alias("i"), F.col("i").alias("j"))
    odd = e.select("i", "j").exceptAll(rev).agg(F.count(F.lit(1)).alias("odd"))
    loops = e.agg(F.count_if(F.expr("i = j")).alias("loops"))
    tail = X.row_degrees(e).agg((F.max("nnz") > 4 * F.avg("nnz")).alias("tail"))
    b = generators.blocks(spark, n, vertices=ids).select("i", "block")
    inner = e.join(b, "i").join(b.select(F.col("i").alias("j"), F.col("block").alias("other")), "j").agg((F.count_if(F.expr("block = other")) > 0.1 * F.count(F.lit(1))).alias("dense"))
    met = odd.join(loops, F.lit(True)).join(tail, F.lit(True)).join(inner, F.lit(True))
    checks = [("symmetric", F.col("odd") == 0), ("no_loops", F.col("loops") == 0), ("heavy_tail", F.col("tail")), ("blocks_dense", F.col("dense"))]
    return met.select(F.explode(F.array(*[F.struct(F.lit(k).alias("name"), F.when(v, 1).otherwise(0).alias("got")) for k, v in checks])).alias("x")).select("x.*")


_X = f"x AS (SELECT i, {S.integer_vector_sql()} AS x FROM vert)"
_Y = "SELECT i, CAST(sum(x) AS DOUBLE) AS x FROM (SELECT e.i, x.x FROM entries e JOIN x ON x.i = e.j) GROUP BY i"


def _register_product(name: str, rule: str, method: str, strategy: str) -> None:
    @query(f"spmv_{name}", with_ctes(*BASE, _X, select=_Y))
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        g = main(spark, sf_dir)
        return S.multiply(g.layout(rule, method, 16), S.integer_vector(g.vertices), strategy)


for _n, _r, _m, _s in (("row_block", "row", "block", "routed"), ("grid_block", "grid", "block", "routed"), ("grid_random", "grid", "random", "routed"), ("grid_graph", "grid", "graph", "routed"), ("naive", "row", "block", "naive"), ("blocked", "grid", "random", "blocked"), ("broadcast", "grid", "block", "broadcast")):
    _register_product(_n, _r, _m, _s)

_GRID = (*BASE, parts_cte("block", 16), L.placed_sql("grid", 4, 4), _X)


def _placed(spark: SparkSession, sf_dir: str) -> tuple[S.PlacedMatrix, DataFrame, DataFrame]:
    g = main(spark, sf_dir)
    lay = g.layout("grid", "block", 16)
    m = S.assemble(lay)
    back = spark.createDataFrame([(k, q) for q, k in enumerate(m.keys)], "pkey INT, part INT")
    return m, S.integer_vector(g.vertices), back


@query("spmv_expand", with_ctes(*_GRID, select="SELECT part, count(*) AS n, CAST(sum(x) AS DOUBLE) AS x FROM (SELECT DISTINCT part, j FROM placed) JOIN x ON x.i = j GROUP BY part"))
def spmv_expand(spark: SparkSession, sf_dir: str) -> DataFrame:
    m, x, back = _placed(spark, sf_dir)
    return S.expand(m, x).join(F.broadcast(back), "pkey").groupBy("part").agg(F.count(F.lit(1)).alias("n"), F.sum("x").alias("x"))


_LOCAL = "SELECT part, placed.i, sum(x.x) AS y FROM placed JOIN x ON x.i = placed.j GROUP BY part, placed.i"


@query("spmv_local", with_ctes(*_GRID, select=f"SELECT part, count(*) AS n, CAST(sum(y) AS DOUBLE) AS y FROM ({_LOCAL}) GROUP BY part"))
def spmv_local(spark: SparkSession, sf_dir: str) -> DataFrame:
    m, x, back = _placed(spark, sf_dir)
    return S.local_multiply(m, S.expand(m, x)).join(F.broadcast(back), "pkey").groupBy("part").agg(F.count(F.lit(1)).alias("n"), F.sum("y").alias("y"))


@query("spmv_fold", with_ctes(*_GRID, select=f"SELECT owner AS part, count(*) AS n, CAST(sum(y) AS DOUBLE) AS y FROM ({_LOCAL}) l JOIN owners ON owners.i = l.i GROUP BY owner"))
def spmv_fold(spark: SparkSession, sf_dir: str) -> DataFrame:
    m, x, back = _placed(spark, sf_dir)
    y = S.fold(m, S.local_multiply(m, S.expand(m, x)))
    return y.join(F.broadcast(back.withColumnRenamed("pkey", "okey")), "okey").groupBy("part").agg(F.count(F.lit(1)).alias("n"), F.sum("y").alias("y"))


@query("spmv_sum", with_ctes(*_GRID, select="SELECT count(*) AS n, CAST(sum(s) AS DOUBLE) AS x FROM (SELECT sum(x.x) AS s FROM entries e JOIN x ON x.i = e.j GROUP BY e.i)"))
def spmv_sum(spark: SparkSession, sf_dir: str) -> DataFrame:
    m, x, _ = _placed(spark, sf_dir)
    return S.multiply_placed(m, x).agg(F.count(F.lit(1)).alias("n"), F.sum("x").alias("x"))


@query("spmv_transpose", with_ctes(graphs.SQL["page_links"], "n AS (SELECT max(greatest(i, j)) + 1 AS n FROM entries)", "vert AS (SELECT unnest(range((SELECT n FROM n))) AS i)", _X, select="SELECT j AS i, CAST(sum(x.x) AS DOUBLE) AS x FROM entries e JOIN x ON x.i = e.i GROUP BY j"))
def spmv_transpose(spark: SparkSession, sf_dir: str) -> DataFrame:
    g = Graph.named(spark, sf_dir, "page_links")
    return S.multiply(g.layout("grid", "block", 4), S.integer_vector(g.vertices), transpose=True)


@query("spmv_block", with_ctes(*BASE, _X, select="SELECT e.i, CAST(sum(x.x) AS DOUBLE) AS x0, CAST(sum(x.x * x.x) AS DOUBLE) AS x1 FROM entries e JOIN x ON x.i = e.j GROUP BY e.i"))
def spmv_block(spark: SparkSession, sf_dir: str) -> DataFrame:
    g = main(spark, sf_dir)
    xs = S.integer_vector(g.vertices).select("i", F.array("x", F.col("x") * F.col("x")).alias("x"))
    return S.multiply_block(g.entries, xs, 2).select("i", F.get("x", F.lit(0)).alias("x0"), F.get("x", F.lit(1)).alias("x1"))


@query(
    "spmv_chain3",
    with_ctes(
        *BASE,
        _X,
        "y1 AS MATERIALIZED (SELECT e.i, sum(x.x) AS x FROM entries e JOIN x ON x.i = e.j GROUP BY e.i)",
        "y2 AS MATERIALIZED (SELECT e.i, sum(y.x) AS x FROM entries e JOIN y1 y ON y.i = e.j GROUP BY e.i)",
        select="SELECT e.i, CAST(sum(y.x) AS DOUBLE) AS x FROM entries e JOIN y2 y ON y.i = e.j GROUP BY e.i",
    ),
)
def spmv_chain3(spark: SparkSession, sf_dir: str) -> DataFrame:
    g = main(spark, sf_dir)
    m = S.assemble(g.layout("grid", "random", 16))
    return S.repeat_multiply(m, S.integer_vector(g.vertices), 3, "chain")


@query("vector_remap", with_ctes(*BASE, "a AS (SELECT i, least((i * 16) // (SELECT n FROM n), 15) AS f FROM vert)", select="SELECT count(*) FILTER (f % 4 + (f // 4) * 4 <> f // 4 + (f % 4) * 4) AS moved FROM a"))
def vector_remap(spark: SparkSession, sf_dir: str) -> DataFrame:
    g = main(spark, sf_dir)
    lay, own_x = L.plain_block_layout(g.entries, g.vertices, g.n, L.GridShape(4, 4))
    return S.remap(S.integer_vector(g.vertices), own_x, lay.owners)[1]


@query("csr_chunks", with_ctes(graphs.SQL["host_target"], "n AS (SELECT max(greatest(i, j)) + 1 AS n FROM entries)", "vert AS (SELECT unnest(range((SELECT n FROM n))) AS i)", parts_cte("block", 4), L.placed_sql("grid", 2, 2), select="SELECT part, i // 64 AS chunk, count(*) AS n, CAST(sum(j) AS BIGINT) AS cols FROM placed GROUP BY ALL"))
def csr_chunks(spark: SparkSession, sf_dir: str) -> DataFrame:
    g = Graph.named(spark, sf_dir, "host_target")
    c = S.csr_chunks(g.layout("grid", "block", 4).placed, 64)
    return c.select("part", "chunk", F.size("rows").cast("long").alias("n"), F.aggregate("cols", F.lit(0).cast("long"), lambda a, x: a + x).alias("cols"))


@query("assemble_maps", with_ctes(*_GRID, select="SELECT part, count(DISTINCT i) AS row_map, count(DISTINCT j) AS col_map, count(*) AS nnz FROM placed GROUP BY part"))
def assemble_maps(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Row and column maps of each part: the vertices with a nonzero there."""
    lay = main(spark, sf_dir).layout("grid", "block", 16)
    return lay.placed.groupBy("part").agg(F.countDistinct("i").alias("row_map"), F.countDistinct("j").alias("col_map"), F.count(F.lit(1)).alias("nnz"))


@query("sample_edges", with_ctes(*BASE, select=f"SELECT count(*) AS n FROM entries WHERE {mix_sql('(i * 31 + j)', 5)} % 20 = 0"))
def sample_edges(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A reproducible sample of edges for estimates: a portable mix decides."""
    return main(spark, sf_dir).entries.where(mix(F.col("i") * 31 + F.col("j"), 5) % 20 == 0).agg(F.count(F.lit(1)).alias("n"))
