"""Queries on the operator surface: joins, windows, grouping sets, pivots, sets, functions, SQL, table functions."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions.surface import register_sql, rmat_edges
from ..operators import layout as L
from ..operators import measures as M
from ..plans.order_runs import order_runs, order_runs_sql
from ..plans.published import LAYOUTS
from ..sources import generators, graphs
from ..sources.tables import load
from .layouts import BASE, main, parts_cte
from .registry import query, with_ctes

_GRID = (*BASE, parts_cte("block", 16), L.placed_sql("grid", 4, 4))


def _placed(spark: SparkSession, sf_dir: str) -> DataFrame:
    return main(spark, sf_dir).layout("grid", "block", 16).placed


@query("edge_filter", with_ctes(*BASE, select="SELECT count(*) AS n, CAST(sum(i) AS BIGINT) AS ids FROM entries WHERE i < j AND i BETWEEN 10 AND 500 AND i % 4 IN (1, 3)"))
def edge_filter(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = main(spark, sf_dir).entries
    return e.where((F.col("i") < F.col("j")) & F.col("i").between(10, 500) & (F.col("i") % 4).isin(1, 3)).agg(F.count(F.lit(1)).alias("n"), F.sum("i").alias("ids"))


@query("edge_filter_cut", with_ctes(*BASE, parts_cte("block", 16), "d AS (SELECT i, count(*) AS d FROM entries GROUP BY i)", select="SELECT count(*) AS n, CAST(sum(e.i) AS BIGINT) AS ids FROM entries e JOIN d ON d.i = e.i JOIN parts a ON a.i = e.i JOIN parts b ON b.i = e.j WHERE e.i < e.j AND d.d > 1 AND a.part <> b.part"))
def edge_filter_cut(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Cut edges of the whole graph whose smaller end has further ones."""
    g = main(spark, sf_dir)
    parts = g.parts("block", 16).select("i", "part")
    some = g.vertices.where("nnz > 1").select("i").join(parts.withColumnRenamed("part", "a"), "i")
    e = g.entries.where("i < j").join(some, "i").join(parts.select(F.col("i").alias("j"), F.col("part").alias("b")), "j")
    return e.where("a <> b").agg(F.count(F.lit(1)).alias("n"), F.sum("i").alias("ids"))


@query("join_broadcast", "SELECT n_name, r_name, count(*) AS customers FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY n_name, r_name")
def join_broadcast(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Dimensions of a fixed size are broadcast."""
    c = load(spark, sf_dir, "customer").select("c_nationkey")
    dims = load(spark, sf_dir, "nation").join(F.broadcast(load(spark, sf_dir, "region")), F.col("n_regionkey") == F.col("r_regionkey"))
    return c.join(F.broadcast(dims), F.col("c_nationkey") == F.col("n_nationkey")).groupBy("n_name", "r_name").agg(F.count(F.lit(1)).alias("customers"))


def _join_query(name: str, hint: str) -> None:
    @query(name, with_ctes(*BASE, parts_cte("random", 8), select="SELECT part, count(*) AS nnz FROM entries JOIN parts USING (i) GROUP BY part"))
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        g = main(spark, sf_dir)
        return g.entries.join(g.parts("random", 8).hint(hint), "i").groupBy("part").agg(F.count(F.lit(1)).alias("nnz"))


_join_query("join_sort_merge", "merge")
_join_query("join_shuffle_hash", "shuffle_hash")


@query("join_semi", with_ctes(*BASE, select="SELECT count(*) AS n FROM vert WHERE i IN (SELECT i FROM entries)"))
def join_semi(spark: SparkSession, sf_dir: str) -> DataFrame:
    g = main(spark, sf_dir)
    return g.vertices.join(g.entries, "i", "left_semi").agg(F.count(F.lit(1)).alias("n"))


@query("join_anti", "SELECT count(*) AS n FROM orders WHERE o_orderkey NOT IN (SELECT l_orderkey FROM lineitem WHERE l_orderkey IS NOT NULL)")
def join_anti(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Orders that no line refers to: vertices without edges."""
    lines = load(spark, sf_dir, "lineitem").select(F.col("l_orderkey").alias("o_orderkey"))
    return load(spark, sf_dir, "orders").where("o_orderkey is not null").join(lines, "o_orderkey", "left_anti").agg(F.count(F.lit(1)).alias("n"))


@query("join_outer", "SELECT c_custkey, count(o_orderkey) AS orders FROM customer LEFT JOIN orders ON o_custkey = c_custkey GROUP BY c_custkey")
def join_outer(spark: SparkSession, sf_dir: str) -> DataFrame:
    return load(spark, sf_dir, "customer").join(load(spark, sf_dir, "orders"), F.col("c_custkey") == F.col("o_custkey"), "left").groupBy("c_custkey").agg(F.count("o_orderkey").alias("orders"))


@query("join_theta", "SELECT c_mktsegment, f AS factor, count(*) FILTER (c_acctbal <= 1000.0 * f) AS n FROM customer, (VALUES (1), (2), (5)) AS t(f) GROUP BY c_mktsegment, f")
def join_theta(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A fixed list of factors against all rows."""
    f = spark.createDataFrame([(1,), (2,), (5,)], "factor INT")
    return load(spark, sf_dir, "customer").join(F.broadcast(f), F.lit(True)).groupBy("c_mktsegment", "factor").agg(F.count_if(F.col("c_acctbal") <= 1000.0 * F.col("factor")).alias("n"))


@query("join_range", with_ctes(*BASE, "d AS (SELECT i, count(*) AS d FROM entries GROUP BY i)", select="SELECT lo, count(*) AS n FROM d JOIN (VALUES (1, 2), (3, 8), (9, 64), (65, 1000000)) AS t(lo, hi) ON d BETWEEN lo AND hi GROUP BY lo"))
def join_range(spark: SparkSession, sf_dir: str) -> DataFrame:
    d = main(spark, sf_dir).entries.groupBy("i").agg(F.count(F.lit(1)).alias("d"))
    t = spark.createDataFrame([(1, 2), (3, 8), (9, 64), (65, 1_000_000)], "lo INT, hi INT")
    return d.join(F.broadcast(t), F.col("d").between(F.col("lo"), F.col("hi"))).groupBy("lo").agg(F.count(F.lit(1)).alias("n"))


@query("join_asof", "WITH ver AS (SELECT (SELECT date_trunc('day', min(ts)) FROM events) + to_days(CAST(k * 7 AS INTEGER)) AS since, k AS v FROM range(60) AS r(k)) SELECT count(*) AS n, CAST(sum(v) AS BIGINT) AS versions FROM events ASOF JOIN ver ON events.ts >= ver.since")
def join_asof(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The latest weekly version of a part map at each event: union, order, carry forward."""
    e = load(spark, sf_dir, "events").select("event_id", F.col("ts").cast("timestamp").alias("ts"))
    first = e.agg(F.date_trunc("day", F.min("ts")).alias("first"))
    versions = spark.range(60).join(F.broadcast(first), F.lit(True)).select(F.lit(None).cast("long").alias("event_id"), (F.col("first") + F.make_dt_interval(days=(F.col("id") * 7).cast("int"))).alias("ts"), F.col("id").alias("v"))
    both = e.withColumn("v", F.lit(None).cast("long")).unionByName(versions).withColumn("week", F.lit(0))
    carry = Window.partitionBy("month").orderBy("ts", F.col("v").asc_nulls_last()).rowsBetween(Window.unboundedPreceding, 0)
    # each month carries the last version before it, so that one sort per month suffices
    months = both.withColumn("month", F.date_trunc("month", "ts"))
    within = months.withColumn("near", F.last("v", True).over(carry))
    ends = months.groupBy("month").agg(F.max("v").alias("m")).withColumn("before", F.last("m", True).over(Window.orderBy("month").rowsBetween(Window.unboundedPreceding, -1))).select("month", "before")
    return within.join(F.broadcast(ends), "month").where("event_id is not null").agg(F.count(F.lit(1)).alias("n"), F.sum(F.coalesce("near", "before")).alias("versions"))


@query("reciprocity", with_ctes(graphs.SQL["knn"], select="SELECT count(*) AS edges, count(*) FILTER (EXISTS (SELECT 1 FROM entries b WHERE b.i = a.j AND b.j = a.i)) AS returned FROM entries a"))
def reciprocity(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = graphs.entries(spark, sf_dir, "knn")
    back = e.select(F.col("j").alias("i"), F.col("i").alias("j"), F.lit(1).alias("r"))
    return e.join(back, ["i", "j"], "left").agg(F.count(F.lit(1)).alias("edges"), F.count("r").alias("returned"))


@query("cube_volume", with_ctes(*_GRID, select="SELECT part % 4 AS grid_row, part // 4 AS grid_col, count(*) AS nnz FROM placed GROUP BY CUBE (part % 4, part // 4)"))
def cube_volume(spark: SparkSession, sf_dir: str) -> DataFrame:
    p = _placed(spark, sf_dir).select((F.col("part") % 4).alias("grid_row"), F.floor(F.col("part") / 4).cast("int").alias("grid_col"))
    return p.cube("grid_row", "grid_col").agg(F.count(F.lit(1)).alias("nnz"))


@query("rollup_purity", "SELECT r_name, n_name, c_mktsegment, count(*) AS n FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY ROLLUP (r_name, n_name, c_mktsegment)")
def rollup_purity(spark: SparkSession, sf_dir: str) -> DataFrame:
    dims = load(spark, sf_dir, "nation").join(F.broadcast(load(spark, sf_dir, "region")), F.col("n_regionkey") == F.col("r_regionkey"))
    c = load(spark, sf_dir, "customer").join(F.broadcast(dims), F.col("c_nationkey") == F.col("n_nationkey"))
    return c.rollup("r_name", "n_name", "c_mktsegment").agg(F.count(F.lit(1)).alias("n"))


@query("grouping_sets_runs", "SELECT o_orderpriority, o_orderstatus, grouping_id(o_orderpriority, o_orderstatus) AS g, count(*) AS n FROM orders GROUP BY GROUPING SETS ((o_orderpriority), (o_orderstatus), ())")
def grouping_sets_runs(spark: SparkSession, sf_dir: str) -> DataFrame:
    load(spark, sf_dir, "orders").createOrReplaceTempView("gs_orders")
    return spark.sql("SELECT o_orderpriority, o_orderstatus, grouping_id() AS g, count(*) AS n FROM gs_orders GROUP BY GROUPING SETS ((o_orderpriority), (o_orderstatus), ())")


def _pivot_sql() -> str:
    cols = ", ".join(f"max(seconds) FILTER (layout = '{n}') AS \"{n}\"" for n in LAYOUTS)
    return with_ctes(order_runs_sql(LAYOUTS), select=f"SELECT graph, p, {cols} FROM runs GROUP BY graph, p")


@query("pivot_runs", _pivot_sql())
def pivot_runs(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The run table with a column for each of its layouts."""
    return order_runs(spark, sf_dir, LAYOUTS).groupBy("graph", "p").pivot("layout", list(LAYOUTS)).agg(F.max("seconds"))


@query("unpivot_measures", with_ctes(*_GRID, M.measures_sql().format(p=16), select="SELECT 'volume_expand' AS name, volume_expand AS value FROM measured UNION ALL SELECT 'volume_fold', volume_fold FROM measured UNION ALL SELECT 'max_sent', max_sent FROM measured"))
def unpivot_measures(spark: SparkSession, sf_dir: str) -> DataFrame:
    m = M.measures(main(spark, sf_dir).layout("grid", "block", 16))
    return m.unpivot([], ["volume_expand", "volume_fold", "max_sent"], "name", "value")


@query("window_rank", with_ctes(*BASE, parts_cte("random", 8), "d AS (SELECT i, count(*) AS d FROM entries GROUP BY i)", select="SELECT part, i, d, r FROM (SELECT part, i, d, rank() OVER (PARTITION BY part ORDER BY d DESC, i) AS r FROM d JOIN parts USING (i)) WHERE r <= 5"))
def window_rank(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Heaviest rows of each part: a top-k report."""
    g = main(spark, sf_dir)
    d = g.entries.groupBy("i").agg(F.count(F.lit(1)).alias("d")).join(g.parts("random", 8), "i")
    return d.withColumn("r", F.rank().over(Window.partitionBy("part").orderBy(F.desc("d"), "i"))).where("r <= 5").select("part", "i", "d", "r")


@query("window_frames", "SELECT o_custkey, o_orderkey, round(sum(o_totalprice) OVER (PARTITION BY o_custkey ORDER BY o_orderkey ROWS BETWEEN 2 PRECEDING AND CURRENT ROW), 2) AS near, lag(o_orderkey) OVER (PARTITION BY o_custkey ORDER BY o_orderkey) AS before, ntile(4) OVER (PARTITION BY o_custkey ORDER BY o_orderkey) AS quarter FROM orders")
def window_frames(spark: SparkSession, sf_dir: str) -> DataFrame:
    w = Window.partitionBy("o_custkey").orderBy("o_orderkey")
    return load(spark, sf_dir, "orders").select("o_custkey", "o_orderkey", F.round(F.sum("o_totalprice").over(w.rowsBetween(-2, 0)), 2).alias("near"), F.lag("o_orderkey").over(w).alias("before"), F.ntile(4).over(w).alias("quarter"))


@query("degree_quantiles", with_ctes(*BASE, "d AS (SELECT count(*) AS d FROM entries GROUP BY i)", select="SELECT quantile_cont(d, 0.5) AS median, quantile_cont(d, 0.9) AS p90, quantile_cont(d, 0.99) AS p99 FROM d"))
def degree_quantiles(spark: SparkSession, sf_dir: str) -> DataFrame:
    d = main(spark, sf_dir).entries.groupBy("i").agg(F.count(F.lit(1)).alias("d"))
    return d.agg(*[F.percentile("d", F.lit(q)).alias(n) for n, q in (("median", 0.5), ("p90", 0.9), ("p99", 0.99))])


@query("top_hubs", with_ctes(*BASE, select="SELECT i, count(*) AS d FROM entries GROUP BY i ORDER BY d DESC, i LIMIT 20"))
def top_hubs(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The twenty heaviest rows (a top-k report)."""
    return main(spark, sf_dir).entries.groupBy("i").agg(F.count(F.lit(1)).alias("d")).orderBy(F.desc("d"), "i").limit(20)


@query("set_ops_edges", with_ctes(graphs.SQL["knn"], "r AS (SELECT j AS i, i AS j FROM entries)", select="SELECT 'both' AS kind, count(*) AS n FROM (SELECT i, j FROM entries INTERSECT SELECT i, j FROM r) UNION ALL SELECT 'one_way', count(*) FROM (SELECT i, j FROM entries EXCEPT SELECT i, j FROM r) UNION ALL SELECT 'any', count(*) FROM (SELECT i, j FROM entries UNION SELECT i, j FROM r)"))
def set_ops_edges(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = graphs.entries(spark, sf_dir, "knn").select("i", "j")
    r = e.select(F.col("j").alias("i"), F.col("i").alias("j"))
    kinds = (("both", e.intersect(r)), ("one_way", e.exceptAll(r)), ("any", e.union(r).distinct()))
    out = None
    for name, df in kinds:
        row = df.agg(F.lit(name).alias("kind"), F.count(F.lit(1)).alias("n"))
        out = row if out is None else out.unionByName(row)
    return out


@query("approx_columns", None)
def approx_columns(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Sketched distinct columns per part, for layout choice from statistics alone."""
    return _placed(spark, sf_dir).groupBy("part").agg(F.approx_count_distinct("j", 0.02).alias("columns"))


@query("sql_surface", with_ctes(*BASE, parts_cte("block", 16), select="SELECT CAST(a.part % 4 + (b.part // 4) * 4 AS INTEGER) AS part, count(*) AS nnz FROM entries e JOIN parts a ON e.i = a.i JOIN parts b ON e.j = b.i GROUP BY 1"))
def sql_surface(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The grid rule as a SQL function that the optimizer inlines."""
    g = main(spark, sf_dir)
    register_sql(spark)
    g.entries.createOrReplaceTempView("surface_entries")
    g.parts("block", 16).createOrReplaceTempView("surface_parts")
    return spark.sql("SELECT grid_part(a.part, b.part, 4) AS part, count(*) AS nnz FROM surface_entries e JOIN surface_parts a ON e.i = a.i JOIN surface_parts b ON e.j = b.i GROUP BY 1")


@query("udtf_rmat", f"WITH {generators.rmat_sql(6, 4)} SELECT count(*) AS n, CAST(sum(i) AS BIGINT) AS rows_sum, CAST(sum(j) AS BIGINT) AS cols_sum FROM entries")
def udtf_rmat(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The quadrant generator as a table function over blocks of edges."""
    spark.udtf.register("rmat_edges", rmat_edges)
    e = spark.sql("SELECT r.i, r.j FROM range(4) b, LATERAL rmat_edges(b.id, 64, 6, 1) r").where("i <> j")
    both = graphs.both_directions(e)
    return both.agg(F.count(F.lit(1)).alias("n"), F.sum("i").alias("rows_sum"), F.sum("j").alias("cols_sum"))


@query("events_json", "SELECT event_type, CAST(sum(CAST(json_extract_string(props, '$.k') AS BIGINT)) AS BIGINT) AS k, count(*) AS n FROM events GROUP BY event_type")
def events_json(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = load(spark, sf_dir, "events").select("event_type", F.from_json("props", "k BIGINT").alias("p"))
    return e.groupBy("event_type").agg(F.sum("p.k").alias("k"), F.count(F.lit(1)).alias("n"))


@query("monthly_orders", "SELECT date_trunc('month', o_orderdate) AS month, count(*) AS orders, count(DISTINCT o_custkey) AS customers FROM orders GROUP BY 1")
def monthly_orders(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Sizes of the monthly slices of the customer graph."""
    o = load(spark, sf_dir, "orders")
    return o.groupBy(F.date_trunc("month", "o_orderdate").cast("timestamp_ntz").alias("month")).agg(F.count(F.lit(1)).alias("orders"), F.countDistinct("o_custkey").alias("customers"))
