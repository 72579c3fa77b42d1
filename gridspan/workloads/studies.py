"""Queries on the study's tables and experiments."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators import layout as L
from ..operators import measures as M
from ..operators import packed
from ..operators.matrix import graph_profile
from ..plans import published as T
from ..plans.order_runs import order_costs, order_costs_sql, order_runs, order_runs_sql
from ..plans.study import Graph, layout_measures, squarest
from ..sources import generators, graphs
from .layouts import BASE, main, parts_cte
from .registry import query, with_ctes

RUNS = T.published_sql()
ORDER_RUNS = order_runs_sql(T.LAYOUTS)
_CUT = """best AS (SELECT graph, p, min(seconds) AS seconds_other, arg_min(layout, (seconds, layout)) AS best_other FROM runs WHERE layout <> '2D-GP/HP' GROUP BY graph, p),
cuts AS (SELECT b.graph, b.p, best_other, seconds_other, r.seconds AS seconds_ours, round((seconds_other - r.seconds) / seconds_other, 6) AS cut
  FROM best b JOIN runs r ON r.graph = b.graph AND r.p = b.p AND r.layout = '2D-GP/HP')"""


@query("reduction_table", with_ctes(ORDER_RUNS, _CUT, select="SELECT graph, p, best_other, seconds_other, seconds_ours, cut FROM cuts"))
def reduction_table(spark: SparkSession, sf_dir: str) -> DataFrame:
    return T.reduction(order_runs(spark, sf_dir, T.LAYOUTS))


@query("reduction_summary", with_ctes(ORDER_RUNS, _CUT, select="SELECT count(*) AS instances, count(*) FILTER (cut > 0) AS wins, round(min(cut), 4) AS least, round(max(cut), 4) AS most, round(avg(cut), 4) AS mean, round(median(cut), 4) AS median FROM cuts"))
def reduction_summary(spark: SparkSession, sf_dir: str) -> DataFrame:
    return T.reduction_summary(order_runs(spark, sf_dir, T.LAYOUTS))


@query("reduction_excluding", with_ctes(ORDER_RUNS, _CUT.replace("WHERE layout <> '2D-GP/HP'", "WHERE layout NOT IN ('2D-GP/HP', '1D-GP/HP')"), select="SELECT graph, p, best_other, seconds_other, seconds_ours, cut FROM cuts"))
def reduction_excluding(spark: SparkSession, sf_dir: str) -> DataFrame:
    return T.reduction(order_runs(spark, sf_dir, T.LAYOUTS), exclude=("1D-GP/HP",))


_EIGEN = order_runs_sql(T.EIGEN_LAYOUTS)


@query(
    "reduction_eigen",
    with_ctes(
        _EIGEN,
        "o AS (SELECT graph, p, min(seconds) AS seconds_other FROM runs WHERE layout NOT IN ('2D-GP-MC', '2D-GP/HP') GROUP BY graph, p)",
        "m AS (SELECT graph, p, arg_max(layout, layout = '2D-GP-MC') AS proposed, arg_max(seconds, layout = '2D-GP-MC') AS seconds_ours FROM runs WHERE layout IN ('2D-GP-MC', '2D-GP/HP') GROUP BY graph, p)",
        select="SELECT graph, p, proposed, seconds_ours, seconds_other, round((seconds_other - seconds_ours) / seconds_other, 6) AS cut FROM m JOIN o USING (graph, p)",
    ),
)
def reduction_eigen(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The two-constraint grid layout against the best other layout, over runs of eight layouts."""
    return T.eigen_reduction(order_runs(spark, sf_dir, T.EIGEN_LAYOUTS)).where("seconds_ours is not null and seconds_other is not null")


_FACTORS = (1.0, 1.25, 1.5, 2.0, 3.0, 5.0, 10.0)


def _profile_sql(lo: int, hi: int, runs: str = RUNS) -> str:
    values = ", ".join(f"({f}::DOUBLE)" for f in _FACTORS)
    return with_ctes(
        runs,
        f"chosen AS (SELECT *, seconds / min(seconds) OVER (PARTITION BY graph, p) AS ratio FROM runs WHERE p BETWEEN {lo} AND {hi})",
        f"f AS (SELECT * FROM (VALUES {values}) AS t(factor))",
        select="SELECT layout, factor, round(count(*) FILTER (ratio <= factor + 1e-12) / (SELECT count(*) FROM (SELECT DISTINCT graph, p FROM chosen)), 6) AS share FROM chosen, f GROUP BY layout, factor",
    )


@query("performance_profile", _profile_sql(0, 4096, ORDER_RUNS))
def performance_profile(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Instances of the smaller part counts."""
    return T.performance_profile(order_runs(spark, sf_dir, T.LAYOUTS), most_p=4096)


@query("w_profile_published", _profile_sql(0, 1 << 30))
def w_profile_published(spark: SparkSession, sf_dir: str) -> DataFrame:
    return T.performance_profile(T.published(spark))


@query("w_profile_large", _profile_sql(1024, 1 << 30))
def w_profile_large(spark: SparkSession, sf_dir: str) -> DataFrame:
    return T.performance_profile(T.published(spark), least_p=1024)


@query(
    "strong_scaling",
    with_ctes(
        ORDER_RUNS,
        select="SELECT graph, layout, p, seconds, round(first_value(seconds) OVER w / seconds, 6) AS speedup, round(first_value(seconds) OVER w * first_value(p) OVER w / (seconds * p), 6) AS efficiency, round(lag(seconds) OVER w / seconds, 6) AS step FROM runs WINDOW w AS (PARTITION BY graph, layout ORDER BY p)",
    ),
)
def strong_scaling(spark: SparkSession, sf_dir: str) -> DataFrame:
    return T.scaling_table(order_runs(spark, sf_dir, T.LAYOUTS))


_WEAK = (("rmat_22", 256), ("rmat_24", 1024), ("rmat_26", 4096))


@query(
    "weak_scaling",
    with_ctes(
        RUNS,
        "g AS (SELECT * FROM (VALUES (0, 'rmat_22', 256), (1, 'rmat_24', 1024), (2, 'rmat_26', 4096)) AS t(step, graph, p))",
        select="SELECT layout, step, graph, p, seconds, round(seconds / first_value(seconds) OVER (PARTITION BY layout ORDER BY step), 6) AS growth FROM runs JOIN g USING (graph, p)",
    ),
)
def weak_scaling(spark: SparkSession, sf_dir: str) -> DataFrame:
    return T.weak_scaling(T.published(spark), _WEAK)


@query("break_even", with_ctes(order_costs_sql(), select="SELECT *, CASE WHEN t_base > t_ours THEN CAST(ceil(t_part / (t_base - t_ours)) AS BIGINT) END AS products FROM costs"))
def break_even(spark: SparkSession, sf_dir: str) -> DataFrame:
    return T.break_even(order_costs(spark, sf_dir))


def _measures_union(cases: list[tuple[str, str, int, int, int]], head: tuple[str, ...], label: str = "layout") -> str:
    """One SELECT per (name, method, p_r, p_c, p) over shared graph CTEs."""
    parts = []
    for name, method, p_r, p_c, p in cases:
        inner = with_ctes(*head, parts_cte(method, p), L.placed_sql("grid", p_r, p_c), M.measures_sql().format(p=p), select=f"SELECT '{name}' AS {label}, {p} AS p, CAST(nnz_imbalance AS DOUBLE) AS nnz_imbalance, CAST(vector_imbalance AS DOUBLE) AS vector_imbalance, max_sent, max_received, volume_expand, volume_fold, volume FROM measured")
        parts.append(f"SELECT * FROM ({inner})")
    return " UNION ALL ".join(parts)


_FOUR = [("row_block", "block", 1), ("row_random", "random", 1), ("grid_block", "block", 0), ("grid_random", "random", 0)]


def _cases(p: int) -> list[tuple[str, str, int, int, int]]:
    g = squarest(p)
    return [(n, m, p if row else g.p_r, 1 if row else g.p_c, p) for n, m, row in _FOUR]


@query("w_layout_measures", _measures_union(_cases(4) + _cases(16) + _cases(64), BASE))
def w_layout_measures(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Layout measures of the document-token graph over part counts."""
    g = main(spark, sf_dir)
    return layout_measures(g, 4).unionByName(layout_measures(g, 16)).unionByName(layout_measures(g, 64))


@query("w_strong_measures", _measures_union(_cases(4) + _cases(16) + _cases(64), (generators.rmat_sql(10), "n AS (SELECT 1024 AS n)", "vert AS (SELECT unnest(range(1024)) AS i)")))
def w_strong_measures(spark: SparkSession, sf_dir: str) -> DataFrame:
    g = _rmat(spark, 10)
    return layout_measures(g, 4).unionByName(layout_measures(g, 16)).unionByName(layout_measures(g, 64))


def _rmat(spark: SparkSession, scale: int) -> Graph:
    from ..session import kept

    return Graph(spark, f"generated:rmat{scale}", kept(spark, ("rmat", scale), lambda: generators.rmat(spark, scale)), 1 << scale)


WEAK_STEPS = ((8, 4), (10, 16), (12, 64))


def _weak_sql() -> str:
    parts = []
    for scale, p in WEAK_STEPS:
        head = (generators.rmat_sql(scale), f"n AS (SELECT {1 << scale} AS n)", f"vert AS (SELECT unnest(range({1 << scale})) AS i)")
        parts.append(f"SELECT {scale} AS scale, * FROM ({_measures_union(_cases(p), head)})")
    return " UNION ALL ".join(parts)


@query("w_weak_measures", _weak_sql())
def w_weak_measures(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Graph and parts grow by four together."""
    out = None
    for scale, p in WEAK_STEPS:
        row = layout_measures(_rmat(spark, scale), p).select(F.lit(scale).alias("scale"), "*")
        out = row if out is None else out.unionByName(row)
    return out


def _local(name: str) -> tuple[str, ...]:
    return (graphs.SQL[name], "n AS (SELECT max(greatest(i, j)) + 1 AS n FROM entries)", "vert AS (SELECT unnest(range((SELECT n FROM n))) AS i)")


@query("w_randomisation", f"SELECT 'doc_token' AS graph, * FROM ({_measures_union(_cases(16), BASE)}) UNION ALL SELECT 'turns', * FROM ({_measures_union(_cases(16), _local('turns'))}) UNION ALL SELECT 'part_part', * FROM ({_measures_union(_cases(16), _local('part_part'))})")
def w_randomisation(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Randomising mends balance where blocks are uneven, and costs volume where the order is local."""
    out = None
    for name in ("doc_token", "turns", "part_part"):
        row = layout_measures(Graph.named(spark, sf_dir, name), 16).select(F.lit(name).alias("graph"), "*")
        out = row if out is None else out.unionByName(row)
    return out


def _claims(spark: SparkSession, claims: dict[str, bool]) -> DataFrame:
    return spark.createDataFrame([(k, int(v)) for k, v in claims.items()], "name STRING, got INT")


def _ones(*names: str) -> str:
    return " UNION ALL ".join(f"SELECT '{n}' AS name, 1 AS got" for n in names)


@query("w_structure", _ones("grid_bound", "structure_cuts_row_volume", "structure_cuts_grid_volume", "balance_beats_block", "grid_fewer_messages"))
def w_structure(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Structured parts against block and random ones on the scale-free graph, 16 parts."""
    g = main(spark, sf_dir)
    m = {r["layout"]: r for r in layout_measures(g, 16, ("block", "random", "graph")).collect()}
    return _claims(
        spark,
        {
            "grid_bound": all(max(m[f"grid_{k}"]["max_sent"], m[f"grid_{k}"]["max_received"]) <= 6 for k in ("block", "random", "graph")),
            "structure_cuts_row_volume": m["row_graph"]["volume"] < m["row_random"]["volume"],
            "structure_cuts_grid_volume": m["grid_graph"]["volume"] < m["grid_random"]["volume"],
            "balance_beats_block": m["grid_graph"]["nnz_imbalance"] < m["grid_block"]["nnz_imbalance"],
            "grid_fewer_messages": m["grid_graph"]["max_sent"] < m["row_graph"]["max_sent"],
        },
    )


@query("w_vector_balance", _ones("multi_balances_vector", "multi_keeps_nonzeros", "multi_below_random_volume"))
def w_vector_balance(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Two constraints balance the vector entries, which graph parts leave uneven."""
    g = main(spark, sf_dir)
    m = {r["layout"]: r for r in layout_measures(g, 16, ("random", "graph", "multi"), ("grid",)).collect()}
    return _claims(
        spark,
        {
            "multi_balances_vector": m["grid_multi"]["vector_imbalance"] <= max(1.2, m["grid_graph"]["vector_imbalance"]),
            "multi_keeps_nonzeros": m["grid_multi"]["nnz_imbalance"] < 2.0,
            "multi_below_random_volume": m["grid_multi"]["volume"] < m["grid_random"]["volume"],
        },
    )


@query("w_hypergraph", _ones("connectivity_is_row_volume", "hyper_not_above_graph"))
def w_hypergraph(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The hypergraph objective is the row layout's volume, and refining for it doesn't raise it."""
    g = main(spark, sf_dir)
    if g.packed is None:
        c = M.connectivity_volume(g.entries, g.parts("hyper", 16)).first()[0]
        h, r = (M.total_volume(g.layout("row", k, 16)).first()["volume"] for k in ("hyper", "graph"))
    else:
        c = packed.connectivity(g.packed, g.part_array("hyper", 16), 16)
        h, r = (x["volume"] for x in layout_measures(g, 16, ("hyper", "graph"), ("row",)).collect())
    return _claims(spark, {"connectivity_is_row_volume": c == h, "hyper_not_above_graph": h <= 1.02 * r})


@query("w_eigen_measures", _measures_union(_cases(4), _local("part_part")))
def w_eigen_measures(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Measures that govern the eigensolve on the affiliation graph: vector balance beside nonzeros."""
    return layout_measures(Graph.named(spark, sf_dir, "part_part"), 4)


@query("w_uniform_control", with_ctes(graphs.SQL["customer_part"], select="SELECT count(*) AS nonzeros, CAST(max(c) AS BIGINT) AS max_row FROM (SELECT count(*) OVER () AS z, count(*) AS c FROM entries GROUP BY i)").replace("count(*) AS nonzeros", "CAST(sum(c) AS BIGINT) AS nonzeros").replace("count(*) OVER () AS z, ", ""))
def w_uniform_control(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The even contrast: no heavy rows."""
    g = Graph.named(spark, sf_dir, "customer_part")
    return graph_profile(g.entries, g.n).select("nonzeros", "max_row")
