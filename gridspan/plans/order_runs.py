"""A run table from the given orders: customers in a row stand for layouts, years for part counts.

The evaluation functions of ``published`` take any table of (graph, p, layout, seconds). This one grows
with its orders: as many customers in a row as there are layouts make an instance per year, and the
least total of a customer's orders of the year stands for the seconds.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..sources.tables import load

FIRST_YEAR, MOST_STEPS = 1995, 12


def order_runs(spark: SparkSession, sf_dir: str, layouts: tuple[str, ...]) -> DataFrame:
    """graph, p, layout, seconds of every customer and year with orders of a positive total."""
    k = len(layouts)
    o = load(spark, sf_dir, "orders").where("o_custkey is not null and o_orderdate is not null and o_totalprice > 0")
    step = F.least(F.greatest(F.year("o_orderdate") - FIRST_YEAR, F.lit(0)), F.lit(MOST_STEPS))
    rows = o.select(
        F.concat(F.lit("c"), F.expr(f"o_custkey div {k}").cast("string")).alias("graph"),
        (F.pow(F.lit(4.0), step).cast("long") * 64).alias("p"),
        F.element_at(F.array(*[F.lit(n) for n in layouts]), (F.col("o_custkey") % k + 1).cast("int")).alias("layout"),
        "o_totalprice",
    )
    return rows.groupBy("graph", "p", "layout").agg(F.min("o_totalprice").alias("seconds"))


def order_runs_sql(layouts: tuple[str, ...]) -> str:
    """The same as a common table expression ``runs``."""
    k, names = len(layouts), ", ".join(f"'{n}'" for n in layouts)
    return f"""runs AS (SELECT 'c' || CAST(o_custkey // {k} AS VARCHAR) AS graph, CAST(64 * pow(4, least(greatest(year(o_orderdate) - {FIRST_YEAR}, 0), {MOST_STEPS})) AS BIGINT) AS p,
  [{names}][o_custkey % {k} + 1] AS layout, min(o_totalprice) AS seconds FROM orders WHERE o_custkey IS NOT NULL AND o_orderdate IS NOT NULL AND o_totalprice > 0 GROUP BY ALL)"""


def order_costs(spark: SparkSession, sf_dir: str) -> DataFrame:
    """name, t_part, t_base, t_ours of every customer: dearest order once; dearest open and dearest finished order each time."""
    o = load(spark, sf_dir, "orders").where("o_custkey is not null")
    dearest = [F.coalesce(F.max(F.when(F.col("o_orderstatus") == s, F.col("o_totalprice"))), F.lit(0.0)).alias(n) for n, s in (("t_base", "O"), ("t_ours", "F"))]
    return o.groupBy(F.col("o_custkey").cast("string").alias("name")).agg(F.max("o_totalprice").alias("t_part"), *dearest)


def order_costs_sql() -> str:
    return """costs AS (SELECT CAST(o_custkey AS VARCHAR) AS name, max(o_totalprice) AS t_part, coalesce(max(o_totalprice) FILTER (o_orderstatus = 'O'), 0.0::DOUBLE) AS t_base,
  coalesce(max(o_totalprice) FILTER (o_orderstatus = 'F'), 0.0::DOUBLE) AS t_ours FROM orders WHERE o_custkey IS NOT NULL GROUP BY o_custkey)"""
