"""Generated graphs: recursive quadrants, two-level blocks, meshes. Plans start from spark.range only.

All draws are portable mixes of the edge's number, so a small instance can be checked in SQL.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions.mixing import mix, mix_sql
from .graphs import both_directions

#: Fixed values of the study's quadrant generator.
QUADRANTS = (0.57, 0.19, 0.19, 0.05)


def _steps(seed: int, scale: int) -> list[int]:
    return [seed * 1000 + 17 * b for b in range(scale)]


def rmat_directed(spark: SparkSession, scale: int, edge_factor: int = 8, seed: int = 1, quadrants: tuple[float, ...] = QUADRANTS, edges: DataFrame | None = None) -> DataFrame:
    """i, j of edge_factor * 2**scale drawn edges, or of the given numbers e: each bit of both ends is one draw of a quadrant."""
    a, b, c, _ = (int(q * 2**31) for q in quadrants)
    edges = spark.range(edge_factor << scale).select(F.col("id").alias("e")) if edges is None else edges
    i = j = F.lit(0).cast("long")
    for bit, s in enumerate(_steps(seed, scale)):
        draw = mix(F.col("e"), s)
        i = i + F.when(draw >= a + b, F.lit(1 << bit)).otherwise(F.lit(0)).cast("long")
        j = j + F.when(((draw >= a) & (draw < a + b)) | (draw >= a + b + c), F.lit(1 << bit)).otherwise(F.lit(0)).cast("long")
    return edges.select(i.alias("i"), j.alias("j"))


def rmat(spark: SparkSession, scale: int, edge_factor: int = 5, seed: int = 1, edges: DataFrame | None = None) -> DataFrame:
    """Entries in both directions, without loops and repeats: about nine nonzeros a row. ``edges``: given numbers e."""
    return both_directions(rmat_directed(spark, scale, edge_factor, seed, edges=edges).where("i <> j"))


def rmat_sql(scale: int, edge_factor: int = 5, seed: int = 1, edges: str | None = None) -> str:
    """CTEs that end in entries(i, j). ``edges``: a relation with column e."""
    a, b, c, _ = (int(q * 2**31) for q in QUADRANTS)
    draws = ", ".join(f"{mix_sql('e', s)} AS d{bit}" for bit, s in enumerate(_steps(seed, scale)))
    i = " + ".join(f"CASE WHEN d{bit} >= {a + b} THEN {1 << bit} ELSE 0 END" for bit in range(scale))
    j = " + ".join(f"CASE WHEN (d{bit} >= {a} AND d{bit} < {a + b}) OR d{bit} >= {a + b + c} THEN {1 << bit} ELSE 0 END" for bit in range(scale))
    return f"""draws AS (SELECT {draws} FROM {edges or f"range({edge_factor << scale}) AS r(e)"}),
half AS (SELECT * FROM (SELECT CAST({i} AS BIGINT) AS i, CAST({j} AS BIGINT) AS j FROM draws) WHERE i <> j),
entries AS MATERIALIZED (SELECT i, j FROM half UNION SELECT j, i FROM half)"""


def mesh(spark: SparkSession, nx: int, ny: int) -> DataFrame:
    """Five-point grid with the diagonal."""
    return _five_points(spark.range(nx * ny).select(F.col("id").alias("i")), nx, ny)


def mesh_of(cells: DataFrame, nx: int) -> DataFrame:
    """The same on given cells i of rows of nx, however many: entries whose both ends are given."""
    cells = cells.distinct()
    return _five_points(cells, nx, None).join(cells.withColumnRenamed("i", "j"), "j", "left_semi").select("i", "j", "v")


def _five_points(cells: DataFrame, nx: int, ny: int | None) -> DataFrame:
    cell = cells.select("i", (F.col("i") % nx).alias("x"), F.floor(F.col("i") / nx).alias("y"))
    below = F.lit(True) if ny is None else F.col("y") < ny - 1
    near = F.array(
        F.col("i"),
        *[F.when(fine, F.col("i") + d) for fine, d in ((F.col("x") > 0, -1), (F.col("x") < nx - 1, 1), (F.col("y") > 0, -nx), (below, nx))],
    )
    return cell.select("i", F.explode(near).alias("j")).where("j is not null").withColumn("v", F.lit(1.0))


def mesh_sql(nx: int, ny: int) -> str:
    return f"""cell AS (SELECT i, i % {nx} AS x, i // {nx} AS y FROM range({nx * ny}) AS r(i)),
entries AS (SELECT i, i AS j FROM cell UNION ALL SELECT i, i - 1 FROM cell WHERE x > 0 UNION ALL SELECT i, i + 1 FROM cell WHERE x < {nx - 1}
  UNION ALL SELECT i, i - {nx} FROM cell WHERE y > 0 UNION ALL SELECT i, i + {nx} FROM cell WHERE y < {ny - 1})"""


def mesh_of_sql(cells: str, nx: int) -> str:
    return f"""cell AS (SELECT DISTINCT i, i % {nx} AS x FROM ({cells})),
near AS (SELECT i, i AS j FROM cell UNION ALL SELECT i, i - 1 FROM cell WHERE x > 0 UNION ALL SELECT i, i + 1 FROM cell WHERE x < {nx - 1}
  UNION ALL SELECT i, i - {nx} FROM cell UNION ALL SELECT i, i + {nx} FROM cell),
entries AS (SELECT i, j FROM near WHERE j IN (SELECT i FROM cell))"""


def two_level_blocks(spark: SparkSession, n: int, gamma: float = 1.9, least: int = 4, most: int = 200, rho: float = 0.5, noise: float = 2.0, seed: int = 5, vertices: DataFrame | None = None) -> DataFrame:
    """Power-law degrees; like degrees share dense blocks, and the rest of the degree goes to weighted draws.

    Returns entries in both directions. Degrees are quantiles of the truncated power law, so no draw
    decides them; a block of degree d has d + 1 vertices, each pair linked with probability rho.
    ``blocks`` gives the planted membership. ``vertices``: given ids i from 0 to n - 1.
    """
    vert = blocks(spark, n, gamma, least, most, vertices)
    size = F.col("size")
    # inside: each vertex meets the later ones of its block, whose size is bounded by ``most`` + 1
    inner = vert.select("i", "block", "first", "size", F.explode(F.sequence(F.lit(1), F.greatest(size - 1, F.lit(1)))).alias("step")).where((F.col("i") - F.col("first") + F.col("step")) < size)
    inner = inner.select("i", (F.col("i") + F.col("step")).alias("j"))
    inner = inner.where(mix(F.col("i") * 65537 + F.col("j"), seed) < int(rho * 2**31))
    # between: draws of both ends in proportion to degree, by a range join on cumulated degrees
    count = int(n * noise)
    total = vert.agg(F.sum("d")).first()[0] or 1
    cum = vert.withColumn("hi", F.sum("dsum").over(Window.partitionBy("chunk").orderBy("i"))).select("i", "d", "chunk", "hi")
    chunk = cum.groupBy("chunk").agg(F.max("hi").alias("w"))
    base = chunk.select("chunk", (F.sum("w").over(Window.orderBy("chunk")) - F.col("w")).alias("base"))  # one row per chunk of 1,000 vertices
    cum = cum.join(F.broadcast(base), "chunk").select("i", (F.col("base") + F.col("hi") - F.col("d")).alias("lo"), (F.col("base") + F.col("hi")).alias("hi"))
    width = max(1, total // max(1, n // 8))
    spots = cum.select("i", "lo", "hi", F.explode(F.sequence(F.floor(F.col("lo") / width), F.floor((F.col("hi") - 1) / width))).alias("cell"))
    ends = spark.range(2 * count).select((F.col("id") % count).alias("e"), (F.col("id") >= count).alias("second"), (mix(F.col("id"), seed + 3) % total).alias("at")).withColumn("cell", F.floor(F.col("at") / width))
    hit = ends.join(spots, "cell").where("at >= lo and at < hi").select("e", "second", "i")
    outer = hit.where("not second").select("e", "i").join(hit.where("second").select("e", F.col("i").alias("j")), "e").where("i <> j").select("i", "j")
    return both_directions(inner.unionByName(outer))


def blocks(spark: SparkSession, n: int, gamma: float = 1.9, least: int = 4, most: int = 200, vertices: DataFrame | None = None) -> DataFrame:
    """i, degree d, planted block, its first vertex and size; blocks are runs of like degree."""
    e = 1 - gamma
    lo, hi = least**e, most**e
    u = (F.col("i") + 0.5) / n
    ids = spark.range(n).select(F.col("id").alias("i")) if vertices is None else vertices
    vert = ids.select("i", F.floor(F.pow(F.lit(lo) + u * (hi - lo), F.lit(1 / e))).cast("long").alias("d"))
    first = vert.groupBy("d").agg(F.min("i").alias("from"), F.count(F.lit(1)).alias("cnt"))
    vert = vert.join(F.broadcast(first), "d")  # at most ``most`` rows
    step = F.col("d") + 1
    vert = vert.withColumn("k", F.floor((F.col("i") - F.col("from")) / step))
    vert = vert.withColumn("first", F.col("from") + F.col("k") * step).withColumn("size", F.least(step, F.col("from") + F.col("cnt") - F.col("first")))
    return vert.select("i", "d", F.col("first").alias("block"), "first", "size", F.floor(F.col("i") / 1000).alias("chunk"), F.col("d").alias("dsum"))
