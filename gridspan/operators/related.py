"""Two-dimensional layouts described beside the main one: coarse-grain, bisection, separator, fine-grain.

They serve comparison on small graphs; their messages are not all bounded by the grid.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..session import materialize
from .graph_parts import fine_grain, graph_parts, hypergraph_parts
from .layout import GridShape, Layout
from .matrix import row_degrees, symmetrize
from .parts import block_parts


def fine_grain_layout(entries: DataFrame, vertices: DataFrame, n: int, p: int, rounds: int = 4) -> Layout:
    placed = fine_grain(entries, p, rounds)
    # a vector entry goes to the part that holds most of its row's nonzeros
    held = placed.groupBy("i", "part").agg(F.count(F.lit(1)).alias("c")).groupBy("i").agg(F.max(F.struct("c", (-F.col("part")).alias("q"))).alias("b")).select("i", (-F.col("b.q")).alias("part"))
    own = block_parts(vertices, n, p).withColumnRenamed("part", "spare").join(held, "i", "left").select("i", F.coalesce("part", "spare").cast("int").alias("owner"))
    return Layout(placed, own, p, None, "fine_grain")


def coarse_grain_layout(entries: DataFrame, vertices: DataFrame, grid: GridShape, tol: float = 0.1) -> Layout:
    """Rows get p_r parts by connectivity, then columns p_c parts; a nonzero takes both coordinates."""
    rows = hypergraph_parts(vertices, entries, grid.p_r, tol=tol, rounds=2).select("i", F.col("part").alias("rp"))
    turned = entries.select(F.col("j").alias("i"), F.col("i").alias("j"), "v")
    weight = vertices.select("i").join(row_degrees(turned), "i", "left").select("i", F.coalesce("nnz", F.lit(0)).alias("nnz"))
    columns = graph_parts(weight, symmetrize(turned, pattern=True), grid.p_c, "nnz", tol).select("i", F.col("part").alias("cp"))
    number = lambda: (F.col("rp") + F.col("cp") * grid.p_r).cast("int")
    placed = entries.join(rows, "i").join(columns.withColumnRenamed("i", "j"), "j").select("i", "j", "v", number().alias("part"))
    return Layout(placed, rows.join(columns, "i").select("i", number().alias("owner")), grid.p, grid, "coarse_grain")


def bisection_layout(entries: DataFrame, vertices: DataFrame, n: int, p: int) -> Layout:
    """Split the nonzeros of each part by rows or by columns, whichever costs less, log2(p) times.

    The cut of a side is at the median nonzero of the part, in the order of ids; the cost of a split
    by rows is the number of columns that both halves hold.
    """
    if p & (p - 1):
        raise ValueError("bisection needs a power of two")
    placed = entries.select("i", "j", "v", F.lit(0).alias("part"))
    done = 1
    while done < p:
        mid = placed.groupBy("part").agg(F.percentile_approx("i", 0.5).alias("mi"), F.percentile_approx("j", 0.5).alias("mj"))  # done rows
        met = placed.join(F.broadcast(mid), "part")
        met = materialize(met.select("i", "j", "v", "part", (F.col("i") > F.col("mi")).cast("int").alias("by_i"), (F.col("j") > F.col("mj")).cast("int").alias("by_j")), "bisect")
        shared_j = met.groupBy("part", "j").agg(F.countDistinct("by_i").alias("k")).groupBy("part").agg(F.count_if(F.col("k") > 1).alias("cost_i"))
        shared_i = met.groupBy("part", "i").agg(F.countDistinct("by_j").alias("k")).groupBy("part").agg(F.count_if(F.col("k") > 1).alias("cost_j"))
        choice = shared_j.join(shared_i, "part").select("part", (F.col("cost_i") <= F.col("cost_j")).alias("rows"))
        placed = materialize(met.join(F.broadcast(choice), "part").select("i", "j", "v", (2 * F.col("part") + F.when(F.col("rows"), F.col("by_i")).otherwise(F.col("by_j"))).cast("int").alias("part")), "bisect")
        done *= 2
    held = placed.groupBy("i", "part").agg(F.count(F.lit(1)).alias("c")).groupBy("i").agg(F.max(F.struct("c", (-F.col("part")).alias("q"))).alias("b")).select("i", (-F.col("b.q")).alias("part"))
    own = block_parts(vertices, n, p).withColumnRenamed("part", "spare").join(held, "i", "left").select("i", F.coalesce("part", "spare").cast("int").alias("owner"))
    return Layout(placed, own, p, None, "bisection")


def separator_layout(entries: DataFrame, vertices: DataFrame, p: int) -> tuple[Layout, DataFrame]:
    """Vertices of the graph parts whose edges are cut from the lower side form a separator, dealt over all parts.

    Inner nonzeros stay with their part; those of a separator row or column go with the other end, so
    hubs that cut much are spread. Returns the layout and the separator (i).
    """
    parts = graph_parts(vertices, entries, p)
    a, b = parts.select("i", F.col("part").alias("ri")), parts.select(F.col("i").alias("j"), F.col("part").alias("rj"))
    met = entries.join(a, "i").join(b, "j")
    cut = met.where("ri <> rj")
    degree = cut.groupBy("i").agg(F.count(F.lit(1)).alias("d"))
    ends = cut.join(degree.withColumnRenamed("d", "di"), "i").join(degree.select(F.col("i").alias("j"), F.col("d").alias("dj")), "j")
    separator = ends.select(F.when((F.col("di") > F.col("dj")) | ((F.col("di") == F.col("dj")) & (F.col("i") < F.col("j"))), F.col("i")).otherwise(F.col("j")).alias("i")).distinct()
    marked = separator.select("i", F.lit(True).alias("sep"))
    met = met.join(marked.withColumnRenamed("sep", "si"), "i", "left").join(marked.select(F.col("i").alias("j"), F.col("sep").alias("sj")), "j", "left")
    part = F.when(F.col("si") & F.col("sj").isNull(), F.col("rj")).otherwise(F.col("ri"))
    placed = met.select("i", "j", "v", part.cast("int").alias("part"))
    return Layout(placed, parts.select("i", F.col("part").alias("owner")), p, None, "separator"), separator
