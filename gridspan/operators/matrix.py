"""Matrix preparation: symmetric patterns, degrees, Laplacians, block views, compact ids, components."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..session import discard, materialize
from ..sources.graphs import number


def symmetrize(entries: DataFrame, pattern: bool = False) -> DataFrame:
    """A plus its transpose; values add, or stay 1 for a pattern."""
    both = entries.select("i", "j", "v").unionByName(entries.select(F.col("j").alias("i"), F.col("i").alias("j"), "v"))
    return both.groupBy("i", "j").agg((F.lit(1.0) if pattern else F.sum("v")).alias("v"))


def clean(entries: DataFrame, drop_loops: bool = False, combine: bool = True) -> DataFrame:
    """Add up repeated entries, and drop the diagonal if asked."""
    out = entries.where("i <> j") if drop_loops else entries
    return out.groupBy("i", "j").agg(F.sum("v").alias("v")) if combine else out


def row_degrees(entries: DataFrame) -> DataFrame:
    return entries.groupBy("i").agg(F.count(F.lit(1)).alias("nnz"))


def vertices(entries: DataFrame, n: int, degrees: DataFrame | None = None) -> DataFrame:
    """All n vertices with their nonzeros per row, also those without any; ``degrees``: where they are counted already."""
    spark = entries.sparkSession
    return spark.range(n).select(F.col("id").alias("i")).join(row_degrees(entries) if degrees is None else degrees, "i", "left").select("i", F.coalesce("nnz", F.lit(0).cast("long")).alias("nnz"))


def graph_profile(entries: DataFrame, n: int) -> DataFrame:
    d = row_degrees(entries)
    return d.agg(F.lit(n).cast("long").alias("rows"), F.coalesce(F.sum("nnz"), F.lit(0)).cast("long").alias("nonzeros"), F.coalesce(F.max("nnz"), F.lit(0)).cast("long").alias("max_row"), (F.lit(n) - F.count(F.lit(1))).cast("long").alias("empty_rows"))


def degree_histogram(entries: DataFrame) -> DataFrame:
    return row_degrees(entries).groupBy("nnz").agg(F.count(F.lit(1)).alias("n_rows"))


def degree_law(entries: DataFrame) -> DataFrame:
    """Rows by powers of two of the degree, and each class's share of all nonzeros."""
    d = row_degrees(entries).withColumn("class", F.floor(F.log2(F.col("nnz").cast("double"))).cast("long"))
    total = d.agg(F.sum("nnz").alias("z"))
    per = d.groupBy("class").agg(F.count(F.lit(1)).alias("n_rows"), F.sum("nnz").alias("nnz"))
    return per.join(F.broadcast(total), F.lit(True)).select("class", "n_rows", "nnz", F.round(F.col("nnz") / F.col("z"), 6).alias("share"))


def tail_exponent(entries: DataFrame, least: int = 4) -> float | None:
    """Maximum-likelihood exponent of the degrees from ``least`` on."""
    row = row_degrees(entries).where(F.col("nnz") >= least).agg(F.count(F.lit(1)), F.sum(F.log(F.col("nnz") / (least - 0.5)))).first()
    return 1 + row[0] / row[1] if row[0] else None


def laplacian(entries: DataFrame, kind: str = "sym") -> DataFrame:
    """Entries of I - S A S with S = D**-1/2 (sym), D - A (comb) or I - A / D by rows (rw). Degree 0 has S = 0.

    D is the row sum of absolute values; the diagonal of vertices without entries stays absent.
    """
    d = entries.groupBy("i").agg(F.sum(F.abs("v")).alias("d"))
    off = entries
    if kind == "comb":
        neg = off.select("i", "j", (-F.col("v")).alias("v"))
        diag = d.select("i", F.col("i").alias("j"), F.col("d").alias("v"))
    else:
        with_i = off.join(d.withColumnRenamed("d", "di"), "i")
        if kind == "sym":
            with_j = with_i.join(d.select(F.col("i").alias("j"), F.col("d").alias("dj")), "j")
            neg = with_j.select("i", "j", (-F.col("v") / F.sqrt(F.col("di") * F.col("dj"))).alias("v"))
        else:
            neg = with_i.select("i", "j", (-F.col("v") / F.col("di")).alias("v"))
        diag = d.select("i", F.col("i").alias("j"), F.lit(1.0).alias("v"))
    return neg.unionByName(diag).groupBy("i", "j").agg(F.sum("v").alias("v"))


def block_histogram(entries: DataFrame, parts: DataFrame) -> DataFrame:
    """Nonzeros of each (part of row, part of column): p x p numbers."""
    a = parts.select("i", F.col("part").alias("a"))
    b = parts.select(F.col("i").alias("j"), F.col("part").alias("b"))
    return entries.select("i", "j").join(a, "i").join(b, "j").groupBy("a", "b").agg(F.count(F.lit(1)).alias("nnz"))


def permute(entries: DataFrame, parts: DataFrame) -> DataFrame:
    """Entries under the order (part, id): the matrix with its parts as consecutive blocks."""
    order = number(parts.select(F.struct("part", "i").alias("s")), "s").select(F.col("s.i").alias("i"), F.col("k"))
    return entries.join(order.select("i", F.col("k").alias("pi")), "i").join(order.select(F.col("i").alias("j"), F.col("k").alias("pj")), "j").select(F.col("pi").alias("i"), F.col("pj").alias("j"), "v")


def compact_ids(entries: DataFrame) -> tuple[DataFrame, DataFrame]:
    """(entries with ids 0..n-1 in the old order, map of old to new id)."""
    used = number(entries.select("i").unionByName(entries.select(F.col("j").alias("i"))), "i")
    out = entries.join(used.select("i", F.col("k").alias("ni")), "i").join(used.select(F.col("i").alias("j"), F.col("k").alias("nj")), "j")
    return out.select(F.col("ni").alias("i"), F.col("nj").alias("j"), "v"), used.select("i", "k")


def component_labels(entries: DataFrame) -> DataFrame:
    """i, component (its smallest id) of each vertex with entries, by least labels with shortcuts."""
    edges = entries.select("i", "j").where("i <> j")
    label = materialize(entries.select("i").distinct().withColumn("component", F.col("i")), "labels")
    while True:
        near = edges.join(label.select(F.col("i").alias("j"), F.col("component").alias("c")), "j").groupBy("i").agg(F.min("c").alias("c"))
        step = label.join(near, "i", "left").select("i", F.least("component", F.coalesce("c", "component")).alias("component"), F.col("component").alias("old"))
        # shortcut: take the label of the label
        jump = step.join(step.select(F.col("i").alias("component"), F.col("component").alias("next")), "component", "left")
        fresh = materialize(jump.select("i", F.least("component", F.coalesce("next", "component")).alias("component"), "old"), "labels")
        changed = fresh.where("component <> old").limit(1).count()
        discard(label)
        label = fresh.drop("old")
        if not changed:
            return label


def largest_component(entries: DataFrame) -> DataFrame:
    """Entries of the component with the most vertices (ties to the smallest id)."""
    label = component_labels(entries)
    best = label.groupBy("component").count().orderBy(F.desc("count"), "component").limit(1).select("component")
    members = label.join(F.broadcast(best), "component").select("i")
    return entries.join(members, "i", "left_semi")
