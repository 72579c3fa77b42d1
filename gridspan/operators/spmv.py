"""Products in four phases: expand, local, fold, sum. Only vector entries are shuffled.

``assemble`` freezes a layout once: nonzeros lie hashed by a placement key that puts part q in
Spark partition q, routes are kept beside them, and each product reuses both.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark import StorageLevel
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.mixing import mix, mix_sql
from ..session import LOOP_CONF, in_force, materialize, settings
from .layout import Layout
from .packed import mixed

#: Nonzeros that one kernel of ``multiply_blocked`` takes at a time, where they lie row by row (more only by an uneven mix of columns).
GROUPED = 1 << 20


def placement_keys(spark: SparkSession, p: int) -> list[int]:
    """For each q below p a small int whose hash falls in Spark partition q of p."""
    some = spark.range(max(64, 24 * p)).select(F.col("id").cast("int").alias("k"))
    rows = some.groupBy(F.pmod(F.hash("k"), F.lit(p)).alias("q")).agg(F.min("k").alias("k")).collect()  # p rows
    found = {r["q"]: r["k"] for r in rows}
    return [found.get(q, q) for q in range(p)]


def key_of(part: Column, keys: list[int]) -> Column:
    return F.element_at(F.array(*[F.lit(k) for k in keys]), part + 1)


@dataclass
class PlacedMatrix:
    """placed: pkey, okey (of the row's owner), i, j, v by pkey; routes: j, pkey (all parts that hold column j); owners: i, okey."""

    placed: DataFrame
    routes: DataFrame
    owners: DataFrame
    p: int
    keys: list[int]
    layout: Layout

    def release(self) -> None:
        for df in (self.placed, self.routes, self.owners):
            df.unpersist()


def assemble(layout: Layout) -> PlacedMatrix:
    """Bulk assembly: send each nonzero to its part once, build the maps, keep both on memory and disk."""
    spark = layout.placed.sparkSession
    keys = placement_keys(spark, layout.p)
    level = StorageLevel.MEMORY_AND_DISK
    with settings(spark, LOOP_CONF):
        owners = layout.owners.select("i", key_of(F.col("owner"), keys).alias("okey")).repartition(layout.p, "i").persist(level)
        cells = layout.placed.select(key_of(F.col("part"), keys).alias("pkey"), "i", "j", "v")
        cells = cells.join(owners, "i") if layout.owner is None else cells.withColumn("okey", key_of(layout.owner(F.col("i")), keys))
        # sorted as the local join wants it, and with the owner of each row, so that no product sorts or looks it up
        placed = cells.select("pkey", "okey", "i", "j", "v").repartition(layout.p, "pkey").sortWithinPartitions("pkey", "j").persist(level)
        routes = placed.select("pkey", "j").distinct().repartition(layout.p, "j").sortWithinPartitions("j").persist(level)
    return PlacedMatrix(placed, routes, owners, layout.p, keys, layout)


def expand(m: PlacedMatrix, x: DataFrame) -> DataFrame:
    """pkey, j, x: each x entry at every part that holds its column."""
    return m.routes.join(x.withColumnRenamed("i", "j"), "j").select("pkey", "j", "x").repartition(m.p, "pkey")


def local_multiply(m: PlacedMatrix, xloc: DataFrame) -> DataFrame:
    """pkey, okey, i, y: partial sums of each part; no exchange, both sides lie by pkey."""
    return m.placed.join(xloc, ["pkey", "j"]).groupBy("pkey", "okey", "i").agg(F.sum(F.col("v") * F.col("x")).alias("y"))


def fold(m: PlacedMatrix, ypart: DataFrame) -> DataFrame:
    """okey, i, y: partial sums at the owner of their row."""
    return ypart.select("okey", "i", "y").repartition(m.p, "okey")


def combine(yfold: DataFrame) -> DataFrame:
    return yfold.groupBy("okey", "i").agg(F.sum("y").alias("x")).select("i", "x")


def product(m: PlacedMatrix, x: DataFrame) -> DataFrame:
    """The four phases as one lazy frame; without exchanges of nonzeros only if planned under LOOP_CONF."""
    return combine(fold(m, local_multiply(m, expand(m, x))))


def multiply_placed(m: PlacedMatrix, x: DataFrame) -> DataFrame:
    """y = A x over a frozen layout, planned and run under LOOP_CONF.

    Where the caller holds these settings the frame is lazy and runs with what follows; elsewhere the
    product runs here and its result lies in the shared folder, so that no later plan can move nonzeros.
    """
    spark = x.sparkSession
    if in_force(spark, LOOP_CONF):
        return product(m, x)
    with settings(spark, LOOP_CONF):
        return materialize(product(m, x), "product")


def multiply_placed_block(m: PlacedMatrix, xs: DataFrame, b: int) -> DataFrame:
    """Y = A X for vectors (i, x array of b) over a frozen layout: the same four phases, a row of b numbers at a time."""
    spark = xs.sparkSession
    with settings(spark, LOOP_CONF):
        met = m.placed.join(expand(m, xs), ["pkey", "j"])
        part = met.groupBy("pkey", "okey", "i").agg(*[F.sum(F.col("v") * F.get("x", F.lit(k))).alias(f"y{k}") for k in range(b)])
        sent = part.drop("pkey").repartition(m.p, "okey")
        whole = sent.groupBy("okey", "i").agg(F.array(*[F.sum(f"y{k}") for k in range(b)]).alias("x")).select("i", "x")
        return materialize(whole, "product")


def multiply_naive(entries: DataFrame, x: DataFrame) -> DataFrame:
    """Control without a layout: the nonzeros themselves are shuffled in every product."""
    return entries.join(x.withColumnRenamed("i", "j"), "j").groupBy("i").agg(F.sum(F.col("v") * F.col("x")).alias("x"))


def multiply_broadcast(entries: DataFrame, x: DataFrame, most: int = 2_000_000) -> DataFrame:
    """x sent whole to every executor if it has ``most`` entries at most; beyond them the nonzeros are shuffled."""
    if x.limit(most + 1).count() > most:
        return multiply_naive(entries, x)
    return entries.join(F.broadcast(x.withColumnRenamed("i", "j")), "j").groupBy("i").agg(F.sum(F.col("v") * F.col("x")).alias("x"))


def csr_kernel(left: pa.Table, right: pa.Table) -> pa.Table:
    """One part: nonzeros (i, j, v) and its x entries to partial sums."""
    i, j, v = (left[c].to_numpy() for c in ("i", "j", "v"))
    if not len(i):
        return pa.table({"i": pa.array([], pa.int64()), "y": pa.array([], pa.float64())})
    order = np.argsort(right["c"].to_numpy())
    xj, x = right["c"].to_numpy()[order], right["x"].to_numpy()[order]
    at = np.minimum(np.searchsorted(xj, j), len(xj) - 1) if len(xj) else np.zeros(len(j), np.int64)
    product = np.where(xj[at] == j, v * x[at], 0.0) if len(xj) else np.zeros(len(j))
    rows, where = np.unique(i, return_inverse=True)
    return pa.table({"i": rows, "y": np.bincount(where, product, len(rows))})


def multiply_blocked(layout: Layout, x: DataFrame) -> DataFrame:
    """Arrow kernels on groups of a part's nonzeros, cogrouped with what is expanded to them.

    Nonzeros are packed in binary cells where the layout's rule and the driver allow it, else they lie row by row.
    """
    from .packed_product import assemble_layout, combine_entries, fold_packed, pieces_of

    n, given, least, most = x.agg(F.count("x"), F.count(F.lit(1)), F.min("i"), F.max("i")).first()
    m = assemble_layout(layout, n) if n == given and least == 0 and most == n - 1 else None
    if m is not None:
        with settings(x.sparkSession, LOOP_CONF):
            y = materialize(combine_entries(m, fold_packed(m, pieces_of(m, x))), "product")
        m.release()
        return y
    m = assemble(layout)
    # the entries of a column lie in one group, so that no x entry is sent to two
    most = m.placed.groupBy("pkey").agg(F.count(F.lit(1)).alias("n")).agg(F.max("n")).first()[0] or 0
    group = lambda j: F.pmod(F.hash(j, F.lit(5)), F.lit(most // GROUPED + 1))
    sent = expand(m, x).select(F.col("pkey").alias("at"), F.col("j").alias("c"), "x").withColumn("g", group("c"))
    ypart = m.placed.select("pkey", "i", "j", "v", group("j").alias("g")).groupBy("pkey", "g").cogroup(sent.groupBy("at", "g")).applyInArrow(csr_kernel, "i long, y double")
    return ypart.groupBy("i").agg(F.sum("y").alias("x"))


def multiply(layout: Layout, x: DataFrame, strategy: str = "routed", transpose: bool = False) -> DataFrame:
    """y = A x over a layout; the transpose swaps the roles of expand and fold."""
    if transpose:  # the grid's rule is that of the nonzeros as they were
        layout = Layout(layout.placed.select(F.col("j").alias("i"), F.col("i").alias("j"), "v", "part"), layout.owners, layout.p, None, layout.name, layout.owner)
    if strategy == "naive":
        return multiply_naive(layout.placed, x)
    if strategy == "broadcast":
        return multiply_broadcast(layout.placed, x)
    if strategy not in ("routed", "blocked"):
        raise ValueError(f"unknown strategy {strategy}")
    return multiply_blocked(layout, x) if strategy == "blocked" else multiply_placed(assemble(layout), x)


def multiply_block(entries: DataFrame, xs: DataFrame, b: int) -> DataFrame:
    """Y = A X for vectors (i, x array of b) without a layout."""
    met = entries.join(xs.withColumnRenamed("i", "j"), "j")
    return met.groupBy("i").agg(F.array(*[F.sum(F.col("v") * F.get("x", F.lit(k))) for k in range(b)]).alias("x"))


def repeat_multiply(m: PlacedMatrix, x: DataFrame, times: int = 100, mode: str = "same", scale: float = 1.0, every: int = 8) -> DataFrame:
    """The benchmark unit: the same product again and again, or a chain y -> x with rescaling.

    A chain is written every ``every`` products, which bounds its lineage.
    """
    y = x
    with settings(x.sparkSession, LOOP_CONF):
        for k in range(times):
            y = product(m, x if mode == "same" else y)
            if mode == "chain":
                y = y.select("i", (F.col("x") * scale).alias("x"))
            elif k < times - 1:
                y.write.format("noop").mode("overwrite").save()
            if k == times - 1 or (mode == "chain" and (k + 1) % every == 0):
                y = materialize(y, "chain")
    return y


def integer_vector(vertices: DataFrame, seed: int = 9) -> DataFrame:
    """x_i from 1 to 9: sums stay whole numbers, so engines agree exactly."""
    return vertices.select("i", (F.lit(1) + mix(F.col("i"), seed) % 9).cast("double").alias("x"))


def integer_array(n: int, seed: int = 9) -> np.ndarray:
    """The same for the vertices 0..n-1 as an array."""
    return 1.0 + mixed(np.arange(n), seed) % 9


def integer_vector_sql(seed: int = 9) -> str:
    return f"1 + {mix_sql('i', seed)} % 9"


def remap(x: DataFrame, source: DataFrame, target: DataFrame) -> tuple[DataFrame, DataFrame]:
    """(x with its owner under the target map, number of entries that change owner)."""
    met = x.join(source.withColumnRenamed("owner", "was"), "i").join(target.withColumnRenamed("owner", "owner"), "i")
    return met.select("i", "x", "owner"), met.agg(F.count_if(F.expr("was <> owner")).alias("moved"))


def csr_chunks(placed: DataFrame, rows: int = 4096) -> DataFrame:
    """part, chunk of rows, packed columns: bounded array cells for storage."""
    key = ["part", F.floor(F.col("i") / rows).alias("chunk")]
    return placed.groupBy(*key).agg(F.sort_array(F.collect_list(F.struct("i", "j", "v"))).alias("cells")).select("part", "chunk", F.transform("cells", lambda c: c["i"]).alias("rows"), F.transform("cells", lambda c: c["j"]).alias("cols"), F.transform("cells", lambda c: c["v"]).alias("vals"))


