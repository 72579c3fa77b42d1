"""Cost measures of layouts: balance, messages, volume, cuts, connectivity, purity, expectation."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .layout import GridShape, Layout


def _imbalance(counted: DataFrame, p: int) -> DataFrame:
    """max / mean over p parts, the empty ones included; 1 row."""
    return counted.agg(F.coalesce(F.round(F.max("n") * p / F.nullif(F.sum("n"), F.lit(0)), 6), F.lit(1.0)).alias("imbalance"))


def nonzero_imbalance(layout: Layout) -> DataFrame:
    return _imbalance(layout.placed.groupBy("part").agg(F.count(F.lit(1)).alias("n")), layout.p)


def vector_imbalance(layout: Layout) -> DataFrame:
    return _imbalance(layout.owners.groupBy("owner").agg(F.count(F.lit(1)).alias("n")), layout.p)


def routes_expand(layout: Layout) -> DataFrame:
    """(idx, src, dst): x entries that leave their owner for a part that holds their column."""
    needed = layout.placed.select(F.col("j").alias("i"), "part").distinct()
    return needed.join(layout.owners, "i").where("part <> owner").select(F.col("i").alias("idx"), F.col("owner").alias("src"), F.col("part").alias("dst"))


def routes_fold(layout: Layout) -> DataFrame:
    """(idx, src, dst): partial results that go to the owner of their row."""
    made = layout.placed.select("i", "part").distinct()
    return made.join(layout.owners, "i").where("part <> owner").select(F.col("i").alias("idx"), F.col("part").alias("src"), F.col("owner").alias("dst"))


def messages(layout: Layout) -> DataFrame:
    """Per part: messages sent and received in both phases. Parts without any are absent."""
    pairs = routes_expand(layout).select(F.lit(0).alias("phase"), "src", "dst").distinct().unionByName(routes_fold(layout).select(F.lit(1).alias("phase"), "src", "dst").distinct())
    ends = pairs.select(F.explode(F.array(F.struct(F.col("src").alias("part"), F.lit(1).alias("sent"), F.lit(0).alias("received")), F.struct(F.col("dst").alias("part"), F.lit(0).alias("sent"), F.lit(1).alias("received")))).alias("e"))
    return ends.groupBy("e.part").agg(F.sum("e.sent").alias("sent"), F.sum("e.received").alias("received"))


def max_messages(layout: Layout) -> DataFrame:
    return messages(layout).agg(F.coalesce(F.max("sent"), F.lit(0)).cast("long").alias("max_sent"), F.coalesce(F.max("received"), F.lit(0)).cast("long").alias("max_received"))


def total_volume(layout: Layout) -> DataFrame:
    expand = routes_expand(layout).agg(F.count(F.lit(1)).alias("volume_expand"))
    fold = routes_fold(layout).agg(F.count(F.lit(1)).alias("volume_fold"))
    return expand.join(fold, F.lit(True)).select("volume_expand", "volume_fold", (F.col("volume_expand") + F.col("volume_fold")).alias("volume"))


def volume_profile(layout: Layout) -> DataFrame:
    """Per sending part: doubles sent and messages, over both phases."""
    both = routes_expand(layout).select(F.lit(0).alias("phase"), "src", "dst").unionByName(routes_fold(layout).select(F.lit(1).alias("phase"), "src", "dst"))
    per = both.groupBy("phase", "src", "dst").agg(F.count(F.lit(1)).alias("n"))
    return per.groupBy("src").agg(F.sum("n").alias("sent"), F.count(F.lit(1)).alias("messages"))


#: Parts that a mask of one long can hold.
MASK_PARTS = 64


def _bits(mask: Column, p: int) -> Column:
    return F.filter(F.sequence(F.lit(0), F.lit(p - 1)), lambda q: F.expr("1L").bitwiseAND(F.call_function("shiftright", mask, q)) == 1)


def _traffic(layout: Layout) -> DataFrame:
    """max_sent, max_received and volumes: the parts at a vertex are a mask, so that one exchange by vertex serves both phases."""
    bit, none = F.call_function("shiftleft", F.lit(1).cast("long"), F.col("part")), F.lit(0).cast("long")
    at = layout.placed.select("i", bit.alias("fold"), none.alias("expand"), F.lit(None).cast("int").alias("owner"))
    at = at.unionByName(layout.placed.select(F.col("j").alias("i"), none.alias("fold"), bit.alias("expand"), F.lit(None).cast("int").alias("owner")))
    at = at.unionByName(layout.owners.select("i", none.alias("fold"), none.alias("expand"), F.col("owner").cast("int").alias("owner")))
    per = at.groupBy("i").agg(F.bit_or("fold").alias("fold"), F.bit_or("expand").alias("expand"), F.max("owner").alias("owner")).where("owner is not null")
    met = per.groupBy("owner", "fold", "expand").agg(F.count(F.lit(1)).alias("n"))
    own = F.col("owner")
    leave = F.transform(_bits(F.col("expand"), layout.p), lambda q: F.struct(F.lit(0).alias("phase"), own.alias("src"), q.alias("dst")))
    come = F.transform(_bits(F.col("fold"), layout.p), lambda q: F.struct(F.lit(1).alias("phase"), q.alias("src"), own.alias("dst")))
    pairs = met.select("n", F.explode(F.concat(leave, come)).alias("r")).where("r.src <> r.dst").groupBy("r.phase", "r.src", "r.dst").agg(F.sum("n").alias("n"))
    ends = F.array(*[F.struct(F.col(c).alias("part"), F.lit(int(c == "src")).alias("sent"), F.lit(int(c == "dst")).alias("received"), *[F.when((F.col("phase") == k) & F.lit(c == "src"), F.col("n")).otherwise(none).alias(name) for k, name in enumerate(("ve", "vf"))]) for c in ("src", "dst")])
    each = pairs.select(F.explode(ends).alias("e")).groupBy("e.part").agg(*[F.sum(f"e.{c}").alias(c) for c in ("sent", "received", "ve", "vf")])
    total = each.agg(*[F.coalesce(f(c), none).cast("long").alias(name) for f, c, name in ((F.max, "sent", "max_sent"), (F.max, "received", "max_received"), (F.sum, "ve", "volume_expand"), (F.sum, "vf", "volume_fold"))])
    return total.select("*", (F.col("volume_expand") + F.col("volume_fold")).alias("volume"))


def measures(layout: Layout) -> DataFrame:
    """One row with all measures of a layout."""
    parts = [nonzero_imbalance(layout).withColumnRenamed("imbalance", "nnz_imbalance"), vector_imbalance(layout).withColumnRenamed("imbalance", "vector_imbalance")]
    parts += [_traffic(layout)] if layout.p <= MASK_PARTS else [max_messages(layout), total_volume(layout)]
    out = parts[0]
    for m in parts[1:]:
        out = out.join(m, F.lit(True))  # one row each
    return out.select(F.lit(layout.name).alias("layout"), F.lit(layout.p).alias("p"), *out.columns)


def edge_cut(entries: DataFrame, parts: DataFrame) -> DataFrame:
    """Undirected cut edges, their share, and the share of nonzeros in diagonal blocks."""
    a, b = parts.select("i", F.col("part").alias("a")), parts.select(F.col("i").alias("j"), F.col("part").alias("b"))
    met = entries.select("i", "j").join(a, "i").join(b, "j")
    n = met.agg(F.count_if(F.expr("i < j and a <> b")).alias("cut"), F.count_if(F.expr("i < j")).alias("edges"), F.count_if(F.expr("a = b")).alias("diagonal"), F.count(F.lit(1)).alias("nnz"))
    return n.select("cut", "edges", F.round(F.col("cut") / F.nullif("edges", F.lit(0)), 6).alias("cut_ratio"), F.round(F.col("diagonal") / F.nullif("nnz", F.lit(0)), 6).alias("diagonal_share"))


def connectivity_volume(entries: DataFrame, parts: DataFrame) -> DataFrame:
    """Sum over column nets of parts among the pins (the owner's pin included) less one."""
    pins = entries.select(F.col("j").alias("net"), "i").unionByName(parts.select(F.col("i").alias("net"), "i")).distinct()
    spans = pins.join(parts, "i").select("net", "part").distinct().groupBy("net").agg(F.count(F.lit(1)).alias("k"))
    return spans.agg(F.coalesce(F.sum(F.col("k") - 1), F.lit(0)).alias("connectivity"))


def boundary_vertices(entries: DataFrame, parts: DataFrame) -> DataFrame:
    a, b = parts.select("i", F.col("part").alias("a")), parts.select(F.col("i").alias("j"), F.col("part").alias("b"))
    cut = entries.select("i", "j").join(a, "i").join(b, "j").where("a <> b")
    return cut.select("i").unionByName(cut.select(F.col("j").alias("i"))).distinct()


def part_purity(parts: DataFrame, attribute: DataFrame, column: str) -> DataFrame:
    """Per part: labelled vertices, and the share of the most frequent value among them."""
    per = parts.join(attribute, "i").where(F.col(column).isNotNull()).groupBy("part", column).agg(F.count(F.lit(1)).alias("n"))
    return per.groupBy("part").agg(F.sum("n").alias("labelled"), F.round(F.max("n") / F.sum("n"), 6).alias("purity"))


def expected_random_volume(entries: DataFrame, grid: GridShape) -> DataFrame:
    """Expected volume of random parts from the degree histogram alone: row rule and grid rule."""
    d = entries.groupBy("i").agg(F.count(F.lit(1)).alias("d")).groupBy("d").agg(F.count(F.lit(1)).alias("n"))

    def reached(k: int) -> Column:
        return F.lit(k - 1) * (1 - F.pow(F.lit(1 - 1 / k), F.col("d").cast("double")))

    row = F.sum(F.col("n") * reached(grid.p))
    both = F.sum(F.col("n") * (reached(grid.p_r) + reached(grid.p_c)))
    return d.agg(F.round(row, 3).alias("expected_row"), F.round(both, 3).alias("expected_grid"))


def labelled_cut(entries: DataFrame, parts: DataFrame, attribute: DataFrame, column: str) -> DataFrame:
    """Cut nonzeros by the label of the row's vertex."""
    a, b = parts.select("i", F.col("part").alias("a")), parts.select(F.col("i").alias("j"), F.col("part").alias("b"))
    return entries.select("i", "j").join(a, "i").join(b, "j").join(attribute, "i").groupBy(column).agg(F.count(F.lit(1)).alias("nnz"), F.count_if(F.expr("a <> b")).alias("cut"))


def measures_sql() -> str:
    """SQL over placed and owners: one row of all measures; p is a format field."""
    return """ex AS MATERIALIZED (SELECT DISTINCT j AS idx, owner AS src, part AS dst FROM placed JOIN owners ON owners.i = placed.j WHERE part <> owner),
fo AS MATERIALIZED (SELECT DISTINCT placed.i AS idx, part AS src, owner AS dst FROM placed JOIN owners ON owners.i = placed.i WHERE part <> owner),
pairs AS (SELECT DISTINCT 0 AS phase, src, dst FROM ex UNION ALL SELECT DISTINCT 1, src, dst FROM fo),
ms AS (SELECT src, count(*) AS n FROM pairs GROUP BY src), mr AS (SELECT dst, count(*) AS n FROM pairs GROUP BY dst),
nz AS (SELECT part, count(*) AS n FROM placed GROUP BY part), nv AS (SELECT owner, count(*) AS n FROM owners GROUP BY owner),
measured AS (SELECT (SELECT coalesce(round(max(n) * {p} / sum(n), 6), 1.0) FROM nz) AS nnz_imbalance, (SELECT coalesce(round(max(n) * {p} / sum(n), 6), 1.0) FROM nv) AS vector_imbalance,
  (SELECT coalesce(max(n), 0) FROM ms) AS max_sent, (SELECT coalesce(max(n), 0) FROM mr) AS max_received,
  (SELECT count(*) FROM ex) AS volume_expand, (SELECT count(*) FROM fo) AS volume_fold, (SELECT count(*) FROM ex) + (SELECT count(*) FROM fo) AS volume)"""
