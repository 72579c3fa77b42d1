"""Graphs from the given tables. Each has contiguous vertex ids: the first side keeps its key, the
second side follows it in the order of its names. Entries are (i, j, v), both directions stored.

``SQL`` holds, for each graph, the common table expressions that build the same entries in SQL.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator
from concurrent.futures import ThreadPoolExecutor

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..operators import packed
from ..session import discard, kept, keep, materialize, settings
from .nearest import nearest
from .tables import load


def number(names: DataFrame, column: str) -> DataFrame:
    """(column, k): rank of each distinct value in its order, null last, from 0, without one task that sorts all.

    Values are dealt by ranges; each range is numbered by itself and shifted by the counts before it.
    """
    order = F.asc_nulls_last(column)
    spread = names.select(column).distinct().repartitionByRange(order).withColumn("_range", F.spark_partition_id())
    spread = materialize(spread, "ranges")
    before = spread.groupBy("_range").agg(F.count(F.lit(1)).alias("n"))
    shift = before.select("_range", (F.sum("n").over(Window.orderBy("_range")) - F.col("n")).alias("shift"))  # one row per range
    within = F.row_number().over(Window.partitionBy("_range").orderBy(order)) - 1
    return spread.withColumn("within", within).join(F.broadcast(shift), "_range").select(column, (F.col("within") + F.col("shift")).alias("k"))


def both_directions(pairs: DataFrame) -> DataFrame:
    """Distinct undirected edges (i, j) to entries in both directions."""
    return pairs.select("i", "j").unionByName(pairs.select(F.col("j").alias("i"), F.col("i").alias("j"))).distinct().withColumn("v", F.lit(1.0))


def _bipartite(pairs: DataFrame) -> DataFrame:
    return pairs.select("i", "j").unionByName(pairs.select(F.col("j").alias("i"), F.col("i").alias("j"))).withColumn("v", F.lit(1.0))


#: Bytes of texts in a chunk (more only if one text has more); a chunk holds the place of each word in its own vocabulary.
CHUNK = 1 << 23
#: All but the letters of Unicode 15.0, which the SQL's engine knows; the block named is one that Arrow's adds.
NO_LETTERS = r"[\P{L}\x{2EBF0}-\x{2EE5D}]+"
CODED = "chunk long, keys array<long>, counts binary, codes binary, words array<string>"
RANKED = "range int, n long, chunk long, codes binary, ranks binary"


def _coded(size: int) -> Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]:
    """The distinct runs of letters in each text (key, text), in chunks of so many bytes."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        chunk = TaskContext.get().partitionId() << 32
        for batch in batches:
            sizes = pc.binary_length(batch["text"]).to_numpy().astype(np.int64)
            cut = np.flatnonzero(np.concatenate([[True], np.diff(np.cumsum(sizes) // size) > 0])) if len(sizes) else []
            for s, e in zip(cut, np.append(cut[1:], len(sizes)).astype(int), strict=True):
                some = batch.slice(s, e - s)
                lists = pc.split_pattern(pc.replace_substring_regex(some["text"], NO_LETTERS, " "), " ")
                words = lists.flatten().dictionary_encode()
                code, row = words.indices.to_numpy().astype(np.int64), np.repeat(np.arange(len(lists)), lists.value_lengths().to_numpy())
                none = pc.index(words.dictionary, "").as_py()
                if none >= 0:  # before the first word and behind the last
                    row, code = row[code != none], code[code != none]
                    code -= code > none
                held = words.dictionary.filter(pc.not_equal(words.dictionary, ""))
                key, _ = packed.summed((row << 32) | code, None)
                if len(key):
                    binaries = [pa.array([x.astype(np.int32).tobytes()], pa.binary()) for x in (np.bincount(key >> 32, minlength=e - s), key & 0xFFFFFFFF)]
                    arrays = [pa.ListArray.from_arrays(pa.array([0, len(x)], pa.int32()), x) for x in (some["key"], held)]
                    yield pa.RecordBatch.from_arrays([pa.array([chunk]), arrays[0], *binaries, arrays[1]], ["chunk", "keys", "counts", "codes", "words"])
                    chunk += 1

    return run


def _ranked(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """The words of a range (chunk, code, word) by their rank in it, one record a chunk."""
    some = [b for b in batches if b.num_rows]
    if not some:
        return
    table = pa.Table.from_batches(some)
    words = table["word"].combine_chunks().dictionary_encode()
    rank = np.empty(len(words.dictionary), np.int32)
    rank[pc.sort_indices(words.dictionary).to_numpy()] = np.arange(len(rank))  # by bytes, as the ranges are
    chunk, code = table["chunk"].to_numpy(), table["code"].to_numpy()
    order = np.argsort(chunk, kind="stable")
    found, first = np.unique(chunk[order], return_index=True)
    ends = np.append(first, len(order))
    parts = [[x[order[s:e]].astype(np.int32).tobytes() for s, e in zip(ends[:-1], ends[1:], strict=True)] for x in (code, rank[words.indices.to_numpy()])]
    n = len(found)
    yield pa.RecordBatch.from_arrays([pa.array([TaskContext.get().partitionId()] * n, pa.int32()), pa.array([len(rank)] * n, pa.int64()), pa.array(found), *[pa.array(x, pa.binary()) for x in parts]], ["range", "n", "chunk", "codes", "ranks"])


def word_pairs(texts: DataFrame, base: int) -> DataFrame:
    """(i, j): each key with the rank of each run of letters of its text among all of them, from ``base``. ``texts``: key, text.

    Words are exchanged once a chunk, not once a text, so a frequent word makes no large group; chunks
    then take the ranks of their vocabulary as flat arrays.
    """
    with settings(texts.sparkSession, {"spark.sql.execution.arrow.maxBytesPerBatch": str(CHUNK)}):  # no more at a time in the JVM either
        coded = materialize(texts.mapInArrow(_coded(CHUNK), CODED), "coded")
    words = coded.select("chunk", F.posexplode("words").alias("code", "word"))
    ranked = materialize(words.repartitionByRange("word").mapInArrow(_ranked, RANKED), "ranked")
    starts, total = {}, base
    for row in ranked.select("range", "n").distinct().orderBy("range").collect():
        starts[row["range"]] = total
        total += row["n"]

    def place(chunk: pa.Table, ranks: pa.Table) -> pa.Table:
        out: list[pa.Table] = []
        for keys, counts, codes in zip(*[chunk[c] for c in ("keys", "counts", "codes")], strict=True):
            code = np.frombuffer(codes.as_buffer(), np.int32)
            ids = np.empty(code.max() + 1, np.int64)
            for r, at, k in zip(*[ranks[c] for c in ("range", "codes", "ranks")], strict=True):
                ids[np.frombuffer(at.as_buffer(), np.int32)] = np.frombuffer(k.as_buffer(), np.int32) + starts[r.as_py()]
            of = np.repeat(np.arange(len(keys)), np.frombuffer(counts.as_buffer(), np.int32))
            out.append(pa.table({"i": keys.values.take(pa.array(of)), "j": ids[code]}))
        return pa.concat_tables(out)

    both = coded.select("chunk", "keys", "counts", "codes").groupBy("chunk").cogroup(ranked.groupBy("chunk"))
    pairs = materialize(both.applyInArrow(place, "i long, j long"), "pairs")
    discard(coded)
    discard(ranked)
    return pairs


def doc_token_pairs(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(document, token) by id, once each."""
    docs = load(spark, sf_dir, "documents").select("doc_id", "text")
    base, ids = docs.agg(F.count(F.lit(1)), F.count_distinct("doc_id")).first()
    texts = docs.where("text is not null").select(F.col("doc_id").alias("key"), F.lower("text").alias("text"))
    if ids < base:  # texts under one number share its tokens
        texts = texts.groupBy("key").agg(F.concat_ws(" ", F.collect_list("text")).alias("text"))
    return word_pairs(texts, base)


def doc_token(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Documents and the distinct runs of letters in them, in lower case."""
    return _bipartite(kept_pairs(spark, sf_dir, "doc_token"))


def _sales(spark: SparkSession, sf_dir: str) -> DataFrame:
    orders = load(spark, sf_dir, "orders").select("o_orderkey", "o_custkey")
    return load(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey", "l_suppkey").join(orders, F.col("l_orderkey") == F.col("o_orderkey"))


def customer_part_pairs(spark: SparkSession, sf_dir: str) -> DataFrame:
    base = load(spark, sf_dir, "customer").count()
    return _sales(spark, sf_dir).select(F.col("o_custkey").alias("i"), (F.col("l_partkey") + base).alias("j")).distinct()


def customer_part(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _bipartite(kept_pairs(spark, sf_dir, "customer_part"))


def customer_supplier_pairs(spark: SparkSession, sf_dir: str) -> DataFrame:
    base = load(spark, sf_dir, "customer").count()
    return _sales(spark, sf_dir).select(F.col("o_custkey").alias("i"), (F.col("l_suppkey") + base).alias("j")).distinct()


def customer_supplier(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _bipartite(kept_pairs(spark, sf_dir, "customer_supplier"))


def part_supplier_pairs(spark: SparkSession, sf_dir: str) -> DataFrame:
    base = load(spark, sf_dir, "part").count()
    return load(spark, sf_dir, "lineitem").select(F.col("l_partkey").alias("i"), (F.col("l_suppkey") + base).alias("j")).distinct()


def part_supplier(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _bipartite(kept_pairs(spark, sf_dir, "part_supplier"))


def part_part(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Parts that share an order: a self-join on the order, whose lines are few by the schema."""
    lines = load(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey").distinct()
    pairs = lines.select("l_orderkey", F.col("l_partkey").alias("i")).join(lines.select("l_orderkey", F.col("l_partkey").alias("j")), "l_orderkey")
    return pairs.where("i <> j").select("i", "j").distinct().withColumn("v", F.lit(1.0))


def part_part_rows(spark: SparkSession, sf_dir: str) -> packed.Packed | None:
    """The same as packed rows, without a join; None if a part's number can't be a place on the driver."""
    lines = load(spark, sf_dir, "lineitem").select(F.col("l_orderkey").alias("g"), F.col("l_partkey").alias("i")).where("g is not null and i is not null")
    per = lines.groupBy("g").agg(F.count(F.lit(1)).alias("n"), F.min("i").alias("least"), F.max("i").alias("most"))
    pairs, least, most = per.agg(F.sum(F.col("n") * (F.col("n") - 1)), F.min("least"), F.max("most")).first()
    if not pairs or least < 0 or most >= packed.HELD:
        return None
    rows = packed.Packed(packed.pack_groups(lines, pairs), 0)
    most = packed.degrees(rows).agg(F.max("i")).first()[0]
    return packed.Packed(rows.cells, 0 if most is None else most + 1)


HREF = r'href="([^"]+)"'


def _links(spark: SparkSession, sf_dir: str) -> DataFrame:
    """page_id, host, target of every link; pages are searched once per session for the graphs that take them."""
    pages = load(spark, sf_dir, "pages")
    found = pages.select("page_id", F.regexp_extract("url", r"^[a-z]+://([^/]+)", 1).alias("host"), F.explode(F.regexp_extract_all("html", F.lit(HREF), F.lit(1))).alias("target"))
    return kept(spark, ("links", sf_dir), lambda: found)


def _targets(spark: SparkSession, sf_dir: str) -> DataFrame:
    return kept(spark, ("targets", sf_dir), lambda: number(_links(spark, sf_dir), "target"))


def host_target_pairs(spark: SparkSession, sf_dir: str) -> DataFrame:
    pairs = _links(spark, sf_dir).select("host", "target").distinct()
    hosts = kept(spark, ("hosts", sf_dir), lambda: number(pairs, "host"))
    base = hosts.count()
    targets = _targets(spark, sf_dir).select("target", (F.col("k") + base).alias("j"))
    return pairs.join(hosts.select("host", F.col("k").alias("i")), "host").join(targets, "target").select("i", "j")


def host_target(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _bipartite(kept_pairs(spark, sf_dir, "host_target"))


def page_target_pairs(spark: SparkSession, sf_dir: str) -> DataFrame:
    pairs = _links(spark, sf_dir).select("page_id", "target").distinct()
    base = load(spark, sf_dir, "pages").count()
    targets = _targets(spark, sf_dir).select("target", (F.col("k") + base).alias("j"))
    return pairs.join(targets, "target").select(F.col("page_id").alias("i"), "j")


def page_links(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Directed: page to target."""
    return kept_pairs(spark, sf_dir, "page_target").withColumn("v", F.lit(1.0))


def page_target(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _bipartite(kept_pairs(spark, sf_dir, "page_target"))


def turns(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Successive turns of a conversation, numbered in (conversation, turn) order: natural order is local."""
    said = load(spark, sf_dir, "conversations").select("conv_id", "turn")
    key = said.select(F.struct("conv_id", "turn").alias("s"))
    ids = number(key, "s").select("s.conv_id", "s.turn", F.col("k").alias("i"))
    step = ids.withColumn("j", F.lead("i").over(Window.partitionBy("conv_id").orderBy("turn"))).where("j is not null")
    return both_directions(step)


def user_feature_pairs(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = load(spark, sf_dir, "events").select("user_id", F.concat("event_type", F.lit(":"), F.get_json_object("props", "$.k")).alias("feature"))
    events = materialize(found.distinct(), "features")
    base = events.agg(F.max("user_id") + 1).first()[0] or 0
    ids = number(events, "feature").select("feature", (F.col("k") + base).alias("j"))
    pairs = materialize(events.join(ids, "feature").select(F.col("user_id").alias("i"), "j"), "pairs")
    discard(events)
    return pairs


def user_feature(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _bipartite(kept_pairs(spark, sf_dir, "user_feature"))


def knn(spark: SparkSession, sf_dir: str, k: int = 8) -> DataFrame:
    """Directed: each vector to its k nearest by cosine, ties to the smaller id."""
    return nearest(load(spark, sf_dir, "embeddings").select("vec_id", "embedding"), k).select("i", "j", F.lit(1.0).alias("v"))


BUILDERS: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    f.__name__: f for f in (doc_token, customer_part, customer_supplier, part_supplier, part_part, host_target, page_links, page_target, turns, user_feature, knn)
}


#: Graphs whose entries are not all in both directions.
DIRECTED = ("page_links", "knn")
#: Graphs of which one direction is kept; the other is read from it.
PAIRS: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    f.__name__.removesuffix("_pairs"): f for f in (doc_token_pairs, customer_part_pairs, customer_supplier_pairs, part_supplier_pairs, host_target_pairs, page_target_pairs, user_feature_pairs)
}


#: Graphs that are built as packed rows where their numbers allow it.
ROWS: dict[str, Callable[[SparkSession, str], packed.Packed | None]] = {"part_part": part_part_rows}


def packed_rows(spark: SparkSession, sf_dir: str, name: str) -> packed.Packed | None:
    """Packed rows of a graph by name, built once per session."""
    return keep(spark, ("rows", sf_dir, name), lambda: ROWS[name](spark, sf_dir)) if name in ROWS else None


def kept_pairs(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """Pairs of a graph by name, built once per session; those of documents and of events are tables as they come."""
    return (keep if name in ("doc_token", "user_feature") else kept)(spark, ("pairs", sf_dir, name), lambda: PAIRS[name](spark, sf_dir))


def entries(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """Entries of a graph by name, built once per session."""
    if name in PAIRS or name == "page_links":
        return BUILDERS[name](spark, sf_dir)
    rows = packed_rows(spark, sf_dir, name)
    if rows is not None:
        return packed.entries_of(rows)
    return kept(spark, ("graph", sf_dir, name), lambda: BUILDERS[name](spark, sf_dir))


def sums(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """nonzeros, row_ids, column_ids: number of entries and sums of their ids, from what is kept of the graph."""
    rows = packed_rows(spark, sf_dir, name)
    if rows is not None:
        return packed.id_sums(rows)
    if name in PAIRS:
        one = F.sum(F.coalesce(F.col("i") + F.col("j"), "i", "j"))  # both directions together
        return kept_pairs(spark, sf_dir, name).agg((2 * F.count(F.lit(1))).alias("nonzeros"), one.alias("row_ids"), one.alias("column_ids"))
    return entries(spark, sf_dir, name).agg(F.count(F.lit(1)).alias("nonzeros"), F.sum("i").alias("row_ids"), F.sum("j").alias("column_ids"))


#: Graphs that share tables, in the order in which they are built; groups are independent of each other.
TOGETHER = (("doc_token",), ("part_part", "customer_part", "customer_supplier", "part_supplier"), ("host_target", "page_links", "page_target", "turns", "user_feature", "knn"))


def all_sums(spark: SparkSession, sf_dir: str) -> dict[str, DataFrame]:
    """``sums`` of every graph. Groups are built at the same time, since small graphs don't fill the cores."""
    with ThreadPoolExecutor(len(TOGETHER)) as pool:
        found = pool.map(lambda group: {name: sums(spark, sf_dir, name) for name in group}, TOGETHER)
        return {name: row for group in found for name, row in group.items()}


def vertex_count(spark: SparkSession, sf_dir: str, name: str) -> int:
    """Ids are contiguous, so the count is the largest id and one."""
    rows = packed_rows(spark, sf_dir, name)
    if rows is not None:
        return rows.n
    row = entries(spark, sf_dir, name).agg(F.max(F.greatest("i", "j"))).first()[0]
    held = {"doc_token": "documents", "page_target": "pages", "page_links": "pages"}.get(name)
    least = load(spark, sf_dir, held).count() if held else 0
    return max(least, (row if row is not None else -1) + 1)


_TWO = "SELECT i, j FROM half UNION ALL SELECT j AS i, i AS j FROM half"
_SALES = "sales AS (SELECT o_custkey, l_partkey, l_suppkey FROM lineitem JOIN orders ON l_orderkey = o_orderkey)"
_LINKS = """links AS (SELECT page_id, regexp_extract(url, '^[a-z]+://([^/]+)', 1) AS host,
  unnest(regexp_extract_all(html, 'href="([^"]+)"', 1)) AS target FROM pages)"""
SQL: dict[str, str] = {
    "doc_token": f"""tok AS MATERIALIZED (SELECT DISTINCT doc_id, unnest(regexp_extract_all(lower(text), '\\p{{L}}+')) AS token FROM documents),
tid AS (SELECT token, (SELECT count(*) FROM documents) + row_number() OVER (ORDER BY token) - 1 AS t FROM (SELECT DISTINCT token FROM tok)),
half AS (SELECT doc_id AS i, t AS j FROM tok JOIN tid USING (token)), entries AS MATERIALIZED ({_TWO})""",
    "customer_part": f"{_SALES}, half AS (SELECT DISTINCT o_custkey AS i, l_partkey + (SELECT count(*) FROM customer) AS j FROM sales), entries AS MATERIALIZED ({_TWO})",
    "customer_supplier": f"{_SALES}, half AS (SELECT DISTINCT o_custkey AS i, l_suppkey + (SELECT count(*) FROM customer) AS j FROM sales), entries AS MATERIALIZED ({_TWO})",
    "part_supplier": f"half AS (SELECT DISTINCT l_partkey AS i, l_suppkey + (SELECT count(*) FROM part) AS j FROM lineitem), entries AS MATERIALIZED ({_TWO})",
    "part_part": "entries AS MATERIALIZED (SELECT DISTINCT a.l_partkey AS i, b.l_partkey AS j FROM lineitem a JOIN lineitem b USING (l_orderkey) WHERE a.l_partkey <> b.l_partkey)",
    "host_target": f"""{_LINKS}, hid AS (SELECT host, row_number() OVER (ORDER BY host) - 1 AS i FROM (SELECT DISTINCT host FROM links)),
tid AS (SELECT target, (SELECT count(*) FROM hid) + row_number() OVER (ORDER BY target) - 1 AS j FROM (SELECT DISTINCT target FROM links)),
half AS (SELECT DISTINCT i, j FROM links JOIN hid USING (host) JOIN tid USING (target)), entries AS MATERIALIZED ({_TWO})""",
    "page_links": f"""{_LINKS}, tid AS (SELECT target, (SELECT count(*) FROM pages) + row_number() OVER (ORDER BY target) - 1 AS j FROM (SELECT DISTINCT target FROM links)),
entries AS MATERIALIZED (SELECT DISTINCT page_id AS i, j FROM links JOIN tid USING (target))""",
    "page_target": f"""{_LINKS}, tid AS (SELECT target, (SELECT count(*) FROM pages) + row_number() OVER (ORDER BY target) - 1 AS j FROM (SELECT DISTINCT target FROM links)),
half AS (SELECT DISTINCT page_id AS i, j FROM links JOIN tid USING (target)), entries AS MATERIALIZED ({_TWO})""",
    "turns": f"""ids AS (SELECT conv_id, turn, row_number() OVER (ORDER BY conv_id, turn) - 1 AS i FROM conversations),
half AS (SELECT * FROM (SELECT i, lead(i) OVER (PARTITION BY conv_id ORDER BY turn) AS j FROM ids) WHERE j IS NOT NULL), entries AS MATERIALIZED ({_TWO})""",
    "user_feature": f"""f AS (SELECT DISTINCT user_id, event_type || ':' || json_extract_string(props, '$.k') AS feature FROM events),
fid AS (SELECT feature, (SELECT max(user_id) + 1 FROM events) + row_number() OVER (ORDER BY feature) - 1 AS j FROM (SELECT DISTINCT feature FROM f)),
half AS (SELECT user_id AS i, j FROM f JOIN fid USING (feature)), entries AS MATERIALIZED ({_TWO})""",
    "knn": """u AS (SELECT vec_id, CAST(embedding AS DOUBLE[]) AS e FROM embeddings WHERE embedding IS NOT NULL),
near AS (SELECT a.vec_id AS i, b.vec_id AS j, round(list_cosine_similarity(a.e, b.e), 9) AS s FROM u a JOIN u b ON a.vec_id <> b.vec_id),
entries AS MATERIALIZED (SELECT i, j FROM (SELECT i, j, row_number() OVER (PARTITION BY i ORDER BY s DESC, j) AS r FROM near) WHERE r <= 8)""",
}
