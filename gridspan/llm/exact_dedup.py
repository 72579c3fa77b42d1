"""Exact deduplication with a stateful stream.

A stream over the documents keeps one state entry per digest of the normalised text, in RocksDB
(on disk, uploaded to the shared checkpoint), and never expires it: the digest, the identifier of
the document that stays, the locator of its content (file and position) and the group's size.
Digests only propose; each hit is then compared with the full bytes at the locator.

Defined cases: null text counts as empty, and all empty texts are equal; null doc_id sorts last;
rows that repeat a doc_id are documents of their own, told apart by their position in the files;
an empty table gives an empty result; further columns are ignored. A group that holds a third of
all rows reaches the state as one partial aggregate per map task.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import materialize, remove, scratch, stored, with_row_id

ROCKSDB = "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider"
STREAM_CONF = {
    "spark.sql.streaming.stateStore.providerClass": ROCKSDB,
    "spark.sql.streaming.stateStore.rocksdb.boundedMemoryUsage": "true",
    "spark.sql.streaming.stateStore.rocksdb.maxMemoryUsageMB": "64",
    # many small stores: no space reserved ahead, and only changes are uploaded after a batch
    "spark.sql.streaming.stateStore.rocksdb.allowFAllocate": "false",
    "spark.sql.streaming.stateStore.rocksdb.changelogCheckpointing.enabled": "true",
}
LAST = 2**63 - 1


def normalized(text: Column) -> Column:
    """The text without ASCII white space; null is empty."""
    return F.regexp_replace(F.coalesce(text, F.lit("")), r"[\x20\x09-\x0D]+", "")


def sha256(text: Column) -> Column:
    return F.sha2(text, 256)


def content_rows(docs: DataFrame, digest: Callable[[Column], Column] = sha256) -> DataFrame:
    """doc_id, digest, number of code points, locator: what the stream reads, without texts."""
    return with_row_id(docs.select("doc_id", "text")).select(
        "doc_id",
        digest(normalized(F.col("text"))).alias("digest"),
        F.coalesce(F.char_length("text"), F.lit(0)).cast("long").alias("n_points"),
        F.col("_row").alias("locator"),
    )


def stays() -> Column:
    """Aggregate: the row with the most code points, then the smallest doc_id, then the first place."""
    return F.min(F.struct((-F.col("n_points")).alias("less"), F.coalesce("doc_id", F.lit(LAST)).alias("order"), "locator", "doc_id"))


def digest_state(rows: DataFrame, files_per_batch: int | None = None) -> DataFrame:
    """Run the stream over rows (a frame that lies in files) until its end; the state, one row per digest."""
    spark = rows.sparkSession
    out, source = scratch(spark, "dedup-state"), rows.inputFiles()
    before = {k: spark.conf.get(k, None) for k in STREAM_CONF}
    for k, v in STREAM_CONF.items():
        spark.conf.set(k, v)
    try:
        reader = spark.readStream.schema(rows.schema)
        if files_per_batch:
            reader = reader.option("maxFilesPerTrigger", files_per_batch)
        stream = reader.parquet(source[0].rsplit("/", 1)[0])
        state = stream.groupBy("digest").agg(stays().alias("keeper"), F.count(F.lit(1)).alias("group_size"))

        def store(changed: DataFrame, batch: int) -> None:
            changed.write.mode("overwrite").parquet(f"{out}/batch={batch}")

        query = (
            state.writeStream.outputMode("update").option("checkpointLocation", scratch(spark, "dedup-checkpoint")).foreachBatch(store).trigger(availableNow=True).start()
        )
        query.awaitTermination()
    finally:
        for k, v in before.items():
            spark.conf.unset(k) if v is None else spark.conf.set(k, v)
    found = spark.read.option("basePath", out).parquet(out)
    return found.groupBy("digest").agg(F.max_by(F.struct("keeper", "group_size"), "batch").alias("s")).select("digest", "s.keeper", "s.group_size")


def differing(docs: DataFrame, state: DataFrame, digest: Callable[[Column], Column]) -> DataFrame:
    """Digests under which full texts differ from the text at the keeper's locator."""
    repeated = state.where("group_size > 1").select("digest", F.col("keeper.locator").alias("kept_at"))
    texts = with_row_id(docs.select("text")).select(normalized(F.col("text")).alias("body"), F.col("_row").alias("locator")).withColumn("digest", digest(F.col("body")))
    # both joins stand alone in their stages, so that a digest with many rows can be split at run time
    hits = materialize(texts.join(repeated.hint("shuffle_hash"), "digest"), "dedup-hits")
    kept = hits.where("locator = kept_at").select("digest", F.col("body").alias("kept_body"))
    unequal = materialize(hits.join(kept, "digest").where(F.col("body") != F.col("kept_body")).select("digest"), "dedup-unequal")
    remove(docs.sparkSession, hits)
    return unequal.distinct()


def exact_groups(docs: DataFrame, digest: Callable[[Column], Column] = sha256, files_per_batch: int | None = None) -> DataFrame:
    """One row per document: doc_id, locator, digest, keep_id, keep_at, group_size, kept."""
    docs = stored(docs)
    rows = materialize(content_rows(docs, digest), "dedup-rows")
    if not rows.inputFiles() or rows.isEmpty():
        return rows.select("doc_id", "locator", "digest", F.col("doc_id").alias("keep_id"), F.col("locator").alias("keep_at"), F.lit(1).cast("long").alias("group_size"), F.lit(True).alias("kept"))
    state = materialize(digest_state(rows, files_per_batch), "dedup-found")
    clashing = materialize(differing(docs, state, digest), "dedup-clash")
    found = rows.join(state, "digest")
    if not clashing.isEmpty():  # two texts under one digest: these digests are grouped by their full texts
        texts = with_row_id(docs.select("text")).select(normalized(F.col("text")).alias("body"), F.col("_row").alias("locator"))
        full = rows.join(clashing, "digest", "left_semi").join(texts, "locator")
        exact = full.groupBy("digest", "body").agg(stays().alias("keeper"), F.count(F.lit(1)).alias("group_size"))
        found = found.join(clashing, "digest", "left_anti").unionByName(full.join(exact, ["digest", "body"]).drop("body"))
    return found.select(
        "doc_id", "locator", "digest", F.col("keeper.doc_id").alias("keep_id"), F.col("keeper.locator").alias("keep_at"), "group_size", (F.col("locator") == F.col("keeper.locator")).alias("kept")
    )


def drop_copies(docs: DataFrame) -> DataFrame:
    """The rows of docs that stay, with all their columns."""
    docs = stored(docs)
    gone = exact_groups(docs).where("not kept").select(F.col("locator").alias("__row__"))
    return with_row_id(docs, "__row__").join(gone, "__row__", "left_anti").select(*docs.columns)
