"""Mixing of sources to target weights by pivotal dependent rounding.

Each document of a source is wanted r = target / size of the source times. Its whole copies are
fixed; the fractional rest is a probability that is rounded by pairing documents: mass of words
moves from one to the other at random, without bias and without changing their common number of
expected words, until one of the two is integral. So a source's taken words keep to its target up
to one document. Pairs are met in chunks of bounded size; what each chunk leaves over (one
document at most) is paired again in the levels of a reduction tree, across the cluster.

Defined cases: null or empty text has size 0 and is taken at its whole copies (0 words either
way); a null source is a source of its own, the last; ties and repeated rows are rounded like any
others, in an order that only depends on their values, so reruns agree; a source without words
gets the target 0; an empty table gives an empty result. The list of sources (one row each, not
documents) is held on the driver to share the target out.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import materialize, mix64, small_batches, stored, trimmed, with_row_id, word_counts

WEIGHTS = (5.0, 2.0, 1.0)
SHARE = 1.5
MOST = 2.0
#: Documents of one chunk, and the number of chunks that one node of the reduction tree joins.
CHUNK, FAN_IN = 4096, 512
ROUNDED = "row string, copies long, source_no long, chunk long, size long, p double, salt long"


def sized(docs: DataFrame) -> DataFrame:
    """doc_id, source, row, size: words of each whole text, counted in Arrow batches."""

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            yield pa.RecordBatch.from_arrays([b["doc_id"], b["source"], b["_row"], pa.array(word_counts(b["text"]), pa.int64())], names=["doc_id", "source", "row", "size"])

    small_batches(docs.sparkSession)
    picked = with_row_id(docs.select("doc_id", "source", "text"))
    return picked.mapInArrow(trimmed(count), "doc_id long, source string, row string, size long")


def targets(sizes: list[float], weights: tuple[float, ...] = WEIGHTS, share: float = SHARE, most: float = MOST) -> list[float]:
    """Share out share * sum(sizes) by weight; no source above most * its size, the excess reshared."""
    w = np.array([weights[i % len(weights)] for i in range(len(sizes))], float)
    size = np.array(sizes, float)
    out, open_ = np.zeros(len(size)), np.ones(len(size), bool)
    left = share * size.sum()
    while open_.any() and left > 0:
        give = left * w / w[open_].sum()
        full = open_ & (give >= most * size)
        if not full.any():
            out[open_] = give[open_]
            break
        out[full] = most * size[full]
        left -= out[full].sum()
        open_ &= ~full
    return out.tolist()


def pivot(size: np.ndarray, p: np.ndarray, draw: np.ndarray) -> tuple[np.ndarray, int]:
    """Round the probabilities p in order; returns 0/1 (or the rest's p) and the position left fractional, or -1.

    Moving d words from a to b changes p_a by -d/size_a and p_b by d/size_b; the direction is drawn
    so that neither expectation changes.
    """
    p, held = p.copy(), -1
    for k in range(len(p)):
        if p[k] <= 1e-12 or p[k] >= 1 - 1e-12:
            p[k] = round(p[k])
            continue
        if size[k] == 0:
            p[k] = float(draw[k] < p[k])
            continue
        if held < 0:
            held = k
            continue
        up = min((1 - p[held]) * size[held], p[k] * size[k])  # words to the held one
        down = min(p[held] * size[held], (1 - p[k]) * size[k])
        move = up if draw[k] * (up + down) < down else -down
        p[held] += move / size[held]
        p[k] -= move / size[k]
        for j in (held, k):
            if p[j] <= 1e-9 or p[j] >= 1 - 1e-9:
                p[j] = round(p[j])
        left = [j for j in (held, k) if 0 < p[j] < 1]
        held = left[0] if left else -1
    return p, held


def round_groups(seed: int, level: int, last: bool):
    """Arrow kernel over one (source, chunk): rows in, the same rows with p rounded, the rest marked by 0 < p < 1."""

    def run(table: pa.Table) -> pa.Table:
        rows = table.to_pandas().sort_values(["size", "salt", "row"], kind="stable", ignore_index=True)
        keyed = rows["salt"].to_numpy(np.int64).view(np.uint64) ^ np.uint64((seed * 1_000_003 + level) & (2**64 - 1))
        draw = (mix64(mix64(keyed) + np.arange(len(rows), dtype=np.uint64)) >> np.uint64(11)) / float(1 << 53)
        p, held = pivot(rows["size"].to_numpy(float), rows["p"].to_numpy(float), draw)
        if last and held >= 0:
            p[held] = float(draw[held] < p[held])
        rows["p"] = p
        rows["chunk"] = rows["chunk"] // FAN_IN
        return pa.Table.from_pandas(rows[["row", "copies", "source_no", "chunk", "size", "p", "salt"]], preserve_index=False)

    return run


def mixed(docs: DataFrame, weights: tuple[float, ...] = WEIGHTS, share: float = SHARE, most: float = MOST, seed: int = 7) -> DataFrame:
    """One row per document: doc_id, row, size, source_size, target, copies, taken."""
    spark = docs.sparkSession
    rows = materialize(sized(docs), "mix-sizes")
    per_source = rows.groupBy("source").agg(F.sum("size").alias("source_size"), F.count(F.lit(1)).alias("n")).collect()
    per_source.sort(key=lambda r: (r["source"] is None, (r["source"] or "").encode("utf-8")))
    goal = targets([r["source_size"] for r in per_source], weights, share, most)
    plan = spark.createDataFrame(
        [(i, r["source"], r["source_size"], t, t / r["source_size"] if r["source_size"] else 0.0, -(-r["n"] // CHUNK)) for i, (r, t) in enumerate(zip(per_source, goal, strict=True))],
        "source_no long, source string, source_size long, target double, rate double, chunks long",
    )
    wanted = rows.join(plan, rows["source"].eqNullSafe(plan["source"])).select(
        "doc_id",
        "row",
        "size",
        "source_no",
        "source_size",
        "target",
        F.floor("rate").alias("copies"),
        (F.col("rate") - F.floor("rate")).alias("p"),
        F.xxhash64("doc_id", "size", F.lit(seed)).alias("salt"),
        "chunks",
    )
    wanted = wanted.withColumn("chunk", F.pmod(F.shiftright("salt", 8), "chunks"))
    level, chunks = 0, max([1, *(-(-r["n"] // CHUNK) for r in per_source)])
    pending = wanted.where("p > 0").select("row", "copies", "source_no", "chunk", "size", "p", "salt")
    rounded: list[DataFrame] = []
    while True:  # one level of the tree per pass; its depth is the logarithm of the number of chunks
        last = chunks == 1
        done = materialize(pending.groupBy("source_no", "chunk").applyInArrow(round_groups(seed, level, last), ROUNDED), "mix-level")
        rounded.append(done.where("p = 0 or p = 1").select("row", F.col("p").cast("long").alias("more")))
        if last:
            break
        pending, level, chunks = done.where("p > 0 and p < 1"), level + 1, -(-chunks // FAN_IN)
    extra = rounded[0]
    for r in rounded[1:]:
        extra = extra.unionByName(r)
    return wanted.join(extra, "row", "left").select(
        "doc_id", "row", "size", "source_size", "target", (F.col("copies") + F.coalesce("more", F.lit(0))).alias("copies"), (F.col("size") * (F.col("copies") + F.coalesce("more", F.lit(0)))).alias("taken")
    )


def repeat_by_mix(docs: DataFrame, **options) -> DataFrame:
    """docs with each row as often as the mix takes it."""
    docs = stored(docs)
    copies = mixed(docs, **options).where("copies > 0").select(F.col("row").alias("__row__"), F.col("copies").alias("__copies__"))
    held = with_row_id(docs, "__row__").join(copies, "__row__")
    return held.select(*docs.columns, F.explode(F.sequence(F.lit(1), F.col("__copies__"))).alias("__copy__")).drop("__copy__")
