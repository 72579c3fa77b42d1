"""Exact nearest vectors by cosine: tiles of products find who may be near, an exact score decides.

Equal vectors are one point, so the work doesn't grow with a group of copies: its smallest ids
stand for it among the candidates, and all of its ids share what is found.
"""

from __future__ import annotations

from collections.abc import Iterator
from decimal import ROUND_HALF_UP, Decimal

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: Decimal places of a score; rows of a tile of products; points of a block of queries at most.
PLACES, TILE, BLOCK = 9, 512, 16_384
#: Points that travel together, and query blocks for fewer points than fill them.
PACK, LEAST_BLOCKS = 1_024, 12
#: More than what rounding to PLACES and the order of sums can change.
MARGIN = 3 * 10.0**-PLACES


def unit_rows(e: np.ndarray) -> np.ndarray:
    """Rows over their norms; squares are added from left to right, so that sums are the same everywhere."""
    s = np.zeros(len(e))
    for c in range(e.shape[1]):
        s += e[:, c] * e[:, c]
    return e / np.sqrt(s)[:, None]


def exact_scores(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Inner products of paired rows, added from left to right, in whole units of the last place (half up)."""
    s = np.zeros(len(a))
    for c in range(a.shape[1]):
        s += a[:, c] * b[:, c]
    scaled = np.abs(s) * 10.0**PLACES
    out = np.floor(scaled + 0.5)
    for k in np.flatnonzero(np.abs(scaled - np.floor(scaled) - 0.5) < 1e-4).tolist():
        out[k] = float(Decimal(repr(abs(float(s[k])))).scaleb(PLACES).quantize(Decimal(1), ROUND_HALF_UP))
    return (np.sign(s) * out).astype(np.int64)


def _merge(row: np.ndarray, score: np.ndarray, vec: np.ndarray, k: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """The k best of each row, by score, then smaller id; sorted by row."""
    order = np.lexsort((vec, -score, row))
    row, score, vec = row[order], score[order], vec[order]
    first = np.searchsorted(row, row)
    keep = np.arange(len(row)) - first < k
    return row[keep], score[keep], vec[keep]


class _Block:
    """Queries of one block with the best ids found so far."""

    def __init__(self, rep: np.ndarray, unit: np.ndarray, k: int):
        self.rep, self.unit, self.k = rep, unit, k
        self.least = np.full(len(rep), -np.inf)
        self.row = self.vec = self.score = np.empty(0, np.int64)

    def meet(self, unit: np.ndarray, point: np.ndarray, vec: np.ndarray) -> None:
        """Candidates: unit rows, and (point, vec) with the ids that stand for each of them."""
        ends = np.searchsorted(point, np.arange(len(unit) + 1))
        for at in range(0, len(self.rep), TILE):
            near = self.unit[at : at + TILE] @ unit.T
            floor = self.least[at : at + TILE]
            if len(unit) > self.k:
                # each point has an id, so the k-th best point of the pack bounds the k-th best id
                floor = np.maximum(floor, np.partition(near, len(unit) - self.k, axis=1)[:, len(unit) - self.k])
            q, c = np.nonzero(near >= (floor - MARGIN)[:, None])
            score = exact_scores(self.unit[at + q], unit[c])
            many = ends[c + 1] - ends[c]
            pick = np.repeat(ends[c] - np.cumsum(many) + many, many) + np.arange(many.sum())
            old = (self.row >= at) & (self.row < at + TILE)
            row, best, ids = _merge(
                np.concatenate([self.row[old], np.repeat(at + q, many)]), np.concatenate([self.score[old], np.repeat(score, many)]), np.concatenate([self.vec[old], vec[pick]]), self.k
            )
            self.row, self.score, self.vec = (np.concatenate([x[~old], y]) for x, y in ((self.row, row), (self.score, best), (self.vec, ids)))
            ends_of = np.flatnonzero(np.append(row[1:] != row[:-1], True)) if len(row) else np.empty(0, int)
            full = ends_of[np.bincount(row - at, minlength=1)[row[ends_of] - at] == self.k]
            self.least[row[full]] = best[full] / 10.0**PLACES

    def rows(self) -> pa.RecordBatch:
        order = np.lexsort((self.vec, -self.score, self.row))
        row, vec = self.row[order], self.vec[order]
        found = np.unique(row)
        offsets = np.append(np.searchsorted(row, found), len(row)).astype(np.int32)
        return pa.RecordBatch.from_arrays([pa.array(self.rep[found]), pa.ListArray.from_arrays(pa.array(offsets), pa.array(vec))], ["rep", "near"])


def _search(k: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        now, block = None, None
        for batch in batches:
            for at in range(batch.num_rows):
                query_block, asks = batch.column("query_block")[at].as_py(), batch.column("asks")[at].as_py()
                points = batch.column("points")[at].values
                e = points.field("e")
                unit = unit_rows(e.flatten().to_numpy(zero_copy_only=False).astype(float).reshape(len(points), -1))
                if asks:
                    if query_block != now:
                        if block is not None:
                            yield block.rows()
                        now, block = query_block, _Block(np.empty(0, np.int64), unit[:0], k)
                    rep = np.concatenate([block.rep, points.field("rep").to_numpy()])
                    block = _Block(rep, np.concatenate([block.unit, unit]), k)
                else:
                    held = points.field("held")
                    sizes = held.value_lengths().to_numpy()
                    block.meet(unit, np.repeat(np.arange(len(points)), sizes), held.flatten().to_numpy())
        if block is not None:
            yield block.rows()

    return run


def nearest(vectors: DataFrame, k: int) -> DataFrame:
    """i, j, r: the k other vectors nearest to each by cosine rounded to PLACES, ties to the smaller id; r from 1.

    ``vectors``: vec_id, embedding. Null and zero vectors and those with null or non-finite
    components have no direction and take no part.
    """
    fine = F.forall("embedding", lambda x: x.isNotNull() & (F.abs(x) < float("inf"))) & F.exists("embedding", lambda x: x != 0)
    group = vectors.where(F.col("embedding").isNotNull() & fine).groupBy("embedding").agg(F.sort_array(F.collect_list("vec_id")).alias("ids"))
    point = group.select(F.get("ids", F.lit(0)).alias("rep"), F.col("embedding").alias("e"), F.slice("ids", 1, k + 1).alias("held"), "ids")
    n = vectors.count()
    blocks = max(-(-n // BLOCK), min(LEAST_BLOCKS, -(-n // TILE)), 1)
    packs = max(1, -(-n // PACK))
    packed = point.groupBy(F.pmod(F.xxhash64("rep"), F.lit(packs)).alias("pack")).agg(F.collect_list(F.struct("rep", "e", "held")).alias("points"))
    # a pack belongs to one block of queries, and meets all blocks as candidates
    asked = packed.select((F.col("pack") % blocks).cast("int").alias("query_block"), F.lit(True).alias("asks"), "points") if packs >= blocks else None
    if asked is None:
        fine_packs = point.groupBy(F.pmod(F.xxhash64("rep"), F.lit(blocks)).alias("query_block")).agg(F.collect_list(F.struct("rep", "e", "held")).alias("points"))
        asked = fine_packs.select(F.col("query_block").cast("int"), F.lit(True).alias("asks"), "points")
    met = packed.select(F.explode(F.sequence(F.lit(0), F.lit(blocks - 1))).alias("query_block"), F.lit(False).alias("asks"), "points")
    dealt = asked.unionByName(met).repartition(blocks, "query_block").sortWithinPartitions("query_block", F.desc("asks"))
    found = dealt.mapInArrow(_search(k + 1), "rep LONG, near ARRAY<LONG>")
    each = point.select("rep", F.explode("ids").alias("i")).join(found, "rep")
    return each.select("i", F.posexplode(F.slice(F.array_remove("near", F.col("i")), 1, k)).alias("r", "j")).select("i", "j", (F.col("r") + 1).alias("r"))
