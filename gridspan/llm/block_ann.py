"""Nearest neighbours by a block matrix join over int8 tiles.

Vectors are packed in blocks of int8 codes with their scales, residual norms and norms; the
originals stay where they are. Each block of queries meets each group of candidate tiles in one
task, which multiplies codes tile by tile. With the residual norms, a tile bounds every inner
product from both sides; pairs whose upper bound reaches the query's k-th best lower bound
survive. Only these fetch their original vectors, are computed again in double precision, and go
to a bounded heap per query. The result is exact.

Defined cases: vectors that are null, empty, zero or hold null or non-finite components take no
part; vectors of other lengths than the query's are no candidates of it; null ids take no part;
rows that repeat a query's id are one query, of the smallest vector, and none of them is its
candidate; rows that repeat another id are candidates each; ties go to the smaller id; fewer
candidates than k are all returned; further columns are ignored; an empty table gives an empty
result.
"""

from __future__ import annotations

import heapq
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import finished, materialize, trimmed

#: Expected rows of a query block, rows of a candidate tile, and candidates of a group that one task meets.
QUERY_ROWS, TILE_ROWS, GROUP_ROWS = 1024, 4096, 1 << 16
SURVIVORS = "query_id long, id long"
FOUND = "query_id long, rank int, vec_id long, score double"


def usable(vectors: DataFrame, vec_col: str = "embedding", id_col: str = "vec_id") -> DataFrame:
    """id, dims, vec (array of double) of the vectors that take part."""
    v = F.col("vec")
    sound = F.forall(v, lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < F.lit(float("inf"))))
    return (
        vectors.select(F.col(id_col).cast("long").alias("id"), F.col(vec_col).cast("array<double>").alias("vec"))
        .where(F.col("id").isNotNull() & v.isNotNull() & (F.size(v) > 0) & sound & F.exists(v, lambda x: x != 0))
        .select("id", F.size("vec").alias("dims"), "vec")
    )


def quantize(x: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """int8 codes, scales, residual norms and norms of the rows of x."""
    scale = np.abs(x).max(axis=1) / 127
    scale[scale == 0] = 1
    codes = np.rint(x / scale[:, None]).astype(np.int8)
    rest = x - codes * scale[:, None]
    return codes, scale, np.sqrt((rest**2).sum(axis=1)), np.sqrt((x**2).sum(axis=1))


def inner(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Row-wise inner products in double precision, added from the first component on."""
    out = np.zeros(len(a))
    for j in range(a.shape[1]):
        out += a[:, j] * b[:, j]
    return out


PACKED = "dims int, block long, ids binary, codes binary, extra binary"


def pack(rows: int):
    """Kernel over rows (dims, block, id, vec) sorted by dims and block: tiles of at most ``rows`` vectors, as int8 codes.

    ``extra`` holds scales, residual norms and norms end to end.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            dims, block, ids = (b[c].to_numpy(zero_copy_only=False) for c in ("dims", "block", "id"))
            starts = np.frombuffer(b["vec"].buffers()[1], np.int32)[b["vec"].offset : b["vec"].offset + len(ids) + 1]
            flat = b["vec"].values.to_numpy(zero_copy_only=False)
            cuts = np.flatnonzero(np.concatenate([[True], (dims[1:] != dims[:-1]) | (block[1:] != block[:-1])])).tolist() if len(ids) else []
            out: list[tuple] = []
            for a, z in zip(cuts, [*cuts[1:], len(ids)], strict=True):
                for lo in range(a, z, rows):
                    some = np.arange(lo, min(lo + rows, z))
                    codes, *extra = quantize(flat[starts[some][:, None] + np.arange(dims[a])[None, :]])
                    out.append((int(dims[a]), int(block[a]), ids[some].astype(np.int64).tobytes(), codes.tobytes(), np.concatenate(extra).tobytes()))
            cols = list(zip(*out, strict=True)) if out else [[]] * 5
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(cols, (pa.int32(), pa.int64(), pa.binary(), pa.binary(), pa.binary()), strict=True)], names=["dims", "block", "ids", "codes", "extra"])

    return run


class Tile:
    """ids, codes, scales, residual norms and norms of packed vectors."""

    def __init__(self, rows: list[dict]):
        self.ids = np.concatenate([np.frombuffer(r["ids"], np.int64) for r in rows])
        self.codes = np.concatenate([np.frombuffer(r["codes"], np.int8).reshape(-1, r["dims"]) for r in rows])
        self.scale, self.rest, self.norm = np.concatenate([np.frombuffer(r["extra"], float).reshape(3, -1) for r in rows], axis=1)


class Search:
    """One block of queries against tiles: bounds by int8 products, and the pairs that survive so far."""

    def __init__(self, queries: Tile, k: int):
        self.q, self.k = queries, k
        self.best = np.full((len(queries.ids), k), -np.inf)  # the k best lower bounds of each query
        self.pairs: list[tuple[np.ndarray, np.ndarray, np.ndarray]] = []  # (query, candidate's id, upper bound)

    def meet(self, c: Tile) -> None:
        q = self.q
        # products of codes are whole numbers below 2**24 for up to 1,000 dimensions, so float32 holds them exactly
        kind = np.float32 if q.codes.shape[1] * 127 * 127 < 2**24 else np.float64
        near = (q.codes.astype(kind) @ c.codes.T.astype(kind)).astype(float) * q.scale[:, None] * c.scale[None, :]
        slack = q.norm[:, None] * c.rest[None, :] + q.rest[:, None] * (c.norm + c.rest)[None, :] + 1e-9 * q.norm[:, None] * c.norm[None, :]
        own = q.ids[:, None] == c.ids[None, :]
        low = np.where(own, -np.inf, near - slack)
        if low.shape[1] > self.k:
            low = np.partition(low, -self.k, axis=1)[:, -self.k :]
        both = np.concatenate([self.best, low], axis=1)
        self.best = np.partition(both, -self.k, axis=1)[:, -self.k :]
        rows, cols = np.nonzero((near + slack >= self.best[:, :1]) & ~own)
        self.pairs.append((rows, c.ids[cols], (near + slack)[rows, cols]))
        if sum(len(p[0]) for p in self.pairs) > 8 * self.k * len(q.ids):
            self.pairs = [self.survivors()]

    def survivors(self) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        rows, ids, high = (np.concatenate(x) for x in zip(*self.pairs, strict=True))
        keep = high >= self.best[rows, 0]
        return rows[keep], ids[keep], high[keep]


def search(k: int):
    """Kernel for packed rows sorted by (dims, query block, part), queries first: the pairs that survive."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        key, waiting, held = None, [], None

        def give() -> Iterator[pa.RecordBatch]:
            if held is not None and held.pairs:
                rows, ids, _ = held.survivors()
                yield pa.RecordBatch.from_arrays([pa.array(held.q.ids[rows]), pa.array(ids)], names=["query_id", "id"])

        for b in batches:
            for r in b.to_pylist():
                if (r["dims"], r["query_block"], r["part"]) != key:
                    yield from give()
                    key, waiting, held = (r["dims"], r["query_block"], r["part"]), [], None
                if r["is_query"]:
                    waiting.append(r)
                    continue
                if waiting and held is None:
                    held = Search(Tile(waiting), k)
                if held is not None:
                    held.meet(Tile([r]))
        yield from give()

    return run


def rescore(k: int):
    """Kernel over surviving pairs with their original vectors, sorted by query: exact products, a heap of k for each query."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        query, heap = None, []

        def give() -> pa.RecordBatch:
            best = sorted(heap, reverse=True)
            n = len(best)
            return pa.RecordBatch.from_arrays([pa.array([query] * n, pa.int64()), pa.array(range(1, n + 1), pa.int32()), pa.array([-j for _, j in best], pa.int64()), pa.array([v for v, _ in best], pa.float64())], names=["query_id", "rank", "vec_id", "score"])

        for b in batches:
            dims = b["dims"].to_numpy(zero_copy_only=False)
            score = np.zeros(len(b))
            flat = {c: (b[c].values.to_numpy(zero_copy_only=False), np.frombuffer(b[c].buffers()[1], np.int32)[b[c].offset : b[c].offset + len(b)]) for c in ("q", "c")}
            for d in np.unique(dims):
                at = np.flatnonzero(dims == d)
                score[at] = inner(*(values[starts[at][:, None] + np.arange(d)[None, :]] for values, starts in flat.values()))
            for i, j, v in zip(b["query_id"].to_pylist(), b["id"].to_pylist(), score.tolist(), strict=True):
                if i != query:
                    if heap:
                        yield give()
                    query, heap = i, []
                if len(heap) < k:
                    heapq.heappush(heap, (v, -j))
                elif (v, -j) > heap[0]:
                    heapq.heapreplace(heap, (v, -j))
        if heap:
            yield give()

    return run


def nearest(vectors: DataFrame, is_query: Column, k: int = 20, vec_col: str = "embedding", id_col: str = "vec_id", group_rows: int = GROUP_ROWS) -> DataFrame:
    """query_id, rank, vec_id, score: the k nearest of each id for which is_query (over id) holds."""
    spark = vectors.sparkSession
    base = usable(vectors, vec_col, id_col)
    queries = materialize(base.where(is_query).groupBy("id").agg(F.min("vec").alias("vec")).select("id", F.size("vec").alias("dims"), "vec"), "ann-queries")
    blocks, parts = (-(-n // size) or 1 for n, size in ((queries.count(), QUERY_ROWS), (base.count(), group_rows)))
    # blocks are numbered by a hash: no order over all queries is needed
    left = queries.select("dims", F.pmod(F.xxhash64("id"), F.lit(blocks)).alias("block"), "id", "vec").repartition("dims", "block").sortWithinPartitions("dims", "block", "id")
    left = materialize(left.mapInArrow(trimmed(pack(QUERY_ROWS)), PACKED).withColumnRenamed("block", "query_block"), "ann-query-blocks")
    numbers = left.select("dims", "query_block").distinct()
    some = base.select("dims", F.lit(0).cast("long").alias("block"), "id", "vec")
    tiles = some.mapInArrow(trimmed(pack(TILE_ROWS)), PACKED).withColumn("part", F.pmod(F.xxhash64("ids"), F.lit(parts))).drop("block")
    # each tile of codes goes to each block of queries of its length: the stated query set against all rows, in blocks
    right = tiles.join(numbers, "dims").withColumn("is_query", F.lit(False))
    left = left.withColumn("part", F.explode(F.sequence(F.lit(0).cast("long"), F.lit(parts - 1).cast("long")))).withColumn("is_query", F.lit(True))
    met = left.unionByName(right).repartition("dims", "query_block", "part").sortWithinPartitions("dims", "query_block", "part", F.col("is_query").desc())
    pairs = materialize(met.mapInArrow(trimmed(search(k)), SURVIVORS).distinct(), "ann-survivors")
    finished(spark)
    originals = base.select("id", F.col("vec").alias("c"), "dims")
    full = pairs.join(originals, "id").join(queries.select(F.col("id").alias("query_id"), "dims", F.col("vec").alias("q")), ["query_id", "dims"])
    return full.select("query_id", "id", "dims", "q", "c").repartition("query_id").sortWithinPartitions("query_id").mapInArrow(trimmed(rescore(k)), FOUND)
