"""Jaccard self-join of documents on word shingles through count-vector R-trees.

1. Documents with the same set are one class (an aggregate; copies never meet in pairs).
2. Each class becomes a point: its shingles are hashed to groups, the point holds the groups'
   counts. The sum over groups of the smaller count bounds the intersection of two sets.
3. Points are routed to where a partner can be: sets that reach the similarity share one of the
   n // 5 + 1 first shingles of any common order, so a point goes to the bucket of each of these.
   The order puts shingles first that are rare in the corpus (counted over all documents in a
   table of fixed size); any order loses no pair.
4. In each bucket every point is first paired with the bucket's smallest one and with those right
   before it, so that a group of near copies links up through pairs linear in its size.
5. Buckets that still hold points of different components are indexed by R-trees over the count
   vectors; a bucket of many members is split in blocks, and each two blocks meet in a tree join. Pairs of nodes whose bound misses the required overlap, or that lie in one component
   already, are cut; the rest is descended to pairs of points.
6. Pairs that the bound lets through are verified with their whole sets; links make components.

Steps 4 and 5 leave out pairs whose ends are linked already, which no component needs.
``linked_pairs`` and ``link_counts`` join every bucket and verify every pair of classes instead.

Defined cases: null or empty texts have the empty set and no links; null doc_id have no links and
no component; repeated rows share a class; texts of any length are used whole; an empty table
gives an empty result; further columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import materialize, small_batches, trimmed
from .components import components
from .shingles import shingle_sets

#: Groups of the count vectors, cells of the frequency table, points of an R-tree leaf and children of a node.
GROUPS, CELLS, LEAF, FAN = 128, 1 << 18, 16, 8
CHUNK_CELLS = 1 << 10
SETS = "doc_id long, n long, d1 long, d2 long, vec binary, fine binary, chunk int, cells binary"
PREFIX = "token long, n long, d1 long, early boolean"


def point(s: np.ndarray) -> np.ndarray:
    return np.minimum(np.bincount((s >> np.uint64(40)).astype(np.int64) % GROUPS, minlength=GROUPS), 65535).astype("<u2")


def fine_point(s: np.ndarray) -> bytes:
    """A point with about two shingles a group, so that its bound is close; the number of groups is a power of 2."""
    groups = 1 << max(6, (len(s) // 2).bit_length())
    counts = np.bincount(((s >> np.uint64(24)) & np.uint64(groups - 1)).astype(np.int64), minlength=groups)
    wide = counts.max() > 255
    return bytes([1 + wide]) + counts.astype("<u2" if wide else "u1").tobytes()


def fine_bound(a: bytes, b: bytes) -> int:
    """Sum of the smaller counts of two fine points; the finer one is folded to the other's groups."""
    x, y = (np.frombuffer(v, "u1" if v[0] == 1 else "<u2", offset=1).astype(np.int32) for v in (a, b))
    if len(x) != len(y):
        x, y = (x, y) if len(x) < len(y) else (y, x)
        y = y.reshape(-1, len(x)).sum(axis=0)
    return int(np.minimum(x, y).sum())


def digests(s: np.ndarray) -> tuple[int, int]:
    with np.errstate(over="ignore"):
        if not len(s):
            return 0, 0
        return int(s.sum().astype(np.int64)), int(((s ^ (s >> np.uint64(29))) * np.uint64(0x9FB21C651E98DF25)).sum().astype(np.int64))


def describe(width: int):
    """Kernel: texts to (size, digests, point) rows, and at its end the task's frequency table in chunks."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        table = np.zeros(CELLS, np.int64)
        for b in batches:
            ids, rows = b["doc_id"], []
            found: list[np.ndarray] = []
            for _, s in shingle_sets(b["text"], width):
                rows.append((len(s), *digests(s), point(s).tobytes(), fine_point(s)))
                found.append(s)
                if len(found) == 256:
                    table += np.bincount((np.concatenate(found) % np.uint64(CELLS)).astype(np.int64), minlength=CELLS)
                    found = []
            if found:
                table += np.bincount((np.concatenate(found) % np.uint64(CELLS)).astype(np.int64), minlength=CELLS)
            n = len(rows)
            cols = list(zip(*rows, strict=True)) if rows else [[]] * 5
            yield _batch(SETS, [ids, *cols, [None] * n, [None] * n])
        for c in np.flatnonzero(table.reshape(-1, CHUNK_CELLS).any(axis=1)).tolist():
            part = table[c * CHUNK_CELLS : (c + 1) * CHUNK_CELLS]
            yield _batch(SETS, [[None], [None], [None], [None], [None], [None], [c], [part.astype("<i8").tobytes()]])

    return run


#: Partners that a point is tried with first: the bucket's smallest, and those right before it.
ORDER = ("first", "back1", "back2")
#: Members from which on a bucket is large, and the places before a point that it is tried with again.
LARGE, AGAIN = 12, (1, 2, 3, 5, 8)


def _batch(schema: str, cols: list) -> pa.RecordBatch:
    kinds = {"long": pa.int64(), "int": pa.int32(), "binary": pa.binary(), "double": pa.float64(), "boolean": pa.bool_()}
    names = [c.strip().split(" ") for c in schema.split(",")]
    return pa.RecordBatch.from_arrays([c if isinstance(c, pa.Array) else pa.array(list(c), kinds[k]) for c, (_, k) in zip(cols, names, strict=True)], names=[n for n, _ in names])


def add_cells(key: tuple, rows: pa.Table) -> pa.Table:
    total = sum(np.frombuffer(x, "<i8") for x in rows["cells"].to_pylist())
    return pa.table({"chunk": pa.array([key[0].as_py()], pa.int32()), "cells": pa.array([total.tobytes()], pa.binary())})


def prefixes(width: int, counts: np.ndarray):
    """Kernel: texts to the tokens of their prefix. A token is its frequency class and 48 bits of the shingle.

    Sets that the same task has met lately are not sent again.
    """
    classes = np.minimum(counts, 65534).astype(np.uint64) << np.uint64(48)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        met: dict[tuple, None] = {}
        for b in batches:
            tokens, sizes, marks, early = [], [], [], []
            for _, s in shingle_sets(b["text"], width):
                n = len(s)
                if not n:
                    continue
                d = digests(s)
                if (n, *d) in met:
                    continue
                met[(n, *d)] = None
                if len(met) > MET:
                    del met[next(iter(met))]
                key = classes[(s % np.uint64(CELLS)).astype(np.int64)] | (s >> np.uint64(16))
                # a set keeps ceil(4n / 5) shingles at least, so n // 5 + 1 of its first meet the partner's;
                # with a partner that is no smaller it keeps ceil(8n / 9), and n // 9 + 1 of them do
                first, sooner = n // 5, n // 9
                cut = np.partition(key, (sooner, first))
                key = key[key <= cut[first]]
                early.append(key <= cut[sooner])
                tokens.append(key.view(np.int64))
                sizes.append(np.full(len(key), n))
                marks.append(np.full(len(key), d[0]))
            if tokens:
                yield _batch(PREFIX, [*(pa.array(np.concatenate(x), pa.int64()) for x in (tokens, sizes, marks)), pa.array(np.concatenate(early))])

    return run


#: Sets that a task remembers as sent already.
MET = 20_000


def keep_pairs(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Kernel: the pairs whose fine bound lets the similarity be reached."""
    for b in batches:
        n = b["n_a"].to_numpy(zero_copy_only=False) + b["n_b"].to_numpy(zero_copy_only=False)
        bound = np.array([fine_bound(x, y) for x, y in zip(b["fine_a"].to_pylist(), b["fine_b"].to_pylist(), strict=True)], np.int64)
        some = b.filter(pa.array(9 * bound >= 4 * n))  # 100 i >= 80 (n - i)
        yield pa.RecordBatch.from_arrays([some["a"], some["b"]], names=["a", "b"])


#: Pairs of nodes whose count vectors are compared at once.
SLICE_PAIRS = 1 << 14


class Forest:
    """Packed R-trees over count vectors, one per bucket, joined with themselves level by level.

    A level holds the nodes' upper corners, ranges of size and component, and their children's places.
    """

    def __init__(self, bucket: np.ndarray, vec: np.ndarray, n: np.ndarray, comp: np.ndarray, early: np.ndarray):
        self.order = np.lexsort((*vec.T[:3], n // 8, bucket))
        bucket, n, comp = bucket[self.order], n[self.order], comp[self.order]
        self.early = early[self.order]
        self.levels = [(vec[self.order], n, n, comp, comp, None)]
        size = LEAF
        while True:
            fresh = np.concatenate([[True], bucket[1:] != bucket[:-1]])
            if fresh.all():
                break
            begin = np.flatnonzero(fresh)
            place = np.arange(len(bucket)) - np.repeat(begin, np.diff(np.concatenate([begin, [len(bucket)]])))
            cut = np.flatnonzero(place % size == 0)
            hi, nlo, nhi, clo, chi, _ = self.levels[-1]
            ends = np.concatenate([cut[1:], [len(bucket)]])
            grouped = (f.reduceat(x, cut, axis=0) for f, x in ((np.maximum, hi), (np.minimum, nlo), (np.maximum, nhi), (np.minimum, clo), (np.maximum, chi)))
            self.levels.append((*grouped, np.stack([cut, ends])))
            bucket, size = bucket[cut], FAN

    def self_join(self) -> tuple[np.ndarray, np.ndarray]:
        """Pairs of points (positions) of one bucket and different components whose bound reaches the overlap."""
        out = list(self.slices())
        return tuple(np.concatenate([o[k] for o in out]) if out else np.zeros(0, np.int64) for k in (0, 1))

    def slices(self) -> Iterator[tuple[np.ndarray, np.ndarray]]:
        """The same pairs, a bounded number at a time."""
        top = len(self.levels) - 1
        left = right = np.arange(len(self.levels[top][1]))
        step = SLICE_PAIRS // 8
        stack = [(top, left[a : a + step], right[a : a + step]) for a in range(0, len(left), step)]
        while stack:  # in slices, so that memory stays bounded
            depth, a, b = stack.pop()
            a, b = self._cut(depth, a, b)
            if depth == 0:
                yield self.order[a], self.order[b]
                continue
            x, y = self._open(depth, a, b)
            stack += [(depth - 1, x[k : k + 8 * step], y[k : k + 8 * step]) for k in range(0, len(x), 8 * step)]

    def _open(self, depth: int, a: np.ndarray, b: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        begin, end = self.levels[depth][5]
        size = LEAF if depth == 1 else FAN
        k = np.arange(size)
        x = begin[a][:, None] + k
        y = begin[b][:, None] + k
        fine = (x < end[a][:, None])[:, :, None] & (y < end[b][:, None])[:, None, :] & (x[:, :, None] <= y[:, None, :])
        p, i, j = np.nonzero(fine)
        return x[p, i], y[p, j]

    def _cut(self, depth: int, x: np.ndarray, y: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        hi, nlo, nhi, clo, chi, _ = self.levels[depth]
        fine = (5 * nhi[x] >= 4 * nlo[y]) & (5 * nhi[y] >= 4 * nlo[x])
        fine &= (clo[x] != chi[x]) | (clo[y] != chi[y]) | (clo[x] != clo[y])
        if depth == 0:  # the smaller of two points has the bucket's token among its earlier ones
            fine &= (x != y) & ((self.early[x] & (nlo[x] <= nlo[y])) | (self.early[y] & (nlo[y] <= nlo[x])))
        x, y = x[fine], y[fine]
        keep = 9 * np.minimum(hi[x], hi[y]).sum(axis=1, dtype=np.int64) >= 4 * (nlo[x] + nlo[y])
        return x[keep], y[keep]


#: Members of a bucket that one task holds, and rows of a pivot that go to one task; beyond them both are split.
BLOCK, PIVOT_ROWS = 1 << 16, 1 << 20
#: Rows that a task joins at once at least, so that small buckets share their cost.
HELD_ROWS = 50_000


def tree_pairs(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Kernel over rows sorted by pivot and token: R-tree self-joins of whole buckets, many at a time.

    Documents that share one bucket mostly share more, and these have the same pivot (their smallest
    node), so a pair is given once for all buckets of a pivot that lie in one task.
    """
    held: list[pa.Table] = []
    seen = np.zeros((0, 2), np.int64)  # pairs given for the pivot that goes on

    def joined_of(rows: pa.Table) -> np.ndarray:
        vec = np.frombuffer(b"".join(rows["vec"].to_pylist()), "<u2").reshape(-1, GROUPS)
        token, n, comp, node = (rows[c].to_numpy() for c in ("token", "n", "comp", "node"))
        early = rows["early"].to_numpy()
        a, b = Forest(token, vec, n, comp, early).self_join()
        pairs = np.stack([np.minimum(node[a], node[b]), np.maximum(node[a], node[b])], axis=1)
        return np.unique(pairs, axis=0) if len(pairs) else pairs

    def give(pairs: np.ndarray) -> pa.RecordBatch:
        return pa.RecordBatch.from_arrays([pa.array(pairs[:, 0], pa.int64()), pa.array(pairs[:, 1], pa.int64())], names=["a", "b"])

    def fresh(pairs: np.ndarray) -> np.ndarray:
        if not len(seen) or not len(pairs):
            return pairs
        both, where, count = np.unique(np.concatenate([seen, pairs]), axis=0, return_index=True, return_counts=True)
        return both[(count == 1) & (where >= len(seen))]

    for b in batches:
        held.append(pa.Table.from_batches([b]))
        if sum(map(len, held)) < HELD_ROWS:
            continue
        rows = pa.concat_tables(held)
        pivot, token = rows["pivot"].to_numpy(), rows["token"].to_numpy()
        whole = int(np.searchsorted(pivot, pivot[-1]))
        if whole:  # all rows of the pivots before the last
            pairs = fresh(joined_of(rows.slice(0, whole)))
            seen = seen[:0]
        else:  # one pivot fills the batch: its buckets before the last
            whole = int(np.argmax(token == token[-1]))
            if not whole:
                held = [rows]
                continue
            pairs = fresh(joined_of(rows.slice(0, whole)))
            seen = np.concatenate([seen, pairs])
        yield give(pairs)
        held = [rows.slice(whole)]
    if held and sum(map(len, held)):
        yield give(fresh(joined_of(pa.concat_tables(held))))


def bucket_pairs(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Kernel over rows sorted by token: the same joins for every pair, given in slices and once for each bucket."""
    held: list[pa.Table] = []

    def joined_of(rows: pa.Table) -> Iterator[pa.RecordBatch]:
        vec = np.frombuffer(b"".join(rows["vec"].to_pylist()), "<u2").reshape(-1, GROUPS)
        token, n, node = (rows[c].to_numpy() for c in ("token", "n", "node"))
        for a, b in Forest(token, vec, n, node, rows["early"].to_numpy()).slices():
            if len(a):
                yield _batch("a long, b long", [np.minimum(node[a], node[b]), np.maximum(node[a], node[b])])

    for b in batches:
        held.append(pa.Table.from_batches([b]))
        if sum(map(len, held)) < HELD_ROWS:
            continue
        rows = pa.concat_tables(held)
        token = rows["token"].to_numpy()
        whole = int(np.argmax(token == token[-1]))
        if whole:
            yield from joined_of(rows.slice(0, whole))
        held = [rows.slice(whole)]
    if held and sum(map(len, held)):
        yield from joined_of(pa.concat_tables(held))


def bounded(pairs: DataFrame, classified: DataFrame) -> DataFrame:
    """The pairs (a, b of node) that the bound of their fine points lets through."""
    ends = classified.select("node", "n", "fine")
    both = pairs.join(ends.toDF("a", "n_a", "fine_a"), "a").join(ends.toDF("b", "n_b", "fine_b"), "b")
    return both.select("a", "b", "n_a", "n_b", "fine_a", "fine_b").mapInArrow(trimmed(keep_pairs), "a long, b long")


def verified(pairs: DataFrame, texts: DataFrame, width: int) -> DataFrame:
    """The pairs (a, b of doc_id) whose whole sets reach the similarity."""
    needed = pairs.select(F.col("a").alias("doc_id")).unionByName(pairs.select(F.col("b").alias("doc_id"))).distinct()

    def sets(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            ids = b["doc_id"].to_pylist()
            for lo in range(0, len(b), 256):
                rows = [(ids[lo + k], s.view(np.int64)) for k, s in shingle_sets(b["text"].slice(lo, 256), width)]
                yield pa.RecordBatch.from_arrays([pa.array([r[0] for r in rows], pa.int64()), pa.array([r[1] for r in rows], pa.list_(pa.int64()))], names=["doc_id", "s"])

    chosen = texts.join(needed.hint("shuffle_hash"), "doc_id").mapInArrow(trimmed(sets), "doc_id long, s array<long>")
    chosen = materialize(chosen, "ngram-sets")
    left, right = chosen.select(F.col("doc_id").alias("a"), F.col("s").alias("sa")), chosen.select(F.col("doc_id").alias("b"), F.col("s").alias("sb"))
    met = pairs.join(left, "a").join(right, "b").withColumn("i", F.size(F.array_intersect("sa", "sb")))
    return met.where(100 * F.col("i") >= 80 * (F.size("sa") + F.size("sb") - F.col("i"))).select(F.col("a").alias("u"), F.col("b").alias("v"))


def open_buckets(members: DataFrame, comp: DataFrame) -> DataFrame:
    """Members of the buckets that hold several components: token, early, n, node, comp, size and pivot of the bucket."""
    located = members.join(comp, "node", "left").select("token", "early", "n", "node", F.coalesce("component", "node").alias("comp"))
    located = materialize(located, "ngram-located")
    several = located.groupBy("token").agg(F.min("comp").alias("lo"), F.max("comp").alias("hi"), F.max("early").alias("some"), F.count(F.lit(1)).alias("size"), F.min("node").alias("pivot"))
    several = several.where("lo <> hi AND some").select("token", "size", "pivot")
    # a pivot with many rows is dealt by bucket: a pair may then be given more than once, and is made distinct later
    rows = several.groupBy("pivot").agg(F.sum("size").alias("rows"))
    return located.join(several.join(rows, "pivot"), "token")


def in_cells(located: DataFrame, size: str) -> DataFrame:
    """located with ``share`` to deal it by; buckets of more than BLOCK members become cells of two blocks of them.

    Each two blocks of a bucket meet in one cell, so that no pair is lost and no task holds a large bucket.
    """
    blocks = F.ceil(F.col(size) / BLOCK)
    own = F.pmod(F.xxhash64("node", F.lit(17)), blocks)
    cells = F.transform(F.sequence(F.lit(0).cast("long"), blocks - 1), lambda c: F.xxhash64("token", F.least(own, c), F.greatest(own, c)))
    split = located.withColumn("token", F.explode(F.when(blocks <= 1, F.array("token")).otherwise(cells)))
    share = F.when((F.col("rows") > PIVOT_ROWS) | (F.col(size) > BLOCK), F.pmod(F.xxhash64("token", F.lit(23)), F.lit(1 << 20))).otherwise(F.lit(-1))
    return split.withColumn("share", share)


def described_texts(texts: DataFrame, width: int) -> tuple[DataFrame, DataFrame, np.ndarray]:
    """(a point per document, one per class of equal sets, frequency classes of the shingles' cells)."""
    described = materialize(texts.mapInArrow(trimmed(describe(width)), SETS), "ngram-points")
    points = described.where("chunk IS NULL").select("doc_id", "n", "d1", "d2", "vec", "fine")
    counts = np.zeros(CELLS, np.int64)
    for r in described.where("chunk IS NOT NULL").select("chunk", "cells").groupBy("chunk").applyInArrow(add_cells, "chunk int, cells binary").collect():  # a table of fixed size
        counts[r["chunk"] * CHUNK_CELLS : (r["chunk"] + 1) * CHUNK_CELLS] = np.frombuffer(r["cells"], "<i8")
    # one shift for all keeps the order of frequencies within 16 bits
    classes = counts >> max(0, int(counts.max()).bit_length() - 16)
    classified = points.where("n > 0 AND doc_id IS NOT NULL").groupBy("n", "d1", "d2").agg(F.min("doc_id").alias("node"), F.first("vec").alias("vec"), F.first("fine").alias("fine"))
    classified = materialize(classified, "ngram-classes")
    return points, classified, classes


def joined(docs: DataFrame, width: int = 5) -> DataFrame:
    """One row per document: doc_id, n_shingles, component_id."""
    small_batches(docs.sparkSession)
    texts = docs.select("doc_id", "text")
    points, classified, classes = described_texts(texts, width)

    # documents to buckets: all rows of a token lie together, by size and class
    sent = texts.where("doc_id IS NOT NULL").mapInArrow(trimmed(prefixes(width, classes)), PREFIX)
    by_token = Window.partitionBy("token").orderBy("n", "d1")
    bucket = sent
    for c in ("n", "d1", "early"):
        bucket = bucket.withColumn(f"first_{c}", F.first(c).over(by_token))
        for k in (1, 2) if c != "early" else ():
            bucket = bucket.withColumn(f"back{k}_{c}", F.lag(c, k).over(by_token))
    shared = materialize(bucket.where("n <> first_n OR d1 <> first_d1"), "ngram-buckets")
    keys = classified.select("n", "d1", "node", "vec")
    near_by = F.explode(F.array(*[F.struct(F.col(f"{o}_n").alias("other_n"), F.col(f"{o}_d1").alias("other_d1")) for o in ORDER]))
    star = shared.select("n", "d1", near_by.alias("o")).select("n", "d1", "o.*").where("5 * other_n >= 4 * n AND (n <> other_n OR d1 <> other_d1)")
    # which pairs are tried first is free; those that meet once only are left to the trees
    star = star.groupBy("n", "d1", "other_n", "other_d1").agg(F.count(F.lit(1)).alias("met")).where("met > 1 OR n < 12").drop("met")
    ends = classified.select("n", "d1", "node")
    star = star.join(ends.withColumnRenamed("node", "a"), ["n", "d1"]).join(ends.toDF("other_n", "other_d1", "b"), ["other_n", "other_d1"])
    near = materialize(bounded(star.select("a", "b"), classified), "ngram-star")
    links = materialize(verified(near, texts, width), "ngram-links")

    # buckets that still hold different components; large ones link their neighbours in another order first
    members = shared.select("token", "n", "d1", "early").unionByName(shared.select("token", F.col("first_n").alias("n"), F.col("first_d1").alias("d1"), F.col("first_early").alias("early"))).distinct()
    members = materialize(members.join(keys.drop("vec"), ["n", "d1"]).select("token", "early", "n", "node"), "ngram-members")
    located = open_buckets(members, materialize(components(links, "ngram-comp"), "ngram-comp"))
    by_mark = Window.partitionBy("token").orderBy(F.xxhash64("node"), "node")
    large = located.where(f"size >= {LARGE}")
    tried = large.select("node", "n", "comp", *[F.lag(F.struct("node", "n", "comp"), k).over(by_mark).alias(f"back{k}") for k in AGAIN])
    tried = tried.select("node", "n", "comp", F.explode(F.array(*[f"back{k}" for k in AGAIN])).alias("o")).where("o IS NOT NULL AND o.comp <> comp AND 5 * o.n >= 4 * n AND 5 * n >= 4 * o.n")
    tried = tried.select(F.least("node", "o.node").alias("a"), F.greatest("node", "o.node").alias("b")).distinct()
    near2 = materialize(bounded(tried, classified), "ngram-star")
    links = materialize(links.unionByName(verified(near2, texts, width)), "ngram-links")
    located = open_buckets(members, materialize(components(links, "ngram-comp"), "ngram-comp"))
    rest = in_cells(located, "size").join(keys.select("node", "vec"), "node").select("pivot", "token", "early", "node", "comp", "n", "vec", "share")
    more = rest.repartition("pivot", "share").sortWithinPartitions("pivot", "token").drop("share").mapInArrow(trimmed(tree_pairs), "a long, b long").distinct()
    more = materialize(bounded(more, classified), "ngram-tree")
    links2 = materialize(verified(more, texts, width), "ngram-links")
    final = components(links.unionByName(links2), "ngram-comp")

    heads = classified.select("n", "d1", "d2", "node").join(final, "node", "left").select("n", "d1", "d2", F.coalesce("component", "node").alias("component_id"))
    out = points.join(heads, ["n", "d1", "d2"], "left")
    alone = F.when(F.col("n") == 0, F.col("doc_id")).when(F.col("doc_id").isNotNull(), F.col("component_id"))
    return out.select("doc_id", F.col("n").alias("n_shingles"), alone.alias("component_id"))


def class_links(texts: DataFrame, classified: DataFrame, classes: np.ndarray, width: int) -> DataFrame:
    """u, v of node: every pair of classes whose sets reach the similarity, whatever else links them."""
    sent = texts.where("doc_id IS NOT NULL").mapInArrow(trimmed(prefixes(width, classes)), PREFIX).distinct()
    keys = classified.select("n", "d1", "node", "vec")
    members = materialize(sent.join(keys.drop("vec"), ["n", "d1"]).select("token", "early", "n", "node"), "ngram-members")
    several = members.groupBy("token").agg(F.min("node").alias("lo"), F.max("node").alias("hi"), F.max("early").alias("some"), F.count(F.lit(1)).alias("size"))
    located = members.join(several.where("lo <> hi AND some").select("token", "size", F.lit(0).alias("rows")), "token")
    rows = in_cells(located, "size").join(keys.select("node", "vec"), "node").select("token", "early", "node", "n", "vec")
    pairs = rows.repartition("token").sortWithinPartitions("token").mapInArrow(trimmed(bucket_pairs), "a long, b long").distinct()
    near = materialize(bounded(materialize(pairs, "ngram-pairs"), classified), "ngram-near")
    return verified(near, texts, width)


def linked_pairs(docs: DataFrame, width: int = 5) -> DataFrame:
    """u, v: every linked pair of different sets, each by the smallest doc_id that has it."""
    small_batches(docs.sparkSession)
    texts = docs.select("doc_id", "text")
    _, classified, classes = described_texts(texts, width)
    return class_links(texts, classified, classes, width)


def link_counts(docs: DataFrame, width: int = 5) -> DataFrame:
    """One row per document: doc_id, n_shingles, class_id (smallest doc_id of the same set), n_links to other classes."""
    small_batches(docs.sparkSession)
    texts = docs.select("doc_id", "text")
    points, classified, classes = described_texts(texts, width)
    pairs = materialize(class_links(texts, classified, classes, width), "ngram-links")
    each = pairs.select(F.col("u").alias("node")).unionByName(pairs.select(F.col("v").alias("node"))).groupBy("node").agg(F.count(F.lit(1)).alias("n_links"))
    heads = classified.select("n", "d1", "d2", "node").join(each, "node", "left")
    out = points.join(heads, ["n", "d1", "d2"], "left")
    own = F.when(F.col("n") == 0, F.col("doc_id")).when(F.col("doc_id").isNotNull(), F.col("node"))
    counted = F.when(F.col("doc_id").isNotNull(), F.coalesce("n_links", F.lit(0)))
    return out.select("doc_id", F.col("n").alias("n_shingles"), own.alias("class_id"), counted.alias("n_links"))


def one_per_component(docs: DataFrame) -> DataFrame:
    """docs without those linked, over any number of links, to a document of smaller doc_id."""
    gone = joined(docs).where("doc_id <> component_id").select("doc_id")
    return docs.join(gone.distinct(), "doc_id", "left_anti").select(*docs.columns)
