"""Packed graphs: rows lie in binary cells on the executors, and a number per vertex on the driver.

A pass over a graph reads 4 bytes an entry and shuffles none: the labels are sent to the executors as
one flat array, kernels go over whole cells, and the driver gets an array of proposed moves back, which
it admits in the order of their gain by a running sum. Entries are exchanged once, when they are packed.
``held`` says whether a graph has few enough vertices for that (of entries there may be any number).
"""

from __future__ import annotations

from collections.abc import Callable, Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.mixing import LIMIT, ROUNDS
from ..session import discard, materialize

#: Vertices of which the driver holds numbers, and parts of which a kernel holds a column each.
HELD, MOST_PARTS = 16_000_000, 64
#: Entries of a cell (more only if one row has more), of a block of rows, and of what a task deals out at a time.
CELL, BLOCK, DEAL = 1 << 17, 1 << 21, 1 << 20
CELLS = "rows binary, counts binary, cols binary, vals binary"
DEALT = "block int, a binary, b binary, v binary"
MOVES = "rows binary, target binary, gain binary"

Cell = tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray | None]


@dataclass(frozen=True)
class Packed:
    """cells: whole rows of a graph on vertices 0..n-1, each once; without values where all are 1."""

    cells: DataFrame
    n: int

    @property
    def spark(self) -> SparkSession:
        return self.cells.sparkSession


def held(n: int, p: int) -> bool:
    return n <= HELD and p <= MOST_PARTS


def mixed(i: np.ndarray, seed: int = 0) -> np.ndarray:
    """``mix`` of the vertex ids as an array."""
    h = ((i ^ (i >> 31)) & LIMIT) ^ ((seed * 40503 + 977) & LIMIT)
    for factor, shift in ROUNDS:
        h = (h * factor + 12345) & LIMIT
        h ^= h >> shift
    return h


def _array(cell: pa.Scalar, kind: type) -> np.ndarray:
    return np.frombuffer(cell.as_buffer(), kind)


def _cells(batch: pa.RecordBatch) -> Iterator[Cell]:
    for rows, counts, cols, vals in zip(*[batch[c] for c in ("rows", "counts", "cols", "vals")], strict=True):
        v = _array(vals, np.float64)
        yield _array(rows, np.int32), _array(counts, np.int32), _array(cols, np.int32), v if len(v) else None


def _binaries(columns: list[list[np.ndarray]], names: str) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array([x.tobytes() for x in c], pa.binary()) for c in columns], [x.split(" ")[0] for x in names.split(", ")])


def summed(key: np.ndarray, v: np.ndarray | None) -> tuple[np.ndarray, np.ndarray]:
    """Distinct keys in their order, and the sum of the values of each (their number without values)."""
    if v is None:
        key = np.sort(key)
    else:
        order = np.argsort(key)  # values are whole numbers: their sums are the same in any order
        key, v = key[order], v[order]
    first = np.flatnonzero(np.concatenate([[True], key[1:] != key[:-1]])) if len(key) else np.zeros(0, np.int64)
    total = np.diff(np.append(first, len(key))).astype(np.float64) if v is None else np.add.reduceat(v, first) if len(first) else np.zeros(0)
    return key[first], total


def _dealt(a: np.ndarray, b: np.ndarray, v: np.ndarray | None, blocks: int) -> pa.RecordBatch:
    """Entries of a task by the block of their row, one record a block."""
    at = (a % blocks).astype(np.uint16)
    order = np.argsort(at, kind="stable")
    found, first = np.unique(at[order], return_index=True)
    ends = np.append(first, len(order))
    parts = [[x[order[s:e]].tobytes() if x is not None else b"" for s, e in zip(ends[:-1], ends[1:], strict=True)] for x in (a, b, v)]
    return pa.RecordBatch.from_arrays([pa.array(found, pa.int32()), *[pa.array(x, pa.binary()) for x in parts]], ["block", "a", "b", "v"])


def _rows_of(weighted: bool) -> Callable[[pa.Table], pa.Table]:
    """All entries of a block to cells of whole rows: repeated ones add up, or count once."""

    def build(table: pa.Table) -> pa.Table:
        a, b = (np.concatenate([_array(x, np.int32) for x in table[c]]) for c in ("a", "b"))
        v = np.concatenate([_array(x, np.float64) for x in table["v"]]) if weighted else None
        key, total = summed((a.astype(np.int64) << 32) | b, v)
        row, col = (key >> 32).astype(np.int32), (key & 0xFFFFFFFF).astype(np.int32)
        del a, b, v, key
        first = np.flatnonzero(np.concatenate([[True], row[1:] != row[:-1]]))
        counts = np.diff(np.append(first, len(row))).astype(np.int32)
        cut = np.flatnonzero(np.concatenate([[True], np.diff(first // CELL) > 0]))
        out: list[list[np.ndarray]] = [[], [], [], []]
        for s, e in zip(cut, np.append(cut[1:], len(first)), strict=True):
            lo, hi = first[s], first[e] if e < len(first) else len(row)
            for held_in, x in zip(out, (row[first[s:e]], counts[s:e], col[lo:hi], total[lo:hi] if weighted else np.zeros(0)), strict=True):
                held_in.append(x)
        return pa.Table.from_batches([_binaries(out, CELLS)])

    return build


def _blocks(entries: int) -> int:
    return max(1, min(entries // BLOCK + 1, 60_000))


def pack(entries: DataFrame, ids: np.ndarray, loops: bool = False) -> Packed:
    """Distinct entries (i, j) between the vertices ``ids`` (sorted), numbered by their place there."""
    spark = entries.sparkSession
    plain = not len(ids) or (ids[0] == 0 and ids[-1] == len(ids) - 1)
    sent = None if plain else spark.sparkContext.broadcast(ids)
    blocks = _blocks(entries.count())

    def deal(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        kept: list[tuple[np.ndarray, np.ndarray]] = []
        size = 0
        for batch in batches:
            i, j = (batch[c].to_numpy() for c in ("i", "j"))
            if not loops:
                other = i != j
                i, j = i[other], j[other]
            if sent is not None:
                i, j = (np.searchsorted(sent.value, x) for x in (i, j))
            kept.append((i.astype(np.int32), j.astype(np.int32)))
            size += len(i)
            if size >= DEAL:
                yield _dealt(*map(np.concatenate, zip(*kept, strict=True)), None, blocks)
                kept, size = [], 0
        if size:
            yield _dealt(*map(np.concatenate, zip(*kept, strict=True)), None, blocks)

    cells = entries.select("i", "j").mapInArrow(deal, DEALT).groupBy("block").applyInArrow(_rows_of(False), CELLS)
    return Packed(materialize(cells, "cells"), len(ids))


def pack_groups(members: DataFrame, pairs: int) -> DataFrame:
    """Cells of the distinct pairs (i, j) of different members of a group. ``members``: g, i, whole numbers, i from 0 and
    below HELD; ``pairs``: how many there are at most. Members are exchanged by group, pairs by row, both in binary."""
    by_group, by_row = members.count() // (BLOCK // 4) + 1, _blocks(pairs)

    def deal(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            yield _dealt(batch["g"].to_numpy(), batch["i"].to_numpy().astype(np.int32), None, min(by_group, 60_000))

    def meet(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held = [(_array(a, np.int64), _array(b, np.int32)) for batch in batches for a, b in zip(batch["a"], batch["b"], strict=True)]
        g, i = map(np.concatenate, zip(*held, strict=True))
        order = np.lexsort((i, g))
        g, i = g[order], i[order]
        new = np.concatenate([[True], (g[1:] != g[:-1]) | (i[1:] != i[:-1])])
        g, i = g[new], i[new]
        first = np.flatnonzero(np.concatenate([[True], g[1:] != g[:-1]]))
        size = np.diff(np.append(first, len(g)))
        # each member with all of its group; a few members at a time
        start, many = np.repeat(first, size), np.repeat(size, size)
        ends = np.cumsum(many)
        cut = np.append(np.flatnonzero(np.concatenate([[True], np.diff(ends // DEAL) > 0])), len(g))
        for s, e in zip(cut[:-1], cut[1:], strict=True):
            n = many[s:e]
            at = np.arange(n.sum()) + np.repeat(start[s:e] - (ends[s:e] - n - (ends[s] - many[s])), n)
            a, b = np.repeat(i[s:e], n), i[at]
            other = a != b
            if other.any():
                yield _dealt(a[other], b[other], None, by_row)

    dealt = members.select(F.col("g").cast("long").alias("g"), F.col("i").cast("long").alias("i")).mapInArrow(deal, DEALT)
    cells = dealt.groupBy("block").applyInArrow(meet, DEALT).groupBy("block").applyInArrow(_rows_of(False), CELLS)
    return materialize(cells, "cells")


def entries_of(g: Packed) -> DataFrame:
    """i, j, v of packed rows without values."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for rows, counts, cols, _ in _cells(batch):
                yield pa.RecordBatch.from_arrays([pa.array(np.repeat(rows, counts).astype(np.int64)), pa.array(cols.astype(np.int64))], ["i", "j"])

    return g.cells.mapInArrow(run, "i long, j long").withColumn("v", F.lit(1.0))


def id_sums(g: Packed) -> DataFrame:
    """nonzeros, row_ids, column_ids: number of entries and sums of their ids, without a row each; the sums are null without entries."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            found = np.array([(len(cols), rows.astype(np.int64) @ counts, cols.sum(dtype=np.int64)) for rows, counts, cols, _ in _cells(batch)]).reshape(-1, 3)
            yield pa.RecordBatch.from_arrays([pa.array(x) for x in found.T.astype(np.int64)], ["n", "i", "j"])

    per = g.cells.mapInArrow(run, "n long, i long, j long")
    return per.agg(F.coalesce(F.sum("n"), F.lit(0)).alias("nonzeros"), F.sum("i").alias("row_ids"), F.sum("j").alias("column_ids"))


def degrees(g: Packed) -> DataFrame:
    """i, nnz of the rows with entries."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for rows, counts, _, _ in _cells(batch):
                yield pa.RecordBatch.from_arrays([pa.array(rows.astype(np.int64)), pa.array(counts.astype(np.int64))], ["i", "nnz"])

    return g.cells.mapInArrow(run, "i long, nnz long")


def contract(g: Packed, up: np.ndarray, n: int) -> Packed:
    """The graph between clusters: parallel entries add up, inner ones go."""
    spark = g.spark
    sent = spark.sparkContext.broadcast(up.astype(np.int32))
    blocks = _blocks(int(g.cells.agg(F.sum(F.length("cols"))).first()[0] or 0) // 4)

    def deal(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        kept: list[tuple[np.ndarray, np.ndarray]] = []
        size = 0
        for batch in batches:
            for rows, counts, cols, vals in _cells(batch):
                a, b = np.repeat(sent.value[rows], counts), sent.value[cols]
                other = a != b
                kept.append(summed((a[other].astype(np.int64) << 32) | b[other], None if vals is None else vals[other]))
                size += len(kept[-1][0])
                if size >= DEAL:
                    yield merged(kept)
                    kept, size = [], 0
        if size:
            yield merged(kept)

    def merged(kept: list[tuple[np.ndarray, np.ndarray]]) -> pa.RecordBatch:
        key, v = summed(*map(np.concatenate, zip(*kept, strict=True)))
        return _dealt((key >> 32).astype(np.int32), (key & 0xFFFFFFFF).astype(np.int32), v, blocks)

    coarse = materialize(g.cells.mapInArrow(deal, DEALT).groupBy("block").applyInArrow(_rows_of(True), CELLS), "cells")
    sent.unpersist()
    return Packed(coarse, n)


def entry_count(g: Packed) -> int:
    return int(g.cells.agg(F.sum(F.length("cols"))).first()[0] or 0) // 4


def arrays(g: Packed) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Ends and values of a small graph, by rows."""
    table = g.cells.toArrow()
    some = [c for batch in table.to_batches() for c in _cells(batch)]
    if not some:
        return np.zeros(0, np.int32), np.zeros(0, np.int32), np.zeros(0)
    src = np.concatenate([np.repeat(rows, counts) for rows, counts, _, _ in some])
    dst = np.concatenate([cols for _, _, cols, _ in some])
    v = np.concatenate([np.ones(len(cols)) if vals is None else vals for _, _, cols, vals in some])
    order = np.lexsort((dst, src))
    return src[order], dst[order], v[order]


def _rows_where(cell: Cell, keep: np.ndarray) -> Cell:
    rows, counts, cols, vals = cell
    if keep.all():
        return cell
    each = np.repeat(keep, counts)
    return rows[keep], counts[keep], cols[each], None if vals is None else vals[each]


def best_of_many(cell: Cell, label: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """rows, target, gain: the best other label of each row, the smallest of equal ones; labels are as many as vertices."""
    rows, counts, cols, vals = cell
    n = np.int64(len(label))
    key, links = summed(np.repeat(np.arange(len(rows)), counts) * n + label[cols], vals)
    r = key // n
    t = key - r * n
    own = t == label[rows][r]
    stay = np.zeros(len(rows))
    stay[r[own]] = links[own]
    r, t, links = r[~own], t[~own], links[~own]
    if not len(r):
        return rows[:0], t[:0].astype(np.int32), stay[:0]
    first = np.flatnonzero(np.concatenate([[True], r[1:] != r[:-1]]))
    best = np.maximum.reduceat(links, first)
    hit = np.flatnonzero(links == np.repeat(best, np.diff(np.append(first, len(r)))))
    u, at = np.unique(r[hit], return_index=True)
    return rows[u], t[hit[at]].astype(np.int32), best - stay[u]


def links_to(cell: Cell, label: np.ndarray, p: int) -> np.ndarray:
    """rows x p: weight of each row's entries by label; a label p counts nowhere."""
    rows, counts, cols, vals = cell
    row = np.repeat(np.arange(len(rows)), counts)
    return np.bincount(row * (p + 1) + label[cols], vals, len(rows) * (p + 1)).reshape(len(rows), p + 1)[:, :p]


def best_of_few(links: np.ndarray, own: np.ndarray, open_: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """target, gain by a table of links; own is p for a row without a label. Target -1: no open label has a link."""
    p = links.shape[1]
    at = np.arange(len(links))
    stay = np.where(own < p, links[at, np.minimum(own, p - 1)], 0.0)
    other = np.where(open_[None, :], links, -1.0)
    mine = own < p
    other[at[mine], own[mine]] = -1.0
    target = other.argmax(axis=1)
    best = other[at, target]
    return np.where(best > 0, target, -1), np.maximum(best, 0.0) - stay


def proposed(g: Packed, kernel: Callable[[Cell], tuple[np.ndarray, np.ndarray, np.ndarray]]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """rows, target, gain over all cells, by id."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for cell in _cells(batch):
                rows, target, gain = kernel(cell)
                if len(rows):
                    yield _binaries([[rows.astype(np.int32)], [target.astype(np.int32)], [gain.astype(np.float64)]], MOVES)

    table = g.cells.mapInArrow(run, MOVES).toArrow()
    if not table.num_rows:
        return np.zeros(0, np.int32), np.zeros(0, np.int32), np.zeros(0)
    rows, target, gain = (np.concatenate([_array(x, kind) for x in table[c]]) for c, kind in (("rows", np.int32), ("target", np.int32), ("gain", np.float64)))
    order = np.argsort(rows)
    return rows[order], target[order], gain[order]


def load(label: np.ndarray, w: np.ndarray, p: int) -> np.ndarray:
    """p x weights: what each label holds; label p holds nothing."""
    fine = label < p
    return np.stack([np.bincount(label[fine], w[fine, c], p) for c in range(w.shape[1])], axis=1)


def admitted(rows: np.ndarray, target: np.ndarray, gain: np.ndarray, w: np.ndarray, used: np.ndarray, limits: np.ndarray, passes: int = 1) -> np.ndarray:
    """Places of the moves whose running weight, by gain and id, stays within the target's free capacity.

    Moves that were refused only for others refused before them can be tried again in further passes.
    """
    order = np.lexsort((rows, -gain, target)) if len(rows) else np.zeros(0, np.int64)
    taken = np.zeros(0, np.int64)
    most = limits * (1 + 1e-12)
    for k in range(passes):
        if k:
            order = order[(used[target[order]] + w[rows[order]] <= most).all(axis=1)]
        if not len(order):
            break
        t = target[order]
        first = np.flatnonzero(np.concatenate([[True], t[1:] != t[:-1]]))
        fine = np.ones(len(order), bool)
        for c in range(w.shape[1]):
            run = np.cumsum(w[rows[order], c])
            before = np.concatenate([[0.0], run[first[1:] - 1]])
            run -= np.repeat(before, np.diff(np.append(first, len(t))))
            fine &= run + used[t, c] <= most[c]
        taken = np.concatenate([taken, order[fine]])
        if k + 1 < passes:
            used = used + load(target[order[fine]], w[rows[order[fine]]], len(used))
            order = order[~fine]
    return taken


def _label_type(p: int) -> type:
    return np.uint8 if p < 255 else np.int32


def cluster(g: Packed, w: np.ndarray, small: np.ndarray, turn: int, rounds: int = 2) -> np.ndarray:
    """A label per vertex by label propagation under a size limit. A vertex above the limit stays alone."""
    label = np.arange(g.n, dtype=np.int32)
    light = (w <= small).all(axis=1)
    for r in range(rounds):
        may = light & (mixed(np.arange(g.n), turn + r) % 2 == 0)
        sent = g.spark.sparkContext.broadcast((label, may))

        def kernel(cell: Cell, sent=sent) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
            now, moves = sent.value
            rows, target, gain = best_of_many(_rows_where(cell, moves[cell[0]]), now)
            return rows[gain > 0], target[gain > 0], gain[gain > 0]

        rows, target, gain = proposed(g, kernel)
        take = admitted(rows, target, gain, w, load(label, w, g.n), small)
        label[rows[take]] = target[take]
        sent.unpersist()
    return label


def refine(g: Packed, label: np.ndarray, w: np.ndarray, p: int, limits: np.ndarray, turn: int, score: Callable[[Cell, np.ndarray], np.ndarray] | None = None, may: np.ndarray | None = None) -> np.ndarray:
    """One round of gaining moves between p parts, by vertices of even mix; ``score`` replaces the links."""
    moves = mixed(np.arange(g.n), turn) % 2 == 0 if may is None else may
    sent = g.spark.sparkContext.broadcast((label.astype(_label_type(p)), moves))

    def kernel(cell: Cell) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        now, fine = sent.value
        cell = _rows_where(cell, fine[cell[0]])
        links = links_to(cell, now, p) if score is None else score(cell, now)
        target, gain = best_of_few(links, now[cell[0]].astype(np.int64), np.ones(p, bool))
        keep = (target >= 0) & (gain > 0)
        return cell[0][keep], target[keep], gain[keep]

    rows, target, gain = proposed(g, kernel)
    take = admitted(rows, target, gain, w, load(label, w, p), limits)
    out = label.copy()
    out[rows[take]] = target[take]
    sent.unpersist()
    return out


def grow(g: Packed, w: np.ndarray, p: int, limits: np.ndarray) -> np.ndarray:
    """Parts of a graph of any number of entries: the p heaviest vertices grow by rounds of admitted neighbours.

    A vertex joins the open part that it has most links with; what no open part reaches is spread by free room.
    """
    label = np.full(g.n, p, np.int32)
    seeds = np.lexsort((np.arange(g.n), -w.max(axis=1)))[:p]
    label[seeds] = np.arange(len(seeds))
    while True:
        used = load(label, w, p)
        open_ = (used < limits).all(axis=1)
        sent = g.spark.sparkContext.broadcast(label.astype(_label_type(p)))

        def kernel(cell: Cell, sent=sent, open_=open_) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
            now = sent.value
            cell = _rows_where(cell, now[cell[0]] == p)
            target, gain = best_of_few(links_to(cell, now, p), now[cell[0]].astype(np.int64), open_)
            return cell[0][target >= 0], target[target >= 0], gain[target >= 0]

        rows, target, gain = proposed(g, kernel)
        sent.unpersist()
        take = admitted(rows, target, gain, w, used, limits)
        if not len(take):
            break
        label[rows[take]] = target[take]
    return spread(label, w, p, limits)


def spread(label: np.ndarray, w: np.ndarray, p: int, limits: np.ndarray) -> np.ndarray:
    """Vertices without a label, heavy ones first, dealt over the parts by their free room."""
    rest = np.flatnonzero(label == p)
    if not len(rest):
        return label
    used = load(label, w, p)
    size = (w / limits).max(axis=1)
    order = rest[np.lexsort((rest, -size[rest]))]
    big = order[size[order] > 1 / 256]  # at most 256 p of them: one by one
    for u in big.tolist():
        q = int(np.argmin(((used + w[u]) / limits).max(axis=1)))
        label[u] = q
        used[q] += w[u]
    order = order[len(big) :]
    room = np.maximum(0.0, (1 - used / limits).min(axis=1))
    room = room if room.sum() > 0 else np.ones(p)
    # by an even mix and not by weight, so that each part gets its share of both weights
    order = order[np.lexsort((order, mixed(order, 7)))]
    done = np.cumsum(size[order])
    bounds = np.cumsum(room) / room.sum() * (done[-1] if len(done) else 1.0)
    label[order] = np.minimum(np.searchsorted(bounds, done), p - 1)
    return label


def rebalance(g: Packed, label: np.ndarray, w: np.ndarray, p: int, limits: np.ndarray, rounds: int = 10) -> np.ndarray:
    """Vertices that lose least for their weight leave parts beyond their limit, for parts with room."""
    for r in range(rounds):
        used = load(label, w, p)
        over = (used > limits * (1 + 1e-9)).any(axis=1)
        room = ~over & (used < limits * (1 - 1e-6)).all(axis=1)
        if not over.any() or not room.any():
            break
        sent = g.spark.sparkContext.broadcast((label.astype(_label_type(p)), over[label]))

        def kernel(cell: Cell, sent=sent, room=room) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
            now, leaves = sent.value
            cell = _rows_where(cell, leaves[cell[0]])
            target, gain = best_of_few(links_to(cell, now, p), now[cell[0]].astype(np.int64), room)
            return cell[0], target, gain

        rows, near, change = proposed(g, kernel)
        sent.unpersist()
        # vertices without entries have no row: they lose nothing
        cand = np.flatnonzero(over[label])
        target, gain = np.full(len(cand), -1, np.int64), np.zeros(len(cand))
        at = np.searchsorted(cand, rows)
        target[at], gain[at] = near, change
        # those leave first that lose least for what they take from the weight that is worst in their part
        size = w[cand] / limits
        worst = size[np.arange(len(cand)), np.argmax(used / limits, axis=1)[label[cand]]]
        gain /= np.maximum(worst, 1e-12)
        # and that burden their new part little with other weights
        late = worst < 0.8 * size.sum(axis=1)
        targets = np.argsort((used / limits).max(axis=1) + ~room * 1e9, kind="stable")[: max(1, int(room.sum()) // 2)]
        target = np.where(target < 0, targets[mixed(cand, 31 + r) % len(targets)], target)
        order = np.lexsort((cand, -gain, late, label[cand]))
        order = order[(used[target[order]] + w[cand[order]] <= limits).all(axis=1)]
        t = label[cand][order]
        if not len(t):
            break
        first = np.flatnonzero(np.concatenate([[True], t[1:] != t[:-1]]))
        leave = np.zeros(len(order), bool)
        for k in range(w.shape[1]):
            run = np.cumsum(w[cand[order], k])
            before = np.repeat(np.concatenate([[0.0], run[first[1:] - 1]]), np.diff(np.append(first, len(t))))
            # those that leave until the part is within its limit
            leave |= run - before - w[cand[order], k] < used[t, k] - limits[k]
        out = order[leave]
        take = out[admitted(cand[out], target[out], gain[out] - late[out] * 1e18, w, used, limits, passes=4)]
        if not len(take):
            break
        label = label.copy()
        label[cand[take]] = target[take]
    return label


def net_masks(nets: Packed, label: np.ndarray, p: int, own: bool = False) -> tuple[np.ndarray, np.ndarray]:
    """Per net, as bits: the labels with a pin in it, and those with two at least. ``own``: net j has the pin j besides."""
    sent = nets.spark.sparkContext.broadcast(label.astype(_label_type(p)))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        bits = np.uint64(1) << np.arange(p, dtype=np.uint64)
        for batch in batches:
            for cell in _cells(batch):
                pins = links_to(cell, sent.value, p)
                if own:
                    pins[np.arange(len(pins)), sent.value[cell[0]]] += 1
                one, two = ((np.where(pins >= k, bits[None, :], np.uint64(0))).sum(axis=1, dtype=np.uint64) for k in (1, 2))
                yield _binaries([[cell[0]], [one], [two]], "net binary, one binary, two binary")

    table = nets.cells.mapInArrow(run, "net binary, one binary, two binary").toArrow()
    one, two = np.zeros(nets.n, np.uint64), np.zeros(nets.n, np.uint64)
    if own:
        one = np.uint64(1) << label.astype(np.uint64)
    for at, a, b in zip(*[table[c] for c in ("net", "one", "two")], strict=True):
        rows = _array(at, np.int32)
        one[rows], two[rows] = _array(a, np.uint64), _array(b, np.uint64)
    sent.unpersist()
    return one, two


def refine_nets(rows: Packed, nets: Packed, label: np.ndarray, w: np.ndarray, p: int, limits: np.ndarray, turn: int, own: bool = False) -> np.ndarray:
    """One round by connectivity: of how many of a vertex's nets a label has another pin.

    ``rows``: the nets of each vertex; ``own``: it is in the net of its number besides.
    """
    one, two = net_masks(nets, label, p, own)
    kind = np.uint16 if p <= 16 else np.uint64
    sent = rows.spark.sparkContext.broadcast((one.astype(kind), two.astype(kind)))

    def score(cell: Cell, now: np.ndarray) -> np.ndarray:
        vertex, counts, cols, _ = cell
        row = np.repeat(np.arange(len(vertex)), counts)
        some, more = sent.value[0][cols], sent.value[1][cols]
        mine = now[vertex]
        each = np.repeat(mine, counts)
        out = np.empty((len(vertex), p))
        for q in range(p):
            out[:, q] = np.bincount(row, np.where(each == q, more, some) >> kind(q) & kind(1), len(vertex))
            if own:
                out[:, q] += np.where(mine == q, sent.value[1][vertex], sent.value[0][vertex]) >> kind(q) & kind(1)
        return out

    label = refine(rows, label, w, p, limits, turn, score)
    sent.unpersist()
    return label


def connectivity(nets: Packed, label: np.ndarray, p: int) -> int:
    """Sum over nets, each with its own vertex, of the labels among the pins less one."""
    one, _ = net_masks(nets, label, p, own=True)
    return int(np.bitwise_count(one).sum()) - nets.n


def met(g: Packed, label: np.ndarray, rc: np.ndarray, cc: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Of a symmetric graph and a map to p parts with coordinates rc and cc: p x p entries by the parts of their ends, and
    for each part the number of its vertices that meet each row coordinate (p x p_r) and each column coordinate (p x p_c)."""
    p, p_r, p_c = len(rc), int(rc.max()) + 1, int(cc.max()) + 1
    sent = g.spark.sparkContext.broadcast(label.astype(_label_type(p)))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        found = [np.zeros((p, k), np.int64) for k in (p, p_r, p_c)]
        for batch in batches:
            for cell in _cells(batch):
                own = sent.value[cell[0]].astype(np.int64)
                near = links_to((*cell[:3], None), sent.value, p)
                for q in range(p):
                    found[0][:, q] += np.bincount(own, near[:, q], p).astype(np.int64)
                for at, coordinate, k in ((1, rc, p_r), (2, cc, p_c)):
                    for c in range(k):
                        found[at][:, c] += np.bincount(own[(near[:, coordinate == c] > 0).any(axis=1)], minlength=p)
        yield _binaries([[x] for x in found], "entries binary, rows binary, columns binary")

    table = g.cells.mapInArrow(run, "entries binary, rows binary, columns binary").toArrow()
    sent.unpersist()
    sums = [sum((_array(x, np.int64) for x in table[c]), np.zeros(p * k, np.int64)).reshape(p, k) for c, k in (("entries", p), ("rows", p_r), ("columns", p_c))]
    return sums[0], sums[1], sums[2]


def by_part(g: Packed, label: np.ndarray, rc: np.ndarray, cc: np.ndarray) -> np.ndarray:
    """Entries of each part of a grid: at the row coordinate of its row's label, and the column coordinate of its column's."""
    p, down, across = len(rc), rc.astype(np.int16), (cc * (int(rc.max()) + 1)).astype(np.int16)
    sent = g.spark.sparkContext.broadcast(label.astype(_label_type(p)))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        found = np.zeros(p, np.int64)
        for batch in batches:
            for rows, counts, cols, _ in _cells(batch):
                found += np.bincount(np.repeat(down[sent.value[rows]], counts) + across[sent.value[cols]], minlength=p)
        yield _binaries([[found]], "entries binary")

    table = g.cells.select("rows", "counts", "cols", "vals").mapInArrow(run, "entries binary").toArrow()
    sent.unpersist()
    return sum((_array(x, np.int64) for x in table["entries"]), np.zeros(p, np.int64))


def cut(g: Packed, label: np.ndarray, p: int) -> int:
    """Undirected cut edges of a symmetric graph."""
    cells, _, _ = met(g, label, np.zeros(p, int), np.arange(p))
    return int(cells.sum() - np.trace(cells)) // 2


def release(*graphs: Packed) -> None:
    for g in graphs:
        discard(g.cells)
