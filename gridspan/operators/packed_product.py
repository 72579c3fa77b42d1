"""The four phases of ``spmv`` on packed rows: expand, local, fold, sum, with whole arrays in a cell.

A part's nonzeros lie in Spark partition q, in cells as they were sent there, of groups of whole rows of about GROUP
entries; a vector lies in one piece per owner. A product shuffles places and values of vector entries in binary cells,
and no nonzeros. The sums of a group's cells are added up in an array of the row stripe, so cells are never merged.
A nonzero is kept by the places of its ends in the row stripe and the column stripe of its part: the vertices
of the owners in its grid row, and those in its grid column.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark import Broadcast, StorageLevel
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..session import LOOP_CONF, settings
from . import packed
from .layout import GridShape, Layout
from .packed import _array
from .parts import part_array
from .spmv import key_of, placement_keys

#: Entries of a group of rows of a part (more only by an uneven mix of rows).
GROUP = 1 << 21
#: Entries that a task sorts at a time.
DEAL = 1 << 19
#: A cached batch holds few groups, so that its buffer stays small.
CACHE_CONF = LOOP_CONF | {"spark.sql.inMemoryColumnarStorage.batchSize": "8"}
PLACED = "pkey int, sub int, rows binary, counts binary, cols binary, vals binary"


@dataclass(frozen=True)
class Stripes:
    """Places in stripes of owners: where an owner's vertices begin and how many they are, the owners and the length of a stripe."""

    first: np.ndarray
    size: np.ndarray
    owners: list[np.ndarray]
    length: np.ndarray

    @classmethod
    def of(cls, size: np.ndarray, coordinate: np.ndarray) -> Stripes:
        owners = [np.flatnonzero(coordinate == c) for c in range(int(coordinate.max()) + 1)]
        first = np.zeros(len(size), np.int64)
        for some in owners:
            first[some] = np.cumsum(size[some]) - size[some]
        return cls(first, size, owners, np.array([size[some].sum() for some in owners]))

    def split(self, stripe: int, places: np.ndarray) -> Iterator[tuple[int, slice]]:
        """Sorted places of a stripe by their owner."""
        some = self.owners[stripe]
        cut = np.searchsorted(places, np.append(self.first[some], self.length[stripe]))
        for k, owner in enumerate(some.tolist()):
            if cut[k + 1] > cut[k]:
                yield owner, slice(int(cut[k]), int(cut[k + 1]))


@dataclass
class PackedMatrix:
    """placed: groups of rows by pkey; routes: okey, owner, pkey and the places of the owner's entries that the part needs;
    sent: owner of each vertex, and its place among the owner's; order: vertices by owner and place."""

    placed: DataFrame
    routes: DataFrame
    p: int
    keys: list[int]
    groups: np.ndarray
    rc: np.ndarray
    cc: np.ndarray
    rows: Stripes
    cols: Stripes
    order: np.ndarray
    starts: np.ndarray
    sent: Broadcast

    def release(self) -> None:
        self.sent.unpersist()
        for df in (self.placed, self.routes):
            df.unpersist()


def _triples(batch: pa.RecordBatch, cells: bool) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray | None]]:
    if cells:
        for rows, counts, cols, vals in packed._cells(batch):
            yield np.repeat(rows, counts), cols, vals
    else:
        yield batch["i"].to_numpy(), batch["j"].to_numpy(), batch["v"].to_numpy() if "v" in batch.schema.names else None


def _dealt(block: np.ndarray, a: np.ndarray, b: np.ndarray, v: np.ndarray | None, bits: int, pkey: np.ndarray, sub: np.ndarray) -> pa.RecordBatch:
    """One cell a block: its part's key, its group, places of rows with their number of entries, places of columns, and values."""
    key = (((block << bits) | a) << bits) | b
    if v is None:
        key.sort()
    else:
        order = np.argsort(key)
        key, v = key[order], v[order]
    row = key >> bits
    first = np.flatnonzero(np.concatenate([[True], row[1:] != row[:-1]]))
    counts = np.diff(np.append(first, len(row))).astype(np.int32)
    of, mask = row[first] >> bits, (1 << bits) - 1
    rows, cols = (row[first] & mask).astype(np.int32), (key & mask).astype(np.int32)
    cut = np.flatnonzero(np.concatenate([[True], of[1:] != of[:-1]]))
    found = of[cut]
    by_row, by_entry = np.append(cut, len(of)), np.append(first[cut], len(key))
    parts = [[x[s:e].tobytes() if x is not None else b"" for s, e in zip(ends[:-1], ends[1:], strict=True)] for x, ends in ((rows, by_row), (counts, by_row), (cols, by_entry), (v, by_entry))]
    return pa.RecordBatch.from_arrays([pa.array(pkey[found], pa.int32()), pa.array(sub[found], pa.int32()), *[pa.array(x, pa.binary()) for x in parts]], ["pkey", "sub", "rows", "counts", "cols", "vals"])


def assemble_packed(source: packed.Packed | DataFrame, part: np.ndarray, p: int, grid: GridShape, held: np.ndarray | None = None) -> PackedMatrix:
    """Send each nonzero to its part once. ``source``: packed rows, or entries (i, j, v), of which repeated ones add up; ``held``: how
    many a part gets, where that is known."""
    cells = isinstance(source, packed.Packed)
    frame = source.cells if cells else source
    spark = frame.sparkSession
    rc, cc = np.arange(p) % grid.p_r, np.arange(p) // grid.p_r
    size = np.bincount(part, minlength=p)
    order = np.argsort(part.astype(np.uint8), kind="stable").astype(np.int32)
    starts = np.cumsum(size) - size
    place = np.empty(len(part), np.int32)
    place[order] = np.arange(len(part), dtype=np.int32) - np.repeat(starts, size).astype(np.int32)
    rows, cols = (Stripes.of(size, c) for c in (rc, cc))
    weighted = False
    if cells:
        held = packed.by_part(source, part, rc, cc) if held is None else held
    else:
        count, other = frame.agg(F.count(F.lit(1)), F.count_if(~F.col("v").eqNullSafe(F.lit(1.0)))).first() if held is None else (0, frame.where(~F.col("v").eqNullSafe(F.lit(1.0))).limit(1).count())
        weighted = bool(other)
        held = np.full(p, count) if held is None else held
        frame = frame.select("i", "j", F.coalesce("v", F.lit(0.0)).alias("v")) if weighted else frame.select("i", "j")
    groups = (held // GROUP + 1).astype(np.int64)
    base = np.cumsum(groups) - groups
    keys = placement_keys(spark, p)
    keys = keys if len(set(keys)) == p else list(range(p))
    split = bool((groups > 1).any())
    block_part = np.repeat(np.arange(p), groups)
    block_key, block_sub = np.array(keys)[block_part], np.arange(len(block_part)) - base[block_part]
    bits = int(max(rows.length.max(), cols.length.max(), 1)).bit_length()
    sent = spark.sparkContext.broadcast((part.astype(np.uint8), place))
    del place
    across = cc * grid.p_r

    def deal(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        kept, size = [], 0
        for batch in batches:
            for i, j, v in _triples(batch, cells):
                own, place = sent.value
                row, col = own[i], own[j]
                q, a = rc[row] + across[col], rows.first[row] + place[i]
                kept.append((base[q] + a % groups[q] if split else q, a, cols.first[col] + place[j], v if weighted else None))
                size += len(i)
                if size >= DEAL:
                    yield merged(kept)
                    kept, size = [], 0
        if size:
            yield merged(kept)

    def merged(kept: list) -> pa.RecordBatch:
        block, a, b, v = zip(*kept, strict=True)
        return _dealt(np.concatenate(block), np.concatenate(a), np.concatenate(b), np.concatenate(v) if weighted else None, bits, block_key, block_sub)

    part_of = {k: q for q, k in enumerate(keys)}

    def need(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        now, seen = None, np.zeros(0, bool)
        for batch in batches:
            for pkey, found in zip(batch["pkey"].to_pylist(), batch["cols"], strict=True):
                if pkey != now:
                    if now is not None:
                        yield routes_to(now, seen)
                    now, seen = pkey, np.zeros(cols.length[cc[part_of[pkey]]], bool)
                seen[_array(found, np.int32)] = True
        if now is not None:
            yield routes_to(now, seen)

    def routes_to(pkey: int, seen: np.ndarray) -> pa.RecordBatch:
        at = np.flatnonzero(seen)
        split = list(cols.split(int(cc[part_of[pkey]]), at))
        places = [(at[s] - cols.first[o]).astype(np.int32).tobytes() for o, s in split]
        return pa.RecordBatch.from_arrays(
            [pa.array([keys[o] for o, _ in split], pa.int32()), pa.array([o for o, _ in split], pa.int32()), pa.array([pkey] * len(split), pa.int32()), pa.array(places, pa.binary())],
            ["okey", "owner", "pkey", "at"],
        )

    def union(table: pa.Table) -> pa.Table:
        at = np.unique(np.concatenate([_array(x, np.int32) for x in table["at"]]))
        return table.slice(0, 1).select(["okey", "owner", "pkey"]).append_column("at", pa.array([at.tobytes()], pa.binary()))

    with settings(spark, CACHE_CONF):
        placed = frame.mapInArrow(deal, PLACED).repartition(p, "pkey").sortWithinPartitions("pkey", "sub").persist(StorageLevel.DISK_ONLY)
        routed = placed.select("pkey", "cols").mapInArrow(need, "okey int, owner int, pkey int, at binary").groupBy("okey", "owner", "pkey").applyInArrow(union, "okey int, owner int, pkey int, at binary")
        routes = routed.repartition(p, "okey").sortWithinPartitions("okey").persist(StorageLevel.MEMORY_AND_DISK)
        routes.count()
    return PackedMatrix(placed, routes, p, keys, groups, rc, cc, rows, cols, order, starts, sent)


def assemble_layout(layout: Layout, n: int) -> PackedMatrix | None:
    """The same for a layout whose nonzeros lie by the owners of their ends; None if a rule doesn't give them, for entries without
    ends, and for vertices that aren't 0..n-1 or too many for the driver."""
    if layout.owner is None or layout.grid is None or not packed.held(n, layout.p):
        return None
    if layout.owners.agg(F.count(F.lit(1)), F.min("i"), F.max("i")).first()[:] != (n, 0, n - 1):
        return None
    per = layout.placed.groupBy("part").agg(F.count(F.lit(1)).alias("n"), F.count_if(F.expr("i is null or j is null")).alias("odd")).collect()  # p rows
    if any(r["odd"] for r in per):
        return None
    held = np.zeros(layout.p, np.int64)
    held[[r["part"] for r in per]] = [r["n"] for r in per]
    return assemble_packed(layout.placed.select("i", "j", "v"), part_array(layout.owners.withColumnRenamed("owner", "part"), n), layout.p, layout.grid, held)


def pieces(m: PackedMatrix, x: np.ndarray) -> DataFrame:
    """okey, x: a vector by the vertices 0..n-1, in one piece per owner."""
    ends = np.append(m.starts[1:], len(m.order))
    table = pa.table({"okey": pa.array(m.keys, pa.int32()), "x": pa.array([x[m.order[s:e]].astype(np.float64).tobytes() for s, e in zip(m.starts, ends, strict=True)], pa.binary())})
    return m.placed.sparkSession.createDataFrame(table).repartition(m.p, "okey")


def pieces_of(m: PackedMatrix, x: DataFrame) -> DataFrame:
    """The same of a vector (i, x) that has every vertex, without its values on the driver."""
    sent, keys, size = m.sent, np.array(m.keys), {k: int(m.rows.size[q]) for q, k in enumerate(m.keys)}

    def deal(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            i, values = batch["i"].to_numpy(), batch["x"].to_numpy()
            own = sent.value[0][i]
            by = np.argsort(own, kind="stable")
            found, first = np.unique(own[by], return_index=True)
            cells = [[y[s:e].tobytes() for s, e in zip(first, np.append(first[1:], len(by)), strict=True)] for y in (sent.value[1][i][by], values[by])]
            yield pa.RecordBatch.from_arrays([pa.array(keys[found], pa.int32()), *[pa.array(c, pa.binary()) for c in cells]], ["okey", "at", "x"])

    def build(table: pa.Table) -> pa.Table:
        okey = table["okey"][0].as_py()
        out = np.zeros(size[okey])
        for at, value in zip(table["at"], table["x"], strict=True):
            out[_array(at, np.int32)] = _array(value, np.float64)
        return pa.table({"okey": pa.array([okey], pa.int32()), "x": pa.array([out.tobytes()], pa.binary())})

    dealt = x.select("i", F.col("x").cast("double").alias("x")).mapInArrow(deal, "okey int, at binary, x binary")
    return dealt.groupBy("okey").applyInArrow(build, "okey int, x binary").repartition(m.p, "okey")


def expand_packed(m: PackedMatrix, x: DataFrame) -> DataFrame:
    """pkey, owner, at, x: of each owner's piece the entries that a part needs, at that part."""

    def run(routes: pa.Table, piece: pa.Table) -> pa.Table:
        if not routes.num_rows:
            return pa.table({"pkey": pa.array([], pa.int32()), "owner": pa.array([], pa.int32()), "at": pa.array([], pa.binary()), "x": pa.array([], pa.binary())})
        whole = _array(piece["x"][0], np.float64)
        values = [whole[_array(at, np.int32)].tobytes() for at in routes["at"]]
        return routes.select(["pkey", "owner", "at"]).append_column("x", pa.array(values, pa.binary()))

    sent = m.routes.groupBy("okey").cogroup(x.groupBy("okey")).applyInArrow(run, "pkey int, owner int, at binary, x binary")
    return sent.repartition(m.p, "pkey")


def local_packed(m: PackedMatrix, sent: DataFrame) -> DataFrame:
    """okey, at, y: partial sums of each part by the owner of their row; both sides lie by pkey."""
    part_of, rc, cc, rows, cols, keys = {k: q for q, k in enumerate(m.keys)}, m.rc, m.cc, m.rows, m.cols, m.keys

    def run(cell: pa.Table, messages: pa.Table) -> pa.Table:
        okeys, places, sums = [], [], []
        if cell.num_rows:
            q = part_of[cell["pkey"][0].as_py()]
            x = np.zeros(cols.length[cc[q]])
            for owner, at, value in zip(messages["owner"].to_pylist(), messages["at"], messages["x"], strict=True):
                x[cols.first[owner] + _array(at, np.int32)] = _array(value, np.float64)
            y, hit = np.zeros(rows.length[rc[q]]), np.zeros(rows.length[rc[q]], bool)
            for row, counts, col, vals in zip(*[cell[c] for c in ("rows", "counts", "cols", "vals")], strict=True):
                each, v = x[_array(col, np.int32)], _array(vals, np.float64)
                counts, row = _array(counts, np.int32), _array(row, np.int32)
                y[row] += np.add.reduceat(each * v if len(v) else each, np.cumsum(counts, dtype=np.int64) - counts)
                hit[row] = True
            row = np.flatnonzero(hit)
            for owner, s in rows.split(int(rc[q]), row):
                okeys.append(keys[owner])
                places.append((row[s] - rows.first[owner]).astype(np.int32).tobytes())
                sums.append(y[row[s]].tobytes())
        return pa.table({"okey": pa.array(okeys, pa.int32()), "at": pa.array(places, pa.binary()), "y": pa.array(sums, pa.binary())})

    # at the part, each group of rows gets what was sent to the part: no exchange
    last = key_of(F.col("pkey"), [int(m.groups[part_of[k]]) - 1 if k in part_of else 0 for k in range(max(m.keys) + 1)])
    met = sent.select("pkey", F.explode(F.sequence(F.lit(0), last)).alias("sub"), "owner", "at", "x")
    return m.placed.groupBy("pkey", "sub").cogroup(met.groupBy("pkey", "sub")).applyInArrow(run, "okey int, at binary, y binary")


def _combined(size: dict[int, int], table: pa.Table) -> tuple[int, np.ndarray, np.ndarray]:
    okey = table["okey"][0].as_py()
    total, hit = np.zeros(size[okey]), np.zeros(size[okey], bool)
    for at, y in zip(table["at"], table["y"], strict=True):
        at = _array(at, np.int32)
        total[at] += _array(y, np.float64)
        hit[at] = True
    at = np.flatnonzero(hit).astype(np.int32)
    return okey, at, total[at]


def combine_packed(m: PackedMatrix, yfold: DataFrame) -> DataFrame:
    """okey, at, x: the rows with nonzeros in each owner's piece, and their sums."""
    size = {k: int(m.rows.size[q]) for q, k in enumerate(m.keys)}

    def run(table: pa.Table) -> pa.Table:
        okey, at, x = _combined(size, table)
        return pa.table({"okey": pa.array([okey], pa.int32()), "at": pa.array([at.tobytes()], pa.binary()), "x": pa.array([x.tobytes()], pa.binary())})

    return yfold.groupBy("okey").applyInArrow(run, "okey int, at binary, x binary")


def combine_entries(m: PackedMatrix, yfold: DataFrame) -> DataFrame:
    """The same as rows i, x, in one step of one worker a task."""
    size, owner = {k: int(m.rows.size[q]) for q, k in enumerate(m.keys)}, {k: q for q, k in enumerate(m.keys)}
    sent, starts = m.placed.sparkSession.sparkContext.broadcast(m.order), m.starts

    def run(table: pa.Table) -> pa.Table:
        okey, at, x = _combined(size, table)
        return pa.table({"i": sent.value[starts[owner[okey]] + at].astype(np.int64), "x": x})

    return yfold.groupBy("okey").applyInArrow(run, "i long, x double")


def fold_packed(m: PackedMatrix, x: DataFrame) -> DataFrame:
    """Partial sums at the owner of their row."""
    return local_packed(m, expand_packed(m, x)).repartition(m.p, "okey")


def product_packed(m: PackedMatrix, x: DataFrame) -> DataFrame:
    """The four phases as one lazy frame over the pieces of x; without exchanges of nonzeros only if planned under LOOP_CONF."""
    return combine_packed(m, fold_packed(m, x))


def entries_of(m: PackedMatrix, y: DataFrame) -> DataFrame:
    """i, x of a product."""
    owner, sent = {k: q for q, k in enumerate(m.keys)}, m.placed.sparkSession.sparkContext.broadcast((m.order, m.starts))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for okey, at, x in zip(batch["okey"].to_pylist(), batch["at"], batch["x"], strict=True):
                order, starts = sent.value
                yield pa.RecordBatch.from_arrays([pa.array(order[starts[owner[okey]] + _array(at, np.int32)].astype(np.int64)), pa.array(_array(x, np.float64))], ["i", "x"])

    return y.mapInArrow(run, "i long, x double")
