"""Repeated strings across documents: enhanced suffix arrays with common-prefix interval trees.

Two units are searched at once: strings of ``length`` bytes, which are removed, and strings of
``words`` words without case and white space, which are reported as passages. To bring equal
strings together without sending every start, each start is owned by an anchor, the smallest
k-gram of its string (leftmost of equals): equal strings have equal anchors at equal offsets, so
each pair of equal starts meets in exactly one bucket, that of the anchor. Consecutive starts with
one owner form a segment.

1. A scan sends one narrow row per segment: anchor, digest of the segment, place, symbol before it.
2. Segments with equal content repeat as a whole; an aggregate finds them, so groups of exact copies
   never meet in pairs. Each distinct segment of an anchor with several is fetched once.
3. In an anchor's bucket, a suffix array is built over those starts whose strings are preceded by
   different symbols (or begin a segment); a stack scan of the common-prefix lengths gives the
   interval tree. Each interval covers the starts of its members as far as they agree; those with
   diverse left extensions are the maximal repeat groups (``repeat_groups``, with all occurrences).
   Starts inside a run that is extended to the left belong to the interval further left.
4. Anchors with more than ``HOT`` distinct segments are not held by one task: their strings are
   grouped one by one by a partial aggregate instead.
5. Spans of the documents are united and removed.

Defined cases: null text is empty; texts shorter than ``length`` keep all bytes; repeated rows are
documents of their own, told apart by their position in the files, so they repeat each other;
texts of any length are read whole; an empty table gives an empty result; further columns are
ignored.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import finished, materialize, mix64, small_batches, stored, text_slices, trimmed, with_row_id, word_bounds
from .shingles import powers, rolling, word_numbers

#: Bytes of a repeat and of its grams; words of a passage (over 50) and of its grams.
LENGTH, GRAM, WORDS, WORD_GRAM = 400, 48, 51, 8
#: Distinct segments of an anchor that one task holds.
HOT = 4096
#: The low bit of an anchor's number tells its unit.
BYTE_UNIT, WORD_UNIT = 0, 1
#: A segment's identity is its anchor and its digest, 127 bits; n, lo and hi (copies, range of the bytes before them) are
#: given by one row of each identity and slice of texts, so that copies are combined before they are shuffled.
SEGMENTS = "anchor long, digest long, row string, start long, starts long, n long, lo long, hi long"
BODIES = "anchor long, digest long, body binary, starts long, n long, lo long, hi long, hot boolean"
FOUND = "anchor long, digest long, runs array<bigint>, grp long, height long, offset long, open boolean"
#: Positions of a slice are packed in the low bits of the numbers that are compared.
PLACE_BITS = 24


def owners(data: np.ndarray, length: int, gram: int) -> tuple[np.ndarray, np.ndarray]:
    """For each start of a string of ``length`` symbols in data: position of its anchor; and all gram numbers."""
    sums, down = rolling(data), powers(len(data) + 1)[1]
    with np.errstate(over="ignore"):
        grams = mix64((sums[gram:] - sums[:-gram]) * down[: len(data) - gram + 1])
    bits = max(PLACE_BITS, len(data).bit_length())
    low = np.uint64((1 << bits) - 1)
    packed = (grams & ~low) | np.arange(len(grams), dtype=np.uint64)
    width = length - gram + 1
    return (sliding_min(packed, width) & low).astype(np.int64), grams


def sliding_min(x: np.ndarray, width: int) -> np.ndarray:
    """Minimum of each ``width`` neighbours, from minima within blocks from both sides."""
    n = len(x) - width + 1
    pad = -len(x) % width
    full = np.concatenate([x, np.full(pad, np.iinfo(np.uint64).max, np.uint64)]).reshape(-1, width)
    ahead = np.minimum.accumulate(full, axis=1).ravel()
    back = np.minimum.accumulate(full[:, ::-1], axis=1)[:, ::-1].ravel()
    return np.minimum(back[:n], ahead[width - 1 : width - 1 + n])


def segments_of(data: np.ndarray, length: int, gram: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(first start, number of starts, anchor's number) of each run of starts with one owner."""
    at, grams = owners(data, length, gram)
    first = np.flatnonzero(np.concatenate([[True], at[1:] != at[:-1]]))
    count = np.diff(np.concatenate([first, [len(at)]]))
    return first, count, grams[at[first]].view(np.int64)


def symbols(data: np.ndarray, offsets: np.ndarray, k: int, starts: np.ndarray, numbers: np.ndarray, at: np.ndarray, unit: int) -> np.ndarray:
    """Bytes or word numbers of row k of a slice."""
    return data[offsets[k] : offsets[k + 1]] if unit == BYTE_UNIT else numbers[at[k] : at[k + 1]]


def combined(anchor: np.ndarray, digest: np.ndarray, lead: np.ndarray) -> tuple[np.ndarray, pa.Array, pa.Array]:
    """n, lo, hi of segments: one row of each identity speaks for all, the others have n = 0."""
    with np.errstate(over="ignore"):
        key = mix64(anchor.view(np.uint64)) ^ (digest.view(np.uint64) * np.uint64(0x9E3779B97F4A7C15))
    order = np.argsort(key, kind="stable")
    cuts = np.flatnonzero(np.concatenate([[True], np.diff(key[order]) != 0]))
    n, low, high = np.zeros(len(key), np.int64), np.zeros(len(key), np.int64), np.zeros(len(key), np.int64)
    heads = order[cuts]
    n[heads] = np.diff(np.concatenate([cuts, [len(key)]]))
    low[heads], high[heads] = np.minimum.reduceat(lead[order], cuts), np.maximum.reduceat(lead[order], cuts)
    return n, pa.array(low, mask=n == 0), pa.array(high, mask=n == 0)


def split(sizes: tuple[tuple[int, int], ...]):
    """Kernel: documents to segment rows of both units; sizes: (length, gram) by unit."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            rows = b["_row"].to_pylist()
            for lo, hi, data, offsets in text_slices(b["text"], 4 << 20):
                cols: tuple[list, ...] = ([], [], [], [], [], [])
                starts_of, ends = word_bounds(data, offsets)
                numbers, at = word_numbers(data, starts_of, ends), np.searchsorted(starts_of, offsets)
                for k in range(hi - lo):
                    for unit, (length, gram) in enumerate(sizes):
                        body = data[offsets[k] : offsets[k + 1]] if unit == BYTE_UNIT else numbers[at[k] : at[k + 1]]
                        if not length or len(body) < length:
                            continue
                        raw, size = body.tobytes(), body.itemsize
                        first, count, anchor = segments_of(body, length, gram)
                        cols[0].append((anchor & ~1) | unit)
                        cols[1].extend(hashlib.blake2b(raw[s * size : (s + n + length - 1) * size], digest_size=8).digest() for s, n in zip(first.tolist(), count.tolist(), strict=True))
                        cols[2].extend([rows[lo + k]] * len(first))
                        cols[3].append(first)
                        cols[4].append(count)
                        # words before a passage aren't told apart: only groups of byte strings are given out
                        cols[5].append(np.where(first > 0, body[np.maximum(first - 1, 0)].astype(np.int64), -1) if unit == BYTE_UNIT else np.full(len(first), -1))
                if cols[1]:
                    anchor, digest = np.concatenate(cols[0]), np.frombuffer(b"".join(cols[1]), "<i8")
                    out = [anchor, digest, pa.array(cols[2], pa.string()), np.concatenate(cols[3]), np.concatenate(cols[4]), *combined(anchor, digest, np.concatenate(cols[5]))]
                    yield pa.RecordBatch.from_arrays([pa.array(c) for c in out], names=_names(SEGMENTS))

    return run


def _names(schema: str) -> list[str]:
    return [c.strip().split(" ")[0] for c in schema.split(",")]


def common_prefix(a: np.ndarray, b: np.ndarray) -> int:
    n = min(len(a), len(b))
    other = a[:n] != b[:n]
    at = int(np.argmax(other)) if n else 0
    return at if n and other[at] else n


class Buckets:
    """The distinct segments of some anchors of one unit, end to end, and the interval trees over them.

    data holds all contents, ``first`` where each begins; starts, copies, lo and hi are by segment.
    """

    def __init__(self, data: np.ndarray, first: np.ndarray, anchor: np.ndarray, starts: np.ndarray, copies: np.ndarray, lo: np.ndarray, hi: np.ndarray, length: int):
        self.data, self.length, self.starts, self.copies = data, length, starts, copies
        self.begin = np.cumsum(starts) - starts  # of each segment among all starts
        self.segment = np.repeat(np.arange(len(starts)), starts)
        self.start = np.arange(len(self.segment)) - self.begin[self.segment]
        self.place = first[self.segment] + self.start
        self.end = first + starts + length - 1
        sums, down = rolling(data), powers(len(data) + 1)[1]
        with np.errstate(over="ignore"):
            number = mix64((sums[self.place + length] - sums[self.place]) * down[self.place]) ^ mix64(anchor.view(np.uint64))[self.segment]
        _, self.kind, count = np.unique(number, return_inverse=True, return_counts=True)
        before = data[np.maximum(self.place - 1, 0)].astype(np.uint64).view(np.int64) if data.itemsize == 1 else np.full(len(self.place), -1)
        opens = self.start == 0
        self.low, self.high = np.where(opens, lo[self.segment], before), np.where(opens, hi[self.segment], before)
        many = np.bincount(self.kind, copies[self.segment]) > 1
        live = many[self.kind]
        least, most, candidate = np.full(len(count), np.iinfo(np.int64).max), np.full(len(count), -1), np.zeros(len(count), bool)
        if data.itemsize == 1:
            np.minimum.at(least, self.kind[live], self.low[live])
            np.maximum.at(most, self.kind[live], self.high[live])
        else:  # words: compared as they are, but for the segments' first ones
            inner = live & ~opens
            word = (data[np.maximum(self.place - 1, 0)] >> np.uint64(1)).view(np.int64)
            np.minimum.at(least, self.kind[inner], word[inner])
            np.maximum.at(most, self.kind[inner], word[inner])
        candidate[self.kind[live & opens]] = True
        candidate |= (least < most) | (least == -1)
        #: starts whose strings are met more than once and can't be reached from a string further left in the bucket
        self.heads = np.flatnonzero(live & candidate[self.kind])

    def intervals(self) -> Iterator[tuple[int, list[int], bool, bool]]:
        """(common length, members as numbers of starts, left extensions differ, a member's segment ends there)."""
        heads = self.heads.tolist()
        suffix = {h: self.data[a:z] for h, a, z in zip(heads, self.place[self.heads].tolist(), self.end[self.segment[self.heads]].tolist(), strict=True)}  # views, no copies
        kind = dict(zip(heads, self.kind[self.heads].tolist(), strict=True))
        twice = dict(zip(heads, (self.copies[self.segment[self.heads]] > 1).tolist(), strict=True))
        low, high = (dict(zip(heads, x[self.heads].tolist(), strict=True)) for x in (self.low, self.high))
        # the suffix array, strings of one kind together; a segment with copies stands twice
        array = [h for h in sorted(heads, key=lambda h: (kind[h], suffix[h].tobytes())) for _ in range(1 + twice[h])]
        heights = [len(suffix[a]) if a == b else common_prefix(suffix[a], suffix[b]) if kind[a] == kind[b] else 0 for a, b in zip(array, array[1:], strict=False)]
        stack: list[tuple[int, int]] = []  # open intervals: common length, left end
        for i, h in enumerate([*heights, 0]):
            left, h = i, h if h >= self.length else 0
            while stack and stack[-1][0] > h:
                height, left = stack.pop()
                members = sorted(set(array[left : i + 1]))
                lo, hi = min(low[m] for m in members), max(high[m] for m in members)
                yield height, members, lo < hi or lo == -1, any(len(suffix[m]) == height for m in members)
            if h and (not stack or stack[-1][0] < h):
                stack.append((h, left))

    def solve(self, with_groups: bool) -> tuple[pa.Array, list[tuple[int, int, int, int, bool]]]:
        """Per segment its repeating runs of starts; and rows (segment, group, common length, start, open) of the maximal groups."""
        change = np.zeros(len(self.segment) + 1, np.int64)
        at, span, groups = [], [], []
        for g, (height, members, diverse, ends) in enumerate(self.intervals()):
            at += members
            span += [height - self.length + 1] * len(members)
            if with_groups and diverse:
                groups += [(int(self.segment[m]), g, height, int(self.start[m]), ends) for m in members]
        at, span = np.array(at, np.int64), np.array(span, np.int64)
        np.add.at(change, at, 1)
        np.add.at(change, at + span, -1)
        covered = np.cumsum(change[:-1]) > 0
        opens = self.start == 0
        closes = np.concatenate([opens[1:], [True]])
        a = np.flatnonzero(covered & (opens | ~np.concatenate([[False], covered[:-1]])))
        z = np.flatnonzero(covered & (closes | ~np.concatenate([covered[1:], [False]]))) + 1
        number = np.searchsorted(self.segment[a], np.arange(len(self.starts) + 1))
        return pa.ListArray.from_arrays(pa.array(2 * number, pa.int32()), pa.array(np.stack([self.start[a], z - a], axis=1).ravel())), groups


def as_buckets(rows: pa.Table, unit: int, length: int) -> Buckets:
    """Rows (anchor, digest, body, starts, n, lo, hi) of one unit."""
    body = rows["body"].combine_chunks()
    offsets = np.frombuffer(body.buffers()[1], np.int32)[body.offset : body.offset + len(body) + 1].astype(np.int64)
    data = np.frombuffer(body.buffers()[2], np.uint8)[offsets[0] : offsets[-1]]
    size = 1 if unit == BYTE_UNIT else 8
    if size > 1:
        data = data.copy().view(np.uint64)
    anchor, starts, n, lo, hi = (rows[c].to_numpy() for c in ("anchor", "starts", "n", "lo", "hi"))
    return Buckets(data, (offsets[:-1] - offsets[0]) // size, anchor, starts, n, lo, hi, length)


#: Rows whose buckets a task solves together, so that small ones share their cost.
HELD_ROWS = 2000


def solve(sizes: tuple[tuple[int, int], ...], with_groups: bool):
    """Kernel over rows sorted by anchor: buckets to runs of their segments (grp null), and to the members of their groups."""

    def flush(rows: pa.Table) -> Iterator[pa.RecordBatch]:
        units = rows["anchor"].to_numpy() & 1
        for unit in (BYTE_UNIT, WORD_UNIT):
            some = rows.filter(pa.array(units == unit))
            if not len(some):
                continue
            runs, groups = as_buckets(some, unit, sizes[unit][0]).solve(with_groups)
            anchor, digest = some["anchor"].to_numpy(), some["digest"].to_numpy()
            keep = np.flatnonzero(pa.compute.list_value_length(runs).to_numpy(zero_copy_only=False) > 0)
            yield _found(anchor[keep], digest[keep], runs.take(pa.array(keep)), None)
            if groups:
                k, *rest = (list(c) for c in zip(*groups, strict=True))
                yield _found(anchor[k], digest[k], None, rest)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[pa.Table] = []
        for b in batches:
            held.append(pa.Table.from_batches([b]))
            if sum(map(len, held)) < HELD_ROWS:
                continue
            rows = pa.concat_tables(held)
            anchor = rows["anchor"].to_numpy()
            whole = int(np.searchsorted(anchor, anchor[-1]))
            if whole:
                yield from flush(rows.slice(0, whole))
            held = [rows.slice(whole)]
        if held and sum(map(len, held)):
            yield from flush(pa.concat_tables(held))

    return run


def _found(anchor: np.ndarray, digest: np.ndarray, runs: pa.Array | None, group: list[list] | None) -> pa.RecordBatch:
    n = len(anchor)
    cols = [pa.array(anchor), pa.array(digest), runs if runs is not None else pa.nulls(n, pa.list_(pa.int64()))]
    kinds = (pa.int64(), pa.int64(), pa.int64(), pa.bool_())
    cols += [pa.array(c, t) for c, t in zip(group, kinds, strict=True)] if group else [pa.nulls(n, t) for t in kinds]
    return pa.RecordBatch.from_arrays(cols, names=_names(FOUND))


STRINGS = "anchor long, digest long, s long, h1 long, h2 long, n long, lo long, hi long"


def strings(sizes: tuple[tuple[int, int], ...]):
    """Kernel: segments of anchors that no task should hold, to one row per start with the two numbers of its string."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for r in b.to_pylist():
                unit, n = r["anchor"] & 1, r["starts"]
                body, length = np.frombuffer(r["body"], np.uint64 if unit else np.uint8), sizes[unit][0]
                pair = []
                for numbers in (body, mix64(body.astype(np.uint64) + np.uint64(0x51ED270B))):
                    sums, down = rolling(numbers), powers(len(body) + 1)[1]
                    with np.errstate(over="ignore"):
                        pair.append(((sums[length:] - sums[:-length]) * down[: len(body) - length + 1])[:n].view(np.int64))
                before = body[: n - 1].astype(np.int64) if unit == BYTE_UNIT else np.full(n - 1, -1)
                cols = [np.full(n, r["anchor"]), np.full(n, r["digest"]), np.arange(n), *pair, np.full(n, r["n"]), np.concatenate([[r["lo"]], before]), np.concatenate([[r["hi"]], before])]
                yield pa.RecordBatch.from_arrays([pa.array(c) for c in cols], names=_names(STRINGS))

    return run


def fetch(sizes: tuple[tuple[int, int], ...]):
    """Kernel: texts with the segments wanted of them to the segments' contents."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for lo, hi, data, offsets in text_slices(b["text"], 1 << 20):
                starts_of, ends = word_bounds(data, offsets)
                numbers, at = word_numbers(data, starts_of, ends), np.searchsorted(starts_of, offsets)
                cols: tuple[list, ...] = tuple([] for _ in range(8))
                for k, wanted in enumerate(b["wanted"].slice(lo, hi - lo).to_pylist()):
                    for w in wanted:
                        unit = w["anchor"] & 1
                        body = data[offsets[k] : offsets[k + 1]] if unit == BYTE_UNIT else numbers[at[k] : at[k + 1]]
                        body = body[w["start"] : w["start"] + w["starts"] + sizes[unit][0] - 1].tobytes()
                        for col, v in zip(cols, (w["anchor"], w["digest"], body, w["starts"], w["n"], w["lo"], w["hi"], w["hot"]), strict=True):
                            col.append(v)
                kinds = (pa.int64(), pa.int64(), pa.binary(), pa.int64(), pa.int64(), pa.int64(), pa.int64(), pa.bool_())
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(cols, kinds, strict=True)], names=_names(BODIES))

    return run


def united(spans: list[tuple[int, int]]) -> list[tuple[int, int]]:
    out: list[tuple[int, int]] = []
    for a, b in sorted(spans):
        if out and a <= out[-1][1]:
            out[-1] = (out[-1][0], max(b, out[-1][1]))
        else:
            out.append((a, b))
    return out


def cut_out(sizes: tuple[tuple[int, int], ...]):
    """Kernel: texts with their repeating starts to what is kept of them."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for lo in range(0, len(b), 64):
                part = b.slice(lo, 64)
                rows = []
                for doc, text, runs in zip(part["doc_id"].to_pylist(), part["text"].to_pylist(), part["runs"].to_pylist(), strict=True):
                    raw = (text or "").encode()
                    spans, passages = (united([(r["first"], r["first"] + r["count"] + sizes[unit][0] - 1) for r in runs or () if r["unit"] == unit]) for unit in (BYTE_UNIT, WORD_UNIT))
                    edges = [0, *[x for s in spans for x in s], len(raw)]
                    kept = b"".join(raw[a:z] for a, z in zip(edges[::2], edges[1::2], strict=True))
                    rows.append((doc, len(raw), len(raw) - len(kept), *([{"start": a, "end": z} for a, z in s] for s in (spans, passages)), kept))
                cols = list(zip(*rows, strict=True)) if rows else [[]] * 6
                span = pa.list_(pa.struct([("start", pa.int64()), ("end", pa.int64())]))
                kinds = (pa.int64(), pa.int64(), pa.int64(), span, span, pa.binary())
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(cols, kinds, strict=True)], names=["doc_id", "n_bytes", "n_removed", "spans", "passages", "kept"])

    return run


CUT = "doc_id long, n_bytes long, n_removed long, spans array<struct<start:bigint,end:bigint>>, passages array<struct<start:bigint,end:bigint>>, kept binary"


def hot_runs(bodies: DataFrame, sizes: tuple[tuple[int, int], ...]) -> DataFrame:
    """The rows of ``solve`` for anchors of any size: equal strings are counted by an aggregate, each string a group."""
    each = materialize(bodies.mapInArrow(trimmed(strings(sizes)), STRINGS), "repeat-strings")
    key = ["anchor", "h1", "h2"]
    many = each.groupBy(*key).agg(F.sum("n").alias("n"), F.min("lo").alias("lo"), F.max("hi").alias("hi")).where("n > 1")
    met = each.select("anchor", "digest", "s", "h1", "h2").join(many, key)
    nothing = [F.lit(None).cast(t).alias(c) for c, t in (("grp", "long"), ("height", "long"), ("offset", "long"), ("open", "boolean"))]
    runs = met.groupBy("anchor", "digest").agg(F.flatten(F.collect_list(F.array("s", F.lit(1).cast("long")))).alias("runs")).select("*", *nothing)  # at most the starts of one segment
    length = F.when(F.col("anchor") % 2 == 0, sizes[0][0]).otherwise(sizes[1][0]).cast("long")
    members = met.where("lo < hi OR lo = -1").select("anchor", "digest", F.lit(None).cast("array<bigint>").alias("runs"), F.xxhash64("h1", "h2").alias("grp"), length.alias("height"), F.col("s").alias("offset"), F.lit(True).alias("open"))
    return runs.unionByName(members)


def repeats(docs: DataFrame, sizes: tuple[tuple[int, int], ...], with_groups: bool) -> tuple[DataFrame, DataFrame]:
    """(segments: all places; found: runs of starts, and group members if wanted, of the distinct segments)."""
    spark = docs.sparkSession
    small_batches(spark)
    texts = with_row_id(docs.select("doc_id", F.col("text").alias("text")))
    segments = materialize(texts.select("_row", "text").mapInArrow(trimmed(split(sizes)), SEGMENTS), "repeat-segments")
    # one exchange by anchor serves the copies of a segment and the segments of an anchor
    kinds = segments.where("n > 0").repartition("anchor").groupBy("anchor", "digest").agg(F.sum("n").alias("n"), F.min(F.struct("row", "start", "starts")).alias("one"), F.min("lo").alias("lo"), F.max("hi").alias("hi"))
    kinds = kinds.withColumn("k", F.count(F.lit(1)).over(Window.partitionBy("anchor"))).where("n > 1 OR k > 1")
    kinds = materialize(kinds, "repeat-kinds")
    finished(spark)
    hot = F.col("k") > HOT
    wanted = kinds.where("k > 1").select("one.row", F.struct("anchor", "digest", "one.start", "one.starts", "n", "lo", "hi", hot.alias("hot")).alias("w")).groupBy("row").agg(F.collect_list("w").alias("wanted"))
    bodies = texts.join(wanted.withColumnRenamed("row", "_row"), "_row").select("text", "wanted").mapInArrow(trimmed(fetch(sizes)), BODIES)
    some_hot = not kinds.where(hot).isEmpty()
    if some_hot:  # read twice
        bodies = materialize(bodies, "repeat-bodies")
    found = bodies.where("not hot").drop("hot").repartition("anchor").sortWithinPartitions("anchor").mapInArrow(trimmed(solve(sizes, with_groups)), FOUND)
    if some_hot:
        found = found.unionByName(hot_runs(bodies.where("hot").drop("hot"), sizes))
    # alone under its anchor, a segment that is met more than once repeats as a whole
    alone = kinds.where("k = 1")
    length = F.when(F.col("anchor") % 2 == 0, sizes[0][0]).otherwise(sizes[1][0])
    nothing = [F.lit(None).cast(t).alias(c) for c, t in (("grp", "long"), ("height", "long"), ("offset", "long"), ("open", "boolean"))]
    whole = alone.select("anchor", "digest", F.array(F.lit(0).cast("long"), F.col("one.starts")).alias("runs"), *nothing)
    own = alone.where("lo < hi OR lo = -1").select("anchor", "digest", F.lit(None).cast("array<bigint>").alias("runs"), F.lit(0).cast("long").alias("grp"), (F.col("one.starts") + length - 1).cast("long").alias("height"), F.lit(0).cast("long").alias("offset"), F.lit(True).alias("open"))
    found = materialize(found.unionByName(whole).unionByName(own) if with_groups else found.unionByName(whole), "repeat-found")
    finished(spark, kinds, *([bodies] if some_hot else []))
    return segments, found


def repeat_groups(docs: DataFrame, length: int = LENGTH, gram: int = GRAM) -> DataFrame:
    """The maximal repeat groups with all occurrences: anchor, grp (together a group), length, open, doc_id, row, start.

    All occurrences of a group share ``length`` bytes and are not all preceded by the same byte. A
    repeat is followed to the end of its anchor's segment; where ``open`` holds it may go on there,
    as members of the next anchor's interval.
    """
    docs = stored(docs)
    segments, found = repeats(docs, ((length, gram), (0, 0)), True)
    members = found.where("grp IS NOT NULL").select("anchor", "digest", "grp", "height", "offset", "open")
    placed = members.join(segments.select("anchor", "digest", "row", "start"), ["anchor", "digest"])
    names = with_row_id(docs.select("doc_id")).select("doc_id", F.col("_row").alias("row"))
    return placed.join(names, "row").select("anchor", "grp", F.col("height").alias("length"), "open", "doc_id", "row", (F.col("start") + F.col("offset")).alias("start"))


def removed(docs: DataFrame, length: int = LENGTH, gram: int = GRAM, words: int = WORDS, word_gram: int = WORD_GRAM) -> DataFrame:
    """One row per document: doc_id, n_bytes, n_removed, spans (bytes), passages (repeated words, not removed), kept (bytes)."""
    docs = stored(docs)
    sizes = ((length, gram), (words, word_gram))
    segments, found = repeats(docs, sizes, False)
    runs = found.where("grp IS NULL").select("anchor", "digest", "runs")
    pairs = F.transform(F.sequence(F.lit(0), F.size("runs") - 2, F.lit(2)), lambda i: F.struct(F.pmod("anchor", F.lit(2)).cast("int").alias("unit"), (F.col("start") + F.get("runs", i)).alias("first"), F.get("runs", i + 1).alias("count")))
    per_row = segments.join(runs, ["anchor", "digest"]).select("row", F.explode(pairs).alias("r")).groupBy("row").agg(F.collect_list("r").alias("runs"))
    per_row = materialize(per_row, "repeat-rows")
    finished(docs.sparkSession, segments, found)
    texts = with_row_id(docs.select("doc_id", "text"))
    return texts.join(per_row.withColumnRenamed("row", "_row"), "_row", "left").select("doc_id", "text", "runs").mapInArrow(trimmed(cut_out(sizes)), CUT)


def maximal_groups(bodies: dict[int, bytes], length: int = LENGTH) -> list[tuple[int, list[tuple[int, int]]]]:
    """Maximal repeat groups among a few texts: (common length, members as (key, start))."""
    keys = [k for k, b in bodies.items() if len(b) >= length]
    if not keys:
        return []
    sizes = np.array([len(bodies[k]) for k in keys])
    alone = np.ones(len(keys), np.int64)
    found = Buckets(np.frombuffer(b"".join(bodies[k] for k in keys), np.uint8), np.cumsum(sizes) - sizes, 0 * alone, sizes - length + 1, alone, -alone, -alone, length)
    return [(h, sorted((keys[found.segment[m]], int(found.start[m])) for m in members)) for h, members, diverse, _ in found.intervals() if diverse]
