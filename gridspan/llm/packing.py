"""Packing of token sequences by multiway differencing (largest differencing method).

Documents are tokenised, closed with an end token and cut at the window length; whole windows
stand alone. The rests are dealt to groups of bounded size. In a group, every rest starts as a
partial partition of m windows (all but one empty); the two partial partitions with the largest
spread merge, the fullest windows of one onto the emptiest of the other, until one is left, whose
windows are nearly equal. m starts at the least possible count and rises whenever a window exceeds
the capacity.

Defined cases: null and empty texts have the end token only; rows without doc_id are packed like
others and keep null; repeated rows are packed one by one; pieces of equal length are taken in the
order of doc_id (null last) and start; texts of any length are tokenised whole; further columns are
ignored, whatever their names; an empty table gives an empty result.
"""

from __future__ import annotations

import bisect
import heapq
import itertools
import os
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

WINDOW, END_ID = 4096, 2
#: Expected pieces of a group; rows of a batch that are encoded at once.
GROUP, SLICE_ROWS = 2048, 1024
#: Distinct words whose ids a worker remembers.
REMEMBERED = 250_000
PIECES = "doc_id long, start long, length long, ids_crc32 long, doc_tokens long"
PLACED = f"{PIECES}, sequence_id long, offset long"


def _visible() -> dict[int, str]:
    """Bytes (as Latin-1 characters) to the characters that stand for them in byte-level vocabularies."""
    plain = [*range(33, 127), *range(161, 173), *range(174, 256)]
    hidden = [b for b in range(256) if b not in set(plain)]
    return {b: chr(b) for b in plain} | {b: chr(256 + k) for k, b in enumerate(hidden)}


VISIBLE = _visible()


class WordEncoder:
    """Ids of texts through the ids of their words.

    The vocabulary's splitter never joins across ASCII white space, so a text's ids are those of
    its words in order. A worker encodes each distinct word once and remembers a bounded number of
    them, over all its tasks; words beyond that are encoded once for each batch of rows.
    """

    def __init__(self, path: str):
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(path)
        self.by_words = self._splits_words()
        self.numbers: dict[str, int] = {}
        self.flat, self.starts = np.zeros(0, np.uint32), np.zeros(1, np.int64)

    def _splits_words(self) -> bool:
        """Whether the vocabulary lower-cases, splits at white space and stands for bytes as this encoder takes it."""
        probes = ["Ab", "zebra", "É", "ß", "q.", "12", "x,y", "a"]
        whole = self.tokenizer.encode(" \n".join(probes), add_special_tokens=False).ids
        try:
            return whole == list(itertools.chain.from_iterable(self._ids(probes))) and whole == self.tokenizer.encode(" ".join(probes).lower(), add_special_tokens=False).ids
        except Exception:  # a model without merges of its own
            return False

    def _ids(self, words: list[str]) -> list[list[int]]:
        """Letters of the Latin alphabets go straight to the vocabulary's merges; others by the whole tokenizer."""
        merges, out, others = self.tokenizer.model.tokenize, [], []
        for k, w in enumerate(words):
            if w.isalpha() and (w.isascii() or (max(w) < "\u0180" and "\u0130" not in w)):
                out.append([t.id for t in merges(w.lower().encode().decode("latin-1").translate(VISIBLE))])
            else:
                out.append([])
                others.append(k)
        for a in range(0, len(others), 8192):
            some = others[a : a + 8192]
            for k, e in zip(some, self.tokenizer.encode_batch_fast([words[k] for k in some], add_special_tokens=False), strict=True):
                out[k] = e.ids
        return out

    def encode(self, texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
        """All ids of the texts, end to end, and the number of ids of each text."""
        if texts.offset:  # Arrow's ascii_lower misreads some slices
            texts = texts.take(pa.array(np.arange(len(texts))))
        texts = texts.cast(pa.large_string()).fill_null("")
        if not self.by_words:  # another kind of vocabulary: whole texts
            lists = [e.ids for e in self.tokenizer.encode_batch_fast(texts.to_pylist(), add_special_tokens=False)]
            sizes = np.fromiter(map(len, lists), np.int64, len(lists))
            return np.fromiter(itertools.chain.from_iterable(lists), np.uint32, int(sizes.sum())), sizes
        # without apostrophes and special tokens, case and signs at a word's end don't change how its letters split
        simple = pc.invert(pc.match_substring_regex(texts, "['<]"))
        spread = pc.replace_substring_regex(pc.ascii_lower(texts), r"([a-z])([.,])(\s|$)", r"\1 \2\3")
        split = pc.ascii_split_whitespace(pc.if_else(simple, spread, texts))
        per_text = pc.list_value_length(split).to_numpy(zero_copy_only=False).astype(np.int64)
        coded = split.flatten().dictionary_encode()
        words = coded.dictionary.to_pylist()
        number = np.fromiter((self.numbers.get(w, -1) for w in words), np.int64, len(words))
        flat, starts, lacking = self.flat, self.starts, np.flatnonzero(number < 0)
        if len(lacking):
            fresh = [words[k] for k in lacking.tolist()]
            lists = self._ids(fresh)
            sizes = np.fromiter(map(len, lists), np.int64, len(lists))
            number[lacking] = np.arange(len(fresh)) + len(starts) - 1
            flat = np.concatenate([flat, np.fromiter(itertools.chain.from_iterable(lists), np.uint32, int(sizes.sum()))])
            starts = np.concatenate([starts, starts[-1] + np.cumsum(sizes)])
            if len(self.numbers) + len(fresh) <= REMEMBERED:
                self.numbers.update(zip(fresh, number[lacking].tolist(), strict=True))
                self.flat, self.starts = flat, starts
        which = number[coded.indices.to_numpy(zero_copy_only=False)] if len(words) else np.zeros(0, np.int64)
        lo, n = starts[which], starts[which + 1] - starts[which]
        ends = np.cumsum(n)
        ids = flat[np.repeat(lo - (ends - n), n) + np.arange(ends[-1] if len(ends) else 0)]
        word_at = np.concatenate([[0], np.cumsum(per_text)])
        return ids, np.diff(np.concatenate([[0], ends])[word_at])


_encoders: dict[str, WordEncoder] = {}


def worker_encoder(path: str) -> WordEncoder:
    """One encoder per worker process, kept from task to task."""
    os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")  # the cores belong to Spark's tasks
    if path not in _encoders:
        _encoders[path] = WordEncoder(path)
    return _encoders[path]


def cut(tokenizer_path: str, window: int, end_id: int):
    """Kernel: texts to pieces of at most ``window`` ids, with the checksum of each."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encoder = worker_encoder(tokenizer_path)
        for b in batches:
            for lo in range(0, len(b), SLICE_ROWS):
                part = b.slice(lo, SLICE_ROWS)
                ids, counts = encoder.encode(part["text"])
                out, at = ([], [], [], [], []), 0
                for doc, n in zip(part["doc_id"].to_pylist(), counts.tolist(), strict=True):
                    whole = np.append(ids[at : at + n], np.uint32(end_id)).astype("<u4")
                    at += n
                    for s in range(0, n + 1, window):
                        piece = whole[s : s + window]
                        for col, v in zip(out, (doc, s, len(piece), zlib.crc32(piece.tobytes()), n + 1), strict=True):
                            col.append(v)
                yield pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in out], names=["doc_id", "start", "length", "ids_crc32", "doc_tokens"])

    return run


def difference(lengths: list[int], windows: int) -> list[list[int]]:
    """Members of each of ``windows`` windows by multiway differencing of the lengths."""
    tick = itertools.count()
    heap = [(-n, next(tick), [(n, [k])]) for k, n in enumerate(lengths)]  # a partial partition: its filled windows, fullest first
    heapq.heapify(heap)
    while len(heap) > 1:
        a, b = heapq.heappop(heap)[2], heapq.heappop(heap)[2]
        if len(a) < len(b):
            a, b = b, a
        empty = min(windows - len(a), len(b))
        tail = a[len(a) - (len(b) - empty) :][::-1]  # the emptiest windows meet the fullest of the other
        del a[len(a) - len(tail) :]
        met = [(0, [])] * empty + tail
        for (n, members), (m, mine) in zip(b, met, strict=True):
            bisect.insort(a, (m + n, mine + members), key=lambda w: -w[0])
        spread = a[0][0] - (a[-1][0] if len(a) == windows else 0)
        heapq.heappush(heap, (-spread, next(tick), a))
    return [members for n, members in heap[0][2] if members] if heap else []


def fill(lengths: list[int], capacity: int) -> list[list[int]]:
    """Windows of at most ``capacity``; their number rises until differencing fits."""
    windows = max(1, -(-sum(lengths) // capacity))
    while True:
        found = difference(lengths, windows)
        if all(sum(lengths[k] for k in w) <= capacity for w in found):
            return found
        windows += max(1, windows // 200)


def place(window: int):
    """Kernel for one group of pieces."""

    def run(key: tuple, table: pa.Table) -> pa.Table:
        rows = table.sort_by([("length", "descending"), ("doc_id", "ascending"), ("start", "ascending"), ("ids_crc32", "ascending")]).drop_columns("part")
        number, offset = np.zeros(len(rows), np.int64), np.zeros(len(rows), np.int64)
        lengths = rows["length"].to_pylist()
        for w, members in enumerate(fill(lengths, window)):
            at = 0
            for k in members:
                number[k], offset[k] = w, at
                at += lengths[k]
        rows = rows.append_column("sequence_id", pa.array((int(key[0].as_py()) << 32) + number))
        return rows.append_column("offset", pa.array(offset))

    return run


def packed(docs: DataFrame, tokenizer_path: str | None = None, window: int = WINDOW, end_id: int = END_ID, group: int = GROUP) -> DataFrame:
    """One row per piece: doc_id, start, length, ids_crc32, doc_tokens, sequence_id, offset."""
    from .common import materialize, small_batches, trimmed

    small_batches(docs.sparkSession)
    if tokenizer_path is None:
        from gridspan import _tokenizer_assets

        tokenizer_path = _tokenizer_assets.path("word_bpe_49k.json")
    pieces = materialize(docs.select("doc_id", "text").mapInArrow(trimmed(cut(tokenizer_path, window, end_id)), PIECES), "pack-pieces")
    parts = max(1, -(-pieces.count() // group))
    dealt = pieces.withColumn("part", F.pmod(F.xxhash64("doc_id", "start", "ids_crc32"), F.lit(parts)))
    return dealt.groupBy("part").applyInArrow(place(window), PLACED)
