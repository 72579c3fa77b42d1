"""Language identification by compression.

Each learned language has a raw-content dictionary: texts of that language, end to end, up to a
fixed size. A text is cut in pieces of equal size over its whole length; each piece is compressed
with each dictionary, and the language of the smallest sum wins. Where the next language's sum is
close, the classifier rejects its own answer.

Defined cases: null texts and texts without a letter are ``und`` with score 0; learning leaves out
rows without text or language; repeated rows and texts of any length are read like others; an
empty table gives an empty result; with nothing to learn from, every text is ``und``.
"""

from __future__ import annotations

import re
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

#: Bounds of the learning sample: documents and bytes of a language, characters sent of one document.
SAMPLE_DOCS, DICTIONARY_BYTES, DOC_BYTES = 200, 96_000, 2_000
#: Bytes of a piece; zstandard's level; least relative margin of an answer that is not rejected.
PIECE, LEVEL, MARGIN = 4_000, 6, 0.01
#: Places of a long text that learning takes pieces from.
PLACES = 4
PREDICTED = "doc_id long, lang_pred string, score double, rejected boolean"
UNKNOWN = "und"


def spread(body: bytes, size: int) -> bytes:
    """size bytes of a body at most, in pieces from its start to its end."""
    if len(body) <= size:
        return body
    step = size // PLACES
    return b"".join(body[k * (len(body) - step) // (PLACES - 1) :][:step] for k in range(PLACES))


def dictionary(bodies: list[bytes]) -> bytes:
    """All bodies in their order; the long ones share evenly what the short ones leave of the size."""
    room = DICTIONARY_BYTES - len(bodies)  # a separator each
    share = 0
    for k, n in enumerate(sorted(map(len, bodies))):
        share = room // (len(bodies) - k)
        if n > share:
            break
        room -= n
    return b"\n".join(spread(b, share) for b in bodies)


def learned(docs: DataFrame, training: Column) -> dict[str, bytes]:
    """Dictionary content of each language, from a bounded sample of the rows for which training holds."""
    order = Window.partitionBy("lang").orderBy("mark", "doc_id")
    rows = docs.where(training & F.col("lang").isNotNull() & F.col("doc_id").isNotNull())
    chosen = rows.select("lang", "doc_id", F.xxhash64("doc_id").alias("mark")).withColumn("k", F.row_number().over(order)).where(F.col("k") <= SAMPLE_DOCS).select("doc_id", "mark").distinct()
    texts = rows.join(F.broadcast(chosen), "doc_id").where(F.length("text") > 0)  # at most SAMPLE_DOCS ids a language
    step = DOC_BYTES // PLACES
    pieces = [F.substring("text", F.floor(F.lit(k) * (F.length("text") - step) / (PLACES - 1)).cast("int") + 1, F.lit(step)) for k in range(PLACES)]
    texts = texts.select("lang", "mark", F.when(F.length("text") <= DOC_BYTES, F.col("text")).otherwise(F.concat(*pieces)).alias("text")).distinct()
    out: dict[str, list[bytes]] = {}
    for r in sorted(texts.collect(), key=lambda r: (r["lang"], r["mark"], r["text"])):
        out.setdefault(r["lang"], []).append(plain(r["text"]))
    return {lang: dictionary(bodies) for lang, bodies in sorted(out.items())}


def plain(text: str) -> bytes:
    """Lower case, and one space for each run of anything but letters, digits and underscores."""
    return re.sub(r"[^\w]+", " ", text.lower()).encode()


class Compressors:
    def __init__(self, content: dict[str, bytes]):
        import zstandard

        self.langs = list(content)
        self.coders = []
        for lang in self.langs:
            shaped = zstandard.ZstdCompressionDict(content[lang], dict_type=zstandard.DICT_TYPE_RAWCONTENT)
            shaped.precompute_compress(level=LEVEL)
            self.coders.append(zstandard.ZstdCompressor(level=LEVEL, dict_data=shaped, write_content_size=False, write_checksum=False, write_dict_id=False))

    def sums(self, raw: bytes) -> np.ndarray:
        """Compressed bytes of the whole text with each language's dictionary."""
        n = max(1, -(-len(raw) // PIECE))
        size = -(-len(raw) // n)
        pieces = [raw[a : a + size] for a in range(0, len(raw), size)]
        return np.array([sum(len(c.compress(p)) for p in pieces) for c in self.coders], float)


def classify(content: dict[str, bytes]):
    """Kernel: texts to language, score and rejection."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        coders = Compressors(content)
        for b in batches:
            known = pc.fill_null(pc.match_substring_regex(b["text"], r"\pL"), False).to_pylist()
            rows = []
            for lo in range(0, len(b), 512):
                for text, letters in zip(b["text"].slice(lo, 512).to_pylist(), known[lo : lo + 512], strict=True):
                    if not letters or not coders.langs:
                        rows.append((UNKNOWN, 0.0, True))
                        continue
                    raw = plain(text)
                    sums = coders.sums(raw)
                    best = int(np.argmin(sums))
                    gap = (sums - sums[best]) / (1 + np.sqrt(len(raw)))
                    rest = np.sort(np.delete(sums, best))
                    margin = (rest[0] - sums[best]) / sums[best] if len(rest) else 1.0
                    rows.append((coders.langs[best], float(1 / np.exp(-4 * gap).sum()), bool(margin < MARGIN)))
            cols = list(zip(*rows, strict=True)) if rows else [[]] * 3
            yield pa.RecordBatch.from_arrays([b["doc_id"], pa.array(cols[0], pa.string()), pa.array(cols[1], pa.float64()), pa.array(cols[2], pa.bool_())], names=["doc_id", "lang_pred", "score", "rejected"])

    return run


def identified(docs: DataFrame, content: dict[str, bytes]) -> DataFrame:
    """One row per document: doc_id, lang_pred, score, rejected."""
    return docs.select("doc_id", "text").mapInArrow(classify(content), PREDICTED)
