"""Packing: ids against the tokenizer itself, exact cover of each document, windows within capacity."""

import zlib
from collections import defaultdict

import numpy as np
from gridspan import _tokenizer_assets
import pyarrow as pa
from hypothesis import given, settings
from hypothesis import strategies as st
from tokenizers import Tokenizer

from gridspan.llm import packing

PATH = _tokenizer_assets.path("word_bpe_49k.json")
TOKENIZER = Tokenizer.from_file(PATH)
ENCODER = packing.WordEncoder(PATH)


def check(texts):
    ids, counts = ENCODER.encode(pa.array(texts, pa.string()))
    want = [e.ids for e in TOKENIZER.encode_batch([t or "" for t in texts], add_special_tokens=False)]
    assert counts.tolist() == [len(w) for w in want]
    assert ids.tolist() == [i for w in want for i in w]


@settings(max_examples=300, deadline=None)
@given(st.lists(st.one_of(st.none(), st.text(), st.text(alphabet="aAéÉßſİıK'st re.,!<|>0 \ń ẞΣσ日ª")), max_size=6))
def test_ids_equal_the_tokenizer(texts):
    check(texts)


def test_special_strings():
    check(["a<|endoftext|>b", "A<|ENDOFTEXT|>.", "Don't. STOP, now.\nend.", "x's. it'S,", "", None, "  ", "end.", "É. ÊTRE, x.", "a. b, c."])


def test_given_documents(spark, sf_dir):
    rows = [r["text"] for r in spark.read.parquet(f"{sf_dir}/documents.parquet").select("text").collect()]
    check(rows)
    ids, counts = ENCODER.encode(pa.array(rows, pa.string()))
    cut = pa.array(rows, pa.string()).slice(50, 70)
    assert ENCODER.encode(cut)[1].tolist() == counts[50:120].tolist()
    assert ENCODER.encode(cut)[0].tolist() == ids[counts[:50].sum() : counts[:120].sum()].tolist()


def result(spark, rows, **options):
    df = spark.createDataFrame(rows, "doc_id long, text string, start string")
    return packing.packed(df, PATH, **options).collect()


def test_every_id_once_and_windows_fit(spark):
    rng = np.random.default_rng(4)
    rows = [(k, " ".join(rng.choice(["ab", "thing", "zürich", "x1"], n)), "s") for k, n in enumerate([0, 1, 5, 40, 40, 63, 64, 65, 400, *rng.integers(1, 60, 300).tolist()])]
    rows += [(9000, None, None), (9001, "ab " * 5000, None)]
    got = result(spark, rows, window=64, group=50)
    pieces, windows = defaultdict(list), defaultdict(list)
    for r in got:
        pieces[r["doc_id"]].append(r)
        windows[r["sequence_id"]].append((r["offset"], r["length"]))
    for doc, text, _ in rows:
        ids = np.array([*TOKENIZER.encode(text or "", add_special_tokens=False).ids, 2], "<u4")
        at = 0
        for r in sorted(pieces[doc], key=lambda r: r["start"]):
            assert r["start"] == at and r["doc_tokens"] == len(ids)
            assert r["ids_crc32"] == zlib.crc32(ids[at : at + r["length"]].tobytes())
            at += r["length"]
        assert at == len(ids)
    for spans in windows.values():
        at = 0
        for offset, length in sorted(spans):
            assert offset == at
            at += length
        assert at <= 64
    assert sum(r["length"] for r in got) / (64 * len(windows)) > 0.9


def test_repeats_and_empty(spark):
    got = result(spark, [(1, "a b", None)] * 3, window=16)
    assert sorted(r["length"] for r in got) == [3, 3, 3] and len({r["sequence_id"] for r in got}) == 1
    assert result(spark, []) == []


def test_differencing_balances():
    found = packing.difference([8, 7, 6, 5, 4], 2)
    assert sorted(sum([8, 7, 6, 5, 4][k] for k in w) for w in found) in ([14, 16], [15, 15])
    assert sorted(k for w in packing.fill([5] * 9, 10) for k in w) == list(range(9))


def test_rows_without_id(spark):
    """Null ids, alone and beside others, repeated rows and a clashing column name."""
    for ids in ((None, None), (None, 3, 3, 1)):
        rows = result(spark, [(i, f"some words of text {k % 2}", "x") for k, i in enumerate(ids)])
        assert sorted((r["doc_id"] is None, r["doc_id"] or 0) for r in rows) == sorted((i is None, i or 0) for i in ids)
        assert len({(r["sequence_id"], r["offset"]) for r in rows}) == len(ids)


def test_other_vocabularies_encode_whole_texts():
    path = _tokenizer_assets.path("byte_bpe_50k.json")
    encoder, tokenizer = packing.WordEncoder(path), Tokenizer.from_file(path)
    texts = ["Hello there.\n Two  lines", "", None, "ÉTÉ"]
    ids, counts = encoder.encode(pa.array(texts, pa.string()))
    want = [tokenizer.encode(t or "", add_special_tokens=False).ids for t in texts]
    assert not encoder.by_words and ENCODER.by_words
    assert counts.tolist() == [len(w) for w in want] and ids.tolist() == [i for w in want for i in w]
