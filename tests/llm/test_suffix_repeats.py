"""Repeat removal against a dictionary of all strings, and the suffix array's maximal groups."""

import hashlib
from collections import Counter

import numpy as np
import pytest

from gridspan.llm import suffix_repeats


def brute(texts, length):
    raws = [(t or "").encode() for t in texts]
    count = Counter(hash(r[s : s + length]) for r in raws for s in range(len(r) - length + 1))
    out = []
    for r in raws:
        gone = np.zeros(len(r) + 1, bool)
        for s in range(len(r) - length + 1):
            if count[hash(r[s : s + length])] > 1:
                gone[s : s + length] = True
        kept = bytes(np.frombuffer(r, np.uint8)[~gone[:-1]])
        spans = int((gone[1:] & ~gone[:-1]).sum() + gone[0])
        out.append((len(r), len(r) - len(kept), spans, hashlib.sha256(kept).hexdigest()))
    return out


def result(df):
    return {r["doc_id"]: (r["n_bytes"], r["n_removed"], len(r["spans"]), hashlib.sha256(bytes(r["kept"])).hexdigest()) for r in df.collect()}


@pytest.mark.parametrize(("length", "gram"), [(400, 48), (20, 5)])
def test_planted(spark, length, gram):
    rng = np.random.default_rng(2)
    noise = lambda n: "".join(rng.choice(list("abcdeé f"), n))
    passage = noise(3 * length)
    texts = [noise(length * k) for k in (0, 1, 2, 5)]
    texts += [noise(length) + passage + noise(7), passage[5:] + noise(length * 2), noise(9) + passage[length : 2 * length + 3], "a" * (3 * length), "ab" * length, "ab" * length, None, "", passage[: length - 1], noise(5) + passage[: length - 1] + "Q"]
    texts += [texts[3]] * 4 + [texts[3][:-1] + "Z", "X" + texts[3][1:], texts[3][: length * 2] + "é" + texts[3][length * 2 :]]
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string").repartition(3)
    assert result(suffix_repeats.removed(df, length, gram)) == dict(enumerate(brute(texts, length)))


def test_large_buckets(spark, monkeypatch):
    """Anchors beyond the bound of a task give the same spans."""
    monkeypatch.setattr(suffix_repeats, "HOT", 2)
    test_planted(spark, 20, 5)


def test_groups(spark):
    """All occurrences of left-diverse groups; copies and occurrences behind equal bytes as well."""
    rng = np.random.default_rng(4)
    noise = lambda n: "".join(rng.choice(list("abcdefgh"), n))
    passage = noise(70)
    texts = ["x" + passage, "y" + passage + noise(30), noise(25) + "x" + passage[:60], noise(44)]
    texts.append(texts[3])
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    rows = suffix_repeats.repeat_groups(df, 20, 5).collect()
    groups = {}
    for r in rows:
        groups.setdefault((r["anchor"], r["grp"], r["length"]), []).append((r["doc_id"], r["start"]))
    for (_, _, length), places in groups.items():
        found = {texts[d][s : s + length] for d, s in places}
        assert len(found) == 1
        whole = found.pop()
        every = {(d, s) for d, t in enumerate(texts) for s in range(len(t)) if t.startswith(whole, s)}
        assert set(places) == every
        assert len({texts[d][s - 1] if s else (d, s) for d, s in every}) > 1
    assert any({(0, 1), (1, 1), (2, 26)} <= set(p) for p in groups.values())
    assert any(set(p) == {(3, 0), (4, 0)} for p in groups.values())


def test_passages(spark):
    """Over 50 words that repeat are told whatever their case and white space; 50 words are not."""
    rng = np.random.default_rng(6)
    noise = lambda n: [f"w{k}" for k in rng.integers(0, 10**6, n)]
    passage = noise(51)
    texts = [noise(30) + passage + noise(9), passage, noise(3) + passage[1:] + noise(5), noise(80)]
    joined = [" ".join(texts[0]), "\n".join(w.upper() for w in texts[1]), "\t".join(texts[2]), " ".join(texts[3])]
    df = spark.createDataFrame(list(enumerate(joined)), "doc_id long, text string")
    found = {r["doc_id"]: [tuple(p) for p in r["passages"]] for r in suffix_repeats.removed(df).collect()}
    assert found == {0: [(30, 81)], 1: [(0, 51)], 2: [], 3: []}


def test_given_documents(spark, sf_dir):
    df = spark.read.parquet(f"{sf_dir}/documents.parquet")
    rows = [(r["doc_id"], r["text"]) for r in df.select("doc_id", "text").collect()]
    assert result(suffix_repeats.removed(df)) == dict(zip([r[0] for r in rows], brute([r[1] for r in rows], 400), strict=True))


def test_maximal_groups():
    found = suffix_repeats.maximal_groups({0: b"xABCDEFGHy", 1: b"zABCDEFGHw", 2: b"qqCDEFGHy"}, 5)
    assert {(h, tuple(m)) for h, m in found} == {(8, ((0, 1), (1, 1))), (6, ((0, 3), (1, 3), (2, 2))), (7, ((0, 3), (2, 2)))}


def test_empty(spark):
    df = spark.createDataFrame([], "doc_id long, text string, row string")
    assert suffix_repeats.removed(df).count() == 0
