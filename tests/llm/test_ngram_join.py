"""The shingle join against all pairs of sets, and its edge cases."""

import re

import numpy as np
import pyarrow as pa
import pytest

from gridspan.llm import ngram_join
from gridspan.llm.shingles import shingle_sets


def words(text):
    return re.findall(r"[^\x20\x09-\x0D]+", re.sub("[A-Z]", lambda m: m[0].lower(), text or ""))


def brute(rows, width=5):
    sets = {}
    for doc, text in rows:
        w = words(text)
        sets[doc] = {tuple(w[i : i + width]) for i in range(len(w) - width + 1)} if len(w) >= width else ({tuple(w)} if w else set())
    head = {d: d for d in sets}

    def find(x):
        while head[x] != x:
            x = head[x]
        return x

    ids = sorted(sets)
    for i, a in enumerate(ids):
        for b in ids[i + 1 :]:
            inter = len(sets[a] & sets[b])
            if inter and 100 * inter >= 80 * (len(sets[a]) + len(sets[b]) - inter):
                x, y = sorted((find(a), find(b)))
                head[y] = x
    return {d: (len(sets[d]), find(d)) for d in ids}


def result(df):
    return {r["doc_id"]: (r["n_shingles"], r["component_id"]) for r in df.collect()}


@pytest.fixture(scope="module")
def family():
    rng = np.random.default_rng(5)
    vocab = [f"w{k}" for k in range(400)]
    rows, doc = [], 0
    for n in (3, 12, 30, 80, 300):
        base = list(rng.choice(vocab, n))
        for edits in (0, 0, 1, 1, 2, 3, 5, 8, 12):
            w = list(base)
            for k in rng.integers(0, n, edits if n > 20 else min(edits, 1)):
                w[k] = str(rng.choice(vocab))
            rows.append((doc, " ".join(w) + ("\n" if doc % 2 else "")))
            doc += 1
    shared = " ".join(rng.choice(vocab, 40))
    for _ in range(30):  # a passage that many documents share
        rows.append((doc, " ".join(rng.choice(vocab, 60)) + " " + shared + " " + " ".join(rng.choice(vocab, 60))))
        doc += 1
    return rows


def test_equals_all_pairs(spark, family):
    df = spark.createDataFrame(family, "doc_id long, text string")
    assert result(ngram_join.joined(df)) == brute(family)


def test_large_buckets_are_split(spark, family, monkeypatch):
    monkeypatch.setattr(ngram_join, "BLOCK", 3)
    monkeypatch.setattr(ngram_join, "PIVOT_ROWS", 5)
    df = spark.createDataFrame(family, "doc_id long, text string").repartition(4)
    assert result(ngram_join.joined(df)) == brute(family)


def test_given_documents(spark, sf_dir):
    df = spark.read.parquet(f"{sf_dir}/documents.parquet")
    rows = [(r["doc_id"], r["text"]) for r in df.select("doc_id", "text").collect()]
    assert result(ngram_join.joined(df)) == brute(rows)


def test_links_are_all_pairs_of_classes(spark, family):
    """Pairs within a component count too: 40 near copies of one text are linked each with each."""
    base = [f"x{k}" for k in range(200)]
    rows = family + [(1000 + k, " ".join([*base[: 3 * k], f"y{k}", *base[3 * k + 1 :]])) for k in range(40)] + [(2000, None), (2001, family[0][1])]
    sets = {d: {tuple(w[i : i + 5]) for i in range(len(w) - 4)} if len(w := words(t)) >= 5 else ({tuple(w)} if w else set()) for d, t in rows}
    head = {d: min(x for x in sets if sets[x] == sets[d]) if sets[d] else d for d in sets}
    heads = [d for d in sets if head[d] == d and sets[d]]
    want = {(a, b) for a in heads for b in heads if a < b and 100 * (i := len(sets[a] & sets[b])) >= 80 * (len(sets[a]) + len(sets[b]) - i)}
    df = spark.createDataFrame(rows, "doc_id long, text string")
    got = [tuple(sorted(r)) for r in ngram_join.linked_pairs(df).collect()]
    assert len(got) == len(set(got)) and set(got) == want and sum(a >= 1000 for a, _ in want) == 40 * 39 // 2
    counts = {r["doc_id"]: (r["n_shingles"], r["class_id"], r["n_links"]) for r in ngram_join.link_counts(df).collect()}
    assert counts == {d: (len(sets[d]), head[d], sum(head[d] in x for x in want)) for d in sets}


def test_edges(spark):
    rows = [(1, None, "x"), (2, "", "x"), (3, " \t\n", "y"), (4, "One two", "z"), (5, "one\u000btwo", None), (6, "a b c d e", None), (6, "a b c d e", None), (None, "a b c d e", None), (7, "A B C D E", None)]
    df = spark.createDataFrame(rows, "doc_id long, text string, d1 string")
    got = sorted((r["doc_id"] is None, r["doc_id"] or 0, r["n_shingles"], r["component_id"]) for r in ngram_join.joined(df).collect())
    assert got == [(False, 1, 0, 1), (False, 2, 0, 2), (False, 3, 0, 3), (False, 4, 1, 4), (False, 5, 1, 4), (False, 6, 1, 6), (False, 6, 1, 6), (False, 7, 1, 6), (True, 0, 1, None)]
    assert ngram_join.joined(df.limit(0)).count() == 0


def test_tree_finds_every_pair_of_its_bound():
    rng = np.random.default_rng(3)
    base = rng.integers(0, 6, (40, ngram_join.GROUPS))
    vec = np.concatenate([np.clip(base + rng.integers(-1, 2, base.shape), 0, None) for _ in range(4)]).astype("<u2")
    n, comp = vec.sum(axis=1).astype(np.int64), rng.integers(0, 50, len(vec))
    bucket, early = np.arange(len(vec)) % 3, np.ones(len(vec), bool)
    a, b = ngram_join.Forest(bucket, vec, n, comp, early).self_join()
    got = {(min(x, y), max(x, y)) for x, y in zip(a.tolist(), b.tolist(), strict=True)}
    want = {
        (i, j)
        for i in range(len(vec))
        for j in range(i + 1, len(vec))
        if comp[i] != comp[j] and bucket[i] == bucket[j] and 5 * max(n[i], n[j]) >= 4 * min(n[i], n[j]) and 5 * min(n[i], n[j]) >= 4 * max(n[i], n[j]) and 9 * np.minimum(vec[i], vec[j]).sum() >= 4 * (n[i] + n[j])
    }
    assert got == want


def test_shingles_tell_words_apart():
    texts = pa.array(["a b c d e f", "a b c d e f", "ab c d e f", "A B C D E F", "é ü ß x y z", "a b c d e f\x0bg"])
    sets = {row: set(s.tolist()) for row, s in shingle_sets(texts)}
    assert sets[0] == sets[1] == sets[3] and not sets[0] & sets[2] and sets[0] < sets[5] and len(sets[4]) == 2
