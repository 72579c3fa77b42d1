"""Deduplication, mixing, secrets and search: brute force, and nulls, ties, repeats, empties, clashing names."""

import hashlib
import re
from collections import Counter, defaultdict

import numpy as np
import pytest
from pyspark.sql import functions as F

from gridspan.llm import block_ann, exact_dedup, secret_scan, source_mix

ROWS = [
    (1, "a b c", "x"), (2, "abc", "x"), (3, "a  b\tc ", "y"), (4, None, None), (5, "", "x"), (6, " \n", "y"), (7, "other", "x"),
    (7, "other", "x"), (None, "abc", "y"), (8, "é é", "é"), (9, "é é", "é"), (10, "word " * 30_000, "x"),
]
EXTRA = ", digest string, size long, copies long, row string, gram string"


def docs(spark, rows=ROWS):
    wide = [(*r, "q", 1, 2, "r", "g") for r in rows]
    return spark.createDataFrame(wide, "doc_id long, text string, source string" + EXTRA).repartition(3)


def expected_groups(rows):
    groups = defaultdict(list)
    for doc, text, *_ in rows:
        key = re.sub(r"[\x20\x09-\x0D]+", "", text or "")
        groups[key].append((-len(text or ""), doc is None, doc or 0, doc))
    return {hashlib.sha256(k.encode()).hexdigest(): (min(v)[3], len(v)) for k, v in groups.items()}


@pytest.mark.parametrize("batch", [None, 1])
def test_exact_groups(spark, batch):
    got = exact_dedup.exact_groups(docs(spark), files_per_batch=batch).collect()
    assert len(got) == len(ROWS)
    want = expected_groups(ROWS)
    assert all((r["keep_id"], r["group_size"]) == want[r["digest"]] for r in got)
    kept = Counter(r["digest"] for r in got if r["kept"])
    assert set(kept.values()) == {1} and len(kept) == len(want)


def test_clashing_digests_are_told_apart(spark):
    weak = lambda text: F.length(text).cast("string")
    got = exact_dedup.exact_groups(docs(spark), weak).collect()
    want = {k: v for k, v in zip(expected_groups(ROWS), expected_groups(ROWS).values(), strict=True)}
    text = {d: re.sub(r"[\x20\x09-\x0D]+", "", t or "") for d, t, _ in ROWS}
    assert all((r["keep_id"], r["group_size"]) == want[hashlib.sha256(text[r["doc_id"]].encode()).hexdigest()] for r in got)
    assert sum(r["kept"] for r in got) == len(want)


def test_drop_copies_keeps_columns(spark):
    out = exact_dedup.drop_copies(docs(spark))
    assert out.columns == docs(spark).columns and out.count() == len(expected_groups(ROWS))
    assert exact_dedup.drop_copies(docs(spark, [])).count() == 0


def mix_rows():
    rng = np.random.default_rng(1)
    rows = [(k, "w " * int(rng.integers(0, 200)), f"s{k % 7 if k % 3 else 0}") for k in range(900)]
    return [*rows, (900, None, None), (901, "w w", None), (901, "w w", None), (902, "w " * 50_000, "s9")]


def test_targets_are_shared_by_weight():
    assert source_mix.targets([100, 100, 100]) == pytest.approx([200, 166.6666667, 83.3333333])
    assert source_mix.targets([10, 1000, 1000]) == pytest.approx([20, 1996.6666667, 998.3333333])
    assert source_mix.targets([]) == [] and source_mix.targets([0, 0]) == [0, 0]


def test_mix_keeps_to_targets(spark):
    rows = mix_rows()
    got = source_mix.mixed(docs(spark, rows)).collect()
    assert len(got) == len(rows)
    source = {d: s for d, _, s in rows}
    sizes, taken, goal, largest = defaultdict(int), defaultdict(int), {}, defaultdict(int)
    for r in got:
        s = source[r["doc_id"]]
        sizes[s] += r["size"]
        taken[s] += r["taken"]
        goal[s] = r["target"]
        largest[s] = max(largest[s], r["size"])
        assert r["taken"] % max(r["size"], 1) == 0 and r["taken"] <= 2 * r["size"]
    order = sorted(sizes, key=lambda s: (s is None, s or ""))
    assert [goal[s] for s in order] == pytest.approx(source_mix.targets([sizes[s] for s in order]))
    assert all(abs(taken[s] - goal[s]) <= largest[s] for s in order)
    again = source_mix.mixed(docs(spark, rows).repartition(5)).collect()
    assert sorted((r["doc_id"], r["taken"]) for r in got) == sorted((r["doc_id"], r["taken"]) for r in again)
    assert source_mix.mixed(docs(spark, [])).count() == 0


def test_pivot_is_unbiased_and_keeps_words():
    rng = np.random.default_rng(2)
    size, p = rng.integers(1, 60, 40).astype(float), rng.random(40)
    total = np.zeros(40)
    for seed in range(3000):
        out, held = source_mix.pivot(size, p, np.random.default_rng(seed).random(40))
        assert abs((out * size).sum() - (p * size).sum()) < 1e-6 and all(v in (0, 1) or k == held for k, v in enumerate(out))
        total += out
    assert np.abs(total / 3000 - p).max() < 0.05


def test_repeat_by_mix(spark):
    rows = mix_rows()
    out = source_mix.repeat_by_mix(docs(spark, rows))
    count = Counter(r["doc_id"] for r in out.collect())
    want = Counter()
    for r in source_mix.mixed(docs(spark, rows)).collect():
        want[r["doc_id"]] += r["copies"]
    assert out.columns == docs(spark).columns and count == +want


def secrets(text):
    out = {"assign": [], "access": [], "hex": [], "pem": []}
    text = text or ""
    for m in re.finditer(r"""(password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", text, re.I | re.A):
        if len(m[2]) >= 6:
            out["assign"].append(m.span())
    for kind, pattern, least in (("access", "AKIA[A-Z0-9]+", 20), ("hex", "[0-9a-f]+", 24), ("pem", r"-----BEGIN\x20[A-Z\x20]*PRIVATE\x20KEY-----", 1)):
        out[kind] += [m.span() for m in re.finditer(pattern, text) if len(m[0]) >= least]
    return out


def test_secrets_equal_the_patterns(spark):
    texts = [
        "password: token: abcdefgh", "API_KEY = 'abc123=='; apikey=short passwd:\"longenough\"", "é secret=ÿ secret=1234567", "AKIA" + "A" * 16 + " AKIA" + "B" * 15,
        "deadbeef" * 3 + "g" + "0" * 23 + " " + "f" * 500, None, "", "x" * 50_000 + " token=abcdefg", "-----BEGIN RSA PRIVATE KEY----- secret : abcdef", "Token=abcdef" * 4, "ſecret=abcdefgh",
    ]
    rows = [(k, t, "s") for k, t in enumerate(texts)] + [(0, texts[0], "s")]
    got = secret_scan.scan(docs(spark, rows)).collect()
    assert len(got) == len(rows)
    for r in got:
        assert {k: [tuple(s) for s in r[k]] for k in ("assign", "access", "hex", "pem")} == secrets(texts[r["doc_id"]])
    assert secret_scan.scan(docs(spark, [])).count() == 0


def test_trigram_queries():
    assert secret_scan.trigram_query("[0-9a-f]+") is None
    assert secret_scan.trigram_query("abcd") == {frozenset({"abc", "bcd"})}
    assert secret_scan.trigram_query("(abc|xyz)[0-9]+") == {frozenset({"abc"}), frozenset({"xyz"})}
    assert secret_scan.trigram_query("a[bc]+d") is None


def test_search_is_exact(spark):
    rng = np.random.default_rng(3)
    x = np.round(rng.normal(size=(700, 16)), 1)
    x[50:60] = x[40]  # ties
    rows = [(k, v.tolist()) for k, v in enumerate(x)] + [(2000, None), (2001, []), (2002, [0.0] * 16), (2003, [float("nan")] * 16), (2004, [None] * 16), (2005, [float("inf")] + [1.0] * 15), (2020, [1.0, 2.0]), (2040, [3.0, 4.0]), (None, [1.0] * 16)]
    df = spark.createDataFrame([(i, v, 1, 2) for i, v in rows], "vec_id long, embedding array<double>, id long, part int").repartition(4)
    got = defaultdict(list)
    for r in block_ann.nearest(df, F.col("id") % 20 == 0, 5).collect():
        got[r["query_id"]].append((r["rank"], r["vec_id"], r["score"]))
    for q in range(0, 700, 20):
        score = sum(x[q][j] * x[:, j] for j in range(16))
        order = sorted((-s, k) for k, s in enumerate(score.tolist()) if k != q)[:5]
        assert sorted(got[q]) == [(k + 1, i, -s) for k, (s, i) in enumerate(order)]
    assert [i for _, i, _ in sorted(got[2020])] == [2040] and set(got) == {*range(0, 700, 20), 2020, 2040}
    assert block_ann.nearest(df.limit(0), F.col("id") % 20 == 0, 5).count() == 0


def test_search_with_repeated_rows(spark):
    """A repeated query id is one query; repeated candidates count each; lengths don't mix."""
    rows = [(0, [1.0, 0.0]), (0, [1.0, 0.0]), (1, [0.9, 0.1]), (2, [0.5, 0.5]), (2, [0.5, 0.5]), (3, [-1.0, 0.0]), (4, [1.0]), (5, None), (6, [0.0, 0.0])]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<double>").repartition(3)
    found = [(r["query_id"], r["rank"], r["vec_id"]) for r in block_ann.nearest(df, F.col("id") % 20 == 0, 3).collect()]
    assert sorted(found) == [(0, 1, 1), (0, 2, 2), (0, 3, 2)]
    assert [r["vec_id"] for r in sorted(block_ann.nearest(df, F.col("id") == 0, 9, group_rows=2).collect(), key=lambda r: r["rank"])] == [1, 2, 2, 3]
    assert block_ann.nearest(df.limit(0), F.col("id") == 0, 9).count() == 0
