"""Tests of the graphs that ``w_inputs`` sums up."""

from __future__ import annotations

import re

import duckdb
import pytest
from pyspark.sql import functions as F

from gridspan.sources import graphs
from gridspan.workloads import QUERIES


def test_words_are_exchanged_once_a_chunk(spark, monkeypatch):
    """Each word of each document was a row that a join carried: 15.9 million of them at 0.1 GB."""
    texts = [(k, " ".join(f"{'abcé'[k % 4]}w{chr(97 + (k * m) % 26)}٣ß" for m in range(k % 7)) + ("!x" if k % 5 else "")) for k in range(60)]
    texts += [(60, ""), (61, "123 -- 4"), (62, "ωμέγα ωμέγα ﬁn 名字a"), (63, " the the "), (None, "the")]
    monkeypatch.setattr(graphs, "CHUNK", 64)
    made = []
    real = graphs.materialize
    monkeypatch.setattr(graphs, "materialize", lambda df, name: made.append((name, real(df, name))) or made[-1][1])
    monkeypatch.setattr(graphs, "discard", lambda df: None)
    frame = spark.createDataFrame(texts, "key LONG, text STRING").repartition(3)
    found = [(r["i"], r["j"]) for r in graphs.word_pairs(frame, 100).collect()]
    words = {(k, w) for k, t in texts for w in re.findall(r"[^\W\d_]+", t)}
    rank = {w: 100 + at for at, w in enumerate(sorted({w for _, w in words}, key=str.encode))}
    assert len(found) == len(words) and set(found) == {(k, rank[w]) for k, w in words}
    coded = dict(made)["coded"]
    assert coded.count() > 3
    held = coded.select(F.explode("words"))
    assert held.count() < len(words)


def test_letters_are_those_of_sql(spark, tmp_path):
    """Java's expressions didn't take the letters of newer scripts; here are all characters that a text can hold."""
    points = [c for c in range(1, 0x110000) if not 0xD800 <= c < 0xE000]
    texts = spark.createDataFrame([(k, " ".join(map(chr, points[k : k + 4096]))) for k in range(0, len(points), 4096)], "key LONG, text STRING")
    texts.write.parquet(f"{tmp_path}/texts.parquet")
    want = duckdb.sql(f"SELECT key, count(DISTINCT w) FROM (SELECT key, unnest(regexp_extract_all(text, '\\p{{L}}+')) AS w FROM read_parquet('{tmp_path}/texts.parquet/*.parquet')) GROUP BY key").fetchall()
    assert sorted(map(tuple, graphs.word_pairs(texts, 0).groupBy("i").count().collect())) == sorted(want)


@pytest.fixture
def odd(spark, tmp_path, sf_dir):
    """Null and repeated keys, texts and names."""
    tables = {
        "documents": ([(0, "A b a"), (1, None), (1, "b c"), (1, "c d"), (2, ""), (3, "7")], "doc_id LONG, text STRING, lang STRING, source STRING, n_chars LONG"),
        "pages": ([(0, "http://b/x", 'href="t" href="u" href="t"'), (1, None, 'href="t"'), (2, "http://a/", None), (3, "x", 'href="s"')], "page_id LONG, url STRING, html STRING"),
        "events": ([(5, "x", '{"k": 1}'), (6, None, '{"k": 1}'), (6, "x", "{}"), (6, "y", '{"k": 0}'), (5, "x", '{"k": 1}')], "user_id LONG, event_type STRING, props STRING"),
    }
    for name, (rows, schema) in tables.items():
        width = schema.count(",") + 1
        spark.createDataFrame([r + (None,) * (width - len(r)) for r in rows], schema).write.parquet(f"{tmp_path}/{name}.parquet")
    return str(tmp_path)


@pytest.mark.parametrize("name", ["doc_token", "host_target", "page_links", "page_target", "user_feature"])
def test_odd_rows_give_the_graph_of_sql(spark, odd, name):
    """Null names came first and moved the others; null parts of a feature were left out of its name; rows of a document's number repeated its tokens."""
    con = duckdb.connect()
    for t in ("documents", "pages", "events"):
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM read_parquet('{odd}/{t}.parquet/*.parquet')")
    want = con.execute(f"WITH {graphs.SQL[name]} SELECT i, j FROM entries").fetchall()
    found = [(r["i"], r["j"]) for r in graphs.entries(spark, odd, name).collect()]
    assert sorted(found) == sorted(want)


def test_inputs_are_the_sums_of_all_entries(spark, sf_dir):
    rows = {r["graph"]: tuple(r)[1:] for r in QUERIES["w_inputs"](spark, sf_dir).collect()}
    assert list(rows) == list(graphs.BUILDERS) and sorted(rows) == sorted(g for some in graphs.TOGETHER for g in some)
    for name, found in rows.items():
        e = graphs.entries(spark, sf_dir, name)
        assert found == tuple(e.agg(F.count(F.lit(1)), F.sum("i"), F.sum("j")).first()), name


def test_inputs_without_orders(spark, tmp_path):
    """Sums of no entries are null, as in SQL."""
    spark.createDataFrame([(1, 2), (2, 3)], "l_orderkey LONG, l_partkey LONG").write.parquet(f"{tmp_path}/lineitem.parquet")
    assert tuple(graphs.sums(spark, str(tmp_path), "part_part").first()) == (0, None, None)


def test_pages_are_searched_once(spark, odd):
    """Three graphs read and searched them seven times."""
    links = graphs._links(spark, odd).inputFiles()
    for name in ("host_target", "page_links", "page_target"):
        graphs.sums(spark, odd, name).collect()
    assert links and all("/gridspan/" in f for f in links) and graphs._links(spark, odd).inputFiles() == links
