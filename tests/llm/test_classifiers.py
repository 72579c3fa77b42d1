"""Held-out accuracy of the learned operators, their defined cases, and the pipeline's stages."""

import zlib

import numpy as np
import pytest
from pyspark.sql import functions as F

import corpus_pipeline
from gridspan.llm import language_id, quality_cnn, toxicity
from gridspan.llm.queries import QUERIES

SF = "/root/testdata/sf0.01"
ODD = [(1, None, "en", 1), (2, "", "en", 0), (3, "12 34", None, 0), (4, "you idiot", "en", 1), (4, "you idiot", "en", 1), (None, "text", "en", 0), (5, "word " * 40_000, "en", 0)]


def odd(spark, rows=ODD):
    return spark.createDataFrame([(*r, "x", 0.5) for r in rows], "doc_id long, text string, lang string, label int, row string, score double")


def held_out(spark, name, label, folds, held):
    truth = {r["doc_id"]: r[label] for r in spark.read.parquet(f"{SF}/{'documents' if label == 'lang' else 'labels'}.parquet").collect()}
    rows = [r for r in QUERIES[name](spark, SF).collect() if r["held_out"] and r["doc_id"] in truth]
    assert all(zlib.crc32(str(r["doc_id"]).encode()) % folds == held for r in rows)
    return [(r, truth[r["doc_id"]]) for r in rows]


def test_toxicity(spark):
    rows = held_out(spark, "op2_toxicity", "toxic", 5, 0)
    assert np.mean([r["predicted"] == t for r, t in rows]) > 0.93
    assert all(0 <= r["score"] <= 1 and r["predicted"] == (r["score"] >= 0.5) for r, _ in rows)


def test_quality(spark):
    rows = held_out(spark, "op10_quality_cnn", "quality", 5, 0)
    assert np.mean([r["predicted"] == t for r, t in rows]) > 0.93
    assert all(r["predicted"] == (r["score"] >= 0.3) for r, _ in rows)


def test_language(spark):
    rows = held_out(spark, "op7_language_id", "lang", 3, 1)
    assert np.mean([r["lang_pred"] == t for r, t in rows]) > 0.95


def test_languages_are_learned_from_all_sampled_texts(spark):
    """Every sampled document reaches the dictionary, with its end as with its start."""
    rows = [(k, f"start{chr(97 + k // 26)}{chr(97 + k % 26)}z " + "filler " * 900 + f"end{chr(97 + k // 26)}{chr(97 + k % 26)}z", "en") for k in range(language_id.SAMPLE_DOCS)]
    content = language_id.learned(spark.createDataFrame(rows, "doc_id long, text string, lang string"), F.lit(True))["en"]
    assert len(content) <= language_id.DICTIONARY_BYTES
    assert all(word.encode() in content for _, text, _ in rows for word in (text.split()[0], text.split()[-1]))


def test_defined_cases(spark):
    model = toxicity.fit(["good day", "you idiot"] * 40, [0, 1] * 40)
    got = toxicity.scored(odd(spark), model).collect()
    assert len(got) == len(ODD) and all(0 <= r["score"] <= 1 for r in got)
    assert toxicity.scored(odd(spark, []), model).count() == 0
    assert toxicity.fit([], []).constant == 0.0 and toxicity.fit(["a"] * 50, [1] * 50).constant == 1.0
    net = quality_cnn.fit(["fine text here", "### %%% $$$"] * 40, [1, 0] * 40)
    got = {r["doc_id"]: r["score"] for r in quality_cnn.scored(odd(spark), net).collect()}
    assert len(got) == 6 and all(0 <= s <= 1 for s in got.values())
    assert quality_cnn.kept(odd(spark), net, 0.0).count() == len(ODD) and quality_cnn.kept(odd(spark), net, 2.0).count() == 0
    assert quality_cnn.fit([], []).constant == 1.0
    content = {"de": b"der die das und nicht " * 50, "en": b"the and of to in " * 50}
    lang = {r["doc_id"]: r for r in language_id.identified(odd(spark), content).collect()}
    assert [lang[k]["lang_pred"] for k in (1, 2, 3)] == ["und"] * 3 and lang[4]["lang_pred"] in content
    assert language_id.identified(odd(spark), {}).where("lang_pred <> 'und'").count() == 0


def test_whole_text_is_read():
    net = quality_cnn.fit(["fine text here " * 20, "fine text " * 5 + "%%% $$$ ### " * 20] * 40, [1, 0] * 40)
    raw = np.frombuffer(("fine text here " * 4000 + "%%% $$$ ### " * 400).encode(), np.uint8)
    clean = np.frombuffer(("fine text here " * 4400).encode(), np.uint8)
    assert net.probability(net.pooled(raw)) < net.probability(net.pooled(clean))


def test_every_byte_and_place_counts(monkeypatch):
    net = quality_cnn.fit(["fine text here", "### %%% $$$"] * 40, [1, 0] * 40)
    raw = np.frombuffer(("fine text here " * 300 + "###" + " text fine" * 300).encode(), np.uint8)
    whole = net.pooled(raw)
    monkeypatch.setattr(quality_cnn, "AT_ONCE", 2 * quality_cnn.STEP)
    assert (net.pooled(raw) == whole).all() and len(whole) == -(-(len(raw) - quality_cnn.WINDOW + 1) // quality_cnn.STEP)
    # bytes that no learning text holds add nothing, whatever they are; capitals and digits are bytes of their own
    strange = [net.pooled(np.frombuffer(t.encode(), np.uint8)).max(axis=0) for t in ("\u6f22\u5b57" * 20, "\u043f\u0440" * 20, "QWZ0" * 20)]
    assert all(np.array_equal(s, np.maximum(net.bias, 0)) for s in strange)


def test_isotonic_steps_rise():
    rng = np.random.default_rng(1)
    x = rng.random(300)
    xs, ys = toxicity.isotonic(x, (rng.random(300) < x).astype(float))
    assert (np.diff(ys) >= 0).all() and (np.diff(xs) >= 0).all() and 0 < ys.min() and ys.max() < 1


@pytest.fixture(scope="module")
def stages(spark):
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    out = [docs]
    for name, stage in corpus_pipeline.STAGES:
        out.append(corpus_pipeline.materialize(stage(spark, out[-1], SF), f"test-{name}"))
    return out


def test_pipeline_stages(spark, stages):
    docs, good, exact, near, mixed, packed = stages
    assert all(s.columns == docs.columns for s in (good, exact, near, mixed))
    assert docs.count() > good.count() > exact.count() > near.count() > 0
    bad = {r["doc_id"] for r in spark.read.parquet(f"{SF}/labels.parquet").where("quality = 1").collect()}
    lost = bad - {r["doc_id"] for r in good.select("doc_id").collect()}
    assert len(lost) <= 0.02 * len(bad)
    squeezed = exact.selectExpr("regexp_replace(coalesce(text, ''), '[\\\\x20\\\\x09-\\\\x0D]+', '') AS t")
    assert squeezed.distinct().count() == exact.count()
    assert mixed.join(near, "doc_id", "left_anti").count() == 0
    assert packed.groupBy("sequence_id").sum("length").where("`sum(length)` > 4096").count() == 0


def test_stages_on_empty_and_odd_rows(spark):
    some = spark.createDataFrame([(1, None, None, None, None), (2, "", "en", "a", 0), (3, "one two three", "en", "a", 13), (3, "one two three", "en", "a", 13)], "doc_id long, text string, lang string, source string, n_chars long")
    for docs in (some, some.limit(0)):
        frame = docs
        for _, stage in corpus_pipeline.STAGES:
            frame = stage(spark, frame, SF)
        assert frame.count() >= 0
