"""The registered queries of this subpackage and, where SQL can express them, their SQL."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import block_ann, exact_dedup, language_id, ngram_join, packing, quality_cnn, secret_scan, source_mix, suffix_repeats, toxicity
from .common import documents, in_training, is_held_out


def op1_ngram_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    return ngram_join.joined(documents(spark, sf_dir))


def op1_ngram_links(spark: SparkSession, sf_dir: str) -> DataFrame:
    return ngram_join.link_counts(documents(spark, sf_dir))


def op2_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs, labels = documents(spark, sf_dir), spark.read.parquet(f"{sf_dir}/labels.parquet")
    model = toxicity.fit(*toxicity.sample(docs, labels, "toxic", in_training("doc_id", 5, 0), toxicity.SAMPLE_DOCS))
    return toxicity.scored(docs, model).select("doc_id", is_held_out("doc_id", 5, 0).alias("held_out"), "score", (F.col("score") >= 0.5).cast("int").alias("predicted"))


def op3_exact_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return exact_dedup.exact_groups(documents(spark, sf_dir)).select("doc_id", "keep_id", "group_size", "kept", F.col("digest").alias("text_sha256"))


def op4_source_mix(spark: SparkSession, sf_dir: str) -> DataFrame:
    return source_mix.mixed(documents(spark, sf_dir)).select("doc_id", "size", "source_size", "target", "taken")


def op5_secret_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    base, more = [[r.kind for r in rules] for rules in (secret_scan.BASE_RULES, secret_scan.MORE_RULES)]
    found = secret_scan.scan(documents(spark, sf_dir))
    return found.select(
        "doc_id", *[F.size(k).cast("long").alias(f"n_{k}") for k in base], F.sha2(secret_scan.listing(base), 256).alias("base_sha256"), secret_scan.listing(base + more).alias("spans")
    )


def op6_block_ann(spark: SparkSession, sf_dir: str) -> DataFrame:
    return block_ann.nearest(spark.read.parquet(f"{sf_dir}/embeddings.parquet"), F.col("id") % 20 == 0, 20)


def op7_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = documents(spark, sf_dir)
    content = language_id.learned(docs, in_training("doc_id", 3, 1))
    return language_id.identified(docs, content).select("doc_id", is_held_out("doc_id", 3, 1).alias("held_out"), "lang_pred", "score", "rejected")


def op8_suffix_repeats(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = suffix_repeats.removed(documents(spark, sf_dir))
    return found.select("doc_id", "n_bytes", "n_removed", F.size("spans").cast("long").alias("n_spans"), F.sha2("kept", 256).alias("kept_sha256"), F.size("passages").cast("long").alias("n_passages"))


def op9_window_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packing.packed(documents(spark, sf_dir))


def op10_quality_cnn(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = documents(spark, sf_dir)
    net = quality_network(spark, docs, sf_dir)
    return quality_cnn.scored(docs, net).select("doc_id", is_held_out("doc_id", 5, 0).alias("held_out"), "score", (F.col("score") >= QUALITY_LEAST).cast("int").alias("predicted"))


#: Least probability of a document that is kept.
QUALITY_LEAST = 0.3


def quality_network(spark: SparkSession, docs: DataFrame, sf_dir: str) -> quality_cnn.Network:
    labels = spark.read.parquet(f"{sf_dir}/labels.parquet")
    return quality_cnn.fit(*toxicity.sample(docs, labels, "quality", in_training("doc_id", 5, 0), quality_cnn.SAMPLE_DOCS))


QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    f.__name__: f
    for f in (
        op1_ngram_join,
        op1_ngram_links,
        op2_toxicity,
        op3_exact_dedup,
        op4_source_mix,
        op5_secret_scan,
        op6_block_ann,
        op7_language_id,
        op8_suffix_repeats,
        op9_window_packing,
        op10_quality_cnn,
    )
}

ORACLE_SQL: dict[str, str] = {
    "op1_ngram_join": r"""
WITH RECURSIVE d AS (
  SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') AS w
  FROM documents),
s AS MATERIALIZED (
  SELECT DISTINCT doc_id, unnest(CASE WHEN len(w) >= 5 THEN list_transform(range(1, len(w) - 3), lambda k: array_to_string(w[k:k + 4], ' '))
                                      WHEN len(w) > 0 THEN [array_to_string(w, ' ')] ELSE [] END) AS g
  FROM d),
n AS MATERIALIZED (SELECT doc_id, count(*) AS n FROM s GROUP BY doc_id),
p AS MATERIALIZED (SELECT a.doc_id AS u, b.doc_id AS v, count(*) AS i FROM s a JOIN s b ON a.g = b.g AND a.doc_id < b.doc_id GROUP BY a.doc_id, b.doc_id),
e AS MATERIALIZED (SELECT u, v FROM p JOIN n x ON x.doc_id = u JOIN n y ON y.doc_id = v WHERE 100 * i >= 80 * (x.n + y.n - i)),
b AS MATERIALIZED (SELECT u, v FROM e UNION ALL SELECT v, u FROM e),
r(doc_id, c) AS (SELECT doc_id, doc_id FROM documents UNION SELECT b.v, r.c FROM r JOIN b ON b.u = r.doc_id)
SELECT doc_id, coalesce(max(n.n), 0) AS n_shingles, min(c) AS component_id FROM r LEFT JOIN n USING (doc_id) GROUP BY doc_id
""",
    "op1_ngram_links": r"""
WITH d AS (
  SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') AS w
  FROM documents),
s AS MATERIALIZED (
  SELECT DISTINCT doc_id, unnest(CASE WHEN len(w) >= 5 THEN list_transform(range(1, len(w) - 3), lambda k: array_to_string(w[k:k + 4], ' '))
                                      WHEN len(w) > 0 THEN [array_to_string(w, ' ')] ELSE [] END) AS g
  FROM d),
h AS MATERIALIZED (SELECT doc_id, count(*) AS n, md5(string_agg(g, chr(10) ORDER BY g)) AS h FROM s GROUP BY doc_id),
c AS MATERIALIZED (SELECT doc_id, n, min(doc_id) OVER (PARTITION BY h) AS class_id FROM h),
t AS MATERIALIZED (SELECT doc_id, g, n FROM s JOIN c USING (doc_id) WHERE doc_id = class_id),
p AS MATERIALIZED (SELECT a.doc_id AS u, b.doc_id AS v, a.n AS x, b.n AS y, count(*) AS i FROM t a JOIN t b ON a.g = b.g AND a.doc_id <> b.doc_id GROUP BY ALL),
e AS (SELECT u, count(*) AS n_links FROM p WHERE 100 * i >= 80 * (x + y - i) GROUP BY u)
SELECT doc_id, coalesce(c.n, 0) AS n_shingles, coalesce(class_id, doc_id) AS class_id, coalesce(n_links, 0) AS n_links
FROM documents LEFT JOIN c USING (doc_id) LEFT JOIN e ON u = class_id
""",
    "op3_exact_dedup": r"""
WITH t AS (
  SELECT doc_id, coalesce(length(text), 0) AS n_points,
         sha256(regexp_replace(coalesce(text, ''), '[\x20\x09-\x0D]+', '', 'g')) AS text_sha256
  FROM documents),
r AS (
  SELECT *, first_value(doc_id) OVER (PARTITION BY text_sha256 ORDER BY n_points DESC, doc_id) AS keep_id,
         count(*) OVER (PARTITION BY text_sha256) AS group_size
  FROM t)
SELECT doc_id, keep_id, group_size, doc_id = keep_id AS kept, text_sha256 FROM r
""",
    "op5_secret_scan": r"""
WITH d AS (SELECT doc_id, coalesce(text, '') AS t FROM documents),
p AS (
  SELECT doc_id, t, kind, ord, pattern, measured, least
  FROM d, (VALUES
    ('assign', 0, '([Pp][Aa][Ss][Ss][Ww][Oo][Rr][Dd]|[Pp][Aa][Ss][Ss][Ww][Dd]|[Ss][Ee][Cc][Rr][Ee][Tt]|[Tt][Oo][Kk][Ee][Nn]|[Aa][Pp][Ii]_?[Kk][Ee][Yy])["'']?\x20*[:=]\x20*["'']?([A-Za-z0-9+/_.=-]+)', 2, 6),
    ('access', 1, 'AKIA[A-Z0-9]+', 0, 20),
    ('hex', 2, '[0-9a-f]+', 0, 24)) AS rules(kind, ord, pattern, measured, least)),
m AS (
  SELECT doc_id, kind, ord, least,
         CASE kind WHEN 'assign' THEN regexp_extract_all(t, '([Pp][Aa][Ss][Ss][Ww][Oo][Rr][Dd]|[Pp][Aa][Ss][Ss][Ww][Dd]|[Ss][Ee][Cc][Rr][Ee][Tt]|[Tt][Oo][Kk][Ee][Nn]|[Aa][Pp][Ii]_?[Kk][Ee][Yy])["'']?\x20*[:=]\x20*["'']?([A-Za-z0-9+/_.=-]+)', 0)
                   WHEN 'access' THEN regexp_extract_all(t, 'AKIA[A-Z0-9]+', 0)
                   ELSE regexp_extract_all(t, '[0-9a-f]+', 0) END AS hits,
         CASE kind WHEN 'assign' THEN regexp_extract_all(t, '([Pp][Aa][Ss][Ss][Ww][Oo][Rr][Dd]|[Pp][Aa][Ss][Ss][Ww][Dd]|[Ss][Ee][Cc][Rr][Ee][Tt]|[Tt][Oo][Kk][Ee][Nn]|[Aa][Pp][Ii]_?[Kk][Ee][Yy])["'']?\x20*[:=]\x20*["'']?([A-Za-z0-9+/_.=-]+)', 2)
                   WHEN 'access' THEN regexp_extract_all(t, 'AKIA[A-Z0-9]+', 0)
                   ELSE regexp_extract_all(t, '[0-9a-f]+', 0) END AS parts,
         CASE kind WHEN 'assign' THEN string_split_regex(t, '([Pp][Aa][Ss][Ss][Ww][Oo][Rr][Dd]|[Pp][Aa][Ss][Ss][Ww][Dd]|[Ss][Ee][Cc][Rr][Ee][Tt]|[Tt][Oo][Kk][Ee][Nn]|[Aa][Pp][Ii]_?[Kk][Ee][Yy])["'']?\x20*[:=]\x20*["'']?([A-Za-z0-9+/_.=-]+)')
                   WHEN 'access' THEN string_split_regex(t, 'AKIA[A-Z0-9]+')
                   ELSE string_split_regex(t, '[0-9a-f]+') END AS gaps
  FROM p),
x AS (
  SELECT doc_id, kind, ord, least, unnest(range(1, len(hits) + 1)) AS k, hits, parts, gaps FROM m),
y AS (
  SELECT doc_id, kind, ord, length(parts[k]) >= least AS counts, length(hits[k]) AS len,
         sum(length(gaps[k])) OVER w + coalesce(sum(length(hits[k])) OVER (PARTITION BY doc_id, kind ORDER BY k ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS start
  FROM x WINDOW w AS (PARTITION BY doc_id, kind ORDER BY k)),
s AS (
  SELECT doc_id, kind, ord, CAST(start AS BIGINT) AS a, CAST(start + len AS BIGINT) AS b FROM y WHERE counts
  UNION ALL
  SELECT doc_id, 'pem', 3, strpos(t, regexp_extract(t, '-----BEGIN\x20[A-Z\x20]*PRIVATE\x20KEY-----')) - 1,
         strpos(t, regexp_extract(t, '-----BEGIN\x20[A-Z\x20]*PRIVATE\x20KEY-----')) - 1 + length(regexp_extract(t, '-----BEGIN\x20[A-Z\x20]*PRIVATE\x20KEY-----'))
  FROM d WHERE regexp_matches(t, '-----BEGIN\x20[A-Z\x20]*PRIVATE\x20KEY-----')),
g AS (
  SELECT doc_id, count(*) FILTER (kind = 'assign') AS n_assign, count(*) FILTER (kind = 'access') AS n_access,
         count(*) FILTER (kind = 'hex') AS n_hex,
         string_agg(kind || ':' || a || ':' || b, ',' ORDER BY a, ord) FILTER (ord < 3) AS base,
         string_agg(kind || ':' || a || ':' || b, ',' ORDER BY a, ord) AS spans
  FROM s GROUP BY doc_id)
SELECT d.doc_id, coalesce(n_assign, 0) AS n_assign, coalesce(n_access, 0) AS n_access, coalesce(n_hex, 0) AS n_hex,
       sha256(coalesce(base, '')) AS base_sha256, coalesce(spans, '') AS spans
FROM d LEFT JOIN g USING (doc_id)
""",
    "op6_block_ann": """
WITH v AS (
  SELECT vec_id, CAST(embedding AS DOUBLE[]) AS e FROM embeddings
  WHERE vec_id IS NOT NULL AND embedding IS NOT NULL AND len(embedding) > 0
    AND len(list_filter(embedding, lambda x: x IS NULL OR NOT isfinite(x))) = 0
    AND len(list_filter(embedding, lambda x: x <> 0)) > 0),
s AS (
  SELECT q.vec_id AS query_id, c.vec_id, list_dot_product(q.e, c.e) AS score
  FROM v q JOIN v c ON q.vec_id <> c.vec_id AND len(q.e) = len(c.e) WHERE q.vec_id % 20 = 0),
r AS (SELECT *, row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id) AS rank FROM s)
SELECT query_id, CAST(rank AS INTEGER) AS rank, vec_id, score FROM r WHERE rank <= 20
""",
}
