"""The corpus pipeline: five operators of the subpackage ``llm`` in a row over documents.

Each stage takes (spark, docs, sf_dir), works on all rows that the one before has kept, and gives
rows of documents; the last gives packed pieces. Stages are written as Parquet to the shared
folder and read again, so a lost executor repeats one stage at most.

1. quality: documents whose quality score is below the threshold go.
2. exact_dedup: of equal texts, the longest original stays.
3. near_dedup: of documents linked by shingle similarity, the one of smallest doc_id stays.
4. source_mix: documents are repeated or left out so that sources meet their target weights.
5. packing: texts are tokenised and packed in windows.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from gridspan.llm import exact_dedup, ngram_join, packing, quality_cnn, source_mix
from gridspan.llm.common import documents, materialize
from gridspan.llm.queries import QUALITY_LEAST, quality_network


def quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return quality_cnn.kept(docs, quality_network(spark, docs, sf_dir), QUALITY_LEAST)


def exact(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return exact_dedup.drop_copies(docs)


def near(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return ngram_join.one_per_component(docs)


def mix(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return source_mix.repeat_by_mix(docs)


def pack(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return packing.packed(docs)


STAGES = [("quality", quality), ("exact_dedup", exact), ("near_dedup", near), ("source_mix", mix), ("packing", pack)]

#: Learned scores and random rounding have no SQL; tests hold the stages against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over documents."""
    docs = documents(spark, sf_dir)
    for name, stage in STAGES[:-1]:
        docs = materialize(stage(spark, docs, sf_dir), f"stage-{name}")
    return STAGES[-1][1](spark, docs, sf_dir)
