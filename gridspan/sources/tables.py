"""The given tables, with declared schemas, and edge lists in common formats."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

SCHEMAS = {
    "region": "r_regionkey INT, r_name STRING",
    "nation": "n_nationkey INT, n_name STRING, n_regionkey INT",
    "customer": "c_custkey LONG, c_name STRING, c_nationkey INT, c_acctbal DOUBLE, c_mktsegment STRING",
    "supplier": "s_suppkey LONG, s_name STRING, s_nationkey INT, s_acctbal DOUBLE",
    "part": "p_partkey LONG, p_name STRING, p_brand STRING, p_type STRING, p_size INT, p_retailprice DOUBLE",
    "documents": "doc_id LONG, text STRING, lang STRING, source STRING, n_chars LONG",
    "labels": "doc_id LONG, quality INT, toxic INT",
    "embeddings": "vec_id LONG, embedding ARRAY<FLOAT>, label INT",
    "pages": "page_id LONG, url STRING, html STRING",
    "benchmark": "item_id LONG, text STRING",
    "conversations": "conv_id LONG, turn LONG, role STRING, text STRING",
}
ENTRIES = "i LONG, j LONG, v DOUBLE"
PARTS = "i LONG, part INT"


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """A given table; time stamps of orders, lineitem and events keep the type they are stored with."""
    reader = spark.read
    if name in SCHEMAS:
        reader = reader.schema(SCHEMAS[name])
    return reader.parquet(f"{sf_dir}/{name}.parquet")


def read_edges(spark: SparkSession, path: str, fmt: str = "csv", sep: str = "\t") -> DataFrame:
    """i, j, v from CSV or TSV (two or three columns), JSON lines, ORC, Parquet or plain text; v is 1 where absent."""
    if fmt == "csv":
        raw = spark.read.option("sep", sep).option("comment", "#").schema(ENTRIES).csv(path)
    elif fmt == "text":
        cells = F.split(F.trim("value"), r"\s+")
        raw = spark.read.text(path).where("value rlike '^\\\\s*[0-9]'").select(F.get(cells, 0).cast("long").alias("i"), F.get(cells, 1).cast("long").alias("j"), F.get(cells, 2).cast("double").alias("v"))
    else:
        raw = spark.read.schema(ENTRIES).format(fmt).load(path)
    return raw.select("i", "j", F.coalesce("v", F.lit(1.0)).alias("v"))


def read_coordinate_text(spark: SparkSession, path: str) -> DataFrame:
    """Entries of a coordinate-text matrix file: % comments, a size line, then 1-based triples.

    A header that says ``symmetric`` stores one triangle; the other is added. ``pattern`` files have no values.
    """
    lines = spark.read.text(path)
    head = lines.where("value like '%%MatrixMarket%'").select(F.lower("value").alias("h")).first()
    symmetric = bool(head and "symmetric" in head["h"])
    cells = F.split(F.trim("value"), r"\s+")
    body = lines.where("value not like '\\%%' and trim(value) <> ''").select(cells.alias("c"))
    # the size line has three whole numbers; it is the first line of the body, at the smallest place in the file
    place = F.struct(F.input_file_name(), F.monotonically_increasing_id())
    size = lines.where("value not like '\\%%' and trim(value) <> ''").select("value", place.alias("at")).orderBy("at").limit(1).select("value")
    triples = lines.where("value not like '\\%%' and trim(value) <> ''").exceptAll(size) if size.first() else lines.limit(0)
    entries = triples.select(cells.alias("c")).select((F.get("c", 0).cast("long") - 1).alias("i"), (F.get("c", 1).cast("long") - 1).alias("j"), F.coalesce(F.get("c", 2).cast("double"), F.lit(1.0)).alias("v"))
    del body
    if symmetric:
        entries = entries.unionByName(entries.where("i <> j").select(F.col("j").alias("i"), F.col("i").alias("j"), "v"))
    return entries


def write_coordinate_text(entries: DataFrame, n: int, path: str) -> None:
    """Write entries as coordinate text in one folder: a header file part and sorted triples."""
    spark = entries.sparkSession
    z = entries.count()
    head = spark.createDataFrame([("%%MatrixMarket matrix coordinate real general",), (f"{n} {n} {z}",)], "value STRING").coalesce(1)
    head.write.text(f"{path}/head")
    entries.select(F.concat_ws(" ", F.col("i") + 1, F.col("j") + 1, F.col("v")).alias("value")).write.text(f"{path}/body")
