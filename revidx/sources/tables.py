"""The given tables, and text in other formats."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

NAMES = ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "embeddings", "pages", "benchmark", "labels", "conversations")


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def all_views(spark: SparkSession, sf_dir: str) -> None:
    """Register every given table as a temporary view."""
    for name in NAMES:
        table(spark, sf_dir, name).createOrReplaceTempView(name)


def strip_html(html: Column) -> Column:
    """Text of a page: scripts, styles and comments go with what is in them, tags become blanks."""
    html = F.regexp_replace(html, r"(?is)<script\b.*?</script\s*>|<style\b.*?</style\s*>|<!--.*?-->", " ")
    return F.regexp_replace(html, r"<[^>]*>", " ")


def read_versions(spark: SparkSession, path: str, fmt: str = "parquet", schema: str = "doc_id bigint, vkey string, vtime timestamp, text string", **options) -> DataFrame:
    """A dump of versions in parquet, csv, json or orc, with a fixed schema."""
    return spark.read.format(fmt).schema(schema).options(**options).load(path)


def read_revision_folder(spark: SparkSession, path: str) -> DataFrame:
    """Files named <document>/<version>.txt -> (doc_id, vkey, vtime, text)."""
    files = spark.read.format("binaryFile").option("pathGlobFilter", "*.txt").option("recursiveFileLookup", "true").load(path)
    parts = F.split("path", "/")
    return files.select(
        F.xxhash64(F.element_at(parts, -2)).alias("doc_id"), F.regexp_replace(F.element_at(parts, -1), r"\.txt$", "").alias("vkey"),
        F.col("modificationTime").alias("vtime"), F.decode("content", "UTF-8").alias("text"),
    )
