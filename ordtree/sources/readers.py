"""Readers and writers around the stores: markup files, splittable XML, node tables clustered for joins."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ordtree.sources.markup import parse_markup


def read_markup_files(spark: SparkSession, path: str) -> DataFrame:
    """Node rows of a folder of markup files, one document each; a document's number is a hash of its path."""
    files = spark.read.format("binaryFile").load(path).select(F.xxhash64("path").alias("doc"), F.decode("content", "UTF-8").alias("text"))
    return parse_markup(files, "doc", "text")


def read_markup_records(spark: SparkSession, path: str, tag: str) -> DataFrame:
    """Node rows of large markup files, one document for each element ``tag``; a file is split among tasks at its end tags.

    Elements of this tag don't nest. Documents are numbered in the order of the files' text,
    with gaps. What stands between the elements, and elements without an end tag, are left out.
    """
    close = f"</{tag}>"
    pieces = spark.read.option("lineSep", close).text(path).select(F.monotonically_increasing_id().alias("doc"), "value")
    begins = rf"(?s)\A.*?(<{tag}[\s>/].*)\z"
    # The last piece of a file has no end tag behind it; it holds no whole element.
    records = pieces.where(F.col("value").rlike(begins)).select("doc", F.concat(F.regexp_extract("value", begins, 1), F.lit(close)).alias("text"))
    return parse_markup(records, "doc", "text")


def write_nodes(nodes: DataFrame, path: str, order: list[str], buckets: int = 64) -> None:
    """Node rows in folders by document bucket, sorted within files, so scans prune by document and order."""
    bucket = F.pmod(F.xxhash64("doc"), F.lit(buckets)).cast("int")
    rows = nodes.withColumn("doc_bucket", bucket).repartitionByRange("doc_bucket", *order).sortWithinPartitions("doc_bucket", *order)
    rows.write.partitionBy("doc_bucket").parquet(path)


def write_bucketed(nodes: DataFrame, table: str, order: list[str], buckets: int = 64) -> None:
    """A table bucketed and sorted by document: joins and aggregates by document need no shuffle then."""
    nodes.write.bucketBy(buckets, "doc").sortBy("doc", *order).saveAsTable(table)
