"""The base tables, and the crawl of a file store."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

TABLES = ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "embeddings", "pages", "benchmark", "labels", "conversations")
STRUCTURED = TABLES[:8]


def read(spark: SparkSession, sf_dir: str, table: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{table}.parquet")


def crawl_files(spark: SparkSession, globs: list[str], store: str = "files") -> DataFrame:
    """CR-1: a row for each file, from the listing alone; no content is read."""
    rows = spark.read.format("binaryFile").option("recursiveFileLookup", "true").load(globs)
    form = F.lower(F.regexp_extract("path", r"\.([A-Za-z0-9]+)$", 1))
    return rows.select("path", F.lit(store).alias("store"), F.col("length").alias("bytes"), F.col("modificationTime").alias("modified"), form.alias("format"))


def file_contents(spark: SparkSession, sf_dir: str) -> DataFrame:
    """path, records, checksum of each file of the base tables, from their rows in any order."""
    out = None
    for t in TABLES:
        rows = read(spark, sf_dir, t)
        one = rows.select(F.col("_metadata.file_path").alias("path"), F.xxhash64(*rows.columns).alias("h")).groupBy("path").agg(F.count(F.lit(1)).alias("records"), F.bit_xor("h").alias("checksum"))
        out = one if out is None else out.union(one)
    return out
