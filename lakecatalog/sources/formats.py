"""Sources and sinks of other formats, each with an explicit schema: nothing is inferred from data."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql.types import StructType

FORMATS = ("parquet", "orc", "json", "csv")
OPTIONS = {"csv": {"header": "true", "timestampNTZFormat": "yyyy-MM-dd'T'HH:mm:ss.SSSSSS", "escape": '"', "multiLine": "true"}, "json": {"timestampNTZFormat": "yyyy-MM-dd'T'HH:mm:ss.SSSSSS"}}


def write(df: DataFrame, path: str, form: str, *, partition_by: list[str] | None = None, mode: str = "error") -> None:
    out = df.write.format(form).options(**OPTIONS.get(form, {})).mode(mode)
    (out.partitionBy(*partition_by) if partition_by else out).save(path)


def load(spark: SparkSession, path: str, form: str, schema: StructType) -> DataFrame:
    return spark.read.format(form).options(**OPTIONS.get(form, {})).schema(schema).load(path)


def write_bucketed(df: DataFrame, table: str, key: str, buckets: int) -> None:
    """Tables that are bucketed alike join on the key without a shuffle."""
    df.write.bucketBy(buckets, key).sortBy(key).mode("overwrite").saveAsTable(table)
