"""The inverted index: token, section, path, position. Positions let a partial path match in order at linear size."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def section(rows: DataFrame, name: str, path: str, parts: Column) -> DataFrame:
    """Postings of one section: the parts of each row with their positions from 1."""
    at = rows.select(F.col(path).alias("path"), F.posexplode(parts).alias("i", "token")).filter("token <> ''")
    return at.select(F.lower("token").alias("token"), F.lit(name).alias("section"), "path", (F.col("i") + 1).alias("pos"))


def build_index(*sections: DataFrame) -> DataFrame:
    """SR-1: all sections in one table; a part that a row has twice in one place counts once."""
    out = sections[0]
    for s in sections[1:]:
        out = out.union(s)
    return out.distinct()


def write_index(index: DataFrame, table: str, buckets: int, path: str | None = None) -> None:
    """Bucketed by token, sorted within: a query's atoms read only their buckets, and phrases join without a shuffle.

    Rows are dealt by token before, so that each bucket is one file.
    """
    out = index.repartition(buckets, "token").write.bucketBy(buckets, "token").sortBy("token", "section")
    (out.option("path", path) if path else out).saveAsTable(table)


def ngram_index(rows: DataFrame, path: str, parts: Column) -> DataFrame:
    """SR-5: the baseline: every run of consecutive parts as one token: s(s+1)/2 for each row."""
    n = F.size(parts)
    runs = F.flatten(F.transform(F.sequence(F.lit(1), n), lambda i: F.transform(F.sequence(F.lit(1), n - i + 1), lambda k: F.array_join(F.slice(parts, i, k), "/"))))
    return rows.filter(n > 0).select(F.explode(runs).alias("token"), F.col(path).alias("path")).distinct()
