"""Schema candidates from record definitions, entity matches, audits, and gaps filled from the neighbourhood."""

from __future__ import annotations

from collections.abc import Iterator
from datetime import datetime

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from lakecatalog.functions.wire import encode, fields

#: A field's type in a definition, and the class under which it is stored: several share one.
WIRE = {"int": "varint", "bigint": "varint", "boolean": "varint", "timestamp_ntz": "varint", "timestamp": "varint", "double": "fixed64", "float": "fixed32", "string": "bytes", "binary": "bytes", "message": "bytes"}


def wire(kind: str) -> str:
    return WIRE.get(kind, "bytes")


def encoded_records(rows: DataFrame, dataset: str, few: int = 16) -> DataFrame:
    """(dataset, record): a few records of a table in wire form, as a scan of a record file finds them."""
    classes = [wire(k) for _, k in rows.dtypes]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            values = [[_plain(v) for v in c.to_pylist()] for c in batch.columns]
            yield pa.RecordBatch.from_arrays([pa.array([encode(list(r), classes) for r in zip(*values)], pa.binary())], names=["record"])

    return rows.limit(few).mapInArrow(run, "record binary").select(F.lit(dataset).alias("dataset"), "record")


def _plain(value):
    return int(value.timestamp() * 10**6) if isinstance(value, datetime) else value


def observed_fields(records: DataFrame) -> DataFrame:
    """(dataset, no, wire): the numbered fields that records (dataset, record) use, read from their bytes; a record that
    can't be read counts for nothing."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            found = set()
            for name, record in zip(*(c.to_pylist() for c in batch.columns)):
                try:
                    found |= {(name, *f) for f in fields(record or b"")}
                except ValueError:
                    continue
            rows = sorted(found)
            yield pa.RecordBatch.from_arrays([pa.array([r[i] for r in rows], t) for i, t in enumerate((pa.string(), pa.int32(), pa.string()))], names=["dataset", "no", "wire"])

    return records.select("dataset", "record").mapInArrow(run, "dataset string, no int, wire string").distinct()


def match_definitions(observed: DataFrame, definitions: DataFrame) -> DataFrame:
    """SM-1, SM-2: (dataset, def_id, score, rank) of every definition that could have made the records.

    A definition goes where a used field is missing or stored otherwise. Observed fields meet definitions on
    (field, class), so only those that share something are looked at.
    """
    used = observed.groupBy("dataset").agg(F.count(F.lit(1)).alias("n_used"))
    size = definitions.groupBy("def_id").agg(F.count(F.lit(1)).alias("n_fields"))
    met = observed.join(definitions.select("def_id", "no", "wire"), ["no", "wire"]).groupBy("dataset", "def_id").agg(F.count(F.lit(1)).alias("hits"))
    full = met.join(used, "dataset").join(size, "def_id").filter("hits = n_used")
    return full.select("dataset", "def_id", F.round(0.7 + 0.3 * F.col("n_used") / F.col("n_fields"), 6).alias("score"))


def log_signal(candidates: DataFrame, log: DataFrame, boost: float) -> DataFrame:
    """SM-4: a usage log (dataset, def_id) that names a definition raises its score."""
    named = log.distinct().withColumn("_named", F.lit(1))
    met = candidates.join(named, ["dataset", "def_id"], "left")
    return met.select("dataset", "def_id", F.round(F.col("score") + F.when(F.col("_named") == 1, boost).otherwise(0.0), 6).alias("score"))


def match_entities(cells: DataFrame, reference: DataFrame, least: float) -> DataFrame:
    """SE-2: columns whose distinct values are ids of a reference set (value, entity)."""
    distinct = cells.filter("value is not null").distinct()
    n = distinct.groupBy("table", "column").agg(F.count(F.lit(1)).alias("n"))
    hit = distinct.join(reference.distinct(), "value").groupBy("table", "column", "entity").agg(F.count(F.lit(1)).alias("n_match"))
    return hit.join(n, ["table", "column"]).withColumn("share", F.round(F.col("n_match") / F.col("n"), 6)).filter(F.col("share") >= least).select("table", "column", "entity", "share")


#: Forms of sensitive content.
SENSITIVE = {"email": r"[A-Za-z0-9._%+-]+@[A-Za-z0-9.-]+\.[A-Za-z]{2,}", "phone": r"\+?[0-9][0-9 ()-]{8,}[0-9]", "secret": r"(AKIA|sk-|ghp_|AIza)[A-Za-z0-9_-]{10,}"}


def audit_sensitive(df: DataFrame, text: str) -> list[Column]:
    """SE-3: a flag for each form; one scan."""
    return [F.col(text).rlike(p).alias(f"has_{k}") for k, p in SENSITIVE.items()]


def comment_phrases(df: DataFrame, key: str, comment: str, stop: set[str]) -> DataFrame:
    """SE-1: (key, phrase): runs of words between stop words and marks, of two words or more. Capitals A-Z are lowered and
    marks go first, so that what is a word's edge doesn't depend on the engine."""
    low = F.translate(comment, "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")
    marked = F.regexp_replace(F.regexp_replace(low, "[^a-z ]", "|"), rf"\b({'|'.join(sorted(stop))})\b", "|")
    return df.select(key, F.explode(F.split(marked, r"\|")).alias("p")).select(key, F.trim(F.regexp_replace("p", " +", " ")).alias("phrase")).filter("phrase like '% %'").distinct()


def fill_gaps(own: Column, *signals: Column) -> tuple[Column, Column]:
    """SE-4: the value and where it is from: its own, else the first signal that has one."""
    value = F.coalesce(own, *signals)
    origin = F.when(own.isNotNull(), "own")
    for i, s in enumerate(signals):
        origin = origin.when(s.isNotNull(), f"signal{i + 1}")
    return value, origin.otherwise("none")


def prod_or_test(path: Column, ttl_days: Column, readers: Column) -> Column:
    """SE-5: test by its path or a short life without readers; production with readers; else unknown."""
    return F.when(path.rlike("(^|/)(test|tmp|exp)(/|$)"), "test").when((ttl_days <= 7) & (readers == 0), "test").when(readers >= 3, "production").otherwise("unknown")


def match_brute(observed: DataFrame, definitions: DataFrame) -> DataFrame:
    """SM-B: the baseline: every dataset against every definition, field by field."""
    sizes = observed.groupBy("dataset").agg(F.count(F.lit(1)).alias("n_used"))
    d = definitions.groupBy("def_id").agg(F.count(F.lit(1)).alias("n_fields"))
    pairs = sizes.crossJoin(F.broadcast(d))
    every = pairs.join(observed, "dataset").join(definitions.select("def_id", "no", "wire", F.lit(1).alias("hit")), ["def_id", "no", "wire"], "left")
    full = every.groupBy("dataset", "def_id").agg(F.count("hit").alias("hits"), F.first("n_used").alias("n_used"), F.first("n_fields").alias("n_fields")).filter("hits = n_used")
    return full.select("dataset", "def_id", F.round(0.7 + 0.3 * F.col("n_used") / F.col("n_fields"), 6).alias("score"))
