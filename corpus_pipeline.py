"""The training-corpus pipeline: documents in, packed token rows out, every stage written and read again."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from lakecatalog.llm import decontamination, language_id, mixing, packing, simhash
from lakecatalog.llm.common import MADE, drop_staged, read, ship, staged
from lakecatalog.llm.queries import VOCABULARY, domains, language_model

#: The mix is as large as this many times its input, so that documents of the domain that is asked for most stay.
MIX_BUDGET = 1.2


def identify_language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents without a known language go."""
    ship(spark)
    return language_id.accept(docs, language_model(docs))


def drop_near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of near copies stays: five-word shingles, a similarity of 0.8 or more."""
    ship(spark)
    return simhash.keep_one(docs)


def decontaminate(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that hold a benchmark passage go."""
    return decontamination.clean(docs, read(spark, sf_dir, "benchmark"))


def mix_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Each document appears as often as its rate asks for."""
    ship(spark)
    return mixing.mixed_rows(docs, domains(spark, sf_dir), mixing.TARGETS, budget=MIX_BUDGET)


def pack_tokens(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Packed rows of token ids."""
    ship(spark)
    return packing.pack(docs, vocabulary=VOCABULARY)


STAGES = [
    ("language_id", identify_language),
    ("simhash_near_dedup", drop_near_duplicates),
    ("decontamination", decontaminate),
    ("source_mixing", mix_sources),
    ("token_packing", pack_tokens),
]

#: Models and fingerprints are beyond SQL: tests hold each stage against a brute-force version.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every stage's output is written and read again; what a stage staged for itself goes when its output is there."""
    docs = read(spark, sf_dir, "documents")
    for name, stage in STAGES:
        before = len(MADE)
        docs = staged(stage(spark, docs, sf_dir), name)
        drop_staged(spark, since=before, keep=docs)
    return docs
