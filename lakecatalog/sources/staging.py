"""Tables between the rounds of an iteration, in the folder that all executors share."""

from __future__ import annotations

import os
import re
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession

#: Folders that this process has made in the shared folder, in order.
MADE: list[str] = []


def shared_dir(spark: SparkSession) -> str:
    """The session's own; where it names none, a session of one machine gets a fresh one, and a cluster has to name one."""
    found = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not found:
        if not re.fullmatch(r"local(\[.*\])?", spark.sparkContext.master):
            raise ValueError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        spark.sparkContext.setCheckpointDir(f"file://{tempfile.mkdtemp(prefix='lakecatalog-')}")
        found = spark.sparkContext.getCheckpointDir()
    return found.rstrip("/")


def shared_path(spark: SparkSession, label: str) -> str:
    MADE.append(f"{shared_dir(spark)}/catalog-{os.getpid()}/{label}-{uuid.uuid4().hex}")
    return MADE[-1]


def materialised(df: DataFrame, label: str) -> DataFrame:
    """df written once and read again: an iteration's plan stays short, and a lost executor costs one round at most."""
    path = shared_path(df.sparkSession, label)
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def exists(spark: SparkSession, path: str) -> bool:
    """Whether a file or folder is there, on any file system that Spark knows."""
    at = spark._jvm.org.apache.hadoop.fs.Path(path)
    return at.getFileSystem(spark._jsc.hadoopConfiguration()).exists(at)


def drop_materialised(spark: SparkSession, since: int = 0) -> None:
    """Removes what this process has made from its `since`-th folder on; whatever still reads it fails afterwards."""
    for folder in MADE[since:]:
        at = spark._jvm.org.apache.hadoop.fs.Path(folder)
        at.getFileSystem(spark._jsc.hadoopConfiguration()).delete(at, True)
