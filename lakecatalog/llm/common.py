"""What the training-data operators share: staging in the shared folder and batched access from Python workers."""

from __future__ import annotations

import os
import re
import tempfile
import uuid
import zipfile
from collections.abc import Iterator
from pathlib import Path

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: Rows that are turned into Python objects at a time, so that a batch of long texts isn't held twice.
SLICE_ROWS = 256


def shared_dir(spark: SparkSession) -> str:
    """The folder that the driver and all executors share. Where the session names none, a session of one machine gets a
    fresh one; a cluster has to name its own."""
    found = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not found:
        if not re.fullmatch(r"local(\[.*\])?", spark.sparkContext.master):
            raise ValueError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        found = f"file://{tempfile.mkdtemp(prefix='lakecatalog-')}"
        spark.sparkContext.setCheckpointDir(found)
        found = spark.sparkContext.getCheckpointDir()
    return found.rstrip("/")


#: Folders that this process has made in the shared folder, in order.
MADE: list[str] = []


def shared_path(spark: SparkSession, label: str) -> str:
    MADE.append(f"{shared_dir(spark)}/lakecatalog-{os.getpid()}/{label}-{uuid.uuid4().hex}")
    return MADE[-1]


def staged(df: DataFrame, label: str) -> DataFrame:
    """df written once to the shared folder and read again: cuts the lineage and survives lost executors."""
    path = shared_path(df.sparkSession, label)
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def unstaged(df: DataFrame) -> None:
    """Removes the files of one staged table, once what was made of it is staged as well."""
    context = df.sparkSession._jvm.org.apache.hadoop.fs
    for folder in {name.rsplit("/", 1)[0] for name in df.inputFiles()}:
        path = context.Path(folder)
        path.getFileSystem(df.sparkSession._jsc.hadoopConfiguration()).delete(path, True)


def bounded(df: DataFrame, rows: int = 1 << 19) -> DataFrame:
    """df, marked for broadcast if it has at most `rows` rows; for narrow tables that have been staged."""
    return F.broadcast(df) if df.limit(rows + 1).count() <= rows else df


def free_name(name: str, taken: list[str]) -> str:
    """The name, with underscores before it until the table has no such column."""
    while name.lower() in {t.lower() for t in taken}:
        name = f"_{name}"
    return name


def drop_staged(spark: SparkSession, since: int = 0, keep: DataFrame | None = None) -> None:
    """Removes what this process has made in the shared folder from its `since`-th folder on, but for one staged table.
    Call it when the results have been written: whatever still reads the other tables fails afterwards."""
    kept = {name.rsplit("/", 2)[1] for name in keep.inputFiles()} if keep is not None else set()
    for folder in MADE[since:]:
        path = spark._jvm.org.apache.hadoop.fs.Path(folder)
        if path.getName() not in kept:
            path.getFileSystem(spark._jsc.hadoopConfiguration()).delete(path, True)


def slices(batches: Iterator[pa.RecordBatch], rows: int = SLICE_ROWS) -> Iterator[list[list]]:
    """Column lists of at most `rows` rows each, in order."""
    for batch in batches:
        for start in range(0, batch.num_rows, rows):
            part = batch.slice(start, rows)
            yield [part.column(i).to_pylist() for i in range(part.num_columns)]


def record_batch(schema: pa.Schema, columns: list) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array(c, type=f.type) for c, f in zip(columns, schema)], schema=schema)


_SHIPPED: set[str] = set()


#: Rows that go to a Python worker at once, at most: texts are long, and a batch is held by Spark and by the worker.
BATCH_ROWS = 1000


def ship(spark: SparkSession) -> None:
    """Sends this package to the executors' Python workers, once for each application: they need not have it. Also lowers
    the rows of an Arrow batch, if the session has more, since whole texts go through them."""
    context, size = spark.sparkContext, "spark.sql.execution.arrow.maxRecordsPerBatch"
    if not 0 < int(spark.conf.get(size)) <= BATCH_ROWS:
        spark.conf.set(size, str(BATCH_ROWS))
    if context.applicationId in _SHIPPED:
        return
    _SHIPPED.add(context.applicationId)
    top = Path(__file__).resolve().parents[1]
    archive = Path(tempfile.mkdtemp(prefix="lakecatalog-code-")) / "lakecatalog_code.zip"
    with zipfile.ZipFile(archive, "w") as z:
        for p in sorted(top.rglob("*.py")):
            z.write(p, f"{top.name}/{p.relative_to(top)}")
    context.addPyFile(str(archive))


def read(spark: SparkSession, sf_dir: str, table: str) -> DataFrame:
    ship(spark)
    return spark.read.parquet(f"{sf_dir}/{table}.parquet")


def lower_ascii(text: str) -> str:
    """Only A-Z become lower case; everything else stays."""
    return text.encode("utf-8", "surrogatepass").lower().decode("utf-8", "surrogatepass")
