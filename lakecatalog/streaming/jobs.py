"""The catalog's continuous parts as Structured Streaming. Each has a batch twin that gives the same rows.

Functions take a frame and work on streams and tables alike where Spark lets them; what only a stream has (watermarks,
state, sinks) stands apart.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator
from datetime import timedelta

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StatefulProcessor, StatefulProcessorHandle, StreamingQuery
from pyspark.sql.types import StructType

from lakecatalog.operators import provenance as pv
from lakecatalog.sources.staging import exists


def timed(log: DataFrame, ts: str = "ts", late: str | None = "10 minutes") -> DataFrame:
    """The log with a zoned time in UTC and, for a stream, a watermark."""
    out = log.withColumn(ts, F.col(ts).cast("timestamp"))
    return out.withWatermark(ts, late) if out.isStreaming and late else out


def tumbling(log: DataFrame, width: str = "1 hour", late: str = "10 minutes") -> DataFrame:
    """SS-1: events of each type by window."""
    out = timed(log, late=late).groupBy(F.window("ts", width).alias("w"), "event_type").agg(F.count(F.lit(1)).alias("n"))
    return out.select(F.col("w.start").alias("start"), "event_type", "n")


def sliding(log: DataFrame, width: str = "2 hours", step: str = "1 hour", late: str = "10 minutes") -> DataFrame:
    """SS-2: events of each user by sliding window."""
    out = timed(log, late=late).groupBy(F.window("ts", width, step).alias("w"), "user_id").agg(F.count(F.lit(1)).alias("n"))
    return out.select(F.col("w.start").alias("start"), "user_id", "n")


def sessions(log: DataFrame, gap: str = "30 minutes", late: str = "10 minutes") -> DataFrame:
    """SS-3: runs of a user's events with no gap longer than this."""
    out = timed(log, late=late).groupBy(F.session_window("ts", gap).alias("w"), "user_id").agg(F.count(F.lit(1)).alias("n"))
    return out.select("user_id", F.col("w.start").alias("start"), F.col("w.end").alias("end"), "n")


def deduplicated(log: DataFrame, key: str = "event_id", late: str = "10 minutes") -> DataFrame:
    """SS-5: each record once: on a stream within the watermark, on a table at all."""
    out = timed(log, late=late)
    return out.dropDuplicatesWithinWatermark([key]) if out.isStreaming else out.dropDuplicates([key])


def reads_after_writes(writes: DataFrame, reads: DataFrame, within: str = "1 hour") -> DataFrame:
    """SS-9: (write_job, read_job) on one dataset with the read at most `within` after the write."""
    w = timed(writes).select(F.col("job").alias("write_job"), F.col("dataset").alias("wd"), F.col("ts").alias("wt"))
    r = timed(reads).select(F.col("job").alias("read_job"), F.col("dataset").alias("rd"), F.col("ts").alias("rt"))
    return w.join(r, F.expr(f"wd = rd and rt >= wt and rt <= wt + interval {within}")).select("write_job", "read_job")


def file_stream(spark: SparkSession, folder: str, schema: StructType, files_per_batch: int = 1) -> DataFrame:
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", files_per_batch).parquet(folder)


def keep_links(log: DataFrame, table: str, checkpoint: str) -> StreamingQuery:
    """SS-6: links of each batch beside those of others, one folder for each batch id: a batch that runs again replaces
    its own, and reading merges them (PV-1)."""

    def write(batch: DataFrame, number: int) -> None:
        pv.links(batch).write.mode("overwrite").parquet(f"{table}/batch={number}")

    return log.writeStream.foreachBatch(write).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def read_links(spark: SparkSession, table: str) -> DataFrame:
    parts = spark.read.parquet(table).drop("batch")
    return parts.groupBy("job", "dataset", "mode").agg(F.min("first_ts").alias("first_ts"), F.max("last_ts").alias("last_ts"), F.sum("n").alias("n"))


def register_push(pushed: DataFrame, table: str, checkpoint: str) -> StreamingQuery:
    """CR-10: datasets registered as they are created, the first sight of each. What is known stands in the table, not in
    the stream's state, which would keep every path for ever; a batch that runs again replaces its own rows."""

    def write(batch: DataFrame, number: int) -> None:
        spark, first = batch.sparkSession, timed(batch).dropDuplicates(["path"])
        if exists(spark, table):
            known = spark.read.parquet(table).filter(F.col("batch") != number).select("path")
            first = first.join(known, "path", "left_anti")
        first.write.mode("overwrite").parquet(f"{table}/batch={number}")

    return pushed.writeStream.foreachBatch(write).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def alert_stream(metrics: DataFrame, rules: DataFrame) -> DataFrame:
    """SS-8: rows beyond a rule's bounds (metric, low, high); rules are a small table."""
    return metrics.join(F.broadcast(rules), "metric").filter((F.col("value") < F.col("low")) | (F.col("value") > F.col("high")))


class Gate(StatefulProcessor):
    """SS-7: says once for each success of all dependencies that a row is due; forgets a row after a day without news."""

    def __init__(self, deps: list[str], module: str, expire: bool):
        self.deps, self.module, self.expire = deps, module, expire

    def init(self, handle: StatefulProcessorHandle) -> None:
        self.handle = handle
        self.last = handle.getMapState("last", "module string", "ts timestamp")

    def handleInputRows(self, key, rows: Iterator[pd.DataFrame], timers) -> Iterator[pd.DataFrame]:
        due = False
        for part in rows:
            for r in part.sort_values("ts").itertuples():
                if r.ok and (not self.last.containsKey((r.module,)) or self.last.getValue((r.module,))[0] < r.ts):
                    self.last.updateValue((r.module,), (r.ts,))
        known = {d: self.last.getValue((d,))[0] for d in self.deps if self.last.containsKey((d,))}
        if len(known) == len(self.deps):
            own = self.last.getValue((self.module,))[0] if self.last.containsKey((self.module,)) else None
            due = own is None or any(t > own for t in known.values())
        if self.expire:
            for t in list(self.handle.listTimers()):
                self.handle.deleteTimer(t)
            self.handle.registerTimer(timers.getCurrentProcessingTimeInMs() + int(timedelta(days=1).total_seconds() * 1000))
        yield pd.DataFrame({"row_key": [key[0]], "due": [due]})

    def handleExpiredTimer(self, key, timers, expired) -> Iterator[pd.DataFrame]:
        self.last.clear()
        yield pd.DataFrame({"row_key": [], "due": []})

    def close(self) -> None:
        pass


def gate_stream(status: DataFrame, deps: list[str], module: str, expire: bool = True) -> DataFrame:
    """The stream twin of `running.due`: after each batch, every row that it touched and whether it is due.

    Without `expire` no timers are set, so that a run over what is there ends.
    """
    return status.groupBy("row_key").transformWithStateInPandas(statefulProcessor=Gate(deps, module, expire), outputStructType="row_key long, due boolean", outputMode="Update", timeMode="processingTime" if expire else "none")


def drain(df: DataFrame, name: str, mode: str = "append", each: Callable[[StreamingQuery], None] | None = None) -> DataFrame:
    """Runs a stream over all that is there into a memory table (for tests and small reports)."""
    q = df.writeStream.format("memory").queryName(name).outputMode(mode).trigger(availableNow=True).start()
    q.awaitTermination()
    if each:
        each(q)
    return df.sparkSession.table(name)
