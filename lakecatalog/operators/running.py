"""Running the catalog: status records, due rows, catch-up, garbage, recovery. Clocks are arguments, never the wall's."""

from __future__ import annotations

from collections.abc import Callable
from datetime import datetime

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F


def keep_generations(status: DataFrame, g: int) -> DataFrame:
    """ST-1: the newest g records of each (row, module); tasks drop what can't be among them before the exchange."""
    w = Window.partitionBy("row_key", "module").orderBy(F.desc("ts"), F.desc("event_id"))
    return status.withColumn("generation", F.row_number().over(w)).filter(F.col("generation") <= g)


def module_health(status: DataFrame) -> DataFrame:
    """ST-2: runs, rows and shares of success by module; rows are counted once through an aggregate of their own."""
    rows = status.groupBy("module", "row_key").agg(F.count(F.lit(1)).alias("runs"), F.count(F.when(F.col("ok"), 1)).alias("good"))
    return rows.groupBy("module").agg(F.sum("runs").alias("n_runs"), F.count(F.lit(1)).alias("n_rows"), F.count(F.when(F.col("good") > 0, 1)).alias("n_done"), F.round(F.sum("good") / F.sum("runs"), 6).alias("ok_share"))


def top_error(status: DataFrame) -> DataFrame:
    """ST-2: the most common code of failures by module, the least code of equal ones."""
    n = status.filter("not ok").groupBy("module", "code").agg(F.count(F.lit(1)).alias("n"))
    best = F.max(F.struct(F.col("n"), (-F.col("code")).alias("c"))).alias("b")
    return n.groupBy("module").agg(best).select("module", (-F.col("b.c")).alias("code"), F.col("b.n").alias("n"))


def first_error(status: DataFrame) -> DataFrame:
    first = F.min(F.struct("ts", "event_id", "code")).alias("f")
    return status.filter("not ok").groupBy("row_key", "module").agg(first).select("row_key", "module", "f.ts", "f.code")


def error_deterministic(status: DataFrame) -> DataFrame:
    """ST-2: whether a row fails a module always with one code."""
    return status.filter("not ok").groupBy("row_key", "module").agg(F.count(F.lit(1)).alias("n_failed"), (F.min("code") == F.max("code")).alias("deterministic"))


def latest_success(status: DataFrame, modules: list[str]) -> DataFrame:
    return status.groupBy("row_key").agg(*(F.max(F.when(F.col("ok") & (F.col("module") == m), F.col("ts"))).alias(m) for m in modules))


def due(rows: DataFrame, status: DataFrame, module: str, deps: list[str], *, now: Column | None = None, window: str | None = None) -> DataFrame:
    """ST-3 to ST-5: rows that a module should look at: all it depends on have succeeded, one of them after the module
    itself did, and the module's own work is not within the freshness window."""
    met = rows.join(latest_success(status, [module, *deps]), "row_key", "left")
    ready = F.lit(True)
    for d in deps:
        ready = ready & F.col(d).isNotNull()
    newer = F.col(module).isNull()
    for d in deps:
        newer = newer | (F.col(d) > F.col(module))
    out = met.filter(ready & newer)
    if window is not None:
        out = out.filter(F.col(module).isNull() | (F.col(module) < now - F.expr(f"interval {window}")))
    return out


def effective_writes(batch: DataFrame, base: DataFrame, key: str) -> DataFrame:
    """ST-6: the rows of a batch whose content differs from what is stored; equal ones wake no other module."""
    content = lambda df: F.md5(F.to_json(F.struct(*(c for c in sorted(df.columns) if c != key))))
    stored = base.select(key, content(base).alias("_old"))
    return batch.withColumn("_new", content(batch)).join(stored, key, "left").filter("_old is null or _old <> _new").select(batch.columns)


def retryable(status: DataFrame, most: int) -> DataFrame:
    """ST-7: rows that failed since their last success, but at most `most` times."""
    last = status.groupBy("row_key", "module").agg(F.max(F.when(F.col("ok"), F.struct("ts", "event_id"))).alias("good"))
    met = status.filter("not ok").join(last, ["row_key", "module"]).filter("good is null or struct(ts, event_id) > good")
    return met.groupBy("row_key", "module").agg(F.count(F.lit(1)).alias("n_failed")).filter(F.col("n_failed") <= most)


def queue_days(rows: DataFrame, *, day: str, order: str, budget: int) -> DataFrame:
    """The day on which each row's turn comes when `budget` rows a day are taken by arrival.

    A rank over all rows would need one task; it is the rank within a day plus the rows of earlier days, a window over
    the days alone.
    """
    per_day = rows.groupBy(day).agg(F.count(F.lit(1)).alias("_n"))
    before = per_day.withColumn("_before", F.sum("_n").over(Window.partitionBy(F.lit(0)).orderBy(day)) - F.col("_n"))
    ranked = rows.withColumn("_r", F.row_number().over(Window.partitionBy(day).orderBy(order))).join(before.select(day, "_before"), day)
    return ranked.withColumn("done_day", F.ceil((F.col("_r") + F.col("_before")) / budget).cast("int")).drop("_r", "_before")


def two_queues(rows: DataFrame, important: Column, *, day: str, order: str, head: int, all_: int) -> DataFrame:
    """SC-2: one instance takes important rows only, one takes everything; a row is done when either has come to it."""
    everything = queue_days(rows, day=day, order=order, budget=all_)
    first = queue_days(rows.filter(important), day=day, order=order, budget=head).select(order, F.col("done_day").alias("_head_day"))
    return everything.join(first, order, "left").withColumn("done_day", F.least("done_day", "_head_day")).drop("_head_day")


def coverage(done: DataFrame, important: Column, days: list[int]) -> DataFrame:
    """SC-A: share of important rows, and of all, that are done after each of the days."""
    total = done.agg(F.count(F.lit(1)).alias("n"), F.count(F.when(important, 1)).alias("n_head"), *(x for d in days for x in (F.count(F.when(F.col("done_day") <= d, 1)).alias(f"a{d}"), F.count(F.when(important & (F.col("done_day") <= d), 1)).alias(f"h{d}"))))
    rows = F.array(*(F.struct(F.lit(d).alias("day"), F.round(F.col(f"h{d}") / F.col("n_head"), 6).alias("head_share"), F.round(F.col(f"a{d}") / F.col("n"), 6).alias("share")) for d in days))
    return total.select(F.explode(rows).alias("r")).select("r.*")


# --- garbage ------------------------------------------------------------------------------------------------------


def gc_predicate(cat: DataFrame, linked_until: Column) -> DataFrame:
    """GC-1, GC-6: removable: deleted, and what its provenance says has been taken in (or there is none)."""
    return cat.withColumn("removable", F.col("deleted") & (F.col("last_prov").isNull() | (F.col("last_prov") <= linked_until)))


def gc_phase1(cat: DataFrame, now: Column) -> DataFrame:
    """GC-2: marks what is removable now."""
    return cat.withColumn("tombstone_at", F.when(F.col("removable"), F.coalesce("tombstone_at", now)))


def gc_phase2(cat: DataFrame, now: Column, wait: str = "24 hours") -> DataFrame:
    """GC-2: what was marked long enough ago goes if it is still removable; other marks are lifted or stay."""
    ripe = F.col("tombstone_at").isNotNull() & (F.col("tombstone_at") <= now - F.expr(f"interval {wait}"))
    action = F.when(ripe & F.col("removable"), "delete").when(F.col("tombstone_at").isNotNull() & ~F.col("removable"), "unmark").when(F.col("tombstone_at").isNotNull(), "wait").otherwise("keep")
    return cat.withColumn("action", action)


def visible(cat: DataFrame) -> DataFrame:
    """GC-3: what other modules may see."""
    return cat.filter(F.col("tombstone_at").isNull())


def age_rule(cat: DataFrame, now: Column, days: int) -> DataFrame:
    """GC-4: the baseline that lost provenance: everything untouched for `days`."""
    return cat.filter(F.col("touched") < now - F.expr(f"interval {days} days"))


def conditional_write(base: DataFrame, batch: DataFrame, key: str) -> DataFrame:
    """GC-5: updates only of rows that are there; each one reads."""
    return batch.join(base.select(key), key, "left_semi")


#: How a rule removes: hours after which rows go and from which they are hidden, which rows, whether writes look first.
POLICIES = {
    "two phases": (48, 24, "removable and not again", False),
    "two phases, slow module": (48, 24, "removable and not again", False),
    "one phase": (24, None, "removable", False),
    "age": (0, None, "old", False),
    "conditional": (24, None, "removable", True),
}


def gc_replay(rows: DataFrame, writes: dict[str, Column], horizon: int = 72) -> DataFrame:
    """GC-A1: a replay of each rule against modules that write meanwhile; every figure is counted, none is assumed.

    rows: removable, again (written anew within the waiting time), old, cents. writes: for each policy an array of
    structs (starts, ends), in hours: a module reads its rows when it starts, if it can see them, and writes them when
    it ends. A write of a row that is gone leaves a dangling one. One pass over the rows.
    """
    def outcome(name: str, gone_at: int, hidden_at: int | None, which: str, looks: bool) -> Column:
        gone = F.when(F.expr(which), F.lit(gone_at))
        hidden = F.when(F.col("removable"), F.lit(hidden_at).cast("int"))
        seen = F.filter(writes[name], lambda w: (gone.isNull() | (w["starts"] < gone)) & (hidden.isNull() | (w["starts"] < hidden)))
        made = F.filter(seen, lambda w: gone.isNull() | (w["ends"] < gone)) if looks else seen
        dangling = F.exists(made, lambda w: gone.isNotNull() & (w["ends"] > gone))
        wrong = gone.isNotNull() & (~F.col("removable") | F.col("again"))
        kept = F.when(F.col("removable"), F.col("cents") * F.coalesce(gone, F.lit(horizon))).otherwise(0)
        reads = F.size(seen) if looks else F.lit(0)
        return F.struct(F.lit(name).alias("policy"), gone.isNotNull().alias("gone"), wrong.alias("wrong"), F.coalesce(dangling, F.lit(False)).alias("dangling"), reads.cast("long").alias("reads"), kept.cast("long").alias("kept"))

    outcomes = [outcome(name, *rule) for name, rule in POLICIES.items()]
    each = rows.select(F.explode(F.array(*outcomes)).alias("o")).select("o.*")
    n = lambda c: F.count(F.when(F.col(c), 1)).alias(f"n_{c}")
    return each.groupBy("policy").agg(n("gone"), n("wrong"), n("dangling"), F.sum("reads").alias("n_reads"), F.sum("kept").alias("cent_hours_kept"))


# --- recovery -----------------------------------------------------------------------------------------------------


def rolling_snapshots(cat: DataFrame, created: str, days: list[str]) -> DataFrame:
    """RC-1: the rows of each kept day's snapshot."""
    stamps = F.array(*(F.lit(d).cast("timestamp_ntz") for d in days))
    return cat.withColumn("_day", F.explode(stamps)).filter(F.col(created) <= F.col("_day")).withColumn("snapshot", F.date_format("_day", "yyyy-MM-dd")).drop("_day")


def self_check(cat: DataFrame, copy: DataFrame, key: str) -> DataFrame:
    """RC-4: rows lost, added and changed between two states, by their hashes."""
    content = lambda df: F.xxhash64(*(c for c in sorted(df.columns) if c != key))
    a, b = cat.select(key, content(cat).alias("a")), copy.select(key, content(copy).alias("b"))
    met = a.join(b, key, "full")
    return met.agg(F.count(F.when(F.col("b").isNull(), 1)).alias("n_lost"), F.count(F.when(F.col("a").isNull(), 1)).alias("n_added"), F.count(F.when(F.col("a") != F.col("b"), 1)).alias("n_changed"))


def recover(damaged: DataFrame, snapshot: DataFrame, key: str) -> DataFrame:
    """RC-5: what is missing comes from the snapshot."""
    lost = snapshot.join(damaged.select(key), key, "left_anti")
    return damaged.withColumn("origin", F.lit("live")).unionByName(lost.withColumn("origin", F.lit("snapshot")))


def late_by_batch(rows: DataFrame, batch: str, ts: str, delay: str) -> DataFrame:
    """SS-4: (batch, n, n_late): rows older than the newest of all batches before, less the delay. The running maximum goes
    over the batches, one row each."""
    top = rows.groupBy(batch).agg(F.max(ts).alias("_top"))
    before = F.max("_top").over(Window.partitionBy(F.lit(0)).orderBy(batch).rowsBetween(Window.unboundedPreceding, -1))
    marks = top.select(batch, (before - F.expr(f"interval {delay}")).alias("_mark"))
    return rows.join(marks, batch).groupBy(batch).agg(F.count(F.lit(1)).alias("n"), F.count(F.when(F.col(ts) < F.col("_mark"), 1)).alias("n_late"))


# --- modules ------------------------------------------------------------------------------------------------------

Analyzer = Callable[[DataFrame], DataFrame]


class Modules:
    """SC-1: registered analyzers, each a pure DataFrame -> DataFrame with the modules that it depends on. They may run
    in any order and be offline for a while; runs are repeated until nothing is due."""

    def __init__(self):
        self.analyzers: dict[str, tuple[Analyzer, list[str]]] = {}

    def register(self, name: str, deps: list[str] | None = None):
        def add(f: Analyzer) -> Analyzer:
            self.analyzers[name] = (f, deps or [])
            return f

        return add

    def run(self, name: str, cat: DataFrame, done: set[str]) -> tuple[DataFrame, bool]:
        """(catalog, ran): a module whose dependencies are not done leaves the catalog as it is."""
        f, deps = self.analyzers[name]
        return (f(cat), True) if set(deps) <= done else (cat, False)

    def settle(self, cat: DataFrame, order: list[str]) -> DataFrame:
        done: set[str] = set()
        while len(done) < len(self.analyzers):
            before = len(done)
            for name in order:
                if name not in done:
                    cat, ran = self.run(name, cat, done)
                    done |= {name} if ran else set()
            if len(done) == before:
                raise ValueError(f"modules wait for each other: {sorted(set(self.analyzers) - done)}")
        return cat


# --- job runs and replicas ----------------------------------------------------------------------------------------

JOB_RUN = "job string, started timestamp, ended timestamp, ok boolean"


def append_run(spark: SparkSession, table: str, job: str, started: datetime, ended: datetime, ok: bool) -> None:
    """ST-8: one row for each run of a job that has no rows of its own; written last, so a crash before it means a redo."""
    spark.createDataFrame([(job, started, ended, ok)], JOB_RUN).write.mode("append").parquet(table)


def last_success(spark: SparkSession, table: str, job: str) -> datetime | None:
    """When the job's last good run began: what is newer has yet to be linked. One value comes to the driver."""
    runs = spark.read.schema(JOB_RUN).parquet(table)
    return runs.filter(F.col("ok") & (F.col("job") == job)).agg(F.max("started")).first()[0]


def replicate(primary: DataFrame, replica: DataFrame | None, key: str, ts: str, late: str | None = None) -> DataFrame:
    """FT-3: what the replica has yet to take: versions (key, ts) that it doesn't have, those included that share its
    newest time or came late. With `late`, versions older than its newest by more than that interval are taken as had,
    which spares the look at old ones."""
    if replica is None:
        return primary
    if late is not None:
        newest = replica.agg(F.max(ts).alias("_newest"))
        recent = F.col("_newest").isNull() | (F.col(ts) >= F.col("_newest") - F.expr(f"interval {late}"))
        primary = primary.crossJoin(F.broadcast(newest)).filter(recent).drop("_newest")
    return primary.join(replica.select(key, ts), [key, ts], "left_anti")


def last_successes(runs: DataFrame) -> DataFrame:
    """ST-8: (job, started, n_failed): each job's last good start, and how often it has failed since."""
    good = runs.filter("ok").groupBy("job").agg(F.max("started").alias("last_good"))
    failed = (~F.col("ok")) & (F.col("last_good").isNull() | (F.col("started") > F.col("last_good")))
    return runs.join(good, "job", "left").groupBy("job").agg(F.max("last_good").alias("last_good"), F.count(F.when(failed, 1)).alias("n_failed"))


def replica_lag(primary: DataFrame, replica: DataFrame, ts: str) -> DataFrame:
    a, b = primary.agg(F.max(ts).alias("primary")), replica.agg(F.max(ts).alias("replica"))
    return a.crossJoin(F.broadcast(b)).select("primary", "replica", (F.unix_micros(F.col("primary").cast("timestamp")) - F.unix_micros(F.col("replica").cast("timestamp"))).alias("lag_us"))
