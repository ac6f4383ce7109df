"""Queries over status, scheduling, garbage and recovery."""

from __future__ import annotations

import json

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from lakecatalog.operators import running as rn
from lakecatalog.operators.sandbox import sandbox
from lakecatalog.plans.registry import query
from lakecatalog.sources import views
from lakecatalog.sources.staging import materialised
from lakecatalog.sources.tables import read


def ntz(text: str):
    return F.lit(text).cast("timestamp_ntz")


@query("ST-1", views=("status",), sql="SELECT row_key, module, ok, code, ts, row_number() OVER (PARTITION BY row_key, module ORDER BY ts DESC, event_id DESC) AS generation FROM status QUALIFY generation <= 3")
def status_generations(spark: SparkSession, sf: str) -> DataFrame:
    return rn.keep_generations(views.status_log(spark, sf), 3).drop("event_id")


@query("ST-2", views=("status",), sql="SELECT module, count(*) AS n_runs, count(DISTINCT row_key) AS n_rows, count(DISTINCT row_key) FILTER (ok) AS n_done, round(count(*) FILTER (ok) / count(*), 6) AS ok_share FROM status GROUP BY 1")
def module_health(spark: SparkSession, sf: str) -> DataFrame:
    return rn.module_health(views.status_log(spark, sf))


@query("ST-2", views=("status",), sql="SELECT module, code, count(*) AS n FROM status WHERE NOT ok GROUP BY 1, 2 QUALIFY row_number() OVER (PARTITION BY module ORDER BY count(*) DESC, code) = 1")
def top_error(spark: SparkSession, sf: str) -> DataFrame:
    return rn.top_error(views.status_log(spark, sf))


@query("ST-2", views=("status",), sql="SELECT row_key, module, ts, code FROM status WHERE NOT ok QUALIFY row_number() OVER (PARTITION BY row_key, module ORDER BY ts, event_id) = 1")
def first_error(spark: SparkSession, sf: str) -> DataFrame:
    return rn.first_error(views.status_log(spark, sf))


@query("ST-2", views=("status",), sql="SELECT row_key, module, count(*) AS n_failed, count(DISTINCT code) = 1 AS deterministic FROM status WHERE NOT ok GROUP BY 1, 2")
def error_deterministic(spark: SparkSession, sf: str) -> DataFrame:
    return rn.error_deterministic(views.status_log(spark, sf))


LATEST = "ls AS (SELECT row_key, max(ts) FILTER (ok AND module = 'm0') AS m0, max(ts) FILTER (ok AND module = 'm1') AS m1, max(ts) FILTER (ok AND module = 'm2') AS m2 FROM status WHERE ts < TIMESTAMP '2024-01-12' GROUP BY 1), rw AS (SELECT DISTINCT row_key FROM status)"


def _rows(spark: SparkSession, sf: str) -> tuple[DataFrame, DataFrame]:
    status = views.status_log(spark, sf)
    return status.select("row_key").distinct(), status.filter(F.col("ts") < ntz("2024-01-12"))


@query("ST-3", "SS-7", views=("status",), sql=f"WITH {LATEST} SELECT row_key FROM ls WHERE m0 IS NOT NULL AND m1 IS NOT NULL AND (m2 IS NULL OR m0 > m2 OR m1 > m2)")
def due_rows(spark: SparkSession, sf: str) -> DataFrame:
    rows, status = _rows(spark, sf)
    return rn.due(rows, status, "m2", ["m0", "m1"]).select("row_key")


@query("ST-4", views=("status",), sql=f"WITH {LATEST} SELECT row_key, m0, m1 FROM ls WHERE m0 > m1")
def due_rows_reprocess(spark: SparkSession, sf: str) -> DataFrame:
    rows, status = _rows(spark, sf)
    return rn.due(rows, status, "m1", ["m0"]).filter("m1 is not null").select("row_key", "m0", "m1")


@query("ST-5", views=("status",), sql=f"WITH {LATEST} SELECT row_key FROM ls WHERE m0 IS NOT NULL AND (m1 IS NULL OR (m0 > m1 AND m1 < TIMESTAMP '2024-01-12' - INTERVAL 2 DAY))")
def due_rows_fresh(spark: SparkSession, sf: str) -> DataFrame:
    rows, status = _rows(spark, sf)
    return rn.due(rows, status, "m1", ["m0"], now=ntz("2024-01-12"), window="2 days").select("row_key")


@query("ST-6", sql="SELECT o_orderkey, o_orderstatus FROM (SELECT o_orderkey, CASE WHEN o_orderkey % 5 = 0 THEN 'X' ELSE o_orderstatus END AS o_orderstatus FROM orders WHERE o_orderkey % 2 = 0) WHERE o_orderstatus = 'X'")
def effective_writes(spark: SparkSession, sf: str) -> DataFrame:
    base = read(spark, sf, "orders").select("o_orderkey", "o_orderstatus")
    batch = base.filter("o_orderkey % 2 = 0").withColumn("o_orderstatus", F.when(F.col("o_orderkey") % 5 == 0, "X").otherwise(F.col("o_orderstatus")))
    return rn.effective_writes(batch, base, "o_orderkey")


@query("ST-7", views=("status",), sql="""
WITH g AS (SELECT row_key, module, max((ts, event_id)) FILTER (ok) AS good FROM status GROUP BY 1, 2)
SELECT s.row_key, s.module, count(*) AS n_failed FROM status s JOIN g ON s.row_key = g.row_key AND s.module = g.module WHERE NOT ok AND (good IS NULL OR (ts, event_id) > good) GROUP BY 1, 2 HAVING count(*) <= 2""")
def retry_rows(spark: SparkSession, sf: str) -> DataFrame:
    return rn.retryable(views.status_log(spark, sf), 2)


QUEUE = """q AS (SELECT dataset AS path, min(day) AS day, min(owner) % 10 = 0 AS head FROM ord GROUP BY 1),
one AS (SELECT path, head, ceil(row_number() OVER (ORDER BY day, path) / 1000.0)::INT AS done_day FROM q),
ev AS (SELECT path, head, ceil(row_number() OVER (ORDER BY day, path) / 700.0)::INT AS done_day FROM q), hd AS (SELECT path, ceil(row_number() OVER (ORDER BY day, path) / 300.0)::INT AS d FROM q WHERE head),
two AS (SELECT ev.path, head, least(done_day, coalesce(d, done_day)) AS done_day FROM ev LEFT JOIN hd ON ev.path = hd.path)"""


def _influx(spark: SparkSession, sf: str) -> DataFrame:
    return views.order_datasets(spark, sf).select("path", "day", (F.col("owner") % 10 == 0).alias("head"))


def _two(rows: DataFrame) -> DataFrame:
    return rn.two_queues(rows, F.col("head"), day="day", order="path", head=300, all_=700)


@query("SC-2", "W9", views=("ord",), sql=f"WITH {QUEUE} SELECT path, done_day FROM two")
def catchup_two_queues(spark: SparkSession, sf: str) -> DataFrame:
    return _two(_influx(spark, sf)).select("path", "done_day")


@query("SC-B", "W9", views=("ord",), sql=f"WITH {QUEUE} SELECT path, done_day FROM one")
def catchup_single_queue(spark: SparkSession, sf: str) -> DataFrame:
    return rn.queue_days(_influx(spark, sf), day="day", order="path", budget=1000).select("path", "done_day")


@query("SC-A", "W9", views=("ord",), sql=f"""WITH {QUEUE}, d AS (SELECT unnest([1, 2, 4, 8]) AS day), a AS (SELECT 'single' AS plan, * FROM one UNION ALL SELECT 'two', * FROM two)
SELECT plan, day, round(count(*) FILTER (head AND done_day <= day) / count(*) FILTER (head), 6) AS head_share, round(count(*) FILTER (done_day <= day) / count(*), 6) AS share FROM a, d GROUP BY 1, 2""")
def catchup_coverage(spark: SparkSession, sf: str) -> DataFrame:
    rows = _influx(spark, sf)
    plans = {"single": rn.queue_days(rows, day="day", order="path", budget=1000), "two": _two(rows)}
    out = None
    for name, df in plans.items():
        one = rn.coverage(df, F.col("head"), [1, 2, 4, 8]).select(F.lit(name).alias("plan"), "*")
        out = one if out is None else out.union(one)
    return out


@query("SC-3", views=("status",), sql="SELECT module, strftime(ts, '%Y-%m-%d') AS day, count(*) AS n_rows, round(date_diff('second', min(ts), max(ts)) / 3600.0, 3) AS hours, date_diff('second', min(ts), max(ts)) > 23 * 3600 AS overrun FROM status GROUP BY 1, 2")
def overruns(spark: SparkSession, sf: str) -> DataFrame:
    """A module's first to last record of a day, and whether it took longer than 23 hours."""
    seconds = lambda c: F.unix_seconds(F.date_trunc("second", c).cast("timestamp"))
    one = views.status_log(spark, sf).groupBy("module", F.date_format("ts", "yyyy-MM-dd").alias("day")).agg(F.count(F.lit(1)).alias("n_rows"), F.min("ts").alias("a"), F.max("ts").alias("b"))
    took = seconds("b") - seconds("a")
    return one.select("module", "day", "n_rows", F.round(took / 3600.0, 3).alias("hours"), (took > 23 * 3600).alias("overrun"))


@query("SC-4", views=("ord",), sql="SELECT dc, count(*) AS n, round(sum(bytes), 2) AS bytes FROM ord GROUP BY 1")
def work_by_dc(spark: SparkSession, sf: str) -> DataFrame:
    return views.order_files(spark, sf).groupBy("dc").agg(F.count(F.lit(1)).alias("n"), F.round(F.sum("bytes"), 2).alias("bytes"))


@query("FT-1", sql="SELECT event_id, CASE WHEN event_id % 50 <> 0 THEN json_extract_string(props, '$.k')::INT END AS k, CASE WHEN event_id % 50 = 0 THEN 'unreadable' END AS error FROM events")
def safe_parse(spark: SparkSession, sf: str) -> DataFrame:
    events = read(spark, sf, "events").select("event_id", F.when(F.col("event_id") % 50 == 0, '{"k": ').otherwise(F.col("props")).alias("props"))
    k = F.from_json("props", "k int", {"mode": "PERMISSIVE"})["k"]
    return events.select("event_id", k.alias("k"), F.when(k.isNull(), "unreadable").alias("error"))


GC = "gc AS (SELECT path, deleted, last_prov, created, deleted AND (last_prov IS NULL OR last_prov <= TIMESTAMP '2000-01-01') AS removable FROM ord)"


def _removable(spark: SparkSession, sf: str) -> DataFrame:
    return rn.gc_predicate(views.order_files(spark, sf), ntz("2000-01-01"))


@query("GC-1", "GC-6", views=("ord",), sql=f"WITH {GC} SELECT path FROM gc WHERE removable")
def gc_predicate(spark: SparkSession, sf: str) -> DataFrame:
    return _removable(spark, sf).filter("removable").select("path")


def _marked(spark: SparkSession, sf: str) -> DataFrame:
    fresh = _removable(spark, sf).withColumn("tombstone_at", F.lit(None).cast("timestamp_ntz"))
    return rn.gc_phase1(fresh, ntz("2000-01-02"))


@query("GC-2", views=("ord",), sql=f"WITH {GC} SELECT path, CASE WHEN removable THEN TIMESTAMP '2000-01-02' END AS tombstone_at FROM gc")
def gc_tombstones(spark: SparkSession, sf: str) -> DataFrame:
    return _marked(spark, sf).select("path", "tombstone_at")


@query("GC-2", views=("ord",), sql=f"WITH {GC} SELECT path, CASE WHEN NOT removable THEN 'keep' WHEN split_part(path, '-', -1)::BIGINT % 7 = 0 THEN 'unmark' ELSE 'delete' END AS action FROM gc")
def gc_second_phase(spark: SparkSession, sf: str) -> DataFrame:
    """A day later; every seventh marked dataset has meanwhile been written again."""
    later = _marked(spark, sf).withColumn("removable", F.col("removable") & (F.col("shard") % 7 != 0))
    return rn.gc_phase2(later, ntz("2000-01-03")).select("path", "action")


@query("GC-3", views=("ord",), sql=f"WITH {GC} SELECT path FROM gc WHERE NOT removable")
def gc_visible_rows(spark: SparkSession, sf: str) -> DataFrame:
    return rn.visible(_marked(spark, sf)).select("path")


@query("GC-4", views=("ord",), sql="SELECT path FROM ord WHERE created <= TIMESTAMP '2000-01-01' AND greatest(created, coalesce(CASE WHEN last_prov <= TIMESTAMP '2000-01-01' THEN last_prov END, created)) < TIMESTAMP '2000-01-01' - INTERVAL 7 DAY")
def gc_age_rule(spark: SparkSession, sf: str) -> DataFrame:
    return rn.age_rule(_touched(spark, sf), ntz("2000-01-01"), 7).select("path")


def _touched(spark: SparkSession, sf: str) -> DataFrame:
    now = ntz("2000-01-01")
    rows = _removable(spark, sf).filter(F.col("created") <= now)
    return rows.withColumn("touched", F.greatest("created", F.coalesce(F.when(F.col("last_prov") <= now, F.col("last_prov")), F.col("created"))))


@query("GC-5", views=("ord",), sql=f"WITH {GC} SELECT path FROM gc WHERE NOT removable AND last_prov > TIMESTAMP '2000-01-01'")
def gc_conditional(spark: SparkSession, sf: str) -> DataFrame:
    rows = _removable(spark, sf)
    return rn.conditional_write(rows.filter("not removable"), rows.filter(F.col("last_prov") > ntz("2000-01-01")).select("path"), "path")


@query("GC-A1", "W10", views=("ord",), sql="""
WITH x AS (SELECT shard, deleted AND (last_prov IS NULL OR last_prov <= TIMESTAMP '2000-01-01') AS removable, shard % 7 = 0 AS again, floor(bytes * 100 + 0.5)::BIGINT AS cents,
  created <= TIMESTAMP '2000-01-01' AND greatest(created, coalesce(CASE WHEN last_prov <= TIMESTAMP '2000-01-01' THEN last_prov END, created)) < TIMESTAMP '2000-01-01' - INTERVAL 7 DAY AS old FROM ord),
m AS (SELECT * FROM (VALUES (4, -2, 10, false), (5, 23, 44, false), (3, 26, 46, false), (11, 20, 53, true)) t(k, starts, ends, slow)),
p AS (SELECT * FROM (VALUES ('two phases', 48, 24, 'waits', false, false), ('two phases, slow module', 48, 24, 'waits', false, true), ('one phase', 24, NULL, 'at once', false, false), ('age', 0, NULL, 'age', false, false), ('conditional', 24, NULL, 'at once', true, false)) t(policy, goes, hides, rule, looks, slow)),
r AS (SELECT p.policy, p.looks, p.slow, x.*, CASE WHEN CASE rule WHEN 'waits' THEN removable AND NOT again WHEN 'at once' THEN removable ELSE old END THEN p.goes END AS gone, CASE WHEN removable THEN p.hides END AS hidden FROM p, x),
w AS (SELECT r.policy, r.shard, r.looks, r.gone, m.ends FROM r JOIN m ON r.shard % m.k = 0 AND (r.slow OR NOT m.slow) WHERE (gone IS NULL OR starts < gone) AND (hidden IS NULL OR starts < hidden)),
d AS (SELECT policy, count(DISTINCT CASE WHEN ends > gone AND NOT looks THEN shard END) AS n_dangling, count(*) FILTER (looks) AS n_reads FROM w GROUP BY 1)
SELECT r.policy, count(gone) AS n_gone, count(*) FILTER (gone IS NOT NULL AND (NOT removable OR again)) AS n_wrong, any_value(coalesce(d.n_dangling, 0))::BIGINT AS n_dangling, any_value(coalesce(d.n_reads, 0))::BIGINT AS n_reads,
  sum(CASE WHEN removable THEN cents * coalesce(gone, 72) ELSE 0 END)::BIGINT AS cent_hours_kept FROM r LEFT JOIN d ON r.policy = d.policy GROUP BY 1""")
def gc_comparison(spark: SparkSession, sf: str) -> DataFrame:
    """A replay of each rule against modules that write meanwhile: what it removes, removes wrongly, leaves dangling, reads,
    and for how long it keeps what could go."""
    now = ntz("2000-01-01")
    touched = F.greatest("created", F.coalesce(F.when(F.col("last_prov") <= now, F.col("last_prov")), F.col("created")))
    old = F.coalesce((F.col("created") <= now) & (touched < now - F.expr("interval 7 days")), F.lit(False))
    rows = _removable(spark, sf).select("shard", "removable", (F.col("shard") % 7 == 0).alias("again"), old.alias("old"), F.floor(F.col("bytes") * 100 + 0.5).alias("cents"))
    writes = {name: views.order_writes(F.col("shard"), slow="slow" in name) for name in rn.POLICIES}
    return rn.gc_replay(rows, writes)


@query("RC-1", views=("ord",), sql="SELECT s AS snapshot, count(*) AS n FROM ord, (SELECT unnest(['1999-12-30', '1999-12-31', '2000-01-01']) AS s) WHERE created <= s::TIMESTAMP GROUP BY 1")
def rolling_snapshots(spark: SparkSession, sf: str) -> DataFrame:
    return rn.rolling_snapshots(views.order_files(spark, sf), "created", ["1999-12-30", "1999-12-31", "2000-01-01"]).groupBy("snapshot").agg(F.count(F.lit(1)).alias("n"))


@query("RC-2", sql="SELECT doc_id, source, n_chars FROM documents SEMI JOIN labels ON documents.doc_id = labels.doc_id")
def high_value_snapshot(spark: SparkSession, sf: str) -> DataFrame:
    return read(spark, sf, "documents").join(read(spark, sf, "labels"), "doc_id", "left_semi").select("doc_id", "source", "n_chars")


@query("RC-3", views=("ord",), sql="SELECT path, owner, team, created FROM ord")
def profile_replica(spark: SparkSession, sf: str) -> DataFrame:
    return views.order_files(spark, sf).select("path", "owner", "team", "created")


DAMAGED = "dm AS (SELECT o_orderkey, CASE WHEN o_orderkey % 13 = 0 THEN 'X' ELSE o_orderstatus END AS o_orderstatus FROM orders WHERE o_orderkey % 11 <> 0)"


def _damaged(spark: SparkSession, sf: str) -> tuple[DataFrame, DataFrame]:
    whole = read(spark, sf, "orders").select("o_orderkey", "o_orderstatus")
    return whole, whole.filter("o_orderkey % 11 <> 0").withColumn("o_orderstatus", F.when(F.col("o_orderkey") % 13 == 0, "X").otherwise(F.col("o_orderstatus")))


@query("RC-4", sql=f"WITH {DAMAGED} SELECT count(*) FILTER (d.o_orderkey IS NULL) AS n_lost, 0::BIGINT AS n_added, count(*) FILTER (d.o_orderstatus <> o.o_orderstatus) AS n_changed FROM orders o LEFT JOIN dm d ON o.o_orderkey = d.o_orderkey")
def catalog_self_check(spark: SparkSession, sf: str) -> DataFrame:
    return rn.self_check(*_damaged(spark, sf), "o_orderkey")


@query("RC-5", sql=f"WITH {DAMAGED} SELECT o_orderkey, o_orderstatus, 'live' AS origin FROM dm UNION ALL SELECT o_orderkey, o_orderstatus, 'snapshot' FROM orders WHERE o_orderkey % 11 = 0")
def recover_rows(spark: SparkSession, sf: str) -> DataFrame:
    whole, damaged = _damaged(spark, sf)
    return rn.recover(damaged, whole, "o_orderkey")


@query("FT-3", sql="SELECT o_orderkey, o_orderdate FROM orders WHERE NOT (o_orderdate < TIMESTAMP '2000-06-01' AND o_orderkey % 17 <> 0)")
def replica_catch_up(spark: SparkSession, sf: str) -> DataFrame:
    """What an asynchronous replica that stopped in the middle of 2000, and had missed some rows, has yet to take."""
    orders = read(spark, sf, "orders").select("o_orderkey", "o_orderdate")
    return rn.replicate(orders, orders.filter((F.col("o_orderdate") < ntz("2000-06-01")) & (F.col("o_orderkey") % 17 != 0)), "o_orderkey", "o_orderdate")


@query("ST-8", views=("status",), sql="""
WITH g AS (SELECT module, max(ts) FILTER (ok) AS last_good FROM status GROUP BY 1)
SELECT s.module AS job, any_value(last_good) AS last_good, count(*) FILTER (NOT ok AND (last_good IS NULL OR ts > last_good)) AS n_failed FROM status s JOIN g ON s.module = g.module GROUP BY 1""")
def job_runs(spark: SparkSession, sf: str) -> DataFrame:
    """The table of runs of whole jobs: the last good start of each, and how often it has failed since."""
    runs = views.status_log(spark, sf).select(F.col("module").alias("job"), F.col("ts").alias("started"), F.col("ts").alias("ended"), "ok")
    return rn.last_successes(materialised(runs, "job-runs"))


@query("SC-1", sql="SELECT o_orderkey, o_orderkey * 2 AS a, o_orderkey * 2 + o_custkey AS b, o_orderkey * 4 + o_custkey AS c FROM orders")
def settled_modules(spark: SparkSession, sf: str) -> DataFrame:
    """Three modules that need each other's fields, started in the worst order: rounds go on until nothing is due."""
    mods = rn.Modules()
    mods.register("c", ["a", "b"])(lambda df: df.withColumn("c", F.col("a") + F.col("b")))
    mods.register("b", ["a"])(lambda df: df.withColumn("b", F.col("a") + F.col("o_custkey")))
    mods.register("a")(lambda df: df.withColumn("a", F.col("o_orderkey") * 2))
    return mods.settle(read(spark, sf, "orders").select("o_orderkey", "o_custkey"), ["c", "b", "a"]).select("o_orderkey", "a", "b", "c")


def _risky(text: str) -> str:
    """A reader that can't take every record."""
    return str(json.loads(text)["k"])


@query("FT-2", sql="SELECT event_id, CASE WHEN event_id % 50 <> 0 THEN json_extract_string(props, '$.k') END AS value, CASE WHEN event_id % 50 = 0 THEN 'JSONDecodeError' END AS error FROM events")
def sandboxed_reader(spark: SparkSession, sf: str) -> DataFrame:
    """A reader in a child process: what it can't read becomes an error row."""
    events = read(spark, sf, "events").select("event_id", F.when(F.col("event_id") % 50 == 0, '{"k": ').otherwise(F.col("props")).alias("props"))
    return sandbox(events, "event_id", "props", _risky, timeout=30.0).select("event_id", "value", F.substring_index("error", ":", 1).alias("error"))


@query("SS-4", sql="""
WITH b AS (SELECT event_id // 500 AS batch, ts FROM events), m AS (SELECT batch, max(ts) AS top FROM b GROUP BY 1), w AS (SELECT batch, max(top) OVER (ORDER BY batch ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) - INTERVAL 10 MINUTE AS mark FROM m)
SELECT b.batch, count(*) AS n, count(*) FILTER (ts < mark) AS n_late FROM b JOIN w ON b.batch = w.batch GROUP BY 1""")
def late_records(spark: SparkSession, sf: str) -> DataFrame:
    """Records in order of arrival, 500 to a batch: how many come later than the watermark of the batches before allows."""
    rows = read(spark, sf, "events").select(F.expr("event_id div 500").alias("batch"), "ts")
    return rn.late_by_batch(rows, "batch", "ts", "10 minutes")
