"""Streams give the rows of their batch twins."""

import pytest
from pyspark.sql import functions as F

from lakecatalog.operators import provenance as pv
from lakecatalog.operators import running as rn
from lakecatalog.sources import views
from lakecatalog.sources.tables import read
from lakecatalog.streaming import jobs


@pytest.fixture(scope="module")
def folder(spark, sf, tmp_path_factory):
    path = str(tmp_path_factory.mktemp("events") / "all")
    read(spark, sf, "events").orderBy("ts").coalesce(1).write.parquet(path)
    return path


def _last_hour(spark, sf):
    return read(spark, sf, "events").agg(F.max("ts")).first()[0]


def test_windows(spark, sf, folder):
    events = read(spark, sf, "events")
    stream = jobs.file_stream(spark, folder, events.schema)
    for name, job in (("tumbling", jobs.tumbling), ("sliding", jobs.sliding)):
        got = jobs.drain(job(stream), name, "complete")
        assert sorted(got.collect()) == sorted(job(events).collect())


def test_sessions_up_to_the_watermark(spark, sf, folder):
    events = read(spark, sf, "events")
    got = set(jobs.drain(jobs.sessions(jobs.file_stream(spark, folder, events.schema)), "sessions").collect())
    want = set(jobs.sessions(events).collect())
    assert got <= want and len(got) >= 0.9 * len(want)


def test_duplicates_go_once(spark, sf, tmp_path):
    events = read(spark, sf, "events").filter("event_id < 100")
    events.union(events).orderBy("ts").coalesce(1).write.parquet(str(tmp_path / "twice"))
    got = jobs.drain(jobs.deduplicated(jobs.file_stream(spark, str(tmp_path / "twice"), events.schema)), "once")
    assert got.count() == 100 and jobs.deduplicated(events.union(events)).count() == 100


def test_late_records_are_dropped(spark, sf, tmp_path):
    events = read(spark, sf, "events").orderBy("ts")
    early, late = events.filter("ts < timestamp_ntz'2024-01-02'"), events.filter("ts >= timestamp_ntz'2024-01-10'")
    path = str(tmp_path / "late")
    for part in (late, late.limit(1), early):
        part.coalesce(1).write.mode("append").parquet(path)
    n = early.count()
    dropped = []
    jobs.drain(jobs.tumbling(jobs.file_stream(spark, path, events.schema)), "late", "append", lambda q: dropped.extend(s["numRowsDroppedByWatermark"] for p in q.recentProgress for s in p["stateOperators"]))
    assert n > 0 and sum(dropped) > 0


def test_links_are_the_same_after_a_rerun(spark, sf, tmp_path):
    log = views.access_log(spark, sf)
    log.repartition(3).write.parquet(str(tmp_path / "log"))
    stream = jobs.file_stream(spark, str(tmp_path / "log"), log.schema)
    for run in (1, 2):
        jobs.keep_links(stream, str(tmp_path / "links"), str(tmp_path / f"check{run}")).awaitTermination()
    assert sorted(jobs.read_links(spark, str(tmp_path / "links")).collect()) == sorted(pv.links(log).collect())


def test_alerts(spark, tmp_path):
    metrics = spark.createDataFrame([("a", 5.0), ("a", 50.0), ("b", 1.0)], "metric string, value double")
    rules = spark.createDataFrame([("a", 0.0, 10.0), ("b", 2.0, 3.0)], "metric string, low double, high double")
    metrics.write.parquet(str(tmp_path / "m"))
    stream = jobs.file_stream(spark, str(tmp_path / "m"), metrics.schema, 10)
    assert sorted(jobs.drain(jobs.alert_stream(stream, rules), "alerts").collect()) == sorted(jobs.alert_stream(metrics, rules).collect())


def test_push_registers_once(spark, tmp_path):
    rows = spark.createDataFrame([("/a", "2024-01-01 00:00:00"), ("/a", "2024-01-01 00:00:05"), ("/b", "2024-01-01 00:00:01")], "path string, ts string").withColumn("ts", F.col("ts").cast("timestamp"))
    rows.coalesce(1).write.parquet(str(tmp_path / "p"))
    jobs.register_push(jobs.file_stream(spark, str(tmp_path / "p"), rows.schema), str(tmp_path / "t"), str(tmp_path / "c")).awaitTermination()
    assert sorted(r["path"] for r in spark.read.parquet(str(tmp_path / "t")).collect()) == ["/a", "/b"]


def test_gate_agrees_with_its_twin(spark, sf, tmp_path):
    status = views.status_log(spark, sf).filter("ts < timestamp_ntz'2024-01-12'").drop("event_id").withColumn("ts", F.col("ts").cast("timestamp"))
    status.coalesce(1).write.parquet(str(tmp_path / "s"))
    stream = jobs.file_stream(spark, str(tmp_path / "s"), status.schema)
    spark.conf.set("spark.sql.streaming.stateStore.providerClass", "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider")
    try:
        got = jobs.drain(jobs.gate_stream(stream, ["m0", "m1"], "m2", expire=False), "gate", "update")
        streamed = {r["row_key"] for r in got.filter("due").collect()}
    except ImportError as e:  # the state server's protocol files need a library that may be absent
        pytest.skip(str(e))
    want = {r["row_key"] for r in rn.due(status.select("row_key").distinct(), status, "m2", ["m0", "m1"]).collect()}
    assert streamed == want
