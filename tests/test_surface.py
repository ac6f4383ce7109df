"""Formats, extensions, functions, job runs, replicas, and the shape of plans."""

from datetime import datetime

import pytest
from pyspark.sql import functions as F

from lakecatalog.extensions import Extensions
from lakecatalog.functions import udfs, wire
from lakecatalog.operators import content, importance, relational
from lakecatalog.operators import running as rn
from lakecatalog.operators import semantics as sm
from lakecatalog.plans import q_content, registry
from lakecatalog.search import query
from lakecatalog.sources import formats
from lakecatalog.sources.tables import read


@pytest.mark.parametrize("form", formats.FORMATS)
def test_formats_come_back(spark, sf, tmp_path, form):
    orders = read(spark, sf, "orders")
    formats.write(orders, str(tmp_path / form), form, partition_by=["o_orderstatus"])
    back = formats.load(spark, str(tmp_path / form), form, orders.schema)
    assert sorted(back.select(orders.columns).collect()) == sorted(orders.collect())


def test_bucketed_tables_join_without_a_shuffle(spark, sf):
    orders, line = read(spark, sf, "orders"), read(spark, sf, "lineitem")
    formats.write_bucketed(orders.withColumnRenamed("o_orderkey", "k"), "bucketed_orders", "k", 4)
    formats.write_bucketed(line.withColumnRenamed("l_orderkey", "k"), "bucketed_lines", "k", 4)
    met = spark.table("bucketed_orders").hint("merge").join(spark.table("bucketed_lines"), "k")
    assert "Exchange" not in met._jdf.queryExecution().executedPlan().toString()
    assert met.count() == line.join(orders, line.l_orderkey == orders.o_orderkey).count()


def test_extensions(spark):
    ext = Extensions()
    ext.register("analyzer", "a")(lambda df: df.withColumn("a", F.col("x") + 1))
    ext.register("analyzer", "b")(lambda df: df.withColumn("b", F.col("x") * 2))
    ext.register("predicate", "old")(lambda: F.col("x") > 3)
    ext.register("predicate", "odd")(lambda: F.col("x") % 2 == 1)
    ext.register("signal", "size")(lambda: F.col("x"))
    df = spark.range(6).withColumnRenamed("id", "x")
    assert ext.analyse(df).columns == ["x", "a", "b"] and ext.analyse(df, "b").columns == ["x", "b"]
    assert {r["x"] for r in df.filter(ext.removable()).collect()} == {1, 3, 4, 5}
    assert df.select(importance.static_importance(ext.signals({"size": 0.5})).alias("s")).agg(F.sum("s")).first()[0] == 7.5
    with pytest.raises(ValueError):
        ext.register("signal", "size")(lambda: F.lit(1))
    with pytest.raises(KeyError):
        ext.register("other", "x")


def test_functions(spark):
    rows = spark.createDataFrame([("/a<", 1.0), ("/b", 5.0), ("/b", 9.0), ("/b", 7.0), ("/b", 9.0)], "path string, n double")
    assert "&lt;" in rows.select(udfs.html_pages()(F.struct("path", "n")).alias("h")).first()["h"]
    assert {r["path"]: r["m"] for r in rows.groupBy("path").agg(udfs.trimmed_mean()("n").alias("m")).collect()} == {"/a<": 1.0, "/b": 8.0}
    spark.udtf.register("query_atoms", udfs.query_atoms())
    got = spark.sql("SELECT * FROM query_atoms('owner:ann -x OR y')").collect()
    assert [(r["section"], r["token"], r["negated"]) for r in got] == [("owner", "ann", False), (None, "x", True), (None, "y", True)]
    assert sorted(r["n"] for r in udfs.largest_by_group(rows, "path", "n").collect()) == [1.0, 9.0, 9.0]


def test_job_runs(spark, tmp_path):
    t = lambda d: datetime(2024, 1, d)
    table = str(tmp_path / "runs")
    for job, day, ok in (("link", 1, True), ("link", 3, True), ("link", 5, False), ("scan", 9, True)):
        rn.append_run(spark, table, job, t(day), t(day), ok)
    assert rn.last_success(spark, table, "link") == t(3) and rn.last_success(spark, table, "none") is None


def test_replica_catches_up(spark):
    """Also with rows that share its newest time, and with rows that came late."""
    t = lambda d: datetime(2024, 1, d)
    rows = spark.createDataFrame([(i, t(i)) for i in range(1, 9)] + [(50, t(5)), (20, t(2))], "k long, ts timestamp")
    old = rows.filter("k <= 5")
    assert rn.replica_lag(rows, old, "ts").first()["lag_us"] == 3 * 86400 * 10**6
    new = rn.replicate(rows, old, "k", "ts")
    assert sorted(r["k"] for r in new.collect()) == [6, 7, 8, 20, 50] and rn.replicate(rows, None, "k", "ts").count() == 10
    assert sorted(r["k"] for r in rn.replicate(rows, old, "k", "ts", late="1 day").collect()) == [6, 7, 8, 50]
    assert rn.replicate(rows, old.union(new), "k", "ts").count() == 0 and rn.replica_lag(rows, old.union(new), "ts").first()["lag_us"] == 0


def test_brute_force_finds_the_same_definitions(spark, sf):
    out, d = q_content._observed(spark, sf), q_content._definitions(spark)
    assert sorted(sm.match_brute(out, d).collect()) == sorted(sm.match_definitions(out, d).collect())


def test_records_are_read_from_their_bytes(spark):
    record = wire.encode([5, None, "text", 1.5, -1, b""], ["varint", "varint", "bytes", "fixed64", "varint", "bytes"])
    assert list(wire.fields(record)) == [(1, "varint"), (3, "bytes"), (4, "fixed64"), (5, "varint"), (6, "bytes")]
    rows = spark.createDataFrame([("a", bytearray(record)), ("a", bytearray(b"\xff\xff")), ("a", None), ("b", bytearray(record[:-3]))], "dataset string, record binary")
    assert sorted((r["dataset"], r["no"], r["wire"]) for r in sm.observed_fields(rows).collect()) == [("a", *f) for f in sorted(wire.fields(record))]
    for cut in (record[:1], record[:5], b"\x0b\x00", b"\x00"):
        with pytest.raises(ValueError):
            list(wire.fields(cut))


def test_a_look_up_reads_its_bucket_alone(spark, sf):
    from lakecatalog.plans import q_search

    index = q_search._index(spark, sf)
    scan = index.filter(F.col("token").isin("team4"))._jdf.queryExecution().executedPlan().collectLeaves().apply(0)
    assert scan.optionalBucketSet().get().cardinality() == 1 and len(index.inputFiles()) > 8
    assert q_search._index(spark, sf).inputFiles() == index.inputFiles()  # not built again
    assert query.search(index, query.parse_query("")).count() == 0


def test_plans_stay_short(spark, sf):
    size = lambda n: len(importance.link_rank(spark.createDataFrame([("a", "b"), ("b", "c"), ("d", "a")], "src string, dst string"), n)._jdf.queryExecution().optimizedPlan().toString())
    assert size(5) <= 1.1 * size(1)


@pytest.mark.parametrize("n", [0, 1, 500])
def test_positions_and_running_totals(spark, n):
    rows = [(i, "ab"[i % 3 == 0], (i * 7919) % 1009, i % 5) for i in range(n)]
    df = spark.createDataFrame(rows, "k long, g string, o long, v long").repartition(7)
    want = {r[0]: i + 1 for i, r in enumerate(sorted(rows, key=lambda r: (-r[2], r[0])))}
    assert {r["k"]: r["place"] for r in relational.positions(df, "place", F.desc("o"), F.col("k")).collect()} == want
    total, sums = {}, {}
    for r in sorted(rows, key=lambda r: (r[2], r[0])):
        total[r[1]] = sums[r[0]] = total.get(r[1], 0) + r[3]
    assert {r["k"]: r["t"] for r in relational.running_totals(df, "t", "g", F.col("v"), F.col("o"), F.col("k")).collect()} == sums


def test_a_column_with_a_null_is_no_key(spark):
    df = spark.createDataFrame([(1, 1, None), (2, 1, 2), (3, 2, 3)], "a long, b long, c long")
    assert content.find_keys(df, ["a", "b", "c"], max_width=2) == [("a",)]


def test_bands_propose_few_pairs_and_nearly_all_alike(spark, sf):
    r = registry.registered()["lsh_quality"].run(spark, sf.replace("sf0.001", "sf0.01")).first()
    assert r["n_exact"] > 5 and r["n_found"] >= 0.9 * r["n_exact"] and r["n_looked"] < 0.02 * r["n_docs"] * (r["n_docs"] - 1) / 2


def test_every_rule_leaves_what_the_replay_says(spark, sf):
    got = {r["policy"]: r for r in registry.registered()["gc_comparison"].run(spark, sf).collect()}
    two, slow, one, age, look = (got[k] for k in rn.POLICIES)
    assert two["n_dangling"] == 0 and two["n_wrong"] == 0 and two["n_gone"] > 0 and slow["n_dangling"] > 0
    assert one["n_dangling"] > 0 and one["n_wrong"] > 0 and age["n_wrong"] > 0 and look["n_dangling"] == 0 and look["n_reads"] > 0
    assert two["cent_hours_kept"] > one["cent_hours_kept"]


PRUNED = {"eligible_rows": "c_mktsegment", "op_filter_project": "l_shipdate", "profile_rows": "o_custkey"}


@pytest.mark.parametrize("name", PRUNED)
def test_filters_reach_the_scan(name, spark, sf):
    plan = registry.registered()[name].run(spark, sf)._jdf.queryExecution().executedPlan().toString()
    assert any(PRUNED[name] in x.split("]")[0] for x in plan.split("PushedFilters: [")[1:])


@pytest.mark.parametrize("name", ["cluster_assign", "cluster_meta", "propagate_on_demand", "direct_edges", "due_rows", "build_postings", "search_multi", "op_range_join", "op_asof", "gc_comparison"])
def test_plans_have_no_cartesian_product(name, spark, sf):
    plan = registry.registered()[name].run(spark, sf)._jdf.queryExecution().executedPlan().toString()
    assert "CartesianProduct" not in plan and "BroadcastNestedLoopJoin" not in plan and "BatchEvalPython" not in plan


def test_abstraction_needs_no_exchange(spark, sf):
    from lakecatalog.operators.clusters import assign_clusters

    plan = assign_clusters(read(spark, sf, "pages").withColumnRenamed("url", "path"))._jdf.queryExecution().executedPlan().toString()
    assert "Exchange" not in plan
