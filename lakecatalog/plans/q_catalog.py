"""Queries over the crawl and the catalog core."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from lakecatalog.operators import catalog
from lakecatalog.plans.registry import query
from lakecatalog.sources import tables, views
from lakecatalog.sources.staging import shared_path
from lakecatalog.sources.tables import read


def ntz(text: str):
    return F.lit(text).cast("timestamp_ntz")


@query("CR-1")
def crawl_files(spark: SparkSession, sf: str) -> DataFrame:
    """The listing, and what the files hold: a file without rows has no records and no checksum."""
    local = lambda c: F.regexp_replace(c, "^file:/+", "file:/")
    listed = tables.crawl_files(spark, [f"{sf}/*.parquet"]).withColumn("path", local("path"))
    held = tables.file_contents(spark, sf).withColumn("path", local("path"))
    return listed.join(held, "path", "left").na.fill(0, ["records"])


@query("CR-2", sql=" UNION ALL ".join(f"SELECT '{t}' AS store, '/lake/{t}/' || {k} AS path, {v} AS bytes FROM {t}" for t, k, v in (("customer", "c_custkey", "c_acctbal"), ("supplier", "s_suppkey", "s_acctbal"), ("orders", "o_orderkey", "o_totalprice"), ("nation", "n_nationkey", "NULL"), ("documents", "doc_id", "n_chars::DOUBLE"))))
def catalog_union(spark: SparkSession, sf: str) -> DataFrame:
    path = lambda t, k: F.concat(F.lit(f"/lake/{t}/"), F.col(k).cast("string")).alias("path")
    sources = {t: read(spark, sf, t).select(path(t, k), F.col(v).cast("double").alias("bytes")) for t, k, v in (("customer", "c_custkey", "c_acctbal"), ("supplier", "s_suppkey", "s_acctbal"), ("orders", "o_orderkey", "o_totalprice"), ("documents", "doc_id", "n_chars"))}
    sources["nation"] = read(spark, sf, "nation").select(path("nation", "n_nationkey"))
    return catalog.union_sources(sources)


@query("CR-3", sql="SELECT doc_id, n_chars FROM documents WHERE n_chars >= 20")
def drop_markers(spark: SparkSession, sf: str) -> DataFrame:
    return catalog.drop_markers(read(spark, sf, "documents"), F.col("n_chars") < 20).select("doc_id", "n_chars")


@query("CR-4", views=("ord",), sql="SELECT dataset, count(*) AS n_shards, round(sum(bytes), 2) AS bytes FROM ord GROUP BY 1")
def fold_shards(spark: SparkSession, sf: str) -> DataFrame:
    return catalog.fold_shards(views.order_files(spark, sf)).withColumn("bytes", F.round("bytes", 2))


@query("CR-5", views=("url",), sql="SELECT canonical, raw AS alias, 'linked' AS policy FROM (SELECT DISTINCT norm, raw, min(raw) OVER (PARTITION BY norm) AS canonical FROM url) WHERE raw <> canonical")
def url_aliases(spark: SparkSession, sf: str) -> DataFrame:
    return catalog.aliases(views.page_urls(spark, sf), raw="raw", norm="norm")


@query("CR-6", sql="""SELECT c_custkey, coalesce(CASE WHEN c_custkey % 3 = 0 THEN c_mktsegment END, n_name) AS label, CASE WHEN c_custkey % 3 = 0 THEN 'own' ELSE 'container' END AS label_origin
FROM customer JOIN nation ON c_nationkey = n_nationkey""")
def inherit_container(spark: SparkSession, sf: str) -> DataFrame:
    parts = read(spark, sf, "customer").select("c_custkey", F.col("c_nationkey").alias("container"), F.when(F.col("c_custkey") % 3 == 0, F.col("c_mktsegment")).alias("label"))
    containers = read(spark, sf, "nation").select(F.col("n_nationkey").alias("container"), F.col("n_name").alias("label"))
    return catalog.inherit(parts, containers, "container", ["label"]).drop("container")


@query("CR-7", views=("ord",), sql="SELECT path FROM ord WHERE segment <> 'MACHINERY' AND created >= TIMESTAMP '1998-01-01'")
def eligible_rows(spark: SparkSession, sf: str) -> DataFrame:
    return catalog.eligible(views.order_files(spark, sf), F.col("segment") != "MACHINERY", F.col("created") >= ntz("1998-01-01")).select("path")


MERGE = """b AS (SELECT o_orderkey AS k, o_totalprice AS v, TIMESTAMP '2000-01-01' AS ts FROM orders WHERE o_orderkey % 2 = 0
  UNION ALL SELECT o_orderkey, round(o_totalprice * 2, 2), TIMESTAMP '2000-01-02' FROM orders WHERE o_orderkey % 3 = 0)
SELECT k, arg_max(v, ts) AS v, max(ts) AS ts FROM b GROUP BY 1"""


def _slices(spark: SparkSession, sf: str) -> tuple[DataFrame, DataFrame]:
    orders = read(spark, sf, "orders")
    old = orders.filter("o_orderkey % 2 = 0").select(F.col("o_orderkey").alias("k"), F.col("o_totalprice").alias("v"), ntz("2000-01-01").alias("ts"))
    return old, orders.filter("o_orderkey % 3 = 0").select(F.col("o_orderkey").alias("k"), F.round(F.col("o_totalprice") * 2, 2).alias("v"), ntz("2000-01-02").alias("ts"))


@query("CR-8", sql=f"WITH {MERGE}")
def blind_merge(spark: SparkSession, sf: str) -> DataFrame:
    return catalog.blind_write(*_slices(spark, sf), "k", "ts")


@query("CR-9", sql=f"WITH {MERGE}")
def antijoin_merge(spark: SparkSession, sf: str) -> DataFrame:
    return catalog.antijoin_write(*_slices(spark, sf), "k", "ts")


@query("CR-10", views=("acc",), sql="""
SELECT path, min(ts) AS first_seen, arg_min(via, (ts, via)) AS via FROM (
  SELECT dataset AS path, ts, 'push' AS via FROM acc WHERE mode = 'write' UNION ALL SELECT dataset, date_trunc('day', ts), 'crawl' FROM acc WHERE mode = 'read') GROUP BY 1""")
def push_register(spark: SparkSession, sf: str) -> DataFrame:
    log = views.access_log(spark, sf)
    pushed = log.filter("mode = 'write'").select(F.col("dataset").alias("path"), "ts")
    crawled = log.filter("mode = 'read'").select(F.col("dataset").alias("path"), F.date_trunc("day", "ts").cast("timestamp_ntz").alias("ts"))
    return catalog.register_push(crawled, pushed)


@query("CR-11", "W1", views=("ord",), sql="""
WITH x AS (SELECT created::DATE AS day, 1 AS a, 0 AS d FROM ord UNION ALL SELECT last_prov::DATE, 0, 1 FROM ord WHERE deleted AND last_prov IS NOT NULL),
s AS (SELECT day, sum(a)::BIGINT AS added, sum(d)::BIGINT AS deleted FROM x GROUP BY 1),
r AS (SELECT *, (sum(added - deleted) OVER (ORDER BY day))::BIGINT AS live FROM s)
SELECT strftime(day, '%Y-%m-%d') AS day, added, deleted, live, CASE WHEN live <> 0 THEN round(deleted / live, 6) END AS rate FROM r""")
def daily_churn(spark: SparkSession, sf: str) -> DataFrame:
    return catalog.daily_churn(views.order_files(spark, sf), created="created", deleted=F.col("deleted"), removed_at="last_prov")


@query("CR-12", "W6", sql="SELECT year(o_orderdate)::INT AS year, count(*) AS n, round(count(*)::DOUBLE * 1 / 1000 / 86400, 6) AS days FROM orders GROUP BY 1")
def capacity_days(spark: SparkSession, sf: str) -> DataFrame:
    """Days to visit the orders' files of each year, at a second for each on 1,000 machines."""
    n = read(spark, sf, "orders").groupBy(F.year("o_orderdate").alias("year")).agg(F.count(F.lit(1)).alias("n"))
    return n.select("year", "n", F.round(catalog.capacity_days(F.col("n"), 1, 1000), 6).alias("days"))


@query("CR-13", views=("ord",), sql="""
SELECT path, CASE WHEN last_prov IS NOT NULL THEN greatest(0, date_diff('day', created, last_prov))::INT END AS ttl_days, CASE WHEN last_prov IS NULL THEN 'lasting' WHEN greatest(0, date_diff('day', created, last_prov)) <= 30 THEN 'transient' ELSE 'long' END AS ttl_class
FROM (SELECT path, created, last_prov FROM ord)""")
def ttl_classes(spark: SparkSession, sf: str) -> DataFrame:
    rows = catalog.classify_ttl(views.order_files(spark, sf), created="created", ends="last_prov", short_days=30)
    return rows.select("path", "ttl_days", "ttl_class")


@query("CR-14", "W1", views=("doc", "ord"), sql="""
SELECT 'documents' AS catalog, count(*) AS n_paths, count(DISTINCT path) AS n_datasets, count(DISTINCT store) AS n_stores, count(DISTINCT format) AS n_formats, 0::BIGINT AS n_deleted FROM doc
UNION ALL SELECT 'orders', count(*), count(DISTINCT dataset), count(DISTINCT dc), count(DISTINCT schema_label), count(DISTINCT dataset) FILTER (deleted) FROM ord""")
def scale_summary(spark: SparkSession, sf: str) -> DataFrame:
    def summary(df: DataFrame, name: str, dataset: str, store: str, form: str, gone) -> DataFrame:
        one = df.groupBy(F.col(dataset).alias("d")).agg(F.count(F.lit(1)).alias("n"), F.max(gone).alias("g"))
        small = df.agg(F.count_distinct(store).alias("n_stores"), F.count_distinct(form).alias("n_formats"))
        total = one.agg(F.sum("n").alias("n_paths"), F.count(F.lit(1)).alias("n_datasets"), F.count(F.when(F.col("g"), 1)).alias("n_deleted"))
        return total.crossJoin(F.broadcast(small)).select(F.lit(name).alias("catalog"), "n_paths", "n_datasets", "n_stores", "n_formats", "n_deleted")

    docs = summary(views.documents(spark, sf), "documents", "path", "store", "format", F.lit(False))
    return docs.union(summary(views.order_files(spark, sf), "orders", "dataset", "dc", "schema_label", F.col("deleted")))


@query("CR-15", sql="SELECT conv_id, max(turn) AS turn, arg_max(role, turn) AS role FROM conversations WHERE turn <= 3 GROUP BY 1")
def as_of_catalog(spark: SparkSession, sf: str) -> DataFrame:
    return catalog.as_of(read(spark, sf, "conversations").select("conv_id", "turn", "role"), "conv_id", "turn", F.lit(3))


@query("CR-15", "PF-8", sql="SELECT conv_id, turn, old, role AS new FROM (SELECT *, lag(role) OVER w AS old, row_number() OVER w AS n FROM conversations WINDOW w AS (PARTITION BY conv_id ORDER BY turn)) WHERE n > 1 AND old IS DISTINCT FROM role")
def change_history(spark: SparkSession, sf: str) -> DataFrame:
    return catalog.change_history(read(spark, sf, "conversations").select("conv_id", "turn", "role"), "conv_id", "turn", "role")


@query("CR-16", views=("ord",), sql="SELECT path, owner, team, round(bytes, 2) AS bytes, schema_label, strftime(last_prov, '%Y-%m-%d') AS last_prov FROM ord")
def column_groups(spark: SparkSession, sf: str) -> DataFrame:
    """The catalog in three tables, each with its own codec, met again by the key."""
    path = shared_path(spark, "groups")
    groups = {"serving": (["owner", "team", "bytes"], "snappy"), "batch": (["last_prov"], "zstd"), "status": (["schema_label"], "snappy")}
    catalog.write_groups(views.order_files(spark, sf), path, groups)
    parts = [spark.read.parquet(f"{path}/{g}") for g in groups]
    met = parts[0].join(parts[1], "path").join(parts[2], "path")
    return met.select("path", "owner", "team", F.round("bytes", 2).alias("bytes"), "schema_label", F.date_format("last_prov", "yyyy-MM-dd").alias("last_prov"))
