"""Queries over the operators around the methods, and the batch twins of the streams."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from lakecatalog.extensions import Extensions
from lakecatalog.functions import udfs
from lakecatalog.operators import relational as rl
from lakecatalog.operators.importance import static_importance
from lakecatalog.plans.registry import query
from lakecatalog.sources import formats, views
from lakecatalog.sources.staging import shared_path
from lakecatalog.sources.tables import read
from lakecatalog.streaming import jobs


def _t(spark: SparkSession, sf: str, *names: str) -> list[DataFrame]:
    return [read(spark, sf, n) for n in names]


@query("OPS", sql="SELECT l_orderkey, l_partkey, CASE WHEN l_discount > 0.05 THEN 'high' WHEN l_discount IS NULL THEN 'none' ELSE 'low' END AS band FROM lineitem WHERE l_shipdate >= TIMESTAMP '2001-01-01' AND l_quantity < 10")
def op_filter_project(spark: SparkSession, sf: str) -> DataFrame:
    (line,) = _t(spark, sf, "lineitem")
    kept = line.filter((F.col("l_shipdate") >= F.lit("2001-01-01").cast("timestamp_ntz")) & (F.col("l_quantity") < 10))
    return kept.select("l_orderkey", "l_partkey", F.when(F.col("l_discount") > 0.05, "high").when(F.col("l_discount").isNull(), "none").otherwise("low").alias("band"))


def _join(kind: str, how: str, word: str) -> None:
    def run(spark: SparkSession, sf: str) -> DataFrame:
        c, o = _t(spark, sf, "customer", "orders")
        a = c.filter("c_custkey % 2 = 0").select("c_custkey", "c_name")
        b = o.filter("o_custkey % 3 = 0").select("o_custkey", "o_orderkey")
        return a.join(b, F.col("c_custkey") == F.col("o_custkey"), how)

    run.__name__ = f"op_join_{kind}"
    query("OPS", sql=f"SELECT c_custkey, c_name, o_custkey, o_orderkey FROM (SELECT * FROM customer WHERE c_custkey % 2 = 0) {word} JOIN (SELECT * FROM orders WHERE o_custkey % 3 = 0) ON c_custkey = o_custkey")(run)


for _kind, _how, _word in (("inner", "inner", "INNER"), ("left", "left", "LEFT"), ("right", "right", "RIGHT"), ("full", "full", "FULL")):
    _join(_kind, _how, _word)


@query("OPS", sql="SELECT c_custkey FROM customer SEMI JOIN orders ON c_custkey = o_custkey AND o_orderstatus = 'P'")
def op_semi(spark: SparkSession, sf: str) -> DataFrame:
    c, o = _t(spark, sf, "customer", "orders")
    return c.join(o.filter("o_orderstatus = 'P'"), c.c_custkey == o.o_custkey, "left_semi").select("c_custkey")


@query("OPS", sql="SELECT o_orderkey FROM orders ANTI JOIN lineitem ON o_orderkey = l_orderkey")
def op_anti(spark: SparkSession, sf: str) -> DataFrame:
    o, line = _t(spark, sf, "orders", "lineitem")
    return o.join(line, o.o_orderkey == line.l_orderkey, "left_anti").select("o_orderkey")


@query("OPS", sql="SELECT p_partkey, s_suppkey FROM part JOIN supplier ON p_retailprice >= s_acctbal - 20 AND p_retailprice < s_acctbal + 20")
def op_range_join(spark: SparkSession, sf: str) -> DataFrame:
    p, s = _t(spark, sf, "part", "supplier")
    spans = s.select("s_suppkey", (F.col("s_acctbal") - 20).alias("low"), (F.col("s_acctbal") + 20).alias("high"))
    return rl.range_join(p, spans, "p_retailprice", "low", "high", 50.0).select("p_partkey", "s_suppkey")


@query("OPS", views=("status",), sql="SELECT w.event_id, max(s.ts) AS ok_ts FROM (SELECT event_id, user_id, ts FROM events WHERE event_type = 'purchase') w LEFT JOIN status s ON s.row_key = w.user_id AND s.ok AND s.module = 'm1' AND s.ts <= w.ts GROUP BY 1")
def op_asof(spark: SparkSession, sf: str) -> DataFrame:
    bought = read(spark, sf, "events").filter("event_type = 'purchase'").select("event_id", F.col("user_id").alias("row_key"), "ts")
    good = views.status_log(spark, sf).filter("ok and module = 'm1'").select("row_key", "ts", F.col("ts").alias("ok_ts"))
    return rl.asof_join(bought, good, "row_key", "ts", "ok_ts").select("event_id", "ok_ts")


@query("OPS", sql="SELECT n_name, r_name FROM nation, region")
def op_cross(spark: SparkSession, sf: str) -> DataFrame:
    n, r = _t(spark, sf, "nation", "region")
    return n.crossJoin(F.broadcast(r)).select("n_name", "r_name")


@query("OPS", sql="SELECT l_returnflag, l_linestatus, count(*) AS n, round(sum(l_quantity), 2) AS quantity, round(avg(l_extendedprice), 2) AS price, max(l_shipdate) AS last_ship, count(*) FILTER (l_discount = 0) AS undiscounted FROM lineitem GROUP BY 1, 2")
def op_agg(spark: SparkSession, sf: str) -> DataFrame:
    (line,) = _t(spark, sf, "lineitem")
    return line.groupBy("l_returnflag", "l_linestatus").agg(F.count(F.lit(1)).alias("n"), F.round(F.sum("l_quantity"), 2).alias("quantity"), F.round(F.avg("l_extendedprice"), 2).alias("price"), F.max("l_shipdate").alias("last_ship"), F.count(F.when(F.col("l_discount") == 0, 1)).alias("undiscounted"))


@query("OPS", sql="SELECT l_returnflag, count(DISTINCT l_suppkey) AS suppliers, count(DISTINCT l_partkey) AS parts FROM lineitem GROUP BY 1")
def op_agg_distinct(spark: SparkSession, sf: str) -> DataFrame:
    (line,) = _t(spark, sf, "lineitem")
    return line.groupBy("l_returnflag").agg(F.count_distinct("l_suppkey").alias("suppliers"), F.count_distinct("l_partkey").alias("parts"))


@query("OPS", sql="SELECT event_type, count(*) AS n FROM events GROUP BY 1")
def op_salted_count(spark: SparkSession, sf: str) -> DataFrame:
    return rl.salted_count(read(spark, sf, "events"), "event_type", 16, F.col("event_id"))


@query("OPS", sql="SELECT o_orderstatus, o_orderpriority, count(*) AS n, grouping_id(o_orderstatus, o_orderpriority)::BIGINT AS g FROM orders GROUP BY GROUPING SETS ((o_orderstatus), (o_orderpriority), ())")
def op_grouping_sets(spark: SparkSession, sf: str) -> DataFrame:
    (o,) = _t(spark, sf, "orders")
    return o.groupingSets([["o_orderstatus"], ["o_orderpriority"], []], "o_orderstatus", "o_orderpriority").agg(F.count(F.lit(1)).alias("n"), F.grouping_id().alias("g"))


@query("OPS", views=("status",), sql="SELECT row_key, count(*) FILTER (module = 'm0') AS m0, count(*) FILTER (module = 'm1') AS m1, count(*) FILTER (module = 'm2') AS m2, count(*) FILTER (module = 'm3') AS m3 FROM status GROUP BY 1")
def op_pivot(spark: SparkSession, sf: str) -> DataFrame:
    return views.status_log(spark, sf).groupBy("row_key").pivot("module", ["m0", "m1", "m2", "m3"]).agg(F.count(F.lit(1))).na.fill(0)


@query("OPS", sql="SELECT p_partkey, unnest(['p_brand', 'p_type']) AS field, unnest([p_brand, p_type]) AS value FROM part")
def op_unpivot(spark: SparkSession, sf: str) -> DataFrame:
    (p,) = _t(spark, sf, "part")
    return p.unpivot(["p_partkey"], ["p_brand", "p_type"], "field", "value")


@query("OPS", sql="SELECT o_orderkey, rank() OVER w AS rank, dense_rank() OVER w AS dense, row_number() OVER (PARTITION BY o_custkey ORDER BY o_orderpriority, o_orderkey) AS row, ntile(4) OVER (PARTITION BY o_custkey ORDER BY o_orderpriority, o_orderkey) AS quarter FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY o_orderpriority)")
def op_window_rank(spark: SparkSession, sf: str) -> DataFrame:
    (o,) = _t(spark, sf, "orders")
    w, full = Window.partitionBy("o_custkey").orderBy("o_orderpriority"), Window.partitionBy("o_custkey").orderBy("o_orderpriority", "o_orderkey")
    return o.select("o_orderkey", F.rank().over(w).alias("rank"), F.dense_rank().over(w).alias("dense"), F.row_number().over(full).alias("row"), F.ntile(4).over(full).alias("quarter"))


@query("OPS", sql="SELECT event_id, lag(event_type) OVER w AS before, lead(event_type, 2) OVER w AS after, first(event_type) OVER w AS first FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)")
def op_window_lag(spark: SparkSession, sf: str) -> DataFrame:
    (e,) = _t(spark, sf, "events")
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    return e.select("event_id", F.lag("event_type").over(w).alias("before"), F.lead("event_type", 2).over(w).alias("after"), F.first("event_type").over(w).alias("first"))


@query("OPS", sql="SELECT event_id, round(sum(value) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN 2 PRECEDING AND CURRENT ROW), 2) AS last_three, count(*) OVER (PARTITION BY user_id ORDER BY epoch_us(ts) RANGE BETWEEN 3600000000 PRECEDING AND CURRENT ROW) AS last_hour FROM events")
def op_window_frame(spark: SparkSession, sf: str) -> DataFrame:
    (e,) = _t(spark, sf, "events")
    us = F.unix_micros(F.col("ts").cast("timestamp"))
    rows = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(-2, 0)
    span = Window.partitionBy("user_id").orderBy("us").rangeBetween(-3600000000, 0)
    return e.withColumn("us", us).select("event_id", F.round(F.sum("value").over(rows), 2).alias("last_three"), F.count(F.lit(1)).over(span).alias("last_hour"))


@query("OPS", sql="SELECT o_orderkey, o_totalprice FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 20")
def op_topk(spark: SparkSession, sf: str) -> DataFrame:
    (o,) = _t(spark, sf, "orders")
    return o.select("o_orderkey", "o_totalprice").orderBy(F.desc("o_totalprice"), "o_orderkey").limit(20)


SETS = ("SELECT c_nationkey AS k FROM customer", "SELECT s_nationkey FROM supplier")


def _sets(spark: SparkSession, sf: str) -> tuple[DataFrame, DataFrame]:
    c, s = _t(spark, sf, "customer", "supplier")
    return c.select(F.col("c_nationkey").alias("k")), s.select(F.col("s_nationkey").alias("k"))


@query("OPS", sql=f"{SETS[0]} UNION {SETS[1]}")
def op_union(spark: SparkSession, sf: str) -> DataFrame:
    a, b = _sets(spark, sf)
    return a.union(b).distinct()


@query("OPS", sql=f"{SETS[0]} INTERSECT ALL {SETS[1]}")
def op_intersect(spark: SparkSession, sf: str) -> DataFrame:
    a, b = _sets(spark, sf)
    return a.intersectAll(b)


@query("OPS", sql=f"{SETS[0]} EXCEPT ALL {SETS[1]}")
def op_except(spark: SparkSession, sf: str) -> DataFrame:
    a, b = _sets(spark, sf)
    return a.exceptAll(b)


@query("OPS", sql="SELECT p_partkey, upper(p_name) AS name, split_part(p_brand, '#', 2) AS brand, concat_ws('-', p_type, p_size) AS tag, levenshtein(p_name, 'red widget')::INT AS distance, regexp_replace(p_name, '[aeiou]', '', 'g') AS bare FROM part")
def op_strings(spark: SparkSession, sf: str) -> DataFrame:
    (p,) = _t(spark, sf, "part")
    return p.select("p_partkey", F.upper("p_name").alias("name"), F.split_part("p_brand", F.lit("#"), F.lit(2)).alias("brand"), F.concat_ws("-", "p_type", F.col("p_size").cast("string")).alias("tag"), F.levenshtein("p_name", F.lit("red widget")).alias("distance"), F.regexp_replace("p_name", "[aeiou]", "").alias("bare"))


@query("OPS", sql="SELECT o_orderkey, date_trunc('month', o_orderdate)::TIMESTAMP AS month, date_diff('day', o_orderdate, TIMESTAMP '2002-01-01')::INT AS days, o_orderdate + INTERVAL 24 HOUR AS next_day, strftime(o_orderdate, '%Y/%m') AS label FROM orders")
def op_dates(spark: SparkSession, sf: str) -> DataFrame:
    (o,) = _t(spark, sf, "orders")
    return o.select("o_orderkey", F.date_trunc("month", "o_orderdate").cast("timestamp_ntz").alias("month"), F.datediff(F.lit("2002-01-01").cast("date"), "o_orderdate").alias("days"), (F.col("o_orderdate") + F.expr("interval 24 hours")).alias("next_day"), F.date_format("o_orderdate", "yyyy/MM").alias("label"))


@query("OPS", sql="SELECT l_orderkey, l_partkey, l_suppkey, round(ln(l_extendedprice), 6) AS logged, round(exp(l_discount), 6) AS grown, l_orderkey & 7 AS low_bits, greatest(l_tax, l_discount) AS larger FROM lineitem")
def op_math(spark: SparkSession, sf: str) -> DataFrame:
    (line,) = _t(spark, sf, "lineitem")
    return line.select("l_orderkey", "l_partkey", "l_suppkey", F.round(F.ln("l_extendedprice"), 6).alias("logged"), F.round(F.exp("l_discount"), 6).alias("grown"), F.col("l_orderkey").bitwiseAND(7).alias("low_bits"), F.greatest("l_tax", "l_discount").alias("larger"))


@query("OPS", sql="SELECT vec_id, round(list_sum(list_transform(embedding, lambda x: x::DOUBLE * x::DOUBLE)), 4) AS squared, len(list_filter(embedding, lambda x: x > 0)) AS positive, round(list_max(embedding)::DOUBLE, 5) AS top FROM embeddings")
def op_arrays(spark: SparkSession, sf: str) -> DataFrame:
    (e,) = _t(spark, sf, "embeddings")
    squared = F.aggregate("embedding", F.lit(0.0), lambda s, x: s + x.cast("double") * x.cast("double"))
    return e.select("vec_id", F.round(squared, 4).alias("squared"), F.size(F.filter("embedding", lambda x: x > 0)).cast("long").alias("positive"), F.round(F.array_max("embedding").cast("double"), 5).alias("top"))


@query("OPS", sql="SELECT c_nationkey, min(c_custkey) FILTER (c_mktsegment = 'BUILDING') AS building, count(DISTINCT c_mktsegment) AS n_segments FROM customer GROUP BY 1")
def op_maps(spark: SparkSession, sf: str) -> DataFrame:
    (c,) = _t(spark, sf, "customer")
    least = c.groupBy("c_nationkey", "c_mktsegment").agg(F.min("c_custkey").alias("m"))
    maps = least.groupBy("c_nationkey").agg(F.map_from_entries(F.collect_list(F.struct("c_mktsegment", "m"))).alias("x"))
    return maps.select("c_nationkey", F.col("x")["BUILDING"].alias("building"), F.size(F.map_keys("x")).cast("long").alias("n_segments"))


@query("OPS", sql="SELECT event_id, json_extract_string(props, '$.k')::INT AS k FROM events")
def op_json(spark: SparkSession, sf: str) -> DataFrame:
    (e,) = _t(spark, sf, "events")
    return e.select("event_id", F.try_variant_get(F.parse_json("props"), "$.k", "int").alias("k"))


# --- batch twins of the streams -----------------------------------------------------------------------------------


@query("SS-1", sql="SELECT strftime(date_trunc('hour', ts), '%Y-%m-%d %H') AS hour, event_type, count(*) AS n FROM events GROUP BY 1, 2")
def win_tumbling(spark: SparkSession, sf: str) -> DataFrame:
    return jobs.tumbling(read(spark, sf, "events")).select(F.date_format("start", "yyyy-MM-dd HH").alias("hour"), "event_type", "n")


@query("SS-2", sql="SELECT strftime(h, '%Y-%m-%d %H') AS hour, user_id, count(*) AS n FROM (SELECT user_id, unnest([date_trunc('hour', ts), date_trunc('hour', ts) - INTERVAL 1 HOUR]) AS h FROM events) GROUP BY 1, 2")
def win_sliding(spark: SparkSession, sf: str) -> DataFrame:
    return jobs.sliding(read(spark, sf, "events")).select(F.date_format("start", "yyyy-MM-dd HH").alias("hour"), "user_id", "n")


@query("SS-3", sql="""
WITH g AS (SELECT user_id, ts, CASE WHEN lag(ts) OVER w IS NULL OR ts - lag(ts) OVER w >= INTERVAL 30 MINUTE THEN 1 ELSE 0 END AS new FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)),
s AS (SELECT user_id, ts, sum(new) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS s FROM g)
SELECT user_id, epoch_us(min(ts)) AS start_us, count(*) AS n FROM s GROUP BY user_id, s""")
def win_session(spark: SparkSession, sf: str) -> DataFrame:
    return jobs.sessions(read(spark, sf, "events")).select("user_id", F.unix_micros("start").alias("start_us"), "n")


@query("SS-5", sql="SELECT event_id, event_type FROM events")
def dedup_log(spark: SparkSession, sf: str) -> DataFrame:
    events = read(spark, sf, "events")
    twice = events.union(events.filter("event_id % 3 = 0"))
    return jobs.deduplicated(twice).select("event_id", "event_type")


@query("SS-9", views=("acc",), sql="SELECT w.job AS write_job, r.job AS read_job FROM acc w JOIN acc r ON w.dataset = r.dataset AND w.mode = 'write' AND r.mode = 'read' AND r.ts >= w.ts AND r.ts <= w.ts + INTERVAL 1 HOUR")
def interval_join(spark: SparkSession, sf: str) -> DataFrame:
    log = views.access_log(spark, sf)
    return jobs.reads_after_writes(log.filter("mode = 'write'"), log.filter("mode = 'read'"))


def _roundtrip(form: str):
    def run(spark: SparkSession, sf: str) -> DataFrame:
        path, orders = shared_path(spark, form), read(spark, sf, "orders")
        formats.write(orders, path, form, partition_by=["o_orderstatus"])
        return formats.load(spark, path, form, orders.schema).select(orders.columns)

    run.__name__ = f"roundtrip_{form}"
    query("OPS", sql="SELECT * FROM orders")(run)


for _form in ("csv", "json", "orc"):
    _roundtrip(_form)


@query("OPS", "PF-1", sql="SELECT r_regionkey, '<article><h1>' || r_name || '</h1><table><tr><th>path</th><td>' || r_name || '</td></tr><tr><th>n</th><td>' || r_regionkey || '</td></tr></table></article>' AS page FROM region")
def udf_profile_pages(spark: SparkSession, sf: str) -> DataFrame:
    return read(spark, sf, "region").select("r_regionkey", udfs.html_pages()(F.struct(F.col("r_name").alias("path"), F.col("r_regionkey").alias("n"))).alias("page"))


@query("OPS", sql="SELECT event_type, round((sum(value) - min(value) - max(value)) / (count(value) - 2), 2) AS mean FROM events GROUP BY 1")
def udf_trimmed_mean(spark: SparkSession, sf: str) -> DataFrame:
    return read(spark, sf, "events").groupBy("event_type").agg(F.round(udfs.trimmed_mean()("value"), 2).alias("mean"))


@query("OPS", sql="SELECT l_returnflag, l_orderkey, l_linenumber, l_extendedprice FROM lineitem QUALIFY l_extendedprice = max(l_extendedprice) OVER (PARTITION BY l_returnflag)")
def udf_largest_by_group(spark: SparkSession, sf: str) -> DataFrame:
    rows = read(spark, sf, "lineitem").select("l_returnflag", "l_orderkey", "l_linenumber", "l_extendedprice")
    best = rows.groupBy("l_returnflag", (F.col("l_orderkey") % 64).alias("_s")).agg(F.max("l_extendedprice").alias("_m"))  # a group is cut down before it meets a task
    near = rows.withColumn("_s", F.col("l_orderkey") % 64).join(best, ["l_returnflag", "_s"]).filter("l_extendedprice = _m").select(rows.columns)
    return udfs.largest_by_group(near, "l_returnflag", "l_extendedprice")


@query("OPS", sql="SELECT o_orderkey, o_totalprice > 400000 AS large, o_orderkey % 3 + 0.5 * (o_totalprice > 400000)::INT AS score FROM orders WHERE NOT (o_orderstatus = 'F' OR o_orderkey % 5 = 0)")
def extension_calls(spark: SparkSession, sf: str) -> DataFrame:
    """An analyzer, two removal predicates and two signals, registered from outside."""
    ext = Extensions()
    ext.register("analyzer", "large")(lambda df: df.withColumn("large", F.col("o_totalprice") > 400000))
    ext.register("predicate", "final")(lambda: F.col("o_orderstatus") == "F")
    ext.register("predicate", "fifth")(lambda: F.col("o_orderkey") % 5 == 0)
    ext.register("signal", "rest")(lambda: F.col("o_orderkey") % 3)
    ext.register("signal", "large")(lambda: F.col("large").cast("int"))
    rows = ext.analyse(read(spark, sf, "orders")).filter(~ext.removable())
    return rows.select("o_orderkey", "large", static_importance(ext.signals({"rest": 1.0, "large": 0.5})).alias("score"))
