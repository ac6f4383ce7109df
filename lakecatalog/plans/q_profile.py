"""Queries over profiles, dashboards and monitors."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from lakecatalog.functions.abstraction import replace_date
from lakecatalog.operators import clusters
from lakecatalog.operators import content as ct
from lakecatalog.operators import profile as pr
from lakecatalog.operators import provenance as pv
from lakecatalog.plans.q_content import PAIRS, similar_documents, similar_membership
from lakecatalog.plans.registry import query
from lakecatalog.sources import views
from lakecatalog.sources.tables import read


def _edges(spark: SparkSession, sf: str) -> DataFrame:
    return pv.direct_edges(pv.links(views.access_log(spark, sf)))


@query("PF-1", views=("ord",), sql="""
WITH c AS (SELECT top, count(DISTINCT dataset) AS cluster_size FROM ord GROUP BY 1)
SELECT path, owner, 'NATION_' || team AS team_name, dc, round(bytes, 2) AS bytes, schema_label, cluster_size, strftime(created, '%Y-%m-%d') AS created, strftime(last_prov, '%Y-%m-%d') AS last_used FROM ord JOIN c USING (top) WHERE owner = 7""")
def profile_rows(spark: SparkSession, sf: str) -> DataFrame:
    """All groups of metadata of one owner's datasets; the owner's filter reaches the scan of every group."""
    files = views.order_files(spark, sf).filter("owner = 7")
    named = read(spark, sf, "nation").select(F.col("n_nationkey").alias("team"), F.col("n_name").alias("team_name"))
    assigned = clusters.assign_clusters(files.withColumn("dataset", F.col("dataset")), path="dataset")
    size = assigned.groupBy("cluster").agg(F.count_distinct("dataset").alias("cluster_size"))
    day = lambda c: F.date_format(c, "yyyy-MM-dd")
    return assigned.join(named, "team").join(size, "cluster").select("path", "owner", "team_name", "dc", F.round("bytes", 2).alias("bytes"), "schema_label", "cluster_size", day("created").alias("created"), day("last_prov").alias("last_used"))


@query("PF-2", views=("edge",), sql="""
WITH n AS (SELECT dst, count(*) AS n FROM edge GROUP BY 1), t AS (SELECT dst, '/lake/' || split_part(src, '/', 3) || '/<date>' AS src, max(last_ts) AS last_ts FROM edge GROUP BY 1, 2),
r AS (SELECT *, row_number() OVER (PARTITION BY dst ORDER BY last_ts DESC, src) AS r, count(*) OVER (PARTITION BY dst) AS nt FROM t)
SELECT dst, src, 'full' AS form FROM edge JOIN n USING (dst) WHERE n.n <= 4 UNION ALL SELECT dst, src, CASE WHEN nt <= 4 THEN 'clusters' ELSE 'latest' END FROM r JOIN n USING (dst) WHERE n.n > 4 AND (nt <= 4 OR r <= 3)""")
def profile_provenance(spark: SparkSession, sf: str) -> DataFrame:
    edges = _edges(spark, sf)
    return pr.shrink_provenance(edges, edges.withColumn("src", replace_date(F.col("src"))), 4, 3)


@query("PF-3", views=("doc",), sql="""
SELECT doc_id, CASE WHEN l.doc_id IS NOT NULL THEN CASE WHEN quality = 1 THEN 'good' ELSE 'bad' END ELSE format END AS label, CASE WHEN l.doc_id IS NOT NULL THEN 'user' ELSE 'inferred' END AS origin FROM doc LEFT JOIN labels l USING (doc_id)""")
def annotation_override(spark: SparkSession, sf: str) -> DataFrame:
    said = read(spark, sf, "labels").select("doc_id", F.when(F.col("quality") == 1, "good").otherwise("bad").alias("label"), F.lit(1).alias("ts"))
    inferred = views.documents(spark, sf).select("doc_id", F.col("format").alias("label"))
    return pr.override(inferred, said, "doc_id", "label")


@query("PF-4", sql="""SELECT path, 'SELECT ' || array_to_string(c, ', ') || ' FROM parquet.`' || path || '`' AS sql, 'spark.read.parquet("' || path || '").select("' || array_to_string(c, '", "') || '")' AS pyspark, 'spark.read().parquet("' || path || '").select("' || array_to_string(c, '", "') || '");' AS java
FROM (VALUES ('/lake/nation', ['n_nationkey', 'n_name', 'n_regionkey']), ('/lake/region', ['r_regionkey', 'r_name'])) t(path, c)""")
def access_snippets(spark: SparkSession, sf: str) -> DataFrame:
    listed = F.transform(F.sort_array(F.collect_list(F.struct("place", "field"))), lambda x: x["field"])
    one = lambda t: ct.named_fields(read(spark, sf, t)).agg(listed.alias("c")).select(F.lit(f"/lake/{t}").alias("path"), "c")
    rows = one("nation").union(one("region"))
    made = pr.snippets(F.col("path"), F.col("c"))
    return rows.select("path", *(v.alias(k) for k, v in made.items()))


@query("PF-5", views=("ship",), sql="SELECT 'job' AS kind, job::VARCHAR AS name, '/jobs/' || job || '#' || count(DISTINCT dataset) AS link FROM ship GROUP BY 2, job UNION ALL SELECT 'dataset', dataset, '/datasets/' || dataset || '#' || count(DISTINCT job) FROM ship GROUP BY dataset")
def cross_links(spark: SparkSession, sf: str) -> DataFrame:
    """Links between jobs and datasets, both ways, with how many lie behind each."""
    pairs = views.ship_log(spark, sf).select(F.col("job").cast("string").alias("job"), "dataset").distinct()
    link = lambda kind, at, key: pairs.groupBy(key).agg(F.count(F.lit(1)).alias("n")).select(F.lit(kind).alias("kind"), F.col(key).alias("name"), F.concat(F.lit(at), key, F.lit("#"), F.col("n").cast("string")).alias("link"))
    return link("job", "/jobs/", "job").union(link("dataset", "/datasets/", "dataset"))


@query("PF-6", sql=f"""WITH {PAIRS}, e AS (SELECT a AS doc_id, b AS similar_id, jaccard FROM j WHERE jaccard >= 0.8 UNION ALL SELECT b, a, jaccard FROM j WHERE jaccard >= 0.8)
SELECT doc_id, similar_id, jaccard, row_number() OVER (PARTITION BY doc_id ORDER BY jaccard DESC, similar_id) AS place FROM e QUALIFY place <= 3""")
def profile_similar(spark: SparkSession, sf: str) -> DataFrame:
    """The three datasets that are most like each one, by content; `similar_membership` has those of equal content."""
    return ct.similar_top(similar_documents(spark, sf), 3).select(F.col("dataset").alias("doc_id"), F.col("similar").alias("similar_id"), "jaccard", "place")


@query("PF-7", "W13", sql="SELECT source, CASE WHEN quality = 1 THEN 'described' ELSE 'rough' END AS tag, count(*) AS n, min(doc_id) AS first_id FROM documents JOIN labels USING (doc_id) GROUP BY 1, 2")
def annotations_by_tag(spark: SparkSession, sf: str) -> DataFrame:
    met = read(spark, sf, "documents").join(read(spark, sf, "labels"), "doc_id")
    return met.groupBy("source", F.when(F.col("quality") == 1, "described").otherwise("rough").alias("tag")).agg(F.count(F.lit(1)).alias("n"), F.min("doc_id").alias("first_id"))


@query("PF-9", "W13", views=("ord",), sql="SELECT dataset AS path, substr(md5(dataset), 1, 12) AS handle, substr(md5(min(top)), 1, 12) AS cluster_handle FROM ord GROUP BY 1")
def dataset_handles(spark: SparkSession, sf: str) -> DataFrame:
    rows = clusters.assign_clusters(views.order_datasets(spark, sf))
    return rows.select("path", pr.handle(F.col("path")).alias("handle"), pr.handle(F.col("cluster")).alias("cluster_handle"))


@query("PF-10", sql="""
WITH a AS (SELECT o_custkey, sum(o_totalprice) AS t FROM orders WHERE year(o_orderdate) = 1996 GROUP BY 1), b AS (SELECT o_custkey, sum(o_totalprice) AS t FROM orders WHERE year(o_orderdate) = 1997 GROUP BY 1)
SELECT CASE WHEN b.o_custkey IS NULL THEN 'left' WHEN a.o_custkey IS NULL THEN 'right' WHEN round(a.t, 2) <> round(b.t, 2) THEN 'changed' ELSE 'equal' END AS kind, count(*) AS n FROM a FULL JOIN b ON a.o_custkey = b.o_custkey GROUP BY 1""")
def dataset_diff(spark: SparkSession, sf: str) -> DataFrame:
    year = lambda y: read(spark, sf, "orders").filter(F.year("o_orderdate") == y).groupBy("o_custkey").agg(F.round(F.sum("o_totalprice"), 2).alias("t"))
    return pr.row_diff(year(1996), year(1997), "o_custkey")


@query("PF-10", sql="SELECT * FROM (VALUES ('orderkey', 'same'), ('custkey', 'dropped'), ('orderstatus', 'dropped'), ('totalprice', 'dropped'), ('orderdate', 'dropped'), ('orderpriority', 'dropped'), ('partkey', 'added'), ('suppkey', 'added'), ('linenumber', 'added'), ('quantity', 'added'), ('extendedprice', 'added'), ('discount', 'added'), ('tax', 'added'), ('returnflag', 'added'), ('linestatus', 'added'), ('shipdate', 'added')) t(field, change)")
def schema_diff(spark: SparkSession, sf: str) -> DataFrame:
    fields = lambda t: ct.named_fields(read(spark, sf, t)).select(F.substring("field", 3, 1000).alias("field"), "kind")
    return pr.field_diff(fields("orders"), fields("lineitem"))


@query("DB-1", views=("ord", "status"), sql="""
WITH h AS (SELECT row_key, round(count(*) FILTER (ok) / count(*), 6) AS ok_share FROM status GROUP BY 1)
SELECT team, count(DISTINCT dataset) AS n_datasets, round(sum(bytes), 2) AS bytes, count(DISTINCT owner) AS n_owners, round(avg(ok_share), 4) AS health, dc <> 'EUROPE' AS online FROM ord LEFT JOIN h ON row_key = owner GROUP BY team, dc""")
def team_dashboard(spark: SparkSession, sf: str) -> DataFrame:
    """Datasets, size and health by team; one data centre is offline."""
    health = views.status_log(spark, sf).groupBy("row_key").agg(F.round(F.count(F.when(F.col("ok"), 1)) / F.count(F.lit(1)), 6).alias("ok_share"))
    met = views.order_files(spark, sf).join(health, F.col("owner") == F.col("row_key"), "left")
    return met.groupBy("team", "dc").agg(F.count_distinct("dataset").alias("n_datasets"), F.round(F.sum("bytes"), 2).alias("bytes"), F.count_distinct("owner").alias("n_owners"), F.round(F.avg("ok_share"), 4).alias("health")).select("team", "n_datasets", "bytes", "n_owners", "health", (F.col("dc") != "EUROPE").alias("online"))


@query("DB-2", views=("ord",), sql="SELECT segment, dc, schema_label, count(*) AS n FROM ord GROUP BY CUBE (segment, dc, schema_label)")
def dashboard_cube(spark: SparkSession, sf: str) -> DataFrame:
    return views.order_files(spark, sf).cube("segment", "dc", "schema_label").agg(F.count(F.lit(1)).alias("n"))


@query("DB-2", views=("ord",), sql="SELECT dc, team, count(*) AS n FROM ord GROUP BY ROLLUP (dc, team)")
def dashboard_rollup(spark: SparkSession, sf: str) -> DataFrame:
    return views.order_files(spark, sf).rollup("dc", "team").agg(F.count(F.lit(1)).alias("n"))


@query("MO-1", views=("ord",), sql="SELECT top AS cluster, count(*) AS n_shards, count(*) BETWEEN 2 AND 20 AS ok FROM ord GROUP BY 1")
def check_shards(spark: SparkSession, sf: str) -> DataFrame:
    files = clusters.assign_clusters(views.order_files(spark, sf), path="dataset").groupBy("cluster").agg(F.count(F.lit(1)).alias("n_shards"))
    return pr.check(files, {"shards": F.col("n_shards").between(2, 20)}).select("cluster", "n_shards", "ok")


@query("MO-1", "SS-8", sql="SELECT strftime(ts, '%Y-%m-%d') AS day, count(*) AS n, r.rule, CASE r.rule WHEN 'rows' THEN count(*) >= 300 ELSE count(*) FILTER (value IS NULL) = 0 END AS ok FROM events, (SELECT unnest(['rows', 'nulls']) AS rule) r GROUP BY 1, 3")
def check_rows(spark: SparkSession, sf: str) -> DataFrame:
    days = read(spark, sf, "events").groupBy(F.date_format("ts", "yyyy-MM-dd").alias("day")).agg(F.count(F.lit(1)).alias("n"), F.count(F.when(F.col("value").isNull(), 1)).alias("nulls"))
    return pr.check(days, {"rows": F.col("n") >= 300, "nulls": F.col("nulls") == 0}).select("day", "n", "rule", "ok")


@query("MO-1", views=("acc",), sql="WITH k AS (SELECT DISTINCT split_part(dataset, '/', 3) AS cluster, split_part(dataset, '/', 4) AS day FROM acc) SELECT cluster, count(*) AS n_days, count(*) = (SELECT count(DISTINCT day) FROM k) AS ok FROM k GROUP BY 1")
def check_availability(spark: SparkSession, sf: str) -> DataFrame:
    """Each cluster has a dataset for every day that any cluster has."""
    k = views.access_log(spark, sf).select(F.split_part("dataset", F.lit("/"), F.lit(3)).alias("cluster"), F.split_part("dataset", F.lit("/"), F.lit(4)).alias("day")).distinct()
    days = k.agg(F.count_distinct("day").alias("all_days"))
    return k.groupBy("cluster").agg(F.count(F.lit(1)).alias("n_days")).crossJoin(F.broadcast(days)).select("cluster", "n_days", (F.col("n_days") == F.col("all_days")).alias("ok"))


@query("MO-2", sql="""
WITH h AS (SELECT year(l_shipdate) AS y, least(greatest(floor(l_extendedprice / 10000)::INT, 0), 10) AS bin, count(*) AS n FROM lineitem WHERE year(l_shipdate) IN (1996, 1999) GROUP BY 1, 2),
b AS (SELECT bin, coalesce(sum(n) FILTER (y = 1996), 0) AS na, coalesce(sum(n) FILTER (y = 1999), 0) AS nb FROM h GROUP BY 1), s AS (SELECT bin, na / (SELECT sum(na) FROM b) AS p, nb / (SELECT sum(nb) FROM b) AS q FROM b),
g AS (SELECT p, q, abs(sum(p) OVER (ORDER BY bin) - sum(q) OVER (ORDER BY bin)) AS gap FROM s)
SELECT round(sum(abs(p - q)) / 2, 6) AS total_variation, round(sum((greatest(p, 1e-6) - greatest(q, 1e-6)) * ln(greatest(p, 1e-6) / greatest(q, 1e-6))), 6) AS stability_index, round(max(gap), 6) AS ks FROM g""")
def check_distribution(spark: SparkSession, sf: str) -> DataFrame:
    def year(y: int) -> DataFrame:
        return read(spark, sf, "lineitem").filter(F.year("l_shipdate") == y).select(F.least(F.greatest(F.floor(F.col("l_extendedprice") / 10000), F.lit(0)), F.lit(10)).alias("bin")).groupBy("bin").agg(F.count(F.lit(1)).alias("n"))

    return pr.compare_distribution(year(1996), year(1999))


GROWTH = """v AS (SELECT event_type AS c, strftime(ts, '%Y-%m-%d') AS day, count(*)::DOUBLE AS n FROM events GROUP BY 1, 2),
r AS (SELECT *, lag(n) OVER w AS b, ln(n / lag(n) OVER w) AS r FROM v WINDOW w AS (PARTITION BY c ORDER BY day)),
e AS (SELECT c, day, n, b * exp(avg(r) OVER (PARTITION BY c ORDER BY day ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING)) AS e FROM r)"""


def _versions(spark: SparkSession, sf: str) -> DataFrame:
    return read(spark, sf, "events").groupBy(F.col("event_type").alias("c"), F.date_format("ts", "yyyy-MM-dd").alias("day")).agg(F.count(F.lit(1)).cast("double").alias("n"))


@query("MO-3", "W11", sql=f"WITH {GROWTH} SELECT c, day, n, round(e * 0.7, 4) AS low, round(e * 1.3, 4) AS high, n BETWEEN round(e * 0.7, 4) AND round(e * 1.3, 4) AS ok FROM e WHERE e IS NOT NULL")
def learned_growth(spark: SparkSession, sf: str) -> DataFrame:
    return pr.learn_growth(_versions(spark, sf), by="c", order="day", size="n", tolerance=0.3)


@query("MO-4", sql="WITH v AS (SELECT event_type AS c, strftime(ts, '%Y-%m-%d') AS day, count(*)::DOUBLE AS n FROM events GROUP BY 1, 2), r AS (SELECT c, n / lag(n) OVER (PARTITION BY c ORDER BY day) AS r FROM v) SELECT c, round(quantile_cont(r, 0.5), 6) AS median_ratio FROM r GROUP BY 1")
def learned_median(spark: SparkSession, sf: str) -> DataFrame:
    from pyspark.sql import Window

    r = _versions(spark, sf).withColumn("r", F.col("n") / F.lag("n").over(Window.partitionBy("c").orderBy("day")))
    return r.groupBy("c").agg(F.round(F.percentile("r", F.lit(0.5)), 6).alias("median_ratio"))


@query("MO-4", sql="WITH v AS (SELECT event_type AS c, date_diff('day', DATE '2024-01-01', ts::DATE)::DOUBLE AS x, count(*)::DOUBLE AS n FROM events GROUP BY 1, 2) SELECT c, round(regr_slope(n, x), 6) AS slope, round(regr_intercept(n, x), 6) AS start FROM v GROUP BY 1")
def learned_linear(spark: SparkSession, sf: str) -> DataFrame:
    v = _versions(spark, sf).withColumn("x", F.datediff(F.to_date("day"), F.lit("2024-01-01").cast("date")).cast("double"))
    return v.groupBy("c").agg(F.round(F.regr_slope("n", "x"), 6).alias("slope"), F.round(F.regr_intercept("n", "x"), 6).alias("start"))


@query("MO-5", views=("ord",), sql="""
WITH c AS (SELECT 'order/' || shard AS dataset FROM ord WHERE bytes > 495000), o AS (SELECT 'order/' || shard AS dataset, owner AS owner FROM ord),
a AS (SELECT DISTINCT 'order/' || l_orderkey AS dataset, l_suppkey AS supplier FROM lineitem)
SELECT c.dataset, 'size' AS rule, owner::BIGINT AS owner, 'owner' AS reason FROM c JOIN o USING (dataset) UNION SELECT c.dataset, 'size', supplier + 1000000, 'root cause' FROM c JOIN a USING (dataset)""")
def alerts(spark: SparkSession, sf: str) -> DataFrame:
    files = views.order_files(spark, sf).select(F.concat(F.lit("order/"), F.col("shard").cast("string")).alias("dataset"), "owner", "bytes")
    checks = pr.check(files.select("dataset", "bytes"), {"size": F.col("bytes") <= 495000}).select("dataset", "rule", "ok")
    line = read(spark, sf, "lineitem")
    above = line.select(F.concat(F.lit("order/"), F.col("l_orderkey").cast("string")).alias("dataset"), F.concat(F.lit("supplier/"), F.col("l_suppkey").cast("string")).alias("cause")).distinct()
    suppliers = line.select(F.concat(F.lit("supplier/"), F.col("l_suppkey").cast("string")).alias("dataset"), (F.col("l_suppkey") + 1000000).alias("owner")).distinct()
    return pr.alerts(checks, files.select("dataset", "owner").union(suppliers), above)


@query("MO-A", sql=f"""WITH v0 AS (SELECT event_type AS c, strftime(ts, '%Y-%m-%d') AS day, count(*)::DOUBLE AS n FROM events GROUP BY 1, 2), f AS (SELECT c, day, CASE WHEN day IN ('2024-01-10', '2024-01-20') THEN floor(n / 4) + 1 ELSE n END AS n, day IN ('2024-01-10', '2024-01-20') AS bad FROM v0),
{GROWTH.split('r AS', 1)[0].split('v AS')[0]}r AS (SELECT *, lag(n) OVER w AS b, ln(n / lag(n) OVER w) AS r FROM f WINDOW w AS (PARTITION BY c ORDER BY day)), e AS (SELECT *, b * exp(avg(r) OVER (PARTITION BY c ORDER BY day ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING)) AS e FROM r),
k AS (SELECT bad, n < round(e * 0.7, 4) AS low FROM e WHERE e IS NOT NULL)
SELECT count(*) FILTER (bad) AS n_faults, count(*) FILTER (bad AND low) AS n_caught, count(*) FILTER (low) AS n_alerts, round(count(*) FILTER (bad AND low) / count(*) FILTER (bad), 6) AS recall FROM k""")
def alert_quality(spark: SparkSession, sf: str) -> DataFrame:
    """Two days lose three quarters of their rows: how many of those the learned range reports."""
    bad = F.col("day").isin("2024-01-10", "2024-01-20")
    v = _versions(spark, sf).withColumn("n", F.when(bad, F.floor(F.col("n") / 4) + 1).otherwise(F.col("n")).cast("double"))
    k = pr.learn_growth(v, by="c", order="day", size="n", tolerance=0.3).select(bad.alias("bad"), (F.col("n") < F.col("low")).alias("low"))
    n = lambda c: F.count(F.when(c, 1))
    return k.agg(n(F.col("bad")).alias("n_faults"), n(F.col("bad") & F.col("low")).alias("n_caught"), n(F.col("low")).alias("n_alerts"), F.round(n(F.col("bad") & F.col("low")) / n(F.col("bad")), 6).alias("recall"))


@query("PV-13", "W13", sql=f"""WITH {PAIRS}, q AS (SELECT doc_id, min(doc_id) OVER (PARTITION BY l) AS rep FROM z),
e AS (SELECT a, b, jaccard FROM j WHERE jaccard >= 0.8 UNION ALL SELECT rep, doc_id, 1.0 FROM q WHERE rep <> doc_id), f AS (SELECT a AS master, b AS copy, jaccard FROM e UNION ALL SELECT b, a, jaccard FROM e)
SELECT master, copy, jaccard::DOUBLE AS jaccard, m.source <> c.source AS crosses FROM f JOIN documents m ON m.doc_id = master JOIN documents c ON c.doc_id = copy WHERE master % 2 = 0 AND m.n_chars // 64 = c.n_chars // 64""")
def derived_copies(spark: SparkSession, sf: str) -> DataFrame:
    """A copy is a dataset that a job made of another (an edge) and that is like it (content): near ones among the
    representatives, equal ones from the representative."""
    docs = read(spark, sf, "documents")
    member = similar_membership(spark, sf).filter("doc_id <> rep").select(F.col("rep").alias("a"), F.col("doc_id").alias("b"), F.lit(1.0).alias("jaccard"))
    found = pv.derived_copies(similar_documents(spark, sf).union(member), views.document_log(spark, sf))
    source = lambda key, name: docs.select(F.col("doc_id").alias(key), F.col("source").alias(name))
    return found.join(source("master", "sm"), "master").join(source("copy", "sc"), "copy").select("master", "copy", "jaccard", (F.col("sm") != F.col("sc")).alias("crosses"))


@query("W12", views=("doc", "chain"), sql="""
WITH hits AS (SELECT doc_id, path, store, sensitive FROM doc WHERE list_contains(string_split(replace(lower(text), chr(10), ' '), ' '), 'license.') OR list_contains(string_split(replace(lower(text), chr(10), ' '), ' '), 'license,')),
used AS (SELECT 'conv/' || (doc_id % 100) || '/0' AS src, doc_id, path, store, sensitive FROM hits), imp AS (SELECT doc_id, path, store, sensitive, count(dst) AS n_below FROM used LEFT JOIN (SELECT 'conv/' || a.conv_id || '/' || a.turn AS src, b.turn AS dst FROM conversations a JOIN conversations b ON a.conv_id = b.conv_id AND a.turn < b.turn) USING (src) GROUP BY 1, 2, 3, 4)
SELECT store AS team, count(*) AS n_found, sum(n_below)::BIGINT AS n_below, count(*) FILTER (sensitive) AS n_alerts, count(DISTINCT CASE WHEN sensitive AND n_below > 0 THEN (doc_id % 100) % 7 END) AS n_notified FROM imp GROUP BY 1""")
def team_story(spark: SparkSession, sf: str) -> DataFrame:
    """A team looks for datasets by a word, follows what is made of them, is alerted to sensitive ones, and notifies the
    owners of what lies below: search, closure, checks and impact in one plan."""
    docs = views.documents(spark, sf)
    words = F.split(F.regexp_replace(F.lower("text"), "\n", " "), " ")
    hits = docs.filter(F.array_contains(words, "license.") | F.array_contains(words, "license,"))
    hits = hits.select("doc_id", "path", "store", "sensitive", F.concat(F.lit("conv/"), (F.col("doc_id") % 100).cast("string"), F.lit("/0")).alias("src"))
    below = pv.closure_full(views.chain_edges(spark, sf), doubling=True).groupBy("src").agg(F.count(F.lit(1)).alias("n"))
    checked = pr.check(hits.join(below, "src", "left"), {"sensitive": ~F.col("sensitive")})
    owner = F.when(~F.col("ok") & (F.col("n") > 0), (F.col("doc_id") % 100) % 7)
    found = (F.count(F.lit(1)).alias("n_found"), F.sum(F.coalesce("n", F.lit(0))).alias("n_below"))
    return checked.groupBy(F.col("store").alias("team")).agg(*found, F.count(F.when(~F.col("ok"), 1)).alias("n_alerts"), F.count_distinct(owner).alias("n_notified"))
