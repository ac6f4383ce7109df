"""Queries over the index, atoms, scores and facets. Datasets are those of the access log."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from lakecatalog.functions.abstraction import replace_date
from lakecatalog.operators import provenance as pv
from lakecatalog.operators.provenance import materialised, portable_hash
from lakecatalog.plans.registry import query
from lakecatalog.search import index as ix
from lakecatalog.search import query as qy
from lakecatalog.sources import views
from lakecatalog.sources.staging import shared_path
from lakecatalog.sources.tables import read


def _datasets(spark: SparkSession, sf: str) -> DataFrame:
    """path, k, day, owner, kind, definition, described of every dataset of the log, by rules on its path."""
    d = views.access_log(spark, sf).select(F.col("dataset").alias("path")).distinct()
    k = F.substring(F.split_part("path", F.lit("/"), F.lit(3)), 2, 9).cast("int")
    d = d.withColumn("k", k).withColumn("day", F.split_part("path", F.lit("/"), F.lit(4)))
    return d.withColumns({"owner": F.concat(F.lit("team"), (F.col("k") % 7).cast("string")), "kind": F.when(F.col("k") % 3 == 0, "log").when(F.col("k") % 3 == 1, "table").otherwise("wide"), "definition": F.concat(F.lit("ns.pkg"), (F.col("k") % 5).cast("string"), F.lit(".Rec"), (F.col("k") % 4).cast("string")), "described": portable_hash(F.col("path")) % 10 < 3})


#: Buckets of the stored index; a look-up reads those of its tokens.
BUCKETS = 32
_STORED: dict[tuple[str, str], str] = {}


def _index(spark: SparkSession, sf: str) -> DataFrame:
    """The index as it stands in its table, bucketed by token; built when this application first asks for it."""
    key = (spark.sparkContext.applicationId, sf)
    table = _STORED.get(key)
    if table is None or not spark.catalog.tableExists(table):
        _STORED[key] = table = f"postings_{uuid.uuid4().hex}"
        ix.write_index(_built(spark, sf), table, BUCKETS, shared_path(spark, "postings"))
    return spark.table(table)


def _built(spark: SparkSession, sf: str) -> DataFrame:
    d = _datasets(spark, sf)
    log = views.access_log(spark, sf)
    users = read(spark, sf, "events").select(F.col("event_id").alias("job"), F.concat(F.lit("u"), F.col("user_id").cast("string")).alias("user"))
    used = log.join(users, "job").select("dataset", "mode", "user").distinct()
    edges = pv.direct_edges(pv.links(log))
    top = lambda c: F.split_part(replace_date(F.col(c)), F.lit("/"), F.lit(3))
    only = lambda c: F.array(F.col(c))
    parts = [
        ix.section(d, "path", "path", F.array_remove(F.split("path", "/"), "")), ix.section(d, "owner", "path", only("owner")), ix.section(d, "kind", "path", only("kind")), ix.section(d, "definition", "path", F.split("definition", r"\.")),
        ix.section(used.filter("mode = 'read'"), "reader", "dataset", only("user")), ix.section(used.filter("mode = 'write'"), "writer", "dataset", only("user")),
        ix.section(edges.select("src", top("dst").alias("t")).distinct(), "in_downstream", "src", only("t")), ix.section(edges.select("dst", top("src").alias("t")).distinct(), "in_upstream", "dst", only("t")),
    ]
    return ix.build_index(*parts)


DATASETS = """ds AS (SELECT path, k, string_split(path, '/')[4] AS day, 'team' || (k % 7) AS owner, CASE k % 3 WHEN 0 THEN 'log' WHEN 1 THEN 'table' ELSE 'wide' END AS kind, 'ns.pkg' || (k % 5) || '.Rec' || (k % 4) AS definition, ('0x' || substr(md5(path), 1, 8))::BIGINT % 10 < 3 AS described
  FROM (SELECT DISTINCT dataset AS path, substr(string_split(dataset, '/')[3], 2)::INT AS k FROM acc))"""
POSTINGS = f"""{DATASETS}, us AS (SELECT DISTINCT dataset, mode, 'u' || user_id AS u FROM acc JOIN events ON job = event_id),
po AS (SELECT unnest(['lake', 'k' || k, day]) AS token, 'path' AS section, path, unnest([1, 2, 3]) AS pos FROM ds UNION ALL SELECT owner, 'owner', path, 1 FROM ds UNION ALL SELECT kind, 'kind', path, 1 FROM ds
  UNION ALL SELECT lower(unnest(string_split(definition, '.'))), 'definition', path, unnest([1, 2, 3]) FROM ds UNION ALL SELECT u, 'reader', dataset, 1 FROM us WHERE mode = 'read' UNION ALL SELECT u, 'writer', dataset, 1 FROM us WHERE mode = 'write'
  UNION ALL SELECT DISTINCT string_split(dst, '/')[3], 'in_downstream', src, 1 FROM edge UNION ALL SELECT DISTINCT string_split(src, '/')[3], 'in_upstream', dst, 1 FROM edge)"""


def _hits(spark: SparkSession, sf: str, text: str) -> DataFrame:
    return qy.search(_index(spark, sf), qy.parse_query(text))


@query("SR-1", "SR-3", views=("edge",), sql=f"WITH {POSTINGS} SELECT token, section, path, pos FROM po")
def build_postings(spark: SparkSession, sf: str) -> DataFrame:
    return _index(spark, sf)


@query("SR-2", views=("edge",), sql=f"WITH {POSTINGS} SELECT path, section, count(*) AS tf FROM po WHERE token = 'k7' GROUP BY 1, 2")
def search_unqualified(spark: SparkSession, sf: str) -> DataFrame:
    return _hits(spark, sf, "k7").select("path", "section", "tf")


@query("SR-2", views=("edge",), sql=f"WITH {DATASETS} SELECT path FROM ds WHERE k = 7")
def search_qualified(spark: SparkSession, sf: str) -> DataFrame:
    return _hits(spark, sf, "path:k7").select("path")


def _by_section(name: str, text: str, where: str):
    def run(spark: SparkSession, sf: str) -> DataFrame:
        return _hits(spark, sf, text).select("path").distinct()

    run.__name__ = f"search_by_{name}"
    query("SR-3", "W7", views=("edge",), sql=f"WITH {POSTINGS} SELECT DISTINCT path FROM po WHERE {where}")(run)


for _name, _text, _where in (
    ("path", "path:2024-01-05", "section = 'path' AND token = '2024-01-05'"),
    ("definition", "definition:rec2", "section = 'definition' AND token = 'rec2'"),
    ("reader", "read_by:u17", "section = 'reader' AND token = 'u17'"),
    ("writer", "written_by:u17", "section = 'writer' AND token = 'u17'"),
    ("downstream_of", "downstream_of:k3", "section = 'in_upstream' AND token = 'k3'"),
    ("upstream_of", "upstream_of:k3", "section = 'in_downstream' AND token = 'k3'"),
    ("kind", "kind:log", "section = 'kind' AND token = 'log'"),
    ("owner", "owner:team4", "section = 'owner' AND token = 'team4'"),
):
    _by_section(_name, _text, _where)


@query("SR-4", views=("url", "acc"), sql="SELECT page_id::VARCHAR AS hit FROM url WHERE contains('/' || norm || '/', '/en/676/') UNION ALL SELECT DISTINCT dataset FROM acc WHERE contains(dataset || '/', '/k5/2024-01-03/')")
def search_path_phrase(spark: SparkSession, sf: str) -> DataFrame:
    urls = ix.section(views.page_urls(spark, sf).withColumn("id", F.col("page_id").cast("string")), "path", "id", F.col("segments"))
    found = qy.match_parts(urls, "path", ("en", "676")).select(F.col("path").alias("hit"))
    return found.union(qy.match_parts(_index(spark, sf), "path", ("k5", "2024-01-03")).select("path"))


@query("SR-5", views=("url",), sql="SELECT page_id FROM url WHERE contains('/' || norm || '/', '/en/676/')")
def search_path_ngrams(spark: SparkSession, sf: str) -> DataFrame:
    urls = views.page_urls(spark, sf)
    return ix.ngram_index(urls, "page_id", F.col("segments")).filter("token = 'en/676'").select(F.col("path").alias("page_id"))


@query("SR-A1", views=("url",), sql="""
SELECT (SELECT count(*) FROM (SELECT page_id, unnest(segments) AS s FROM url)) AS n_postings, (SELECT count(*) FROM (SELECT DISTINCT page_id, array_to_string(segments[i:j], '/') FROM url, range(1, 12) a(i), range(1, 12) b(j) WHERE i <= j AND j <= len(segments))) AS n_runs""")
def index_blowup(spark: SparkSession, sf: str) -> DataFrame:
    urls = views.page_urls(spark, sf)
    a = ix.section(urls, "path", "page_id", F.col("segments")).agg(F.count(F.lit(1)).alias("n_postings"))
    return a.crossJoin(F.broadcast(ix.ngram_index(urls, "page_id", F.col("segments")).agg(F.count(F.lit(1)).alias("n_runs"))))


@query("SR-6", views=("acc",), sql=f"WITH {DATASETS} SELECT path FROM ds WHERE k % 5 = 2 AND k % 4 = 1")
def search_namespace(spark: SparkSession, sf: str) -> DataFrame:
    return _hits(spark, sf, "definition:pkg2.Rec1").select("path")


MULTI = "po1 AS (SELECT DISTINCT path FROM po WHERE section = 'kind' AND token = 'log'), po2 AS (SELECT DISTINCT path FROM po WHERE (section = 'owner' AND token = 'team1') OR (section = 'owner' AND token = 'team2')), po3 AS (SELECT DISTINCT path FROM po WHERE section = 'reader' AND token = 'u3'), mt AS (SELECT path FROM po1 SEMI JOIN po2 USING (path) ANTI JOIN po3 USING (path))"
MULTI_TEXT = "kind:log owner:team1 OR owner:team2 -read_by:u3"


@query("SR-7", views=("edge",), sql=f"WITH {POSTINGS}, {MULTI} SELECT path FROM mt")
def search_multi(spark: SparkSession, sf: str) -> DataFrame:
    return _hits(spark, sf, MULTI_TEXT).select("path").distinct()


WEIGHTS_SQL = "CASE section " + " ".join(f"WHEN '{k}' THEN {v}" for k, v in qy.WEIGHTS.items()) + " END"
RANKED = """ht AS (SELECT path, section, count(*) AS tf FROM po WHERE token = 'k7' GROUP BY 1, 2), fr AS (SELECT count(DISTINCT path) AS df FROM ht), bl AS (SELECT src, count(DISTINCT dst) AS n_below FROM edge GROUP BY 1),
tx AS (SELECT path, sum({weights} * ln(1.0 + (SELECT count(*) FROM ds)::DOUBLE / df) * (1 + ln(tf))) AS text FROM ht, fr GROUP BY 1),
rk AS (SELECT tx.path, round(text + {fan} * least(ln(1.0 + coalesce(n_below, 0)), 3.0) + {desc} * described::INT, 4) AS score FROM tx JOIN ds ON tx.path = ds.path LEFT JOIN bl ON bl.src = tx.path)"""


def _ranked(spark: SparkSession, sf: str, weights: dict[str, float] | None = None) -> DataFrame:
    d = _datasets(spark, sf)
    below = pv.direct_edges(pv.links(views.access_log(spark, sf))).groupBy(F.col("src").alias("path")).agg(F.count_distinct("dst").alias("n_below"))
    static = d.join(below, "path", "left").select("path", "n_below", "described")
    hits = materialised(_hits(spark, sf, "k7"), "hits")
    return qy.rank(hits, static, d.count(), qy.frequencies(hits), weights)


@query("SR-8", views=("edge",), sql=f"WITH {POSTINGS}, {RANKED.format(weights=WEIGHTS_SQL, fan=0.7, desc=1.0)} SELECT path, score FROM rk")
def search_ranked(spark: SparkSession, sf: str) -> DataFrame:
    return _ranked(spark, sf)


@query("SR-9", views=("edge",), sql=f"WITH {POSTINGS}, {RANKED.format(weights=WEIGHTS_SQL, fan=0, desc=1.0)} SELECT path, score FROM rk")
def search_ablation(spark: SparkSession, sf: str) -> DataFrame:
    """Fan-out switched off."""
    return _ranked(spark, sf, qy.WEIGHTS | {"fan_out": 0.0})


@query("SR-10", views=("edge",), sql=f"WITH {POSTINGS} SELECT DISTINCT po.path FROM po JOIN ds ON po.path = ds.path WHERE token = 'k7' AND NOT (ds.k % 11 = 0 OR ds.day < '2024-01-08')")
def search_visible(spark: SparkSession, sf: str) -> DataFrame:
    """Sensitive and experimental datasets, by annotation, stay out of sight."""
    hidden = _datasets(spark, sf).filter("k % 11 = 0 or day < '2024-01-08'")
    return _hits(spark, sf, "k7").select("path").distinct().join(hidden, "path", "left_anti")


@query("SR-11", views=("edge",), sql=f"WITH {POSTINGS}, {RANKED.format(weights=WEIGHTS_SQL, fan=0.7, desc=1.0)} SELECT path, score FROM rk ORDER BY score DESC, path LIMIT 10")
def search_topk(spark: SparkSession, sf: str) -> DataFrame:
    return qy.topk(_ranked(spark, sf), 10)


@query("SR-12", views=("edge",), sql=f"WITH {POSTINGS}, h AS (SELECT DISTINCT path FROM po WHERE token = 'k7'), j AS (SELECT ds.* FROM ds SEMI JOIN h USING (path)) SELECT 'owner' AS facet, owner AS value, count(*) AS n FROM j GROUP BY 2 UNION ALL SELECT 'kind', kind, count(*) FROM j GROUP BY 2 UNION ALL SELECT 'day', day, count(*) FROM j GROUP BY 2")
def search_facets(spark: SparkSession, sf: str) -> DataFrame:
    hits = _datasets(spark, sf).join(_hits(spark, sf, "k7").select("path").distinct(), "path", "left_semi")
    return qy.facets(hits, ["owner", "kind", "day"])


@query("SR-13", views=("edge",), sql=f"WITH {POSTINGS}, h AS (SELECT DISTINCT path FROM po WHERE token = 'k7'), j AS (SELECT ds.* FROM ds SEMI JOIN h USING (path) WHERE owner = 'team0') SELECT 'kind' AS facet, kind AS value, count(*) AS n FROM j GROUP BY 2 UNION ALL SELECT 'day', day, count(*) FROM j GROUP BY 2")
def search_drilldown(spark: SparkSession, sf: str) -> DataFrame:
    hits = _datasets(spark, sf).join(_hits(spark, sf, "k7 owner:team0").select("path").distinct(), "path", "left_semi")
    return qy.facets(hits, ["kind", "day"])


@query("SR-14", "W13", views=("edge",), sql=f"WITH {POSTINGS} SELECT path FROM ds WHERE owner = 'team5' AND path IN (SELECT path FROM po WHERE token = '2024-01-20')")
def refind(spark: SparkSession, sf: str) -> DataFrame:
    return _hits(spark, sf, "owner:team5 2024-01-20").select("path").distinct()


@query("SR-15", "W13", views=("acc",), sql=f"WITH {DATASETS} SELECT owner, count(*) AS n_datasets FROM ds WHERE k % 5 = 3 AND k % 4 = 2 GROUP BY 1")
def audit_definition(spark: SparkSession, sf: str) -> DataFrame:
    hits = _hits(spark, sf, "definition:pkg3.Rec2").select("path").distinct()
    return _datasets(spark, sf).join(hits, "path", "left_semi").groupBy("owner").agg(F.count(F.lit(1)).alias("n_datasets"))


@query("SR-16", views=("acc",), sql=f"WITH {DATASETS} SELECT path FROM ds JOIN nation ON n_nationkey = k % 25 WHERE n_name = 'NATION_6'")
def search_entity(spark: SparkSession, sf: str) -> DataFrame:
    """Names of matched entities are tokens of a section of their own."""
    nation = read(spark, sf, "nation").select(F.col("n_nationkey").alias("e"), "n_name")
    named = _datasets(spark, sf).join(nation, F.col("k") % 25 == F.col("e"))
    index = ix.section(named, "entity", "path", F.array(F.col("n_name")))
    return qy.search(index, qy.parse_query("entity:nation_6")).select("path")


@query("SR-A2", sql="""
WITH b AS (SELECT item_id, unnest(list_distinct(regexp_extract_all(lower(text), '[a-z0-9]+')[1:8])) AS token FROM benchmark), d AS (SELECT doc_id, unnest(list_distinct(regexp_extract_all(lower(text), '[a-z0-9]+'))) AS token FROM documents),
n AS (SELECT token, count(*) AS df FROM d GROUP BY 1), s AS (SELECT item_id, doc_id, round(sum(ln(1.0 + (SELECT count(*) FROM documents)::DOUBLE / df)), 4) AS score FROM b JOIN d USING (token) JOIN n USING (token) GROUP BY 1, 2),
r AS (SELECT *, row_number() OVER (PARTITION BY item_id ORDER BY score DESC, doc_id) AS place FROM s),
t AS (SELECT item_id, doc_id FROM benchmark b JOIN documents d ON contains(d.text, b.text)), p AS (SELECT r.item_id, min(place) AS place FROM r JOIN t USING (item_id, doc_id) GROUP BY 1)
SELECT count(*) AS n_queries, count(*) FILTER (place = 1) AS first, count(*) FILTER (place <= 10) AS in_ten, round(avg(1.0 / place), 4) AS mrr FROM p""")
def search_known_item(spark: SparkSession, sf: str) -> DataFrame:
    """Each passage's first words as a query for the documents that hold it."""
    words = F.regexp_extract_all(F.lower("text"), F.lit("[a-z0-9]+"), F.lit(0))
    bench, docs = read(spark, sf, "benchmark"), read(spark, sf, "documents")
    b = bench.select("item_id", F.explode(F.array_distinct(F.slice(words, 1, 8))).alias("token"))
    d = docs.select("doc_id", F.explode(F.array_distinct(words)).alias("token")).join(b.select("token").distinct(), "token", "left_semi")
    n = docs.count()
    df = d.groupBy("token").agg(F.count(F.lit(1)).alias("df"))
    s = b.join(d, "token").join(df, "token").groupBy("item_id", F.col("doc_id").alias("path")).agg(F.round(F.sum(F.ln(F.lit(1.0) + F.lit(float(n)) / F.col("df"))), 4).alias("score"))
    # a document that holds the passage has its first words too, so only scored pairs are looked at
    scored = s.join(bench.select("item_id", F.col("text").alias("passage")), "item_id").join(docs.select(F.col("doc_id").alias("path"), "text"), "path")
    held = scored.filter(F.expr("contains(text, passage)")).select(F.col("item_id").alias("i"), F.col("path").alias("d"))
    marked = s.join(held, (F.col("item_id") == F.col("i")) & (F.col("path") == F.col("d")), "left")
    p = qy.best_position(marked, "item_id", F.col("i").isNotNull())
    return p.agg(F.count(F.lit(1)).alias("n_queries"), F.count(F.when(F.col("place") == 1, 1)).alias("first"), F.count(F.when(F.col("place") <= 10, 1)).alias("in_ten"), F.round(F.avg(1.0 / F.col("place")), 4).alias("mrr"))


@query("SR-7", views=("edge",), sql=f"WITH {POSTINGS} SELECT path FROM ds WHERE path NOT IN (SELECT path FROM po WHERE section = 'kind' AND token = 'log') AND path NOT IN (SELECT path FROM po WHERE section = 'owner' AND token = 'team1')")
def search_excluded_only(spark: SparkSession, sf: str) -> DataFrame:
    """A query of excluded conditions alone starts from all datasets."""
    return _hits(spark, sf, "-kind:log -owner:team1").select("path")
