"""One query for each operator, over its whole table with production parameters, and SQL where SQL can say the same."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from lakecatalog.llm import decontamination, html_extract, language_id, license_scan, mixing, packing, quality, simhash, url_filter, warc
from lakecatalog.llm.common import read

#: Where the rank file of the byte-level tokenizer lies on this machine.
VOCABULARY = "/opt/tokenizers/byte_bpe_50k.tiktoken"


def held_out(doc_id: str = "doc_id"):
    return F.coalesce(F.crc32(F.col(doc_id).cast("string").cast("binary")) % 5 == 0, F.lit(False))


def language_model(docs: DataFrame) -> language_id.LanguageModel:
    """Learned from text and lang of the rows outside the held-out fifth."""
    return language_id.train(docs.filter(~held_out()))


def op1_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = read(spark, sf_dir, "documents")
    found = language_id.identify(docs, language_model(docs))
    return found.select("doc_id", held_out().alias("held_out"), "lang_pred", "score")


def op2_token_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packing.pack(read(spark, sf_dir, "documents"), vocabulary=VOCABULARY)


def op3_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    return decontamination.contaminated(read(spark, sf_dir, "documents"), read(spark, sf_dir, "benchmark"))


def domains(spark: SparkSession, sf_dir: str) -> DataFrame:
    return read(spark, sf_dir, "labels").select("doc_id", mixing.domain(F.col("quality"), F.col("toxic")).alias("domain"))


def op4_source_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    mixed = mixing.mix(read(spark, sf_dir, "documents"), domains(spark, sf_dir), mixing.TARGETS)
    shares = (F.col("p")[i].alias(f"p_{d}") for i, d in enumerate(mixed.domains))
    return mixed.rows.select("doc_id", "n_tokens", *shares, "rate", "copies", F.lit(mixed.fit.residual).alias("residual"), F.lit(mixed.fit.met).alias("targets_met"))


def op5_simhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    return simhash.near_duplicates(read(spark, sf_dir, "documents"))


#: The day on which each page counts as fetched, and the dated list that the pages' own hosts give: a host's hash
#: decides whether, when and how it was listed, lifted and listed again.
_HASH = "cast(conv(substr(md5({0}), {1}, 4), 16, 10) as int)"


def captures(pages: DataFrame) -> DataFrame:
    day = F.expr(_HASH.format("url", 1)) % 365
    return pages.select("page_id", "url", F.expr("date'2024-01-01'").alias("start"), day.alias("day")).select("page_id", "url", F.date_add("start", F.col("day")).alias("fetched"))


def dated_list(pages: DataFrame) -> DataFrame:
    """kind, pattern, category, action, changed; one to three changes for a listed host or path prefix."""
    hosts = pages.select(url_filter.host(F.col("url")).alias("pattern")).filter("pattern <> ''").distinct().withColumn("kind", F.lit("domain"))
    first = F.regexp_extract(url_filter.path(F.col("url")), "^/([^/]+)", 1)
    prefixes = pages.filter((url_filter.host(F.col("url")) != "") & (first != "")).select(F.concat(url_filter.host(F.col("url")), F.lit("/"), first).alias("pattern")).distinct().withColumn("kind", F.lit("prefix"))
    h, d = _HASH.format("pattern", 1), _HASH.format("pattern", 5)
    listed = hosts.unionByName(prefixes).filter(f"{h} % 4 = 0")
    category = F.expr(f"case {d} % 3 when 0 then 'adult' when 1 then 'malware' else 'spam' end")
    changes = [("add", 0, "true"), ("remove", 60, f"{h} % 8 = 0"), ("add", 150, f"{h} % 16 = 0")]
    parts = [listed.filter(when).select("kind", "pattern", category.alias("category"), F.lit(action).alias("action"), F.expr(f"date_add(date'2024-01-01', {d} % 200 + {later})").alias("changed")) for action, later, when in changes]
    return parts[0].unionByName(parts[1]).unionByName(parts[2])


def op6_url_filter(spark: SparkSession, sf_dir: str) -> DataFrame:
    pages = read(spark, sf_dir, "pages").select("page_id", "url")
    return url_filter.judge(captures(pages), dated_list(pages))


OP6_SQL = r"""
WITH p AS (SELECT page_id, url, regexp_extract(lower(url), '^[a-z][a-z0-9+.-]*://(?:[^/?#@]*@)?([^/:?#]+)', 1) AS host,
                  regexp_extract(url, '^[A-Za-z][A-Za-z0-9+.-]*://[^/?#]*(/[^?#]*)', 1) AS path,
                  DATE '2024-01-01' + (('0x' || substr(md5(url), 1, 4))::INT % 365) AS fetched FROM pages),
seg AS (SELECT *, string_split(host, '.') AS labels, list_filter(string_split(path, '/'), lambda s: s <> '') AS parts FROM p),
pattern AS (SELECT DISTINCT 'domain' AS kind, host AS pattern FROM p WHERE host <> ''
            UNION SELECT DISTINCT 'prefix', host || '/' || parts[1] FROM seg WHERE host <> '' AND len(parts) > 0),
listed AS (SELECT *, ('0x' || substr(md5(pattern), 1, 4))::INT AS h, ('0x' || substr(md5(pattern), 5, 4))::INT AS d FROM pattern),
change AS (SELECT kind, pattern, CASE d % 3 WHEN 0 THEN 'adult' WHEN 1 THEN 'malware' ELSE 'spam' END AS category,
                  unnest(CASE WHEN h % 16 = 0 THEN [0, 60, 150] WHEN h % 8 = 0 THEN [0, 60] ELSE [0] END) AS later, d FROM listed WHERE h % 4 = 0),
dated AS (SELECT kind, pattern, category, DATE '2024-01-01' + (d % 200 + later)::INT AS changed, later <> 60 AS adds FROM change),
named AS (SELECT page_id, kind, key FROM (
            SELECT page_id, 'domain' AS kind, unnest(list_transform(range(1, len(labels) + 1), lambda i: array_to_string(labels[len(labels) - i + 1:], '.'))) AS key FROM seg WHERE host <> ''
            UNION ALL SELECT page_id, 'prefix', unnest(list_transform(range(1, len(parts) + 1), lambda i: host || '/' || array_to_string(parts[1:i], '/'))) FROM seg WHERE host <> '')),
state AS (SELECT n.page_id, d.kind, d.pattern, d.category, arg_max(d.adds, d.changed) AS adds, max(d.changed) AS since
          FROM named n JOIN p USING (page_id) JOIN dated d ON d.kind = n.kind AND d.pattern = n.key AND d.changed <= p.fetched GROUP BY ALL),
force AS (SELECT *, row_number() OVER (PARTITION BY page_id ORDER BY length(pattern) DESC, kind, category, pattern, since) AS r, count(*) OVER (PARTITION BY page_id) AS n FROM state WHERE adds)
SELECT p.page_id, p.url, p.fetched, coalesce(f.n, 0) AS n_rules, f.n IS NOT NULL AS blocked, f.kind AS rule_kind, f.pattern AS rule_pattern, f.category, f.since AS listed_since
FROM p LEFT JOIN force f ON f.page_id = p.page_id AND f.r = 1
"""


def trusted(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Ids of rows that are labelled good and not toxic."""
    return read(spark, sf_dir, "labels").filter("quality = 1 and toxic = 0").select("doc_id")


def op7_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = read(spark, sf_dir, "documents")
    return quality.judge(docs, quality.fit(docs, trusted(spark, sf_dir)))


def op8_license_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = license_scan.scan(read(spark, sf_dir, "documents"))
    return found.withColumn("spans", F.to_json("spans"))


def op9_warc(spark: SparkSession, sf_dir: str) -> DataFrame:
    pages = read(spark, sf_dir, "pages")
    kind = pages.schema["page_id"].dataType
    number = lambda name: F.when(F.col(name) != "urn:page:none", F.substring_index(name, ":", -1)).cast(kind)
    back = warc.round_trip(pages)
    return back.select(number("record_id").alias("page_id"), "payload_bytes", "payload_digest", "record_type", number("refers_to").alias("refers_to"))


OP9_SQL = """
WITH p AS (SELECT page_id, encode(coalesce(html, '')) AS body FROM pages),
d AS (SELECT page_id, octet_length(body)::BIGINT AS payload_bytes, sha1(body) AS payload_digest,
             max(page_id) OVER (PARTITION BY md5(body), octet_length(body)) AS original FROM p)
SELECT page_id, payload_bytes, payload_digest, CASE WHEN payload_bytes >= 1000 AND page_id <> original THEN 'revisit' ELSE 'response' END AS record_type,
       CASE WHEN payload_bytes >= 1000 AND page_id <> original THEN original END AS refers_to
FROM d
"""


def op10_html_text(spark: SparkSession, sf_dir: str) -> DataFrame:
    return html_extract.extract(read(spark, sf_dir, "pages"), html_extract.fit())


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {f.__name__: f for f in (op1_language_id, op2_token_packing, op3_decontamination, op4_source_mixing, op5_simhash, op6_url_filter, op7_quality_rules, op8_license_scan, op9_warc, op10_html_text)}


def oracle_sql() -> dict[str, str]:
    return {"op6_url_filter": OP6_SQL, "op9_warc": OP9_SQL}
