"""URL filters by dated lists, in DataFrame functions only.

A list's dated changes become validity intervals: an entry's state holds from its date up to the pattern's next
change. A capture is turned into the keys under which a list may name it (its host and every parent domain, its
host with every path prefix), and joined with the intervals that hold at its fetch time.

Defined results: a null or relative url has no keys and is never blocked; a null fetch time meets no interval; a
change without a date, pattern or action is ignored; of changes of one pattern on one date the removal wins; of
several rules in force the one with the longest pattern is reported, then the first by kind and category; repeated
captures keep their number; an empty list blocks nothing.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def host(url: Column) -> Column:
    return F.regexp_extract(F.lower(url), r"^[a-z][a-z0-9+.-]*://(?:[^/?#@]*@)?([^/:?#]+)", 1)


def path(url: Column) -> Column:
    return F.regexp_extract(url, r"^[A-Za-z][A-Za-z0-9+.-]*://[^/?#]*(/[^?#]*)", 1)


def keys(url: Column) -> Column:
    """(kind, key) of every rule that could name the url: parent domains, then path prefixes."""
    labels = F.split(host(url), r"\.")
    n = F.size(labels)
    domains = F.transform(F.sequence(F.lit(1), n), lambda i: F.struct(F.lit("domain").alias("kind"), F.array_join(F.slice(labels, F.size(labels) - i + 1, i), ".").alias("key")))
    parts = F.filter(F.split(path(url), "/"), lambda s: s != "")
    m = F.size(parts)
    none = F.lit(None).cast("array<struct<kind:string,key:string>>")
    prefixes = F.when(m > 0, F.transform(F.sequence(F.lit(1), F.greatest(m, F.lit(1))), lambda i: F.struct(F.lit("prefix").alias("kind"), F.concat(host(url), F.lit("/"), F.array_join(F.slice(parts, 1, i), "/")).alias("key")))).otherwise(F.expr("cast(array() as array<struct<kind:string,key:string>>)"))
    return F.when(host(url) != "", F.concat(domains, prefixes)).otherwise(none)


def intervals(entries: DataFrame) -> DataFrame:
    """kind, pattern, category, valid_from, valid_to (null: still open) from entries (kind, pattern, category, action, changed)."""
    known = entries.filter(F.col("pattern").isNotNull() & F.col("changed").isNotNull() & F.col("action").isin("add", "remove"))
    daily = known.groupBy("kind", "pattern", "category", "changed").agg(F.max(F.col("action") == "remove").alias("removed"))
    following = F.lead("changed").over(Window.partitionBy("kind", "pattern", "category").orderBy("changed"))
    return daily.withColumn("valid_to", following).filter(~F.col("removed")).select("kind", F.col("pattern").alias("key"), "category", F.col("changed").alias("valid_from"), "valid_to")


def judge(captures: DataFrame, entries: DataFrame, *, page_id: str = "page_id", url: str = "url", fetched: str = "fetched") -> DataFrame:
    """page_id, url, fetched, n_rules, blocked and the rule in force, for every capture.

    Captures are counted by (id, url, time) before anything else is shuffled; only urls move, and AQE may split a
    hot key's side of the join, as it has no aggregate below it.
    """
    once = captures.groupBy(F.col(page_id).alias("page_id"), F.col(url).alias("url"), F.col(fetched).alias("fetched")).agg(F.count(F.lit(1)).alias("copies"))
    asked = once.select("*", F.explode_outer(keys(F.col("url"))).alias("k")).select("page_id", "url", "fetched", "copies", F.col("k.kind").alias("kind"), F.col("k.key").alias("key"))
    rules = intervals(entries).withColumnRenamed("kind", "rule_kind").withColumnRenamed("key", "rule_key")
    in_force = (F.col("kind") == F.col("rule_kind")) & (F.col("key") == F.col("rule_key")) & (F.col("fetched") >= F.col("valid_from")) & (F.col("valid_to").isNull() | (F.col("fetched") < F.col("valid_to")))
    met = asked.join(rules, in_force, "left")
    rule = F.struct((-F.length("rule_key")).alias("shorter"), F.col("rule_kind").alias("kind"), F.col("category").alias("category"), F.col("rule_key").alias("pattern"), F.col("valid_from").alias("since"))
    best = met.groupBy("page_id", "url", "fetched", "copies").agg(F.count("rule_key").alias("n_rules"), F.min(F.when(F.col("rule_key").isNotNull(), rule)).alias("rule"))
    every = best.withColumn("_copy", F.explode(F.sequence(F.lit(1), F.col("copies").cast("int"))))
    return every.select("page_id", "url", "fetched", "n_rules", (F.col("n_rules") > 0).alias("blocked"), F.col("rule.kind").alias("rule_kind"), F.col("rule.pattern").alias("rule_pattern"), F.col("rule.category").alias("category"), F.col("rule.since").alias("listed_since"))
