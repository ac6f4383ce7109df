"""The catalog itself: merged sources, folded shards, aliases, churn, history."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from lakecatalog.functions.abstraction import SHARD


def union_sources(sources: dict[str, DataFrame]) -> DataFrame:
    """CR-2: one catalog of many stores; columns that a store lacks are null."""
    out = None
    for store, df in sources.items():
        part = df.withColumn("store", F.lit(store))
        out = part if out is None else out.unionByName(part, allowMissingColumns=True)
    return out


def drop_markers(cat: DataFrame, is_marker: Column) -> DataFrame:
    """CR-3: rows without content are no datasets."""
    return cat.filter(~F.coalesce(is_marker, F.lit(False)))


def fold_shards(cat: DataFrame, *, path: str = "path", size: str = "bytes") -> DataFrame:
    """CR-4: shards of one dataset become one row, counted in each task first."""
    return cat.groupBy(F.regexp_replace(path, SHARD, "").alias("dataset")).agg(F.count(F.lit(1)).alias("n_shards"), F.sum(size).alias("bytes"))


def aliases(cat: DataFrame, *, raw: str, norm: str, keep_both: bool = True) -> DataFrame:
    """CR-5: paths of one dataset: the least is canonical, the others its aliases. A name's own rows collapse first."""
    names = cat.select(F.col(norm).alias("norm"), F.col(raw).alias("alias")).distinct()
    least = names.groupBy("norm").agg(F.min("alias").alias("canonical"), F.count(F.lit(1)).alias("n")).filter("n > 1")
    return names.join(least, "norm").filter("alias <> canonical").select("canonical", "alias", F.lit("linked" if keep_both else "hidden").alias("policy"))


def inherit(parts: DataFrame, containers: DataFrame, key: str, fields: list[str]) -> DataFrame:
    """CR-6: a part's null fields come from its container, each with its origin."""
    given = containers.select(key, *(F.col(f).alias(f"_{f}") for f in fields))
    met = parts.join(given, key, "left")
    kept = [c for c in parts.columns if c not in fields]
    found = [x for f in fields for x in (F.coalesce(F.col(f), F.col(f"_{f}")).alias(f), F.when(F.col(f).isNotNull(), "own").when(F.col(f"_{f}").isNotNull(), "container").otherwise("none").alias(f"{f}_origin"))]
    return met.select(*kept, *found)


def eligible(cat: DataFrame, readable: Column, since: Column) -> DataFrame:
    """CR-7: what a module looks at; both conditions reach the scan."""
    return cat.filter(readable & since)


def blind_write(base: DataFrame, batch: DataFrame, key: str, ts: str) -> DataFrame:
    """CR-8: appended without a look at the target; the newest version wins when read."""
    both = base.unionByName(batch)
    rest = [c for c in both.columns if c != key]
    newest = F.max_by(F.struct(*rest), F.struct(F.col(ts), F.hash(*rest)))
    return both.groupBy(key).agg(newest.alias("_v")).select(key, *(F.col(f"_v.{c}").alias(c) for c in rest))


def antijoin_write(base: DataFrame, batch: DataFrame, key: str, ts: str) -> DataFrame:
    """CR-9: the baseline: every write reads the target."""
    newest = blind_write(batch.limit(0), batch, key, ts)
    return base.join(newest, key, "left_anti").unionByName(newest)


def register_push(crawled: DataFrame, pushed: DataFrame) -> DataFrame:
    """CR-10: datasets registered at creation beside those that the crawl found; the earliest sight counts."""
    both = crawled.withColumn("via", F.lit("crawl")).unionByName(pushed.withColumn("via", F.lit("push")))
    return both.groupBy("path").agg(F.min("ts").alias("first_seen"), F.min_by("via", F.struct("ts", "via")).alias("via"))


def daily_churn(cat: DataFrame, *, created: str, deleted: Column, removed_at: str) -> DataFrame:
    """CR-11: added, deleted and live by day. The running sum goes over the days, a calendar's worth of rows."""
    added = cat.select(F.to_date(created).alias("day"), F.lit(1).alias("a"), F.lit(0).alias("d"))
    gone = cat.filter(deleted & F.col(removed_at).isNotNull()).select(F.to_date(removed_at).alias("day"), F.lit(0).alias("a"), F.lit(1).alias("d"))
    days = added.union(gone).groupBy("day").agg(F.sum("a").alias("added"), F.sum("d").alias("deleted"))
    running = F.sum(F.col("added") - F.col("deleted")).over(Window.partitionBy(F.lit(0)).orderBy("day").rowsBetween(Window.unboundedPreceding, 0))
    return days.withColumn("live", running).select(F.date_format("day", "yyyy-MM-dd").alias("day"), "added", "deleted", "live", F.round(F.try_divide("deleted", "live"), 6).alias("rate"))


def capacity_days(datasets: Column, seconds: float, machines: float) -> Column:
    """CR-12: days that a full visit takes."""
    return datasets.cast("double") * seconds / machines / 86400


def classify_ttl(cat: DataFrame, *, created: str, ends: str, short_days: int) -> DataFrame:
    """CR-13: transient or lasting by time to live, negative ones clamped; without an end a dataset lasts."""
    days = F.when(F.col(ends).isNotNull(), F.greatest(F.lit(0), F.datediff(ends, created)))
    return cat.withColumn("ttl_days", days).withColumn("ttl_class", F.when(F.col("ttl_days").isNull(), "lasting").when(F.col("ttl_days") <= short_days, "transient").otherwise("long"))


def as_of(history: DataFrame, key: str, ts: str, at: Column) -> DataFrame:
    """CR-15: the catalog's state at a time."""
    rest = [c for c in history.columns if c != key]
    newest = F.max_by(F.struct(*rest), F.struct(F.col(ts), F.hash(*rest)))
    return history.filter(F.col(ts) <= at).groupBy(key).agg(newest.alias("_v")).select(key, *(F.col(f"_v.{c}").alias(c) for c in rest))


def change_history(history: DataFrame, key: str, ts: str, field: str) -> DataFrame:
    """CR-15: each change of a field with the value before."""
    w = Window.partitionBy(key).orderBy(ts)
    rows = history.withColumn("old", F.lag(field).over(w)).withColumn("_n", F.row_number().over(w))
    return rows.filter("_n > 1").filter(~F.col("old").eqNullSafe(F.col(field))).select(key, ts, "old", F.col(field).alias("new"))


def write_groups(cat: DataFrame, path: str, groups: dict[str, tuple[list[str], str]], key: str = "path") -> None:
    """CR-16: one table for each metadata group with its own codec; each keeps the key."""
    for name, (columns, codec) in groups.items():
        cat.select(key, *columns).write.option("compression", codec).parquet(f"{path}/{name}")
