"""What a user sees of a dataset, and what watches it: profiles, snippets, dashboards, checks and alerts."""

from __future__ import annotations

import html

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def shrink_provenance(edges: DataFrame, abstract: DataFrame, limit: int, k: int) -> DataFrame:
    """PF-2: each dataset's upstream: in full up to `limit` edges, else by cluster, and by its latest k clusters if
    even those are too many. One count by dataset chooses; no branch runs on the driver.

    edges: src, dst, last_ts; abstract: the same with the sources abstracted.
    """
    n = edges.groupBy("dst").agg(F.count(F.lit(1)).alias("n_full"))
    top = abstract.groupBy("dst", "src").agg(F.max("last_ts").alias("last_ts"))
    w = Window.partitionBy("dst").orderBy(F.desc("last_ts"), "src")
    ranked = top.withColumn("r", F.row_number().over(w)).withColumn("n_top", F.count(F.lit(1)).over(Window.partitionBy("dst")))
    full = edges.join(n.filter(F.col("n_full") <= limit), "dst", "left_semi").select("dst", "src", F.lit("full").alias("form"))
    rest = ranked.join(n.filter(F.col("n_full") > limit), "dst", "left_semi")
    form = F.when(F.col("n_top") <= limit, "clusters").otherwise("latest")
    return full.union(rest.filter((F.col("n_top") <= limit) | (F.col("r") <= k)).select("dst", "src", form.alias("form")))


def override(inferred: DataFrame, said: DataFrame, key: str, field: str) -> DataFrame:
    """PF-3: what a user said beats what was inferred; the latest word of a user counts."""
    last = said.groupBy(key).agg(F.max_by(field, F.struct("ts", field)).alias("_said"))
    met = inferred.join(last, key, "left")
    return met.select(key, F.coalesce("_said", field).alias(field), F.when(F.col("_said").isNotNull(), "user").otherwise("inferred").alias("origin"))


def snippets(path: Column, columns: Column) -> dict[str, Column]:
    """PF-4: how to read a dataset from several languages."""
    listed = F.array_join(columns, ", ")
    quoted = F.array_join(F.transform(columns, lambda c: F.concat(F.lit('"'), c, F.lit('"'))), ", ")
    return {
        "sql": F.concat(F.lit("SELECT "), listed, F.lit(" FROM parquet.`"), path, F.lit("`")),
        "pyspark": F.concat(F.lit('spark.read.parquet("'), path, F.lit('").select('), quoted, F.lit(")")),
        "java": F.concat(F.lit('spark.read().parquet("'), path, F.lit('").select('), quoted, F.lit(");")),
    }


def handle(path: Column) -> Column:
    """PF-9: a short stable name."""
    return F.substring(F.md5(path), 1, 12)


def field_diff(a: DataFrame, b: DataFrame) -> DataFrame:
    """PF-10: (field, change) of two field lists (field, kind)."""
    met = a.select("field", F.col("kind").alias("ka")).join(b.select("field", F.col("kind").alias("kb")), "field", "full")
    change = F.when(F.col("kb").isNull(), "dropped").when(F.col("ka").isNull(), "added").when(F.col("ka") != F.col("kb"), "retyped").otherwise("same")
    return met.select("field", change.alias("change"))


def row_diff(a: DataFrame, b: DataFrame, key: str) -> DataFrame:
    """PF-10: rows only left, only right, changed and equal, by one hash for each row."""
    content = lambda df: F.xxhash64(*(c for c in sorted(df.columns) if c != key))
    met = a.select(key, content(a).alias("x")).join(b.select(key, content(b).alias("y")), key, "full")
    kind = F.when(F.col("y").isNull(), "left").when(F.col("x").isNull(), "right").when(F.col("x") != F.col("y"), "changed").otherwise("equal")
    return met.groupBy(kind.alias("kind")).agg(F.count(F.lit(1)).alias("n"))


def render_html(row: dict) -> str:
    """PF-1: a profile page of one row."""
    cells = "".join(f"<tr><th>{html.escape(str(k))}</th><td>{html.escape(str(v))}</td></tr>" for k, v in row.items() if v is not None)
    return f"<article><h1>{html.escape(str(row.get('path', '')))}</h1><table>{cells}</table></article>"


# --- monitors -----------------------------------------------------------------------------------------------------


def check(metrics: DataFrame, rules: dict[str, Column]) -> DataFrame:
    """MO-1: (…, rule, ok) of every rule for every row."""
    keys = [c for c in metrics.columns]
    verdicts = F.array(*(F.struct(F.lit(k).alias("rule"), F.coalesce(v, F.lit(False)).alias("ok")) for k, v in rules.items()))
    return metrics.select(*keys, F.explode(verdicts).alias("v")).select(*keys, "v.rule", "v.ok")


def compare_distribution(a: DataFrame, b: DataFrame) -> DataFrame:
    """MO-2: total variation, stability index and greatest gap of cumulative shares of two histograms (bin, n).

    The running sums go over the bins, a few dozen rows.
    """
    met = a.select("bin", F.col("n").alias("na")).join(b.select("bin", F.col("n").alias("nb")), "bin", "full").na.fill(0)
    one = Window.partitionBy(F.lit(0))
    p, q = F.col("na") / F.sum("na").over(one), F.col("nb") / F.sum("nb").over(one)
    shares = met.select("bin", p.alias("p"), q.alias("q"))
    upto = one.orderBy("bin").rowsBetween(Window.unboundedPreceding, 0)
    gaps = shares.select("p", "q", F.abs(F.sum("p").over(upto) - F.sum("q").over(upto)).alias("gap"))
    floor = lambda c: F.greatest(c, F.lit(1e-6))
    return gaps.agg(F.round(F.sum(F.abs(F.col("p") - F.col("q"))) / 2, 6).alias("total_variation"), F.round(F.sum((floor("p") - floor("q")) * F.ln(floor("p") / floor("q"))), 6).alias("stability_index"), F.round(F.max("gap"), 6).alias("ks"))


def learn_growth(versions: DataFrame, *, by: str, order: str, size: str, tolerance: float) -> DataFrame:
    """MO-3: for each version after the second, the range that the mean growth of those before it allows."""
    w = Window.partitionBy(by).orderBy(order)
    ratio = versions.withColumn("_r", F.ln(F.col(size) / F.lag(size).over(w))).withColumn("_before", F.lag(size).over(w))
    mean = F.avg("_r").over(w.rowsBetween(Window.unboundedPreceding, -1))
    expected = F.col("_before") * F.exp(mean)
    out = ratio.withColumn("_e", expected).filter("_e is not null")
    return out.select(by, order, size, F.round(F.col("_e") * (1 - tolerance), 4).alias("low"), F.round(F.col("_e") * (1 + tolerance), 4).alias("high")).withColumn("ok", (F.col(size) >= F.col("low")) & (F.col(size) <= F.col("high")))


def alerts(checks: DataFrame, owners: DataFrame, above: DataFrame) -> DataFrame:
    """MO-5: failed checks (dataset, rule) for the dataset's owner and for the owners of the root causes above it.

    owners: dataset, owner; above: dataset, cause.
    """
    failed = checks.filter("not ok").select("dataset", "rule")
    own = failed.join(owners, "dataset").select("dataset", "rule", "owner", F.lit("owner").alias("reason"))
    cause = failed.join(above, "dataset").join(owners.select(F.col("dataset").alias("cause"), "owner"), "cause").select("dataset", "rule", "owner", F.lit("root cause").alias("reason"))
    return own.union(cause).distinct()
