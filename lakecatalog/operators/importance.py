"""What makes a dataset important: fan-out, links, signals, and what to extract first."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from lakecatalog.operators.relational import running_totals
from lakecatalog.sources.staging import materialised


def fan_out(found: DataFrame, pairs: DataFrame) -> DataFrame:
    """IM-1: jobs that read a dataset and datasets below it."""
    jobs = found.filter("mode = 'read'").groupBy("dataset").agg(F.count_distinct("job").alias("n_jobs"))
    below = pairs.groupBy(F.col("src").alias("dataset")).agg(F.count_distinct("dst").alias("n_below"))
    return jobs.join(below, "dataset", "full").select("dataset", F.coalesce("n_jobs", F.lit(0)).alias("n_jobs"), F.coalesce("n_below", F.lit(0)).alias("n_below"))


def damped(x: Column, cap: float) -> Column:
    """IM-2: grows with the logarithm and ends at a cap."""
    return F.round(F.least(F.ln(x + F.lit(1.0)), F.lit(cap)), 6)


def link_rank(edges: DataFrame, iterations: int, damping: float = 0.85) -> DataFrame:
    """IM-3: the rank of nodes by the links that they give (credit flows from reader to source); `iterations` fixed
    rounds, the mass of nodes without links spread over all. Ranks sum to one."""
    links = materialised(edges.select(F.col("dst").alias("a"), F.col("src").alias("b")).distinct(), "links")
    nodes = links.select(F.col("a").alias("node")).union(links.select("b")).distinct()
    out = links.groupBy("a").agg(F.count(F.lit(1)).alias("n_out"))
    base = materialised(nodes.join(out, nodes.node == out.a, "left").select("node", "n_out"), "nodes")
    n = max(1, base.count())
    rank = base.withColumn("rank", F.lit(1.0 / n))
    for _ in range(iterations):  # each round is written, so that a plan never holds more than one
        lost = rank.filter("n_out is null").agg(F.sum("rank")).first()[0] or 0.0
        given = rank.filter("n_out is not null").join(links, rank.node == links.a).groupBy("b").agg(F.sum(F.col("rank") / F.col("n_out")).alias("got"))
        new = F.lit((1 - damping) / n) + damping * (F.coalesce("got", F.lit(0.0)) + F.lit(lost / n))
        rank = materialised(base.join(given, base.node == given.b, "left").select("node", "n_out", new.alias("rank")), "rank")
    return rank.select("node", "rank")


def linking_transients(edges: DataFrame) -> DataFrame:
    """IM-4: transient datasets with a lasting one on either side; edges carry src_transient and dst_transient."""
    into = edges.filter("not src_transient and dst_transient").select(F.col("dst").alias("dataset")).distinct()
    out = edges.filter("src_transient and not dst_transient").select(F.col("src").alias("dataset")).distinct()
    return into.join(out, "dataset", "left_semi")


def static_importance(signals: dict[str, tuple[Column, float]]) -> Column:
    """IM-5: the weighted sum of signals."""
    total = F.lit(0.0)
    for value, weight in signals.values():
        total = total + weight * value.cast("double")
    return F.round(total, 6)


def important(scores: DataFrame, score: str, annotated: str, share: float) -> DataFrame:
    """IM-6: annotated rows, and those whose score is in the top share by an approximate cut."""
    cut = scores.agg(F.percentile_approx(score, F.lit(1 - share), F.lit(10_000)).alias("cut"))
    return scores.crossJoin(F.broadcast(cut)).withColumn("important", F.col(annotated) | (F.col(score) >= F.col("cut"))).drop("cut")


def extraction_plan(rows: DataFrame, *, score: str, cost: str, budget: float, bucket: str) -> DataFrame:
    """IM-7: by importance for each unit of cost, as far as each bucket's budget goes; no bucket is one task."""
    rows = rows.withColumn("_gain", F.round(F.col(score) / F.greatest(F.col(cost), F.lit(1.0)), 9))
    spent = running_totals(rows, "_spent", bucket, F.col(cost), F.desc("_gain"), F.col("path"))
    return spent.withColumn("spent", F.round("_spent", 2)).filter(F.col("spent") <= budget).drop("_gain", "_spent")
