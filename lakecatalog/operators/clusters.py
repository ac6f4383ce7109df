"""Clusters by abstracted paths, and metadata spread within them on demand."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from lakecatalog.functions.abstraction import abstract_path


def assign_clusters(cat: DataFrame, *, path: str = "path") -> DataFrame:
    """CL-1: each row with the topmost element of its lattice as `cluster`; no lattice is built and nothing moves."""
    return cat.withColumn("cluster", abstract_path(F.col(path)))


def choose_granularity(sizes: DataFrame, *, alpha: float, beta: float, by: tuple[str, ...] = ("top",)) -> DataFrame:
    """CL-2: the level vector with the least alpha * clusters + beta * impurity, for each top cluster.

    sizes: top (or other columns `by`), date_level, version_level, node, n, n_owners.
    """
    cost = sizes.groupBy(*by, "date_level", "version_level").agg((alpha * F.count(F.lit(1)) + beta * F.sum(F.col("n_owners") - 1)).alias("cost"))
    best = F.min(F.struct(F.round("cost", 6).alias("cost"), (-F.col("date_level")).alias("d"), (-F.col("version_level")).alias("v")))
    return cost.groupBy(*by).agg(best.alias("b")).select(*by, (-F.col("b.d")).alias("date_level"), (-F.col("b.v")).alias("version_level"), F.col("b.cost").alias("cost"))


def size_histogram(assigned: DataFrame) -> DataFrame:
    """CL-A1: how many clusters there are of each size."""
    return assigned.groupBy("cluster").agg(F.count(F.lit(1)).alias("size")).groupBy("size").agg(F.count(F.lit(1)).alias("n_clusters"))


def savings(assigned: DataFrame, analysed: str) -> DataFrame:
    """CL-A2: datasets for each cluster, and the share of analyses that clustering saves."""
    one = assigned.groupBy("cluster").agg(F.count(F.lit(1)).alias("n"), F.count(F.when(F.col(analysed), 1)).alias("a"))
    total = one.agg(F.sum("n").alias("n_datasets"), F.count(F.lit(1)).alias("n_clusters"), F.sum("a").alias("n_analysed"))
    return total.select("n_datasets", "n_clusters", "n_analysed", F.round(F.col("n_datasets") / F.col("n_clusters"), 6).alias("compression"), F.round(1 - F.col("n_analysed") / F.col("n_datasets"), 6).alias("saved_share"))


def stability(day1: DataFrame, day2: DataFrame) -> DataFrame:
    """CL-A3: datasets of both days and how many of them changed their cluster."""
    met = day1.select("path", F.col("cluster").alias("c1")).join(day2.select("path", F.col("cluster").alias("c2")), "path")
    return met.agg(F.count(F.lit(1)).alias("n_both"), F.count(F.when(F.col("c1") != F.col("c2"), 1)).alias("n_moved"))


def cluster_meta(assigned: DataFrame, field: str, analysed: str, *, quorum: int = 1) -> DataFrame:
    """PR-1: a cluster's value where all analysed members with a value agree; conflicts give null and are marked."""
    value = F.when(F.col(analysed), F.col(field))
    seen = assigned.groupBy("cluster").agg(F.min(value).alias("lo"), F.max(value).alias("hi"), F.count(value).alias("n_analysed"))
    agreed = (F.col("lo") == F.col("hi")) & (F.col("n_analysed") >= quorum)
    return seen.select("cluster", F.when(agreed, F.col("lo")).alias("value"), "n_analysed", F.coalesce(F.col("lo") != F.col("hi"), F.lit(False)).alias("conflict"))


def propagate_on_demand(assigned: DataFrame, meta: DataFrame, field: str, analysed: str) -> DataFrame:
    """PR-2: a view that gives unanalysed members their cluster's value, and says where each value is from."""
    own = F.when(F.col(analysed), F.col(field))
    met = assigned.join(meta.select("cluster", F.col("value").alias("_spread")), "cluster", "left")
    origin = F.when(own.isNotNull(), "analysed").when(F.col("_spread").isNotNull(), "propagated").otherwise("none")
    return met.select("path", "cluster", F.coalesce(own, F.col("_spread")).alias("value"), origin.alias("origin"))


def pick_representatives(assigned: DataFrame, k: int, *order: str) -> DataFrame:
    """PR-4: k members of each cluster, to be analysed for all; a task keeps k of each before anything moves."""
    w = Window.partitionBy("cluster").orderBy(*order)
    return assigned.withColumn("rank", F.row_number().over(w)).filter(F.col("rank") <= k)


def propagation_accuracy(truth: DataFrame, view: DataFrame, field: str) -> DataFrame:
    """PR-A1: precision of spread values against the truth, coverage of all members, and analyses saved."""
    met = view.join(truth.select("path", F.col(field).alias("truth")), "path")
    spread = F.col("origin") == "propagated"
    right = F.count(F.when(spread & (F.col("value") == F.col("truth")), 1))
    n = F.count(F.lit(1))
    return met.agg(n.alias("n"), F.count(F.when(spread, 1)).alias("n_propagated"), right.alias("n_right"), F.round(F.try_divide(right, F.count(F.when(spread, 1))), 6).alias("precision"), F.round(F.count("value") / n, 6).alias("coverage"), F.round(1 - F.count(F.when(F.col("origin") == "analysed", 1)) / n, 6).alias("saved_share"))
