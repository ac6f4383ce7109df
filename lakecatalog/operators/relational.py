"""Operators around the methods that plain joins don't give: as-of and range joins."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from lakecatalog.sources.staging import materialised


def asof_join(left: DataFrame, right: DataFrame, by: str, ts: str, value: str) -> DataFrame:
    """Each left row with the newest right value of its key at or before its time.

    Both sides meet in one sorted pass for each key, instead of a join that makes all earlier pairs.
    """
    a = left.select("*", F.lit(None).cast(right.schema[value].dataType).alias("_v"), F.lit(1).alias("_side"))
    b = right.select(by, ts, F.col(value).alias("_v"), F.lit(0).alias("_side"))
    w = Window.partitionBy(by).orderBy(ts, "_side").rowsBetween(Window.unboundedPreceding, 0)
    both = a.unionByName(b, allowMissingColumns=True)
    return both.withColumn(value, F.last("_v", ignorenulls=True).over(w)).filter("_side = 1").drop("_v", "_side")


def range_join(points: DataFrame, spans: DataFrame, at: str, low: str, high: str, width: float) -> DataFrame:
    """Points within low <= at < high. Both sides are cut into cells of a width, so that it is an equi-join with a
    condition; a span stands in as many cells as it covers."""
    cell = lambda c: F.floor(F.col(c) / width)
    p = points.withColumn("_cell", cell(at))
    s = spans.withColumn("_cell", F.explode(F.sequence(cell(low), cell(high))))
    return p.join(s, "_cell").filter((F.col(at) >= F.col(low)) & (F.col(at) < F.col(high))).drop("_cell")


def salted_count(df: DataFrame, key: str, salts: int, salt: Column) -> DataFrame:
    """Counts of a skewed key in two steps, a salt in between."""
    part = df.groupBy(key, (salt % salts).alias("_s")).agg(F.count(F.lit(1)).alias("n"))
    return part.groupBy(key).agg(F.sum("n").alias("n"))


_IN_PART = (1 << 33) - 1


def _sorted_parts(rows: DataFrame, *order: Column) -> DataFrame:
    """The rows sorted over all partitions and written, each with its partition `_part` and its place in it `_at`."""
    numbered = rows.orderBy(*order).withColumn("_m", F.monotonically_increasing_id())
    return materialised(numbered, "sorted").withColumns({"_part": F.shiftright("_m", 33), "_at": F.col("_m").bitwiseAND(F.lit(_IN_PART))}).drop("_m")


def positions(rows: DataFrame, name: str, *order: Column) -> DataFrame:
    """rows with their place from 1 in an order over all of them (which should have no ties).

    A sort over all partitions and a count for each; the only window goes over the partitions.
    """
    parts = _sorted_parts(rows, *order)
    before = F.coalesce(F.sum("_n").over(Window.partitionBy(F.lit(0)).orderBy("_part").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    offsets = parts.groupBy("_part").agg(F.count(F.lit(1)).alias("_n")).select("_part", before.alias("_before"))
    return parts.join(F.broadcast(offsets), "_part").withColumn(name, F.col("_before") + F.col("_at") + 1).drop("_part", "_at", "_before")


def running_totals(rows: DataFrame, name: str, by: str, value: Column, *order: Column) -> DataFrame:
    """rows with the sum of `value` up to and with each, in order within `by`: however many rows a group has, they are
    summed by sorted partitions, and windows over one group go over its partitions alone."""
    parts = _sorted_parts(rows.withColumn("_v", value), by, *order)
    own = Window.partitionBy(by, "_part").orderBy("_at").rowsBetween(Window.unboundedPreceding, 0)
    earlier = F.sum("_s").over(Window.partitionBy(by).orderBy("_part").rowsBetween(Window.unboundedPreceding, -1))
    offsets = parts.groupBy(by, "_part").agg(F.sum("_v").alias("_s")).select(F.col(by).alias("_by"), F.col("_part").alias("_p"), F.coalesce(earlier, F.lit(0)).alias("_before"))
    met = parts.withColumn("_own", F.sum("_v").over(own)).join(offsets, F.col(by).eqNullSafe(F.col("_by")) & (F.col("_part") == F.col("_p")))
    return met.withColumn(name, F.col("_before") + F.col("_own")).drop("_v", "_part", "_at", "_own", "_by", "_p", "_before")
