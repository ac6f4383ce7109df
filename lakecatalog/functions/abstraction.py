"""Path abstraction: dimensions of a path that vary between datasets of one kind are replaced by a mark.

Every function is a Column over regular expressions, so it stays inside whole-stage code and needs no shuffle.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: Forms of the dimensions, each with the level at which its parts fall away; applied in this order.
UUID = r"[0-9a-fA-F]{8}-[0-9a-fA-F]{4}-[0-9a-fA-F]{4}-[0-9a-fA-F]{4}-[0-9a-fA-F]{12}"
MONTHS = "Jan|Feb|Mar|Apr|May|Jun|Jul|Aug|Sep|Oct|Nov|Dec"
YEAR, MONTH, DAY = "(?:19|20)[0-9]{2}", "(?:0[1-9]|1[0-2])", "(?:0[1-9]|[12][0-9]|3[01])"
DATE_TIME = rf"{YEAR}-?{MONTH}-?{DAY}T[0-9]{{2}}:?[0-9]{{2}}(?::?[0-9]{{2}})?Z?"
#: Hex digits of a UUID may look like a date: not in its last part, nor as its first.
HEX4 = "-[0-9a-fA-F]{4}"
NAMED_DATE = rf"(?<![0-9a-fA-F]{{8}}{HEX4}{HEX4}{HEX4}-[0-9a-fA-F]{{0,3}}){DAY}(?:{MONTHS}){YEAR}"
DASHED_DATE = rf"({YEAR})-({MONTH})-({DAY})"
FOLDER_DATE = rf"/{YEAR}/{MONTH}/{DAY}\b"
GLUED_DATE = rf"\b{YEAR}{MONTH}{DAY}\b(?!{HEX4}{HEX4}{HEX4}-[0-9a-fA-F]{{12}})"
MACHINE_SUFFIXES = ("example.com", "example.net", "example.org")
CENTRES = ("AFRICA", "AMERICA", "ASIA", "EUROPE", "MIDDLE EAST")
HEX_VERSION = r"\b0x[0-9a-fA-F]+\b"
VERSION = r"(^|/)(?:v[0-9]+|sf[0-9]+(?:\.[0-9]+)?)\b"
SHARD = r"/part-[0-9]+$"
DIMENSIONS = ("uuid", "date", "machine", "dc", "version")


def replace_uuid(path: Column) -> Column:
    return F.regexp_replace(path, UUID, "<uuid>")


def replace_date(path: Column, level: int = 3) -> Column:
    """level 1 drops the day, 2 the month as well, 3 the whole date; the other forms of a date always go whole."""
    out = F.regexp_replace(path, DATE_TIME, "<date>")
    out = F.regexp_replace(out, NAMED_DATE, "<date>")
    out = F.regexp_replace(out, DASHED_DATE, {1: "$1-$2-<day>", 2: "$1-<month>", 3: "<date>"}[level])
    out = F.regexp_replace(out, FOLDER_DATE, "/<date>")
    return F.regexp_replace(out, GLUED_DATE, "<date>")


def replace_odd_date(path: Column) -> Column:
    return F.regexp_replace(path, NAMED_DATE, "<date>")


def replace_machine(path: Column, suffixes: tuple[str, ...] = MACHINE_SUFFIXES) -> Column:
    ends = "|".join(s.replace(".", r"\.") for s in suffixes)
    return F.regexp_replace(path, rf"(?:[A-Za-z0-9-]+\.)+(?:{ends})", "<machine>")


def replace_dc(path: Column, names: tuple[str, ...] = CENTRES) -> Column:
    return F.regexp_replace(path, rf"\bdc-(?:{'|'.join(names)})", "<dc>")


def replace_version(path: Column) -> Column:
    return F.regexp_replace(F.regexp_replace(path, HEX_VERSION, "<version>"), VERSION, "$1<version>")


def replacers(centres: tuple[str, ...] = CENTRES, suffixes: tuple[str, ...] = MACHINE_SUFFIXES) -> dict[str, Callable[[Column], Column]]:
    """The replacement of each dimension at its top, for a store's own names of data centres and machines."""
    return {"uuid": replace_uuid, "date": replace_date, "machine": lambda p: replace_machine(p, suffixes), "dc": lambda p: replace_dc(p, centres), "version": replace_version}


def abstract_path(path: Column, dims: tuple[str, ...] = DIMENSIONS, **names: tuple[str, ...]) -> Column:
    """AB-7: all of `dims` at their top, in the fixed order; applying it again changes nothing."""
    replace = replacers(**names)
    for d in DIMENSIONS:
        if d in dims:
            path = replace[d](path)
    return path


def detect_dims(path: Column, **names: tuple[str, ...]) -> Column:
    """Which dimensions a path has, as booleans."""
    return F.struct(*((f(path) != path).alias(d) for d, f in replacers(**names).items()))


def raise_date(path: Column, level: int) -> Column:
    """A path whose dates stand at `level`, with them one level higher."""
    if level == 0:
        return replace_date(path, 1)
    if level == 1:
        return F.regexp_replace(path, rf"({YEAR})-{MONTH}-<day>", "$1-<month>")
    return F.regexp_replace(path, rf"{YEAR}-<month>", "<date>")


#: The highest level of each dimension.
TOPS = {"uuid": 1, "date": 3, "machine": 1, "dc": 1, "version": 1}
LEVELS = [f"{d}_level" for d in DIMENSIONS]


def _climb(dim: str, replace: dict[str, Callable[[Column], Column]]) -> Callable[[Column, int], Column]:
    return raise_date if dim == "date" else lambda path, level: replace[dim](path)


def lattice(rows: DataFrame, *, path: str = "path", dims: tuple[str, ...] = DIMENSIONS, **names: tuple[str, ...]) -> DataFrame:
    """LT-2: (node, a level for each of the five dimensions) of every path: the product of the hierarchies.

    A dimension that a path lacks stays at level 0, so a path has as many nodes as it has levels to climb. One dimension
    is climbed after the other, each from the level below it; nothing moves. A node's size follows from one partial
    aggregation in each task (LT-4).
    """
    replace = replacers(**names)
    rows = rows.select(F.col(path).alias("node"))
    for d in DIMENSIONS:
        if d not in dims:
            rows = rows.withColumn(f"{d}_level", F.lit(0))
            continue
        climb, at = _climb(d, replace), [F.col("node")]
        for level in range(TOPS[d]):
            at.append(climb(at[-1], level))
        steps = F.array(*(F.struct(F.lit(i).alias("level"), p.alias("p")) for i, p in enumerate(at)))
        there = F.filter(steps, lambda x: (x["level"] == 0) | (x["p"] != F.col("node")))
        rows = rows.withColumn("_s", F.explode(there)).drop("node").select("*", F.col("_s.p").alias("node"), F.col("_s.level").alias(f"{d}_level")).drop("_s")
    return rows.select("node", *LEVELS)


def lattice_sizes(rows: DataFrame, **args) -> DataFrame:
    return lattice(rows, **args).groupBy("node", *LEVELS).agg(F.count(F.lit(1)).alias("n"))


def cover_edges(rows: DataFrame, *, path: str = "path", dims: tuple[str, ...] = DIMENSIONS, **names: tuple[str, ...]) -> DataFrame:
    """LT-3: (child, parent, dim) for one level up in one dimension, straight from the nodes: no join."""
    replace = replacers(**names)
    nodes = lattice(rows, path=path, dims=dims, **names).distinct()
    ups = [
        F.struct(F.when(F.col(f"{d}_level") == level, _climb(d, replace)(F.col("node"), level)).alias("parent"), F.lit(d).alias("dim"))
        for d in dims for level in range(TOPS[d])
    ]
    edges = nodes.select(F.col("node").alias("child"), F.explode(F.array(*ups)).alias("u")).select("child", "u.parent", "u.dim")
    return edges.filter("parent is not null and child <> parent").distinct()


def lub(a: dict[str, Column], b: dict[str, Column]) -> dict[str, Column]:
    """Least upper bound of two level vectors over one abstraction: the greater level in each dimension."""
    return {k: F.greatest(a[k], b[k]) for k in a}
