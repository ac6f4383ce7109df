"""Atoms, matches, scores and facets."""

from __future__ import annotations

import shlex
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

#: Sections that a query may name, and what each is called in the index.
SECTIONS = {"path": "path", "proto": "definition", "definition": "definition", "read_by": "reader", "reader": "reader", "written_by": "writer", "writer": "writer", "downstream_of": "in_upstream", "upstream_of": "in_downstream", "kind": "kind", "owner": "owner", "entity": "entity"}


@dataclass(frozen=True)
class Atom:
    """One condition: its alternatives, each a section (None: any) and consecutive tokens."""

    options: tuple[tuple[str | None, tuple[str, ...]], ...]
    negated: bool = False


def _words(text: str) -> list[str]:
    """As a shell parts them; a quote that stays open ends with the text."""
    for closed in (text, f'{text}"', f"{text}'"):
        try:
            return shlex.split(closed)
        except ValueError:
            continue
    return text.split()


def parse_query(text: str) -> list[Atom]:
    """SR-2, SR-7: words are conditions that all hold; `section:value` names a section, `-` excludes, `OR` joins two
    alternatives, and a value with `/` or `.` between parts asks for them in order."""
    words, atoms, join = _words(text), [], False
    for w in words:
        if w == "OR" and atoms:
            join = True
            continue
        negated = w.startswith("-") and len(w) > 1
        head, colon, tail = w.lstrip("-").partition(":")
        name = SECTIONS.get(head.lower()) if colon and tail else None
        value = (tail if name else w.lstrip("-")).lower()
        parts = tuple(x for x in value.replace(".", "/" if name == "definition" else ".").split("/") if x)
        if not parts:
            continue
        option = (name, parts)
        if join:
            atoms[-1] = Atom((*atoms[-1].options, option), atoms[-1].negated)
        else:
            atoms.append(Atom((option,), negated))
        join = False
    return atoms


def match_parts(index: DataFrame, name: str | None, parts: tuple[str, ...]) -> DataFrame:
    """SR-4: (path, section, tf): the parts in consecutive places of one section. Only the parts' postings are read,
    and they meet in one aggregate on (path, section, start)."""
    hits = index.filter(F.col("token").isin(*parts))
    if name:
        hits = hits.filter(F.col("section") == name)
    if len(parts) == 1:
        return hits.groupBy("path", "section").agg(F.count(F.lit(1)).alias("tf"))
    places = F.array(*(F.struct(F.lit(i).alias("i"), F.lit(p).alias("p")) for i, p in enumerate(parts)))
    at = hits.select("path", "section", "pos", F.explode(F.filter(places, lambda x: x["p"] == F.col("token"))["i"]).alias("i"))
    starts = at.groupBy("path", "section", (F.col("pos") - F.col("i")).alias("start")).agg(F.count_distinct("i").alias("n")).filter(F.col("n") == len(parts))
    return starts.groupBy("path", "section").agg(F.count(F.lit(1)).alias("tf"))


def match_atom(index: DataFrame, atom: Atom) -> DataFrame:
    out = None
    for name, parts in atom.options:
        one = match_parts(index, name, parts)
        out = one if out is None else out.union(one)
    return out


def search(index: DataFrame, atoms: list[Atom]) -> DataFrame:
    """(path, atom, section, tf) of every path that meets all atoms and none of the excluded ones.

    A query of excluded ones only starts from all paths (atom -1, tf 0); one without any atom has no hits.
    """
    wanted = [a for a in atoms if not a.negated]
    hits = None
    if not wanted:
        every = index.select("path").distinct() if atoms else index.select("path").limit(0)
        hits = every.select("path", F.lit(-1).alias("atom"), F.lit("").alias("section"), F.lit(0).cast("long").alias("tf"))
    for i, a in enumerate(wanted):
        one = match_atom(index, a).select("path", F.lit(i).alias("atom"), "section", "tf")
        hits = one if hits is None else hits.union(one)
    if len(wanted) > 1:
        # the collected sections of a path are as few as the atoms times the sections
        grouped = hits.groupBy("path").agg(F.count_distinct("atom").alias("n"), F.collect_list(F.struct("atom", "section", "tf")).alias("m")).filter(F.col("n") == len(wanted))
        hits = grouped.select("path", F.explode("m").alias("m")).select("path", "m.*")
    for a in atoms:
        if a.negated:
            hits = hits.join(match_atom(index, a).select("path"), "path", "left_anti")
    return hits


#: Weights of sections and signals; a parameter of `rank`, here with the values that the queries use.
WEIGHTS = {"path": 3.0, "definition": 2.5, "owner": 1.5, "kind": 1.0, "reader": 1.0, "writer": 1.0, "in_downstream": 0.5, "in_upstream": 0.5, "entity": 0.8, "fan_out": 0.7, "described": 1.0}


def rank(hits: DataFrame, static: DataFrame, n_paths: int, frequencies: DataFrame, weights: dict[str, float] | None = None) -> DataFrame:
    """SR-8: (path, score): section weight x rarity x (1 + ln tf) over matches, plus damped fan-out and description.

    `frequencies` has (atom, df): paths that each atom matches; `static` has (path, n_below, described).
    """
    w = WEIGHTS if weights is None else weights
    sections = F.create_map(*(x for k, v in w.items() for x in (F.lit(k), F.lit(float(v)))))
    rarity = F.ln(F.lit(1.0) + F.lit(float(n_paths)) / F.col("df"))
    scored = hits.join(F.broadcast(frequencies), "atom").groupBy("path").agg(F.sum(sections[F.col("section")] * rarity * (1 + F.ln(F.col("tf").cast("double")))).alias("text"))
    met = scored.join(static, "path", "left")
    signals = w.get("fan_out", 0.0) * F.least(F.ln(1.0 + F.coalesce("n_below", F.lit(0))), F.lit(3.0)) + w.get("described", 0.0) * F.coalesce(F.col("described").cast("int"), F.lit(0))
    return met.select("path", F.round(F.col("text") + signals, 4).alias("score"))


def frequencies(hits: DataFrame) -> DataFrame:
    """One row for each atom of the query."""
    return hits.groupBy("atom").agg(F.count_distinct("path").alias("df"))


def topk(ranked: DataFrame, k: int) -> DataFrame:
    """SR-11: each task keeps k, the driver gets k."""
    return ranked.orderBy(F.desc("score"), "path").limit(k)


def facets(hits: DataFrame, fields: list[str]) -> DataFrame:
    """SR-12: (facet, value, n) over distinct paths, by grouping sets in one exchange."""
    rows = F.array(*(F.struct(F.lit(f).alias("facet"), F.col(f).cast("string").alias("value")) for f in fields))
    return hits.select(F.explode(rows).alias("x")).groupBy("x.facet", "x.value").agg(F.count(F.lit(1)).alias("n"))


def best_position(ranked: DataFrame, by: str, wanted: Column) -> DataFrame:
    """The place of the first right answer of each query."""
    w = Window.partitionBy(by).orderBy(F.desc("score"), "path")
    return ranked.withColumn("place", F.row_number().over(w)).filter(wanted).groupBy(by).agg(F.min("place").alias("place"))
