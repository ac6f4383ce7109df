"""Provenance: links from logs, timed edges, hop-limited and full closures, impact, abstraction and export."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from lakecatalog.functions.abstraction import replace_date
from lakecatalog.sources.staging import materialised


def portable_hash(text: Column) -> Column:
    """The first 8 hex digits of md5 as a number: the same in every engine."""
    return F.conv(F.substring(F.md5(text), 1, 8), 16, 10).cast("long")


def sample_log(log: DataFrame, share: float, *keys: str, seed: str = "s") -> DataFrame:
    """PV-4: the same events every time; the filter stands before any exchange."""
    key = F.concat_ws("|", F.lit(seed), *(F.col(k).cast("string") for k in keys))
    return log.filter(portable_hash(key) % 1000 < int(share * 1000))


def links(log: DataFrame) -> DataFrame:
    """PV-1: (job, dataset, mode) with first, last and number; each task counts its own rows first."""
    return log.groupBy("job", "dataset", "mode").agg(F.min("ts").alias("first_ts"), F.max("ts").alias("last_ts"), F.count(F.lit(1)).alias("n"))


def cap_jobs(found: DataFrame, limit: int) -> tuple[DataFrame, DataFrame]:
    """PV-12: (links of other jobs, jobs cut off with their reads and writes): a job that links everything says nothing."""
    sizes = found.groupBy("job").agg(F.count(F.when(F.col("mode") == "read", 1)).alias("reads"), F.count(F.when(F.col("mode") == "write", 1)).alias("writes"))
    cut = materialised(sizes.filter(F.col("reads") * F.col("writes") > limit), "cut")
    return found.join(cut.select("job"), "job", "left_anti"), cut


def direct_edges(found: DataFrame, *, strict_order: bool = False, limit: int | None = None) -> DataFrame:
    """PV-2: src, dst, first_ts, last_ts, n through a job; the envelope of both links, without self loops. With a `limit`,
    jobs that would make more pairs than that are left out (PV-12).

    The join's inputs are plain scans of links, so that AQE may split a job with very many of them.
    """
    if limit is not None:
        found, _ = cap_jobs(found, limit)
    r = found.filter("mode = 'read'").select("job", F.col("dataset").alias("src"), F.col("first_ts").alias("rf"), F.col("last_ts").alias("rl"))
    w = found.filter("mode = 'write'").select("job", F.col("dataset").alias("dst"), F.col("first_ts").alias("wf"), F.col("last_ts").alias("wl"))
    met = r.join(w, "job").filter("src <> dst")
    if strict_order:
        met = met.filter("rf <= wl")
    return met.groupBy("src", "dst").agg(F.min(F.least("rf", "wf")).alias("first_ts"), F.max(F.greatest("rl", "wl")).alias("last_ts"), F.count(F.lit(1)).alias("n"))


def closure(edges: DataFrame, hops: int) -> DataFrame:
    """PV-3: (src, dst, hop, first_ts, last_ts): pairs within `hops` with the least number of hops, semi-naive.

    Only pairs that are new go on; every round is materialised, so the plan stays short.
    """
    step = edges.select(F.col("src").alias("m"), F.col("dst").alias("to"), F.col("first_ts").alias("ef"), F.col("last_ts").alias("el"))
    front = edges.select("src", "dst", F.lit(1).alias("hop"), "first_ts", "last_ts")
    seen = front
    for h in range(2, hops + 1):
        met = front.join(step, front.dst == step.m)
        new = met.groupBy("src", F.col("to").alias("dst")).agg(F.min(F.least("first_ts", "ef")).alias("first_ts"), F.max(F.greatest("last_ts", "el")).alias("last_ts"))
        front = materialised(new.join(seen.select("src", "dst"), ["src", "dst"], "left_anti").select("src", "dst", F.lit(h).alias("hop"), "first_ts", "last_ts"), f"hop{h}")
        seen = seen.union(front)
    return seen


def closure_full(edges: DataFrame, *, max_rounds: int = 64, doubling: bool = False) -> DataFrame:
    """PV-5: all pairs (src, dst) with the least number of hops; ends when a round finds nothing new.

    `doubling` joins the pairs with themselves, for long chains; else each round adds one edge.
    """
    base = materialised(edges.select("src", "dst").distinct().withColumn("hop", F.lit(1)), "edges")
    seen, front = base, base
    for _ in range(max_rounds):
        step = (seen if doubling else base).select(F.col("src").alias("m"), F.col("dst").alias("to"), F.col("hop").alias("eh"))
        left = seen if doubling else front
        new = left.join(step, left.dst == step.m).groupBy("src", F.col("to").alias("dst")).agg(F.min(F.col("hop") + F.col("eh")).alias("hop"))
        front = materialised(new.join(seen.select("src", "dst"), ["src", "dst"], "left_anti"), "front")
        if front.isEmpty():
            return seen
        seen = materialised(seen.union(front), "seen") if doubling else seen.union(front)
    raise RuntimeError(f"the closure did not end in {max_rounds} rounds")


def downstream(pairs: DataFrame, of: str) -> DataFrame:
    """PV-6: what lies below a dataset."""
    return pairs.filter(F.col("src") == of).select(F.col("dst").alias("dataset"), "hop")


def upstream(pairs: DataFrame, of: str) -> DataFrame:
    return pairs.filter(F.col("dst") == of).select(F.col("src").alias("dataset"), "hop")


def impact(pairs: DataFrame, owners: DataFrame, of: str) -> DataFrame:
    """PV-7: whom to tell when a dataset changes: owners (dataset, owner) below it with their nearest dataset."""
    return downstream(pairs, of).join(owners, "dataset").groupBy("owner").agg(F.count(F.lit(1)).alias("n_datasets"), F.min("hop").alias("nearest"))


def root_causes(pairs: DataFrame, edges: DataFrame, of: str) -> DataFrame:
    """PV-7: datasets above it that nothing is above of."""
    return upstream(pairs, of).join(edges.select(F.col("dst").alias("dataset")).distinct(), "dataset", "left_anti")


def cluster_edges(edges: DataFrame) -> DataFrame:
    """PV-8: edges between clusters: both ends are abstracted in the map task, before the first exchange."""
    ends = edges.select(replace_date(F.col("src")).alias("src"), replace_date(F.col("dst")).alias("dst"), "first_ts", "last_ts", "n")
    return ends.groupBy("src", "dst").agg(F.min("first_ts").alias("first_ts"), F.max("last_ts").alias("last_ts"), F.sum("n").alias("n"))


def recent_k(edges: DataFrame, k: int) -> DataFrame:
    """PV-9: the latest k edges into each dataset."""
    w = Window.partitionBy("dst").orderBy(F.desc("last_ts"), "src")
    return edges.withColumn("rank", F.row_number().over(w)).filter(F.col("rank") <= k)


def link_incremental(old: DataFrame, log: DataFrame, since: Column) -> DataFrame:
    """PV-10: links of what is older than the last start, merged with those of newer events as a run of their own."""
    return merge_links(old.withColumn("run", F.lit(0)), links(log.filter(F.col("ts") >= since)).withColumn("run", F.lit(1)))


def merge_links(*parts: DataFrame) -> DataFrame:
    """PV-11: by key, with the widest span and the number of all runs.

    Runs (column `run`, else all are one) read different events, so their numbers add up. A run that comes more than
    once, in whole or as far as it got before it failed, counts once: by what it got furthest.
    """
    keys = ["job", "dataset", "mode"]
    out = None
    for part in parts:
        one = (part if "run" in part.columns else part.withColumn("run", F.lit(0))).select("run", *keys, "first_ts", "last_ts", "n")
        out = one if out is None else out.unionByName(one)
    span = (F.min("first_ts").alias("first_ts"), F.max("last_ts").alias("last_ts"))
    return out.groupBy("run", *keys).agg(*span, F.max("n").alias("n")).groupBy(*keys).agg(*span, F.sum("n").alias("n"))


def closure_incremental(known: DataFrame, edges: DataFrame, added: DataFrame, hops: int) -> DataFrame:
    """PV-10: (src, dst, hop) within `hops` of all edges, from the pairs `known` of the edges before.

    Only walks through an added edge are followed: what was new in the round before goes on by any edge, and known
    pairs of that length by an added one. Edges that were there before never meet each other again.
    """
    step = lambda e: e.select(F.col("src").alias("m"), F.col("dst").alias("to")).distinct()
    every, fresh = materialised(step(edges), "edges"), materialised(step(added), "added")
    known = materialised(known.select("src", "dst", "hop"), "known")
    pair = ["src", "dst"]
    front = materialised(fresh.select(F.col("m").alias("src"), F.col("to").alias("dst"), F.lit(1).alias("hop")).join(known.filter("hop = 1"), pair, "left_anti"), "hop1")
    found = front
    for h in range(2, hops + 1):
        on = front.join(every, front.dst == every.m).select("src", F.col("to").alias("dst"))
        old = known.filter(F.col("hop") == h - 1)
        through = old.join(fresh, old.dst == fresh.m).select("src", F.col("to").alias("dst"))
        seen = known.filter(F.col("hop") <= h).select(*pair).union(found.select(*pair))
        front = materialised(on.union(through).distinct().join(seen, pair, "left_anti").select(*pair, F.lit(h).alias("hop")), f"hop{h}")
        found = found.union(front)
    return known.union(found).groupBy(*pair).agg(F.min("hop").alias("hop"))


def cross_team(edges: DataFrame, teams: DataFrame) -> DataFrame:
    """PV-14: edges between datasets (dataset, team) of different teams."""
    a, b = teams.select(F.col("dataset").alias("src"), F.col("team").alias("src_team")), teams.select(F.col("dataset").alias("dst"), F.col("team").alias("dst_team"))
    return edges.join(a, "src").join(b, "dst").filter("src_team <> dst_team")


def job_history(found: DataFrame) -> DataFrame:
    """PV-17: each job's first and last run, and how much it reads and writes."""
    reads, writes = F.col("mode") == "read", F.col("mode") == "write"
    return found.groupBy("job").agg(F.min("first_ts").alias("first_ts"), F.max("last_ts").alias("last_ts"), F.count(F.when(reads, 1)).alias("n_inputs"), F.count(F.when(writes, 1)).alias("n_outputs"), F.min(F.when(reads, F.col("dataset"))).alias("first_input"), F.max(F.when(writes, F.col("dataset"))).alias("last_output"))


def to_triples(cat: DataFrame, key: str, fields: list[str]) -> DataFrame:
    """PV-15: subject, predicate, object of every cell that has a value."""
    cells = F.array(*(F.struct(F.lit(f).alias("p"), F.col(f).cast("string").alias("o")) for f in fields))
    return cat.select(F.col(key).alias("s"), F.explode(cells).alias("x")).select("s", "x.p", "x.o").filter("o is not null")


def path_query(triples: DataFrame, pattern: list[str]) -> DataFrame:
    """PV-16: start and end of every walk along the predicates of the pattern."""
    out = triples.filter(F.col("p") == pattern[0]).select(F.col("s").alias("start"), F.col("o").alias("at"))
    for p in pattern[1:]:
        step = triples.filter(F.col("p") == p).select(F.col("s").alias("at"), F.col("o").alias("next"))
        out = out.join(step, "at").select("start", F.col("next").alias("at"))
    return out.select("start", F.col("at").alias("end")).distinct()


def shortest(edges: DataFrame, start: str, max_len: int) -> DataFrame:
    """PV-16: the least number of hops from one dataset to all that it reaches."""
    step = edges.select(F.col("src").alias("at"), F.col("dst").alias("to")).distinct()
    front = edges.sparkSession.createDataFrame([(start,)], "at string")
    seen = front.select(F.col("at").alias("dataset"), F.lit(0).alias("hop"))
    for h in range(1, max_len + 1):
        new = step.join(front, "at", "left_semi").select(F.col("to").alias("at")).distinct()
        front = materialised(new.join(seen.select(F.col("dataset").alias("at")), "at", "left_anti"), "front")
        seen = seen.union(front.select(F.col("at").alias("dataset"), F.lit(h).alias("hop")))
    return seen


def closure_recall(found: DataFrame, full: DataFrame) -> DataFrame:
    """PV-A1: how many of the full closure's pairs a cheaper one has."""
    hit = full.select("src", "dst").join(found.select("src", "dst").distinct(), ["src", "dst"], "left_semi").agg(F.count(F.lit(1)).alias("n_found"))
    return full.agg(F.count(F.lit(1)).alias("n_full")).crossJoin(F.broadcast(hit)).select("n_full", "n_found", F.round(F.col("n_found") / F.col("n_full"), 6).alias("recall"))


def derived_copies(pairs: DataFrame, found: DataFrame) -> DataFrame:
    """PV-13: (master, copy, jaccard): similar datasets (a, b, jaccard) of which a job reads the one and writes the other.

    The pairs meet the links twice, so the edges between all datasets of a job are never made.
    """
    both = pairs.select(F.col("a").alias("master"), F.col("b").alias("copy"), "jaccard").union(pairs.select("b", "a", "jaccard"))
    reads = found.filter("mode = 'read'").select("job", F.col("dataset").alias("master")).distinct()
    writes = found.filter("mode = 'write'").select("job", F.col("dataset").alias("copy")).distinct()
    return both.join(reads, "master").join(writes, ["job", "copy"]).select("master", "copy", "jaccard").distinct()
