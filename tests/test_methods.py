"""Properties that the methods must have, on small inputs made by hand."""

import itertools
import os
import random
import time
from datetime import datetime

import pyarrow.parquet as pq
import pytest
from pyspark.sql import functions as F

from lakecatalog.functions import abstraction as ab
from lakecatalog.operators import catalog, clusters, relational
from lakecatalog.operators import provenance as pv
from lakecatalog.operators import running as rn
from lakecatalog.operators import sandbox as sb
from lakecatalog.operators.profile import render_html
from lakecatalog.search.query import Atom, parse_query

PATHS = [
    ("/lake/a/2024-01-05/v3", "/lake/a/<date>/<version>"),
    ("/lake/a/20240105/x", "/lake/a/<date>/x"),
    ("/lake/a/2024/01/05/x", "/lake/a/<date>/x"),
    ("/lake/a/2024-01-05T10:22:01/x", "/lake/a/<date>/x"),
    ("/lake/a/05Jan2024/x", "/lake/a/<date>/x"),
    ("/lake/123e4567-e89b-12d3-a456-426614174000/v2", "/lake/<uuid>/<version>"),
    ("/lake/host7.rack.example.com/log", "/lake/<machine>/log"),
    ("/lake/dc-MIDDLE EAST/v10/x", "/lake/<dc>/<version>/x"),
    ("/lake/cust-85/k17/0x1fA3", "/lake/cust-85/k17/<version>"),
    ("/lake/sf0.01/t", "/lake/<version>/t"),
    ("/lake/a/2024-13-45/x", "/lake/a/2024-13-45/x"),
]


def test_every_dimension_and_idempotence(spark):
    df = spark.createDataFrame(PATHS, "path string, want string")
    once = ab.abstract_path(F.col("path"))
    rows = df.select("want", once.alias("once"), ab.abstract_path(once).alias("twice")).collect()
    assert [r["once"] for r in rows] == [r["want"] for r in rows] == [r["twice"] for r in rows]


def test_least_upper_bound_laws(spark):
    n = spark.range(64).select((F.col("id") % 4).alias("a"), (F.col("id") / 4 % 4).cast("long").alias("b"), (F.col("id") / 16).cast("long").alias("c"))
    up = lambda x, y: ab.lub({"d": x}, {"d": y})["d"]
    a, b, c = (F.col(x) for x in "abc")
    bad = n.filter((up(a, b) != up(b, a)) | (up(a, a) != a) | (up(up(a, b), c) != up(a, up(b, c))))
    assert bad.count() == 0


def test_agreement_spreads_and_conflict_does_not(spark):
    rows = [("/lake/x/2024-01-01", "ann", True), ("/lake/x/2024-01-02", "ann", True), ("/lake/x/2024-01-03", None, False), ("/lake/y/2024-01-01", "ann", True), ("/lake/y/2024-01-02", "bob", True), ("/lake/y/2024-01-03", None, False), ("/lake/z/2024-01-01", None, False)]
    df = clusters.assign_clusters(spark.createDataFrame(rows, "path string, owner string, analysed boolean"))
    view = clusters.propagate_on_demand(df, clusters.cluster_meta(df, "owner", "analysed"), "owner", "analysed")
    got = {r["path"]: (r["value"], r["origin"]) for r in view.collect()}
    assert got["/lake/x/2024-01-03"] == ("ann", "propagated") and got["/lake/x/2024-01-01"] == ("ann", "analysed")
    assert got["/lake/y/2024-01-03"] == (None, "none") and got["/lake/z/2024-01-01"] == (None, "none")


def _edges(spark, pairs):
    t = datetime(2024, 1, 1)
    return spark.createDataFrame([(a, b, t, t) for a, b in pairs], "src string, dst string, first_ts timestamp, last_ts timestamp")


def test_closure_grows_with_hops_up_to_the_fixpoint(spark):
    e = _edges(spark, [("a", "b"), ("b", "c"), ("c", "d"), ("d", "e"), ("e", "a"), ("x", "y"), ("x", "z"), ("y", "w"), ("z", "w")])
    full = {(r["src"], r["dst"]): r["hop"] for r in pv.closure_full(e).collect()}
    assert full == {(r["src"], r["dst"]): r["hop"] for r in pv.closure_full(e, doubling=True).collect()}
    assert len(full) == 25 + 5 and full["a", "a"] == 5 and full["x", "w"] == 2
    before = set()
    for h in (1, 2, 3, 4):
        now = {(r["src"], r["dst"]) for r in pv.closure(e, h).collect()}
        assert before < now <= set(full) and all(full[p] <= h for p in now)
        before = now


def test_relinking_again_changes_nothing(spark):
    t = lambda d: datetime(2024, 1, d)
    log = spark.createDataFrame([(1, "a", "read", t(1)), (1, "b", "write", t(2)), (2, "b", "read", t(3))], "job long, dataset string, mode string, ts timestamp")
    once = pv.links(log)
    again = pv.merge_links(once, once, pv.links(log.filter("job = 1")))
    assert sorted(once.collect()) == sorted(again.collect())


def test_runs_add_up_and_redone_ones_do_not(spark):
    t = lambda d: datetime(2024, 1, d)
    log = spark.createDataFrame([(1, "a", "read", t(d)) for d in (1, 2, 3, 20, 25)], "job long, dataset string, mode string, ts timestamp")
    cut = F.lit(t(15))
    old = pv.links(log.filter(F.col("ts") < cut))
    assert pv.link_incremental(old, log, cut).collect() == pv.links(log).collect()
    half = old.withColumn("run", F.lit(0)).withColumn("n", F.lit(1).cast("long"))  # a run that failed after one event
    assert pv.merge_links(half, old, half, pv.links(log.filter(F.col("ts") >= cut)).withColumn("run", F.lit(1))).first()["n"] == 5


@pytest.mark.parametrize("seed", range(3))
def test_incremental_closure_equals_the_whole(spark, seed):
    rng = random.Random(seed)
    pairs = sorted({(f"n{rng.randrange(12)}", f"n{rng.randrange(12)}") for _ in range(30)})
    pairs = [p for p in pairs if p[0] != p[1]]
    old = set(rng.sample(pairs, len(pairs) * 2 // 3))
    every, before = _edges(spark, pairs), _edges(spark, sorted(old))
    added = _edges(spark, [p for p in pairs if p not in old])
    for hops in (1, 2, 4):
        want = {tuple(r) for r in pv.closure(every, hops).select("src", "dst", "hop").collect()}
        assert {tuple(r) for r in pv.closure_incremental(pv.closure(before, hops), every, added, hops).select("src", "dst", "hop").collect()} == want


def test_five_dimensions_with_names_of_ones_own(spark):
    path = "/x/h1.rack.corp.test/dc-NORTH/2024-01-05/v3/123e4567-e89b-12d3-a456-426614174000"
    df = spark.createDataFrame([(path,)], "path string")
    names = {"centres": ("NORTH", "SOUTH"), "suffixes": ("corp.test",)}
    nodes = ab.lattice(df, **names).collect()
    assert len(nodes) == 64 == len({r["node"] for r in nodes}) and {r["node"] for r in nodes if min(r[x] for x in ab.LEVELS) > 0 and r["date_level"] == 3} == {"/x/<machine>/<dc>/<date>/<version>/<uuid>"}
    assert df.select(ab.abstract_path(F.col("path"), **names).alias("p")).first()["p"] == "/x/<machine>/<dc>/<date>/<version>/<uuid>"
    edges = {(r["child"], r["parent"]) for r in ab.cover_edges(df, **names).collect()}
    level = {r["node"]: tuple(r[x] for x in ab.LEVELS) for r in nodes}
    assert edges == {(a, b) for a in level for b in level if sum(y - x for x, y in zip(level[a], level[b])) == 1 and all(x <= y for x, y in zip(level[a], level[b]))}
    assert ab.lattice(spark.createDataFrame([("/plain",)], "path string")).count() == 1 and ab.lattice(df.limit(0)).count() == 0


def test_modules_converge_in_any_order(spark):
    mods = rn.Modules()
    mods.register("c", ["a", "b"])(lambda df: df.withColumn("c", F.col("a") + F.col("b")))
    mods.register("a")(lambda df: df.withColumn("a", F.col("x") * 2))
    mods.register("b", ["a"])(lambda df: df.withColumn("b", F.col("a") + 1))
    cat = spark.createDataFrame([(1,), (5,)], "x long")
    got = [sorted(mods.settle(cat, list(o)).select("x", "a", "b", "c").collect()) for o in itertools.permutations("abc")]
    assert all(g == got[0] for g in got)


def test_no_dangling_rows_after_two_phases(spark):
    t = lambda d: datetime(2024, 1, d)
    rows = [("gone", True, t(1), None), ("written again", True, t(1), None), ("live", False, t(1), None), ("not linked", True, t(9), None)]
    cat = spark.createDataFrame(rows, "path string, deleted boolean, last_prov timestamp, tombstone_at timestamp")
    marked = rn.gc_phase1(rn.gc_predicate(cat, F.lit(t(5))), F.lit(t(5)))
    assert {r["path"] for r in rn.visible(marked).collect()} == {"live", "not linked"}
    later = marked.withColumn("removable", F.col("removable") & (F.col("path") != "written again"))
    assert {r["path"]: r["action"] for r in rn.gc_phase2(later, F.lit(t(6))).collect()} == {"gone": "delete", "written again": "unmark", "live": "keep", "not linked": "keep"}
    assert {r["action"] for r in rn.gc_phase2(marked, F.lit(datetime(2024, 1, 5, 12))).filter("path = 'gone'").collect()} == {"wait"}


def _risky(value):
    if value == "hang":
        time.sleep(60)
    if value == "die":
        os._exit(3)
    if value == "bad":
        raise ValueError("no such format")
    return value.upper()


def test_sandbox_survives_a_hang_and_a_crash(spark):
    df = spark.createDataFrame([(i, v) for i, v in enumerate(["a", "hang", "b", "die", "c", "bad"])], "id long, v string").coalesce(1)
    got = {r["id"]: (r["value"], r["error"]) for r in sb.sandbox(df, "id", "v", _risky, timeout=1.0).collect()}
    assert got[0] == ("A", None) and got[2] == ("B", None) and got[4] == ("C", None)
    assert got[1] == (None, "stalled") and got[3] == (None, "crashed") and got[5][1].startswith("ValueError")


def test_metadata_groups_keep_their_codec(spark, tmp_path):
    cat = spark.createDataFrame([("/a", 1, "x"), ("/b", 2, "y")], "path string, size long, raw string")
    catalog.write_groups(cat, str(tmp_path), {"serving": (["size"], "snappy"), "batch": (["raw"], "zstd")})
    files = lambda g: (pq.ParquetFile(f).metadata for f in (tmp_path / g).glob("*.parquet"))
    codec = lambda g: next(m.row_group(0).column(0).compression for m in files(g) if m.num_row_groups)
    assert codec("serving") == "SNAPPY" and codec("batch") == "ZSTD"
    back = spark.read.parquet(str(tmp_path / "serving")).join(spark.read.parquet(str(tmp_path / "batch")), "path").select("path", "size", "raw")
    assert sorted(back.collect()) == sorted(cat.collect())


def test_asof_takes_the_newest_before(spark):
    a = spark.createDataFrame([(1, 5), (1, 1), (2, 9)], "k long, t long")
    b = spark.createDataFrame([(1, 2, "old"), (1, 5, "new"), (1, 6, "later")], "k long, t long, v string")
    assert sorted((r["k"], r["t"], r["v"] or "") for r in relational.asof_join(a, b, "k", "t", "v").collect()) == [(1, 1, ""), (1, 5, "new"), (2, 9, "")]


@pytest.mark.parametrize("text, want", [
    ("k7", [Atom(((None, ("k7",)),))]), ("owner:ann -kind:log", [Atom((("owner", ("ann",)),)), Atom((("kind", ("log",)),), True)]), ("definition:ns.pkg.Rec", [Atom((("definition", ("ns", "pkg", "rec")),))]),
    ("path:a/b OR path:c", [Atom((("path", ("a", "b")), ("path", ("c",))))]), ("downstream_of:a", [Atom((("in_upstream", ("a",)),))]), ("", []), ("a:b", [Atom(((None, ("a:b",)),))]), ('owner:"ann', [Atom((("owner", ("ann",)),))]), ("it's", [Atom(((None, ("its",)),))]),
])
def test_query_text(text, want):
    assert parse_query(text) == want


def test_profile_page_escapes():
    assert "<script>" not in render_html({"path": "/a<script>", "owner": None, "n": 3})


def test_exact_similarity_counts_every_pair_and_drops_what_has_no_partner(spark):
    import itertools
    import random

    from lakecatalog.operators import content as ct

    draw = random.Random(3)
    sets = {i: {1} | {1000 * i + j for j in range(2, 22)} for i in range(1, 400)}  # one element in common: alike to nobody
    for i in range(400, 440):
        base = {9_000_000 + 100 * (i % 6) + j for j in range(30)}
        sets[i] = {1} | set(draw.sample(sorted(base), draw.randint(20, 30))) | {20_000_000 + 100 * i + j for j in range(draw.randint(0, 9))}
    rows = spark.createDataFrame([(k, x) for k, s in sets.items() for x in s], "k long, x long")
    assert {r["k"] for r in ct.shared_blocks(rows, "k", 0.5).select("k").distinct().collect()} <= set(range(400, 440))
    for least in (0.5, 0.8):
        brute = {(a, b, round(len(sets[a] & sets[b]) / len(sets[a] | sets[b]), 6)) for a, b in itertools.combinations(sets, 2)}
        found = [tuple(r) for r in ct.similar_exact(rows, "k", least).collect()]
        assert sorted(found) == sorted(p for p in brute if p[2] >= least)


def test_exact_similarity_leaves_out_no_copy_and_no_set_of_equal_sums(spark, monkeypatch):
    from lakecatalog.operators import content as ct

    monkeypatch.setattr(ct, "COPIES", 3, raising=False)  # classes in several parts
    draw = random.Random(8)
    sets = {1: {0, 3}, 2: {1, 2}, 3: {1, 2, 7}, 4: {0, 3, 9}, 5: {1, 2}}  # {0, 3} and {1, 2}: the same sum and exclusive or
    for i in range(6, 90):
        sets[i] = set(draw.sample(range(20 + 10 * (i % 3), 28 + 10 * (i % 3)), draw.choice((1, 2, 6, 7, 8))))
    sets |= {i: {100, 101, 102, 103} for i in range(90, 110)} | {i: {100, 101, 102, 103, 104} for i in range(110, 125)} | {125: {100, 101, 102}}
    rows = spark.createDataFrame([(k, x) for k, s in sets.items() for x in s], "k long, x long")
    brute = {(a, b, round(len(sets[a] & sets[b]) / len(sets[a] | sets[b]), 6)) for a, b in itertools.combinations(sets, 2)}
    for least in (0.5, 0.8):
        assert sorted(tuple(r) for r in ct.similar_exact(rows, "k", least).collect()) == sorted(p for p in brute if p[2] >= least)
    same = {r["k"]: r["rep"] for r in ct.representatives(rows, "k").collect()}
    assert same == {k: min(o for o in sets if sets[o] == sets[k]) for k in sets}


def test_exact_similarity_of_documents_has_their_copies(spark, tmp_path):
    from lakecatalog.plans import registry

    texts = {1: "One two, three four five six.", 2: "one two three four FIVE six", 3: "One two, three four five six.", 4: "one two three four five six seven", 5: "nothing alike in here at all"}
    spark.createDataFrame(list(texts.items()), "doc_id long, text string").write.parquet(os.path.join(tmp_path, "documents.parquet"))
    found = sorted(tuple(r) for r in registry.registered()["similar_documents_exact"].run(spark, str(tmp_path)).collect())
    assert found == [(1, 2, 1.0), (1, 3, 1.0), (1, 4, 0.666667), (2, 3, 1.0), (2, 4, 0.666667), (3, 4, 0.666667)]


def test_stability_reads_no_lines_and_counts_moves(spark, sf):
    from lakecatalog.plans import registry
    from lakecatalog.sources import views

    files = views.order_files(spark, sf, shipped=False)
    assert "last_prov" not in files.columns and "lineitem" not in files._jdf.queryExecution().toString()
    plan = registry.registered()["cluster_stability"].run(spark, sf)._jdf.queryExecution().toString()
    assert "lineitem" not in plan


def test_distinct_estimate_is_the_median_of_independent_sketches(spark):
    from pyspark.sql import functions as F

    from lakecatalog.operators import content as ct

    rows = spark.range(200_000).select(F.when(F.col("id") % 4 != 0, F.col("id")).alias("k"))
    ones = [F.hll_sketch_estimate(F.hll_sketch_agg(F.when(F.col("k").isNotNull(), F.xxhash64(F.lit(i), "k")), F.lit(14))) for i in range(7)]
    median, *each = rows.agg(ct.distinct_estimate("k"), *ones).first()
    assert median == sorted(each)[3] and len(set(each)) > 1
    assert abs(median - 150_000) <= 3 * 1.04 / 128 * 150_000


def test_join_candidates_keep_few_values_within_very_many(spark):
    from pyspark.sql import functions as F

    from lakecatalog.operators import content as ct

    cells = spark.range(300_000).select(F.lit("t").alias("table"), F.lit("many").alias("column"), F.col("id").cast("string").alias("value"))
    for name, start, n in (("few", 1, 25), ("far", 1_000_000, 25_000)):
        cells = cells.union(spark.range(start, start + n).select(F.lit("t"), F.lit(name), F.col("id").cast("string")))
    found = {(r["a"], r["b"]) for r in ct.theta_overlap(cells, 0.999).collect()}
    assert ("t.few", "t.many") in found and ("t.far", "t.many") not in found and ("t.many", "t.few") not in found


def test_no_date_within_a_uuid(spark):
    from pyspark.sql import functions as F

    from lakecatalog.functions import abstraction as ab

    paths = ["/a/19431027-04f8-f8f3-302c-2b730728e023", "/a/9431027f-04f8-f8f3-302c-2b12Dec2001e", "/a/19431027/x", "/a/12Dec2001/x"]
    rows = spark.createDataFrame([(p,) for p in paths], "p string").select(ab.replace_date(F.col("p"))).collect()
    assert [r[0] for r in rows] == [*paths[:2], "/a/<date>/x", "/a/<date>/x"]


def test_defaults_are_told_by_their_text_in_every_kind(spark):
    from lakecatalog.operators import content as ct

    df = spark.sql("select * from values (-0.0D, '0', cast(0 as decimal(5,0)), timestamp'2020-01-01', cast(0 as smallint)), (0.0D, 'x', cast(3 as decimal(5,0)), null, cast(2 as smallint)) t(a, b, c, d, e)")
    assert {r["field"]: (r["n_present"], r["n_populated"]) for r in ct.profile_fields(df).collect()} == {"a": (2, 1), "b": (2, 1), "c": (2, 1), "d": (1, 1), "e": (2, 1)}
