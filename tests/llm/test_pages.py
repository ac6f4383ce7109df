"""Operators on pages: url lists, archives, extraction; and the pipeline's stages."""

import datetime
import gzip
import hashlib
import html
import random
import re
import time

import duckdb
import numpy as np
import pytest
from pyspark.sql import functions as F

import corpus_pipeline
from lakecatalog.llm import decontamination, html_extract, mixing, packing, queries, url_filter, warc
from lakecatalog.llm.common import read, shared_path
from tests.compare import connect, same
from tests.llm.test_documents import plain_groups, semi_global


@pytest.fixture(scope="module")
def con(sf):
    return connect(sf)


def test_sql_knows_long_hosts_and_paths(spark, tmp_path):
    """The query over pages of 12 labels and 12 segments against the same SQL."""
    rows = [(i, f"http://{'.'.join('abcdefghij'[: i % 11])}.h{i % 5}.example/{'/'.join('klmnopqrstuv'[: i % 13])}", "") for i in range(300)]
    spark.createDataFrame(rows, "page_id long, url string, html string").write.parquet(str(tmp_path / "pages.parquet"))
    con = duckdb.connect()
    con.execute(f"CREATE VIEW pages AS SELECT * FROM '{tmp_path}/pages.parquet/*.parquet'")
    df = queries.op6_url_filter(spark, str(tmp_path))
    assert df.filter("length(rule_pattern) > 28").count() > 0
    same(df, con, queries.OP6_SQL)


@pytest.mark.parametrize("name", list(queries.oracle_sql()))
def test_same_rows_as_sql(name, spark, sf, con):
    same(queries.queries()[name](spark, sf), con, queries.oracle_sql()[name])


# --- 6 url filters


def test_lists_in_force_at_the_time(spark):
    d = lambda m, day: datetime.date(2024, m, day)
    entries = [("domain", "bad.example", "spam", "add", d(2, 1)), ("domain", "bad.example", "spam", "remove", d(3, 1)), ("domain", "bad.example", "spam", "add", d(4, 1)), ("prefix", "ok.example/x", "adult", "add", d(1, 1)),
               ("domain", "tie.example", "spam", "add", d(1, 1)), ("domain", "tie.example", "spam", "remove", d(1, 1)), ("domain", None, "spam", "add", d(1, 1)), ("domain", "n.example", "spam", "add", None), ("domain", "n.example", "spam", "drop", d(1, 1))]
    lists = spark.createDataFrame(entries, "kind string, pattern string, category string, action string, changed date")
    seen = [(1, "http://a.bad.example/p", d(1, 31), 0), (2, "http://a.bad.example/p", d(2, 1), 1), (3, "HTTPS://A.BAD.example:80/p", d(3, 1), 0), (4, "http://bad.example", d(5, 5), 1), (5, "http://ok.example/x/y?z", d(1, 1), 1), (6, "http://ok.example/xy", d(1, 2), 0),
            (7, "http://tie.example/", d(2, 2), 0), (8, None, d(2, 2), 0), (9, "not a url", d(2, 2), 0), (10, "http://bad.example/", None, 0), (11, "http://notbad.example/", d(2, 2), 0), (2, "http://a.bad.example/p", d(2, 1), 1), (12, "http://n.example", d(2, 2), 0)]
    captures = spark.createDataFrame([s[:3] + ("x",) for s in seen], "page_id long, url string, fetched date, kind string")
    got = url_filter.judge(captures, lists).collect()
    assert len(got) == len(seen) and {(r["page_id"], int(r["blocked"])) for r in got} == {(s[0], s[3]) for s in seen}
    assert not any(r["blocked"] for r in url_filter.judge(captures, lists.limit(0)).collect())
    assert url_filter.judge(captures.limit(0), lists).count() == 0


def test_long_hosts_and_paths_are_listed(spark):
    day = datetime.date(2024, 1, 1)
    deep = ".".join("abcdefghij") + ".bad.example"  # 12 labels
    prefix = "ok.example/" + "/".join("0123456789xy")  # 12 segments
    lists = spark.createDataFrame([("domain", deep, "spam", "add", day), ("prefix", prefix, "adult", "add", day)], "kind string, pattern string, category string, action string, changed date")
    seen = [(1, f"http://{deep}/", True), (2, f"http://x.{deep}/p", True), (3, f"http://{deep[2:]}/", False), (4, f"http://{prefix}", True), (5, f"http://{prefix}/more?z", True), (6, f"http://{prefix[:-2]}", False)]
    captures = spark.createDataFrame([(i, u, day) for i, u, _ in seen], "page_id long, url string, fetched date")
    got = {r["page_id"]: (r["blocked"], r["rule_pattern"]) for r in url_filter.judge(captures, lists).collect()}
    assert got == {i: (b, (prefix if i > 3 else deep) if b else None) for i, _, b in seen}


# --- 9 archives


def test_archives_come_back(spark):
    big = "<p>" + "x" * 1200
    rows = [(1, "http://a/", big, "t"), (2, "http://b/ \r\nX: y", big, "t"), (3, None, big, "t"), (4, "http://d/", "short", "t"), (5, "http://e/", "short", "t"), (6, "http://f/", None, "t"), (7, "http://g/", "é\r\n\r\nWARC/1.1\r\n" * 200, "t"), (None, "http://h/", big, "t"), (4, "http://d/", "short", "t")]
    pages = spark.createDataFrame(rows, "page_id long, url string, html string, value string").repartition(2)
    got = warc.round_trip(pages, archive_bytes=3000).collect()
    assert len(got) == len(rows) and all(r["whole"] for r in got)
    by = {r["record_id"]: r for r in got}
    assert by["urn:page:3"]["record_type"] == "response" and by["urn:page:1"]["refers_to"] == "urn:page:3" == by["urn:page:none"]["refers_to"]
    for key, _, body, _ in rows:
        r = by[f"urn:page:{'none' if key is None else key}"]
        raw = (body or "").encode()
        assert (r["payload_bytes"], r["payload_digest"]) == (len(raw), hashlib.sha1(raw).hexdigest())
    assert warc.round_trip(pages.limit(0)).count() == 0


def _archives(spark, out):
    found = {}
    for r in spark.read.format("binaryFile").load(f"{out}/kind=archive").select("content").collect():
        body = bytes(r[0])
        found[next(warc.records(warc.inflate(body)))[0]["warc-filename"]] = body
    return found


def test_members_stand_alone(spark, sf):
    raw, out = shared_path(spark, "t-raw"), shared_path(spark, "t-out")
    pages = read(spark, sf, "pages")
    warc.write_monolithic(pages, raw)
    warc.write_normalised(warc.normalise(spark, raw), out)
    index = warc.flat_index(warc.read_index(spark, out)).collect()
    assert len(index) == pages.count()
    bodies = _archives(spark, out)
    whole = b"".join(gzip.decompress(b) for b in bodies.values())
    assert whole.count(b"WARC/1.1\r\nWARC-Type: ") == len(index) + len(bodies)
    html_of = {r["page_id"]: (r["html"] or "").encode() for r in pages.collect()}
    for e in index:  # each record by itself, through its index entry alone
        fields, block = warc.fetch(bodies[e["archive"]], e.asDict())
        assert fields["warc-record-id"] == f"<{e['record_id']}>" and (fields["warc-type"] == "revisit" or block.endswith(html_of[int(e["record_id"].rsplit(":")[-1])]))


def test_archives_are_bounded(spark):
    pages = spark.createDataFrame([(i, "http://a/", chr(97 + i % 26) * (50_000 if i % 50 == 0 else 300)) for i in range(400)], "page_id long, url string, html string").coalesce(1)
    raw = shared_path(spark, "t-raw")
    warc.write_monolithic(pages, raw, archive_bytes=20_000)
    sizes = [sum(map(len, warc.inflate(bytes(r[0])))) for r in spark.read.format("binaryFile").load(raw).select("content").collect()]
    assert len(sizes) > 8 and sum(x > 20_000 for x in sizes) <= 8 and max(sizes) < 52_000


def test_an_index_that_is_wrong_is_noticed(spark):
    raw, out = shared_path(spark, "t-raw"), shared_path(spark, "t-out")
    warc.write_monolithic(spark.createDataFrame([(1, "http://a/", "x"), (2, "http://b/", "y")], "page_id long, url string, html string").coalesce(1), raw)
    made = warc.normalise(spark, raw)
    wrong = made.withColumn("value", F.when(F.col("kind") == "index", F.regexp_replace(F.col("value").cast("string"), "urn:page:2", "urn:page:3").cast("binary")).otherwise(F.col("value")))
    warc.write_normalised(wrong, out)
    assert {(r["record_id"], r["whole"]) for r in warc.read_archives(spark, out).collect()} == {("urn:page:1", True), ("urn:page:3", False)}


def test_cut_streams_are_errors():
    one = b"WARC/1.1\r\nWARC-Type: response\r\nContent-Length: 4\r\n\r\nbody\r\n\r\n"
    assert [r[2] for r in warc.records(warc.inflate(gzip.compress(one * 2)))] == [b"body"] * 2
    assert [r[2] for r in warc.records(warc.inflate(gzip.compress(one) + gzip.compress(one) + b"\0"))] == [b"body"] * 2
    for bad in (one[:-3], one[:20], one.replace(b": 4", b": 3")):
        with pytest.raises(ValueError):
            list(warc.records(warc.inflate(gzip.compress(bad))))
    with pytest.raises(ValueError):
        list(warc.inflate(gzip.compress(one * 100)[:-20]))


# --- 10 extraction


@pytest.fixture(scope="module")
def field():
    return html_extract.fit()


def plain_article(page):
    article = re.search(r"<article>(.*?)(</article>|$)", page, re.S)[1]
    parts = (" ".join(html.unescape(re.sub(r"<[^>]*>", " ", p)).split()) for p in re.split(r"</?(?:p|h1)>", article))
    return "\n".join(p for p in parts if p)


def test_text_of_the_given_pages(spark, sf, field):
    pages = {r["page_id"]: r["html"] for r in read(spark, sf, "pages").collect()}
    got = html_extract.extract(read(spark, sf, "pages"), field).collect()
    right = sum(r["text"] == plain_article(pages[r["page_id"]]) and r["n_chars"] == len(r["text"]) for r in got)
    assert len(got) == len(pages) and right >= 0.98 * len(got)


def test_layouts_that_were_not_trained_on(field):
    extractor = html_extract.Extractor(field)
    found = wanted = both = 0
    for page, main in html_extract.training_pages(150, seed=1234):
        a, b = set(extractor.text(page).split("\n")), set(main)
        found, wanted, both = found + len(a), wanted + len(b), both + len(a & b)
    assert both / found >= 0.93 and both / wanted >= 0.93


def test_viterbi_finds_the_best_labels():
    rng = random.Random(2)
    f = html_extract.Field({}, [[0.4, -0.6], [-0.9, 0.3]], [-0.2, 0.1])
    for _ in range(50):
        scores = [rng.uniform(-2, 2) for _ in range(rng.randint(1, 8))]

        def value(labels, scores=scores):
            return f.start[labels[0]] + sum(s for s, y in zip(scores, labels) if y == 0) + sum(f.turn[a][b] for a, b in zip(labels, labels[1:]))

        best = max(value([i >> k & 1 for k in range(len(scores))]) for i in range(1 << len(scores)))
        assert abs(value(f.decode(scores)) - best) < 1e-9


BROKEN = ["<a ", "<p", "<p title='", "<!-- ", "<script>x</script ", "<div>", "<div><p>x", "< ", "<ul><li>x", "</div>", "<a b='>' c=\">\" ", "<p>x</p title=\"", "<table><tr><td>", "<p x= = = ", "<li><ul><div>", "&", "</", "<?x ", "<svg>", "<p a=\"b\" 'c' d>"]


@pytest.mark.parametrize("piece", BROKEN)
def test_broken_pages_take_linear_time(piece, field):
    """5 MB of each; nothing of a tag may come out as text."""
    began = time.time()
    blocks = html_extract.leaf_blocks("<p>first</p>" + piece * (5_000_000 // len(piece)))
    assert time.time() - began < 60
    assert blocks[0].text == "first" and not any(re.search(r"<[a-zA-Z/!?]|title=|x=", b.text) for b in blocks[1:50])


def test_walls_cost_no_time(field):
    began = time.time()
    html_extract.leaf_blocks("<li><ul>" + "<div>" * 50_000 + "<li></li>" * 100_000)
    assert time.time() - began < 30


def test_markup_never_comes_out():
    texts = lambda page: [b.text for b in html_extract.leaf_blocks(page)]
    assert texts('<p title="x>hello') == [] and texts('one<p title="x>hello</p><p>more') == ["one"]
    assert texts("<p>a < b and c<d> e</p>") == ["a < b and c e"] and texts("<p>x</p><!--> y <!-- z --> w") == ["x", "y w"]
    assert texts('<p title="a>b" class=c>t</p>') == ["t"] and texts("<p a='>'>t</p>u") == ["t", "u"] and texts("<p a=b'c>t") == ["t"]
    assert texts("</>a</ b>c<?php echo 1 > 2 ?>") == ["ac 2 ?>"] and texts("<textarea><p>x</textarea >y") == ["y"] and texts("<SCRIPT>a</script b='>'>c") == ["c"]


def test_gradients_climb_the_likelihood():
    """One adaptive step from nothing moves every weight the way that the likelihood rises, by all labellings."""
    page = [(html_extract.Block("One. Two.", ("article", "p"), 0), 0), (html_extract.Block("menu", ("nav",), 4), 1), (html_extract.Block("Three four.", ("article",), 0), 0)]
    names = sorted({f for b, _ in page for f in (*html_extract.path_features(b.path), *html_extract.text_features(b))})
    feats = [set(html_extract.path_features(b.path)) | set(html_extract.text_features(b)) for b, _ in page]

    def likelihood(w, turn, start):
        def value(labels):
            return start[labels[0]] + sum(w[f] for fs, y in zip(feats, labels) if y == 0 for f in fs) + sum(turn[a][b] for a, b in zip(labels, labels[1:]))

        every = [value([i >> k & 1 for k in range(len(page))]) for i in range(1 << len(page))]
        return value([y for _, y in page]) - np.log(np.exp(every).sum())

    field = html_extract.train([page], epochs=1, rate=0.01, decay=0.0)
    zero = dict.fromkeys(names, 0.0)
    base = likelihood(zero, [[0, 0], [0, 0]], [0, 0])
    for f in names:
        slope = (likelihood(zero | {f: 1e-5}, [[0, 0], [0, 0]], [0, 0]) - base) / 1e-5
        assert abs(slope) < 1e-4 or np.sign(field.weights.get(f, 0.0)) == np.sign(slope)
    for a in (0, 1):
        for b in (0, 1):
            turn = [[0, 0], [0, 0]]
            turn[a][b] = 1e-5
            slope = (likelihood(zero, turn, [0, 0]) - base) / 1e-5
            assert abs(slope) < 1e-4 or np.sign(field.turn[a][b]) == np.sign(slope)
    assert likelihood({f: field.weights.get(f, 0.0) for f in names}, field.turn, field.start) > base


def test_odd_pages(spark, field):
    rows = [(1, "u", None), (2, "u", ""), (3, None, "plain &amp; simple text. More of it."), (4, "u", "<article><p>One&nbsp;&lt;two&gt;   three.<p>Four <b>five</b><script>if (a<b) x('</p>')</script><!-- <p>no</p> --> six."), (5, "u", "<p"), (6, "u", "<script>never closed"), (4, "u", "<article><p>Again.</article>")]
    pages = spark.createDataFrame([r + (9,) for r in rows], "page_id long, url string, html string, text int")
    got = sorted((r["page_id"], r["text"]) for r in html_extract.extract(pages, field).collect())
    assert len(got) == len(rows) and {(1, ""), (2, ""), (5, ""), (6, "")} <= set(got)
    assert (4, "One <two> three.\nFour five six.") in got and (4, "Again.") in got
    assert html_extract.extract(pages.limit(0), field).count() == 0


# --- the pipeline


def test_stages_keep_what_they_should(spark, sf, odd):
    docs = read(spark, sf, "documents")
    sizes = [docs.count()]
    for name, stage in corpus_pipeline.STAGES[:-1]:
        out = stage(spark, docs, sf).cache()
        assert out.columns == docs.columns, name
        sizes.append(out.count())
        docs = out
    assert sizes[1] <= sizes[0] and sizes[2] < sizes[1] and sizes[3] < sizes[2]
    bench = [b["text"] for b in read(spark, sf, "benchmark").collect()]
    assert not any(b in r["text"] for r in docs.collect() for b in bench)


def test_each_stage_equals_a_plain_version(spark, tmp_path):
    """On documents with copies that have a block more, edited passages of the benchmark, and texts without a letter."""
    rng = random.Random(11)
    stock = ["".join(rng.choices("abcdefgh", k=rng.randint(2, 7))) for _ in range(500)]
    say = lambda n: " ".join(rng.choices(stock, k=n))
    items = [(i, say(20)) for i in range(4)]
    texts = [None, "", "12 ½ 34", "??"] + [say(rng.choice([30, 60, 120])) for _ in range(30)]
    for i in range(4, 24):
        n = len(texts[i].split())
        texts.append(texts[i] + " " + say(round(n * rng.choice([0.1, 0.2, 0.24, 0.27, 0.4]))))
    for key, passage in items:
        for edits in (0, 2, len(passage) * 8 // 100, len(passage) * 8 // 100 + 6):
            worn = list(passage)
            for at in rng.sample(range(len(worn)), edits):
                worn[at] = "Z"
            texts.append(f"{say(15)} {''.join(worn)} {say(15)}")
    docs = spark.createDataFrame([(i, t, "xy"[i % 2], "s", len(t or "")) for i, t in enumerate(texts)], "doc_id long, text string, lang string, source string, n_chars long")
    spark.createDataFrame(items, "item_id long, text string").write.parquet(str(tmp_path / "benchmark.parquet"))
    spark.createDataFrame([(i, i % 2, int(i % 7 == 0)) for i in range(0, len(texts), 2)], "doc_id long, quality int, toxic int").write.parquet(str(tmp_path / "labels.parquet"))
    stages = dict(corpus_pipeline.STAGES)
    run = lambda name, df: stages[name](spark, df, str(tmp_path)).cache()
    ids = lambda df: sorted(r["doc_id"] for r in df.collect())

    one = run("language_id", docs)
    assert ids(one) == [i for i, t in enumerate(texts) if any(c.isalpha() for c in t or "")]
    two = run("simhash_near_dedup", one)
    kept = ids(one)
    groups = plain_groups([texts[i] for i in kept], 0.8)
    assert ids(two) == sorted({kept[g] for g in groups}) and len(ids(two)) < len(kept)
    three = run("decontamination", two)
    holds = lambda t: any(semi_global(p, decontamination.normalise(t)) <= decontamination.budget(len(p)) for _, p in items)
    assert ids(three) == [i for i in ids(two) if not holds(texts[i])] and len(ids(three)) < len(ids(two))
    four = run("source_mixing", three)
    mixed = mixing.mix(three, queries.domains(spark, str(tmp_path)), mixing.TARGETS, budget=corpus_pipeline.MIX_BUDGET)
    assert ids(four) == sorted(r["doc_id"] for r in mixed.rows.collect() for _ in range(r["copies"]))
    five = run("token_packing", four)
    back = packing.unpack(five, vocabulary=queries.VOCABULARY)
    assert sorted((r["doc_id"], r["text"]) for r in back.collect()) == sorted((r["doc_id"], r["text"]) for r in four.collect())


def test_stages_take_odd_rows(spark, sf, odd):
    for name, stage in corpus_pipeline.STAGES:
        assert stage(spark, odd, sf).count() >= 0, name
        assert stage(spark, odd.limit(0), sf).count() == 0, name


def test_pipeline_packs_tokens(spark, sf):
    rows = corpus_pipeline.run(spark, sf)
    assert rows.agg(F.sum("n_tokens")).first()[0] > 0
