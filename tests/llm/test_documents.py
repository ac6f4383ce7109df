"""Operators on documents against brute-force versions, held-out accuracy and exact round trips."""

import collections
import itertools
import math
import random
import re
import zlib

import numpy as np
import pytest
import xxhash
from pyspark.sql import functions as F

from lakecatalog.llm import decontamination, language_id, license_scan, mixing, packing, quality, queries, simhash
from lakecatalog.llm.common import read

WORD = re.compile(r"[^\x20\x09-\x0D]+")


# --- 1 language identification


def test_held_out_accuracy(spark, sf):
    docs = read(spark, sf, "documents")
    got = queries.op1_language_id(spark, sf).join(docs.select("doc_id", "lang"), "doc_id").filter("held_out").collect()
    assert len(got) > 20 and sum(r["lang"] == r["lang_pred"] for r in got) / len(got) >= 0.95
    assert all(r["held_out"] == (zlib.crc32(str(r["doc_id"]).encode()) % 5 == 0) and 0 <= r["score"] <= 1 for r in got)


def plain_words(text):
    found, word = collections.Counter(), ""
    for c in (text or "").lower() + " ":
        if c.isalpha():
            word += c
        elif word:
            found[word] += 1
            word = ""
    return found


def plain_predictions(rows, max_words=60_000, max_grams=40_000, alpha=0.5, trust=25):
    """Language and score of every (doc_id, text, lang), by dictionaries alone."""
    counts = collections.defaultdict(collections.Counter)
    for key, text, lang in rows:
        if zlib.crc32(str(key).encode()) % 5 and text is not None and lang is not None:
            counts[lang].update(plain_words(text))
    langs = sorted(k for k in counts if counts[k])
    words = collections.defaultdict(lambda: [0] * len(langs))
    for i, lang in enumerate(langs):
        for w, n in sorted(counts[lang].items(), key=lambda x: (-x[1], x[0]))[: max_words // len(langs)]:
            words[w][i] = n

    def logs(table):
        total = [sum(r[i] for r in table.values()) + alpha * len(table) for i in range(len(langs))]
        return {k: [math.log((r[i] + alpha) / total[i]) for i in range(len(langs))] for k, r in table.items()}

    grams = []
    for n in range(1, 6):
        table = collections.defaultdict(lambda: [0] * len(langs))
        for w, r in words.items():
            for s in range(len(w) + 3 - n):
                g = f"^{w}$"[s : s + n]
                table[g] = [a + b for a, b in zip(table[g], r)]
        if len(table) > max_grams:
            kept = {g for i in range(len(langs)) for g in sorted((g for g in table if table[g][i]), key=lambda g: (-table[g][i], g))[: max_grams // len(langs)]}
            table = {g: table[g] for g in kept}
        grams.append(logs(table))
    known = logs(words)

    def evidence(w):
        if w in known:
            return known[w]
        for n in range(5, 0, -1):
            hits = [grams[n - 1][g] for s in range(len(w) + 3 - n) if (g := f"^{w}$"[s : s + n]) in grams[n - 1]]
            if hits:
                return [sum(h[i] for h in hits) / len(hits) for i in range(len(langs))]
        return [0.0] * len(langs)

    out = {}
    for key, text, _ in rows:
        found = plain_words(text)
        n = sum(found.values())
        total = [0.0] * len(langs)
        for w, times in found.items():
            total = [a + times * b for a, b in zip(total, evidence(w))]
        best = max(range(len(langs)), key=lambda i: (total[i], -i))
        out[key] = (langs[best], 1 / sum(math.exp((x - total[best]) * min(1.0, trust / n)) for x in total)) if n else ("und", 0.0)
    return out


def test_every_label_and_score_equal_a_plain_scorer(spark, sf):
    want = plain_predictions([tuple(r) for r in read(spark, sf, "documents").select("doc_id", "text", "lang").collect()])
    got = queries.op1_language_id(spark, sf).collect()
    assert len(got) == len(want)
    for r in got:
        assert (r["lang_pred"], round(r["score"], 6)) == (want[r["doc_id"]][0], round(want[r["doc_id"]][1], 6))


def test_numerals_are_no_letters(spark):
    rows = [(i, t, lang) for i, (t, lang) in enumerate([("one two three", "en"), ("un deux trois", "fr")] * 5)]
    scorer = language_id.Scorer(language_id.train(spark.createDataFrame(rows, "doc_id long, text string, lang string")))
    assert {scorer.predict(t) for t in ("½", "²", "Ⅷ ③", "12 ½ _", "٣")} == {("und", 0.0)}
    assert scorer.predict("two²")[0] == "en" and language_id.tally("two²one ½") == {"two": 1, "one": 1}


def test_a_rare_language_keeps_its_words(spark):
    rows = [(i, " ".join(f"w{chr(97 + i % 26)}{chr(97 + j % 26)}{chr(97 + j // 26)}" for j in range(100)), "en") for i in range(60)] + [(100, "rara lingua pauca verba", "la")]
    model = language_id.train(spark.createDataFrame(rows, "doc_id long, text string, lang string"), max_words=40, max_grams=40)
    assert model.langs == ["en", "la"] and {"rara", "lingua"} <= set(model.words) and language_id.Scorer(model).predict("rara verba")[0] == "la"


def test_backoff_uses_the_longest_known_order(spark):
    rows = [(i, t, lang) for i, (t, lang) in enumerate([("queueing thinking", "en"), ("quelque chose", "fr"), ("thing king", "en"), ("chose quelle", "fr")] * 5)]
    model = language_id.train(spark.createDataFrame(rows, "doc_id long, text string, lang string"))
    scorer = language_id.Scorer(model)
    assert scorer.predict("thinker")[0] == "en" and scorer.predict("quelques")[0] == "fr"
    assert scorer.predict("zzzz")[0] in ("en", "fr") and scorer.predict("123")[0] == "und" and scorer.predict(None) == ("und", 0.0)


def test_language_of_odd_rows(odd, none):
    model = language_id.train(odd)
    got = language_id.identify(odd, model).collect()
    assert len(got) == odd.count()
    by = collections.defaultdict(set)
    for r in got:
        by[r["doc_id"]].add(r["lang_pred"])
    assert by[0] == by[1] == by[2] == by[5] == {"und"} and by[6] == by[3] == {"en"} and by[None] == {"en"}
    assert language_id.accept(odd, model).columns == odd.columns and language_id.accept(odd, model).count() == odd.count() - 4
    empty = language_id.train(none)
    assert language_id.identify(none, empty).count() == 0 and {r["lang_pred"] for r in language_id.identify(odd, empty).collect()} == {"und"}


# --- 2 packing


def plain_best_fit(lengths, size):
    rows, room = [], []
    for i in sorted(range(len(lengths)), key=lambda k: -lengths[k]):
        fits = [(room[r], r) for r in range(len(rows)) if room[r] >= lengths[i]]
        if fits:
            least = min(f[0] for f in fits)
            rows_at = [r for f, r in fits if f == least]
            r = rows_at[0]
        else:
            rows.append([])
            room.append(size)
            r = len(rows) - 1
        rows[r].append(i)
        room[r] -= lengths[i]
    return sorted(room)


@pytest.mark.parametrize("seed", range(20))
def test_tree_packs_as_the_plain_search(seed):
    rng = random.Random(seed)
    size = rng.choice([7, 64, 100])
    lengths = [rng.randint(1, size) for _ in range(rng.randint(0, 200))]
    rows = packing.best_fit_decreasing(lengths, size)
    assert sorted(i for r in rows for i in r) == list(range(len(lengths)))
    assert sorted(size - sum(lengths[i] for i in r) for r in rows) == plain_best_fit(lengths, size)


def test_texts_come_back_whole(spark, sf, odd, tmp_path):
    """Repeated rows, null ids, and one id with two texts as well."""
    more = spark.createDataFrame([(5, "same"), (5, "same"), (5, "other"), (None, "a"), (None, "b")], "doc_id long, text string")
    docs = read(spark, sf, "documents").limit(60).select("doc_id", "text").union(odd.select("doc_id", "text")).union(more)
    packing.write_packed(packing.pack(docs, vocabulary=queries.VOCABULARY, row_tokens=256, shard_bytes=50_000), str(tmp_path / "packed"))
    packed = packing.read_packed(spark, str(tmp_path / "packed"))
    want = collections.Counter((r["doc_id"], r["text"] or "") for r in docs.collect())
    assert collections.Counter((r["doc_id"], r["text"]) for r in packing.unpack(packed, vocabulary=queries.VOCABULARY).collect()) == want
    for r in packed.collect():
        ends = r["cu_seqlens"]
        assert len(r["ids"]) == 512 and ends[0] == 0 and ends[-1] == r["n_tokens"] <= 256 and len(ends) == len(r["doc_ids"]) + 1 == len(r["uids"]) + 1
        where = np.frombuffer(r["position_ids"], dtype="<u2")
        assert all((where[a:b] == np.arange(b - a)).all() for a, b in itertools.pairwise(ends))


def test_equal_rows_are_dealt_out(spark):
    docs = spark.createDataFrame([("a", "the same text again and again " * 20)] * 400, "doc_id string, text string").repartition(2)
    packed = packing.pack(docs, vocabulary=f"file://{queries.VOCABULARY}", row_tokens=256, shard_bytes=20_000).cache()
    by = collections.Counter()
    for r in packed.collect():
        by[r["shard"]] += len(r["doc_ids"])
        assert set(r["doc_ids"]) == {"a"}
    assert len(by) > 8 and max(by.values()) < 120
    back = packing.unpack(packed, vocabulary=queries.VOCABULARY).collect()
    assert len(back) == 400 and {tuple(r) for r in back} == {("a", docs.first()["text"])}


def test_cut_texts_give_the_same_tokens():
    encoding, _ = packing.tokenizer(queries.VOCABULARY)
    text = " ".join(["wörd", "12", "it's", "(a)", "x  y", "\n"] * 3000)
    assert [t for c in packing.chunks(text, 500) for t in encoding.encode_ordinary(c)] == encoding.encode_ordinary(text)
    assert "".join(packing.chunks(text, 500)) == text and len(list(packing.chunks(text, 500))) > 10


def test_packing_nothing(none):
    assert packing.pack(none, vocabulary=queries.VOCABULARY).count() == 0


# --- 3 decontamination


def semi_global(p, t):
    row = [0] * (len(t) + 1)
    for a in p:
        new = [row[0] + 1]
        for j, b in enumerate(t):
            new.append(min(row[j] + (a != b), row[j + 1] + 1, new[j] + 1))
        row = new
    return min(row)


@pytest.mark.parametrize("seed", range(12))
def test_search_equals_full_alignment(seed):
    rng = random.Random(seed)
    stock = ["".join(rng.choices("abcdefgh", k=rng.randint(2, 7))) for _ in range(80)]
    items = [(i, " ".join(rng.choices(stock, k=rng.randint(8, 30)))) for i in range(6)]
    text = " ".join(rng.choices(stock, k=60))
    for _, item in rng.sample(items, 3):
        worn = list(item)
        for _ in range(rng.randint(0, 8)):
            at = rng.randrange(len(worn))
            worn[at : at + 1] = rng.choice([["x"], [], [worn[at], "y"]])
        text = text[:100] + " " + "".join(worn) + " " + text[100:]
    found = {r[0]: r[1] for r in decontamination.Searcher(decontamination.index(items)).search(text)}
    norm = decontamination.normalise(text)
    for i, item in items:
        p = decontamination.normalise(item)
        edits = semi_global(p, norm)
        if edits <= decontamination.budget(len(p)):
            assert found[i] == edits
        else:
            assert i not in found


def test_long_passages_are_held_as_a_whole():
    rng = random.Random(9)
    stock = ["".join(rng.choices("abcdefgh", k=rng.randint(2, 7))) for _ in range(400)]
    long = " ".join(rng.choices(stock, k=500))
    other = " ".join(rng.choices(stock, k=300))
    searcher = decontamination.Searcher(decontamination.index([(1, long)]))
    worn = "".join(c for i, c in enumerate(long) if i % 40)
    m = len(long)
    assert m > 2000 and [r[1:5] for r in searcher.search(f"{other} {long} {other}")] == [(0, len(other) + 1, len(other) + 1 + m, 1)]
    found = searcher.search(f"{other} {worn} {other}")
    assert found[0][1] == semi_global_band(long, decontamination.normalise(f"{other} {worn} {other}")) and found[0][5] == 1 - found[0][1] / m
    assert searcher.search(f"{other} {long[:700]} {other}") == [] and searcher.search(long[300:]) == []


def semi_global_band(p, t):
    """The same table as semi_global, a row at a time."""
    a, b = np.frombuffer(p.encode("utf-32-le"), np.uint32), np.frombuffer(t.encode("utf-32-le"), np.uint32)
    row, step = np.zeros(len(b) + 1, dtype=np.int64), np.arange(len(b) + 1)
    for i in range(len(a)):
        new = np.minimum(np.append(row[0] + 1, row[:-1] + (b != a[i])), row + 1)
        row = np.minimum.accumulate(new - step) + step
    return int(row.min())


def test_short_passages_and_equal_rows():
    items = [(1, "two words"), (-1, "Two, WORDS!"), (None, "two words"), (2, ""), (3, None), (4, "x"), (5, "a longer passage of words"), (5, "a longer passage of words"), (None, "a longer passage of words"), (-1, "a longer passage of words")]
    searcher = decontamination.Searcher(decontamination.index(items))
    got = lambda text: sorted((r[0] is None, r[0] or 0, *r[1:5]) for r in searcher.search(text))
    assert got("here two words stand, two words") == [(False, -1, 0, 5, 14, 2), (False, 1, 0, 5, 14, 2), (True, 0, 0, 5, 14, 2)]
    assert got("x") == [(False, 4, 0, 0, 1, 1)] and got("xx two wordsx") == []
    assert got("a longer passage of words") == [(False, -1, 0, 0, 25, 1), (False, 5, 0, 0, 25, 1), (False, 5, 0, 0, 25, 1), (True, 0, 0, 0, 25, 1)]


def test_contaminated_documents(spark, sf):
    docs, bench = read(spark, sf, "documents"), read(spark, sf, "benchmark")
    held = {(d["doc_id"], b["item_id"]) for d in docs.collect() for b in bench.collect() if b["text"] in d["text"]}
    got = {(r["doc_id"], r["item_id"]) for r in queries.op3_decontamination(spark, sf).collect()}
    assert held and held <= got
    clean = decontamination.clean(docs, bench)
    assert clean.columns == docs.columns and {r["doc_id"] for r in clean.collect()} == {r["doc_id"] for r in docs.collect()} - {d for d, _ in got}


def test_a_large_benchmark_gives_the_same_rows(spark, sf, odd):
    docs = read(spark, sf, "documents").select("doc_id", "text").union(odd.select("doc_id", "text"))
    rng = random.Random(4)
    taken = read(spark, sf, "documents").filter("doc_id % 9 = 0 and length(text) > 900").select("text").limit(25).collect()
    own = []
    for i, r in enumerate(taken):  # passages out of the documents, worn, the same beginning in many
        at = rng.randrange(200)
        piece = list(("as everybody knows well enough by now " if i % 2 else "") + r["text"][at : at + rng.choice([40, 200, 500])])
        for _ in range(rng.randint(0, len(piece) // 15)):
            piece[rng.randrange(len(piece))] = "z"
        own.append((i, "".join(piece)))
    own += [(100, "same words here now and then again"), (100, "same words here now and then again"), (None, "id at"), (101, None), (102, ""), (103, "zero")]
    bench = read(spark, sf, "benchmark").select("item_id", "text").union(spark.createDataFrame(own, "item_id long, text string"))
    rows = lambda df: sorted(tuple(str(x) for x in r) for r in df.collect())
    small = rows(decontamination.contaminated(docs, bench))
    assert len(small) > 20 and rows(decontamination.contaminated(docs, bench, block_chars=1000)) == small
    assert rows(decontamination.clean(docs, bench, block_chars=1000)) == rows(decontamination.clean(docs, bench))


def test_decontamination_of_odd_rows(spark, odd, none):
    bench = spark.createDataFrame([(1, "same words here now and then again"), (2, None), (3, ""), (4, "tiny"), (1, "same words here now and then again")], "item_id long, text string")
    for size in (1 << 20, 1):
        assert sorted((r["doc_id"], r["item_id"]) for r in decontamination.contaminated(odd, bench, block_chars=size).collect()) == [(7, 1)] * 4 + [(8, 1)] * 2
        assert decontamination.clean(odd, bench, block_chars=size).count() == odd.count() - 3
        assert decontamination.contaminated(none, bench, block_chars=size).count() == 0 and decontamination.contaminated(odd, bench.limit(0), block_chars=size).count() == 0


# --- 4 mixing


def test_mix_meets_its_targets(spark, sf):
    docs, labels = read(spark, sf, "documents"), queries.domains(spark, sf)
    targets = {"curated": 0.8, "rough": 0.15, "toxic": 0.05}
    mixed = mixing.mix(docs, labels, targets)
    names, rows = mixed.domains, mixed.rows.collect()
    assert mixed.fit.residual < 5e-3 and (mixed.fit.met or mixed.fit.settled)
    n = np.array([r["n_tokens"] for r in rows], dtype=float)
    p, rate = np.array([r["p"] for r in rows]), np.array([r["rate"] for r in rows])
    assert (rate >= 0).all() and np.allclose(p.sum(axis=1), 1)
    assert np.abs((rate * n) @ p / n.sum() - [targets[d] for d in names]).max() < 5e-3
    # the same objective, minimised without history or aggregates
    w, t = n / n.sum(), np.array([targets[d] for d in names])
    moments = (p * w[:, None]).T @ p
    metric = np.linalg.inv(moments + 1e-4 * np.trace(moments) * np.eye(len(t)))
    r = np.ones(len(rows))
    for _ in range(3000):
        r = np.maximum(0, r - 0.5 * (p @ (metric @ ((w * r) @ p - t)) + 1e-3 * (r - 1)))
    assert np.abs((w * r) @ p - (w * rate) @ p).max() < 5e-3


def test_mixing_of_odd_rows(spark, odd, none):
    labels = spark.createDataFrame([(7, "a"), (8, "a"), (6, "b"), (None, "a"), (3, None)], "doc_id long, domain string")
    mixed = mixing.mix(odd, labels, {"a": 0.5, "b": 0.5})
    assert mixed.domains == ["a", "b"] and mixed.rows.count() == odd.count()
    copies = mixing.mixed_rows(odd, labels, {"a": 0.5, "b": 0.5})
    assert copies.columns == odd.columns
    assert mixing.mix(none, labels, {}).rows.count() == mixing.mixed_rows(none, labels, {}).count() == 0
    assert {r["rate"] for r in mixing.mix(odd, labels.limit(0), {}).rows.collect()} == {1.0}
    # a target that no label knows is shared out among the others
    rates = lambda t: sorted((round(r["rate"], 6), r["n_tokens"]) for r in mixing.mix(odd, labels, t).rows.collect())
    assert rates({"c": 1.0}) == rates({"a": 0.5, "b": 0.5}) and rates({"a": 0.2, "b": 0.2, "c": 0.6}) == rates({"a": 0.5, "b": 0.5})


def test_every_row_is_copied_by_its_own_rate(spark, sf):
    """Also rows without an id and rows that share one."""
    docs = read(spark, sf, "documents").withColumn("doc_id", F.when(F.col("doc_id") % 3 == 0, F.lit(7)).when(F.col("doc_id") % 3 == 1, F.col("doc_id"))).withColumn("member", F.lit(1))
    labels = queries.domains(spark, sf)
    mixed = mixing.mix(docs, labels, {"curated": 0.7, "rough": 0.2, "toxic": 0.1}, budget=1.5)
    per_row = collections.Counter()
    for r in mixed.rows.collect():
        assert r["rate"] - 1 < r["copies"] < r["rate"] + 1
        per_row[r["doc_id"], r["n_tokens"]] += r["copies"]
    out = mixing.mixed_rows(docs, labels, {"curated": 0.7, "rough": 0.2, "toxic": 0.1}, budget=1.5)
    got = collections.Counter((r["doc_id"], len(re.findall(r"\w+", r["text"].lower()))) for r in out.collect())
    assert out.columns == docs.columns and got == +per_row and got[None, max(k[1] for k in got if k[0] is None)] > 0


def test_a_still_step_is_no_end(spark):
    """A budget that can't be met says so; one that can is met."""
    rows = spark.createDataFrame([(10, [0.9, 0.1]), (30, [0.2, 0.8]), (60, [0.5, 0.5])], "n_tokens long, p array<double>")
    fit = mixing.fit_rates(rows, [0.6, 0.4])
    assert (fit.met or fit.settled) and fit.residual <= 1e-3
    far = mixing.fit_rates(rows, [1.0, 0.0], max_steps=60)  # no mix of these rows has nothing of the second domain
    assert not far.met and far.residual > 0.05 and len(far.history) >= mixing.STILL


# --- 5 near duplicates


def plain_fingerprint(text):
    words = WORD.findall(re.sub("[A-Z]", lambda m: m[0].lower(), text or ""))
    if not words:
        return 0
    runs = [" ".join(words[i : i + 3]) for i in range(len(words) - 2)] or [" ".join(words)]
    h = [xxhash.xxh64_intdigest(r.encode(), 42) for r in runs]
    return sum(1 << b for b in range(64) if 2 * sum(x >> b & 1 for x in h) > len(h))


def plain_components(fps, radius):
    parent = {i: i for i in range(len(fps))}

    def find(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for i, j in itertools.combinations(range(len(fps)), 2):
        if (fps[i] ^ fps[j]).bit_count() <= radius:
            a, b = find(i), find(j)
            parent[max(a, b)] = min(a, b)
    return [find(i) for i in range(len(fps))]


def test_fingerprints_and_components(spark, sf, odd):
    rows = [(r["doc_id"], r["text"]) for r in read(spark, sf, "documents").limit(150).collect()]
    rows += [(10**6 + i, t) for i, t in enumerate(["", None, " ", "one", "ONE", "one two", "É A B", "é a b"])]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    got = {r["doc_id"]: r for r in simhash.near_duplicates(docs, shard_nodes=16).collect()}
    fps = [plain_fingerprint(t) for _, t in rows]
    assert all(got[k]["fingerprint"] == f"{f:016x}" for (k, _), f in zip(rows, fps))
    ids = [k for k, _ in rows]
    assert [got[k]["component_id"] for k in ids] == [min(ids[j] for j in range(len(ids)) if c[j] == c[i]) for c in [plain_components(fps, 3)] for i in range(len(ids))]


@pytest.mark.parametrize("radius", [3, 5, 9])
def test_trees_lose_no_link(spark, radius):
    rng = random.Random(radius)
    fps = [rng.getrandbits(64) for _ in range(250)]
    fps += [f ^ sum(1 << b for b in rng.sample(range(64), rng.randint(1, radius + 2))) for f in fps[:120] for _ in range(2)]
    fps = sorted(set(fps))
    nodes = spark.createDataFrame([(f - (1 << 64) if f >> 63 else f,) for f in fps], "fp long")
    edges = simhash.near_edges(nodes, radius=radius, shard_nodes=20)
    root = {r["fp"] % (1 << 64): r["root"] % (1 << 64) for r in simhash.components(edges).collect()}
    ours = [root.get(f, f) for f in fps]
    theirs = plain_components(fps, radius)
    assert len(set(zip(ours, theirs))) == len(set(ours)) == len(set(theirs))


def test_near_copies_by_similarity(spark):
    rng = random.Random(1)
    stock = ["".join(rng.choices("abcdefgh", k=rng.randint(2, 7))) for _ in range(900)]
    rows, want = [], {}
    for g in range(12):
        base = rng.choices(stock, k=300)
        for c in range(6):
            words = list(base)
            for _ in range(c):
                words[rng.randrange(300)] = rng.choice(stock)
            want[len(rows)] = g * 6
            rows.append((len(rows), " ".join(words)))
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    got = {r["doc_id"]: r["component_id"] for r in simhash.near_copies(docs, shard_nodes=16).collect()}
    assert sum(got[k] == want[k] for k in want) >= 0.97 * len(want) and all(got[k] // 6 == k // 6 for k in got)


def plain_groups(texts, similarity):
    """Smallest index of each text's component, by all pairs of shingle sets."""
    words = [WORD.findall(re.sub("[A-Z]", lambda m: m[0].lower(), t or "")) for t in texts]
    sets = [{tuple(w[i : i + 5]) for i in range(max(1, len(w) - 4))} if w else set() for w in words]
    root = list(range(len(sets)))
    for i, j in itertools.combinations(range(len(sets)), 2):
        if root[i] != root[j] and (not sets[i] | sets[j] or 10 * len(sets[i] & sets[j]) >= 10 * similarity * len(sets[i] | sets[j])):
            low, high = sorted((root[i], root[j]))
            root = [low if r == high else r for r in root]
    return root


@pytest.mark.parametrize("seed", [1, 2])
def test_near_copies_equal_all_pairs(spark, seed):
    rng = random.Random(seed)
    stock = ["".join(rng.choices("abcdefgh", k=rng.randint(2, 7))) for _ in range(900)]
    block = rng.choices(stock, k=40)  # the same in many texts
    texts = ["", None, "one", "One", "one two", "a b c d e f"]
    for g in range(45):
        n = rng.choice([12, 60, 150, 300])
        base = rng.choices(stock, k=n) + (block if g % 5 == 0 else [])
        texts.append(" ".join(base))
        for share in (0.75, 0.79, 0.8, 0.81, 0.85, 0.9):
            more = rng.choices(stock, k=round(len(base) * (1 / share - 1)))
            texts += [" ".join(base + more), " ".join(more + base), " ".join(base[: round(len(base) * share)])]
        for edits in (1, 3, n // 50 + 1):
            words = list(base)
            for _ in range(edits):
                words[rng.randrange(len(words))] = rng.choice(stock)
            texts.append(" ".join(words))
        if g % 3:  # not each group in full, so that links don't hide behind others
            texts[-21:] = rng.sample(texts[-21:], 3)
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string").repartition(4)
    got = {r["doc_id"]: r["component_id"] for r in simhash.near_copies(docs, shard_nodes=64).collect()}
    assert [got[i] for i in range(len(texts))] == plain_groups(texts, 0.8)


def test_near_copies_of_the_given_documents(spark, sf):
    """All pairs at sf0.01 that are alike by 0.8 and not equal: how many each proposal finds, and that none is lost."""
    sf = sf.replace("sf0.001", "sf0.01")
    docs = read(spark, sf, "documents").select("doc_id", "text")
    rows = docs.collect()
    cache = simhash.WordHash()
    sets = [frozenset(simhash.shingle_set(r["text"], cache).tolist()) for r in rows]
    pairs = [(i, j) for i, j in itertools.combinations(range(len(rows)), 2) if sets[i] != sets[j] and 10 * len(sets[i] & sets[j]) >= 8 * len(sets[i] | sets[j])]
    got = {r["doc_id"]: r["component_id"] for r in simhash.near_copies(docs).collect()}
    fps = [simhash.majority(simhash.run_hashes(simhash.word_hashes(r["text"], cache), 2)) for r in rows]
    near = sum((fps[i] ^ fps[j]).bit_count() <= 9 for i, j in pairs)
    joined = sum(got[rows[i]["doc_id"]] == got[rows[j]["doc_id"]] for i, j in pairs)
    print(f"{len(pairs)} pairs of different texts: {near} within 9 bits, {joined} linked")
    assert pairs and joined == len(pairs)


def test_one_row_of_each_group_stays(spark):
    """By row: an id with two texts that are like no other keeps both; of rows that are equal one stays, always the same."""
    a, b, c = ("alpha beta gamma delta epsilon zeta eta", "one two three four five six seven eight", "lorem ipsum dolor sit amet consectetur")
    rows = [(1, a, "x"), (1, b, "x"), (2, a, "y"), (None, c, "z"), (None, c, "z"), (9, c, "w"), (3, b.upper(), "v"), (4, "solo", "q"), (4, "solo", "p")]
    docs = spark.createDataFrame(rows, "doc_id long, text string, kept string")
    kept = [sorted(simhash.keep_one(docs.repartition(n)).collect(), key=str) for n in (1, 3)]
    assert kept[0] == kept[1] and sorted((r["doc_id"], r["text"]) for r in kept[0]) == sorted([(1, a), (1, b), (9, c), (4, "solo")])
    named = spark.createDataFrame([("b", a), ("a", a), (None, b)], "doc_id string, text string")
    assert sorted(((r["doc_id"], r["text"]) for r in simhash.keep_one(named).collect()), key=str) == sorted([("a", a), (None, b)], key=str)


def test_near_duplicates_of_odd_rows(odd, none):
    got = simhash.near_duplicates(odd).collect()
    assert len(got) == odd.count()
    by = {r["doc_id"]: r["component_id"] for r in got}
    assert by[0] == by[1] == by[2] == 0 and by[8] == by[7] == 7
    kept = simhash.keep_one(odd)
    ids = [r["doc_id"] for r in kept.collect()]
    assert kept.columns == odd.columns and ids.count(7) == 1 and 8 not in ids and None in ids and 1 not in ids
    assert simhash.near_duplicates(none).count() == simhash.keep_one(none).count() == 0


# --- 7 quality rules


def plain_base(text):
    text = text or ""
    words = WORD.findall(text)
    lines, dup = set(), 0
    for line in text.split("\n"):
        if WORD.search(line):
            dup += line in lines
            lines.add(line)
    runs = [tuple(words[i : i + 5]) for i in range(len(words) - 4)]
    many = {r for r, n in collections.Counter(runs).items() if n > 1}
    covered = {j for i, r in enumerate(runs) if r in many for j in range(i, i + 5)}
    failed = len(words) < 10 or 100 * len(covered) > 20 * len(words)
    return len(words), sum(map(len, words)), sum(c in "#*$%&|<>" for c in text), dup, len(covered), failed


def test_base_rules(spark, sf, odd):
    docs = read(spark, sf, "documents").select("doc_id", "text").union(odd.select("doc_id", "text").filter("doc_id <> 7").withColumn("doc_id", F.col("doc_id") + 10**6))
    model = quality.fit(docs, queries.trusted(spark, sf))
    got = {r["doc_id"]: r for r in quality.judge(docs, model).collect()}
    for r in docs.collect():
        g = got[r["doc_id"]]
        assert (g["n_words"], g["word_chars"], g["n_symbols"], g["n_dup_lines"], g["n_repeat_words"], g["base_failed"]) == plain_base(r["text"])
        assert g["kept"] == (not g["base_failed"] and g["score"] >= model.threshold)


def plain_buckets(text, bits):
    """Slots of words and of pairs of neighbours, by the same hashes in plain integers."""
    words, full = [zlib.crc32(w.lower().encode("utf-8", "surrogatepass")) for w in WORD.findall(text or "")], (1 << 64) - 1
    pairs = [(a * 0x9E3779B97F4A7C15 & full) ^ ((b + 0x7F4A7C15) * 0xC2B2AE3D27D4EB4F & full) for a, b in itertools.pairwise(words)]
    return [(x * 0xFF51AFD7ED558CCD & full) >> (64 - bits) for x in (*words, *pairs)]


def test_ratio_equals_a_plain_count(spark, sf):
    docs, ids = read(spark, sf, "documents"), {r["doc_id"] for r in queries.trusted(spark, sf).collect()}
    model = quality.fit(docs, queries.trusted(spark, sf))
    half = {r["doc_id"]: r["h"] for r in docs.select("doc_id", F.pmod(F.xxhash64(F.lit(6), "doc_id"), F.lit(2)).alias("h")).collect()}
    slots = {r["doc_id"]: plain_buckets(r["text"], model.bits) for r in docs.collect()}
    raw = collections.Counter(x for v in slots.values() for x in v)
    target = collections.Counter(x for k, v in slots.items() if k in ids and half[k] == 0 for x in v)
    size, alpha = 1 << model.bits, 0.1
    prior = lambda x: (raw[x] + alpha) / (raw.total() + alpha * size)
    ratio = lambda x: math.log((target[x] + alpha * size * prior(x)) / (target.total() + alpha * size)) - math.log(prior(x))
    got = {r["doc_id"]: r for r in quality.judge(docs, model).collect()}
    score = {k: sum(map(ratio, v)) / len(v) if v else 0.0 for k, v in slots.items()}
    assert all(abs(got[k]["score"] - score[k]) < 1e-9 for k in score)
    held = np.array([score[k] for k in ids if half[k] == 1 and not got[k]["base_failed"]])
    threshold = held.mean() - 2.5 * held.std(ddof=1)
    assert abs(model.threshold - threshold) < 1e-9
    assert all(got[k]["kept"] == (not got[k]["base_failed"] and score[k] >= threshold) for k in score)


@pytest.mark.parametrize("size, most_bad", [("sf0.01", 0.35), ("sf0.1", 0.1)])
def test_ratio_parts_good_from_bad(spark, sf, size, most_bad):
    """Only rows that pass the base rules count, so that the ratio alone is tested."""
    sf = sf.replace("sf0.001", size)
    got = queries.op7_quality_rules(spark, sf).join(read(spark, sf, "labels"), "doc_id").filter("not base_failed").collect()
    good = [r["kept"] for r in got if r["quality"] == 1 and r["toxic"] == 0]
    bad = [r["kept"] for r in got if r["quality"] == 0]
    print(size, sum(good) / len(good), sum(bad), len(bad))
    assert sum(good) >= 0.95 * len(good) and sum(bad) <= most_bad * len(bad)


def test_quality_without_trusted_rows(spark, odd, none):
    ids = spark.createDataFrame([], "doc_id long")
    got = quality.judge(odd, quality.fit(odd, ids)).collect()
    assert len(got) == odd.count() and all(r["kept"] == (not r["base_failed"]) for r in got)
    assert quality.judge(none, quality.fit(none, ids)).count() == 0


# --- 8 license scans


def plain_scan(text):
    words = re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", re.sub("[A-Z]", lambda m: m[0].lower(), text or ""))
    places = [(i, label) for p, label in license_scan.PHRASES.items() for i in range(len(words)) if words[i : i + len(p.split())] == p.split()]
    at = [i for i, _ in places]
    return len(words), len(places), min(at, default=None), max(at, default=None), ",".join(sorted({x for _, x in places}))


def test_phrases(spark, sf, odd):
    extra = [(1, "MIT License mit license CC-BY cc by cc by"), (2, "gnu general public license Apache License, the mit  licenses"), (3, "ccé by mit·license")]
    docs = read(spark, sf, "documents").select("doc_id", "text").union(spark.createDataFrame(extra, "doc_id long, text string").withColumn("doc_id", F.col("doc_id") + 10**6)).union(odd.select("doc_id", "text").filter("doc_id <> 7").withColumn("doc_id", F.col("doc_id") + 10**7))
    got = {r["doc_id"]: r for r in license_scan.scan(docs).collect()}
    for r in docs.collect():
        g = got[r["doc_id"]]
        assert (g["n_words"], g["n_base"], g["first_word"], g["last_word"], g["base_labels"]) == plain_scan(r["text"])
        assert set(filter(None, g["base_labels"].split(","))) <= set(filter(None, g["labels"].split(","))) and 0 <= g["score"] <= 1


@pytest.mark.parametrize("seed", range(8))
def test_notices_with_errors_are_found(seed):
    rng = random.Random(seed)
    scanner = license_scan.Scanner(license_scan.NOTICES)
    for notice, label in license_scan.NOTICES.items():
        worn, at = list(notice), 0
        free = []  # characters of prose: all but codes, numbers and the blanks beside them
        for w in notice.split():
            if w not in license_scan.CODES and not any(c.isdigit() for c in w):
                free += range(at, at + len(w))
            at += len(w) + 1
        for i in rng.sample(free, min(len(free), rng.randint(0, license_scan.budget(notice)))):
            worn[i] = rng.choice("xyzq")
        text = "ab cd ef " * 20 + "".join(worn) + " gh ij" * 20
        hits = [s for s in scanner.scan(text)[7] if s["label"] == label]
        assert hits and 50 <= hits[0]["start"] <= 64, notice
    assert scanner.scan("some words that give no license at all " * 30)[5] == ""


NEAR_MISSES = {
    "GNU General Public License version 2": ("gpl-2.0", "gpl-3.0"), "GNU General Public License, version 3.0 or later": ("gpl-3.0", "gpl-2.0"), "gnu general public license version 31": ("gpl", "gpl-3.0"), "gnu general public license version 3.1": ("gpl", "gpl-3.0"),
    "Apache License, Version 1.1": ("apache-1.1", "apache-2.0"), "Apache License, Version 2.0 (the": ("apache-2.0", "apache-1.1"), "Apache License 2.0.1": ("apache", "apache-2.0"), "Apache License, version 20": ("apache", "apache-2.0"),
    "licensed under CC BY 3.0": ("cc-by-3.0", "cc-by-4.0"), "CC BY 3.0": ("cc-by", "cc-by-4.0"), "licensed under cc by nc 3.0": ("cc-by-nc-3.0", "cc-by-nc-4.0"), "licensed under cc by nc 4.0": ("cc-by-nc-4.0", "cc-by-4.0"), "licensed under cc by sb 4.0": ("cc-by", "cc-by-sa-4.0"),
    "GNU Lesser General Public License version 2.1": ("lgpl-2.1", "lgpl-3.0"), "released under the MIT license": ("mit", "bsd"), "BSD 2-Clause License": ("bsd-2-clause", "bsd-3-clause"), "licensed under the GNU Afero General Public License version 3": ("", "agpl-3.0"),
}


def test_numbers_and_codes_have_to_stand_as_they_are():
    scanner = license_scan.Scanner(license_scan.NOTICES)
    for text, (has, has_not) in NEAR_MISSES.items():
        for whole in (text, f"This file is {text}, see there. 2024"):
            labels = set(scanner.scan(whole)[5].split(","))
            assert (not has or has in labels) and has_not not in labels, whole
    assert scanner.scan("released under the BIT license")[5] == "" and scanner.scan("relased under the MIT license")[5] == "mit"


def test_scan_of_nothing(none):
    assert license_scan.scan(none).count() == 0
