"""Benchmark decontamination by the q-gram lemma.

If a passage of m characters stands in a text with at most k edits, at least m + 1 - q - k*q of its q-grams stand
there too, on diagonals that span at most k. q-grams of a text are looked up among those of the passages, hits are
counted in overlapping bands of 2*(k + 1) diagonals, and bands that reach the bound are verified by an alignment of
the whole passage that is computed within the band alone.

Texts and passages are compared in lower case, with each run of other characters than letters and digits as one
space. A benchmark of at most `block_chars` characters is indexed once and broadcast, and every text is read once. A
larger one is never gathered: grams of texts that a bitmap of fixed size lets pass meet the grams of the passages in
a join, bands are counted in an aggregate, and only the passages that reach the bound in a text are aligned with it.
There the most frequent grams of a passage, at most half of its bound, are left out of the join, and the bound is
lowered by as many, so that nothing is lost.

Defined results: null and empty texts hold nothing, null and empty passages are held by nothing; a passage of fewer
than q characters stands where its words do, without edits; each row of the benchmark counts by itself, whatever its
id, so repeated and null ids keep their rows; a text that repeats a passage gives one row with its best place (fewest
edits, then first) and the number of places; repeated rows on either side give repeated rows; empty tables give no
rows; other columns are not read. A part of a passage is no hit: all of it has to stand there, within its edits.
"""

from __future__ import annotations

import functools
import re
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from lakecatalog.llm.common import record_batch, slices, staged

GAP = re.compile(r"[\W_]+")
ODD = re.compile(r"[^\w\x00-\x7f]")
BLANKS = bytes(i if i > 127 or chr(i).isalnum() else 32 for i in range(256))
Q = 10
EDIT_SHARE = 0.08
#: Hits that a band needs at least; it lowers the budget of short passages.
LEAST_HITS = 4
BASE = np.uint64(0x9E3779B97F4A7C15)
FILTER_BITS = 20
#: Code points of a text that are looked up at once; parts overlap by twice the longest passage.
PART = 1 << 17
#: Hits that are counted at once.
HITS = 1 << 21
#: Bits of the bitmap of a large benchmark's grams: 16 MB.
BITMAP = 27


def normalise(text: str) -> str:
    text = text.lower()
    if not text.isascii() and ODD.search(text):
        return GAP.sub(" ", text).strip()
    # only ASCII marks and white space stand between words: the same by bytes
    return b" ".join(text.encode("utf-8", "surrogatepass").translate(BLANKS).split()).decode("utf-8", "surrogatepass")


def gram_hashes(text: str, q: int = Q) -> np.ndarray:
    """A polynomial hash of every q-gram; equal grams are equal, unequal ones are told apart by the verification.

    Hashes of runs of 1, 2, 4, ... characters are put together by the bits of q.
    """
    codes = np.frombuffer(text.encode("utf-32-le", "surrogatepass"), dtype=np.uint32).astype(np.uint64)
    n = len(codes) - q + 1
    if n < 1:
        return np.empty(0, dtype=np.uint64)
    out, done, run, size, scale = None, 0, codes, 1, int(BASE)
    while True:
        if q & size:
            part = run[done : done + n]
            out = part.copy() if out is None else out * np.uint64(scale) + part
            done += size
        if done == q:
            return out
        run = run[:-size] * np.uint64(scale) + run[size:]
        scale, size = scale * scale % (1 << 64), 2 * size


def budget(m: int, q: int = Q, share: float = EDIT_SHARE) -> int:
    return max(0, min(int(m * share), (m + 1 - q - LEAST_HITS) // q))


@dataclass
class Passages:
    """The q-gram index of passages; equal ones are one, with the keys of all their rows."""

    keys: list[list]
    text: list[str]
    errors: np.ndarray
    bound: np.ndarray
    grams: np.ndarray
    first: np.ndarray
    owner: np.ndarray
    offset: np.ndarray
    seen: np.ndarray
    short: dict[str, list]


def index(items: list[tuple[object, str | None]], *, q: int = Q, share: float = EDIT_SHARE) -> Passages:
    by_text: dict[str, list] = {}
    for key, raw in items:
        by_text.setdefault(normalise(raw or ""), []).append(key)
    short = {t: keys for t, keys in by_text.items() if 0 < len(t) < q}
    text = [t for t in by_text if len(t) >= q]
    hashes = [gram_hashes(t, q) for t in text]
    owner = np.repeat(np.arange(len(text)), [len(h) for h in hashes])
    offset = np.concatenate([np.arange(len(h)) for h in hashes]) if hashes else np.empty(0, dtype=np.int64)
    flat = np.concatenate(hashes) if hashes else np.empty(0, dtype=np.uint64)
    order = np.argsort(flat, kind="stable")
    grams, first = np.unique(flat[order], return_index=True)
    seen = np.zeros(1 << FILTER_BITS, dtype=bool)
    seen[(grams * BASE) >> np.uint64(64 - FILTER_BITS)] = True
    errors = np.array([budget(len(t), q, share) for t in text], dtype=np.int64)
    bound = np.array([max(1, len(t) + 1 - q - k * q) for t, k in zip(text, errors.tolist())], dtype=np.int64)
    return Passages([by_text[t] for t in text], text, errors, bound, grams, np.append(first, len(flat)), owner[order], offset[order], seen, short)


def banded(pattern: str, text: str, errors: int, low: int, high: int) -> tuple[int, int, int] | None:
    """(edits, start, end) of the best place of the pattern whose path stays on the diagonals low..high of `text`.

    Row i of the table holds only the columns i + low - 1 .. i + high + 1; free ends in the text.
    """
    p = np.frombuffer(pattern.encode("utf-32-le", "surrogatepass"), dtype=np.uint32)
    t = np.frombuffer(text.encode("utf-32-le", "surrogatepass"), dtype=np.uint32)
    low, span = low - 1, high - low + 3
    far = np.int64(1 << 30)
    step = np.arange(span)
    columns = step + low
    inside = (columns >= 0) & (columns <= len(t))
    cost = np.where(inside, 0, far)
    start = columns.copy()
    for i in range(1, len(p) + 1):
        columns = columns + 1
        inside = (columns >= 0) & (columns <= len(t))
        reads = (columns >= 1) & inside
        differs = np.where(reads, t[np.clip(columns - 1, 0, max(0, len(t) - 1))] != p[i - 1] if len(t) else True, True)
        diagonal = np.where(reads, cost + differs, far)
        above = np.append(cost[1:] + 1, far)
        best = np.where(inside, np.minimum(diagonal, above), far)
        came = np.where(diagonal <= above, start, np.append(start[1:], 0))
        # a text character without partner: carry the least of what lies to the left, one more for each column
        key = best - step
        at = np.maximum.accumulate(np.where(key <= np.minimum.accumulate(key), step, 0))
        carried = key[at] + step
        start = np.where(carried < best, came[at], came)
        cost = np.where(inside, np.minimum(best, carried), far)
        if cost.min() > errors:
            return None
    end = int(cost.argmin())
    if cost[end] > errors:
        return None
    return int(cost[end]), int(start[end]), int(columns[end])


def apart(hits: list[tuple[int, int, int]]) -> list[tuple[int, int, int]]:
    """(edits, start, end) of places that don't overlap, the best first."""
    places: list[tuple[int, int, int]] = []
    for hit in sorted(set(hits)):
        if all(hit[2] <= x[1] or hit[1] >= x[2] for x in places):
            places.append(hit)
    return places


class Searcher:
    def __init__(self, passages: Passages, q: int = Q):
        self.p, self.q = passages, q
        self.longest = max(map(len, passages.text), default=0)
        self.part = max(PART, 4 * self.longest)
        self.align = functools.lru_cache(maxsize=1024)(self._align)
        self.words = None
        if passages.short:
            import ahocorasick

            self.words = ahocorasick.Automaton()
            for t in passages.short:
                self.words.add_word(f" {t} ", t)
            self.words.make_automaton()

    def _align(self, i: int, region: str, low: int, high: int) -> tuple[int, int, int] | None:
        pattern = self.p.text[i]
        if (at := region.find(pattern)) >= 0:  # the alignment's path without edits
            return 0, at, at + len(pattern)
        return banded(pattern, region, int(self.p.errors[i]), low, high)

    def _bands(self, text: str) -> tuple[np.ndarray, np.ndarray]:
        """(passage, first diagonal) of the bands that reach the bound; hits are counted a bounded number at a time."""
        p = self.p
        h = gram_hashes(text, self.q)
        at = np.flatnonzero(p.seen[(h * BASE) >> np.uint64(64 - FILTER_BITS)])
        none = np.empty(0, dtype=np.int64)
        if not len(at) or not len(p.grams):
            return none, none
        slot = np.searchsorted(p.grams, h[at]).clip(max=len(p.grams) - 1)
        hit = p.grams[slot] == h[at]
        at, slot = at[hit], slot[hit]
        times = p.first[slot + 1] - p.first[slot]
        ends = np.cumsum(times)
        keys, counts, a = none, none, 0
        while a < len(at):
            b = max(a + 1, int(np.searchsorted(ends, (ends[a - 1] if a else 0) + HITS, "right")))
            many = times[a:b]
            total = int(many.sum())
            use = np.arange(total) - np.repeat(np.cumsum(many) - many, many) + np.repeat(p.first[slot[a:b]], many)
            owner = p.owner[use]
            band = (np.repeat(at[a:b], many) - p.offset[use]) // (p.errors[owner] + 1)
            key = owner * (1 << 40) + band + (1 << 39)
            found, n = np.unique(np.concatenate([key, key - 1]), return_counts=True)
            keys, where = np.unique(np.concatenate([keys, found]), return_inverse=True)
            counts = np.bincount(where, weights=np.concatenate([counts, n]), minlength=len(keys)).astype(np.int64)
            a = b
        owners = keys >> 40
        enough = counts >= p.bound[owners]
        owners = owners[enough]
        return owners, ((keys[enough] & ((1 << 40) - 1)) - (1 << 39)) * (p.errors[owners] + 1)

    def _long(self, text: str) -> Iterator[tuple[list, int, list[tuple[int, int, int]]]]:
        found: dict[int, list[tuple[int, int, int]]] = {}
        for base in range(0, len(text), self.part - 2 * self.longest if len(text) > self.part else self.part):
            part = text[base : base + self.part]
            for i, first in zip(*(x.tolist() for x in self._bands(part))):
                k, m = int(self.p.errors[i]), len(self.p.text[i])
                a, b = max(0, first - k), min(len(part), first + 2 * (k + 1) + m + k)
                # the path may leave the hits' diagonals by the budget on either side
                if hit := self.align(i, part[a:b], first - a - k, first - a + 2 * (k + 1) + k):
                    found.setdefault(i, []).append((hit[0], base + a + hit[1], base + a + hit[2]))
            if base + self.part >= len(text):
                break
        for i, hits in found.items():
            yield self.p.keys[i], len(self.p.text[i]), apart(hits)

    def _short(self, text: str) -> Iterator[tuple[list, int, list[tuple[int, int, int]]]]:
        found: dict[str, list[tuple[int, int, int]]] = {}
        for end, t in self.words.iter(f" {text} "):
            start = end - len(t) - 1
            found.setdefault(t, []).append((0, start, start + len(t)))
        for t, hits in found.items():
            yield self.p.short[t], len(t), apart(hits)

    def search(self, raw: str | None) -> list[tuple]:
        """(key, edits, start, end, places, similarity) of each passage's row in the text; places are in the normalised text."""
        text = normalise(raw) if raw else ""
        if not text:
            return []
        out = []
        for keys, size, places in (*(self._long(text) if len(text) >= self.q else ()), *(self._short(text) if self.words else ())):
            edits, start, end = places[0]
            out += [(key, edits, start, end, len(places), 1.0 - edits / size) for key in keys]
        return out


RESULT = "doc_id {doc}, item_id {item}, edits int, start int, end int, n_places int, similarity double"
FOUND = [("edits", pa.int32()), ("start", pa.int32()), ("end", pa.int32()), ("n_places", pa.int32()), ("similarity", pa.float64())]


def fits(benchmark: DataFrame, text: str, block_chars: int) -> bool:
    """Whether the passages may be held by the driver and every task: an id counts as 16 characters."""
    return (benchmark.select(F.sum(F.coalesce(F.length(text), F.lit(0)) + 16)).first()[0] or 0) <= block_chars


def gathered(benchmark: DataFrame, item_id: str, text: str) -> Passages:
    """The index of a benchmark that `fits`."""
    return index(sorted(((r[0], r[1]) for r in benchmark.select(item_id, text).collect()), key=lambda x: (x[0] is None, str(x[0]), x[1] or "")))


def _search(docs: DataFrame, passages: Passages, doc_id: str, text: str, item_kind: str, item_type: pa.DataType) -> DataFrame:
    shared = docs.sparkSession.sparkContext.broadcast(passages)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        searcher = Searcher(shared.value)
        for batch in batches:
            rows = [(n, *hit) for n, x in enumerate(x for (texts,) in slices(iter([batch.select([1])])) for x in texts) for hit in searcher.search(x)]
            own = batch.column(0).take(pa.array([r[0] for r in rows], pa.int64()))
            kinds = [("item_id", item_type), *FOUND]
            yield pa.RecordBatch.from_arrays([own, *(pa.array([r[i + 1] for r in rows], k) for i, (_, k) in enumerate(kinds))], names=["doc_id", *(name for name, _ in kinds)])

    kind = docs.schema[doc_id].dataType.simpleString()
    return docs.select(F.col(doc_id).alias("doc_id"), F.col(text).alias("text")).mapInArrow(run, RESULT.format(doc=kind, item=item_kind))


# --- benchmarks that are too large to gather ------------------------------------------------------------------------


def text_key(text: Column) -> Column:
    return F.unhex(F.sha1(text.cast("binary")))


def large_passages(benchmark: DataFrame, item_id: str, text: str) -> DataFrame:
    """item_id, pid (a hash of the normalised passage), body; passages without a character are left out."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            bodies = [normalise(x or "") for (texts,) in slices(iter([batch.select([1])])) for x in texts]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(bodies, pa.string())], names=["item_id", "body"])

    kind = benchmark.schema[item_id].dataType.simpleString()
    rows = benchmark.select(F.col(item_id).alias("item_id"), F.col(text).alias("text")).mapInArrow(run, f"item_id {kind}, body string")
    return rows.filter("body <> ''").select("item_id", F.xxhash64("body").alias("pid"), "body")


def passage_grams(passages: DataFrame, *, q: int = Q, share: float = EDIT_SHARE) -> DataFrame:
    """pid, gram, at, step, bound of the grams that the join looks for; passages: pid, body.

    A short passage has one gram, its whole self between blanks. Of a longer one, grams that many passages have are left out, the
    most frequent first, as far as half of its bound; what is left of the bound still has to be met.
    """
    schema = pa.schema([("pid", pa.int64()), ("gram", pa.int64()), ("at", pa.int32()), ("step", pa.int32()), ("bound", pa.int32())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for pids, bodies in slices(batches, 64):
            for pid, body in zip(pids, bodies):
                h = gram_hashes(body, q) if len(body) >= q else gram_hashes(f" {body} ", len(body) + 2)
                k = budget(len(body), q, share) if len(body) >= q else 0
                n = len(h)
                yield record_batch(schema, [np.full(n, pid), h.view(np.int64), np.arange(n), np.full(n, k + 1), np.full(n, max(1, n - k * q))])

    grams = staged(passages.select("pid", "body").distinct().mapInArrow(run, "pid long, gram long, at int, step int, bound int"), "passage-grams")
    common = grams.groupBy("gram").agg(F.count(F.lit(1)).alias("n")).filter("n > 16")
    ranked = grams.join(common, "gram").withColumn("r", F.row_number().over(Window.partitionBy("pid").orderBy(F.desc("n"), "at")))
    left_out = staged(ranked.filter("r <= bound div 2").select("pid", "at"), "left-out")
    fewer = left_out.groupBy("pid").agg(F.count(F.lit(1)).cast("int").alias("less"))
    kept = grams.join(left_out, ["pid", "at"], "left_anti").join(fewer, "pid", "left")
    return staged(kept.select("pid", "gram", "at", "step", (F.col("bound") - F.coalesce("less", F.lit(0))).alias("bound")), "kept-grams")


def bitmap(grams: DataFrame, bits: int = BITMAP) -> bytes:
    """Which of 2**bits slots have a gram; blocks of it are put together by Spark, the whole is 2**bits / 8 bytes."""
    slot = F.shiftrightunsigned(F.col("gram"), 64 - bits)
    bit = F.expr("shiftleft(1L, cast(slot & 63 as int))")
    words = grams.select(slot.alias("slot")).select(F.shiftright("slot", 6).alias("word"), bit.alias("bit")).groupBy("word").agg(F.bit_or("bit").alias("mask"))
    found = np.zeros(1 << (bits - 6), dtype=np.int64)
    table = words.toArrow()
    found[table["word"].to_numpy()] = table["mask"].to_numpy()
    return found.tobytes()


def large_candidates(docs: DataFrame, grams: DataFrame, lengths: list[int], *, q: int = Q) -> DataFrame:
    """key, pid of texts and passages that share enough grams in one band; docs: key, text. `lengths` has those of the
    short passages, whose grams are of other sizes."""
    shared = docs.sparkSession.sparkContext.broadcast(bitmap(grams))
    schema = pa.schema([("key", pa.binary()), ("gram", pa.int64()), ("place", pa.int64())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        mask = np.frombuffer(shared.value, dtype=np.uint8)
        for keys, texts in slices(batches, 64):
            for key, raw in zip(keys, texts):
                text = f" {normalise(raw)} " if raw else ""
                for size in dict.fromkeys((q, *lengths)):
                    for base in range(0, max(0, len(text) - size + 1), PART):
                        h = gram_hashes(text[base : base + PART + size - 1], size)
                        slot = h >> np.uint64(64 - BITMAP)
                        at = np.flatnonzero(mask[(slot >> np.uint64(3)).astype(np.int64)] >> (slot & np.uint64(7)).astype(np.uint8) & 1)
                        if len(at):
                            yield record_batch(schema, [[key] * len(at), h[at].view(np.int64), at + base])

    hits = docs.mapInArrow(run, "key binary, gram long, place long").join(grams, "gram")
    band = F.floor((F.col("place") - F.col("at")) / F.col("step"))
    counted = hits.select("key", "pid", "bound", F.explode(F.array(band, band - 1)).alias("band")).groupBy("key", "pid", "bound", "band").agg(F.count(F.lit(1)).alias("n"))
    return counted.filter("n >= bound").select("key", "pid").distinct()


def _search_large(docs: DataFrame, benchmark: DataFrame, doc_id: str, text: str, item_id: str, item_text: str) -> DataFrame:
    """What `_search` gives, with text_key of every row as `key`; texts move only to the passages that they may hold."""
    items = staged(large_passages(benchmark, item_id, item_text), "passages")
    passages = items.select("pid", "body").distinct()
    sizes = [r[0] + 2 for r in passages.filter(F.length("body") < Q).select(F.length("body")).distinct().collect()]  # at most Q numbers
    named = docs.select(F.col(doc_id).alias("doc_id"), F.col(text).alias("text"), text_key(F.col(text)).alias("key")).filter("key is not null")
    pairs = staged(large_candidates(named.select("key", "text"), passage_grams(passages), sizes), "candidates")
    met = named.join(pairs.join(passages, "pid"), "key").select("doc_id", "key", "pid", "text", "body")
    schema = pa.schema([("pid", pa.int64()), *FOUND])

    def verify(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        searchers = functools.lru_cache(maxsize=32)(lambda body: Searcher(index([(None, body)])))
        for batch in batches:
            rows, n = [], 0
            for pids, texts, bodies in slices(iter([batch.select([2, 3, 4])])):
                for pid, raw, body in zip(pids, texts, bodies):
                    rows += [(n, pid, *hit[1:]) for hit in searchers(body).search(raw)]
                    n += 1
            take = pa.array([r[0] for r in rows], pa.int64())
            yield pa.RecordBatch.from_arrays([batch.column(0).take(take), batch.column(1).take(take), *record_batch(schema, [[r[i + 1] for r in rows] for i in range(len(schema))]).columns], names=["doc_id", "key", *schema.names])

    kind = docs.schema[doc_id].dataType.simpleString()
    found = met.mapInArrow(verify, f"doc_id {kind}, key binary, pid long, edits int, start int, end int, n_places int, similarity double")
    return found.join(items.select("item_id", "pid"), "pid")


def contaminated(docs: DataFrame, benchmark: DataFrame, *, doc_id: str = "doc_id", text: str = "text", item_id: str = "item_id", item_text: str = "text", block_chars: int = 1 << 21) -> DataFrame:
    """One row for each text and row of the benchmark that it holds; nothing is shuffled unless the benchmark is large."""
    if not fits(benchmark, item_text, block_chars):
        return _search_large(docs, benchmark, doc_id, text, item_id, item_text).select("doc_id", "item_id", *(name for name, _ in FOUND))
    from pyspark.sql.pandas.types import to_arrow_type

    kind = benchmark.schema[item_id].dataType
    return _search(docs, gathered(benchmark, item_id, item_text), doc_id, text, kind.simpleString(), to_arrow_type(kind))


def clean(docs: DataFrame, benchmark: DataFrame, *, doc_id: str = "doc_id", text: str = "text", item_id: str = "item_id", item_text: str = "text", block_chars: int = 1 << 21) -> DataFrame:
    """The rows that hold no passage, all columns as they were; no shuffle unless the benchmark is large."""
    if not fits(benchmark, item_text, block_chars):
        held = staged(_search_large(docs, benchmark, doc_id, text, item_id, item_text).select(F.col("key").alias("_held")).distinct(), "held")
        return docs.join(held, text_key(docs[text]) == held["_held"], "left_anti")
    at = docs.schema.fieldNames().index(text)
    shared = docs.sparkSession.sparkContext.broadcast(gathered(benchmark, item_id, item_text))

    def keep(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        searcher = Searcher(shared.value)
        for batch in batches:
            texts = pa.RecordBatch.from_arrays([batch.column(at)], names=["text"])
            yield batch.filter(pa.array([not searcher.search(x) for (part,) in slices(iter([texts])) for x in part], pa.bool_()))

    return docs.mapInArrow(keep, docs.schema)
