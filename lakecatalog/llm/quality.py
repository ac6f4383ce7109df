"""Quality rules: a hashed n-gram log-likelihood ratio between trusted text and the raw corpus.

Words and word pairs are hashed into 2**bits buckets. Two multinomials over the buckets are counted, one over the
trusted rows and one over the whole corpus; a document's verdict is the mean log ratio of its n-grams, compared
with a threshold that follows from the trusted rows alone: their mean less `spread` standard deviations. Simple
base rules come first.

Defined results: a null text counts as empty and fails the base rules; without any trusted row the ratio is 0 and
all that passes the base rules is kept; repeated rows are judged alike; columns other than id and text are not
read, whatever their names.
"""

from __future__ import annotations

import re
import zlib
from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from lakecatalog.llm.common import record_batch, slices

WORD = re.compile(r"[^\x20\x09-\x0D]+")
SYMBOLS = "#*$%&|<>"
WINDOW = 5
MIN_WORDS = 10
MAX_REPEAT_SHARE = 20
RESULT = "doc_id {kind}, n_words long, word_chars long, n_symbols long, n_dup_lines long, n_repeat_words long, base_failed boolean, score double, kept boolean"


def repeat_words(words: list[str], window: int = WINDOW) -> int:
    """Words that lie in a window which occurs at least twice; all its places count, the first included."""
    if len(words) < window + 1:
        return 0
    runs = list(zip(*(words[i:] for i in range(window))))
    times = Counter(runs)
    if len(times) == len(runs):
        return 0
    covered, reach = 0, 0
    for i, run in enumerate(runs):
        if times[run] > 1:
            covered += i + window - max(i, reach)
            reach = i + window
    return covered


def base_rules(text: str | None) -> tuple[list[str], int, int, int, int, bool]:
    """The words, then word_chars, n_symbols, n_dup_lines, n_repeat_words and base_failed."""
    text = text or ""
    words = WORD.findall(text)
    seen: set[str] = set()
    dup = 0
    for line in text.split("\n"):
        if line in seen:
            dup += 1
        elif WORD.search(line):
            seen.add(line)
    repeated = repeat_words(words)
    failed = len(words) < MIN_WORDS or 100 * repeated > MAX_REPEAT_SHARE * len(words)
    return words, sum(map(len, words)), sum(map(text.count, SYMBOLS)), dup, repeated, failed


class Hashed(dict):
    """word -> a 32-bit hash, kept while it is small."""

    def __missing__(self, word: str) -> int:
        if len(self) > 1 << 18:
            self.clear()
        self[word] = h = zlib.crc32(word.encode("utf-8", "surrogatepass"))
        return h


def buckets(words: list[str], cache: Hashed, bits: int) -> np.ndarray:
    """The bucket of every word and of every pair of neighbours."""
    single = np.fromiter(map(cache.__getitem__, map(str.lower, words)), np.uint64, len(words))
    pair = single[:-1] * np.uint64(0x9E3779B97F4A7C15) ^ (single[1:] + np.uint64(0x7F4A7C15)) * np.uint64(0xC2B2AE3D27D4EB4F)
    mixed = np.concatenate([single * np.uint64(0xFF51AFD7ED558CCD), pair * np.uint64(0xFF51AFD7ED558CCD)])
    return (mixed >> np.uint64(64 - bits)).astype(np.int64)


@dataclass
class RatioModel:
    bits: int
    ratio: np.ndarray
    threshold: float


def bucket_counts(docs: DataFrame, *, text: str, bits: int) -> np.ndarray:
    """Counts of all rows by bucket: each task sums its own rows first, 2**bits numbers reach the driver."""
    schema = pa.schema([("bucket", pa.int32()), ("n", pa.int64())])

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        found, cache = np.zeros(1 << bits, dtype=np.int64), Hashed()
        for (texts,) in slices(batches):
            parts = [buckets(WORD.findall(x), cache, bits) for x in texts if x]
            if parts:
                found += np.bincount(np.concatenate(parts), minlength=1 << bits)
        used = np.flatnonzero(found)
        yield record_batch(schema, [used.astype(np.int32), found[used]])

    total = np.zeros(1 << bits)
    for r in docs.select(text).mapInArrow(count, "bucket int, n long").groupBy("bucket").agg(F.sum("n").alias("n")).collect():
        total[r["bucket"]] = r["n"]
    return total


def fit(docs: DataFrame, trusted: DataFrame, *, doc_id: str = "doc_id", text: str = "text", bits: int = 13, alpha: float = 0.1, spread: float = 2.5, max_trusted: int = 20_000) -> RatioModel:
    """Corpus counts cover all of `docs`. `trusted` (ids) gives at most `max_trusted` rows, by a hash of the id.

    The trusted multinomial is fitted on one half of the trusted rows and the threshold set on the other, so that
    a row's own counts don't raise its score.
    """
    ids = trusted.select(F.col(doc_id).alias("_id")).filter("_id is not null").distinct()
    ids = ids.orderBy(F.xxhash64(F.lit(5), "_id"), "_id").limit(max_trusted)  # at most max_trusted longs: safe to broadcast
    good = docs.join(F.broadcast(ids), F.col(doc_id) == F.col("_id"), "left_semi").select(F.col(doc_id).alias("doc_id"), F.col(text).alias("text"))
    half = F.pmod(F.xxhash64(F.lit(6), "doc_id"), F.lit(2))
    target = bucket_counts(good.filter(half == 0), text="text", bits=bits)
    raw = bucket_counts(docs, text=text, bits=bits)
    if not target.sum():
        return RatioModel(bits, np.zeros(1 << bits), -np.inf)
    prior = (raw + alpha) / (raw.sum() + alpha * len(raw))
    weight = alpha * len(raw)
    ratio = np.log((target + weight * prior) / (target.sum() + weight)) - np.log(prior)
    model = RatioModel(bits, ratio, -np.inf)
    held = judge(good.filter(half == 1), model).filter("not base_failed").agg(F.count(F.lit(1)), F.avg("score"), F.coalesce(F.stddev("score"), F.lit(0.0))).first()
    if held[0]:
        model.threshold = held[1] - spread * held[2]
    return model


def judge(docs: DataFrame, model: RatioModel, *, doc_id: str = "doc_id", text: str = "text") -> DataFrame:
    """One row per row of docs with the base measures, the length-normalised ratio and the verdict; no shuffle."""
    shared = docs.sparkSession.sparkContext.broadcast(model)
    schema = pa.schema([("n_words", pa.int64()), ("word_chars", pa.int64()), ("n_symbols", pa.int64()), ("n_dup_lines", pa.int64()), ("n_repeat_words", pa.int64()), ("base_failed", pa.bool_()), ("score", pa.float64()), ("kept", pa.bool_())])

    def one(text: str | None, m: RatioModel, cache: Hashed) -> tuple:
        words, *base, failed = base_rules(text)
        score = float(m.ratio[buckets(words, cache, m.bits)].mean()) if words else 0.0
        return len(words), *base, failed, score, not failed and score >= m.threshold

    def score(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        m, cache = shared.value, Hashed()
        for batch in batches:
            found = [one(x, m, cache) for (texts,) in slices(iter([batch.select([1])])) for x in texts]
            own = record_batch(schema, [list(c) for c in zip(*found)] if found else [[]] * len(schema))
            yield pa.RecordBatch.from_arrays([batch.column(0), *own.columns], names=["doc_id", *schema.names])

    kind = docs.schema[doc_id].dataType.simpleString()
    return docs.select(F.col(doc_id).alias("doc_id"), F.col(text).alias("text")).mapInArrow(score, RESULT.format(kind=kind))
