"""Language identification with a word-first backoff.

A word of the training vocabulary scores by its log frequency in each language. Any other word falls back to
its character n-grams: the longest order of which the model knows at least one gram decides, down to single
characters. A text's evidence is the sum over its words.

Defined results: a null text, an empty one or one without a letter is `und` with score 0; a null id is predicted
like any other and never trained on; repeated rows give repeated results; ties between languages go to the first
in alphabetical order; without any labelled row every text is `und`; columns other than id, text and label are
not read, whatever their names.
"""

from __future__ import annotations

import math
import re
from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass, field
from heapq import nsmallest
from itertools import groupby
from operator import add

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from lakecatalog.llm.common import record_batch, slices, staged

UND = "und"
WORD = re.compile(r"[^\W\d_]+")  # letters and other signs that count, which `tally` parts from them
#: Words seen outside the vocabulary whose evidence a worker keeps at hand.
CACHE_ROWS = 1 << 17


@dataclass
class LanguageModel:
    """Bounded by `max_words` entries in `words` and `max_grams` in each order of `grams`."""

    langs: list[str]
    words: dict[str, int] = field(default_factory=dict)
    word_logp: np.ndarray | None = None
    grams: list[dict[str, int]] = field(default_factory=list)
    gram_logp: list[np.ndarray] = field(default_factory=list)

    def backoff(self, word: str) -> np.ndarray:
        """Evidence of an unseen word, from the longest known order of its character n-grams."""
        marked = f"^{word}$"
        for n in range(len(self.grams), 0, -1):
            table = self.grams[n - 1]
            known = [i for s in range(len(marked) - n + 1) if (i := table.get(marked[s : s + n])) is not None]
            if known:
                return self.gram_logp[n - 1][known].mean(axis=0)
        return np.zeros(len(self.langs))


def tally(text: str) -> Counter:
    """How often each word, a run of letters in lower case, stands in the text; numerals such as ½ or Ⅷ are no letters."""
    counts = Counter(WORD.findall(text.lower()))
    for w in [w for w in counts if not w.isalpha()]:
        n = counts.pop(w)
        for letters, run in groupby(w, str.isalpha):
            if letters:
                counts["".join(run)] += n
    return counts


def word_counts(docs: DataFrame, text: str, lang: str) -> DataFrame:
    """(lang, word, n) of the rows, counted within each batch before the shuffle."""
    schema = pa.schema([("lang", pa.string()), ("word", pa.string()), ("n", pa.int64())])

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        found: Counter = Counter()
        for langs, texts in slices(batches):
            for label, body in zip(langs, texts):
                for w, n in tally(body).items():
                    found[label, w] += n
            if len(found) > 200_000:
                yield record_batch(schema, [[k[0] for k in found], [k[1] for k in found], list(found.values())])
                found.clear()
        yield record_batch(schema, [[k[0] for k in found], [k[1] for k in found], list(found.values())])

    parts = docs.select(lang, text).mapInArrow(count, "lang string, word string, n long")
    return parts.groupBy("lang", "word").agg(F.sum("n").alias("n"))


def train(docs: DataFrame, *, doc_id: str = "doc_id", text: str = "text", lang: str = "lang", where: Column | None = None, max_rows: int = 20_000, max_words: int = 60_000, max_grams: int = 40_000, max_order: int = 5, alpha: float = 0.5) -> LanguageModel:
    """Fits on at most about `max_rows` labelled rows, chosen by a hash of the id, whatever the table's size.

    Every language has an equal share of `max_words` and, in each order, of `max_grams`, filled by its most frequent
    ones, so that a rare language keeps its words beside a hot one. The words come to the driver; the n-gram tables
    are derived from them there.
    """
    labelled = docs.filter(F.col(doc_id).isNotNull() & F.col(text).isNotNull() & F.col(lang).isNotNull())
    if where is not None:
        labelled = labelled.filter(where)
    rows = labelled.select(F.count(F.lit(1))).first()[0]
    if rows > max_rows:
        labelled = labelled.filter(F.pmod(F.xxhash64(F.lit(17), doc_id), F.lit(rows)) < max_rows)
    counts = staged(word_counts(labelled, text, lang), "word-counts")
    langs = sorted(r[0] for r in counts.select("lang").distinct().collect())  # a label each
    place = F.row_number().over(Window.partitionBy("lang").orderBy(F.desc("n"), "word"))
    top = counts.withColumn("place", place).filter(F.col("place") <= max(1, max_words // max(1, len(langs)))).select("lang", "word", "n").toArrow()
    at = {k: i for i, k in enumerate(langs)}

    def table(counts: dict, keys: list[str]) -> tuple[dict[str, int], np.ndarray]:
        freq = np.array([counts[k] for k in keys], dtype=float).reshape(len(keys), len(langs))
        total = freq.sum(axis=0) + alpha * max(1, len(keys))
        return {k: i for i, k in enumerate(keys)}, np.log((freq + alpha) / total)

    def shares(counts: dict, limit: int) -> list[str]:
        """The most frequent keys of each language, in order."""
        if len(counts) <= limit:
            return sorted(counts)
        each, chosen = max(1, limit // len(langs)), set()
        for i in range(len(langs)):
            chosen.update(nsmallest(each, (k for k, row in counts.items() if row[i]), key=lambda k, i=i: (-counts[k][i], k)))
        return sorted(chosen)

    words: dict[str, list[int]] = {}
    for label, word, n in zip(*(top[c].to_pylist() for c in ("lang", "word", "n"))):
        words.setdefault(word, [0] * len(langs))[at[label]] += n
    model = LanguageModel(langs)
    model.words, model.word_logp = table(words, sorted(words))
    shared = {w: tuple(freq) for w, freq in words.items()}  # grams of one word share its counts
    del words, top
    for n in range(1, max_order + 1):
        grams: dict[str, tuple[int, ...]] = {}
        for w, freq in shared.items():
            marked = f"^{w}$"
            for s in range(len(marked) - n + 1):
                gram = marked[s : s + n]
                row = grams.get(gram)
                grams[gram] = freq if row is None else tuple(map(add, row, freq))
        known, logp = table(grams, shares(grams, max_grams))
        model.grams.append(known)
        model.gram_logp.append(logp)
    return model


class Scorer:
    """Applies a model to texts; unseen words' evidence is kept in a cache of a fixed size."""

    def __init__(self, model: LanguageModel, trust_words: int = 25):
        self.model, self.trust = model, trust_words
        known = len(model.words)
        self.rows = np.zeros((known + CACHE_ROWS, len(model.langs)))
        self.rows[:known] = model.word_logp
        self.known, self.cache = known, {}

    def _row(self, word: str) -> int:
        if (i := self.model.words.get(word)) is None and (i := self.cache.get(word)) is None:
            i = self.known + len(self.cache)
            self.rows[i] = self.model.backoff(word)
            self.cache[word] = i
        return i

    def predict(self, text: str | None) -> tuple[str, float]:
        """The label and its posterior; evidence of more than `trust_words` words counts as that of so many."""
        if not self.model.langs:
            return UND, 0.0
        total, n_words = np.zeros(len(self.model.langs)), 0
        counts = tally(text) if text else {}
        items = list(counts.items())
        for start in range(0, len(items), CACHE_ROWS // 4):
            part = items[start : start + CACHE_ROWS // 4]
            if len(self.cache) + len(part) > CACHE_ROWS:
                self.cache.clear()
            index = np.fromiter((self._row(w) for w, _ in part), np.int64, len(part))
            times = np.fromiter((n for _, n in part), float, len(part))
            total += times @ self.rows[index]
            n_words += int(times.sum())
        if not n_words:
            return UND, 0.0
        best = int(total.argmax())
        scaled = (total - total[best]) * min(1.0, self.trust / n_words)
        return self.model.langs[best], 1.0 / math.fsum(np.exp(scaled))


def identify(docs: DataFrame, model: LanguageModel, *, doc_id: str = "doc_id", text: str = "text") -> DataFrame:
    """doc_id, lang_pred, score for every row; no shuffle."""
    shared = docs.sparkSession.sparkContext.broadcast(model)
    kind = docs.schema[doc_id].dataType.simpleString()
    schema = pa.schema([("lang_pred", pa.string()), ("score", pa.float64())])

    def score(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        scorer = Scorer(shared.value)
        for batch in batches:
            found = [scorer.predict(x) for (texts,) in slices(iter([batch.select([1])])) for x in texts]
            own = record_batch(schema, [[f[0] for f in found], [f[1] for f in found]])
            yield pa.RecordBatch.from_arrays([batch.column(0), *own.columns], names=["doc_id", "lang_pred", "score"])

    return docs.select(F.col(doc_id).alias("doc_id"), F.col(text).alias("text")).mapInArrow(score, f"doc_id {kind}, lang_pred string, score double")


def accept(docs: DataFrame, model: LanguageModel, *, text: str = "text", min_score: float = 0.0) -> DataFrame:
    """The rows whose language is known with at least `min_score`, all columns as they were; no shuffle."""
    shared = docs.sparkSession.sparkContext.broadcast(model)

    def keep(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        scorer = Scorer(shared.value)
        for batch in batches:
            texts = batch.column(batch.schema.get_field_index(text))
            found = [scorer.predict(x) for (part,) in slices(iter([pa.RecordBatch.from_arrays([texts], names=["text"])])) for x in part]
            yield batch.filter(pa.array([lang != UND and p >= min_score for lang, p in found], type=pa.bool_()))

    return docs.mapInArrow(keep, docs.schema)
