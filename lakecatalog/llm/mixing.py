"""Mixing by soft membership: document rates whose expected domain totals match target weights.

A softmax classifier, trained on a bounded sample of a labelled table, gives every document its domain posteriors.
With w_i a document's share of all tokens and p_id its posteriors, rates r_i >= 0 minimise

    1/2 * g' P g + ridge/2 * sum_i w_i (r_i - 1)^2    with    g_d = sum_i r_i w_i p_id - t_d

by accelerated projected gradient in the metric of the w_i. P is the inverse of the domains' second moments
sum_i w_i p_i p_i', which makes every direction of g equally steep, so that rare domains settle as fast as common
ones. A step needs only the few domain totals of the step before, so each document's rate is an expression over the
history of those totals: an iteration is one aggregate over the written table of (tokens, posteriors), and nothing
of the size of the documents is kept between them.

Defined results: a null or empty text has no tokens, the class shares of the sample as posteriors, and a rate like
any other; a null id is judged alike, and every row by its own text, whatever its id; rows that are repeated get the
same rate and copies; labels with a null id or class are
not used, and an id that is labelled twice counts twice; without any label there is one domain that takes the whole
weight; the target of a domain without labelled rows is shared out among the others in proportion (equally if none has
one); columns other than id and text are not read by the classifier.
"""

from __future__ import annotations

import re
import zlib
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import StructField, StructType

from lakecatalog.llm.common import free_name, record_batch, slices, staged

WORD = re.compile(r"\w+")
BITS = 15
#: The domains of the labelled table, by its two marks, and the weights that a mix should have.
TARGETS = {"curated": 0.8, "rough": 0.15, "toxic": 0.05}


def domain(quality: Column, toxic: Column) -> Column:
    return F.when(toxic == 1, "toxic").when((toxic == 0) & (quality == 1), "curated").when((toxic == 0) & (quality == 0), "rough")


class Slots(dict):
    """word -> bucket, kept while it is small."""

    def __missing__(self, word: str) -> int:
        if len(self) > 1 << 18:
            self.clear()
        self[word] = slot = zlib.crc32(word.encode("utf-8", "surrogatepass")) >> (32 - BITS)
        return slot


def features(text: str | None, slots: Slots) -> tuple[np.ndarray, np.ndarray, int]:
    """Buckets, their values (damped counts of unit length) and the number of words."""
    words = WORD.findall(text.lower()) if text else []
    if not words:
        return np.empty(0, dtype=np.int64), np.empty(0), 0
    used, n = np.unique(np.fromiter(map(slots.__getitem__, words), np.int64, len(words)), return_counts=True)
    value = 1.0 + np.log(n)
    return used, value / np.sqrt(value @ value), len(words)


@dataclass
class SoftClassifier:
    domains: list[str]
    bias: np.ndarray
    weights: np.ndarray  # 2**BITS x domains
    idf: np.ndarray

    def posterior(self, text: str | None, slots: Slots) -> tuple[list[float], int]:
        used, value, n = features(text, slots)
        value = value * self.idf[used]
        size = np.sqrt(value @ value)
        z = self.bias + (value / size @ self.weights[used] if size > 0 else 0.0)
        e = np.exp(z - z.max())
        return (e / e.sum()).tolist(), n


def sums_by(group: np.ndarray, values: np.ndarray, n: int) -> np.ndarray:
    return np.stack([np.bincount(group, weights=c, minlength=n) for c in values.T], axis=1)


def fit_classifier(docs: DataFrame, labelled: DataFrame, *, doc_id: str = "doc_id", text: str = "text", label: str = "domain", max_rows: int = 4000, epochs: int = 15, rate: float = 0.5, decay: float = 1e-4) -> SoftClassifier:
    """Trains on at most `max_rows` labelled rows, chosen by a hash of the id; their ids are broadcast, their word
    buckets (at most 2**BITS a row) come to the driver."""
    chosen = labelled.filter(F.col(doc_id).isNotNull() & F.col(label).isNotNull()).select(F.col(doc_id).alias("_id"), F.col(label).alias("_label"))
    chosen = F.broadcast(chosen.orderBy(F.xxhash64(F.lit(11), "_id"), "_id", "_label").limit(max_rows))
    schema = pa.schema([("doc_id", pa.int64()), ("label", pa.string()), ("used", pa.binary()), ("value", pa.binary())])

    def extract(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        slots = Slots()
        for ids, labels, texts in slices(batches):
            found = [features(x, slots)[:2] for x in texts]
            yield record_batch(schema, [ids, labels, [f[0].astype("<u2").tobytes() for f in found], [f[1].astype("<f4").tobytes() for f in found]])

    joined = docs.select(F.col(doc_id).cast("long").alias("doc_id"), F.col(text).alias("text")).join(chosen, F.col("doc_id") == F.col("_id"))
    rows = joined.select("doc_id", "_label", "text").mapInArrow(extract, "doc_id long, label string, used binary, value binary").collect()
    rows.sort(key=lambda r: (zlib.crc32(str(r["doc_id"]).encode()), r["doc_id"], r["label"]))
    domains = sorted({r["label"] for r in rows}) or ["all"]
    n_slots, k = 1 << BITS, len(domains)
    model = SoftClassifier(domains, np.zeros(k), np.zeros((n_slots, k)), np.ones(n_slots))
    if len(domains) < 2:
        return model
    used = [np.frombuffer(r["used"], dtype="<u2").astype(np.int64) for r in rows]
    y = np.array([domains.index(r["label"]) for r in rows])
    seen = np.bincount(np.concatenate([*used, [0]]), minlength=n_slots)
    model.idf = np.log((1 + len(rows)) / (1 + seen)) + 0.1
    values = []
    for u, r in zip(used, rows):
        v = np.frombuffer(r["value"], dtype="<f4") * model.idf[u]
        values.append(v / max(1e-12, np.sqrt(v @ v)))
    model.bias = np.log((np.bincount(y, minlength=k) + 1.0) / (len(y) + k))
    squares_w, squares_b = np.full((n_slots, k), 1e-8), np.full(k, 1e-8)
    size = 64
    for _ in range(epochs):
        for s in range(0, len(rows), size):
            part = range(s, min(len(rows), s + size))
            at = np.concatenate([used[i] for i in part])
            row = np.repeat(np.arange(len(part)), [len(used[i]) for i in part])
            v = np.concatenate([values[i] for i in part])
            z = model.bias + sums_by(row, v[:, None] * model.weights[at], len(part))
            e = np.exp(z - z.max(axis=1, keepdims=True))
            miss = e / e.sum(axis=1, keepdims=True)
            miss[np.arange(len(part)), y[s : s + len(part)]] -= 1
            miss /= len(part)
            slots_used, where = np.unique(at, return_inverse=True)
            grad = sums_by(where, v[:, None] * miss[row], len(slots_used)) + decay * model.weights[slots_used]
            squares_w[slots_used] += grad**2
            model.weights[slots_used] -= rate * grad / np.sqrt(squares_w[slots_used])
            g = miss.sum(axis=0)
            squares_b += g**2
            model.bias = model.bias - 0.1 * rate * g / np.sqrt(squares_b)
    return model


MEMBER = "struct<n_tokens:bigint,p:array<double>,chance:double>"


def memberships(docs: DataFrame, model: SoftClassifier, *, keep: list[str], name: str, doc_id: str = "doc_id", text: str = "text") -> DataFrame:
    """The columns `keep` and the struct `name`: n_tokens, the posteriors `p` in the order of model.domains, and a chance
    from 0 to 1 by a hash of id and text, which rounds rates; no shuffle."""
    shared = docs.sparkSession.sparkContext.broadcast(model)
    kind = pa.struct([("n_tokens", pa.int64()), ("p", pa.list_(pa.float64())), ("chance", pa.float64())])
    schema = StructType([*(docs.schema[c] for c in keep), StructField(name, StructType.fromDDL(f"x {MEMBER}")[0].dataType)])

    def judge(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        m, slots = shared.value, Slots()
        for batch in batches:
            *kept, texts, chance = batch.columns
            found = [m.posterior(x, slots) for (part,) in slices(iter([pa.RecordBatch.from_arrays([texts], names=["text"])])) for x in part]
            own = pa.StructArray.from_arrays([pa.array([f[1] for f in found], kind[0].type), pa.array([f[0] for f in found], kind[1].type), chance], fields=list(kind))
            yield pa.RecordBatch.from_arrays([*kept, own], names=[*keep, name])

    chance = F.pmod(F.xxhash64(F.lit(23), doc_id, text), F.lit(1 << 20)) / F.lit(float(1 << 20))
    taken = [*keep, name]
    return docs.select(*keep, F.col(text).alias(free_name("text", taken)), chance.alias(free_name("chance", taken))).mapInArrow(judge, schema)


def momentum(k: int) -> float:
    return k / (k + 3)


def rates_after(history: list[np.ndarray], ridge: float, p: Column) -> Column:
    """The rate after one projected step for each entry of `history`, the weighted gaps P g at the points where the
    steps were taken. Starts from 1; `point` is where the next step would be taken."""
    step = 1.0 / (1.0 + ridge)
    gaps = F.array(*(F.struct(F.array(*(F.lit(float(x)) for x in g)).alias("gap"), F.lit(momentum(k)).alias("go")) for k, g in enumerate(history)))

    def once(state: Column, at: Column) -> Column:
        slope = F.aggregate(F.zip_with(p, at["gap"], lambda a, b: a * b), F.lit(0.0), lambda a, b: a + b) + ridge * (state["point"] - 1)
        new = F.greatest(F.lit(0.0), state["point"] - step * slope)
        return F.struct(new.alias("rate"), (new + at["go"] * (new - state["rate"])).alias("point"))

    start = F.struct(F.lit(1.0).alias("rate"), F.lit(1.0).alias("point"))
    return F.aggregate(gaps, start, once) if history else start


@dataclass
class Fit:
    """What the rates are made of, and how near the totals came: `residual` is the largest gap to a target, `met` says
    whether it is within the tolerance, `settled` whether the totals had stopped moving."""

    history: list[np.ndarray]
    ridge: float
    residual: float
    met: bool
    settled: bool

    def rate(self, p: Column) -> Column:
        return rates_after(self.history, self.ridge, p)["rate"]


#: Steps in a row whose totals hardly move, after which they count as settled; one alone may be a turning point.
STILL = 3


def fit_rates(members: DataFrame, targets: list[float], *, budget: float = 1.0, ridge: float = 1e-3, max_steps: int = 40, tolerance: float = 1e-4) -> Fit:
    """The fit over members (n_tokens, p). `budget` is the mix's size in corpora.

    Ends when the totals are within `tolerance` of the targets, have settled as near as the ridge lets them, or after
    `max_steps`; which of these it was stands in the fit.
    """
    total = float(members.select(F.sum("n_tokens")).first()[0] or 0)
    want = budget * np.array(targets)
    history: list[np.ndarray] = []
    if not total:
        return Fit(history, ridge, float(np.abs(want).max(initial=0.0)), not want.any(), True)
    share = F.col("n_tokens") / F.lit(total)
    pairs = [(a, b) for a in range(len(want)) for b in range(a, len(want))]
    met = members.select(*(F.sum(share * F.col("p")[a] * F.col("p")[b]).alias(f"m{a}_{b}") for a, b in pairs)).first()
    moments = np.zeros((len(want), len(want)))
    for (a, b), x in zip(pairs, met):
        moments[a, b] = moments[b, a] = x or 0.0
    metric = np.linalg.inv(moments + 1e-4 * max(1e-9, np.trace(moments)) * np.eye(len(want)))

    def gaps() -> tuple[np.ndarray, np.ndarray]:
        """Of the rates, and of the point where the next step would be taken, in one aggregate."""
        state = members.select("n_tokens", "p", rates_after(history, ridge, F.col("p")).alias("s"))
        sums = [F.sum(share * F.col(f"s.{which}") * F.col("p")[d]).alias(f"{which}{d}") for which in ("rate", "point") for d in range(len(want))]
        found = np.array([x or 0.0 for x in state.select(*sums).first()]).reshape(2, len(want))
        return found[0] - want, found[1] - want

    before, still = np.full(len(want), np.inf), 0
    while True:
        at_rate, gap = gaps()
        still = still + 1 if np.abs(gap - before).max() <= tolerance / 10 else 0
        residual = float(np.abs(at_rate).max())
        if residual <= tolerance or still >= STILL or len(history) >= max_steps:
            return Fit(history, ridge, residual, residual <= tolerance, still >= STILL)
        before = gap
        history.append(metric @ gap)


@dataclass
class Mix:
    """rows: doc_id, n_tokens, p (in the order of domains), rate and copies, the rate rounded so that it holds on average."""

    rows: DataFrame
    domains: list[str]
    fit: Fit


def _mixed(docs: DataFrame, labelled: DataFrame, targets: dict[str, float], keep: list[str], doc_id: str, text: str, label: str, max_train_rows: int, budget: float, ridge: float, max_steps: int) -> tuple[DataFrame, str, list[str], Fit]:
    """The staged memberships with the columns to keep, the name of their struct, the domains and the fit."""
    model = fit_classifier(docs, labelled, doc_id=doc_id, text=text, label=label, max_rows=max_train_rows)
    whole, met = sum(targets.values()), sum(targets.get(d, 0.0) for d in model.domains)
    known = {d: targets.get(d, 0.0) * whole / met if met > 0 else 1.0 / len(model.domains) for d in model.domains}
    name = free_name("member", keep)
    members = staged(memberships(docs, model, keep=keep, name=name, doc_id=doc_id, text=text), "memberships")
    fit = fit_rates(members.select(f"{name}.n_tokens", f"{name}.p"), [known[d] for d in model.domains], budget=budget, ridge=ridge, max_steps=max_steps)
    return members, name, model.domains, fit


def _copies(rate: Column, chance: Column) -> Column:
    return F.floor(rate + chance).cast("int")


def mix(docs: DataFrame, labelled: DataFrame, targets: dict[str, float], *, doc_id: str = "doc_id", text: str = "text", label: str = "domain", max_train_rows: int = 4000, budget: float = 1.0, ridge: float = 1e-3, max_steps: int = 40) -> Mix:
    members, name, domains, fit = _mixed(docs, labelled, targets, [doc_id], doc_id, text, label, max_train_rows, budget, ridge, max_steps)
    rows = members.select(F.col(doc_id).alias("doc_id"), f"{name}.*").withColumn("rate", fit.rate(F.col("p")))
    return Mix(rows.withColumn("copies", _copies(F.col("rate"), F.col("chance"))).drop("chance"), domains, fit)


def mixed_rows(docs: DataFrame, labelled: DataFrame, targets: dict[str, float], *, doc_id: str = "doc_id", text: str = "text", label: str = "domain", max_train_rows: int = 4000, budget: float = 1.0, ridge: float = 1e-3, max_steps: int = 40) -> DataFrame:
    """docs with each row as often as its own rate asks for, all columns as they were. The rows are written once beside
    their memberships, so that no join by id has to find them again."""
    members, name, _, fit = _mixed(docs, labelled, targets, docs.columns, doc_id, text, label, max_train_rows, budget, ridge, max_steps)
    times = F.expr(f"sequence(1, `{name}`)")
    copied = members.withColumn(name, _copies(fit.rate(F.col(f"{name}.p")), F.col(f"{name}.chance"))).filter(F.col(name) > 0)
    return copied.withColumn(name, F.explode(times)).select(*docs.columns)
