"""SimHash near-duplicates, linked exactly through vantage-point trees.

Equal fingerprints collapse to one node first. The bits are cut into radius // 2 + 1 slices. Two fingerprints that
differ in at most `radius` bits differ in at most one bit of one slice, so one tree is kept for each slice, on the
Hamming distance within it, and searched with a reach of one, where triangle bounds still prune. A tree's upper part
is built on the driver from a bounded sample and deals the nodes to shards: a node is owned by the shard whose balls
it lies in, and visits every shard beyond a boundary that the triangle inequality can't rule out. In its task a shard
goes on in the same way until blocks are small, compares full fingerprints there, and gives a spanning forest of what
it linked, never all pairs. Components of the forest follow from alternating star contractions, written to the shared
folder in every round.

`near_duplicates` links whatever is within the radius. `near_copies` links by the Jaccard similarity of longer
shingles. A wide radius and sketches propose most links cheaply; then an exact join of set prefixes proposes every
other pair that could be similar enough, whatever its fingerprints: of two sets that are alike, the first shingles in
one order of all shingles overlap. Whole sets of texts that may have a partner are then ordered by the shingles'
number of texts, those of one group alone first, so a large group makes no pairs of its own, and a text whose own words
keep it apart makes none with the group. Before that, nodes meet the hubs of their first shingles in rounds, and what is
alike is linked, so a large group that fingerprints left in pieces makes no pairs of its own either. All that is proposed is decided by the exact similarity of the shingle sets.

Defined results: a null or empty text, or one of separators only, has fingerprint zero, linked like any other;
null ids take part and get their group's smallest id (null if it has none); repeated rows are one node and keep
all their rows; an empty table gives no rows; columns other than id and text are not read. Ids may be of any type
that has an order. Sets of shingles are told apart by 64 bits of a digest: of 10 billion different sets about three
pairs meet by chance.
"""

from __future__ import annotations

import hashlib
import re
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from lakecatalog.llm.common import bounded, free_name, lower_ascii, record_batch, slices, staged, unstaged

WORD = re.compile(r"[^\x20\x09-\x0D]+")
SEED = 42
#: Pairs that are compared at once in a shard.
BLOCK_PAIRS = 1 << 21
#: Bins of a sketch, and pairs of sketches that are compared at once.
BINS = 256
SKETCH_PAIRS = 1 << 15
#: Rounds in which groups grow around hubs before all other pairs are made.
HUB_ROUNDS = 2
#: A node that carries its id and sketch.
SKETCHED = np.dtype([("fp", "<u8"), ("id", "<i8"), ("sketch", "u1", (BINS,))])
MIX = np.uint64(0x9E3779B97F4A7C15)


def slices_of_bits(radius: int) -> list[np.uint64]:
    """radius // 2 + 1 masks of neighbouring bits, as equal as can be."""
    n = radius // 2 + 1
    ends = [64 * i // n for i in range(n + 1)]
    return [np.uint64(sum(1 << b for b in range(a, z))) for a, z in zip(ends, ends[1:])]


class WordHash(dict):
    """word -> 64-bit hash, kept while it is small."""

    def __missing__(self, word: str) -> int:
        if len(self) > 1 << 18:
            self.clear()
        self[word] = h = xxhash.xxh64_intdigest(word, SEED)
        return h


def word_hashes(text: str | None, cache: WordHash) -> np.ndarray:
    words = WORD.findall(lower_ascii(text)) if text else []
    return np.fromiter(map(cache.__getitem__, words), np.uint64, len(words))


def run_hashes(h: np.ndarray, width: int) -> np.ndarray:
    """A hash of every run of `width` words, repeats included; fewer words are one run."""
    width = min(width, len(h))
    if not width:
        return h
    n = len(h) - width + 1
    runs = np.full(n, width, dtype=np.uint64)
    for i in range(width):
        runs = (runs ^ h[i : i + n]) * MIX
        runs ^= runs >> np.uint64(29)
    return runs * MIX


def shingle_set(text: str | None, cache: WordHash, shingle: int = 5) -> np.ndarray:
    """The distinct 64-bit hashes of the word shingles, sorted; a shorter text is one shingle."""
    return np.unique(run_hashes(word_hashes(text, cache), shingle))


def digest(found: np.ndarray) -> bytes:
    return hashlib.blake2b(found.astype("<u8").tobytes(), digest_size=16).digest()


def sketch(found: np.ndarray) -> bytes:
    """One-permutation minima of a shingle set: a byte for each bin, 0 where no shingle falls."""
    out = np.zeros(BINS, dtype=np.uint8)
    bins, first = np.unique(found >> np.uint64(56), return_index=True)
    out[bins.astype(int)] = found[first] % np.uint64(255) + np.uint64(1)
    return out.tobytes()


def must_share(n: int, extra: float = 0.1) -> int:
    """How many shingles of their prefixes two sets share at least, if the smaller one has n."""
    return max(1, int(np.ceil(extra * n - 1e-9)))


def prefix(found: np.ndarray, hot: np.ndarray, rank: np.ndarray, similarity: float) -> np.ndarray:
    """The first shingles in one order of all shingles (known hot ones last): two sets that are alike by `similarity`
    share at least `must_share` of them, by the size of the smaller set."""
    if not len(found):
        return found
    late = np.zeros(len(found), dtype=np.int64)
    if len(hot):
        at = np.minimum(np.searchsorted(hot, found), len(hot) - 1)
        late = np.where(hot[at] == found, rank[at], 0)
    ordered = found[np.lexsort((found, late))]
    return ordered[: len(found) - int(np.ceil(similarity * len(found) - 1e-9)) + must_share(len(found))]


def alike(a: np.ndarray, b: np.ndarray, similarity: float) -> bool:
    """Whether two sorted sets have at least this Jaccard similarity."""
    if min(len(a), len(b)) < similarity * max(len(a), len(b)) - 1e-9:
        return False
    shared = len(np.intersect1d(a, b, assume_unique=True))
    return shared >= similarity * (len(a) + len(b) - shared) - 1e-9


def likeness(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Estimated Jaccard similarity of paired sketches; two empty ones are alike."""
    used = ((a | b) != 0).sum(axis=1)
    same = ((a == b) & (a != 0)).sum(axis=1)
    return np.where(used == 0, 1.0, same / np.maximum(used, 1))


def bits(nodes: np.ndarray) -> np.ndarray:
    return nodes["fp"] if nodes.dtype.names else nodes


def majority(hashes: np.ndarray) -> int:
    """The bits that are set in over half of the hashes."""
    ones = np.zeros(64, dtype=np.int64)
    for s in range(0, len(hashes), 1 << 15):
        part = hashes[s : s + (1 << 15)].astype("<u8")
        ones += np.unpackbits(part.view(np.uint8), bitorder="little").reshape(-1, 64).sum(axis=0, dtype=np.int64)
    return int.from_bytes(np.packbits(2 * ones > len(hashes), bitorder="little").tobytes(), "little")


def fingerprint(text: str | None, shingle: int = 3) -> int:
    words = WORD.findall(lower_ascii(text)) if text else []
    if not words:
        return 0
    runs = map(" ".join, zip(*(words[i:] for i in range(shingle)))) if len(words) >= shingle else [" ".join(words)]
    n = max(1, len(words) - shingle + 1)
    return majority(np.fromiter((xxhash.xxh64_intdigest(r, SEED) for r in runs), np.uint64, n))


def fingerprints(docs: DataFrame, *, doc_id: str = "doc_id", text: str = "text", shingle: int = 3) -> DataFrame:
    """doc_id, fp (the 64 bits as a signed long)."""
    schema = pa.schema([("fp", pa.int64())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            found = [fingerprint(x, shingle) for (texts,) in slices(iter([batch.select([1])])) for x in texts]
            own = record_batch(schema, [np.array(found, dtype=np.uint64).view(np.int64)])
            yield pa.RecordBatch.from_arrays([batch.column(0), own.column(0)], names=["doc_id", "fp"])

    kind = docs.schema[doc_id].dataType.simpleString()
    return docs.select(F.col(doc_id).alias("doc_id"), F.col(text).alias("text")).mapInArrow(run, f"doc_id {kind}, fp long")


@dataclass
class Ball:
    """An inner node of a tree: what lies within `radius` of `vantage` goes inside, the rest outside."""

    vantage: np.uint64
    radius: int
    inside: Ball | int
    outside: Ball | int


def cut(points: np.ndarray, mask: np.uint64, tries: int = 5) -> tuple[np.uint64, int] | None:
    """The vantage point and radius, of a few, that part the points most evenly with the fewest at the boundary."""
    best, cost = None, 0.95
    for k in range(tries):
        vantage = points[(k * 7919 + len(points) // 2) % len(points)]
        far = np.bincount(np.bitwise_count((points ^ vantage) & mask), minlength=65) / len(points)
        within = np.cumsum(far)
        for radius in np.flatnonzero((within > 0.2) & (within < 0.8)):
            at_edge = far[radius] + far[radius + 1]
            larger = max(within[radius], 1 - within[radius]) + at_edge / 2
            if larger < cost:
                best, cost = (vantage, int(radius)), larger
    return best


def grow(points: np.ndarray, mask: np.uint64, depth: int, next_leaf: list[int]) -> Ball | int:
    split = cut(points, mask) if depth and len(points) >= 16 else None
    if split is None:
        next_leaf[0] += 1
        return next_leaf[0] - 1
    near = np.bitwise_count((points ^ split[0]) & mask) <= split[1]
    return Ball(*split, grow(points[near], mask, depth - 1, next_leaf), grow(points[~near], mask, depth - 1, next_leaf))


def route(tree: Ball | int, own: np.ndarray, guests: np.ndarray, mask: np.uint64, reach: int) -> Iterator[tuple[int, np.ndarray, np.ndarray]]:
    """(leaf, fingerprints it owns, fingerprints that visit it); of two owners parted by a ball the outer one visits."""
    if not len(own) and not len(guests):
        return
    if not isinstance(tree, Ball):
        yield tree, own, guests
        return
    d_own = np.bitwise_count((bits(own) ^ tree.vantage) & mask).astype(int)
    d_guest = np.bitwise_count((bits(guests) ^ tree.vantage) & mask).astype(int)
    near = d_own <= tree.radius
    crossing = own[~near & (d_own - reach <= tree.radius)]
    yield from route(tree.inside, own[near], np.concatenate([guests[d_guest - reach <= tree.radius], crossing]), mask, reach)
    yield from route(tree.outside, own[~near], guests[d_guest + reach > tree.radius], mask, reach)


class Forest:
    """Union-find over the fingerprints of one shard, fed with blocks of pairs."""

    def __init__(self, points: np.ndarray):
        self.points = np.unique(points)
        self.root = np.arange(len(self.points))

    def link(self, a: np.ndarray, b: np.ndarray) -> None:
        ra, rb = self.root[np.searchsorted(self.points, a)], self.root[np.searchsorted(self.points, b)]
        differ = ra != rb
        if not differ.any():
            return
        to: dict[int, int] = {}

        def find(x: int) -> int:
            while (y := to.get(x, x)) != x:
                to[x] = to.get(y, y)
                x = y
            return x

        pairs = np.unique(np.stack([ra[differ], rb[differ]], axis=1), axis=0)
        for x, y in pairs.tolist():
            x, y = find(x), find(y)
            if x != y:
                to[max(x, y)] = min(x, y)
        step = np.arange(len(self.root))
        for x in list(to):
            step[x] = find(x)
        self.root = step[self.root]

    def apart(self, a: np.ndarray, b: np.ndarray) -> np.ndarray:
        return self.root[np.searchsorted(self.points, a)] != self.root[np.searchsorted(self.points, b)]

    def edges(self) -> tuple[np.ndarray, np.ndarray]:
        linked = np.flatnonzero(self.root != np.arange(len(self.root)))
        return self.points[linked], self.points[self.root[linked]]


def link_shard(forest: Forest, own: np.ndarray, guests: np.ndarray, mask: np.uint64, radius: int, least: float) -> None:
    """Links all pairs of owners and of owners with guests within `radius` (and alike enough, if they carry sketches),
    by splitting further while it pays."""
    if len(own) * (len(own) + len(guests)) > BLOCK_PAIRS and (split := cut(bits(own), mask)):
        for _, o, g in route(Ball(*split, 0, 1), own, guests, mask, 1):
            if len(o):
                link_shard(forest, o, g, mask, radius, least)
        return
    others = np.concatenate([own, guests])
    rows = max(1, BLOCK_PAIRS // max(1, len(others)))
    for s in range(0, len(own), rows):
        part, rest = own[s : s + rows], others[s:]
        i, j = np.nonzero(np.bitwise_count(bits(part)[:, None] ^ bits(rest)[None, :]) <= radius)
        if not own.dtype.names:
            forest.link(part[i], rest[j])
            continue
        for k in range(0, len(i), SKETCH_PAIRS):
            a, b = part[i[k : k + SKETCH_PAIRS]], rest[j[k : k + SKETCH_PAIRS]]
            apart = forest.apart(a["id"], b["id"])
            a, b = a[apart], b[apart]
            near = likeness(a["sketch"], b["sketch"]) >= least
            forest.link(a["id"][near], b["id"][near])


def near_edges(nodes: DataFrame, *, radius: int = 3, shard_nodes: int = 4096, max_shards: int = 1 << 16, sample: int = 1 << 20, least: float = 0.0) -> DataFrame:
    """(u, v): in every shard a spanning forest of the pairs within `radius` bits.

    nodes: distinct `fp`; or `fp`, `id` and `sketch`, to link ids whose sketches are alike by `least` as well. At most
    `sample` fingerprints come to the driver, to build the trees' upper parts; every node is dealt and compared, so
    the result is exact whatever the sample.
    """
    n = nodes.count()
    masks = slices_of_bits(radius)
    depth = max(0, int(np.ceil(np.log2(max(1, n / shard_nodes))))) if n else 0
    depth = min(depth, int(np.log2(max_shards)))
    # about 64 sampled fingerprints for each shard, chosen by hash
    wanted = min(sample, 64 << depth)
    drawn = nodes.select("fp").filter(F.pmod(F.xxhash64(F.lit(3), "fp"), F.lit(max(1, n))) < 2 * wanted).orderBy(F.xxhash64(F.lit(4), "fp"), "fp").limit(wanted)
    points = np.unique(np.array([r["fp"] for r in drawn.collect()], dtype=np.int64).view(np.uint64))
    trees, next_leaf, first = [], [0], []
    for mask in masks:
        first.append(next_leaf[0])
        trees.append(grow(points, mask, depth, next_leaf))
    shared = nodes.sparkSession.sparkContext.broadcast(trees)
    sketched = "sketch" in nodes.columns
    kind = SKETCHED if sketched else np.dtype("<u8")

    def deal(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            fps = batch.column(0).to_numpy(zero_copy_only=False).view(np.uint64)
            found = np.empty(len(fps), dtype=kind)
            if sketched:
                found["fp"], found["id"] = fps, batch.column(1).to_numpy(zero_copy_only=False)
                found["sketch"] = np.frombuffer(b"".join(batch.column(2).to_pylist()), dtype=np.uint8).reshape(-1, BINS)
            else:
                found[:] = fps
            for tree, mask in zip(shared.value, masks):
                parts = list(route(tree, found, np.empty(0, dtype=kind), mask, 1))
                yield pa.RecordBatch.from_arrays([pa.array([p[0] for p in parts], pa.int32()), pa.array([p[1].tobytes() for p in parts], pa.binary()), pa.array([p[2].tobytes() for p in parts], pa.binary())], names=["shard", "own", "guests"])

    def link(table: pa.Table) -> pa.Table:
        own = np.frombuffer(b"".join(table["own"].to_pylist()), dtype=kind)
        guests = np.frombuffer(b"".join(table["guests"].to_pylist()), dtype=kind)
        forest = Forest(np.concatenate([own["id"], guests["id"]]) if sketched else np.concatenate([own, guests]))
        mask = masks[sum(table["shard"][0].as_py() >= x for x in first) - 1]
        link_shard(forest, own, guests, mask, radius, least)
        u, v = forest.edges()
        return pa.table({"u": pa.array(u.view(np.int64)), "v": pa.array(v.view(np.int64))})

    blocks = nodes.select(*(("fp", "id", "sketch") if sketched else ("fp",))).mapInArrow(deal, "shard int, own binary, guests binary")
    return blocks.groupBy("shard").applyInArrow(link, "u long, v long")


def components(edges: DataFrame, *, max_rounds: int = 50) -> DataFrame:
    """(fp, root) of every linked fingerprint but the roots themselves, by large-star and small-star rounds.

    Nothing but counts and checksums reaches the driver; each round is written to the shared folder.
    """

    def least(pairs: DataFrame) -> DataFrame:
        return pairs.groupBy("u").agg(F.min("v").alias("m"))

    def once(e: DataFrame) -> DataFrame:
        both = e.union(e.select(F.col("v").alias("u"), F.col("u").alias("v")))
        low = least(both).withColumn("m", F.least("u", "m"))
        large = both.filter("v > u").join(low, "u").select(F.col("v").alias("u"), F.col("m").alias("v")).filter("u <> v").distinct()
        down = large.select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v"))
        low = least(down)
        small = down.join(low, "u").select(F.col("v").alias("u"), F.col("m").alias("v")).union(low.select("u", F.col("m").alias("v")))
        return small.filter("u <> v").distinct()

    def checksum(e: DataFrame) -> tuple:
        return tuple(e.agg(F.count(F.lit(1)), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first())

    edges = staged(edges.select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v")).filter("u <> v").distinct(), "edges")
    before = checksum(edges)
    for _ in range(max_rounds):
        if not before[0]:
            break
        edges = staged(once(edges), "stars")
        now = checksum(edges)
        if now == before:
            break
        before = now
    else:
        raise RuntimeError(f"components did not settle in {max_rounds} rounds")
    return edges.select(F.col("u").alias("fp"), F.col("v").alias("root"))


def near_duplicates(docs: DataFrame, *, doc_id: str = "doc_id", text: str = "text", shingle: int = 3, radius: int = 3, shard_nodes: int = 4096) -> DataFrame:
    """doc_id, fingerprint (16 hex digits), component_id for every row."""
    fps = staged(fingerprints(docs, doc_id=doc_id, text=text, shingle=shingle), "fingerprints")
    nodes = staged(fps.groupBy("fp").agg(F.min("doc_id").alias("least")), "nodes")
    roots = components(near_edges(nodes, radius=radius, shard_nodes=shard_nodes))
    linked = roots.union(roots.select(F.col("root").alias("fp"), "root").distinct())
    own = nodes.join(linked, "fp").select("fp", "root", "least")
    low = own.groupBy("root").agg(F.min("least").alias("low"))
    group = own.join(low, "root").select("fp", "low")
    all_groups = nodes.join(group, "fp", "left").select("fp", F.when(F.col("low").isNull(), F.col("least")).otherwise(F.col("low")).alias("component_id"))
    # written, so that the join reads two plain shuffles and AQE may split the rows of a fingerprint that many share
    all_groups = staged(all_groups, "groups")
    hexed = F.lower(F.lpad(F.hex("fp"), 16, "0"))
    return fps.join(all_groups, "fp").select("doc_id", hexed.alias("fingerprint"), "component_id")


def hot_shingles(docs: DataFrame, *, shingle: int, sample: int, most: int = 1 << 16) -> tuple[np.ndarray, np.ndarray]:
    """The `most` most frequent shingles of a sample of (doc_id, text, mark), sorted, and their ranks. They only order the
    prefixes: the pairs that are found don't depend on them. The sample grows with the table beyond `sample` rows."""
    schema = pa.schema([("token", pa.int64()), ("n", pa.int64())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        cache = WordHash()
        for (texts,) in slices(batches):
            token, n = np.unique(np.concatenate([shingle_set(x, cache, shingle) for x in texts]), return_counts=True)
            yield record_batch(schema, [token.view(np.int64), n])

    rows = max(1, docs.count())
    drawn = docs.filter(F.pmod(F.xxhash64(F.lit(8), "doc_id", "mark"), F.lit(rows)) < max(sample, rows >> 8)).select("text")
    counted = drawn.mapInArrow(run, "token long, n long").groupBy("token").agg(F.sum("n").alias("n")).filter("n > 2")
    found = counted.orderBy(F.desc("n"), "token").limit(most).collect()  # at most `most` longs
    token = np.array([r["token"] for r in found], dtype=np.int64).view(np.uint64)
    order = np.argsort(token)
    return token[order], (len(token) - np.arange(len(token)))[order]


def node_texts(docs: DataFrame, nodes: DataFrame, *more: str) -> DataFrame:
    """nid, text and `more` columns of nodes (with the doc_id and mark of one of their rows); docs: doc_id, text, mark."""
    asked = staged(nodes.select("nid", F.col("doc_id").alias("_id"), F.col("mark").alias("_mark"), *more), "asked")
    rows = docs.join(bounded(asked), (F.col("mark") == F.col("_mark")) & F.col("doc_id").eqNullSafe(F.col("_id")))
    return rows.select("nid", "text", *more).dropDuplicates(["nid"])


def verified(pairs: DataFrame, docs: DataFrame, nodes: DataFrame, *, similarity: float, shingle: int) -> DataFrame:
    """The pairs (u, v) of nodes whose shingle sets have at least this Jaccard similarity; docs: doc_id, text, mark.

    Texts move, not sets, which don't compress: one text of each node in question. The documents themselves stay in
    place unless the nodes in question are too many to broadcast.
    """
    edges = pa.schema([("u", pa.int64()), ("v", pa.int64())])

    def decide(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        cache, recent = WordHash(), {}

        def found(node: int, text: str | None) -> np.ndarray:
            if (known := recent.get(node)) is None:
                if len(recent) >= 256:
                    recent.clear()
                known = recent[node] = shingle_set(text, cache, shingle)
            return known

        for us, vs, *texts in slices(batches):
            kept = [(u, v) for u, v, a, b in zip(us, vs, *texts) if alike(found(u, a), found(v, b), similarity)]
            yield record_batch(edges, [[k[0] for k in kept], [k[1] for k in kept]])

    involved = pairs.select(F.col("u").alias("nid")).union(pairs.select("v")).distinct()
    texts = node_texts(docs, nodes.join(involved, "nid", "left_semi"))
    a = texts.select(F.col("nid").alias("u"), F.col("text").alias("a"))
    b = texts.select(F.col("nid").alias("v"), F.col("text").alias("b"))
    met = pairs.join(a, "u").join(b, "v").select("u", "v", "a", "b")
    return met.mapInArrow(decide, "u long, v long").distinct()


def likely_nodes(nodes: DataFrame, *, similarity: float) -> DataFrame:
    """The nodes (nid, root, n, prefix) whose prefixes share enough tokens with nodes of other roots to have a partner."""
    posted = nodes.select("nid", "n", "root", F.explode("prefix").alias("token"))
    spans = posted.groupBy("token").agg(F.min("root").alias("low"), F.max("root").alias("high"))
    mixed = staged(spans.filter("low <> high").select("token"), "mixed")
    fewest = F.greatest(F.lit(1), F.ceil(F.lit(0.1 * similarity) * F.col("n") - 1e-9))
    met = posted.join(bounded(mixed), "token", "left_semi").groupBy("nid", "n").agg(F.count(F.lit(1)).alias("c"))
    return nodes.join(bounded(staged(met.filter(F.col("c") >= fewest).select("nid"), "likely")), "nid", "left_semi")


def postings(docs: DataFrame, nodes: DataFrame, *, shingle: int, rows: int = 1 << 16) -> DataFrame:
    """nid, root, n, token: every shingle of nodes (nid, root, n, doc_id, mark); docs: doc_id, text, mark."""
    schema = pa.schema([("nid", pa.int64()), ("root", pa.int64()), ("n", pa.int32()), ("token", pa.int64())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        cache = WordHash()
        for nids, texts, roots, _ in slices(batches):
            sets = [shingle_set(x, cache, shingle) for x in texts]
            for s, e in runs_of([len(x) for x in sets], rows):
                size = [len(x) for x in sets[s:e]]
                own = [np.repeat(column, size) for column in (nids[s:e], roots[s:e], size)]
                yield record_batch(schema, [*own, np.concatenate(sets[s:e]).view(np.int64)])

    return node_texts(docs, nodes, "root", "n").mapInArrow(run, "nid long, root long, n int, token long")


def runs_of(sizes: list[int], most: int) -> Iterator[tuple[int, int]]:
    """Neighbouring items (from, to) of about `most` in sum; a larger item stands alone."""
    start = held = 0
    for i, size in enumerate(sizes):
        if held and held + size > most:
            yield start, i
            start, held = i, 0
        held += size
    if held:
        yield start, len(sizes)


def shrunk(posted: DataFrame, *, similarity: float) -> DataFrame:
    """Of postings (nid, root, n, token) those of tokens that nodes of several roots have, of nodes with enough such
    tokens for a partner; with k (nodes of the token) and m (tokens of the node that are left)."""
    spans = posted.groupBy("token").agg(F.min("root").alias("low"), F.max("root").alias("high"), F.count(F.lit(1)).alias("k"))
    shared = staged(posted.select("nid", "root", "n", "token").join(spans.filter("low <> high").select("token", "k"), "token"), "shared")
    left = shared.groupBy("nid", "n").agg(F.count(F.lit(1)).alias("m")).filter(F.col("m") >= F.lit(similarity) * F.col("n") - 1e-9)
    return staged(shared.join(bounded(staged(left.select("nid", "m"), "left")), "nid"), "shrunk")


def early_tokens(left: DataFrame, *, similarity: float) -> DataFrame:
    """Of what `shrunk` left: token, root, nid, n, place of the tokens that stand early enough in their node's order for a
    partner's first shared token."""
    place = F.col("n") - F.col("m") + F.row_number().over(Window.partitionBy("nid").orderBy("k", "token")) - 1
    early = left.withColumn("place", place).filter(F.col("place") <= F.col("n") - F.ceil(F.lit(similarity) * F.col("n") - 1e-9))
    return staged(early.select("token", "root", "nid", "n", "m", "place"), "early-tokens")


def hub_pairs(left: DataFrame, *, similarity: float, picks: int = 4) -> DataFrame:
    """(u, v): each node with up to `picks` hubs of its early tokens, those it meets on most tokens first. A token's hub is
    the node with the fewest tokens of its own, the most central one of a group, so there are at most `picks` pairs a node, however many nodes share a token."""
    early = early_tokens(left, similarity=similarity)
    own = (F.col("n") - F.col("m")).alias("own")
    hubs = early.groupBy("token").agg(F.min(F.struct(own, "nid", "root", "n")).alias("hub"))
    near = F.least("n", "hub.n") >= F.lit(similarity) * F.greatest("n", "hub.n") - 1e-9
    met = early.join(hubs, "token").filter((F.col("root") != F.col("hub.root")) & near)
    counted = met.groupBy(F.col("nid").alias("u"), F.col("hub.nid").alias("v")).agg(F.count(F.lit(1)).alias("c"))
    best = counted.groupBy("u", F.pmod(F.xxhash64("v"), F.lit(picks))).agg(F.max(F.struct("c", "v")).alias("best"))
    return best.select("u", F.col("best.v").alias("v"))


def shared_tokens(nodes: DataFrame, docs: DataFrame, *, similarity: float, shingle: int) -> DataFrame:
    """Postings of the nodes (nid, root, n, prefix, doc_id, mark) that may have a partner, shrunk to shared tokens. First
    the nodes go that share too little of their prefixes with other roots, then, over whole sets, those that share less
    than `similarity` of their tokens with all other roots together."""
    posted = staged(postings(docs, likely_nodes(nodes, similarity=similarity), shingle=shingle), "postings")
    return shrunk(shrunk(posted, similarity=similarity), similarity=similarity)


def unlinked_pairs(left: DataFrame, *, similarity: float) -> DataFrame:
    """(u, v): every pair of nodes with different roots that could be alike by `similarity`; left: what `shrunk` left.

    Tokens are ordered by their number of nodes, after the tokens that the root has alone. Two sets that are alike share
    enough tokens from the first shared one on, in both of them, so pairs are made on tokens that stand early enough for
    the two sizes. A text whose own words alone keep it apart from a large group thus makes no pair with its members.
    """
    early = early_tokens(left, similarity=similarity)
    a, b = (early.select("token", *(F.col(c).alias(f"{c}{x}") for c in ("root", "nid", "n", "place"))) for x in "ab")
    needed = F.ceil(F.lit(similarity / (1 + similarity)) * (F.col("na") + F.col("nb")) - 1e-6)
    smaller = (F.col("na") < F.col("nb")) | ((F.col("na") == F.col("nb")) & (F.col("nida") < F.col("nidb")))
    close = (F.col("na") >= F.lit(similarity) * F.col("nb") - 1e-9) & (F.col("placea") + needed <= F.col("na")) & (F.col("placeb") + needed <= F.col("nb"))
    met = a.join(b, (a["token"] == b["token"]) & (F.col("roota") != F.col("rootb")) & smaller & close)
    return met.select(F.col("nida").alias("u"), F.col("nidb").alias("v")).distinct()


def marks(docs: DataFrame, *, similarity: float, shingle: int, sample: int) -> DataFrame:
    """doc_id, mark (a hash of the text), and what its shingles give: digest, nid, fp, n, sketch, prefix; docs: doc_id, text, mark."""
    schema = pa.schema([("digest", pa.binary()), ("nid", pa.int64()), ("fp", pa.int64()), ("n", pa.int32()), ("sketch", pa.binary()), ("prefix", pa.list_(pa.int64()))])
    shared = docs.sparkSession.sparkContext.broadcast(hot_shingles(docs, shingle=shingle, sample=sample))

    def one(text: str | None, cache: WordHash) -> tuple:
        h = word_hashes(text, cache)
        found = np.unique(run_hashes(h, shingle))
        own = digest(found)
        return own, int.from_bytes(own[:8], "little", signed=True), majority(run_hashes(h, 2)), len(found), sketch(found), prefix(found, *shared.value, similarity).view(np.int64)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        cache = WordHash()
        for batch in batches:
            for start in range(0, batch.num_rows, 1024):
                part = batch.slice(start, 1024)
                found = [one(x, cache) for (texts,) in slices(iter([part.select([1])])) for x in texts]
                digests, nids, fps, *others = zip(*found)
                own = record_batch(schema, [digests, nids, np.array(fps, dtype=np.uint64).view(np.int64), *others])
                yield pa.RecordBatch.from_arrays([part.column(0), part.column(2), *own.columns], names=["doc_id", "mark", *schema.names])

    kind = docs.schema["doc_id"].dataType.simpleString()
    return docs.mapInArrow(run, f"doc_id {kind}, mark long, digest binary, nid long, fp long, n int, sketch binary, prefix array<long>")


def copy_groups(docs: DataFrame, *, doc_id: str, text: str, similarity: float, shingle: int, radius: int, slack: float, shard_nodes: int, sample: int) -> DataFrame:
    """doc_id, mark, root (a number of the group) of every row."""
    named = docs.select(F.col(doc_id).alias("doc_id"), F.col(text).alias("text"), F.xxhash64(text).alias("mark"))
    full = staged(marks(named, similarity=similarity, shingle=shingle, sample=sample), "marks")
    of = F.min_by(F.struct("nid", "fp", "n", "sketch", "prefix", "doc_id", "mark"), F.struct(F.col("doc_id").isNull(), F.col("doc_id"), F.col("mark"))).alias("of")
    nodes = staged(full.groupBy("digest").agg(of).select("of.*"), "nodes")
    rows = staged(full.select("doc_id", "mark", "nid"), "rows")
    unstaged(full)
    distinct = nodes.groupBy("fp").agg(F.count(F.lit(1)).alias("n"))
    proposed = staged(near_edges(distinct.select("fp"), radius=radius, shard_nodes=shard_nodes), "proposed")
    involved = proposed.select(F.col("u").alias("fp")).union(proposed.select("v")).union(distinct.filter("n > 1").select("fp")).distinct()
    met = staged(nodes.select("fp", F.col("nid").alias("id"), "sketch").join(bounded(staged(involved, "near")), "fp", "left_semi"), "involved")
    sketched = staged(near_edges(met, radius=radius, shard_nodes=max(256, shard_nodes // 4), least=similarity - slack).distinct(), "sketched")
    early = staged(verified(sketched, named, nodes, similarity=similarity, shingle=shingle), "early")
    with_root = lambda df, of: df.drop("root").join(bounded(of), "nid", "left").withColumn("root", F.coalesce("root", "nid"))
    links = early
    roots = staged(components(links).select(F.col("fp").alias("nid"), "root"), "roots")
    grouped = with_root(nodes.select("nid", "n", "prefix", "doc_id", "mark"), roots)
    left = shared_tokens(grouped, named, similarity=similarity, shingle=shingle)
    # a large group that is not linked yet grows around hubs first, so that the join makes no pairs within it
    for _ in range(HUB_ROUNDS):
        proposed = staged(hub_pairs(left, similarity=similarity), "hubs")
        links = links.union(staged(verified(proposed, named, nodes, similarity=similarity, shingle=shingle), "hub-links"))
        roots = staged(components(links).select(F.col("fp").alias("nid"), "root"), "roots")
        left = shrunk(with_root(left.select("nid", "n", "token"), roots), similarity=similarity)
    rest = staged(unlinked_pairs(left, similarity=similarity), "rest")
    late = staged(verified(rest, named, nodes, similarity=similarity, shingle=shingle), "late")
    unstaged(nodes)
    roots = staged(components(links.union(late)).select(F.col("fp").alias("nid"), "root"), "roots")
    return rows.join(bounded(roots), "nid", "left").select("doc_id", "mark", F.coalesce("root", "nid").alias("root"))


def near_copies(docs: DataFrame, *, doc_id: str = "doc_id", text: str = "text", similarity: float = 0.8, shingle: int = 5, radius: int = 9, slack: float = 0.02, shard_nodes: int = 4096, sample: int = 1 << 14) -> DataFrame:
    """doc_id, component_id of every row: texts whose word shingles have at least this Jaccard similarity are linked.

    Texts of one shingle set are one node. Fingerprints of word pairs within `radius` bits and sketches within `slack`
    of the similarity propose most links. Every other pair that could be alike shares a shingle of its prefixes and
    is proposed by it, unless both already belong to one group. The exact similarity decides on all of them, so the
    groups depend neither on radius and slack nor on the `sample` of documents that orders the prefixes.
    """
    groups = staged(copy_groups(docs, doc_id=doc_id, text=text, similarity=similarity, shingle=shingle, radius=radius, slack=slack, shard_nodes=shard_nodes, sample=sample), "groups")
    low = staged(groups.groupBy("root").agg(F.min("doc_id").alias("component_id")), "lowest")
    return groups.join(low, "root").select("doc_id", "component_id")


def keep_one(docs: DataFrame, *, doc_id: str = "doc_id", text: str = "text", similarity: float = 0.8, shingle: int = 5, radius: int = 9, slack: float = 0.02, shard_nodes: int = 4096, sample: int = 1 << 14) -> DataFrame:
    """One row of each group of near copies, all columns as they were: that with the smallest id (null ids last), then
    the smallest hash of its text; of rows that are equal in both, that with the smallest hash of all columns."""
    groups = staged(copy_groups(docs, doc_id=doc_id, text=text, similarity=similarity, shingle=shingle, radius=radius, slack=slack, shard_nodes=shard_nodes, sample=sample), "groups")
    first = F.min(F.struct(F.col("doc_id").isNull().alias("nameless"), "doc_id", "mark")).alias("k")
    names = docs.columns
    key, mark, place = (free_name(x, names) for x in ("kept", "mark", "place"))
    kept = staged(groups.groupBy("root").agg(first).select(F.col("k.doc_id").alias(key), F.col("k.mark").alias(mark)), "kept")
    same = lambda row, its_mark: row.eqNullSafe(F.col(key)) & (its_mark == F.col(mark))
    out = docs.join(kept, same(F.col(doc_id), F.xxhash64(text)), "left_semi")
    repeated = groups.groupBy("doc_id", F.col("mark").alias("its_mark")).agg(F.count(F.lit(1)).alias("rows")).filter("rows > 1")
    if repeated.join(kept, same(F.col("doc_id"), F.col("its_mark")), "left_semi").isEmpty():
        return out
    order = Window.partitionBy(doc_id, F.xxhash64(text)).orderBy(F.xxhash64(*(c for c, kind in docs.dtypes if "map<" not in kind)))
    return out.withColumn(place, F.row_number().over(order)).filter(F.col(place) == 1).select(*names)
