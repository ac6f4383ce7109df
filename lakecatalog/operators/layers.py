"""The size of a layered graph's closure, counted exactly without making the pairs of its two first layers."""

from __future__ import annotations

from collections.abc import Callable, Iterator
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from lakecatalog.sources.staging import materialised

#: Edges of a block, about; a node and its edges are never split, so one with more makes a larger block.
BLOCK = 1 << 18
#: Ranges of keys that blocks are made of.
CELLS = 1 << 12
#: Pairs that a block holds at a time.
HELD = 1 << 18
#: Consecutive keys that stay together, and parts that a large set is merged in.
RUN, PARTS = 12, 64

PACKED = "block long, n long, n_src long, n_dst long, sets binary, edges binary"
FOUND = "side int, layer int, node long, part long, n long, n_src long, n_dst long, keys binary"


def _put(*columns: np.ndarray) -> bytes:
    """Integer columns as the steps from row to row, compressed."""
    batch = pa.RecordBatch.from_arrays([pa.array(np.diff(c, prepend=np.int64(0))) for c in columns], [str(i) for i in range(len(columns))])
    sink = pa.BufferOutputStream()
    with pa.ipc.new_stream(sink, batch.schema, options=pa.ipc.IpcWriteOptions(compression="zstd")) as out:
        out.write_batch(batch)
    return sink.getvalue().to_pybytes()


def _get(blobs: list[bytes], n: int) -> list[np.ndarray]:
    tables = [pa.ipc.open_stream(b).read_all() for b in blobs]
    return [np.concatenate([np.zeros(0, np.int64), *(np.cumsum(t.column(i).to_numpy()) for t in tables)]) for i in range(n)]


def _column(table: pa.Table, name: str) -> np.ndarray:
    return table.column(name).to_numpy()


def _distinct(*columns: np.ndarray) -> list[np.ndarray]:
    """The different rows, sorted by the first column, then the next ones."""
    order = np.lexsort(columns[::-1])
    columns = [c[order] for c in columns]
    new = np.ones(len(order), bool)
    if len(order):
        new[1:] = np.logical_or.reduce([c[1:] != c[:-1] for c in columns])
    return [c[new] for c in columns]


def spread(rows: DataFrame, key: str, size: int) -> tuple[Callable[[str], Column], int]:
    """A column function that gives a key its block, and the number of blocks; blocks have about `size` rows.

    A block is a range of keys, so that what lies close together meets there. A range of keys with more rows than that
    (keys with gaps) is dealt over blocks of its own by hash.
    """
    low, high = rows.agg(F.min(F.shiftright(key, 1)), F.max(F.shiftright(key, 1))).first()
    if low is None:
        return lambda _: F.lit(0).cast("long"), 1
    width = (high - low) // CELLS + 1

    def cell(k: str) -> Column:
        return F.expr(f"cast((least(greatest(shiftright({k}, 1), {low}L), {high}L) - {low}L) div {width}L as int)")

    held = dict(rows.groupBy(cell(key).alias("cell")).count().collect())
    first, many, at, filled = [], [], 0, 0
    for c in range(CELLS):
        n = held.get(c, 0)
        if filled and filled + n > size:
            at, filled = at + 1, 0
        first.append(at)
        many.append(max(1, -(-n // size)))
        at, filled = (at + many[-1], 0) if many[-1] > 1 else (at, filled + n)
    if sum(held.values()) <= size:
        return lambda _: F.lit(0).cast("long"), 1
    first_of, many_of = (F.split(F.lit(",".join(map(str, xs))), ",").cast("array<long>") for xs in (first, many))
    return lambda k: F.element_at(first_of, cell(k) + 1) + F.pmod(F.xxhash64(k), F.element_at(many_of, cell(k) + 1)), at + 1


def _pack(lines: pa.Table, edges: pa.Table) -> pa.Table:
    """Of a range of middle nodes: its edges, and the sources of those nodes once for each block that meets them."""
    m, s = _distinct(_column(lines, "dst"), _column(lines, "src"))
    block, p, o, c, state = _distinct(*(_column(edges, x) for x in ("block", "src", "dst", "to", "state")))
    rows = [(-1, len(m), len(np.unique(p)), len(np.unique(m)), None, None)]
    ends = np.append(np.flatnonzero(np.diff(block)) + 1, len(block)) if len(block) else []
    start = 0
    for end in ends:
        at = slice(start, end)
        met = np.isin(m, np.unique(p[at]))
        rows.append((int(block[start]), 0, 0, 0, _put(m[met], s[met]), _put(p[at], o[at], c[at], state[at])))
        start = end
    return _table(rows, pa.schema([(x, pa.int64()) for x in ("block", "n", "n_src", "n_dst")] + [("sets", pa.binary()), ("edges", pa.binary())]))


def _table(rows: list[tuple], schema: pa.Schema) -> pa.Table:
    return pa.Table.from_arrays([pa.array([r[i] for r in rows], f.type) for i, f in enumerate(schema)], schema=schema)


def _chunks(mid: np.ndarray, src: np.ndarray, via: np.ndarray, to: np.ndarray) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray]]:
    """(targets, sources, seen): of some targets at a time, which (target, source) there are through the middle: flags of
    all, or the numbers of those flags where few are set."""
    sources, code = np.unique(src, return_inverse=True)
    width = len(sources)
    low, high = np.searchsorted(mid, via, "left"), np.searchsorted(mid, via, "right")
    some = high > low
    low, size, to = low[some], (high - low)[some], to[some]
    at, done = 0, np.append(0, np.cumsum(size))
    while at < len(to):
        end = max(int(np.searchsorted(done, done[at] + HELD, "right")) - 1, at + 1)
        if end < len(to):  # no target is divided
            back = int(np.searchsorted(to, to[end], "left"))
            end = back if back > at else int(np.searchsorted(to, to[at], "right"))
        nodes, row = np.unique(to[at:end], return_inverse=True)
        first, base = at, row * width
        dense = len(nodes) * width <= 32 * HELD
        seen = np.zeros(len(nodes) * width, bool) if dense else np.zeros(0, np.int64)
        while at < end:
            stop = min(end, max(int(np.searchsorted(done, done[at] + HELD, "right")) - 1, at + 1))
            n = size[at:stop]
            rows = np.repeat(low[at:stop] - (done[at:stop] - done[at]), n) + np.arange(done[stop] - done[at])
            keys = np.repeat(base[at - first : stop - first], n) + code[rows]
            if dense:
                seen[keys] = True
            else:
                keys.sort()
                keys = keys[np.append(True, keys[1:] != keys[:-1])]
                seen = np.union1d(seen, keys) if len(seen) else keys
            at = stop
        yield nodes, sources, seen


def composed(mid: np.ndarray, src: np.ndarray, via: np.ndarray, to: np.ndarray) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """The different (to, src) of (mid, src), sorted by mid, and (via, to), sorted by to: some at a time, each once."""
    for nodes, sources, seen in _chunks(mid, src, via, to):
        keys = np.flatnonzero(seen) if seen.dtype == bool else seen
        row = keys // len(sources)
        yield nodes[row], sources[keys - row * len(sources)]


def n_composed(mid: np.ndarray, src: np.ndarray, via: np.ndarray, to: np.ndarray) -> int:
    return sum(int(np.count_nonzero(seen)) if seen.dtype == bool else len(seen) for _, _, seen in _chunks(mid, src, via, to))


def _count(packed: pa.Table, tails: pa.Table) -> pa.Table:
    """Of a block: the pairs that end in its nodes, and what its nodes give to the sets of the layers behind."""
    n, n_src, n_dst = (int(_column(packed, x).sum()) if len(packed) else 0 for x in ("n", "n_src", "n_dst"))
    sets, edges = ([b for b in packed.column(x).to_pylist() if b is not None] for x in ("sets", "edges"))
    mid, src = _distinct(*_get(sets, 2))
    p, o, c, state = _get(edges, 4)
    home, known = (state & 2) > 0, (state & 1) > 0
    out = []
    for own, to in ((home, o), (known, c)):
        t, via = _distinct(to[own], p[own])
        n += len(t) + n_composed(mid, src, via, t)
    n_dst += len(np.unique(o[home]))
    if len(tails) and known.any():
        ends, code = np.unique(np.stack([_column(tails, "layer"), _column(tails, "node")]), axis=1, return_inverse=True)
        code = code.reshape(-1)
        end, node = _distinct(code, _column(tails, "src"))
        reached = list(composed(*_distinct(c[known], p[known]), node, end))
        t, via = (np.concatenate([np.zeros(0, np.int64), *(r[i] for r in reached)]) for i in (0, 1))
        out += _sets(1, ends, t, via)
        for found, sources in composed(mid, src, via, t):
            out += _sets(0, ends, found, sources)
    out.append((-1, 0, 0, int(_column(packed, "block")[0]) if len(packed) else 0, n, n_src, n_dst, None))
    return _table(out, pa.schema([("side", pa.int32()), ("layer", pa.int32())] + [(x, pa.int64()) for x in ("node", "part", "n", "n_src", "n_dst")] + [("keys", pa.binary())]))


def _sets(side: int, ends: np.ndarray, t: np.ndarray, keys: np.ndarray) -> Iterator[tuple]:
    """A row for each end and part of the keys."""
    part = (keys >> RUN) % PARTS
    order = np.lexsort((keys, part, t))
    t, part, keys = t[order], part[order], keys[order]
    cuts = np.flatnonzero((np.diff(t) != 0) | (np.diff(part) != 0)) + 1
    for a, z in zip(np.append(0, cuts), np.append(cuts, len(t)), strict=True):
        if z > a:
            yield side, int(ends[0, t[a]]), int(ends[1, t[a]]), int(part[a]), 0, 0, 0, _put(keys[a:z])


def _merge(found: pa.Table) -> pa.Table:
    """Numbers added up, and the keys of one set that came from several blocks counted once."""
    sums = [int(_column(found, x).sum()) for x in ("n", "n_src", "n_dst")]
    keys = np.zeros(0, np.int64)
    held, n = [keys], 0
    for blob in found.column("keys").to_pylist():
        if blob is not None:
            held += _get([blob], 1)
            n += len(held[-1])
        if n > max(4 * HELD, len(keys)):
            keys = np.unique(np.concatenate(held))
            held, n = [keys], 0
    keys = np.unique(np.concatenate(held))
    return pa.table({"n": pa.array([sums[0] + len(keys)], pa.int64()), "n_src": pa.array([sums[1]], pa.int64()), "n_dst": pa.array([sums[2]], pa.int64())})


def _ends(steps: list[DataFrame], end: str) -> int:
    named = [s.select(F.lit(k).alias("layer"), F.col(end).alias("node")).filter("node is not null") for k, s in enumerate(steps)]
    return reduce(DataFrame.union, named).distinct().count()


def _null_pairs(steps: list[DataFrame]) -> int:
    """Pairs with no name on a side: such a source goes on as any other, such a target doesn't, and the layers share both."""
    n, below, nameless = 0, None, False
    for s in steps:
        rows = s.filter("src is null").select("dst")
        if below is not None:
            rows = rows.union(s.join(below.filter("dst is not null").select(F.col("dst").alias("src")), "src", "left_semi").select("dst"))
        below = materialised(rows.distinct(), "below")
        named = below.filter("dst is not null").count()
        n, nameless = n + named, nameless or below.count() > named
    above = None
    for s in reversed(steps):
        rows = s.filter("dst is null and src is not null").select("src")
        if above is not None:
            rows = rows.union(s.filter("src is not null").join(above.select(F.col("src").alias("dst")), "dst", "left_semi").select("src"))
        above = materialised(rows.distinct(), "above")
        n += above.count()
    return n + nameless


def closure_size(steps: list[DataFrame], n_edges: int | None = None) -> DataFrame:
    """PV-5: n_pairs, n_src, n_dst of the closure of a graph in layers; steps[k] has the edges (src long, dst long) from
    layer k to layer k + 1, three steps at least. `n_edges`: how many steps[1] has, about, for the size of blocks only.

    Pairs from the layers behind the second are few, since they have few ways on; they are made. Those from the first two
    layers are counted only: nodes of the fourth layer make blocks with all edges that lead to them from the second; the
    sources of a second node come to a block once, however many of its nodes they reach, and a block counts
    its pairs by itself. Pairs that end further behind meet as sets by their end. Nothing is estimated.
    """
    odd = not reduce(DataFrame.union, [s.filter("src is null or dst is null") for s in steps]).isEmpty()
    n_null = _null_pairs(steps) if odd else 0
    all_steps, steps = steps, [s.filter("src is not null and dst is not null") if odd else s for s in steps]
    pairs, tails, n_tail = None, None, 0
    for k in range(len(steps) - 1, 1, -1):
        one = steps[k].select("src", F.lit(k + 1).alias("layer"), F.col("dst").alias("node"))
        if pairs is not None:
            on = steps[k].join(pairs.select(F.col("src").alias("dst"), "layer", "node"), "dst")
            one = one.union(on.select("src", "layer", "node"))
        tails = pairs
        pairs = one.distinct() if k == 2 else materialised(one.distinct(), "tail")
        n_tail += pairs.count()
    if tails is None:
        tails = pairs.select("src", "layer", "node").limit(0)

    first, second, third = steps[:3]
    n_edges, n_third = second.count() if n_edges is None else n_edges, third.count()
    bucket, _ = spread(first, "dst", BLOCK)
    block, n_blocks = spread(third, "dst", max(1, BLOCK * n_third // max(1, n_edges)))
    least = F.min("to").over(Window.partitionBy("dst"))
    homes = third.select(F.col("src").alias("dst"), F.col("dst").alias("to")).withColumn("home", F.col("to") == least)
    state = F.when(F.coalesce("home", F.lit(True)), 2).otherwise(0) + F.when(F.col("to").isNotNull(), 1).otherwise(0)
    to_block = F.when(F.col("to").isNull(), F.pmod(F.xxhash64("dst"), F.lit(n_blocks))).otherwise(block("to"))
    edges = second.join(homes, "dst", "left").select(bucket("src").alias("bucket"), to_block.cast("long").alias("block"), "src", "dst", F.coalesce("to", F.lit(0).cast("long")).alias("to"), state.cast("long").alias("state"))
    lines = first.select(bucket("dst").alias("bucket"), "src", "dst")
    packed = lines.groupBy("bucket").cogroup(edges.groupBy("bucket")).applyInArrow(_pack, PACKED)
    behind = tails.select(block("src").cast("long").alias("block"), "src", F.col("layer").cast("long").alias("layer"), "node")
    found = packed.groupBy("block").cogroup(behind.groupBy("block")).applyInArrow(_count, FOUND)
    sums = found.groupBy("side", "layer", "node", "part").applyInArrow(_merge, "n long, n_src long, n_dst long")
    total = sums.agg(*(F.coalesce(F.sum(x), F.lit(0).cast("long")).alias(x) for x in ("n", "n_src", "n_dst")))
    if odd:
        n_src, n_dst = (F.lit(_ends(all_steps, x)).cast("long") for x in ("src", "dst"))
    else:
        n_src = F.col("n_src") + F.lit(_ends([first, *steps[2:]], "src"))
        n_dst = F.col("n_dst") + F.lit(_ends(steps[2:], "dst"))
    return total.select((F.col("n") + F.lit(n_null + n_tail)).alias("n_pairs"), n_src.cast("long").alias("n_src"), n_dst.cast("long").alias("n_dst"))
