"""Token ids packed into fixed rows by best-fit decreasing.

Every text is tokenised whole and closed by an end mark; one longer than a row is cut into consecutive pieces
that lose nothing. Pieces are dealt by a hash into shards of a bounded size, and within a shard best-fit
decreasing places them: a segment tree over the possible remaining capacities answers "the fullest open row with
room for n tokens" in log(row length) steps. A row carries its ids as fixed-width little-endian binary, the
cumulative segment lengths, the position ids that restart at each segment, and where each segment came from.

The rank file is read on the driver (by Spark if its path names a file system) and broadcast, so executors need no
copy of it.

Defined results: a null text is packed like an empty one, as its end mark alone; equal lengths are placed in
(doc_id, piece) order with null ids last; ids may be of any plain type; repeated rows are all packed, each under a
number of its own (`uids`), and dealt out apart from each other; an empty table gives no rows; columns other than id
and text are not read.
"""

from __future__ import annotations

import base64
import functools
import os
from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import xxhash
from pyspark import Broadcast, TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.pandas.types import to_arrow_type

from lakecatalog.llm.common import slices

PACKED = "shard int, row int, n_tokens int, ids binary, position_ids binary, cu_seqlens array<int>, doc_ids array<{kind}>, uids array<long>, pieces array<int>, n_pieces array<int>"
#: Characters of a text that go to the tokenizer at once; it is cut only where the pre-tokenizer cuts as well.
CHUNK = 1 << 18


class CapacityTree:
    """Counts open rows by remaining capacity; finds the smallest capacity of at least n that has one."""

    def __init__(self, row_tokens: int):
        self.leaves = 1 << row_tokens.bit_length()
        self.count = [0] * (2 * self.leaves)

    def add(self, capacity: int, by: int) -> None:
        i = capacity + self.leaves
        while i:
            self.count[i] += by
            i >>= 1

    def best(self, need: int) -> int | None:
        i = need + self.leaves
        if self.count[i]:
            return need
        while i > 1:
            if not i & 1 and self.count[i + 1]:
                i += 1
                break
            i >>= 1
        else:
            return None
        while i < self.leaves:
            i = 2 * i if self.count[2 * i] else 2 * i + 1
        return i - self.leaves


def best_fit_decreasing(lengths: list[int], row_tokens: int) -> list[list[int]]:
    """Indices of `lengths` by row; equal lengths keep their order, and of equally full rows the first opened wins."""
    tree, rows, at = CapacityTree(row_tokens), [], {}
    for i in sorted(range(len(lengths)), key=lambda k: -lengths[k]):
        n = lengths[i]
        if (capacity := tree.best(n)) is None:
            rows.append([])
            capacity, row = row_tokens, len(rows) - 1
        else:
            row = at[capacity].pop(0)
            tree.add(capacity, -1)
        rows[row].append(i)
        left = capacity - n
        if left:
            at.setdefault(left, []).append(row)
            tree.add(left, 1)
    return rows


@dataclass(frozen=True)
class Vocabulary:
    """A byte-level tokenizer's rank file and the pattern that cuts texts before it."""

    name: str
    ranks: bytes
    pattern: str


def vocabulary_at(path: str, spark: SparkSession | None = None, pattern: str | None = None, most: int = 1 << 26) -> Vocabulary:
    """Reads a rank file of at most `most` bytes: a path with a scheme through Spark, another one on the driver."""
    if pattern is None:
        from lakecatalog import _tokenizer_assets

        pattern = _tokenizer_assets.PATTERN
    if "://" in path and spark is not None:
        size, ranks = spark.read.format("binaryFile").load(path).filter(F.col("length") <= most).select("length", "content").first()
    else:
        size = os.path.getsize(path)
        with open(path, "rb") as f:
            ranks = f.read(most + 1)
    if size > most:
        raise ValueError(f"{path} has more than {most} bytes")
    return Vocabulary(os.path.basename(path), bytes(ranks), pattern)


@functools.lru_cache(maxsize=2)
def encoder(vocabulary: Vocabulary):
    """The tokenizer and its end mark, the first free id."""
    import tiktoken

    ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, vocabulary.ranks.splitlines())}
    return tiktoken.Encoding(vocabulary.name, pat_str=vocabulary.pattern, mergeable_ranks=ranks, special_tokens={}), max(ranks.values()) + 1


def tokenizer(path: str):
    return encoder(vocabulary_at(path))


def chunks(text: str, size: int = CHUNK) -> Iterator[str]:
    """Cuts before a single space between two letters or digits, where no token can span; else the text stays whole."""
    start = 0
    while len(text) - start > size:
        cut = text.find(" ", start + size)
        while cut > 0 and not (text[cut - 1].isalnum() and text[cut + 1 : cut + 2].isalnum()):
            cut = text.find(" ", cut + 1)
        if cut < 0:
            break
        yield text[start:cut]
        start = cut
    yield text[start:]


def width(n_ids: int) -> np.dtype:
    return np.dtype("<u2" if n_ids <= 1 << 16 else "<u4")


def tokenised(docs: DataFrame, vocabulary: Broadcast, *, row_tokens: int, n_shards: int, doc_id: str = "doc_id", text: str = "text") -> DataFrame:
    """shard, doc_id, uid, piece, n_pieces, n, ids: every piece of every text.

    A row's uid is a hash of its id and text, its partition, and how often the partition has had the same row, so it
    is the same when a task runs again, in whatever order it gets its rows; equal rows have different ones.
    """
    kind = docs.schema[doc_id].dataType
    key_type = to_arrow_type(kind)

    def split(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encoding, end = encoder(vocabulary.value)
        width_ = width(end + 1)
        seen: Counter = Counter()
        partition = TaskContext.get().partitionId()
        for ids, texts in slices(batches):
            own, uid, piece, of, n, body = [], [], [], [], [], []
            for key, x in zip(ids, texts):
                mark = xxhash.xxh64_intdigest(f"{key!r}|{x or ''}".encode("utf-8", "surrogatepass"))
                number = xxhash.xxh64_intdigest(f"{mark}|{partition}|{seen[mark]}") - (1 << 63)
                seen[mark] += 1
                tokens = [np.array(encoding.encode_ordinary(c), dtype=width_) for c in chunks(x or "")]
                whole = np.concatenate([*tokens, np.array([end], dtype=width_)])
                total = -(-len(whole) // row_tokens)
                for p in range(total):
                    cut = whole[p * row_tokens : (p + 1) * row_tokens]
                    own.append(key), uid.append(number), piece.append(p), of.append(total), n.append(len(cut)), body.append(cut.tobytes())
            yield pa.RecordBatch.from_arrays([pa.array(own, key_type), pa.array(uid, pa.int64()), pa.array(piece, pa.int32()), pa.array(of, pa.int32()), pa.array(n, pa.int32()), pa.array(body, pa.binary())], names=["doc_id", "uid", "piece", "n_pieces", "n", "ids"])

    pieces = docs.select(F.col(doc_id).alias("doc_id"), F.col(text).alias("text")).mapInArrow(split, f"doc_id {kind.simpleString()}, uid long, piece int, n_pieces int, n int, ids binary")
    return pieces.withColumn("shard", F.pmod(F.xxhash64("uid", "piece"), F.lit(n_shards)).cast("int"))


def pack(docs: DataFrame, *, vocabulary: str, row_tokens: int = 2048, shard_bytes: int = 4 << 20, doc_id: str = "doc_id", text: str = "text") -> DataFrame:
    """Packed rows. A shard holds about `shard_bytes` of text at any size of the input, and is packed in one task."""
    spark = docs.sparkSession
    total = docs.select(F.sum(F.octet_length(text) + 4)).first()[0] or 0
    n_shards = max(1, -(-total // shard_bytes))
    shared = spark.sparkContext.broadcast(vocabulary_at(vocabulary, spark))
    kind = docs.schema[doc_id].dataType
    key_type = to_arrow_type(kind)

    def fill(table: pa.Table) -> pa.Table:
        _, end = encoder(shared.value)
        width_ = width(end + 1)
        table = table.combine_chunks().sort_by([(c, "ascending") for c in ("doc_id", "piece", "n", "ids", "uid")]) if table.num_rows else table
        shard, ids, n = table["shard"][0].as_py(), table["ids"], table["n"].to_pylist()
        keys, uids, piece, of = (table[c].to_pylist() for c in ("doc_id", "uid", "piece", "n_pieces"))
        rows = best_fit_decreasing(n, row_tokens)
        spans = [[n[i] for i in row] for row in rows]
        pad = np.array([end], dtype=width_)
        body = [b"".join(ids[i].as_py() for i in row) + (pad.tobytes() * (row_tokens - sum(s))) for row, s in zip(rows, spans)]
        where = [np.concatenate([np.arange(x, dtype=width(row_tokens)) for x in (*s, row_tokens - sum(s))]).tobytes() for s in spans]
        ends = [np.concatenate([[0], np.cumsum(s)]).astype(np.int32) for s in spans]
        of_rows = lambda values, of_type: pa.array([[values[i] for i in row] for row in rows], pa.list_(of_type))
        return pa.table({
            "shard": pa.array([shard] * len(rows), pa.int32()), "row": pa.array(range(len(rows)), pa.int32()), "n_tokens": pa.array([sum(s) for s in spans], pa.int32()),
            "ids": pa.array(body, pa.binary()), "position_ids": pa.array(where, pa.binary()), "cu_seqlens": pa.array(ends, pa.list_(pa.int32())),
            "doc_ids": of_rows(keys, key_type), "uids": of_rows(uids, pa.int64()), "pieces": of_rows(piece, pa.int32()), "n_pieces": of_rows(of, pa.int32()),
        })

    pieces = tokenised(docs, shared, row_tokens=row_tokens, n_shards=n_shards, doc_id=doc_id, text=text)
    return pieces.groupBy("shard").applyInArrow(fill, PACKED.format(kind=kind.simpleString()))


def write_packed(packed: DataFrame, path: str) -> None:
    """Parquet in which each row is a row of a shard's id matrix, with its segment ends and position ids."""
    packed.write.parquet(path)


def read_packed(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.parquet(path)


def unpack(packed: DataFrame, *, vocabulary: str) -> DataFrame:
    """doc_id, text of every packed row of the table, repeated ones included: the exact way back, through the segment
    ends and the pieces' order (for checks and readers)."""
    spark = packed.sparkSession
    shared = spark.sparkContext.broadcast(vocabulary_at(vocabulary, spark))
    kind = packed.schema["doc_ids"].dataType.elementType
    key_type = to_arrow_type(kind)

    def segments(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        _, end = encoder(shared.value)
        size = width(end + 1).itemsize
        for bodies, ends, keys, uids, pieces in slices(batches):
            out = [(k, u, p, body[a * size : b * size]) for body, e, ks, us, ps in zip(bodies, ends, keys, uids, pieces) for a, b, k, u, p in zip(e, e[1:], ks, us, ps)]
            yield pa.RecordBatch.from_arrays([pa.array([o[i] for o in out], t) for i, t in enumerate((key_type, pa.int64(), pa.int32(), pa.binary()))], names=["doc_id", "uid", "piece", "ids"])

    def join(table: pa.Table) -> pa.Table:
        encoding, end = encoder(shared.value)
        ids = np.frombuffer(b"".join(table.sort_by("piece")["ids"].to_pylist()), dtype=width(end + 1))
        return pa.table({"doc_id": table["doc_id"][:1], "text": pa.array([encoding.decode(ids[:-1].tolist())])})

    parts = packed.select("ids", "cu_seqlens", "doc_ids", "uids", "pieces").mapInArrow(segments, f"doc_id {kind.simpleString()}, uid long, piece int, ids binary")
    return parts.groupBy("uid", "doc_id").applyInArrow(join, f"doc_id {kind.simpleString()}, text string")
