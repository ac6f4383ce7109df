"""WARC archives: whole-file gzip streams normalised to one member for each record, with an offset index.

Pages become response and revisit records in SQL. Each task compresses its records into archives of a bounded size,
one gzip stream each, and Spark's writer puts every archive into a file of its own, on any file system that Spark
writes to. The normaliser inflates such a stream once, cuts it at the records' declared lengths, compresses each record
as a member of its own and notes offset and length. Reading back, a task inflates the members of an archive one after
the other where it lies; what it found at each offset then has to agree with the index, and only those small rows
move. (An executor that gets its files through Spark alone can't read a part of one, so an archive's size bounds what
is held.)

Defined results: a null html is an empty payload; equal payloads of at least `revisit_bytes` keep one response, that
of the largest id (null ids last); a null url is left out, and control characters in one are escaped; repeated rows
are separate records; an empty table gives no archive; other columns are not read. A record that is cut short
raises an error, as the archive is then not whole.
"""

from __future__ import annotations

import hashlib
import json
import zlib
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from lakecatalog.llm.common import shared_path, staged

END = b"\r\n\r\n"
VERSION = b"WARC/1.1"
PROFILE = "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"
#: Raw bytes of records that one archive holds at most, unless one record has more.
ARCHIVE_BYTES = 24 << 20
INFLATE = 1 << 20


def payloads(pages: DataFrame, *, page_id: str = "page_id", url: str = "url", html: str = "html", revisit_bytes: int = 1000) -> DataFrame:
    """page_id, url, payload, digest, n_bytes, refers_to (null for responses)."""
    body = F.coalesce(F.col(html).cast("binary"), F.lit(b""))
    rows = pages.select(F.col(page_id).alias("page_id"), F.col(url).alias("url"), body.alias("payload"))
    rows = rows.withColumns({"digest": F.sha1("payload"), "n_bytes": F.octet_length("payload").cast("long")})
    long_enough = F.col("n_bytes") >= revisit_bytes
    groups = rows.filter(long_enough).groupBy("digest", "n_bytes").agg(F.max("page_id").alias("original"), F.count(F.lit(1)).alias("n"))
    # written first, so that its size is known when the join is planned: payloads move only if it is too large to broadcast
    shared = staged(groups.filter("n > 1").select(F.col("digest").alias("_digest"), F.col("n_bytes").alias("_bytes"), "original"), "equal-payloads")
    met = rows.join(shared, (F.col("digest") == F.col("_digest")) & (F.col("n_bytes") == F.col("_bytes")), "left")
    refers = F.when(F.col("original").isNotNull() & ~F.col("page_id").eqNullSafe(F.col("original")), F.col("original"))
    return met.select("page_id", "url", "payload", "digest", "n_bytes", refers.alias("refers_to"))


def record(page_id: Column, url: Column, payload: Column, digest: Column, n_bytes: Column, refers_to: Column, date: str) -> Column:
    """One WARC record as binary, without the two line ends that the writer adds."""
    name = lambda key: F.concat(F.lit("<urn:page:"), F.coalesce(key.cast("string"), F.lit("none")), F.lit(">"))
    target = F.regexp_replace(F.regexp_replace(url, r"[\x00-\x20\x7f]", "%20"), "[<>]", "")
    is_revisit = refers_to.isNotNull()
    http = F.when(is_revisit, F.lit("HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\n\r\n")).otherwise(F.concat(F.lit("HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: "), n_bytes.cast("string"), F.lit("\r\n\r\n")))
    length = F.octet_length(http) + F.when(is_revisit, 0).otherwise(n_bytes)
    head = F.concat(
        F.lit("WARC/1.1\r\nWARC-Type: "), F.when(is_revisit, "revisit").otherwise("response"),
        F.lit("\r\nWARC-Record-ID: "), name(page_id),
        F.lit(f"\r\nWARC-Date: {date}"), F.coalesce(F.concat(F.lit("\r\nWARC-Target-URI: "), target), F.lit("")),
        F.lit("\r\nWARC-Payload-Digest: sha1:"), digest, F.lit("\r\nX-Payload-Length: "), n_bytes.cast("string"),
        F.when(is_revisit, F.concat(F.lit(f"\r\nWARC-Profile: {PROFILE}\r\nWARC-Refers-To: "), name(refers_to))).otherwise(""),
        F.lit("\r\nContent-Type: application/http; msgtype=response\r\nContent-Length: "), length.cast("string"), F.lit("\r\n\r\n"), http,
    )
    return F.concat(head.cast("binary"), F.when(is_revisit, F.lit(b"")).otherwise(payload))


def write_monolithic(pages: DataFrame, path: str, *, date: str = "2024-01-01T00:00:00Z", archive_bytes: int = ARCHIVE_BYTES, **columns) -> None:
    """Archives of at most `archive_bytes` raw bytes, or one record if that is larger, each one gzip stream. Payloads move
    once at most, for the search of equal ones; an archive holds records of one partition of that join."""
    line = record(*(F.col(c) for c in ("page_id", "url", "payload", "digest", "n_bytes", "refers_to")), date)

    def streams(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        press, parts, size = None, [], 0

        def ended() -> pa.RecordBatch:
            return pa.RecordBatch.from_arrays([pa.array([b"".join([*parts, press.flush()])], pa.binary())], names=["value"])

        for batch in batches:
            for one in batch.column(0):
                raw = one.as_buffer()
                if press and size + len(raw) > archive_bytes:
                    yield ended()
                    press = None
                if press is None:
                    press, parts, size = zlib.compressobj(6, zlib.DEFLATED, 31), [], 0
                parts += (press.compress(raw), press.compress(END))
                size += len(raw) + len(END)
        if press:
            yield ended()

    archives = payloads(pages, **columns).select(line.alias("record")).mapInArrow(streams, "value binary")
    archives.select(F.col("value").cast("string")).write.option("lineSep", "\x00").option("maxRecordsPerFile", 1).text(path)


def members(blob) -> Iterator[tuple[int, int, Iterator[bytes]]]:
    """(offset, length, content in pieces) of the members of a gzip file, one after the other; zeros that pad its end are
    let pass. The length is known once the pieces have been read, so it is given as a list that then holds it."""
    at = 0
    while at < len(blob):
        start, length = at, []

        def pieces(start: int = start, length: list = length) -> Iterator[bytes]:
            nonlocal at
            member = zlib.decompressobj(31)
            while not member.eof:
                if at >= len(blob):
                    raise ValueError("a gzip stream is cut short")
                yield member.decompress(blob[at : at + INFLATE])
                at += INFLATE
            at = min(at, len(blob)) - len(member.unused_data)
            length.append(at - start)
            while at < len(blob) and blob[at] == 0:
                at += 1

        yield start, length, pieces()


def inflate(blob: bytes) -> Iterator[bytes]:
    """The content of all members of a gzip file, in pieces."""
    for _, _, pieces in members(blob):
        yield from pieces


def records(pieces: Iterator[bytes]) -> Iterator[tuple[dict[str, str], bytes, bytes]]:
    """(fields, head, block) of every record of an inflated stream; the stream is held one record at a time."""
    buffer = bytearray()
    done = False

    def more(n: int) -> bool:
        nonlocal done
        while len(buffer) < n and not done:
            piece = next(pieces, None)
            done = piece is None
            buffer.extend(piece or b"")
        return len(buffer) >= n

    while True:
        end = buffer.find(END)
        while end < 0 and more(len(buffer) + 1):
            end = buffer.find(END)
        if end < 0:
            if buffer.strip(b"\r\n"):
                raise ValueError("a record's head is cut short")
            return
        head = bytes(buffer[: end + 4])
        lines = head.decode("utf-8", "replace").split("\r\n")
        if not lines[0].startswith("WARC/"):
            raise ValueError(f"no record starts with {lines[0][:40]!r}")
        fields = {k.strip().lower(): v.strip() for k, _, v in (x.partition(":") for x in lines[1:] if x)}
        size = int(fields["content-length"])
        if not more(end + 4 + size + 4):
            raise ValueError("a record is cut short")
        block = bytes(buffer[end + 4 : end + 4 + size])
        if buffer[end + 4 + size : end + 8 + size] != END:
            raise ValueError("a record doesn't end where its length says")
        del buffer[: end + 8 + size]
        yield fields, head, block


def member(head: bytes, block: bytes, level: int = 6) -> bytes:
    """A record as a gzip member of its own, the same bytes every time."""
    press = zlib.compressobj(level, zlib.DEFLATED, 31)
    return press.compress(head) + press.compress(block) + press.compress(END) + press.flush()


def normalise(spark: SparkSession, path: str) -> DataFrame:
    """(kind, value): of every archive in the folder its members as one binary, and its index as JSON lines.

    An archive's first member is a record that names it. Each file is inflated once, in one task, a record at a time.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for name, blob in zip(batch.column(0).to_pylist(), batch.column(1)):
                name = name.rpartition("/")[2].partition(".")[0]
                body = bytearray(member(f"WARC/1.1\r\nWARC-Type: warcinfo\r\nWARC-Record-ID: <urn:archive:{name}>\r\nWARC-Filename: {name}\r\nContent-Type: application/warc-fields\r\nContent-Length: 0\r\n\r\n".encode(), b""))
                lines = [json.dumps({"archive": name})]
                for fields, head, block in records(inflate(blob.as_py())):
                    own = member(head, block)
                    lines.append(json.dumps({"record_id": fields.get("warc-record-id", "").strip("<>"), "type": fields.get("warc-type"), "url": fields.get("warc-target-uri"), "offset": len(body), "length": len(own)}))
                    body += own
                yield pa.RecordBatch.from_arrays([pa.array(["archive", "index"]), pa.array([bytes(body), "\n".join(lines).encode()], pa.binary())], names=["kind", "value"])

    files = spark.read.format("binaryFile").load(path).select("path", "content")
    return files.mapInArrow(run, "kind string, value binary")


def write_normalised(normalised: DataFrame, path: str) -> None:
    """kind=archive/ holds one file of gzip members for each archive, kind=index/ its sidecar. The writer closes every
    file with one zero byte, which gzip readers pass over."""
    table = normalised.select("kind", F.col("value").cast("string").alias("value"))
    table.write.partitionBy("kind").option("lineSep", "\x00").option("maxRecordsPerFile", 1).text(path)


def _files(spark: SparkSession, form: str, folder: str, column: str, **options) -> DataFrame:
    """The named column of the files in a folder; nothing if it isn't there, as when a table was empty."""
    path = spark._jvm.org.apache.hadoop.fs.Path(folder)
    if not path.getFileSystem(spark._jsc.hadoopConfiguration()).exists(path):
        return spark.createDataFrame([], f"{column} {'binary' if form == 'binaryFile' else 'string'}")
    return spark.read.format(form).options(**options).load(folder).select(column)


def read_index(spark: SparkSession, path: str) -> DataFrame:
    """archive, entries (JSON lines), one row for each sidecar; `flat_index` has a row for each record."""
    lines = _files(spark, "text", f"{path}/kind=index", "value", wholetext="true").select(F.regexp_replace("value", "\x00$", "").alias("entries"))
    return lines.select(F.get_json_object(F.substring_index("entries", "\n", 1), "$.archive").alias("archive"), "entries")


def flat_index(index: DataFrame) -> DataFrame:
    one = index.select("archive", F.explode(F.slice(F.split("entries", "\n"), 2, 1 << 30)).alias("e"))
    return one.select("archive", F.from_json("e", "record_id string, type string, url string, offset long, length long").alias("e")).select("archive", "e.*")


SCANNED = [("archive", pa.string()), ("offset", pa.int64()), ("length", pa.int64()), ("found_id", pa.string()), ("payload_bytes", pa.int64()), ("payload_digest", pa.string()), ("record_type", pa.string()), ("refers_to", pa.string()), ("intact", pa.bool_())]


def scan_archives(spark: SparkSession, path: str) -> DataFrame:
    """What stands in the archives of the folder, a row for each member but the first, which names its archive. Payload
    measures come from the payload that was read, and for revisits from what their record says."""

    def measured(fields: dict[str, str], block: bytes) -> tuple:
        key, said = fields["warc-record-id"].strip("<>"), fields["warc-payload-digest"].removeprefix("sha1:")
        if fields["warc-type"] == "revisit":
            return key, int(fields["x-payload-length"]), said, "revisit", fields["warc-refers-to"].strip("<>"), True
        payload = block[block.index(END) + 4 :]
        digest = hashlib.sha1(payload).hexdigest()
        return key, len(payload), digest, "response", None, digest == said

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        schema = pa.schema(SCANNED)
        for batch in batches:
            for body in batch.column(0):
                rows, name = [], None
                for offset, length, pieces in members(memoryview(body.as_buffer())):
                    fields, _, block = next(records(iter([b"".join(pieces)])))
                    if name is None:
                        name = fields["warc-filename"]
                    else:
                        rows.append((name, offset, length[0], *measured(fields, block)))
                yield pa.RecordBatch.from_arrays([pa.array([r[i] for r in rows], f.type) for i, f in enumerate(schema)], schema=schema)

    bodies = _files(spark, "binaryFile", f"{path}/kind=archive", "content")
    return bodies.mapInArrow(run, "archive string, offset long, length long, found_id string, payload_bytes long, payload_digest string, record_type string, refers_to string, intact boolean")


def read_archives(spark: SparkSession, path: str) -> DataFrame:
    """record_id, payload_bytes, payload_digest, record_type, refers_to, whole of every record that the index or an archive
    has; whole says that both have it, at the same offset and length, with the id and the digest that it should have."""
    index = flat_index(read_index(spark, path)).select("archive", "offset", "length", "record_id")
    met = index.join(scan_archives(spark, path), ["archive", "offset", "length"], "full")
    whole = F.coalesce((F.col("record_id") == F.col("found_id")) & F.col("intact"), F.lit(False))
    return met.select(F.coalesce("record_id", "found_id").alias("record_id"), "payload_bytes", "payload_digest", "record_type", "refers_to", whole.alias("whole"))


def fetch(body: bytes, entry: dict) -> tuple[dict[str, str], bytes]:
    """Fields and block of one record of an archive by its index entry, without reading what stands before it."""
    fields, _, block = next(records(iter([zlib.decompress(body[entry["offset"] : entry["offset"] + entry["length"]], 31)])))
    return fields, block


def round_trip(pages: DataFrame, *, archive_bytes: int = ARCHIVE_BYTES, **columns) -> DataFrame:
    """Writes the pages' archives, normalises them, and reads every record back through the index."""
    spark = pages.sparkSession
    raw, out = (shared_path(spark, f"warc-{x}") for x in ("streams", "members"))
    write_monolithic(pages, raw, archive_bytes=archive_bytes, **columns)
    write_normalised(normalise(spark, raw), out)
    return read_archives(spark, out)
