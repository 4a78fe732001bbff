"""WARC archives: writing, normalising monolithic gzip files, and reading by offset.

A monolithic archive is one gzip stream, so nothing in it can be reached without inflating all before it. The normaliser
inflates such a file once, in a stream of bounded memory, rewrites every record as a gzip member of its own and writes a
sidecar index with each member's offset; readers then seek to the records they want.

Files go to the shared folder through the file system its URI names. Each attempt of a task writes files of its own name,
and only names that a committed manifest holds are ever read, so lost executors and repeated tasks leave at most unread files.
"""

from __future__ import annotations

import base64
import hashlib
import re
import uuid
import zlib
from collections.abc import Iterator

import pyarrow as pa
import pyarrow.fs
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from goldenrec.llm.common import fresh, skew_lookup, table
from goldenrec.plans.storage import materialise, staging_path

#: Rows of repeated digests up to which they are broadcast; more are joined by a shuffle with hot digests apart.
BROADCAST_DIGESTS = 100_000
#: Inflated bytes after which a writer begins the next archive, and bytes read at a time.
ARCHIVE_BYTES, CHUNK = 256 << 20, 1 << 20
LEVEL = 4
PROFILE = "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"
#: Records are dated alike so that a rerun writes the same bytes.
DATE = "2024-01-01T00:00:00Z"


# -- records ---------------------------------------------------------------------------------------------------------


def digest_of(payload: bytes) -> str:
    return base64.b32encode(hashlib.sha1(payload).digest()).decode()


def _name(page_id: int | None) -> str:
    return f"<urn:x-page:{'none' if page_id is None else page_id}>"


def _page(name: str) -> int | None:
    tail = name.rpartition(":")[2].rstrip(">")
    return None if tail == "none" else int(tail)


def record_bytes(page_id: int | None, url: str | None, payload: bytes, refers_to: int | None = None, revisit: bool = False) -> bytes:
    """A response record with the payload, or a revisit record with the HTTP head alone; both tell the full payload's length and digest."""
    http = b"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: %d\r\n\r\n" % len(payload)
    block = http if revisit else http + payload
    head = ["WARC/1.1", f"WARC-Type: {'revisit' if revisit else 'response'}", f"WARC-Record-ID: {_name(page_id)}", f"WARC-Date: {DATE}"]
    if url is not None:
        head.append("WARC-Target-URI: " + re.sub(r"[\x00-\x20\x7f]", lambda m: f"%{ord(m[0]):02X}", url))
    head += [f"WARC-Payload-Digest: sha1:{digest_of(payload)}"]
    if revisit:
        head += [f"WARC-Refers-To: {_name(refers_to)}", f"WARC-Profile: {PROFILE}"]
    head += ["Content-Type: application/http;msgtype=response", f"Content-Length: {len(block)}"]
    return "\r\n".join(head).encode() + b"\r\n\r\n" + block + b"\r\n\r\n"


def parse_head(head: bytes) -> dict[str, str]:
    lines = head.decode("utf-8", "replace").split("\r\n")
    if not lines[0].startswith("WARC/"):
        raise ValueError(f"not a WARC record: {lines[0][:40]!r}")
    return {k.strip().lower(): v.strip() for k, _, v in (x.partition(":") for x in lines[1:]) if k}


def inflated(chunks: Iterator[bytes]) -> Iterator[bytes]:
    """The contents of a gzip file of one or many members, piece by piece."""
    machine, fed = zlib.decompressobj(31), False
    for chunk in chunks:
        while chunk:
            if machine.eof:
                machine, fed = zlib.decompressobj(31), False
            out, fed = machine.decompress(chunk, 4 * CHUNK), True
            if out:
                yield out
            chunk = machine.unused_data if machine.eof else machine.unconsumed_tail
    while fed and not machine.eof:
        out = machine.decompress(machine.unconsumed_tail, 4 * CHUNK) or machine.flush()
        if not out:
            break
        yield out
    if fed and not machine.eof:
        raise EOFError("the gzip stream ends early")


def records(pieces: Iterator[bytes]) -> Iterator[tuple[dict[str, str], bytes]]:
    """(headers, whole record) of each record in a stream of bytes; memory holds one record and one piece."""
    held, more = bytearray(), True

    def fill(n: int) -> bool:
        nonlocal more
        while len(held) < n and more:
            piece = next(pieces, None)
            if piece is None:
                more = False
            else:
                held.extend(piece)
        return len(held) >= n

    while fill(1):
        looked = 0
        while (end := held.find(b"\r\n\r\n", max(0, looked - 3))) < 0:
            looked = len(held)
            if not fill(looked + 1):
                raise EOFError("a record's head ends early")
        head = parse_head(bytes(held[:end]))
        whole = end + 4 + int(head["content-length"]) + 4
        if not fill(whole):
            raise EOFError("a record's block ends early")
        yield head, bytes(held[:whole])
        del held[:whole]


# -- files -----------------------------------------------------------------------------------------------------------


def _open(uri: str) -> tuple[pyarrow.fs.FileSystem, str]:
    return pyarrow.fs.FileSystem.from_uri(uri)


def _chunks(stream) -> Iterator[bytes]:
    while chunk := stream.read(CHUNK):
        yield chunk


def write_monolith(rows: Iterator[tuple], folder: str, level: int = LEVEL, most: int = ARCHIVE_BYTES) -> Iterator[tuple[str, int]]:
    """Write (page_id, url, payload, refers_to, revisit) rows as archives of one gzip stream each; yields (uri, records)."""
    fs, base = _open(folder)
    fs.create_dir(base, recursive=True)
    out = None
    for row in rows:
        if out is None:
            name = f"{uuid.uuid4().hex}.warc.gz"
            out, zip_, n, size = fs.open_output_stream(f"{base}/{name}", compression=None), zlib.compressobj(level, zlib.DEFLATED, 31), 0, 0
        data = record_bytes(*row)
        out.write(zip_.compress(data))
        n, size = n + 1, size + len(data)
        if size >= most:
            out.write(zip_.flush())
            out.close()
            yield f"{folder}/{name}", n
            out = None
    if out is not None:
        out.write(zip_.flush())
        out.close()
        yield f"{folder}/{name}", n


def normalise_file(uri: str, folder: str, level: int = LEVEL) -> tuple[str, str, int]:
    """Rewrite one archive member by member; returns the new archive, its sidecar index and its number of records."""
    source, path = _open(uri)
    fs, base = _open(folder)
    fs.create_dir(base, recursive=True)
    name = f"{uri.rpartition('/')[2].removesuffix('.warc.gz')}-{uuid.uuid4().hex[:8]}"
    offset = n = 0
    with source.open_input_stream(path, compression=None) as raw, fs.open_output_stream(f"{base}/{name}.warc.gz", compression=None) as out, fs.open_output_stream(f"{base}/{name}.idx", compression=None) as index:
        for head, whole in records(inflated(_chunks(raw))):
            zip_ = zlib.compressobj(level, zlib.DEFLATED, 31)
            member = zip_.compress(whole) + zip_.flush()
            out.write(member)
            index.write(f"{offset}\t{len(member)}\t{head.get('warc-record-id', '-')}\t{head.get('warc-type', '-')}\n".encode())
            offset, n = offset + len(member), n + 1
    return f"{folder}/{name}.warc.gz", f"{folder}/{name}.idx", n


def read_members(archive: str, index: str) -> Iterator[tuple[dict[str, str], bytes]]:
    """(headers, block) of every record, each read by its offset in the sidecar index."""
    fs, path = _open(archive)
    other, index_path = _open(index)
    with other.open_input_stream(index_path, compression=None) as lines, fs.open_input_file(path) as file:
        rest = b""
        for chunk in _chunks(lines):
            *whole, rest = (rest + chunk).split(b"\n")
            for line in whole:
                offset, length, name, _ = line.decode().split("\t")
                data = zlib.decompress(file.read_at(int(length), int(offset)), 31)
                head, _, tail = data.partition(b"\r\n\r\n")
                headers = parse_head(head)
                if headers.get("warc-record-id") != name:
                    raise ValueError(f"{archive}: the index has {name} at {offset}")
                yield headers, tail[: int(headers["content-length"])]


# -- on Spark --------------------------------------------------------------------------------------------------------


def with_revisits(pages: DataFrame, at_least: int = 0, page_id: str = "page_id", html: str = "html") -> DataFrame:
    """``pages`` with ``leader``: the page whose record holds the payload for this row's revisit record, null for responses.

    Of rows with equal payloads of at least ``at_least`` bytes those with the largest id are responses (rows repeated
    under that id too, as no record refers to itself); a null id is below all others; null html is an empty payload.
    """
    key, size, leader, n = fresh(pages.columns, "payload_key", "payload_size", "leader", "n")
    payload = F.coalesce(F.col(html), F.lit("")).cast("binary")
    keyed = pages.withColumns({key: F.sha1(payload), size: F.octet_length(payload)})
    counted = keyed.where(F.col(size) >= at_least).groupBy(key).agg(F.max(page_id).alias(leader), F.count(F.lit(1)).alias(n)).where(F.col(n) > 1).drop(n)
    repeated = materialise(counted, "warc-digests")
    if repeated.count() <= BROADCAST_DIGESTS:
        joined = keyed.join(F.broadcast(repeated), key, "left")
    else:
        joined = skew_lookup(keyed, repeated, key)
    other = F.when(~F.col(leader).eqNullSafe(F.col(page_id)) & F.col(leader).isNotNull() & (F.col(size) >= at_least), F.col(leader))
    return joined.withColumn(leader, other).select(*pages.columns, leader)


def write_archives(pages: DataFrame, folder: str, page_id: str = "page_id", url: str = "url", html: str = "html", at_least: int = 0, level: int = LEVEL) -> DataFrame:
    """Write pages as monolithic archives under ``folder``; returns the committed manifest (archive, records).

    Null payloads are empty; rows repeated under one id are a record each; an empty table gives an empty manifest; columns
    other than the three named aren't read.
    """
    leader = fresh(pages.columns, "leader")[0]
    rows = with_revisits(pages, at_least, page_id, html).select(F.col(page_id).cast("long").alias("a"), F.col(url).alias("b"), F.coalesce(F.col(html), F.lit("")).cast("binary").alias("c"), F.col(leader).cast("long").alias("d"))

    def write(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own = ((*(v.as_py() for v in row), row[3].is_valid) for b in batches for row in zip(*b.columns, strict=True))
        for archive, n in write_monolith(own, folder, level):
            yield pa.RecordBatch.from_pydict({"archive": [archive], "records": [n]})

    return materialise(rows.mapInArrow(write, "archive string, records long"), "warc-manifest")


def normalise_archives(manifest: DataFrame, folder: str, level: int = LEVEL) -> DataFrame:
    """Normalise the archives of a manifest; returns the committed manifest (archive, index, records). Records in equal those
    out, repeated ids too; an empty manifest gives an empty one."""

    def rewrite(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for archive in b.column(0).to_pylist():
                a, i, n = normalise_file(archive, folder, level)
                yield pa.RecordBatch.from_pydict({"archive": [a], "index": [i], "records": [n]})

    return materialise(_spread(manifest.select("archive")).mapInArrow(rewrite, "archive string, index string, records long"), "warc-normal")


def _spread(manifest: DataFrame) -> DataFrame:
    """A manifest is a small file; its archives are the work, so each gets a task as far as the session's partitions reach."""
    return manifest.repartition(int(manifest.sparkSession.conf.get("spark.sql.shuffle.partitions")))


def read_archives(manifest: DataFrame, keep_payload: bool = False) -> DataFrame:
    """A row a record of normalised archives: page_id, url, payload_bytes, payload_digest, record_type, refers_to (and payload).

    Response payloads are held against their length and digest; a mismatch fails the read.
    """

    def read(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for archive, index in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), strict=True):
                rows: list[tuple] = []
                for head, block in read_members(archive, index):
                    http, _, payload = block.partition(b"\r\n\r\n")
                    size = int(re.search(rb"(?i)content-length: *(\d+)", http)[1])
                    digest, kind = head["warc-payload-digest"].removeprefix("sha1:"), head["warc-type"]
                    if kind == "response" and (len(payload) != size or digest_of(payload) != digest):
                        raise ValueError(f"{archive}: payload of {head['warc-record-id']} differs from its digest")
                    refers = _page(head["warc-refers-to"]) if kind == "revisit" else None
                    rows.append((_page(head["warc-record-id"]), head.get("warc-target-uri"), size, digest, kind, refers, *([payload if kind == "response" else None] if keep_payload else [])))
                    if len(rows) >= 2000 or keep_payload and len(rows) >= 100:
                        yield _batch(rows, keep_payload)
                        rows = []
                if rows:
                    yield _batch(rows, keep_payload)

    fields = "page_id long, url string, payload_bytes long, payload_digest string, record_type string, refers_to long" + (", payload binary" if keep_payload else "")
    return _spread(manifest.select("archive", "index")).mapInArrow(read, fields)


def _batch(rows: list[tuple], keep_payload: bool) -> pa.RecordBatch:
    kinds = [pa.int64(), pa.string(), pa.int64(), pa.string(), pa.string(), pa.int64()] + [pa.binary()] * keep_payload
    names = ["page_id", "url", "payload_bytes", "payload_digest", "record_type", "refers_to", "payload"]
    return pa.RecordBatch.from_arrays([pa.array(c, type=k) for c, k in zip(zip(*rows, strict=True), kinds, strict=True)], names[: len(kinds)])


def remove(spark: SparkSession, folder: str) -> None:
    path = spark._jvm.org.apache.hadoop.fs.Path(folder)
    path.getFileSystem(spark._jsc.hadoopConfiguration()).delete(path, True)


def op5_warc(spark: SparkSession, sf_dir: str) -> DataFrame:
    base = staging_path(spark, "warc")
    written = write_archives(table(spark, sf_dir, "pages"), f"{base}/monolithic")
    normal = normalise_archives(written, f"{base}/normal")
    remove(spark, f"{base}/monolithic")
    return read_archives(normal).select("page_id", "payload_bytes", "payload_digest", "record_type", "refers_to")


QUERIES = {"op5_warc": op5_warc}
#: Digests in base 32: eight groups of five hex digits give four characters each.
ORACLE = """
WITH p AS (SELECT page_id, encode(coalesce(html, '')) AS payload FROM pages), d AS (SELECT page_id, octet_length(payload) AS n, sha1(payload) AS h, max(page_id) OVER (PARTITION BY payload) AS leader FROM p),
k AS (SELECT *, list_transform(range(0, 8), lambda g: CAST('0x' || substr(h, CAST(5 * g + 1 AS INTEGER), 5) AS BIGINT)) AS g FROM d)
SELECT page_id, CAST(n AS BIGINT) AS payload_bytes, array_to_string(list_transform(range(0, 32), lambda i: substr('ABCDEFGHIJKLMNOPQRSTUVWXYZ234567', CAST((g[CAST(i // 4 + 1 AS INTEGER)] >> CAST(15 - 5 * (i % 4) AS INTEGER)) & 31 AS INTEGER) + 1, 1)), '') AS payload_digest,
  CASE WHEN page_id = leader THEN 'response' ELSE 'revisit' END AS record_type, CASE WHEN page_id <> leader THEN leader END AS refers_to FROM k
"""

ORACLES = {"op5_warc": ORACLE}
