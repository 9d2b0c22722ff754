"""WARC archives: writing with segmented records and revisits, reading with reassembly.

A response whose HTTP block is longer than a segment is written as a first record and continuation
records. The reader decodes whole records where it meets them; only segments are shuffled, grouped
by the identifier of their origin, put in order by number, and held against the stated total length
before the chunked transfer framing is taken off.
"""

from __future__ import annotations

import gzip
import hashlib
import zlib
from collections.abc import Iterator
from urllib.parse import quote

import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from relsky.llm.common import SharedFiles, saved, scratch, table

SEGMENT, CHUNK, FILE_BYTES = 16 << 10, 4 << 10, 64 << 20
SLICE = 16 << 10  # compressed bytes looked at at a time
LEAST = 100  # shorter payloads are never revisits
SALTS = 8
PAGE = "Page-Id"  # an extension field
DATE = "2024-01-01T00:00:00Z"


def chunked(payload: bytes, size: int = CHUNK) -> bytes:
    parts = [b"%x\r\n%b\r\n" % (len(p), p) for p in (payload[i : i + size] for i in range(0, len(payload), size))]
    return b"".join(parts) + b"0\r\n\r\n"


def dechunked(body: bytes) -> bytes:
    """Body without chunk sizes, extensions and trailers; raises ValueError if it is cut short."""
    out, at = [], 0
    while True:
        end = body.index(b"\r\n", at)
        size = int(body[at:end].split(b";", 1)[0], 16)
        if size == 0:
            return b"".join(out)
        part = body[end + 2 : end + 2 + size]
        if len(part) < size or body[end + 2 + size : end + 4 + size] != b"\r\n":
            raise ValueError("a chunk is cut short")
        out.append(part)
        at = end + 4 + size


def http_payload(block: bytes) -> bytes:
    head, _, body = block.partition(b"\r\n\r\n")
    lines = [x.partition(b":") for x in head.split(b"\r\n")[1:]]
    fields = {k.strip().lower(): v.strip().lower() for k, _, v in lines}
    return dechunked(body) if fields.get(b"transfer-encoding") == b"chunked" else body


def record(fields: dict, block: bytes) -> bytes:
    """One record as a gzip member of its own."""
    fields = {"WARC-Date": DATE, **fields, "Content-Length": len(block)}
    head = "WARC/1.1\r\n" + "".join(f"{k}: {v}\r\n" for k, v in fields.items() if v is not None)
    return gzip.compress(head.encode("utf-8", "replace") + b"\r\n" + block + b"\r\n\r\n", 4, mtime=0)


def _members(data: bytes) -> Iterator[bytes]:
    """The gzip members of a file, unpacked, and what is not compressed as it is. The cursor moves in slices of ``SLICE``
    bytes, so the work grows with the file's size and not with its square."""
    view, at = memoryview(data), 0
    while at < len(view):
        if view[at : at + 2] != b"\x1f\x8b":
            yield bytes(view[at:])
            return
        member, parts = zlib.decompressobj(31), []
        while not member.eof:
            if at >= len(view):
                raise ValueError("a record is cut short")
            piece = view[at : at + SLICE]
            parts.append(member.decompress(piece))
            at += len(piece) - len(member.unused_data)
        yield b"".join(parts)


def records(data: bytes) -> Iterator[tuple[dict, bytes]]:
    """(fields with lower-case names, block) of all records of a file, compressed per record or not."""
    for text in _members(data):
        at = 0
        while at < len(text):
            end = text.index(b"\r\n\r\n", at)
            lines = [x.partition(":") for x in text[at:end].decode("utf-8", "replace").split("\r\n")[1:]]
            fields = {k.strip().lower(): v.strip() for k, _, v in lines}
            size = int(fields["content-length"])
            block = text[end + 4 : end + 4 + size]
            if len(block) < size:
                raise ValueError("a record is cut short")
            yield fields, block
            at = end + 8 + size


def page_records(page_id, url, html: str, digest: str, refers_to, name: str, segment: int) -> Iterator[bytes]:
    """All records of one page; ``name`` is unique to the row."""
    page = "none" if page_id is None else page_id
    ident = f"<urn:page:{page}:{name}>"
    fields = {
        "WARC-Record-ID": ident, "WARC-Target-URI": None if url is None else quote(url, safe=":/?#[]@!$&'()*+,;=%~"),
        "WARC-Payload-Digest": f"sha256:{digest}", PAGE: page_id, "Content-Type": "application/http;msgtype=response",
    }
    head = b"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\n"
    if refers_to is not None:
        more = {"WARC-Type": "revisit", "WARC-Profile": "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"}
        yield record(more | fields | {"WARC-Refers-To": f"<urn:page:{refers_to}>"}, head + b"\r\n")
        return
    block = head + b"Transfer-Encoding: chunked\r\n\r\n" + chunked(html.encode("utf-8", "surrogatepass"))
    if len(block) <= segment:
        yield record({"WARC-Type": "response"} | fields, block)
        return
    parts = [block[i : i + segment] for i in range(0, len(block), segment)]
    yield record({"WARC-Type": "response", "WARC-Segment-Number": 1} | fields, parts[0])
    for i, part in enumerate(parts[1:], 2):
        total = len(block) if i == len(parts) else None
        more = {"WARC-Type": "continuation", "WARC-Record-ID": f"<urn:page:{page}:{name}:{i}>", "WARC-Segment-Origin-ID": ident}
        yield record(more | {"WARC-Segment-Number": i, "WARC-Segment-Total-Length": total}, part)


def _salted(rows: DataFrame) -> DataFrame:
    """Rows dealt over the salts of their key, so that a payload that a third of all pages share is no one task's work."""
    return rows.withColumn("salt", F.pmod(F.xxhash64("page_id"), F.lit(SALTS)).cast("int"))


def _every_salt(rows: DataFrame) -> DataFrame:
    return rows.withColumn("salt", F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1))))


def with_revisits(pages: DataFrame, least: int = LEAST) -> DataFrame:
    """``(page_id, url, html, digest, refers_to)``: of equal payloads of at least ``least`` bytes, rows other
    than those with the smallest page_id refer to it."""
    rows = pages.select(F.col("page_id").cast("long").alias("page_id"), "url", F.coalesce("html", F.lit("")).alias("html"))
    rows = rows.withColumn("digest", F.sha2("html", 256))
    first = (
        rows.select("page_id", "digest", F.octet_length("html").alias("n"))
        .filter(F.col("n") >= least).groupBy("digest", "n").agg(F.min("page_id").alias("first"), F.count("*").alias("many"))
        .filter("many > 1").select("digest", "first")
    )
    other = F.when(F.col("page_id").isNull() | (F.col("page_id") > F.col("first")), F.col("first"))
    met = _salted(rows).join(_every_salt(first), ["digest", "salt"], "left")
    return met.select("page_id", "url", "html", "digest", other.alias("refers_to"))


def write_archives(pages: DataFrame, path: str, segment: int = SEGMENT, file_bytes: int = FILE_BYTES) -> DataFrame:
    """Write ``pages(page_id, url, html)`` as .warc.gz files below ``path``; returns their manifest ``(file)``.

    A null html is an empty payload. A null page_id is written without the page field and is a revisit whenever a page with
    an id has its payload. Rows that repeat an id are written one by one; of rows with equal payloads each that carries the
    smallest id is a response. A page of any length is cut into segments. Other columns are not written. A file appears only when whole, under a name
    of its task's own, so a task that runs again leaves the same files. An empty table writes no file.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        files, part, number, held, size, row = SharedFiles(path), TaskContext.get().partitionId(), 0, [], 0, 0

        def flush() -> pa.RecordBatch:
            name = f"part-{part:06d}-{number:04d}.warc.gz"
            info = record({"WARC-Type": "warcinfo", "WARC-Record-ID": f"<urn:file:{name}>", "Content-Type": "application/warc-fields"}, b"format: WARC File Format 1.1\r\n")
            files.write(name, [info, *held])
            return pa.RecordBatch.from_pydict({"file": [name]})

        for b in batches:
            for page in zip(*(b.column(c).to_pylist() for c in ("page_id", "url", "html", "digest", "refers_to")), strict=True):
                for r in page_records(*page, f"{part}-{row}", segment):
                    held.append(r)
                    size += len(r)
                row += 1
                if size >= file_bytes:
                    yield flush()
                    number, held, size = number + 1, [], 0
        if held:
            yield flush()

    return saved(with_revisits(pages).mapInArrow(run, "file string"), "archives")


_PARTS = "page_id long, kind string, refers_to long, digest string, bytes long, origin string, number int, total long, block binary"


def read_archives(manifest: DataFrame, path: str) -> DataFrame:
    """Per page record of the archives: ``(page_id, payload_bytes, payload_digest, record_type, refers_to)``.

    The digest of a response is computed from its payload and must equal the stated one. A revisit gets its length from the
    response of the page it refers to that has its digest (a page id may have several payloads); none raises an error. Segments that are missing, repeated with
    other lengths, or do not add up to the total raise an error.
    """
    schema = pa.schema([("page_id", pa.int64()), ("kind", pa.string()), ("refers_to", pa.int64()), ("digest", pa.string()), ("bytes", pa.int64()), ("origin", pa.string()), ("number", pa.int32()), ("total", pa.int64()), ("block", pa.binary())])

    def digest_of(block: bytes, stated: str) -> tuple[str, int]:
        payload = http_payload(block)
        digest = hashlib.sha256(payload).hexdigest()
        if stated != digest:
            raise ValueError("a payload differs from its digest")
        return digest, len(payload)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        files = SharedFiles(path)
        for b in batches:
            for name in b.column("file").to_pylist():
                rows, size = [], 0
                for f, block in records(files.read(name)):
                    kind, page = f["warc-type"], f.get(PAGE.lower())
                    number, stated = f.get("warc-segment-number"), f.get("warc-payload-digest", "").removeprefix("sha256:")
                    row = dict.fromkeys(schema.names) | {"page_id": None if page is None else int(page), "kind": kind}
                    if kind == "continuation" or number is not None:
                        total = f.get("warc-segment-total-length")
                        row |= {"origin": f.get("warc-segment-origin-id", f["warc-record-id"]), "number": int(number), "total": None if total is None else int(total), "block": block, "digest": stated}
                    elif kind == "response":
                        row["digest"], row["bytes"] = digest_of(block, stated)
                    elif kind == "revisit":
                        row |= {"digest": stated, "refers_to": int(f["warc-refers-to"].removeprefix("<urn:page:").rstrip(">"))}
                    else:
                        continue
                    rows.append(row)
                    size += len(row["block"] or b"")
                    if size > 4 << 20 or len(rows) >= 5000:
                        yield pa.RecordBatch.from_pylist(rows, schema=schema)
                        rows, size = [], 0
                yield pa.RecordBatch.from_pylist(rows, schema=schema)

    def joined(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            found = []
            for page, parts in zip(b.column("page_id").to_pylist(), b.column("parts").to_pylist(), strict=True):
                if [p["number"] for p in parts] != list(range(1, len(parts) + 1)):
                    raise ValueError("segments are missing")
                block = b"".join(p["block"] for p in parts)
                if len(block) != parts[-1]["total"]:
                    raise ValueError("segments do not add up to the total length")
                found.append((page, *digest_of(block, parts[0]["digest"])))
            yield pa.RecordBatch.from_pydict({"page_id": pa.array([x[0] for x in found], pa.int64()), "digest": pa.array([x[1] for x in found], pa.string()), "bytes": pa.array([x[2] for x in found], pa.int64())})

    parts = max(1, int(manifest.sparkSession.conf.get("spark.sql.shuffle.partitions")))
    read = saved(manifest.repartition(parts, "file").mapInArrow(run, _PARTS), "records")
    segments = read.filter("origin is not null").groupBy("origin").agg(
        F.max("page_id").alias("page_id"), F.sort_array(F.collect_list(F.struct("number", "total", "digest", "block"))).alias("parts")
    )
    whole = read.filter("origin is null and kind = 'response'").select("page_id", "digest", "bytes").union(
        segments.select("page_id", "parts").mapInArrow(joined, "page_id long, digest string, bytes long").select("page_id", "digest", "bytes")
    )
    whole = saved(whole, "payloads")
    asked = read.filter("kind = 'revisit'").select("page_id", "refers_to", "digest")
    some = asked.select("refers_to", "digest").distinct()
    source = whole.select(F.col("page_id").alias("refers_to"), "digest", "bytes").groupBy("refers_to", "digest").agg(F.first("bytes").alias("bytes"))
    source = _every_salt(source.join(some, ["refers_to", "digest"], "left_semi"))
    again = _salted(asked).join(source, ["refers_to", "digest", "salt"], "left")
    again = again.withColumn("bytes", F.coalesce("bytes", F.raise_error(F.lit("a revisit refers to no response with its payload")).cast("long")))
    return whole.select("page_id", F.col("bytes").alias("payload_bytes"), F.col("digest").alias("payload_digest"), F.lit("response").alias("record_type"), F.lit(None).cast("long").alias("refers_to")).union(
        again.select("page_id", "bytes", "digest", F.lit("revisit"), "refers_to")
    )


def op5_warc(spark, sf_dir) -> DataFrame:
    """``pages`` written as archives and read back: one row per page, with its payload's length and digest, response or
    revisit, and the page it refers to. Nulls, repeats, long pages and the empty table as in the two functions above."""
    path = scratch(spark, "warc")
    return read_archives(write_archives(table(spark, sf_dir, "pages"), path), path)


OP5_SQL = """
WITH p AS (SELECT page_id, encode(coalesce(html, '')) AS payload FROM pages),
f AS (SELECT page_id, octet_length(payload) AS n, sha256(payload) AS digest, min(page_id) OVER (PARTITION BY payload) AS first FROM p)
SELECT page_id, n AS payload_bytes, digest AS payload_digest,
       CASE WHEN n >= 100 AND page_id > first THEN 'revisit' ELSE 'response' END AS record_type,
       CASE WHEN n >= 100 AND page_id > first THEN first END AS refers_to
FROM f
"""
