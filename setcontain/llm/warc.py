"""WARC archives: whole-file gzip writing, normalising to one member per record, reading back by index.

1. :func:`decided` tells which of the rows with equal payloads is the response and which revisit it, by SHA-1 digests.
2. :func:`write_archives` writes a response record (HTTP head and payload) or a revisit record (HTTP head only, with digest and reference) for each row with
   Spark's text sink: each part file is one gzip stream over many records, as crawlers without record compression leave it.
3. :func:`normalise` inflates each such stream once, from the file handle piece by piece, writes every record as a gzip member of its own into a new archive and
   beside it a sidecar index (JSON lines: offset, length, record id, type, page id).  Files are written under a
   temporary name and renamed, so a repeated task leaves one whole file.
4. :func:`read_archives` follows the sidecar, inflates single members at their offsets and takes every column from what the record says; payloads are held against their digests.

Memory holds one record, and per archive its index; an archive itself may have any size.

Defined results: null html is an empty payload; null url is written as an empty target; null page_id is kept as null and may revisit others but is
never the response while a page with an id has the payload; repeated rows are records of their own (equal page_id: all are the response), equal
in all columns they share a record id; empty table, no archives, no rows; other columns are ignored.
"""

from __future__ import annotations

import base64
import hashlib
import io
import json
import os
import uuid
import zlib
from collections.abc import Iterator

import pyarrow as pa
import pyarrow.fs as pafs
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import batch, checked_broadcast, hot_split_join, staged, staged_path, table

END = b"\r\n\r\n"
# The signs of base 32, and the profile of revisits by digest.
ALPHABET = "ABCDEFGHIJKLMNOPQRSTUVWXYZ234567"
PROFILE = "http://netpreserve.org/warc/1.0/revisit/identical-payload-digest"
#: Rows of digests that may be broadcast: 60 bytes each.
BROADCAST_ROWS = 300_000
#: Records in one archive file at most, so that an archive stays a modest piece of work.
RECORDS_PER_ARCHIVE = 5_000


def decided(pages: DataFrame, min_bytes: int = 0) -> DataFrame:
    """page_id, url, html, digest (hexadecimal) and response (page_id of the response that a row revisits, else null)."""
    rows = pages.select("page_id", "url", F.coalesce("html", F.lit("")).alias("html")).withColumn("digest", F.sha1(F.encode("html", "UTF-8")))
    large = rows.where(F.octet_length("html") >= min_bytes)
    first = large.groupBy(F.col("digest").alias("r_digest")).agg(F.max("page_id").alias("r_page"), F.count("*").alias("r_n")).where("r_n > 1")
    first = staged(first, "warc-first")
    # Payloads that occur once stay where they are; few digests are hot, and those are broadcast to the rows.
    once = large.join(checked_broadcast(first.select("r_digest"), BROADCAST_ROWS), F.col("digest") == F.col("r_digest"), "left_anti").withColumn("r_page", F.lit(None).cast("long"))
    again = hot_split_join(large, first, [("digest", "r_digest")], "r_n", pages.count())
    small = rows.where(F.octet_length("html") < min_bytes).withColumn("r_page", F.lit(None).cast("long"))
    names = ["page_id", "url", "html", "digest"]
    out = once.select(*names, "r_page").unionByName(again.select(*names, "r_page")).unionByName(small.select(*names, "r_page"))
    return out.select(*names, F.when(~F.col("page_id").eqNullSafe(F.col("r_page")), F.col("r_page")).alias("response"))


def _base32(hexed: str) -> str:
    """SQL of the base 32 form of a SHA-1 in hexadecimal: each five digits are four signs."""
    number = f"cast(conv(substring({hexed}, 5 * k + 1, 5), 16, 10) as int)"
    signs = ", ".join(f"substring('{ALPHABET}', (shiftright(n, {at}) & 31) + 1, 1)" for at in (15, 10, 5, 0))
    return f"array_join(transform(transform(sequence(0, 7), k -> {number}), n -> concat({signs})), '')"


def _record_id(page, digest):
    """urn:uuid of a page and payload, so that a revisit can name its response."""
    name = F.md5(F.concat_ws(":", F.coalesce(page.cast("string"), F.lit("")), digest))
    return F.concat(F.lit("<urn:uuid:"), F.regexp_replace(name, "^(.{8})(.{4})(.{4})(.{4})", "$1-$2-$3-$4-"), F.lit(">"))


def write_archives(pages: DataFrame, folder: str, min_bytes: int = 0) -> None:
    """A response or revisit record for each page; every part file is a single gzip stream."""
    crlf = "\r\n"
    line = lambda name, value: F.concat(F.lit(f"{name}: "), value, F.lit(crlf))
    revisit = F.col("response").isNotNull()
    http = F.concat(F.lit(f"HTTP/1.1 200 OK{crlf}Content-Type: text/html; charset=utf-8{crlf}Content-Length: "), F.octet_length("html").cast("string"), F.lit(crlf + crlf))
    body = F.when(revisit, F.lit("")).otherwise(F.col("html"))
    page = F.col("page_id")
    head = F.concat(
        F.lit(f"WARC/1.0{crlf}"), line("WARC-Type", F.when(revisit, "revisit").otherwise("response")),
        line("WARC-Record-ID", _record_id(page, F.col("digest"))), line("WARC-Date", F.lit("2024-01-01T00:00:00Z")),
        line("WARC-Target-URI", F.regexp_replace(F.coalesce("url", F.lit("")), r"[\r\n]", " ")),
        line("X-Page-ID", F.coalesce(page.cast("string"), F.lit(""))), line("WARC-Payload-Digest", F.concat(F.lit("sha1:"), F.expr(_base32("digest")))),
        F.when(revisit, F.concat(
            line("WARC-Profile", F.lit(PROFILE)), line("WARC-Refers-To", _record_id(F.col("response"), F.col("digest"))), line("X-Refers-To-Page-ID", F.col("response").cast("string")),
        )).otherwise(F.lit("")),
        line("Content-Type", F.lit("application/http; msgtype=response")), line("Content-Length", (F.octet_length(http) + F.octet_length(body)).cast("string")), F.lit(crlf),
    )
    records_ = decided(pages, min_bytes).select(F.concat(head, http, body).alias("value"))
    records_.write.option("lineSep", "\r\n\r\n").option("compression", "gzip").option("maxRecordsPerFile", RECORDS_PER_ARCHIVE).text(folder)


def inflate(source, piece: int = 1 << 16) -> Iterator[bytes]:
    """Bytes of a gzip file of one or many members, read from a file-like source in pieces."""
    data = source.read(piece)
    while data:
        d = zlib.decompressobj(31)
        while not d.eof:
            if not data:
                raise ValueError("the gzip stream ends too early")
            out = d.decompress(data)
            data = d.unused_data or source.read(piece)
            if out:
                yield out


def records(pieces: Iterator[bytes]) -> Iterator[tuple[dict[str, str], bytes, bytes]]:
    """Header fields (lower case), header block and content of each record of an inflated stream."""
    buffer = bytearray()

    def need(n: int) -> bool:
        while len(buffer) < n:
            more = next(pieces, None)
            if more is None:
                return False
            buffer.extend(more)
        return True

    while need(1):
        at = -1
        while (at := buffer.find(END, max(0, at))) < 0:
            seen = len(buffer)
            if not need(seen + 1):
                raise ValueError("a record without an end of its header")
            at = seen - 3
        head = bytes(buffer[: at + 4])
        fields = _fields(head)
        size = int(fields["content-length"])
        if not need(at + 4 + size + 4):
            raise ValueError("a record is cut off")
        content = bytes(buffer[at + 4 : at + 4 + size])
        if buffer[at + 4 + size : at + 8 + size] != END:
            raise ValueError("a record does not end where its length says")
        del buffer[: at + 8 + size]
        yield fields, head, content


def _fields(head: bytes) -> dict[str, str]:
    return {k.strip().lower(): v.strip() for k, _, v in (x.partition(":") for x in head.decode("utf-8", "replace").split("\r\n")[1:] if x)}


def _put(fs: pafs.FileSystem, path: str, write) -> None:
    """Write under a temporary name, then rename: a task that runs again replaces the file as a whole."""
    temp = f"{path}.{uuid.uuid4().hex}.tmp"
    with fs.open_output_stream(temp, compression=None) as out:
        write(out)
    fs.move(temp, path)


def normalise(spark: SparkSession, folder: str, out: str) -> DataFrame:
    """Rewrite every archive in ``folder``; archive, sidecar, n_records, n_bytes of the new ones."""
    fs, root = pafs.FileSystem.from_uri(out)
    fs.create_dir(root, recursive=True)
    schema = pa.schema([("archive", pa.string()), ("sidecar", pa.string()), ("n_records", pa.int64()), ("n_bytes", pa.int64())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        fs, root = pafs.FileSystem.from_uri(out)
        source, origin = pafs.FileSystem.from_uri(folder)
        for b in batches:
            for path in b.column(0).to_pylist():
                base = os.path.basename(path)
                name = base.split(".")[0]
                archive, sidecar, index = f"{root}/{name}.warc.gz", f"{root}/{name}.jsonl", []

                def members(sink, base=base, index=index):
                    offset = 0
                    with source.open_input_stream(f"{origin}/{base}", compression=None) as stream:
                        for fields, head, content in records(inflate(stream)):
                            z = zlib.compressobj(6, zlib.DEFLATED, 31)
                            member = z.compress(head) + z.compress(content) + z.compress(END) + z.flush()
                            sink.write(member)
                            index.append({"offset": offset, "length": len(member), "record_id": fields.get("warc-record-id"), "type": fields.get("warc-type"), "page_id": fields.get("x-page-id") or None})
                            offset += len(member)

                _put(fs, archive, members)
                _put(fs, sidecar, lambda sink, index=index: sink.write("".join(json.dumps(x) + "\n" for x in index).encode()))
                size = index[-1]["offset"] + index[-1]["length"] if index else 0
                yield batch(schema, [archive], [sidecar], [len(index)], [size])

    # Only names are read here; each task opens its files itself.
    files = spark.read.format("binaryFile").option("pathGlobFilter", "*.gz").load(folder).select("path")
    return files.mapInArrow(run, "archive string, sidecar string, n_records long, n_bytes long")


_FOUND = "page_id long, payload_bytes long, payload_digest string, record_type string, refers_to long"


def read_archives(archives: DataFrame, out: str) -> DataFrame:
    """page_id, payload_bytes, payload_digest, record_type, refers_to of every member, found through the sidecars.

    A revisit's length and digest are those that its HTTP and record heads state.  Raises where a payload's digest isn't the one in its header.
    """
    schema = pa.schema([(n, pa.string() if t == "string" else pa.int64()) for n, t in (x.split() for x in _FOUND.split(", "))])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        fs, _ = pafs.FileSystem.from_uri(out)
        for b in batches:
            for archive, sidecar in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), strict=True):
                with fs.open_input_stream(sidecar, compression=None) as f:
                    index = [json.loads(x) for x in f.read().splitlines()]
                rows = []
                with fs.open_input_file(archive) as f:
                    for entry in index:
                        f.seek(entry["offset"])
                        fields, _, content = next(records(inflate(io.BytesIO(f.read(entry["length"])))))
                        cut = content.index(END) + 4
                        payload, digest = content[cut:], fields["warc-payload-digest"].removeprefix("sha1:")
                        size = int(_fields(content[:cut])["content-length"])
                        if fields["warc-type"] == "response" and (len(payload) != size or base64.b32encode(hashlib.sha1(payload).digest()).decode() != digest):
                            raise ValueError(f"payload of {fields['warc-record-id']} differs from its digest")
                        page, to = fields["x-page-id"], fields.get("x-refers-to-page-id")
                        rows.append((int(page) if page else None, size, digest, fields["warc-type"], int(to) if to else None))
                if rows:
                    yield batch(schema, *map(list, zip(*rows, strict=True)))

    return archives.select("archive", "sidecar").mapInArrow(run, _FOUND)


def round_trip(pages: DataFrame, min_bytes: int = 0) -> DataFrame:
    """Write, normalise and read back ``pages`` (page_id, url, html); one row per page."""
    spark = pages.sparkSession
    raw, out = staged_path(spark, "warc-raw"), staged_path(spark, "warc")
    write_archives(pages.select("page_id", "url", "html"), raw, min_bytes)
    archives = staged(normalise(spark, raw, out), "warc-list")
    return staged(read_archives(archives.repartition(max(1, archives.count())), out), "warc-read")


def op3_warc(spark, sf_dir: str) -> DataFrame:
    return round_trip(table(spark, sf_dir, "pages"))


#: Base 32 of a SHA-1: DuckDB has no such function, so five bits at a time by position in the hexadecimal digest.
OP3_SQL = r"""
WITH d AS (
  SELECT page_id, CAST(strlen(coalesce(html, '')) AS BIGINT) AS payload_bytes, sha1(coalesce(html, '')) AS hex FROM pages),
g AS (
  SELECT page_id, payload_bytes, hex,
    list_transform(range(8), lambda k: CAST(('0x' || substr(hex, CAST(5 * k + 1 AS INT), 5)) AS BIGINT)) AS words FROM d),
e AS (
  SELECT page_id, payload_bytes, hex,
    array_to_string(list_transform(range(32), lambda i: substr('ABCDEFGHIJKLMNOPQRSTUVWXYZ234567',
      CAST(1 + ((words[CAST(i // 4 + 1 AS INT)] >> CAST(15 - 5 * (i % 4) AS INT)) & 31) AS INT), 1)), '') AS payload_digest FROM g),
w AS (SELECT hex, max(page_id) AS top FROM d GROUP BY hex)
SELECT e.page_id, payload_bytes, payload_digest,
  CASE WHEN e.page_id = top THEN 'response' ELSE 'revisit' END AS record_type,
  CASE WHEN e.page_id = top THEN NULL ELSE top END AS refers_to
FROM e JOIN w USING (hex)
"""
