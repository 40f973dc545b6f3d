"""Legacy web archives (ARC, versions 1 and 2) to WARC, and back to rows.

The converter reads an archive's version block, whose last line names the
fields of the header lines that follow, then cuts every record by its declared
length. It writes a WARC record for each: identifier, timestamp, type and
digests are synthesised from the old record. Records whose payload was seen
before (corpus-wide, smallest page id first) become revisits.

Defined cases: a null or empty page is an empty payload; a null url gets a
``urn:page:`` target; a null page id sorts behind all others and is written
as no id; rows that repeat a page's id and payload all stand as responses if
theirs is the smallest id; an empty table writes no record; blanks and control
characters in urls are percent-encoded; extra columns are ignored; a very long
page is one record, held whole by the tasks that write and read it.
"""

from __future__ import annotations

import base64
import hashlib
import re
import uuid
import zlib
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from progression.llm.shared import fresh_path, map_arrow, table

#: Fixed values of the two formats.
V1_FIELDS = b"URL IP-address Archive-date Content-type Archive-length"
V2_FIELDS = b"URL IP-address Archive-date Content-type Result-code Checksum Location Offset Filename Archive-length"
REVISIT_PROFILE = "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"
WARC_VERSION = b"WARC/1.1"
_NAMESPACE = uuid.UUID("6ba7b811-9dad-11d1-80b4-00c04fd430c8")
ARCHIVE_BYTES = 4 << 20
#: Records of a WARC file, after which the next is begun (about a gigabyte of pages of 50 kB).
FILE_RECORDS = 20_000
#: Bytes of a compressed file that are inflated at a time.
INFLATE_BYTES = 1 << 16
ARCHIVE_DATE = "20240101000000"


def digest(raw: bytes) -> str:
    """Bare upper-case base32 SHA-1."""
    return base64.b32encode(hashlib.sha1(raw).digest()).decode()


def _target(url: str | None, page_id: int | None) -> str:
    return re.sub(r"[\x00-\x20\x7f]", lambda m: f"%{ord(m[0]):02X}", url) if url else f"urn:page:{'' if page_id is None else page_id}"


def arc_archive(pages: list[tuple[int | None, str | None, bytes]], name: str, version: int, date: str = ARCHIVE_DATE) -> bytes:
    """An uncompressed ARC archive of HTTP responses; the page id travels in a response header."""
    fields = V1_FIELDS if version == 1 else V2_FIELDS
    about = b"%d 0 legacy\n%s\n\n" % (version, fields)
    line = lambda url, kind, size: " ".join(
        [url, "0.0.0.0", date, kind, str(size)] if version == 1 else [url, "0.0.0.0", date, kind, "200", "-", "-", "0", name, str(size)]
    ).encode()
    out = [line(f"filedesc://{name}", "text/plain", len(about)), b"\n", about, b"\n"]
    for page_id, url, payload in pages:
        known = b"" if page_id is None else b"X-Page-Id: %d\r\n" % page_id
        block = b"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\n%sContent-Length: %d\r\n\r\n" % (known, len(payload))
        out += [line(_target(url, page_id), "text/html", len(block) + len(payload)), b"\n", block, payload, b"\n"]
    return b"".join(out)


def arc_records(raw: bytes) -> Iterator[dict]:
    """Records of an ARC archive: the fields that its version block names, and ``block``."""
    at, fields = 0, None
    while at < len(raw):
        if raw[at : at + 1] in (b"\n", b"\r"):
            at += 1
            continue
        end = raw.index(b"\n", at)
        parts = raw[at:end].rstrip(b"\r").decode("utf-8", "replace").split(" ")
        size = int(parts[-1])
        block = raw[end + 1 : end + 1 + size]
        if len(block) != size:
            raise ValueError("archive ends inside a record")
        at = end + 1 + size
        if fields is None:
            lines = block.splitlines()
            fields = lines[1].decode().split(" ")
            if int(lines[0].split()[0]) not in (1, 2) or len(parts) not in (len(fields), 5):
                raise ValueError("unknown archive version")
            fields_here = V1_FIELDS.decode().split(" ") if len(parts) == 5 else fields
            yield dict(zip(fields_here, parts, strict=True)) | {"block": block, "about": True}
        else:
            yield dict(zip(fields, parts, strict=True)) | {"block": block, "about": False}


def http_parts(block: bytes) -> tuple[bytes, bytes, dict[str, str]]:
    """Headers (with the blank line), payload and header values of an HTTP response; a plain block is all payload."""
    if not block.startswith(b"HTTP/"):
        return b"", block, {}
    cut = block.find(b"\r\n\r\n")
    cut = len(block) if cut < 0 else cut + 4
    values = dict(x.split(": ", 1) for x in block[:cut].decode("utf-8", "replace").split("\r\n")[1:] if ": " in x)
    return block[:cut], block[cut:], {k.lower(): v for k, v in values.items()}


def record_id(page_id: int | None, payload_digest: str, target: str) -> str:
    """An identifier that a rerun gives again."""
    return f"<urn:uuid:{uuid.uuid5(_NAMESPACE, f'{page_id}|{payload_digest}|{target}' if page_id is None else f'{page_id}|{payload_digest}')}>"


def warc_record(old: dict, page_id: int | None, first: int | None, payload_digest: str) -> bytes:
    """The WARC record for an ARC record; a revisit if ``first``, the page whose payload this repeats, is another."""
    head, payload, _ = http_parts(old["block"])
    again = first is not None and first != page_id
    block = head if again else head + payload
    d = old["Archive-date"]
    fields = [
        ("WARC-Type", "revisit" if again else "response" if head else "resource"),
        ("WARC-Record-ID", record_id(page_id, payload_digest, old["URL"])),
        ("WARC-Date", f"{d[:4]}-{d[4:6]}-{d[6:8]}T{d[8:10]}:{d[10:12]}:{d[12:14]}Z"),
        ("WARC-Target-URI", old["URL"]),
        ("WARC-IP-Address", old["IP-address"]),
        ("WARC-Payload-Digest", f"sha1:{payload_digest}"),
        ("WARC-Block-Digest", f"sha1:{digest(block)}"),
        ("Content-Type", "application/http; msgtype=response" if head else old["Content-type"]),
        ("Content-Length", str(len(block))),
    ]
    if again:
        fields += [("WARC-Profile", REVISIT_PROFILE), ("WARC-Refers-To", record_id(first, payload_digest, "")), ("X-Refers-To-Page", str(first)), ("X-Payload-Length", str(len(payload)))]
    if page_id is not None:
        fields.append(("X-Page-Id", str(page_id)))
    return WARC_VERSION + b"\r\n" + "".join(f"{k}: {v}\r\n" for k, v in fields).encode() + b"\r\n" + block + b"\r\n\r\n"


def warc_records(raw: bytes) -> Iterator[tuple[dict[str, str], bytes]]:
    """Header values and block of each record of an uncompressed WARC file."""
    at = 0
    while at < len(raw):
        cut = raw.index(b"\r\n\r\n", at)
        lines = raw[at:cut].decode("utf-8", "replace").split("\r\n")
        if not lines[0].startswith("WARC/"):
            raise ValueError("not a WARC record")
        fields = dict(x.split(": ", 1) for x in lines[1:])
        size = int(fields["Content-Length"])
        yield fields, raw[cut + 4 : cut + 4 + size]
        at = cut + 4 + size + 4


def legacy_archives(pages: DataFrame, archive_bytes: int = ARCHIVE_BYTES) -> DataFrame:
    """``archive binary``: the pages as ARC archives, versions 1 and 2 by turns."""

    def build(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, size, turn = [], 0, 0

        def flush() -> pa.RecordBatch:
            return pa.RecordBatch.from_pydict({"archive": pa.array([arc_archive(held, f"pages-{turn}.arc", 1 + turn % 2)], pa.binary())})

        for batch in batches:
            html = batch.column(2).cast(pa.large_binary())
            for k, page_id, url in zip(range(batch.num_rows), batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                payload = html[k].as_py() or b""
                held.append((page_id, url, payload))
                size += len(payload)
                if size >= archive_bytes:
                    yield flush()
                    held, size, turn = [], 0, turn + 1
        if held:
            yield flush()

    return map_arrow(pages.select(F.col("page_id").cast("long"), F.col("url").cast("string"), F.col("html").cast("string")), build, "archive binary")


_RECORD = "page_id long, url string, ip string, date string, kind string, block binary, payload_digest string"


def parse_archives(archives: DataFrame) -> DataFrame:
    """Records of ARC archives as rows, version blocks left out."""

    def parse(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for raw in batch.column(0):
                columns: dict[str, list] = {c.split()[0]: [] for c in _RECORD.split(", ")}
                for r in arc_records(raw.as_py()):
                    if r["about"]:
                        continue
                    _, payload, values = http_parts(r["block"])
                    row = (int(values["x-page-id"]) if "x-page-id" in values else None, r["URL"], r["IP-address"], r["Archive-date"], r["Content-type"], r["block"], digest(payload))
                    for c, v in zip(columns, row, strict=True):
                        columns[c].append(v)
                yield pa.RecordBatch.from_pydict({c: pa.array(v, pa.int64() if c == "page_id" else pa.binary() if c == "block" else pa.string()) for c, v in columns.items()})

    return map_arrow(archives, parse, _RECORD)


def read_archives(spark: SparkSession, path: str) -> DataFrame:
    """``archive binary``: legacy archive files (``.arc``, ``.arc.gz``) under ``path``, inflated."""

    def inflate(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for raw in batch.column(0):
                blob = raw.as_py()
                yield pa.RecordBatch.from_pydict({"archive": pa.array([b"".join(members(blob)) if blob[:2] == b"\x1f\x8b" else blob], pa.binary())})

    files = spark.read.format("binaryFile").option("recursiveFileLookup", "true").option("pathGlobFilter", "*.arc*").load(path).select("content")
    return map_arrow(files, inflate, "archive binary")


def member(raw: bytes) -> bytes:
    """One gzip member whose last byte is zero, so that records stand one behind another as members of their own."""
    packer = zlib.compressobj(6, zlib.DEFLATED, 31)
    out = packer.compress(raw) + packer.flush()
    # A member ends with its record's size, lowest byte first: the last is zero under 16 MB; beyond, a zero of padding follows.
    return out if out[-1] == 0 else out + b"\0"


def members(raw: bytes) -> Iterator[bytes]:
    """The contents of a file's gzip members one by one, zeros of padding between them skipped."""
    at, view = 0, memoryview(raw)
    while at < len(raw):
        if view[at] == 0:
            at += 1
            continue
        unpacker, parts = zlib.decompressobj(31), []
        while not unpacker.eof:
            if at >= len(raw):
                raise ValueError("file ends inside a record")
            piece = view[at : at + INFLATE_BYTES]
            parts.append(unpacker.decompress(piece))
            at += len(piece) - len(unpacker.unused_data)
        yield b"".join(parts)


def write_warcs(records: DataFrame, revisits: DataFrame, path: str, file_records: int = FILE_RECORDS) -> None:
    """Write WARC files of gzip members, one for each record; ``revisits`` has ``page_id, payload_digest, first`` of pages that repeat another's payload.

    Records meet their few revisits by page, never all pages of one payload in one task.
    """

    def write(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            out = []
            for r in batch.to_pylist():
                old = {"URL": r["url"], "IP-address": r["ip"], "Archive-date": r["date"], "Content-type": r["kind"], "block": r["block"]}
                out.append(member(warc_record(old, r["page_id"], r["first"], r["payload_digest"]))[:-1])
            yield pa.RecordBatch.from_pydict({"record": pa.array(out, pa.binary())})

    again = revisits.select(F.col("page_id").alias("_page"), F.col("payload_digest").alias("_digest"), "first")
    same = records["page_id"].eqNullSafe(again["_page"]) & (records["payload_digest"] == again["_digest"])
    joined = records.join(again, same, "left").select(*[c.split()[0] for c in _RECORD.split(", ")], "first")
    # The text writer puts bytes out as they are and ends each record with the zero left off above.
    map_arrow(joined, write, "record binary").select(F.col("record").cast("string").alias("value")).write.option("compression", "none").option("lineSep", "\0").option("maxRecordsPerFile", file_records).text(path)


def read_warcs(spark: SparkSession, path: str) -> DataFrame:
    """Rows of all WARC files under ``path``; digests are taken anew from the payloads and must agree."""
    schema = "page_id long, payload_bytes long, payload_digest string, record_type string, refers_to long, record_id string, target string, warc_date string"

    def read(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for raw in batch.column(0):
                rows = []
                for fields, block in (x for one in members(raw.as_py()) for x in warc_records(one)):
                    _, payload, _ = http_parts(block)
                    again = fields["WARC-Type"] == "revisit"
                    stated = fields["WARC-Payload-Digest"].removeprefix("sha1:")
                    if digest(block) != fields["WARC-Block-Digest"].removeprefix("sha1:") or not again and digest(payload) != stated:
                        raise ValueError(f"digest mismatch in {fields['WARC-Record-ID']}")
                    number = lambda k: int(fields[k]) if k in fields else None  # noqa: E731, B023
                    rows.append((number("X-Page-Id"), number("X-Payload-Length") if again else len(payload), stated, fields["WARC-Type"], number("X-Refers-To-Page"), fields["WARC-Record-ID"], fields["WARC-Target-URI"], fields["WARC-Date"]))
                if rows:
                    kinds = [pa.int64(), pa.int64(), pa.string(), pa.string(), pa.int64(), pa.string(), pa.string(), pa.string()]
                    yield pa.RecordBatch.from_arrays([pa.array(v, k) for v, k in zip(zip(*rows, strict=True), kinds, strict=True)], names=[c.split()[0] for c in schema.split(", ")])

    files = spark.read.format("binaryFile").option("pathGlobFilter", "part-*").load(path).select("content")
    return map_arrow(files, read, schema)


def revisiting(pages: DataFrame, least_bytes: int = 0) -> DataFrame:
    """``page_id, payload_digest, first``: of every page whose payload (of at least ``least_bytes``) a page with a smaller id has, that id.

    Only digests and ids are shuffled; the rows of a common payload meet its
    one first page in a plain join, which the engine splits where it is hot.
    """
    html = F.coalesce(F.col("html").cast("string"), F.lit(""))
    keys = pages.select(F.sha1(html).alias("hex"), F.octet_length(html).alias("bytes"), F.col("page_id").cast("long").alias("page_id")).where(F.col("bytes") >= least_bytes)
    firsts = keys.groupBy("hex").agg(F.min("page_id").alias("first"), F.count("*").alias("n")).where("n > 1").drop("n")
    firsts = keys.select("hex", "page_id").distinct().join(firsts, "hex").where("NOT (page_id <=> first)")
    # Base32 of 20 bytes is 32 characters of 5 bits: each 5 hex digits give 4 characters.
    alphabet = "ABCDEFGHIJKLMNOPQRSTUVWXYZ234567"
    value = lambda k: F.conv(F.substring("hex", 5 * k + 1, 5), 16, 10).cast("long")
    letters = [F.substring(F.lit(alphabet), F.shiftright(value(k), 15 - 5 * j).bitwiseAND(F.lit(31)).cast("int") + 1, F.lit(1)) for k in range(8) for j in range(4)]
    return firsts.select("page_id", F.concat(*letters).alias("payload_digest"), "first")


def convert(pages: DataFrame, path: str | None = None, least_bytes: int = 0) -> DataFrame:
    """Pages to legacy archives, those to WARC files under ``path``, and the files back to rows."""
    spark = pages.sparkSession
    path = path or fresh_path(spark, "warc")
    write_warcs(parse_archives(legacy_archives(pages)), revisiting(pages, least_bytes), path)
    return read_warcs(spark, path)


def op5_arc_to_warc(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All pages through legacy archives into WARC files and back."""
    return convert(table(spark, sf_dir, "pages")).select("page_id", "payload_bytes", "payload_digest", "record_type", "refers_to")


def pages_sql() -> str:
    """The same rows in DuckDB SQL."""
    letter = lambda k, j: f"substr('ABCDEFGHIJKLMNOPQRSTUVWXYZ234567', CAST(((CAST('0x' || substr(h, {5 * k + 1}, 5) AS BIGINT) >> {15 - 5 * j}) & 31) + 1 AS BIGINT), 1)"
    digest = " || ".join(letter(k, j) for k in range(8) for j in range(4))
    return (
        "WITH p AS (SELECT page_id, strlen(coalesce(html, '')) AS payload_bytes, sha1(coalesce(html, '')) AS h FROM pages),\n"
        "f AS (SELECT *, min(page_id) OVER (PARTITION BY h) AS first FROM p)\n"
        f"SELECT page_id, payload_bytes, {digest} AS payload_digest, CASE WHEN first IS NOT NULL AND page_id IS DISTINCT FROM first THEN 'revisit' ELSE 'response' END AS record_type,"
        " CASE WHEN page_id IS DISTINCT FROM first THEN first END AS refers_to FROM f"
    )


QUERIES = {"op5_arc_to_warc": op5_arc_to_warc}
ORACLES = {"op5_arc_to_warc": pages_sql()}
