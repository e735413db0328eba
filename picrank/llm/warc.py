"""Web archives: a converter from legacy ARC files to WARC, and readers and writers of both.

ARC. A file starts with a version block whose second line states the version; version 1 has URL records of five
fields, version 2 of ten. The converter takes the field list from the version, reads each record by its declared
length, and skips nothing silently: a record whose header does not fit its version, or whose declared length runs
beyond the file, comes out with an `error`.

WARC. From each record it makes the fields that the newer format asks for: a record identifier derived from the
record's content and position (so a rerun over the same partitions gives the same), a date in ISO form, a type, block
and payload digests (base32 SHA-1), and for payloads seen before a revisit record that refers to the first capture.
Headers and payloads are bytes throughout, so images and texts of any encoding pass unchanged.

Archives are of bounded size, each record a gzip member of its own. A task gathers members up to `max_bytes` to an
archive, and Spark's text writer writes an archive a file; the line separator it adds is an empty member. Archives are
read back by Spark's binary-file source, inflated member by member and parsed by declared lengths.

Edge cases: null html counts as empty; null, empty or spaced URLs are written percent-encoded or as a `urn:page:`
name; rows without a page id keep none; repeated rows and equal payloads become revisits of the smallest page id, in
whatever partitions they lie; an empty table writes an archive without records; extra columns are ignored.
"""

from __future__ import annotations

import base64
import hashlib
import re
import uuid
import zlib
from collections.abc import Iterator

import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import discard, materialise, scratch_root, text_batches

#: The fields of a URL record by ARC version.
ARC_FIELDS = {
    1: ("url", "ip", "date", "content_type", "length"),
    2: ("url", "ip", "date", "content_type", "result_code", "checksum", "location", "offset", "filename", "length"),
}
ARC_FIELD_NAMES = {
    1: "URL IP-address Archive-date Content-type Archive-length",
    2: "URL IP-address Archive-date Content-type Result-code Checksum Location Offset Filename Archive-length",
}
RECORD_END = b"\r\n\r\n"
REVISIT_PROFILE = "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"


def base32_sha1(b: bytes) -> str:
    return base64.b32encode(hashlib.sha1(b).digest()).decode()


# ---------------------------------------------------------------- ARC


def arc_version_block(version: int, name: str, date: str) -> bytes:
    body = f"{version} 0 picrank\n{ARC_FIELD_NAMES[version]}\n".encode()
    rest = f" text/plain {len(body)}\n" if version == 1 else f" text/plain 200 - - 0 {name} {len(body)}\n"
    return f"filedesc://{name} 0.0.0.0 {date}{rest}".encode() + body


def arc_record(version: int, url: str, date: str, kind: str, block: bytes, offset: int, name: str) -> bytes:
    rest = f"{kind} {len(block)}" if version == 1 else f"{kind} 200 {hashlib.md5(block).hexdigest()} - {offset} {name} {len(block)}"
    return f"{url} 127.0.0.1 {date} {rest}\n".encode() + block + b"\n"


def arc_url(url: str | None, page_id: int) -> str:
    url = re.sub(r"[\s\x00-\x20]", lambda m: "".join(f"%{b:02X}" for b in m[0].encode()), url or "")
    return url or f"urn:page:{page_id}"


def write_arcs(pages: DataFrame, max_bytes: int = 4 << 20, date: str = "20240102030405") -> DataFrame:
    """(archive string, content binary): `pages` (page_id, url, html) as ARC files of about max_bytes, versions alternating.

    A record's block is an HTTP response: status line, headers with the page's id, an empty line, the html.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        task = TaskContext.get().partitionId()
        for k, batch in enumerate(text_batches(batches, max_bytes)):
            ids = batch.column(0).to_pylist()
            version = 1 + k % 2
            name = f"pages-{task:06d}-{k:06d}.arc"  # no other batch has this name
            parts = [arc_version_block(version, name, date)]
            size = len(parts[0])
            for page, url, html in zip(ids, batch.column(1).to_pylist(), batch.column(2), strict=True):
                body = (html.as_py() or "").encode()
                block = f"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: {len(body)}\r\nX-Page-Id: {page}\r\n\r\n".encode() + body
                parts.append(b"\n" + arc_record(version, arc_url(url, page), date, "text/html", block, size + 1, name))
                size += len(parts[-1])
            yield pa.RecordBatch.from_arrays([pa.array([name]), pa.array([b"".join(parts)], pa.binary())], names=["archive", "content"])

    return pages.select(F.col("page_id").cast("long"), F.col("url").cast("string"), F.col("html").cast("string")).mapInArrow(run, "archive string, content binary")


def parse_arc(content: bytes) -> Iterator[dict]:
    """The records of one ARC file after its version block; `error` where a header or a length does not hold."""
    line_end = content.find(b"\n")
    head = content[:line_end].decode("latin-1").split(" ")
    if line_end < 0 or not head[0].startswith("filedesc:") or not head[-1].isdigit():
        yield {"error": "no version block"}
        return
    at = line_end + 1 + int(head[-1])
    said = content[line_end + 1 : at].split(b"\n", 1)[0].split(b" ")[0]
    version = int(said) if said.isdigit() else 0
    if version not in ARC_FIELDS:
        yield {"error": f"version {said.decode('latin-1')}"}
        return
    fields = ARC_FIELDS[version]
    while at < len(content):
        if content[at : at + 1] in (b"\n", b"\r"):
            at += 1
            continue
        line_end = content.find(b"\n", at)
        values = content[at : line_end if line_end >= 0 else len(content)].decode("utf-8", "replace").rstrip("\r").split(" ")
        record = dict(zip(fields, values, strict=False)) | {"version": version}
        if line_end < 0 or len(values) != len(fields) or not record["length"].isdigit() or not re.fullmatch(r"\d{14}", record["date"]):
            yield record | {"error": "header"}
            return
        end = line_end + 1 + int(record["length"])
        if end > len(content):
            yield record | {"error": "length"}
            return
        yield record | {"block": content[line_end + 1 : end], "error": None}
        at = end


def http_parts(block: bytes) -> tuple[bytes, bytes]:
    """Headers with their closing empty line, and the payload, of an HTTP response; (b"", block) if it is none."""
    cut = block.find(b"\r\n\r\n")
    return (block[: cut + 4], block[cut + 4 :]) if block.startswith(b"HTTP/") and cut >= 0 else (b"", block)


RECORD = "page_id long, uri string, warc_date string, content_type string, http_head binary, payload binary, payload_bytes long, payload_digest string, record_id string, archive string, error string"


def arcs_to_records(arcs: DataFrame) -> DataFrame:
    """Rows of the fields a WARC record needs, from ARC files (archive, content)."""
    names = [x.split()[0] for x in RECORD.split(", ")]

    def run(batches):
        for batch in text_batches(batches):
            for archive, content in zip(batch.column(0).to_pylist(), batch.column(1), strict=True):
                rows = []
                for k, r in enumerate(parse_arc(content.as_py() or b"")):
                    head, payload = http_parts(r.get("block", b""))
                    page = re.search(rb"(?i)\r\nX-Page-Id: (-?\d+)\r\n", head)
                    date = r.get("date") or ""
                    iso = f"{date[:4]}-{date[4:6]}-{date[6:8]}T{date[8:10]}:{date[10:12]}:{date[12:14]}Z" if len(date) == 14 else None
                    digest = base32_sha1(payload)
                    name = uuid.UUID(bytes=hashlib.blake2b(f"{archive}|{k}|{r.get('url')}|{digest}".encode(), digest_size=16).digest(), version=4)
                    rows.append((int(page[1]) if page else None, r.get("url"), iso, "application/http; msgtype=response" if head else r.get("content_type"), head, payload, len(payload), digest, f"<urn:uuid:{name}>", archive, r["error"]))
                if rows:
                    yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows, strict=True), [pa.int64(), *[pa.string()] * 3, pa.binary(), pa.binary(), pa.int64(), *[pa.string()] * 4], strict=True)], names=names)

    return arcs.mapInArrow(run, RECORD)


# ---------------------------------------------------------------- WARC


def with_revisits(records: DataFrame, min_bytes: int = 0) -> DataFrame:
    """`records` with record_type and, for revisits, first_page, first_record and first_uri of the capture they repeat.

    Payloads under min_bytes are always kept. The smallest page_id of equal payloads is the response; what is no HTTP
    response is a resource.
    """
    seen = records.where(F.col("payload_bytes") >= min_bytes).groupBy("payload_digest").agg(F.min(F.struct(F.col("page_id").isNull().alias("unnamed"), "page_id", "record_id", "uri")).alias("first"), F.count("*").alias("n")).where("n > 1").select("payload_digest", "first")
    known = records.join(seen, "payload_digest", "left")
    again = F.col("first").isNotNull() & (F.col("first.record_id") != F.col("record_id")) & (F.col("payload_bytes") >= min_bytes)
    out = known.withColumn("record_type", F.when(again, "revisit").when(F.octet_length("http_head") > 0, "response").otherwise("resource"))
    for name, field in (("first_page", "page_id"), ("first_record", "record_id"), ("first_uri", "uri")):
        out = out.withColumn(name, F.when(again, F.col(f"first.{field}")))
    return out.drop("first")


def gzipped(block: bytes, level: int = 3) -> bytes:
    """One gzip member."""
    pack = zlib.compressobj(level, zlib.DEFLATED, 31)
    return pack.compress(block) + pack.flush()


def warc_record(r: dict) -> bytes:
    """A record's bytes with its closing lines; a revisit has the HTTP head but not the payload."""
    revisit = r["record_type"] == "revisit"
    block = (r["http_head"] or b"") + (b"" if revisit else r["payload"])
    refers = {"WARC-Refers-To": r["first_record"], "WARC-Refers-To-Target-URI": r["first_uri"], "X-Refers-To-Page-Id": r["first_page"]}
    lines = {
        "WARC-Type": r["record_type"],
        "WARC-Record-ID": r["record_id"],
        "WARC-Date": r["warc_date"],
        "WARC-Target-URI": r["uri"],
        "WARC-Block-Digest": f"sha1:{base32_sha1(block)}",
        "WARC-Payload-Digest": f"sha1:{r['payload_digest']}",
        **({"WARC-Profile": REVISIT_PROFILE, **refers, "X-Payload-Length": r["payload_bytes"]} if revisit else {}),
        "Content-Type": r["content_type"] or "application/octet-stream",
        "Content-Length": len(block),
    }
    head = "".join(f"{k}: {v}\r\n" for k, v in lines.items() if v is not None)
    return f"WARC/1.1\r\n{head}\r\n".encode() + block + RECORD_END


WARC_COLUMNS = ["record_type", "record_id", "warc_date", "uri", "payload_digest", "payload_bytes", "first_record", "first_uri", "first_page", "content_type", "http_head", "payload"]


def warc_archives(records: DataFrame, max_bytes: int = 16 << 20) -> DataFrame:
    """(archive binary): the records as archives of compressed members, each of about max_bytes or one record."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, size = [], 0
        for batch in text_batches(batches):
            for r in batch.to_pylist():
                member = gzipped(warc_record(r))
                if held and size + len(member) > max_bytes:
                    yield pa.RecordBatch.from_arrays([pa.array([b"".join(held)], pa.binary())], names=["archive"])
                    held, size = [], 0
                held.append(member)
                size += len(member)
        if held:
            yield pa.RecordBatch.from_arrays([pa.array([b"".join(held)], pa.binary())], names=["archive"])

    return records.where("error is null").select(*WARC_COLUMNS).mapInArrow(run, "archive binary")


def write_warcs(records: DataFrame, path: str, max_bytes: int = 16 << 20) -> None:
    """One archive a file. The writer wants a separator after its value: an empty member is none to a reader."""
    value = warc_archives(records, max_bytes).select(F.col("archive").cast("string").alias("value"))
    value.write.option("encoding", "ISO-8859-1").option("lineSep", gzipped(b"").decode("latin-1")).option("maxRecordsPerFile", 1).text(path)


def members(content: bytes) -> Iterator[bytes]:
    """What each gzip member of an archive holds; of a file that is one member or not compressed, all in one."""
    if content[:2] != b"\x1f\x8b":
        yield content
        return
    view, at = memoryview(content), 0
    while at < len(view):
        grow, parts, lot = zlib.decompressobj(31), [], 2048
        while not grow.eof:  # what a lot has beyond the member's end is copied, so lots start small
            if at >= len(view):
                raise ValueError("an archive ends within a record")
            parts.append(grow.decompress(view[at : at + lot]))
            at, lot = min(at + lot, len(view)), min(2 * lot, 1 << 20)
        at -= len(grow.unused_data)
        yield b"".join(parts)


def parse_warc(content: bytes) -> Iterator[tuple[dict[str, str], bytes]]:
    """(headers by lower-case name, block) of each record, by declared lengths."""
    at = 0
    while at < len(content):
        cut = content.find(b"\r\n\r\n", at)
        lines = content[at:cut].decode("utf-8").split("\r\n")
        if cut < 0 or not lines[0].startswith("WARC/"):
            raise ValueError(f"no record at byte {at}")
        head = {k.lower(): v for k, _, v in (x.partition(": ") for x in lines[1:])}
        end = cut + 4 + int(head["content-length"])
        if content[end : end + 4] != b"\r\n\r\n":
            raise ValueError(f"a record's length does not hold at byte {at}")
        yield head, content[cut + 4 : end]
        at = end + 4


def read_warcs(spark, path: str) -> DataFrame:
    """(page_id, payload_bytes, payload_digest, record_type, refers_to, record_id, uri, warc_date, payload) of every record.

    A response's digest is computed from its block and must be the declared one; a revisit's is the declared one.
    """
    schema = "page_id long, payload_bytes long, payload_digest string, record_type string, refers_to long, record_id string, uri string, warc_date string, payload binary"
    names = [x.split()[0] for x in schema.split(", ")]
    types = [pa.int64(), pa.int64(), pa.string(), pa.string(), pa.int64(), *[pa.string()] * 3, pa.binary()]

    def row(head: dict[str, str], block: bytes) -> tuple:
        http, payload = http_parts(block)
        fields = dict(x.partition(": ")[::2] for x in http.decode("latin-1").lower().split("\r\n")[1:])
        declared = head["warc-payload-digest"].removeprefix("sha1:")
        revisit = head["warc-type"] == "revisit"
        whole = head.get("warc-block-digest")
        if not revisit and base32_sha1(payload) != declared or whole and base32_sha1(block) != whole.removeprefix("sha1:"):
            raise ValueError(f"digest of {head['warc-record-id']}")
        first, page = head.get("x-refers-to-page-id"), fields.get("x-page-id", "")
        size = int(head.get("x-payload-length", fields.get("content-length", 0))) if revisit else len(payload)
        return int(page) if page.lstrip("-").isdigit() else None, size, declared, head["warc-type"], int(first) if first else None, head["warc-record-id"], head.get("warc-target-uri"), head["warc-date"], None if revisit else payload

    def run(batches):
        for batch in batches:
            for content in batch.column(0):
                rows, size = [], 0
                for member in members(content.as_py()):
                    for head, block in parse_warc(member):
                        rows.append(row(head, block))
                        size += len(block)
                    if size > 4 << 20 or len(rows) >= 5000:
                        yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows, strict=True), types, strict=True)], names=names)
                        rows, size = [], 0
                if rows:
                    yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows, strict=True), types, strict=True)], names=names)

    return spark.read.format("binaryFile").option("pathGlobFilter", "part-*").load(path).select("content").mapInArrow(run, schema)


def convert_pages(pages: DataFrame, path: str | None = None, min_bytes: int = 0, max_bytes: int = 16 << 20) -> DataFrame:
    """Writes `pages` as ARC files, converts them into WARC archives under `path`, and reads those back."""
    spark = pages.sparkSession
    path = path or f"{scratch_root(spark)}/warc-{uuid.uuid4().hex}"
    records = materialise(arcs_to_records(write_arcs(pages)), "arc-records")
    write_warcs(with_revisits(records, min_bytes), path, max_bytes)
    discard(records)
    return read_warcs(spark, path)
