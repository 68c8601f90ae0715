"""Legacy archive (ARC) files to WARC files.

An ARC file begins with a version block whose lines tell the version and the fields of each record's
header line.  A record is that line, as many bytes as its last field declares, and a newline.  The
converter reads header lines by the file's own version, and gives each record what WARC needs and
ARC lacks: an identifier, an ISO timestamp, a type and digests.  Repeated payloads become revisits.
"""

from __future__ import annotations

import gzip
import hashlib
import re
import uuid
import zlib
from dataclasses import dataclass
from typing import BinaryIO

import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..sources.files import open_input, write_whole
from ..sources.scratch import Scratch
from .common import short_batches

# Fixed values of the two ARC versions: the header line's fields.
FIELDS = {
    1: ("URL", "IP-address", "Archive-date", "Content-type", "Archive-length"),
    2: ("URL", "IP-address", "Archive-date", "Content-type", "Result-code", "Checksum", "Location", "Offset", "Filename", "Archive-length"),
}
#: Payloads below this size are never revisits.
LEAST_REVISIT = 100
#: ARC dates of records that carry none.
NO_DATE = "19700101000000"
MOST_TASKS = 20_000
_PAGE = re.compile(rb"(?im)^X-Page-Id: (-?\d+)\r?$")


@dataclass
class ArcRecord:
    version: int
    fields: dict[str, str]
    content: bytes
    offset: int

    @property
    def url(self) -> str:
        return self.fields["URL"]

    @property
    def date(self) -> str:
        return (self.fields.get("Archive-date") or NO_DATE).ljust(14, "0")[:14]


def is_gzip(f: BinaryIO) -> bool:
    head = f.read(2)
    f.seek(0)
    return head == b"\x1f\x8b"


def gzip_member(f: BinaryIO, offset: int, step: int = 1 << 16) -> tuple[bytes, int]:
    """One gzip member's content and the offset after it."""
    f.seek(offset)
    expand, out, read = zlib.decompressobj(31), [], 0
    while not expand.eof:
        if not (data := f.read(step)):
            raise ValueError("the file ends inside a gzip member")
        read += len(data)
        out.append(expand.decompress(data))
    return b"".join(out), offset + read - len(expand.unused_data)


def _line(raw: bytes, at: int) -> tuple[str, int]:
    end = raw.find(b"\n", at)
    end = len(raw) if end < 0 else end
    return raw[at:end].rstrip(b"\r").decode("utf-8", "surrogateescape"), end + 1


def header_fields(line: str, version: int) -> dict[str, str]:
    """Fields of a header line.  URLs may hold blanks in old files, so the other fields count from the end."""
    names, parts = FIELDS[version], line.split(" ")
    if len(parts) < len(names):
        raise ValueError(f"not a version {version} header: {line!r}")
    rest = parts[len(parts) - len(names) + 1 :]
    return dict(zip(names, [" ".join(parts[: len(parts) - len(rest)]), *rest]))


def parse_record(raw: bytes, version: int, offset: int, at: int = 0) -> tuple[ArcRecord, int]:
    """The record at ``at`` in ``raw``, found at ``offset`` of its file, and where the next one begins."""
    line, at = _line(raw, at)
    fields = header_fields(line, version)
    size = int(fields["Archive-length"])
    if at + size > len(raw):
        raise ValueError(f"{fields['URL']}: {size} bytes declared, {len(raw) - at} there")
    end = at + size
    while raw[end : end + 1] in (b"\r", b"\n"):
        end += 1
    return ArcRecord(version, fields, raw[at : at + size], offset), end


def version_of(raw: bytes) -> int:
    """Version that a file's first block names; its header line has the fields of version 1."""
    _, at = _line(raw, 0)
    second, _ = _line(raw, at)
    version = int(second.split(" ")[0])
    if version not in FIELDS:
        raise ValueError(f"ARC version {version} is unknown")
    return version


def read_arc(uri: str):
    """All records of an ARC file, the version block first.  Plain files or a gzip member per record."""
    with open_input(uri) as f:
        size = f.size()
        if not size:
            return
        if is_gzip(f):
            raw, at = gzip_member(f, 0)
            version = version_of(raw)
            yield parse_record(raw, 1, 0)[0]
            while at < size:
                raw, after = gzip_member(f, at)
                yield parse_record(raw, version, at)[0]
                at = after
        else:
            raw = f.read(size)
            version, at = version_of(raw), 0
            while at < size:
                record, at = parse_record(raw, version if at else 1, at, at)
                yield record


def read_arc_at(f: BinaryIO, version: int, offset: int) -> ArcRecord:
    """One record of a gzip ARC file."""
    return parse_record(gzip_member(f, offset)[0], version, offset)[0]


def arc_chunks(records, version: int, name: str, date: str):
    """Bytes of an ARC file, a gzip member per record, from (url, content type, content)."""
    about = f"{version} 0 streamwalk\n{' '.join(FIELDS[version])}\n".encode()
    yield gzip.compress(f"filedesc://{name} 0.0.0.0 {date} text/plain {len(about)}\n".encode() + about + b"\n", 1, mtime=0)
    for url, kind, content in records:
        url = re.sub(r"[\x00-\x20\x7f]", lambda m: f"%{ord(m[0]):02X}", url or "unknown:")
        values = {"URL": url, "IP-address": "0.0.0.0", "Archive-date": date, "Content-type": kind, "Result-code": "200", "Checksum": hashlib.md5(content).hexdigest(), "Location": "-", "Offset": "0", "Filename": name, "Archive-length": str(len(content))}
        yield gzip.compress(" ".join(values[n] for n in FIELDS[version]).encode("utf-8", "surrogateescape") + b"\n" + content + b"\n", 1, mtime=0)


def http_parts(content: bytes) -> tuple[bytes, bytes]:
    """HTTP head (with its blank line) and body; content that is no HTTP message is all body."""
    if not content.startswith(b"HTTP/"):
        return b"", content
    cut = re.search(rb"\r?\n\r?\n", content)
    return (content[: cut.end()], content[cut.end() :]) if cut else (content, b"")


def iso_time(date: str) -> str:
    return f"{date[:4]}-{date[4:6]}-{date[6:8]}T{date[8:10]}:{date[10:12]}:{date[12:14]}Z"


def record_id(*parts) -> str:
    """Identifier that is the same whenever the same record is converted."""
    return f"<urn:uuid:{uuid.uuid5(uuid.NAMESPACE_URL, ' '.join(map(str, parts)))}>"


def warc_record(kind: str, headers: dict[str, str], block: bytes) -> bytes:
    lines = [f"WARC-Type: {kind}", *[f"{k}: {v}" for k, v in headers.items() if v is not None], f"WARC-Block-Digest: sha256:{hashlib.sha256(block).hexdigest()}", f"Content-Length: {len(block)}"]
    head = "WARC/1.1\r\n" + "\r\n".join(lines) + "\r\n\r\n"
    return gzip.compress(head.encode("utf-8", "surrogateescape") + block + b"\r\n\r\n", 1, mtime=0)


def convert(record: ArcRecord, revisit_of: dict | None = None) -> bytes:
    """WARC record of an ARC record; ``revisit_of`` has id, url, date and page of an equal payload's record."""
    if record.url.startswith("filedesc:"):
        return warc_record("warcinfo", {"WARC-Record-ID": record_id(record.url, record.date), "WARC-Date": iso_time(record.date), "WARC-Filename": record.url[len("filedesc://") :], "Content-Type": "text/plain"}, record.content)
    head, body = http_parts(record.content)
    headers = {
        "WARC-Record-ID": own_id(record, body), "WARC-Date": iso_time(record.date), "WARC-Target-URI": record.url, "WARC-IP-Address": record.fields.get("IP-address"),
        "WARC-Payload-Digest": f"sha256:{hashlib.sha256(body).hexdigest()}",
    }
    if revisit_of is not None:
        headers |= {
            "WARC-Profile": "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest", "WARC-Refers-To": revisit_of["id"], "WARC-Refers-To-Target-URI": revisit_of["url"],
            "WARC-Refers-To-Date": iso_time(revisit_of["date"]), "X-Refers-To-Page": revisit_of["page"], "X-Payload-Length": str(len(body)), "Content-Type": "application/http; msgtype=response",
        }
        return warc_record("revisit", headers, head)
    if head:
        return warc_record("response", headers | {"Content-Type": "application/http; msgtype=response"}, record.content)
    return warc_record("response" if record.url.startswith("dns:") else "resource", headers | {"Content-Type": record.fields.get("Content-type") or "application/octet-stream"}, record.content)


def own_id(record: ArcRecord, body: bytes) -> str:
    return record_id(record.url, record.date, hashlib.sha256(body).hexdigest(), page_of(record.content))


def page_of(content: bytes) -> int | None:
    found = _PAGE.search(http_parts(content)[0])
    return int(found[1]) if found else None


def parse_warc(raw: bytes) -> tuple[dict[str, str], bytes]:
    """Headers and block of one WARC record; the block's digest is verified."""
    head, _, rest = raw.partition(b"\r\n\r\n")
    lines = head.decode("utf-8", "surrogateescape").split("\r\n")
    if not lines[0].startswith("WARC/1."):
        raise ValueError("not a WARC record")
    headers = dict(line.split(": ", 1) if ": " in line else (line.rstrip(":"), "") for line in lines[1:])
    block = rest[: int(headers["Content-Length"])]
    if headers["WARC-Block-Digest"] != f"sha256:{hashlib.sha256(block).hexdigest()}":
        raise ValueError(f"{headers.get('WARC-Record-ID')}: the block is damaged")
    return headers, block


def read_warc(uri: str):
    with open_input(uri) as f:
        at, size = 0, f.size()
        while at < size:
            raw, at = gzip_member(f, at)
            yield parse_warc(raw)


def _spread(df: DataFrame, n: int) -> DataFrame:
    return df.repartition(max(1, min(n, MOST_TASKS)))


def write_arc_files(pages: DataFrame, scratch: Scratch, date: str = NO_DATE) -> DataFrame:
    """Pages (page_id, url, html) as ARC files, versions 1 and 2 in turn; manifest: arc, version, n.

    The payload is an HTTP response whose head carries the page_id; null html is an empty body.
    """
    short_batches(pages.sparkSession)
    folder = scratch.folder("arc")

    def run(batches):
        part, count = TaskContext.get().partitionId(), [0]
        version = 1 + part % 2

        def records():
            for batch in batches:
                for page_id, url, html in zip(*[c.to_pylist() for c in batch.columns]):
                    body = (html or "").encode()
                    page = "" if page_id is None else f"X-Page-Id: {page_id}\r\n"
                    count[0] += 1
                    yield url, "text/html", f"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=UTF-8\r\nContent-Length: {len(body)}\r\n{page}\r\n".encode() + body

        path = write_whole(folder, f"pages-{part:06d}", arc_chunks(records(), version, f"pages-{part:06d}.arc.gz", date))
        yield pa.RecordBatch.from_pydict({"arc": [path], "version": pa.array([version], pa.int32()), "n": pa.array([count[0]], pa.int64())})

    return scratch.save(pages.select(F.col("page_id").cast("long").alias("page_id"), "url", "html").mapInArrow(run, "arc string, version int, n long"), "arcs")


def index_arc_files(arcs: DataFrame, n_files: int) -> DataFrame:
    """arc, version, offset, page_id, url, date, digest, size of every record but version blocks."""

    def run(batches):
        for batch in batches:
            for arc, version in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist()):
                rows = []
                for r in read_arc(arc):
                    if not r.url.startswith("filedesc:"):
                        body = http_parts(r.content)[1]
                        rows.append((arc, version, r.offset, page_of(r.content), r.url, r.date, hashlib.sha256(body).hexdigest(), len(body)))
                if rows:
                    kinds = (pa.string(), pa.int32(), pa.int64(), pa.int64(), pa.string(), pa.string(), pa.string(), pa.int64())
                    yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*rows), kinds)], names=["arc", "version", "offset", "page_id", "url", "date", "digest", "size"])

    return _spread(arcs.select("arc", "version"), n_files).mapInArrow(run, "arc string, version int, offset long, page_id long, url string, date string, digest string, size long")


def convert_arc_files(arcs: DataFrame, scratch: Scratch, least_revisit: int = LEAST_REVISIT) -> DataFrame:
    """WARC files of ARC files; manifest: warc, n.

    Of records with equal payloads of at least ``least_revisit`` bytes the one with the smallest
    page_id (then file and place) is the response.  It is found by a combinable minimum per digest
    that is joined back to a narrow index, so that a payload on a third of all pages is no hot task.
    """
    n_files = arcs.count()
    index = scratch.save(index_arc_files(arcs, n_files), "index")
    place = F.struct(F.col("page_id").isNull().alias("none"), "page_id", "arc", "offset", "url", "date")
    first = index.where(F.col("size") >= least_revisit).groupBy("digest").agg(F.min(place).alias("first"), F.count("*").alias("copies")).where("copies > 1").drop("copies")
    plan = index.join(first, "digest", "left").select("arc", "offset", "version", F.when((F.col("size") >= least_revisit) & ~((F.col("first.arc") == F.col("arc")) & (F.col("first.offset") == F.col("offset"))), F.col("first")).alias("first"), "digest")
    plan = plan.select("arc", "offset", "version", "digest", F.col("first").isNotNull().alias("revisit"), F.col("first.page_id").alias("page"), F.col("first.url").alias("url"), F.col("first.date").alias("date"))
    folder = scratch.folder("warc")

    def run(batches):
        count, part = [0], TaskContext.get().partitionId()

        def chunks(first):
            at, f = None, None
            for batch in _again(first, batches):
                for arc, offset, version, digest, revisit, page, url, date in zip(*[c.to_pylist() for c in batch.columns]):
                    if arc != at:
                        if f is not None:
                            f.close()
                        f, at = open_input(arc), arc
                        yield convert(parse_record(gzip_member(f, 0)[0], 1, 0)[0])
                    count[0] += 1
                    of = {"id": record_id(url, date, digest, page), "url": url, "date": date, "page": None if page is None else str(page)} if revisit else None
                    yield convert(read_arc_at(f, version, offset), of)
            f.close()

        first = next(batches, None)
        if first is not None and first.num_rows:
            path = write_whole(folder, f"pages-{part:06d}", chunks(first))
            yield pa.RecordBatch.from_pydict({"warc": [path], "n": pa.array([count[0]], pa.int64())})

    ordered = plan.repartition(max(1, min(n_files, MOST_TASKS)), "arc").sortWithinPartitions("arc", "offset")
    return scratch.save(ordered.mapInArrow(run, "warc string, n long"), "warcs")


def _again(first, rest):
    yield first
    yield from rest


def read_warc_pages(warcs: DataFrame) -> DataFrame:
    """page_id, payload_bytes, payload_digest, record_type, refers_to, record_id, target_uri, warc_date.

    A response's payload is measured and its digest verified; a revisit has no payload of its own, so
    its record's fields tell those of the full payload.
    """

    def run(batches):
        for batch in batches:
            for path in batch.column(0).to_pylist():
                rows = []
                for headers, block in read_warc(path):
                    kind = headers["WARC-Type"]
                    if kind == "warcinfo":
                        continue
                    digest, body = headers["WARC-Payload-Digest"].removeprefix("sha256:"), http_parts(block)[1]
                    if kind != "revisit" and hashlib.sha256(body).hexdigest() != digest:
                        raise ValueError(f"{headers['WARC-Record-ID']}: the payload is damaged")
                    size = int(headers["X-Payload-Length"]) if kind == "revisit" else len(body)
                    refers = headers.get("X-Refers-To-Page")
                    rows.append((page_of(block), size, digest, kind, None if refers is None else int(refers), headers["WARC-Record-ID"], headers["WARC-Target-URI"], headers["WARC-Date"]))
                if rows:
                    kinds = (pa.int64(), pa.int64(), pa.string(), pa.string(), pa.int64(), pa.string(), pa.string(), pa.string())
                    yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*rows), kinds)], names=["page_id", "payload_bytes", "payload_digest", "record_type", "refers_to", "record_id", "target_uri", "warc_date"])

    return _spread(warcs.select("warc"), warcs.count()).mapInArrow(run, "page_id long, payload_bytes long, payload_digest string, record_type string, refers_to long, record_id string, target_uri string, warc_date string")


def archive_pages(pages: DataFrame) -> DataFrame:
    """Pages through ARC files and the converter to WARC files, read back: a row per page.

    Null html is an empty payload; null urls get a placeholder; repeated rows are records of their
    own, and of equal ones the first in file order is the response; an empty table gives no rows.
    """
    scratch = Scratch(pages.sparkSession, "archive")
    arcs = write_arc_files(pages, scratch)
    return read_warc_pages(convert_arc_files(arcs, scratch))
