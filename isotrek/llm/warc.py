"""Operator 6: legacy archives (ARC versions 1 and 2) converted to WARC.

An ARC file starts with a version block whose first line declares the fields
of all following header lines and the block's length. Version 1 headers have
URL, IP address, date, content type and length; version 2 adds result code,
checksum, location, offset and file name. The converter walks a file by the
declared lengths and makes for each record a WARC identifier (a UUID of the
record's URL, date and digest), an ISO timestamp, a type and SHA-1 digests.

Archives are held as rows (archive, content): Spark's writers put them in any
store, and a lost task is written again as a whole.
"""

from __future__ import annotations

import base64
import gzip
import hashlib
import io
import re
import uuid
from collections.abc import Iterator
from datetime import datetime

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from isotrek.llm.tables import written

#: Fixed values of the ARC format: field names of the header lines of versions 1 and 2.
ARC_FIELDS = {
    1: ("URL", "IP-address", "Archive-date", "Content-type", "Archive-length"),
    2: ("URL", "IP-address", "Archive-date", "Content-type", "Result-code", "Checksum", "Location", "Offset", "Filename", "Archive-length"),
}
NO_ADDRESS = "0.0.0.0"
UNKNOWN_DATE = "19700101000000"
#: Bytes of payload after which a task starts its next archive.
ARCHIVE_BYTES = 8 << 20
#: Records of the profile that says: same payload as another.
SAME_PAYLOAD = "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"


def digest_of(payload: bytes) -> str:
    return base64.b32encode(hashlib.sha1(payload).digest()).decode()


def clean_url(url: str | None) -> str:
    """Header fields are parted by spaces: white space and control characters of a URL are percent-encoded."""
    return re.sub(r"[\x00-\x20\x7f]", lambda m: f"%{ord(m[0]):02X}", url or "") or "urn:none"


def inflated(content: bytes) -> io.BufferedIOBase:
    """A file of the content, its gzip members (if it has any) read one after the other, each byte once."""
    return gzip.GzipFile(fileobj=io.BytesIO(content)) if content[:2] == b"\x1f\x8b" else io.BytesIO(content)


class ArcWriter:
    """A legacy archive in memory, for round trips and tests."""

    def __init__(self, version: int, name: str, date: str = UNKNOWN_DATE):
        self.version, self.name, self.out = version, name, io.BytesIO()
        body = f"{version} 0 archive\n{' '.join(ARC_FIELDS[version])}\n"
        head = [f"filedesc://{name}", NO_ADDRESS, date, "text/plain"] + (["200", "-", "-", "0", name] if version == 2 else [])
        self.out.write(f"{' '.join(head)} {len(body)}\n{body}".encode())

    def add(self, url: str, date: str, kind: str, payload: bytes, status: int = 200) -> None:
        http = f"HTTP/1.0 {status} OK\r\nContent-Type: {kind}\r\n\r\n".encode() + payload
        head = [clean_url(url), NO_ADDRESS, date, kind.split(";")[0]]
        if self.version == 2:
            head += [str(status), hashlib.md5(http).hexdigest(), "-", str(self.out.tell()), self.name]
        self.out.write(f"\n{' '.join(head)} {len(http)}\n".encode() + http)

    def content(self) -> bytes:
        return self.out.getvalue()


def read_arc(content: bytes) -> Iterator[dict]:
    """Records of an ARC file of either version (gzip members, if any, are joined first), without its version block."""
    content = inflated(content).read()
    at, fields = 0, None
    while at < len(content):
        while content[at : at + 1] in (b"\n", b"\r"):
            at += 1
        if at >= len(content):
            return
        end = content.find(b"\n", at)
        if end < 0:
            raise ValueError(f"header line at {at} has no end")
        values = content[at:end].decode("utf-8", "surrogateescape").rstrip("\r").split(" ")
        if not values[-1].isdigit():
            raise ValueError(f"header line at {at} declares no length")
        length = int(values[-1])
        body = content[end + 1 : end + 1 + length]
        if len(body) < length:
            raise ValueError(f"record at {at} declares {length} bytes, {len(body)} are there")
        at = end + 1 + length
        if values[0].startswith("filedesc:"):
            version, names = body.split(b"\n")[:2]
            fields = tuple(names.decode().split())
            if fields != ARC_FIELDS.get(int(version.split()[0])):
                raise ValueError(f"unknown header fields: {fields}")
            continue
        if fields is None:
            fields = ARC_FIELDS[1 if len(values) <= 5 else 2]
        # a URL may hold bare spaces in old files: all else is counted from the right
        extra = len(values) - len(fields)
        values = [" ".join(values[: extra + 1]), *values[extra + 1 :]] if extra > 0 else values
        yield dict(zip(fields, values, strict=True)) | {"body": body}


def warc_date(date: str) -> str:
    """ISO form of an ARC date of 14, 12 or 8 digits; an unreadable one is the epoch."""
    for form, n in (("%Y%m%d%H%M%S", 14), ("%Y%m%d%H%M", 12), ("%Y%m%d", 8)):
        if len(date) == n:
            try:
                return datetime.strptime(date, form).strftime("%Y-%m-%dT%H:%M:%SZ")
            except ValueError:
                break
    return "1970-01-01T00:00:00Z"


def record_id(url: str, date: str, payload_digest: str) -> str:
    return f"<urn:uuid:{uuid.uuid5(uuid.NAMESPACE_URL, f'{url} {date} {payload_digest}')}>"


def split_http(body: bytes) -> tuple[bytes, bytes]:
    """Header with its blank line, and payload; a body that isn't HTTP is all payload."""
    if not body.startswith(b"HTTP/"):
        return b"", body
    end = body.find(b"\r\n\r\n")
    return (body[: end + 4], body[end + 4 :]) if end >= 0 else (body, b"")


def to_warc(record: dict, page_id: int | None, original: tuple[int, str, str] | None) -> bytes:
    """One gzip member: a response, or a revisit of ``original`` (page, URL, date), whose payload it leaves out."""
    url, date = record["URL"], warc_date(record["Archive-date"])
    http, payload = split_http(record["body"])
    own = digest_of(payload)
    block = http if original else record["body"]
    head = {"WARC-Type": "revisit" if original else "response" if http else "resource", "WARC-Record-ID": record_id(f"{url}#{page_id}", date, own), "WARC-Date": date, "WARC-Target-URI": url, "WARC-Payload-Digest": f"sha1:{own}", "WARC-Block-Digest": f"sha1:{digest_of(block)}"}
    if record["IP-address"] != NO_ADDRESS:
        head["WARC-IP-Address"] = record["IP-address"]
    if original:
        head |= {"WARC-Profile": SAME_PAYLOAD, "WARC-Refers-To": record_id(f"{original[1]}#{original[0]}", original[2], own), "WARC-Refers-To-Target-URI": original[1], "WARC-Refers-To-Date": original[2]}
    # extension fields, so that a reader knows the source row and the payload's size of a revisit
    head |= {"X-Page": "" if page_id is None else str(page_id), "X-Payload-Bytes": str(len(payload)), "X-Refers-To-Page": str(original[0]) if original else ""}
    head |= {"Content-Type": "application/http; msgtype=response" if http else record["Content-type"], "Content-Length": str(len(block))}
    lines = "".join(f"{k}: {v}\r\n" for k, v in head.items())
    return gzip.compress(f"WARC/1.1\r\n{lines}\r\n".encode("utf-8", "surrogateescape") + block + b"\r\n\r\n", compresslevel=1, mtime=0)


def read_warc(content: bytes) -> Iterator[tuple[dict, bytes]]:
    """(header, block) of the records of a WARC file, gzip members or plain; lengths and digests are verified."""
    data = inflated(content)
    while line := data.readline():
        if not line.strip():
            continue
        if not line.startswith(b"WARC/"):
            raise ValueError(f"no WARC record at {data.tell()}")
        head = {}
        while (line := data.readline()).strip():
            k, _, v = line.decode("utf-8", "surrogateescape").rstrip("\r\n").partition(": ")
            head[k] = v
        block = data.read(int(head["Content-Length"]))
        if len(block) != int(head["Content-Length"]) or head.get("WARC-Block-Digest", own := f"sha1:{digest_of(block)}") != own and head["WARC-Block-Digest"] != f"sha1:{digest_of(block)}":
            raise ValueError(f"record {head.get('WARC-Record-ID')} is damaged")
        yield head, block


def convert(arcs: DataFrame, originals: DataFrame | None = None) -> DataFrame:
    """ARC rows (archive, content, [page_ids, first_pages, first_urls]) to WARC rows (archive, content)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for row in range(batch.num_rows):
                name, content, ids, firsts, urls = (batch.column(k)[row].as_py() for k in range(5))
                out = []
                for n, record in enumerate(read_arc(content)):
                    first = firsts[n] if firsts else None
                    again = first is not None and ids[n] is not None and first != ids[n]
                    out.append(to_warc(record, ids[n] if ids else None, (first, clean_url(urls[n]), warc_date(record["Archive-date"])) if again else None))
                yield pa.RecordBatch.from_arrays([pa.array([name.removesuffix(".arc") + ".warc.gz"]), pa.array([b"".join(out)], pa.binary())], names=["archive", "content"])

    return arcs.select("archive", "content", "page_ids", "first_pages", "first_urls").mapInArrow(run, "archive string, content binary")


def pages_to_arc(pages: DataFrame, id_col: str = "page_id", url_col: str = "url", html_col: str = "html") -> DataFrame:
    """Legacy archives of all pages, versions 1 and 2 in turn, with each record's page and the first page of equal payload.

    First pages come from an aggregation by payload digest; only digests that
    occur more than once are joined back. The join is on digests, so payloads
    of a hot digest move once at most.
    """
    html = F.coalesce(F.col(html_col), F.lit(""))
    own = pages.select(F.col(id_col).alias("page_id"), F.col(url_col).alias("url"), html.alias("html"), F.sha1(F.encode(html, "UTF-8")).alias("digest"))
    firsts = written(own.where("page_id is not null").select("digest", "page_id", "url").groupBy("digest").agg(F.count(F.lit(1)).alias("n"), F.min(F.struct("page_id", "url")).alias("first")).where("n > 1").select("digest", F.col("first.page_id").alias("first_page"), F.col("first.url").alias("first_url")), "firsts")
    placed = own.join(firsts, "digest", "left").select("page_id", "url", "html", "first_page", "first_url")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[tuple] = []
        size, number, stem = 0, 0, uuid.uuid4().hex

        def archive() -> pa.RecordBatch:
            version = 1 + number % 2
            name = f"{stem}-{number:05d}.arc"
            arc = ArcWriter(version, name)
            for _, url, payload, _, _ in held:
                arc.add(url, UNKNOWN_DATE, "text/html", payload)
            pick = lambda k, kind: pa.array([[r[k] for r in held]], pa.list_(kind))
            return pa.RecordBatch.from_arrays([pa.array([name]), pa.array([arc.content()], pa.binary()), pick(0, pa.int64()), pick(3, pa.int64()), pick(4, pa.string())], names=["archive", "content", "page_ids", "first_pages", "first_urls"])

        for batch in batches:
            for at in range(batch.num_rows):
                page, url, text, first, first_url = (batch.column(k)[at].as_py() for k in range(5))
                payload = text.encode("utf-8", "surrogatepass")
                held.append((page, url, payload, first, first_url))
                size += len(payload)
                if size >= ARCHIVE_BYTES:
                    yield archive()
                    held, size, number = [], 0, number + 1
        if held:
            yield archive()

    return placed.mapInArrow(run, "archive string, content binary, page_ids array<long>, first_pages array<long>, first_urls array<string>")


def records(warcs: DataFrame) -> DataFrame:
    """Read archives (archive, content) back: one row per record, payload digests computed from the payload where it is there."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        number = lambda x: int(x) if x else None
        for batch in batches:
            for content in batch.column(0):
                out: list[tuple] = []
                for head, block in read_warc(content.as_py()):
                    _, payload = split_http(block)
                    again = head["WARC-Type"] == "revisit"
                    declared = head["WARC-Payload-Digest"].removeprefix("sha1:")
                    if not again and digest_of(payload) != declared:
                        raise ValueError(f"payload of {head['WARC-Record-ID']} is damaged")
                    out.append((number(head["X-Page"]), int(head["X-Payload-Bytes"]) if again else len(payload), declared, head["WARC-Type"], number(head["X-Refers-To-Page"]), head["WARC-Record-ID"], head["WARC-Target-URI"]))
                columns = list(zip(*out, strict=True)) or [()] * 7
                kinds = (pa.int64(), pa.int64(), pa.string(), pa.string(), pa.int64(), pa.string(), pa.string())
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(columns, kinds, strict=True)], names=["page_id", "payload_bytes", "payload_digest", "record_type", "refers_to", "record_id", "target_uri"])

    return warcs.select("content").mapInArrow(run, "page_id long, payload_bytes long, payload_digest string, record_type string, refers_to long, record_id string, target_uri string")


def archive_pages(pages: DataFrame, id_col: str = "page_id", url_col: str = "url", html_col: str = "html") -> DataFrame:
    """Write a WARC record for every page through the converter, then read the archives back.

    A null page is an empty payload; a page without an id is a response of its
    own; pages that repeat an id and a payload are responses all. An empty
    table gives no archives and no rows.
    """
    arcs = pages_to_arc(pages, id_col, url_col, html_col)
    return records(written(convert(arcs), "warc"))
