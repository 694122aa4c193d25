"""Legacy web archives: ARC records of versions 1 and 2 converted to WARC, written as archives and read back.

The converter parses the version-specific header line and takes exactly the declared length, then synthesises the WARC
record id, timestamp, type and digests: a version block becomes a warcinfo record, a block with an HTTP header a response,
any other a resource. ``convert_archives`` converts a folder of ARC files, plain or gzip-compressed, of both versions, a
file in one task. For a table of pages, ARC files of a batch each are made and converted; equal payloads of at least
``least_bytes`` are stored once, by the row with the smallest page id, and the others become revisit records.

Archives are text files of Spark's own writer (a record and the two line ends after it) in the shared folder, so that a lost
executor repeats its task and nothing lies on a machine's own disk. They are gzip files of a member for each record, so a
reader may start at any, or gzip-compressed as a whole, which is smaller (``by_record``). Rows are sized into files by bytes.
Defined results: a null html is the empty payload, a null url a ``urn:page:`` name; repeated rows each come out,
those with the smallest page id all as responses; rows with a null page_id never stand for others; texts of any length are
kept whole; an empty table gives no rows; other columns are ignored, a clashing name included.
"""

from __future__ import annotations

import hashlib
import re
import uuid
import zlib
from collections.abc import Iterable, Iterator
from dataclasses import dataclass

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from pathgraph.llm.common import STEP_BYTES, arrow_map, fresh_path

LEAST_BYTES, FILE_BYTES = 100, 24 << 20
#: A gzip member of fewer bytes than this ends with a zero, the last byte of its size.
SHORT_MEMBER, FED = 1 << 24, 1 << 14
#: Header fields of the two ARC versions; fixed by the format.
ARC_FIELDS = {
    1: ("URL", "IP-address", "Archive-date", "Content-type", "Archive-length"),
    2: ("URL", "IP-address", "Archive-date", "Content-type", "Result-code", "Checksum", "Location", "Offset", "Filename", "Archive-length"),
}


@dataclass
class ArcRecord:
    """One record of an ARC file, without interpretation of its block."""

    version: int
    fields: dict[str, str]
    block: bytes


def arc_file_header(version: int, name: str = "pages.arc", date: str = "20200101000000") -> bytes:
    """The version block every ARC file starts with."""
    body = f"{version} {'0' if version == 1 else '0 1'} pathgraph\n{' '.join(ARC_FIELDS[version])}\n".encode()
    extra = "" if version == 1 else " 200 - - 0 " + name
    return f"filedesc://{name} 0.0.0.0 {date} text/plain{extra} {len(body)}\n".encode() + body + b"\n"


def arc_record(version: int, url: str, date: str, block: bytes, offset: int = 0, name: str = "pages.arc") -> bytes:
    extra = "" if version == 1 else f" 200 - - {offset} {name}"
    return f"{safe_url(url)} 0.0.0.0 {date} text/html{extra} {len(block)}\n".encode() + block + b"\n"


def read_arc(data: bytes, whole: bool = False) -> Iterator[ArcRecord]:
    """Records of an ARC file, its version block first or (unless ``whole``) left out; the version is what that block says."""
    at, version = 0, 0
    while at < len(data):
        if data[at : at + 1] == b"\n":
            at += 1
            continue
        end = data.index(b"\n", at)
        parts = data[at:end].decode("utf-8").split(" ")
        size = int(parts[-1])
        block = data[end + 1 : end + 1 + size]
        if len(block) < size:
            raise ValueError(f"record at {at} declares {size} bytes, {len(block)} are left")
        if not version:
            if not parts[0].startswith("filedesc://"):
                raise ValueError("no version block at the start")
            version = int(block.split(b" ", 1)[0])
            if version not in ARC_FIELDS:
                raise ValueError(f"no such version: {version}")
            if whole:
                yield ArcRecord(version, {"URL": parts[0], "IP-address": parts[1], "Archive-date": parts[2], "Content-type": parts[3]}, block)
        else:
            names = ARC_FIELDS[version]
            if len(parts) != len(names):
                raise ValueError(f"{len(parts)} fields in a header line of version {version}")
            yield ArcRecord(version, dict(zip(names, parts, strict=True)), block)
        at = end + 1 + size


def split_http(block: bytes) -> tuple[bytes, bytes]:
    """HTTP header with the empty line that ends it, and payload; a block without header is all payload."""
    if block.startswith(b"HTTP/") and (cut := block.find(b"\r\n\r\n")) >= 0:
        return block[: cut + 4], block[cut + 4 :]
    return b"", block


def safe_url(url: str) -> str:
    """A URL without white space, which separates the fields of a header line."""
    return re.sub(r"\s", lambda m: f"%{ord(m[0]):02X}", url)


def record_id(url: str, date: str, digest: str, own: str = "") -> str:
    """A name that follows from what it names; ``own`` tells apart what is equal in the rest."""
    return f"<urn:uuid:{uuid.uuid5(uuid.NAMESPACE_URL, ' '.join((url, date, digest, own)))}>"


def warc_date(date: str) -> str:
    date = date.ljust(14, "0")
    return f"{date[:4]}-{date[4:6]}-{date[6:8]}T{date[8:10]}:{date[10:12]}:{date[12:14]}Z"


def to_warc(arc: ArcRecord, refers_to: tuple[str, str] | None = None, own: str = "") -> bytes:
    """The WARC record equivalent to ``arc``, without the two line ends that follow it.

    refers_to: own mark and URL of the record with the same payload, of the same date; a revisit keeps the HTTP header only.
    """
    head, payload = split_http(arc.block)
    date, url = arc.fields["Archive-date"], arc.fields["URL"]
    digest = hashlib.sha256(payload).hexdigest()
    kind = "warcinfo" if url.startswith("filedesc://") else "revisit" if refers_to is not None else "response" if head else "resource"
    block = head if kind == "revisit" else arc.block
    lines = ["WARC/1.1", f"WARC-Type: {kind}", f"WARC-Record-ID: {record_id(url, date, digest, own)}", f"WARC-Date: {warc_date(date)}"]
    if kind == "warcinfo":
        block = f"software: pathgraph\r\nformat: WARC File Format 1.1\r\nisPartOf: {url}\r\ndescription: converted from ARC version {arc.version}\r\n".encode()
        lines.append(f"WARC-Filename: {url.removeprefix('filedesc://')}")
    else:
        lines += [f"WARC-Target-URI: {url}", f"WARC-IP-Address: {arc.fields['IP-address']}", f"WARC-Payload-Digest: sha256:{digest}"]
    lines.append(f"WARC-Block-Digest: sha256:{hashlib.sha256(block).hexdigest()}")
    if kind == "revisit":
        mark, target = refers_to
        lines += ["WARC-Profile: http://netpreserve.org/warc/1.1/revisit/identical-payload-digest", f"WARC-Refers-To: {record_id(safe_url(target), date, digest, mark)}"]
        lines += [f"WARC-Refers-To-Target-URI: {safe_url(target)}", f"WARC-Refers-To-Date: {warc_date(date)}", f"X-Refers-To-Page: {mark}"]
    content = "application/warc-fields" if kind == "warcinfo" else "application/http; msgtype=response" if head else arc.fields["Content-type"]
    return "\r\n".join([*lines, f"Content-Type: {content}", f"Content-Length: {len(block)}"]).encode() + b"\r\n\r\n" + block


def read_warc(chunks: Iterable[bytes]) -> Iterator[tuple[dict[str, str], bytes]]:
    """(headers, block) of each record of a WARC file that comes in chunks; holds one record and one chunk."""
    source, held = iter(chunks), b""

    def fill(size: int) -> bool:
        nonlocal held
        parts, have = [held], len(held)
        while have < size and (more := next(source, None)) is not None:
            parts.append(more)
            have += len(more)
        held = b"".join(parts)
        return have >= size

    while True:
        while (cut := held.find(b"\r\n\r\n")) < 0:
            if not fill(len(held) + 1):
                if held.strip():
                    raise ValueError("the archive ends within a header")
                return
        version, *lines = held[:cut].decode("utf-8").split("\r\n")
        if not version.startswith("WARC/"):
            raise ValueError(f"no record at {version[:40]!r}")
        headers = dict(line.split(": ", 1) for line in lines)
        size = int(headers["Content-Length"])
        if not fill(cut + 4 + size):
            raise ValueError("the archive ends within a block")
        block = held[cut + 4 : cut + 4 + size]
        held = held[cut + 4 + size :]
        fill(4)
        held = held.removeprefix(b"\r\n\r\n")
        yield headers, block


def _unzipped(data: bytes, step: int = 1 << 20) -> Iterator[bytes]:
    """Plain chunks of a file of gzip members; work is linear in the file, however many members it has."""
    view, at, machine, within = memoryview(data), 0, zlib.decompressobj(31), False
    while at < len(view) or within:
        some = view[at : at + FED]
        part = machine.decompress(some, step)
        used = len(some) - len(machine.unused_data if machine.eof else machine.unconsumed_tail)
        at, within = at + used, not machine.eof
        if part:
            yield part
        if machine.eof:
            machine = zlib.decompressobj(31)
        elif not used and not part:
            raise ValueError("the archive ends within a gzip member")


def plain_chunks(data: bytes) -> Iterable[bytes]:
    """The chunks of a file that may be gzip-compressed."""
    return _unzipped(data) if data[:2] == b"\x1f\x8b" else [data]


def member(record: bytes) -> bytes:
    """A record and its two line ends as a gzip member without its last byte, a zero, which the writer puts after each row.

    The line ends of a very long record are a member of their own, as its size ends with another byte.
    """
    end = b"\r\n\r\n"
    if len(record) + len(end) < SHORT_MEMBER:
        return zlib.compress(record + end, wbits=31)[:-1]
    return zlib.compress(record, wbits=31) + zlib.compress(end, wbits=31)[:-1]


def convert_archives(spark, path: str, out: str, file_records: int = 20_000, by_record: bool = False) -> None:
    """WARC files at ``out`` of the ARC files (*.arc, *.arc.gz) below ``path``; each file is read by one task, a record at a time."""

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for name, data in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                rows, held = [], 0
                plain = b"".join(plain_chunks(data))
                for i, arc in enumerate(read_arc(plain, whole=True)):
                    record = to_warc(arc, own=f"{name.rsplit('/', 1)[-1]} {i}")
                    rows.append(member(record) if by_record else record)
                    held += len(record)
                    if held > STEP_BYTES:
                        yield pa.RecordBatch.from_arrays([pa.array(rows, pa.binary())], names=["value"])
                        rows, held = [], 0
                yield pa.RecordBatch.from_arrays([pa.array(rows, pa.binary())], names=["value"])

    files = spark.read.format("binaryFile").option("pathGlobFilter", "*.{arc,arc.gz}").load(path).select("path", "content")
    write_warc(files.mapInArrow(run, "value binary"), out, file_records, by_record)


def write_warc(records: DataFrame, path: str, file_records: int, by_record: bool) -> None:
    """Records (value: binary, any bytes), or the gzip members that ``member`` makes of them, as gzip files of ``file_records`` at most."""
    end, packing = ("\0", "none") if by_record else ("\r\n\r\n", "gzip")
    records.select(F.col("value").cast("string")).write.option("lineSep", end).option("compression", packing).option("maxRecordsPerFile", file_records).text(path)


def first_holders(pages: DataFrame, least_bytes: int = LEAST_BYTES) -> DataFrame:
    """(page_id, digest, refers_to, refers_url) of the rows that become revisits. Only ids, digests and URLs are shuffled, reduced first."""
    body = F.coalesce(F.col("html"), F.lit("")).cast("binary")
    own = pages.where(F.col("page_id").isNotNull() & (F.length(body) >= least_bytes)).select("page_id", "url", F.sha2(body, 256).alias("digest"))
    own = own.groupBy("digest", "page_id").agg(F.min("url").alias("url"))
    heads = own.groupBy("digest").agg(F.min(F.struct("page_id", "url")).alias("head"), F.count("*").alias("n")).where("n > 1")
    heads = heads.select("digest", F.col("head.page_id").alias("refers_to"), F.col("head.url").alias("refers_url"))
    return own.drop("url").join(heads, "digest").where("page_id > refers_to").select("page_id", "digest", F.col("refers_to").cast("string"), "refers_url")


def write_archives(pages: DataFrame, path: str, least_bytes: int = LEAST_BYTES, file_bytes: int = FILE_BYTES, date: str = "20200101000000", by_record: bool = True) -> None:
    """One WARC record per row of ``pages`` (page_id, url, html), by way of an ARC file of each version per batch and the converter."""
    size, count = pages.agg(F.coalesce(F.sum(F.length(F.coalesce("html", F.lit(""))) + 1000), F.lit(0)), F.count("*")).first()
    revisits = first_holders(pages, least_bytes)
    body = F.coalesce(F.col("html"), F.lit(""))
    own = pages.select("page_id", "url", body.alias("html"), F.sha2(body.cast("binary"), 256).alias("digest"))
    rows = own.join(revisits, ["page_id", "digest"], "left").select(F.col("page_id").cast("string").alias("page"), "url", "html", "refers_to", "refers_url")

    def make():
        def step(batch: pa.RecordBatch) -> pa.RecordBatch:
            out, rows = [], list(zip(*(c.to_pylist() for c in batch.columns), strict=True))
            for version in (1, 2):
                some = rows[version - 1 :: 2]
                arc = [arc_file_header(version)]
                for page, url, html, *_ in some:
                    payload = html.encode()
                    head = f"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: {len(payload)}\r\n" + (f"X-Page: {page}\r\n" if page is not None else "") + "\r\n"
                    arc.append(arc_record(version, url or f"urn:page:{page}", date, head.encode() + payload))
                info, *records = read_arc(b"".join(arc), whole=True)
                if some:
                    out.append(to_warc(info, own=str(some[0][0])))
                out += [to_warc(r, None if to is None else (to, to_url or f"urn:page:{to}"), str(page)) for r, (page, _, _, to, to_url) in zip(records, some, strict=True)]
            return pa.RecordBatch.from_arrays([pa.array(map(member, out) if by_record else out, pa.binary())], names=["value"])

        return step

    write_warc(arrow_map(rows, "value binary", make), path, max(1, int(file_bytes // max(1, size / max(1, count)))), by_record)


def read_archives(spark, path: str) -> DataFrame:
    """(page, record_id, target, payload_bytes, payload_digest, record_type, refers_to, refers_id) of each record of the WARC files below ``path``, gzip-compressed or not, but warcinfo; digests are checked."""
    names = ["page", "record_id", "target", "payload_bytes", "payload_digest", "record_type", "refers_to", "refers_id"]

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for data in batch.column(0):
                rows = []
                for headers, block in read_warc(plain_chunks(data.as_py())):
                    if (kind := headers["WARC-Type"]) == "warcinfo":
                        continue
                    head, payload = split_http(block)
                    digest = headers["WARC-Payload-Digest"].removeprefix("sha256:")
                    http = dict(x.split(": ", 1) for x in head.decode("latin-1").split("\r\n")[1:] if ": " in x)
                    if kind != "revisit" and hashlib.sha256(payload).hexdigest() != digest:
                        raise ValueError(f"digest of {headers['WARC-Record-ID']}")
                    # a revisit's payload is elsewhere; its HTTP header tells the size
                    size = int(http["Content-Length"]) if kind == "revisit" else len(payload)
                    rows.append((http.get("X-Page"), headers["WARC-Record-ID"], headers["WARC-Target-URI"], size, digest, kind, headers.get("X-Refers-To-Page"), headers.get("WARC-Refers-To")))
                yield pa.RecordBatch.from_arrays([pa.array([r[k] for r in rows], pa.int64() if n == "payload_bytes" else pa.string()) for k, n in enumerate(names)], names=names)

    files = spark.read.format("binaryFile").option("pathGlobFilter", "*.{gz,txt,warc}").load(path).select("content")
    return files.mapInArrow(run, ", ".join(f"{n} {'bigint' if n == 'payload_bytes' else 'string'}" for n in names))


def archive_round_trip(pages: DataFrame, path: str | None = None) -> DataFrame:
    """(page_id, payload_bytes, payload_digest, record_type, refers_to) per page, read back from archives at ``path``."""
    spark = pages.sparkSession
    path = path or fresh_path(spark, "warc")
    write_archives(pages, path)
    kind = pages.schema["page_id"].dataType
    back = read_archives(spark, path)
    return back.select(F.col("page").cast(kind).alias("page_id"), "payload_bytes", "payload_digest", "record_type", F.col("refers_to").cast(kind).alias("refers_to"))
