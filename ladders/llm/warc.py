"""WARC archives, index first.

Writing yields an index row per record: archive, offset, length, URL and digest. Reading
starts from index rows: the selected records of an archive are sorted by offset, ranges
that touch or nearly touch become one read, and records are cut out of it. Records are
single gzip members, so any of them can be read alone.

Archives lie in a folder that all executors share. A task writes under a name of its own
and renames when done; the index keeps only the names of tasks that finished, so a task
that is run again after a lost executor leaves an orphan, never a wrong index.
"""

from __future__ import annotations

import base64
import hashlib
import uuid
import zlib
from collections.abc import Iterator
from datetime import datetime, timezone
from urllib.parse import quote

import pyarrow as pa
import pyarrow.fs
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import durable, require, shared_folder

#: Payloads below this many bytes are always written in full.
REVISIT_BYTES = 1000
ARCHIVE_BYTES, GAP_BYTES, READ_BYTES = 256 << 20, 64 << 10, 16 << 20
#: Bytes of archives that a reading task gets.
TASK_BYTES = 64 << 20
_SPACE = uuid.UUID("9b0e7f34-2c1d-5e6a-8f00-000000000000").int >> 64 << 64
_NAMELESS = uuid.UUID("9b0e7f34-2c1d-5e6b-8f00-000000000000").int
INDEX = "archive string, offset long, length long, page_id long, url string, digest string, record_type string"


def _file_system(folder: str) -> tuple[pyarrow.fs.FileSystem, str]:
    if "://" not in folder and not folder.startswith("file:"):
        return pyarrow.fs.LocalFileSystem(), folder
    if folder.startswith("file:"):
        return pyarrow.fs.LocalFileSystem(), "/" + folder[5:].lstrip("/")
    return pyarrow.fs.FileSystem.from_uri(folder)


def record_id(page_id: int | None) -> str:
    """A URN that carries the page's number in its low 64 bits; one of its own for none."""
    if page_id is None:
        return f"<urn:uuid:{uuid.UUID(int=_NAMELESS)}>"
    return f"<urn:uuid:{uuid.UUID(int=_SPACE | (page_id & (2**64 - 1)))}>"


def page_of(urn: str) -> int | None:
    whole = uuid.UUID(urn.strip("<>").removeprefix("urn:uuid:")).int
    if whole == _NAMELESS:
        return None
    low = whole & (2**64 - 1)
    return low - 2**64 if low >= 2**63 else low


def record_bytes(page_id: int | None, url: str | None, payload: bytes, refers_to: int | None, when: str) -> bytes:
    """One record as a gzip member; a revisit carries the HTTP head without the payload."""
    http = f"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: {len(payload)}\r\n\r\n".encode()
    block = http if refers_to is not None else http + payload
    digest = base64.b32encode(hashlib.sha1(payload).digest()).decode()
    head = ["WARC/1.1", f"WARC-Type: {'response' if refers_to is None else 'revisit'}", f"WARC-Record-ID: {record_id(page_id)}", f"WARC-Date: {when}"]
    if url is not None:
        head.append(f"WARC-Target-URI: {quote(url, safe=_URL_SAFE)}")
    head.append(f"WARC-Payload-Digest: sha1:{digest}")
    if refers_to is not None:
        head += ["WARC-Profile: http://netpreserve.org/warc/1.1/revisit/identical-payload-digest", f"WARC-Refers-To: {record_id(refers_to)}"]
    head += ["Content-Type: application/http;msgtype=response", f"Content-Length: {len(block)}"]
    raw = "\r\n".join(head).encode() + b"\r\n\r\n" + block + b"\r\n\r\n"
    packer = zlib.compressobj(4, zlib.DEFLATED, 31)
    return packer.compress(raw) + packer.flush()


#: Characters a URL keeps in a header; all others, line ends among them, are escaped.
_URL_SAFE = "!#$%&'()*+,/:;=?@[]~-._"


def parse_record(member: bytes) -> dict:
    """Headers of a record, its HTTP length and its payload (None for a revisit)."""
    raw = zlib.decompress(member, 31)
    head, _, rest = raw.partition(b"\r\n\r\n")
    lines = head.decode().split("\r\n")
    fields = {k.lower(): v for k, _, v in (x.partition(": ") for x in lines[1:])}
    block = rest[: int(fields["content-length"])]
    http, _, payload = block.partition(b"\r\n\r\n")
    stated = next(int(x.partition(b":")[2]) for x in http.split(b"\r\n") if x.lower().startswith(b"content-length:"))
    kind = fields["warc-type"]
    if kind == "response" and len(payload) != stated:
        raise ValueError(f"payload of {len(payload)} bytes, {stated} stated")
    digest = base64.b32decode(fields["warc-payload-digest"].removeprefix("sha1:")).hex()
    if kind == "response" and hashlib.sha1(payload).hexdigest() != digest:
        raise ValueError("payload does not match its digest")
    return {
        "page_id": page_of(fields["warc-record-id"]), "url": fields.get("warc-target-uri"), "payload_bytes": stated, "payload_digest": digest, "record_type": kind,
        "refers_to": page_of(fields["warc-refers-to"]) if "warc-refers-to" in fields else None, "payload": payload if kind == "response" else None,
    }


def write_archives(pages: DataFrame, folder: str | None = None, archive_bytes: int = ARCHIVE_BYTES, revisit_bytes: int = REVISIT_BYTES) -> DataFrame:
    """Writes a record per row and returns the index, kept in the shared folder.

    Of equal payloads of ``revisit_bytes`` and more, the greatest page_id is the response
    and the others revisit it. A null html is an empty payload, a null url leaves its
    header out, a null page_id is written in full, a payload of any length is one record,
    repeated rows get a record each and are responses alike if theirs is the greatest page_id, and an
    empty table gives an empty index; other columns are ignored. Pages move once, to find their response; a
    payload that very many pages share is spread by the engine's skew handling, and its
    greatest page_id is pre-aggregated before the shuffle.
    """
    require(pages, "page_id", "url", "html")
    spark = pages.sparkSession
    folder = f"{(folder or shared_folder(spark)).rstrip('/')}/warc-{uuid.uuid4().hex}"
    when = datetime.now(timezone.utc).strftime("%Y-%m-%dT%H:%M:%SZ")
    rows = pages.select(F.col("page_id").cast("long").alias("page_id"), F.col("url").cast("string").alias("url"), F.coalesce("html", F.lit("")).alias("html"))
    rows = rows.withColumn("key", F.sha1(F.encode("html", "utf-8")))
    small = F.octet_length("html") < revisit_bytes
    shared = rows.where(~small).groupBy("key").agg(F.max("page_id").alias("first"), F.count(F.lit(1)).alias("n")).where("n > 1").select(F.col("key").alias("shared_key"), "first")
    decided = rows.join(shared, rows.key == shared.shared_key, "left").select("page_id", "url", "html", F.when(~small & (F.col("first") != F.col("page_id")), F.col("first")).alias("refers_to"))

    def write(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        system, base = _file_system(folder)
        system.create_dir(base, recursive=True)
        name = out = None
        offset = 0
        index: list[tuple] = []

        def close() -> Iterator[pa.RecordBatch]:
            nonlocal out, index
            if out is not None:
                out.close()
                system.move(f"{base}/.{name}", f"{base}/{name}")
                kinds = [pa.string(), pa.int64(), pa.int64(), pa.int64(), pa.string(), pa.string(), pa.string()]
                for lo in range(0, len(index), 10_000):
                    part = index[lo : lo + 10_000]
                    yield pa.RecordBatch.from_arrays([pa.array([r[i] for r in part], kinds[i]) for i in range(7)], names=[c.split()[0] for c in INDEX.split(", ")])
            out, index = None, []

        for batch in batches:
            for page, url, html, refers in zip(batch["page_id"].to_pylist(), batch["url"].to_pylist(), batch["html"], batch["refers_to"].to_pylist()):
                if out is not None and offset >= archive_bytes:
                    yield from close()
                if out is None:
                    name, offset = f"part-of-{uuid.uuid4().hex}.warc.gz", 0
                    out = system.open_output_stream(f"{base}/.{name}", compression=None)
                payload = html.as_py().encode()
                record = record_bytes(page, url, payload, refers, when)
                out.write(record)
                index.append((f"{folder}/{name}", offset, len(record), page, url, hashlib.sha1(payload).hexdigest(), "response" if refers is None else "revisit"))
                offset += len(record)
        yield from close()

    return durable(decided.mapInArrow(write, INDEX))


RECORDS = "page_id long, url string, payload_bytes long, payload_digest string, record_type string, refers_to long"


def coalesced(ranges: list[tuple[int, int]], gap: int = GAP_BYTES, most: int = READ_BYTES) -> Iterator[tuple[int, int, list[tuple[int, int]]]]:
    """Reads (start, end, ranges inside) for sorted (offset, length) ranges."""
    start = end = None
    inside: list[tuple[int, int]] = []
    for offset, length in ranges:
        if start is not None and (offset > end + gap or (offset + length - start > most)):
            yield start, end, inside
            start, inside = None, []
        if start is None:
            start, end = offset, offset
        inside.append((offset, length))
        end = max(end, offset + length)
    if start is not None:
        yield start, end, inside


def read_records(index: DataFrame, with_payload: bool = False, gap: int = GAP_BYTES, most: int = READ_BYTES) -> DataFrame:
    """The records of the given index rows, read by coalesced byte ranges.

    Index rows are dealt by archive and stretch of it, so one large archive is read by
    many tasks; their number follows the bytes to read, not those of the index, and is
    at least the cluster's parallelism. A row given twice is read once and returned
    twice; a record of any length is one read.
    """
    require(index, "archive", "offset", "length")
    schema = RECORDS + (", payload binary" if with_payload else "")
    names = [c.split()[0] for c in schema.split(", ")]

    def batch_of(rows: list[dict]) -> pa.RecordBatch:
        kinds = [pa.int64(), pa.string(), pa.int64(), pa.string(), pa.string(), pa.int64(), pa.binary()]
        return pa.RecordBatch.from_arrays([pa.array([r[n] for r in rows], k) for n, k in zip(names, kinds)], names=names)

    def read(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            by_archive: dict[str, list[tuple[int, int]]] = {}
            for archive, offset, length in zip(batch["archive"].to_pylist(), batch["offset"].to_pylist(), batch["length"].to_pylist()):
                by_archive.setdefault(archive, []).append((offset, length))
            for archive, ranges in sorted(by_archive.items()):
                system, path = _file_system(archive)
                with system.open_input_file(path) as file:
                    for start, end, inside in coalesced(sorted(ranges), gap, most):
                        file.seek(start)
                        raw = file.read(end - start)
                        yield batch_of([parse_record(raw[o - start : o - start + n]) for o, n in inside])

    stretch = F.floor(F.col("offset") / F.lit(most))
    total = index.agg(F.sum("length")).first()[0] or 0
    tasks = max(index.sparkSession.sparkContext.defaultParallelism, -(-total // TASK_BYTES))
    dealt = index.select("archive", "offset", "length").repartition(tasks, "archive", stretch).sortWithinPartitions("archive", "offset")
    return dealt.mapInArrow(read, schema)


def round_trip(pages: DataFrame) -> DataFrame:
    """Archives written and every record read back."""
    return read_records(write_archives(pages)).select("page_id", "payload_bytes", "payload_digest", "record_type", "refers_to")
