"""WARC archives: writing with revisits of equal payloads, and a reader that salvages damaged files.

Each record is a gzip member of its own. The reader checks each member, record
header, length and digest. After a failed check it searches for the next valid
member (or, in plain files, the next version line), goes on from there and logs
the bytes it passed over as a quarantined gap.

Archives are written to the shared folder by way of the file system of its URI;
a manifest names the files of the attempts that succeeded, so files of lost
tasks are never read.

Defined results: null html is an empty payload; null url gets a URN; null ids
have no id header and read back as null; repeated rows give a record each, where
all rows with the smallest id are responses; extra columns are ignored.
"""

from __future__ import annotations

import base64
import hashlib
import re
import uuid
import zlib
from collections.abc import Iterator
from dataclasses import dataclass

import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tilecomp.llm._tables import new_path, written

SEGMENT_BYTES = 8 << 20
DATE = "2024-01-01T00:00:00Z"
MAGIC = b"\x1f\x8b\x08"
PROFILE = "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"


def digest(payload: bytes) -> str:
    return base64.b32encode(hashlib.sha1(payload).digest()).decode()


def record_id(page_id: int | None, payload_digest: str) -> str:
    return f"<urn:uuid:{uuid.uuid5(uuid.NAMESPACE_URL, f'page:{page_id}:{payload_digest}')}>"


def build(page_id: int | None, url: str | None, payload: bytes, refers_to: int | None = None) -> bytes:
    """One record, not yet compressed. A revisit has no payload; its digest and length are of the full one."""
    revisit, seal = refers_to is not None, digest(payload)
    http = b"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: %d\r\n\r\n" % len(payload)
    block = http if revisit else http + payload
    target = re.sub(r"\s", "%20", url) if url else f"urn:page:{page_id}"
    head = [
        "WARC/1.1",
        f"WARC-Type: {'revisit' if revisit else 'response'}",
        f"WARC-Record-ID: {record_id(page_id, seal)}",
        f"WARC-Date: {DATE}",
        f"WARC-Target-URI: {target}",
        f"WARC-Payload-Digest: sha1:{seal}",
        f"WARC-Block-Digest: sha1:{digest(block)}",
        "Content-Type: application/http; msgtype=response",
        f"X-Payload-Length: {len(payload)}",
    ]
    if page_id is not None:
        head.append(f"X-Page-Id: {page_id}")
    if revisit:
        head += [f"WARC-Profile: {PROFILE}", f"WARC-Refers-To: {record_id(refers_to, seal)}", f"X-Refers-To-Page: {refers_to}"]
    return "\r\n".join([*head, f"Content-Length: {len(block)}", "", ""]).encode() + block + b"\r\n\r\n"


def member(record: bytes, level: int = 6) -> bytes:
    z = zlib.compressobj(level, zlib.DEFLATED, 31)
    return z.compress(record) + z.flush()


@dataclass
class Record:
    offset: int
    length: int  # bytes of the file; inflated ones if its member holds anything else
    headers: dict[str, str]
    block: bytes

    @property
    def payload(self) -> bytes:
        return self.block.partition(b"\r\n\r\n")[2]


@dataclass
class Gap:
    offset: int
    length: int
    reason: str


def _parse(data: bytes, at: int = 0) -> tuple[dict[str, str], bytes, int]:
    """The record at ``at``, checked; where it ends."""
    if not data.startswith(b"WARC/1.", at):
        raise ValueError("no version line")
    stop = data.find(b"\r\n\r\n", at)
    if stop < 0:
        raise ValueError("unfinished header")
    headers = {}
    for line in data[at:stop].split(b"\r\n")[1:]:
        key, colon, value = line.partition(b":")
        if not colon:
            raise ValueError("bad header line")
        headers[key.decode("ascii", "replace").strip().lower()] = value.decode("utf-8", "replace").strip()
    if not headers.get("content-length", "").isdigit():
        raise ValueError("no length")
    begin, n = stop + 4, int(headers["content-length"])
    block = data[begin : begin + n]
    if len(block) < n or data[begin + n : begin + n + 4] != b"\r\n\r\n":
        raise ValueError("length does not fit")
    if headers.get("warc-block-digest", "sha1:" + digest(block)) != "sha1:" + digest(block):
        raise ValueError("digest does not fit")
    return headers, block, begin + n + 4


def _inflate(view: memoryview, at: int, step: int = 1 << 14) -> tuple[bytes, int]:
    """The member at ``at`` and where it ends, fed in steps so that what follows is not copied."""
    z, out = zlib.decompressobj(31), []
    while not z.eof:
        if at >= len(view):
            raise ValueError("unfinished member")
        part = view[at : at + step]
        out.append(z.decompress(part))
        at += len(part)
    return b"".join(out), at - len(z.unused_data)


def _next(data: bytes, start: int) -> int:
    """Where a valid member or a version line next begins, or the end."""
    at = start
    while True:
        gz, plain = data.find(MAGIC, at), data.find(b"WARC/1.", at)
        found = min((x for x in (gz, plain) if x >= 0), default=len(data))
        if found == len(data) or found == plain:
            return found
        try:
            if zlib.decompressobj(31).decompress(data[found : found + 65536], 64).startswith(b"WARC/1."):
                return found
        except zlib.error:
            pass
        at = found + 1


def _records(text: bytes, offset: int) -> list[Record | Gap]:
    """Records and gaps of an inflated member, which all get its offset; a ValueError if no record is valid."""
    out: list[Record | Gap] = []
    at, bad = 0, None
    while at < len(text):
        try:
            headers, block, end = _parse(text, at)
        except ValueError as e:
            bad = bad or (at, str(e))
            at = text.find(b"WARC/1.", at + 1)
            at = len(text) if at < 0 else at
            continue
        if bad:
            out.append(Gap(offset, at - bad[0], bad[1]))
            bad = None
        out.append(Record(offset, end - at, headers, block))
        at = end
    if bad:
        out.append(Gap(offset, len(text) - bad[0], bad[1]))
    if not any(isinstance(x, Record) for x in out):
        raise ValueError(bad[1] if bad else "empty member")
    return out


def salvage(data: bytes) -> Iterator[Record | Gap]:
    """Records of an archive in order, and a gap for each run of bytes that no valid record covers.

    A member may hold several records. Gaps among them count inflated bytes.
    """
    at, view = 0, memoryview(data)
    bad: tuple[int, str] | None = None
    while at < len(data):
        try:
            if data.startswith(MAGIC, at):
                text, stop = _inflate(view, at)
                got = _records(text, at)
                if len(got) == 1:
                    got[0].length = stop - at
            else:
                headers, block, stop = _parse(data, at)
                got = [Record(at, stop - at, headers, block)]
        except (ValueError, zlib.error) as e:
            bad = bad or (at, str(e))
            at = _next(data, at + 1)
            continue
        if bad:
            yield Gap(bad[0], at - bad[0], bad[1])
            bad = None
        yield from got
        at = stop
    if bad:
        yield Gap(bad[0], len(data) - bad[0], bad[1])


def _open(path: str):
    """The file system and path of a Hadoop-style URI."""
    from pyarrow import fs

    return fs.FileSystem.from_uri(re.sub(r"^file:/+", "file:///", path))


def roles(pages: DataFrame, min_bytes: int = 0) -> DataFrame:
    """(page_id, seal, refers_to) of the rows that revisit a smaller id's equal payload."""
    body = F.coalesce(F.col("html"), F.lit(""))
    small = pages.select("page_id", F.sha1(body.cast("binary")).alias("seal"), F.octet_length(body).alias("bytes")).where(F.col("bytes") >= min_bytes)
    first = written(small.groupBy("seal", "bytes").agg(F.min("page_id").alias("refers_to"), F.count("*").alias("n")).where("n > 1 and refers_to is not null").drop("n"), "warc-first")
    return small.join(first, ["seal", "bytes"]).where("page_id is null or page_id > refers_to").select("page_id", "seal", "refers_to").distinct()


MANIFEST = "file string, records long, bytes long"


def write_archives(pages: DataFrame, folder: str, min_bytes: int = 0, segment: int = SEGMENT_BYTES) -> DataFrame:
    """Writes a record per row below ``folder``; returns the written manifest of files that hold them."""
    body = F.coalesce(F.col("html"), F.lit(""))
    again = roles(pages, min_bytes).select(F.col("page_id").alias("r_id"), F.col("seal").alias("r_seal"), "refers_to")
    rows = pages.select("page_id", "url", F.col("html").cast("binary").alias("html"), F.sha1(body.cast("binary")).alias("seal"))
    rows = rows.join(again, F.col("page_id").eqNullSafe(F.col("r_id")) & (F.col("seal") == F.col("r_seal")), "left").select("page_id", "url", "html", "refers_to")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        system, base = _open(folder)
        system.create_dir(base, recursive=True)
        where = TaskContext.get()
        parts, held, count, k = [], 0, 0, 0

        def close() -> pa.RecordBatch:
            nonlocal parts, held, count, k
            name = f"part-{where.stageId()}-{where.partitionId()}-{where.taskAttemptId()}-{k}.warc.gz"
            with system.open_output_stream(f"{base}/.{name}.tmp", compression=None) as f:
                f.write(b"".join(parts))
            system.move(f"{base}/.{name}.tmp", f"{base}/{name}")
            out = pa.RecordBatch.from_pydict({"file": [name], "records": [count], "bytes": [held]})
            parts, held, count, k = [], 0, 0, k + 1
            return out

        for batch in batches:
            for page, url, html, refers in zip(*(batch.column(i) for i in range(4)), strict=True):
                parts.append(member(build(page.as_py(), url.as_py(), html.as_py() or b"", refers.as_py())))
                held, count = held + len(parts[-1]), count + 1
                if held >= segment:
                    yield close()
        if parts:
            yield close()

    return written(rows.mapInArrow(run, MANIFEST), "warc-manifest")


RECORDS = "page_id long, payload_bytes long, payload_digest string, record_type string, refers_to long, file string, offset long, gap_bytes long, reason string"


def read_archives(manifest: DataFrame, folder: str) -> DataFrame:
    """Records and gaps of the files that the manifest names. Gaps have no digest but ``gap_bytes`` and a reason.

    A response's digest is computed from its payload and must be the stated one,
    else the record is a gap. A revisit states the digest and length of its response.
    """
    files = manifest.sparkSession.read.format("binaryFile").option("pathGlobFilter", "*.warc.gz").load(folder)
    files = files.select("path", "content").withColumn("file", F.element_at(F.split("path", "/"), -1)).join(manifest.select("file"), "file", "left_semi").select("file", "content")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for name, content in zip(batch.column(0), batch.column(1), strict=True):
                rows = []
                for x in salvage(content.as_py()):
                    if isinstance(x, Gap):
                        rows.append((None, None, None, None, None, name.as_py(), x.offset, x.length, x.reason))
                        continue
                    h, kind = x.headers, x.headers.get("warc-type")
                    number = lambda k: int(h[k]) if h.get(k, "").lstrip("-").isdigit() else None  # noqa: B023, E731
                    stated = h.get("warc-payload-digest", "").removeprefix("sha1:")
                    if kind == "response" and digest(x.payload) != stated:
                        rows.append((None, None, None, None, None, name.as_py(), x.offset, x.length, "payload digest does not fit"))
                        continue
                    size = len(x.payload) if kind == "response" else number("x-payload-length")
                    rows.append((number("x-page-id"), size, stated, kind, number("x-refers-to-page"), name.as_py(), x.offset, None, None))
                cols = list(zip(*rows, strict=True)) or [()] * 9
                yield pa.RecordBatch.from_arrays([pa.array(c, pa.string() if i in (2, 3, 5, 8) else pa.int64()) for i, c in enumerate(cols)], [c.split()[0] for c in RECORDS.split(", ")])

    return files.mapInArrow(run, RECORDS)


def quarantined(read: DataFrame) -> DataFrame:
    """(file, offset, gap_bytes, reason) of every gap: what to write to a table after salvaging archives."""
    return read.where("reason is not null").select("file", "offset", "gap_bytes", "reason")


def lost_records(manifest: DataFrame, read: DataFrame) -> DataFrame:
    """(file, records, found) of the files that gave fewer records than the manifest states."""
    found = read.where("reason is null").groupBy(F.col("file").alias("f_file")).agg(F.count("*").alias("found"))
    both = manifest.join(found, F.col("file") == F.col("f_file"), "left")
    return both.select("file", "records", F.coalesce("found", F.lit(0)).alias("found")).where("found < records")


def archive_round_trip(pages: DataFrame) -> DataFrame:
    """Writes every page, reads the archives back and returns what they say of each page; an error if a record is lost."""
    folder = new_path(pages.sparkSession, "warc")
    manifest = write_archives(pages, folder)
    if not manifest.take(1):
        return pages.sparkSession.createDataFrame([], RECORDS).select("page_id", "payload_bytes", "payload_digest", "record_type", "refers_to")
    read = written(read_archives(manifest, folder), "warc-read")
    if lost := lost_records(manifest, read).take(1):
        raise RuntimeError(f"{lost[0]['file']} gave {lost[0]['found']} of {lost[0]['records']} records; gaps: {quarantined(read).take(5)}")
    return read.where("reason is null").select("page_id", "payload_bytes", "payload_digest", "record_type", "refers_to")
