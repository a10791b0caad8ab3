"""WARC archives: a writer with one gzip member a record, and a reader that salvages damaged files.

Records are made on the executors and written by Spark's own text sink, so they reach any store that Spark
writes.  A row of the sink is a file: members one after the other, ``file_bytes`` of them or little more.  The sink puts a
separator after it; a gzip member of under 16 MB ends with a zero byte, which is left to the separator.  A larger one is
followed by an empty member, whose last byte serves.

The reader takes files whole, checks each member's checksum, block length and payload digest, and after a failure searches for
the next valid member (or version line), recovers what follows and reports the bytes between as a gap.  Inside
a member too, and in what a damaged member gave before it broke, records that pass their own checks are recovered.

Edge cases: null html is an empty payload; rows that repeat the largest page_id of a payload are all
responses; a null page_id is written as an absent one and counts as the smallest; a null url leaves its header out;
an empty table gives no records; further columns are not read.
"""

from __future__ import annotations

import base64
import hashlib
import re
import zlib
from collections.abc import Iterator
from urllib.parse import quote

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .base import fresh_path, settle

VERSION = b"WARC/1.1"
MAGIC = b"\x1f\x8b\x08"
VERSION_LINE = re.compile(rb"WARC/[0-9]+\.[0-9]+\r\n")
HTTP = b"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\n\r\n"
PROFILE = "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"
EMPTY_MEMBER = zlib.compressobj(0, zlib.DEFLATED, 31).flush()
READ = (
    "path string, at long, size long, gap string, page_id long, record_type string, refers_to long, "
    "payload_bytes long, payload_digest string, url string, payload binary"
)


def base32_sha1(raw: bytes) -> str:
    return base64.b32encode(hashlib.sha1(raw).digest()).decode()


def _uri(page_id: int | None) -> str:
    return f"<urn:page:{'' if page_id is None else page_id}>"


def record(page_id: int | None, url: str | None, payload: bytes, response: bool, refers_to: int | None, date: str) -> bytes:
    """One record, not compressed.  A revisit has the HTTP head only, and the length of the payload it stands for."""
    block = HTTP + payload if response else HTTP
    head = [
        VERSION.decode(), f"WARC-Type: {'response' if response else 'revisit'}", f"WARC-Record-ID: {_uri(page_id)}", f"WARC-Date: {date}",
        f"WARC-Payload-Digest: sha1:{base32_sha1(payload)}", f"WARC-Block-Digest: sha1:{base32_sha1(block)}",
        f"X-Payload-Length: {len(payload)}", "Content-Type: application/http; msgtype=response", f"Content-Length: {len(block)}",
    ]
    if url is not None:
        head.append("WARC-Target-URI: " + quote(url, safe="".join(map(chr, range(33, 127)))))
    if not response:
        head += [f"WARC-Profile: {PROFILE}", f"WARC-Refers-To: {_uri(refers_to)}"]
    return "\r\n".join(head).encode() + b"\r\n\r\n" + block + b"\r\n\r\n"


def member(raw: bytes, level: int = 3) -> bytes:
    """A gzip member of ``raw`` that ends with a zero byte."""
    gz = zlib.compressobj(level, zlib.DEFLATED, 31)
    out = gz.compress(raw) + gz.flush()
    return out if out[-1] == 0 else out + EMPTY_MEMBER


def write(pages: DataFrame, path: str, min_payload: int = 0, file_bytes: int = 32 << 20, date: str = "1970-01-01T00:00:00Z") -> None:
    """Archive pages (page_id, url, html) under ``path``.

    Of equal payloads of at least ``min_payload`` bytes the one with the largest page_id is the response
    and the others revisit it; smaller ones are all responses.
    """
    named = pages.select("page_id", "url", F.coalesce("html", F.lit("")).alias("html")).withColumn("sha", F.unhex(F.sha1("html")))
    # Summed before the shuffle, and a table of its own, so that the join can split a payload that very many pages share.
    firsts = named.filter(F.octet_length("html") >= min_payload).groupBy("sha").agg(F.max("page_id").alias("first"), F.count("*").alias("n"))
    firsts = settle(firsts.filter("n > 1").drop("n"), "first_payloads")

    def run(batches):
        held, size = [], 0
        whole = lambda: pa.RecordBatch.from_arrays([pa.array([b"".join(held)[:-1]], pa.binary())], ["value"])
        for batch in batches:
            for i in range(batch.num_rows):
                page_id, url, html, first = (batch.column(c)[i].as_py() for c in range(4))
                response = first is None or page_id == first
                held.append(member(record(page_id, url, html.encode(), response, None if response else first, date)))
                size += len(held[-1])
                if size >= file_bytes:
                    yield whole()
                    held, size = [], 0
        if held:
            yield whole()

    rows = named.join(firsts.hint("merge"), "sha", "left").select("page_id", "url", "html", "first")
    files = rows.mapInArrow(run, "value binary").select(F.col("value").cast("string").alias("value"))
    files.write.option("lineSep", "\x00").option("maxRecordsPerFile", 1).text(path)


def parse(raw: bytes, at: int = 0) -> tuple[dict[str, str], bytes, int]:
    """Headers, block and end of the record at ``at``; ValueError says what check failed."""
    if not VERSION_LINE.match(raw, at):
        raise ValueError("no version line")
    end = raw.find(b"\r\n\r\n", at)
    if end < 0:
        raise ValueError("headers without an end")
    lines = raw[at:end].decode("utf-8", "replace").split("\r\n")[1:]
    head = {k.strip().lower(): v.strip() for k, _, v in (line.partition(":") for line in lines)}
    if not re.fullmatch("[0-9]+", head.get("content-length", "")):
        raise ValueError("no content length")
    stop = end + 4 + int(head["content-length"])
    if raw[stop : stop + 4] != b"\r\n\r\n":
        raise ValueError("block of another length")
    block = raw[end + 4 : stop]
    if (told := head.get("warc-block-digest")) and told != f"sha1:{base32_sha1(block)}":
        raise ValueError("block digest differs")
    return head, block, stop + 4


def _payload(head: dict[str, str], block: bytes) -> bytes | None:
    """A response's payload, checked; None for other records."""
    if head.get("warc-type") != "response":
        return None
    payload = block.partition(b"\r\n\r\n")[2] if "application/http" in head.get("content-type", "") else block
    if (told := head.get("warc-payload-digest")) and told != f"sha1:{base32_sha1(payload)}":
        raise ValueError("payload digest differs")
    return payload


def _inflate(data: memoryview, at: int, step: int = 1 << 16) -> tuple[bytes, int, str | None]:
    """The member at ``at``, where it ends, and what broke it if it did; then the bytes are those before the break."""
    gz, parts, why = zlib.decompressobj(31), [], None
    try:
        while not gz.eof:
            if at >= len(data):
                why = "member cut short"
                break
            parts.append(gz.decompress(data[at : at + step]))
            at += min(step, len(data) - at)
    except zlib.error as e:
        why = f"member: {e}"
    return b"".join(parts), at - len(gz.unused_data), why


def _records(raw: bytes) -> Iterator[tuple[int, int, str | None, dict[str, str], bytes | None]]:
    """(at, size, gap, headers, payload) of the records of plain bytes, and of the gaps between them."""
    at, bad, why = 0, None, ""
    while at < len(raw):
        try:
            head, block, end = parse(raw, at)
            payload = _payload(head, block)
        except ValueError as e:
            if bad is None:
                bad, why = at, str(e)
            following = VERSION_LINE.search(raw, at + 1)
            at = following.start() if following else len(raw)
            continue
        if bad is not None:
            yield bad, at - bad, why, {}, None
            bad = None
        yield at, end - at, None, head, payload
        at = end
    if bad is not None:
        yield bad, len(raw) - bad, why, {}, None


def salvage(data: bytes) -> Iterator[tuple[int, int, str | None, dict[str, str], bytes | None]]:
    """(at, size, gap, headers, payload) of all records and gaps of a file; ``gap`` says why bytes were passed over.

    What lies between two valid members or plain records is one gap.  A gap inside a sound member has its place, and size 0 as no
    byte of the file is lost with it; records from a damaged member have size 0 too, as its bytes are a gap's.
    Compressed and plain records may stand in one file.
    """
    view, at, bad, why = memoryview(data), 0, None, ""
    starts = re.compile(re.escape(MAGIC) + b"|" + VERSION_LINE.pattern)
    while at < len(data):
        if data[at : at + 3] == MAGIC:
            raw, end, broken = _inflate(view, at)
            found = list(_records(raw))
            sound = [x for x in found if x[2] is None]
            inner = [(at, 0, f"{x[2]}, {x[1]} bytes at {x[0]} of the member", {}, None) for x in found if x[2] and (sound or not broken)]
            if not broken and not sound and found:
                broken, inner = found[0][2], []
        else:
            sound, inner, broken = [], [], None
            try:
                head, block, end = parse(data, at)
                sound = [(at, end - at, None, head, _payload(head, block))]
            except ValueError as e:
                broken = str(e)
        if broken:
            for x in sound:
                yield at, 0, None, x[3], x[4]
            if bad is None:
                bad, why = at, broken
            following = starts.search(data, at + 1)
            at = following.start() if following else len(data)
            continue
        if bad is not None:
            yield bad, at - bad, why, {}, None
            bad = None
        for x in sound:
            yield at, end - at, None, x[3], x[4]
        yield from inner
        at = end
    if bad is not None:
        yield bad, len(data) - bad, why, {}, None


def read(spark: SparkSession, path: str, payloads: bool = True) -> DataFrame:
    """Records and gaps of the archives under ``path``; a gap's row has a reason in ``gap`` and no record."""
    number = re.compile(r"<urn:page:(-?\d+)>")

    def page(text: str | None) -> int | None:
        m = number.match(text or "")
        return int(m[1]) if m else None

    def run(batches):
        for batch in batches:
            for name, content in zip(batch.column(0).to_pylist(), batch.column(1)):
                columns: list[list] = [[] for _ in range(11)]
                for at, size, gap, head, payload in salvage(content.as_py()):
                    told = head.get("x-payload-length", "")
                    n = len(payload) if payload is not None else int(told) if told.isdigit() else None
                    digest = head.get("warc-payload-digest", "").removeprefix("sha1:") or None
                    row = (name, at, size, gap, page(head.get("warc-record-id")), head.get("warc-type"), page(head.get("warc-refers-to")), n, digest, head.get("warc-target-uri"), payload if payloads else None)
                    for column, value in zip(columns, row):
                        column.append(value)
                kinds = [pa.string(), pa.int64(), pa.int64(), pa.string(), pa.int64(), pa.string(), pa.int64(), pa.int64(), pa.string(), pa.string(), pa.binary()]
                names = [f.split()[0] for f in READ.split(", ")]
                yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(columns, kinds)], names)

    files = spark.read.format("binaryFile").load(path).select("path", "content")
    return files.mapInArrow(run, READ)


def round_trip(pages: DataFrame, path: str | None = None, **options) -> DataFrame:
    """Archive pages and read the archives back, without payloads."""
    path = path or fresh_path(pages.sparkSession, "warc")
    write(pages, path, **options)
    return read(pages.sparkSession, path, payloads=False)
