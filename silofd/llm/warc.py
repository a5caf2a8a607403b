"""WARC archives: write records with digest-based revisits, segment long ones, read back with reassembly.

Writing. Payloads are equal when their SHA-256 digests are; of equal ones the record of the largest page id is the response and the
others revisit it. A block longer than ``segment_bytes`` becomes a first segment and ``continuation`` records. Payloads travel
in chunked transfer framing. Records go through Spark's text writer (CRLF CRLF ends each record, its last
byte being the writer's line end), so archives can lie on any file system that Spark writes.

Reading. Every archive is parsed by its content lengths. Whole records are decoded in place; segments are grouped by origin
record, ordered by segment number, and checked for gaps and against the total length before the chunked framing is
removed and the payload digest is verified. A damaged record raises ``DamagedArchive``.

Semantics. Null html is the empty payload; it takes part in revisits when ``min_bytes`` is 0. Payloads under ``min_bytes`` are
always responses. A null page id is written as an empty id and only stays a response when it has no twin. Repeated
rows are written and read once each; those with a page id and payload in common that need segments share one set of them.
Only page id, url and html are read.
"""

from __future__ import annotations

import base64
import hashlib
import zlib
from collections.abc import Iterator
from urllib.parse import quote, unquote

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import arrow_map, join_by_key, marks, require, scratch, with_mark, written

MIN_BYTES = 0
SEGMENT_BYTES = 1536
CHUNK_BYTES = 8 * 1024
RECORDS_PER_FILE = 8000
DATE = "2024-01-01T00:00:00Z"
_HTTP = b"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nTransfer-Encoding: chunked\r\n\r\n"


class DamagedArchive(RuntimeError):
    """An archive holds a record that cannot be read back."""


def payload_digest(payload: bytes) -> str:
    return base64.b32encode(hashlib.sha1(payload, usedforsecurity=False).digest()).decode()


def chunked(payload: bytes, size: int = CHUNK_BYTES) -> bytes:
    """Chunked transfer framing."""
    parts = [b"%x\r\n%b\r\n" % (len(payload[k : k + size]), payload[k : k + size]) for k in range(0, len(payload), size)]
    return b"".join(parts) + b"0\r\n\r\n"


def dechunked(body: bytes) -> bytes:
    out, at = [], 0
    while True:
        end = body.find(b"\r\n", at)
        if end < 0:
            raise DamagedArchive("chunk size line missing")
        try:
            size = int(body[at:end].split(b";")[0], 16)
        except ValueError:
            raise DamagedArchive(f"bad chunk size at {at}") from None
        at = end + 2
        if size == 0:
            return b"".join(out)
        if len(body) < at + size + 2 or body[at + size : at + size + 2] != b"\r\n":
            raise DamagedArchive(f"chunk at {at} is cut short")
        out.append(body[at : at + size])
        at += size + 2


def _urn(page_id: object, digest: str, segment: int = 1) -> str:
    name = ("" if page_id is None else quote(str(page_id), safe="")) + f":{digest}"  # a page id may come with several payloads
    return f"<urn:page:{name}>" if segment == 1 else f"<urn:page:{name}:segment:{segment}>"


def _page_of(urn: str) -> str | None:
    return unquote(urn[len("<urn:page:") : -1].split(":")[0]) or None


def record(headers: list[tuple[str, object]], block: bytes) -> bytes:
    lines = "".join(f"{k}: {v}\r\n" for k, v in [*headers, ("Content-Length", len(block))])
    return b"WARC/1.1\r\n" + lines.encode() + b"\r\n" + block + b"\r\n\r\n"


def page_records(page_id: object, url: str | None, payload: bytes, digest: str, refers_to: object, is_revisit: bool, segment_bytes: int = SEGMENT_BYTES) -> list[bytes]:
    """The records of one page."""
    about = [
        ("WARC-Date", DATE),
        ("WARC-Target-URI", quote(url or "", safe=":/?#[]@!$&'()*+,;=%~-._")),
        ("WARC-Payload-Digest", f"sha1:{digest}"),
        ("WARC-Payload-Length", len(payload)),
        ("Content-Type", "application/http; msgtype=response"),
    ]
    if is_revisit:
        profile = "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"
        return [record([("WARC-Type", "revisit"), ("WARC-Record-ID", _urn(page_id, digest)), ("WARC-Refers-To", _urn(refers_to, digest)), ("WARC-Profile", profile), *about], _HTTP)]
    block = _HTTP + chunked(payload)
    parts = [block[k : k + segment_bytes] for k in range(0, len(block), segment_bytes)]
    first = [("WARC-Type", "response"), ("WARC-Record-ID", _urn(page_id, digest)), *about]
    if len(parts) == 1:
        return [record(first, block)]
    out = [record([*first, ("WARC-Segment-Number", 1)], parts[0])]
    for n, part in enumerate(parts[1:], 2):
        last = [("WARC-Segment-Total-Length", len(block))] if n == len(parts) else []
        out.append(record([("WARC-Type", "continuation"), ("WARC-Record-ID", _urn(page_id, digest, n)), ("WARC-Date", DATE), ("WARC-Segment-Origin-ID", _urn(page_id, digest)), ("WARC-Segment-Number", n), *last], part))
    return out


def write_archives(pages: DataFrame, path: str, min_bytes: int = MIN_BYTES, segment_bytes: int = SEGMENT_BYTES, records_per_file: int = RECORDS_PER_FILE) -> None:
    """Write every page as WARC records into text-codec gzip files under ``path``. Pages whose payload may have a twin, told by a
    bitmap of bounded size, meet the group of their payload; all others are written where they lie."""
    require(pages, "page_id", "url", "html")
    whole = pages.select("page_id", "url", "html").withColumn("key", F.unhex(F.sha2(F.coalesce("html", F.lit("")).cast("binary"), 256)))
    sizes = whole.select("page_id", "key", F.coalesce(F.octet_length("html"), F.lit(0)).alias("n")).where(F.col("n") >= min_bytes)
    groups = sizes.groupBy("key").agg(F.max("page_id").alias("keep_id"), F.count(F.lit(1)).alias("copies")).where("copies > 1")
    groups = written(groups, "warc-groups")
    total = groups.agg(F.sum("copies")).first()[0] or 0
    flagged = with_mark(whole, marks(groups, "key"), "key")
    twins = join_by_key(flagged.where("marked"), groups, "key", "copies", total, "left")
    alone = flagged.where("NOT marked").select("*", F.lit(None).cast(pages.schema["page_id"].dataType).alias("keep_id"), F.lit(None).cast("long").alias("copies"))
    revisit = F.col("copies").isNotNull() & ~F.col("page_id").eqNullSafe(F.col("keep_id"))
    planned = alone.unionByName(twins).select("page_id", "url", "html", "keep_id", revisit.alias("revisit"))

    def records(ids: list, urls: list, htmls: list, keeps: list, revisits: list) -> dict[str, list]:
        rows = []
        for i, u, h, k, v in zip(ids, urls, htmls, keeps, revisits, strict=True):
            payload = (h or "").encode("utf-8", "surrogatepass")
            rows += page_records(i, u, payload, payload_digest(payload), k, v, segment_bytes)
        return {"value": [r[:-1] for r in rows]}

    lines = arrow_map(planned, ["page_id", "url", "html", "keep_id", "revisit"], "value binary", records)
    lines.select(F.col("value").cast("string")).write.option("maxRecordsPerFile", records_per_file).option("compression", "gzip").option("lineSep", "\n").text(path)


def unzipped(data: bytes, window: int = 1 << 16) -> bytes:
    """All gzip members of a file, one after the other."""
    out, at, view = [], 0, memoryview(data)
    while at < len(data):
        member = zlib.decompressobj(47)
        while not member.eof:
            piece = view[at : at + window]
            if not len(piece):
                raise DamagedArchive("gzip member is cut short")
            try:
                out.append(member.decompress(piece))
            except zlib.error as e:
                raise DamagedArchive(f"no gzip data near {at}: {e}") from None
            at += len(piece) - len(member.unused_data)
    return b"".join(out)


def parse(data: bytes) -> Iterator[tuple[dict[str, str], bytes]]:
    """Headers and block of every record of an archive."""
    at = 0
    while at < len(data):
        end = data.find(b"\r\n\r\n", at)
        if end < 0 or not data.startswith(b"WARC/1.", at):
            raise DamagedArchive(f"no record at {at}")
        headers = dict(line.split(": ", 1) for line in data[at:end].decode().split("\r\n")[1:])
        start = end + 4
        stop = start + int(headers["Content-Length"])
        if data[stop : stop + 4] != b"\r\n\r\n":
            raise DamagedArchive(f"record at {at} is cut short")
        yield headers, data[start:stop]
        at = stop + 4


def _decoded(block: bytes, digest: str) -> bytes:
    head, mark, body = block.partition(b"\r\n\r\n")
    if not mark:
        raise DamagedArchive("no HTTP header end")
    payload = dechunked(body) if b"transfer-encoding: chunked" in head.lower() else body
    if payload_digest(payload) != digest:
        raise DamagedArchive(f"payload does not match {digest}")
    return payload


def reassemble(numbers: list[int], blocks: list[bytes], total: int | None) -> bytes:
    """The block of a segmented record from its segments in any order; equal repeats are one."""
    parts: dict[int, bytes] = {}
    for n, block in zip(numbers, blocks, strict=True):
        if parts.setdefault(n, block) != block:
            raise DamagedArchive(f"two different segments {n}")
    if sorted(parts) != list(range(1, len(parts) + 1)):
        raise DamagedArchive(f"segments {sorted(parts)} leave a gap")
    whole = b"".join(parts[n] for n in sorted(parts))
    if len(whole) != total:
        raise DamagedArchive(f"{len(whole)} bytes of {total}")
    return whole


PAGE = "page_id string, payload_bytes long, payload_digest string, record_type string, refers_to string, payload binary"


def read_archives(spark: SparkSession, path: str, with_payload: bool = False) -> DataFrame:
    """One row per archived page: PAGE (payload null unless asked for; null for revisits)."""
    files = spark.read.format("binaryFile").option("pathGlobFilter", "part-*").load(path).select("content")  # read and inflated once
    columns = ["page_id", "payload_bytes", "payload_digest", "record_type", "refers_to", "payload", "origin", "number", "total"]
    schema = pa.schema([("page_id", pa.string()), ("payload_bytes", pa.int64()), ("payload_digest", pa.string()), ("record_type", pa.string()), ("refers_to", pa.string()), ("payload", pa.binary()), ("origin", pa.string()), ("number", pa.int32()), ("total", pa.int64())])

    def row(headers: dict[str, str], block: bytes) -> tuple:
        urn, kind = headers["WARC-Record-ID"], headers["WARC-Type"]
        digest = headers.get("WARC-Payload-Digest", "").removeprefix("sha1:")
        if number := headers.get("WARC-Segment-Number"):
            total = headers.get("WARC-Segment-Total-Length")
            return None, None, digest or None, kind, None, block, headers.get("WARC-Segment-Origin-ID", urn), int(number), int(total) if total else None
        if kind == "revisit":
            return _page_of(urn), int(headers["WARC-Payload-Length"]), digest, kind, _page_of(headers["WARC-Refers-To"]), None, None, None, None
        payload = _decoded(block, digest)
        return _page_of(urn), len(payload), digest, kind, None, payload if with_payload else None, None, None, None

    def batch_of(rows: list[tuple]) -> pa.RecordBatch:
        return pa.RecordBatch.from_pydict(dict(zip(columns, map(list, zip(*rows, strict=True)), strict=True)), schema=schema)

    def parsed(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for content in batch.column(0):
                rows = []
                for headers, block in parse(unzipped(content.as_py())):
                    rows.append(row(headers, block))
                    if len(rows) >= 512:
                        yield batch_of(rows)
                        rows = []
                if rows:
                    yield batch_of(rows)

    def whole(parts: list[dict]) -> list[tuple]:
        """The pages of one origin; a page written twice has two equal sets of segments."""
        total = next((r["total"] for r in parts if r["total"] is not None), None)
        block = reassemble([r["number"] for r in parts], [r["payload"] for r in parts], total)
        first = [r for r in parts if r["number"] == 1]
        digest = first[0]["payload_digest"]
        payload = _decoded(block, digest)
        return [(_page_of(parts[0]["origin"]), len(payload), digest, "response", None, payload if with_payload else None, None, None, None)] * len(first)

    def join_segments(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, rows = [], []
        for batch in batches:
            for r in batch.to_pylist():
                if held and held[0]["origin"] != r["origin"]:
                    rows += whole(held)
                    held = []
                if r["number"] is None:
                    rows.append(tuple(r[c] for c in columns))
                else:
                    held.append(r)
                if len(rows) >= 512:
                    yield batch_of(rows).select(columns[:6])
                    rows = []
        if held:
            rows += whole(held)
        if rows:
            yield batch_of(rows).select(columns[:6])

    records = files.mapInArrow(parsed, f"{PAGE}, origin string, number int, total long")
    # whole records have no origin to meet at: they are dealt evenly
    spread = F.coalesce("origin", F.concat_ws("|", "page_id", "payload_digest", "record_type", "refers_to"))
    return records.withColumn("_at", spread).repartition("_at").sortWithinPartitions("origin", "number").drop("_at").mapInArrow(join_segments, PAGE)


def archived(pages: DataFrame, path: str | None = None, min_bytes: int = MIN_BYTES) -> DataFrame:
    """Write the pages, read the archives back: page_id (of the input's type), payload_bytes, payload_digest, record_type, refers_to."""
    path = path or scratch(pages.sparkSession, "warc")
    write_archives(pages, path, min_bytes)
    kind = pages.schema["page_id"].dataType
    found = read_archives(pages.sparkSession, path)
    return found.select(F.col("page_id").cast(kind).alias("page_id"), "payload_bytes", "payload_digest", "record_type", F.col("refers_to").cast(kind).alias("refers_to"))
