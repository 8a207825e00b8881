"""WARC archives with an index written first and read through coalesced byte ranges.

Writing: each task appends its records, one gzip member each, to archives of its own and reports one index row
per record (archive, offset, length, URL, digest). The index is committed as Parquet, so rows of a lost attempt
never count; the archive such an attempt leaves behind is named by nobody.
Reading: the index rows of the wanted records are sorted by archive and offset, neighbouring ranges are merged
into one read, and every payload is checked against its digest.

Defined cases: null html is an empty payload; a null url is left out of the header and null in the index; a row
without page_id is always a response and is never referred to; rows that repeat the winning page_id with the same
payload are all responses. Further columns of the input, whatever their names, are ignored.
"""

from __future__ import annotations

import base64
import hashlib
import uuid
import zlib
from collections.abc import Iterator

import pyarrow as pa
from pyarrow import fs as arrow_fs
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .shared import parallelism, stored, work_folder

INDEX_SCHEMA = "page_id long, url string, record_type string, payload_digest string, archive string, offset long, length long"
RECORD_SCHEMA = "page_id long, payload_bytes long, payload_digest string, record_type string, refers_to long"
ID_PREFIX = "urn:x-page:"
# fixed values: header names and the revisit profile of the WARC 1.1 format
PROFILE = "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"


def _uri(page_id: int | None) -> str:
    return f"<{ID_PREFIX}{'none' if page_id is None else page_id}>"


def _page(uri: str) -> int | None:
    text = uri.strip("<>").removeprefix(ID_PREFIX)
    return None if text == "none" else int(text)


def record_bytes(page_id, url, payload: bytes, digest: str, refers_to, date: str) -> bytes:
    """One record; a revisit keeps the HTTP header with the payload's length, not the payload."""
    kind = "response" if refers_to is None else "revisit"
    http = f"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: {len(payload)}\r\n\r\n".encode()
    block = http + payload if kind == "response" else http
    head = ["WARC/1.1", f"WARC-Type: {kind}", f"WARC-Record-ID: {_uri(page_id)}", f"WARC-Date: {date}"]
    if url is not None:
        head.append("WARC-Target-URI: " + "".join(c if c > " " else f"%{ord(c):02X}" for c in url))
    head.append(f"WARC-Payload-Digest: sha1:{digest}")
    if kind == "revisit":
        head += [f"WARC-Refers-To: {_uri(refers_to)}", f"WARC-Profile: {PROFILE}"]
    head += ["Content-Type: application/http; msgtype=response", f"Content-Length: {len(block)}"]
    return "\r\n".join(head).encode() + b"\r\n\r\n" + block + b"\r\n\r\n"


def parse_record(raw: bytes) -> tuple[dict[str, str], bytes, bytes]:
    """Header fields, HTTP header and payload."""
    head, _, rest = raw.partition(b"\r\n\r\n")
    fields = dict(line.split(": ", 1) for line in head.decode().split("\r\n")[1:])
    block = rest[: int(fields["Content-Length"])]
    http, _, payload = block.partition(b"\r\n\r\n")
    return fields, http, payload


def with_references(pages: DataFrame) -> DataFrame:
    """Adds the payload and, for every row that repeats a payload, the page it refers to.

    The winners come from an aggregation with map-side combine over digests alone, so a payload that a third of
    the pages share costs one row per task; the join back is a plain equi-join that AQE may split.
    """
    rows = pages.select(
        F.col("page_id").cast("long").alias("page_id"), F.col("url").cast("string").alias("url"), F.coalesce(F.col("html").cast("string"), F.lit("")).alias("html")
    ).withColumn("sha", F.sha1(F.col("html").cast("binary")))
    winners = rows.groupBy("sha").agg(F.max("page_id").alias("winner"))
    return rows.join(winners, "sha", "left").select(
        "page_id", "url", "html", F.when(F.col("page_id") < F.col("winner"), F.col("winner")).alias("refers_to")
    )


def write_archives(pages: DataFrame, folder: str, max_archive_bytes: int = 1 << 30, date: str = "1970-01-01T00:00:00Z") -> DataFrame:
    """Write all pages as WARC records below ``folder`` and return the committed index."""

    def write(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        store, base = arrow_fs.FileSystem.from_uri(f"{folder}/archives")
        store.create_dir(base, recursive=True)
        sink, name, at = None, "", 0
        try:
            for batch in batches:
                rows = []
                for row in batch.to_pylist():
                    if sink is None or at >= max_archive_bytes:
                        if sink is not None:
                            sink.close()
                        name, at = f"{uuid.uuid4().hex}.warc.gz", 0
                        sink = store.open_output_stream(f"{base}/{name}", compression=None)
                    payload = row["html"].encode()
                    digest = base64.b32encode(hashlib.sha1(payload).digest()).decode()
                    member = zlib.compressobj(5, zlib.DEFLATED, 31)
                    raw = record_bytes(row["page_id"], row["url"], payload, digest, row["refers_to"], date)
                    data = member.compress(raw) + member.flush()
                    sink.write(data)
                    kind = "response" if row["refers_to"] is None else "revisit"
                    rows.append((row["page_id"], row["url"], kind, digest, name, at, len(data)))
                    at += len(data)
                yield pa.RecordBatch.from_arrays(
                    [pa.array(c, t) for c, t in zip(zip(*rows, strict=True), _INDEX_TYPES, strict=True)] if rows else [pa.array([], t) for t in _INDEX_TYPES],
                    names=_INDEX_NAMES,
                )
        finally:
            if sink is not None:
                sink.close()

    return stored(with_references(pages).mapInArrow(write, INDEX_SCHEMA), folder, "index")


_INDEX_NAMES = ["page_id", "url", "record_type", "payload_digest", "archive", "offset", "length"]
_INDEX_TYPES = [pa.int64(), pa.string(), pa.string(), pa.string(), pa.string(), pa.int64(), pa.int64()]


def coalesced(spans: list[tuple[int, int]], max_gap: int, max_range: int) -> Iterator[tuple[int, int, list[int]]]:
    """Merge sorted (offset, length) spans into reads: offset, length, and the spans each serves."""
    begin, end, held = 0, -1, []
    for i, (offset, length) in enumerate(spans):
        if held and (offset - end > max_gap or offset + length - begin > max_range):
            yield begin, end - begin, held
            held = []
        if not held:
            begin, end = offset, offset
        end = max(end, offset + length)
        held.append(i)
    if held:
        yield begin, end - begin, held


def read_records(index: DataFrame, folder: str, max_gap: int = 64 << 10, max_range: int = 8 << 20, stripe: int = 64 << 20) -> DataFrame:
    """Read the records that ``index`` names, verifying digests; payloads stay in the task that reads them."""

    def read(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        store, base = arrow_fs.FileSystem.from_uri(f"{folder}/archives")
        for batch in batches:
            rows, out, i = batch.to_pylist(), [], 0
            while i < len(rows):
                j = i
                while j < len(rows) and rows[j]["archive"] == rows[i]["archive"]:
                    j += 1
                with store.open_input_file(f"{base}/{rows[i]['archive']}") as source:
                    spans = [(r["offset"], r["length"]) for r in rows[i:j]]
                    for begin, size, served in coalesced(spans, max_gap, max_range):
                        data = source.read_at(size, begin)
                        for k in served:
                            raw = zlib.decompress(data[spans[k][0] - begin : spans[k][0] - begin + spans[k][1]], 31)
                            out.append(_checked(raw, rows[i + k]))
                i = j
            yield pa.RecordBatch.from_arrays(
                [pa.array([r[c] for r in out], t) for c, t in enumerate([pa.int64(), pa.int64(), pa.string(), pa.string(), pa.int64()])],
                names=["page_id", "payload_bytes", "payload_digest", "record_type", "refers_to"],
            )

    n = parallelism(index.sparkSession)
    wanted = index.select("archive", "offset", "length", "payload_digest").withColumn("stripe", F.expr(f"offset div {stripe}"))
    return wanted.repartition(n, "archive", "stripe").sortWithinPartitions("archive", "offset").mapInArrow(read, RECORD_SCHEMA)


def _checked(raw: bytes, row: dict) -> tuple:
    fields, http, payload = parse_record(raw)
    digest = fields["WARC-Payload-Digest"].removeprefix("sha1:")
    page, kind = _page(fields["WARC-Record-ID"]), fields["WARC-Type"]
    if digest != row["payload_digest"]:
        raise ValueError(f"index and record of page {page} disagree")
    if kind == "revisit":
        length = int(http.rpartition(b"Content-Length: ")[2])
        return page, length, digest, kind, _page(fields["WARC-Refers-To"])
    if base64.b32encode(hashlib.sha1(payload).digest()).decode() != digest:
        raise ValueError(f"payload of page {page} is damaged")
    return page, len(payload), digest, kind, None


def round_trip(pages: DataFrame) -> DataFrame:
    """Write every page, then read every record back from its archive."""
    folder = work_folder(pages.sparkSession)
    return read_records(write_archives(pages, folder), folder)


ROUND_TRIP_SQL = """
WITH p AS (SELECT page_id, encode(coalesce(html, '')) AS body FROM pages),
d AS (SELECT page_id, octet_length(body) AS n, upper(sha1(body)) AS h FROM p),
e AS (SELECT *, max(page_id) OVER (PARTITION BY h) AS winner FROM d)
SELECT page_id, n::BIGINT AS payload_bytes,
  array_to_string(list_transform(range(32), lambda i: substr('ABCDEFGHIJKLMNOPQRSTUVWXYZ234567',
    (1 + (('0x' || substr(h, (1 + 10 * (i // 8))::INT, 10))::BIGINT >> (35 - 5 * (i % 8))::INT) % 32)::INT, 1)), '') AS payload_digest,
  CASE WHEN page_id < winner THEN 'revisit' ELSE 'response' END AS record_type,
  CASE WHEN page_id < winner THEN winner END AS refers_to
FROM e
"""
