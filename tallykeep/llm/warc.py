"""WARC archives: writing with segmentation and revisits, and reading back with reassembly.

Long blocks are cut into a first record and continuation records. Spark's text writer writes the records, as it copies
bytes and adds the CR LF CR LF that ends a WARC record. Reading groups the segments by their origin, orders them by
segment number, checks the total length and decodes chunked transfer framing.
"""

from __future__ import annotations

import base64
import hashlib
import re
import uuid

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tallykeep.llm import common

common.ship(__name__)

DATE = "2024-01-01T00:00:00Z"
SPACE = uuid.UUID("6ba7b811-9dad-11d1-80b4-00c04fd430c8")
#: Bytes of a block in one record, and of a chunk; payloads of over CHUNKED_FROM bytes are sent in chunks.
SEGMENT, CHUNK, CHUNKED_FROM = 32_768, 8_192, 4_096
RECORDS_IN_FILE = 5_000


def sha1_base32(data: bytes) -> str:
    return base64.b32encode(hashlib.sha1(data).digest()).decode()


def chunked(payload: bytes) -> bytes:
    parts = [b"%x\r\n%b\r\n" % (len(p), p) for i in range(0, len(payload), CHUNK) for p in [payload[i : i + CHUNK]]]
    return b"".join(parts) + b"0\r\n\r\n"


def unchunked(body: bytes) -> bytes:
    """The payload of chunked framing; ValueError if it is broken."""
    out, at = [], 0
    while True:
        end = body.index(b"\r\n", at)
        size = int(body[at:end].split(b";")[0], 16)
        at = end + 2
        if not size:
            return b"".join(out)
        if len(body) < at + size + 2 or body[at + size : at + size + 2] != b"\r\n":
            raise ValueError("broken chunk")
        out.append(body[at : at + size])
        at += size + 2


def record(kind: str, record_id: str, fields: dict[str, object], block: bytes) -> bytes:
    """A record without the CR LF CR LF behind it."""
    lines = ["WARC/1.1", f"WARC-Type: {kind}", f"WARC-Record-ID: <{record_id}>", f"WARC-Date: {DATE}", *(f"{k}: {v}" for k, v in fields.items() if v is not None), f"Content-Length: {len(block)}"]
    return "\r\n".join(lines).encode() + b"\r\n\r\n" + block


def record_id(page_id: int | None, digest: str) -> str:
    return f"urn:uuid:{uuid.uuid5(SPACE, f'{page_id}/{digest}')}"


def records_of(page_id: int | None, url: str | None, payload: bytes, first_id: int | None, segment: int) -> list[bytes]:
    digest = sha1_base32(payload)
    own = record_id(page_id, digest)
    target = re.sub(r"[\x00-\x20\x7f]", lambda m: f"%{ord(m[0]):02X}", url) if url else None
    fields = {"WARC-Target-URI": target, "WARC-Page-ID": page_id, "WARC-Payload-Digest": f"sha1:{digest}", "Content-Type": "application/http; msgtype=response"}
    if first_id is not None and first_id != page_id:
        fields |= {"WARC-Profile": "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest", "WARC-Refers-To": f"<{record_id(first_id, digest)}>", "WARC-Refers-To-Page-ID": first_id}
        return [record("revisit", own, fields, b"HTTP/1.1 200 OK\r\nContent-Type: text/html\r\nContent-Length: %d\r\n\r\n" % len(payload))]
    if len(payload) > CHUNKED_FROM:
        block = b"HTTP/1.1 200 OK\r\nContent-Type: text/html\r\nTransfer-Encoding: chunked\r\n\r\n" + chunked(payload)
    else:
        block = b"HTTP/1.1 200 OK\r\nContent-Type: text/html\r\nContent-Length: %d\r\n\r\n%b" % (len(payload), payload)
    if len(block) <= segment:
        return [record("response", own, fields, block)]
    parts = [block[i : i + segment] for i in range(0, len(block), segment)]
    out = [record("response", own, fields | {"WARC-Segment-Number": 1}, parts[0])]
    for i, part in enumerate(parts[1:], 2):
        more = {"WARC-Segment-Number": i, "WARC-Segment-Origin-ID": f"<{own}>", "WARC-Segment-Total-Length": len(block) if i == len(parts) else None}
        out.append(record("continuation", f"urn:uuid:{uuid.uuid5(SPACE, f'{own}#{i}')}", more, part))
    return out


def writing(segment: int):
    def run(batches):
        for batch in batches:
            ids, urls, firsts = (c.to_pylist() for c in (batch.column(0), batch.column(1), batch.column(3)))
            for a, pages in common.pieces(batch.column(2), 1 << 21):
                b = a + len(pages)
                yield pa.RecordBatch.from_arrays([pa.array([r for x in zip(ids[a:b], urls[a:b], pages, firsts[a:b]) for r in records_of(x[0], x[1], x[2] or b"", x[3], segment)], pa.binary())], ["value"])

    return run


def write_archives(pages: DataFrame, path: str, least: int = 0, segment: int = SEGMENT, compression: str = "none", id_col: str = "page_id", url_col: str = "url", html_col: str = "html") -> None:
    """A response or revisit record for every row, with continuation records, in WARC files at path.

    Of rows with equal payloads of at least `least` bytes that with the smallest id is a response and the others
    revisit it; smaller payloads are all responses. Null html: an empty payload. Null ids come after all others.
    Rows that repeat an id and its payload are all responses, or all revisits. compression: none or gzip, of files.
    """
    rows = pages.select(pages[id_col].cast("long").alias("page_id"), pages[url_col].alias("url"), F.coalesce(pages[html_col], F.lit("")).alias("html"))
    digest = F.sha1(F.encode("html", "UTF-8"))
    large = rows.filter(F.octet_length("html") >= least)
    # written down first: where few payloads repeat, Spark sees that and moves no page
    repeated = common.cut(large.groupBy(digest.alias("digest")).agg(F.min("page_id").alias("first_id"), F.count(F.lit(1)).alias("n")).filter("n > 1").select("digest", "first_id"), "warc-repeated")
    marked = rows.join(repeated, (digest == repeated["digest"]) & (F.octet_length("html") >= least), "left").select("page_id", "url", "html", "first_id")
    out = marked.mapInArrow(common.tidy(writing(segment)), "value binary").select(F.col("value").cast("string").alias("value"))
    out.write.option("lineSep", "\r\n\r\n").option("compression", compression).option("maxRecordsPerFile", RECORDS_IN_FILE).text(path)


def parsed(data: bytes):
    """(headers by lower-case name, block) of each record."""
    at = 0
    while at < len(data):
        end = data.index(b"\r\n\r\n", at)
        lines = data[at:end].decode("utf-8").split("\r\n")
        if not lines[0].startswith("WARC/"):
            raise ValueError(f"no record at byte {at}")
        head = {k.lower(): v.strip() for k, _, v in (x.partition(":") for x in lines[1:])}
        size = int(head["content-length"])
        block = data[end + 4 : end + 4 + size]
        at = end + 4 + size
        if len(block) != size or data[at : at + 4] != b"\r\n\r\n":
            raise ValueError("a record is cut off")
        at += 4
        yield head, block


def payload_of(block: bytes) -> tuple[int, bytes]:
    """(declared or real length, payload) of an HTTP response."""
    head, _, body = block.partition(b"\r\n\r\n")
    fields = {k.strip().lower(): v.strip() for k, _, v in (x.partition(b":") for x in head.split(b"\r\n")[1:])}
    if fields.get(b"transfer-encoding") == b"chunked":
        body = unchunked(body)
        return len(body), body
    return int(fields.get(b"content-length", len(body))), body


PART_NAMES = ["origin", "segment", "total", "page_id", "record_type", "refers_to", "payload_bytes", "payload_digest", "block"]
PART_TYPES = [pa.string(), pa.int32(), pa.int64(), pa.int64(), pa.string(), pa.int64(), pa.int64(), pa.string(), pa.binary()]
PART_SCHEMA = "origin string, segment int, total bigint, page_id bigint, record_type string, refers_to bigint, payload_bytes bigint, payload_digest string, block binary"


def number(text: str | None) -> int | None:
    return None if text is None else int(text)


def part_of(head: dict[str, str], block: bytes) -> tuple:
    kind, segment = head["warc-type"], head.get("warc-segment-number")
    about = (number(head.get("warc-page-id")), kind, number(head.get("warc-refers-to-page-id")))
    if segment is not None:
        return (head.get("warc-segment-origin-id", head["warc-record-id"]), int(segment), number(head.get("warc-segment-total-length")), *about, None, None, block)
    size, payload = payload_of(block)
    digest = head["warc-payload-digest"].partition(":")[2]
    if kind != "revisit" and digest != sha1_base32(payload):
        raise ValueError(f"digest of {head['warc-record-id']}")
    return (head["warc-record-id"], None, None, *about, size, digest, None)


def reading(batches):
    import gzip

    for batch in batches:
        for data in batch.column(0).to_pylist():
            rows = [part_of(*r) for r in parsed(gzip.decompress(data) if data[:2] == b"\x1f\x8b" else data)]
            for k in range(0, len(rows), 1000):
                yield pa.RecordBatch.from_arrays([pa.array(list(x), t) for x, t in zip(zip(*rows[k : k + 1000]), PART_TYPES)], PART_NAMES)


def joining(batches):
    for batch in batches:
        rows = []
        for x in batch.to_pylist():
            block, parts = b"".join(p["block"] for p in x["parts"]), x["parts"]
            whole = [p["segment"] for p in parts] == list(range(1, len(parts) + 1)) and parts[-1]["total"] == len(block)
            size, payload = payload_of(block) if whole else (None, None)
            rows.append((parts[0]["page_id"], parts[0]["record_type"], parts[0]["refers_to"], size, sha1_base32(payload) if whole else None, whole))
        yield pa.RecordBatch.from_arrays([pa.array(list(c), t) for c, t in zip(zip(*rows), [*PART_TYPES[3:8], pa.bool_()])] if rows else [pa.array([], t) for t in [*PART_TYPES[3:8], pa.bool_()]], [*PART_NAMES[3:8], "whole"])


def read_archives(spark: SparkSession, path: str) -> DataFrame:
    """(page_id, record_type, refers_to, payload_bytes, payload_digest, whole) for every logical record in the files at path.

    whole is false, and bytes and digest null, where segments are missing or the total length is wrong. A revisit's
    bytes and digest are those of the full payload that it had. Segments of one record may lie in several files.
    """
    files = spark.read.format("binaryFile").option("pathGlobFilter", "part-*").load(path).select("content")
    parts = common.cut(files.mapInArrow(common.tidy(reading), PART_SCHEMA), "warc-parts")
    alone = parts.filter("segment IS NULL").select(*PART_NAMES[3:8], F.lit(True).alias("whole"))
    about = F.struct("segment", "total", "page_id", "record_type", "refers_to", "block")
    # a group has the segments of one record, which its length bounds; the same segment read twice counts once
    groups = parts.filter("segment IS NOT NULL").groupBy("origin", "segment").agg(F.first(about).alias("part")).groupBy("origin").agg(F.array_sort(F.collect_list("part")).alias("parts"))
    schema = "page_id bigint, record_type string, refers_to bigint, payload_bytes bigint, payload_digest string, whole boolean"
    return alone.unionByName(groups.select("parts").mapInArrow(joining, schema))


def archived(pages: DataFrame, least: int = 0, segment: int = SEGMENT, **columns) -> DataFrame:
    """Write the pages as WARC files in the shared folder and read them back."""
    spark = pages.sparkSession
    path = common.shared_dir(spark, "warc")
    write_archives(pages, path, least, segment, **columns)
    return read_archives(spark, path)


def base32_sql(hex_text: str) -> str:
    """DuckDB SQL: upper-case base32 of 40 hex digits, 5 bits at a time."""
    value = f"CAST(('0x' || substr({hex_text}, CAST(floor((5 * i) / 4) AS BIGINT) + 1, 2) || '') AS BIGINT)"
    # two hex digits hold the 5 bits from bit 5 * i % 4 on; behind the last digit a 0 stands in
    return f"list_aggregate(list_transform(range(32), lambda i: substr('ABCDEFGHIJKLMNOPQRSTUVWXYZ234567', CAST(({value.replace(hex_text, f'({hex_text} || chr(48))')} >> (3 - (5 * i) % 4)) & 31 AS BIGINT) + 1, 1)), 'string_agg', '')"


PAGES_SQL = f"""
WITH p AS (SELECT page_id, coalesce(html, '') AS html, sha1(coalesce(html, '')) AS h FROM pages),
f AS (SELECT h, min(page_id) AS first_id FROM p GROUP BY h)
SELECT page_id, CAST(strlen(html) AS BIGINT) AS payload_bytes, {base32_sql("p.h")} AS payload_digest,
       CASE WHEN page_id = first_id THEN 'response' ELSE 'revisit' END AS record_type, CASE WHEN page_id <> first_id THEN first_id END AS refers_to
FROM p JOIN f USING (h)
"""
