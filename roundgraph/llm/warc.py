"""WARC archives: written with segmented, chunk-framed payloads and revisits, read back and reassembled.

A record's HTTP block goes out in chunked transfer framing. Blocks over ``segment_bytes`` are cut into a
first record and continuation records, which name their origin, their number and, the last, the total
length. Reading groups continuations by origin, orders them by segment number, verifies the total length,
takes the framing off and checks the payload against its digest.

Of records with equal payloads of at least ``revisit_bytes`` the one with the largest page_id is the
response and the others revisit it; rows that repeat that page_id are responses too. Null html is an empty
payload; null page_ids are kept and are never revisited by others; null urls are left out of the record.
"""

from __future__ import annotations

import base64
import gzip
import hashlib
from collections.abc import Iterator

import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import map_rows, shared_dir, slices
from .images import read_images, write_images

REVISIT_BYTES = 1000
SEGMENT_BYTES = 16_384
CHUNK_BYTES = 4096
IMAGE_BYTES = 4 << 20
IMAGES_PER_FILE = 4
END = b"\r\n\r\n"
VERSION = b"WARC/1.1"
PROFILE = "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"
DATE = "2000-01-01T00:00:00Z"


def chunked(payload: bytes, size: int = CHUNK_BYTES) -> bytes:
    parts = []
    for at in range(0, len(payload), size):
        chunk = payload[at : at + size]
        parts += [b"%x\r\n" % len(chunk), chunk, b"\r\n"]
    return b"".join([*parts, b"0\r\n\r\n"])


def unchunked(body: bytes) -> bytes:
    """Payload of a chunk-framed body; extensions after a chunk's size are passed over."""
    parts, at = [], 0
    while True:
        line = body.index(b"\r\n", at)
        size = int(body[at:line].split(b";")[0], 16)
        if not size:
            return b"".join(parts)
        at = line + 2
        if body[at + size : at + size + 2] != b"\r\n":
            raise ValueError(f"chunk at byte {at} isn't {size} bytes long")
        parts.append(body[at : at + size])
        at += size + 2


def record(kind: str, record_id: str, fields: dict[str, object], block: bytes) -> bytes:
    head = {"WARC-Type": kind, "WARC-Record-ID": f"<{record_id}>", "WARC-Date": DATE, **fields, "Content-Length": len(block)}
    lines = [f"{k}: {v}".encode() for k, v in head.items() if v is not None]
    return b"\r\n".join([VERSION, *lines, b"", block])


def page_records(page_id, url, payload: bytes, digest: str, refers_to, copy: str, segment_bytes: int) -> list[bytes]:
    """The records of one page, each without its closing line ends."""
    record_id = f"urn:page:{page_id}:{digest[:16]}:{copy}"
    name = "sha1:" + base64.b32encode(bytes.fromhex(digest)).decode()
    common = {"X-Page-Id": page_id, "WARC-Target-URI": url and url.replace("\r", "%0D").replace("\n", "%0A"), "WARC-Payload-Digest": name, "Content-Type": "application/http; msgtype=response"}
    head = "HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\n"
    if refers_to is not None:
        block = f"{head}Content-Length: {len(payload)}\r\n\r\n".encode()
        more = {"WARC-Profile": PROFILE, "WARC-Refers-To": f"<urn:page:{refers_to}:{digest[:16]}>"}
        return [record("revisit", record_id, common | more, block)]
    block = f"{head}Transfer-Encoding: chunked\r\n\r\n".encode() + chunked(payload)
    if len(block) <= segment_bytes:
        return [record("response", record_id, common, block)]
    out, cuts = [], range(0, len(block), segment_bytes)
    for n, at in enumerate(cuts, 1):
        part = block[at : at + segment_bytes]
        if n == 1:
            out.append(record("response", record_id, common | {"WARC-Segment-Number": 1}, part))
            continue
        fields = {"WARC-Segment-Origin-ID": f"<{record_id}>", "WARC-Segment-Number": n}
        if n == len(cuts):
            fields["WARC-Segment-Total-Length"] = len(block)
        out.append(record("continuation", f"{record_id}:{n}", fields, part))
    return out


def parse(image: bytes) -> Iterator[tuple[dict[str, str], int, int]]:
    """(fields, start and end of the block) of each record of an archive."""
    at = 0
    while at < len(image):
        if not image.startswith(VERSION, at):
            raise ValueError(f"no record at byte {at}")
        close = image.index(END, at)
        lines = image[at:close].decode("utf-8").split("\r\n")[1:]
        fields = dict(line.split(": ", 1) for line in lines)
        start = close + 4
        end = start + int(fields["Content-Length"])
        yield fields, start, end
        if image[end : end + 4] != END:
            raise ValueError(f"record at byte {at} isn't closed")
        at = end + 4


def http_payload(block: bytes) -> tuple[bytes, int]:
    """Payload and the length that the HTTP head states (or the payload's own)."""
    close = block.index(END)
    head = dict(line.split(": ", 1) for line in block[:close].decode().split("\r\n")[1:])
    body = block[close + 4 :]
    if head.get("Transfer-Encoding") == "chunked":
        body = unchunked(body)
        return body, len(body)
    return body, int(head.get("Content-Length", len(body)))


def marked_revisits(pages: DataFrame, key: str, html: str, url: str, revisit_bytes: int) -> DataFrame:
    """(page_id, url, payload, digest, refers_to). The largest id of a payload is found by partial maxima, so a
    payload that many pages share sends one row from each task; its pages spread again as a skewed join splits."""
    rows = pages.select(
        F.col(key).cast("long").alias("page_id"),
        (F.col(url) if url in pages.columns else F.lit(None)).cast("string").alias("url"),
        F.coalesce(F.col(html).cast("binary"), F.lit(b"")).alias("payload"),
    ).withColumn("digest", F.sha1("payload"))
    large = rows.where(F.octet_length("payload") >= revisit_bytes)
    keepers = large.groupBy("digest").agg(F.max("page_id").alias("keeper"), F.count("*").alias("n")).where("n > 1 and keeper is not null").drop("n")
    refers = F.when(~F.col("page_id").eqNullSafe(F.col("keeper")), F.col("keeper"))
    return rows.join(keepers, "digest", "left").select("page_id", "url", "payload", "digest", refers.alias("refers_to"))


def write_archives(pages: DataFrame, path: str, key: str = "page_id", html: str = "html", url: str = "url", revisit_bytes: int = REVISIT_BYTES, segment_bytes: int = SEGMENT_BYTES) -> None:
    """Writes all pages below path, in gzip files of some 16 MB of records."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        task, n, image, size = TaskContext.get().partitionId(), 0, [], 0
        for part in slices(batches):
            for row in part.to_pylist():
                records = page_records(row["page_id"], row["url"], row["payload"], row["digest"], row["refers_to"], f"{task:x}.{n:x}", segment_bytes)
                n += 1
                for r in records:
                    if image and size + len(r) > IMAGE_BYTES:
                        yield pa.RecordBatch.from_arrays([pa.array([END.join(image)], pa.binary())], ["image"])
                        image, size = [], 0
                    image.append(r)
                    size += len(r)
        if image:
            yield pa.RecordBatch.from_arrays([pa.array([END.join(image)], pa.binary())], ["image"])

    rows = marked_revisits(pages, key, html, url, revisit_bytes)
    write_images(rows.mapInArrow(run, "image binary"), path, "image", END.decode(), IMAGES_PER_FILE, "gzip")


RECORDS = "page_id long, url string, record_type string, refers_to long, payload_bytes long, payload_digest string, payload binary"


def _row(fields: dict[str, str], block: bytes) -> dict:
    payload, stated = http_payload(block)
    revisit = fields["WARC-Type"] == "revisit"
    digest = base64.b32decode(fields["WARC-Payload-Digest"].removeprefix("sha1:")).hex()
    if not revisit and hashlib.sha1(payload).hexdigest() != digest:
        raise ValueError(f"payload of {fields['WARC-Record-ID']} differs from its digest")
    page, refers = fields.get("X-Page-Id"), fields.get("WARC-Refers-To")
    return {
        "page_id": None if page is None else int(page),
        "url": fields.get("WARC-Target-URI"),
        "record_type": fields["WARC-Type"],
        "refers_to": int(refers.split(":")[2]) if refers else None,
        "payload_bytes": stated,
        "payload_digest": digest,
        "payload": None if revisit else payload,
    }


SEGMENTS = "origin string, number int, total long, head string, block binary"


def read_archives(spark: SparkSession, path: str) -> DataFrame:
    """RECORDS of every archive below path; revisits have no payload but its length and digest.

    Whole records are decoded where they are read; only segments are shuffled, by origin.
    """
    files = read_images(spark, path).select("content")

    def whole(cols: dict) -> dict:
        rows = []
        for image in map(gzip.decompress, cols["content"]):
            for fields, start, end in parse(image):
                if "WARC-Segment-Number" not in fields:
                    rows.append(_row(fields, image[start:end]))
        return {n: [r[n] for r in rows] for n in (c.split()[0] for c in RECORDS.split(", "))}

    def segment(cols: dict) -> dict:
        rows = []
        for image in map(gzip.decompress, cols["content"]):
            for fields, start, end in parse(image):
                if number := fields.get("WARC-Segment-Number"):
                    origin = fields.get("WARC-Segment-Origin-ID", fields["WARC-Record-ID"])
                    total = fields.get("WARC-Segment-Total-Length")
                    head = "\r\n".join(f"{k}: {v}" for k, v in fields.items()) if number == "1" else None
                    rows.append((origin, int(number), total and int(total), head, image[start:end]))
        return dict(zip((c.split()[0] for c in SEGMENTS.split(", ")), zip(*rows) if rows else [[]] * 5))

    def assemble(cols: dict) -> dict:
        rows = []
        for parts, total, head in zip(cols["parts"], cols["total"], cols["head"]):
            block = b"".join(p["block"] for p in parts)
            if [p["number"] for p in parts] != list(range(1, len(parts) + 1)) or total != len(block):
                raise ValueError(f"segments of {head and head.split()[:4]} are not whole")
            rows.append(_row(dict(line.split(": ", 1) for line in head.split("\r\n")), block))
        return {n: [r[n] for r in rows] for n in (c.split()[0] for c in RECORDS.split(", "))}

    one_file = lambda f: lambda: f
    complete = map_rows(files, RECORDS, one_file(whole))
    groups = map_rows(files, SEGMENTS, one_file(segment)).groupBy("origin").agg(
        F.array_sort(F.collect_list(F.struct("number", "block"))).alias("parts"), F.max("total").alias("total"), F.max("head").alias("head")
    )
    return complete.union(map_rows(groups.select("parts", "total", "head"), RECORDS, one_file(assemble)))


def archive_roundtrip(pages: DataFrame, **options) -> DataFrame:
    """Writes pages to archives in the shared folder and reads those."""
    path = f"{shared_dir(pages.sparkSession)}/warc"
    write_archives(pages, path, **options)
    return read_archives(pages.sparkSession, path)
