"""Token-id files: a zstandard dictionary shared by all documents, each document compressed on its own.

A file is a sequence of blocks. A block is

    magic "RGTB" | u32 length of the header | header (JSON) | index (4 x u64 a document) | frames

with, in the header, the number of documents, the SHA-256 of the dictionary and the length of the index;
an index entry holds doc_id, the first id's place in the whole corpus, the number of ids and the end of
the document's frame, so one short document is read by its entry and its frame alone. The dictionary is
stored beside the files. Documents stand in ascending doc_id order, in the files and across them.

Null doc_ids come first and are kept as the lowest 64-bit value; a null text has no ids but its end id.
Rows that repeat a doc_id are kept, in the order of their ids' checksum.
"""

from __future__ import annotations

import functools
import hashlib
import json
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import zstandard
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import bucket_of, id_bounds, map_rows, shared_dir, slices, stored, utf8
from .images import read_images, write_images
from .tokens import TEXT_ROWS, encoder, vocabulary_path

MAGIC = b"RGTB"
END_ID = 1
#: Documents whose ids train the dictionary, the bytes of the longest text among them, and the dictionary's size.
#: The sample makes frames a little smaller or larger; it changes no result.
SAMPLE_DOCS, SAMPLE_BYTES, DICTIONARY_BYTES = 1000, 65_536, 32_768
BLOCK_BYTES = 4 << 20
#: Documents of a part, a run of doc_ids whose first id's place is counted before the files are written.
PART_ROWS = 1024
LEVEL = 1
NO_ID = -(1 << 63)


def train_dictionary(samples: list[bytes], size: int = DICTIONARY_BYTES) -> bytes:
    """A trained dictionary; the raw samples serve as one where there are too few to train."""
    try:
        return zstandard.train_dictionary(size, [s for s in samples if s]).as_bytes()
    except (zstandard.ZstdError, ValueError):
        return b"".join(samples)[:size]


@functools.cache
def codec(dictionary: bytes) -> tuple[zstandard.ZstdCompressor, zstandard.ZstdDecompressor]:
    shared = zstandard.ZstdCompressionDict(dictionary)
    return (
        zstandard.ZstdCompressor(level=LEVEL, dict_data=shared, write_checksum=False),
        zstandard.ZstdDecompressor(dict_data=shared),
    )


def pack(ids: bytes) -> bytes:
    """The width in bytes, 2 where all ids fit and else 4, and the ids at that width."""
    wide = np.frombuffer(ids, "<u4")
    if len(wide) and wide.max() > 0xFFFF:
        return b"\4" + ids
    return b"\2" + wide.astype("<u2").tobytes()


def unpack(packed: bytes) -> bytes:
    return packed[1:] if packed[0] == 4 else np.frombuffer(packed, "<u2", offset=1).astype("<u4").tobytes()


def write_block(entries: list[tuple[int, int, int, bytes]], dictionary_hash: str) -> bytes:
    """entries: (doc_id, start, number of ids, frame)."""
    ends = np.cumsum([len(e[3]) for e in entries])
    index = np.array([(e[0], e[1], e[2], end) for e, end in zip(entries, ends)], "<i8").tobytes()
    header = json.dumps({"docs": len(entries), "dictionary": dictionary_hash, "index": len(index)}).encode()
    return b"".join([MAGIC, len(header).to_bytes(4, "little"), header, index, *(e[3] for e in entries)])


def read_blocks(image: bytes) -> Iterator[tuple[dict, np.ndarray, memoryview]]:
    """Header, index and frames of each block of a file."""
    view, at = memoryview(image), 0
    while at < len(view) - 1:
        if view[at : at + 4] != MAGIC:
            raise ValueError(f"no block at byte {at}")
        size = int.from_bytes(view[at + 4 : at + 8], "little")
        header = json.loads(bytes(view[at + 8 : at + 8 + size]))
        at += 8 + size
        index = np.frombuffer(view[at : at + header["index"]], "<i8").reshape(-1, 4)
        at += header["index"]
        end = int(index[-1, 3]) if len(index) else 0
        yield header, index, view[at : at + end]
        at += end + 1  # the writer's line end


def read_document(image: bytes, doc_id: int, dictionary: bytes) -> bytes | None:
    """Ids of one document of a file, by its index entry; None if the file doesn't hold it."""
    for _, index, frames in read_blocks(image):
        for i in np.flatnonzero(index[:, 0] == doc_id):
            begin = int(index[i - 1, 3]) if i else 0
            return unpack(codec(dictionary)[1].decompress(frames[begin : int(index[i, 3])]))
    return None


def write_token_files(
    docs: DataFrame,
    path: str,
    key: str = "doc_id",
    text: str = "text",
    vocabulary: str | None = None,
    end_id: int = END_ID,
) -> bytes:
    """Writes the files below path and returns the dictionary, which is also stored there.

    The texts are encoded and compressed where they are read; only frames are sorted by doc_id. Parts of
    neighbouring doc_ids (8,192 at most) are counted first, so that every start is known when blocks are made.
    The dictionary is trained on whole texts, those whose digests are among the lowest share of all digests that
    holds SAMPLE_DOCS documents; equal texts count once, and texts over SAMPLE_BYTES don't serve.
    """
    spark = docs.sparkSession
    vocabulary = vocabulary or vocabulary_path()
    tail = np.array([end_id], "<u4").tobytes()
    body = F.col(text).cast("binary")
    share = min(1.0, SAMPLE_DOCS / max(1, docs.count()))
    cut = min((1 << 63) - 1, -(1 << 63) + int(share * 2.0**64))
    low = docs.select(F.xxhash64(body).alias("digest"), body.alias(text)).where((F.col("digest") <= F.lit(cut)) & F.octet_length(text).between(1, SAMPLE_BYTES))
    sample = low.groupBy("digest").agg(F.min(text).alias(text)).orderBy("digest").limit(SAMPLE_DOCS).select(text)

    def sample_ids():
        ids = encoder(vocabulary).ids
        return lambda cols: {"ids": [pack(i + tail) for i in ids(cols[text])]}

    samples = map_rows(sample, "ids binary", sample_ids)
    dictionary = train_dictionary([bytes(r.ids) for r in samples.collect()])
    spark.createDataFrame([(bytearray(dictionary),)], "dictionary binary").coalesce(1).write.parquet(f"{path}/dictionary")
    digest = hashlib.sha256(dictionary).hexdigest()

    def encode():
        ids, compress = encoder(vocabulary).ids, codec(dictionary)[0].compress

        def step(cols: dict) -> dict:
            full = [i + tail for i in ids(cols[text])]
            return {
                "doc_id": [NO_ID if k is None else k for k in cols[key]],
                "n_tokens": [len(f) // 4 for f in full],
                "crc": [zlib.crc32(f) for f in full],
                "frame": [compress(pack(f)) for f in full],
            }

        return step

    rows = map_rows(utf8(docs, key, text), "doc_id long, n_tokens long, crc long, frame binary", encode, TEXT_ROWS)
    ids = docs.select(F.coalesce(F.col(key).cast("long"), F.lit(NO_ID)).alias("id"))
    frames = stored(rows.withColumn("part", bucket_of(F.col("doc_id"), id_bounds(ids, PART_ROWS))), "frames", "none")
    totals = {r.part: r.n for r in frames.groupBy("part").agg(F.sum("n_tokens").alias("n")).collect()}
    firsts = dict(zip(sorted(totals), [0, *np.cumsum([totals[p] for p in sorted(totals)]).tolist()]))

    def blocks(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        def image():
            return pa.RecordBatch.from_arrays([pa.array([write_block(entries, digest)], pa.binary())], ["image"])

        entries, size, own, at = [], 0, None, 0
        for batch in slices(batches):
            for part, k, n, frame in zip(*(batch.column(c).to_pylist() for c in range(4))):
                if entries and size + len(frame) > BLOCK_BYTES:
                    yield image()
                    entries, size = [], 0
                if part != own:
                    own, at = part, firsts[part]
                entries.append((k, at, n, frame))
                size, at = size + len(frame), at + n
        if entries:
            yield image()

    spread = max(1, int(spark.conf.get("spark.sql.shuffle.partitions")))
    ranged = frames.repartitionByRange(spread, "part").sortWithinPartitions("part", "doc_id", "crc")
    write_images(ranged.select("part", "doc_id", "n_tokens", "frame").mapInArrow(blocks, "image binary"), f"{path}/files", "image", "\n", 4)
    return dictionary


def read_token_files(spark: SparkSession, path: str) -> DataFrame:
    """(doc_id, start, n_tokens, ids binary) of every document in the files below path."""
    dictionary = bytes(spark.read.parquet(f"{path}/dictionary").first().dictionary)
    digest = hashlib.sha256(dictionary).hexdigest()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        inflate = codec(dictionary)[1].decompress
        for part in slices(batches, 1):
            for header, index, frames in read_blocks(part.column(0)[0].as_buffer()):
                if header["dictionary"] != digest:
                    raise ValueError("the block was written with another dictionary")
                begins = np.concatenate([[0], index[:-1, 3]])
                for at in range(0, len(index), 1000):
                    some = index[at : at + 1000]
                    ids = [unpack(inflate(frames[a:b])) for a, b in zip(begins[at : at + 1000].tolist(), some[:, 3].tolist())]
                    yield pa.RecordBatch.from_arrays(
                        [pa.array([None if k == NO_ID else k for k in some[:, 0].tolist()], pa.int64()), pa.array(some[:, 1].copy()), pa.array(some[:, 2].copy()), pa.array(ids, pa.binary())],
                        ["doc_id", "start", "n_tokens", "ids"],
                    )

    return read_images(spark, f"{path}/files").select("content").mapInArrow(run, "doc_id long, start long, n_tokens long, ids binary")


def token_file_roundtrip(docs: DataFrame, key: str = "doc_id", text: str = "text", vocabulary: str | None = None) -> DataFrame:
    """Writes docs to files in the shared folder and reads those."""
    path = f"{shared_dir(docs.sparkSession)}/tokens"
    write_token_files(docs, path, key, text, vocabulary)
    return read_token_files(docs.sparkSession, path)
