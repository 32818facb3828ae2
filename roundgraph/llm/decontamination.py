"""Benchmark decontamination by a distributed positional inverted index of the training texts.

Index: each task turns its documents into segments of up to ``SEGMENT_TOKENS`` words. A segment holds its
sorted vocabulary, the postings (ascending positions) of every term, and where its documents stand;
positions of two documents are ``GAP`` apart, so neither phrases nor proximity reach across. Segments are
written as a table, and no posting is ever shuffled.

Search: the test items come to every segment in blocks of bounded size. The lists of a window's terms,
shifted by their place in the window, are intersected from the rarest on, which gives the exact phrase
matches; for proximity the terms need only stand within ``slop`` words of the rarest one.

A window is ``window`` consecutive words of an item; an item of fewer words, but not none, is one window.
Null texts have no words. Repeated rows, of documents or items, give repeated results or the same item id;
null item ids count as the string "null".
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import zstandard
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import slices, stored, utf8, words

WINDOW = 10
SLOP = 15
GAP = 64
SEGMENT_TOKENS = 1_000_000
#: Bytes of test items that go to the executors at once; more items are searched in further blocks.
BLOCK_BYTES = 16 << 20

INDEX = "segment string, segment_tokens long, vocabulary binary, lists binary, postings binary, doc_ids binary, doc_null binary, doc_tags binary, doc_starts binary, doc_words binary"


class _Counter(dict):
    def __missing__(self, key):
        self[key] = n = len(self)
        return n


def planes(values: np.ndarray) -> bytes:
    """Compressed byte planes of unsigned 32-bit values."""
    return zstandard.ZstdCompressor(level=1).compress(values.astype("<u4").view(np.uint8).reshape(-1, 4).T.tobytes())


def unplanes(raw: bytes) -> np.ndarray:
    return np.frombuffer(zstandard.ZstdDecompressor().decompress(raw), np.uint8).reshape(4, -1).T.copy().view("<u4").ravel()


def build_segment(name: str, keys: list, tags: list[int], counts: list[int], terms: np.ndarray, vocabulary: dict[bytes, int]) -> tuple:
    """terms: the documents' words as numbers of vocabulary, one document after another."""
    n = np.array(counts, np.int64)
    starts = np.concatenate([[0], np.cumsum(n + GAP)])[:-1]
    positions = np.arange(len(terms), dtype=np.int64) + np.repeat(np.arange(len(n)) * GAP, n)
    order = np.argsort(terms, kind="stable")
    sizes = np.bincount(terms, minlength=len(vocabulary))
    ends = np.cumsum(sizes)
    ordered = positions[order]
    deltas = np.diff(ordered, prepend=0)
    heads = (ends - sizes)[sizes > 0]
    deltas[heads] = ordered[heads]
    pack = zstandard.ZstdCompressor(level=1).compress
    return (
        name,
        int(starts[-1] + n[-1]) if len(n) else 0,
        pack(b" ".join(vocabulary)),
        planes(sizes),
        planes(deltas),
        np.array([0 if k is None else k for k in keys], "<i8").tobytes(),
        np.array([k is None for k in keys], np.uint8).tobytes(),
        np.array(tags, "<i8").tobytes(),
        starts.astype("<i8").tobytes(),
        n.astype("<i8").tobytes(),
    )


def build_index(docs: DataFrame, key: str = "doc_id", text: str = "text", segment_tokens: int = SEGMENT_TOKENS) -> DataFrame:
    """Segments (see INDEX) of all documents; a document is never cut, so a long one may make a long segment."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        names = [c.split() for c in INDEX.split(", ")]
        kinds = {"long": pa.int64(), "string": pa.string(), "binary": pa.binary()}
        task, emitted = TaskContext.get().partitionId(), 0

        def emit():
            row = build_segment(f"{task}-{emitted}", keys, tags, counts, np.concatenate(terms), vocabulary)
            return pa.RecordBatch.from_arrays([pa.array([x], kinds[t]) for x, (_, t) in zip(row, names)], [n for n, _ in names])

        keys, tags, counts, terms, vocabulary, total = [], [], [], [], _Counter(), 0
        for part in slices(batches):
            for k, raw, tag in zip(*(part.column(c).to_pylist() for c in range(3))):
                found = words(raw)
                if total and total + len(found) > segment_tokens:
                    yield emit()
                    emitted += 1
                    keys, tags, counts, terms, vocabulary, total = [], [], [], [], _Counter(), 0
                keys.append(k)
                tags.append(tag)
                counts.append(len(found))
                terms.append(np.fromiter(map(vocabulary.__getitem__, found), np.int32, len(found)))
                total += len(found)
        if keys:
            yield emit()

    tagged = utf8(docs.withColumn("_tag", F.xxhash64(text)), key, text, "_tag")
    return tagged.mapInArrow(run, INDEX)


class Segment:
    """Postings of the terms asked for."""

    def __init__(self, row: dict, asked: set[bytes]):
        names = zstandard.ZstdDecompressor().decompress(row["vocabulary"]).split(b" ") if row["vocabulary"] else []
        sizes = unplanes(row["lists"]).astype(np.int64)
        ends = np.cumsum(sizes)
        deltas = unplanes(row["postings"]).astype(np.int64)
        self.tokens = row["segment_tokens"]
        self.doc_ids = np.frombuffer(row["doc_ids"], "<i8")
        self.doc_null = np.frombuffer(row["doc_null"], np.uint8)
        self.tags = np.frombuffer(row["doc_tags"], "<i8")
        self.starts = np.frombuffer(row["doc_starts"], "<i8")
        self.n_words = np.frombuffer(row["doc_words"], "<i8")
        self.postings = {t: np.cumsum(deltas[e - s : e]) for t, s, e in zip(names, sizes.tolist(), ends.tolist()) if t in asked}

    def phrase(self, terms: list[bytes]) -> np.ndarray:
        """Positions at which terms stand one after another."""
        lists = sorted(((self.postings.get(t, NONE), i) for i, t in enumerate(terms)), key=lambda x: len(x[0]))
        at = lists[0][0] - lists[0][1]
        for other, i in lists[1:]:
            if not len(at):
                break
            found = np.searchsorted(other, at + i)
            at = at[(found < len(other)) & (other[np.minimum(found, len(other) - 1)] == at + i)]
        return at

    def near(self, terms: list[bytes], slop: int) -> np.ndarray:
        """Positions of the rarest term (of equally rare ones the first by its bytes) around which all terms stand
        within slop words."""
        lists = sorted((len(self.postings.get(t, NONE)), t) for t in set(terms))
        at = self.postings.get(lists[0][1], NONE)
        for other in (self.postings[t] for _, t in lists[1:]):
            if not len(at):
                break
            found = np.searchsorted(other, at - slop)
            at = at[(found < len(other)) & (other[np.minimum(found, len(other) - 1)] <= at + slop)]
        return at


NONE = np.zeros(0, np.int64)


def item_windows(text: bytes | None, window: int) -> list[list[bytes]]:
    found = words(text)
    return [found[i : i + window] for i in range(max(1, len(found) - window + 1))] if found else []


#: Of each document of a segment with its place there: words, hit runs (start, end from 0), item ids.
MATCHES = "segment string, place int, doc_id long, tag long, n_words long, runs array<long>, items array<string>, near_items array<string>"


def search_block(index: DataFrame, items: list[tuple[str, bytes | None]], window: int, slop: int) -> DataFrame:
    """MATCHES of all documents against one block of items."""
    asked = {w for _, t in items for w in words(t)}
    queries = [(name, wins) for name, t in items if (wins := item_windows(t, window))]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in slices(batches, 1):
            row = part.to_pylist()[0]
            yield from _search(Segment(row, asked), row["segment"])

    def _search(seg: Segment, name: str) -> Iterator[pa.RecordBatch]:
        change = np.zeros(seg.tokens + GAP + 1, np.int32)
        exact: set[tuple[int, str]] = set()
        close: set[tuple[int, str]] = set()

        def documents(at: np.ndarray) -> list[int]:
            return np.unique(np.searchsorted(seg.starts, at, side="right") - 1).tolist()

        for item, windows in queries:
            spread: list[np.ndarray] = []
            for terms in windows:
                if not all(t in seg.postings for t in terms):
                    continue
                at = seg.near(terms, max(slop, len(terms) - 1))
                if not len(at):
                    continue
                close.update((d, item) for d in documents(at))
                at = seg.phrase(terms)
                if len(at):
                    spread.append(at)
                    np.add.at(change, at, 1)
                    np.add.at(change, at + len(terms), -1)
            if spread:
                exact.update((d, item) for d in documents(np.concatenate(spread)))
        edges = np.flatnonzero(np.diff(np.concatenate([[0], np.cumsum(change) > 0, [0]]).astype(np.int8)))
        begin, end = edges[::2], edges[1::2]
        owner = np.searchsorted(seg.starts, begin, side="right") - 1
        runs: dict[int, list[int]] = {}
        for d, a, b in zip(owner.tolist(), begin.tolist(), end.tolist()):
            start = int(seg.starts[d])
            runs.setdefault(d, []).extend((a - start, b - start))
        items_of: dict[int, list[str]] = {}
        near_of: dict[int, list[str]] = {}
        for found, by in ((exact, items_of), (close, near_of)):
            for d, item in sorted(found):
                by.setdefault(d, []).append(item)
        for lo in range(0, len(seg.doc_ids), 4096):
            hi = min(lo + 4096, len(seg.doc_ids))
            ids = pa.array(seg.doc_ids[lo:hi], pa.int64(), mask=seg.doc_null[lo:hi].astype(bool))
            texts = pa.list_(pa.string())
            yield pa.RecordBatch.from_arrays(
                [
                    pa.array([name] * (hi - lo)),
                    pa.array(range(lo, hi), pa.int32()),
                    ids,
                    pa.array(seg.tags[lo:hi]),
                    pa.array(seg.n_words[lo:hi]),
                    pa.array([runs.get(d, []) for d in range(lo, hi)], pa.list_(pa.int64())),
                    pa.array([items_of.get(d, []) for d in range(lo, hi)], texts),
                    pa.array([near_of.get(d, []) for d in range(lo, hi)], texts),
                ],
                [c.split()[0] for c in MATCHES.split(", ")],
            )

    return index.mapInArrow(run, MATCHES)


def item_blocks(benchmark: DataFrame, key: str, text: str, limit: int = BLOCK_BYTES) -> Iterator[list[tuple[str, bytes | None]]]:
    """Items in blocks of at most limit bytes (or one item), one block at a time on the driver."""
    block, size = [], 0
    for row in utf8(benchmark, key, text).toLocalIterator():
        raw = None if row[1] is None else bytes(row[1])
        if block and size + len(raw or b"") > limit:
            yield block
            block, size = [], 0
        block.append(("null" if row[0] is None else str(row[0]), raw))
        size += len(raw or b"") + 16
    yield block


def find_matches(docs: DataFrame, benchmark: DataFrame, key: str = "doc_id", text: str = "text", item_key: str = "item_id", item_text: str = "text", window: int = WINDOW, slop: int = SLOP, block_bytes: int = BLOCK_BYTES) -> DataFrame:
    """One row per document: doc_id, n_words, runs of hit words, items with exact and with close windows.

    Where a window is longer than ``slop`` + 1 words, its terms may stand as far apart as in the window itself.
    """
    if max(slop, window - 1) >= GAP:
        raise ValueError(f"slop and window must be below {GAP}, the distance of two documents in a segment")
    index = stored(build_index(docs, key, text), "index", "none")
    blocks = item_blocks(benchmark, item_key, item_text, block_bytes)
    block, more = next(blocks), next(blocks, None)
    if more is None:
        return search_block(index, block, window, slop)
    every = None
    while block is not None:
        # written block by block, so that the driver holds two blocks at most
        found = stored(search_block(index, block, window, slop), "matches")
        every = found if every is None else every.unionByName(found)
        block, more = more, next(blocks, None)
    merged = every.groupBy("segment", "place", "doc_id", "tag", "n_words").agg(
        F.flatten(F.collect_list("runs")).alias("runs"),
        F.array_sort(F.array_distinct(F.flatten(F.collect_list("items")))).alias("items"),
        F.array_sort(F.array_distinct(F.flatten(F.collect_list("near_items")))).alias("near_items"),
    )

    @F.pandas_udf("array<long>")
    def united(runs):
        def one(flat):
            out: list[int] = []
            for a, b in sorted(zip(flat[::2], flat[1::2])):
                if out and a <= out[-1]:
                    out[-1] = max(out[-1], b)
                else:
                    out += [a, b]
            return out

        return runs.map(one)

    return merged.withColumn("runs", united("runs"))


def decontamination_report(docs: DataFrame, benchmark: DataFrame, **options) -> DataFrame:
    """doc_id, n_words, n_hit, n_items, items_sha256, contaminated, and n_near, the items close by only."""
    items = F.array_sort(F.array_distinct("items"))
    signed = F.transform("runs", lambda x, i: F.when(i % 2 == 1, x).otherwise(-x))
    hit = F.aggregate(signed, F.lit(0).cast("long"), lambda a, x: a + x)
    return find_matches(docs, benchmark, **options).select(
        "doc_id",
        "n_words",
        hit.alias("n_hit"),
        F.size(items).cast("long").alias("n_items"),
        F.sha2(F.array_join(items, ","), 256).alias("items_sha256"),
        (F.size("runs") > 0).alias("contaminated"),
        F.size(F.array_except("near_items", "items")).cast("long").alias("n_near"),
    )


def decontaminated(docs: DataFrame, benchmark: DataFrame, key: str = "doc_id", text: str = "text", **options) -> DataFrame:
    """docs without those whose text holds a window of an item; rows are told apart by id and text digest."""
    bad = find_matches(docs, benchmark, key, text, **options).where(F.size("runs") > 0).select("doc_id", "tag").distinct()
    same = docs[key].eqNullSafe(bad["doc_id"]) & (F.xxhash64(docs[text]) == bad["tag"])
    return docs.join(bad, same, "left_anti")
