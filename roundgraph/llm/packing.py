"""Best-fit packing with large-item matching, planned on the histogram of piece lengths.

Documents become token ids with an end id; longer ones are cut to the sequence length. Which lengths
share a sequence depends on the counts of lengths only, so the plan is made from one count for each
length (at most ``capacity`` rows, whatever the corpus) and each piece finds its place from its length
and its rank among the pieces of that length.

Nulls and empty texts are the end id alone. Repeated rows are packed as often as they stand there.
"""

from __future__ import annotations

import bisect
from collections import Counter, defaultdict
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from .common import slices, stored, utf8
from .tokens import TEXT_ROWS, encoder, vocabulary_path

CAPACITY = 2048
END_ID = 0


@dataclass
class Pattern:
    """``count`` sequences, numbered from ``first``, that hold the same lengths."""

    lengths: list[int]
    count: int
    first: int = 0


def match_large(counts: Counter, capacity: int) -> list[Pattern]:
    """Sequences of one or two pieces over a third of the capacity: the longest takes the longest that fits."""
    left = Counter({s: n for s, n in counts.items() if 3 * s > capacity and n})
    sizes = sorted(left)
    out = []
    while sizes:
        size = sizes[-1]
        at = bisect.bisect_right(sizes, capacity - size) - 1
        mate = sizes[at] if at >= 0 else None
        if mate is None:
            n, lengths = left[size], [size]
        elif mate == size:
            n, lengths = left[size] // 2, [size, size]
            if not n:
                at = at - 1
                mate = sizes[at] if at >= 0 else None
                n, lengths = 1, [size] if mate is None else [size, mate]
        else:
            n, lengths = min(left[size], left[mate]), [size, mate]
        out.append(Pattern(lengths, n))
        for s in lengths:
            left[s] -= n
        for s in set(lengths):
            if not left[s]:
                sizes.pop(bisect.bisect_left(sizes, s))
    return out


def plan(counts: Counter, capacity: int = CAPACITY) -> list[Pattern]:
    """Patterns that hold each length as often as counted: small pieces go where the least room is left."""
    gaps: dict[int, list[Pattern]] = defaultdict(list)
    rooms: list[int] = []

    def put(pattern: Pattern) -> None:
        room = capacity - sum(pattern.lengths)
        if room not in gaps or not gaps[room]:
            bisect.insort(rooms, room)
        gaps[room].append(pattern)

    for pattern in match_large(counts, capacity):
        put(pattern)
    for size in sorted((s for s, n in counts.items() if n and 3 * s <= capacity), reverse=True):
        n = counts[size]
        while n:
            at = bisect.bisect_left(rooms, size)
            if at == len(rooms):
                each = capacity // size
                if n >= each:
                    put(Pattern([size] * each, n // each))
                    n %= each
                else:
                    put(Pattern([size] * n, 1))
                    n = 0
                continue
            room = rooms[at]
            pattern = gaps[room].pop()
            if not gaps[room]:
                rooms.pop(at)
            each = min(room // size, n)
            taken = min(pattern.count, n // each)
            if taken < pattern.count:
                put(Pattern(pattern.lengths, pattern.count - taken))
            put(Pattern([*pattern.lengths, *[size] * each], taken))
            n -= each * taken
    done = [p for ps in gaps.values() for p in ps]
    first = 0
    for pattern in done:
        pattern.first, first = first, first + pattern.count
    return done


@dataclass
class Slots:
    """For one length: ranks from ``since[i]`` on go to sequences from ``first[i]`` on, at ``offset[i]``."""

    since: np.ndarray
    first: np.ndarray
    offset: np.ndarray


def slots(patterns: list[Pattern]) -> dict[int, Slots]:
    rows = defaultdict(list)
    filled: Counter = Counter()
    for p in patterns:
        offset = 0
        for size in p.lengths:
            rows[size].append((filled[size], p.first, offset))
            filled[size] += p.count
            offset += size
    return {s: Slots(*(np.array(c, np.int64) for c in zip(*r))) for s, r in rows.items()}


PIECES = "doc_id long, piece int, start long, length long, ids binary, shard int, rank long"


def pieces(docs: DataFrame, key: str = "doc_id", text: str = "text", vocabulary: str | None = None, capacity: int = CAPACITY, end_id: int = END_ID) -> DataFrame:
    """The pieces of every document, each with its rank among those of its length in its shard (input task)."""
    vocabulary = vocabulary or vocabulary_path()
    tail = np.array([end_id], "<u4").tobytes()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        shard, ranks = TaskContext.get().partitionId(), Counter()
        ids = encoder(vocabulary).ids
        for part in slices(batches, TEXT_ROWS):
            out = []
            for k, full in zip(part.column(0).to_pylist(), ids(part.column(1).to_pylist())):
                full += tail
                for i, at in enumerate(range(0, len(full), 4 * capacity)):
                    raw = full[at : at + 4 * capacity]
                    size = len(raw) // 4
                    out.append((k, i, at // 4, size, raw, shard, ranks[size]))
                    ranks[size] += 1
            kinds = (pa.int64(), pa.int32(), pa.int64(), pa.int64(), pa.binary(), pa.int32(), pa.int64())
            cols = list(zip(*out)) or [()] * 7
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(cols, kinds)], [c.split()[0] for c in PIECES.split(", ")])

    return utf8(docs, key, text).mapInArrow(run, PIECES)


def place_pieces(table: DataFrame, capacity: int = CAPACITY) -> DataFrame:
    """Rows of a stored table of pieces with sequence_id and offset in place of shard and rank.

    Only counts of (shard, length) are gathered; of the table, the columns given move in one join with them.
    """
    counts = table.groupBy("shard", "length").agg((F.max("rank") + 1).alias("n"))
    earlier = W.partitionBy("length").orderBy("shard").rowsBetween(W.unboundedPreceding, -1)
    bases = stored(counts.withColumn("base", F.coalesce(F.sum("n").over(earlier), F.lit(0))), "bases")
    histogram = Counter({r.length: r.n for r in bases.groupBy("length").agg(F.sum("n").alias("n")).collect()})
    by_length = slots(plan(histogram, capacity))

    @F.pandas_udf("sequence_id long, offset long")
    def place(length, rank):
        import pandas as pd

        lengths, ranks = length.to_numpy(), rank.to_numpy()
        sequence, offset = np.empty(len(ranks), np.int64), np.empty(len(ranks), np.int64)
        order = np.argsort(lengths, kind="stable")
        cuts = np.flatnonzero(np.diff(lengths[order])) + 1
        for rows in np.split(order, cuts):
            if not len(rows):
                continue
            s = by_length[int(lengths[rows[0]])]
            at = np.searchsorted(s.since, ranks[rows], side="right") - 1
            sequence[rows] = s.first[at] + ranks[rows] - s.since[at]
            offset[rows] = s.offset[at]
        return pd.DataFrame({"sequence_id": sequence, "offset": offset})

    kept = [c for c in table.columns if c not in ("shard", "rank")]
    return (
        # counts grow with the shards: Spark is asked to merge, not to send them to every task
        table.join(bases.select("shard", "length", "base").hint("merge"), ["shard", "length"])
        .withColumn("at", place("length", F.col("base") + F.col("rank")))
        .select(*kept, "at.sequence_id", "at.offset")
    )


def pack_documents(docs: DataFrame, key: str = "doc_id", text: str = "text", vocabulary: str | None = None, capacity: int = CAPACITY) -> DataFrame:
    """(doc_id, piece, start, length, ids, sequence_id, offset) of every piece; the texts are encoded once."""
    return place_pieces(stored(pieces(docs, key, text, vocabulary, capacity), "pieces"), capacity)


def packed_digests(docs: DataFrame, key: str = "doc_id", text: str = "text", vocabulary: str | None = None, capacity: int = CAPACITY) -> DataFrame:
    """As pack_documents, with the checksum of the stored ids in place of the ids, which then never move."""
    table = stored(pieces(docs, key, text, vocabulary, capacity), "pieces")
    return place_pieces(table.withColumn("ids_crc32", F.crc32("ids")).drop("ids"), capacity)


def sequences(packed: DataFrame) -> DataFrame:
    """(sequence_id, ids binary) from pack_documents: at most ``capacity`` ids meet in a row."""
    parts = packed.groupBy("sequence_id").agg(F.array_sort(F.collect_list(F.struct("offset", "ids"))).alias("parts"))
    return parts.select("sequence_id", F.expr("aggregate(parts, cast('' as binary), (a, p) -> concat(a, p.ids))").alias("ids"))
