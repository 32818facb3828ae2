"""N-gram Jaccard join: a MinHash LSH forest finds candidates, which are verified exactly.

A document is the set of its five-word shingles (a text of fewer words, but not none, is one shingle).
1. Texts with equal sets are one node, whatever their number: copies are never paired.
2. A node's label in each of ``TREES`` prefix tries is a run of ``DEEPEST`` MinHash values of its own. Prefixes are
   shortened until a pair at the threshold shares one in some trie with the target recall: sub-tries below that
   depth (``prefix_depth``) are what nodes must share to be candidates.
3. In each sub-trie, its labels in sorted order, nodes are linked to the first node with the same prefix, from the
   longest prefixes to the shortest, if their signatures may belong to a similar pair; whoever is linked needs no
   shorter prefix. Those not linked to the largest set at the end meet all nodes of the sub-trie. Sub-tries over
   ``group_rows`` nodes do the same by joins and in blocks. Connected nodes form a cluster.
4. Within a cluster, in blocks of bounded size, every pair's Jaccard similarity is computed from shingle hashes.

The result has a row per document: class_id, the smallest doc_id with its text; n_links, how many other
texts are at least ``threshold`` similar; group_id, the smallest doc_id that chains of links lead to. No
pair is ever emitted: blocks return counts and, for each node, the smallest node it is linked to.

Null and empty texts, and texts without words, only equal their exact copies. Null doc_ids count as the
smallest 64-bit integer. Nodes are shingle sets, known by a number of their own: rows that share a doc_id, or
have none, but differ in their texts have links and groups of their own.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import BinaryType

from .common import discard, map_rows, stored, utf8, words

SHINGLE, THRESHOLD = 5, 0.8
TREES, DEEPEST, TARGET_RECALL = 24, 8, 0.99999
VALUES = TREES * DEEPEST
#: How far below the threshold the share of equal MinHash values may lie, in standard deviations.
SIGMAS = 6.0
#: Nodes of a sub-trie, and of a cluster, that are compared in one block, and shingles that are looked at at once.
GROUP_ROWS, BLOCK_ROWS, SLICE_SHINGLES = 1024, 256, 1 << 20
LAST_ID = -(1 << 63)
KEPT_WORDS = 150_000
MULTIPLIER, MIXER = np.uint64(0x9E3779B97F4A7C15), np.uint32(0x9E3779B1)


def recall(depth: int, trees: int, similarity: float) -> float:
    return 1 - (1 - similarity**depth) ** trees


def prefix_depth(threshold: float = THRESHOLD, trees: int = TREES, target: float = TARGET_RECALL) -> int:
    """The longest prefix, shortened until pairs at the threshold are found with the target recall."""
    depth = DEEPEST
    while depth > 1 and recall(depth, trees, threshold) < target:
        depth -= 1
    return depth


def least_agreement(values: int, threshold: float = THRESHOLD) -> float:
    return threshold - SIGMAS * float(np.sqrt(threshold * (1 - threshold) / values))


class Shingler:
    """Distinct 64-bit hashes of the shingles of texts; word hashes are kept for the words met."""

    def __init__(self, size: int = SHINGLE):
        self.size, self.kept = size, {}

    def __call__(self, text: bytes | None) -> np.ndarray:
        found = words(text)
        if not found:
            return np.zeros(0, np.uint64)
        if len(self.kept) > KEPT_WORDS:
            self.kept.clear()
        kept = self.kept
        for w in set(found):
            if w not in kept:
                kept[w] = xxhash.xxh64_intdigest(w)
        one = np.fromiter(map(kept.__getitem__, found), np.uint64, len(found))
        size = min(self.size, len(one))
        out = np.full(len(one) - size + 1, size, np.uint64)
        for i in range(size):
            out = (out * MULTIPLIER) ^ one[i : len(one) - size + 1 + i]
            out ^= out >> np.uint64(29)
        out *= MULTIPLIER
        out ^= out >> np.uint64(32)
        return np.unique(out)


class Signer:
    """Signatures of VALUES 16-bit MinHash values: the upper bytes of all, which tell how similar two nodes may be,
    and then the lower ones."""

    def __init__(self, values: int = VALUES, seed: int = 11):
        random = np.random.default_rng(seed)
        self.a = (random.integers(0, 1 << 31, values, np.uint32) << np.uint32(1) | np.uint32(1))[:, None]
        self.b = random.integers(0, 1 << 32, values, np.uint32)[:, None]

    def __call__(self, shingles: np.ndarray) -> bytes:
        best = np.full(len(self.a), 0xFFFFFFFF, np.uint32)
        low = (shingles ^ (shingles >> np.uint64(31))).astype(np.uint32)
        for at in range(0, len(low), 2048):
            np.minimum(best, (self.a * low[at : at + 2048] + self.b).min(axis=1), out=best)
        # of a least value only the lower bits vary: they are mixed into the upper ones
        return (best * MIXER >> np.uint32(16)).astype("<u2").view(np.uint8).reshape(-1, 2).T[::-1].tobytes()


SIGNED = "doc_id long, h1 long, h2 long, s1 long, s2 long, shingles int, signature binary"


def row_key(key: str, text: str) -> list[Column]:
    """doc_id, h1 and h2: what tells rows apart, the id and 128 bits of the text (hashes with two seeds)."""
    raw = F.coalesce(F.col(text).cast("binary"), F.lit("").cast("binary"))
    own = F.coalesce(F.col(key).cast("long"), F.lit(LAST_ID))
    return [own.alias("doc_id"), F.xxhash64(raw).alias("h1"), F.xxhash64(F.lit("second"), raw).alias("h2")]


def signed(docs: DataFrame, key: str, text: str, shingle: int) -> DataFrame:
    """Hashes of the text and of its shingle set (of the text where there is none), and the signature."""

    def halves(raw: bytes) -> tuple[int, int]:
        digest = xxhash.xxh3_128_digest(raw)
        return int.from_bytes(digest[:8], "little", signed=True), int.from_bytes(digest[8:], "little", signed=True)

    def make():
        shingles, sign = Shingler(shingle), Signer()

        def step(cols: dict) -> dict:
            rows = []
            for k, t, *h in zip(cols["doc_id"], cols["text"], cols["h1"], cols["h2"]):
                own = shingles(t)
                s = halves(own.tobytes()) if len(own) else h
                rows.append((k, *h, *s, len(own), sign(own) if len(own) else None))
            return dict(zip((c.split()[0] for c in SIGNED.split(", ")), zip(*rows))) if rows else {c.split()[0]: [] for c in SIGNED.split(", ")}

        return step

    keyed = docs.select(*row_key(key, text), F.col(text).alias("text"))
    return map_rows(utf8(keyed, "doc_id", "text", "h1", "h2"), SIGNED, make)


def groups(batches: Iterator[pa.RecordBatch], keys: int) -> Iterator[list[tuple]]:
    """Rows that agree in their first columns and come one after another."""
    own: list[tuple] = []
    for batch in batches:
        for row in zip(*(batch.column(i).to_pylist() for i in range(batch.num_columns))):
            if own and own[-1][:keys] != row[:keys]:
                yield own
                own = []
            own.append(row)
    if own:
        yield own


def agreement(left: np.ndarray, right: np.ndarray) -> np.ndarray:
    """How many values each row of left shares with each row of right."""
    out = np.zeros((len(left), len(right)), np.uint16)
    for i in range(left.shape[1]):
        out += left[:, i, None] == right[None, :, i]
    return out


def smallest_connected(ids: np.ndarray, linked: np.ndarray) -> np.ndarray:
    """For each of ids (ascending), the smallest id that the links of a square matrix connect it with."""
    root = np.full(len(ids), -1)
    for i in range(len(ids)):
        if root[i] >= 0:
            continue
        inside = np.zeros(len(ids), bool)
        inside[i] = True
        fresh = inside
        while fresh.any():
            reached = linked[fresh].any(axis=0) & ~inside
            inside |= reached
            fresh = reached
        root[inside] = i
    return ids[root]


def climbed(values: np.ndarray, tree: int, depth: int, least: float) -> np.ndarray:
    """For each row of a sub-trie, the smallest row of the set that it is linked with (see the module's step 3)."""
    n, need = len(values), least * values.shape[1]
    root = np.arange(n)
    if n == 2:
        root[1] = 0 if (values[0] == values[1]).sum() >= need else 1
        return root
    labels = values[:, DEEPEST * tree : DEEPEST * (tree + 1)]
    order = np.lexsort(labels.T[::-1])
    ordered = labels[order]
    shared = np.concatenate([[0], (ordered[1:] == ordered[:-1]).cumprod(axis=1).sum(axis=1)])
    for length in range(DEEPEST, depth - 1, -1):
        starts = np.flatnonzero(shared < length)
        for lo, hi in zip(starts.tolist(), [*starts[1:].tolist(), n]):
            rows = order[lo:hi]
            others = rows[root[rows] != root[rows[0]]]
            if not len(others):
                continue
            near = others[(values[others] == values[rows[0]]).sum(axis=1) >= need]
            joined = np.unique(root[[rows[0], *near]])
            root[np.isin(root, joined)] = joined[0]
    sizes = np.bincount(root, minlength=n)
    left = np.flatnonzero(root != sizes.argmax())
    if len(left):
        rows, linked = np.arange(n), np.zeros((n, n), bool)
        linked[left] = agreement(values[left], values) >= need
        linked[rows, root] = True
        root = smallest_connected(rows, linked | linked.T)
    return root


EDGES = "a long, b long"


def edge_batch(edges: list[tuple[int, int]]) -> pa.RecordBatch:
    a, b = zip(*edges) if edges else ((), ())
    return pa.RecordBatch.from_arrays([pa.array(a, pa.int64()), pa.array(b, pa.int64())], ["a", "b"])


def matrix(values: list[bytes]) -> np.ndarray:
    return np.frombuffer(b"".join(values), np.uint8).reshape(len(values), -1)


def group_edges(members: DataFrame, least: float, depth: int) -> DataFrame:
    """Edges from each node to the smallest one linked, of (key, tree, id, values) in sub-tries of bounded size."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        out: list[tuple[int, int]] = []
        for rows in groups(batches, 1):
            rows.sort(key=lambda r: r[2])
            ids = [r[2] for r in rows]
            root = climbed(matrix([r[3] for r in rows]), rows[0][1], depth, least).tolist()
            out += [(a, ids[r]) for a, r in zip(ids, root) if a != ids[r]]
            if len(out) > 5000:
                yield edge_batch(out)
                out = []
        yield edge_batch(out)

    dealt = members.repartition(F.col("key")).sortWithinPartitions("key")
    return dealt.select("key", "tree", "id", "values").mapInArrow(run, EDGES)


def large_group_edges(members: DataFrame, least: float, depth: int, group_rows: int) -> DataFrame:
    """The same for (key, n, tree, id, values) in sub-tries over group_rows nodes.

    Each node is compared with the sub-trie's smallest one where it lies. One unlike it looks for a linked node with
    which it shares a longer prefix, the longest first; those still left meet every node of their sub-trie in
    blocks of bounded size.
    """

    @F.pandas_udf("boolean")
    def alike(left, right):
        import pandas as pd

        if not len(left):
            return pd.Series([], dtype=bool)
        x, y = matrix([bytes(v) for v in left]), matrix([bytes(v) for v in right])
        return pd.Series((x == y).sum(axis=1) >= least * x.shape[1])

    def first(rows: DataFrame, *by: str) -> DataFrame:
        chosen = rows.groupBy(*by).agg(F.min_by(F.struct("id", "values"), "id").alias("p"))
        return stored(chosen.select(*by, F.col("p.id").alias("pid"), F.col("p.values").alias("pvalues")), "pivots")

    marked = stored(members.join(first(members, "key"), "key").withColumn("alike", alike("values", "pvalues")).drop("pvalues"), "marked")
    every = marked.where("alike and id <> pid").select(F.col("id").alias("a"), F.col("pid").alias("b"))
    linked, left = marked.where("alike").drop("pid", "alike"), marked.where("not alike").drop("pid", "alike")
    for length in range(DEEPEST, depth, -1):
        if left.isEmpty():
            break
        prefix = F.expr(f"substring(values, {DEEPEST} * tree + 1, {length})")
        pivots = first(linked.withColumn("prefix", prefix), "key", "prefix")
        met = left.withColumn("prefix", prefix).join(pivots, ["key", "prefix"], "left")
        met = stored(met.withColumn("alike", F.col("pid").isNotNull() & alike("values", F.coalesce("pvalues", "values"))).drop("pvalues"), "met")
        every = every.union(met.where("alike").select(F.col("id").alias("a"), F.col("pid").alias("b")))
        linked, left = linked.unionByName(met.where("alike").select(linked.columns)), met.where("not alike").select(linked.columns)

    blocks = lambda n: F.ceil(n / F.lit(group_rows)).cast("int")
    salt = lambda n: F.pmod(F.xxhash64("id", F.lit("block")), blocks(n)).cast("int")
    rest = left.groupBy("key").agg(F.count("*").alias("m"))
    sizes = stored(marked.select("key", "n").distinct().join(rest, "key"), "sizes")
    spread = lambda n: F.explode(F.sequence(F.lit(0), blocks(n) - 1))
    ones = left.drop("n").join(sizes, "key").select("key", salt(F.col("m")).alias("i"), spread(F.col("n")).alias("j"), F.lit(0).alias("side"), "id", "values")
    others = marked.drop("n").join(sizes, "key").select("key", spread(F.col("m")).alias("i"), salt(F.col("n")).alias("j"), F.lit(1).alias("side"), "id", "values")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for rows in groups(batches, 3):
            some, all_ = [r for r in rows if not r[3]], [r for r in rows if r[3]]
            if some and all_:
                near = agreement(matrix([r[5] for r in some]), matrix([r[5] for r in all_])) >= least * len(some[0][5])
                # an edge for each node of the block, not for each pair that is near
                ids = np.unique([r[4] for r in rows])
                x, y = (np.searchsorted(ids, [r[4] for r in part]) for part in (some, all_))
                linked = np.zeros((len(ids), len(ids)), bool)
                linked[np.ix_(x, y)] = near
                root = smallest_connected(ids, linked | linked.T)
                yield edge_batch([(a, b) for a, b in zip(ids.tolist(), root.tolist()) if a != b])

    dealt = ones.unionByName(others).repartition(F.col("key"), F.col("i"), F.col("j")).sortWithinPartitions("key", "i", "j")
    return every.union(dealt.select("key", "i", "j", "side", "id", "values").mapInArrow(run, EDGES))


def connected(edges: DataFrame) -> DataFrame:
    """(id, root) for every node of edges (a, b): its component's smallest node.

    Large and small stars in turn: each node's neighbours are tied to their smallest one, found by partial
    minima, until nothing changes. Every state is written to the shared folder, and so are the minima: a join of two
    written tables is one whose large partitions, those of hubs, Spark splits.
    """
    state = stored(edges.where("a <> b").select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).distinct(), "edges")
    mark = None
    while True:
        both = state.union(state.select("b", "a"))
        first = stored(both.groupBy("a").agg(F.min("b").alias("m")).select("a", F.least("a", "m").alias("m")), "least")
        large = both.join(first, "a").where("b > a").select(F.col("b").alias("a"), F.col("m").alias("b")).distinct()
        large = stored(large, "large")
        least = stored(large.groupBy("a").agg(F.min("b").alias("m")), "least")
        small = large.join(least, "a").where("b <> m").select(F.col("b").alias("a"), F.col("m").alias("b")).union(least)
        before = state
        state = stored(small.where("a <> b").distinct(), "edges")
        seen = state.agg(F.count("*"), F.sum(F.xxhash64("a", "b").cast("decimal(38,0)"))).first()
        discard(edges.sparkSession, before, first, large, least)
        if seen == mark:
            break
        mark = seen
    return state.select(F.col("a").alias("id"), F.col("b").alias("root")).union(state.select("b", "b").distinct())


VERIFIED = "id long, links long, root long"


def shared_shingles(sets: list[np.ndarray]) -> np.ndarray:
    """Sizes of all pairwise intersections of ascending sets, from products of slices of the incidence matrix."""
    out = np.zeros((len(sets), len(sets)), np.float32)
    parts = 1 + sum(map(len, sets)) // SLICE_SHINGLES
    bounds = (np.arange(1, parts, dtype=np.float64) * (2.0**64 / parts)).astype(np.uint64)
    cuts = [np.concatenate([[0], np.searchsorted(s, bounds), [len(s)]]) for s in sets]
    for p in range(parts):
        hashes = np.concatenate([s[c[p] : c[p + 1]] for s, c in zip(sets, cuts)])
        owner = np.repeat(np.arange(len(sets)), [c[p + 1] - c[p] for c in cuts])
        _, column, n = np.unique(hashes, return_inverse=True, return_counts=True)
        more = n[column] > 1
        number = np.cumsum(n > 1) - 1
        column, owner = number[column[more]], owner[more]
        order = np.argsort(column, kind="stable")
        column, owner = column[order], owner[order]
        for at in range(0, int(column[-1]) + 1 if len(column) else 0, 4096):
            lo, hi = np.searchsorted(column, [at, at + 4096])
            part = np.zeros((len(sets), 4096), np.float32)
            part[owner[lo:hi], column[lo:hi] - at] = 1
            out += part @ part.T
    return out


def verify(cells: DataFrame, threshold: float) -> DataFrame:
    """Exact similarities of (cluster, i, j, side, id, texts, shingles): a row for each node in each block."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for rows in groups(batches, 3):
            rows = sorted({r[4]: r for r in rows}.values(), key=lambda r: r[4])
            sets = [np.frombuffer(r[6], "<u8") for r in rows]
            sizes = np.array([len(s) for s in sets])
            common = shared_shingles(sets)
            union = sizes[:, None] + sizes[None, :] - common
            linked = common >= threshold * union - 1e-6
            side = np.array([r[3] for r in rows])
            if rows[0][1] != rows[0][2]:
                linked &= side[:, None] != side[None, :]
            np.fill_diagonal(linked, False)
            ids, texts = np.array([r[4] for r in rows]), np.array([r[5] for r in rows])
            yield pa.RecordBatch.from_arrays(
                [pa.array(ids), pa.array((linked * texts[None, :]).sum(axis=1)), pa.array(smallest_connected(ids, linked))],
                ["id", "links", "root"],
            )

    dealt = cells.repartition(F.col("cluster"), F.col("i"), F.col("j")).sortWithinPartitions("cluster", "i", "j")
    return dealt.select("cluster", "i", "j", "side", "id", "texts", "shingles").mapInArrow(run, VERIFIED)


def shingled(met: DataFrame, shingle: int) -> DataFrame:
    """met with its texts as shingle hashes."""

    @F.arrow_udf(BinaryType())
    def hashes(texts: pa.Array) -> pa.Array:
        made = Shingler(shingle)
        return pa.array([made(t.as_py()).tobytes() for t in texts], pa.binary())

    return met.withColumn("shingles", hashes("text")).drop("text")


def prefix_keys(signature: Column, depth: int) -> Column:
    """The number of each trie and the key of the node's sub-trie in it."""
    run = lambda t: [F.substring(signature, 1 + plane * VALUES + DEEPEST * t, depth) for plane in (0, 1)]
    return F.array(*(F.struct(F.lit(t).alias("tree"), F.xxhash64(F.lit(t), *run(t)).alias("key")) for t in range(TREES)))


def linked_texts(docs: DataFrame, key: str, text: str, threshold: float = THRESHOLD, shingle: int = SHINGLE, group_rows: int = GROUP_ROWS, block_rows: int = BLOCK_ROWS) -> tuple[DataFrame, DataFrame, DataFrame]:
    """Three tables: rows (doc_id, h1, h2, ...); texts (h1, h2, s1, s2, class_id), one for each text; and classes
    (s1, s2, head, n_links), one for each shingle set, head being the smallest (doc_id, h1, h2) of its group."""
    depth = prefix_depth(threshold)
    least = least_agreement(VALUES, threshold)
    rows = stored(signed(docs, key, text, shingle), "signed", "none")
    texts = stored(rows.groupBy("h1", "h2", "s1", "s2").agg(F.min("doc_id").alias("class_id")), "texts")
    classes = texts.groupBy("s1", "s2").agg(F.min(F.struct(F.col("class_id").alias("doc_id"), "h1", "h2")).alias("first"), F.count("*").alias("texts"))
    classes = stored(classes.withColumn("id", F.monotonically_increasing_id()), "classes")
    nodes = rows.where("shingles > 0").groupBy("s1", "s2").agg(F.first("signature").alias("signature")).join(classes, ["s1", "s2"])
    nodes = stored(nodes.select("id", "signature"), "nodes", "none")

    keyed = nodes.select("id", F.explode(prefix_keys(F.col("signature"), depth)).alias("at")).select("id", "at.*")
    # counts are written before they are joined, here and below: Spark splits large keys between two plain tables
    shared = stored(keyed.groupBy("key").agg(F.count("*").alias("n")).where("n > 1"), "shared")
    upper = nodes.select("id", F.substring("signature", 1, VALUES).alias("values"))
    members = stored(keyed.join(shared, "key").join(upper, "id").select("key", "n", "tree", "id", "values"), "members", "none")
    edges = group_edges(members.where(F.col("n") <= group_rows), least, depth)
    edges = edges.union(large_group_edges(members.where(F.col("n") > group_rows), least, depth, group_rows))
    clusters = connected(edges)
    discard(docs.sparkSession, nodes, shared, members)

    sized = stored(clusters.groupBy("root").agg(F.count("*").alias("size")), "sized")
    blocks = F.ceil(F.col("size") / block_rows).cast("int")
    placed = (
        clusters.join(sized, "root")
        .join(classes, "id")
        .select("id", "texts", "first.*", F.col("root").alias("cluster"), blocks.alias("blocks"), F.pmod(F.xxhash64("id", F.lit("block")), blocks).cast("int").alias("own"))
    )
    bodies = docs.select(*row_key(key, text), F.col(text).cast("binary").alias("text"))
    # rows that repeat both the id and the text are one body; the join has dealt them alike, so no text moves again
    body = ["doc_id", "h1", "h2"]
    met = shingled(placed.join(bodies, body).dropDuplicates(body), shingle).withColumn("other", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)))
    cells = met.select("cluster", F.least("own", "other").alias("i"), F.greatest("own", "other").alias("j"), (F.col("own") > F.col("other")).cast("int").alias("side"), "id", "texts", "shingles")
    verified = stored(verify(cells, threshold), "verified")
    discard(docs.sparkSession)
    linked = verified.groupBy("id").agg(F.sum("links").alias("links"))
    grouped = connected(verified.where("id <> root").select(F.col("id").alias("a"), F.col("root").alias("b")))
    heads = stored(grouped.join(classes, "id").groupBy("root").agg(F.min("first").alias("head")), "heads")

    found = (
        classes.join(linked, "id", "left")
        .join(grouped.join(heads, "root").select("id", "head"), "id", "left")
        .select("s1", "s2", F.coalesce("head", "first").alias("head"), (F.coalesce("links", F.lit(0)) + F.col("texts") - 1).alias("n_links"))
    )
    return rows, texts, found


def near_duplicates(docs: DataFrame, key: str = "doc_id", text: str = "text", **options) -> DataFrame:
    """(doc_id, class_id, group_id, n_links) of every document."""
    rows, texts, classes = linked_texts(docs, key, text, **options)
    every = texts.join(classes, ["s1", "s2"]).select("h1", "h2", "s1", "s2", "class_id", F.col("head.doc_id").alias("group_id"), "n_links")
    known = lambda c: F.when(F.col(c) != LAST_ID, F.col(c)).alias(c)
    return rows.select("doc_id", "h1", "h2", "s1", "s2").join(every, ["h1", "h2", "s1", "s2"]).select(known("doc_id"), known("class_id"), known("group_id"), "n_links")


def deduplicated(docs: DataFrame, key: str = "doc_id", text: str = "text", **options) -> DataFrame:
    """docs with one document of each group, that with the smallest doc_id (and, of those, text hash)."""
    classes = linked_texts(docs, key, text, **options)[2]
    name = "_row"
    while name in docs.columns:
        name = f"_{name}"
    stay = classes.select(F.col("head").alias(name)).distinct()
    return docs.withColumn(name, F.struct(*row_key(key, text))).join(stay, name, "left_semi").dropDuplicates([name]).drop(name)
