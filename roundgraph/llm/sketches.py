"""Document fingerprints: invertible Bloom lookup sketches over hashed paragraphs, with SQL expressions only.

A text's paragraphs are its lines, longer ones cut after ``LEAST`` characters behind the first word that ends in one of
``ENDINGS`` and its space (so that cuts after an insertion fall where they fell before), or after ``PIECE``
characters; each is hashed to 64 bits and counts once. A sketch is three tables of cells. A key is added to one cell of each:
count, exclusive-or of keys and exclusive-or of check hashes; only cells that aren't empty are kept, in order.
Each version is sketched once at ``GROWTH`` times ``WIDTH``; its fingerprint is that sketch folded to ``WIDTH``.

To compare two versions their fingerprints are subtracted cell by cell, and peeling takes out keys that are alone
in a cell until nothing is left: those are the paragraphs in which the versions differ. A sketch too small for the
difference leaves cells that can't be peeled; then the same is done with the sketches that the fingerprints were
folded from, and after that with new ones, each time ``GROWTH`` times as large. Work is linear, but for sorting,
in the number of paragraphs.

Null texts are empty texts. The next document is the one before it by doc_id, the last one's is the first;
of rows with the same doc_id the one with the smaller text comes first, and null doc_ids come last.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from .common import bucket_of, id_bounds

LEAST, PIECE = 96, 256
#: Letters and marks that a cut comes behind when they end a word, as they do about a third of words.
ENDINGS = "dgkmpuwyDGKMPUWY.,;:!?"
PARAGRAPH = rf"[^\n]{{{LEAST},{PIECE - 2}}}?[{ENDINGS}] |[^\n]{{1,{PIECE}}}"
#: Cells in each of a fingerprint's three tables, how much larger a sketch is made, and how often at most.
WIDTH, GROWTH, RETRIES = 4, 64, 4
#: Rounds of peeling before a sketch counts as too small.
ROUNDS = 12
LAST_ID = -(1 << 63)
NO_KEYS = "array<bigint>"
CELLS = "array<struct<at: int, n: int, key: bigint, check: bigint>>"


def let(value: Column, body: Callable[[Column], Column]) -> Column:
    """body(value) with value computed once."""
    return F.get(F.transform(F.array(value), body), F.lit(0))


def paragraph_keys(text: Column) -> Column:
    return F.array_distinct(F.transform(F.regexp_extract_all(text, F.lit(PARAGRAPH), F.lit(0)), lambda p: F.xxhash64(p)))


def check_hash(key: Column) -> Column:
    return F.xxhash64(key, F.lit("check"))


def cell(at: Column, n: Column, key: Column, check: Column) -> Column:
    return F.struct(at.cast("int").alias("at"), n.cast("int").alias("n"), key.alias("key"), check.alias("check"))


def entries(keys: Column, n: int, width: Column) -> Column:
    """The three cells that each of the keys alone would fill, n times."""

    def three(k: Column) -> Column:
        def at(table: int) -> Column:
            return F.lit(table) * width + F.pmod(F.call_function("shiftrightunsigned", k, F.lit(17 * table)), width.cast("long"))

        return let(check_hash(k), lambda check: F.array(*(cell(at(t), F.lit(n), k, check) for t in range(3))))

    return F.flatten(F.transform(keys, three))


def merged(cells: Column) -> Column:
    """Cells at the same place added up, those that come to nothing left out, in order of place."""

    def runs(ordered: Column) -> Column:
        size = F.size(ordered)
        starts = F.filter(F.sequence(F.lit(0), size - 1), lambda i: (i == 0) | (F.get(ordered, i)["at"] != F.get(ordered, i - 1)["at"]))

        def add(a: Column, c: Column) -> Column:
            return cell(a["at"], a["n"] + c["n"], a["key"].bitwiseXOR(c["key"]), a["check"].bitwiseXOR(c["check"]))

        def one(first: Column, end: Column) -> Column:
            head = F.get(ordered, first)
            return F.when(end - first == 1, head).otherwise(F.aggregate(F.slice(ordered, first + 2, end - first - 1), head, add))

        added = let(starts, lambda s: F.transform(s, lambda first, j: one(first, F.coalesce(F.get(s, j + 1), size))))
        return F.filter(added, lambda c: (c["n"] != 0) | (c["key"] != 0) | (c["check"] != 0))

    return let(F.sort_array(cells), lambda ordered: F.when(F.size(ordered) == 0, ordered).otherwise(runs(ordered)))


def sketch(keys: Column, width: Column) -> Column:
    return merged(entries(keys, 1, width))


def folded(cells: Column, width: int, smaller: int) -> Column:
    """A sketch of ``width`` as one of ``smaller``, which divides it."""
    at = lambda c: F.floor(c["at"] / width) * smaller + c["at"] % smaller
    return merged(F.transform(cells, lambda c: cell(at(c), c["n"], c["key"], c["check"])))


def subtracted(left: Column, right: Column) -> Column:
    return merged(F.concat(left, F.transform(right, lambda c: cell(c["at"], -c["n"], c["key"], c["check"]))))


def peeled(cells: Column, width: Column) -> Column:
    """struct(keys, ok): the keys taken out of a sketch and whether nothing is left."""
    none = F.array().cast(CELLS)
    start = F.struct(cells.alias("cells"), F.array().cast(NO_KEYS).alias("keys"), F.lit(0).alias("left"))

    def step(state: Column, _: Column) -> Column:
        def alone(n: int) -> Column:
            # distinct numbers are found by hash; a key is alone with one sign only
            cells = F.filter(state["cells"], lambda c: (c["n"] == n) & (c["check"] == check_hash(c["key"])))
            return F.array_distinct(F.transform(cells, lambda c: c["key"]))

        pure = F.struct(alone(1).alias("left"), alone(-1).alias("right"))

        def without(found: Column) -> Column:
            # cells that can't be peeled are only counted: a state is copied in each round
            stuck = F.size(found["left"]) + F.size(found["right"]) == 0
            less = merged(F.concat(state["cells"], entries(found["left"], -1, width), entries(found["right"], 1, width)))
            return F.struct(F.when(stuck, none).otherwise(less).alias("cells"), F.concat(state["keys"], found["left"], found["right"]).alias("keys"), F.when(stuck, F.size(state["cells"])).otherwise(0).alias("left"))

        return F.when(F.size(state["cells"]) > 0, let(pure, without)).otherwise(state)

    return F.aggregate(F.sequence(F.lit(1), F.lit(ROUNDS)), start, step, lambda s: F.struct(s["keys"].alias("keys"), ((s["left"] == 0) & (F.size(s["cells"]) == 0)).alias("ok")))


def versions(text: Column) -> Column:
    """A struct of a text's keys, its sketch and its fingerprint."""
    sketched = let(paragraph_keys(text), lambda keys: F.struct(keys.alias("keys"), sketch(keys, F.lit(GROWTH * WIDTH)).alias("large")))
    return let(sketched, lambda v: F.struct(v["keys"].alias("keys"), v["large"].alias("large"), folded(v["large"], GROWTH * WIDTH, WIDTH).alias("print")))


def difference(left: Column, right: Column) -> Column:
    """The keys that only one of two versions holds, recovered by peeling."""
    widths = F.array(*(F.lit(WIDTH * GROWTH**i) for i in range(1, RETRIES + 1)))

    def retry(state: Column, width: Column) -> Column:
        kept = width == WIDTH * GROWTH
        again = lambda v: F.when(kept, v["large"]).otherwise(sketch(v["keys"], width))
        return F.when(state["ok"], state).otherwise(peeled(subtracted(again(left), again(right)), width))

    first = peeled(subtracted(left["print"], right["print"]), F.lit(WIDTH))
    failed = F.raise_error(F.lit("no sketch size could be peeled")).cast(NO_KEYS)
    return F.aggregate(widths, first, retry, lambda s: F.when(s["ok"], s["keys"]).otherwise(failed))


def likeness(left: Column, right: Column) -> Column:
    """Share of both sides' paragraphs that they have in common; 1 where neither has any."""
    both = (F.size(left["keys"]) + F.size(right["keys"])).cast("double")
    return F.when(both == 0, F.lit(1.0)).otherwise((both - F.size(difference(left, right))) / both)


def printed(cells: Column) -> Column:
    """A fingerprint's cells as text."""
    return F.array_join(F.transform(cells, lambda c: F.concat_ws(".", c["at"].cast("string"), c["n"].cast("string"), F.hex(c["key"]), F.hex(c["check"]))), ";")


def with_next(docs: DataFrame, key: str = "doc_id", text: str = "text") -> DataFrame:
    """(id, text, next_text). The texts move once, to buckets of neighbouring ids; the head row of each bucket
    (8,192 at most) is also sent to the bucket above, whose last row it follows."""
    rows = docs.select(F.coalesce(F.col(key).cast("long"), F.lit(LAST_ID)).alias("id"), F.coalesce(F.col(text), F.lit("")).alias("text"), F.col(key).cast("long").alias("doc_id"))
    bucketed = rows.withColumn("bucket", bucket_of(F.col("id"), id_bounds(rows.select("id"))))
    heads = {r.bucket: r.id for r in bucketed.groupBy("bucket").agg(F.max("id").alias("id")).collect()}
    order = sorted(heads)
    targets = [(heads[b], order[(i + 1) % len(order)]) for i, b in enumerate(order)] or [(0, 0)]
    known = docs.sparkSession.createDataFrame(targets, "id long, target int")
    ghosts = rows.join(F.broadcast(known), "id").groupBy("target").agg(F.max("id").alias("id"), F.min("text").alias("text"))
    every = bucketed.select("bucket", "id", "doc_id", "text", F.lit(False).alias("ghost")).union(
        ghosts.select("target", "id", F.lit(None).cast("long"), "text", F.lit(True))
    )
    window = W.partitionBy("bucket").orderBy("ghost", F.desc("id"), "text")
    return every.withColumn("next_text", F.lead("text").over(window)).where("not ghost").select("doc_id", "text", "next_text")


def edited_fingerprints(docs: DataFrame, key: str = "doc_id", text: str = "text") -> DataFrame:
    """doc_id, n_chars, edited_sha256, both fingerprints, near_edited and near_next of every document."""
    pairs = with_next(docs, key, text).withColumn("n_chars", F.char_length("text").cast("long"))
    edited = F.expr("concat(substring(text, 1, cast(n_chars - n_chars div 2 as int)), substring(next_text, 1, cast(n_chars div 2 as int)))")
    keyed = pairs.withColumn("edited", edited).select(
        "doc_id",
        "n_chars",
        F.sha2(F.col("edited").cast("binary"), 256).alias("edited_sha256"),
        *(versions(F.col(c)).alias(n) for n, c in (("own", "text"), ("changed", "edited"), ("after", "next_text"))),
    )
    return keyed.select(
        "doc_id",
        "n_chars",
        "edited_sha256",
        printed(F.col("own.print")).alias("fingerprint"),
        printed(F.col("changed.print")).alias("edited_fingerprint"),
        likeness(F.col("own"), F.col("changed")).alias("near_edited"),
        likeness(F.col("own"), F.col("after")).alias("near_next"),
    )
