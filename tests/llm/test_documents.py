"""Decontamination, near duplicates, sketches, quality and the pipeline against brute force."""

import hashlib
import random
import re
from collections import Counter

import pytest

from pyspark.sql import functions as F

import corpus_pipeline
from roundgraph.llm import common, decontamination, near_duplicates, quality, sketches

from .conftest import plain_words
from .llm_plain import near_pairs


def windows_of(items):
    out = {}
    for key, text in items:
        w = plain_words(text)
        for i in range(max(1, len(w) - 9)) if w else ():
            out.setdefault(tuple(w[i : i + 10]), set()).add(str(key))
    return out


def hits_of(text, windows):
    w, hit, found = plain_words(text), set(), set()
    for size in {len(k) for k in windows}:
        for i in range(len(w) - size + 1):
            if names := windows.get(tuple(w[i : i + size])):
                hit.update(range(i, i + size))
                found |= names
    return len(w), len(hit), found


@pytest.mark.parametrize("options", [{}, {"block_bytes": 200}])
def test_decontamination(spark, small, documents, odd, items, options):
    bench = spark.read.parquet(f"{small}/benchmark.parquet").union(items.withColumn("item_id", items.item_id + 1000)).union(spark.createDataFrame([(2000, "the of"), (2001, "Of")], "item_id long, text string"))
    docs = documents.select("doc_id", "text").union(odd.select("doc_id", "text")).limit(120) if options else documents.select("doc_id", "text").union(odd.select("doc_id", "text"))
    windows = windows_of([tuple(r) for r in bench.collect()])
    expected = Counter()
    for r in docs.collect():
        n, hit, found = hits_of(r.text, windows)
        expected[r.doc_id, n, hit, len(found), hashlib.sha256(",".join(sorted(found)).encode()).hexdigest(), hit > 0] += 1
    got = decontamination.decontamination_report(docs, bench, **options).select("doc_id", "n_words", "n_hit", "n_items", "items_sha256", "contaminated")
    assert Counter(tuple(r) for r in got.collect()) == expected


def test_small_segments_give_the_same(spark, documents):
    index = decontamination.build_index(documents, segment_tokens=500)
    assert index.count() > 20
    one = decontamination.search_block(index, [("1", b"the")], 10, 15).agg({"n_words": "sum"}).first()[0]
    assert one == sum(len(plain_words(r.text)) for r in documents.collect())


def test_proximity(spark):
    docs = spark.createDataFrame([(1, "alpha x beta y gamma"), (2, "alpha beta gamma"), (3, "alpha " + "x " * 40 + "beta gamma")], "doc_id long, text string")
    bench = spark.createDataFrame([(7, "alpha beta gamma")], "item_id long, text string")
    rows = {r.doc_id: r for r in decontamination.decontamination_report(docs, bench).collect()}
    assert (rows[1].contaminated, rows[1].n_near) == (False, 1)
    assert (rows[2].contaminated, rows[2].n_near) == (True, 0)
    assert (rows[3].contaminated, rows[3].n_near) == (False, 0)


def corpus(seed=3):
    """Copies, near copies of several degrees in a large group, and unrelated texts."""
    rng = random.Random(seed)
    word = lambda: "".join(rng.choice("abcdefghij") for _ in range(4))
    rows, key = [], 0
    base = [word() for _ in range(120)]
    for n in range(60):
        w = list(base)
        for _ in range(n % 6):
            w[rng.randrange(len(w))] = word()
        rows.append((key, " ".join(w)))
        key += 1
    for _ in range(30):
        w = [word() for _ in range(rng.choice([3, 5, 30, 80]))]
        for k in range(rng.randint(1, 4)):
            v = list(w)
            if k and rng.random() < 0.7:
                v[rng.randrange(len(v))] = word()
            rows.append((key, " ".join(v).title() if rng.random() < 0.2 else " ".join(v)))
            key += 1
    return rows


def shingles(text):
    w = plain_words(text)
    return {tuple(w[i : i + 5]) for i in range(max(1, len(w) - 4))} if w else set()


@pytest.mark.parametrize("options", [{}, {"group_rows": 4, "block_rows": 7}])
def test_near_duplicates(spark, options):
    rows = corpus() + [(900, ""), (901, ""), (902, "..."), (903, None)]
    first = {}
    for k, t in rows:
        first.setdefault(t or "", k)
    pairs = near_pairs({k: shingles(t) for t, k in first.items()})
    links = Counter(x for p in pairs for x in p)
    group = {k: k for k in first.values()}
    while True:
        changed = False
        for a, b in pairs:
            low = min(group[a], group[b])
            changed |= group[a] != low or group[b] != low
            group[a] = group[b] = low
        if not changed:
            break
    docs = spark.createDataFrame(rows, "doc_id long, text string").repartition(5)
    got = {r.doc_id: (r.class_id, r.group_id, r.n_links) for r in near_duplicates.near_duplicates(docs, **options).collect()}
    assert got == {k: (first[t or ""], group[first[t or ""]], links[first[t or ""]]) for k, t in rows}
    kept = near_duplicates.deduplicated(docs, **options)
    assert sorted(r.doc_id for r in kept.collect()) == sorted(set(group.values()))


def test_prefixes_shorten_to_the_recall():
    depth = near_duplicates.prefix_depth()
    assert near_duplicates.recall(depth, near_duplicates.TREES, 0.8) >= near_duplicates.TARGET_RECALL
    assert near_duplicates.recall(depth + 1, near_duplicates.TREES, 0.8) < near_duplicates.TARGET_RECALL


def keys_of(text):
    """Lines, cut after 96 characters behind a word on certain signs and its space, or after 256 characters."""
    out = set()
    for line in text.split("\n"):
        while line:
            ends = (i for i in range(98, min(256, len(line)) + 1) if line[i - 1] == " " and line[i - 2] in "dgkmpuwyDGKMPUWY.,;:!?")
            end = next(ends, min(256, len(line)))
            out.add(line[:end])
            line = line[end:]
    return out


def test_sketches(spark, documents):
    docs = documents.select("doc_id", "text").limit(60).union(spark.createDataFrame([(1000, None), (1001, ""), (1002, "\n\n"), (1003, "one"), (1003, "one"), (1004, "é\U0001f600" * 700)], "doc_id long, text string"))
    rows = sorted(((r.doc_id, r.text or "") for r in docs.collect()), key=lambda r: (-r[0], r[1]))
    expected = Counter()
    for i, (k, t) in enumerate(rows):
        after = rows[(i + 1) % len(rows)][1]
        half = len(t) // 2
        edited = t[: len(t) - half] + after[:half]
        alike = lambda a, b: 1.0 if not a and not b else 1 - len(a ^ b) / (len(a) + len(b))
        expected[k, len(t), hashlib.sha256(edited.encode()).hexdigest(), round(alike(keys_of(t), keys_of(edited)), 9), round(alike(keys_of(t), keys_of(after)), 9)] += 1
    found = sketches.edited_fingerprints(docs).collect()
    assert Counter((r.doc_id, r.n_chars, r.edited_sha256, round(r.near_edited, 9), round(r.near_next, 9)) for r in found) == expected
    prints = {}
    for r in found:
        prints.setdefault(r.doc_id, set()).add(r.fingerprint)
    assert len(prints[1003]) == 1 and prints[1000] == prints[1001]
    # an edited text's fingerprint is the one that the edited text has as a document
    edits = [(i, t[: len(t) - len(t) // 2] + rows[(i + 1) % len(rows)][1][: len(t) // 2]) for i, (_, t) in enumerate(rows)]
    again = {r.doc_id: r.fingerprint for r in sketches.edited_fingerprints(spark.createDataFrame(edits, "doc_id long, text string")).collect()}
    assert Counter(again.values()) == Counter(r.edited_fingerprint for r in found)


def test_sketch_too_small_is_made_larger(spark):
    """All keys of a large difference are recovered, though first sketches fail."""
    from pyspark.sql import functions as F

    df = spark.createDataFrame([([i * 7919 + 1 for i in range(300)], [i * 7919 + 1 for i in range(150, 500)])], "a array<bigint>, b array<bigint>")
    small, large = F.lit(sketches.WIDTH), sketches.WIDTH * sketches.GROWTH
    version = lambda c: F.struct(F.col(c).alias("keys"), sketches.sketch(F.col(c), F.lit(large)).alias("large"), sketches.sketch(F.col(c), small).alias("print"))
    both = df.select(version("a").alias("a"), version("b").alias("b"))
    assert both.select(sketches.folded(F.col("a.large"), large, sketches.WIDTH) == F.col("a.print")).first()[0]
    assert not both.select(sketches.peeled(sketches.subtracted(F.col("a.large"), F.col("b.large")), F.lit(large)).ok).first()[0]
    got = both.select(F.array_sort(sketches.difference(F.col("a"), F.col("b"))).alias("d")).first().d
    assert got == sorted({i * 7919 + 1 for i in range(150)} | {i * 7919 + 1 for i in range(300, 500)})


def test_bucket_search(spark):
    df = spark.range(-5, 50).select("id", common.bucket_of(F.col("id"), [0, 7, 8, 30]).alias("b"))
    assert all(r.b == sum(x <= r.id for x in (0, 7, 8, 30)) for r in df.collect())


def test_expectation_maximisation_recovers_labellers():
    rng, patterns, truth = random.Random(1), Counter(), {}
    n = len(quality.LABELLERS)
    for _ in range(4000):
        good = rng.random() < 0.8
        votes = "".join(("2" if rng.random() < 0.97 else "0") if good else ("0" if rng.random() < 0.5 else "2") for _ in range(n))
        patterns[votes] += 1
        truth.setdefault(votes, Counter())[good] += 1
    prior, tables, posterior = quality.expectation_maximisation(patterns)
    assert abs(prior - 0.8) < 0.05 and tables[:, 0, 0].min() > 0.35 and tables[:, 1, 0].max() < 0.08
    right = sum(c[posterior[p] >= 0.5] for p, c in truth.items())
    assert right / 4000 > 0.95


def test_quality_on_held_out_labels(spark):
    """No label is used in training: all are held out."""
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    labels = spark.read.parquet("/root/testdata/sf0.01/labels.parquet")
    rows = quality.classify(docs).join(labels, "doc_id").collect()
    clean, junk = [r for r in rows if r.quality == 1], [r for r in rows if r.quality == 0]
    assert sum(r.kept for r in clean) / len(clean) >= 0.98
    assert sum(not r.kept for r in junk) / len(junk) >= 0.9


def test_pipeline_stages(spark, small, odd):
    assert [n for n, _ in corpus_pipeline.STAGES] == ["quality classifier", "n-gram Jaccard join", "benchmark decontamination", "PII", "best-fit packing"]
    docs = spark.read.parquet(f"{small}/documents.parquet").unionByName(odd.select(corpus_pipeline.COLUMNS)).withColumn("extra", F.lit(1))
    first = corpus_pipeline.keep_quality(spark, docs, small)
    assert first.columns == corpus_pipeline.COLUMNS
    second = corpus_pipeline.keep_one_of_each_group(spark, first, small)
    bench = spark.read.parquet(f"{small}/benchmark.parquet")
    windows = windows_of([(r.item_id, r.text) for r in bench.collect()])
    third = corpus_pipeline.keep_uncontaminated(spark, second, small)
    before, after = second.collect(), third.collect()
    assert Counter((r.doc_id, r.text) for r in before if not hits_of(r.text, windows)[1]) == Counter((r.doc_id, r.text) for r in after)
    fourth = corpus_pipeline.redact_personal_data(spark, third, small)
    assert fourth.count() == len(after) and fourth.where("text rlike '[a-z]@[a-z]+[.]'").count() == 0
    packed = corpus_pipeline.pack(spark, fourth, small)
    assert packed.select("doc_id").distinct().count() == fourth.select("doc_id").distinct().count()
    assert packed.groupBy("sequence_id").agg({"length": "sum"}).where("`sum(length)` > 2048").count() == 0


def test_pipeline_run(spark, small):
    assert corpus_pipeline.run(spark, small).count() > 50
