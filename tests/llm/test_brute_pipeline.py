"""The quality classifier, redaction and the whole pipeline against plain versions that share no code with them."""

import math
import re
import zlib
from collections import Counter, defaultdict

import numpy as np
import pytest

import corpus_pipeline
from roundgraph.llm import pii, quality

from .llm_plain import near_pairs
from .test_documents import hits_of, shingles, windows_of
from .test_files import reference


def ascii_kind(c):
    return "X" if "A" <= c <= "Z" else "x" if "a" <= c <= "z" or ord(c) > 127 else "9" if "0" <= c <= "9" else c


def plain_tokens(text):
    return re.findall(r"[^ \t\n\r\x0b\x0c]+", text or "")


def plain_votes(text):
    tokens = plain_tokens(text)
    if not tokens:
        return "2" * 9
    n, raw = len(tokens), text.encode()
    upper = sum("A" <= c <= "Z" for c in text)
    letters = upper + sum("a" <= c <= "z" for c in text) + sum(b > 127 for b in raw)
    lines = [y for x in re.split("\n", text) if (y := x.strip(" \t\n\r\x0b\x0c"))]
    tails = sum(re.search(r"[\x00-\x2f\x3a-\x40\x5b-\x60\x7b-\x7f]{2,}$", t) is not None for t in tokens)
    bad = [
        letters >= 12 and upper / letters >= 0.3,
        tails / n >= 0.1,
        n >= 8 and tokens.count("|") / n >= 0.06,
        n >= 8 and sum(tokens[i] == tokens[i + 1] for i in range(n - 1)) / n >= 0.15,
        n >= 60 and 1 - len(set(tokens)) / n >= 0.93,
        len(lines) >= 4 and (len(lines) - len(set(lines))) / len(lines) >= 0.5,
        n >= 8 and sum(len(t.encode()) for t in tokens) / n >= 16,
    ]
    ended = sum(x[-1] in ".!?:\"" for x in lines)
    endings = "1" if ended >= 0.7 * len(lines) else "0" if ended <= 0.1 * len(lines) and len(lines) >= 3 else "2"
    return "".join("0" if b else "2" for b in bad) + endings + ("2" if any(bad) else "1")


def plain_features(text):
    tokens, met = plain_tokens(text), Counter()
    if len(tokens) < 4:
        return None
    for t in tokens:
        lowered = "".join(c.lower() if "A" <= c <= "Z" else c for c in t)
        shape = "".join(ascii_kind(c) * len(c.encode()) for c in t)
        short = re.sub(r"(.)\1+", r"\1+", shape)
        met[zlib.crc32(b"w" + lowered.encode()) % 8192] += 1
        met[zlib.crc32(b"s" + short.encode()) % 8192] += 4
    same = zlib.crc32(b"=same") % 8192
    for a, b in zip(tokens, tokens[1:]):
        if a == b:
            met[same] += 4
    length = math.sqrt(sum(c * c for c in met.values()))
    return {k: c / length for k, c in met.items()}


def plain_posterior(patterns):
    """Expectation-maximisation, vote by vote."""
    belief = {}
    for p in patterns:
        good, bad = p.count("1"), p.count("0")
        belief[p] = 0.3 * good / (good + bad) if bad else 0.95
    start = {0: {"0": 3.0, "1": 1.0, "2": 4.0}, 1: {"0": 0.5, "1": 4.0, "2": 4.0}}
    for _ in range(200):
        mass = {c: sum(n * (belief[p] if c else 1 - belief[p]) for p, n in patterns.items()) for c in (0, 1)}
        prior = (mass[1] + 1) / (mass[0] + mass[1] + 2)
        table = {}
        for i in range(9):
            for c in (0, 1):
                weights = {v: start[c][v] + sum(n * (belief[p] if c else 1 - belief[p]) for p, n in patterns.items() if p[i] == v) for v in "012"}
                table[i, c] = {v: w / sum(weights.values()) for v, w in weights.items()}
        fresh = {}
        for p in patterns:
            like = {c: math.log(prior if c else 1 - prior) + sum(math.log(table[i, c][v]) for i, v in enumerate(p)) for c in (0, 1)}
            fresh[p] = 1 / (1 + math.exp(like[0] - like[1]))
        moved = max(abs(fresh[p] - belief[p]) for p in patterns)
        belief = fresh
        if moved < 1e-9:
            break
    return belief


def plain_scores(rows, spark):
    """doc_id to score; rows are fewer than a training sample holds, so all of them train."""
    from pyspark.sql import functions as F

    patterns = Counter(plain_votes(t) for _, t in rows)
    belief = plain_posterior(patterns)
    order = spark.createDataFrame(rows, "k long, t string").select("t", F.xxhash64(F.col("t").cast("binary")).alias("d")).distinct().orderBy("d").collect()
    sample = [(f, belief[plain_votes(r.t)]) for r in order if r.t is not None and (f := plain_features(r.t)) is not None]
    share = min(0.98, max(0.02, sum(y for _, y in sample) / len(sample)))
    weights, total, bias, total_bias, kept, rng = defaultdict(float), defaultdict(float), 0.0, 0.0, 0, np.random.default_rng(7)
    value = lambda f: 1 / (1 + math.exp(-max(-30.0, min(30.0, sum(weights[k] * x for k, x in f.items()) + bias))))
    for epoch in range(30):
        step = 2.0 / (1 + 0.3 * epoch)
        for i in rng.permutation(len(sample)):
            f, y = sample[i]
            g = step * (value(f) - y) * (0.5 / share * y + 0.5 / (1 - share) * (1 - y))
            for k, x in f.items():
                weights[k] -= g * x + step * 1e-5 * weights[k]
            bias -= 0.1 * g
        if epoch >= 15:
            for k, x in weights.items():
                total[k] += x
            total_bias, kept = total_bias + bias, kept + 1
    weights, bias = defaultdict(float, {k: x / kept for k, x in total.items()}), total_bias / kept
    return {k: 1.0 if (f := plain_features(t)) is None else 1 / (1 + math.exp(-max(-30.0, min(30.0, sum(weights[j] * x for j, x in f.items()) + bias)))) for k, t in rows}


@pytest.fixture(scope="module")
def rows(spark, small):
    return [(r.doc_id, r.text) for r in spark.read.parquet(f"{small}/documents.parquet").select("doc_id", "text").collect()]


@pytest.fixture(scope="module")
def scores(spark, rows):
    return plain_scores(rows, spark)


def test_votes_and_features(rows):
    reader = quality.Reader()
    for _, t in rows:
        votes, features = reader.read(None if t is None else t.encode())
        assert "".join("2" if v < 0 else str(v) for v in votes) == plain_votes(t)
        expected = plain_features(t)
        if expected is None:
            assert features is None
        else:
            at, x = quality.unpack(features)
            assert dict(zip(at.tolist(), x.tolist())) == pytest.approx(expected)


def test_quality_classifier(spark, small, rows, scores):
    found = {r.doc_id: (r.score, r.kept) for r in quality.classify(spark.read.parquet(f"{small}/documents.parquet")).collect()}
    assert {k: s for k, (s, _) in found.items()} == pytest.approx(scores, abs=1e-4)
    assert {k for k, (_, kept) in found.items() if kept} == {k for k, s in scores.items() if s >= 0.5}


def plain_redacted(text, spans):
    """spans: kind, start and end in code points, by start and then kind."""
    out, at = [], 0
    merged = []
    for kind, a, b in spans:
        if merged and a < merged[-1][2]:
            merged[-1][2] = max(merged[-1][2], b)
        else:
            merged.append([kind, a, b])
    for kind, a, b in merged:
        out += [text[at:a], f"<{kind.upper()}>"]
        at = b
    return "".join(out) + text[at:]


def spans_of(listed):
    return [(k, int(a), int(b)) for k, a, b in (s.split(":") for s in listed.split(",") if s)]


def test_redaction_of_documents(spark, small):
    docs = spark.read.parquet(f"{small}/documents.parquet")
    listed = {r.doc_id: r.spans for r in pii.scan_pii(docs).collect()}
    before = {r.doc_id: r.text for r in docs.collect()}
    changed = 0
    for r in corpus_pipeline.redact_personal_data(spark, docs, small).collect():
        expected = plain_redacted(before[r.doc_id], spans_of(listed[r.doc_id]))
        assert r.text == expected and r.n_chars == len(expected)
        changed += expected != before[r.doc_id]
    assert changed > 5


def test_pipeline_end_to_end(spark, small, rows, scores):
    kept = [(k, t) for k, t in rows if scores[k] >= 0.5]
    first = {}
    for k, t in sorted(kept):
        first.setdefault(t or "", k)
    sets = {k: shingles(t) for t, k in first.items()}
    group = {k: k for k in sets}
    pairs, changed = near_pairs(sets), True
    while changed:
        changed = False
        for a, b in pairs:
            low = min(group[a], group[b])
            changed |= group[a] != low or group[b] != low
            group[a] = group[b] = low
    same = {}
    for k in sorted(sets):
        if sets[k]:
            same.setdefault(frozenset(sets[k]), k)
    heads = {group[same[frozenset(sets[k])] if sets[k] else k] for k in sets}
    texts = dict(kept)
    windows = windows_of([(r.item_id, r.text) for r in spark.read.parquet(f"{small}/benchmark.parquet").collect()])
    left = {k: texts[k] for k in heads if not hits_of(texts[k], windows)[1]}
    listed = {r.doc_id: r.spans for r in pii.scan_pii(spark.createDataFrame(list(left.items()), "doc_id long, text string")).collect()}
    encoder, expected = reference(), {}
    for k, t in left.items():
        ids = encoder.encode(plain_redacted(t or "", spans_of(listed[k])), add_special_tokens=False).ids + [0]
        for i, at in enumerate(range(0, len(ids), 2048)):
            expected[k, i] = (at, len(ids[at : at + 2048]), zlib.crc32(np.array(ids[at : at + 2048], "<u4").tobytes()))
    found = corpus_pipeline.run(spark, small).collect()
    assert {(r.doc_id, r.piece): (r.start, r.length, r.ids_crc32) for r in found} == expected and len(found) == len(expected)
    sequences = defaultdict(list)
    for r in found:
        sequences[r.sequence_id].append((r.offset, r.length))
    for parts in sequences.values():
        ends = [0, *np.cumsum([n for _, n in sorted(parts)]).tolist()]
        assert [o for o, _ in sorted(parts)] == ends[:-1] and ends[-1] <= 2048
