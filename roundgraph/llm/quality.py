"""Quality classifier from weak labels.

Heuristic labellers vote good (1), bad (0) or nothing (-1) on each document. The counts of their vote
patterns, over all documents, are all that expectation-maximisation needs to estimate how each labeller
votes on good and on bad documents (at most 3 ** labellers rows, however large the corpus). The posterior
of its pattern then labels each document of a bounded training sample, and a hashed linear scorer fitted
to those scores every document.

Texts of fewer than ``LEAST_TOKENS`` tokens, null and empty ones too, say too little: they score 1. Kept are
the documents whose score reaches ``keep_at``. Repeated rows get equal results.
"""

from __future__ import annotations

import math
import operator
import re
from collections import Counter

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import BinaryType, DoubleType, StringType, StructField, StructType

from .common import SLICE_ROWS, small_batches, stored

GOOD, BAD, NONE = 1, 0, -1
#: All but the last two call bad or nothing; what a document that none of them calls is, the last ones say.
LABELLERS = ("shouting", "symbols", "cells", "stutter", "variety", "lines", "word_length", "endings", "plain")
#: Documents that train the scorer at most (those with the smallest text digests), and its feature space.
SAMPLE_DOCS, BITS = 4000, 13
BUCKETS = 1 << BITS
KEEP_AT, LEAST_TOKENS = 0.5, 4
TOKEN = re.compile(rb"\S+")
#: Bytes to their kind: upper X, lower and non-ASCII x, digit 9, other signs themselves.
SHAPE = bytes(88 if 65 <= b <= 90 else 120 if 97 <= b <= 122 or b >= 128 else 57 if 48 <= b <= 57 else b for b in range(256))
RUN = re.compile(rb"(.)\1+", re.S)
TAIL = re.compile(rb"[^A-Za-z0-9\x80-\xff]{2,}$")


def bad_from(value: float, least: float) -> int:
    return BAD if value >= least else NONE


class Reader:
    """Votes and hashed features of texts; what depends on a token alone is kept for the tokens met."""

    KEPT = 100_000

    def __init__(self):
        #: Of each token the bucket of its word, that of its shape and whether it has a tail of signs, in one number.
        self.kept: dict[bytes, int] = {}

    def tokens(self, distinct: Counter) -> np.ndarray:
        kept = self.kept
        if len(kept) > self.KEPT:
            kept.clear()
        for token in distinct:
            if token not in kept:
                shape = RUN.sub(rb"\1+", token.translate(SHAPE))
                kept[token] = bucket(b"w" + token.lower()) | bucket(b"s" + shape) << BITS | bool(TAIL.search(token)) << 2 * BITS
        return np.fromiter(map(kept.__getitem__, distinct), np.int64, len(distinct))

    def read(self, text: bytes | None) -> tuple[tuple[int, ...], bytes | None]:
        """The labellers' votes, and the features: null where the text has too few tokens to be scored."""
        tokens = text.split() if text else []
        if not tokens:
            return (NONE,) * len(LABELLERS), None
        n = len(tokens)
        counts = Counter(tokens)
        known, times = self.tokens(counts), np.fromiter(counts.values(), np.int64, len(counts))
        stutter = sum(map(operator.eq, tokens, tokens[1:]))
        return self._votes(text, n, counts, stutter, int(times[known >> 2 * BITS > 0].sum()), sum(map(len, tokens))), self._features(known, times, stutter) if n >= LEAST_TOKENS else None

    @staticmethod
    def _votes(text: bytes, n: int, counts: Counter, stutter: int, signs: int, length: int) -> tuple[int, ...]:
        kinds = text.translate(SHAPE)
        upper = kinds.count(b"X")
        letters = upper + kinds.count(b"x")
        lines = [y for x in text.split(b"\n") if (y := x.strip())]
        repeated = len(lines) - len(set(lines))
        ended = sum(x.endswith((b".", b"!", b"?", b":", b'"')) for x in lines)
        many = n >= 8
        found = (
            bad_from(upper / letters, 0.3) if letters >= 12 else NONE,
            bad_from(signs / n, 0.1),
            bad_from(counts[b"|"] / n, 0.06) if many else NONE,
            bad_from(stutter / n, 0.15) if many else NONE,
            bad_from(1 - len(counts) / n, 0.93) if n >= 60 else NONE,
            bad_from(repeated / len(lines), 0.5) if len(lines) >= 4 else NONE,
            bad_from(length / n, 16.0) if many else NONE,
        )
        endings = GOOD if ended >= 0.7 * len(lines) else BAD if ended <= 0.1 * len(lines) and len(lines) >= 3 else NONE
        return (*found, endings, GOOD if BAD not in found else NONE)

    @staticmethod
    def _features(known: np.ndarray, times: np.ndarray, stutter: int) -> bytes:
        """Distinct buckets and how often each is met: words, shapes, and repeats of the last token."""
        low = (1 << BITS) - 1
        at = np.concatenate([known & low, known >> BITS & low, [SAME]])
        met = np.bincount(at, np.concatenate([times, SHAPE_WEIGHT * times, [SHAPE_WEIGHT * stutter]]), 1 << BITS)
        at = np.flatnonzero(met)
        return at.astype("<u2").tobytes() + met[at].astype("<u4").tobytes()


def unpack(features: bytes) -> tuple[np.ndarray, np.ndarray]:
    """Buckets and their weights, of length 1 together."""
    size = len(features) // 6
    at, n = np.frombuffer(features, "<u2", size), np.frombuffer(features, "<u4", size, 2 * size).astype(float)
    return at, n / math.sqrt(float(n @ n))


SHAPE_WEIGHT = 4


def bucket(key: bytes) -> int:
    import zlib

    return zlib.crc32(key) % BUCKETS


SAME = bucket(b"=same")


@F.arrow_udf(StructType([StructField("pattern", StringType()), StructField("features", BinaryType())]))
def readings(texts: pa.Array) -> pa.Array:
    """The votes of each text as digits 0 bad, 1 good, 2 none, and its features."""
    reader, patterns, features = Reader(), [], []
    for at in range(0, len(texts), SLICE_ROWS):
        for text in texts.slice(at, SLICE_ROWS).to_pylist():
            votes, found = reader.read(text)
            patterns.append("".join("2" if v < 0 else str(v) for v in votes))
            features.append(found)
    return pa.StructArray.from_arrays([pa.array(patterns, pa.string()), pa.array(features, pa.binary())], ["pattern", "features"])


def read_texts(docs: DataFrame, text: str, name: str, keep: list[str]) -> DataFrame:
    """The columns to keep and a struct column of that name: digest of the text, pattern of votes, features. The
    only pass that reads texts; its rows are written, and all that follows reads them."""
    small_batches(docs.sparkSession)
    body = F.col(text).cast("binary")
    read = docs.withColumn(name, readings(body))
    found = F.struct(F.xxhash64(body).alias("digest"), F.col(f"{name}.pattern").alias("pattern"), F.col(f"{name}.features").alias("features"))
    return stored(read.select(*keep, found.alias(name)), "read")


def expectation_maximisation(patterns: dict[str, int], rounds: int = 200, smoothing: float = 1.0) -> tuple[float, np.ndarray, dict[str, float]]:
    """Share of good documents, P(vote | class) as [labeller, class, vote], and P(good | pattern).

    It starts from the shares of each pattern's votes, which tells the two classes apart; labellers are taken
    to vote independently within a class.
    """
    names = sorted(patterns)
    if not names:
        return 0.5, np.full((len(LABELLERS), 2, 3), 1 / 3), {}
    votes = np.array([[int(c) for c in p] for p in names])
    weight = np.array([patterns[p] for p in names], float)
    good, bad = (votes == 1).sum(1), (votes == 0).sum(1)
    posterior = np.where(bad > 0, 0.3 * good / np.maximum(good + bad, 1), 0.95)
    onehot = np.eye(3)[votes]
    for _ in range(rounds):
        mass = np.stack([weight * (1 - posterior), weight * posterior])
        prior = (mass[1].sum() + smoothing) / (mass.sum() + 2 * smoothing)
        tables = np.einsum("cp,plv->lcv", mass, onehot) + smoothing * START
        tables /= tables.sum(2, keepdims=True)
        log = np.einsum("plv,lcv->pc", onehot, np.log(tables)) + np.log([1 - prior, prior])
        fresh = 1 / (1 + np.exp(np.clip(log[:, 0] - log[:, 1], -700, 700)))
        done = np.abs(fresh - posterior).max() < 1e-9
        posterior = fresh
        if done:
            break
    return float(prior), tables, dict(zip(names, posterior.tolist()))


#: Prior counts [class, vote]: a bad document is called bad rather than good, and the reverse.
START = np.array([[3.0, 1.0, 4.0], [0.5, 4.0, 4.0]])


def fit_linear(rows: list[tuple[np.ndarray, np.ndarray]], labels: np.ndarray, epochs: int = 30, rate: float = 2.0, decay: float = 1e-5, seed: int = 7) -> tuple[np.ndarray, float]:
    """Logistic weights and bias by averaged stochastic gradient steps, the classes weighted alike."""
    weights, total, bias, total_bias, steps = np.zeros(BUCKETS), np.zeros(BUCKETS), 0.0, 0.0, 0
    share = float(np.clip(labels.mean(), 0.02, 0.98)) if len(labels) else 0.5
    order = np.random.default_rng(seed)
    for epoch in range(epochs):
        step = rate / (1 + 0.3 * epoch)
        for i in order.permutation(len(rows)):
            at, x = rows[i]
            p = 1 / (1 + math.exp(-max(-30.0, min(30.0, float(weights[at] @ x) + bias))))
            g = step * (p - labels[i]) * (0.5 / share * labels[i] + 0.5 / (1 - share) * (1 - labels[i]))
            weights[at] -= g * x + step * decay * weights[at]
            bias -= 0.1 * g
        if epoch >= epochs // 2:
            total, total_bias, steps = total + weights, total_bias + bias, steps + 1
    return (total / steps, total_bias / steps) if steps else (weights, bias)


def train(read: DataFrame, name: str, sample_docs: int = SAMPLE_DOCS) -> tuple[np.ndarray, float, dict[str, float]]:
    """Weights, bias and the posterior of each vote pattern, from the struct column that read_texts adds.

    Votes are counted over all documents. The training sample is of sample_docs documents at most (49 kB each at
    most): those whose texts' digests are among the lowest share of all digests that holds as many documents, so
    it doesn't depend on how the table is laid out; equal texts count once.
    """
    rows = read.select(f"{name}.*")
    counted = {r.pattern: r["count"] for r in rows.groupBy("pattern").count().collect()}
    _, _, posterior = expectation_maximisation(counted)
    share = min(1.0, sample_docs / max(1, sum(counted.values())))
    cut = min((1 << 63) - 1, -(1 << 63) + int(share * 2.0**64))
    chosen = rows.where((F.col("digest") <= F.lit(cut)) & F.col("features").isNotNull())
    sample = chosen.groupBy("digest").agg(F.min(F.struct("pattern", "features")).alias("row")).orderBy("digest").limit(sample_docs).select("row.*").collect()
    features = [unpack(bytes(r.features)) for r in sample]
    weights, bias = fit_linear(features, np.array([posterior[r.pattern] for r in sample]))
    return weights, bias, posterior


def scorer(weights: np.ndarray, bias: float):
    """A column function from features to scores. The model has a fixed size, so it goes along with the tasks."""

    def goodness(features: bytes | None) -> float:
        if features is None:
            return 1.0
        at, x = unpack(features)
        return round(1 / (1 + math.exp(-max(-30.0, min(30.0, float(weights[at] @ x) + bias)))), 6)

    @F.arrow_udf(DoubleType())
    def scores(features: pa.Array) -> pa.Array:
        return pa.array([goodness(f) for f in features.to_pylist()], pa.float64())

    return scores


def classify(docs: DataFrame, key: str = "doc_id", text: str = "text", sample_docs: int = SAMPLE_DOCS, keep_at: float = KEEP_AT) -> DataFrame:
    """Trains on docs and scores them: (doc_id, score, kept)."""
    read = read_texts(docs.select(F.col(key).cast("long").alias("doc_id"), F.col(text).alias("text")), "text", "read", ["doc_id"])
    weights, bias, _ = train(read, "read", sample_docs)
    scored = read.select("doc_id", scorer(weights, bias)("read.features").alias("score"))
    return scored.withColumn("kept", F.col("score") >= keep_at)


def kept_documents(docs: DataFrame, text: str = "text", sample_docs: int = SAMPLE_DOCS, keep_at: float = KEEP_AT) -> DataFrame:
    """docs without those that the classifier, trained on them, rejects."""
    name = "_read"
    while name in docs.columns:
        name = f"_{name}"
    read = read_texts(docs, text, name, docs.columns)
    weights, bias, _ = train(read, name, sample_docs)
    return read.where(scorer(weights, bias)(F.col(f"{name}.features")) >= keep_at).drop(name)
