"""The LSH forest against all pairs."""

import random
from collections import Counter

import numpy as np
import pytest

from roundgraph.llm import near_duplicates

from .conftest import plain_words
from .llm_plain import near_pairs


def families(seed, n, size):
    """Families of a base text and versions with a few words changed, so that similarities lie around 0.8."""
    rng, rows = random.Random(seed), []
    for f in range(n):
        base = [f"w{f}x{i}" for i in range(rng.randint(50, 120))]
        for v in range(size):
            words = list(base)
            for _ in range(rng.randint(0, 3)):
                words[rng.randrange(len(words))] = f"c{f}v{v}n{rng.randrange(10**6)}"
            rows.append((len(rows), " ".join(words)))
    return rows


def shingles(text):
    w = plain_words(text)
    return {hash(tuple(w[i : i + 5])) for i in range(max(1, len(w) - 4))}


@pytest.mark.parametrize("options", [{}, {"group_rows": 3, "block_rows": 4}])
def test_recall_near_the_threshold(spark, options):
    rows = families(1, 120 if not options else 25, 8)
    pairs, near = set(), 0
    for at in range(0, len(rows), 8):
        family = {k: shingles(t) for k, t in rows[at : at + 8]}
        found = near_pairs(family)
        pairs |= found
        near += sum(len(family[a] & family[b]) < 0.85 * len(family[a] | family[b]) for a, b in found)
    assert near > 30
    first = {}
    for k, t in rows:
        first.setdefault(t, k)
    distinct = {p for p in pairs if first[rows[p[0]][1]] == p[0] and first[rows[p[1]][1]] == p[1] and rows[p[0]][1] != rows[p[1]][1]}
    links = Counter(x for p in distinct for x in p)
    got = {r.doc_id: r.n_links for r in near_duplicates.near_duplicates(spark.createDataFrame(rows, "doc_id long, text string").repartition(4), **options).collect()}
    assert got == {k: links[first[t]] for k, t in rows}


def test_climbing_connects_all_that_pairs_connect():
    rng = np.random.default_rng(3)
    for case in range(200):
        n, classes = int(rng.integers(2, 40)), int(rng.integers(1, 5))
        centres = rng.integers(0, 256, (classes, near_duplicates.VALUES), np.uint8)
        values = centres[rng.integers(0, classes, n)].copy()
        noise = rng.random(values.shape) < rng.uniform(0.05, 0.35, (n, 1))
        values[noise] = rng.integers(0, 256, int(noise.sum()), np.uint8)
        least = 0.6
        near = near_duplicates.agreement(values, values) >= least * near_duplicates.VALUES
        expected = near_duplicates.smallest_connected(np.arange(n), near)
        assert (near_duplicates.climbed(values, case % near_duplicates.TREES, 4, least) == expected).all()


def test_signatures_estimate_similarity():
    rng, sign, errors = np.random.default_rng(5), near_duplicates.Signer(), []
    for _ in range(60):
        base = rng.integers(0, 2**63, 400, np.uint64)
        other = np.concatenate([base[:360], rng.integers(0, 2**63, 40, np.uint64)])
        x, y = (np.frombuffer(sign(s), np.uint8).reshape(2, -1) for s in (base, other))
        errors.append(((x == y).all(axis=0)).mean() - 360 / 440)
        assert abs((x[0] == y[0]).mean() - (x == y).all(axis=0).mean()) < 0.05
    assert abs(np.mean(errors)) < 0.02 and np.std(errors) < 0.05
