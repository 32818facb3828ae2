"""Token files, packing and archives: exact round trips."""

import random
import zlib
from collections import Counter, defaultdict

import numpy as np
import pytest

from roundgraph.llm import images, packing, token_files, tokens, warc
from roundgraph.llm.common import shared_dir


def reference():
    from tokenizers import Tokenizer

    return Tokenizer.from_file(tokens.vocabulary_path())


ALPHABET = ["a", "B", "é", "é", "İ", "ß", " ", "\n", "\t", " ", " ", "\x1c", ".", ",", "'", "s", "'s", "'LL", "9", "²", "<|endoftext|>", "漢", "क़", "한", "😀", "-", "_", "ς", ". ", ", ", ".\n", "&&&", "!!", "word"]


def test_encoder_is_the_tokenizer():
    rng, encoder, plain = random.Random(4), tokens.Encoder(tokens.vocabulary_path()), reference()
    texts = ["".join(rng.choice(ALPHABET) for _ in range(rng.randint(0, 14))) for _ in range(20_000)] + ["", "x" * 5000, "a " * 5000]
    assert [np.frombuffer(i, "<u4").tolist() for i in encoder.ids([t.encode() for t in texts])] == [e.ids for e in plain.encode_batch(texts, add_special_tokens=False)]
    assert encoder.ids([None, b""]) == [b"", b""] and encoder.ids([]) == []


def test_encoder_forgets_chunks_without_effect(monkeypatch):
    monkeypatch.setattr(tokens, "KEPT_CHUNKS", 20)
    encoder, plain = tokens.Encoder(tokens.vocabulary_path()), reference()
    texts = [f"word{i} text{i % 7} again. and, so" for i in range(200)]
    for at in range(0, 200, 10):
        some = texts[at : at + 10]
        assert [np.frombuffer(i, "<u4").tolist() for i in encoder.ids([t.encode() for t in some])] == [e.ids for e in plain.encode_batch(some, add_special_tokens=False)]


def expected_ids(rows, end):
    plain = reference()
    return [(k, plain.encode(t or "", add_special_tokens=False).ids + [end]) for k, t in rows]


def crc(ids):
    return zlib.crc32(np.array(ids, "<u4").tobytes())


def test_token_files(spark, documents, odd):
    docs = documents.select("doc_id", "text").limit(80).union(odd.select((odd.doc_id + 1000).alias("doc_id"), "text"))
    rows = [(r.doc_id, r.text) for r in docs.collect()]
    found = token_files.token_file_roundtrip(docs).collect()
    assert Counter((r.doc_id, crc(np.frombuffer(r.ids, "<u4"))) for r in found) == Counter((k, crc(i)) for k, i in expected_ids(rows, 1))
    at = 0
    for r in sorted(found, key=lambda r: r.start):
        assert r.start == at and r.n_tokens == len(r.ids) // 4
        at += r.n_tokens
    order = [r.doc_id for r in sorted(found, key=lambda r: r.start) if r.doc_id is not None]
    assert order == sorted(order)


def test_one_document_by_its_index(spark, documents):
    path = f"{shared_dir(spark)}/tokens"
    dictionary = token_files.write_token_files(documents.select("doc_id", "text"), path)
    text = documents.where("doc_id = 17").first().text
    files = [bytes(r.content) for r in images.read_images(spark, f"{path}/files").collect()]
    got = [x for x in (token_files.read_document(f, 17, dictionary) for f in files) if x is not None]
    assert [np.frombuffer(g, "<u4").tolist() for g in got] == [expected_ids([(17, text)], 1)[0][1]]


def test_wide_ids():
    assert token_files.unpack(token_files.pack(np.array([1, 70_000], "<u4").tobytes())) == np.array([1, 70_000], "<u4").tobytes()
    assert len(token_files.pack(np.array([1, 2], "<u4").tobytes())) == 5 and token_files.unpack(token_files.pack(b"")) == b""


def test_empty_tables(spark):
    docs = spark.createDataFrame([], "doc_id long, text string")
    assert token_files.token_file_roundtrip(docs).count() == 0
    assert packing.pack_documents(docs).count() == 0
    assert warc.archive_roundtrip(spark.createDataFrame([], "page_id long, url string, html string")).count() == 0


def test_plan_holds_all_pieces():
    rng = random.Random(2)
    for _ in range(60):
        counts = Counter(rng.choice([rng.randint(1, 2048), rng.randint(1, 300), 2048, 700, 1024]) for _ in range(rng.randint(0, 400)))
        got = Counter()
        for p in packing.plan(counts):
            assert p.count > 0 and sum(p.lengths) <= 2048 and sum(3 * s > 2048 for s in p.lengths) <= 2
            for s in p.lengths:
                got[s] += p.count
        assert got == counts


def test_packing(spark, documents, odd):
    docs = documents.select("doc_id", "text").union(odd.select("doc_id", "text"))
    found = packing.pack_documents(docs).collect()
    expected = Counter()
    for k, ids in expected_ids([(r.doc_id, r.text) for r in docs.collect()], 0):
        for n, at in enumerate(range(0, len(ids), 2048)):
            expected[k, n, at, len(ids[at : at + 2048]), crc(ids[at : at + 2048])] += 1
    assert Counter((r.doc_id, r.piece, r.start, r.length, crc(np.frombuffer(r.ids, "<u4"))) for r in found) == expected
    places = defaultdict(list)
    for r in found:
        places[r.sequence_id].append((r.offset, r.length))
    for held in places.values():
        at = 0
        for offset, length in sorted(held):
            assert offset == at
            at += length
        assert at <= 2048
    total = sum(r.length for r in found)
    assert len(places) <= 1.02 * total / 2048 + 1
    digests = packing.packed_digests(docs).collect()
    assert Counter((r.doc_id, r.piece, r.ids_crc32) for r in digests) == Counter((r.doc_id, r.piece, crc(np.frombuffer(r.ids, "<u4"))) for r in found)
    whole = packing.sequences(packing.pack_documents(docs)).collect()
    assert sum(len(r.ids) for r in whole) == 4 * total


PAGES = [
    (1, "http://a", "x" * 1200), (2, "http://b", "x" * 1200), (3, "http://c", "x" * 1200), (3, "http://c", "x" * 1200), (4, None, None), (5, "u", ""),
    (6, "v\r\nw", "short"), (7, "w", "short"), (8, "y", "é\r\n\r\nWARC/1.1\r\n" * 900), (None, "z", "q" * 3000), (9, "z", "q" * 3000), (10, "n", "\x00\U0001f600" * 4000),
]


@pytest.mark.parametrize("segment", [700, 16_384])
def test_archives(spark, segment):
    pages = spark.createDataFrame([(*p, "c") for p in PAGES], "page_id long, url string, html string, digest string").repartition(3)
    rows = warc.archive_roundtrip(pages, segment_bytes=segment).collect()
    payloads = Counter((p[0], (p[2] or "").encode()) for p in PAGES)
    assert Counter((r.page_id, r.payload_bytes) for r in rows) == Counter((k, len(b)) for k, b in payloads.elements())
    kinds = {(r.page_id, r.record_type, r.refers_to) for r in rows}
    assert {(1, "revisit", 3), (2, "revisit", 3), (3, "response", None), (6, "response", None), (7, "response", None), (9, "response", None), (None, "revisit", 9)} <= kinds
    for r in rows:
        if r.record_type == "response":
            assert (r.page_id, bytes(r.payload)) in payloads
        else:
            assert r.payload is None and r.refers_to is not None


def test_framing_and_broken_segments():
    body = b"abc" * 5000
    assert warc.unchunked(warc.chunked(body, 100)) == body and warc.unchunked(warc.chunked(b"")) == b""
    assert warc.unchunked(b"3;ext=1\r\nabc\r\n0\r\n\r\n") == b"abc"
    with pytest.raises(ValueError):
        warc.unchunked(b"5\r\nabc\r\n0\r\n\r\n")
    with pytest.raises(ValueError):
        list(warc.parse(b"nonsense"))


def test_encoding_of_given_pages(spark, small):
    pages = spark.read.parquet(f"{small}/pages.parquet")
    got = {r.page_id: bytes(r.payload).decode() for r in warc.archive_roundtrip(pages, segment_bytes=2000).collect() if r.payload is not None}
    assert got and all(got[r.page_id] == r.html for r in pages.collect() if r.page_id in got)
