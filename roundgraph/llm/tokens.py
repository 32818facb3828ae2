"""Token ids of whole texts with a public tokenizer file, with the ids of repeated chunks kept.

The vocabulary drops white space and never joins across it, so a text's ids are those of its
white-space separated chunks, one after another. Chunks are kept up to a bound; dropping them costs
time, never results. A file whose pre-tokenizer keeps white space is encoded text by text.
"""

from __future__ import annotations

import codecs
import functools
import itertools
import json
import re
import unicodedata
from collections.abc import Sequence

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

#: Chunks whose ids a Python worker keeps at most, but for those of the texts at hand.
KEPT_CHUNKS = 300_000
#: Texts encoded together.
TEXT_ROWS = 2048


def vocabulary_path(name: str = "word_bpe_49k.json") -> str:
    from roundgraph import _tokenizer_assets

    return _tokenizer_assets.path(name)


#: A stop or comma that follows a sign other than a letter, digit or white space may join it in one piece.
JOINED_MARK = re.compile(r"(?:[^\w \t\n\r\x0b\x0c]|_)[.,] ")
#: Letters before signs up to the chunk's end: two pieces or more, cut between the two.
WORD_THEN_SIGNS = re.compile(r"([^\W\d_]+)([^\w\s\u0300-\u036f]+)")
SPACED = bytes(32 if b in b"\n\t\r" else b for b in range(256))
LOWERED = bytes(b + 32 if 65 <= b <= 90 else c for b, c in enumerate(SPACED))
PLAIN, DOUBLE_MARKS = b"abcdefghijklmnopqrstuvwxyz0123456789 .,", (b"..", b".,", b",.", b",,")
#: Single words encoded in one call.
JOINED_WORDS = 500
#: How the pre-tokenizer writes the bytes of UTF-8: Latin-1, but from U+0100 on, in order, those that aren't
#: printable signs of it. A space stays, as it parts words here.
_HIDDEN = [b for b in range(256) if b <= 32 or 127 <= b <= 160 or b == 173]
BYTE_SIGNS = "".join(" " if b == 32 else chr(256 + _HIDDEN.index(b)) if b in _HIDDEN else chr(b) for b in range(256))


class Store:
    """Chunks of text by number, each with its ids: a run of one array."""

    def __init__(self):
        self.number: dict[str, int] = {}
        self.flat, self.start, self.size = np.zeros(1 << 16, np.uint32), np.zeros(1 << 15, np.int32), np.zeros(1 << 15, np.int32)
        self.filled = 0
        self.add([""], np.zeros(0, np.uint32), np.zeros(1, np.int32))

    @staticmethod
    def _room(array: np.ndarray, n: int) -> np.ndarray:
        return array if n <= len(array) else np.concatenate([array, np.zeros(max(n, 2 * len(array)) - len(array), array.dtype)])

    def add(self, chunks: Sequence[str], flat: np.ndarray, sizes: np.ndarray) -> None:
        """chunks not known yet, with their ids one after another and how many each has."""
        n, fresh = len(self.number), len(chunks)
        self.start, self.size = self._room(self.start, n + fresh), self._room(self.size, n + fresh)
        self.flat = self._room(self.flat, self.filled + len(flat))
        self.start[n : n + fresh] = self.filled + np.cumsum(sizes) - sizes
        self.size[n : n + fresh] = sizes
        self.flat[self.filled : self.filled + len(flat)] = flat
        self.number.update(zip(chunks, range(n, n + fresh)))
        self.filled += len(flat)

    def ids(self, numbers: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """The ids of the chunks of these numbers, one after another, and where each chunk's end."""
        each = self.size[numbers]
        ends = np.cumsum(each, dtype=np.int32)  # a batch's texts are far below 2^31 bytes
        at = np.repeat(self.start[numbers] - ends + each, each)
        at += np.arange(len(at), dtype=np.int32)
        return self.flat[at], ends

    def only(self, chunks: Sequence[str], numbers: np.ndarray) -> Store:
        kept = Store()
        chunks, numbers = zip(*((c, n) for c, n in zip(chunks, numbers.tolist()) if n)) if numbers.any() else ((), ())
        numbers = np.array(numbers, np.int64)
        kept.add(chunks, self.ids(numbers)[0], self.size[numbers])
        return kept


class Encoder:
    """Ids as little-endian unsigned 32-bit integers."""

    def __init__(self, path: str):
        from tokenizers import Tokenizer
        from tokenizers.pre_tokenizers import WhitespaceSplit

        self.tokenizer = Tokenizer.from_file(path)
        with open(path) as f:
            rules = json.load(f)["pre_tokenizer"]
        self.by_chunk = '"pattern":{"Regex":"\'s|' in json.dumps(rules, separators=(",", ":"))
        if self.by_chunk:
            #: The same model alone, for words that are written as the normalizer and pre-tokenizer would.
            self.bare = Tokenizer(self.tokenizer.model)
            self.bare.pre_tokenizer = WhitespaceSplit()
            vocabulary = self.tokenizer.get_vocab(with_added_tokens=True)
            self.ends_word = np.zeros(max(vocabulary.values()) + 1, bool)
            self.ends_word[[i for t, i in vocabulary.items() if t.endswith("</w>")]] = True
        self.store = Store()

    def _encode(self, texts: list[str]) -> list[bytes]:
        found = self.tokenizer.encode_batch_fast(texts, add_special_tokens=False)
        return [np.asarray(e.ids, "<u4").tobytes() for e in found]

    def _each(self, chunks: list[str]) -> tuple[np.ndarray, np.ndarray]:
        found = [e.ids for e in self.tokenizer.encode_batch_fast(chunks, add_special_tokens=False)]
        return np.array([i for ids in found for i in ids], np.uint32), np.array(list(map(len, found)), np.int32)

    def _joined(self, words: list[str], latin: bool) -> tuple[np.ndarray, np.ndarray]:
        """Ids of words of letters only, many in one call: a token that ends a word tells where each ends.

        Words of Latin-1 are lower-cased and written in byte signs here: they are composed already, and case
        is a letter's own matter in Latin-1.
        """
        groups = [" ".join(words[i : i + JOINED_WORDS]) for i in range(0, len(words), JOINED_WORDS)]
        if latin:
            groups = [g.lower() if g.isascii() else codecs.charmap_decode(g.lower().encode(), "strict", BYTE_SIGNS)[0] for g in groups]
        tokenizer = self.bare if latin else self.tokenizer
        flat = np.array([i for e in tokenizer.encode_batch_fast(groups, add_special_tokens=False) for i in e.ids], np.uint32)
        ends = np.flatnonzero(self.ends_word[flat]) + 1
        if len(ends) != len(words):
            return self._each(words)
        return flat, np.diff(ends, prepend=0).astype(np.int32)

    @staticmethod
    def _spaced(text: bytes | None) -> bytes:
        """A text whose pieces between spaces give its ids: case of A-Z doesn't count, and a stop or comma
        between a letter or digit and white space is a piece of its own."""
        if not text:
            return b""
        if b"<|" in text:
            return text.translate(SPACED)
        flat = text.translate(LOWERED)
        signs = flat.translate(None, PLAIN)
        if signs:
            rest = signs.decode("utf-8", "surrogatepass")
            if not rest.isalpha() or "\u0130" in rest or not rest.isascii():
                whole = flat.decode("utf-8", "surrogatepass")
                if "\u0130" in rest or not unicodedata.is_normalized("NFC", whole):
                    return flat
                if not rest.isalpha() and JOINED_MARK.search(whole):
                    return flat
        if any(m in flat for m in DOUBLE_MARKS):
            return flat
        return flat.replace(b". ", b" . ").replace(b", ", b" , ")

    def _learn(self, new: Sequence[str]) -> None:
        store = self.store
        letters = [c for c in new if c.isalpha()]
        other = [c for c in new if not c.isalpha()]
        parts = {c: m.groups() for c in other if "<|" not in c and "\u0130" not in c and (m := WORD_THEN_SIGNS.fullmatch(c)) and (c.isascii() or unicodedata.is_normalized("NFC", c))}
        words = {w for w, _ in parts.values() if w not in store.number}
        if words:
            letters = list({*letters, *(w for w in words if w.isalpha())})
        latin = [w for w in letters if w.isascii() or max(w) < "\u0100"]
        store.add(latin, *self._joined(latin, True))
        if len(latin) < len(letters):
            wide = [w for w in letters if not (w.isascii() or max(w) < "\u0100")]
            store.add(wide, *self._joined(wide, False))
        rest = {c for c in other if c not in parts}
        rest.update(x for pair in parts.values() for x in pair if x not in store.number)
        rest = list(rest)
        store.add(rest, *self._each(rest))
        if parts:
            number = store.number
            both = np.array([(number[w], number[x]) for w, x in parts.values()])
            store.add(list(parts), store.ids(both.ravel())[0], store.size[both].sum(axis=1))

    def _numbers(self, chunks: Sequence[str]) -> np.ndarray:
        """The store's numbers of distinct chunks."""
        found = np.fromiter(map(self.store.number.get, chunks, itertools.repeat(-1)), np.int64, len(chunks))
        fresh = np.flatnonzero(found < 0)
        if len(fresh):
            missing = [chunks[i] for i in fresh.tolist()]
            if len(self.store.number) + len(missing) > KEPT_CHUNKS:
                self.store = self.store.only(chunks, np.maximum(found, 0))
                found = np.fromiter(map(self.store.number.get, chunks, itertools.repeat(-1)), np.int64, len(chunks))
            self._learn(missing)
            found[fresh] = np.fromiter(map(self.store.number.__getitem__, missing), np.int64, len(missing))
        return found

    def ids(self, texts: list[bytes | None]) -> list[bytes]:
        """The ids of each UTF-8 text; none for null and empty texts."""
        if not texts:
            return []
        if not self.by_chunk:
            return self._encode([(t or b"").decode("utf-8", "surrogatepass") for t in texts])
        chunks = pc.split_pattern(pa.array([self._spaced(t) for t in texts], pa.string()), " ")
        offsets, coded = chunks.offsets.to_numpy(), chunks.flatten().dictionary_encode()
        del chunks
        numbers = self._numbers(coded.dictionary.to_numpy(zero_copy_only=False).tolist())
        flat, ends = self.store.ids(numbers.astype(np.int32)[coded.indices.to_numpy()])
        out = flat.astype("<u4", copy=False).tobytes()
        bounds = (4 * np.concatenate([np.zeros(1, np.int64), ends.astype(np.int64)])[offsets]).tolist()
        return [out[a:b] for a, b in zip(bounds, bounds[1:])]


@functools.cache
def encoder(path: str) -> Encoder:
    """One in each Python worker."""
    return Encoder(path)
