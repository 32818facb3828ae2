"""Secret scan: patterns find key material; a guess-cost model scores values in credential context.

The guess cost of a value is the cheapest way to cut it into dictionary words, dates, repeats (of a unit of one to four
characters), keyboard or alphabet walks and brute-force spans, found by dynamic programming in log10 guesses. Values whose
cost reaches the threshold become spans of kind ``guess`` beside the pattern spans. Words are frequent password
words and the whole words of a tokenizer's vocabulary, ranked by their place in it.
Nulls are empty texts. Every text and value is scanned whole, in time linear in its length, and every segment counts:
words of any length, walks and repeats from every start to every end (see ``Stretch``).
"""

from __future__ import annotations

import functools
import hashlib
import json
import math
import re

from pyspark.sql import DataFrame

from .common import CodePoints, map_rows, utf8
from .tokens import vocabulary_path

ASSIGN = re.compile(
    rb"""(?i:password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)"""
)
BASE_WORDS = (b"password", b"passwd", b"secret", b"token", b"apikey", b"api_key")
CONTEXT_WORDS = (b"passphrase", b"pwd", b"credential", b"access_key", b"private_key", b"authorization", b"bearer")
CONTEXT = re.compile(
    rb"""(?i:(?:passphrase|pwd|credentials?|access_key|private_key|authorization)["']?\x20*[:=]\x20*(?:(?:bearer|basic)\x20+)?|bearer\x20+(?=[^\x20\r\n]*[0-9]))["']?([A-Za-z0-9+/_.=-]{6,})"""
)
ACCESS = re.compile(rb"AKIA[A-Z0-9]+")
HEX = re.compile(rb"[0-9a-f]{24,}")
KINDS = ("assign", "access", "hex", "guess")

#: Frequent password words, most frequent first.
COMMON_WORDS = (
    "password 123456 qwerty admin welcome letmein monkey dragon master login abc123 iloveyou sunshine princess "
    "football shadow secret token test guest root user changeme default example sample dummy hello world apple "
    "summer winter spring autumn batman superman trustno1 baseball soccer hockey killer pepper ginger access "
    "server system public private database company internet computer mother father love money flower orange"
).split()
#: Rows of a keyboard and the alphabet, walked in either direction.
WALKS = ("qwertyuiop", "asdfghjkl", "zxcvbnm", "1234567890", "abcdefghijklmnopqrstuvwxyz", "0123456789")
#: Lengths of the units that repeat.
PERIODS = (1, 2, 3, 4)
LEET = str.maketrans("@4301$5!7", "aaeoissit")
NEXT = {a + b for w in WALKS for x in (w, w[::-1]) for a, b in zip(x, x[1:])}
_YEAR, _MONTH, _DAY = r"(?:19|20)\d\d", r"(?:0[1-9]|1[0-2])", r"(?:0[1-9]|[12]\d|3[01])"
DATES = (
    re.compile(_YEAR),
    re.compile(f"{_YEAR}[-/._]?{_MONTH}[-/._]?{_DAY}"),
    re.compile(f"{_DAY}[-/._]{_MONTH}[-/._]{_YEAR}"),
)
#: log10 guesses of one character by class, of opening a new segment, of a year, of a day in it and of starting a walk.
CHARACTER = {"digit": 1.0, "lower": math.log10(26), "upper": math.log10(26), "other": math.log10(33)}
SEGMENT, YEARS, DAYS, WALK = 0.3, math.log10(120), math.log10(365), math.log10(47 * 4)
THRESHOLD = 10.0


class Words(dict):
    """Ranks by word, and the beginnings of all words, which tell where a search may end."""

    def __init__(self, ranks: dict[str, float]):
        super().__init__(ranks)
        self.heads = {w[:k] for w in ranks for k in range(1, len(w) + 1)}


@functools.cache
def word_ranks(vocabulary: str | None) -> Words:
    """log10 of each word's rank: COMMON_WORDS, then the lower-case words of three letters or more that a vocabulary
    file of the tokenizers library holds whole, in the order of their ids."""
    words = list(COMMON_WORDS)
    if vocabulary is not None:
        with open(vocabulary) as f:
            ids = json.load(f)["model"]["vocab"]
        words += [t[:-4] for t in sorted(ids, key=ids.get) if re.fullmatch(r"[a-z]{3,}</w>", t)]
    ranks: dict[str, float] = {}
    for i, w in enumerate(words):
        ranks.setdefault(w, math.log10(i + 2))
    return Words(ranks)


class Stretch:
    """The cheapest start of a walk or repeat for each end, ends ascending, inside one stretch of text at a time.

    A segment costs what its start does and log10 of its size, which grows ever more slowly: of two starts the older
    one, once no dearer, stays so. So the starts that may yet be the cheapest form a stack, the cheapest on top, each
    with the end at which the one below overtakes it; these ends grow downwards. A start is put in and taken out once.
    """

    def __init__(self):
        self.last, self.starts = -1, []

    def add(self, start: int, cost: float, end: int, last: int) -> None:
        """A start whose first end is end, in a stretch that ends at last."""
        if last != self.last:
            self.last, self.starts = last, []
        self.best(end)
        starts, until = self.starts, math.inf
        while starts:
            older, least, overtaken = starts[-1]
            until = math.inf
            if (ratio := 10 ** min(0.0, least - cost)) < 1:
                until = start + ratio * (start - older) / (1 - ratio)
            if until <= end:
                return
            if until <= last and until < overtaken:
                break
            starts.pop()
            until = math.inf
        starts.append((start, cost, until))

    def best(self, end: int) -> tuple[int, float]:
        """The cheapest start for this end, and its cost."""
        while self.starts and self.starts[-1][2] <= end:
            self.starts.pop()
        return self.starts[-1][:2] if self.starts else (0, math.inf)


def guess_cost(value: str, ranks: dict[str, float] | None = None) -> tuple[float, list[tuple[str, int, int]]]:
    """log10 guesses of the cheapest segmentation, and its segments (kind, start, end)."""
    ranks = word_ranks(None) if ranks is None else ranks if isinstance(ranks, Words) else Words(ranks)
    n, low = len(value), value.lower()
    plain = low.translate(LEET)
    #: Costs up to each place where the last segment is any other one, and where it is a brute-force span, which the
    #: next character may go on with.
    best: list[float] = [0.0] + [math.inf] * n
    brutal: list[float] = [math.inf] * (n + 1)
    back: list[tuple[str, int]] = [("", 0)] * (n + 1)
    begun: list[int] = [0] * (n + 1)
    #: Costs up to each place, however it is reached; the longest repeat of each period, and walk, from it on.
    costs, repeat, walk = [0.0] * n, {p: [p] * (n + 1) for p in PERIODS}, [1] * (n + 1)
    for i in range(n - 2, -1, -1):
        for p, size in repeat.items():
            size[i] = size[i + 1] + 1 if i + p < n and low[i] == low[i + p] else p
        walk[i] = walk[i + 1] + 1 if low[i : i + 2] in NEXT else 1
    #: Least size, sizes, kind, period and starts.
    stretches = [(3 if p == 1 else 2 * p, repeat[p], "repeat", p, Stretch()) for p in PERIODS]
    stretches.append((4, walk, "walk", 1, Stretch()))

    brute = [
        CHARACTER["digit" if c.isdigit() else "lower" if c.islower() else "upper" if c.isupper() else "other"]
        for c in value
    ]

    def offer(end: int, cost: float, kind: str, start: int) -> None:
        if cost < best[end]:
            best[end], back[end] = cost, (kind, start)

    for i in range(n + 1):
        for least, sizes, kind, period, stretch in stretches:
            start = i - least
            if start >= 0 and sizes[start] >= least:
                once = sum(brute[start : start + period]) if kind == "repeat" else WALK
                stretch.add(start, costs[start] + SEGMENT + once, i, start + sizes[start])
            if i <= stretch.last:
                start, cost = stretch.best(i)
                offer(i, cost + math.log10((i - start) / period), kind, start)
        if i == n:
            break
        at = costs[i] = min(best[i], brutal[i])
        brutal[i + 1] = min(brutal[i], best[i] + SEGMENT) + brute[i]
        begun[i + 1] = begun[i] if brutal[i] <= best[i] + SEGMENT else i
        for end in range(i + 1, n + 1):
            if low[i:end] not in ranks.heads and plain[i:end] not in ranks.heads:
                break
            rank = ranks.get(low[i:end])
            leet = 0.0
            if rank is None and (rank := ranks.get(plain[i:end])) is not None:
                leet = math.log10(2) * 2
            if rank is not None:
                case = 0.0 if value[i:end].islower() or value[i:end].isdigit() else math.log10(2)
                offer(end, at + SEGMENT + rank + leet + case, "word", i)
        if low[i].isdigit():
            for form in DATES:
                if m := form.match(low, i):
                    offer(m.end(), at + SEGMENT + YEARS + (DAYS if m.end() - i > 4 else 0), "date", i)
    parts: list[tuple[str, int, int]] = []
    at = n
    while at > 0:
        kind, start = back[at] if best[at] < brutal[at] or (parts and parts[-1][0] == "brute") else ("brute", begun[at])
        parts.append((kind, start, at))
        at = start
    return min(best[n], brutal[n]), parts[::-1]


def anchored(text: bytes, low: bytes, heads: tuple[bytes, ...], pattern: re.Pattern) -> list[re.Match]:
    """finditer(pattern) for a pattern whose matches begin with one of heads (lower case), from their places only."""
    places = []
    for head in heads:
        at = low.find(head)
        while at >= 0:
            places.append(at)
            at = low.find(head, at + 1)
    found, end = [], 0
    for at in sorted(places):
        if at >= end and (m := pattern.match(text, at)):
            found.append(m)
            end = m.end()
    return found


def scan_text(text: bytes | None, threshold: float = THRESHOLD, ranks: dict[str, float] | None = None) -> tuple[list[tuple[int, int, int]], list[float]]:
    """Spans (start byte, rank of the kind, end byte), sorted, and the guess cost of each (nan for patterns)."""
    if not text:
        return [], []
    low, spans, values = text.lower(), {}, set()
    for m in anchored(text, low, BASE_WORDS, ASSIGN):
        values.add(m.span(1))
        if m.end(1) - m.start(1) >= 6:
            spans[m.start(), 0, m.end()] = math.nan
    for m in ACCESS.finditer(text) if b"AKIA" in text else ():
        if m.end() - m.start() >= 20:
            spans[m.start(), 1, m.end()] = math.nan
    for m in HEX.finditer(text):
        spans[m.start(), 2, m.end()] = math.nan
    for m in anchored(text, low, CONTEXT_WORDS, CONTEXT):
        values.add(m.span(1))
    for start, end in values:
        cost = guess_cost(text[start:end].decode(), ranks)[0]
        if cost >= threshold:
            spans[start, 3, end] = cost
    order = sorted(spans)
    return order, [spans[s] for s in order]


SCHEMA = (
    "doc_id long, n_assign long, n_access long, n_hex long, base_sha256 string, spans string, "
    "n_guess long, guesses_log10 array<double>"
)


def scan_secrets(
    docs: DataFrame, key: str = "doc_id", text: str = "text", threshold: float = THRESHOLD, vocabulary: str | None = None
) -> DataFrame:
    """One row per document: counts and spans by kind (see SCHEMA). One map over the texts, no shuffle."""
    vocabulary = vocabulary or vocabulary_path()

    def make():
        ranks = word_ranks(vocabulary)

        def row(t: bytes | None) -> tuple:
            order, costs = scan_text(t, threshold, ranks)
            points = CodePoints(t or b"").of([x for s in order for x in (s[0], s[2])])
            named = [f"{KINDS[k]}:{points[a]}:{points[b]}" for a, k, b in order]
            base = ",".join(x for x, s in zip(named, order) if s[1] < 3)
            n = [sum(s[1] == k for s in order) for k in range(4)]
            digest = hashlib.sha256(base.encode()).hexdigest()
            return (*n[:3], digest, ",".join(named), n[3], [c for c in costs if not math.isnan(c)])

        def step(cols: dict) -> dict:
            rows = [(k, *row(t)) for k, t in zip(cols[key], cols[text])]
            names = [c.split()[0] for c in SCHEMA.split(", ")]
            return dict(zip(names, zip(*rows))) if rows else {n: [] for n in names}

        return step

    return map_rows(utf8(docs, key, text), SCHEMA, make)
