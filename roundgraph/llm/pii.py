"""Personal data: patterns propose spans, checksums confirm them, nearby context words adjust the score.

Kinds email, ip, card (Luhn) and phone are the base; the method adds iban (mod 97) and ssn (confirmed by
context only). Nulls are empty texts; every text is scanned whole, in time linear in its length.
"""

from __future__ import annotations

import hashlib
import re

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import CodePoints, map_rows, utf8

KINDS = ("email", "ip", "card", "phone", "iban", "ssn")
N_BASE = 4
LOCAL = frozenset(b"ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789._%+-")
DOMAIN = re.compile(rb"[A-Za-z0-9-]+(?:\.[A-Za-z0-9-]+)+")
DOTTED = re.compile(rb"[0-9]++(?:\.[0-9]++)*+")
DIGITS = re.compile(rb"[0-9](?:[\x20-]?[0-9])++")
PHONE = re.compile(rb"\+[0-9][\x20().0-9-]+[0-9]")
IBAN = re.compile(rb"(?<![A-Za-z0-9])[A-Z]{2}[0-9]{2}(?:\x20?[A-Z0-9]{4}){2,7}(?:\x20?[A-Z0-9]{1,3})?")
SSN = re.compile(rb"(?<![A-Za-z0-9-])[0-9]{3}-[0-9]{2}-[0-9]{4}(?![A-Za-z0-9-])")
#: Words that make a kind likelier when they stand shortly before a span.
CONTEXT_WORDS = {
    "email": "mail email contact write",
    "ip": "ip host address server",
    "card": "card visa credit payment",
    "phone": "phone call tel telephone mobile",
    "iban": "iban account bank",
    "ssn": "ssn social security",
}
CONTEXT = {k: re.compile(rb"(?<![a-z0-9])(?:" + v.replace(" ", "|").encode() + rb")(?![a-z0-9])") for k, v in CONTEXT_WORDS.items()}
BEFORE = 48
#: Score of a span by its pattern alone; a passed checksum and a context word add to it.
PATTERN = {"email": 0.7, "ip": 0.6, "card": 0.4, "phone": 0.5, "iban": 0.4, "ssn": 0.2}
CHECKSUM, NEARBY, LEAST = 0.4, 0.15, 0.3


def luhn(digits: bytes) -> bool:
    total = 0
    for i, d in enumerate(reversed(digits)):
        d -= 48
        total += d if i % 2 == 0 else 2 * d - 9 * (d > 4)
    return total % 10 == 0


def mod97(iban: bytes) -> bool:
    moved = iban[4:] + iban[:4]
    return int("".join(str(int(chr(c), 36)) for c in moved)) % 97 == 1


def emails(text: bytes) -> list[tuple[int, int]]:
    """Leftmost matches of local part, @ and dotted domain, found from each @: linear in the text."""
    found, floor, at = [], 0, text.find(b"@")
    while at >= 0:
        start = at
        while start > floor and text[start - 1] in LOCAL:
            start -= 1
        match = DOMAIN.match(text, at + 1) if start < at else None
        if match:
            found.append((start, match.end()))
            floor = match.end()
        at = text.find(b"@", max(at + 1, floor))
    return found


def addresses(text: bytes) -> list[tuple[int, int]]:
    """Fours of consecutive parts of each maximal dotted run of numbers."""
    found = []
    for run in DOTTED.finditer(text):
        if run[0].count(b".") < 3:
            continue
        at, parts = run.start(), run[0].split(b".")
        for i in range(0, len(parts) - 3, 4):
            four = parts[i : i + 4]
            size = sum(map(len, four)) + 3
            if all(len(p.lstrip(b"0")) <= 3 and int(p.lstrip(b"0") or b"0") <= 255 for p in four):
                found.append((at, at + size))
            at += size + 1
    return found


def ibans(text: bytes) -> list[tuple[int, int]]:
    """From each place where a number may begin, the longest run that ends with a word and passes mod 97: a word
    that follows a number in capitals isn't part of it."""
    found, floor = [], 0
    for m in IBAN.finditer(text):
        if m.start() < floor:
            continue
        for end in range(m.end(), m.start() + 14, -1):
            after = text[end : end + 1]
            if after.isalnum() or text[end - 1 : end] == b" ":
                continue
            compact = text[m.start() : end].replace(b" ", b"")
            if 15 <= len(compact) <= 34 and mod97(compact):
                found.append((m.start(), end))
                floor = end
                break
    return found


def scan_text(text: bytes | None) -> list[tuple[int, int, int, float]]:
    """Spans (start byte, rank of the kind, end byte, score), sorted."""
    if not text:
        return []
    spans: dict[tuple[int, int, int], bool] = {}
    if b"@" in text:
        spans |= {(a, 0, b): False for a, b in emails(text)}
    for a, b in addresses(text):
        spans[a, 1, b] = False
    for m in DIGITS.finditer(text):
        digits = m[0].replace(b" ", b"").replace(b"-", b"")
        if 12 <= len(digits) <= 19 and luhn(digits):
            spans[m.start(), 2, m.end()] = True
    for m in PHONE.finditer(text) if b"+" in text else ():
        if 9 <= sum(48 <= c <= 57 for c in m[0]) <= 15:
            spans[m.start(), 3, m.end()] = False
    for a, b in ibans(text):
        spans[a, 4, b] = True
    for m in SSN.finditer(text):
        spans[m.start(), 5, m.end()] = False
    out, low = [], text.lower() if spans else b""
    for (a, k, b), confirmed in sorted(spans.items()):
        near = CONTEXT[KINDS[k]].search(low, max(0, a - BEFORE), a) is not None
        score = min(1.0, PATTERN[KINDS[k]] + CHECKSUM * confirmed + NEARBY * near)
        if score >= LEAST:
            out.append((a, k, b, round(score, 4)))
    return out


def redact(text: bytes, spans: list[tuple[int, int, int, float]]) -> bytes:
    """Overlapping spans are united; each union is replaced by the kind of its first span."""
    out, at, end, kind = [], 0, 0, -1
    for a, k, b, _ in [*spans, (len(text) + 1, 0, 0, 0.0)]:
        if kind >= 0 and a < end:
            end = max(end, b)
            continue
        if kind >= 0:
            out += [text[at:start], f"<{KINDS[kind].upper()}>".encode()]
            at = end
        start, kind, end = a, k, b
    return b"".join(out) + text[at:]


SCHEMA = (
    "doc_id long, n_email long, n_ip long, n_card long, n_phone long, base_sha256 string, spans string, "
    "n_iban long, n_ssn long, scores array<double>"
)


def scan_pii(docs: DataFrame, key: str = "doc_id", text: str = "text") -> DataFrame:
    """One row per document: counts, spans and their scores (see SCHEMA). One map over the texts, no shuffle."""

    def make():
        def row(t: bytes | None) -> tuple:
            order = scan_text(t)
            points = CodePoints(t or b"").of([x for s in order for x in (s[0], s[2])])
            named = [f"{KINDS[k]}:{points[a]}:{points[b]}" for a, k, b, _ in order]
            base = ",".join(x for x, s in zip(named, order) if s[1] < N_BASE)
            n = [sum(s[1] == k for s in order) for k in range(len(KINDS))]
            digest = hashlib.sha256(base.encode()).hexdigest()
            return (*n[:4], digest, ",".join(named), *n[4:], [s[3] for s in order])

        def step(cols: dict) -> dict:
            rows = [(k, *row(t)) for k, t in zip(cols[key], cols[text])]
            names = [c.split()[0] for c in SCHEMA.split(", ")]
            return dict(zip(names, zip(*rows))) if rows else {n: [] for n in names}

        return step

    return map_rows(utf8(docs, key, text), SCHEMA, make)


def redacted(docs: DataFrame, text: str = "text", length: str = "n_chars") -> DataFrame:
    """docs with personal data replaced in text (null stays null) and length, if there is one, made to fit."""

    @F.pandas_udf("string")
    def clean(texts):
        def one(t):
            if t is None:
                return None
            raw = t.encode("utf-8", "surrogatepass")
            spans = scan_text(raw)
            return redact(raw, spans).decode("utf-8", "surrogatepass") if spans else t

        return texts.map(one)

    out = docs.withColumn(text, clean(F.col(text)))
    if length in docs.columns:
        kind = docs.schema[length].dataType
        out = out.withColumn(length, F.coalesce(F.char_length(text), F.col(length)).cast(kind))
    return out
