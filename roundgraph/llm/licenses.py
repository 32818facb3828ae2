"""License scan: Aho-Corasick finds tags and notice phrases, a shunting-yard parser evaluates expressions.

Nulls count as empty texts, which have no words, no labels and score 0. Repeated rows give repeated
results; texts of any length are scanned whole. Other columns of the input are ignored.
"""

from __future__ import annotations

import re

import ahocorasick
from pyspark.sql import DataFrame

from .common import map_rows, utf8, words

#: Phrases of the base contract and their labels.
BASE_PHRASES = {
    "gnu general public license": "gpl",
    "apache license": "apache",
    "cc by": "cc-by",
    "mit license": "mit",
}
#: Further notice phrases that the method knows.
NOTICE_PHRASES = {
    "gnu lesser general public license": "lgpl",
    "gnu affero general public license": "agpl",
    "mozilla public license": "mpl",
    "eclipse public license": "epl",
    "bsd license": "bsd",
    "isc license": "isc",
    "boost software license": "bsl",
    "creative commons attribution": "cc-by",
    "creative commons zero": "cc0",
    "permission is hereby granted free of charge": "mit",
    "redistribution and use in source and binary forms": "bsd",
    "released into the public domain": "public-domain",
    "dedicated to the public domain": "public-domain",
    "all rights reserved": "all-rights-reserved",
}
TAG_PHRASE = "spdx license identifier"
TAG = re.compile(rb"spdx-license-identifier:[ \t]*([^\r\n]*)", re.I)
TOKEN = re.compile(rb"[()]|[a-z0-9][a-z0-9.+-]*", re.I)
#: Higher binds tighter.
PRECEDENCE = {"or": 1, "and": 2, "with": 3}
#: How much each finding says that a licence governs the text.
WEIGHTS = {"tag": 0.95, "base": 0.8, "notice": 0.6}

SCHEMA = (
    "doc_id long, n_words long, n_base long, first_word long, last_word long, base_labels string, "
    "labels string, expressions array<string>, needs_all array<string>, score double"
)


def well_formed(tokens: list[str]) -> int:
    """How many tokens the longest well-formed expression has that tokens begin with."""
    operand, depth, good = True, 0, 0
    for i, token in enumerate(tokens, 1):
        low = token.lower()
        if operand and token == "(":
            depth += 1
        elif operand and low not in PRECEDENCE and token != ")":
            operand = False
        elif not operand and token == ")" and depth:
            depth -= 1
        elif not operand and low in PRECEDENCE:
            operand = True
        else:
            break
        if not operand and not depth:
            good = i
    return good


def postfix(tokens: list[str]) -> list[str]:
    """Shunting-yard: the longest well-formed expression that tokens begin with, operators last; [] if none."""
    out: list[str] = []
    stack: list[str] = []
    for token in tokens[: well_formed(tokens)]:
        low = token.lower()
        if token == "(":
            stack.append(token)
        elif token == ")":
            while stack[-1] != "(":
                out.append(stack.pop())
            stack.pop()
        elif low in PRECEDENCE:
            while stack and stack[-1] != "(" and PRECEDENCE[stack[-1]] >= PRECEDENCE[low]:
                out.append(stack.pop())
            stack.append(low)
        else:
            out.append(low)
    return out + stack[::-1]


def evaluate(rpn: list[str]) -> tuple[set[str], set[str]]:
    """All identifiers named, and those that hold whichever choice is taken.

    ``with`` between two identifiers joins an exception to its licence; ``and`` needs what either side needs, as
    ``with`` does between longer expressions; ``or`` needs what both sides need. No choice is ever written out, so
    the work is nearly linear in the expression.
    """
    stack: list[tuple[str | None, set[str]]] = []
    names: set[str] = set()
    for token in rpn:
        if token not in PRECEDENCE:
            stack.append((token, {token}))
            names.add(token)
            continue
        (right, needs_right), (left, needs_left) = stack.pop(), stack.pop()
        if token == "with" and left is not None and right is not None:
            joined = f"{left}-with-{right}"
            names.add(joined)
            stack.append((joined, {joined}))
            continue
        few, many = sorted((needs_right, needs_left), key=len)
        if token == "or":
            found = few & many
        else:
            many |= few
            found = many
        stack.append((None, found))
    return names, stack[0][1] if stack else set()


def satisfied(rpn: list[str], accepted: set[str]) -> bool:
    """Whether some choice of the expression needs accepted identifiers only."""
    stack: list[tuple[str | None, bool]] = []
    for token in rpn:
        if token not in PRECEDENCE:
            stack.append((token, token in accepted))
            continue
        (right, b), (left, a) = stack.pop(), stack.pop()
        if token == "with" and left is not None and right is not None:
            stack.append((f"{left}-with-{right}", f"{left}-with-{right}" in accepted))
        else:
            stack.append((None, (a or b) if token == "or" else (a and b)))
    return bool(stack) and stack[0][1]


def automaton() -> ahocorasick.Automaton:
    found = ahocorasick.Automaton()
    for kind, phrases in (("notice", NOTICE_PHRASES), ("base", BASE_PHRASES), ("tag", {TAG_PHRASE: ""})):
        for phrase, label in phrases.items():
            found.add_word(f" {phrase} ", (kind, label, len(phrase) + 2))
    found.make_automaton()
    return found


def scan_text(text: bytes | None, phrases: ahocorasick.Automaton) -> tuple:
    """A row of SCHEMA without doc_id."""
    found = words(text)
    stream = b" " + b" ".join(found) + b" "
    base, labels, expressions, needs = [], set(), [], set()
    kinds: dict[str, int] = {}
    base_labels = set()
    for end, (kind, label, size) in phrases.iter(stream.decode("latin-1")):
        kinds[kind] = kinds.get(kind, 0) + 1
        if kind == "base":
            base.append(end - size + 1)
            base_labels.add(label)
        elif kind == "notice":
            labels.add(label)
    if "tag" in kinds:
        kinds["tag"] = 0
        for match in TAG.finditer(text):
            rpn = postfix([t.decode() for t in TOKEN.findall(match[1])])
            if rpn:
                names, needed = evaluate(rpn)
                kinds["tag"] += 1
                labels |= names
                expressions.append(" ".join(rpn))
                needs |= needed
    doubt = 1.0
    for kind, n in kinds.items():
        doubt *= (1 - WEIGHTS[kind]) if n else 1
    ordinal = {at: stream.count(b" ", 0, at) for at in ({min(base), max(base)} if base else ())}
    return (
        len(found),
        len(base),
        ordinal[min(base)] if base else None,
        ordinal[max(base)] if base else None,
        ",".join(sorted(base_labels)),
        ",".join(sorted(labels | base_labels)),
        expressions,
        sorted(needs),
        round(1 - doubt, 6),
    )


def scan_licenses(docs: DataFrame, key: str = "doc_id", text: str = "text") -> DataFrame:
    """One row per document: see SCHEMA. One map over the texts, no shuffle; memory follows the longest text."""

    def make():
        phrases = automaton()

        def step(cols: dict) -> dict:
            rows = [(k, *scan_text(t, phrases)) for k, t in zip(cols[key], cols[text])]
            names = [c.split()[0] for c in SCHEMA.split(", ")]
            return dict(zip(names, zip(*rows))) if rows else {n: [] for n in names}

        return step

    return map_rows(utf8(docs, key, text), SCHEMA, make)
