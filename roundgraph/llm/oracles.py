"""DuckDB SQL for what SQL can express of the operators, from the contracts alone."""

from __future__ import annotations

from .sketches import PARAGRAPH

WORDS = r"""regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+')"""

#: Private signs that mark the ends of a match.
OPEN, CLOSE = "chr(983040)", "chr(983041)"


def matches(table: str, kind: str, rank: int, pattern: str, keep: str) -> str:
    """SELECT of (doc, kind, rank, b, e): places of the pattern's leftmost matches x for which ``keep`` holds."""
    return f"""SELECT doc, '{kind}' AS kind, {rank} AS rank, b, b + length(x) AS e FROM (
        SELECT doc, split_part(part, {CLOSE}, 1) AS x, CAST(sum(length(part) - least(i, 1)) OVER (PARTITION BY doc ORDER BY i) - length(part) + least(i, 1) AS BIGINT) AS b, i FROM (
            SELECT doc, unnest(parts) AS part, unnest(range(len(parts))) AS i FROM (
                SELECT doc, string_split(regexp_replace(t, '({pattern})', {OPEN} || '\\1' || {CLOSE}, 'g'), {OPEN}) AS parts FROM {table}))) WHERE i > 0 AND {keep}"""


def spans(kinds: dict[str, tuple[str, str]], counted: dict[str, str]) -> str:
    """doc_id, counts by kind and base_sha256; kinds: name to pattern and condition on the match x."""
    found = " UNION ALL ".join(matches("d", k, i, p, keep) for i, (k, (p, keep)) in enumerate(kinds.items()))
    counts = ", ".join(f"coalesce(count(*) FILTER (WHERE kind = '{k}'), 0) AS {n}" for k, n in counted.items())
    return f"""WITH d AS MATERIALIZED (SELECT row_number() OVER () AS doc, doc_id, coalesce(text, '') AS t FROM documents), f AS MATERIALIZED ({found}),
        g AS (SELECT doc, {counts}, string_agg(kind || ':' || b || ':' || e, ',' ORDER BY b, rank) AS s FROM f GROUP BY doc)
        SELECT doc_id, {", ".join(f"coalesce({n}, 0) AS {n}" for n in counted.values())}, sha256(coalesce(s, '')) AS base_sha256 FROM d LEFT JOIN g USING (doc)"""


def either_case(word: str) -> str:
    return "".join(f"[{c.upper()}{c}]" if c.isalpha() else c for c in word)


ASSIGN = "(?:" + "|".join([*map(either_case, ("password", "passwd", "secret", "token")), either_case("api") + "_?" + either_case("key")]) + r""")["'']?\x20*[:=]\x20*["'']?"""
DIGITS = r"regexp_replace(x, '[^0-9]', '', 'g')"
LUHN = f"""list_sum(list_transform(range(1, length({DIGITS}) + 1), lambda i: CASE WHEN i % 2 = 1 THEN CAST(substr({DIGITS}, length({DIGITS}) + 1 - i, 1) AS INT)
    ELSE 2 * CAST(substr({DIGITS}, length({DIGITS}) + 1 - i, 1) AS INT) - CASE WHEN substr({DIGITS}, length({DIGITS}) + 1 - i, 1) > '4' THEN 9 ELSE 0 END END)) % 10 = 0"""

#: The phrases of the license base and their labels.
PHRASES = {"gnu general public license": "gpl", "apache license": "apache", "cc by": "cc-by", "mit license": "mit"}
PLACES = " UNION ALL ".join(
    f"SELECT doc, p, '{label}' AS label FROM (SELECT doc, w, unnest(range(1, len(w) - {n} + 2)) AS p FROM d WHERE len(w) >= {n}) WHERE array_to_string(w[p:p + {n - 1}], ' ') = '{phrase}'"
    for phrase, label in PHRASES.items()
    for n in [len(phrase.split())]
)

ORACLES: dict[str, str] = {
    "op1_decontamination": f"""
        WITH d AS (SELECT doc_id, {WORDS} AS w FROM documents), i AS (SELECT item_id, {WORDS} AS w FROM benchmark),
        win AS (SELECT DISTINCT item_id, least(10, len(w)) AS k, array_to_string(w[s:s + 9], ' ') AS g
                FROM (SELECT item_id, w, unnest(range(1, greatest(1, len(w) - 9) + 1)) AS s FROM i WHERE len(w) > 0)),
        grams AS (SELECT doc_id, p, k, array_to_string(w[p:p + k - 1], ' ') AS g
                  FROM (SELECT doc_id, w, k, unnest(range(1, len(w) - k + 2)) AS p FROM d, (SELECT DISTINCT k FROM win) WHERE len(w) >= k)),
        hits AS (SELECT doc_id, item_id, p, k FROM grams JOIN win USING (k, g)),
        places AS (SELECT doc_id, count(DISTINCT q) AS n FROM (SELECT doc_id, unnest(range(p, p + k)) AS q FROM hits) GROUP BY doc_id),
        found AS (SELECT doc_id, count(DISTINCT item_id) AS n, string_agg(DISTINCT CAST(item_id AS VARCHAR), ',' ORDER BY CAST(item_id AS VARCHAR)) AS ids FROM hits GROUP BY doc_id)
        SELECT d.doc_id, CAST(len(w) AS BIGINT) AS n_words, coalesce(places.n, 0) AS n_hit, coalesce(found.n, 0) AS n_items,
               sha256(coalesce(ids, '')) AS items_sha256, coalesce(places.n, 0) > 0 AS contaminated
        FROM d LEFT JOIN places USING (doc_id) LEFT JOIN found USING (doc_id)""",
    "license_base": f"""
        WITH d AS MATERIALIZED (SELECT row_number() OVER () AS doc, doc_id, {WORDS} AS w FROM documents), f AS ({PLACES}),
        g AS (SELECT doc, count(*) AS n_base, min(p) - 1 AS first_word, max(p) - 1 AS last_word, string_agg(DISTINCT label, ',' ORDER BY label) AS base_labels FROM f GROUP BY doc)
        SELECT doc_id, CAST(len(w) AS BIGINT) AS n_words, coalesce(n_base, 0) AS n_base, first_word, last_word, coalesce(base_labels, '') AS base_labels FROM d LEFT JOIN g USING (doc)""",
    "secret_base": spans(
        {
            "assign": (ASSIGN + "[A-Za-z0-9+/_.=-]+", f"length(regexp_extract(x, '{ASSIGN}([A-Za-z0-9+/_.=-]+)', 1)) >= 6"),
            "access": ("AKIA[A-Z0-9]+", "length(x) >= 20"),
            "hex": ("[0-9a-f]+", "length(x) >= 24"),
        },
        {"assign": "n_assign", "access": "n_access", "hex": "n_hex"},
    ),
    "pii_base": spans(
        {
            "email": (r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(?:\.[A-Za-z0-9-]+)+", "true"),
            "ip": (r"[0-9]+\.[0-9]+\.[0-9]+\.[0-9]+", "len(list_filter(string_split(x, '.'), lambda p: length(ltrim(p, '0')) > 3 OR CAST('0' || right(ltrim(p, '0'), 3) AS INT) > 255)) = 0"),
            "card": (r"[0-9](?:[\x20-]?[0-9])+", f"length({DIGITS}) BETWEEN 12 AND 19 AND {LUHN}"),
            "phone": (r"\+[0-9][\x20().0-9-]+[0-9]", f"length({DIGITS}) BETWEEN 9 AND 15"),
        },
        {"email": "n_email", "ip": "n_ip", "card": "n_card", "phone": "n_phone"},
    ),
    "fingerprint_base": rf"""
        WITH d AS (SELECT doc_id, coalesce(text, '') AS t FROM documents),
        n AS (SELECT doc_id, t, coalesce(lead(t) OVER (ORDER BY doc_id DESC NULLS LAST, t), first_value(t) OVER (ORDER BY doc_id DESC NULLS LAST, t)) AS u FROM d),
        e AS (SELECT *, substring(t, 1, length(t) - length(t) // 2) || substring(u, 1, length(t) // 2) AS x FROM n),
        k AS (SELECT doc_id, t, x, list_distinct(regexp_extract_all(t, '{PARAGRAPH}')) AS a, list_distinct(regexp_extract_all(x, '{PARAGRAPH}')) AS b, list_distinct(regexp_extract_all(u, '{PARAGRAPH}')) AS c FROM e)
        SELECT doc_id, CAST(length(t) AS BIGINT) AS n_chars, sha256(x) AS edited_sha256,
               CASE WHEN len(a) + len(b) = 0 THEN 1.0 ELSE CAST(2 * len(list_intersect(a, b)) AS DOUBLE) / (len(a) + len(b)) END AS near_edited,
               CASE WHEN len(a) + len(c) = 0 THEN 1.0 ELSE CAST(2 * len(list_intersect(a, c)) AS DOUBLE) / (len(a) + len(c)) END AS near_next FROM k""",
    "op9_warc": """
        WITH p AS (SELECT page_id, encode(coalesce(html, '')) AS b FROM pages),
        d AS (SELECT page_id, octet_length(b) AS n, sha1(b) AS h FROM p),
        k AS (SELECT h, max(page_id) AS keeper FROM d WHERE n >= 1000 GROUP BY h)
        SELECT d.page_id, CAST(d.n AS BIGINT) AS payload_bytes, d.h AS payload_digest,
               CASE WHEN k.keeper IS NULL OR k.keeper = d.page_id THEN 'response' ELSE 'revisit' END AS record_type,
               CASE WHEN k.keeper <> d.page_id THEN k.keeper END AS refers_to
        FROM d LEFT JOIN k ON d.h = k.h AND d.n >= 1000""",
}
