"""SQL of the derived graphs and of the oracle methods, which differ from the engine's own."""

from __future__ import annotations


def md5_id(text: str) -> str:
    return f"CAST(('0x' || substr(md5({text}), 1, 15)) AS BIGINT)"


def uniform(a: str, b: str = "0") -> str:
    return f"(CAST(((({a}) % 1073741824) * 2654435761 + (({b}) % 1073741824) * 40503) % 1000003 AS DOUBLE) / 1000003.0)"


def machine(key: str, t: int, seed: int = 0) -> str:
    return f"(((((({key}) + {seed * 7919}) % 1073741824) * 2654435761 % 4294967296) // 65536) % {t})"


_ORDER_NODES = "SELECT o_orderkey*2 AS id FROM orders UNION ALL SELECT p_partkey*2+1 FROM part"
_CHAIN = "SELECT event_id AS a, lead(event_id) OVER x AS b, date_diff('microsecond', ts, lead(ts) OVER x) AS gap FROM events WINDOW x AS (PARTITION BY user_id ORDER BY ts, event_id)"

#: Name: (nodes as id, undirected or directed pairs as a, b and maybe w).
GRAPHS = {
    "trade": ("SELECT p_partkey*2 AS id FROM part UNION ALL SELECT s_suppkey*2+1 FROM supplier", "SELECT DISTINCT l_partkey*2 AS a, l_suppkey*2+1 AS b FROM lineitem"),
    "order": (_ORDER_NODES, "SELECT DISTINCT l_orderkey*2 AS a, l_partkey*2+1 AS b FROM lineitem"),
    "rare": (_ORDER_NODES, "SELECT DISTINCT l_orderkey*2 AS a, l_partkey*2+1 AS b FROM lineitem WHERE l_quantity >= 48 AND l_returnflag = 'R'"),
    "custord": ("SELECT c_custkey*2 AS id FROM customer UNION ALL SELECT o_orderkey*2+1 FROM orders", "SELECT DISTINCT o_custkey*2 AS a, o_orderkey*2+1 AS b FROM orders"),
    "chain": ("SELECT event_id AS id FROM events", f"SELECT a, b FROM ({_CHAIN}) WHERE b IS NOT NULL"),
    "session": ("SELECT event_id AS id FROM events", f"SELECT a, b FROM ({_CHAIN}) WHERE b IS NOT NULL AND gap <= 21600000000"),
    "next": (
        "SELECT p_partkey AS id FROM part",
        """SELECT DISTINCT a, b FROM (SELECT l_partkey AS a, lead(l_partkey) OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey, l_linenumber, l_partkey, l_suppkey, l_extendedprice) AS b
           FROM lineitem JOIN orders ON l_orderkey = o_orderkey) WHERE b IS NOT NULL AND a <> b""",
    ),
    "link": (
        f"SELECT page_id*2 AS id FROM pages UNION ALL SELECT DISTINCT {md5_id('h')}*2+1 FROM (SELECT unnest(regexp_extract_all(html, 'href=\"([^\"]*)\"', 1)) AS h FROM pages)",
        f"SELECT DISTINCT page_id*2 AS a, {md5_id('h')}*2+1 AS b FROM (SELECT page_id, unnest(regexp_extract_all(html, 'href=\"([^\"]*)\"', 1)) AS h FROM pages)",
    ),
    "docline": (
        f"SELECT doc_id*2 AS id FROM documents UNION ALL SELECT DISTINCT {md5_id('l')}*2+1 FROM (SELECT unnest(string_split(text, chr(10))) AS l FROM documents) WHERE length(l) >= 20",
        f"SELECT DISTINCT doc_id*2 AS a, {md5_id('l')}*2+1 AS b FROM (SELECT doc_id, unnest(string_split(text, chr(10))) AS l FROM documents) WHERE length(l) >= 20",
    ),
    "docdup": ("SELECT doc_id AS id FROM documents", "SELECT f AS a, doc_id AS b FROM (SELECT doc_id, min(doc_id) OVER (PARTITION BY text) AS f FROM documents) WHERE f <> doc_id"),
    "coorder": (
        "SELECT p_partkey AS id FROM part",
        "SELECT x.l_partkey AS a, y.l_partkey AS b, CAST(count(DISTINCT x.l_orderkey) AS DOUBLE) AS w FROM lineitem x JOIN lineitem y ON x.l_orderkey = y.l_orderkey AND x.l_partkey < y.l_partkey GROUP BY 1, 2",
    ),
    "supp": (
        "SELECT s_suppkey AS id FROM supplier",
        """SELECT x.l_suppkey AS a, y.l_suppkey AS b, CAST(count(DISTINCT x.l_partkey) AS DOUBLE) AS w FROM (SELECT * FROM lineitem WHERE l_quantity >= 45) x
           JOIN (SELECT * FROM lineitem WHERE l_quantity >= 45) y ON x.l_partkey = y.l_partkey AND x.l_suppkey < y.l_suppkey GROUP BY 1, 2""",
    ),
    "nation": (
        "SELECT CAST(n_nationkey AS BIGINT) AS id FROM nation",
        """SELECT CAST(least(c_nationkey, s_nationkey) AS BIGINT) AS a, CAST(greatest(c_nationkey, s_nationkey) AS BIGINT) AS b, CAST(sum(CAST(l_extendedprice AS DECIMAL(18,2))) AS DOUBLE) AS w
           FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN supplier ON l_suppkey = s_suppkey
           WHERE c_nationkey <> s_nationkey GROUP BY 1, 2""",
    ),
    "conv": ("SELECT conv_id*100+turn AS id FROM conversations", "SELECT a, b FROM (SELECT conv_id*100+turn AS a, lead(conv_id*100+turn) OVER (PARTITION BY conv_id ORDER BY turn) AS b FROM conversations) WHERE b IS NOT NULL"),
    "userkey": (
        "SELECT DISTINCT user_id*2 AS id FROM events UNION ALL SELECT DISTINCT CAST(json_extract_string(props, '$.k') AS BIGINT)*2+1 FROM events",
        "SELECT DISTINCT user_id*2 AS a, CAST(json_extract_string(props, '$.k') AS BIGINT)*2+1 AS b FROM events",
    ),
    "kw": (
        """SELECT p_partkey*4 AS id, p_name || ' ' || p_type AS t FROM part UNION ALL SELECT o_orderkey*4+1, o_orderpriority FROM orders
           UNION ALL SELECT s_suppkey*4+2, s_name FROM supplier UNION ALL SELECT c_custkey*4+3, c_mktsegment FROM customer""",
        "SELECT DISTINCT l_partkey*4 AS a, l_orderkey*4+1 AS b FROM lineitem UNION SELECT DISTINCT o_orderkey*4+1, o_custkey*4+3 FROM orders",
    ),
}


def graph(name: str, percent: int = 100, seed: int = 1, directed: bool = False) -> str:
    """CTEs n (nodes) and e (id1, id2[, w]), both orientations unless directed; maybe sampled by node."""
    nodes, pairs = GRAPHS[name]
    w = ", w" if name in ("coorder", "supp", "nation") else ""
    back = "" if directed else f" UNION SELECT b, a{w} FROM u0 WHERE a <> b"
    own = "" if directed else " WHERE a <> b"
    keep = (lambda c: "TRUE") if percent >= 100 else (lambda c: f"{uniform(c, str(seed))} < {percent / 100}")
    return f"""n AS MATERIALIZED (SELECT * FROM ({nodes}) WHERE {keep('id')}), u0 AS MATERIALIZED ({pairs}),
      e AS MATERIALIZED (SELECT id1, id2{w} FROM (SELECT a AS id1, b AS id2{w} FROM u0{own}{back}) WHERE {keep('id1')} AND {keep('id2')})"""


def labels(name: str, levels: int, percent: int = 100) -> str:
    """Components by unrolled smallest-label levels, more of them than the diameter."""
    ctes = [graph(name, percent), "l0 AS MATERIALIZED (SELECT id, id AS p FROM n)"]
    for i in range(levels):
        ctes.append(f"l{i + 1} AS MATERIALIZED (SELECT id, min(p) AS p FROM (SELECT id, p FROM l{i} UNION ALL SELECT e.id2, l.p FROM l{i} l JOIN e ON e.id1 = l.id) GROUP BY id)")
    return f"WITH {', '.join(ctes)} SELECT id, p FROM l{levels}"


def closure(name: str) -> str:
    """Components of small pieces by recursive reachability."""
    return f"""WITH RECURSIVE {graph(name)}, r(id, p) AS (SELECT id, id FROM n UNION SELECT e.id2, r.p FROM r JOIN e ON e.id1 = r.id)
      SELECT id, min(p) AS p FROM r GROUP BY id"""


def rank(name: str, iterations: int, percent: int = 100, alpha: float = 0.15) -> str:
    ctes = [graph(name, percent, directed=True), "c AS MATERIALIZED (SELECT count(*) AS k FROM n)", "o AS MATERIALIZED (SELECT id1, count(*) AS g FROM e GROUP BY id1)", "r0 AS MATERIALIZED (SELECT id, 1.0 / k AS r FROM n, c)"]
    for i in range(iterations):
        ctes.append(
            f"""r{i + 1} AS MATERIALIZED (SELECT n.id, {alpha} / k + {1 - alpha} * coalesce(s, 0.0) AS r FROM n CROSS JOIN c
            LEFT JOIN (SELECT e.id2 AS id, sum(x.r / o.g) AS s FROM e JOIN r{i} x ON x.id = e.id1 JOIN o ON o.id1 = e.id1 GROUP BY e.id2) f ON f.id = n.id)"""
        )
    return f"WITH {', '.join(ctes)} SELECT id, round(r, 9) AS r FROM r{iterations}"


def distance(name: str, source: int, depth: int, percent: int = 100) -> str:
    return f"""WITH RECURSIVE {graph(name, percent)}, x(id, d) AS (SELECT id, 0 FROM n WHERE id = {source} UNION SELECT e.id2, x.d + 1 FROM x JOIN e ON e.id1 = x.id WHERE x.d < {depth})
      SELECT n.id, CAST(min(x.d) AS INTEGER) AS d FROM n LEFT JOIN x ON x.id = n.id GROUP BY n.id"""


def keywords(words: list[str], rmax: int) -> str:
    seeds = " UNION ALL ".join(f"SELECT id, {i} AS k, 0 AS d, id AS p FROM n WHERE list_contains(regexp_split_to_array(lower(t), '[^a-z0-9]+'), '{w}')" for i, w in enumerate(words, 1))
    ctes = [graph("kw"), f"s0 AS MATERIALIZED ({seeds})"]
    for i in range(rmax):
        ctes.append(
            f"""s{i + 1} AS MATERIALIZED (SELECT id, k, m.d AS d, m.p AS p FROM (SELECT id, k, min(struct_pack(d := d, p := p)) AS m FROM
            (SELECT * FROM s{i} UNION ALL SELECT e.id2, s.k, s.d + 1, s.p FROM s{i} s JOIN e ON e.id1 = s.id) GROUP BY id, k))"""
        )
    columns = ", ".join(f"max(p) FILTER (WHERE k = {i}) AS p_{i}, CAST(max(d) FILTER (WHERE k = {i}) AS INTEGER) AS d_{i}" for i in range(1, len(words) + 1))
    return f"WITH {', '.join(ctes)} SELECT id, {columns} FROM s{rmax} GROUP BY id HAVING count(*) = {len(words)}"


def forest(name: str, weight: str | None = None, squarings: int = 7) -> str:
    """An edge is in the forest if no path of lighter edges joins its ends: minimax closure by squaring."""
    w = weight or "w"
    ctes = [
        graph(name),
        f"g AS MATERIALIZED (SELECT id1, id2, w, row_number() OVER (ORDER BY w, id1, id2) AS r FROM (SELECT DISTINCT id1, id2, {w} AS w FROM e WHERE id1 < id2))",
        "m0 AS MATERIALIZED (SELECT id1 AS a, id2 AS b, r FROM g UNION ALL SELECT id2, id1, r FROM g UNION ALL SELECT id, id, 0 FROM n)",
    ]
    for i in range(squarings):
        ctes.append(f"m{i + 1} AS MATERIALIZED (SELECT x.a, y.b, min(greatest(x.r, y.r)) AS r FROM m{i} x JOIN m{i} y ON x.b = y.a GROUP BY x.a, y.b)")
    return f"WITH {', '.join(ctes)} SELECT g.id1, g.id2, g.w FROM g JOIN m{squarings} m ON m.a = g.id1 AND m.b = g.id2 AND m.r = g.r"


def forest_weight(name: str, most: int, weight: str | None = None, percent: int = 100) -> str:
    """Edges and weight of the forest for weights 1, 2, ..., most: with c(t) components by the edges up to weight t,
    the forest has c(t - 1) - c(t) edges of weight t. Labels spread until none changes, for all t at once."""
    w = weight or "w"
    return f"""WITH RECURSIVE {graph(name, percent)}, g AS MATERIALIZED (SELECT id1, id2, {w} AS w FROM e),
      l(t, id, p) USING KEY (t, id) AS (SELECT t, id, id FROM n, (SELECT unnest(range(0, {most} + 1)) AS t) UNION
        SELECT x.t, g.id2, min(x.p) FROM l x JOIN g ON g.id1 = x.id AND g.w <= x.t JOIN recurring.l y ON y.t = x.t AND y.id = g.id2 WHERE x.p < y.p GROUP BY x.t, g.id2),
      c AS (SELECT t, count(DISTINCT p) AS c FROM l GROUP BY t), d AS (SELECT t, lag(c) OVER (ORDER BY t) - c AS edges FROM c)
      SELECT CAST(sum(edges) AS BIGINT) AS edges, CAST(sum(edges * t) AS DOUBLE) AS weight FROM d"""
