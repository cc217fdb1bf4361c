"""The same graphs and results in DuckDB's SQL, written apart from the Spark plans."""

from __future__ import annotations

H = "('0x' || substr(md5({}), 1, 15))::BIGINT"
_TOKEN = "('0x' || substr(md5({}), 1, 14))::BIGINT * 2 + 1"
_LINES = "row_number() OVER (ORDER BY l_orderkey, l_linenumber, l_partkey, l_suppkey, l_shipdate, l_extendedprice)"


def _random(k: int) -> tuple[str, str]:
    draw = H.format("'r' || o_orderkey || ':' || k")
    return "SELECT o_orderkey AS id FROM orders", f"SELECT o_orderkey AS src, {draw} % (SELECT count(*) FROM orders) AS dst FROM orders, range({k}) AS t(k)"


def _rmat(bits: str) -> tuple[str, str]:
    q = "('0x' || substr(CASE WHEN k < 16 THEN d ELSE d2 END, 2 * (k % 16) + 1, 2))::INT"
    pairs = f"""SELECT sum(CASE WHEN q >= 154 THEN 1 << k ELSE 0 END)::BIGINT AS src,
      sum(CASE WHEN (q >= 128 AND q < 154) OR q >= 179 THEN 1 << k ELSE 0 END)::BIGINT AS dst
    FROM (SELECT i, k, {q} AS q FROM (SELECT {_LINES} AS i, md5('m' || {_LINES}) AS d, md5('mm' || {_LINES}) AS d2 FROM lineitem), range(32) AS t(k) WHERE k < {bits}) GROUP BY i"""
    return f"SELECT v AS id FROM range((1 << {bits})::BIGINT) AS t(v)", pairs


_BITS = "(SELECT (round(log2(count(*))) - 2)::INT FROM lineitem)"
_SIDE = "(SELECT max(s) FROM range(1, 2000) AS t(s) WHERE s * s * s <= (SELECT count(*) FROM orders))"

GRAPH_SQL: dict[str, tuple[str, str]] = {
    "random5": _random(5),
    "random1": _random(1),
    "rmat": _rmat(_BITS),
    "rmat_dense": _rmat("9"),
    "grid3": (
        f"SELECT o_orderkey AS id FROM orders WHERE o_orderkey < {_SIDE} ** 3",
        f"""SELECT id AS src, unnest([z * s * s + y * s + (x + 1) % s, z * s * s + (y + 1) % s * s + x, (z + 1) % s * s * s + y * s + x]) AS dst
        FROM (SELECT o_orderkey AS id, s, o_orderkey % s AS x, o_orderkey // s % s AS y, o_orderkey // (s * s) AS z
          FROM orders, (SELECT {_SIDE} AS s) WHERE o_orderkey < s * s * s)""",
    ),
    "line": ("SELECT event_id AS id FROM events", "SELECT a.event_id AS src, b.event_id AS dst FROM events a JOIN events b ON b.event_id = a.event_id + 1"),
    "copurchase": ("SELECT p_partkey AS id FROM part", "SELECT a.l_partkey AS src, b.l_partkey AS dst FROM lineitem a JOIN lineitem b USING (l_orderkey)"),
    "order_part": (
        "SELECT o_orderkey * 4 AS id FROM orders UNION ALL SELECT p_partkey * 4 + 2 FROM part",
        "SELECT l_orderkey * 4 AS src, l_partkey * 4 + 2 AS dst FROM lineitem",
    ),
    "customer_order": (
        "SELECT o_orderkey * 4 AS id FROM orders UNION ALL SELECT c_custkey * 4 + 1 FROM customer",
        "SELECT o_orderkey * 4 AS src, o_custkey * 4 + 1 AS dst FROM orders",
    ),
    "geo": (
        """SELECT s_suppkey * 4 AS id FROM supplier UNION ALL SELECT n_nationkey * 4 + 1 FROM nation
        UNION ALL SELECT r_regionkey * 4 + 2 FROM region UNION ALL SELECT c_custkey * 4 + 3 FROM customer""",
        """SELECT s_suppkey * 4 AS src, s_nationkey * 4 + 1 AS dst FROM supplier UNION ALL SELECT c_custkey * 4 + 3, c_nationkey * 4 + 1 FROM customer
        UNION ALL SELECT n_nationkey * 4 + 1, n_regionkey * 4 + 2 FROM nation""",
    ),
    "session_chain": (
        "SELECT event_id AS id FROM events",
        "SELECT event_id AS src, lead(event_id) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS dst FROM events",
    ),
    "doc_exact": ("SELECT doc_id AS id FROM documents", "SELECT doc_id AS src, min(doc_id) OVER (PARTITION BY text) AS dst FROM documents WHERE text IS NOT NULL"),
    "doc_lines": (
        "SELECT doc_id AS id FROM documents",
        """SELECT doc_id AS src, min(doc_id) OVER (PARTITION BY l) AS dst FROM
        (SELECT doc_id, trim(unnest(string_split(text, chr(10)))) AS l FROM documents) WHERE length(l) >= 40""",
    ),
    "doc_benchmark": (
        "SELECT doc_id * 2 AS id FROM documents UNION ALL SELECT item_id * 2 + 1 FROM benchmark",
        "SELECT doc_id * 2 AS src, item_id * 2 + 1 AS dst FROM documents d JOIN benchmark b ON contains(d.text, b.text)",
    ),
    "conversation_chain": (
        "SELECT conv_id * 1000 + turn AS id FROM conversations",
        "SELECT a.conv_id * 1000 + a.turn AS src, b.conv_id * 1000 + b.turn AS dst FROM conversations a JOIN conversations b ON a.conv_id = b.conv_id AND b.turn = a.turn + 1",
    ),
    "page_host": (
        f"SELECT page_id * 2 AS id FROM pages UNION ALL SELECT {_TOKEN.format("regexp_extract(url, '://([^/?#]+)', 1)")} FROM pages",
        f"SELECT page_id * 2 AS src, {_TOKEN.format("regexp_extract(url, '://([^/?#]+)', 1)")} AS dst FROM pages",
    ),
    "page_href": (
        f"""SELECT page_id * 2 AS id FROM pages UNION ALL SELECT {_TOKEN.format("h")} FROM (SELECT unnest(regexp_extract_all(html, 'href="([^"]*)"', 1)) AS h FROM pages)""",
        f"""SELECT page_id * 2 AS src, {_TOKEN.format("h")} AS dst FROM (SELECT page_id, unnest(regexp_extract_all(html, 'href="([^"]*)"', 1)) AS h FROM pages)""",
    ),
}


def graph_ctes(name: str) -> str:
    """``v(id)`` and ``e(src, dst)``, normalized."""
    vertices, pairs = GRAPH_SQL[name]
    return f"""v AS MATERIALIZED (SELECT DISTINCT id::BIGINT AS id FROM ({vertices})),
p AS MATERIALIZED (SELECT src::BIGINT AS src, dst::BIGINT AS dst FROM ({pairs}) WHERE src IS NOT NULL AND dst IS NOT NULL AND src <> dst),
e AS MATERIALIZED (SELECT src, dst FROM p UNION SELECT dst, src FROM p)"""


LABELS = """lab(id, component) USING KEY (id) AS (
  SELECT id, id FROM v
  UNION
  SELECT e.dst, min(lab.component) FROM lab JOIN e ON e.src = lab.id JOIN recurring.lab AS r ON r.id = e.dst
  WHERE lab.component < r.component GROUP BY e.dst
)"""


def components_sql(name: str) -> str:
    if name == "line":  # islands of consecutive ids; the recursion would take one step for each vertex
        return """SELECT event_id AS id, min(event_id) OVER (PARTITION BY event_id - r) AS component
        FROM (SELECT event_id, row_number() OVER (ORDER BY event_id) AS r FROM (SELECT DISTINCT event_id FROM events))"""
    return f"WITH RECURSIVE {graph_ctes(name)},\n{LABELS}\nSELECT id, component FROM lab"


def starts_ctes(beta: float, seed: int = 7, rank: str = "hash", schedule: str = "chunk", level: int = 0, tag: str = "") -> str:
    """``s(id, start_round, frac)`` of a level over its vertices ``v``; ``tag`` ends all three names."""
    d = lambda kind: H.format(f"'{kind}:{seed}:{level}:' || id")
    u = lambda kind: f"(({d(kind)})::DOUBLE + 1.0) / {float(1 << 60)!r}"
    if schedule == "exponential":
        return f"""sh AS MATERIALIZED (SELECT id, round(-ln({u('s')}) / {beta}::DOUBLE, 6) AS shift FROM v),
mi AS MATERIALIZED (SELECT id, shift, round(((SELECT max(shift) FROM sh) - shift) * 1000000)::BIGINT AS micro FROM sh),
s AS MATERIALIZED (SELECT id, shift, (micro // 1000000)::INT AS start_round, (micro % 1000000) * {1 << 40} + {d('f')} % {1 << 40} AS frac FROM mi)"""
    r = f"row_number() OVER (ORDER BY {d('p')}, id)" if rank == "exact" else f"least(1 + floor({u('p')} * (SELECT count(*) FROM v{tag}))::BIGINT, (SELECT count(*) FROM v{tag}))"
    return f"""rk{tag} AS MATERIALIZED (SELECT id, {r} AS rank FROM v{tag}),
s{tag} AS MATERIALIZED (SELECT id, rank, floor(ln(rank::DOUBLE) / {beta}::DOUBLE)::INT AS start_round, {d('f')} AS frac FROM rk{tag})"""


def claims_cte(tie: str, name: str = "cl", edges: str = "e", starts: str = "s") -> str:
    """Round-synchronous balls: a row for each claimed vertex and a clock row, id -1."""
    key = "c.frac" if tie == "min" else "c.center"
    return f"""{name}(id, center, frac, claim_round) USING KEY (id) AS (
  SELECT id, id, frac, 0 FROM {starts} WHERE start_round = 0
  UNION SELECT -1::BIGINT, -1::BIGINT, -1::BIGINT, 0
  UNION
  (WITH k AS (SELECT max(claim_round) AS t FROM {name} WHERE id = -1), a AS (
    SELECT x.dst AS id, arg_min(c.center, {key}) AS center, arg_min(c.frac, {key}) AS frac
    FROM {name} AS c JOIN {edges} AS x ON x.src = c.id WHERE c.id <> -1 AND NOT EXISTS (SELECT 1 FROM recurring.{name} AS r WHERE r.id = x.dst) GROUP BY x.dst)
  SELECT a.id, a.center, a.frac, k.t + 1 FROM a, k
  UNION ALL SELECT z.id, z.id, z.frac, k.t + 1 FROM {starts} AS z, k WHERE z.start_round = k.t + 1
    AND NOT EXISTS (SELECT 1 FROM recurring.{name} AS r WHERE r.id = z.id) AND NOT EXISTS (SELECT 1 FROM a WHERE a.id = z.id)
  UNION ALL SELECT -1, -1, -1, k.t + 1 FROM k WHERE k.t <= (SELECT max(start_round) FROM {starts}) + 1)
)"""


def claims_sql(name: str, tie: str, beta: float, tail: str = "SELECT id, center, claim_round FROM cl WHERE id <> -1", **starts) -> str:
    return f"WITH RECURSIVE {graph_ctes(name)},\n{starts_ctes(beta, **starts)},\n{claims_cte(tie)}\n{tail}"


def bfs_sql(name: str, source: str) -> str:
    return f"""WITH RECURSIVE {graph_ctes(name)},
b(id, dist) USING KEY (id) AS (
  SELECT {source}::BIGINT, 0
  UNION
  SELECT DISTINCT e.dst, b.dist + 1 FROM b JOIN e ON e.src = b.id WHERE NOT EXISTS (SELECT 1 FROM recurring.b AS r WHERE r.id = e.dst)
)
SELECT id, dist FROM b"""


def levels_sql(name: str, tie: str, beta: float, levels: int) -> str:
    """``(level, n, m_dir, inter_dir, kept_dir, parts)`` of the first levels that have an edge."""
    ctes, rows = [graph_ctes(name)], []
    for k in range(levels):
        tag, e = (f"_{k}", f"e_{k}") if k else ("", "e")
        ctes += [starts_ctes(beta, level=k, tag=tag), claims_cte(tie, f"cl{tag}", e, f"s{tag}")]
        ctes.append(f"""i_{k} AS MATERIALIZED (SELECT a.center AS src, b.center AS dst FROM {e} AS x JOIN cl{tag} a ON a.id = x.src JOIN cl{tag} b ON b.id = x.dst WHERE a.center <> b.center),
e_{k + 1} AS MATERIALIZED (SELECT DISTINCT src, dst FROM i_{k}),
v_{k + 1} AS MATERIALIZED (SELECT DISTINCT src AS id FROM e_{k + 1})""")
        rows.append(f"""SELECT {k} AS level, (SELECT count(*) FROM v{tag})::BIGINT AS n, (SELECT count(*) FROM {e})::BIGINT AS m_dir, (SELECT count(*) FROM i_{k})::BIGINT AS inter_dir,
  (SELECT count(*) FROM e_{k + 1})::BIGINT AS kept_dir, (SELECT count(DISTINCT center) FROM cl{tag} WHERE id <> -1)::BIGINT AS parts""")
    every = "\nUNION ALL ".join(rows)
    return "WITH RECURSIVE " + ",\n".join(ctes) + f"\nSELECT * FROM ({every}) WHERE m_dir > 0"
