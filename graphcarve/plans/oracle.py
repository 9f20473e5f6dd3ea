"""DuckDB SQL of the graphs and of the methods that SQL can express, on the same tables. Statements are built from common table expressions: p(u, v, w) the pairs, e(src, dst, w) both
directions, x(id) the vertices."""

from __future__ import annotations

from graphcarve.functions.hashing import coin_sql, mix_sql, spread_sql
from graphcarve.graph.derive import HUB_IDS

LI = "lineitem JOIN orders ON l_orderkey = o_orderkey"


def _pairs(u: str, v: str, source: str, distinct: bool = False) -> str:
    inner = f"SELECT {'DISTINCT' if distinct else ''} CAST({u} AS BIGINT) AS a, CAST({v} AS BIGINT) AS b FROM {source}"
    return f"SELECT least(a, b) AS u, greatest(a, b) AS v, CAST(count(*) AS BIGINT) AS w FROM ({inner}) WHERE a <> b AND a IS NOT NULL AND b IS NOT NULL GROUP BY ALL"


def _leads(key: str, table: str, part: str, order: str, width: int) -> str:
    return " UNION ALL ".join(f"SELECT {key} AS a0, lead({key}, {i}) OVER (PARTITION BY {part} ORDER BY {order}) AS b0 FROM {table}" for i in range(1, width + 1))


_RING = _leads("c_custkey", "customer", "c_nationkey", "c_acctbal, c_custkey", 5)
_WIRE = f"SELECT a0, b0 FROM (SELECT o_custkey AS a0, lead(o_custkey) OVER (PARTITION BY CAST(o_orderdate AS DATE) ORDER BY o_orderdate, o_orderkey) AS b0, o_orderkey FROM orders) WHERE {mix_sql('o_orderkey')} % 10 = 0"
PAIRS = {
    "nation_trade": _pairs("c_nationkey", "s_nationkey", f"{LI} JOIN customer ON o_custkey = c_custkey JOIN supplier ON l_suppkey = s_suppkey"),
    "customer_ring": _pairs("a0", "b0", f"({_RING})"),
    "customer_ring_wired": _pairs("a0", "b0", f"({_RING} UNION ALL {_WIRE})", distinct=True),
    "copurchase": _pairs("l.l_partkey", "r.l_partkey", "(SELECT DISTINCT l_orderkey, l_partkey FROM lineitem) l JOIN (SELECT DISTINCT l_orderkey, l_partkey FROM lineitem) r ON l.l_orderkey = r.l_orderkey AND l.l_partkey < r.l_partkey"),
    "order_part": _pairs("2 * l_orderkey", "2 * l_partkey + 1", "lineitem"),
    "customer_supplier": _pairs("2 * o_custkey", "2 * l_suppkey + 1", LI),
    "user_handoff": _pairs("a0", "b0", "(SELECT user_id AS a0, lead(user_id) OVER (ORDER BY ts, event_id) AS b0 FROM events)"),
    "user_key": _pairs("2 * user_id", "2 * CAST(json_extract_string(props, '$.k') AS BIGINT) + 1", "events"),
    "turn_chain": _pairs("a0", "b0", "(SELECT conv_id * 16 + turn AS a0, lead(conv_id * 16 + turn) OVER (PARTITION BY conv_id ORDER BY turn) AS b0 FROM conversations)"),
}
HUBS = HUB_IDS * 1024
PAIRS["page_links"] = _pairs("a0", "b0", f"(SELECT DISTINCT page_id AS a0, CAST('0x' || left(md5(href), 12) AS BIGINT) + {HUBS} AS b0 FROM (SELECT page_id, unnest(regexp_extract_all(html, 'href=\"([^\"]*)\"', 1)) AS href FROM pages))")
_LINES = f"""(SELECT DISTINCT a0, CAST('0x' || left(md5(line), 12) AS BIGINT) + {HUBS} AS b0 FROM (SELECT a0, lower(trim(line, ' ')) AS line FROM (
  SELECT doc_id AS a0, unnest(string_split(text, chr(10))) AS line FROM documents UNION ALL SELECT item_id + {HUB_IDS}, unnest(string_split(text, chr(10))) FROM benchmark)) WHERE length(line) >= 30)"""
PAIRS["near_copy"] = _pairs("a0", "b0", f"(SELECT * FROM {_LINES} QUALIFY count(*) OVER (PARTITION BY b0) > 1)")
PAIRS["vector_knn"] = _pairs("a0", "b0", """(SELECT a.vec_id AS a0, b.vec_id AS b0 FROM embeddings a JOIN embeddings b ON a.vec_id <> b.vec_id
  QUALIFY row_number() OVER (PARTITION BY a.vec_id ORDER BY round(list_inner_product(CAST(a.embedding AS DOUBLE[]), CAST(b.embedding AS DOUBLE[])), 9) DESC, b.vec_id) <= 10)""")
#: Vertices beside the ends of edges.
MORE = {
    "nation_trade": "SELECT n_nationkey FROM nation",
    "customer_ring": "SELECT c_custkey FROM customer",
    "customer_ring_wired": "SELECT c_custkey FROM customer",
    "copurchase": "SELECT p_partkey FROM part",
    "user_handoff": "SELECT user_id FROM events",
    "turn_chain": "SELECT conv_id * 16 + turn FROM conversations",
    "near_copy": f"SELECT doc_id FROM documents UNION ALL SELECT item_id + {HUB_IDS} FROM benchmark",
    "vector_knn": "SELECT vec_id FROM embeddings",
}


def graph_ctes(g: str) -> list[str]:
    more = f" UNION SELECT CAST(id AS BIGINT) FROM ({MORE[g]}) AS t(id)" if g in MORE else ""
    return [
        f"p AS MATERIALIZED ({PAIRS[g]})",
        "e AS MATERIALIZED (SELECT u AS src, v AS dst, w FROM p UNION ALL SELECT v, u, w FROM p)",
        f"x AS MATERIALIZED (SELECT src AS id FROM e{more if more else ' UNION SELECT src FROM e'})",
    ]


def statement(ctes: list[str], body: str, recursive: bool = False) -> str:
    return f"WITH {'RECURSIVE ' if recursive else ''}{', '.join(ctes)} {body}"


def factors_ctes(mode: str, scale: int) -> list[str]:
    """f(src, dst, score) at level 0, where every size is 1."""
    if mode in ("sender", "receiver"):
        end = "src" if mode == "sender" else "dst"
        below = f"(SELECT {end} AS id, sum(w) AS below FROM e GROUP BY ALL) d"
        return [f"f AS MATERIALIZED (SELECT e.src, e.dst, CAST(CAST(w AS HUGEINT) * {scale} // below AS BIGINT) AS score FROM e JOIN {below} ON d.id = e.{end})"]
    if mode == "common":
        inside = "(SELECT a.src, a.dst, sum(b.w) AS below FROM e a JOIN e b ON b.src = a.src JOIN e c ON c.src = a.dst AND c.dst = b.dst GROUP BY ALL) i"
        return [f"f AS MATERIALIZED (SELECT e.src, e.dst, CAST(CASE WHEN below > 0 THEN CAST(w AS HUGEINT) * {scale} // below ELSE 0 END AS BIGINT) AS score FROM e LEFT JOIN {inside} ON i.src = e.src AND i.dst = e.dst)"]
    return [f"f AS MATERIALIZED (SELECT src, dst, CAST({scale} AS BIGINT) AS score FROM e)"]


def round_ctes(rounds: int, update: str = "alternating") -> list[str]:
    """l0, l1, ...: labels after each round; of tied labels the current one stays, else the least wins."""
    out = ["l0 AS (SELECT id, id AS label FROM x)"]
    for t in range(1, rounds + 1):
        b = f"l{t - 1}"
        moves = "true" if update == "sync" else coin_sql("o.id", t)
        out.append(f"m{t} AS (SELECT f.dst AS id, l.label, sum(f.score) AS score FROM f JOIN {b} l ON l.id = f.src GROUP BY ALL)")
        out.append(
            f"l{t} AS MATERIALIZED (SELECT o.id, CASE WHEN {moves} THEN coalesce(n.label, o.label) ELSE o.label END AS label FROM {b} o LEFT JOIN (SELECT id, label FROM (SELECT m.id, m.label, "
            f"row_number() OVER (PARTITION BY m.id ORDER BY m.score DESC, (m.label = c.label) DESC, m.label) AS place FROM m{t} m JOIN {b} c ON c.id = m.id WHERE m.score > 0) WHERE place = 1) n ON n.id = o.id)"
        )
    return out


def parent_ctes(labels: str) -> list[str]:
    return [f"u AS MATERIALIZED (SELECT id, min(id) OVER (PARTITION BY label) AS parent FROM {labels})"]


def hash_parts(k: int) -> str:
    return f"a AS MATERIALIZED (SELECT id, CAST({spread_sql('id')} % {k} AS INTEGER) AS part FROM x)"


def range_parts(k: int) -> str:
    return f"a AS MATERIALIZED (SELECT id, CAST(ntile({k}) OVER (ORDER BY id) - 1 AS INTEGER) AS part FROM x)"


ENDS = "q AS MATERIALIZED (SELECT e.src, e.dst, e.w, s.part AS ps, d.part AS pd FROM e JOIN a s ON s.id = e.src JOIN a d ON d.id = e.dst)"
CUT = """SELECT CAST(coalesce(sum(CASE WHEN ps <> pd THEN w ELSE 0 END), 0) AS BIGINT) AS cut_sum, CAST(coalesce(sum(CASE WHEN ps <> pd THEN 1 ELSE 0 END), 0) // 2 AS BIGINT) AS cut_edges,
  CAST(count(*) // 2 AS BIGINT) AS edges, CAST(coalesce(sum(CASE WHEN ps <> pd THEN w ELSE 0 END), 0) // 2 AS BIGINT) AS cut_weight, CAST(coalesce(sum(w), 0) // 2 AS BIGINT) AS weight,
  CASE WHEN count(*) > 0 THEN CAST(sum(CASE WHEN ps <> pd THEN 1 ELSE 0 END) AS DOUBLE) / count(*) ELSE 0 END AS fraction FROM q"""


def part_cut_body(k: int) -> str:
    return f"""SELECT CAST(r.part AS INTEGER) AS part, coalesce(z.n, 0) AS vertices, coalesce(z.n, 0) AS size, coalesce(c.cut, 0) AS cut FROM range({k}) r(part)
LEFT JOIN (SELECT part, count(*) AS n FROM a GROUP BY part) z ON z.part = r.part LEFT JOIN (SELECT ps, CAST(sum(w) AS BIGINT) AS cut FROM q WHERE ps <> pd GROUP BY ps) c ON c.ps = r.part"""


TRIANGLES = """t AS MATERIALIZED (SELECT a.u AS a, a.v AS b, b.v AS c FROM p a JOIN p b ON b.u = a.v JOIN p c ON c.u = a.u AND c.v = b.v)"""


def ring_sql(near: int, p: float, mode: str, seed: int) -> str:
    number = f"(r.u * {near // 2} + j.j)"
    base = f"""WITH n AS (SELECT count(*) AS n FROM orders), r AS (SELECT unnest(range((SELECT n FROM n))) AS u), b AS (
SELECT r.u, (r.u + j.j) % n AS v, {mix_sql(number, seed)} % 1000000 < {int(p * 1_000_000)} AS drawn, {mix_sql(f"({number} + 7000000)", seed)} % n AS other FROM r, n, range(1, {near // 2 + 1}) j(j))"""
    if mode == "rewire":
        return f"{base} SELECT CAST(u AS BIGINT) AS u, CAST(CASE WHEN drawn THEN other ELSE v END AS BIGINT) AS v FROM b"
    return f"{base} SELECT CAST(u AS BIGINT) AS u, CAST(v AS BIGINT) AS v FROM b UNION ALL SELECT u, other FROM b WHERE drawn"
