"""SQL for DuckDB that says independently what the queries compute."""

from __future__ import annotations

from ..model import KINDS, SPAN
from ..sources.kron import INITIATOR, SCRAMBLE

_ID = {k: i * SPAN for k, i in KINDS.items()}
_KEY = "('0x' || substr(md5({0}), 1, 10))::BIGINT"

_SUPPLY = f"SELECT {_ID['part']} + l_partkey AS src, {_ID['supplier']} + l_suppkey AS tgt FROM lineitem"
_TRADE = f"SELECT {_ID['customer']} + o_custkey AS src, {_ID['order']} + o_orderkey AS tgt FROM orders UNION ALL SELECT {_ID['order']} + l_orderkey, {_ID['part']} + l_partkey FROM lineitem"
LISTS = {
    "supply": _SUPPLY,
    "trade": _TRADE,
    "commerce": f"{_TRADE} UNION ALL SELECT {_ID['region']} + n_regionkey, {_ID['nation']} + n_nationkey FROM nation UNION ALL SELECT {_ID['nation']} + c_nationkey, {_ID['customer']} + c_custkey FROM customer UNION ALL SELECT {_ID['nation']} + s_nationkey, {_ID['supplier']} + s_suppkey FROM supplier UNION ALL {_SUPPLY}",
    "succession": f"SELECT src, tgt FROM (SELECT {_ID['user']} + user_id AS src, {_ID['user']} + lead(user_id) OVER (ORDER BY ts, event_id) AS tgt FROM events) WHERE tgt IS NOT NULL",
    "usage": f"SELECT {_ID['user']} + user_id AS src, {_ID['hour']} + epoch(ts)::BIGINT // 3600 AS tgt FROM (SELECT user_id, date_trunc('second', ts) AS ts FROM events)",
    "weblinks": f"SELECT {_ID['page']} + page_id AS src, {_ID['token']} + {_KEY.format('href')} AS tgt FROM (SELECT page_id, unnest(regexp_extract_all(html, 'href=\"([^\"]*)\"', 1)) AS href FROM pages)",
    "threads": f"SELECT {_ID['turn']} + conv_id * 64 + turn AS src, {_ID['turn']} + conv_id * 64 + turn + 1 AS tgt FROM (SELECT conv_id, turn, lead(turn) OVER (PARTITION BY conv_id ORDER BY turn) AS later FROM conversations) WHERE later = turn + 1",
    "vecring": f"SELECT {_ID['vec']} + before AS src, {_ID['vec']} + vec_id AS tgt FROM (SELECT vec_id, lag(vec_id) OVER (PARTITION BY label ORDER BY vec_id) AS before FROM embeddings) WHERE before IS NOT NULL",
    "docsource": f"SELECT {_ID['doc']} + doc_id AS src, {_ID['source']} + {_KEY.format('source')} AS tgt FROM documents WHERE source IS NOT NULL",
}


def kron(scale: int, ef: int = 10, seed: int = 42) -> str:
    a, b, c, _ = INITIATOR
    half, mask = scale // 2, (1 << scale) - 1

    def mixed(x: str) -> str:
        x = f"xor({x}, ({x}) >> {half})"
        for times, plus in SCRAMBLE:
            x = f"(({x}) * {times} + {plus}) & {mask}"
            x = f"xor({x}, ({x}) >> {half})"
        return x

    draws = f"SELECT i, b, ('0x' || substr(md5('{seed}|' || i || '|' || b), 1, 7))::BIGINT * 10000 // 268435456 AS x FROM range({ef << scale}) r(i), range({scale}) s(b)"
    raw = f"SELECT i, sum(CASE WHEN x >= {a + b} THEN 1::BIGINT << b::INT ELSE 0 END)::BIGINT AS p, sum(CASE WHEN (x >= {a} AND x < {a + b}) OR x >= {a + b + c} THEN 1::BIGINT << b::INT ELSE 0 END)::BIGINT AS q FROM ({draws}) GROUP BY i"
    steps, src, tgt = raw, "p", "q"
    steps = f"SELECT i, xor(p, p >> {half}) AS p, xor(q, q >> {half}) AS q FROM ({steps})"
    for times, plus in SCRAMBLE:
        steps = f"SELECT i, (p * {times} + {plus}) & {mask} AS p, (q * {times} + {plus}) & {mask} AS q FROM ({steps})"
        steps = f"SELECT i, xor(p, p >> {half}) AS p, xor(q, q >> {half}) AS q FROM ({steps})"
    return f"SELECT {src} AS src, {tgt} AS tgt FROM ({steps})"


def edge_list(graph: str) -> str:
    if graph.startswith("kron"):
        scale, _, ef = graph[4:].partition("x")
        return kron(int(scale), int(ef or 10))
    return LISTS[graph]


def graph(name: str, directed: bool = False, rows: str | None = None) -> str:
    """Common table expressions u (list), e (directed copies) and d (degrees)."""
    both = "" if directed else " UNION ALL SELECT tgt, src FROM u"
    return f"u AS MATERIALIZED ({rows or edge_list(name)}), e AS MATERIALIZED (SELECT src, tgt FROM u{both}), d AS MATERIALIZED (SELECT src AS v, count(*) AS d FROM e GROUP BY src)"


HUB = "SELECT v AS root FROM d ORDER BY d DESC, v LIMIT 1"


def tree(name: str, directed: bool = False, root: str = HUB, rows: str | None = None, most: int = 1000) -> str:
    """graph() and t: the tree (v, parent, level) from the hub, by a keyed recursion."""
    return f"""{graph(name, directed, rows)}, r AS MATERIALIZED ({root}),
    b(v, level) USING KEY (v) AS (SELECT root::BIGINT, 0 FROM r UNION SELECT e.tgt, (min(b.level) + 1)::INT FROM b JOIN e ON e.src = b.v LEFT JOIN recurring.b k ON k.v = e.tgt WHERE k.v IS NULL AND b.level < {most} GROUP BY e.tgt),
    l AS MATERIALIZED (SELECT v, level FROM b),
    t AS MATERIALIZED (SELECT v, v AS parent, level FROM l WHERE level = 0 UNION ALL SELECT e.tgt, min(e.src), l.level FROM e JOIN l ON l.v = e.tgt JOIN l p ON p.v = e.src AND p.level = l.level - 1 GROUP BY e.tgt, l.level)"""


def messages(n: int, sigma: float) -> str:
    """st (steps) and m (level, sender, receiver, fwd_raw, fwd_dedup, bc), after tree()."""
    big = sigma if sigma != float("inf") else 1 << 62
    return f"""st AS MATERIALIZED (SELECT t.level, e.src, e.src % {n} AS sender, e.tgt % {n} AS receiver, e.tgt, d.d FROM e JOIN t ON t.v = e.src JOIN d ON d.v = e.src),
    m AS MATERIALIZED (SELECT level, sender, receiver, sum(fr)::BIGINT AS fwd_raw, sum(fd)::BIGINT AS fwd_dedup, sum(bc)::BIGINT AS bc FROM (
      SELECT level, sender, receiver, count(*) AS fr, count(DISTINCT tgt) AS fd, 0 AS bc FROM st WHERE d < {big} AND sender <> receiver GROUP BY ALL
      UNION ALL SELECT level, v % {n}, x.r, 0, 0, count(*) FROM t JOIN d USING (v), range({n}) x(r) WHERE d >= {big} AND v % {n} <> x.r GROUP BY ALL) GROUP BY ALL)"""


def split(sigmas: list[int]) -> str:
    """z (sigma, v_l, v_g, e_l, e_g), after graph()."""
    return f"""z AS (SELECT sigma, count(*) FILTER (d < sigma) AS v_l, count(*) FILTER (d >= sigma) AS v_g, coalesce(sum(d) FILTER (d < sigma), 0)::BIGINT AS e_l, coalesce(sum(d) FILTER (d >= sigma), 0)::BIGINT AS e_g
      FROM d, (SELECT unnest({list(sigmas)})::BIGINT AS sigma) GROUP BY sigma)"""


def placed(n: int, sigma: float) -> str:
    """p (src, tgt, heavy, cn), after graph()."""
    return f"p AS MATERIALIZED (SELECT e.src, e.tgt, d.d >= {sigma} AS heavy, CASE WHEN d.d >= {sigma} THEN e.tgt % {n} ELSE e.src % {n} END AS cn FROM e JOIN d ON d.v = e.src)"
