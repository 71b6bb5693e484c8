"""DuckDB SQL for the engine's queries, put together from the graphs' definitions and one recursion per algorithm."""

from __future__ import annotations

SCALE = 10**12
WEIGHT = "1 + (src + dst) % 9"


def _plain(pairs: str) -> str:
    return f"SELECT DISTINCT src, dst, {WEIGHT} AS w FROM ({pairs}) WHERE src IS NOT NULL AND dst IS NOT NULL AND src <> dst"


BOUGHT = "SELECT * FROM lineitem JOIN orders ON l_orderkey = o_orderkey"
EDGES: dict[str, str] = {
    "parts": _plain("SELECT l_partkey AS src, lead(l_partkey) OVER (PARTITION BY l_orderkey ORDER BY l_linenumber, l_partkey, l_suppkey) AS dst FROM lineitem"),
    "buyers": _plain(f"SELECT o_custkey AS src, lead(o_custkey) OVER (PARTITION BY l_partkey ORDER BY o_orderdate, l_orderkey, l_linenumber, l_suppkey) AS dst FROM ({BOUGHT})"),
    "users": _plain("SELECT user_id AS src, lead(user_id) OVER (ORDER BY ts, event_id) AS dst FROM events"),
    "chain": _plain("SELECT event_id AS src, lead(event_id) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS dst FROM events"),
    "rate": f"SELECT o_custkey AS src, l_partkey + 10000000 AS dst, 1 + CAST(sum(l_quantity) AS BIGINT) % 5 AS w FROM ({BOUGHT}) GROUP BY 1, 2",
    "supply": f"SELECT o_custkey AS src, l_suppkey + 10000000 AS dst, count(*) AS w FROM ({BOUGHT}) GROUP BY 1, 2",
    "regions": f"SELECT CAST(s_nationkey AS BIGINT) AS src, CAST(c_nationkey AS BIGINT) AS dst, count(*) AS w FROM ({BOUGHT}) JOIN supplier ON l_suppkey = s_suppkey JOIN customer ON o_custkey = c_custkey WHERE s_nationkey <> c_nationkey GROUP BY 1, 2",
    "road": """WITH pt AS (SELECT user_id, event_id, epoch_us(ts) // 1000 AS ms, row_number() OVER (PARTITION BY user_id ORDER BY ts, event_id) - 1 AS k FROM events WHERE user_id < 24),
      one AS (SELECT a.event_id AS src, b.event_id AS dst, greatest(abs(a.ms - b.ms), 1) AS w FROM pt a JOIN pt b
        ON (a.user_id = b.user_id AND a.k + 1 = b.k) OR (a.user_id + 1 = b.user_id AND a.k = b.k AND a.k % 8 = a.user_id * 5 % 8))
      SELECT DISTINCT * FROM (SELECT src, dst, w FROM one UNION ALL SELECT dst, src, w FROM one)""",
    "lattice": """WITH pt AS (SELECT user_id, event_id, epoch_us(ts) // 1000 AS ms, row_number() OVER (PARTITION BY user_id ORDER BY ts, event_id) - 1 AS k FROM events),
      one AS (SELECT a.event_id AS src, b.event_id AS dst, greatest(abs(a.ms - b.ms), 1) AS w FROM pt a JOIN pt b ON a.user_id = b.user_id AND a.k + 1 = b.k
        UNION ALL SELECT a.event_id, b.event_id, greatest(abs(a.ms - b.ms), 1) FROM pt a JOIN pt b ON a.user_id + 1 = b.user_id AND a.k = b.k WHERE a.k % 8 = a.user_id * 5 % 8)
      SELECT DISTINCT * FROM (SELECT src, dst, w FROM one UNION ALL SELECT dst, src, w FROM one)""",
    "word": """WITH t AS (SELECT regexp_extract_all(lower(text), '[a-z]+') AS t FROM documents WHERE lang = 'en'),
      p AS (SELECT t[i] AS a, t[i + 1] AS b FROM (SELECT t, unnest(range(1, len(t))) AS i FROM t)),
      c AS (SELECT a, b, count(*) AS w FROM p WHERE a <> b GROUP BY a, b),
      n AS (SELECT token, row_number() OVER (ORDER BY encode(token)) - 1 AS id FROM (SELECT a AS token FROM c UNION SELECT b FROM c))
      SELECT x.id AS src, y.id AS dst, w FROM c JOIN n x ON x.token = a JOIN n y ON y.token = b""",
    "links": f"""WITH h AS (SELECT DISTINCT 'page:' || page_id AS a, unnest(regexp_extract_all(html, 'href="/([A-Za-z]+)"', 1)) AS b FROM pages),
      n AS (SELECT token, row_number() OVER (ORDER BY encode(token)) - 1 AS id FROM (SELECT a AS token FROM h UNION SELECT b FROM h))
      SELECT src, dst, {WEIGHT} AS w FROM (SELECT x.id AS src, y.id AS dst FROM h JOIN n x ON x.token = a JOIN n y ON y.token = b) WHERE src <> dst""",
}


def rmat(n: int, factor: int = 16, a: int = 570, b: int = 190, c: int = 190, seed: int = 42) -> str:
    step = lambda x: f"(({x}) * 1103515245 + 12345) % 2147483648"
    out = f"SELECT {step(step(f'id * 7919 + {seed}'))} AS x, CAST(0 AS BIGINT) AS s, CAST(0 AS BIGINT) AS t FROM (SELECT CAST(unnest(range({factor << n})) AS BIGINT) AS id)"
    for _ in range(n):
        d = "((x >> 11) % 1000)"
        out = f"SELECT x, 2 * s + CASE WHEN {d} >= {a + b} THEN 1 ELSE 0 END AS s, 2 * t + CASE WHEN ({d} >= {a} AND {d} < {a + b}) OR {d} >= {a + b + c} THEN 1 ELSE 0 END AS t FROM (SELECT {step('x')} AS x, s, t FROM ({out}))"
    return f"SELECT s AS src, t AS dst FROM ({out})"


BITS = 30  # more than an RMAT graph of events has; its first n bits are those of a graph of n


def rmat_size(edges: str) -> str:
    return f"greatest(1, CAST(floor(log2(greatest(1, ({edges}) // 16))) AS BIGINT))"


def rmat_of(ids: str, n: str, a: int = 570, b: int = 190, c: int = 190, seed: int = 42) -> str:
    """An edge of 2^n vertices for each ``id``: BITS bits are drawn, and the first n of them are kept."""
    step = lambda x: f"(({x}) * 1103515245 + 12345) % 2147483648"
    out = f"SELECT {step(step(f'(id % 2147483648 * 7919 + {seed}) % 2147483648'))} AS x, CAST(0 AS BIGINT) AS s, CAST(0 AS BIGINT) AS t FROM ({ids})"
    for _ in range(BITS):
        d = "((x >> 11) % 1000)"
        out = f"SELECT x, 2 * s + CASE WHEN {d} >= {a + b} THEN 1 ELSE 0 END AS s, 2 * t + CASE WHEN ({d} >= {a} AND {d} < {a + b}) OR {d} >= {a + b + c} THEN 1 ELSE 0 END AS t FROM (SELECT {step('x')} AS x, s, t FROM ({out}))"
    return f"SELECT s >> CAST({BITS} - ({n}) AS INTEGER) AS src, t >> CAST({BITS} - ({n}) AS INTEGER) AS dst FROM ({out})"


EVENT_IDS, EVENT_COUNT = "SELECT event_id AS id FROM events", "(SELECT count(*) FROM events)"


def rmat_events() -> str:
    return rmat_of(EVENT_IDS, rmat_size(EVENT_COUNT))


def rmat_doubling(k: int) -> tuple[str, str]:
    """The bits and the edges of the k-th of four graphs that share the events."""
    n = f"{rmat_size(f'{EVENT_COUNT} // 15')} + {k}"
    return n, rmat_of(f"{EVENT_IDS} WHERE event_id % 15 + 1 >= {1 << k} AND event_id % 15 + 1 < {2 << k}", n)


def passes(vertices: str) -> str:
    """Digits of 8 bits that tell so many ids apart."""
    return f"CAST(CASE {' '.join(f'WHEN {vertices} <= {1 << 8 * k} THEN {k}' for k in range(1, 8))} ELSE 8 END AS INTEGER)"


def graph(name: str) -> str:
    """``e`` (edges), ``deg`` (out-degrees), ``v`` (one row, n: vertices up to the greatest id) and ``top`` (the busiest vertex)."""
    return f"""e AS MATERIALIZED ({EDGES[name]}),
    deg AS MATERIALIZED (SELECT src AS id, count(*) AS deg FROM e GROUP BY src),
    v AS MATERIALIZED (SELECT max(greatest(src, dst)) + 1 AS n FROM e),
    top AS MATERIALIZED (SELECT id FROM deg ORDER BY deg DESC, id LIMIT 1)"""


BOTH = "both_ways AS MATERIALIZED (SELECT src, dst, w FROM e UNION ALL SELECT dst, src, w FROM e)"


def bfs_ctes(name: str, edges: str = "e", more: str = "") -> str:
    return f"""WITH RECURSIVE {graph(name)}, {more}
    lv(id, depth) USING KEY (id) AS (SELECT id, 0 FROM top UNION
      SELECT e.dst, min(lv.depth + 1) FROM lv JOIN {edges} e ON lv.id = e.src LEFT JOIN recurring.lv r ON r.id = e.dst WHERE r.id IS NULL GROUP BY e.dst),
    tree AS (SELECT a.id, a.depth, (SELECT min(p.src) FROM {edges} p JOIN lv q ON q.id = p.src WHERE p.dst = a.id AND q.depth = a.depth - 1) AS parent FROM lv a)"""


def bfs(name: str, undirected: bool = False) -> str:
    ctes = bfs_ctes(name, "both_ways" if undirected else "e", f"{BOTH}," if undirected else "")
    return f"{ctes} SELECT id, CAST(depth AS INTEGER) AS depth, parent FROM tree"


def wcc_ctes(name: str) -> str:
    return f"""WITH RECURSIVE {graph(name)}, {BOTH},
    c(id, component) USING KEY (id) AS (SELECT DISTINCT src, src FROM both_ways UNION
      SELECT b.dst, min(c.component) FROM c JOIN both_ways b ON c.id = b.src JOIN recurring.c r ON r.id = b.dst WHERE c.component < r.component GROUP BY b.dst)"""


def wcc(name: str) -> str:
    return f"{wcc_ctes(name)} SELECT id, component FROM c"


def sssp(name: str) -> str:
    return f"""WITH RECURSIVE {graph(name)},
    d(id, dist) USING KEY (id) AS (SELECT id, CAST(0 AS BIGINT) FROM top UNION
      SELECT e.dst, min(d.dist + e.w) FROM d JOIN e ON d.id = e.src LEFT JOIN recurring.d r ON r.id = e.dst WHERE r.id IS NULL OR d.dist + e.w < r.dist GROUP BY e.dst)
    SELECT id, CAST(dist AS BIGINT) AS dist FROM d"""


def pagerank_ctes(name: str, iters: int = 10, dangling: str = "drop") -> str:
    """Ranks in 1/SCALE of the mean rank."""
    out = f"WITH {graph(name)},\n    r0 AS MATERIALIZED (SELECT id, deg, CAST({SCALE} AS BIGINT) AS rank FROM (SELECT CAST(unnest(range((SELECT n FROM v))) AS BIGINT) AS id) LEFT JOIN deg USING (id), v)"
    for i in range(iters):
        lost = f"(SELECT CAST(coalesce(sum(rank), 0) AS BIGINT) FROM r{i} WHERE deg IS NULL) // n" if dangling == "spread" else "0"
        out += f""",
    r{i + 1} AS MATERIALIZED (SELECT p.id, p.deg, (CAST({SCALE} AS BIGINT) * 15 // 100) + 85 * (coalesce(m.msg, 0) + {lost}) // 100 AS rank
      FROM r{i} p LEFT JOIN (SELECT dst AS id, CAST(sum(rank // deg) AS BIGINT) AS msg FROM e JOIN r{i} q ON q.id = e.src GROUP BY dst) m USING (id), v)"""
    return out


def pagerank(name: str, iters: int = 10, dangling: str = "drop") -> str:
    return f"{pagerank_ctes(name, iters, dangling)} SELECT id, rank FROM r{iters}"


def spmv(name: str, transpose: bool = False) -> str:
    a, b = ("dst", "src") if transpose else ("src", "dst")
    return f"WITH {graph(name)} SELECT {b} AS id, CAST(sum(w * (1 + {a} % 7)) AS BIGINT) AS y FROM e GROUP BY {b}"


def als_ctes(iters: int = 2, scale: int = 1_000_000) -> str:
    half = lambda own, far, other: f"SELECT {own} AS id, CAST((CAST(sum(w * f) AS HUGEINT) * {scale}) // (CAST(sum(f * f) AS HUGEINT) // {scale} + {scale}) AS BIGINT) AS f FROM e JOIN {other} o ON o.id = e.{far} GROUP BY {own}"
    out = f"WITH {graph('rate')}, i0 AS (SELECT DISTINCT dst AS id, CAST({scale} AS BIGINT) AS f FROM e)"
    for k in range(iters):
        out += f", u{k + 1} AS MATERIALIZED ({half('src', 'dst', f'i{k}')}), i{k + 1} AS MATERIALIZED ({half('dst', 'src', f'u{k + 1}')})"
    return out


def trace(layout: str, ranges: int = 16) -> str:
    key = "md5(src || '-' || dst)"
    order = {"edge_array": f"{key}, src, dst", "adjacency": f"src, {key}, dst", "sorted_adjacency": "src, dst", "grid": f"src * {ranges} // n, dst * {ranges} // n, {key}, src, dst"}[layout]
    return f"SELECT 2 * p AS pos, src AS id FROM (SELECT src, dst, row_number() OVER (ORDER BY {order}) AS p FROM e, v) UNION ALL SELECT 2 * p + 1, dst FROM (SELECT src, dst, row_number() OVER (ORDER BY {order}) AS p FROM e, v)"


def misses(name: str, layouts: list[tuple[str, str, int]], block: int, sets: int) -> str:
    """``layouts`` are (label, layout, ranges)."""
    parts = [
        f"""SELECT '{label}' AS layout, count(*) AS accesses, count(*) FILTER (WHERE p IS NULL OR p <> b) AS misses FROM (
        SELECT b, lag(b) OVER (PARTITION BY b % {sets} ORDER BY pos) AS p FROM (SELECT pos, id // {block} AS b FROM ({trace(layout, ranges)})))"""
        for label, layout, ranges in layouts
    ]
    return f"WITH {graph(name)} {' UNION ALL '.join(parts)}"
