"""Pieces of DuckDB SQL that the oracles are made of."""

from __future__ import annotations

EDGES = {
    "op_all": "SELECT DISTINCT 'o' || l_orderkey AS a, 'p' || l_partkey AS b FROM lineitem",
    "op_95": "SELECT DISTINCT 'o' || l_orderkey AS a, 'p' || l_partkey AS b FROM lineitem WHERE l_shipdate < TIMESTAMP '1996-01-01'",
    "sp_q1": "SELECT DISTINCT 's' || l_suppkey AS a, 'p' || l_partkey AS b FROM lineitem WHERE l_shipdate < TIMESTAMP '1995-04-01'",
    "cs_q1": "SELECT DISTINCT 'c' || o_custkey AS a, 's' || l_suppkey AS b FROM lineitem JOIN orders ON l_orderkey = o_orderkey WHERE l_shipdate < TIMESTAMP '1995-04-01'",
    "user_hour": "SELECT DISTINCT 'u' || user_id AS a, 'h' || strftime(ts, '%Y%m%d%H') AS b FROM events",
    "geo": """SELECT 'r' || r_regionkey AS a, 'root' AS b FROM region UNION SELECT 'n' || n_nationkey, 'r' || n_regionkey FROM nation
        UNION SELECT 'c' || c_custkey, 'n' || c_nationkey FROM customer UNION SELECT 's' || s_suppkey, 'n' || s_nationkey FROM supplier""",
    "page_link": """SELECT DISTINCT url AS a, target AS b FROM (SELECT url, unnest(regexp_extract_all(html, 'href="([^"]+)"', 1)) AS target FROM pages) WHERE url <> target""",
    "conv": "SELECT DISTINCT 'v' || conv_id AS a, 't' || conv_id || '.' || turn AS b FROM conversations UNION SELECT DISTINCT 't' || conv_id || '.' || turn, 'x' || md5(text) FROM conversations",
    "skew_1024": """SELECT DISTINCT 'v' || lpad(i::VARCHAR, 9, '0') AS a, 'v' || lpad(floor(i * (u * u * u * u))::BIGINT::VARCHAR, 9, '0') AS b FROM (
        SELECT i, ('0x' || substr(md5(i || ':' || j), 1, 8))::BIGINT::DOUBLE / 4294967296.0 AS u FROM range(1, 1024) r(i), range(2) s(j)
        WHERE j = 0 OR ('0x' || substr(md5(i || ':h'), 1, 8))::BIGINT % 2 = 0) WHERE floor(i * (u * u * u * u))::BIGINT <> i""",
}


def graph(view: str) -> str:
    """e, nodes, ed (s < t) and arcs of a view."""
    return f"""e AS ({EDGES[view]}),
    nodes AS (SELECT row_number() OVER (ORDER BY label) - 1 AS id, label FROM (SELECT a AS label FROM e UNION SELECT b FROM e)),
    ed AS (SELECT DISTINCT least(x.id, y.id) AS s, greatest(x.id, y.id) AS t FROM e JOIN nodes x ON x.label = a JOIN nodes y ON y.label = b),
    arcs AS (SELECT s, t FROM ed UNION ALL SELECT t, s FROM ed)"""


def draws(k: int, seed: int = 7) -> str:
    return f"draws AS (SELECT i AS draw, ('0x' || substr(md5('{seed}:' || i), 1, 8))::BIGINT % (SELECT count(*) FROM nodes) AS src FROM range({k}) r(i))"


def dist(name: str, sources: str) -> str:
    """Distances from the column src of a relation."""
    return f"""{name}(src, id, d) USING KEY (src, id) AS (SELECT DISTINCT src, src, 0 FROM {sources}
        UNION SELECT DISTINCT p.src, arcs.t, p.d + 1 FROM {name} p JOIN arcs ON arcs.s = p.id
        WHERE NOT EXISTS (SELECT 1 FROM recurring.{name} r WHERE r.src = p.src AND r.id = arcs.t))"""


def exact(view: str) -> str:
    """Everything up to ecc(id, e)."""
    return f"{graph(view)}, every AS (SELECT id AS src FROM nodes), {dist('full_d', 'every')}, ecc AS (SELECT id, max(d) AS e FROM full_d GROUP BY id)"


def sampled(view: str, k: int, seed: int = 7) -> str:
    """Everything up to est1(id, est)."""
    return f"{graph(view)}, {draws(k, seed)}, {dist('d1', 'draws')}, est1 AS (SELECT id, max(d) AS est FROM d1 GROUP BY id)"


def second(sources: str, name: str = "est2") -> str:
    """The second phase from a relation with src, merged with est1."""
    return f"""{dist('d_' + name, sources)}, {name} AS (SELECT id, max(est) AS est FROM
        (SELECT id, est FROM est1 UNION ALL SELECT id, d FROM d_{name}) GROUP BY id)"""


def top(k: str, name: str = "top_src") -> str:
    return f"{name} AS (SELECT id AS src FROM (SELECT id, row_number() OVER (ORDER BY est DESC, id) AS rn FROM est1) WHERE rn <= {k})"


def signatures(delta: float = 0.0) -> str:
    """srcs, eu, sig(id, m), pat(m, id, n); 63 sources at most."""
    return f"""srcs AS (SELECT src, row_number() OVER (ORDER BY src) - 1 AS bit FROM (SELECT DISTINCT src FROM draws)),
    eu AS (SELECT src, max(d) AS e FROM d1 GROUP BY src),
    sig AS (SELECT id, bit_or(1::BIGINT << bit::INT) AS m FROM d1 JOIN eu USING (src) JOIN srcs USING (src) WHERE e <= {1 + delta} * d + 1e-9 GROUP BY id),
    pat AS (SELECT m, min(id) AS id, count(*) AS n FROM sig GROUP BY m)"""


GREEDY = """greedy(step, unc, pick, gain) AS (SELECT 0, bit_or(m), NULL::BIGINT, 0 FROM pat UNION ALL
    SELECT step + 1, unc & ~m, id, g FROM (SELECT q.step, q.unc, p.m, p.id, bit_count(p.m & q.unc)::INT AS g,
        row_number() OVER (ORDER BY bit_count(p.m & q.unc) DESC, p.id) AS rn FROM greedy q CROSS JOIN pat p WHERE q.unc <> 0) WHERE rn = 1),
    picks AS (SELECT step AS pick_no, pick AS src, gain FROM greedy WHERE step > 0)"""

SIZES = """lv AS (SELECT src, d AS level, count(*) AS level_n FROM {d} GROUP BY src, d),
    balls AS (SELECT src, level, level_n, sum(level_n) OVER (PARTITION BY src ORDER BY level)::BIGINT AS ball_n FROM lv)"""


def caps(tau: float, extra: int = 1) -> str:
    """balls, caps(src, cap) of truncated searches, and est(id, est)."""
    return f"""{SIZES.format(d="d1")}, caps AS (SELECT src, min(level) + {extra} AS cap FROM balls WHERE ball_n >= {tau} GROUP BY src),
    est AS (SELECT id, max(least(d, coalesce(cap, 1000000000))) AS est FROM d1 LEFT JOIN caps USING (src) GROUP BY id)"""


def accuracy(est: str) -> str:
    """Columns cr and are from ecc and a relation (id, est)."""
    return f"""SELECT round(sum(CASE WHEN e = est THEN n ELSE 0 END) / sum(n), 6) AS cr, round(sum(abs(e - est) / e * n) / sum(n), 6) AS are
        FROM (SELECT e, est, count(*) AS n FROM {est} JOIN ecc USING (id) GROUP BY e, est)"""
