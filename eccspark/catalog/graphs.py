"""Queries on graph building, sources, traversals and exact eccentricities."""

from __future__ import annotations

from pyspark.sql import functions as F

from ..experiments import graph_of, graph_summary, truth_of
from ..operators import bfs, exact, graph, sample
from ..plans.runtime import once
from ..sources import synth
from ..sources.views import VIEWS
from . import sql

K = 16
QUERIES: dict = {}
ORACLE_SQL: dict[str, str] = {}


def register(name: str, run, oracle: str | None = None) -> None:
    QUERIES[name] = run
    if oracle is not None:
        ORACLE_SQL[name] = oracle


def reach_of(spark, d, view="sp_q1", k=K, seed=7):
    g = graph_of(spark, d, view)
    return once(spark, ("reach", d, view, k, seed), lambda: bfs.bfs_bits(g, list(dict.fromkeys(sample.draw_ids(g.n, k, seed)))))


for _view in ("sp_q1", "cs_q1", "user_hour", "op_all", "geo", "page_link", "conv", "skew_1024"):
    register(f"edges_{_view}", lambda spark, d, v=_view: VIEWS[v](spark, d), f"SELECT a AS src_label, b AS dst_label FROM ({sql.EDGES[_view]})")

register("degrees_sp_q1", lambda spark, d: graph_of(spark, d, "sp_q1").nodes, f"WITH {sql.graph('sp_q1')} SELECT id, label, count(*) AS deg FROM nodes JOIN arcs ON s = id GROUP BY ALL")
register(
    "arcs_adjacency_arrays",
    lambda spark, d: graph.adjacency(graph_of(spark, d, "sp_q1")).select("src", F.array_join("nbrs", ",").alias("nbrs")),
    f"WITH {sql.graph('sp_q1')} SELECT s AS src, string_agg(t::VARCHAR, ',' ORDER BY t) AS nbrs FROM arcs GROUP BY s",
)
register(
    "neighbor_queries",
    lambda spark, d: graph.adjacency(graph_of(spark, d, "sp_q1")).select("src", F.get("nbrs", F.lit(2)).alias("third")),
    f"WITH {sql.graph('sp_q1')} SELECT s AS src, list_sort(list(t))[3] AS third FROM arcs GROUP BY s",
)
for _view in ("sp_q1", "cs_q1", "user_hour", "geo"):
    register(
        f"graph_summary_{_view}",
        lambda spark, d, v=_view: graph_summary(graph_of(spark, d, v), truth_of(spark, d, v), v),
        f"""WITH RECURSIVE {sql.exact(_view)} SELECT '{_view}' AS graph, (SELECT count(*) FROM nodes) AS nodes, (SELECT count(*) FROM ed) AS edges,
        max(e) AS diameter, min(e) AS radius, round(sum(e) / count(*), 6) AS mean_e FROM ecc""",
    )

_COMP = """comp(id, comp) USING KEY (id) AS (SELECT id, id FROM nodes UNION SELECT arcs.t, min(c.comp) FROM comp c JOIN arcs ON arcs.s = c.id
    JOIN recurring.comp r ON r.id = arcs.t WHERE c.comp < r.comp GROUP BY arcs.t)"""
register(
    "components_op_95",
    lambda spark, d: once(spark, ("comp", d), lambda: graph.components(graph_of(spark, d, "op_95"))),
    f"WITH RECURSIVE {sql.graph('op_95')}, {_COMP} SELECT id, comp FROM comp",
)
register(
    "largest_component_op_95",
    lambda spark, d: graph_of(spark, d, "op_95", largest=True).nodes.select("label", "deg"),
    f"""WITH RECURSIVE {sql.graph('op_95')}, {_COMP}, big AS (SELECT comp FROM comp GROUP BY comp ORDER BY count(*) DESC, comp LIMIT 1)
    SELECT label, count(*) AS deg FROM comp JOIN big USING (comp) JOIN nodes USING (id) JOIN arcs ON s = id GROUP BY label""",
)
register("draws_iid", lambda spark, d: sample.draw_sources(graph_of(spark, d, "sp_q1"), K), f"WITH {sql.graph('sp_q1')}, {sql.draws(K)} SELECT draw::INT AS draw, src FROM draws")
register(
    "draws_norepl",
    lambda spark, d: sample.draw_sources(graph_of(spark, d, "sp_q1"), K, replace=False),
    f"WITH {sql.graph('sp_q1')} SELECT (rn - 1)::INT AS draw, id AS src FROM (SELECT id, row_number() OVER (ORDER BY md5('7:' || label), label) AS rn FROM nodes) WHERE rn <= {K}",
)


def _per_component(spark, d):
    g = graph_of(spark, d, "conv")
    return sample.draw_per_component(g, graph.components(g), 2).select("comp", F.col("draw").cast("int").alias("draw"), "src")


register(
    "draws_per_component",
    _per_component,
    f"""WITH RECURSIVE {sql.graph('conv')}, {_COMP} SELECT comp, (rn - 1)::INT AS draw, id AS src FROM (SELECT comp, id,
    row_number() OVER (PARTITION BY comp ORDER BY md5('7:' || label), label) AS rn FROM comp JOIN nodes USING (id)) WHERE rn <= 2""",
)
_D = f"WITH RECURSIVE {sql.graph('sp_q1')}, {sql.draws(K)}, {sql.dist('d1', 'draws')}"
register("bfs_rows_sp_q1", lambda spark, d: bfs.bfs_rows(graph_of(spark, d, "sp_q1"), sample.draw_sources(graph_of(spark, d, "sp_q1"), K)), f"{_D} SELECT src, id, d FROM d1")
register("bfs_bits_sp_q1", lambda spark, d: bfs.distances(reach_of(spark, d)), f"{_D} SELECT src, id, d FROM d1")
register("bfs_levels_sp_q1", lambda spark, d: bfs.level_profile(bfs.distances(reach_of(spark, d))).select("src", "level", "level_n"), f"{_D} SELECT src, d AS level, count(*) AS level_n FROM d1 GROUP BY src, d")
register("ball_sizes_sp_q1", lambda spark, d: bfs.level_profile(bfs.distances(reach_of(spark, d))).select("src", "level", "ball_n"), f"{_D}, {sql.SIZES.format(d='d1')} SELECT src, level, ball_n FROM balls")


def _truncated_rows(halt):
    def run(spark, d):
        g = graph_of(spark, d, "sp_q1")
        r = bfs.bfs_bits(g, list(dict.fromkeys(sample.draw_ids(g.n, K, 7))), tau=64, halt=halt)
        return bfs.distances(r)

    return run


_CUT = f"{_D}, {sql.SIZES.format(d='d1')}, stop AS (SELECT src, min(level) AS lv FROM balls WHERE ball_n >= 64 GROUP BY src)"
register("bfs_truncated_sp_q1", _truncated_rows("finish"), f"{_CUT} SELECT src, id, d FROM d1 LEFT JOIN stop USING (src) WHERE d <= coalesce(lv, d)")
register(
    "bfs_parents_sp_q1",
    lambda spark, d: bfs.parents(graph_of(spark, d, "sp_q1"), bfs.distances(reach_of(spark, d))),
    f"{_D} SELECT x.src, x.id, x.d, min(y.id) AS parent FROM d1 x LEFT JOIN arcs ON arcs.s = x.id LEFT JOIN d1 y ON y.src = x.src AND y.id = arcs.t AND y.d = x.d - 1 GROUP BY x.src, x.id, x.d",
)
for _view in ("sp_q1", "user_hour"):
    register(f"exact_ecc_{_view}", lambda spark, d, v=_view: truth_of(spark, d, v), f"WITH RECURSIVE {sql.exact(_view)} SELECT id, e FROM ecc")
for _view in ("sp_q1", "geo"):
    register(f"exact_bounds_{_view}", lambda spark, d, v=_view: exact.exact_bounds(graph_of(spark, d, v))[0], f"WITH RECURSIVE {sql.exact(_view)} SELECT id, e FROM ecc")
register("exact_bounds_path", lambda spark, d: exact.exact_bounds(graph.build(synth.family(spark, "path", 16)))[0], "SELECT i AS id, greatest(i, 15 - i)::INT AS e FROM range(16) r(i)")
_E = f"WITH RECURSIVE {sql.exact('sp_q1')}"
register("diameter_radius", lambda spark, d: exact.extremes(truth_of(spark, d, "sp_q1")), f"{_E} SELECT max(e) AS diameter, min(e) AS radius, round(sum(e) / count(*), 6) AS mean_e, count(*) FILTER (e = (SELECT max(e) FROM ecc)) AS periphery_n, count(*) FILTER (e = (SELECT min(e) FROM ecc)) AS center_n FROM ecc")
register("center_nodes", lambda spark, d: exact.center(truth_of(spark, d, "sp_q1")), f"{_E} SELECT id, e FROM ecc WHERE e = (SELECT min(e) FROM ecc)")
register("periphery_nodes", lambda spark, d: exact.periphery(truth_of(spark, d, "sp_q1")), f"{_E} SELECT id, e FROM ecc WHERE e = (SELECT max(e) FROM ecc)")
register("ecc_histogram", lambda spark, d: truth_of(spark, d, "sp_q1").groupBy("e").agg(F.count(F.lit(1)).alias("n")), f"{_E} SELECT e, count(*) AS n FROM ecc GROUP BY e")


def _kappa(kind, n):
    def run(spark, d):
        from ..operators.certify import eccentric_cover_exact, eccentric_cover_greedy

        g = graph.build(synth.family(spark, kind, n))
        greedy = eccentric_cover_greedy(g).count()
        return spark.createDataFrame([(kind, n, eccentric_cover_exact(g), greedy)], "family string, n int, kappa int, greedy int").select("family", "n", "kappa")

    return run


for _kind, _n, _want in (("path", 8, 2), ("star", 8, 2), ("clique", 6, 2), ("tree", 15, 2), ("cycle", 8, 8), ("cycle", 9, 5), ("cube", 8, 8)):
    _name = {"tree": "bintree", "cube": "hypercube", "cycle": "cycle_even" if _n % 2 == 0 else "cycle_odd"}.get(_kind, _kind)
    register(f"kappa_{_name}", _kappa(_kind, _n), f"SELECT '{_kind}' AS family, {_n} AS n, {_want} AS kappa")
