"""Queries on estimators, covers, testers, measures and experiment tables."""

from __future__ import annotations

from pyspark.sql import functions as F

from ..experiments import best_at_budget, certified_cover_sizes, compare_all, cover_table, graph_of, kappa_bounds, records, second_phase_sweep, truncated_sweep, truth_of
from ..functions import metrics
from ..operators import bfs, certify, counters, cover, estimators, exact, graph, sample, sketch, tester
from ..plans.runtime import once
from ..sources.views import table
from . import sql
from .graphs import _COMP as COMP
from .graphs import K, reach_of

QUERIES: dict = {}
ORACLE_SQL: dict[str, str] = {}
V = "sp_q1"


def register(name: str, run, oracle: str | None = None) -> None:
    QUERIES[name] = run
    if oracle is not None:
        ORACLE_SQL[name] = oracle


def first_of(spark, d, view=V, k=K):
    def make():
        g = graph_of(spark, d, view)
        r = reach_of(spark, d, view, k)
        return estimators.EccResult(estimators.cut(estimators.farthest(r)), sample.draw_ids(g.n, k, 7), [], k, [r], g)

    return once(spark, ("first", d, view, k), make)


def _sources(spark, ids, col="id"):
    return spark.createDataFrame([(i,) for i in ids], f"{col} long")


_S = f"WITH RECURSIVE {sql.sampled(V, K)}"
register("sampled_ecc", lambda spark, d: first_of(spark, d).est, f"{_S} SELECT id, est FROM est1")
register("sampled_ecc_intersection", lambda spark, d: estimators.est_by_balls(bfs.distances(reach_of(spark, d))), f"{_S} SELECT id, greatest(1, est) AS est FROM est1")
register("two_phase_ecc", lambda spark, d: estimators.two_phase_ecc(graph_of(spark, d, V), K, first=first_of(spark, d)).est, f"{_S}, {sql.top(str(K))}, {sql.second('top_src')} SELECT id, est FROM est2")


def _phi(spark, d, view=V):
    return once(spark, ("cover", d, view), lambda: estimators.cover_ecc(graph_of(spark, d, view), K, first=first_of(spark, d, view)))


register(
    "two_phase_phi",
    lambda spark, d: estimators.two_phase_ecc(graph_of(spark, d, V), K, len(_phi(spark, d).second), first=first_of(spark, d)).est,
    f"{_S}, {sql.signatures()}, {sql.GREEDY}, {sql.top('(SELECT count(*) FROM picks)')}, {sql.second('top_src')} SELECT id, est FROM est2",
)
_C = f"{_S}, {sql.signatures()}, {sql.GREEDY}"
register("cover_ecc", lambda spark, d: _phi(spark, d).est, f"{_C}, {sql.second('picks')} SELECT id, est FROM est2")
register("cover_ecc_cs_q1", lambda spark, d: _phi(spark, d, "cs_q1").est, f"WITH RECURSIVE {sql.sampled('cs_q1', K)}, {sql.signatures()}, {sql.GREEDY}, {sql.second('picks')} SELECT id, est FROM est2")
register("cover_ecc_user_hour", lambda spark, d: _phi(spark, d, "user_hour").est, f"WITH RECURSIVE {sql.sampled('user_hour', K)}, {sql.signatures()}, {sql.GREEDY}, {sql.second('picks')} SELECT id, est FROM est2")
register("skew_cover_ecc", lambda spark, d: _phi(spark, d, "skew_1024").est, f"WITH RECURSIVE {sql.sampled('skew_1024', K)}, {sql.signatures()}, {sql.GREEDY}, {sql.second('picks')} SELECT id, est FROM est2")
for _delta in (0.1, 0.25, 0.5):
    register(
        f"cover_ecc_delta_{int(_delta * 100)}",
        lambda spark, d, x=_delta: estimators.cover_ecc(graph_of(spark, d, V), K, delta=x, first=first_of(spark, d)).est,
        f"{_S}, {sql.signatures(_delta)}, {sql.GREEDY}, {sql.second('picks')} SELECT id, est FROM est2",
    )
# The full rule restarts its greedy over shrinking sets of nodes; tests hold it against plain Python.
register("cover_ecc_full", lambda spark, d: estimators.cover_ecc(graph_of(spark, d, V), K, fill="full", first=first_of(spark, d)).est)
for _tau in (4, 64, 256):
    register(f"truncated_ecc_tau_{_tau}", lambda spark, d, t=_tau: estimators.truncated_ecc(graph_of(spark, d, V), K, tau=t).est, f"{_S}, {sql.caps(_tau)} SELECT id, est FROM est")
    register(f"truncated_early_tau_{_tau}", lambda spark, d, t=_tau: estimators.truncated_ecc(graph_of(spark, d, V), K, tau=t, halt="early").est, f"{_S}, {sql.caps(_tau, 0)} SELECT id, est FROM est")
# eps = 0.5: t = 32, tau = 32 ln 32; k is given so that the oracle can be run.
register("truncated_ecc_eps", lambda spark, d: estimators.truncated_ecc(graph_of(spark, d, V), K, eps=0.5).est, f"{_S}, {sql.caps(sample.ball_cutoff(0.5)[1])} SELECT id, est FROM est")
register(
    "truncated_intersection",
    lambda spark, d: estimators.est_by_small_balls(graph_of(spark, d, V), bfs.distances(reach_of(spark, d)), bfs.level_profile(bfs.distances(reach_of(spark, d))), 64),
    f"{_S}, {sql.caps(64)} SELECT id, greatest(1, est) AS est FROM est",
)
register("single_source_ecc", lambda spark, d: exact.single_source_ecc(graph_of(spark, d, V), sample.draw_ids(graph_of(spark, d, V).n, 1, 7)[0]), f"WITH RECURSIVE {sql.sampled(V, 1)} SELECT nodes.id, (SELECT max(est) FROM est1) AS est FROM nodes")
_HIT = f"""WITH RECURSIVE {sql.graph(V)}, size AS (SELECT ceil(sqrt(count(*)) * greatest(1, ln(count(*))))::INT AS k, ceil(sqrt(count(*)))::INT AS c FROM nodes),
    draws AS (SELECT DISTINCT ('0x' || substr(md5('7:' || i), 1, 8))::BIGINT % (SELECT count(*) FROM nodes) AS src FROM size, unnest(range(k)) r(i)),
    {sql.dist('d1', 'draws')}, far AS (SELECT id AS src FROM (SELECT id, min(d) AS m FROM d1 GROUP BY id) ORDER BY m DESC, id LIMIT 1),
    {sql.dist('d2', 'far')}, close AS (SELECT id AS src FROM (SELECT id, row_number() OVER (ORDER BY d, id) AS rn FROM d2), size WHERE rn <= c),
    allsrc AS (SELECT src FROM draws UNION SELECT src FROM far UNION SELECT src FROM close), {sql.dist('d3', 'allsrc')}, es AS (SELECT src, max(d) AS e FROM d3 GROUP BY src)
    SELECT id, """
register("hitting_lower", lambda spark, d: once(spark, ("hit", d), lambda: exact.cut(exact.hitting_bounds(graph_of(spark, d, V)))).select("id", "lower"), f"{_HIT} max(greatest(d, e - d)) AS lower FROM d3 JOIN es USING (src) GROUP BY id")
register("hitting_mid", lambda spark, d: once(spark, ("hit", d), lambda: exact.cut(exact.hitting_bounds(graph_of(spark, d, V)))).select("id", "mid"), f"{_HIT} (max(greatest(d, e - d)) + min(e + d)) / 2 AS mid FROM d3 JOIN es USING (src) GROUP BY id")
register(
    "counter_fm",
    lambda spark, d: counters.counter_ecc(graph_of(spark, d, V)),
    f"""WITH RECURSIVE {sql.exact(V)}, hash AS (SELECT id AS src, j, ('0x' || substr(md5(j || ':' || label), 1, 8))::BIGINT AS h FROM nodes, range(4) r(j)),
    bits AS (SELECT src, j, CASE WHEN h = 0 THEN 31 ELSE least(31, round(log2(h & -h))::INT) END AS b FROM hash)
    SELECT id, max(first) AS est FROM (SELECT id, j, b, min(d) AS first FROM full_d JOIN bits USING (src) GROUP BY id, j, b) GROUP BY id""",
)
register("counter_hll", lambda spark, d: counters.counter_ecc(graph_of(spark, d, V), "hll"))
register("counter_effective", lambda spark, d: counters.counter_ecc(graph_of(spark, d, V), quantile=0.9))

register("signatures", lambda spark, d: cover.signatures(reach_of(spark, d)).select("id", F.bit_count(F.get("sig", F.lit(0))).alias("n")), f"{_S}, {sql.signatures()} SELECT id, bit_count(m)::INT AS n FROM sig")
register("signature_groups", lambda spark, d: cover.signature_groups(cover.signatures(reach_of(spark, d))).select(F.get("ids", F.lit(0)).alias("id"), "nodes"), f"{_S}, {sql.signatures()} SELECT id, n AS nodes FROM pat")


def _picks(spark, d):
    r = reach_of(spark, d)
    rows = [(i, p, g) for i, (p, g) in enumerate(cover.greedy(cover.signature_groups(cover.signatures(r)), r.words), 1)]
    return spark.createDataFrame(rows, "pick_no int, src long, gain int")


register("greedy_cover_pick", _picks, f"{_C} SELECT pick_no, src, gain FROM picks")
_INC = "inc AS (SELECT DISTINCT l_partkey AS elem, l_suppkey AS set_id FROM lineitem WHERE l_shipdate < TIMESTAMP '1995-04-01')"


# The whole of lineitem; the queries whose SQL cuts at a ship date keep that cut, and have a twin named _all.
_INC_ALL = "inc AS (SELECT DISTINCT l_partkey AS elem, l_suppkey AS set_id FROM lineitem)"


def _incidence(spark, d, before=None):
    items = table(spark, d, "lineitem")
    if before is not None:
        items = items.where(F.col("l_shipdate") < F.lit(before).cast("timestamp"))
    return items.select(F.col("l_partkey").alias("elem"), F.col("l_suppkey").alias("set_id")).distinct()


_SAMPLE = f"{_INC}, chosen AS (SELECT elem FROM (SELECT DISTINCT elem FROM inc) ORDER BY md5('7:' || elem), elem LIMIT 40), sub AS (SELECT inc.* FROM inc JOIN chosen USING (elem))"
_COVER = """num AS (SELECT elem, row_number() OVER (ORDER BY elem) - 1 AS bit FROM (SELECT DISTINCT elem FROM sub)),
    pat AS (SELECT set_id AS id, bit_or(1::BIGINT << bit::INT) AS m FROM sub JOIN num USING (elem) GROUP BY set_id)"""
for _tail, _before, _of in (("", "1995-04-01", _INC), ("_all", None, _INC_ALL)):
    _sub = _SAMPLE.replace(_INC, _of)
    register(
        f"element_sampling_cover{_tail}",
        lambda spark, d, x=_before: cover.greedy_set_cover(cover.element_sampling(_incidence(spark, d, x), "elem", 40), "elem", "set_id").select("pick_no", "set_id", F.col("gain").cast("int").alias("gain")),
        f"WITH RECURSIVE {_sub}, {_COVER}, {sql.GREEDY} SELECT pick_no, src AS set_id, gain FROM picks",
    )
    register(f"set_sampling_cover{_tail}", lambda spark, d, x=_before: cover.set_sampling(_incidence(spark, d, x), "set_id", 10), f"WITH {_of} SELECT set_id FROM (SELECT DISTINCT set_id FROM inc) ORDER BY md5('7:' || set_id), set_id LIMIT 10")
    register(f"stream_cover_parts{_tail}", lambda spark, d, x=_before: cover.stream_cover(_incidence(spark, d, x), "elem", "set_id", 10, 40), f"""WITH RECURSIVE {_sub}, {_COVER}, {sql.GREEDY} SELECT set_id FROM (SELECT DISTINCT set_id FROM inc ORDER BY md5('7:' || set_id), set_id LIMIT 10) UNION SELECT src FROM picks""")
register("greedy_cover_generic_parts", lambda spark, d: cover.greedy_set_cover(_incidence(spark, d), "elem", "set_id"))
register("parallel_cover_parts", lambda spark, d: cover.parallel_set_cover(_incidence(spark, d), "elem", "set_id"))


def _topk(spark, d):
    r = reach_of(spark, d)
    return certify.topk_cover_report(cover.signatures(r), estimators.top_periphery(first_of(spark, d).est, K), r.words)[0]


register(
    "topk_degeneracy",
    _topk,
    f"""{_S}, {sql.signatures()}, ranked AS (SELECT id, row_number() OVER (ORDER BY est DESC, id) AS pick_no FROM est1),
    run AS (SELECT pick_no, id, coalesce(m, 0) AS m, coalesce(bit_or(coalesce(m, 0)) OVER (ORDER BY pick_no ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS seen FROM ranked LEFT JOIN sig USING (id))
    SELECT pick_no::INT AS pick_no, id, bit_count(m & ~seen)::INT AS new_n FROM run WHERE pick_no <= {K}""",
)
register("eccentric_cover_greedy", lambda spark, d: once(spark, ("kappa", d), lambda: certify.eccentric_cover_greedy(graph_of(spark, d, "cs_q1"))))
register("eccentric_cover_certified", lambda spark, d: certified_cover_sizes(spark, graph_of(spark, d, V), truth_of(spark, d, V), [K]), f"""WITH RECURSIVE {sql.exact(V)}, {sql.draws(K)}, {sql.dist('d1', 'draws')}, est1 AS (SELECT id, max(d) AS est FROM d1 GROUP BY id), {sql.top(str(K))}, {sql.second('top_src')}
    SELECT {K} AS k, (SELECT count(*) FROM est2 JOIN ecc USING (id) WHERE est <> e) + (SELECT count(*) FROM (SELECT src FROM draws UNION SELECT src FROM top_src)) AS certified""")


def _uncovered(spark, d):
    g = graph_of(spark, d, V)
    share = cover.uncovered(once(spark, ("pairs", d), lambda: estimators.cut(certify.realised_pairs(g))).withColumnRenamed("set_id", "id"), _phi(spark, d).second, g)
    return spark.createDataFrame([(round(share, 6),)], "share double")


_TR = f"{sql.exact(V)}, {sql.draws(K)}, {sql.dist('d1', 'draws')}, est1 AS (SELECT id, max(d) AS est FROM d1 GROUP BY id)"
register(
    "uncovered_ratio",
    _uncovered,
    f"""WITH RECURSIVE {_TR}, {sql.signatures()}, {sql.GREEDY}, met AS (SELECT DISTINCT f.src FROM full_d f JOIN ecc ON ecc.id = f.src JOIN picks ON picks.src = f.id WHERE f.d = ecc.e)
    SELECT round(((SELECT count(*) FROM nodes) - (SELECT count(*) FROM met)) / (SELECT count(*) FROM nodes), 6) AS share""",
)
_VERDICT = "SELECT id, r::INT AS r, est <= r AS accept FROM est, range(1, 10) q(r)"
register("ecc_tester_grid", lambda spark, d: tester.ecc_test_all(estimators.truncated_ecc(graph_of(spark, d, V), K, tau=64).est, 9), f"{_S}, {sql.caps(64)} {_VERDICT}")
register("min_accepted_r", lambda spark, d: tester.min_accepted_r(tester.ecc_test_all(estimators.truncated_ecc(graph_of(spark, d, V), K, tau=64).est, 9)), f"{_S}, {sql.caps(64)} SELECT id, min(r)::INT AS r FROM ({_VERDICT}) WHERE accept GROUP BY id")


def _direct(spark, d):
    g = graph_of(spark, d, V)
    drawn = sample.draw_ids(g.n, K, 7)
    rows = [(v, r, tester.ecc_tester(g, v, r, 0.5, sources=drawn, tau=64).accept) for v in (0, g.n // 2) for r in (2, 4)]
    return spark.createDataFrame(rows, "id long, r int, accept boolean")


register("ecc_tester_direct", _direct, f"{_S}, {sql.caps(64)} SELECT id, r::INT AS r, est <= r AS accept FROM est, (VALUES (2), (4)) q(r) WHERE id = 0 OR id = (SELECT count(*) FROM nodes) // 2")
register(
    "tester_error_profile",
    lambda spark, d: tester.tester_error_profile(graph_of(spark, d, V), 0, 4, 0.5, 0.1, list(range(10)), tau=64),
    f"""WITH RECURSIVE {sql.graph(V)}, draws AS (SELECT seed, ('0x' || substr(md5(seed || ':' || i), 1, 8))::BIGINT % (SELECT count(*) FROM nodes) AS src FROM range(10) s(seed), range({sample.sample_size_tester(0.5, 0.1)}) r(i)),
    {sql.dist('d1', 'draws')}, ball AS (SELECT src, count(*) FILTER (d <= 3) AS n, min(d) FILTER (id = 0) AS away FROM d1 GROUP BY src)
    SELECT seed::INT AS seed, bool_and(n >= 64 OR away <= 4) AS accept FROM draws JOIN ball USING (src) GROUP BY seed""",
)


def _sketch(spark, d):
    from ..plans.runtime import cut, shared_dir

    g = graph_of(spark, d, V)
    named = shared_dir(spark)
    return cut(sketch.sketch_est(sketch.build_sketch(g, K, 64, f"{named}/sketch-{spark.sparkContext.applicationId}-{g.n}")))


register("sketch_est", _sketch, f"{_S}, {sql.caps(64)} SELECT id, est FROM est")
register("far_counts", lambda spark, d: tester.far_counts(graph_of(spark, d, V), [0, 5, 17], 4), f"WITH RECURSIVE {sql.graph(V)}, three AS (SELECT id AS src FROM nodes WHERE id IN (0, 5, 17)), {sql.dist('d1', 'three')} SELECT src AS id, (SELECT count(*) FROM nodes) - count(*) FILTER (d <= 4) AS far_n, round(((SELECT count(*) FROM nodes) - count(*) FILTER (d <= 4)) / (SELECT count(*) FROM nodes), 6) AS share FROM d1 GROUP BY src")
register(
    "closeness_violations",
    lambda spark, d: tester.closeness_violations(bfs.distances(reach_of(spark, d)), estimators.truncated_ecc(graph_of(spark, d, V), K, tau=16).est, graph_of(spark, d, V).n, 0.05),
    f"{_S}, {sql.caps(16)} SELECT v.src AS id, count(*) AS far_n FROM d1 v JOIN est ON est.id = v.src WHERE v.d > est.est GROUP BY v.src HAVING count(*) > 0.05 * (SELECT count(*) FROM nodes)",
)

for _name, _est, _with in (
    ("sampled", lambda s, d: first_of(s, d).est, "est1"),
    ("cover", lambda s, d: _phi(s, d).est, "est2"),
):
    _tail = "" if _name == "sampled" else f", {sql.signatures()}, {sql.GREEDY}, {sql.second('picks')}"
    register(f"accuracy_{_name}", lambda spark, d, f=_est: metrics.accuracy(f(spark, d), truth_of(spark, d, V)), f"WITH RECURSIVE {_TR}{_tail} {sql.accuracy(_with)}")
register("approx_ok_by_delta", lambda spark, d: metrics.approx_ok_ratio(first_of(spark, d).est, truth_of(spark, d, V), 0.25), f"WITH RECURSIVE {_TR} SELECT round(count(*) FILTER (e <= 1.25 * est + 1e-9 AND est <= e) / count(*), 6) AS ok FROM est1 JOIN ecc USING (id)")
register("constant_factor_range", lambda spark, d: metrics.constant_factor_range(first_of(spark, d).est, truth_of(spark, d, V)), f"WITH RECURSIVE {_TR} SELECT round(min(est / e), 6) AS least, round(max(est / e), 6) AS greatest FROM est1 JOIN ecc USING (id)")
register("edge_traversals", lambda spark, d: spark.createDataFrame([(first_of(spark, d).edge_traversals(),)], "arcs long"), f"{_S} SELECT count(*) AS arcs FROM d1 JOIN arcs ON arcs.s = d1.id")


def _comp_of(spark, d, view):
    return once(spark, ("comp", d, view), lambda: estimators.cut(graph.components(graph_of(spark, d, view))))


_EACH_DRAW = f"draws AS (SELECT id AS src FROM (SELECT id, row_number() OVER (PARTITION BY comp ORDER BY md5('7:' || label), label) AS rn FROM comp JOIN nodes USING (id)) WHERE rn <= 2), {sql.dist('d1', 'draws')}, est1 AS (SELECT id, max(d) AS est FROM d1 GROUP BY id)"
for _view in ("conv", "op_95"):
    register(f"sampled_each_{_view}", lambda spark, d, v=_view: estimators.sampled_each(graph_of(spark, d, v), _comp_of(spark, d, v), 2), f"WITH RECURSIVE {sql.graph(_view)}, {COMP}, {_EACH_DRAW} SELECT id, est FROM est1")
register(
    "two_phase_each_conv",
    lambda spark, d: estimators.two_phase_each(graph_of(spark, d, "conv"), _comp_of(spark, d, "conv"), 2),
    f"WITH RECURSIVE {sql.graph('conv')}, {COMP}, {_EACH_DRAW}, top_src AS (SELECT id AS src FROM (SELECT id, row_number() OVER (PARTITION BY comp ORDER BY est DESC, id) AS rn FROM est1 JOIN comp USING (id)) WHERE rn <= 2), {sql.second('top_src')} SELECT id, est FROM est2",
)
KS = [2**i for i in range(11)]
TAUS = [4, 16, 64, 256, 1024]


def _runs(spark, d, view=V):
    """k = 1, 2, 4, ... 1024 by prefixes of one draw."""
    return once(spark, ("runs", d, view), lambda: records(spark, second_phase_sweep(graph_of(spark, d, view), truth_of(spark, d, view), KS, name=view)))


def _table(spark, d):
    """k of 16 and 64 on two graphs, with the least cover size that the runs certify for each graph."""
    views = (V, "cs_q1")
    runs = _runs(spark, d, views[0]).union(_runs(spark, d, views[1]))
    sizes = spark.createDataFrame([(v, graph_of(spark, d, v).n) for v in views], "graph string, n long")
    return cover_table(runs.where("k in (16, 64)")).join(F.broadcast(kappa_bounds(runs, sizes)), "graph")


register("runs_second_phase", lambda spark, d: _runs(spark, d).drop("wall_ms"))
register("table_cover_runs", _table)
register("runs_truncated", lambda spark, d: once(spark, ("truns", d), lambda: records(spark, [r for v in ("skew_1024", "user_hour") for r in truncated_sweep(graph_of(spark, d, v), truth_of(spark, d, v), KS, TAUS, name=v)])).drop("wall_ms"))
register("best_at_budget", lambda spark, d: best_at_budget(QUERIES["runs_truncated"](spark, d)))


def _named(rows, **columns):
    return rows.select(*[F.lit(v).alias(k) for k, v in columns.items()], *rows.columns)


def _union(parts):
    out = parts[0]
    for p in parts[1:]:
        out = out.unionByName(p)
    return out


def _true(view):
    return f"{sql.exact(view)}, {sql.draws(K)}, {sql.dist('d1', 'draws')}, est1 AS (SELECT id, max(d) AS est FROM d1 GROUP BY id)"


GRAPHS = ("sp_q1", "cs_q1", "user_hour")
_ARES = " UNION ALL ".join(f"(WITH RECURSIVE {_true(v)} {sql.accuracy('est1')})" for v in GRAPHS)
register("median_are", lambda spark, d: metrics.median_are(_union([_named(metrics.accuracy(first_of(spark, d, v).est, truth_of(spark, d, v)), method="sampled") for v in GRAPHS])), f"SELECT 'sampled' AS method, round(median(are), 6) AS median_are FROM ({_ARES})")


def _by_method(spark, d):
    g = graph_of(spark, d, V)
    runs = {"sampled": lambda: first_of(spark, d).est, "two_phase": lambda: estimators.two_phase_ecc(g, K, first=first_of(spark, d)).est, "cover": lambda: _phi(spark, d).est}
    return once(spark, ("by_method", d), lambda: estimators.cut(_union([_named(metrics.accuracy(run(), truth_of(spark, d, V)), method=m) for m, run in runs.items()])))


_METHODS = f"""WITH RECURSIVE {_TR}, {sql.top(str(K))}, {sql.second('top_src', 'est_top')}, {sql.signatures()}, {sql.GREEDY}, {sql.second('picks', 'est_cov')}, acc AS (
    SELECT 'sampled' AS method, * FROM ({sql.accuracy('est1')}) UNION ALL SELECT 'two_phase', * FROM ({sql.accuracy('est_top')}) UNION ALL SELECT 'cover', * FROM ({sql.accuracy('est_cov')}))"""
register("are_by_method", lambda spark, d: _by_method(spark, d).select("method", "are"), f"{_METHODS} SELECT method, are FROM acc")
register("correct_ratio_by_method", lambda spark, d: _by_method(spark, d).select("method", "cr"), f"{_METHODS} SELECT method, cr FROM acc")
register(
    "bfs_calls_by_method",
    lambda spark, d: spark.createDataFrame([("sampled", K), ("two_phase", 2 * K), ("two_phase_phi", K + len(_phi(spark, d).second)), ("cover", _phi(spark, d).bfs_calls), ("cover_full", 2 * K)], "method string, calls long"),
    f"{_C}, phi AS (SELECT count(*) AS n FROM picks) SELECT 'sampled' AS method, {K} AS calls UNION ALL SELECT 'two_phase', {2 * K} UNION ALL SELECT 'two_phase_phi', {K} + n FROM phi UNION ALL SELECT 'cover', {K} + n FROM phi UNION ALL SELECT 'cover_full', {2 * K}",
)


def _arcs_by_k(spark, d):
    g = graph_of(spark, d, V)
    drawn = sample.draw_ids(g.n, K, 7)
    reach, number = reach_of(spark, d), {src: s for s, src in enumerate(dict.fromkeys(drawn))}
    sums = [F.sum(F.col("deg") * F.bit_count(F.col("mask").bitwiseAND(F.lit(sum(1 << number[s] for s in set(drawn[:k])))))).alias(str(k)) for k in (1, 2, 4, 8, 16)]
    one = reach.rows.join(g.nodes.select("id", "deg"), "id").agg(*sums)
    return one.select(F.explode(F.create_map(*[x for k in (1, 2, 4, 8, 16) for x in (F.lit(k), F.col(str(k)))])).alias("k", "arcs"))


register("edge_traversals_by_k", _arcs_by_k, f"{_S}, least_k AS (SELECT src, min(draw) AS since FROM draws GROUP BY src) SELECT k::INT AS k, count(*) AS arcs FROM (VALUES (1), (2), (4), (8), (16)) q(k) JOIN least_k ON since < k JOIN d1 USING (src) JOIN arcs ON arcs.s = d1.id GROUP BY k")
register(
    "table_truncated_runs",
    lambda spark, d: _union([_named(metrics.accuracy(estimators.truncated_ecc(graph_of(spark, d, V), K, tau=t).est, truth_of(spark, d, V)), tau=t) for t in (4, 64, 256)]),
    " UNION ALL ".join(f"(WITH RECURSIVE {_TR}, {sql.caps(t)} SELECT {t} AS tau, * FROM ({sql.accuracy('est')}))" for t in (4, 64, 256)),
)
_DELTAS = (0.0, 0.1, 0.25, 0.5)


def _by_delta(spark, d):
    runs = {x: estimators.cover_ecc(graph_of(spark, d, V), K, delta=x, first=first_of(spark, d)) for x in _DELTAS}
    return _union([_named(metrics.approx_ok_ratio(r.est, truth_of(spark, d, V), x), delta=x, phi=len(r.second)) for x, r in runs.items()])


register(
    "cover_by_delta",
    _by_delta,
    " UNION ALL ".join(
        f"(WITH RECURSIVE {_TR}, {sql.signatures(x)}, {sql.GREEDY}, {sql.second('picks')} SELECT {x}::DOUBLE AS delta, (SELECT count(*) FROM picks)::INT AS phi, round(count(*) FILTER (e <= {1 + x} * est + 1e-9 AND est <= e) / count(*), 6) AS ok FROM est2 JOIN ecc USING (id))"
        for x in _DELTAS
    ),
)
# Testers: the direct one accepts where the estimate from the same sources is at most r.
_ETA_K = sample.sample_size_tester(0.5, 1 / 3)
_TAU = sample.ball_cutoff(0.5)[1]
_ALL_DRAWS = f"draws AS (SELECT i AS draw, ('0x' || substr(md5('7:' || i), 1, 8))::BIGINT % n AS src FROM (SELECT count(*) AS n FROM nodes), unnest(range(ceil(6 * ln(n) / 0.5)::BIGINT)) r(i))"
_ONE = f"(WITH RECURSIVE {sql.sampled(V, _ETA_K)}, {sql.caps(_TAU)} SELECT"
_EACH = f"(WITH RECURSIVE {sql.graph(V)}, {_ALL_DRAWS}, {sql.dist('d1', 'draws')}, {sql.caps(_TAU)} SELECT"
_RS = "(VALUES (2), (4), (8)) q(r)"


def _verdicts(test):
    def run(spark, d):
        g = graph_of(spark, d, V)
        return spark.createDataFrame([(mode, r, test(g, r, 0.5, mode=mode)) for mode in ("single", "all") for r in (2, 4, 8)], "mode string, r int, accept boolean")

    return run


register("diameter_tester", _verdicts(tester.diameter_tester), f"{_ONE} 'single' AS mode, r::INT AS r, est <= r AS accept FROM est, {_RS} WHERE id = 0) UNION ALL {_EACH} 'all' AS mode, r::INT AS r, max(est) <= r AS accept FROM est, {_RS} GROUP BY r)")
register("radius_tester", _verdicts(tester.radius_tester), f"{_ONE} 'single' AS mode, r::INT AS r, est <= 2 * r AS accept FROM est, {_RS} WHERE id = 0) UNION ALL {_EACH} 'all' AS mode, r::INT AS r, min(est) <= r AS accept FROM est, {_RS} GROUP BY r)")
register(
    "diameter_tester_balls",
    lambda spark, d: spark.createDataFrame([(r, tester.diameter_tester_balls(graph_of(spark, d, V), r, 0.25)) for r in (1, 2, 8)], "r int, accept boolean"),
    f"WITH RECURSIVE {sql.sampled(V, 9)} SELECT r::INT AS r, bool_and(n >= least(4, (SELECT count(*) FROM nodes))) AS accept FROM (SELECT r, src, count(*) FILTER (d <= r) AS n FROM d1, (VALUES (1), (2), (8)) q(r) GROUP BY r, src) GROUP BY r",
)
register("compare_all_methods", lambda spark, d: compare_all(spark, graph_of(spark, d, "page_link", largest=True), truth_of(spark, d, "page_link", largest=True), 4, name="page_link").drop("wall_ms"))
