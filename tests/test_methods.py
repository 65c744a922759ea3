"""Testers, certificates, baselines, planner and data paths."""

import math

import pytest

from eccspark.experiments import RUN, best_at_budget, second_phase_runs, truncated_runs
from eccspark.functions import metrics
from eccspark.operators import bfs, certify, counters, estimators, exact, graph, sample, sketch, tester
from eccspark.plans import planner
from eccspark.sources import synth


@pytest.fixture(scope="module")
def path(spark):
    return graph.build(synth.family(spark, "path", 16))


def test_sizes_follow_the_bounds():
    assert sample.ball_cutoff(0.5) == (32, pytest.approx(32 * math.log(32)))
    assert sample.sample_size_sampled(0.1, 1000) == math.ceil(30 * math.log(1000))
    assert sample.sample_size_truncated(0.1, 1000) == math.ceil(60 * math.log(1000))
    assert sample.sample_size_tester(0.1, 1 / 3) == math.ceil(20 * math.log(3))
    k = sample.sample_size_cover(0.1, 4, 1000)
    assert k == pytest.approx(3 * math.log(k) * 4 * math.log(1000) / 0.1, rel=0.01)
    assert sample.draw_ids(1 << 40, 4, 7)[3] == 372119001


def test_tester_agrees_with_estimates(path):
    drawn = sample.draw_ids(path.n, 6, 7)
    est = {r["id"]: r["est"] for r in estimators.truncated_ecc(path, 6, tau=5).est.collect()}
    for v in (0, 7, 15):
        for r in (1, 2, 4):
            assert tester.ecc_tester(path, v, r, 0.5, sources=drawn, tau=5).accept == (est[v] <= r), (v, r)
            assert (not tester.rejecting(path, v, r, list(dict.fromkeys(drawn)), 5)) == (est[v] <= r)


def test_true_claims_are_accepted(path):
    assert tester.ecc_tester(path, 0, 15, 0.5).accept
    assert tester.diameter_tester(path, 15, 0.5) and tester.radius_tester(path, 8, 0.5, mode="single")
    assert tester.diameter_tester_balls(path, 15, 0.5)


def test_sketch_gives_the_estimate(path, tmp_path):
    sk = sketch.build_sketch(path, 6, 5, str(tmp_path))
    want = {r["id"]: r["est"] for r in estimators.truncated_ecc(path, 6, tau=5).est.collect()}
    assert {r["id"]: r["est"] for r in sketch.sketch_est(sk).collect()} == want
    assert sketch.sketch_accepts(sk, 0, want[0]) and not sketch.sketch_accepts(sk, 0, want[0] - 1)


def test_repair_reaches(path, spark):
    extra = tester.repair_edges(path, 0, 3, 0.5)
    names = {r["id"]: r["label"] for r in path.nodes.collect()}
    rows = [(names[r["src"]], names[r["dst"]]) for r in [*path.edges.collect(), *extra.collect()]]
    fixed = graph.build(spark.createDataFrame(rows, "src_label string, dst_label string"))
    assert bfs.bfs_bits(fixed, [0]).levels <= 3


def test_known_covers(spark):
    for kind, n, size in (("path", 7, 2), ("star", 6, 2), ("clique", 5, 2), ("cycle", 6, 6), ("cycle", 7, 4)):
        assert certify.eccentric_cover_exact(graph.build(synth.family(spark, kind, n))) == size


def test_measures_and_counters(path):
    ecc = exact.exact_all_bfs(path)
    assert exact.extremes(ecc).first().asDict() == {"diameter": 15, "radius": 8, "mean_e": 11.5, "periphery_n": 2, "center_n": 2}
    assert metrics.accuracy(exact.single_source_ecc(path, 0), ecc).first()["cr"] == 0.125
    low, high = metrics.constant_factor_range(exact.single_source_ecc(path, 7), ecc).first()
    assert 0.5 <= low and high <= 2
    est = {r["id"]: r["est"] for r in counters.counter_ecc(path).collect()}
    assert all(est[r["id"]] <= r["e"] for r in ecc.collect())
    full = estimators.sampled_ecc(path, 3)
    assert full.edge_traversals() == len(set(full.sources)) * 2 * path.m


def test_runs_have_the_reported_shape(spark):
    g = graph.build(synth.skew(spark, 400))
    ecc = exact.exact_all_bfs(g)
    runs = {r[1]: r for r in second_phase_runs(g, ecc, [16], name="skew")}
    assert runs["cover_full"][7] <= runs["two_phase"][7] + 0.02 and runs["cover"][7] <= runs["two_phase_phi"][7] + 0.02
    assert runs["two_phase"][7] <= runs["sampled"][7]
    some = spark.createDataFrame(truncated_runs(g, ecc, [4], [8], name="skew"), RUN)
    assert some.where("method = 'truncated'").first()["edge_traversals"] < some.where("method = 'sampled'").first()["edge_traversals"]
    assert best_at_budget(some).count() >= 1


def test_planner():
    assert planner.choose(10**6, 10**7, 64)["layout"] == "bits"
    assert planner.work_model("sampled", 100, 1000, k=3) == 3000
    assert planner.work_model("cover", 100, 1000, k=3) < planner.work_model("exact", 100, 1000)
    assert planner.depth_model("cover", 100, 4, 6) > planner.depth_model("sampled", 100, 4, 6)


def test_plans(spark):
    from eccspark.sources.views import VIEWS

    plan = VIEWS["sp_q1"](spark, "/root/testdata/sf0.001")._jdf.queryExecution().toString()
    assert "PushedFilters: [IsNotNull(l_shipdate), LessThan(l_shipdate" in plan
    assert "ReadSchema: struct<l_partkey:bigint,l_suppkey:bigint,l_shipdate" in plan
    top = exact.exact_all_bfs(graph.build(synth.family(spark, "path", 4))).orderBy("e").limit(2)
    assert "TakeOrderedAndProject" in top._jdf.queryExecution().toString()
