"""Sweeps against single runs, per-component estimators, and what is refused."""

import pytest

from eccspark import experiments
from eccspark.functions import metrics
from eccspark.operators import bfs, cover, estimators, exact, graph, tester

PARTS = [(f"a{i}", f"a{i + 1}") for i in range(9)] + [("a3", "b0"), ("b0", "b1"), ("b1", "a7")] + [("x0", "x1"), ("x1", "x2"), ("x1", "x3")]


@pytest.fixture(scope="module")
def whole(spark):
    return graph.build(spark.createDataFrame(PARTS[:12], "src_label string, dst_label string"))


@pytest.fixture(scope="module")
def parts(spark):
    return graph.build(spark.createDataFrame(PARTS, "src_label string, dst_label string"))


def test_sweeps_equal_single_runs(spark, whole):
    ecc = exact.exact_all_bfs(whole)
    order = lambda rows: sorted((x[:-1] for x in rows), key=lambda x: (x[1], x[3], x[4] or 0))
    swept = order(experiments.second_phase_sweep(whole, ecc, [3], name="x"))
    single = order(experiments.second_phase_runs(whole, ecc, [3], name="x"))
    drop_phi = lambda rows: [(*x[:5], *x[6:]) for x in rows]
    assert drop_phi(swept) == drop_phi(single)
    assert order(experiments.truncated_sweep(whole, ecc, [1, 3], [4], name="x")) == order(experiments.truncated_runs(whole, ecc, [1, 3], [4], name="x"))


def test_estimators_by_component(spark, parts):
    comp = graph.components(parts)
    of = {r["id"]: r["comp"] for r in comp.collect()}
    e = {r["id"]: r["e"] for r in exact.exact_all_bfs(parts).collect()}
    one, two = ({r["id"]: r["est"] for r in f(parts, comp, 2).collect()} for f in (estimators.sampled_each, estimators.two_phase_each))
    assert one.keys() == two.keys() == e.keys() == of.keys() and len(set(of.values())) == 2
    assert all(0 <= one[v] <= two[v] <= e[v] for v in e) and all(max(two[v] for v in e if of[v] == c) == max(e[v] for v in e if of[v] == c) for c in set(of.values()))


def test_nodes_without_an_estimate_are_wrong(spark, parts):
    est = estimators.sampled_ecc(parts, 1).est
    assert est.count() == parts.n and 0 < est.where("est is null").count() < parts.n
    got = metrics.accuracy(est, exact.exact_all_bfs(parts)).first()
    assert got["cr"] <= est.where("est is not null").count() / parts.n


def test_searches_that_do_not_end_are_refused(whole, monkeypatch):
    monkeypatch.setattr(bfs, "MAX_LEVEL", 2)
    with pytest.raises(RuntimeError):
        bfs.bfs_bits(whole, [0])
    assert bfs.bfs_bits(whole, [0], max_level=2).levels == 2
    monkeypatch.undo()
    with pytest.raises(RuntimeError):
        exact.exact_bounds(whole, max_rounds=0)


def test_neighbor_queries_stay_below_the_bound(whole):
    got = tester.ecc_tester(whole, 0, 4, 0.5, sources=[3, 5], tau=3)
    deg = {r["id"]: r["deg"] for r in whole.nodes.collect()}
    # Each source sees three nodes after its first level and stops there: it has asked for its own neighbours alone.
    assert got.neighbor_queries == deg[3] + deg[5]


def test_full_rule_in_rounds_equals_the_driver(spark):
    rows = [([1, 4], [0b0111]), ([2], [0b1100]), ([3, 5, 6], [0b1000]), ([7], [0b0001])]
    groups = spark.createDataFrame([(s, i) for i, s in rows], "sig array<long>, ids array<long>")
    for k in (2, 4, 7, 9):
        assert cover.greedy_full(groups, 1, k) == cover.greedy_full(groups, 1, k, driver_words=0)
