"""Traversals, covers and estimators against plain Python on small graphs."""

import random
from collections import deque

import pytest

from eccspark.operators import bfs, certify, cover, estimators, exact, graph, sample
from eccspark.sources import synth


def plain_distances(edges, nodes):
    near = {v: set() for v in nodes}
    for a, b in edges:
        near[a].add(b)
        near[b].add(a)
    out = {}
    for s in nodes:
        d, todo = {s: 0}, deque([s])
        while todo:
            u = todo.popleft()
            for v in near[u]:
                if v not in d:
                    d[v] = d[u] + 1
                    todo.append(v)
        out[s] = d
    return out


@pytest.fixture(scope="module")
def broom(spark):
    return graph.build(synth.family(spark, "broom", 6))


@pytest.fixture(scope="module")
def rand(spark):
    rng = random.Random(5)
    edges = {(rng.randrange(i), i) for i in range(1, 60)} | {(rng.randrange(60), rng.randrange(60)) for _ in range(15)}
    rows = [(f"v{a:03d}", f"v{b:03d}") for a, b in edges]
    g = graph.build(spark.createDataFrame(rows, "src_label string, dst_label string"))
    d = plain_distances([(a, b) for a, b in edges if a != b], range(60))
    return g, d


def as_dict(df, key, value):
    return {r[key]: r[value] for r in df.collect()}


def test_broom_worked_example(broom):
    assert (broom.n, broom.m) == (6, 5)
    assert as_dict(exact.exact_all_bfs(broom), "id", "e") == {0: 4, 1: 3, 2: 2, 3: 3, 4: 4, 5: 3}
    first = bfs.bfs_bits(broom, [1])
    sigs = cover.signatures(first)
    assert [r["id"] for r in sigs.collect()] == [4]
    begun = estimators.EccResult(estimators.farthest(first), [1], [], 1, [first], broom)
    assert as_dict(estimators.cover_ecc(broom, 1, first=begun).est, "id", "est") == {0: 4, 1: 3, 2: 2, 3: 2, 4: 3, 5: 3}
    for halt, most in (("finish", 2), ("early", 1)):
        r = bfs.bfs_bits(broom, list(range(6)), tau=2, halt=halt)
        assert max(as_dict(estimators.capped(broom, r), "id", "est").values()) <= most


def test_layouts_agree(rand, spark):
    g, d = rand
    sources = [0, 7, 7, 33, 59]
    rows = {(r["src"], r["id"]): r["d"] for r in bfs.bfs_rows(g, spark.createDataFrame([(s,) for s in sources], "src long")).collect()}
    assert rows == {(s, v): x for s in set(sources) for v, x in d[s].items()}
    bits = {(r["src"], r["id"]): r["d"] for r in bfs.distances(bfs.bfs_bits(g, sources)).collect()}
    assert bits == rows


def test_exact_and_bounds(rand):
    g, d = rand
    truth = {v: max(x.values()) for v, x in d.items()}
    assert as_dict(exact.exact_all_bfs(g, batch=20), "id", "e") == truth
    found, searches = exact.exact_bounds(g)
    assert as_dict(found, "id", "e") == truth and searches <= 60
    for r in exact.hitting_bounds(g).collect():
        assert r["lower"] <= truth[r["id"]] <= r["upper"]


def test_exact_in_tasks(spark, rand, monkeypatch):
    g, d = rand
    parts = graph.build(spark.createDataFrame([("a", "b"), ("b", "c"), ("c", "d"), ("x", "y")] + [(f"p{i:03}", f"p{i + 1:03}") for i in range(150)], "src_label string, dst_label string"))
    joins = as_dict(exact.exact_all_bfs(parts, task_work=12), "id", "e")  # the path of 151 nodes by joins
    monkeypatch.setattr(exact, "bfs_bits", None)  # components that fit a task need no search by joins
    assert as_dict(exact.exact_all_bfs(g), "id", "e") == {v: max(x.values()) for v, x in d.items()}
    path = [max(i, 150 - i) for i in range(151)]
    assert joins == as_dict(exact.exact_all_bfs(parts), "id", "e") == dict(enumerate([3, 2, 2, 3, *path, 1, 1]))


def test_estimators(rand):
    g, d = rand
    truth = {v: max(x.values()) for v, x in d.items()}
    for k in (1, 5, 70):
        drawn = sample.draw_ids(g.n, k, 7)
        first = estimators.sampled_ecc(g, k)
        est = as_dict(first.est, "id", "est")
        assert est == {v: max(d[s][v] for s in drawn) for v in range(60)}
        top = sorted(est, key=lambda v: (-est[v], v))[:k]
        assert as_dict(estimators.two_phase_ecc(g, k, first=first).est, "id", "est") == {v: max(d[s][v] for s in [*drawn, *top]) for v in est}
        for delta in (0.0, 0.3):
            sets = {v: {s for s in drawn if max(d[s].values()) <= (1 + delta) * d[s][v] + 1e-9} for v in est}
            left, picks = set(drawn), []
            while left:
                v = min(est, key=lambda v: (-len(sets[v] & left), v))
                picks.append(v)
                left -= sets[v]
            got = estimators.cover_ecc(g, k, delta=delta, first=first)
            assert got.second == picks
            assert as_dict(got.est, "id", "est") == {v: max(d[s][v] for s in [*drawn, *picks]) for v in est}
        full = estimators.cover_ecc(g, k, fill="full", first=first)
        assert len(set(full.second)) == min(k, 60) and full.bfs_calls == 2 * k if k <= 60 else True
        assert all(x <= truth[v] for v, x in as_dict(full.est, "id", "est").items())


@pytest.mark.parametrize("tau", [1, 2, 6, 25, 100])
@pytest.mark.parametrize("halt", ["finish", "early"])
def test_truncated(rand, tau, halt):
    g, d = rand
    k = 70
    drawn = sample.draw_ids(g.n, k, 7)
    want = {}
    for v in range(60):
        best = 0
        for s in drawn:
            level = next((x for x in range(60) if sum(y <= x for y in d[s].values()) >= tau), None)
            cap = 1 << 30 if level is None else level + (halt == "finish")
            best = max(best, min(d[s][v], cap))
        want[v] = best
    assert as_dict(estimators.truncated_ecc(g, k, tau=tau, halt=halt).est, "id", "est") == want


def test_intersection_forms(rand):
    g, d = rand
    reach = bfs.bfs_bits(g, list(dict.fromkeys(sample.draw_ids(g.n, 9, 7))))
    dist = bfs.distances(reach)
    assert as_dict(estimators.est_by_balls(dist), "id", "est") == as_dict(estimators.sampled_ecc(g, 9).est, "id", "est")
    small = estimators.est_by_small_balls(g, dist, bfs.level_profile(dist), 10)
    assert as_dict(small, "id", "est") == as_dict(estimators.truncated_ecc(g, 9, tau=10).est, "id", "est")


def test_components_and_tiny(spark):
    rows = [("a", "b"), ("b", "c"), ("x", "y"), ("x", "y"), ("y", "x"), ("q", "q")]
    g = graph.build(spark.createDataFrame(rows, "src_label string, dst_label string"))
    assert (g.n, g.m) == (5, 3)
    assert as_dict(graph.components(g), "id", "comp") == {0: 0, 1: 0, 2: 0, 3: 3, 4: 3}
    big = graph.largest_component(g)
    assert (big.n, big.m) == (3, 2)
    empty = graph.build(spark.createDataFrame([], "src_label string, dst_label string"))
    assert empty.n == 0 and exact.exact_all_bfs(empty).count() == 0


def test_components_of_a_long_path_keep_small_estimates(spark):
    """A planner's estimate that grows with every round fills the driver."""
    order = list(range(400))
    random.Random(3).shuffle(order)
    edges = [(f"v{a:03d}", f"v{b:03d}") for a, b in zip(order[:300], order[1:300])] + [(f"v{a:03d}", f"v{b:03d}") for a, b in zip(order[300:], order[301:])]
    g = graph.build(spark.createDataFrame(edges, "src_label string, dst_label string"))
    comp = graph.components(g)
    assert int(str(comp._jdf.queryExecution().optimizedPlan().stats().sizeInBytes())) < 1 << 40
    parts = [order[:300], order[300:]]
    assert {r["id"]: r["comp"] for r in comp.collect()} == {i: min(p) for p in parts for i in p}
    empty = graph.build(spark.createDataFrame([], "src_label string, dst_label string"))
    assert graph.components(empty).collect() == []


def test_greedy_ways_agree(rand, spark):
    g, _ = rand
    sigs = cover.signatures(estimators.sampled_ecc(g, 30).reaches[0])
    groups = cover.signature_groups(sigs)
    assert cover.greedy(groups, 1) == cover.greedy(groups, 1, driver_words=0)
    inc = spark.createDataFrame([(1, 10), (2, 10), (3, 10), (3, 11), (4, 11), (4, 12), (5, 12)], "e long, s long")
    picks = cover.greedy_set_cover(inc, "e", "s").collect()
    assert [(r["set_id"], r["gain"]) for r in picks] == [(10, 3), (12, 2)]
    some = {r["set_id"] for r in cover.parallel_set_cover(inc, "e", "s").collect()}
    assert {e for e, s in [(1, 10), (2, 10), (3, 10), (3, 11), (4, 11), (4, 12), (5, 12)] if s in some} == {1, 2, 3, 4, 5}


def test_arcs_of_a_hub_lie_in_many_partitions(spark):
    from pyspark.sql import functions as F

    name = "spark.sql.adaptive.coalescePartitions.enabled"
    spark.conf.set(name, "false")
    try:
        g = graph.build(spark.createDataFrame([("hub", f"leaf{i}") for i in range(300)], "src_label string, dst_label string"))
    finally:
        spark.conf.unset(name)
    hub = g.nodes.where("label = 'hub'").first()
    parts = g.arcs.where(F.col("src") == hub["id"]).groupBy(F.spark_partition_id()).count().collect()
    assert hub["deg"] == 300 and sum(r["count"] for r in parts) == 300 and max(r["count"] for r in parts) < 200


def test_bounds_and_covers_within_tasks_equal_those_by_joins(spark, monkeypatch):
    rng = random.Random(8)
    pairs = [(f"{c}{rng.randrange(n):02}", f"{c}{rng.randrange(n):02}") for c, n in (("a", 12), ("b", 9)) for _ in range(2 * n)] + [("x", "y")]
    g = graph.build(spark.createDataFrame(pairs, "src_label string, dst_label string"))
    truth = sorted(map(tuple, exact.exact_all_bfs(g).select("id", "e").collect()))
    monkeypatch.setattr(exact, "TASK_ROUNDS", 1)
    for arcs in (10**6, 30):
        found, searches = exact.exact_bounds(g, batch=4, task_arcs=arcs)
        assert sorted(map(tuple, found.select("id", "e").collect())) == truth and searches <= g.n
    ends = [sorted(map(tuple, exact.hitting_bounds(g, task_arcs=a).collect())) for a in (10**6, 30)]
    assert ends[0] == ends[1] and len(ends[0]) > 0
    want = sorted(map(tuple, cover.greedy_set_cover(certify.realised_pairs(g, 0.5), "elem", "set_id").collect()))
    for words in (10**6, 10):
        assert sorted(map(tuple, certify.eccentric_cover_greedy(g, 0.5, task_words=words).collect())) == want


def test_bounds_within_tasks_run_no_join_a_level(spark, monkeypatch):
    g = graph.build(spark.createDataFrame([(f"n{i}", f"n{i + 1}") for i in range(6)], "src_label string, dst_label string"))
    monkeypatch.setattr(exact, "bfs_bits", None)
    monkeypatch.setattr(certify, "bfs_bits", None)
    assert sorted(r["e"] for r in exact.exact_bounds(g)[0].collect()) == sorted(max(i, 6 - i) for i in range(7))
    assert certify.eccentric_cover_greedy(g).count() == 2
