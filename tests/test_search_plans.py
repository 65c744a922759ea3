"""Searches that others stand for, in plain Python and through Spark."""

import random
from collections import deque

import numpy as np
import pyarrow as pa
import pytest

from eccspark.operators import bfs, exact, graph


def brute(adj):
    def depth(s):
        d, todo = {s: 0}, deque([s])
        while todo:
            x = todo.popleft()
            for y in adj[x]:
                if y not in d:
                    d[y] = d[x] + 1
                    todo.append(y)
        return max(d.values())

    return {v: depth(v) for v in adj}


def neighbours(edges):
    adj = {}
    for a, b in edges:
        adj.setdefault(a, set()).add(b)
        adj.setdefault(b, set()).add(a)
    return adj


def grown(rng, n, back, more):
    edges = {(rng.randrange(max(0, v - back), v), v) for v in range(1, n)}
    return edges | {tuple(sorted(rng.sample(range(n), 2))) for _ in range(more)}


def test_searches_that_others_stand_for():
    rng = random.Random(3)
    for back, more in [(1, 0), (2, 0), (30, 0), (30, 4), (30, 20)] * 12:
        adj = neighbours(grown(rng, rng.randrange(2, 20), back, more))
        src, dst = np.array([(a, b) for a in adj for b in adj[a]]).T * 7 + 3
        got = exact.component_ecc(pa.table({"src": src, "dst": dst}))
        assert dict(zip(got["id"].to_pylist(), got["e"].to_pylist(), strict=True)) == {v * 7 + 3: e for v, e in brute(adj).items()}


def test_a_leaf_stands_for_its_hub_and_the_neighbours():
    # A ring of hubs, each with two leaves and a node in between: a leaf a hub is searched from, not all 24 nodes.
    edges = [(h, (h + 1) % 6) for h in range(6)] + [(h, 6 + 2 * h + i) for h in range(6) for i in (0, 1)] + [(h, 18 + h) for h in range(6)] + [((h + 1) % 6, 18 + h) for h in range(6)]
    adj = neighbours(edges)
    src, dst = np.array([(a, b) for a in adj for b in adj[a]]).T
    nodes, to, first = exact._places(src, dst)
    assert len(exact._search_plan(to, first)[3]) == 6 and len(nodes) == 24


@pytest.mark.parametrize("ways", ["one", "some"])
def test_blocks_of_a_component_equal_brute_force(spark, monkeypatch, ways):
    rng = random.Random(5)
    edges = grown(rng, 200, 60, 160) | {(a + 300, b + 300) for a, b in grown(rng, 40, 9, 3)}
    if ways == "some":
        monkeypatch.setattr(exact, "BLOCK_WORK", 1)
        monkeypatch.setattr(exact, "PACKED_BLOCK", 8)
    monkeypatch.setattr(exact, "bfs_bits", None)
    g = graph.build(spark.createDataFrame([(f"n{a:03}", f"n{b:03}") for a, b in edges], "src_label string, dst_label string"))
    label = {r["id"]: r["label"] for r in g.nodes.collect()}
    want = {f"n{v:03}": e for v, e in brute(neighbours(edges)).items()}
    assert {label[r["id"]]: r["e"] for r in exact.exact_all_bfs(g).collect()} == want


def test_components_in_one_task_equal_those_in_rounds(spark):
    rng = random.Random(6)
    edges = [(f"{c}{a}", f"{c}{b}") for c in "abc" for a, b in grown(rng, 40, 3, 1)]
    g = graph.build(spark.createDataFrame(edges, "src_label string, dst_label string"))
    one, rounds = (sorted(map(tuple, graph.components(g, n).collect())) for n in (1000, 0))
    assert one == rounds and len(one) == g.n and len({c for _, c in one}) == 3


def test_searches_in_tasks_equal_those_by_joins(spark, monkeypatch):
    rng = random.Random(9)
    edges = [(f"{c}{a:02}", f"{c}{b:02}") for c in "abc" for a, b in grown(rng, 50, 9, 9)]
    g = graph.build(spark.createDataFrame(edges, "src_label string, dst_label string"))
    sources = [*range(0, 100, 1), 7, 7]  # two words, a source three times, none in the last component
    step, steps = bfs._step, []
    monkeypatch.setattr(bfs, "_step", lambda *a: steps.append(1) or step(*a))
    inside = bfs.bfs_bits(g, sources)
    assert not steps
    monkeypatch.setattr(bfs, "TASK_ARCS", 0)
    joins = bfs.bfs_bits(g, sources)
    assert steps and inside.levels == joins.levels and inside.words == joins.words == 2
    assert sorted(map(tuple, inside.rows.collect())) == sorted(map(tuple, joins.rows.collect()))
