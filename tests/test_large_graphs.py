"""What large components take: one node of each set of twins, and one search for all cutoffs."""

import math

import pytest

from eccspark import experiments
from eccspark.operators import bfs, exact, graph
from eccspark.sources import synth

#: Leaves of two hubs, twins in the middle, a triangle (whose nodes are no twins) and a star of its own.
EDGES = [*[("h0", f"a{i}") for i in range(5)], *[("h1", f"b{i}") for i in range(3)], *[(h, f"m{i}") for h in ("h0", "h1") for i in range(4)], ("h1", "t0"), ("t0", "t1"), ("t1", "h1"), *[("x", f"y{i}") for i in range(4)]]


@pytest.fixture(scope="module")
def hubs(spark):
    return graph.build(spark.createDataFrame(EDGES, "src_label string, dst_label string"))


def test_twins_are_searched_once(hubs, monkeypatch):
    label = {r["id"]: r["label"] for r in hubs.nodes.collect()}
    sets = {}
    for r in exact.twins(hubs.arcs).collect():
        sets.setdefault(r["twin"], set()).add(label[r["id"]])
    assert sorted(map(len, sets.values())) == [1, 1, 1, 1, 1, 3, 4, 4, 5] and {f"m{i}" for i in range(4)} in sets.values()
    want = {r["id"]: r["e"] for r in exact.exact_all_bfs(hubs).collect()}
    searched = []
    plain = exact.bfs_bits
    monkeypatch.setattr(exact, "bfs_bits", lambda g, sources, **more: searched.extend(sources) or plain(g, sources, **more))
    # Too large for a task as it is and after the reduction: nine searches instead of 21.
    assert {r["id"]: r["e"] for r in exact.exact_all_bfs(hubs, task_work=0).collect()} == want
    assert len(searched) == len(sets) == 9 and hubs.n == 21
    assert {want[i] for i, x in label.items() if x[0] == "y"} == {2}


def test_one_search_serves_all_cutoffs(spark, monkeypatch):
    g = graph.build(synth.skew(spark, 200))
    sources, cutoffs = [3, 50, 7, 120], [math.inf, 8.0, 30.0]
    single = {x: bfs.bfs_bits(g, sources, tau=x) for x in cutoffs}
    reach = bfs.bfs_bits(g, sources * 3, tau=[x for x in cutoffs for _ in sources])
    assert reach.level_counts == [c for x in cutoffs for c in single[x].level_counts]
    assert reach.caps == {i * 4 + s: c for i, x in enumerate(cutoffs) for s, c in single[x].caps.items()}
    calls = []
    plain = bfs.bfs_bits
    monkeypatch.setattr(bfs, "bfs_bits", lambda *a, **more: calls.append(1) or plain(*a, **more))
    assert len(experiments.truncated_sweep(g, exact.exact_all_bfs(g), [1, 70], [4, 30], name="x")) == 6 and len(calls) == 1
