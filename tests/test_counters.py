"""Sketch counters against sketches kept round by round in plain Python."""

import os

import numpy as np
import pytest

from eccspark.operators import counters, exact, graph
from eccspark.plans.runtime import shared_dir
from eccspark.sources import synth


@pytest.fixture(scope="module")
def two(spark):
    """A skewed component whose sketch goes over to registers, and a path whose sketch keeps hashes whole."""
    path = spark.createDataFrame([(f"p{i}", f"p{i + 1}") for i in range(12)], "src_label string, dst_label string")
    return graph.build(synth.skew(spark, 700).union(path))


def _rounds(g):
    """id: the last round in which a register changes, or any hash arrives in a component of few."""
    comp = {r["id"]: r["comp"] for r in graph.components(g).collect()}
    of = {r["id"]: r["hash"] for r in counters._hashes(g).collect()}
    arcs = [(r["src"], r["dst"]) for r in g.arcs.collect()]
    large = [c for c in set(comp.values()) if len({of[v] for v in comp if comp[v] == c}) > counters.WHOLE]
    number = {h: i for i, h in enumerate(sorted({of[v] for v in comp if comp[v] not in large}))}
    state = np.zeros((g.n, (1 << counters.LG) + len(number)), np.uint8)
    for v, h in of.items():
        if comp[v] in large:
            state[v, h & (1 << counters.LG) - 1] = h >> 26
        else:
            state[v, (1 << counters.LG) + number[h]] = 1
    src, dst = np.array(arcs).T
    last, level = np.zeros(g.n, int), 0
    while True:
        new = state.copy()
        np.maximum.at(new, src, state[dst])
        moved = (new != state).any(axis=1)
        if not moved.any():
            return dict(enumerate(last.tolist())), large
        level += 1
        last[moved], state = level, new


def _bytes(folder):
    folder = folder.removeprefix("file:")
    return sum(os.path.getsize(os.path.join(at, f)) for at, _, files in os.walk(folder) for f in files)


def test_sketches_change_as_in_plain_python(spark, two, monkeypatch):
    want, large = _rounds(two)
    before = _bytes(shared_dir(spark))
    got = counters.counter_ecc(two, "hll")
    # Sketches of all nodes are never kept: a round of them alone has 4 kB a node.
    assert _bytes(shared_dir(spark)) - before < 1500 * two.n
    assert {r["id"]: r["est"] for r in got.collect()} == want and len(large) == 1
    e = {r["id"]: r["e"] for r in exact.exact_all_bfs(two).collect()}
    assert all(want[v] <= e[v] for v in e) and sum(want[v] == e[v] == 12 for v in e) >= 2
    monkeypatch.setattr(counters, "WORDS", 66)
    assert {r["id"]: r["est"] for r in counters.sketch_ecc(two, task_arcs=0).collect()} == want
