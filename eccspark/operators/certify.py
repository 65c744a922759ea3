"""Eccentric covers: exact on tiny graphs, greedy bounds, certificates from runs, and a look at top-k picks."""

from __future__ import annotations

from itertools import accumulate, combinations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.runtime import cut
from . import exact
from .bfs import bfs_bits, distances
from .cover import greedy_set_cover
from .estimators import EccResult
from .graph import Graph

#: Nodes times words of 64 nodes of the largest component whose cover one task finds.
TASK_WORDS = 1 << 24


def realised_pairs(g: Graph, delta: float = 0.0, limit: int = 100_000, nodes: DataFrame | None = None) -> DataFrame:
    """set_id, elem: node set_id realises the eccentricity of elem, within a factor 1 + delta; for all or the given nodes (id).

    Searches from every node, so it refuses more than ``limit`` nodes.
    """
    sources = list(range(g.n)) if nodes is None else [r["id"] for r in nodes.orderBy("id").limit(limit + 1).collect()]
    if len(sources) > limit:
        raise ValueError(f"{len(sources)} nodes are too many to search from each")
    dist = cut(distances(bfs_bits(g, sources)))
    ecc = dist.groupBy(F.col("src").alias("elem")).agg(F.max("d").alias("e"))
    return dist.join(ecc, F.col("src") == F.col("elem")).where(F.col("e") <= F.lit(1 + delta) * F.col("d") + 1e-9).select(F.col("id").alias("set_id"), "elem")


def _task_cover(delta: float):
    """set_id, gain of the greedy cover of one component, from a table of bits: which nodes realise which."""

    def run(table: pa.Table) -> pa.Table:
        nodes, to, first = exact._local(table)
        n = len(nodes)
        sig = np.zeros((n, -(-n // 64)), np.uint64)
        for own in exact._parts(np.arange(n), n):  # parts begin at multiples of 64
            ecc, k = exact._depths(to, first, own), np.arange(len(own))
            words = slice(own[0] // 64, own[0] // 64 + -(-len(own) // 64))
            for level, front in exact._fronts(to, first, own):
                on = k[ecc <= (1 + delta) * level + 1e-9]
                mask = np.zeros(front.shape[1], np.uint64)
                np.bitwise_or.at(mask, on // 64, np.uint64(1) << (on % 64).astype(np.uint64))
                if mask.any():
                    sig[:, words] |= front & mask
        left = np.bitwise_or.reduce(sig, axis=0)
        picks, gains = [], []
        gain = np.full(n, n, np.int64)  # what a node may gain at most, counted again only when it is among the greatest
        while left.any():
            old = np.ones(n, bool)
            while len(at := np.flatnonzero((gain == gain.max()) & old)):
                for some in np.split(at, range(4096, len(at), 4096)):
                    gain[some] = np.bitwise_count(sig[some] & left).sum(axis=1, dtype=np.int64)
                old[at] = False
            best = int(gain.argmax())  # the first of equals has the smallest id
            picks.append(nodes[best])
            gains.append(gain[best])
            left &= ~sig[best]
        return pa.table({"set_id": pa.array(picks, pa.int64()), "gain": pa.array(gains, pa.int64())})

    return run


def eccentric_cover_greedy(g: Graph, delta: float = 0.0, task_words: int = TASK_WORDS) -> DataFrame:
    """An upper bound on the cover size of the whole graph: pick_no, set_id, gain, covered_total.

    Nodes realise nodes of their own component alone, so components have their greedy by themselves: in a task where nodes times words of 64
    nodes are at most ``task_words``, by rounds over all pairs beyond.  Gains never grow within a component and equal ones come by id, so the
    greedy of the graph is all picks by gain, then by id.
    """
    spark = g.nodes.sparkSession
    picks = []
    if g.n:
        comp, arcs, sizes = exact._with_components(g)
        small = cut(sizes.where(F.col("n") * F.ceil(F.col("n") / 64) <= task_words).select("_c"))
        own = exact._by_component(arcs.join(small, F.col("comp") == F.col("_c"), "left_semi"), small.count(), "comp").applyInArrow(_task_cover(delta), "set_id long, gain long")
        large = comp.join(small, F.col("comp") == F.col("_c"), "left_anti").select("id")
        picks = [(r["gain"], r["set_id"]) for r in own.collect()]  # one row a pick
        if not large.isEmpty():
            picks += [(r["gain"], r["set_id"]) for r in greedy_set_cover(realised_pairs(g, delta, nodes=large), "elem", "set_id").collect()]
    picks.sort(key=lambda x: (-x[0], x[1]))
    totals = accumulate(x for x, _ in picks)
    rows = [(no, i, gain, total) for no, ((gain, i), total) in enumerate(zip(picks, totals, strict=True), 1)]
    return spark.createDataFrame(rows, "pick_no int, set_id long, gain long, covered_total long")


def eccentric_cover_exact(g: Graph, delta: float = 0.0, limit: int = 24) -> int:
    """The size of a smallest cover, by search; for graphs of at most ``limit`` nodes."""
    if g.n > limit:
        raise ValueError(f"{g.n} nodes are too many for an exact search")
    sets: dict[int, int] = {}
    for r in realised_pairs(g, delta).collect():
        sets[r["set_id"]] = sets.get(r["set_id"], 0) | 1 << r["elem"]
    patterns = [m for m in set(sets.values()) if not any(m != o and m & o == m for o in sets.values())]
    everything = (1 << g.n) - 1
    for size in range(1, g.n + 1):
        for some in combinations(patterns, size):
            got = 0
            for m in some:
                got |= m
            if got == everything:
                return size
    return 0


def certify_cover_size(result: EccResult, ecc: DataFrame) -> int:
    """Nodes the run has wrong, plus its sources: a cover of that size exists."""
    wrong = ecc.join(result.est, "id", "left").agg(F.count_if(~F.col("est").eqNullSafe(F.col("e")))).first()[0]
    return wrong + len({*result.sources, *result.second})


def topk_cover_report(sigs: DataFrame, picks: list[int], words: int) -> tuple[DataFrame, int]:
    """(pick_no, id, new_n), samples left uncovered: how many sampled sources each pick newly realises, in order."""
    spark = sigs.sparkSession
    order = F.broadcast(spark.createDataFrame(list(enumerate(picks, 1)), "pick_no int, id long"))
    rows = {r["id"]: r["sig"] for r in sigs.join(order.select("id"), "id", "left_semi").collect()}  # one row a pick
    seen, out = [0] * words, []
    for no, i in enumerate(picks, 1):
        sig = rows.get(i, [0] * words)
        out.append((no, i, sum((s & ~c).bit_count() for s, c in zip(sig, seen, strict=True))))
        seen = [s | c for s, c in zip(sig, seen, strict=True)]
    every = sigs.agg(*[F.bit_or(F.get("sig", F.lit(w))) for w in range(words)]).first()
    left = sum(((x or 0) & ~c).bit_count() for x, c in zip(every, seen, strict=True))
    return spark.createDataFrame(out, "pick_no int, id long, new_n int"), left
