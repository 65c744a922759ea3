"""Property testers for one eccentricity, the diameter and the radius; certificates and repairs."""

from __future__ import annotations

import math
from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.runtime import cut
from .bfs import bfs_bits, distances, edge_traversals, unpack
from .estimators import _distinct, truncated_ecc
from .graph import Graph
from .sample import ball_cutoff, draw_ids, sample_size_tester, sample_size_truncated


@dataclass
class Verdict:
    accept: bool
    witness: int | None
    neighbor_queries: int
    adjacency_queries: int


def ecc_tester(g: Graph, v: int, r: int, eps: float, eta: float = 1 / 3, seed: int | str = 7, sources: list[int] | None = None, tau: float | None = None) -> Verdict:
    """Accepts for sure if e(v) <= r; rejects with probability 1 - eta if more than eps n edges are missing to that.

    A drawn source speaks against v when its (r-1)-ball is small and v is outside its r-ball: v is not in the (r-1)-ball and
    no neighbour of v is in its last level.
    """
    tau = ball_cutoff(eps)[1] if tau is None else tau
    drawn = _distinct(draw_ids(g.n, sample_size_tester(eps, eta), seed) if sources is None else sources)
    reach = bfs_bits(g, drawn, max_level=r - 1, tau=tau, halt="early")
    rows = unpack(reach.rows)
    small = [s for s, counts in enumerate(reach.level_counts) if sum(counts) < tau]
    inside = {x["num"] for x in rows.where(F.col("id") == v).select("num").distinct().collect()}
    # A search that ended by itself before level r - 1 has an empty last level.
    last = rows.where(F.col("level") == r - 1)
    beside = {x["num"] for x in last.join(g.arcs.where(F.col("src") == v).select(F.col("dst").alias("id")), "id", "left_semi").select("num").distinct().collect()}
    against = [s for s in small if s not in inside and s not in beside]
    # A source whose ball is large has stopped: its last level asked for no neighbours.
    neighbors = edge_traversals(g, reach, max(r - 1, 0))
    adjacency = sum(reach.level_counts[s][r - 1] for s in small if s not in inside and len(reach.level_counts[s]) == r)
    return Verdict(not against, drawn[against[0]] if against else None, neighbors, adjacency)


def tester_error_profile(g: Graph, v: int, r: int, eps: float, eta: float, seeds: list[int], tau: float | None = None) -> DataFrame:
    """seed, accept: all seeds' sources in one traversal."""
    k = sample_size_tester(eps, eta)
    drawn = {s: draw_ids(g.n, k, s) for s in seeds}
    every = _distinct([x for d in drawn.values() for x in d])
    bad = set(rejecting(g, v, r, every, ball_cutoff(eps)[1] if tau is None else tau))
    return g.nodes.sparkSession.createDataFrame([(int(s), not bad.intersection(d)) for s, d in drawn.items()], "seed int, accept boolean")


def rejecting(g: Graph, v: int, r: int, sources: list[int], tau: float) -> list[int]:
    """Of the sources, those that speak against e(v) <= r; one row for each of them reaches the driver."""
    reach = bfs_bits(g, sources, max_level=r, counted=True)
    near = {x["num"] for x in unpack(reach.rows.where(F.col("id") == v)).collect()}
    small = [s for s, counts in enumerate(reach.level_counts) if sum(counts[:r]) < tau]
    return [sources[s] for s in small if s not in near]


def ecc_test_all(est: DataFrame, max_r: int) -> DataFrame:
    """id, r, accept for every node and r from 1: the verdict is est <= r with the same sources."""
    return est.select("id", F.explode(F.sequence(F.lit(1), F.lit(max_r))).alias("r"), "est").select("id", "r", (F.col("est") <= F.col("r")).alias("accept"))


def min_accepted_r(verdicts: DataFrame) -> DataFrame:
    return verdicts.where("accept").groupBy("id").agg(F.min("r").alias("r"))


def diameter_tester_balls(g: Graph, r: int, eps: float, seed: int | str = 7) -> bool:
    """Accepts iff the r-balls of about 1/eps sources all have about 1/eps nodes."""
    k = math.ceil(2 * math.log(3) / eps)
    reach = bfs_bits(g, _distinct(draw_ids(g.n, k, seed)), max_level=r, counted=True)
    return all(sum(c) >= min(1 / eps, g.n) for c in reach.level_counts)


def diameter_tester(g: Graph, r: int, eps: float, eta: float = 1 / 3, mode: str = "single", seed: int | str = 7) -> bool:
    """'single' tests e(v) <= r at the first node; 'all' asks it of every node.  Both accept a diameter of r for sure; acceptance
    speaks for a graph close to diameter 2r."""
    if mode == "single":
        return ecc_tester(g, 0, r, eps, eta, seed).accept
    est = truncated_ecc(g, sample_size_truncated(eps, g.n), tau=ball_cutoff(eps)[1], seed=seed).est
    return (est.agg(F.max("est")).first()[0] or 0) <= r


def radius_tester(g: Graph, r: int, eps: float, eta: float = 1 / 3, mode: str = "all", seed: int | str = 7) -> bool:
    """'all' accepts iff some node's estimate is at most r; 'single' tests e(v) <= 2r at the first node."""
    if mode == "single":
        return ecc_tester(g, 0, 2 * r, eps, eta, seed).accept
    est = truncated_ecc(g, sample_size_truncated(eps, g.n), tau=ball_cutoff(eps)[1], seed=seed).est
    return (est.agg(F.min("est")).first()[0] or 0) <= r


def far_counts(g: Graph, nodes: list[int], r: int) -> DataFrame:
    """id, far_n, share: nodes farther than r.  A share of eps or less certifies that e <= r is eps-close (join each to the node)."""
    near = distances(bfs_bits(g, nodes, max_level=r)).groupBy("src").agg(F.count(F.lit(1)).alias("near"))
    return near.select(F.col("src").alias("id"), (F.lit(g.n) - F.col("near")).alias("far_n"), F.round((F.lit(g.n) - F.col("near")) / F.lit(g.n), 6).alias("share"))


def closeness_violations(dist: DataFrame, est: DataFrame, n: int, eps: float) -> DataFrame:
    """id, far_n for nodes (src of dist) with more than eps n nodes beyond their estimate."""
    at = est.select(F.col("id").alias("_v"), "est")
    far = dist.join(at, F.col("src") == F.col("_v")).where("d > est").groupBy(F.col("src").alias("id")).agg(F.count(F.lit(1)).alias("far_n"))
    return far.where(F.col("far_n") > eps * n)


def repair_edges(g: Graph, v: int, r: int, eps: float, seed: int | str = 7, limit: int = 100_000) -> DataFrame:
    """For graphs of at most ``limit`` nodes: it searches from all of them.

    src, dst: edges from v that bring e(v) to r where (r-1)-balls outside v's r-ball are small only for few nodes.

    Joined are a random set that meets most large balls (each node with probability 1/t), the nodes whose large ball it
    misses, and the nodes with a small ball that are not near v.
    """
    if g.n > limit:
        raise ValueError(f"{g.n} nodes are too many to search from each")
    t, tau = ball_cutoff(eps)
    chance = F.conv(F.substring(F.md5(F.concat(F.lit(f"{seed}:"), F.col("label"))), 1, 8), 16, 10).cast("long") % t == 0
    hit = cut(g.nodes.where(chance).select("id"))
    reach = bfs_bits(g, list(range(g.n)), max_level=r - 1, counted=True)
    sizes = g.nodes.sparkSession.createDataFrame([(i, sum(c)) for i, c in enumerate(reach.level_counts)], "num int, ball long")
    rows = unpack(reach.rows)
    met = rows.join(F.broadcast(hit), "id", "left_semi").select("num").distinct()
    large = sizes.where(F.col("ball") >= tau)
    missed = large.join(met, "num", "left_anti").select("num")
    near = bfs_bits(g, [v], max_level=r).rows.select(F.col("id").alias("num"))
    small = sizes.where(F.col("ball") < tau).select("num").join(near, "num", "left_anti")
    ends = missed.union(small).union(hit.select("id")).distinct().where(F.col("num") != v)
    have = g.arcs.where(F.col("src") == v).select(F.col("dst").alias("num"))
    return ends.join(have, "num", "left_anti").select(F.lit(v).cast("long").alias("src"), F.col("num").cast("long").alias("dst"))
