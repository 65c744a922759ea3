"""Eccentricity estimators: sampled, two-phase, cover-guided, truncated-ball."""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..plans.runtime import cut
from .bfs import WORD, Reach, bfs_bits, edge_traversals, search
from .cover import greedy, greedy_full, signature_groups, signatures
from .graph import Graph
from .sample import ball_cutoff, draw_ids, draw_per_component, draw_sources, sample_size_truncated


@dataclass
class EccResult:
    """est (id, est); sources of both phases; what the run cost."""

    est: DataFrame
    sources: list[int]
    second: list[int] = field(default_factory=list)
    bfs_calls: int = 0
    reaches: list[Reach] = field(default_factory=list)
    graph: Graph | None = None

    def edge_traversals(self) -> int:
        return sum(edge_traversals(self.graph, r) for r in self.reaches)


def draw(g: Graph, k: int, seed: int | str, replace: bool = True) -> list[int]:
    if replace:
        return draw_ids(g.n, k, seed)
    return [r["src"] for r in draw_sources(g, k, seed, False).orderBy("draw").collect()]


def farthest(*reaches: Reach) -> DataFrame:
    """id, est: distance to the farthest source."""
    rows = reaches[0].rows.select("id", "level")
    for r in reaches[1:]:
        rows = rows.union(r.rows.select("id", "level"))
    return rows.groupBy("id").agg(F.max("level").alias("est"))


def of_all(g: Graph, est: DataFrame) -> DataFrame:
    """The estimates with a row for every node: null where no source reaches it, in a graph of several components."""
    return g.nodes.select(F.col("id").alias("_id")).join(est, F.col("_id") == F.col("id"), "left").select(F.col("_id").alias("id"), "est")


def _distinct(sources: list[int]) -> list[int]:
    return list(dict.fromkeys(sources))


def sampled_ecc(g: Graph, k: int, seed: int | str = 7, replace: bool = True) -> EccResult:
    """Farthest of k drawn sources."""
    drawn = draw(g, k, seed, replace)
    reach = bfs_bits(g, _distinct(drawn))
    return EccResult(cut(of_all(g, farthest(reach))), drawn, [], k, [reach], g)


def top_periphery(est: DataFrame, k: int) -> list[int]:
    """The k nodes of largest estimate, ties by id; k rows reach the driver."""
    return [r["id"] for r in est.orderBy(F.desc("est"), "id").limit(k).select("id").collect()]


def _second_phase(g: Graph, first: EccResult, second: list[int], calls: int) -> EccResult:
    fresh = [s for s in _distinct(second) if s not in set(first.sources)]
    reaches = list(first.reaches)
    est = first.est
    if fresh:
        reaches.append(bfs_bits(g, fresh))
        est = cut(est.union(farthest(reaches[-1])).groupBy("id").agg(F.max("est").alias("est")))
    return EccResult(est, first.sources, second, first.bfs_calls + calls, reaches, g)


def two_phase_ecc(g: Graph, k: int, k2: int | None = None, seed: int | str = 7, first: EccResult | None = None) -> EccResult:
    """Sampled, then the k2 (k by default) nodes of largest estimate are sources too."""
    first = first or sampled_ecc(g, k, seed)
    n = k if k2 is None else k2
    return _second_phase(g, first, top_periphery(first.est, n), n)


def cover_ecc(g: Graph, k: int, seed: int | str = 7, delta: float = 0.0, fill: str = "cover", first: EccResult | None = None) -> EccResult:
    """Sampled, then the nodes of a greedy cover of the sampled sources by the sets each node realises.

    fill 'cover' takes the cover alone; 'full' takes k nodes, going on redundantly and at last by largest estimate.
    """
    first = first or sampled_ecc(g, k, seed)
    reach = first.reaches[0]
    sigs = signatures(reach, delta)
    if fill == "full":
        picks = greedy_full(signature_groups(sigs, keep=k), reach.words, k)
        if len(picks) < k:
            more = top_periphery(first.est, k + len(picks))
            picks += [i for i in more if i not in set(picks)][: k - len(picks)]
    else:
        picks = [i for i, _ in greedy(signature_groups(sigs), reach.words)]
    return _second_phase(g, first, picks, len(picks))


def capped(g: Graph, reach: Reach) -> DataFrame:
    """id, est = max over sources of min(distance, cap).  A node's row is made of the words that reached it and the largest cap
    among sources that did not; nodes that none reached get one value.  No row for a node and source arises."""
    caps: dict[int, dict[int, int]] = {}
    for s, c in reach.caps.items():
        masks = caps.setdefault(c, {})
        masks[s // WORD] = masks.get(s // WORD, 0) | 1 << s % WORD
    words = range(reach.words)
    limit = max(caps, default=0)
    met = reach.rows.groupBy("id").agg(F.max("level").alias("inside"), *[F.coalesce(F.bit_or(F.when(F.col("word") == w, F.col("mask"))), F.lit(0).cast("long")).alias(f"w{w}") for w in words])

    def missed(masks: dict[int, int]) -> Column:
        out = F.lit(False)
        for w, m in masks.items():
            out = out | (F.lit(m).cast("long").bitwiseAND(F.bitwise_not(f"w{w}")) != 0)
        return out

    outside = F.lit(0)
    for c in sorted(caps):
        outside = F.when(missed(caps[c]), F.lit(c)).otherwise(outside)
    known = met.select("id", F.greatest("inside", outside).alias("est"))
    return g.nodes.select("id").join(known, "id", "left").select("id", F.coalesce("est", F.lit(limit)).cast("int").alias("est"))


def truncated_ecc(g: Graph, k: int | None = None, eps: float | None = None, tau: float | None = None, halt: str = "finish", seed: int | str = 7) -> EccResult:
    """Sampled, but each search ends with the first level at which it has tau nodes; what it has not reached counts as
    one level further (halt 'finish') or as that level ('early', which need not see all of it).  eps gives tau and k."""
    if tau is None:
        if eps is None:
            raise ValueError("tau or eps is needed")
        tau = ball_cutoff(eps)[1]
    if k is None:
        if eps is None:
            raise ValueError("k or eps is needed")
        k = sample_size_truncated(eps, g.n)
    drawn = draw(g, k, seed)
    reach = bfs_bits(g, _distinct(drawn), tau=tau, halt=halt)
    return EccResult(cut(capped(g, reach)), drawn, [], k, [reach], g)


def est_by_balls(dist: DataFrame) -> DataFrame:
    """id, est: the least r >= 1 whose balls around all sources hold the node."""
    from pyspark.sql import Window

    k = dist.select("src").distinct().count()
    within = dist.groupBy("id", "d").agg(F.count(F.lit(1)).alias("n")).withColumn("held", F.sum("n").over(Window.partitionBy("id").orderBy("d")))
    return within.where(F.col("held") == k).groupBy("id").agg(F.greatest(F.lit(1), F.min("d")).alias("est"))


def est_by_small_balls(g: Graph, dist: DataFrame, profile: DataFrame, tau: float) -> DataFrame:
    """id, est: the least r such that the node lies in the r-ball of every source whose (r-1)-ball is small.

    ``dist`` needs full searches.  A source rules r out while its (r-1)-ball is small and r is less than the distance,
    so it rules out all r up to the lesser of distance - 1 and the last level with a small ball plus one.
    """
    small = profile.where(F.col("ball_n") < tau).groupBy("src").agg(F.max("level").alias("small"))
    both = dist.join(F.broadcast(small), "src", "left")
    worst = both.select("id", F.least(F.col("d"), F.coalesce(F.col("small"), F.lit(-1)) + 2).alias("need"))
    return worst.groupBy("id").agg(F.greatest(F.lit(1), F.max("need")).alias("est"))


def _searched(g: Graph, seeds: DataFrame) -> DataFrame:
    """id, est: the farthest of the sources (id, num) of the node's own component.  Sources of different components share numbers, so
    the words of a row do not grow with the number of components."""
    rows = seeds.select("id", F.floor(F.col("num") / WORD).cast("int").alias("word"), F.call_function("shiftleft", F.lit(1).cast("long"), (F.col("num") % WORD).cast("int")).alias("mask"))
    front = cut(rows.groupBy("id", "word").agg(F.bit_or("mask").alias("mask")))
    return farthest(search(g, front))


def sampled_each(g: Graph, comp: DataFrame, k: int, seed: int | str = 7) -> DataFrame:
    """id, est: sampled by component (id, comp): in each, the k nodes first by md5 of 'seed:label' are sources."""
    drawn = draw_per_component(g, comp, k, seed).select(F.col("src").alias("id"), F.col("draw").alias("num"))
    return cut(of_all(g, _searched(g, drawn)))


def two_phase_each(g: Graph, comp: DataFrame, k: int, seed: int | str = 7) -> DataFrame:
    """id, est: in each component, its k nodes of largest sampled estimate (ties by id) are sources too."""
    from pyspark.sql import Window

    first = sampled_each(g, comp, k, seed)
    place = F.row_number().over(Window.partitionBy("comp").orderBy(F.desc("est"), "id")) - 1
    top = first.join(comp.select(F.col("id").alias("_c"), "comp"), F.col("id") == F.col("_c")).withColumn("num", place).where(F.col("num") < k).select("id", "num")
    return cut(first.union(_searched(g, top)).groupBy("id").agg(F.max("est").alias("est")))


def merge_estimates(a: DataFrame, b: DataFrame) -> DataFrame:
    """More sources can only raise an estimate of a fixed graph, so results merge by the larger."""
    return a.union(b).groupBy("id").agg(F.max("est").alias("est"))
