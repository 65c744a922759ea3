"""The experiment sweeps: records of runs, and the tables made of them."""

from __future__ import annotations

import json
import math
import time

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .functions.metrics import accuracy
from .operators import bfs, certify, cover, estimators, exact
from .operators.bfs import WORD
from .operators.estimators import EccResult
from .operators.graph import Graph, build, largest_component
from .operators.sample import draw_ids
from .plans.runtime import cut, once
from .sources.views import VIEWS

RUN = "graph string, method string, seed int, k int, tau int, phi int, cr double, are double, edge_traversals long, bfs_calls int, levels int, wall_ms long"


def graph_of(spark: SparkSession, sf_dir: str, view: str, largest: bool = False) -> Graph:
    """A view's graph, built once in a session; its largest component on request."""
    g = once(spark, ("graph", sf_dir, view), lambda: build(VIEWS[view](spark, sf_dir)))
    return once(spark, ("largest", sf_dir, view), lambda: largest_component(g)) if largest else g


def truth_of(spark: SparkSession, sf_dir: str, view: str, largest: bool = False) -> DataFrame:
    return once(spark, ("truth", sf_dir, view, largest), lambda: exact.exact_all_bfs(graph_of(spark, sf_dir, view, largest)))


def graph_summary(g: Graph, ecc: DataFrame, name: str) -> DataFrame:
    """graph, nodes, edges, diameter, radius, mean_e."""
    ends = exact.extremes(ecc).select("diameter", "radius", "mean_e")
    return ends.select(F.lit(name).alias("graph"), F.lit(g.n).cast("long").alias("nodes"), F.lit(g.m).cast("long").alias("edges"), "diameter", "radius", "mean_e")


def second_phase_runs(g: Graph, ecc: DataFrame, ks: list[int], seed: int = 7, name: str = "") -> list[tuple]:
    """Records of sampled, top-k, top-phi, cover-guided and full-k runs that share their first phase."""
    out = []
    for k in ks:
        began = time.time()
        first = estimators.sampled_ecc(g, k, seed)
        common = time.time() - began  # the first phase counts for every method that uses it
        out.append(_record(name, "sampled", seed, k, None, None, first, ecc, began))
        began = time.time() - common
        cover = estimators.cover_ecc(g, k, first=first)
        phi = len(cover.second)
        out.append(_record(name, "cover", seed, k, None, phi, cover, ecc, began))
        for method, run in {
            "two_phase": lambda first=first, k=k: estimators.two_phase_ecc(g, k, first=first),
            "two_phase_phi": lambda first=first, k=k, phi=phi: estimators.two_phase_ecc(g, k, phi, first=first),
            "cover_full": lambda first=first, k=k: estimators.cover_ecc(g, k, fill="full", first=first),
        }.items():
            began = time.time() - common
            out.append(_record(name, method, seed, k, None, phi, run(), ecc, began))
    return out


def _masks(spark: SparkSession, runs: list[list[int]]) -> DataFrame:
    """run, word, on: the bits of each run's source numbers; as many rows as runs and words, broadcast."""
    bits: dict[tuple[int, int], int] = {}
    for run, nums in enumerate(runs):
        for s in nums:
            bits[run, s // WORD] = bits.get((run, s // WORD), 0) | 1 << s % WORD
    return F.broadcast(spark.createDataFrame([(r, w, m) for (r, w), m in bits.items()], "run int, word int, on long"))


def _scored(g: Graph, est: DataFrame, ecc: DataFrame) -> dict[int, tuple[float, float]]:
    """CR and ARE of each run from (run, id, est); nodes without an estimate in a run are wrong there."""
    n, want = ecc.count(), ecc.agg(F.count_if(F.col("e") > 0)).first()[0]
    pairs = est.join(ecc, "id").groupBy("run", "e", "est").agg(F.count(F.lit(1)).alias("n"))
    error = F.when(F.col("e") > 0, F.abs(F.col("e") - F.col("est")) / F.col("e")).otherwise(0)
    rows = pairs.groupBy("run").agg(F.sum(F.when(F.col("e") == F.col("est"), F.col("n")).otherwise(0)).alias("ok"), F.sum(error * F.col("n")).alias("off"), F.sum(F.when(F.col("e") > 0, F.col("n"))).alias("met")).collect()  # one row a run
    return {r["run"]: (round(r["ok"] / n, 6), round((r["off"] + want - r["met"]) / want, 6)) for r in rows}


def second_phase_sweep(g: Graph, ecc: DataFrame, ks: list[int], seed: int = 7, name: str = "") -> list[tuple]:
    """The records of second_phase_runs, without times, from two searches in all: one from the draws of the largest k, of which smaller k
    are prefixes, and one from all that any method picks."""
    spark = g.nodes.sparkSession
    drawn = draw_ids(g.n, max(ks), seed)
    number = {src: s for s, src in enumerate(dict.fromkeys(drawn))}
    first = bfs.bfs_bits(g, list(number))
    sigs = cut(cover.signatures(first))
    prefix = {k: sorted({number[s] for s in drawn[:k]}) for k in ks}
    est1 = cut(first.rows.join(_masks(spark, [prefix[k] for k in ks]), "word").where(F.col("mask").bitwiseAND(F.col("on")) != 0).groupBy("run", "id").agg(F.max("level").alias("est")))
    plans: list[tuple[str, int, int, list[int], int]] = []  # method, k, phi, picks, searches
    for i, k in enumerate(ks):
        on = [sum(1 << s % WORD for s in prefix[k] if s // WORD == w) for w in range(first.words)]
        own = sigs.select("id", F.array(*[F.get("sig", F.lit(w)).bitwiseAND(F.lit(m).cast("long")) for w, m in enumerate(on)]).alias("sig")).where(F.exists("sig", lambda x: x != 0))
        top = estimators.top_periphery(est1.where(F.col("run") == i).select("id", "est"), 2 * k)
        picks = [x for x, _ in cover.greedy(cover.signature_groups(own), first.words)]
        full = cover.greedy_full(cover.signature_groups(own, keep=k), first.words, k)
        full += [x for x in top if x not in set(full)][: k - len(full)]
        phi = len(picks)
        plans += [("sampled", k, phi, [], k), ("two_phase", k, phi, top[:k], 2 * k), ("two_phase_phi", k, phi, top[:phi], k + phi), ("cover", k, phi, picks, k + phi), ("cover_full", k, phi, full, 2 * k)]
    fresh = list(dict.fromkeys(x for _, _, _, picks, _ in plans for x in picks if x not in number))
    rows, base = first.rows, first.words * WORD
    if fresh:
        second = bfs.bfs_bits(g, fresh)
        rows = rows.union(second.rows.select("id", F.col("word") + first.words, "level", "mask"))
        number |= {src: base + s for s, src in enumerate(fresh)}
    masks = _masks(spark, [sorted({*prefix[k], *(number[x] for x in picks)}) for _, k, _, picks, _ in plans])
    each = cut(rows.join(masks, "word").select("run", "id", "level", F.col("mask").bitwiseAND(F.col("on")).alias("met")).where("met <> 0"))
    scores = _scored(g, each.groupBy("run", "id").agg(F.max("level").alias("est")), ecc)
    cost = {r["run"]: r for r in each.join(g.nodes.select("id", "deg"), "id").groupBy("run").agg(F.sum(F.col("deg") * F.bit_count("met")).alias("arcs"), F.max("level").alias("levels")).collect()}
    return [(name, method, seed, k, None, phi, *scores[i], int(cost[i]["arcs"]), calls, cost[i]["levels"], None) for i, (method, k, phi, _, calls) in enumerate(plans)]


def truncated_sweep(g: Graph, ecc: DataFrame, ks: list[int], taus: list[int], seed: int = 7, name: str = "") -> list[tuple]:
    """The records of truncated_runs without times, from one search in all: a draw is a source once for each cutoff and once without; smaller k
    are prefixes of the draws."""
    spark = g.nodes.sparkSession
    drawn = draw_ids(g.n, max(ks), seed)
    number = {src: s for s, src in enumerate(dict.fromkeys(drawn))}
    cutoffs = [None, *taus]
    reach = bfs.bfs_bits(g, list(number) * len(cutoffs), tau=[math.inf if tau is None else tau for tau in cutoffs for _ in number])
    plans = [(tau, k) for tau in cutoffs for k in ks]
    prefix = [sorted({i * len(number) + number[s] for s in drawn[:k]}) for i in range(len(cutoffs)) for k in ks]
    each = cut(reach.rows.join(_masks(spark, prefix), "word").select("run", "id", "word", "level", F.col("mask").bitwiseAND(F.col("on")).alias("met")).where("met <> 0"))
    scores = _scored(g, _capped_by_run(g, each, reach.caps, prefix).where("est is not null"), ecc)
    # A truncated source expands all its levels but the last.
    last: dict[int, dict[int, int]] = {}
    for s in reach.caps:
        masks = last.setdefault(len(reach.level_counts[s]) - 1, {})
        masks[s // WORD] = masks.get(s // WORD, 0) | 1 << s % WORD
    ends = spark.createDataFrame([(v, w, m) for v, x in last.items() for w, m in x.items()] or [(-1, 0, 0)], "_level int, _word int, ends long")
    walked = each.join(F.broadcast(ends), (F.col("level") == F.col("_level")) & (F.col("word") == F.col("_word")), "left")
    deg = F.col("deg") * F.bit_count(F.col("met").bitwiseAND(F.bitwise_not(F.coalesce("ends", F.lit(0).cast("long")))))
    cost = {r["run"]: r for r in walked.join(g.nodes.select("id", "deg"), "id").groupBy("run").agg(F.sum(deg).alias("arcs"), F.max("level").alias("levels")).collect()}
    return [(name, "sampled" if tau is None else "truncated", seed, k, tau, None, *scores[i], int(cost[i]["arcs"]), k, cost[i]["levels"], None) for i, (tau, k) in enumerate(plans)]


def _capped_by_run(g: Graph, each: DataFrame, caps: dict[int, int], runs: list[list[int]]) -> DataFrame:
    """run, id, est: for each run the larger of the levels that met a node and of the caps of its sources that did not.

    Sources of one cap are told apart by counting: a node misses some of them if fewer met it than the run has.
    """
    spark = g.nodes.sparkSession
    kinds: dict[tuple[int, int], int] = {}
    for s, c in caps.items():
        kinds[c, s // WORD] = kinds.get((c, s // WORD), 0) | 1 << s % WORD
    of = F.broadcast(spark.createDataFrame([(w, c, m) for (c, w), m in kinds.items()] or [(-1, 0, 0)], "word int, cap int, of long"))
    met = each.join(of, "word").groupBy("run", "id", "cap").agg(F.sum(F.bit_count(F.col("met").bitwiseAND(F.col("of")))).alias("n"))
    met = met.groupBy("run", "id").agg(F.map_from_entries(F.collect_list(F.struct("cap", "n"))).alias("met"))  # as many entries as caps
    inside = each.groupBy("run", "id").agg(F.max("level").alias("inside"))
    held = [(i, [(c, sum(1 for s in own if caps.get(s) == c)) for c in sorted({caps[s] for s in own if s in caps})]) for i, own in enumerate(runs)]
    lists = F.array(*[F.struct(F.lit(i).alias("run"), F.from_json(F.lit(json.dumps([{"cap": c, "n": n} for c, n in own])), "array<struct<cap:int,n:int>>").alias("caps")) for i, own in held])
    every = g.nodes.select("id", F.explode(lists).alias("r")).select("r.run", "id", "r.caps")  # a row a node and run
    rows = every.join(inside, ["run", "id"], "left").join(met, ["run", "id"], "left")
    missed = F.filter("caps", lambda c: F.coalesce(F.element_at(F.col("met"), c["cap"]), F.lit(0)) < c["n"])
    return rows.select("run", "id", F.greatest("inside", F.array_max(F.transform(missed, lambda c: c["cap"]))).alias("est"))


def truncated_runs(g: Graph, ecc: DataFrame, ks: list[int], taus: list[int], seed: int = 7, name: str = "") -> list[tuple]:
    """Records of sampled runs and truncated ones at each cutoff."""
    out = []
    for k in ks:
        began = time.time()
        out.append(_record(name, "sampled", seed, k, None, None, estimators.sampled_ecc(g, k, seed), ecc, began))
        for tau in taus:
            began = time.time()
            out.append(_record(name, "truncated", seed, k, tau, None, estimators.truncated_ecc(g, k, tau=tau, seed=seed), ecc, began))
    return out


def _record(name: str, method: str, seed: int, k: int, tau: int | None, phi: int | None, r: EccResult, ecc: DataFrame, began: float) -> tuple:
    acc = accuracy(r.est, ecc).first()
    return (name, method, seed, k, tau, phi, acc["cr"], acc["are"], int(r.edge_traversals()), r.bfs_calls, max(x.levels for x in r.reaches), int((time.time() - began) * 1000))


def records(spark: SparkSession, rows: list[tuple]) -> DataFrame:
    return spark.createDataFrame(rows, RUN)


def cover_table(runs: DataFrame) -> DataFrame:
    """A row for each graph and k with CR and ARE of every method."""
    runs = runs.where("method <> 'sampled'")
    return runs.groupBy("graph", "k", "phi").pivot("method", ["two_phase", "cover_full", "two_phase_phi", "cover"]).agg(F.first("cr").alias("cr"), F.first("are").alias("are"))


def kappa_bounds(runs: DataFrame, sizes: DataFrame) -> DataFrame:
    """graph, kappa: the least cover size that any two-phase run certifies; what it has wrong and its 2k sources are a cover."""
    wrong = F.round((1 - F.col("cr")) * F.col("n")).cast("long")
    return runs.where("method = 'two_phase'").join(sizes, "graph").groupBy("graph").agg(F.min(wrong + 2 * F.col("k")).alias("kappa"))


def best_at_budget(runs: DataFrame, base: float = 2.0) -> DataFrame:
    """budget (bucket of edge traversals), method, are: the least error each method reaches at a cost."""
    budget = F.floor(F.log(base, F.greatest(F.col("edge_traversals"), F.lit(1)))).cast("int")
    return runs.groupBy("graph", budget.alias("budget"), "method").agg(F.min("are").alias("are"))


def certified_cover_sizes(spark: SparkSession, g: Graph, ecc: DataFrame, ks: list[int], seed: int = 7) -> DataFrame:
    """k, certified: cover sizes proved by two-phase runs."""
    return spark.createDataFrame([(k, int(certify.certify_cover_size(estimators.two_phase_ecc(g, k, seed=seed), ecc))) for k in ks], "k int, certified long")


def compare_all(spark: SparkSession, g: Graph, ecc: DataFrame, k: int, seed: int = 7, name: str = "") -> DataFrame:
    """graph, method, cr, are, wall_ms of every estimator and baseline on one graph."""
    from .operators.counters import counter_ecc

    source = draw_ids(g.n, 1, seed)[0]
    ways = {
        "sampled": lambda: estimators.sampled_ecc(g, k, seed).est,
        "two_phase": lambda: estimators.two_phase_ecc(g, k, seed=seed).est,
        "cover": lambda: estimators.cover_ecc(g, k, seed).est,
        "truncated": lambda: estimators.truncated_ecc(g, k, tau=max(4, g.n // 8), seed=seed).est,
        "single": lambda: exact.single_source_ecc(g, source),
        "hitting_lower": lambda: exact.hitting_bounds(g, seed).select("id", F.col("lower").alias("est")),
        "hitting_mid": lambda: exact.hitting_bounds(g, seed).select("id", F.col("mid").alias("est")),
        "counter_fm": lambda: counter_ecc(g),
        "counter_hll": lambda: counter_ecc(g, "hll"),
        "exact_all": lambda: exact.exact_all_bfs(g).select("id", F.col("e").alias("est")),
        "exact_bounds": lambda: exact.exact_bounds(g)[0].select("id", F.col("e").alias("est")),
    }
    rows = []
    for method, run in ways.items():
        began = time.time()
        acc = accuracy(run(), ecc).first()
        rows.append((name, method, acc["cr"], acc["are"], int((time.time() - began) * 1000)))
    return spark.createDataFrame(rows, "graph string, method string, cr double, are double, wall_ms long")


def cost_of(g: Graph, r: EccResult) -> dict[str, int]:
    return {"edge_traversals": sum(bfs.edge_traversals(g, x) for x in r.reaches), "bfs_calls": r.bfs_calls, "distinct_bfs": len({*r.sources, *r.second}), "levels": sum(x.levels for x in r.reaches)}
