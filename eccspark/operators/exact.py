"""Exact eccentricities and simple baselines."""

from __future__ import annotations

import math
from dataclasses import replace

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..plans.runtime import cut
from .bfs import MAX_LEVEL, WORD, bfs_bits, search
from .estimators import draw, farthest
from .graph import Graph, components

#: Nodes times arcs of the largest component that tasks search by themselves and of one that a single task does, arcs of the largest that is
#: packed for tasks, sources of a block of it and blocks it has at most.
TASK_WORK, BLOCK_WORK, PACKED_ARCS, PACKED_BLOCK, PACKED_BLOCKS = 10**13, 4 * 10**9, 1 << 24, 4096, 64
#: Sources of a block where some nodes are searched from, words of 64 sources that a task searches from at once, and words times nodes or
#: arcs that it holds.
BLOCK, WIDTH, HELD = 2048, 32, 1 << 22
#: Arcs of the largest component that a task takes whole to find bounds, and the rounds it has for them.
TASK_ARCS, TASK_ROUNDS = 1 << 22, 6
NO_BOUND = 2**30
#: Groups from which on tasks take several.
TASKS = 1024


def _local(table: pa.Table) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Ids of a component's nodes, and of its arcs (src, dst) by source and target the place of their target and where each node's begin."""
    return _places(table["src"].to_numpy(), table["dst"].to_numpy())


def _places(src: np.ndarray, dst: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    low = int(src.min())
    span = int(src.max()) - low + 1
    if span <= 4 * len(src):
        there = np.zeros(span, bool)
        there[src - low] = True
        nodes, place = np.flatnonzero(there) + low, np.cumsum(there) - 1
        arcs = place[src - low] * len(nodes) + place[dst - low]
    else:
        nodes = np.unique(src)
        arcs = np.searchsorted(nodes, src) * len(nodes) + np.searchsorted(nodes, dst)
    arcs.sort()
    row = arcs // len(nodes)
    return nodes, arcs - row * len(nodes), np.flatnonzero(np.append(True, row[1:] != row[:-1]))


def _rows(to: np.ndarray, first: np.ndarray) -> np.ndarray:
    """The place of each arc's source."""
    return np.repeat(np.arange(len(first)), np.diff(np.append(first, len(to))))


def _fronts(to: np.ndarray, first: np.ndarray, own: np.ndarray, num: np.ndarray | None = None):
    """(level, what the sources reach at it) for searches from the nodes at places ``own``, a bit each, 64 to a word; nodes of one
    number ``num`` share a bit.  Arcs count where their target was new at the last level and their source lacks a bit."""
    n = np.arange(len(own)) if num is None else num
    front = np.zeros((len(first), -(-(int(n.max()) + 1) // 64) if len(n) else 0), np.uint64)
    np.bitwise_or.at(front, (own, n // 64), np.uint64(1) << (n % 64).astype(np.uint64))
    seen, level, row = front.copy(), 0, _rows(to, first)
    every = np.bitwise_or.reduce(front, axis=0)
    while front.any():
        yield level, front
        at = np.flatnonzero(front.any(axis=1)[to] & (seen != every).any(axis=1)[row])
        fresh = np.zeros_like(front)
        step = max(1, HELD // front.shape[1])
        for low in range(0, len(at), step):
            some = at[low : low + step]
            of = row[some]
            begin = np.flatnonzero(np.append(True, of[1:] != of[:-1]))
            fresh[of[begin]] |= np.bitwise_or.reduceat(front[to[some]], begin, axis=0)
        front = fresh & ~seen
        seen |= front
        level += 1
        if level >= MAX_LEVEL:
            raise RuntimeError(f"the search has not ended after {MAX_LEVEL} levels")


def _parts(sources: np.ndarray, nodes: int) -> list[np.ndarray]:
    """Sources in parts that a task searches from at once."""
    step = 64 * max(1, min(WIDTH, HELD // max(nodes, 1)))
    return [sources[at : at + step] for at in range(0, len(sources), step)]


def _depths(to: np.ndarray, first: np.ndarray, own: np.ndarray) -> np.ndarray:
    n = np.arange(len(own))
    ecc = np.zeros(len(own), np.int32)
    for level, front in _fronts(to, first, own):
        live = np.bitwise_or.reduce(front, axis=0)
        ecc[np.flatnonzero(live[n // 64] >> (n % 64).astype(np.uint64) & np.uint64(1))] = level
    return ecc


def _tighten(to: np.ndarray, first: np.ndarray, sources: np.ndarray, lo: np.ndarray, hi: np.ndarray) -> None:
    """Bounds of all nodes from searches at ``sources``: once for their depths, once more for the distances, of which no table is kept."""
    for own in _parts(sources, len(first)):
        ecc = _depths(to, first, own)
        n = np.arange(len(own))
        masks = {}
        for e in np.unique(ecc).tolist():
            on = n[ecc == e]
            mask = np.zeros(-(-len(own) // 64), np.uint64)
            np.bitwise_or.at(mask, on // 64, np.uint64(1) << (on % 64).astype(np.uint64))
            masks[e] = mask
        for level, front in _fronts(to, first, own):
            met = np.flatnonzero(front.any(axis=1))
            some = front[met]
            for e, mask in masks.items():
                at = met[(some & mask).any(axis=1)]
                lo[at] = np.maximum(lo[at], max(level, e - level))
                hi[at] = np.minimum(hi[at], e + level)


def block_ecc(table: pa.Table) -> pa.Table:
    """id, e of the wanted sources of one block, from all arcs (src, dst) of their component: searches of many sources at once, a bit each."""
    nodes, to, first = _local(table)
    sources = _wanted(table, nodes)[table["block"][0].as_py() :: table["blocks"][0].as_py()]
    ecc = [_depths(to, first, own) for own in _parts(sources, len(first))]
    return pa.table({"id": pa.array(nodes[sources], pa.int64()), "e": pa.array(np.concatenate(ecc) if ecc else np.zeros(0, np.int32))})


def _twin_places(to: np.ndarray, first: np.ndarray) -> np.ndarray:
    """For each place the first one with the same neighbours: random keys propose it, and arc by arc it is held against the node."""
    row = _rows(to, first)
    deg = np.diff(np.append(first, len(to)))
    keys = np.random.default_rng(7).integers(0, 2**63, len(first), np.uint64)
    mixed = np.bitwise_xor.reduceat(keys[to], first)
    by = np.lexsort((mixed, deg))
    begin = np.append(True, (mixed[by][1:] != mixed[by][:-1]) | (deg[by][1:] != deg[by][:-1]))
    twin = np.empty(len(first), np.int64)
    twin[by] = by[np.flatnonzero(begin)][np.cumsum(begin) - 1]
    same = np.logical_and.reduceat(to[first[twin[row]] + np.arange(len(to)) - first[row]] == to, first)
    return np.where(same, twin, np.arange(len(first)))


def _search_plan(to: np.ndarray, first: np.ndarray):
    """What all eccentricities of a component need: to and first of a smaller graph, the place there of each node, the places to search from,
    and the least that the eccentricity of each node is.

    Of nodes with the same neighbours one stays: any path can go by way of it, and the others are two from it.  There, a leaf y of s is as far
    from any other node as s and the neighbours of s are, or farther, and at most two from these: they need not be searched from.
    """
    twin = _twin_places(to, first)
    kept = np.flatnonzero(twin == np.arange(len(first)))
    place = np.searchsorted(kept, twin)
    row = _rows(to, first)
    some = (twin[row] == row) & (twin[to] == to)
    least = np.where(np.bincount(place, minlength=len(kept)) > 1, 2, 0)
    row, to = place[row[some]], place[to[some]]
    first = np.searchsorted(row, np.arange(len(kept)))
    deg = np.diff(np.append(first, len(to)))
    needed = np.ones(len(kept), bool)
    if len(kept) > 2:
        leaves = np.flatnonzero(deg == 1)
        hub = np.zeros(len(kept), bool)
        hub[to[first[leaves]]] = True
        needed[hub] = False
        needed[to[hub[row]]] = False
        needed[leaves] = True  # one of a hub, as others would be its twins
        least[leaves] = 2
    return to, first, place, np.flatnonzero(needed), least[place]


def _farthest(to: np.ndarray, first: np.ndarray, sources: np.ndarray) -> np.ndarray:
    """Of each place the distance to the farthest of the sources."""
    far = np.zeros(len(first), np.int32)
    for own in _parts(sources, len(first)):
        for level, front in _fronts(to, first, own):
            at = front.any(axis=1)
            far[at] = np.maximum(far[at], level)
    return far


def component_ecc(table: pa.Table) -> pa.Table:
    """id, e of all nodes of a component from all its arcs (src, dst); distances count both ways."""
    nodes, to, first = _local(table)
    to, first, place, sources, least = _search_plan(to, first)
    ecc = np.maximum(_farthest(to, first, sources)[place], least)
    return pa.table({"id": pa.array(nodes, pa.int64()), "e": pa.array(ecc.astype(np.int32))})


def _packed(batches):
    """comp, src, dst: the arcs (comp, src, dst) of each batch and component as bytes."""
    for batch in batches:
        comp, src, dst = (batch.column(c).to_numpy() for c in ("comp", "src", "dst"))
        by = np.argsort(comp, kind="stable")
        ends = [*np.flatnonzero(np.append(True, comp[by][1:] != comp[by][:-1])), len(by)]
        runs = [by[a:b] for a, b in zip(ends, ends[1:], strict=False)] if len(by) else []
        yield pa.record_batch({"comp": pa.array([comp[r[0]] for r in runs], pa.int64()), "src": pa.array([src[r].tobytes() for r in runs], pa.binary()), "dst": pa.array([dst[r].tobytes() for r in runs], pa.binary())})


def packed_plan(table: pa.Table) -> pa.Table:
    """The search plan of a packed component, as bytes, and the blocks to search it in."""
    src, dst = (np.frombuffer(b"".join(x.as_py() for x in table[c]), np.int64) for c in ("src", "dst"))
    comp = table["comp"][0].as_py()
    del table
    nodes, to, first = _places(src, dst)
    del src, dst
    to, first, place, sources, least = _search_plan(to, first)
    blocks = max(1, min(-(-len(sources) // PACKED_BLOCK), PACKED_BLOCKS, -(-len(sources) * len(to) // BLOCK_WORK)))
    arrays = {"ids": nodes, "place": place, "least": least.astype(np.int32), "targets": to.astype(np.int32), "first": first, "sources": sources}
    return pa.table({"comp": [comp], "blocks": pa.array([blocks], pa.int32()), **{k: pa.array([x.tobytes()], pa.binary()) for k, x in arrays.items()}})


PLAN = "comp long, blocks int, ids binary, place binary, least binary, targets binary, first binary, sources binary"


def _bytes_of(table: pa.Table, column: str, kind: type) -> np.ndarray:
    return np.frombuffer(table[column].drop_null()[0].as_py(), kind)


def packed_far(table: pa.Table) -> pa.Table:
    """comp, far as bytes: how far the sources of one block are from each place of a plan."""
    block, blocks = table["block"][0].as_py(), table["blocks"][0].as_py()
    far = _farthest(_bytes_of(table, "targets", np.int32), _bytes_of(table, "first", np.int64), _bytes_of(table, "sources", np.int64)[block::blocks])
    return pa.table({"comp": table["comp"], "far": pa.array([far.tobytes()], pa.binary())})


def _joined_blocks(table: pa.Table) -> pa.Table:
    """id, e of a component from its plan and all its blocks."""
    far = np.maximum.reduce([np.frombuffer(x.as_py(), np.int32) for x in table["far"].drop_null()])
    ecc = np.maximum(far[_bytes_of(table, "place", np.int64)], _bytes_of(table, "least", np.int32))
    return pa.table({"id": pa.array(_bytes_of(table, "ids", np.int64)), "e": pa.array(ecc)})


def _wanted(table: pa.Table, nodes: np.ndarray) -> np.ndarray:
    return np.searchsorted(nodes, np.unique(table["src"].to_numpy()[table["wanted"].to_numpy(zero_copy_only=False)]))


def block_bounds(table: pa.Table) -> pa.Table:
    """id, lower, upper of all nodes of a component from the wanted sources of one block."""
    nodes, to, first = _local(table)
    lo, hi = np.zeros(len(nodes), np.int32), np.full(len(nodes), NO_BOUND, np.int32)
    _tighten(to, first, _wanted(table, nodes)[table["block"][0].as_py() :: table["blocks"][0].as_py()], lo, hi)
    return pa.table({"id": pa.array(nodes, pa.int64()), "lower": pa.array(lo), "upper": pa.array(hi)})


def _task_bounds(batch: int, rounds: int):
    """id, lo, hi, searched of one component from as many rounds of searches at its open nodes."""

    def run(table: pa.Table) -> pa.Table:
        nodes, to, first = _local(table)
        deg = np.diff(np.append(first, len(to)))
        lo, hi = np.zeros(len(nodes), np.int32), np.full(len(nodes), NO_BOUND, np.int32)
        searched = np.zeros(len(nodes), bool)
        for r in range(rounds):
            still = np.flatnonzero(lo < hi)
            if not len(still):
                break
            size = min(batch, 64 * 2**r)
            ends = ((-hi, size - size // 2), (lo, size // 2))
            own = np.unique(np.concatenate([still[np.lexsort((still, -deg[still], by[still]))[:n]] for by, n in ends]))
            _tighten(to, first, own, lo, hi)
            searched[own] = True
        return pa.table({"id": pa.array(nodes, pa.int64()), "lo": pa.array(lo), "hi": pa.array(hi), "searched": pa.array(searched)})

    return run


def _with_components(g: Graph) -> tuple[DataFrame, DataFrame, DataFrame]:
    """comp (id, comp); arcs (comp, src, dst); sizes (_c, n, m) of the components in nodes and arcs."""
    return g.split


def reached(sources: np.ndarray):
    """id, word, level, mask: what the sources, numbered by their places, reach in one component, from all its arcs (src, dst)."""

    def run(table: pa.Table) -> pa.Table:
        nodes, to, first = _local(table)
        at = np.minimum(np.searchsorted(nodes, sources), len(nodes) - 1)
        num = np.flatnonzero(nodes[at] == sources)
        bit, parts = num // WORD * 64 + num % WORD, []
        step = 64 * max(1, min(WIDTH, HELD // len(nodes)))
        for low in range(0, int(bit.max()) + 1, step):
            some = (bit >= low) & (bit < low + step)
            if some.any():
                for level, front in _fronts(to, first, at[num[some]], bit[some] - low):
                    place, word = np.nonzero(front)
                    parts.append((nodes[place], word.astype(np.int32) + low // 64, np.full(len(place), level, np.int32), front[place, word].view(np.int64)))
        return pa.table(dict(zip(("id", "word", "level", "mask"), (np.concatenate(x) for x in zip(*parts, strict=True)), strict=True)))

    return run


def _by_component(rows: DataFrame, groups: int, *keys: str):
    """The rows grouped by the keys, as many tasks as groups up to a limit: a group's work is more than its bytes, by which adaptive execution
    would put many into one task."""
    tasks = groups if groups < TASKS else max(TASKS, int(rows.sparkSession.conf.get("spark.sql.shuffle.partitions")))
    return rows.repartition(max(1, tasks), *keys).groupBy(*keys)


def _blocks(arcs: DataFrame, wanted: DataFrame, block: int = BLOCK) -> DataFrame:
    """The arcs (comp, src, dst) of components with wanted nodes (comp, id), for each block of those nodes: comp, src, dst, wanted, blocks, block."""
    counts = wanted.groupBy(F.col("comp").alias("_c")).agg(F.ceil(F.count(F.lit(1)) / block).cast("int").alias("blocks"))
    marked = arcs.join(wanted.select(F.col("id").alias("_id")), F.col("src") == F.col("_id"), "left").withColumn("wanted", F.col("_id").isNotNull())
    each = F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)).alias("block")
    return marked.join(counts, F.col("comp") == F.col("_c")).select("comp", "src", "dst", "wanted", "blocks", each)


def twins(arcs: DataFrame) -> DataFrame:
    """id, twin: the smallest of the nodes with the same neighbours as the node, itself included.  Hashes of the neighbours propose it, and each arc is then looked up."""
    hashed = [F.bit_xor(F.xxhash64("dst", F.lit(seed))).alias(f"h{seed}") for seed in (0, 1)]
    known = arcs.groupBy(F.col("src").alias("id")).agg(F.count(F.lit(1)).alias("deg"), *hashed)
    known = cut(known.withColumn("twin", F.min("id").over(Window.partitionBy("deg", "h0", "h1"))).select("id", "twin"))
    asked = arcs.join(known.where("id <> twin"), F.col("src") == F.col("id")).select("id", "twin", "dst")
    lookup = arcs.select(F.col("src").alias("_s"), F.col("dst").alias("_d"))
    wrong = asked.join(lookup, (F.col("twin") == F.col("_s")) & (F.col("dst") == F.col("_d")), "left_anti").select(F.col("id").alias("_w")).distinct()
    return known.join(wrong, F.col("id") == F.col("_w"), "left").select("id", F.when(F.col("_w").isNull(), F.col("twin")).otherwise(F.col("id")).alias("twin"))


def _without_twins(g: Graph, large: DataFrame, batch: int, task_work: int) -> DataFrame:
    """id, e of whole components, whose nodes (id) are given, from searches in the graph of one node of each set of twins.  Any path can go by way of
    these, so distances stay; twins are two apart."""
    arcs = g.arcs.join(large, F.col("src") == F.col("id"), "left_semi")
    of = cut(twins(arcs))
    first = of.where("id = twin").select("id")
    few = cut(arcs.join(first, F.col("src") == F.col("id"), "left_semi").join(first, F.col("dst") == F.col("id"), "left_semi"))
    ecc = exact_all_bfs(replace(g, nodes=g.nodes.join(first, "id", "left_semi"), edges=few.where("src < dst"), arcs=few), batch, task_work, reduce=False)
    size = of.groupBy(F.col("twin").alias("_t")).agg(F.count(F.lit(1)).alias("held"))
    each = ecc.withColumnRenamed("id", "_id").join(size, F.col("_id") == F.col("_t"))
    each = each.select("_t", F.when(F.col("held") > 1, F.greatest("e", F.lit(2))).otherwise(F.col("e")).alias("e"))
    return cut(of.join(each, F.col("twin") == F.col("_t")).select("id", "e"))


def exact_all_bfs(g: Graph, batch: int = 63 * 32, task_work: int = TASK_WORK, reduce: bool = True) -> DataFrame:
    """id, e: a search from every node but those that others stand for (``_search_plan``).

    A component whose nodes times arcs are at most ``task_work`` is sent whole to a task, or packed to several that search from a part of its
    nodes each.  Larger components are first reduced to one node of each set with the same neighbours.  What is still larger is searched by joins,
    a batch of sources at a time; distances count both ways, so the farthest source of a node over all batches is its eccentricity.
    """
    if not g.n:
        return g.nodes.select("id", F.lit(0).alias("e"))
    comp, arcs, sizes = _with_components(g)
    work = F.col("n").cast("double") * F.col("m")
    kind = F.when(work <= min(task_work, BLOCK_WORK), "one").when((work <= task_work) & (F.col("m") <= PACKED_ARCS), "some").otherwise("joins")
    sizes = cut(sizes.select("_c", kind.alias("kind")))
    counts = {r["kind"]: r["count"] for r in sizes.groupBy("kind").count().collect()}
    out = g.nodes.sparkSession.createDataFrame([], "id long, e int")
    if "one" in counts:
        out = _by_component(arcs.join(sizes.where("kind = 'one'"), F.col("comp") == F.col("_c"), "left_semi"), counts["one"], "comp")
        out = cut(out.applyInArrow(component_ecc, "id long, e int"))
    if "some" in counts:
        some = sizes.where("kind = 'some'")
        plans = arcs.join(some, F.col("comp") == F.col("_c"), "left_semi").mapInArrow(_packed, "comp long, src binary, dst binary")
        plans = cut(_by_component(plans, counts["some"], "comp").applyInArrow(packed_plan, PLAN))
        blocks = plans.agg(F.sum("blocks")).first()[0]
        each = plans.select("comp", "targets", "first", "sources", "blocks", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)).alias("block"))
        far = _by_component(each, blocks, "comp", "block").applyInArrow(packed_far, "comp long, far binary")
        parts = plans.select("comp", "ids", "place", "least", F.lit(None).cast("binary").alias("far")).unionByName(far, allowMissingColumns=True)
        out = out.union(cut(parts.groupBy("comp").applyInArrow(_joined_blocks, "id long, e int")))
    if "joins" not in counts:
        return out
    large = cut(comp.join(sizes.where("kind = 'joins'"), F.col("comp") == F.col("_c"), "left_semi").select("id"))
    if reduce:
        return out.union(_without_twins(g, large, batch, task_work))
    far = None
    for at in range(0, g.n, batch):
        sources = [r["id"] for r in large.where(F.col("id").between(at, at + batch - 1)).orderBy("id").collect()]  # a batch
        if sources:
            part = farthest(bfs_bits(g, sources))
            far = part if far is None else far.union(part)
            far = cut(far.groupBy("id").agg(F.max("est").alias("est")))
    return out.union(far.select("id", F.col("est").alias("e")))


def exact_bounds(g: Graph, max_rounds: int = 10_000, batch: int = WORD * 32, task_arcs: int = TASK_ARCS) -> tuple[DataFrame, int]:
    """(id, e), searches: lower and upper bounds from each search tighten until they meet everywhere.

    After a search at q, max(d, e(q) - d) <= e <= e(q) + d for every node it reaches.  A round searches from several open
    nodes at once, half of them with the largest upper and half with the smallest lower bounds (ties: larger degree,
    smaller id), so it costs the shuffles of one search.  Rounds double up to ``batch``, so there are few of them.  Distances are
    of the node's own component.

    A component of at most ``task_arcs`` arcs is sent whole to a task for its first rounds; nodes whose bounds have not met then are
    searched from by blocks, a task each.  Larger components have their rounds by joins.
    """
    if not g.n:
        return g.nodes.select("id", F.lit(0).alias("e")), 0
    comp, arcs, sizes = _with_components(g)
    small = cut(sizes.where(F.col("m") <= task_arcs).select("_c"))
    own = arcs.join(small, F.col("comp") == F.col("_c"), "left_semi")
    met = cut(own.groupBy("comp").applyInArrow(_task_bounds(batch, min(TASK_ROUNDS, max_rounds)), "id long, lo int, hi int, searched boolean"))
    out = met.where("lo >= hi").select("id", F.col("lo").alias("e"))
    searches = met.where("searched").count()
    open_ = cut(met.where("lo < hi").select(F.col("id").alias("_i")).join(comp, F.col("_i") == F.col("id")).select("comp", "id"))
    left = open_.count()
    if left and max_rounds <= TASK_ROUNDS:
        raise RuntimeError(f"the bounds have not met after {max_rounds} rounds")
    if left:
        out = out.union(cut(_blocks(own, open_).groupBy("comp", "block").applyInArrow(block_ecc, "id long, e int")))
    large = comp.join(small, F.col("comp") == F.col("_c"), "left_anti").select("id")
    if large.isEmpty():
        return out, searches + left
    more, found = _bounds_by_joins(g, large, max_rounds, batch)
    return out.union(more), searches + left + found


def _bounds_by_joins(g: Graph, nodes: DataFrame, max_rounds: int, batch: int) -> tuple[DataFrame, int]:
    """exact_bounds of whole components, whose nodes (id) are given."""
    from .bfs import unpack
    from .cover import source_eccentricities

    spark = g.nodes.sparkSession
    state = cut(g.nodes.join(nodes, "id", "left_semi").select("id", "deg", F.lit(0).alias("lo"), F.lit(NO_BOUND).alias("hi")))
    searches, rounds = 0, 0
    while rounds < max_rounds:
        size = min(batch, WORD * 2**rounds)
        still = state.where("lo < hi")
        ends = ((F.desc("hi"), size - size // 2), (F.asc("lo"), size // 2))
        picks = list(dict.fromkeys(r["id"] for by, n in ends if n for r in still.orderBy(by, F.desc("deg"), "id").limit(n).collect()))
        if not picks:
            break
        reach = bfs_bits(g, picks)
        known = list(zip(picks, source_eccentricities(reach), strict=True))
        of = F.broadcast(spark.createDataFrame([(s, e) for s, (_, e) in enumerate(known)], "num int, e int"))
        met = unpack(reach.rows).join(of, "num").groupBy(F.col("id").alias("_id")).agg(F.max(F.greatest(F.col("level"), F.col("e") - F.col("level"))).alias("low"), F.min(F.col("e") + F.col("level")).alias("high"))
        # A source's own bounds meet: its search is at level 0 there, so low and high are both e.
        joined = state.join(met, F.col("id") == F.col("_id"), "left")
        state = cut(joined.select("id", "deg", F.greatest("lo", "low").alias("lo"), F.least("hi", "high").alias("hi")))
        searches += len(picks)
        rounds += 1
    if not state.where("lo < hi").isEmpty():
        raise RuntimeError(f"the bounds have not met after {max_rounds} rounds")
    return state.select("id", F.col("lo").alias("e")), searches


def single_source_ecc(g: Graph, source: int) -> DataFrame:
    """id, est: one search's depth for everybody, within a factor two."""
    return g.nodes.select("id", F.lit(bfs_bits(g, [source]).levels).alias("est"))


def _hitting_sources(g: Graph, seed: int | str) -> list[int]:
    size = math.ceil(math.sqrt(g.n) * max(1.0, math.log(g.n)))
    sample = list(dict.fromkeys(draw(g, size, seed)))
    # How far a node is from the sample takes one bit: all of it starts as one source.
    start = g.nodes.sparkSession.createDataFrame([(i, 0, 1) for i in sample], "id long, word int, mask long")
    near = search(g, cut(start)).rows.select("id", F.col("level").alias("d"))
    far = near.orderBy(F.desc("d"), "id").first()["id"]
    reach = bfs_bits(g, [far])
    close = reach.rows.orderBy("level", "id").limit(math.ceil(math.sqrt(g.n))).select("id").collect()
    return list(dict.fromkeys([*sample, far, *[r["id"] for r in close]]))


def hitting_bounds(g: Graph, seed: int | str = 7, task_arcs: int = TASK_ARCS) -> DataFrame:
    """id, lower, upper, mid from a sample of about sqrt(n) ln n nodes, the node farthest from it and that node's sqrt(n) nearest.

    lower = max over these q of max(d, e(q) - d), never above the eccentricity; upper = min of e(q) + d; mid lies halfway.
    A component of at most ``task_arcs`` arcs is searched in tasks, a block of its sources each; larger ones by joins.
    """
    sources = _hitting_sources(g, seed)
    comp, arcs, sizes = _with_components(g)
    small = cut(sizes.where(F.col("m") <= task_arcs).select("_c"))
    picked = g.nodes.sparkSession.createDataFrame([(i,) for i in sources], "_s long")
    picked = cut(comp.join(picked, F.col("id") == F.col("_s")).select("comp", "id"))
    inside = picked.join(small, F.col("comp") == F.col("_c"), "left_semi")
    ends = _blocks(arcs, inside).groupBy("comp", "block").applyInArrow(block_bounds, "id long, lower int, upper int")
    out = ends.groupBy("id").agg(F.max("lower").alias("lower"), F.min("upper").alias("upper"))
    large = [r["id"] for r in picked.join(small, F.col("comp") == F.col("_c"), "left_anti").orderBy("id").select("id").collect()]  # some of the sources
    if large:
        out = out.union(_hitting_by_joins(g, large))
    return out.select("id", "lower", "upper", ((F.col("lower") + F.col("upper")) / 2).alias("mid"))


def _hitting_by_joins(g: Graph, sources: list[int]) -> DataFrame:
    from .bfs import unpack
    from .cover import source_eccentricities

    reach = bfs_bits(g, sources)
    ecc = source_eccentricities(reach)
    of = F.broadcast(g.nodes.sparkSession.createDataFrame(list(enumerate(ecc)), "num int, e int"))
    rows = unpack(reach.rows).join(of, "num")
    return rows.groupBy("id").agg(F.max(F.greatest(F.col("level"), F.col("e") - F.col("level"))).alias("lower"), F.min(F.col("e") + F.col("level")).alias("upper"))


def extremes(ecc: DataFrame) -> DataFrame:
    """diameter, radius, mean_e, center_n, periphery_n."""
    both = ecc.groupBy("e").agg(F.count(F.lit(1)).alias("n"))
    ends = both.agg(F.max("e").alias("diameter"), F.min("e").alias("radius"), F.round(F.sum(F.col("e") * F.col("n")) / F.sum("n"), 6).alias("mean_e"), F.max_by("n", "e").alias("periphery_n"), F.min_by("n", "e").alias("center_n"))
    return ends


def center(ecc: DataFrame) -> DataFrame:
    least = F.broadcast(ecc.agg(F.min("e").alias("_e")))
    return ecc.join(least, F.col("e") == F.col("_e"), "left_semi")


def periphery(ecc: DataFrame) -> DataFrame:
    most = F.broadcast(ecc.agg(F.max("e").alias("_e")))
    return ecc.join(most, F.col("e") == F.col("_e"), "left_semi")
