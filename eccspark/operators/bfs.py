"""Breadth-first searches from many sources at once.

Bit layout: source number s is bit s % 63 of word s // 63, so one row (id, word, level, mask) says which sources first
reach a node at a level, and one shuffle a level serves all sources.  In an undirected graph the neighbours of level L
lie in levels L-1 to L+1, so the last two levels are all that has to be told apart from what is new; no table of
visited nodes is kept or joined.
"""

from __future__ import annotations

from dataclasses import dataclass, field
from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..plans.runtime import cut
from .graph import Graph

#: Sources in a word; the sign bit stays free.
WORD = 63
#: Levels after which a search without a limit of its own raises an error rather than run one job a level for ever.
MAX_LEVEL = 10_000
#: Arcs, and nodes times words of sources, of the largest component that a task searches by itself.
TASK_ARCS, TASK_MASKS = 1 << 22, 1 << 20


def _limit(max_level: int | None) -> int:
    return MAX_LEVEL if max_level is None else max_level


def _end(level: int, max_level: int | None) -> None:
    """Refuse a search that has not ended; one that was asked for so many levels is complete."""
    if max_level is None and level >= MAX_LEVEL:
        raise RuntimeError(f"the search has not ended after {MAX_LEVEL} levels")


@dataclass
class Reach:
    """rows (id, word, level, mask); sources in order of their number; per source its level counts and, when truncated,
    its cap (level that stands for all nodes it has not reached)."""

    rows: DataFrame
    sources: list[int]
    level_counts: list[list[int]] = field(default_factory=list)
    caps: dict[int, int] = field(default_factory=dict)
    levels: int = 0

    @property
    def words(self) -> int:
        return -(-len(self.sources) // WORD)


def _seed(g: Graph, sources: list[int]) -> DataFrame:
    rows: dict[tuple[int, int], int] = {}
    for s, src in enumerate(sources):
        key = (src, s // WORD)
        rows[key] = rows.get(key, 0) | 1 << s % WORD
    return g.nodes.sparkSession.createDataFrame([(i, w, m) for (i, w), m in rows.items()], "id long, word int, mask long")


def _by_word(masks: dict[int, int]) -> Column:
    """The mask of column word, 0 where there is none."""
    if not masks:
        return F.lit(0).cast("long")
    return F.coalesce(F.element_at(F.create_map(*[F.lit(x) for w, m in masks.items() for x in (w, m)]), F.col("word")).cast("long"), F.lit(0).cast("long"))


def _step(g: Graph, front: DataFrame, back: DataFrame | None, send: Column) -> DataFrame:
    """What is new one level on: id, word, mask."""
    out = front.select("id", "word", send.alias("mask")).where("mask <> 0")
    sent = out.join(g.arcs, F.col("id") == F.col("src")).select(F.col("dst").alias("id"), "word", F.col("mask").alias("new"), F.lit(0).cast("long").alias("old"))
    known = [front] if back is None else [front, back]
    rows = reduce(DataFrame.union, [sent, *[x.select("id", "word", F.lit(0).cast("long"), "mask") for x in known]])
    both = rows.groupBy("id", "word").agg(F.bit_or("new").alias("new"), F.bit_or("old").alias("old"))
    return both.select("id", "word", F.col("new").bitwiseAND(F.bitwise_not("old")).alias("mask")).where("mask <> 0")


def bits_of(mask: str = "mask") -> Column:
    """The numbers of the bits that are set."""
    return F.filter(F.sequence(F.lit(0), F.lit(WORD - 1)), lambda b: F.expr(f"{mask}").bitwiseAND(F.call_function("shiftleft", F.lit(1).cast("long"), b)) != 0)


def unpack(rows: DataFrame) -> DataFrame:
    """(id, word, level, mask) to (num, id, level), num being the source's number."""
    return rows.select(F.explode(F.transform(bits_of(), lambda b: F.col("word") * WORD + b)).alias("num"), "id", "level")


def _in_tasks(g: Graph, sources: list[int]) -> Reach | None:
    """Full searches, each component that has sources in a task; none if one of these components is too large."""
    import numpy as np

    from .exact import _by_component, reached

    comp, arcs, sizes = g.split
    seeds = F.broadcast(g.nodes.sparkSession.createDataFrame([(s,) for s in set(sources)], "_s long"))
    held = cut(comp.join(seeds, F.col("id") == F.col("_s")).select(F.col("comp").alias("_h")).distinct().join(sizes, F.col("_h") == F.col("_c")).select("_h", "n", "m"))
    words = -(-len(sources) // WORD)
    fits = held.agg(F.count(F.lit(1)).alias("groups"), F.bool_and((F.col("m") <= TASK_ARCS) & (F.col("n") * words <= TASK_MASKS)).alias("all")).first()
    if not fits["all"]:
        return None
    own = arcs.join(held.select("_h"), F.col("comp") == F.col("_h"), "left_semi")
    rows = cut(_by_component(own, fits["groups"], "comp").applyInArrow(reached(np.array(sources, np.int64)), "id long, word int, level int, mask long"))
    levels = rows.agg(F.max("level")).first()[0]
    _end(levels, None)
    return Reach(rows, sources, [[1] for _ in sources], levels=levels)


def bfs_bits(g: Graph, sources: list[int], max_level: int | None = None, tau: float | list[float] | None = None, halt: str = "finish", counted: bool = False) -> Reach:
    """Searches from all sources.  With ``tau`` a source stops when its ball has that many nodes: after finishing
    that level (halt 'finish', cap one more) or without regard to the rest of it ('early', cap the level itself).  A list has a
    cutoff for each source, math.inf for none; a node may then be a source more than once.
    Level counts of each source are kept if counted or truncated: as many rows as sources come to the driver a level.
    Full searches without them go in tasks if the sources' components fit."""
    if sources and tau is None and max_level is None and not counted:
        inside = _in_tasks(g, sources)
        if inside is not None:
            return inside
    front = cut(_seed(g, sources))
    levels = [front.withColumn("level", F.lit(0))]
    out = Reach(front, sources)
    count = counted or tau is not None
    balls = [1] * len(sources)
    out.level_counts = [[1] for _ in sources]
    live = {w: sum(1 << s % WORD for s in range(len(sources)) if s // WORD == w) for w in range(out.words)}
    limits = tau if isinstance(tau, list) else [tau] * len(sources)
    for s, limit in enumerate(limits):
        if limit is not None and limit <= 1:
            live[s // WORD] &= ~(1 << s % WORD)
            out.caps[s] = 0 if halt == "early" else 1
    back, level = None, 0
    while level < _limit(max_level) and (tau is None or any(live.values())):
        send = F.col("mask") if tau is None else F.col("mask").bitwiseAND(_by_word(live))
        new = cut(_step(g, front, back, send))
        if new.isEmpty():
            break
        level += 1
        levels.append(new.withColumn("level", F.lit(level)))
        if count:
            sums = unpack(levels[-1]).groupBy("num").agg(F.count(F.lit(1)).alias("n")).collect()
            for r in sums:
                s = r["num"]
                balls[s] += r["n"]
                out.level_counts[s].append(r["n"])
                if tau is not None and balls[s] >= limits[s] and s not in out.caps:
                    out.caps[s] = level if halt == "early" else level + 1
                    live[s // WORD] &= ~(1 << s % WORD)
        front, back = new, front
        _end(level, max_level)
    out.levels = level
    out.rows = reduce(DataFrame.union, levels).select("id", "word", "level", "mask")
    return out


def search(g: Graph, front: DataFrame) -> Reach:
    """Full searches from a seeded front (id, word, mask), whose sources the driver need not know."""
    levels, back, level = [front.withColumn("level", F.lit(0))], None, 0
    while True:
        new = cut(_step(g, front, back, F.col("mask")))
        if new.isEmpty():
            break
        level += 1
        _end(level, None)
        levels.append(new.withColumn("level", F.lit(level)))
        front, back = new, front
    return Reach(reduce(DataFrame.union, levels).select("id", "word", "level", "mask"), [], levels=level)


def bfs_rows(g: Graph, sources: DataFrame, max_level: int | None = None) -> DataFrame:
    """src, id, d: one row for each source and node it reaches, by joins on rows."""
    front = cut(sources.select("src").distinct().select("src", F.col("src").alias("id")))
    back, levels, level = None, [front.withColumn("d", F.lit(0))], 0
    while level < _limit(max_level):
        arcs = g.arcs.select(F.col("src").alias("_at"), F.col("dst"))
        sent = front.join(arcs, F.col("id") == F.col("_at")).select("src", F.col("dst").alias("id")).distinct()
        known = front if back is None else front.union(back)
        new = cut(sent.join(known, ["src", "id"], "left_anti"))
        if new.isEmpty():
            break
        level += 1
        levels.append(new.withColumn("d", F.lit(level)))
        front, back = new, front
        _end(level, max_level)
    return reduce(DataFrame.union, levels).select("src", "id", "d")


def distances(reach: Reach) -> DataFrame:
    """src, id, d from the bit layout; a source drawn more than once has its rows once."""
    spark = reach.rows.sparkSession
    first: dict[int, int] = {}
    for s, src in enumerate(reach.sources):
        first.setdefault(src, s)
    names = spark.createDataFrame([(s, src) for src, s in first.items()], "num int, src long")
    return unpack(reach.rows).join(F.broadcast(names), "num").select("src", "id", F.col("level").alias("d"))


def level_profile(dist: DataFrame) -> DataFrame:
    """src, level, level_n, ball_n: sizes of levels and balls."""
    from pyspark.sql import Window

    sizes = dist.groupBy("src", F.col("d").alias("level")).agg(F.count(F.lit(1)).alias("level_n"))
    return sizes.withColumn("ball_n", F.sum("level_n").over(Window.partitionBy("src").orderBy("level").rowsBetween(Window.unboundedPreceding, 0)))


def parents(g: Graph, dist: DataFrame) -> DataFrame:
    """src, id, d, parent: the smallest neighbour one level nearer; null for the source itself."""
    near = dist.select(F.col("src").alias("_s"), F.col("id").alias("_i"), (F.col("d") + 1).alias("_d"))
    up = g.arcs.select(F.col("src").alias("_p"), F.col("dst").alias("_to")).join(near, F.col("_p") == F.col("_i")).groupBy("_s", "_to", "_d").agg(F.min("_p").alias("parent"))
    return dist.join(up, (F.col("src") == F.col("_s")) & (F.col("id") == F.col("_to")) & (F.col("d") == F.col("_d")), "left").select("src", "id", "d", "parent")


def edge_traversals(g: Graph, reach: Reach, below: int | None = None) -> int:
    """Arcs scanned: the degree of every node once for each source that expands it; nodes from level ``below`` on are
    not expanded."""
    expanded = reach.rows if below is None else reach.rows.where(F.col("level") < below)
    if reach.caps:
        stop: dict[tuple[int, int], int] = {}
        for s, counts in enumerate(reach.level_counts):
            last = len(counts) - 1 if s in reach.caps else MAX_LEVEL
            for level in range(min(last, reach.levels + 1)):
                key = (s // WORD, level)
                stop[key] = stop.get(key, 0) | 1 << s % WORD
        spark = g.nodes.sparkSession
        on = spark.createDataFrame([(w, v, m) for (w, v), m in stop.items()] or [(0, -1, 0)], "word int, level int, on long")
        expanded = expanded.join(F.broadcast(on), ["word", "level"]).select("id", F.col("mask").bitwiseAND(F.col("on")).alias("mask"))
    return expanded.join(g.nodes.select("id", "deg"), "id").agg(F.sum(F.col("deg") * F.bit_count("mask"))).first()[0] or 0
