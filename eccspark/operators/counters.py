"""Probabilistic counters: a node's estimate is the last round in which its counter of reached nodes changed."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..plans.runtime import cut, filed, unfiled
from .bfs import WORD, _end, _step
from .exact import HELD, TASK_ARCS, _fronts, _local, _with_components
from .graph import Graph

#: log2 of a sketch's registers, and the hashes that a sketch keeps whole before it goes over to registers.
LG, WHOLE = 12, 384
#: Words of registers that a search by joins carries at once.
WORDS = 22


def _trailing(digest_part) -> object:
    """Number of trailing zero bits of a 32-bit number, 31 at most."""
    x = digest_part
    low = x.bitwiseAND(-x)
    return F.when(x == 0, F.lit(31)).otherwise(F.least(F.lit(31), F.round(F.log2(low)).cast("int")))


def counter_ecc(g: Graph, kind: str = "fm", registers: int = 4, quantile: float = 1.0, max_level: int = 10_000) -> DataFrame:
    """id, est.  'fm' keeps ``registers`` bit words a node, joined by bit_or; 'hll' keeps a sketch, joined by union.

    With a quantile below 1 the estimate is the first round in which the counter holds that share of its last count.
    """
    if kind == "hll" and quantile >= 1:
        return sketch_ecc(g)
    if kind == "fm":
        bit = lambda j: F.call_function("shiftleft", F.lit(1).cast("long"), _trailing(F.conv(F.substring(F.md5(F.concat(F.lit(f"{j}:"), F.col("label"))), 1, 8), 16, 10).cast("long")))
        state = g.nodes.select("id", *[bit(j).alias(f"c{j}") for j in range(registers)])
        names = [f"c{j}" for j in range(registers)]
        join = {c: F.bit_or(c) for c in names}
        # The lowest bit still unset, averaged over words, gives the count.
        unset = lambda c: F.round(F.log2((F.bitwise_not(c)).bitwiseAND(F.col(c) + 1)))
        count = F.pow(F.lit(2.0), sum((unset(c) for c in names), F.lit(0.0)) / registers) / 0.77351
    else:
        state = g.nodes.groupBy("id").agg(F.hll_sketch_agg("id", F.lit(12)).alias("c0"))
        names, join = ["c0"], {"c0": F.hll_union_agg("c0")}
        count = F.hll_sketch_estimate("c0").cast("double")
    state = cut(state)
    # What shows a change: the words themselves, or a sketch's estimate.
    mark = F.concat_ws(",", *[F.col(c).cast("string") for c in names]) if kind == "fm" else count.cast("string")
    seen = state.select("id", count.alias("n"), mark.alias("mark"), F.lit(0).alias("level"))
    history, level = [seen], 0
    last = seen
    while level < max_level:
        sent = g.arcs.join(state, F.col("dst") == F.col("id")).select(F.col("src").alias("id"), *names)
        state = cut(state.select("id", *names).union(sent).groupBy("id").agg(*[join[c].alias(c) for c in names]))
        level += 1
        now = state.select("id", count.alias("n"), mark.alias("mark"), F.lit(level).alias("level"))
        before = last.select(F.col("id").alias("_id"), F.col("mark").alias("_mark"))
        moved = cut(now.join(before, F.col("id") == F.col("_id")).where("mark <> _mark").select("id", "n", "mark", "level"))
        if moved.isEmpty():
            break
        history.append(moved)
        last = cut(now)
    else:
        raise RuntimeError(f"counters still change after {max_level} levels")
    rows = history[0]
    for h in history[1:]:
        rows = rows.union(h)
    if quantile >= 1:
        return rows.groupBy("id").agg(F.max("level").alias("est"))
    ends = rows.groupBy(F.col("id").alias("_id")).agg(F.max_by("n", "level").alias("end"))
    return rows.join(ends, F.col("id") == F.col("_id")).where(F.col("n") >= F.lit(quantile) * F.col("end")).groupBy("id").agg(F.min("level").alias("est"))


def _hashes(g: Graph) -> DataFrame:
    """id, hash: what a sketch keeps of each id; the lowest LG bits name a register, those from 26 on are its value."""
    one = g.nodes.groupBy("id").agg(F.hll_sketch_agg("id", F.lit(LG)).alias("c"))
    byte = lambda i: F.hex(F.substring("c", i, 1))
    # A sketch of one id is a list: eight bytes of header and the hash, lowest byte first.
    return one.select("id", F.conv(F.concat(*[byte(i) for i in (12, 11, 10, 9)]), 16, 10).cast("long").alias("hash"))


def _lasting(comp: DataFrame, hashes: DataFrame) -> DataFrame:
    """comp, id, num: nodes whose hash stays in their component's last sketch, and the number there of the register (or of the hash,
    where the sketch keeps hashes whole) that they fill."""
    held = cut(comp.join(hashes.withColumnRenamed("id", "_id"), F.col("id") == F.col("_id")).select("comp", "id", "hash"))
    size = held.groupBy(F.col("comp").alias("_c")).agg(F.count_distinct("hash").alias("hashes"))
    few = cut(size.where(F.col("hashes") <= WHOLE).select("_c"))
    whole = held.join(few, F.col("comp") == F.col("_c"), "left_semi")
    whole = whole.select("comp", "id", (F.dense_rank().over(Window.partitionBy("comp").orderBy("hash")) - 1).alias("num"))
    many = held.join(few, F.col("comp") == F.col("_c"), "left_anti")
    many = many.select("comp", "id", F.col("hash").bitwiseAND((1 << LG) - 1).cast("int").alias("num"), F.shiftright("hash", 26).alias("value"))
    best = many.groupBy(F.col("comp").alias("_c"), F.col("num").alias("_n")).agg(F.max("value").alias("_v"))
    return whole.union(many.join(best, (F.col("comp") == F.col("_c")) & (F.col("num") == F.col("_n")) & (F.col("value") == F.col("_v"))).select("comp", "id", "num"))


def last_changes(table: pa.Table) -> pa.Table:
    """id, est of a component's nodes from all its arcs (src, dst) and what src fills (``num``, or null)."""
    nodes, to, first = _local(table)
    _, row = np.unique(table["src"].to_numpy(), return_index=True)
    num = table["num"].fill_null(-1).to_numpy()[row]
    est = np.zeros(len(nodes), np.int32)
    step = 64 * max(1, HELD // len(to))
    for low in range(0, int(num.max()) + 1, step):
        own = np.flatnonzero((num >= low) & (num < low + step))
        if len(own):
            for level, front in _fronts(to, first, own, num[own] - low):
                at = front.any(axis=1)
                est[at] = np.maximum(est[at], level)
    return pa.table({"id": pa.array(nodes, pa.int64()), "est": pa.array(est)})


def _changes_by_joins(g: Graph, lasting: DataFrame) -> DataFrame:
    """last_changes of whole components, by joins: WORDS words at a time, of which two levels are kept."""
    word = F.floor(F.col("num") / WORD).cast("int")
    bit = F.call_function("shiftleft", F.lit(1).cast("long"), (F.col("num") % WORD).cast("int"))
    seeds = cut(lasting.groupBy("id", word.alias("word")).agg(F.bit_or(bit).alias("mask")))
    out = None
    for at in range(0, -(-(1 << LG) // WORD), WORDS):
        front, back, level, met = filed(seeds.where(F.col("word").between(at, at + WORDS - 1))), None, 0, []
        while not front.isEmpty():
            met.append(filed(front.select("id", F.lit(level).alias("est")).distinct()))
            _end(level, None)
            new = filed(_step(g, front, back, F.col("mask")))
            if back is not None:
                unfiled(back)
            front, back, level = new, front, level + 1
        for t in (front, back):
            if t is not None:
                unfiled(t)
        parts = met if out is None else [out, *met]
        if met:
            rows = parts[0]
            for t in parts[1:]:
                rows = rows.union(t)
            out = filed(rows.groupBy("id").agg(F.max("est").alias("est")))
            for t in parts:
                unfiled(t)
    return out


def sketch_ecc(g: Graph, task_arcs: int = TASK_ARCS) -> DataFrame:
    """id, est: the last round in which the node's sketch of reached ids changes, without the sketches of nodes.

    A register has its last value from the round on in which the node reaches one that fills it: a node whose hash is the largest of
    its component there.  So est is the largest, over registers, of the distances to the nearest such node, and a search from all registers at
    once, a bit each, finds it.  Components whose sketch keeps hashes whole have a bit for each hash.  Components of at most ``task_arcs`` arcs
    are searched each in a task, larger ones by joins.
    """
    if not g.n:
        return g.nodes.select("id", F.lit(0).alias("est"))
    comp, arcs, sizes = _with_components(g)
    small = cut(sizes.where(F.col("m") <= task_arcs).select("_c"))
    lasting = cut(_lasting(comp, _hashes(g)))
    inside = arcs.join(small, F.col("comp") == F.col("_c"), "left_semi")
    filled = inside.join(lasting.select(F.col("id").alias("_id"), "num"), F.col("src") == F.col("_id"), "left")
    out = cut(filled.select("comp", "src", "dst", "num").groupBy("comp").applyInArrow(last_changes, "id long, est int"))
    large = lasting.join(small, F.col("comp") == F.col("_c"), "left_anti")
    return out if large.isEmpty() else out.union(_changes_by_joins(g, large))
