"""Building graphs: dense ids, arcs, components."""

from __future__ import annotations

from dataclasses import dataclass
from functools import cached_property

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..plans.runtime import cut, filed, unfiled


@dataclass(frozen=True)
class Graph:
    """nodes (id, label, deg), edges (src < dst), arcs (src, dst) both ways; n nodes and m edges."""

    nodes: DataFrame
    edges: DataFrame
    arcs: DataFrame
    n: int
    m: int

    @cached_property
    def split(self) -> tuple[DataFrame, DataFrame, DataFrame]:
        """comp (id, comp); arcs (comp, src, dst); sizes (_c, n, m) of the components in nodes and arcs."""
        comp = cut(components(self))
        arcs = filed(self.arcs.join(comp.withColumnRenamed("id", "_id"), F.col("src") == F.col("_id")).select("comp", "src", "dst"))
        nodes = comp.groupBy("comp").agg(F.count(F.lit(1)).alias("n"))
        sizes = arcs.groupBy(F.col("comp").alias("_c")).agg(F.count(F.lit(1)).alias("m")).join(nodes, F.col("_c") == F.col("comp"))
        return comp, arcs, cut(sizes.select("_c", "n", "m"))


#: Labels of a slice that one task numbers.
SLICE = 1_000_000
#: Edges that a task joins at once, and of the largest forest that one task joins to components.
FOREST, TASK_EDGES = 1 << 20, 1 << 22


def dense_ids(labels: DataFrame, slices: int | None = None) -> DataFrame:
    """id, label: ranks of the labels in byte order from 0.

    Labels are dealt by range; each range is numbered by itself and the ranges' counts, one row each, give its start.
    """
    if slices is None:
        labels = cut(labels)
        slices = max(64, -(-labels.count() // SLICE))
    ranged = cut(labels.repartitionByRange(slices, "label").select("label", F.spark_partition_id().alias("part")))
    counts = ranged.groupBy("part").agg(F.count(F.lit(1)).alias("n")).collect()  # one row for each of the slices
    starts, total = {}, 0
    for r in sorted(counts, key=lambda r: r["part"]):
        starts[r["part"]] = total
        total += r["n"]
    if not starts:
        return labels.select(F.lit(0).cast("long").alias("id"), "label")
    first = F.create_map(*[F.lit(x) for p, s in starts.items() for x in (p, s)])
    place = F.row_number().over(Window.partitionBy("part").orderBy("label"))
    return ranged.select((F.element_at(first, F.col("part")) + place - 1).cast("long").alias("id"), "label")


def build(labelled: DataFrame) -> Graph:
    """From (src_label, dst_label): loops and repeats go, edges count both ways."""
    pairs = labelled.where("src_label is not null and dst_label is not null and src_label <> dst_label").select("src_label", "dst_label")
    pairs = filed(pairs.distinct())
    labels = pairs.select(F.col("src_label").alias("label")).union(pairs.select("dst_label")).distinct()
    ids = filed(dense_ids(labels))
    a, b = ids.select(F.col("id").alias("a"), F.col("label").alias("la")), ids.select(F.col("id").alias("b"), F.col("label").alias("lb"))
    both = pairs.join(a, F.col("src_label") == F.col("la")).join(b, F.col("dst_label") == F.col("lb"))
    g = _of(ids, both.select(F.least("a", "b").alias("src"), F.greatest("a", "b").alias("dst")).distinct())
    unfiled(pairs)
    unfiled(ids)
    return g


def _of(ids: DataFrame, edges: DataFrame) -> Graph:
    edges = cut(edges)
    # Arcs stay where their edges are, dealt by both ends: a hub's arcs lie in many files, so a join on a hub can be split among tasks.
    arcs = cut(edges.union(edges.select(F.col("dst"), F.col("src"))).toDF("src", "dst"))
    degrees = arcs.groupBy(F.col("src").alias("_id")).agg(F.count(F.lit(1)).alias("deg"))
    nodes = cut(ids.join(degrees, F.col("id") == F.col("_id")).select("id", "label", "deg"))
    return Graph(nodes, edges, arcs, nodes.count(), edges.count())


def adjacency(g: Graph) -> DataFrame:
    """src, nbrs: sorted neighbours, for neighbour queries."""
    return g.arcs.groupBy("src").agg(F.array_sort(F.collect_set("dst")).alias("nbrs"))


def _roots(src: np.ndarray, dst: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Ids of all ends, and of each the smallest id that the edges join it to."""
    nodes = np.unique(np.concatenate([src, dst]))
    a, b = np.searchsorted(nodes, src), np.searchsorted(nodes, dst)
    root = np.arange(len(nodes))
    while len(a):
        np.minimum.at(root, np.maximum(a, b), np.minimum(a, b))
        while not np.array_equal(up := root[root], root):
            root = up
        a, b = root[a], root[b]
        apart = a != b
        a, b = a[apart], b[apart]
    return nodes, nodes[root]


def _joined(batches, size: int, keep_roots: bool):
    """src, dst: each node and its root, for at most about ``size`` edges at once."""
    held, n = [], 0

    def out():
        nodes, root = _roots(*(np.concatenate([x[i] for x in held]) for i in (0, 1)))
        some = slice(None) if keep_roots else nodes != root
        return pa.record_batch({"src": pa.array(nodes[some]), "dst": pa.array(root[some])})

    for batch in batches:
        held.append((batch.column("src").to_numpy(), batch.column("dst").to_numpy()))
        n += batch.num_rows
        if n >= size:
            yield out()
            held, n = [], 0
    if held:
        yield out()


def components(g: Graph, task_edges: int = TASK_EDGES) -> DataFrame:
    """id, comp: the smallest id of the node's component.  Edges that tasks find to join nothing new go; one task joins what is left if it is at most
    ``task_edges``.  Else each round every node goes into its smallest neighbour (and that one's, twice), and the arcs are drawn anew between
    those that are left; the smallest id of a component stays to the end."""
    forest = filed(g.edges.mapInArrow(lambda batches: _joined(batches, FOREST, False), "src long, dst long"))
    if forest.count() <= task_edges:
        whole = lambda batches: _joined(batches, task_edges + 1, True)
        out = filed(forest.coalesce(1).mapInArrow(whole, "src long, dst long").toDF("id", "comp"))
        unfiled(forest)
        return out
    arcs, maps = filed(forest.union(forest.select("dst", "src"))), []
    unfiled(forest)
    while True:
        least = arcs.groupBy(F.col("src").alias("id")).agg(F.min("dst").alias("m")).select("id", F.least("id", "m").alias("to"))
        to = filed(least)
        if to.isEmpty():
            break
        for _ in range(2):
            up = to.select(F.col("id").alias("top"), F.col("to").alias("above"))
            jumped = filed(to.join(up, F.col("to") == F.col("top")).select("id", F.col("above").alias("to")))
            unfiled(to)
            to = jumped
        a, b = to.select(F.col("id").alias("a"), F.col("to").alias("ta")), to.select(F.col("id").alias("b"), F.col("to").alias("tb"))
        left = arcs.join(a, F.col("src") == F.col("a")).join(b, F.col("dst") == F.col("b")).where("ta <> tb").select(F.col("ta").alias("src"), F.col("tb").alias("dst")).distinct()
        left = filed(left)
        unfiled(arcs)
        maps.append(to)
        arcs = left
    # From the last and smallest map back to the first, which has every node.
    out = to
    for before in reversed(maps):
        last = out.select(F.col("id").alias("top"), F.col("to").alias("above"))
        whole = filed(before.join(last, F.col("to") == F.col("top"), "left").select("id", F.coalesce("above", "to").alias("to")))
        unfiled(out)
        unfiled(before)
        out = whole
    unfiled(arcs)
    return out.select("id", F.col("to").alias("comp"))


def largest_component(g: Graph) -> Graph:
    """The component with the most nodes (then the smallest first id), renumbered."""
    comp = cut(components(g))
    best = comp.groupBy("comp").agg(F.count(F.lit(1)).alias("size")).orderBy(F.desc("size"), "comp").first()
    if best is None or best["size"] == g.n:
        return g
    kept = comp.where(F.col("comp") == best["comp"]).select("id")
    labels = g.nodes.join(kept, "id", "left_semi").select(F.col("id").alias("old"), "label")
    ids = cut(dense_ids(labels.select("label")).join(labels, "label").select("id", "label", "old"))
    a, b = ids.select(F.col("id").alias("a"), F.col("old").alias("oa")), ids.select(F.col("id").alias("b"), F.col("old").alias("ob"))
    edges = g.edges.join(a, F.col("src") == F.col("oa")).join(b, F.col("dst") == F.col("ob")).select(F.least("a", "b").alias("src"), F.greatest("a", "b").alias("dst"))
    return _of(ids.select("id", "label"), edges)
