"""Truncated balls kept as files, to answer tests without the graph."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .bfs import Reach, bfs_bits, unpack
from .estimators import _distinct, capped
from .graph import Graph
from .sample import draw_ids


@dataclass
class Sketch:
    """balls (src, id, d), partitioned by bucket of src; caps (src, cap) with null for a complete search; nodes (id)."""

    balls: DataFrame
    caps: DataFrame
    nodes: DataFrame


def build_sketch(g: Graph, k: int, tau: float, path: str, seed: int | str = 7, buckets: int = 16) -> Sketch:
    """Writes the balls of k drawn sources; about k times tau rows and each ball's last level, however large the graph."""
    reach = bfs_bits(g, _distinct(draw_ids(g.n, k, seed)), tau=tau)
    spark = g.nodes.sparkSession
    names = spark.createDataFrame([(s, src, reach.caps.get(s)) for s, src in enumerate(reach.sources)], "num int, src long, cap int")
    balls = unpack(reach.rows).join(F.broadcast(names.select("num", "src")), "num").select("src", "id", F.col("level").alias("d"), F.pmod("src", F.lit(buckets)).alias("bucket"))
    balls.write.mode("overwrite").partitionBy("bucket").parquet(f"{path}/balls")
    names.select("src", "cap").write.mode("overwrite").parquet(f"{path}/caps")
    g.nodes.select("id").write.mode("overwrite").parquet(f"{path}/nodes")
    return load_sketch(spark, path)


def load_sketch(spark: SparkSession, path: str) -> Sketch:
    return Sketch(spark.read.parquet(f"{path}/balls").drop("bucket"), spark.read.parquet(f"{path}/caps"), spark.read.parquet(f"{path}/nodes"))


def sketch_est(sk: Sketch) -> DataFrame:
    """id, est from the files alone.

    For each node the distances inside balls, and the largest cap among sources whose ball lacks it: a node in c balls
    needs no more than its own sources and the c + 1 largest caps.
    """
    caps = sk.caps.where("cap is not null")
    ranked = sorted(((r["cap"], r["src"]) for r in caps.collect()), reverse=True)  # one row a source
    order = F.array(*[F.lit(s).cast("long") for _, s in ranked]) if ranked else F.array().cast("array<long>")
    values = F.array(*[F.lit(c) for c, _ in ranked]) if ranked else F.array().cast("array<int>")
    met = sk.balls.groupBy("id").agg(F.max("d").alias("inside"), F.collect_set("src").alias("held"))
    free = F.filter(F.arrays_zip(order.alias("s"), values.alias("c")), lambda x: ~F.array_contains("held", x["s"]))
    known = met.select("id", F.greatest("inside", F.coalesce(F.get(free, F.lit(0))["c"], F.lit(0))).alias("est"))
    top = ranked[0][0] if ranked else 0
    return sk.nodes.join(known, "id", "left").select("id", F.coalesce("est", F.lit(top)).alias("est"))


def sketch_accepts(sk: Sketch, v: int, r: int) -> bool:
    """The tester's verdict for one node and r."""
    row = sketch_est(Sketch(sk.balls.where(F.col("id") == v), sk.caps, sk.nodes.where(F.col("id") == v))).first()
    return row is not None and row["est"] <= r


def estimate_of(g: Graph, reach: Reach) -> DataFrame:
    return capped(g, reach)
