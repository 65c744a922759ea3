"""Drawing sources, and how many the bounds ask for."""

from __future__ import annotations

import hashlib
import math

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .graph import Graph


def draw_ids(n: int, k: int, seed: int | str) -> list[int]:
    """k independent ranks below n: the first 32 bits of md5('seed:i') modulo n."""
    return [int(hashlib.md5(f"{seed}:{i}".encode()).hexdigest()[:8], 16) % n for i in range(k)] if n else []


def draw_sources(g: Graph, k: int, seed: int | str = 7, replace: bool = True) -> DataFrame:
    """draw, src.  Without replacement: nodes by md5 of 'seed:label', then label."""
    spark = g.nodes.sparkSession
    if replace:
        return spark.createDataFrame(list(enumerate(draw_ids(g.n, k, seed))), "draw int, src long")
    ranked = g.nodes.orderBy(F.md5(F.concat(F.lit(f"{seed}:"), F.col("label"))), "label").limit(k)
    return spark.createDataFrame([(i, r["id"]) for i, r in enumerate(ranked.select("id").collect())], "draw int, src long")


def draw_per_component(g: Graph, comp: DataFrame, k: int, seed: int | str = 7) -> DataFrame:
    """comp, draw, src: k nodes of each component without replacement, in order of md5 of 'seed:label'."""
    from pyspark.sql import Window

    order = Window.partitionBy("comp").orderBy(F.md5(F.concat(F.lit(f"{seed}:"), F.col("label"))), "label")
    ranked = g.nodes.join(comp, "id").withColumn("draw", F.row_number().over(order) - 1)
    return ranked.where(F.col("draw") < k).select("comp", "draw", F.col("id").alias("src"))


def sample_size_sampled(eps: float, n: int) -> int:
    """Sources that make the sampled estimate close for all nodes with probability 1 - 1/n."""
    return math.ceil(3 * math.log(n) / eps)


def sample_size_cover(eps: float, kappa: int, n: int, rho: float | None = None) -> int:
    """Sources for a cover-guided run that is right on all but eps n nodes; rho is the greedy factor, ln k by default."""
    if rho is not None:
        return math.ceil(3 * rho * kappa * math.log(n) / eps)
    k = 3.0
    for _ in range(100):
        k = 3 * max(1.0, math.log(k)) * kappa * math.log(n) / eps
    return math.ceil(k)


def ball_cutoff(eps: float) -> tuple[int, float]:
    """(t, tau) of the truncated balls."""
    t = math.ceil(16 / eps)
    return t, t * math.log(t)


def sample_size_truncated(eps: float, n: int) -> int:
    return math.ceil(6 * math.log(n) / eps)


def sample_size_tester(eps: float, eta: float, strict: bool = False) -> int:
    """``strict`` covers 16/eps that is no whole number."""
    if strict:
        return math.ceil(ball_cutoff(eps)[0] * math.log(1 / eta) / 8)
    return math.ceil(2 * math.log(1 / eta) / eps)
