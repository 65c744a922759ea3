"""Functions for SQL users: an aggregate over bit words, table functions, a recursive query, and a call by name."""

from __future__ import annotations

from collections import deque

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..operators.graph import Graph, components


@F.pandas_udf(T.LongType())
def bit_or_words(x: pd.Series) -> int:
    out = 0
    for v in x.dropna().astype("int64"):
        out |= int(v)
    return out


@F.udtf(returnType=T.StructType([T.StructField("bit", T.IntegerType())]))
class UnpackMask:
    """The numbers of a mask's set bits."""

    def eval(self, mask: int):
        for b in range(63):
            if mask is not None and mask >> b & 1:
                yield (b,)


@F.udtf(returnType=T.StructType([T.StructField("src", T.StringType()), T.StructField("dst", T.StringType())]))
class SynthEdges:
    """Edges of a path, star or cycle of n nodes."""

    def eval(self, kind: str, n: int):
        for i in range(1, n):
            yield ("v0" if kind == "star" else f"v{i - 1}", f"v{i}")
        if kind == "cycle" and n > 2:
            yield (f"v{n - 1}", "v0")


def register(spark: SparkSession) -> None:
    """unpack_mask and synth_edges as SQL table functions, bit_or_words as an aggregate."""
    spark.udtf.register("unpack_mask", UnpackMask)
    spark.udtf.register("synth_edges", SynthEdges)
    spark.udf.register("bit_or_words", bit_or_words)


def unpack_masks(spark: SparkSession, query: str) -> DataFrame:
    register(spark)
    return spark.sql(f"SELECT t.id, u.bit FROM ({query}) t, LATERAL unpack_mask(t.mask) u")


def _kernel(pdf: pd.DataFrame) -> pd.DataFrame:
    near: dict[int, list[int]] = {}
    for a, b in zip(pdf["src"].tolist(), pdf["dst"].tolist(), strict=True):
        near.setdefault(a, []).append(b)
    out = []
    for s in near:
        d, todo = {s: 0}, deque([s])
        while todo:
            u = todo.popleft()
            for v in near[u]:
                if v not in d:
                    d[v] = d[u] + 1
                    todo.append(v)
        out.append((s, max(d.values())))
    return pd.DataFrame(out, columns=["id", "e"])


def component_eccentricities(g: Graph, limit: int = 100_000) -> DataFrame:
    """id, e by one local kernel for each component; refused where a component has more than ``limit`` arcs."""
    comp = components(g)
    arcs = g.arcs.join(comp, F.col("src") == F.col("id")).select("comp", "src", "dst")
    largest = arcs.groupBy("comp").agg(F.count(F.lit(1)).alias("n")).agg(F.max("n")).first()[0] or 0
    if largest > limit:
        raise ValueError(f"a component has {largest} arcs; use exact_all_bfs")
    return arcs.groupBy("comp").applyInPandas(_kernel, "id long, e int")


def recursive_bfs(g: Graph, source: int, max_level: int) -> DataFrame:
    """id, d by WITH RECURSIVE with a level cap, for small graphs: each level's rows may repeat, the least counts."""
    g.arcs.createOrReplaceTempView("ecc_arcs")
    return g.arcs.sparkSession.sql(
        f"""WITH RECURSIVE walk(id, d) AS (SELECT CAST({source} AS BIGINT), 0 UNION ALL
        SELECT DISTINCT a.dst, w.d + 1 FROM walk w JOIN ecc_arcs a ON a.src = w.id WHERE w.d < {max_level})
        SELECT id, min(d) AS d FROM walk GROUP BY id"""
    )
