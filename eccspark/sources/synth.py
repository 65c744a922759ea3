"""Graphs with known eccentricities or degrees, from spark.range."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F


def _out(df: DataFrame, a: Column, b: Column) -> DataFrame:
    name = lambda c: F.concat(F.lit("v"), F.lpad(c.cast("string"), 9, "0"))
    return df.where(a != b).select(name(a).alias("src_label"), name(b).alias("dst_label")).distinct()


def family(spark: SparkSession, kind: str, n: int) -> DataFrame:
    """path, star, clique, tree (perfect binary, n nodes), cycle, cube (n a power of two), torus (n a square), broom."""
    ids, i = spark.range(n), F.col("id")
    if kind == "path":
        return _out(ids.where(i < n - 1), i, i + 1)
    if kind == "star":
        return _out(ids.where(i > 0), F.lit(0), i)
    if kind == "clique":
        other = F.explode(F.sequence(F.lit(0), F.lit(n - 1))).alias("j")
        return _out(ids.select("id", other).where("id < j"), i, F.col("j"))
    if kind == "tree":
        return _out(ids.where(i > 0), F.floor((i - 1) / 2).cast("long"), i)
    if kind == "cycle":
        return _out(ids, i, (i + 1) % n)
    if kind == "cube":
        dims = n.bit_length() - 1
        bit = F.explode(F.array(*[F.lit(1 << k) for k in range(dims)])).alias("bit")
        return _out(ids.select("id", bit), i, i.bitwiseXOR(F.col("bit")))
    if kind == "torus":
        side = int(n**0.5)
        row, col = F.floor(i / side).cast("long"), i % side
        right, down = row * side + (col + 1) % side, ((row + 1) % side) * side + col
        return _out(ids.select("id", F.explode(F.array(right, down)).alias("j")), i, F.col("j"))
    if kind == "broom":
        return _out(spark.createDataFrame([(0, 1), (1, 2), (2, 3), (3, 4), (2, 5)], "id long, j long"), i, F.col("j"))
    raise ValueError(f"no family {kind!r}")


def _uniform(text: Column) -> Column:
    return F.conv(F.substring(F.md5(text), 1, 8), 16, 10).cast("double") / F.lit(4294967296.0)


def skew(spark: SparkSession, n: int) -> DataFrame:
    """Node i >= 1 links to floor(i * u^4) once or twice (the second for half the nodes), u from md5 of 'i:j'."""
    i = F.col("id")
    link = spark.range(1, n).select("id", F.explode(F.array(F.lit(0), F.lit(1))).alias("j"))
    half = F.conv(F.substring(F.md5(F.concat(i.cast("string"), F.lit(":h"))), 1, 8), 16, 10).cast("long") % 2 == 0
    u = _uniform(F.concat(i.cast("string"), F.lit(":"), F.col("j").cast("string")))
    return _out(link.where((F.col("j") == 0) | half).select("id", F.floor(i * (u * u * u * u)).cast("long").alias("to")), i, F.col("to"))
