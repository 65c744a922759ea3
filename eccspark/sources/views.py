"""Graphs derived from the tables: lazy DataFrames (src_label, dst_label) of undirected edges."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from . import synth


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def _label(prefix: str, key: str | Column) -> Column:
    return F.concat(F.lit(prefix), (F.col(key) if isinstance(key, str) else key).cast("string"))


def _edges(df: DataFrame, a: Column, b: Column) -> DataFrame:
    return df.select(a.alias("src_label"), b.alias("dst_label")).where("src_label <> dst_label").distinct()


def _shipped(spark: SparkSession, d: str, before: str | None) -> DataFrame:
    items = table(spark, d, "lineitem")
    return items if before is None else items.where(F.col("l_shipdate") < F.lit(before).cast("timestamp"))


def order_part(before: str | None = None) -> Callable:
    return lambda spark, d: _edges(_shipped(spark, d, before), _label("o", "l_orderkey"), _label("p", "l_partkey"))


def supplier_part(before: str) -> Callable:
    return lambda spark, d: _edges(_shipped(spark, d, before), _label("s", "l_suppkey"), _label("p", "l_partkey"))


def customer_supplier(before: str) -> Callable:
    def make(spark: SparkSession, d: str) -> DataFrame:
        orders = table(spark, d, "orders").select("o_orderkey", "o_custkey")
        both = _shipped(spark, d, before).select("l_orderkey", "l_suppkey").join(orders, F.col("l_orderkey") == F.col("o_orderkey"))
        return _edges(both, _label("c", "o_custkey"), _label("s", "l_suppkey"))

    return make


def user_hour(spark: SparkSession, d: str) -> DataFrame:
    hour = F.date_format(F.date_trunc("hour", "ts"), "yyyyMMddHH")
    return _edges(table(spark, d, "events"), _label("u", "user_id"), F.concat(F.lit("h"), hour))


def geo(spark: SparkSession, d: str, suppliers: bool = True) -> DataFrame:
    nation, region = table(spark, d, "nation"), table(spark, d, "region")
    out = _edges(region, _label("r", "r_regionkey"), F.lit("root"))
    out = out.union(_edges(nation, _label("n", "n_nationkey"), _label("r", "n_regionkey")))
    out = out.union(_edges(table(spark, d, "customer"), _label("c", "c_custkey"), _label("n", "c_nationkey")))
    return out.union(_edges(table(spark, d, "supplier"), _label("s", "s_suppkey"), _label("n", "s_nationkey"))) if suppliers else out


def geo_orders(spark: SparkSession, d: str) -> DataFrame:
    return geo(spark, d, suppliers=False).union(_edges(table(spark, d, "orders"), _label("o", "o_orderkey"), _label("c", "o_custkey")))


def page_link(spark: SparkSession, d: str) -> DataFrame:
    pages = table(spark, d, "pages")
    target = F.explode(F.regexp_extract_all("html", F.lit('href="([^"]+)"'), F.lit(1)))
    return _edges(pages.select("url", target.alias("target")), F.col("url"), F.col("target"))


def conversation(spark: SparkSession, d: str) -> DataFrame:
    turns = table(spark, d, "conversations")
    turn = F.concat(F.lit("t"), F.col("conv_id").cast("string"), F.lit("."), F.col("turn").cast("string"))
    out = _edges(turns, _label("v", "conv_id"), turn)
    return out.union(_edges(turns, turn, F.concat(F.lit("x"), F.md5("text"))))


def document_source(spark: SparkSession, d: str) -> DataFrame:
    docs = table(spark, d, "documents").select("doc_id", "source", "lang", F.md5("text").alias("digest"))
    out = _edges(docs, _label("d", "doc_id"), _label("s:", "source"))
    return out.union(_edges(docs, _label("d", "doc_id"), _label("l:", "lang"))).union(_edges(docs, _label("d", "doc_id"), _label("x", "digest")))


def embedding_neighbours(k: int) -> Callable:
    """k nearest by cosine, ties by id.  The vectors of one side are a stated set of blocks held against all rows."""

    def make(spark: SparkSession, d: str) -> DataFrame:
        vectors = table(spark, d, "embeddings").select("vec_id", F.col("embedding").cast("array<double>").alias("e"))
        return _edges(nearest(vectors, "vec_id", "e", k), _label("e", "a"), _label("e", "b"))

    return make


def nearest(vectors: DataFrame, id_col: str, vec_col: str, k: int, blocks: int = 16) -> DataFrame:
    """(a, b, rank) for the k most similar b of every a by cosine (rounded to 12 digits), ties by id.

    Both sides are dealt into blocks, every pair of blocks meets in one task, which keeps k candidates for each a.
    """
    import numpy as np
    import pandas as pd

    def top(left: pd.DataFrame, right: pd.DataFrame) -> pd.DataFrame:
        if not len(left) or not len(right):
            return pd.DataFrame({"a": pd.Series([], dtype="int64"), "b": pd.Series([], dtype="int64"), "s": pd.Series([], dtype="float64")})
        x, y = (np.array(f["v"].tolist(), dtype=float) for f in (left, right))
        x, y = x / np.linalg.norm(x, axis=1, keepdims=True), y / np.linalg.norm(y, axis=1, keepdims=True)
        s = np.round(x @ y.T, 12)
        ids, others = left["id"].to_numpy(), right["id"].to_numpy()
        s[ids[:, None] == others[None]] = -np.inf
        order = np.argsort(others, kind="stable")
        best = order[np.argsort(-s[:, order], axis=1, kind="stable")[:, :k]]
        out = pd.DataFrame({"a": np.repeat(ids, best.shape[1]), "b": others[best].ravel(), "s": np.take_along_axis(s, best, 1).ravel()})
        return out[np.isfinite(out["s"])]

    rows = vectors.select(F.col(id_col).cast("long").alias("id"), F.col(vec_col).alias("v"), F.pmod(F.xxhash64(id_col), F.lit(blocks)).alias("block"))
    every = F.explode(F.sequence(F.lit(0), F.lit(blocks - 1)))
    left, right = rows.withColumn("other", every), rows.withColumnRenamed("block", "other").withColumn("block", every)
    pairs = left.groupBy("block", "other").cogroup(right.groupBy("block", "other")).applyInPandas(top, "a long, b long, s double")
    from pyspark.sql import Window

    rank = F.row_number().over(Window.partitionBy("a").orderBy(F.desc("s"), "b"))
    return pairs.withColumn("rank", rank).where(F.col("rank") <= k).select("a", "b", "rank")


VIEWS: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    "op_all": order_part(),
    "op_95": order_part("1996-01-01"),
    "op_95h1": order_part("1995-07-01"),
    "sp_q1": supplier_part("1995-04-01"),
    "cs_q1": customer_supplier("1995-04-01"),
    "user_hour": user_hour,
    "geo": geo,
    "geo_orders": geo_orders,
    "page_link": page_link,
    "conv": conversation,
    "doc_src": document_source,
    **{f"emb_knn{k}": embedding_neighbours(k) for k in (2, 3, 5, 8)},
    **{f"skew_{n}": (lambda n: lambda spark, d: synth.skew(spark, n))(n) for n in (1024, 8192)},
}
