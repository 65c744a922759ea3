"""Edge lists and results as files and tables."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators.graph import Graph


def read_edges(spark: SparkSession, path: str, kind: str = "text", src: str = "src", dst: str = "dst") -> DataFrame:
    """(src_label, dst_label) from an edge list.

    'text': two fields a line split at white space or a comma, '#' or '%' begins a comment, as in public graph dumps;
    'csv' and 'tsv' with a header; 'json' lines; 'orc'; 'parquet'.  Lines that lack a field are left out.
    """
    if kind == "text":
        lines = spark.read.text(path).where(~F.col("value").rlike(r"^\s*(?:[#%]|$)"))
        parts = F.split(F.trim("value"), r"[\s,]+")
        out = lines.select(F.get(parts, F.lit(0)).alias("src_label"), F.get(parts, F.lit(1)).alias("dst_label"))
    elif kind in ("csv", "tsv"):
        table = spark.read.csv(path, header=True, sep="," if kind == "csv" else "\t", comment="#")
        out = table.select(F.col(src).alias("src_label"), F.col(dst).alias("dst_label"))
    else:
        table = spark.read.format(kind).load(path)
        out = table.select(F.col(src).cast("string").alias("src_label"), F.col(dst).cast("string").alias("dst_label"))
    return out.where("src_label is not null and dst_label is not null")


def write_edges(edges: DataFrame, path: str, kind: str = "parquet") -> None:
    writer = edges.write.mode("overwrite")
    if kind in ("csv", "tsv"):
        writer.csv(path, header=True, sep="," if kind == "csv" else "\t")
    else:
        writer.format(kind).save(path)


def save_arcs(g: Graph, table: str, buckets: int) -> DataFrame:
    """Arcs as a table bucketed and sorted by src: joins on src then read it without an exchange."""
    g.arcs.write.mode("overwrite").bucketBy(buckets, "src").sortBy("src").saveAsTable(table)
    return g.arcs.sparkSession.table(table)


def append_runs(runs: DataFrame, path: str) -> None:
    """Experiment records, in folders by graph and method."""
    runs.write.mode("append").partitionBy("graph", "method").parquet(path)
