"""What the text operators share: folders, normalisation, worker caches, heavy-key joins."""

from __future__ import annotations

import sys
import tempfile
import types
import uuid
from collections.abc import Callable

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

UPPER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ"
LOWER = UPPER.lower()
#: For Python: lower-cases A-Z and nothing else.
TO_LOWER = str.maketrans(UPPER, LOWER)
#: Words of the contracts: runs of anything but space and \x09-\x0D.
WORD = r"[^\x20\x09-\x0D]+"
#: A session setting: whether a query's shuffle files are removed when it ends.
CLEANUP = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"


def shared_dir(spark: SparkSession) -> str:
    """The folder all executors share: spark.checkpoint.dir, or one of our own where it is unset."""
    sc = spark.sparkContext
    named = sc.getConf().get("spark.checkpoint.dir") or spark.conf.get("spark.checkpoint.dir", None)
    current = sc._jsc.sc().getCheckpointDir()
    if current.isEmpty():
        sc.setCheckpointDir(named or tempfile.mkdtemp(prefix="eccspark-"))
        current = sc._jsc.sc().getCheckpointDir()
    return named or current.get()


def written(df: DataFrame, name: str) -> DataFrame:
    """Write df as a table in the shared folder and read it back: lineage ends, lost executors cost nothing.

    The shuffle files behind it go as soon as it is written, the table itself when the session ends or by ``removed``.
    """
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/{name}-{uuid.uuid4().hex}"
    before = spark.conf.get(CLEANUP, None)
    spark.conf.set(CLEANUP, "true")
    try:
        df.write.parquet(path)
    finally:
        spark.conf.unset(CLEANUP) if before is None else spark.conf.set(CLEANUP, before)
    files, hadoop = _folder(spark, path)
    files.deleteOnExit(hadoop)
    out = spark.read.schema(df.schema).parquet(path)
    out._written_to = path
    return out


def _folder(spark: SparkSession, path: str):
    hadoop = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    return hadoop.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()), hadoop


def removed(*tables: DataFrame) -> None:
    """Delete tables that ``written`` made and nothing reads any more."""
    for t in tables:
        files, hadoop = _folder(t.sparkSession, t._written_to)
        files.delete(hadoop, True)


def documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/documents.parquet")


def pick(docs: DataFrame, id_col: str, text_col: str) -> DataFrame:
    """Only the two columns an operator reads, as doc_id and text; null texts become empty."""
    return docs.select(F.col(id_col).alias("doc_id"), F.coalesce(F.col(text_col).cast("string"), F.lit("")).alias("text"))


def keep_rows(docs: DataFrame, id_col: str, text_col: str, mark: Callable[[Column], Column], kept: DataFrame) -> DataFrame:
    """The rows of docs that ``kept`` (doc_id, mark, copies; a written table) names by id and mark of the text, as they were.

    Of several rows that one name fits, one stays: the first by text.  Names of our own are made so that none is a column of docs.
    """
    own_id, own_mark, place = (f"_{n}_{uuid.uuid4().hex}" for n in ("id", "mark", "place"))
    names = kept.select(F.col("doc_id").alias(own_id), F.col("mark").alias(own_mark), "copies")
    text = F.coalesce(F.col(f"`{text_col}`").cast("string"), F.lit(""))
    same = F.col(f"`{id_col}`").eqNullSafe(F.col(own_id)) & (mark(text) == F.col(own_mark))
    out = docs.join(names.where("copies = 1").drop("copies"), same, "left_semi")
    if names.where("copies > 1").isEmpty():
        return out
    several = docs.join(names.where("copies > 1").drop("copies"), same, "left_semi")
    first = several.withColumn(place, F.row_number().over(Window.partitionBy(f"`{id_col}`", mark(text)).orderBy(text)))
    return out.union(first.where(F.col(place) == 1).drop(place))


def ascii_lower(text: Column) -> Column:
    """A-Z become a-z, all else stays.  lower() does just that when every character is one byte."""
    return F.when(F.octet_length(text) == F.length(text), F.lower(text)).otherwise(F.translate(text, UPPER, LOWER))


def worker_cache(owner: str) -> dict:
    """The owner's; outlives a task in the Python worker that ran it, until the worker runs a task of another owner: an
    executor's workers hold the caches of one operator at a time."""
    name = "_eccspark_worker_cache"
    held = sys.modules.setdefault(name, types.ModuleType(name)).__dict__
    if held.get("owner") != owner:
        held["owner"], held["cache"] = owner, {}
    return held["cache"]


def join_with_heavy(rows: DataFrame, table: DataFrame, keys: list[str], weight: str, total: int, share: int = 1000) -> DataFrame:
    """Left join of rows with table on keys, where a few keys may hold most rows.

    ``table`` has each key once, with the number of rows that carry it in ``weight``.  Keys with more than
    ``total / share`` rows are fewer than ``share``, so they are broadcast whatever the input's size.  Rows they
    settle get a random key in the shuffled join with the rest of the table, so no task gets more than its part.
    """
    names = [c for c in table.columns if c not in keys]
    heavy = table.where(F.col(weight) * F.lit(share) > F.lit(total))
    light = table.where(F.col(weight) * F.lit(share) <= F.lit(total))
    met = F.broadcast(heavy.select(*[F.col(k).alias(f"_h_{k}") for k in keys], *[F.col(c).alias(f"_h_{c}") for c in names]))
    first = rows.join(met, [rows[k].eqNullSafe(met[f"_h_{k}"]) for k in keys], "left")
    done = F.col(f"_h_{keys[0]}").isNotNull()
    first = first.withColumn("_salt", F.when(done, F.xxhash64(*[F.col(c) for c in rows.columns])).otherwise(F.lit(0)))
    rest = light.select(F.lit(0).cast("long").alias("_l_salt"), *[F.col(k).alias(f"_l_{k}") for k in keys], *[F.col(c).alias(f"_l_{c}") for c in names])
    both = first.join(rest, [F.col("_salt") == F.col("_l_salt"), *[F.col(k) == F.col(f"_l_{k}") for k in keys]], "left")
    return both.select(*rows.columns, *[F.coalesce(F.col(f"_h_{c}"), F.col(f"_l_{c}")).alias(c) for c in names])


def meet_with_heavy(rows: DataFrame, table: DataFrame, key: str, weight: str, total: int, share: int = 1000) -> DataFrame:
    """Inner join of rows (a written table) with table on a long key without nulls, where a few keys may hold most rows.

    ``table`` has each key once, with the number of rows that carry it in ``weight``.  Keys with more than ``total / share`` rows are
    fewer than ``share``: the driver names them, their rows meet a broadcast where they lie, and only the others are shuffled.
    """
    heavy = [r[0] for r in table.where(F.col(weight) * F.lit(share) > F.lit(total)).select(key).collect()]  # fewer than share
    names = [c for c in table.columns if c != key]
    of = table.withColumnRenamed(key, "_key")

    def meet(some: DataFrame, others: DataFrame) -> DataFrame:
        return some.join(others, F.col(key) == F.col("_key")).select(*rows.columns, *names)

    if not heavy:
        return meet(rows, of)
    light = meet(rows.where(~F.col(key).isin(heavy)), of.where(~F.col("_key").isin(heavy)))
    return meet(rows.where(F.col(key).isin(heavy)), F.broadcast(of.where(F.col("_key").isin(heavy)))).union(light)


def join_salted(rows: DataFrame, table: DataFrame, key: str, weight: str, total: int, share: int = 1000) -> DataFrame:
    """Inner join of rows with table on key, where a few keys may hold most rows and a table's row may be large.

    ``table`` has each key once, with the number of rows that carry it in ``weight``.  A key with more than
    ``total / share`` rows is dealt over as many tasks as it has such parts: the table's row is repeated for each.  All keys
    together get at most ``share`` repeats, and of the table only the heavy keys, fewer than ``share``, are broadcast.
    """
    parts = F.ceil(F.col(weight) * F.lit(share) / F.lit(max(total, 1))).cast("int")
    heavy = F.broadcast(table.select(F.col(key).alias("_h_key"), parts.alias("_parts")).where("_parts > 1"))
    salt = F.pmod(F.xxhash64(*[F.col(c) for c in rows.columns if c != key and rows.schema[c].dataType.typeName() in ("long", "integer", "string")]), F.coalesce("_parts", F.lit(1))).cast("int")
    left = rows.join(heavy, F.col(key) == F.col("_h_key"), "left").select(*rows.columns, salt.alias("_salt"))
    names = [c for c in table.columns if c not in (key, weight)]
    right = table.select(F.col(key).alias("_key"), F.explode(F.sequence(F.lit(0), F.greatest(parts, F.lit(1)) - 1)).alias("_part"), *names)
    return left.join(right, (F.col(key) == F.col("_key")) & (F.col("_salt") == F.col("_part"))).select(*rows.columns, *names)
