"""Exact duplicates through an extendible-hash index kept in shared files.  DataFrame functions only.

A text's key is the XXH64 of its normalised form.  The directory has 2^g slots for the leading g bits of a key;
it starts with one slot and doubles as long as some bucket holds more keys than its capacity and can be split.
Rows are dealt by the directory to owner tasks, each with a range of buckets.  An owner chains what shares a key and
tells it apart by its bytes; its page of the index is a file sorted by bucket and key, from which every row is answered.
"""

from __future__ import annotations

import math
from itertools import accumulate

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import ascii_lower, documents, join_with_heavy, keep_rows, pick, removed, written

#: Bits of a key whose counts the driver holds: 65,536 slots.  A slot that is overfull at this depth is split by as many further bits as
#: it needs, which its row of the directory states; keys spread evenly, so they need not be counted.
MAX_DEPTH = 16
#: A key with more than one row in so many is dealt over several owners, and what they find is merged.
HOT_SHARE = 1000


def grow_directory(counts: dict[int, int], capacity: int, max_depth: int = MAX_DEPTH) -> tuple[int, list[tuple[int, int, int]]]:
    """From the entries of each slot at max_depth: the global depth and the buckets as (first slot, last slot, local depth).

    A bucket splits while it holds more than capacity; when its local depth exceeds the global one, the directory
    doubles.  A bucket of one slot at max_depth stays overfull and its entries chain.
    """
    size = 1 << max_depth
    sums = [0] * (size + 1)
    for slot in range(size):
        sums[slot + 1] = sums[slot] + counts.get(slot, 0)
    depth, done, todo = 0, [], [(0, size, 0)]
    while todo:
        lo, hi, local = todo.pop()
        if sums[hi] - sums[lo] > capacity and local < max_depth:
            mid = (lo + hi) // 2
            depth = max(depth, local + 1)
            todo += [(mid, hi, local + 1), (lo, mid, local + 1)]
        else:
            done.append((lo, hi - 1, local))
    return depth, done


def directory(counts: dict[int, int], capacity: int, owners: int) -> list[tuple[int, int, int, int, int]]:
    """A row for each slot at MAX_DEPTH: slot, its first bucket, bits that split it further, keys before it, its keys.

    Buckets are numbered in the order of keys; those of a slot that is split further follow one another.
    """
    out, bucket, before = [], 0, 0
    for lo, hi, _ in grow_directory(counts, capacity, MAX_DEPTH)[1]:
        keys = sum(counts.get(s, 0) for s in range(lo, hi + 1))
        more = max(0, math.ceil(math.log2(keys / capacity))) if lo == hi and keys > capacity else 0
        for s, b in zip(range(lo, hi + 1), accumulate([counts.get(s, 0) for s in range(lo, hi + 1)], initial=before), strict=False):
            out.append((s, bucket, more, b, counts.get(s, 0)))
        bucket += 1 << more
        before += keys
    return out


def build_index(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", capacity: int | None = None):
    """(log, entries): one row per row of docs with its key, and the index with one row per distinct text.

    log: doc_id, key long, text_sha256.  entries: bucket, key, text_sha256, keep_id, group_size.  Texts go through one
    shuffle, to the owners that the directory names.
    """
    spark = docs.sparkSession
    norm = pick(docs, id_col, text_col).select("doc_id", ascii_lower(F.col("text")).alias("text"))
    keyed = norm.select("doc_id", "text", F.xxhash64("text").alias("key"))
    log = written(keyed.select("doc_id", "key", F.sha2("text", 256).alias("text_sha256")), "dedup-log")
    keys = written(log.groupBy("key").agg(F.count(F.lit(1)).alias("n")), "dedup-keys")
    slot = F.shiftrightunsigned("key", 64 - MAX_DEPTH).cast("int")
    counts = {r["slot"]: r["n"] for r in keys.groupBy(slot.alias("slot")).agg(F.count(F.lit(1)).alias("n")).collect()}  # 2^MAX_DEPTH rows at most
    owners, every = int(spark.conf.get("spark.sql.shuffle.partitions")), max(1, sum(counts.values()))
    capacity = capacity or max(1, min(1_000_000, every // (4 * owners)))
    slots = F.broadcast(spark.createDataFrame(directory(counts, capacity, owners), "slot int, first long, more int, before long, keys long"))
    total = log.count()
    hot = keys.where(F.col("n") * HOT_SHARE > total).select(F.col("key").alias("_hot"), F.ceil(F.col("n") * HOT_SHARE / F.lit(max(1, total))).alias("parts"))  # fewer than HOT_SHARE rows
    routed = keyed.withColumn("slot", slot).join(slots, "slot").join(F.broadcast(hot), F.col("key") == F.col("_hot"), "left")
    sub = F.when(F.col("more") > 0, F.call_function("shiftrightunsigned", F.call_function("shiftleft", "key", F.lit(MAX_DEPTH)), F.lit(64) - F.col("more"))).otherwise(F.lit(0))
    routed = routed.withColumn("sub", sub.cast("long"))
    owner = F.floor((F.col("before") + F.col("sub") * F.col("keys") / F.pow(F.lit(2.0), "more")) * F.lit(owners) / F.lit(every))
    spread = F.coalesce(F.pmod(F.xxhash64("doc_id", F.spark_partition_id()), F.col("parts")), F.lit(0))
    routed = routed.select("key", "text", "doc_id", (F.col("first") + F.col("sub")).alias("bucket"), F.col("_hot").isNotNull().alias("hot"), F.pmod(owner + spread, F.lit(owners)).cast("int").alias("owner"))
    # In an owner, without a further shuffle: one chain for each key, whose members differ in their bytes.
    chains = routed.repartitionById(owners, "owner").groupBy("owner", "bucket", "key", "hot", "text").agg(F.max("doc_id").alias("keep_id"), F.count(F.lit(1)).alias("group_size"))
    page = chains.select("bucket", "key", F.sha2("text", 256).alias("text_sha256"), "keep_id", "group_size", "hot", F.when(F.col("hot"), F.col("text")).alias("text"))
    pages = written(page.sortWithinPartitions("bucket", "key"), "dedup-index")
    # What several owners hold of a hot key is merged, again by its bytes.
    merged = pages.where("hot").groupBy("bucket", "key", "text", "text_sha256").agg(F.max("keep_id").alias("keep_id"), F.sum("group_size").alias("group_size"))
    names = ["bucket", "key", "text_sha256", "keep_id", "group_size"]
    removed(keys)
    return log, pages.where("not hot").select(*names).union(merged.select(*names))


def exact_dedup(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", capacity: int | None = None) -> DataFrame:
    """One row per row of docs: doc_id, keep_id, group_size, kept, text_sha256.

    Texts are equal when identical after lower-casing A-Z; null counts as empty.  Of equal texts the row with the
    largest doc_id stays (rows repeated with that doc_id all stay); a group whose ids are all null keeps its rows.
    Other columns of docs are not read, whatever their names.  An empty table gives an empty result.
    """
    log, entries = build_index(docs, id_col, text_col, capacity)
    total = log.count()
    out = join_with_heavy(log, entries.drop("bucket"), ["key", "text_sha256"], "group_size", total)
    return out.select("doc_id", "keep_id", "group_size", F.col("doc_id").eqNullSafe(F.col("keep_id")).alias("kept"), "text_sha256")


def keep_one(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", capacity: int | None = None) -> DataFrame:
    """One row of docs for each distinct text, as it was: of those that exact_dedup keeps, rows repeated with the same
    doc_id and groups whose ids are all null give one, whose text comes first as it stands."""
    kept = exact_dedup(docs, id_col, text_col, capacity).where("kept").groupBy("doc_id", F.col("text_sha256").alias("mark")).agg(F.count(F.lit(1)).alias("copies"))
    return keep_rows(docs, id_col, text_col, lambda t: F.sha2(ascii_lower(t), 256), written(kept, "kept"))


def op2_exact_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return exact_dedup(documents(spark, sf_dir))


OP2_SQL = """
WITH n AS (SELECT doc_id, translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS t FROM documents)
SELECT doc_id, max(doc_id) OVER w AS keep_id, count(*) OVER w AS group_size,
       doc_id = max(doc_id) OVER w AS kept, sha256(t) AS text_sha256
FROM n WINDOW w AS (PARTITION BY t)
"""
