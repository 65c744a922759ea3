"""Near duplicates by 64-bit similarity fingerprints, found through shared blocks.

Fingerprints are cut into five blocks.  Two that differ in at most two bits agree on at least three of the five, so
joining on each of the ten choices of three blocks (38 or 39 bits) finds every close pair; the distance is then
verified.  Only distinct fingerprints are joined, and a fingerprint has at most 64 + 64*63/2 others within two bits,
so links stay in proportion to the number of distinct fingerprints however large a group of copies is.
"""

from __future__ import annotations

from itertools import combinations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .buffers import text_blocks
from .common import TO_LOWER, documents, join_with_heavy, keep_rows, pick, written
from .components import connected_components

#: Widths of the blocks, from the lowest bit.
BLOCKS = (13, 13, 13, 13, 12)
MAX_BITS = 2
#: Characters of texts that a task holds as Python strings at once; a longer text is by itself.
BLOCK = 4_000_000


def fingerprint(text: str, width: int = 3) -> int:
    """Of the text's word shingles, repeats included; no words: zero."""
    import xxhash

    words = text.translate(TO_LOWER).encode("utf-8", "surrogatepass").split()  # on bytes: at space and \x09-\x0D only
    if not words:
        return 0
    if len(words) < width:
        grams = [b" ".join(words)]
    else:
        grams = map(b" ".join, zip(*[words[i:] for i in range(width)], strict=False))
    digest = xxhash.xxh64_digest
    raw = b"".join([digest(g, 42) for g in grams])
    rows = np.frombuffer(raw, np.uint8).reshape(-1, 8)
    sums = np.zeros(64, np.int64)
    for at in range(0, len(rows), 1 << 16):
        sums += np.unpackbits(rows[at : at + (1 << 16)], axis=1).sum(axis=0, dtype=np.int64)
    return int.from_bytes(np.packbits(sums * 2 > len(rows)).tobytes(), "big")


def _fingerprints(batches):
    for batch in batches:
        for rows, texts in text_blocks(batch, BLOCK):
            prints = np.array([fingerprint(t) for t in texts], np.uint64).view(np.int64)
            yield pa.RecordBatch.from_arrays([rows.column(0), rows.column(2), pa.array(prints)], names=["doc_id", "mark", "fp"])


def links_between(prints: DataFrame, max_bits: int = MAX_BITS) -> DataFrame:
    """Pairs a < b (as signed longs) of distinct fingerprints ``fp`` that differ in at most ``max_bits`` bits (2 at most)."""
    starts = [sum(BLOCKS[:i]) for i in range(len(BLOCKS))]
    keys = []
    for i, chosen in enumerate(combinations(range(len(BLOCKS)), len(BLOCKS) - 2)):
        mask = sum(((1 << BLOCKS[b]) - 1) << starts[b] for b in chosen)
        mask -= (1 << 64) * (mask >> 63)
        keys.append(F.struct(F.lit(i).alias("which"), F.col("fp").bitwiseAND(F.lit(mask)).alias("bits")))
    blocks = prints.select("fp", F.explode(F.array(*keys)).alias("k")).select("fp", "k.which", "k.bits")
    a, b = blocks.select(F.col("fp").alias("a"), "which", "bits"), blocks.select(F.col("fp").alias("b"), F.col("which").alias("w"), F.col("bits").alias("s"))
    close = (F.col("a") < F.col("b")) & (F.bit_count(F.col("a").bitwiseXOR(F.col("b"))) <= max_bits)
    return a.join(b, (F.col("which") == F.col("w")) & (F.col("bits") == F.col("s")) & close).select("a", "b").distinct()


def _classes(docs: DataFrame, id_col: str, text_col: str) -> DataFrame:
    """doc_id, mark (a hash of the text), fp, component_id, component (its smallest fingerprint) of every row of docs."""
    rows = pick(docs, id_col, text_col).select("doc_id", "text", F.xxhash64("text").alias("mark"))
    prints = written(rows.mapInArrow(_fingerprints, rows.select("doc_id", "mark", F.lit(0).cast("long").alias("fp")).schema), "fingerprints")
    groups = written(prints.groupBy("fp").agg(F.min("doc_id").alias("least"), F.count(F.lit(1)).alias("n")), "fingerprint-groups")
    links = written(links_between(groups), "fingerprint-links")
    of = connected_components(links)
    joined = groups.join(of, groups["fp"] == of["node"], "left").select("fp", "least", "n", F.coalesce("component", "fp").alias("component"))
    least = joined.groupBy("component").agg(F.min("least").alias("component_id"))
    classes = joined.join(least, "component").select("fp", "n", "component_id", "component")
    return join_with_heavy(prints, classes, ["fp"], "n", prints.count())


def simhash_components(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row per row of docs: doc_id, fingerprint (16 hex digits), component_id (smallest doc_id reachable).

    Null and empty texts, and texts of white space, have fingerprint zero and link like any other.  Rows repeated or
    with null ids each come back once; a component whose ids are all null has component_id null.  Other columns
    of docs are not read.  An empty table gives an empty result.
    """
    return _classes(docs, id_col, text_col).select("doc_id", F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id")


def keep_one_each(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row of docs for each component, as it was: that with the smallest id, and of several with that id, or of a
    component whose ids are all null, the one with the smallest hash of its text."""
    chosen = _classes(docs, id_col, text_col).where(F.col("doc_id").eqNullSafe(F.col("component_id")))
    one = chosen.groupBy("component").agg(F.min("doc_id").alias("doc_id"), F.min("mark").alias("mark"))
    # A name can fit rows of two components only if their ids and texts are equal, which puts them into one.
    kept = one.join(chosen.groupBy(F.col("component").alias("_c"), F.col("mark").alias("_m")).agg(F.count(F.lit(1)).alias("copies")), (F.col("component") == F.col("_c")) & (F.col("mark") == F.col("_m")))
    return keep_rows(docs, id_col, text_col, F.xxhash64, written(kept.select("doc_id", "mark", "copies"), "kept"))


def op7_simhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    return simhash_components(documents(spark, sf_dir))
