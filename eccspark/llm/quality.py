"""Quality rules: fixed counts of words, symbols and repeats, and a log-likelihood ratio of hashed n-grams.

Two multinomials over hashed unigrams and bigrams are counted: one over trusted target documents (all labelled good
ones), one over the whole raw corpus.  A document's ratio is the mean over its n-grams of log(p_target / p_raw), and one
threshold, fitted on all labelled documents, decides for every document.
"""

from __future__ import annotations

import re
import zlib
from collections.abc import Callable

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import documents, pick, removed, worker_cache, written

#: Cells of the hashed n-gram counts.
CELLS = 1 << 14
#: Parts that a range of scores is cut into when a rank is looked for.
PARTS = 1 << 10
#: Share of the labelled good documents that the threshold may turn away.
MAX_LOSS = 0.002
#: Added to each cell's count.
SMOOTHING = 1.0

#: What is measured of each document, in order.
MEASURES = ["n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "llr"]

TOKENS = re.compile(r"\w+|[^\w\s]").findall
KEPT_TOKENS = 400_000


def cells_of(text: str, seen: dict[str, int]) -> np.ndarray:
    """The cells of a text's unigrams and bigrams; words and single symbols are tokens."""
    tokens = TOKENS(text)
    if len(seen) > KEPT_TOKENS:
        seen.clear()
    try:
        ids = [seen[t] for t in tokens]
    except KeyError:
        crc = zlib.crc32
        for t in tokens:
            if t not in seen:
                seen[t] = crc(t.encode("utf-8", "surrogatepass"))
        ids = [seen[t] for t in tokens]
    one = np.array(ids, np.uint64)
    two = (one[:-1] * np.uint64(0x9E3779B97F4A7C15) ^ one[1:] * np.uint64(0xC2B2AE3D27D4EB4F)) * np.uint64(0xFF51AFD7ED558CCD)
    return np.concatenate([(one * np.uint64(0x9E3779B97F4A7C15)) >> np.uint64(50), two >> np.uint64(50)]).astype(np.int64)


def rule_counts(text: str) -> tuple[int, int, int, int, int]:
    """n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words of the whole text."""
    raw = text.encode("utf-8", "surrogatepass")
    words = raw.split()  # on bytes: at space and \x09-\x0D only
    n = len(words)
    word_chars = len(text) - (len(raw) - sum(map(len, words)))
    symbols = len(raw) - len(raw.translate(None, b"#*$%&|<>"))
    lines = [x for x in raw.split(b"\n") if x.strip()]
    repeats = 0
    if n >= 4:
        number: dict[bytes, int] = {}
        ids = np.array([number.setdefault(w, len(number)) for w in words], np.int64)
        v = len(number)
        if v < 2_000_000:
            keys = (ids[:-2] * v + ids[1:-1]) * v + ids[2:]
        else:  # the product would not fit: number the pairs first
            _, pairs = np.unique(ids[:-2] * v + ids[1:-1], return_inverse=True)
            keys = pairs * v + ids[2:]
        order = np.argsort(keys, kind="stable")
        same = keys[order[1:]] == keys[order[:-1]]
        if same.any():
            twice = np.zeros(n, bool)
            twice[order[1:][same]] = True
            twice[order[:-1][same]] = True
            at = np.flatnonzero(twice)
            covered = np.zeros(n, bool)
            for k in range(3):
                covered[at + k] = True
            repeats = int(covered.sum())
    return n, word_chars, symbols, len(lines) - len(set(lines)), repeats


def _count(batches):
    seen: dict[str, int] = worker_cache("quality").setdefault("seen", {})
    raw, target = np.zeros(CELLS, np.int64), np.zeros(CELLS, np.int64)
    for batch in batches:
        for text, good in zip(batch.column(1), batch.column(2).to_pylist(), strict=True):
            if len(cells := cells_of(text.as_py(), seen)):
                n = np.bincount(cells, minlength=CELLS)
                raw += n
                if good:
                    target += n
    at = np.flatnonzero(raw)
    yield pa.RecordBatch.from_arrays([pa.array(at), pa.array(raw[at]), pa.array(target[at])], names=["cell", "raw", "target"])


def _measure(weights: np.ndarray, text_at: int, back: list[int]) -> Callable:
    def run(batches):
        seen: dict[str, int] = worker_cache("quality").setdefault("seen", {})
        for batch in batches:
            counts, ratios = [], []
            for t in batch.column(text_at):
                text = t.as_py() or ""
                counts.append(rule_counts(text))
                cells = cells_of(text, seen)
                ratios.append(float(weights[cells].mean()) if len(cells) else 0.0)
            yield pa.RecordBatch.from_arrays([*[pa.array([c[i] for c in counts], pa.int64()) for i in range(5)], pa.array(ratios, pa.float64()), *[batch.column(i) for i in back]], names=[*MEASURES, *[f"_{i}" for i in back]])

    return run


def ranked(scores: DataFrame, rank: int) -> float:
    """The llr of this rank from 0, in rising order.  Each round counts the parts of a range and goes on with the part that
    holds the rank, so the driver sees PARTS rows a round however many scores there are."""
    low, high = scores.agg(F.min("llr"), F.max("llr")).first()
    while low < high:
        part = F.least(F.floor((F.col("llr") - low) / F.lit((high - low) / PARTS)), F.lit(PARTS - 1))
        parts = scores.where(F.col("llr").between(low, high)).groupBy(part.alias("part")).agg(F.count(F.lit(1)).alias("n"), F.min("llr").alias("low"), F.max("llr").alias("high")).collect()
        for r in sorted(parts, key=lambda r: r["part"]):
            if rank < r["n"]:
                low, high = r["low"], r["high"]
                break
            rank -= r["n"]
    return low


def fit_threshold(scores: DataFrame, max_loss: float = MAX_LOSS) -> float:
    """From (quality, llr) of all labelled documents: the highest ratio that turns away at most max_loss of the good scores,
    lowered to the middle of the gap to the next worse score when the bad ones leave one; minus infinity without good scores."""
    good = scores.where("quality = 1")
    n = good.count()
    if not n:
        return float("-inf")
    top = ranked(good, int(n * max_loss))
    under = scores.where((F.col("quality") == 0) & (F.col("llr") < top)).agg(F.max("llr")).first()[0]
    return top if under is None else (top + under) / 2


def _judged(rows: DataFrame, labels: DataFrame | None, id_at: int, text_at: int, back: list[int]) -> DataFrame:
    """rows (_0, _1, more) measured and judged by their columns of ids and texts; those in ``back`` come along."""
    spark = rows.sparkSession
    if labels is None:
        labels = spark.createDataFrame([], "doc_id long, quality long, toxic long")
    # Labels grow with the documents, so both sides are dealt by id, at any size; texts without an id are dealt by hash.
    named = labels.select("doc_id", "quality", "toxic").where("doc_id is not null and quality is not null").groupBy("doc_id").agg(F.max("quality").alias("quality"), F.max(F.coalesce("toxic", F.lit(0))).alias("toxic"))
    named = written(named, "labelled")
    marks = named.where("quality = 1 and toxic = 0").select(F.col("doc_id").alias("_id"), F.lit(True).alias("_good"))
    read = rows.select(F.col(f"_{id_at}").alias("doc_id"), F.coalesce(f"_{text_at}", F.lit("")).alias("text"))
    key = F.coalesce("doc_id", F.xxhash64("text").try_cast(rows.schema[id_at].dataType))
    marked = read.join(marks.hint("shuffle_hash"), (key == F.col("_id")) & F.col("doc_id").isNotNull(), "left").select("doc_id", "text", F.coalesce("_good", F.lit(False)).alias("good"))
    cells = written(marked.mapInArrow(_count, "cell long, raw long, target long").groupBy("cell").agg(F.sum("raw").alias("raw"), F.sum("target").alias("target")), "cells")
    raw, target = np.zeros(CELLS), np.zeros(CELLS)
    for r in cells.collect():  # CELLS rows at most
        raw[r["cell"]], target[r["cell"]] = r["raw"], r["target"]
    log_p = lambda n: np.log((n + SMOOTHING) / (n.sum() + SMOOTHING * CELLS))
    weights = log_p(target) - log_p(raw)
    kinds = [T.StructField(m, T.DoubleType() if m == "llr" else T.LongType()) for m in MEASURES]
    more = [T.StructField(f"_{i}", rows.schema[i].dataType) for i in back]
    measured = written(rows.mapInArrow(_measure(weights, text_at, back), T.StructType([*kinds, *more])), "quality")
    failed = (F.col("n_words") < 50) | (F.col("n_repeat_words") * 100 > F.col("n_words") * 50)
    known = measured.where(~failed).select(F.col(f"_{id_at}").alias("doc_id"), "llr").join(named.select(F.col("doc_id").alias("_id"), "quality").hint("shuffle_hash"), F.col("doc_id") == F.col("_id"))
    scores = written(known.groupBy("_id", "quality").agg(F.min("llr").alias("llr")).select("quality", "llr"), "labelled-scores")
    threshold = fit_threshold(scores)
    removed(named, cells, scores)
    return measured.withColumn("base_failed", failed).withColumn("kept", ~failed & (F.col("llr") >= F.lit(threshold)))


def quality_rules(docs: DataFrame, labels: DataFrame | None, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row per row of docs: doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, llr, base_failed, kept.

    ``labels`` has doc_id, quality and toxic; all of them name the target (quality 1, not toxic) and fit the threshold.  All
    counts of the raw corpus and all verdicts cover every document.  A null text has no words and fails the base; without
    labels only the base rules decide.  Null ids match no label, rows repeated are counted and judged each; other columns
    are not read; an empty table gives an empty result.
    """
    out = _judged(pick(docs, id_col, text_col).toDF("_0", "_1"), labels, 0, 1, [0])
    return out.select(F.col("_0").alias("doc_id"), *MEASURES, "base_failed", "kept")


def keep_good(docs: DataFrame, labels: DataFrame | None, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """The rows of docs that quality_rules keeps, as they were."""
    rows = docs.select(*[F.col(f"`{c}`").alias(f"_{i}") for i, c in enumerate(docs.columns)])
    id_at, text_at = docs.columns.index(id_col), docs.columns.index(text_col)
    back = list(range(len(docs.columns)))
    if rows.schema[text_at].dataType != T.StringType():  # a text is read where it lies unless it has to be cast
        rows, text_at = rows.withColumn(f"_{len(back)}", F.col(f"_{text_at}").cast("string")), len(back)
    kept = _judged(rows, labels, id_at, text_at, back).where("kept")
    return kept.select(*[F.col(f"_{i}").alias(c) for i, c in enumerate(docs.columns)])


def labels_of(spark: SparkSession, sf_dir: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/labels.parquet")


def op5_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    return quality_rules(documents(spark, sf_dir), labels_of(spark, sf_dir))
