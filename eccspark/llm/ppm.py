"""Prediction by partial matching over byte contexts.

The trie of contexts is kept as counts of byte strings, one for each path of full depth; shorter paths are their sums.
A symbol not seen in a context escapes to the next shorter one (every distinct symbol gives half a count to the
escape), and symbols of the longer context are excluded there.  As counts are complete, a longer context's symbols all occur
in the shorter one, so what is left after exclusion is a property of the longer context alone and the cost of every
path in the corpus is computed once.  Paths that hold a large share of the corpus, whose number is bounded by that
share, are sent to every task; the others are joined.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .buffers import Buffer, mix, text_blocks
from .common import documents, pick, written

#: Bytes of context.  A path has one symbol more; a symbol is a byte plus one, and 0 stands for either end of a text.
ORDER = 4
BITS = 9
SYMBOLS = 257
#: A path or word that fills at least one part in so many of the corpus is sent to all tasks.
HOT_PATHS, HOT_WORDS = 1 << 20, 1 << 20
#: What each distinct symbol of a context gives to its escape.
DISCOUNT = 0.5
PATH, WORD, NOTHING = 0, 1, 2
#: The key of the end token.
END_TOKEN = -1
BLOCK = 1_000_000
#: Distinct keys that a task gathers before it passes them on.
GATHERED = 1_500_000


def paths_of(buffer: Buffer, order: int = ORDER) -> tuple[np.ndarray, np.ndarray]:
    """The path of every byte and end of the buffer's texts, and the number of paths before each text."""
    symbols = buffer.data.astype(np.int64) + 1
    symbols[buffer.ends] = 0
    place = np.arange(len(symbols)) - np.repeat(buffer.starts, buffer.ends - buffer.starts + 1)
    path = symbols.copy()
    for d in range(1, order + 1):
        before = np.zeros_like(symbols)
        before[d:] = symbols[:-d] if d < len(symbols) else 0
        path |= np.where(place >= d, before, 0) << (BITS * d)
    return path, np.concatenate([buffer.starts, [len(symbols)]])


def words_of(buffer: Buffer) -> tuple[np.ndarray, np.ndarray]:
    start, end, before = buffer.words()
    return buffer.hashes(start, end).view(np.int64), before


class _Gathered:
    """Counts of distinct keys of the texts learned from and of all texts."""

    def __init__(self, kind: int):
        self.kind, self.parts, self.size = kind, [], 0

    def add(self, keys: np.ndarray, learned: np.ndarray) -> None:
        for own, train in ((keys[learned], 1), (keys[~learned], 0)):
            if len(own):
                u, n = np.unique(own, return_counts=True)
                self.parts.append((u, n * train, n))
                self.size += len(u)

    def rows(self) -> pa.RecordBatch:
        keys, train, every = (np.concatenate(x) if x else np.zeros(0, np.int64) for x in (list(zip(*self.parts, strict=True)) or ([], [], [])))
        u, at = np.unique(keys, return_inverse=True)
        sums = [np.bincount(at, x, len(u)).astype(np.int64) for x in (train, every)]
        self.parts, self.size = [], 0
        return pa.RecordBatch.from_arrays([pa.array(np.full(len(u), self.kind, np.int8)), pa.array(u), *map(pa.array, sums)], names=["kind", "key", "n_train", "n_all"])


def _gather(order: int):
    def run(batches):
        paths, words = _Gathered(PATH), _Gathered(WORD)
        for batch in batches:
            for rows, texts in text_blocks(batch, BLOCK):
                buffer = Buffer(texts)
                learned = ~np.array(rows.column(2).to_pylist(), bool)
                keys, before = paths_of(buffer, order)
                paths.add(keys, np.repeat(learned, np.diff(before)))
                keys, before = words_of(buffer)
                words.add(keys, np.repeat(learned, np.diff(before)))
                words.add(np.full(len(texts), END_TOKEN), learned)
                for x in (paths, words):
                    if x.size > GATHERED:
                        yield x.rows()
        for x in (paths, words):
            yield x.rows()

    return run


def path_costs(keys: np.ndarray, n: np.ndarray, pairs: np.ndarray, order: int = ORDER) -> np.ndarray:
    """log10 probabilities of distinct paths that share the two symbols before their last; order is 2 or more.

    ``n``: how often each was learned, 0 for those to be scored only; ``pairs``: counts of (symbol before, symbol).
    """
    part = lambda x, symbols: x & ((1 << BITS * symbols) - 1)
    n1, n0 = pairs[part(int(keys[0] >> BITS), 1)].astype(float), pairs.sum(axis=0).astype(float)
    paths, counts = {order: np.sort(keys)}, {order: n[np.argsort(keys)].astype(float)}
    for k in range(order - 1, 1, -1):
        paths[k], at = np.unique(part(paths[k + 1], k + 1), return_inverse=True)
        counts[k] = np.bincount(at, counts[k + 1])
    # For each level from the longest: counts of the rows' symbols, totals and distinct symbols when entered directly,
    # and the totals and distinct symbols that exclusion leaves for the next level.
    levels: list = []
    contexts, total, distinct = np.zeros(1, np.int64), np.array([n1.sum()]), np.array([(n1 > 0).sum()])
    for k in range(2, order + 1):
        own, of = np.unique(paths[k] >> BITS, return_inverse=True)
        seen = counts[k] > 0
        below = n1[part(paths[k], 1)] if k == 2 else counts[k - 1][np.searchsorted(paths[k - 1], part(paths[k], k))]
        parent = np.zeros(len(own), np.int64) if k == 2 else np.searchsorted(contexts, part(own, k - 1))
        t, d = np.bincount(of, counts[k]), np.bincount(of, seen)
        left_t, left_d = total[parent] - np.bincount(of, below * seen), distinct[parent] - d
        at = np.searchsorted(paths[k], part(keys, k + 1))
        levels.insert(0, (counts[k][at], *(x[of[at]] for x in (t, d, left_t, left_d))))
        contexts, total, distinct = own, t, d
    s = part(keys, 1)
    levels.append((n1[s], n1.sum(), (n1 > 0).sum(), n0[n1 == 0].sum(), (n0 > 0).sum() - (n1 > 0).sum()))
    levels.append((n0[s], n0.sum(), (n0 > 0).sum(), 0, 0))
    return _descend(levels, len(keys), SYMBOLS - int((n0 > 0).sum()))


def _descend(levels: list, rows: int, rest: int) -> np.ndarray:
    cost, open_, entered = np.zeros(rows), np.ones(rows, bool), np.zeros(rows, bool)
    total, distinct = np.zeros(rows), np.zeros(rows)
    for n, t, d, left_t, left_d in levels:
        n, t, d, left_t, left_d = (np.broadcast_to(np.asarray(x, float), rows) for x in (n, t, d, left_t, left_d))
        now_t, now_d = np.where(entered, total, t), np.where(entered, distinct, d)
        known = open_ & (t > 0)
        hit = known & (n > 0)
        weight = np.maximum(now_t, 1)
        cost[hit] += np.log10((n[hit] - DISCOUNT) / weight[hit])
        open_ = open_ & ~hit
        miss = known & (n <= 0) & (now_d > 0)  # nothing left here after exclusion: the escape is certain
        cost[miss] += np.log10(DISCOUNT * now_d[miss] / weight[miss])
        total, distinct, entered = np.where(known, left_t, total), np.where(known, left_d, distinct), entered | known
    cost[open_] -= math.log10(max(1, rest))
    return cost


class HotTable:
    """From 64-bit keys to values, by open addressing, for whole arrays of keys."""

    def __init__(self, keys: np.ndarray, *values: np.ndarray):
        bits = max(4, int(4 * max(1, len(keys)) - 1).bit_length())
        self.shift, self.mask = np.uint64(64 - bits), (1 << bits) - 1
        self.keys, self.at = np.zeros(1 << bits, np.int64), np.full(1 << bits, -1, np.int32)
        self.values = [np.concatenate([v, np.zeros(1, v.dtype)]) for v in values]
        slots, todo = self._slots(keys), np.arange(len(keys))
        while len(todo):
            free = self.at[slots] < 0
            _, first = np.unique(slots[free], return_index=True)
            won = np.flatnonzero(free)[first]
            self.at[slots[won]], self.keys[slots[won]] = todo[won], keys[todo[won]]
            rest = np.ones(len(todo), bool)
            rest[won] = False
            todo, slots = todo[rest], (slots[rest] + 1) & self.mask

    def _slots(self, keys: np.ndarray) -> np.ndarray:
        return (mix(keys.view(np.uint64) * np.uint64(0x9E3779B97F4A7C15)) >> self.shift).astype(np.int64)

    def find(self, keys: np.ndarray) -> np.ndarray:
        """Positions in the values; -1 for keys that are not held."""
        slots = self._slots(keys)
        at = self.at[slots]
        wrong = np.flatnonzero((at >= 0) & (self.keys[slots] != keys))
        while len(wrong):
            slots[wrong] = (slots[wrong] + 1) & self.mask
            at[wrong] = self.at[slots[wrong]]
            wrong = wrong[(at[wrong] >= 0) & (self.keys[slots[wrong]] != keys[wrong])]
        return at


def _sums(values: np.ndarray, before: np.ndarray) -> np.ndarray:
    total = np.concatenate([[0], np.cumsum(values)])
    return total[before[1:]] - total[before[:-1]]


def _score(order: int, hot_paths: tuple, hot_words: tuple):
    def run(batches) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        row = TaskContext.get().partitionId() << 36
        paths, words = HotTable(*hot_paths), HotTable(*hot_words)
        for batch in batches:
            for rows, texts in text_blocks(batch, BLOCK):
                buffer, m = Buffer(texts), len(texts)
                ids = np.arange(row, row + m)
                row += m
                keys, before = paths_of(buffer, order)
                at = paths.find(keys)
                score = _sums(paths.values[0][at], before)
                cold = [(PATH, keys[at < 0], np.repeat(np.arange(m), np.diff(before))[at < 0])]
                keys, before = words_of(buffer)
                at = words.find(keys)
                tokens = np.diff(before) + 1
                base, known = _sums(words.values[0][at], before), _sums(words.values[1][at], before)
                cold.append((WORD, keys[at < 0], np.repeat(np.arange(m), np.diff(before))[at < 0]))
                cold.append((WORD, np.full(m, END_TOKEN), np.arange(m)))
                kinds, lookups, owners, times = [np.full(m, NOTHING)], [ids], [np.arange(m)], [np.zeros(m, np.int64)]
                for kind, keys, owner in cold:
                    order_ = np.lexsort((keys, owner))
                    keys, owner = keys[order_], owner[order_]
                    new = np.flatnonzero(np.concatenate([[True], (keys[1:] != keys[:-1]) | (owner[1:] != owner[:-1])])) if len(keys) else np.zeros(0, np.int64)
                    kinds.append(np.full(len(new), kind))
                    lookups.append(keys[new])
                    owners.append(owner[new])
                    times.append(np.diff(np.concatenate([new, [len(keys)]])))
                owner = np.concatenate(owners)
                pad = lambda x, zero: pa.array(np.concatenate([x, np.full(len(owner) - m, zero, x.dtype)]))  # noqa: B023, E731
                docs = rows.column(0).take(pa.array(np.where(np.arange(len(owner)) < m, owner, 0)))
                yield pa.RecordBatch.from_arrays([pa.array(ids[owner]), docs, pa.array(np.concatenate(kinds).astype(np.int8)), pa.array(np.concatenate(lookups)), pa.array(np.concatenate(times)), pad(tokens.astype(np.int64), 0), pad(known.astype(np.int64), 0), pad(base, 0.0), pad(score, 0.0)], names=["row", "doc_id", "kind", "key", "times", "n_tokens", "n_known", "base", "score"])

    return run


def ppm_scores(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", hot_paths: int = HOT_PATHS, hot_words: int = HOT_WORDS) -> DataFrame:
    """One row per row of docs: doc_id, held_out, n_tokens, n_known, train_tokens, base_score, score.

    Learns from documents whose crc32(doc_id as text) mod 10 is not 0; both scores are in log10 and cover whole
    lower-cased texts and their ends.  A null text is an empty one (its end is its only token); a null doc_id is held
    out.  Words are told apart by 64-bit hashes.  Rows repeated are learned from and scored each; other columns are not read; an empty table
    gives an empty result, and with nothing to learn from every symbol costs log10(257).
    """
    held_out = F.coalesce(F.crc32(F.col("doc_id").cast("string")) % 10 == 0, F.lit(True))
    rows = pick(docs, id_col, text_col).select("doc_id", "text", held_out.alias("held_out"))
    counts = rows.mapInArrow(_gather(ORDER), "kind byte, key long, n_train long, n_all long").groupBy("kind", "key").agg(F.sum("n_train").alias("n_train"), F.sum("n_all").alias("n_all"))
    counts = written(counts, "path-counts")
    sums = {r["kind"]: r for r in counts.groupBy("kind").agg(F.sum("n_train").alias("n"), F.count(F.when(F.col("n_train") > 0, 1)).alias("v"), F.sum("n_all").alias("all")).collect()}
    size = lambda kind, what: int(sums[kind][what]) if kind in sums else 0
    tokens, types = size(WORD, "n"), size(WORD, "v")
    pairs = np.zeros((SYMBOLS, SYMBOLS), np.int64)
    last_two = F.col("key").bitwiseAND(F.lit((1 << 2 * BITS) - 1))
    for r in counts.where(F.col("kind") == PATH).groupBy(last_two.alias("pair")).agg(F.sum("n_train").alias("n")).collect():  # 257 * 257 rows at most
        pairs[r["pair"] >> BITS, r["pair"] & ((1 << BITS) - 1)] = r["n"]

    def cost(pdf: pd.DataFrame) -> pd.DataFrame:
        value = path_costs(pdf["key"].to_numpy(), pdf["n_train"].to_numpy(float), pairs)
        return pd.DataFrame({"kind": np.full(len(pdf), PATH, np.int8), "key": pdf["key"], "n_all": pdf["n_all"], "value": value, "seen": 0})

    middle = F.shiftright("key", BITS).bitwiseAND(F.lit((1 << 2 * BITS) - 1))
    priced = counts.where(F.col("kind") == PATH).groupBy(middle.alias("middle")).applyInPandas(cost, "kind byte, key long, n_all long, value double, seen long")
    by_word = F.log10((F.col("n_train") + F.lit(0.1)) / F.lit(tokens + 0.1 * (types + 1)))
    worded = counts.where(F.col("kind") == WORD).select("kind", "key", "n_all", by_word.alias("value"), (F.col("n_train") > 0).cast("long").alias("seen"))
    table = written(priced.union(worded), "path-costs")
    hot = lambda kind, parts: F.col("n_all") * F.lit(parts) >= F.lit(size(kind, "all"))
    is_hot = F.when(F.col("kind") == PATH, hot(PATH, hot_paths)).otherwise(hot(WORD, hot_words) & (F.col("key") != END_TOKEN))
    arrays = []
    for kind in (PATH, WORD):
        held = table.where(is_hot & (F.col("kind") == kind)).select("key", "value", "seen").toArrow()
        arrays.append(tuple(held.column(c).to_numpy() for c in ("key", "value", "seen")))
    schema = T.StructType([T.StructField("row", T.LongType()), T.StructField("doc_id", rows.schema["doc_id"].dataType), T.StructField("kind", T.ByteType()), *[T.StructField(c, T.LongType()) for c in ("key", "times", "n_tokens", "n_known")], T.StructField("base", T.DoubleType()), T.StructField("score", T.DoubleType())])
    parts = rows.mapInArrow(_score(ORDER, arrays[0], arrays[1]), schema)
    cold = table.where(~is_hot).select(F.col("kind").alias("_kind"), F.col("key").alias("_key"), "value", "seen")
    met = parts.join(cold, (F.col("kind") == F.col("_kind")) & (F.col("key") == F.col("_key")), "left")
    gain = lambda kind, what: F.sum(F.when(F.col("kind") == kind, F.col("times") * what).otherwise(0))
    out = met.groupBy("row").agg(
        F.max(F.when(F.col("kind") == NOTHING, F.col("doc_id"))).alias("doc_id"),
        F.sum("n_tokens").alias("n_tokens"),
        (F.sum("n_known") + gain(WORD, F.col("seen"))).alias("n_known"),
        (F.sum("base") + gain(WORD, F.col("value"))).alias("base_score"),
        (F.sum("score") + gain(PATH, F.col("value"))).alias("score"),
    )
    return out.select("doc_id", held_out.alias("held_out"), "n_tokens", "n_known", F.lit(tokens).cast("long").alias("train_tokens"), "base_score", "score")


def adaptive_score(text: str, order: int = ORDER) -> float:
    """log10 probability of one text under a trie that learns as it reads, from nothing."""
    data = [b + 1 for b in text.encode("utf-8", "surrogatepass")] + [0]
    trie: dict[tuple, dict[int, int]] = {}
    past: tuple = (0,) * order
    out = 0.0
    for symbol in data:
        excluded: set[int] = set()
        for k in range(order, -1, -1):
            node = trie.get(past[order - k :])
            if not node:
                continue
            live = {s: n for s, n in node.items() if s not in excluded} if excluded else node
            if not live:
                continue
            weight = sum(live.values())
            if symbol in live:
                out += math.log10((live[symbol] - DISCOUNT) / weight)
                break
            out += math.log10(DISCOUNT * len(live) / weight)
            excluded |= live.keys()
        else:
            out -= math.log10(SYMBOLS - len(excluded))
        for k in range(order + 1):
            node = trie.setdefault(past[order - k :], {})
            node[symbol] = node.get(symbol, 0) + 1
        past = (*past, symbol)[1:] if order else ()
    return out


def adaptive_scores(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", order: int = ORDER) -> DataFrame:
    """One row per row of docs: doc_id, n_bytes, score of each text by itself, as adaptive_score."""

    def run(batches):
        for batch in batches:
            texts = batch.column(1).to_pylist()
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array([len(t.encode("utf-8", "surrogatepass")) for t in texts], pa.int64()), pa.array([adaptive_score(t, order) for t in texts], pa.float64())], names=["doc_id", "n_bytes", "score"])

    rows = pick(docs, id_col, text_col)
    return rows.mapInArrow(run, T.StructType([T.StructField("doc_id", rows.schema["doc_id"].dataType), T.StructField("n_bytes", T.LongType()), T.StructField("score", T.DoubleType())]))


def op1_ppm(spark: SparkSession, sf_dir: str) -> DataFrame:
    return ppm_scores(documents(spark, sf_dir))
