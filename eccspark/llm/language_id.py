"""Language identification by a linear-chain conditional random field over words.

A word's emission scores add the weights of its hashed affixes, its byte n-grams, the word itself and a lexicon of
frequent words; learned transitions link neighbours.  Training maximises the likelihood of code-switched sequences
made of runs of labelled documents.  Forward-backward gives every word a distribution over languages; a document gets
the language with the largest mean over its words.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .buffers import BYTE, Buffer, mix, text_blocks
from .common import documents, pick

#: Cells of the hashed feature weights.
CELLS = 1 << 16
#: Documents and words of each that the model is fitted on, at most.
FIT_DOCUMENTS, FIT_WORDS = 4000, 192
#: Words of the lexicon for each language, at most.
LEXICON = 500
#: Length of the training sequences, and of a run of one language in them.
SEQUENCE, RUN = 32, 8
BLOCK = 2_000_000
#: Features that a step of the fit takes at once.
PART = 1 << 20
#: Words of a segment whose transfer matrices are multiplied up for long documents.
SEGMENT = 64


def cell_index(hashes: np.ndarray) -> np.ndarray:
    return (mix(hashes) >> np.uint64(48)).astype(np.int64)


def word_features(data: np.ndarray, start: np.ndarray, end: np.ndarray, whole: np.ndarray) -> np.ndarray:
    """Cells of the word itself and its prefixes and suffixes of up to three bytes: one row a word."""
    size = end - start
    last = len(data) - 1
    columns = [cell_index(whole ^ np.uint64(1))]
    pre = np.zeros(len(start), np.uint64)
    suf = np.zeros(len(start), np.uint64)
    for k in range(3):
        short = size <= k
        pre = np.where(short, pre, pre * np.uint64(31) + BYTE[data[np.minimum(start + k, last)]])
        suf = np.where(short, suf, suf * np.uint64(37) + BYTE[data[np.maximum(end - 1 - k, 0)]])
        columns += [cell_index(pre + np.uint64(11 + k)), cell_index(suf + np.uint64(21 + k))]
    return np.stack(columns, axis=1)


def gram_cells(data: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Cells of the two- and three-byte grams that begin at every byte but the last two."""
    code = BYTE[data]
    two = code[:-2] * np.uint64(41) + code[1:-1]
    return cell_index(two), cell_index(two * np.uint64(43) + code[2:])


def emissions(buffer: Buffer, start: np.ndarray, end: np.ndarray, model: dict) -> np.ndarray:
    """Scores of every word for every language."""
    weights = model["weights"]
    if not len(start):
        return np.zeros((0, weights.shape[1]))
    whole = buffer.hashes(start, end)
    data = np.concatenate([buffer.data, np.array([32, 32], np.uint8)])
    affixes = word_features(data, start, end, whole)
    scores = weights[affixes[:, 0]].copy()
    for k in range(1, affixes.shape[1]):
        scores += weights[affixes[:, k]]
    two, three = gram_cells(data)
    sums = np.zeros((len(two) + 1, weights.shape[1]))
    np.cumsum(weights[two] + weights[three], axis=0, out=sums[1:])
    grams = sums[np.maximum(end - 1, start)] - sums[start]  # a gram starts at any byte of the word but the last
    scores += grams
    if len(model["lexicon"]):
        at = np.minimum(np.searchsorted(model["lexicon"], whole), len(model["lexicon"]) - 1)
        scores += np.where((model["lexicon"][at] == whole)[:, None], model["lexicon_weights"][at], 0.0)
    return scores


def marginals(scores: np.ndarray, transitions: np.ndarray, counts: np.ndarray) -> np.ndarray:
    """Forward-backward over sequences laid end to end, ``counts`` words each: a distribution for every word.

    Each sequence is cut into segments.  Transfer matrices of all segments are multiplied up side by side, the ends of
    segments are chained, and each segment is then solved from its two ends.  Everything is scaled as it goes.
    """
    n, k = scores.shape
    if not n:
        return scores.copy()
    counts = counts[counts > 0]
    pieces = -(-counts // SEGMENT)
    begin = np.concatenate([[0], np.cumsum(counts)])[:-1]
    owner = np.repeat(np.arange(len(counts)), pieces)
    rank = np.arange(len(owner)) - np.repeat(np.cumsum(pieces) - pieces, pieces)
    seg_at = begin[owner] + rank * SEGMENT
    seg_n = np.minimum(SEGMENT, counts[owner] - rank * SEGMENT)
    steps = int(seg_n.max())
    emit = np.exp(scores - scores.max(axis=1, keepdims=True))
    move = np.exp(transitions - transitions.max())
    product = np.repeat(np.eye(k)[None], len(owner), axis=0)
    for t in range(steps):
        on = np.flatnonzero(seg_n > t)
        m = product[on] @ move
        if t == 0:
            m[rank[on] == 0] = np.eye(k)  # nothing comes before the first word
        m = m * emit[seg_at[on] + t][:, None, :]
        product[on] = m / m.sum(axis=(1, 2), keepdims=True)
    # Chain the segments of each sequence: vectors before (forward) and after (backward) every segment.
    fore, back = np.ones((len(owner), k)), np.ones((len(owner), k))
    first = np.cumsum(pieces) - pieces
    for r in range(1, int(pieces.max())):
        on = first[pieces > r] + r
        v = np.einsum("si,sij->sj", fore[on - 1], product[on - 1])
        fore[on] = v / v.sum(axis=1, keepdims=True)
        on = first[pieces > r] + pieces[pieces > r] - 1 - r
        v = np.einsum("sij,sj->si", product[on + 1], back[on + 1])
        back[on] = v / v.sum(axis=1, keepdims=True)
    alpha, beta = np.empty((n, k)), np.empty((n, k))
    v = fore.copy()
    for t in range(steps):
        on = np.flatnonzero(seg_n > t)
        a = v[on] @ move
        if t == 0:
            a[rank[on] == 0] = 1
        a *= emit[seg_at[on] + t]
        a /= a.sum(axis=1, keepdims=True)
        alpha[seg_at[on] + t] = a
        v[on] = a
    v = back.copy()
    for t in range(steps - 1, -1, -1):
        on = np.flatnonzero(seg_n > t)
        beta[seg_at[on] + t] = v[on]
        b = (v[on] * emit[seg_at[on] + t]) @ move.T
        v[on] = b / b.sum(axis=1, keepdims=True)
    out = alpha * beta
    return out / out.sum(axis=1, keepdims=True)


def fit(texts: list[str], langs: list[str], rounds: int = 40, seed: int = 7) -> dict:
    """The model: names, hashed weights, transitions, lexicon.  Texts are the fitting sample, already cut to size."""
    names = sorted(set(langs))
    k = len(names)
    model = {"names": names, "weights": np.zeros((CELLS, k)), "transitions": np.zeros((k, k)), "lexicon": np.zeros(0, np.uint64), "lexicon_weights": np.zeros((0, k))}
    if k < 1 or not texts:
        return model
    buffer = Buffer(texts)
    start, end, before = buffer.words()
    if not len(start):
        return model
    whole = buffer.hashes(start, end)
    label = np.repeat([names.index(x) for x in langs], np.diff(before))
    # The lexicon: the most frequent words of each language and how much each prefers it.
    keys, where, n = np.unique(whole, return_inverse=True, return_counts=True)
    by = np.zeros((len(keys), k))
    np.add.at(by, (where, label), 1)
    chosen = np.unique(np.concatenate([np.argsort(-by[:, i], kind="stable")[:LEXICON] for i in range(k)]))
    rate = (by[chosen] + 0.5) / (by.sum(axis=0) + 0.5 * len(keys))
    model["lexicon"], model["lexicon_weights"] = keys[chosen], 0.5 * np.log(rate / rate.mean(axis=1, keepdims=True))
    # Features of each word, as cells.
    data = np.concatenate([buffer.data, np.array([32, 32], np.uint8)])
    affixes = word_features(data, start, end, whole)
    two, three = gram_cells(data)
    size = np.maximum(end - 1 - start, 0)
    owner = np.repeat(np.arange(len(start)), size)
    at = np.repeat(start, size) + np.arange(len(owner)) - np.repeat(np.cumsum(size) - size, size)
    # Cells and the words they belong to, in narrow types and in parts: the driver holds them for the whole fit.
    cells = np.concatenate([affixes.ravel().astype(np.uint16), two[at].astype(np.uint16), three[at].astype(np.uint16)])
    words = np.concatenate([np.repeat(np.arange(len(start), dtype=np.int32), affixes.shape[1]), owner.astype(np.int32), owner.astype(np.int32)])
    del affixes, two, three, owner, at
    parts = [slice(i, i + PART) for i in range(0, len(cells), PART)]
    fixed = np.zeros((len(start), k))
    place = np.minimum(np.searchsorted(model["lexicon"], whole), len(model["lexicon"]) - 1)
    hit = model["lexicon"][place] == whole
    fixed[hit] = model["lexicon_weights"][place[hit]]
    # Code-switched sequences: runs of words drawn from shuffled documents; some keep one language throughout.
    rng = np.random.default_rng(seed)
    runs = [np.arange(a, a + RUN) for lo, hi in zip(before[:-1], before[1:], strict=True) for a in range(lo, hi - RUN + 1, RUN)]
    if not runs:
        runs = [np.arange(len(start))[:RUN]] if len(start) >= RUN else []
    order = rng.permutation(len(runs))
    per = SEQUENCE // RUN
    half = len(order) // 2
    mixed = [np.concatenate([runs[j] for j in order[i : i + per]]) for i in range(0, half - per + 1, per)]
    plain = np.sort(order[half:])
    pure = [np.concatenate([runs[j] for j in plain[i : i + per]]) for i in range(0, len(plain) - per + 1, per)]
    sequences = np.array(mixed + pure, np.int64).reshape(-1, SEQUENCE)
    if not len(sequences):
        return model
    flat, y = sequences.ravel(), label[sequences]
    gold = np.zeros((len(flat), k))
    gold[np.arange(len(flat)), y.ravel()] = 1
    pairs = np.zeros((k, k))
    np.add.at(pairs, (y[:, :-1].ravel(), y[:, 1:].ravel()), 1)
    g2w, g2t = np.full((CELLS, k), 1e-6), np.full((k, k), 1e-6)
    for _ in range(rounds):
        scores = fixed.copy()
        for i in range(k):
            own = np.ascontiguousarray(model["weights"][:, i])
            for s in parts:
                low = words[s].min()
                sums = np.bincount(words[s] - low, own[cells[s]])
                scores[low : low + len(sums), i] += sums
        p, expected = _expectations(scores[flat].reshape(len(sequences), SEQUENCE, k), model["transitions"])
        error = np.zeros((k, len(start)))
        error[:, flat] = (gold - p.reshape(-1, k)).T
        grad = np.stack([sum(np.bincount(cells[s], error[i][words[s]], CELLS) for s in parts) for i in range(k)], axis=1) - 0.1 * model["weights"]
        move = pairs - expected - 0.1 * model["transitions"]
        g2w += grad**2
        g2t += move**2
        model["weights"] += 0.3 * grad / np.sqrt(g2w)
        model["transitions"] += 0.3 * move / np.sqrt(g2t)
    return model


def _expectations(scores: np.ndarray, transitions: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Word marginals and expected transition counts of sequences of one length."""
    b, t, k = scores.shape
    emit, move = np.exp(scores - scores.max(axis=2, keepdims=True)), np.exp(transitions - transitions.max())
    alpha, beta = np.empty_like(emit), np.ones_like(emit)
    v = np.ones((b, k))
    for i in range(t):
        v = (v @ move if i else v) * emit[:, i]
        v /= v.sum(axis=1, keepdims=True)
        alpha[:, i] = v
    total = np.zeros((k, k))
    for i in range(t - 2, -1, -1):
        after = emit[:, i + 1] * beta[:, i + 1]
        joint = alpha[:, i][:, :, None] * move[None] * after[:, None, :]
        total += (joint / joint.sum(axis=(1, 2), keepdims=True)).sum(axis=0)
        v = after @ move.T
        beta[:, i] = v / v.sum(axis=1, keepdims=True)
    p = alpha * beta
    return p / p.sum(axis=2, keepdims=True), total


def _predict(model: dict):
    def run(batches):
        names = model["names"]
        for batch in batches:
            for rows, texts in text_blocks(batch, BLOCK):
                buffer = Buffer(texts)
                start, end, before = buffer.words()
                counts = np.diff(before)
                if names:
                    p = marginals(emissions(buffer, start, end, model), model["transitions"], counts)
                    sums = np.concatenate([np.zeros((1, len(names))), np.cumsum(p, axis=0)])
                    mean = (sums[before[1:]] - sums[before[:-1]]) / np.maximum(counts, 1)[:, None]
                    best = mean.argmax(axis=1)
                known = [bool(names) and any(map(str.isalpha, t)) for t in texts]
                lang = [names[best[i]] if known[i] else "und" for i in range(len(texts))]
                score = [float(min(1.0, max(0.0, mean[i, best[i]]))) if known[i] else 0.0 for i in range(len(texts))]
                yield pa.RecordBatch.from_arrays([rows.column(0), rows.column(2), pa.array(lang), pa.array(score, pa.float64())], names=["doc_id", "held_out", "lang_pred", "score"])

    return run


def quotas(sizes: dict[str, int], total: int) -> dict[str, int]:
    """How many of each language: equal parts of the total; what small languages leave goes to the others."""
    out, left = {}, total
    for i, (lang, n) in enumerate(sorted(sizes.items(), key=lambda x: (x[1], x[0]))):
        out[lang] = min(n, left // (len(sizes) - i))
        left -= out[lang]
    return out


def spread_words(text: str, n: int) -> Column:
    """At most n words of a text: all of them, or runs of RUN words spread evenly from its first word to its last."""
    words = F.filter(F.split(text, "[\\x20\\x09-\\x0D]+"), lambda w: w != "")

    def some(w: Column) -> Column:
        runs = n // RUN
        begin = lambda j: F.floor(j * (F.size(w) - RUN) / F.lit(max(runs - 1, 1))).cast("int")
        spread = F.flatten(F.transform(F.sequence(F.lit(0), F.lit(runs - 1)), lambda j: F.slice(w, begin(j) + 1, RUN)))
        return F.array_join(F.when(F.size(w) <= n, w).otherwise(spread), " ")

    return F.get(F.transform(F.array(words), some), F.lit(0))


def identify_languages(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", lang_col: str = "lang", fit_documents: int = FIT_DOCUMENTS) -> DataFrame:
    """One row per row of docs: doc_id, held_out, lang_pred, score.

    Fitted on the text and language of at most ``fit_documents`` distinct texts (equal parts of the languages, smallest hash
    of the text first, FIT_WORDS words of each at most, in runs from all over the text) whose crc32(doc_id as text) mod 5 is not 0 and whose language is known.  A text that is null
    or has no letter gets ``und`` and score 0, as all do when nothing is labelled.  A null doc_id counts as held out; rows
    repeated are judged each; other columns are not read; an empty table gives an empty result.
    """
    held_out = F.coalesce(F.crc32(F.col("doc_id").cast("string")) % 5 == 0, F.lit(True))
    rows = pick(docs, id_col, text_col).select("doc_id", "text", held_out.alias("held_out"))
    labelled = docs.select(F.col(id_col).alias("doc_id"), F.col(text_col).alias("text"), F.col(lang_col).alias("lang")).where(F.col("text").isNotNull() & F.col("lang").isNotNull() & ~held_out)
    # The ranks of the sample first, without texts, so that no task sends more than a rank and a language a row to be merged.
    rank = F.xxhash64("text")
    texts = labelled.select("lang", rank.alias("rank")).distinct()
    sizes = {r["lang"]: r["count"] for r in texts.groupBy("lang").count().orderBy(F.desc("count"), "lang").limit(max(fit_documents, 1)).collect()}
    quota = quotas(sizes, fit_documents)
    place = F.row_number().over(Window.partitionBy("lang").orderBy("rank"))
    least = texts.withColumn("place", place).where(F.col("place") <= max(quota.values(), default=0)).drop("place")
    of = F.broadcast(docs.sparkSession.createDataFrame(list(quota.items()), "lang string, quota long").select(F.col("lang").alias("_lang"), "quota"))
    least = least.withColumn("place", place).join(of, F.col("lang") == F.col("_lang")).where("place <= quota")
    last = F.broadcast(least.groupBy(F.col("lang").alias("_of")).agg(F.max("rank").alias("last")))
    chosen = labelled.join(last, (F.col("lang") == F.col("_of")) & (rank <= F.col("last")))
    sample = sorted((r["rank"], r["some"], r["lang"]) for r in chosen.select(rank.alias("rank"), spread_words("text", FIT_WORDS).alias("some"), "lang").distinct().collect())
    model = fit([x for _, x, _ in sample], [x for _, _, x in sample])
    schema = T.StructType([T.StructField("doc_id", rows.schema["doc_id"].dataType), T.StructField("held_out", T.BooleanType()), T.StructField("lang_pred", T.StringType()), T.StructField("score", T.DoubleType())])
    return rows.mapInArrow(_predict(model), schema)


def op9_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    return identify_languages(documents(spark, sf_dir))
