"""Byte-pair encoding through an index from each pair to all its positions, and decoding.

The distinct pieces of a block of documents are laid out in one array of symbols, linked to their neighbours.  Every
pair of neighbours that has a rank is entered in the index under all its positions.  Ranks are taken in ascending
order; all positions of the lowest are merged at once and the entries around them are updated.  A merge makes pairs of
higher rank only, so one pass over ascending ranks gives each piece the result of merging it alone.
"""

from __future__ import annotations

import hashlib
import heapq
import json
from itertools import chain

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import documents, pick, worker_cache

#: Text in one block of documents, in characters; a longer document is a block of its own.
BLOCK_CHARS = 4_000_000
#: Pieces whose ids are kept between blocks of a task.
KEPT_PIECES = 300_000


def byte_symbols() -> dict[int, str]:
    """The printable character that stands for each byte in the vocabulary file: visible Latin-1 characters for
    themselves, the other bytes in order for the code points from 256."""
    shown = [*range(33, 127), *range(161, 173), *range(174, 256)]
    rest = [b for b in range(256) if b not in shown]
    return {b: chr(b) for b in shown} | {b: chr(256 + i) for i, b in enumerate(rest)}


class PairIndexBpe:
    """Encoder and decoder for a byte-level vocabulary file of the tokenizers library."""

    def __init__(self, path: str):
        import regex

        with open(path, encoding="utf-8") as f:
            spec = json.load(f)
        vocab = spec["model"]["vocab"]
        self.added = {x["content"]: x["id"] for x in spec["added_tokens"]}
        symbols = byte_symbols()
        of = {c: b for b, c in symbols.items()}
        self.bytes = {i: bytes(of[c] for c in s) for s, i in vocab.items()} | {i: s.encode() for s, i in self.added.items()}
        self.byte_id = [vocab[symbols[b]] for b in range(256)]
        self.merge: dict[tuple[int, int], tuple[int, int]] = {}
        for rank, (a, b) in enumerate(spec["model"]["merges"]):
            self.merge.setdefault((vocab[a], vocab[b]), (rank, vocab[a + b]))
        # The split that the library's byte-level pre-tokenizer makes: contractions, letters, numbers, others, spaces.
        self.split = regex.compile(r"'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+").findall
        self.special = regex.compile("(" + "|".join(map(regex.escape, sorted(self.added, key=len, reverse=True))) + ")") if self.added else None
        self.known: dict[str, list[int]] = {}

    def merge_pieces(self, pieces: list[str]) -> list[list[int]]:
        """The ids of each distinct piece, by the pair index over all of them."""
        byte_id, merge = self.byte_id, self.merge
        sym: list[int] = []
        ends: list[int] = []
        for p in pieces:
            sym += [byte_id[b] for b in p.encode("utf-8", "surrogatepass")]
            ends.append(len(sym))
        n = len(sym)
        after, before = list(range(1, n + 1)), list(range(-1, n - 1))
        at = 0
        for e in ends:  # links stop at the ends of pieces
            if e > at:
                after[e - 1], before[at] = -1, -1
            at = e
        where: dict[tuple[int, int], list[int]] = {}
        for i, j in enumerate(after):
            if j >= 0 and (pair := (sym[i], sym[j])) in merge:
                where.setdefault(pair, []).append(i)
        active = [(merge[p][0], p) for p in where]
        heapq.heapify(active)
        while active:
            _, pair = heapq.heappop(active)
            left, right = pair
            new = merge[pair][1]
            for i in sorted(where.pop(pair)):
                j = after[i]
                if sym[i] != left or j < 0 or sym[j] != right:
                    continue  # an earlier merge has taken one of the two
                k = after[j]
                sym[i], sym[j], after[i] = new, -1, k
                if k >= 0:
                    before[k] = i
                    if (made := (new, sym[k])) in merge:
                        if made not in where:
                            where[made] = []
                            heapq.heappush(active, (merge[made][0], made))
                        where[made].append(i)
                if (h := before[i]) >= 0 and (made := (sym[h], new)) in merge:
                    if made not in where:
                        where[made] = []
                        heapq.heappush(active, (merge[made][0], made))
                    where[made].append(h)
        out, at = [], 0
        for e in ends:
            out.append([s for s in sym[at:e] if s >= 0])
            at = e
        return out

    def encode_all(self, texts: list[str]) -> list[list[int]]:
        known, split = self.known, self.split
        if self.special is None:
            cut = [[split(t)] for t in texts]
        else:
            cut = [[[x] if x in self.added else split(x) for x in self.special.split(t)] if any(s in t for s in self.added) else [split(t)] for t in texts]
        if len(known) > KEPT_PIECES:
            known.clear()
        if not known:
            known.update({s: [i] for s, i in self.added.items()})
        new = list({p for parts in cut for part in parts for p in part if p not in known})
        known.update(zip(new, self.merge_pieces(new), strict=True))
        get = known.__getitem__
        return [list(chain.from_iterable(map(get, chain.from_iterable(parts)))) for parts in cut]

    def decode(self, ids: list[int]) -> str:
        return b"".join(map(self.bytes.__getitem__, ids)).decode("utf-8", "replace")


def blocks(texts: list[str], chars: int = BLOCK_CHARS):
    """(from, to) of runs of texts of about so many characters."""
    at = size = 0
    for i, t in enumerate(texts):
        size += len(t)
        if size >= chars:
            yield at, i + 1
            at, size = i + 1, 0
    if at < len(texts):
        yield at, len(texts)


def _coder(path: str) -> PairIndexBpe:
    cache = worker_cache("byte_bpe")
    if ("bpe", path) not in cache:
        cache["bpe", path] = PairIndexBpe(path)
    return cache["bpe", path]


def _digests(path: str, whole: bool):
    def run(batches):
        coder = _coder(path)
        for batch in batches:
            texts = batch.column(1).to_pylist()
            for lo, hi in blocks(texts):
                ids = coder.encode_all(texts[lo:hi])
                raw = [np.array(x, "<u4").tobytes() for x in ids]
                back = [coder.decode(x) for x in ids]
                cols = [batch.column(0).slice(lo, hi - lo), pa.array([len(x) for x in ids], pa.int64())]
                if whole:
                    cols += [pa.array([[int(i) for i in x] for x in ids], pa.list_(pa.int32())), pa.array(back, pa.string())]
                else:
                    cols += [pa.array([hashlib.sha256(x).hexdigest() for x in raw]), pa.array([hashlib.sha256(x.encode("utf-8", "surrogatepass")).hexdigest() for x in back])]
                yield pa.RecordBatch.from_arrays(cols, names=["doc_id", "n_tokens", *(("ids", "decoded") if whole else ("ids_sha256", "decoded_sha256"))])

    return run


def encode_decode(docs: DataFrame, vocabulary: str, id_col: str = "doc_id", text_col: str = "text", digests: bool = False) -> DataFrame:
    """One row per row of docs: doc_id, n_tokens, ids, decoded (with digests: ids_sha256, decoded_sha256).

    A null text counts as empty and has no ids.  The file's added tokens are recognised in texts, as the library
    does.  Long texts are blocks of their own.  Null ids and repeated rows come back as they are; other columns of docs
    are not read; an empty table gives an empty result.
    """
    rows = pick(docs, id_col, text_col)
    kinds = [("ids_sha256", T.StringType()), ("decoded_sha256", T.StringType())] if digests else [("ids", T.ArrayType(T.IntegerType())), ("decoded", T.StringType())]
    schema = T.StructType([T.StructField("doc_id", rows.schema["doc_id"].dataType), T.StructField("n_tokens", T.LongType()), *[T.StructField(*k) for k in kinds]])
    return rows.mapInArrow(_digests(vocabulary, not digests), schema)


def op8_byte_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    from eccspark import _tokenizer_assets

    return encode_decode(documents(spark, sf_dir), _tokenizer_assets.path("byte_bpe_50k.json"), digests=True)
