"""Concatenate and cut: token ids of all documents in one stream, cut into windows of a fixed length.

Pass one tokenizes once and writes each document's ids with its offset in its partition.  The totals of the
partitions, one small row each, are summed up to the start of each partition.  Pass two adds the two offsets and cuts
at multiples of the window, so each document works out its pieces (boundary records) alone.
"""

from __future__ import annotations

import json
import zlib
from itertools import accumulate, chain

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .buffers import text_blocks
from .common import documents, pick, worker_cache, written

WINDOW = 4096
#: Id that follows each document.
END = 2
#: Characters of texts in a block, and distinct words whose ids a worker keeps between blocks.
BLOCK, KEPT_WORDS = 1_000_000, 800_000


def _encoder(path: str):
    import os

    os.environ["TOKENIZERS_PARALLELISM"] = "false"
    cache = worker_cache("packing")
    if ("tokenizer", path) not in cache:
        from tokenizers import Tokenizer

        tok = Tokenizer.from_file(path)
        tok.no_padding()
        tok.no_truncation()
        cache["tokenizer", path] = tok
    return cache["tokenizer", path]


#: How tokenizers that split words first cut a text, and punctuation that such a cut parts from letters.
WORD_CUT = r"'s|'t|'re|'ve|'m|'ll|'d|[\p{L}]+|[\p{N}]|[^\s\p{L}\p{N}]+"
MARKS = b'!"#$%&()*+,-./:;<=>?@[\\]^_`{|}~'
#: Words of letters that the library encodes in one call.
TOGETHER = 256


def cuts_at_space(spec: dict) -> bool:
    """Whether a tokenizer file is known to treat a text as its parts between white space, one after another."""

    def listed(x: dict | None, kind: str) -> list[dict]:
        return [] if x is None else x[kind] if x["type"] == "Sequence" else [x]

    def harmless(x: dict) -> bool:
        return x["type"] in ("NFC", "Lowercase") or x["type"] == "Replace" and x["pattern"] == {"Regex": "\\s+"} and x["content"] == " "

    first, *rest = listed(spec["pre_tokenizer"], "pretokenizers") or [{"type": None}]
    split = first["type"] == "Split" and first["pattern"] == {"Regex": WORD_CUT} and first["behavior"] == "Removed" and first["invert"]
    plain = all(x["type"] == "ByteLevel" and not x["add_prefix_space"] and not x["use_regex"] for x in rest)
    added = all(not (x["lstrip"] or x["rstrip"] or x["single_word"]) and not any(c.isspace() for c in x["content"]) and "<" in x["content"] for x in spec["added_tokens"])
    return split and plain and added and all(map(harmless, listed(spec["normalizer"], "normalizers"))) and bool(spec["model"].get("end_of_word_suffix"))


class WordEncoder:
    """Ids of whole texts.

    Where the tokenizer is known to treat a text as its parts between white space (``cuts_at_space``), each distinct part
    is encoded once: words of letters many at a time, their ids told apart by the suffix that ends each word's last token.  Any other tokenizer
    encodes whole texts.
    """

    def __init__(self, path: str):
        self.encode = _encoder(path).encode_batch_fast
        with open(path, encoding="utf-8") as f:
            spec = json.load(f)
        self.words = cuts_at_space(spec)
        self.known: dict[bytes, bytes] = {}
        if self.words:
            vocab, suffix = spec["model"]["vocab"], spec["model"]["end_of_word_suffix"]
            self.last = np.zeros(max([*vocab.values(), *(x["id"] for x in spec["added_tokens"])]) + 1, bool)
            self.last[[i for t, i in vocab.items() if t.endswith(suffix)]] = True

    def each(self, texts: list[bytes]) -> list[bytes]:
        found = self.encode([x.decode("utf-8", "surrogatepass") for x in texts], add_special_tokens=False)
        return [np.array(x.ids, "<u4").tobytes() for x in found]

    def letters(self, words: list[bytes]) -> list[bytes]:
        """Ids of words of letters only: each ends with the one token that carries the suffix, or all are encoded by themselves."""
        out: list[bytes] = []
        groups = [words[i : i + TOGETHER] for i in range(0, len(words), TOGETHER)]
        for own, raw in zip(groups, self.each([b" ".join(g) for g in groups]), strict=True):
            ends = (np.flatnonzero(self.last[np.frombuffer(raw, "<u4")]) + 1) * 4
            if len(ends) == len(own) and ends[-1] == len(raw):
                ends = ends.tolist()
                out += [raw[a:b] for a, b in zip([0, *ends], ends, strict=False)]
            else:
                out += self.each(own)
        return out

    def learn(self, new: list[bytes]) -> None:
        """Enter words that are not known yet.  The library lower-cases, so A-Z may be lower-cased first, but not in added tokens."""
        known, stems, whole, made = self.known, set(), set(), []
        for w in new:
            if b"<" in w:
                whole.add(w)
                continue
            low = w.lower()
            stem = low.rstrip(MARKS)
            if stem and stem.decode("utf-8", "surrogatepass").lower().isalpha():  # lower-casing can leave a mark
                stems.add(stem)
                marks = low[len(stem) :]
                if marks:
                    whole.add(marks)
                    made.append((w, stem, marks))
                elif low != w:
                    made.append((w, stem, b""))
            else:
                whole.add(w)
        for some, ids in ((list(stems.difference(known)), self.letters), (list(whole.difference(known)), self.each)):
            for at in range(0, len(some), 20_000):
                known.update(zip(some[at : at + 20_000], ids(some[at : at + 20_000]), strict=True))
        for w, stem, marks in made:
            known[w] = known[stem] + known[marks] if marks else known[stem]

    def ids(self, texts: list[str]) -> list[bytes]:
        """Little-endian unsigned 32-bit ids of each text."""
        raw = [t.encode("utf-8", "surrogatepass") for t in texts]
        if not self.words:
            return self.each(raw)
        parts = [t.split() for t in raw]  # on bytes: at space and \x09-\x0D only
        known = self.known
        if len(known) > KEPT_WORDS:
            known.clear()
        self.learn(list(set(chain.from_iterable(parts)).difference(known)))
        get = known.__getitem__
        return [b"".join(map(get, p)) for p in parts]


def _tokenize(path: str, end: int):
    def run(batches):
        from pyspark import TaskContext

        part, before = TaskContext.get().partitionId(), 0
        cache = worker_cache("packing")
        if ("words", path) not in cache:
            cache["words", path] = WordEncoder(path)
        encode, last = cache["words", path].ids, int(end).to_bytes(4, "little")
        for batch in batches:
            for rows, texts in text_blocks(batch, BLOCK):
                ids = [x + last for x in encode(texts)]
                n = [len(x) // 4 for x in ids]
                starts = [before, *(before + x for x in accumulate(n))]
                before = starts.pop()
                yield pa.RecordBatch.from_arrays([rows.column(0), pa.array([part] * len(ids), pa.int32()), pa.array(starts, pa.int64()), pa.array(n, pa.int64()), pa.array(ids, pa.binary())], names=["doc_id", "part", "begin", "doc_tokens", "ids"])

    return run


def _cut(bases: dict[int, int], window: int, kind: pa.DataType | None, ids: bool):
    def run(batches):
        for batch in batches:
            docs, starts, lengths, sums, sizes, sequences, offsets, raw = [], [], [], [], [], [], [], []
            for i, (part, begin, n, data) in enumerate(zip(*(batch.column(c).to_pylist() for c in (1, 2, 3, 4)), strict=True)):
                first = bases[part] + begin
                at = 0
                while at < n:
                    here = first + at
                    take = min(n - at, window - here % window)
                    piece = data[4 * at : 4 * (at + take)]
                    for to, x in zip((docs, starts, lengths, sums, sizes, sequences, offsets, raw), (i, at, take, zlib.crc32(piece), n, here // window, here % window, piece), strict=True):
                        to.append(x)
                    at += take
            names = ["start", "length", "ids_crc32", "doc_tokens", "sequence_id", "offset"]
            columns = [pa.array(x, pa.int64()) for x in (starts, lengths, sums, sizes, sequences, offsets)]
            if ids:
                names, columns = [*names, "ids"], [*columns, pa.array(raw, pa.binary())]
            yield pa.RecordBatch.from_arrays([batch.column(0).take(pa.array(docs, pa.int64())), *columns], names=["doc_id", *names])

    return run


def pack(docs: DataFrame, tokenizer: str, id_col: str = "doc_id", text_col: str = "text", window: int = WINDOW, end: int = END, with_ids: bool = False) -> DataFrame:
    """One row per piece: doc_id, start, length, ids_crc32, doc_tokens, sequence_id, offset, and ids on request.

    ``tokenizer`` is a tokenizers file that every worker can open.  A null text counts as empty and packs as the end
    id alone.  Every id lies in one piece; only the last sequence can be short.  Null ids and repeated rows pack
    like others; other columns of docs are not read.  An empty table gives an empty result.
    """
    spark = docs.sparkSession
    rows = pick(docs, id_col, text_col)
    id_field = T.StructField("doc_id", rows.schema["doc_id"].dataType)
    held = T.StructType([id_field, T.StructField("part", T.IntegerType()), T.StructField("begin", T.LongType()), T.StructField("doc_tokens", T.LongType()), T.StructField("ids", T.BinaryType())])
    tokens = written(rows.mapInArrow(_tokenize(tokenizer, end), held), "tokens")
    totals = sorted((r["part"], r["n"]) for r in tokens.groupBy("part").agg(F.max(F.col("begin") + F.col("doc_tokens")).alias("n")).collect())
    bases = dict(zip([p for p, _ in totals], accumulate([0, *(n for _, n in totals)]), strict=False))
    out = T.StructType([id_field, *[T.StructField(c, T.LongType()) for c in ("start", "length", "ids_crc32", "doc_tokens", "sequence_id", "offset")], *([T.StructField("ids", T.BinaryType())] if with_ids else [])])
    return tokens.mapInArrow(_cut(bases, window, None, with_ids), out)


def op6_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    from eccspark import _tokenizer_assets

    return pack(documents(spark, sf_dir), _tokenizer_assets.path("word_bpe_49k.json"))
