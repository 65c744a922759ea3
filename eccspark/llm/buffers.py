"""Texts of a block as one byte array, and hashes of all its words at once."""

from __future__ import annotations

import numpy as np

_RANDOM = np.random.default_rng(20240229)
#: A random 64-bit number for each byte.
BYTE = _RANDOM.integers(1, 1 << 63, 256, dtype=np.uint64) * np.uint64(2) + np.uint64(1)
#: Odd, so that it has an inverse modulo 2^64.
BASE = np.uint64(0x9E3779B97F4A7C15)
INVERSE = np.uint64(pow(0x9E3779B97F4A7C15, -1, 1 << 64))
#: Bytes of white space: space and \x09-\x0D.
SPACE = np.zeros(256, bool)
SPACE[[32, 9, 10, 11, 12, 13]] = True
#: Bytes with A-Z lower-cased.
LOWERED = np.arange(256, dtype=np.uint8)
LOWERED[65:91] += 32


def mix(x: np.ndarray) -> np.ndarray:
    """Spreads every bit of 64 over all of them."""
    x = x ^ (x >> np.uint64(33))
    x = x * np.uint64(0xFF51AFD7ED558CCD)
    return x ^ (x >> np.uint64(33))


def _powers(base: np.uint64, n: int) -> np.ndarray:
    out = np.full(n, base, np.uint64)
    if n:
        out[0] = 1
    return np.cumprod(out, dtype=np.uint64)


class Buffer:
    """``data``: the texts' bytes, lower-cased and a space after each; ``starts``/``ends``: of each text."""

    def __init__(self, texts: list[str]):
        raw = [t.encode("utf-8", "surrogatepass") for t in texts]
        sizes = np.array([len(r) for r in raw], np.int64)
        self.starts = np.concatenate([[0], np.cumsum(sizes + 1)])[:-1].astype(np.int64)
        self.ends = self.starts + sizes
        self.data = LOWERED[np.frombuffer(b" ".join(raw) + b" ", np.uint8)]

    def words(self) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """start and end of every word, and the words before each text (one number more than texts)."""
        inside = ~SPACE[self.data]
        edge = np.flatnonzero(inside[1:] != inside[:-1]) + 1
        if inside[0]:
            edge = np.concatenate([[0], edge])
        start, end = edge[0::2], edge[1::2]
        return start, end, np.concatenate([np.searchsorted(start, self.starts), [len(start)]])

    def hashes(self, start: np.ndarray, end: np.ndarray) -> np.ndarray:
        """A 64-bit hash of each byte range, equal for equal bytes."""
        n = len(self.data)
        sums = np.zeros(n + 1, np.uint64)
        np.cumsum(BYTE[self.data] * _powers(BASE, n), out=sums[1:], dtype=np.uint64)
        return mix((sums[end] - sums[start]) * _powers(INVERSE, n + 1)[start] + (end - start).astype(np.uint64))


def text_blocks(batch, chars: int):
    """(rows, texts) of an Arrow batch of (id, text, ...) in runs of about so many bytes; a longer text is one by itself."""
    column = batch.column(1)
    at = size = 0
    texts: list[str] = []
    for i in range(batch.num_rows):
        t = column[i].as_py()
        texts.append(t)
        size += len(t)
        if size >= chars:
            yield batch.slice(at, i + 1 - at), texts
            at, size, texts = i + 1, 0, []
    if texts:
        yield batch.slice(at), texts
