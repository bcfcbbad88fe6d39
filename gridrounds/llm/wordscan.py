"""Vectorised splitting of many texts at once into hashed words.

Texts of a batch are laid side by side as code points, so that one numpy pass
finds every word of every text.  A word is a maximal run of characters that a
lookup table puts in the same non-zero class; the default table knows white
space (x20, x09-x0D) and everything else.  A word's 64-bit hash depends on its
characters alone, so hashes agree between batches, tasks and machines.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass
from functools import lru_cache

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

BASE = np.uint64(0x9E3779B97F4A7C15)
SPACES = (0x20, 0x09, 0x0A, 0x0B, 0x0C, 0x0D)
CHUNK_CHARS = 600_000
_TABLE = 0x110000


def mix(x: np.ndarray) -> np.ndarray:
    """A 64-bit finaliser: every input bit moves every output bit."""
    x = x ^ (x >> np.uint64(30))
    x = x * np.uint64(0xBF58476D1CE4E5B9)
    x = x ^ (x >> np.uint64(27))
    x = x * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


@lru_cache(maxsize=4)
def classes(kind: str) -> np.ndarray:
    """Class of each code point: "space" has words and white space, "shape" letters, digits and signs apart, "letters" letters only."""
    if kind == "space":
        table = np.ones(_TABLE, np.uint8)
        table[list(SPACES)] = 0
        return table
    table = np.zeros(_TABLE, np.uint8)
    for c in range(0x30000):
        s = chr(c)
        if s.isalpha():
            table[c] = 1
        elif kind == "shape" and not s.isspace():
            table[c] = 2 if s.isdigit() else 3
    return table


@lru_cache(maxsize=1)
def _powers(n: int) -> np.ndarray:
    p = np.full(n, BASE, np.uint64)
    p[0] = 1
    return np.cumprod(p)


def powers(n: int) -> np.ndarray:
    return _powers(max(64, 1 << (n - 1).bit_length()))[:n]


@dataclass
class Words:
    """Words of a chunk of texts: hash, length, start (code points in the chunk), and first word of each text (one more entry at the end)."""

    points: np.ndarray
    text_at: np.ndarray
    hash: np.ndarray
    length: np.ndarray
    start: np.ndarray
    first: np.ndarray
    sums: np.ndarray
    offset: np.ndarray

    def prefix_hash(self, length: int) -> np.ndarray:
        """Hash of each word's first `length` characters (of all, if it has fewer)."""
        upto = self.offset + np.minimum(self.length, length)
        return mix(self.sums[upto] - self.sums[self.offset])

    @property
    def counts(self) -> np.ndarray:
        return np.diff(self.first)

    @property
    def text_of(self) -> np.ndarray:
        return np.repeat(np.arange(len(self.first) - 1), self.counts)


def points_of(texts: list[str]) -> tuple[np.ndarray, np.ndarray]:
    """Code points of all texts, and where each text begins (one more entry at the end)."""
    at = np.zeros(len(texts) + 1, np.int64)
    np.cumsum([len(t) for t in texts], out=at[1:])
    return np.frombuffer("".join(texts).encode("utf-32-le", "surrogatepass"), np.uint32), at


def split(texts: list[str], kind: str = "space") -> Words:
    """Words of all texts; an empty text has none."""
    points, at = points_of(texts)
    cls = classes(kind)[points]
    n = len(points)
    if n == 0 or not cls.any():
        none = np.zeros(0, np.int64)
        return Words(points, at, none.astype(np.uint64), none, none, np.zeros(len(texts) + 1, np.int64), np.zeros(1, np.uint64), none)
    edge = np.ones(n, bool)
    edge[1:] = cls[1:] != cls[:-1]
    edge[at[:-1][at[:-1] < n]] = True
    bounds = np.flatnonzero(edge)
    ends = np.append(bounds[1:], n)
    word = cls[bounds] > 0
    return hashed(points, at, cls > 0, bounds[word], (ends - bounds)[word])


def hashed(points: np.ndarray, at: np.ndarray, inside: np.ndarray, start: np.ndarray, length: np.ndarray) -> Words:
    """Words (at least one) from their starts and lengths; `inside` marks the code points that belong to words."""
    offset = np.zeros(len(start), np.int64)
    np.cumsum(length[:-1], out=offset[1:])
    within = np.arange(int(length.sum())) - np.repeat(offset, length)
    value = (points[inside].astype(np.uint64) + np.uint64(1)) * powers(int(length.max()))[within]
    sums = np.concatenate([np.zeros(1, np.uint64), np.cumsum(value)])
    return Words(points, at, mix(sums[offset + length] - sums[offset]), length, start, np.searchsorted(start, at), sums, offset)


def chunks(texts: list[str | None], most: int = CHUNK_CHARS) -> Iterator[tuple[int, int, list[str]]]:
    """Runs of whole texts of about most characters, as (begin, end, texts); null counts as empty."""
    begin, size = 0, 0
    for i, t in enumerate(texts):
        n = len(t or "")
        if i > begin and size + n > most:
            yield begin, i, [t or "" for t in texts[begin:i]]
            begin, size = i, 0
        size += n
    if begin < len(texts):
        yield begin, len(texts), [t or "" for t in texts[begin:]]


def arrow_chunks(column: pa.Array, most: int = CHUNK_CHARS) -> Iterator[tuple[int, int, list[str]]]:
    """As chunks, from an Arrow column: only one run of texts at a time becomes Python strings."""
    sizes = pc.fill_null(pc.binary_length(column), 0).to_numpy(zero_copy_only=False).astype(np.int64)
    upto = np.concatenate([[0], np.cumsum(sizes)])
    begin = 0
    while begin < len(sizes):
        end = max(begin + 1, int(np.searchsorted(upto, upto[begin] + most, "right")) - 1)
        yield begin, end, [t or "" for t in column.slice(begin, end - begin).to_pylist()]
        begin = end


def segment_reduce(op: np.ufunc, values: np.ndarray, first: np.ndarray, empty) -> np.ndarray:
    """op over values[first[i]:first[i+1]] for each i; `empty` where there is none."""
    out = np.full(len(first) - 1, empty, values.dtype)
    full = np.flatnonzero(np.diff(first) > 0)
    if len(full):
        out[full] = op.reduceat(values, first[:-1][full])
    return out
