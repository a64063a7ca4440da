"""Columnar word kernels: Arrow string batches in, numpy word tables out.

Every function works on whole texts.  A null text counts as an empty one.  A batch
is cut into pieces of bounded byte size (a single longer text makes its own piece),
so memory follows the longest text and not the batch.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa

PIECE_BYTES = 1 << 20

# The white space of the word definition.
SPACES = (0x20, 0x09, 0x0A, 0x0B, 0x0C, 0x0D)

_IS_SPACE = np.zeros(256, dtype=bool)
_IS_SPACE[list(SPACES)] = True
_FOLD = np.arange(256, dtype=np.uint8)
_FOLD[65:91] += 32

_random = np.random.default_rng(20240611)
_BYTE_CODE = _random.integers(1, 1 << 63, 256, dtype=np.uint64) | np.uint64(1)
_BYTE_CODE_FOLDED = _BYTE_CODE[_FOLD]
_BASE = 0x9E3779B97F4A7C15 | 1
_UNBASE = pow(_BASE, -1, 1 << 64)
_powers: dict[str, np.ndarray] = {}


def _power_tables(n: int) -> tuple[np.ndarray, np.ndarray]:
    if len(_powers.get("up", ())) < n:
        size = max(n, PIECE_BYTES + 1)
        for name, base in (("up", _BASE), ("down", _UNBASE)):
            steps = np.full(size, base, dtype=np.uint64)
            steps[0] = 1
            _powers[name] = np.cumprod(steps, dtype=np.uint64)
    return _powers["up"][:n], _powers["down"][:n]


def mix64(x: np.ndarray) -> np.ndarray:
    """A bijective 64-bit finaliser."""
    x = x ^ (x >> np.uint64(30))
    x = x * np.uint64(0xBF58476D1CE4E5B9)
    x = x ^ (x >> np.uint64(27))
    x = x * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


@dataclass
class Words:
    """The words of some consecutive texts: byte spans, owner and first word of each text."""

    data: np.ndarray
    text_at: np.ndarray
    start: np.ndarray
    end: np.ndarray
    first: np.ndarray

    @property
    def owner(self) -> np.ndarray:
        return np.repeat(np.arange(len(self.first) - 1), np.diff(self.first))

    def hashes(self, fold: bool) -> np.ndarray:
        """64-bit fingerprints of the words; fold lower-cases A-Z first."""
        up, down = _power_tables(len(self.data) + 1)
        sums = np.empty(len(self.data) + 1, dtype=np.uint64)
        sums[0] = 0
        np.cumsum((_BYTE_CODE_FOLDED if fold else _BYTE_CODE)[self.data] * up[:-1], out=sums[1:])
        return mix64((sums[self.end] - sums[self.start]) * down[self.start] + (self.end - self.start).astype(np.uint64))


def text_buffers(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """The bytes of a string column and the byte offsets of its texts (nulls empty)."""
    if column.null_count:
        column = column.fill_null("")
    wide = pa.types.is_large_string(column.type)
    _, offsets, data = column.buffers()
    if not len(column):
        return np.zeros(0, np.uint8), np.zeros(1, np.int64)
    at = np.frombuffer(offsets, np.int64 if wide else np.int32)[column.offset : column.offset + len(column) + 1].astype(np.int64)
    raw = np.frombuffer(data, np.uint8) if data is not None else np.zeros(0, np.uint8)
    return raw[at[0] : at[-1]], at - at[0]


def split_words(data: np.ndarray, text_at: np.ndarray) -> Words:
    solid = np.zeros(len(data) + 2, dtype=bool)
    solid[1:-1] = ~_IS_SPACE[data]
    inner = text_at[(text_at > 0) & (text_at < len(data))]
    begins = solid[1:-1] & ~solid[:-2]
    begins[inner] = solid[1:-1][inner]
    ends = solid[1:-1] & ~solid[2:]
    ends[inner - 1] = solid[1:-1][inner - 1]
    start = np.flatnonzero(begins)
    return Words(data, text_at, start, np.flatnonzero(ends) + 1, np.searchsorted(start, text_at))


def pieces(column: pa.Array, limit: int = PIECE_BYTES, splitter: Callable = split_words) -> Iterator[tuple[int, int, Words]]:
    """(first row, end row, words) for runs of rows of at most `limit` bytes, one row at least."""
    data, at = text_buffers(column)
    row, n = 0, len(at) - 1
    while row < n:
        stop = max(row + 1, int(np.searchsorted(at, at[row] + limit, "right")) - 1)
        yield row, stop, splitter(data[at[row] : at[stop]], at[row : stop + 1] - at[row])
        row = stop


def shingles(words: Words, size: int) -> tuple[np.ndarray, np.ndarray]:
    """Distinct fingerprints of runs of `size` folded words, sorted inside each text, and the offsets of
    the texts.  A text with fewer words has its whole sequence as its one shingle; one without words none."""
    h = words.hashes(fold=True)
    count = np.diff(words.first)
    runs = np.where(count >= size, count - size + 1, np.minimum(count, 1))
    owner = np.repeat(np.arange(len(count)), runs)
    offset = np.concatenate([[0], np.cumsum(runs)])
    at = words.first[:-1][owner] + np.arange(len(owner)) - offset[:-1][owner]
    value = np.zeros(len(owner), dtype=np.uint64)
    for k in range(size):
        use = k < count[owner]
        value = mix64(value + np.uint64(k + 1))
        value = np.where(use, value ^ h[np.minimum(at + k, max(len(h) - 1, 0))] if len(h) else value, value)
    value = mix64(value)
    parts = [np.unique(value[a:b]) for a, b in zip(offset[:-1], offset[1:], strict=True)]
    sizes = np.array([len(p) for p in parts], dtype=np.int64)
    return (np.concatenate(parts) if parts else value), np.concatenate([[0], np.cumsum(sizes)])
