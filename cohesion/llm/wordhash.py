"""Vectorised word splitting and hashing over Arrow string columns.

A column is cut into chunks of whole documents (``CHUNK_BYTES`` of text, or one
longer document), so that memory stays bounded whatever the batch holds.  Words
are maximal runs of bytes accepted by a 256-entry table; a word never crosses a
document.  A word's 64-bit hash chains its bytes, eight at a time, through a non-linear
permutation (words beyond ``LONG_WORD`` bytes: keyed BLAKE2), so no pattern of letters
makes words meet.  Short runs of words are hashed by polynomial sums of word hashes, one
subtraction a run.  Operators that must be exact compare words, or digests of words, as well.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa

CHUNK_BYTES = 1 << 20
LONG_WORD = 64
_GROW = 1 << 16
_SPACES = (0x20, *range(0x09, 0x0E))

NON_SPACE = np.ones(256, dtype=bool)
NON_SPACE[list(_SPACES)] = False

#: ASCII digits and letters, and every byte of a character beyond ASCII.
ALNUM = np.zeros(256, dtype=bool)
ALNUM[0x30:0x3A] = ALNUM[0x41:0x5B] = ALNUM[0x61:0x7B] = ALNUM[0x80:] = True


def mix(x: np.ndarray) -> np.ndarray:
    """Finaliser that spreads every input bit over the word."""
    x = x ^ (x >> np.uint64(32))
    x *= np.uint64(0xD6E8FEB86659FD93)
    x ^= x >> np.uint64(29)
    x *= np.uint64(0x9FB21C651E98DF25)
    x ^= x >> np.uint64(32)
    return x


class _Powers:
    """Powers of an odd base and of its inverse, grown on demand."""

    def __init__(self, base: int):
        self.base, self.inverse = base, pow(base, -1, 1 << 64)
        self.up = self.down = np.ones(1, dtype=np.uint64)

    def get(self, n: int) -> tuple[np.ndarray, np.ndarray]:
        if len(self.up) < n:
            size = max(n, 2 * len(self.up), _GROW)
            with np.errstate(over="ignore"):
                for name, b in (("up", self.base), ("down", self.inverse)):
                    steps = np.full(size, b, dtype=np.uint64)
                    steps[0] = 1
                    setattr(self, name, np.multiply.accumulate(steps))
        return self.up[:n], self.down[:n]


_WORD_POWERS = (_Powers(0x9E3779B97F4A7C15), _Powers(0xBF58476D1CE4E5BD))

LOWER = np.arange(256, dtype=np.uint8)
LOWER[0x41:0x5B] += 32
#: Masks that keep the first n bytes of a little-endian lane of eight.
LANE_MASK = np.array([(1 << 8 * n) - 1 for n in range(9)], dtype=np.uint64)


def lanes(data: np.ndarray) -> np.ndarray:
    """The eight bytes from each position of a byte array on, as integers; zeros follow its end."""
    padded = np.concatenate([data, np.zeros(8, dtype=np.uint8)])
    return np.ndarray(len(data) + 1, dtype="<u8", buffer=padded, strides=(1,))


def hash_words(data: np.ndarray, begin: np.ndarray, end: np.ndarray, salt: int = 0) -> np.ndarray:
    """64-bit hash of the bytes of each word; another salt gives an unrelated function."""
    size = end - begin
    by_eight = lanes(data)
    state = mix(size.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15) + np.uint64(0x632BE59BD9B4E019 + salt))
    state = mix(state ^ (by_eight[begin] & LANE_MASK[np.minimum(size, 8)]))
    rest, done = np.flatnonzero((size > 8) & (size <= LONG_WORD)), 8
    while len(rest):
        state[rest] = mix(state[rest] ^ (by_eight[begin[rest] + done] & LANE_MASK[np.minimum(size[rest] - done, 8)]))
        done += 8
        rest = rest[size[rest] > done]
    for i in np.flatnonzero(size > LONG_WORD).tolist():
        digest = hashlib.blake2b(data[begin[i] : end[i]].tobytes(), digest_size=8, salt=salt.to_bytes(8, "little")).digest()
        state[i] = np.uint64(int.from_bytes(digest, "little"))
    return state


@dataclass
class Words:
    """Words of a chunk: byte bounds in ``data``, hashes, and first word of each document; ``folded`` is what is hashed."""

    first_row: int
    data: np.ndarray
    begin: np.ndarray
    end: np.ndarray
    hashes: np.ndarray
    bounds: np.ndarray
    folded: np.ndarray | None = None

    @property
    def n_docs(self) -> int:
        return len(self.bounds) - 1

    def grams(self, k: int, which: int = 0) -> np.ndarray:
        """Hash of the k words from each word on; only starts from ``valid`` are meaningful."""
        n = len(self.hashes)
        if n < k:
            return np.zeros(0, dtype=np.uint64)
        up, down = _WORD_POWERS[which].get(n)
        total = np.empty(n + 1, dtype=np.uint64)
        total[0] = 0
        np.cumsum(self.hashes * up, out=total[1:])
        return mix((total[k:] - total[:-k]) * down[: n - k + 1] + np.uint64(k))

    def valid(self, k: int) -> np.ndarray:
        """Starts of runs of k words that stay in one document, as a mask over ``grams(k)``."""
        n = len(self.hashes)
        if n < k:
            return np.zeros(0, dtype=bool)
        ok = np.ones(n + 1, dtype=bool)
        for edge in np.unique(self.bounds[1:-1]):
            ok[max(0, edge - k + 1) : edge] = False
        return ok[: n - k + 1]

    def word(self, i: int) -> bytes:
        return self.data[self.begin[i] : self.end[i]].tobytes()


def _text_buffers(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    column = column.cast(pa.large_string())
    if column.null_count:
        column = column.fill_null("")
    n = len(column)
    offsets = np.frombuffer(column.buffers()[1], dtype=np.int64)[column.offset : column.offset + n + 1]
    raw = column.buffers()[2]
    return (np.frombuffer(raw, dtype=np.uint8) if raw is not None else np.zeros(0, np.uint8)), offsets


def chunks(column: pa.Array, accept: np.ndarray = NON_SPACE, fold: bool = False, salt: int | None = 0) -> Iterator[Words]:
    """Words of every document of an Arrow string column; null counts as empty, salt None leaves the hashes out."""
    if not len(column):
        return
    data, offsets = _text_buffers(column)
    row, n = 0, len(column)
    while row < n:
        stop = int(np.searchsorted(offsets, offsets[row] + CHUNK_BYTES, side="right")) - 1
        stop = min(n, max(stop, row + 1))
        low = offsets[row]
        yield _split(row, data[low : offsets[stop]], offsets[row : stop + 1] - low, accept, fold, salt)
        row = stop


def _split(first_row: int, data: np.ndarray, offsets: np.ndarray, accept: np.ndarray, fold: bool, salt: int | None) -> Words:
    size = len(data)
    inside = accept[data]
    edges = offsets[:-1][offsets[:-1] < size]
    opens = inside.copy()
    opens[1:] &= ~inside[:-1]
    opens[edges] = inside[edges]
    closes = inside.copy()
    closes[:-1] &= ~inside[1:]
    last = edges[edges > 0] - 1
    closes[last] = inside[last]
    begin, end = np.flatnonzero(opens), np.flatnonzero(closes) + 1
    folded = LOWER[data] if fold else data
    hashes = np.zeros(0, dtype=np.uint64) if salt is None else hash_words(folded, begin, end, salt)
    return Words(first_row, data, begin, end, hashes, np.searchsorted(begin, offsets), folded)
