"""Byte-level BPE with a rank queue under a hierarchical bitmap.

The symbols of many pre-tokens lie in one doubly linked list with a gap after each
pre-token.  Every adjacent pair that the vocabulary can merge sits in the bucket of its
merge rank; a bitmap of non-empty buckets, with a bitmap of its non-zero words above,
gives the lowest rank by two find-first-set steps.  The queue takes a bucket, skips
entries that have gone stale, merges the rest and puts the new neighbour pairs into
their buckets.  The cost of a merge does not depend on the length of its pre-token.

Merging all entries of a bucket at once is exact unless a merge makes a pair of a lower
rank while its pre-token has more entries in the bucket; such pre-tokens are found and
encoded again with single merges, the leftmost first.
"""

from __future__ import annotations

import base64
import hashlib
import re
from collections.abc import Callable
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from cohesion.llm.columns import add_columns

CACHE_PARTS = 400_000
GROUP_DOCS = 2000
GROUP_CHARS = 4 << 20
_NONE = np.int32(0x7FFFFFFF)
_ODD_SPACE = re.compile(r"\s | \s|\A | \Z")


class RankBitmap:
    """Set of small integers with find-first-set over two levels of machine words."""

    def __init__(self, size: int):
        self.words = [0] * (size // 64 + 1)
        self.top = 0

    def add(self, x: int) -> None:
        self.words[x >> 6] |= 1 << (x & 63)
        self.top |= 1 << (x >> 6)

    def discard(self, x: int) -> None:
        self.words[x >> 6] &= ~(1 << (x & 63))
        if not self.words[x >> 6]:
            self.top &= ~(1 << (x >> 6))

    def first(self) -> int:
        """Least member, or -1."""
        if not self.top:
            return -1
        high = (self.top & -self.top).bit_length() - 1
        word = self.words[high]
        return (high << 6) + (word & -word).bit_length() - 1


class ByteBPE:
    """Encoder and decoder for a table of byte strings and ranks."""

    def __init__(self, ranks: dict[bytes, int]):
        self.ranks = ranks
        self.size = max(ranks.values()) + 1
        self.tokens: list[bytes] = [b""] * self.size
        for token, rank in ranks.items():
            self.tokens[rank] = token
        self.bytes = np.array([ranks[bytes([b])] for b in range(256)], dtype=np.int32)
        keys, values = [], []
        for token, rank in ranks.items():
            for cut in range(1, len(token)):
                left, right = ranks.get(token[:cut]), ranks.get(token[cut:])
                if left is not None and right is not None:
                    keys.append(left << 32 | right)
                    values.append(rank)
        order = np.argsort(np.array(keys, dtype=np.int64))
        self.pair_keys = np.append(np.array(keys, dtype=np.int64)[order], np.int64(1 << 62))
        self.pair_ranks = np.append(np.array(values, dtype=np.int32)[order], _NONE)

    @classmethod
    def from_file(cls, path: str) -> "ByteBPE":
        with open(path, "rb") as f:
            return cls({base64.b64decode(a): int(b) for a, b in (line.split() for line in f if line.strip())})

    def pair_rank(self, left: np.ndarray, right: np.ndarray) -> np.ndarray:
        key = left.astype(np.int64) << 32 | right
        at = np.searchsorted(self.pair_keys, key)
        return np.where(self.pair_keys[at] == key, self.pair_ranks[at], _NONE)

    def encode_pieces(self, pieces: list[bytes]) -> list[np.ndarray]:
        """Ids of each pre-token; all share one queue."""
        sizes = np.array([len(p) for p in pieces], dtype=np.int64)
        owner = np.repeat(np.arange(len(pieces)), sizes)
        token = self.bytes[np.frombuffer(b"".join(pieces), dtype=np.uint8)].astype(np.int32)
        n = len(token)
        after, before = np.arange(1, n + 1), np.arange(-1, n - 1)
        last = np.cumsum(sizes)[sizes > 0] - 1
        after[last] = n
        before[(np.cumsum(sizes) - sizes)[sizes > 0]] = n
        after, before, token = np.append(after, n), np.append(before, n), np.append(token, 0)
        rank = np.full(n + 1, _NONE, dtype=np.int32)
        has = np.flatnonzero(after[:n] < n)
        rank[has] = self.pair_rank(token[has], token[has + 1])
        alive = np.ones(n + 1, dtype=bool)
        buckets: dict[int, list[np.ndarray]] = {}
        bitmap = RankBitmap(self.size)

        def push(places: np.ndarray) -> None:
            values = rank[places]
            some = values != _NONE
            places, values = places[some], values[some]
            if not len(places):
                return
            order = np.argsort(values, kind="stable")
            places, values = places[order], values[order]
            cuts = np.flatnonzero(np.diff(values)) + 1
            starts = [0, *cuts.tolist()]
            for low, high, value in zip(starts, [*starts[1:], len(places)], values[starts].tolist()):
                held = buckets.get(value)
                if held is None:
                    buckets[value] = [places[low:high]]
                    bitmap.add(value)
                else:
                    held.append(places[low:high])

        push(has)
        again: set[int] = set()
        while (lowest := bitmap.first()) >= 0:
            held = buckets.pop(lowest)
            bitmap.discard(lowest)
            places = held[0] if len(held) == 1 else np.unique(np.concatenate(held))
            places = places[rank[places] == lowest]  # stale entries have another rank by now
            if len(places) > 1:
                linked = np.empty(len(places), dtype=bool)
                linked[0], linked[1:] = False, after[places[:-1]] == places[1:]
                if linked.any():  # overlapping pairs: every second one of a run, from its left
                    at = np.arange(len(places))
                    run = np.maximum.accumulate(np.where(linked, 0, at))
                    places = places[(at - run) % 2 == 0]
            elif not len(places):
                continue
            right = after[places]
            beyond = after[right]
            token[places] = lowest
            alive[right] = False
            rank[right] = _NONE
            after[places] = beyond
            before[beyond] = places
            before[n] = n
            rank[places] = np.where(beyond < n, self.pair_rank(token[places], token[beyond]), _NONE)
            left = before[places]
            left = left[left < n]
            rank[left] = self.pair_rank(token[left], token[after[left]])
            touched = np.unique(np.concatenate([places, left]))
            lower = touched[rank[touched] < lowest]
            if len(lower):
                homes = owner[places]
                many = homes[1:][homes[1:] == homes[:-1]]
                again.update(set(owner[lower].tolist()) & set(many.tolist()))
            push(touched)
        left_over = np.flatnonzero(alive[:n])
        counts = np.bincount(owner[left_over], minlength=len(pieces))
        out = np.split(token[left_over], np.cumsum(counts)[:-1])
        for i in again:
            out[i] = self.encode_single(pieces[i])
        return out

    def encode_single(self, piece: bytes) -> np.ndarray:
        """Ids of one pre-token by single merges, the leftmost of the lowest rank first."""
        token = [int(self.bytes[b]) for b in piece]
        n = len(token)
        after, before = list(range(1, n + 1)), list(range(-1, n - 1))
        names = [piece[i : i + 1] for i in range(n)]
        current = [-1] * n
        buckets: dict[int, list[int]] = {}
        bitmap = RankBitmap(self.size)

        def place(i: int) -> None:
            j = after[i]
            current[i] = self.ranks.get(names[i] + names[j], -1) if j < n else -1
            if current[i] >= 0:
                buckets.setdefault(current[i], []).append(i)
                bitmap.add(current[i])

        for i in range(n):
            place(i)
        while (lowest := bitmap.first()) >= 0:
            live = [i for i in buckets[lowest] if current[i] == lowest]
            if not live:
                del buckets[lowest]
                bitmap.discard(lowest)
                continue
            i = min(live)
            buckets[lowest] = live
            j = after[i]
            names[i] += names[j]
            token[i], current[j], names[j] = lowest, -1, b""
            after[i] = after[j]
            if after[i] < n:
                before[after[i]] = i
            place(i)
            if before[i] >= 0:
                place(before[i])
        out, i = [], 0
        while i < n:
            out.append(token[i])
            i = after[i]
        return np.array(out, dtype=np.int32)

    def decode(self, ids: list[int]) -> bytes:
        return b"".join(map(self.tokens.__getitem__, ids))


class TextEncoder:
    """Encodes texts through a cache of their parts, in two generations of bounded weight.

    A part runs from one space to the next.  Where each space stands alone between two
    characters that are no white space, pre-tokens never cross parts; other texts are
    split into pre-tokens as a whole.
    """

    def __init__(self, ranks_path: str, pattern: str, capacity: int = CACHE_PARTS):
        import regex

        self.bpe = ByteBPE.from_file(ranks_path)
        self.pattern = regex.compile(pattern)
        self.cache: dict[str, bytes] = {}
        self.older: dict[str, bytes] = {}
        self.weight, self.capacity = 0, capacity

    def parts(self, text: str) -> list[str]:
        if _ODD_SPACE.search(text):
            return self.pattern.findall(text)
        first, *rest = text.split(" ")
        return [first, *[" " + r for r in rest]] if text else []

    def learn(self, parts: set[str]) -> None:
        """Make sure the newer generation of the cache holds these parts."""
        if self.weight > self.capacity:
            self.older, self.cache, self.weight = self.cache, {}, 0
        missing = []
        for part in parts.difference(self.cache):
            ids = self.older.get(part)
            if ids is None:
                missing.append(part)
            else:
                self.cache[part] = ids
                self.weight += 1 + len(part) // 64
        self.weight += len(missing) + sum(map(len, missing)) // 64
        split = [self.pattern.findall(p) for p in missing]
        distinct = list(dict.fromkeys(x for pieces in split for x in pieces))
        ids = {p: i.astype("<u4").tobytes() for p, i in zip(distinct, self.bpe.encode_pieces([d.encode() for d in distinct]))} if distinct else {}
        for part, pieces in zip(missing, split):
            self.cache[part] = ids[pieces[0]] if len(pieces) == 1 else b"".join([ids[p] for p in pieces])

    def encode(self, texts: list[str | None]) -> list[bytes]:
        """Ids of each text, as little-endian unsigned 32-bit integers."""
        out: list[bytes] = []
        split, size = [], 0
        for text in texts:
            split.append(self.parts(text or ""))
            size += len(text or "")
            if size >= GROUP_CHARS or len(split) >= GROUP_DOCS:
                out += self._joined(split)
                split, size = [], 0
        return out + self._joined(split)

    def _joined(self, split: list[list[str]]) -> list[bytes]:
        self.learn(set().union(*split))
        return [b"".join(map(self.cache.__getitem__, parts)) for parts in split]


@lru_cache(1)
def shared_encoder(ranks_path: str, pattern: str) -> TextEncoder:
    """One encoder for all tasks that a Python worker runs."""
    return TextEncoder(ranks_path, pattern)


def _slices(batch: pa.RecordBatch, column: int):
    """The texts of a batch in runs of bounded size."""
    run, size = [], 0
    for value in batch.column(column):
        text = value.as_py()
        run.append(text)
        size += len(text or "")
        if size >= GROUP_CHARS:
            yield run
            run, size = [], 0
    if run:
        yield run


def _with(docs: DataFrame, added: T.StructType, text_col: str, ranks_path: str, pattern: str, rows: Callable) -> DataFrame:
    column = docs.columns.index(text_col)

    def make():
        encoder = shared_encoder(ranks_path, pattern)

        def step(batch: pa.RecordBatch) -> list[pa.Array]:
            values = [row for texts in _slices(batch, column) for row in rows(encoder, encoder.encode(texts))]
            return [pa.array([v[i] for v in values], type=t) for i, t in enumerate(_ARROW[f.dataType.typeName()] for f in added.fields)]

        return step

    return add_columns(docs, added, make)


_ARROW = {"long": pa.int64(), "string": pa.string(), "binary": pa.binary()}
_ENCODED = T.StructType([T.StructField("n_tokens", T.LongType()), T.StructField("ids", T.BinaryType())])
_DIGESTS = T.StructType([T.StructField("n_tokens", T.LongType()), T.StructField("ids_sha256", T.StringType()), T.StructField("decoded_sha256", T.StringType())])


def encode_texts(docs: DataFrame, ranks_path: str, pattern: str, text_col: str = "text") -> DataFrame:
    """docs with n_tokens and ids (little-endian unsigned 32-bit integers) added."""
    return _with(docs, _ENCODED, text_col, ranks_path, pattern, lambda _, found: [(len(ids) // 4, ids) for ids in found])


def decode_ids(rows: DataFrame, ranks_path: str, ids_col: str = "ids") -> DataFrame:
    """rows with decoded (the bytes of their ids) added; null ids decode to null."""
    column = rows.columns.index(ids_col)

    def make():
        bpe = ByteBPE.from_file(ranks_path)

        def step(batch: pa.RecordBatch) -> list[pa.Array]:
            return [pa.array([None if ids is None else bpe.decode(np.frombuffer(ids, dtype="<u4").tolist()) for ids in batch.column(column).to_pylist()], type=pa.binary())]

        return step

    return add_columns(rows, T.StructType([T.StructField("decoded", T.BinaryType())]), make)


def _digest_rows(encoder: TextEncoder, found: list[bytes]):
    for ids in found:
        numbers = np.frombuffer(ids, dtype="<u4").tolist()
        yield len(numbers), hashlib.sha256(" ".join(map(str, numbers)).encode()).hexdigest(), hashlib.sha256(encoder.bpe.decode(numbers)).hexdigest()


def round_trip(docs: DataFrame, ranks_path: str, pattern: str, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row per input row: doc_id, n_tokens, ids_sha256, decoded_sha256.

    Null texts count as empty, with no ids; other columns are ignored; repeated rows stay
    repeated and an empty table gives no rows.
    """
    rows = docs.select(F.col(f"`{id_col}`").alias("doc_id"), F.col(f"`{text_col}`").alias("text"))
    return _with(rows, _DIGESTS, "text", ranks_path, pattern, _digest_rows).select("doc_id", "n_tokens", "ids_sha256", "decoded_sha256")
