"""Token ids of whole texts through a cache of their parts between spaces or line ends.

The word-level vocabulary drops white space and never joins characters across it, so the
ids of a text are those of its parts in order.  It folds case and never joins letters
with punctuation either, so a part of Latin-1 letters with ASCII marks after it is
looked up as its lower-case letters and its marks.  The library encodes what the cache lacks
(plain letters by its model alone); the cache has two generations of bounded weight, the older of which goes when the newer is full.
"""

from __future__ import annotations

import os
import string
import sys
from array import array
from functools import lru_cache

CACHE_PARTS = 800_000
_MARKS = string.punctuation


def _byte_letters() -> dict[int, str]:
    """Latin-1 code points as the visible characters that stand for their UTF-8 bytes in byte-level vocabularies."""
    shown = [*range(0x21, 0x7F), *range(0xA1, 0xAD), *range(0xAE, 0x100)]
    hidden = [b for b in range(256) if b not in shown]
    names = {b: chr(b) for b in shown} | {b: chr(256 + i) for i, b in enumerate(hidden)}
    return {point: "".join(names[b] for b in chr(point).encode()) for point in range(256)}


_BYTE_LETTERS = _byte_letters()


class PartEncoder:
    """Ids of texts under a tokenizers vocabulary file, as little-endian unsigned 32-bit integers.

    Long parts weigh more in the capacity, so the cache stays bounded in memory.
    """

    def __init__(self, path: str, capacity: int = CACHE_PARTS):
        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(path)
        self.tokenizer.no_truncation()
        self.tokenizer.no_padding()
        self.cache: dict = {}
        self.older: dict = {}
        self.weight, self.capacity = 0, capacity

    def _value(self, ids: list[int]):
        packed = array("I", ids)
        if sys.byteorder == "big":
            packed.byteswap()
        return packed.tobytes()

    def _library(self, part: str):
        return self._value(self.tokenizer.encode(part, add_special_tokens=False).ids)

    def _letters(self, low: str):
        """Value of lower-case Latin-1 letters; they need no normalising or splitting, so the model alone is asked."""
        value = self.cache.get(low)
        if value is None:
            value = self.older.get(low)
            if value is None:
                value = self._value([t.id for t in self.tokenizer.model.tokenize(low if low.isascii() else low.translate(_BYTE_LETTERS))])
            self.cache[low] = value
            self.weight += 1 + len(low) // 64
        return value

    def _learn(self, missing: set[str]) -> None:
        """Put parts that the newer generation lacks into it."""
        cache, older, rest, letters = self.cache, self.older, [], self._letters
        for part in missing:
            value = older.get(part)
            if value is None:
                core = part.rstrip(_MARKS)
                if core.isalpha() and (core.isascii() or max(core) < "\u0100"):
                    value = letters(core.lower())
                    if len(core) != len(part):
                        marks = part[len(core) :]
                        if marks not in cache:
                            cache[marks] = self._library(marks)
                        value = value + cache[marks]
                else:
                    rest.append(part)
                    continue
            cache[part] = value
        self.weight += len(missing) + sum(map(len, missing)) // 64
        for low in range(0, len(rest), 20_000):
            some = rest[low : low + 20_000]
            for part, found in zip(some, self.tokenizer.encode_batch_fast(some, add_special_tokens=False)):
                cache[part] = self._value(found.ids)

    def values(self, text: str | None) -> list:
        parts = (text or "").replace("\n", " ").split(" ")
        if self.weight > self.capacity:
            self.older, self.cache, self.weight = self.cache, {}, 0
        if missing := set(parts).difference(self.cache):
            self._learn(missing)
        return list(map(self.cache.__getitem__, parts))

    def encode(self, text: str | None) -> bytes:
        return b"".join(self.values(text))


class PartCounter(PartEncoder):
    """As ``PartEncoder``, but keeps only how many ids a part has."""

    def _value(self, ids: list[int]):
        return len(ids)

    def count(self, text: str | None) -> int:
        return sum(self.values(text))


@lru_cache(1)
def shared_encoder(path: str) -> PartEncoder:
    """One encoder for all tasks that a Python worker runs."""
    return PartEncoder(path)


@lru_cache(1)
def shared_counter(path: str) -> PartCounter:
    return PartCounter(path)
