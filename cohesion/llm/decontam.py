"""Benchmark decontamination by a prefix-filtered containment join.

An item asks for windows of ``WINDOW`` consecutive words (or its whole text, if it is
shorter).  A document contains a window only if it contains every word of it, so one
word is a necessary prefix: the rarest by its count over all documents.  Words of a
document that are the prefix of some window propose a place for it; the place must lie
inside the document (positional bound) with room for the window's length (length
bound); then the window's words are compared exactly.

The benchmark travels to the tasks in blocks of at most ``BLOCK_BYTES`` of text, each
checked before it is broadcast; with several blocks the documents are passed once per
block.  Documents are never shuffled, whatever their number or skew.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from cohesion.llm import wordhash
from cohesion.llm.columns import add_columns, arrow_map

WINDOW = 13
BLOCK_BYTES = 16 << 20
_PRODUCT = 1 << 20

_HITS = T.StructType(
    [
        T.StructField("n_words", T.LongType()),
        T.StructField("hit_spans", T.ArrayType(T.IntegerType())),
        T.StructField("hit_items", T.ArrayType(T.StringType())),
    ]
)


@dataclass
class WindowIndex:
    """Windows of a block of items, ordered by the hash of their prefix word."""

    prefix: np.ndarray
    first: np.ndarray
    offset: np.ndarray
    length: np.ndarray
    gram: np.ndarray
    words: list[bytes]
    item: np.ndarray
    items: list[str]


def _fold_column(texts: list[str | None]) -> pa.Array:
    return pa.array(texts, type=pa.large_string())


def _item_words(texts: list[str | None]) -> list[tuple[np.ndarray, list[bytes]]]:
    out = []
    for words in wordhash.chunks(_fold_column(texts), wordhash.ALNUM, fold=True):
        for low, high in zip(words.bounds[:-1].tolist(), words.bounds[1:].tolist()):
            out.append((words.hashes[low:high], [words.word(i).lower() for i in range(low, high)]))
    return out


def build_index(items: list[tuple], counts: dict[int, int], window: int = WINDOW) -> WindowIndex:
    """Index of (item_id, text) rows; counts: rarity of a word by its hash, absent means unseen."""
    rows, names, seen = [], [], set()
    for (item, _), (hashes, words) in zip(items, _item_words([t for _, t in items])):
        if not words:
            continue
        number, length = len(names), min(window, len(words))
        names.append("" if item is None else str(item))
        rarity = [counts.get(int(h), 0) for h in hashes]
        for at in range(len(words) - length + 1):
            text = b" ".join(words[at : at + length])
            if (number, text) in seen:
                continue
            seen.add((number, text))
            best = min(range(at, at + length), key=lambda i: (rarity[i], int(hashes[i])))
            if rarity[best]:
                rows.append((int(hashes[best]), best - at, length, text, number))
    rows.sort(key=lambda r: r[0])
    key = np.array([r[0] for r in rows], dtype=np.uint64)
    prefix, first = np.unique(key, return_index=True)
    texts = [r[3] for r in rows]
    gram = np.zeros(len(rows), dtype=np.uint64)
    for i, (hashes, _) in enumerate(_item_words([t.decode() for t in texts])):
        gram[i] = _gram(hashes)
    return WindowIndex(
        prefix, np.append(first, len(rows)).astype(np.int64), np.array([r[1] for r in rows], dtype=np.int64), np.array([r[2] for r in rows], dtype=np.int64), gram, texts, np.array([r[4] for r in rows], dtype=np.int64), names
    )


def _gram(hashes: np.ndarray) -> np.uint64:
    empty = np.zeros(0, dtype=np.int64)
    return wordhash.Words(0, np.zeros(0, np.uint8), empty, empty, hashes, empty).grams(len(hashes))[0]


def _candidates(index: WindowIndex, words: wordhash.Words):
    """(place, entry) pairs whose prefix word, bounds and window hash fit, in slices of bounded size."""
    slot = np.searchsorted(index.prefix, words.hashes)
    slot[slot == len(index.prefix)] = 0
    at = np.flatnonzero(index.prefix[slot] == words.hashes)
    slot = slot[at]
    fan = index.first[slot + 1] - index.first[slot]
    doc = np.searchsorted(words.bounds, at, side="right") - 1
    low, high = words.bounds[doc], words.bounds[doc + 1]
    grams = {int(k): words.grams(int(k)) for k in np.unique(index.length)}
    cuts = np.searchsorted(np.cumsum(fan), np.arange(0, fan.sum() + _PRODUCT, _PRODUCT))
    for a, b in zip(cuts, np.append(cuts[1:], len(at))):
        if a >= b:
            continue
        n = fan[a:b]
        rep = np.repeat(np.arange(a, b), n)
        entry = index.first[slot[rep]] + np.arange(n.sum()) - np.repeat(np.cumsum(n) - n, n)
        start = at[rep] - index.offset[entry]
        length = index.length[entry]
        ok = (start >= low[rep]) & (start + length <= high[rep])
        start, entry, length = start[ok], entry[ok], length[ok]
        for k, hashed in grams.items():
            here = np.flatnonzero(length == k)
            if not len(here):
                continue
            same = here[hashed[start[here]] == index.gram[entry[here]]]
            yield from zip(start[same].tolist(), entry[same].tolist())


def _hits(index: WindowIndex, texts: pa.Array) -> list[tuple[int, list[int], set[str]]]:
    """(words, hit spans as flat begin/end, items) of each text."""
    out = []
    for words in wordhash.chunks(texts, wordhash.ALNUM, fold=True):
        spans: dict[int, list[tuple[int, int]]] = {}
        items: dict[int, set[str]] = {}
        if len(index.prefix) and len(words.hashes):
            for start, entry in _candidates(index, words):
                length = int(index.length[entry])
                if b" ".join(words.word(i).lower() for i in range(start, start + length)) != index.words[entry]:
                    continue
                doc = int(np.searchsorted(words.bounds, start, side="right")) - 1
                spans.setdefault(doc, []).append((start - int(words.bounds[doc]), start - int(words.bounds[doc]) + length))
                items.setdefault(doc, set()).add(index.items[index.item[entry]])
        for doc, n in enumerate(np.diff(words.bounds).tolist()):
            out.append((n, merge_spans(spans.get(doc, [])), items.get(doc, set())))
    return out


def merge_spans(spans: list[tuple[int, int]]) -> list[int]:
    """Union of half-open spans as a flat list begin, end, begin, end."""
    flat: list[int] = []
    for begin, end in sorted(spans):
        if flat and begin <= flat[-1]:
            flat[-1] = max(flat[-1], end)
        else:
            flat += [begin, end]
    return flat


def _word_counts(docs: DataFrame, text_col: str, vocabulary: np.ndarray) -> dict[int, int]:
    """How often each word hash of the vocabulary occurs over all documents."""
    shared = docs.sparkSession.sparkContext.broadcast(vocabulary)

    def run(batches):
        known = shared.value
        total = np.zeros(len(known), dtype=np.int64)
        for batch in batches:
            for words in wordhash.chunks(batch.column(0), wordhash.ALNUM, fold=True):
                at = np.searchsorted(known, words.hashes)
                at[at == len(known)] = 0
                total += np.bincount(at[known[at] == words.hashes], minlength=len(known))
        some = np.flatnonzero(total)
        yield pa.RecordBatch.from_arrays([pa.array(some.astype(np.int32)), pa.array(total[some])], names=["word", "n"])

    counted = arrow_map(docs.select(F.col(f"`{text_col}`").alias("text")), run, "word int, n long").groupBy("word").agg(F.sum("n").alias("n"))
    return {int(vocabulary[r["word"]]): r["n"] for r in counted.collect()}


def _item_blocks(benchmark: DataFrame, item_col: str, text_col: str):
    """Lists of (item_id, text) of bounded size that together are the whole benchmark."""
    items = benchmark.select(F.col(f"`{item_col}`").cast("string").alias("item"), F.col(f"`{text_col}`").alias("text")).where("text IS NOT NULL")
    size = items.agg(F.sum(F.octet_length("text") + 32).alias("n")).first()["n"] or 0
    blocks = max(1, -(-size // BLOCK_BYTES))
    for i in range(blocks):
        part = items if blocks == 1 else items.where(F.pmod(F.xxhash64("item", "text"), F.lit(blocks)) == i)
        yield [(r["item"], r["text"]) for r in part.collect()]


def benchmark_hits(docs: DataFrame, benchmark: DataFrame, text_col: str = "text", item_col: str = "item_id", item_text_col: str = "text", window: int = WINDOW) -> DataFrame:
    """docs with n_words, hit_spans (flat begin, end word positions) and hit_items added.

    Null texts have no words; an empty benchmark hits nothing.  Columns of docs with one
    of the added names are replaced.
    """
    context = docs.sparkSession.sparkContext
    out, first = docs, True
    for block in _item_blocks(benchmark, item_col, item_text_col):
        vocabulary = np.unique(np.concatenate([np.zeros(0, np.uint64)] + [h for h, _ in _item_words([t for _, t in block])]))
        counts = _word_counts(docs, text_col, vocabulary) if len(vocabulary) else {}
        shared = context.broadcast(build_index(block, counts, window))
        column, old = out.columns.index(text_col), None if first else [out.columns.index(c) for c in _HITS.names[1:]]

        def make(shared=shared, column=column, old=old):
            index = shared.value

            def step(batch: pa.RecordBatch) -> list[pa.Array]:
                found = _hits(index, batch.column(column))
                if old:
                    spans, items = (batch.column(i).to_pylist() for i in old)
                    found = [(n, merge_spans([*zip(s[::2], s[1::2]), *zip(was[::2], was[1::2])]), i | set(were)) for (n, s, i), was, were in zip(found, spans, items)]
                return [
                    pa.array([x[0] for x in found], type=pa.int64()),
                    pa.array([x[1] for x in found], type=pa.list_(pa.int32())),
                    pa.array([sorted(x[2]) for x in found], type=pa.list_(pa.string())),
                ]

            return step

        out, first = add_columns(out, _HITS, make), False
    return out


def contamination(docs: DataFrame, benchmark: DataFrame, id_col: str = "doc_id", text_col: str = "text", item_col: str = "item_id", item_text_col: str = "text") -> DataFrame:
    """One row per document: doc_id, n_words, n_hit, n_items, items_sha256, contaminated."""
    rows = docs.select(F.col(f"`{id_col}`").alias("doc_id"), F.col(f"`{text_col}`").alias("text"))
    found = benchmark_hits(rows, benchmark, "text", item_col, item_text_col)
    return judged(found).select("doc_id", "n_words", "n_hit", "n_items", "items_sha256", "contaminated")


def judged(found: DataFrame) -> DataFrame:
    """Columns of the verdict from those of ``benchmark_hits``."""
    n_hit = F.aggregate(F.transform("hit_spans", lambda x, i: F.when(i % 2 == 1, x).otherwise(-x)), F.lit(0).cast("long"), lambda a, x: a + x)
    return (
        found.withColumn("n_hit", n_hit)
        .withColumn("n_items", F.size("hit_items").cast("long"))
        .withColumn("items_sha256", F.sha2(F.concat_ws(",", F.array_sort("hit_items")).cast("binary"), 256))
        .withColumn("contaminated", (F.col("n_hit") > 0) & (20 * F.col("n_hit") >= F.col("n_words")))
    )


def drop_contaminated(docs: DataFrame, benchmark: DataFrame, text_col: str = "text") -> DataFrame:
    """The documents that are not contaminated, with their columns; each document is judged on its own."""
    found = judged(benchmark_hits(docs.select(*[F.col(f"`{c}`").alias(f"d_{c}") for c in docs.columns]), benchmark, f"d_{text_col}"))
    return found.where("NOT contaminated").select(*[F.col(f"`d_{c}`").alias(c) for c in docs.columns])
