"""Repeated passages by a relative Lempel-Ziv parse of every text against the whole corpus.

A passage counts as repeated if a window of ``WINDOW`` words also starts elsewhere.

1.  *Reference blocks.*  The distinct texts are the reference.  Each is cut into blocks of
    ``BLOCK`` words with running numbers, so that block * BLOCK + word is a place: one long
    that names any word of the reference.
2.  *Anchors.*  In each window the ``ANCHOR``-word run with the least hash is its anchor;
    equal windows have equal anchors, and a text has about one anchor in fourteen words.
    Anchors at one place only cannot lie in a repeated window and leave.
3.  *Index.*  Windows around the other anchors are fingerprinted (64 + 32 bits); for those
    that start at two or more places the index holds the first and the last one.  It is a
    table, spread by fingerprint.
4.  *Parse.*  Each window start of a text that the index knows points to another place of
    the reference.  Consecutive starts that point to consecutive places form a match, and a
    greedy parse from left to right takes, at the end of each factor, the match that reaches
    furthest: factors (begin, length, source).  As every window start is looked up, also
    those across the boundary of two factors, the factors cover exactly the repeated words.
5.  *Check.*  The words of every factor and those at its source are compared by 128-bit
    BLAKE2 digests.  If fingerprints ever brought different words together, all is done
    again with another salt, so no removal rests on fingerprints.

Texts with copies are told by SHA-256 and stand for one another: a third of the rows may be
copies of one text without any of their windows meeting in one task.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from cohesion.llm import wordhash
from cohesion.llm.columns import arrow_map
from cohesion.session import discard, materialise, release

WINDOW = 35
ANCHOR = 8
BLOCK_BITS = 16
BLOCK = 1 << BLOCK_BITS
#: Bits of a block number for the block's place in its partition; the partition takes the bits above.
PART_BITS = 28
SALTS = 8
_EMPTY_SHA = hashlib.sha256(b"").hexdigest()
FACTORS = "first long, begins array<int>, lengths array<int>, sources array<long>, digests array<binary>"


def _least_in_window(values: np.ndarray, width: int) -> np.ndarray:
    """Index of the least value (the last of equals) in each run of ``width`` values."""
    n = len(values) - width + 1
    best = np.arange(len(values))
    step = 1
    while step * 2 <= width:  # sparse-table doubling, then two overlapping halves
        left, right = best[: len(best) - step], best[step:]
        best = np.where(values[right] <= values[left], right, left)
        step *= 2
    left, right = best[:n], best[width - step : width - step + n]
    return np.where(values[right] <= values[left], right, left)


def window_anchors(words: wordhash.Words, window: int = WINDOW, anchor: int = ANCHOR) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(anchor hashes by word, starts of windows, anchor position of each of these windows)."""
    grams = words.grams(anchor)
    starts = np.flatnonzero(words.valid(window))
    if not len(starts):
        return grams, starts, starts
    return grams, starts, _least_in_window(grams, window - anchor + 1)[starts]


def _text_key(text):
    """128 bits of the text's SHA-256."""
    return F.substring(F.unhex(F.sha2(text.cast("binary"), 256)), 1, 16).alias("key")


def reference(rows: DataFrame) -> DataFrame:
    """(key, first, n_blocks, text): the distinct texts of rows (key, text) and their first block."""

    def run(batches):
        from pyspark import TaskContext

        part = TaskContext.get().partitionId()
        block = part << PART_BITS
        for batch in batches:
            counts = [np.diff(w.bounds) for w in wordhash.chunks(batch.column(1), salt=None)]
            size = np.maximum(1, -(-np.concatenate(counts or [np.zeros(0, np.int64)]) // BLOCK))
            first = block + np.cumsum(size) - size
            block += int(size.sum())
            if block >> PART_BITS > part or part >> (63 - PART_BITS - BLOCK_BITS):
                raise ValueError("too many blocks in a partition, or too many partitions, for 63-bit places")
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(first), pa.array(size.astype(np.int32)), batch.column(1)], names=["key", "first", "n_blocks", "text"])

    # Copies collapse in each task before the exchange.
    distinct = rows.groupBy("key").agg(F.any_value("text").alias("text")).where("text IS NOT NULL AND text != ''")
    return arrow_map(distinct, run, "key binary, first long, n_blocks int, text string")


def _anchor_rows(texts: DataFrame, salt: int) -> DataFrame:
    """(anchor, place, first) of every anchor of every text."""

    def run(batches):
        for batch in batches:
            first = batch.column(0).to_numpy(zero_copy_only=False)
            for words in wordhash.chunks(batch.column(1), salt=salt):
                grams, _, at = window_anchors(words)
                at = np.unique(at)
                doc = np.searchsorted(words.bounds, at, side="right") - 1
                home = first[words.first_row + doc]
                yield pa.RecordBatch.from_arrays([pa.array(grams[at].view(np.int64)), pa.array((home << BLOCK_BITS) + at - words.bounds[doc]), pa.array(home)], names=["anchor", "place", "first"])

    return arrow_map(texts.select("first", "text"), run, "anchor long, place long, first long")


def _window_rows(texts: DataFrame, salt: int) -> DataFrame:
    """(print_a, print_b, place, first) of every window whose anchor is in the row's ``anchors``."""

    def run(batches):
        for batch in batches:
            first, anchors = batch.column(0).to_numpy(zero_copy_only=False), batch.column(2)
            for words in wordhash.chunks(batch.column(1), salt=salt):
                _, starts, at = window_anchors(words)
                part = anchors.slice(words.first_row, words.n_docs)
                wanted = np.zeros(len(words.hashes) + 1, dtype=bool)
                wanted[part.flatten().to_numpy(zero_copy_only=False) + np.repeat(words.bounds[:-1], pc.list_value_length(part).to_numpy(zero_copy_only=False))] = True
                starts = starts[wanted[at]]
                doc = np.searchsorted(words.bounds, starts, side="right") - 1
                home = first[words.first_row + doc]
                yield pa.RecordBatch.from_arrays(
                    [
                        pa.array(words.grams(WINDOW)[starts].view(np.int64)),
                        pa.array((words.grams(WINDOW, 1)[starts] >> np.uint64(32)).astype(np.uint32).view(np.int32)),
                        pa.array((home << BLOCK_BITS) + starts - words.bounds[doc]),
                        pa.array(home),
                    ],
                    names=["print_a", "print_b", "place", "first"],
                )

    return arrow_map(texts.select("first", "text", "anchors"), run, "print_a long, print_b int, place long, first long")


def matches_of(shift: int, starts: np.ndarray, window: int = WINDOW) -> list[tuple[int, int, int]]:
    """(begin, end, shift) of the runs of consecutive window starts that point ``shift`` places on."""
    starts = np.unique(starts)
    cuts = np.flatnonzero(np.diff(starts) > 1) + 1
    begins, lasts = starts[np.concatenate([[0], cuts])], starts[np.concatenate([cuts - 1, [len(starts) - 1]])]
    return [(b, e + window, shift) for b, e in zip(begins.tolist(), lasts.tolist())]


def parse_factors(matches: list[tuple[int, int, int]]) -> list[tuple[int, int, int]]:
    """The greedy parse: from each boundary the match (begin, end, shift) that reaches furthest."""
    matches = sorted(matches)
    factors: list[tuple[int, int, int]] = []
    reach, i = -1, 0
    while True:
        best = None
        while i < len(matches) and matches[i][0] <= reach:
            if matches[i][1] > reach and (best is None or matches[i][1] > best[1]):
                best = matches[i]
            i += 1
        if best is not None:
            factors.append(best)
            reach = best[1]
        elif i < len(matches):
            reach = matches[i][0]
        else:
            return factors


def _digest(words: list[bytes]) -> bytes:
    return hashlib.blake2b(b" ".join(words), digest_size=16).digest()


def _factor_rows(texts: DataFrame) -> DataFrame:
    """The factors of rows (first, text, runs) with the digest of the words of each."""

    def run(batches):
        for batch in batches:
            out = []
            for first, text, runs in zip(batch.column(0).to_pylist(), batch.column(1), batch.column(2)):
                words = text.as_py().encode().split()
                found = [m for r in runs for m in matches_of(r["shift"].as_py(), r["starts"].values.to_numpy())]
                factors = parse_factors(found)
                base = first << BLOCK_BITS
                out.append((first, [b for b, _, _ in factors], [e - b for b, e, _ in factors], [base + b + s for b, _, s in factors], [_digest(words[b:e]) for b, e, _ in factors]))
            kinds = (pa.int64(), pa.list_(pa.int32()), pa.list_(pa.int32()), pa.list_(pa.int64()), pa.list_(pa.binary()))
            yield pa.RecordBatch.from_arrays([pa.array([row[i] for row in out], type=k) for i, k in enumerate(kinds)], names=["first", "begins", "lengths", "sources", "digests"])

    return arrow_map(texts.select("first", "text", "runs"), run, FACTORS)


def count_wrong(factors: DataFrame, texts: DataFrame) -> int:
    """Factors whose words are not those at their source.  Claims are combined before they travel to the source's text."""
    one = factors.select(F.explode(F.arrays_zip("sources", "lengths", "digests")).alias("f")).select(F.col("f.sources").alias("source"), F.col("f.lengths").alias("length"), F.col("f.digests").alias("digest")).distinct()
    blocks = texts.select("first", F.explode(F.sequence(F.col("first"), F.col("first") + F.col("n_blocks") - 1)).alias("block"))
    placed = one.withColumn("block", F.shiftright("source", BLOCK_BITS)).join(blocks, "block")
    claims = placed.groupBy("first").agg(F.collect_list(F.struct((F.col("source") - F.shiftleft(F.col("first"), BLOCK_BITS)).cast("int").alias("at"), "length", "digest")).alias("claims"))

    def run(batches):
        wrong = 0
        for batch in batches:
            for text, claimed in zip(batch.column(0), batch.column(1)):
                words = text.as_py().encode().split()
                wrong += sum(_digest(words[c["at"] : c["at"] + c["length"]]) != c["digest"] for c in claimed.as_py())
        yield pa.RecordBatch.from_arrays([pa.array([wrong], type=pa.int64())], names=["wrong"])

    return arrow_map(texts.join(claims, "first").select("text", "claims"), run, "wrong long").agg(F.sum("wrong")).first()[0] or 0


def _parse(texts: DataFrame, salt: int) -> tuple[DataFrame, DataFrame, int]:
    """(factors of the texts that hold repeated windows, the texts that may, how many factors are wrong).

    The files of ``texts`` go as soon as the texts with common anchors are written.
    """
    spark = texts.sparkSession
    anchors = _anchor_rows(texts, salt)
    common = anchors.groupBy("anchor").agg(F.min("place").alias("lo"), F.max("place").alias("hi")).where("lo != hi").select("anchor")
    common = materialise(common, "anchors")
    release(spark)
    at = (F.col("place") - F.shiftleft(F.col("first"), BLOCK_BITS)).cast("int")
    places = materialise(anchors.join(common, "anchor").groupBy("first").agg(F.collect_list(at).alias("anchors")), "anchor-places")
    discard(common)
    release(spark)

    held = materialise(texts.join(places, "first"), "anchored-texts")
    discard(places, texts)
    release(spark)
    windows = _window_rows(held, salt)
    index = windows.groupBy("print_a", "print_b").agg(F.min("place").alias("lo"), F.max("place").alias("hi")).where("lo != hi")
    index = materialise(index, "reference-index")
    release(spark)
    source = F.when(F.col("place") == F.col("lo"), F.col("hi")).otherwise(F.col("lo"))
    runs = windows.join(index, ["print_a", "print_b"]).groupBy("first", (source - F.col("place")).alias("shift")).agg(F.collect_list(at).alias("starts"))
    runs = materialise(runs.groupBy("first").agg(F.collect_list(F.struct("shift", "starts")).alias("runs")), "matches")
    discard(index)
    release(spark)
    factors = materialise(_factor_rows(held.join(runs, "first")), "factors")
    discard(runs)
    release(spark)
    return factors, held, count_wrong(factors, held)


def factorise(rows: DataFrame) -> tuple[DataFrame, DataFrame]:
    """(factors, texts): the factors of the texts that hold repeated windows, each equal to the words at its source.

    rows: (key, text); texts: (key, first, n_blocks, text) of all texts that factors are in or point to.
    """
    for salt in range(SALTS):
        texts = materialise(reference(rows), "reference")
        release(rows.sparkSession)
        factors, held, wrong = _parse(texts, salt)
        if not wrong:
            return factors, held
        discard(factors, held)
    raise RuntimeError(f"fingerprints collided under {SALTS} salts")


def _cut(text_words: list[bytes], spans: list[tuple[int, int]]) -> tuple[int, list[bytes]]:
    """(words removed, words kept) when the ascending, possibly overlapping spans go."""
    kept, at = [], 0
    for begin, end in spans:
        kept += text_words[at : max(at, begin)]
        at = max(at, end)
    kept += text_words[at:]
    return len(text_words) - len(kept), kept


def _rows(docs: DataFrame, text_col: str, *more) -> DataFrame:
    text = F.coalesce(F.col(f"`{text_col}`"), F.lit(""))
    return docs.select(*more, _text_key(text), text.alias("text"))


def repeated_spans(docs: DataFrame, text_col: str = "text") -> DataFrame:
    """(key, text, begins, lengths, sources) of the texts that hold repeated windows of other places.

    Factor i covers words begins[i] to begins[i] + lengths[i] and equals the words from place
    sources[i] of the reference on.  What a text repeats only because it has copies is not
    listed; a key with several rows is such a text.
    """
    factors, texts = factorise(_rows(docs, text_col))
    return texts.join(factors.drop("digests"), "first").select("key", "text", "begins", "lengths", "sources")


def remove_repeated(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row per input row: doc_id, n_words, n_removed, kept_sha256.

    Words are runs of non-space bytes, unchanged; null texts have none.  A word goes if a
    window over it also starts elsewhere in the input, be it in the same document or in a
    copy of it (also a row that repeats the identifier).  Windows are judged on the input
    as it is.  Other columns are ignored; an empty table gives no rows.
    """

    def summarise(batches):
        for batch in batches:
            counts, shas = [], []
            for value in batch.column(2):
                words = value.as_py().encode().split()
                counts.append(len(words))
                shas.append(hashlib.sha256(b" ".join(words)).hexdigest())
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(counts, type=pa.int64()), pa.array(shas, type=pa.string())], names=["doc_id", "key", "n_words", "full_sha256"])

    def cut(batches):
        for batch in batches:
            removed, shas = [], []
            for value, begins, lengths in zip(batch.column(1), batch.column(2).to_pylist(), batch.column(3).to_pylist()):
                n, kept = _cut(value.as_py().encode().split(), [(b, b + n) for b, n in zip(begins, lengths)])
                removed.append(n)
                shas.append(hashlib.sha256(b" ".join(kept)).hexdigest())
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(removed, type=pa.int64()), pa.array(shas, type=pa.string())], names=["key", "removed", "sha"])

    spans = repeated_spans(docs, text_col)
    cuts = materialise(arrow_map(spans.select("key", "text", "begins", "lengths"), cut, "key binary, removed long, sha string"), "cuts")
    release(docs.sparkSession)
    rows = _rows(docs, text_col, F.col(f"`{id_col}`").alias("doc_id"))
    kinds = f"doc_id {rows.schema['doc_id'].dataType.simpleString()}, key binary, n_words long, full_sha256 string"
    summary = materialise(arrow_map(rows, summarise, kinds), "summary")
    copied = materialise(summary.groupBy("key").agg(F.count("*").alias("copies")).where("copies > 1"), "copied")
    out = summary.join(copied, "key", "left").join(cuts, "key", "left")
    whole = F.col("copies").isNotNull() & (F.col("n_words") >= WINDOW)
    return out.select(
        "doc_id",
        "n_words",
        F.when(whole, F.col("n_words")).otherwise(F.coalesce("removed", F.lit(0).cast("long"))).alias("n_removed"),
        F.when(whole, F.lit(_EMPTY_SHA)).otherwise(F.coalesce("sha", "full_sha256")).alias("kept_sha256"),
    )
