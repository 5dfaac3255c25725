"""Near-duplicate components: universal hash minima, banding, verified links, star components.

1.  Every text becomes the set of its distinct shingles (as 64-bit hashes of word runs).  ``N_HASH`` functions of the universal family ``a*x + b mod 2**32`` give its
    minima; ``BANDS`` bands of four minima are the bucket keys.  A pair at the least
    similarity misses all buckets with probability (1 - 0.75**4)**32 < 1e-5.
2.  Texts with equal sets (128-bit BLAKE2 digests) are collapsed first, whatever their
    number, by stars of two levels: ``STARS`` local ones for each set, then one over these.
3.  In each bucket every member is compared with the least one: signatures first, then
    the shingles of the whole texts, word for word.  That is one candidate per row, never
    all pairs.
4.  Components of the confirmed links.  In a bucket that still spans several components
    the members outside the component of the least one meet all members, in blocks of
    bounded size.  Blocks hold signatures; only members with an agreeing signature in their
    block get their texts, each pair is compared once, in the first bucket it shares, and
    only confirmed links that join components leave the block.

Rows grow linearly but for step 4, where signatures grow with outsiders times members over
the block size.  Nothing is capped or sampled.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from cohesion.llm import wordhash
from cohesion.llm.columns import arrow_map, unused_name
from cohesion.operators.components import connected_components
from cohesion.session import discard, materialise, release

SHINGLE = 5
THRESHOLD_PERCENT = 75
ROWS_PER_BAND = 4
BANDS = 32
N_HASH = ROWS_PER_BAND * BANDS
#: Agreeing minima out of N_HASH below which a pair at 75 % similarity is not to be expected (4.6 deviations, 2e-6).
LEAST_AGREEING = 74
BLOCK = 512
STARS = 64

_SEEDS = np.random.default_rng(20240229).integers(0, 1 << 32, size=(2, N_HASH), dtype=np.uint64).astype(np.uint32)
_A, _B = _SEEDS[0] | np.uint32(1), _SEEDS[1]

SIGNATURE = T.StructType(
    [
        T.StructField("doc_id", T.LongType()),
        T.StructField("n_shingles", T.LongType()),
        T.StructField("set_a", T.LongType()),
        T.StructField("set_b", T.LongType()),
        T.StructField("bands", T.ArrayType(T.LongType())),
        T.StructField("sketch", T.BinaryType()),
    ]
)


def shingle_sets(column: pa.Array, k: int = SHINGLE) -> Iterator[tuple[int, list[np.ndarray]]]:
    """(first row, sorted distinct shingle hashes of each document) for each chunk of a text column."""
    for words in wordhash.chunks(column, wordhash.NON_SPACE, fold=True):
        grams, sets = words.grams(k), []
        bounds = words.bounds.tolist()
        for low, high in zip(bounds, bounds[1:]):
            if high - low >= k:
                sets.append(np.unique(grams[low : high - k + 1]))
            elif high > low:
                sets.append(words.grams(high - low)[low : low + 1])
            else:
                sets.append(np.zeros(0, dtype=np.uint64))
        yield words.first_row, sets


def minima(sets: list[np.ndarray]) -> np.ndarray:
    """N_HASH minima of each non-empty set, as a matrix of uint32."""
    x = (np.concatenate(sets) >> np.uint64(32)).astype(np.uint32)
    starts = np.cumsum([0] + [len(s) for s in sets[:-1]])
    out = np.empty((len(sets), N_HASH), dtype=np.uint32)
    y = np.empty_like(x)
    for i in range(N_HASH):
        np.multiply(x, _A[i], out=y)
        y += _B[i]
        out[:, i] = np.minimum.reduceat(y, starts)
    return out


def _signature_batch(ids: pa.Array, texts: pa.Array) -> Iterator[pa.RecordBatch]:
    for first, sets in shingle_sets(texts):
        n = np.array([len(s) for s in sets], dtype=np.int64)
        some = np.flatnonzero(n)
        set_a, set_b = np.zeros(len(sets), dtype=np.int64), np.zeros(len(sets), dtype=np.int64)
        bands, sketch = [None] * len(sets), [None] * len(sets)
        if len(some):
            full = [sets[i] for i in some]
            digests = np.frombuffer(b"".join(hashlib.blake2b(s.tobytes(), digest_size=16).digest() for s in full), dtype=np.int64).reshape(-1, 2)
            set_a[some], set_b[some] = digests[:, 0], digests[:, 1]
            least = minima(full)
            keys = np.zeros((len(full), BANDS), dtype=np.uint64)
            for r in range(ROWS_PER_BAND):
                keys = wordhash.mix(keys + least[:, r::ROWS_PER_BAND].astype(np.uint64) + np.uint64(1))
            keys = wordhash.mix(keys + np.arange(BANDS, dtype=np.uint64)[None, :] * np.uint64(0x9E3779B97F4A7C15)).view(np.int64)
            short = wordhash.mix(least.astype(np.uint64)).astype(np.uint16)
            for j, i in enumerate(some.tolist()):
                bands[i], sketch[i] = keys[j], short[j].tobytes()
        yield pa.RecordBatch.from_arrays(
            [ids.slice(first, len(sets)), pa.array(n), pa.array(set_a), pa.array(set_b), pa.array(bands, type=pa.list_(pa.int64())), pa.array(sketch, type=pa.binary())],
            names=SIGNATURE.names,
        )


def signatures(docs: DataFrame) -> DataFrame:
    """Set size, set identity, band keys and sketch of every row of (doc_id, text)."""

    def run(batches):
        for batch in batches:
            if batch.num_rows:
                yield from _signature_batch(batch.column(0), batch.column(1))

    return arrow_map(docs, run, SIGNATURE)


def word_shingles(text: str | None, k: int = SHINGLE) -> set[tuple[bytes, ...]]:
    """The shingles of a text as words; the whole text if it has fewer than k."""
    words = (text or "").encode().lower().split()
    return set(zip(*[words[i:] for i in range(k)])) if len(words) >= k else {tuple(words)} if words else set()


def _similar(a: set, b: set) -> bool:
    """100 * |a and b| >= 75 * |a or b|; nothing is similar to the empty set."""
    common = len(a & b)
    return common > 0 and 100 * common >= THRESHOLD_PERCENT * (len(a) + len(b) - common)


def _confirm(pairs: DataFrame, texts: DataFrame) -> DataFrame:
    """Pairs (a, b) whose full shingle sets, compared word for word, are similar enough."""
    schema = T.StructType([T.StructField("a", T.LongType()), T.StructField("b", T.LongType())])

    def run(batches):
        for batch in batches:
            good = pa.array([_similar(word_shingles(x.as_py()), word_shingles(y.as_py())) for x, y in zip(batch.column(2), batch.column(3))], type=pa.bool_())
            yield pa.RecordBatch.from_arrays([batch.column(0).filter(good), batch.column(1).filter(good)], names=["a", "b"])

    one = texts.select(F.col("doc_id").alias("a"), F.col("text").alias("text_a"))
    two = texts.select(F.col("doc_id").alias("b"), F.col("text").alias("text_b"))
    return arrow_map(pairs.join(two, "b").join(one, "a").select("a", "b", "text_a", "text_b"), run, schema)


def _agreeing(pairs: DataFrame, sketches: DataFrame) -> DataFrame:
    """Pairs (a, b) whose sketches agree in at least LEAST_AGREEING minima."""
    schema = T.StructType([T.StructField("a", T.LongType()), T.StructField("b", T.LongType())])

    def run(batches):
        for batch in batches:
            if not batch.num_rows:
                continue
            x, y = (np.frombuffer(b"".join(batch.column(i).to_pylist()), dtype=np.uint16).reshape(-1, N_HASH) for i in (2, 3))
            good = pa.array((x == y).sum(axis=1) >= LEAST_AGREEING)
            yield pa.RecordBatch.from_arrays([batch.column(0).filter(good), batch.column(1).filter(good)], names=["a", "b"])

    one = sketches.select(F.col("doc_id").alias("a"), F.col("sketch").alias("sketch_a"))
    two = sketches.select(F.col("doc_id").alias("b"), F.col("sketch").alias("sketch_b"))
    return arrow_map(pairs.join(two, "b").join(one, "a").select("a", "b", "sketch_a", "sketch_b"), run, schema)


def _first_band(x: np.ndarray, y: np.ndarray) -> np.ndarray:
    """First band whose key a row shares with each of others that share some."""
    return (y == x).argmax(axis=1)


def _members(pdf: pd.DataFrame) -> tuple[pd.DataFrame, np.ndarray, np.ndarray]:
    """The members of a group in order, their sketches and band keys."""
    pdf = pdf.sort_values(["block", "id"]).reset_index(drop=True)
    return pdf, np.frombuffer(b"".join(pdf["sketch"]), dtype=np.uint16).reshape(-1, N_HASH), np.stack(pdf["bands"].to_list())


def _candidates(pdf: pd.DataFrame, sketch: np.ndarray, bands: np.ndarray, comp: np.ndarray) -> Iterator[tuple[int, np.ndarray]]:
    """(i, later members to compare it with, likeliest first) between, or within, the blocks of a group.

    A pair is looked at only in the bucket of the first band it shares, so once in all.
    ``comp`` may change between steps: members of one component are not compared.
    """
    band, head = int(pdf["band"].iloc[0]), int(pdf["head"].iloc[0])
    one_block = int(pdf["lo"].iloc[0]) == int(pdf["hi"].iloc[0])
    ids, block = pdf["id"].to_numpy(), pdf["block"].to_numpy()
    for i in range(len(ids)):
        if ids[i] == head:
            continue
        later = np.arange(i + 1, len(ids))
        later = later[(comp[later] != comp[i]) & (one_block | (block[later] != block[i])) & (ids[later] != head)]
        agree = (sketch[later] == sketch[i]).sum(axis=1)
        order = np.argsort(-agree, kind="stable")
        later = later[order[agree[order] >= LEAST_AGREEING]]
        if len(later):
            later = later[_first_band(bands[i], bands[later]) == band]
        if len(later):
            yield i, later


def _block_likely(pdf: pd.DataFrame) -> pd.DataFrame:
    """The members of a group that have someone to be compared with."""
    pdf, sketch, bands = _members(pdf)
    some = np.zeros(len(pdf), dtype=bool)
    for i, later in _candidates(pdf, sketch, bands, pdf["comp"].to_numpy()):
        some[i] = some[later] = True
    return pdf[some]


def _block_links(pdf: pd.DataFrame) -> pd.DataFrame:
    """Confirmed links that join different components; those a link has joined count as one from then on."""
    pdf, sketch, bands = _members(pdf)
    ids, texts, comp = pdf["id"].to_numpy(), pdf["text"].to_list(), pdf["comp"].to_numpy().copy()
    sets: dict[int, set] = {}
    out = []
    for i, later in _candidates(pdf, sketch, bands, comp):
        for j in later.tolist():
            if comp[i] == comp[j]:
                continue
            for x in (i, j):
                if x not in sets:
                    sets[x] = word_shingles(texts[x])
            if _similar(sets[i], sets[j]):
                out.append((max(ids[i], ids[j]), min(ids[i], ids[j])))
                comp[comp == comp[j]] = comp[i]
    return pd.DataFrame({"a": np.array([a for a, _ in out], dtype=np.int64), "b": np.array([b for _, b in out], dtype=np.int64)})


_SPREAD = "key long, band int, id long, head long, comp long, block int, lo int, hi int, sketch binary, bands array<long>"


def _cross_links(members: DataFrame, sketches: DataFrame, texts: DataFrame) -> DataFrame:
    """Links between components that share a bucket, from rows (key, band, id, head, comp).

    Members outside the component of the bucket's least one (outsiders) meet all members,
    in blocks; members of that component do not meet each other.
    """
    inner = F.col("comp") == F.col("head_comp")
    heads = members.where("id = head").select("key", F.col("comp").alias("head_comp")).dropDuplicates(["key"])
    heads = materialise(heads, "head-components")
    placed = members.join(heads, "key")
    sizes = placed.groupBy("key").agg(F.count_if(~inner).alias("n_out"), F.count_if(inner).alias("n_in")).where("n_out > 0")
    sizes = sizes.select("key", F.ceil(F.col("n_out") / BLOCK).cast("int").alias("out_blocks"), F.ceil(F.col("n_in") / BLOCK).cast("int").alias("in_blocks"))
    placed = placed.join(materialise(sizes, "bucket-sizes"), "key")
    own = F.when(inner, F.col("out_blocks") + F.pmod(F.xxhash64("id"), F.col("in_blocks"))).otherwise(F.pmod(F.xxhash64("id"), F.col("out_blocks"))).cast("int")
    others = F.sequence(F.lit(0), F.when(inner, F.col("out_blocks")).otherwise(F.col("out_blocks") + F.col("in_blocks")) - 1)
    spread = placed.withColumn("block", own).withColumn("other", F.explode(others))
    spread = spread.select("key", "band", "id", "head", "comp", "block", F.least("block", "other").alias("lo"), F.greatest("block", "other").alias("hi"))
    spread = materialise(spread, "spread")
    full = spread.join(sketches.withColumnRenamed("doc_id", "id"), "id").select(*[c.split()[0] for c in _SPREAD.split(", ")])
    likely = materialise(full.groupBy("key", "lo", "hi").applyInPandas(_block_likely, _SPREAD), "likely-members")
    discard(spread)
    told = likely.join(texts.hint("merge"), F.col("id") == F.col("doc_id")).drop("doc_id")
    return told.groupBy("key", "lo", "hi").applyInPandas(_block_links, "a long, b long").distinct()


def near_duplicates(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row per input row: doc_id, n_shingles, component_id, kept.

    Words are runs of non-space bytes after lower-casing A-Z; a text with fewer than five
    words is one shingle, and a null text or one without words has none and is linked
    with nothing.  component_id is the least identifier reachable by links, kept marks
    it.  Rows that repeat an identifier are one vertex.  A row without identifier is
    linked with nothing: its component_id is null and kept is true.  An empty table
    gives no rows; other columns are ignored.
    """
    spark = docs.sparkSession
    rows = docs.select(F.col(f"`{id_col}`").cast("long").alias("doc_id"), F.col(f"`{text_col}`").alias("text"))
    sig = materialise(signatures(rows), "signatures")
    links = near_links(rows, sig)
    component = connected_components(links)
    release(spark)
    out = sig.select("doc_id", "n_shingles").join(component, F.col("doc_id") == F.col("vertex"), "left")
    root = F.coalesce("component", "doc_id")
    return out.select("doc_id", "n_shingles", root.alias("component_id"), root.eqNullSafe(F.col("doc_id")).alias("kept"))


def near_links(rows: DataFrame, sig: DataFrame) -> DataFrame:
    """Confirmed links (a, b) that connect exactly what all links of the documents connect."""
    spark = rows.sparkSession
    some = sig.where("n_shingles > 0 AND doc_id IS NOT NULL")
    same_set = ["set_a", "set_b", "n_shingles"]
    star = F.pmod(F.xxhash64("doc_id"), F.lit(STARS)).alias("star")
    local = some.groupBy(*same_set, star).agg(F.min("doc_id").alias("near"), F.count("*").alias("n"))
    whole = materialise(local.groupBy(*same_set).agg(F.min("near").alias("rep"), F.sum("n").alias("n")).where("n > 1").drop("n"), "equal-sets")
    local = materialise(local.join(whole, same_set).drop("n"), "local-stars")
    tied = some.select("doc_id", *same_set, star).join(local, [*same_set, "star"]).select(F.col("doc_id").alias("a"), F.col("near").alias("b"), *same_set)
    copies = tied.unionByName(local.select(F.col("near").alias("a"), F.col("rep").alias("b"), *same_set)).where("a != b").distinct()
    copies = materialise(copies, "copies")
    reps = some.join(copies.select(F.col("a").alias("doc_id"), *same_set), ["doc_id", *same_set], "left_anti").dropDuplicates(["doc_id", *same_set])
    buckets = reps.select(F.col("doc_id").alias("id"), F.posexplode("bands").alias("band", "key"))
    heads = buckets.groupBy("key").agg(F.min("id").alias("head"), F.count("*").alias("size")).where("size > 1")
    heads = materialise(heads, "heads")
    members = materialise(buckets.join(heads, "key"), "members")
    release(spark)

    touched = materialise(members.select(F.col("id").alias("doc_id")).distinct(), "touched")
    sketches = materialise(reps.select("doc_id", "sketch", "bands").join(touched, "doc_id", "left_semi"), "sketches")
    texts = materialise(rows.hint("merge").join(touched.hint("merge"), "doc_id", "left_semi"), "texts")
    release(spark)
    pairs = members.where("id != head").select(F.col("id").alias("a"), F.col("head").alias("b")).distinct()
    likely = materialise(_agreeing(pairs, sketches), "likely")
    confirmed = materialise(_confirm(likely, texts), "confirmed")
    release(spark)

    component = connected_components(confirmed)
    placed = members.where("size > 2").join(component, F.col("id") == F.col("vertex"), "left").select("key", "band", "id", "head", F.coalesce("component", "id").alias("comp"))
    # The stars found so far stand for the links that made them.
    stars = component.where("vertex != component").select(F.col("vertex").alias("a"), F.col("component").alias("b"))
    confirmed = stars.unionByName(materialise(_cross_links(materialise(placed, "placed"), sketches, texts), "cross-links"))
    release(spark)
    return copies.select("a", "b").unionByName(confirmed)


def keep_one_of_each(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """The rows whose identifier is the least of its component, with all their columns."""
    name = unused_name(docs, "dropped_id")
    drop = near_duplicates(docs, id_col, text_col).where("NOT kept").select(F.col("doc_id").alias(name)).distinct()
    return docs.join(drop, F.col(f"`{id_col}`") == F.col(name), "left_anti")
