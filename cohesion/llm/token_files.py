"""Token ids in files compressed by Re-Pair grammars.

Documents are range-partitioned by identifier; each partition is cut into shards of
whole documents with up to ``SHARD_TOKENS`` ids (one longer document is a shard of its
own).  A shard's ids are compressed by repeatedly replacing frequent pairs of symbols by
nonterminals, a batch of pairs in each round, until no pair occurs ``LEAST_COUNT`` times.  A file row holds a shard:

    part, shard   position in ascending identifier order
    doc_ids, lengths   the shard's documents and how many ids each has
    base          the first symbol that is no id: the largest id of the shard and one
    rules         pairs of symbols (32-bit), rule i defines symbol base + i
    expansions    how many ids rule i stands for (32-bit)
    rounds        number of rules after each round
    symbols       the compressed sequence (32-bit; the file format compresses pages further)

A pair never contains the end id, so a document begins at a symbol, and the running sum
of expansions finds the symbols of any slice: one document, or any range of ids, is
decoded without expanding the rest.
"""

from __future__ import annotations

import zlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from cohesion.llm.columns import arrow_map
from cohesion.llm.word_cache import shared_encoder

END_ID = 1
SHARD_TOKENS = 1 << 18
PAIRS_A_ROUND = 512
LEAST_COUNT = 16
_BUCKET_BITS = 16

FILE_SCHEMA = "part int, shard int, doc_ids array<long>, lengths array<int>, n_tokens long, base long, rules binary, expansions binary, rounds array<int>, symbols binary"


def _frequent_pairs(seq: np.ndarray, end_id: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(pairs, places, pair at each place): the most frequent pairs and all their occurrences.

    Pairs are counted exactly, but only those whose hash bucket is among the fullest, unless
    none of these is frequent.
    """
    key = (seq[:-1].astype(np.uint64) << np.uint64(32)) | seq[1:]
    bucket = ((key * np.uint64(0x9E3779B97F4A7C15)) >> np.uint64(64 - _BUCKET_BITS)).astype(np.int32)
    ends = seq == end_id
    bucket[ends[:-1] | ends[1:]] = 1 << _BUCKET_BITS  # pairs with the end id do not count
    count = np.bincount(bucket, minlength=(1 << _BUCKET_BITS) + 1)
    count[-1] = 0
    full = int(np.partition(count, -PAIRS_A_ROUND)[-PAIRS_A_ROUND])
    for least in sorted({LEAST_COUNT, max(LEAST_COUNT, full)}, reverse=True):
        places = np.flatnonzero((count >= least)[bucket])
        found, which, n = np.unique(key[places], return_inverse=True, return_counts=True)
        if (n >= LEAST_COUNT).any():
            break
    order = np.lexsort((found, -n))[:PAIRS_A_ROUND]
    number = np.full(len(found), -1)
    chosen = np.sort(order[n[order] >= LEAST_COUNT])
    number[chosen] = np.arange(len(chosen))
    which = number[which]
    return found[chosen], places[which >= 0], which[which >= 0]


def compress(ids: np.ndarray, end_id: int = END_ID) -> tuple[int, np.ndarray, np.ndarray, list[int], np.ndarray]:
    """(base, rules as pairs, expansion lengths, rules after each round, symbols)."""
    seq = ids.astype(np.uint32)
    base = int(ids.max()) + 1 if len(ids) else 0
    if base + len(ids) >= 1 << 32:
        raise ValueError("ids leave no room for nonterminals in 32 bits")
    rules, rounds = np.zeros((0, 2), dtype=np.uint32), []
    lengths = np.zeros(0, dtype=np.uint32)
    while len(seq) > 1:
        pairs, places, which = _frequent_pairs(seq, end_id)
        if not len(pairs):
            break
        # Of overlapping occurrences every second one, from the left of each run, is replaced.
        breaks = np.flatnonzero(np.diff(places, prepend=-2) > 1)
        first = places[breaks][np.repeat(np.arange(len(breaks)), np.diff(np.append(breaks, len(places))))]
        even = (places - first) % 2 == 0
        places, which = places[even], which[even]
        seq[places] = base + len(rules) + which
        stays = np.ones(len(seq), dtype=bool)
        stays[places + 1] = False
        seq = seq[stays]
        new = np.stack([pairs >> np.uint64(32), pairs & np.uint64(0xFFFFFFFF)], axis=1).astype(np.uint32)
        rules = np.concatenate([rules, new])
        lengths = np.concatenate([lengths, symbol_lengths(new, lengths, base).sum(axis=1, dtype=np.uint32)])
        rounds.append(len(rules))
    return base, rules, lengths, rounds, seq


def symbol_lengths(symbols: np.ndarray, expansions: np.ndarray, base: int) -> np.ndarray:
    """How many ids each symbol stands for."""
    out = np.ones(symbols.shape, dtype=np.int64)
    rule = symbols >= base
    out[rule] = expansions[symbols[rule] - base]
    return out


def expand(symbols: np.ndarray, rules: np.ndarray, rounds: list[int], base: int) -> np.ndarray:
    """Ids of a run of symbols; rules of the last round are undone first."""
    seq = symbols
    for low in [*rounds[:-1][::-1], 0] if rounds else []:
        wide = seq >= base + low
        size = 1 + wide
        out = np.repeat(seq, size)
        at = (np.cumsum(size) - size)[wide]
        used = rules[seq[wide] - base]
        out[at], out[at + 1] = used[:, 0], used[:, 1]
        seq = out
    return seq


class Shard:
    """A stored shard: random access to slices of its ids without expanding the rest."""

    def __init__(self, row: dict):
        self.doc_ids, self.lengths = row["doc_ids"], np.array(row["lengths"], dtype=np.int64)
        self.rules = np.frombuffer(row["rules"], dtype="<u4").reshape(-1, 2)
        self.expansions = np.frombuffer(row["expansions"], dtype="<u4")
        self.rounds, self.base = list(row["rounds"]), row["base"]
        self.symbols = np.frombuffer(row["symbols"], dtype="<u4")
        self.ends = np.cumsum(symbol_lengths(self.symbols, self.expansions, self.base))

    def slice(self, begin: int, end: int) -> np.ndarray:
        """Ids from position ``begin`` to ``end`` of the shard."""
        if end <= begin:
            return np.zeros(0, dtype=np.uint32)
        low = int(np.searchsorted(self.ends, begin, side="right"))
        high = int(np.searchsorted(self.ends, end - 1, side="right")) + 1
        skip = begin - (int(self.ends[low - 1]) if low else 0)
        return expand(self.symbols[low:high], self.rules, self.rounds, self.base)[skip : skip + end - begin]

    def document(self, index: int) -> np.ndarray:
        begin = int(self.lengths[:index].sum())
        return self.slice(begin, begin + int(self.lengths[index]))


def _shard_batch(part: int, shard: int, doc_ids: list, encoded: list[bytes]) -> pa.RecordBatch:
    ids = np.frombuffer(b"".join(encoded), dtype="<u4")
    base, rules, expansions, rounds, symbols = compress(ids)
    row = {
        "part": part, "shard": shard, "doc_ids": doc_ids, "lengths": [len(e) // 4 for e in encoded], "n_tokens": len(ids), "base": base, "rules": rules.astype("<u4").tobytes(),
        "expansions": expansions.astype("<u4").tobytes(), "rounds": rounds, "symbols": symbols.astype("<u4").tobytes(),
    }
    types = [pa.int32(), pa.int32(), pa.list_(pa.int64()), pa.list_(pa.int32()), pa.int64(), pa.int64(), pa.binary(), pa.binary(), pa.list_(pa.int32()), pa.binary()]
    return pa.RecordBatch.from_arrays([pa.array([v], type=t) for v, t in zip(row.values(), types)], names=list(row))


def write_token_files(docs: DataFrame, path: str, tokenizer_path: str, id_col: str = "doc_id", text_col: str = "text", end_id: int = END_ID, shard_tokens: int = SHARD_TOKENS) -> None:
    """Encode every text and write the files under ``path``, in ascending identifier order.

    Null texts count as empty; a null identifier sorts first and rows that repeat one are
    ordered by text.  Rows reach the files as whole documents.
    """

    def run(batches):
        from pyspark import TaskContext

        encoder, end = shared_encoder(tokenizer_path), np.array([end_id], dtype="<u4").tobytes()
        part, shard, ids, encoded, size = TaskContext.get().partitionId(), 0, [], [], 0
        for batch in batches:
            for doc_id, text in zip(batch.column(0).to_pylist(), batch.column(1)):
                one = encoder.encode(text.as_py()) + end
                if encoded and size + len(one) > 4 * shard_tokens:
                    yield _shard_batch(part, shard, ids, encoded)
                    shard, ids, encoded, size = shard + 1, [], [], 0
                ids.append(doc_id)
                encoded.append(one)
                size += len(one)
        if encoded:
            yield _shard_batch(part, shard, ids, encoded)

    rows = docs.select(F.col(f"`{id_col}`").cast("long").alias("doc_id"), F.col(f"`{text_col}`").alias("text"))
    ordered = rows.repartitionByRange("doc_id").sortWithinPartitions("doc_id", "text")
    arrow_map(ordered, run, FILE_SCHEMA).write.parquet(path)


def read_token_files(spark, path: str) -> DataFrame:
    """Per document of the files: doc_id, start, n_tokens, ids_crc32.

    start is the number of ids of all documents before it, from shard totals: one row a
    partition reaches the driver, the rest is summed within partitions.
    """
    files = spark.read.schema(FILE_SCHEMA).parquet(path)
    totals = sorted((r["part"], r["n"]) for r in files.groupBy("part").agg(F.sum("n_tokens").alias("n")).collect())
    before, bases = 0, []
    for part, n in totals:
        bases.append((part, before))
        before += n
    base = spark.createDataFrame(bases, "part int, base long")
    in_part = Window.partitionBy("part").orderBy("shard").rowsBetween(Window.unboundedPreceding, -1)
    starts = files.select("part", "shard", "n_tokens").withColumn("ahead", F.coalesce(F.sum("n_tokens").over(in_part), F.lit(0))).join(base, "part").select("part", "shard", (F.col("base") + F.col("ahead")).alias("first"))

    def run(batches):
        for batch in batches:
            for row in (batch.slice(i, 1).to_pylist()[0] for i in range(batch.num_rows)):
                shard = Shard(row)
                ids = expand(shard.symbols, shard.rules, shard.rounds, shard.base).astype("<u4").tobytes()
                ends = np.cumsum(shard.lengths)
                crcs = [zlib.crc32(ids[4 * (e - n) : 4 * e]) for e, n in zip(ends.tolist(), shard.lengths.tolist())]
                n = len(ends)
                yield pa.RecordBatch.from_arrays(
                    [pa.array([row["part"]] * n, type=pa.int32()), pa.array([row["shard"]] * n, type=pa.int32()), pa.array(shard.doc_ids, type=pa.int64()), pa.array(ends - shard.lengths), pa.array(shard.lengths), pa.array(crcs, type=pa.int64())],
                    names=["part", "shard", "doc_id", "inner", "n_tokens", "ids_crc32"],
                )

    decoded = arrow_map(files, run, "part int, shard int, doc_id long, inner long, n_tokens long, ids_crc32 long")
    return decoded.join(starts, ["part", "shard"]).select("doc_id", (F.col("first") + F.col("inner")).alias("start"), "n_tokens", "ids_crc32")
