"""Exact duplicates by a tree merge of sorted digest runs (DataFrame functions only).

Every input partition is sorted by digest and becomes a run in which equal digests are
combined.  In binomial rounds runs exchange their rows: ``FAN_IN`` runs become one, and
the rows of a run are dealt by (run, slice), a slice being the range of digests that share
their first byte.  A task puts the arriving pieces of its runs in digest order and merges
neighbours, so a round is a sort-based multiway merge (SortAggregate over a Sort, never a
hash table), its memory does not grow with the number of distinct texts, and no task holds
a whole run.  A text with a third of all rows reaches each exchange as one row per run.

Every level keeps, for each digest, how many rows it stands for and the identifier that
stays.  Rows merge only if SHA-256, byte length and an independent 64-bit hash of the text
all agree.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: Runs merged into one in a round, and runs at the lowest level.
FAN_IN = 4
RUNS = 64
KEY = ["digest", "size", "check"]


def text_sha256(text: Column) -> Column:
    """Lowercase hex SHA-256 of a text in UTF-8; null counts as empty."""
    return F.sha2(F.coalesce(text, F.lit("")).cast("binary"), 256)


def _key_columns(text_col: str) -> list[Column]:
    text = F.coalesce(F.col(f"`{text_col}`"), F.lit(""))
    return [F.unhex(text_sha256(text)).alias("digest"), F.octet_length(text).alias("size"), F.xxhash64(text).alias("check")]


def _digested(docs: DataFrame, id_col: str, text_col: str) -> DataFrame:
    return docs.select(F.col(f"`{id_col}`").alias("doc_id"), *_key_columns(text_col))


def _rank(identifier: Column, keep: str) -> Column:
    """What the maximum is taken of: null identifiers lose; a struct makes the aggregate a sorted one."""
    if keep not in ("max", "min"):
        raise ValueError(f"unknown choice {keep}")
    known = identifier.isNotNull() if keep == "max" else identifier.isNull()
    return F.struct(known.alias("known"), identifier.alias("id"))


def merge_runs(digests: DataFrame, keep: str = "max", runs: int = RUNS, fan_in: int = FAN_IN) -> DataFrame:
    """(digest, size, check, keep_id, group_size) of every distinct text of rows (doc_id, digest, size, check)."""
    pick = {"max": F.max, "min": F.min}[keep]
    level = digests.select(
        F.pmod(F.spark_partition_id(), F.lit(runs)).alias("run"), F.substring("digest", 1, 1).alias("slice"), *KEY, _rank(F.col("doc_id"), keep).alias("best"), F.lit(1).cast("long").alias("group_size")
    )
    place = ["run", "slice"]
    while True:
        if runs > 1:
            runs = -(-runs // fan_in)
            level = level.withColumn("run", F.floor(F.col("run") / fan_in).cast("int"))
        # Pieces of runs are merged before they travel, and again where they meet.
        level = level.groupBy(*place, *KEY).agg(pick("best").alias("best"), F.sum("group_size").alias("group_size"))
        level = level.repartition(*place).groupBy(*place, *KEY).agg(pick("best").alias("best"), F.sum("group_size").alias("group_size"))
        if runs == 1:
            return level.select(*KEY, F.col("best.id").alias("keep_id"), "group_size")


def exact_dedup(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", keep: str = "max") -> DataFrame:
    """One row per input row: doc_id, keep_id, group_size, kept, text_sha256.

    Null texts count as empty.  Of equal texts the row with the largest (``keep="max"``)
    or smallest identifier stays; rows that repeat an identifier and its text all count
    in group_size and share its ``kept``.  Null identifiers lose to any other; where a
    whole group has none, keep_id is null and kept is true.  Other columns are ignored.
    An empty table gives no rows.
    """
    rows = _digested(docs, id_col, text_col)
    groups = merge_runs(rows, keep).where("group_size > 1")
    out = rows.join(groups, KEY, "left")
    keep_id = F.when(F.col("group_size").isNull(), F.col("doc_id")).otherwise(F.col("keep_id"))
    return out.select(
        "doc_id",
        keep_id.alias("keep_id"),
        F.coalesce("group_size", F.lit(1)).cast("long").alias("group_size"),
        F.col("doc_id").eqNullSafe(keep_id).alias("kept"),
        F.lower(F.hex("digest")).alias("text_sha256"),
    )


def distinct_documents(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", keep: str = "max") -> DataFrame:
    """The rows that ``exact_dedup`` keeps, with all their columns.

    The merge of digest runs names the row that stays of each text; whole rows are looked up
    by text and identifier, so copies of a text do not meet, and texts cross one exchange.
    Of rows that repeat both identifier and text one stays, whichever is met first.
    """
    name = [F.col("doc_id").isNotNull().alias("known"), F.coalesce(F.col("doc_id").cast("string"), F.lit("")).alias("name")]
    place = [*KEY, "known", "name"]
    stays = merge_runs(_digested(docs, id_col, text_col), keep).select(*KEY, F.col("keep_id").alias("doc_id")).select(*KEY, *name)
    whole = F.struct(*[F.col(f"`{c}`").alias(f"c{i}") for i, c in enumerate(docs.columns)])
    rows = docs.select(*_key_columns(text_col), F.col(f"`{id_col}`").alias("doc_id"), whole.alias("row")).select(*KEY, *name, "row")
    kept = rows.groupBy(*place).agg(F.first("row").alias("row")).join(stays, place, "left_semi")
    return kept.select(*[F.col(f"row.c{i}").alias(c) for i, c in enumerate(docs.columns)])
