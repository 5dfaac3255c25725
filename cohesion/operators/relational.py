"""Relational operators that Spark has no single call for."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def _unused(name: str, *frames: DataFrame) -> str:
    """A column name that none of the frames has."""
    taken = {c.lower() for frame in frames for c in frame.columns}
    while name in taken:
        name += "_"
    return name


def salted_join(left: DataFrame, right: DataFrame, on: list[str], salts: int = 8) -> DataFrame:
    """Inner join with the rows of a hot left key dealt over ``salts`` partitions; right rows are repeated as often."""
    name = _unused("salt", left, right)
    salt = F.pmod(F.xxhash64(*left.columns), F.lit(salts)).cast("int")
    spread = right.withColumn(name, F.explode(F.sequence(F.lit(0), F.lit(salts - 1))))
    return left.withColumn(name, salt).join(spread, [*on, name]).drop(name)


def asof_join(events: DataFrame, history: DataFrame, key: str, at: str, value: str) -> DataFrame:
    """events with the value of the last history row of its key at or before it (null if none).

    One union and one window; no range join.
    """
    kind = _unused("kind", events, history)
    out = [c for c in events.columns if c != value]
    rows = events.select(*out, F.lit(None).cast(history.schema[value].dataType).alias(value), F.lit(1).alias(kind))
    filler = [F.col(c) if c in (key, at) else F.lit(None).cast(events.schema[c].dataType).alias(c) for c in out]
    past = history.select(*filler, value, F.lit(0).alias(kind))
    upto = Window.partitionBy(key).orderBy(at, kind).rowsBetween(Window.unboundedPreceding, 0)
    return past.unionByName(rows).withColumn(value, F.last(value, ignorenulls=True).over(upto)).where(F.col(kind) == 1).select(*out, value)


def interval_join(left: DataFrame, right: DataFrame, key: str, at: str, seconds: int) -> DataFrame:
    """Pairs of a key with right at most ``seconds`` after left, by equal or next time bucket.

    Times are integer seconds ``at``; right columns get the prefix r_.
    """
    bucket = F.floor(F.col(at) / seconds)
    near = right.select(*[F.col(c).alias(f"r_{c}") for c in right.columns], F.explode(F.array(bucket, bucket - 1)).alias("__bucket"))
    joined = left.withColumn("__at", bucket).join(near, (F.col(key) == F.col(f"r_{key}")) & (F.col("__at") == F.col("__bucket")))
    return joined.where((F.col(f"r_{at}") >= F.col(at)) & (F.col(f"r_{at}") - F.col(at) <= seconds)).drop("__at", "__bucket", f"r_{key}")


def wedges(edges: DataFrame) -> DataFrame:
    """(x, y, common) pairs of lower vertices with their number of common upper ones."""
    return edges.select("u", F.col("v").alias("x")).join(edges.select("u", F.col("v").alias("y")), "u").where("x < y").groupBy("x", "y").agg(F.count("*").alias("common"))


def h_index(values: Column) -> Column:
    """Largest h with h entries of at least h, of an array of integers."""
    ordered = F.sort_array(values, asc=False)
    return F.coalesce(F.array_max(F.transform(ordered, lambda x, i: F.least(x, i + 1))), F.lit(0))
