"""Streaming maintenance of an index: each micro-batch makes a new version."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StreamingQuery

from cohesion.plans.index import CohesionIndex, build_index
from cohesion.plans.maintain import maintain


def _filesystem(spark: SparkSession, path: str):
    target = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    return target.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()), target


def versions(spark: SparkSession, path: str) -> list[int]:
    """Complete versions below a path, ascending: those whose mark, written last, is there."""
    system, target = _filesystem(spark, path)
    if not system.exists(target):
        return []
    names = [status.getPath().getName() for status in system.listStatus(target)]
    return sorted(int(n.removeprefix("v")) for n in names if n.startswith("v") and system.exists(_filesystem(spark, f"{path}/{n}/meta/_SUCCESS")[1]))


def latest(spark: SparkSession, path: str) -> CohesionIndex | None:
    """The index of the latest complete version; earlier ones stay for their readers."""
    found = versions(spark, path)
    return CohesionIndex.load(spark, f"{path}/v{found[-1]}") if found else None


def apply_batch(spark: SparkSession, changes: DataFrame, batch: int, path: str) -> None:
    """Version batch + 1 from the one before and changes (u, v, op); a repeated batch writes the same version again."""
    found = [v for v in versions(spark, path) if v <= batch]
    last = changes.groupBy("u", "v").agg(F.max_by("op", "ts").alias("op"))
    inserts, deletes = (last.where(F.col("op") == op).select("u", "v") for op in ("+", "-"))
    if found:
        index = maintain(CohesionIndex.load(spark, f"{path}/v{found[-1]}"), inserts, deletes).index
    else:
        index = build_index(inserts)
    index.save(f"{path}/v{batch + 1}")


def stream_updates(changes: DataFrame, path: str, checkpoint: str) -> StreamingQuery:
    """Run over all changes (u, v, op, ts) that are available now."""
    spark = changes.sparkSession
    writer = changes.writeStream.option("checkpointLocation", checkpoint).trigger(availableNow=True)
    return writer.foreachBatch(lambda df, batch: apply_batch(spark, df, batch, path)).start()
