"""Session helpers: shared folder, written intermediates, release of old shuffles."""

from __future__ import annotations

import gc
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession


def build_session(app: str = "cohesion", master: str = "local[*]", **conf: str) -> SparkSession:
    """A local session with the settings the engine is tested with."""
    builder = (
        SparkSession.builder.master(master)
        .appName(app)
        .config("spark.sql.session.timeZone", "UTC")
        .config("spark.sql.adaptive.enabled", "true")
        .config("spark.ui.enabled", "false")
        .config("spark.sql.shuffle.partitions", "8")
    )
    for key, value in conf.items():
        builder = builder.config(key.replace("__", "."), value)
    return builder.getOrCreate()


def shared_dir(spark: SparkSession) -> str:
    """Folder that driver and executors share: ``spark.checkpoint.dir`` of the session.

    Only where the session names none (tests on one machine) a temporary folder is set.
    """
    context = spark.sparkContext
    named = spark.conf.get("spark.checkpoint.dir", None) or context.getCheckpointDir()
    if not named:
        if not context.master.startswith("local"):
            raise RuntimeError("set spark.checkpoint.dir to a folder that driver and executors share")
        named = "file://" + tempfile.mkdtemp(prefix="cohesion-")
        context.setCheckpointDir(named)
    elif not context.getCheckpointDir():
        context.setCheckpointDir(named)
    return named.rstrip("/")


def fresh_path(spark: SparkSession, label: str) -> str:
    """A path in the shared folder that nothing has used yet."""
    return f"{shared_dir(spark)}/cohesion/{label}-{uuid.uuid4().hex}"


def materialise(df: DataFrame, label: str) -> DataFrame:
    """Write a frame to the shared folder and read it back.

    Cuts the lineage with files that outlive any executor, and gives later joins plain
    exchanges on both sides, whose skewed partitions adaptive execution can split.
    """
    spark = df.sparkSession
    path = fresh_path(spark, label)
    df.write.parquet(path)
    written = spark.read.schema(df.schema).parquet(path)
    written._written_path = path
    return written


def once(frame: DataFrame, key: object, make):
    """A value derived from a written frame, made at its first use and kept with the frame."""
    held = frame.__dict__.setdefault("_derived", {})
    if key not in held:
        held[key] = make()
    return held[key]


def simple_edges(edges: DataFrame) -> DataFrame:
    """The distinct edges (u, v) without nulls as a written table; a table made here is returned as it is."""
    if edges.__dict__.get("_simple"):
        return edges
    written = materialise(edges.select("u", "v").where("u IS NOT NULL AND v IS NOT NULL").distinct(), "simple-edges")
    written._simple = True
    return written


def discard(*frames: DataFrame | None) -> None:
    """Delete the files of frames from ``materialise`` that nothing reads any more."""
    for frame in frames:
        path = getattr(frame, "_written_path", None)
        if path is not None:
            context = frame.sparkSession.sparkContext
            place = context._jvm.org.apache.hadoop.fs.Path(path)
            place.getFileSystem(context._jsc.hadoopConfiguration()).delete(place, True)


def release(spark: SparkSession) -> None:
    """Let Spark's cleaner drop shuffle files of finished steps now rather than at the next full collection."""
    gc.collect()
    spark.sparkContext._jvm.System.gc()
