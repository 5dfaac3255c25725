"""Edge lists and index tables in file formats."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def write_edges(edges: DataFrame, fmt: str, path: str) -> None:
    """Edge list as parquet, csv, json or orc."""
    edges.select("u", "v").write.format(fmt).mode("overwrite").save(path)


def read_edges(spark: SparkSession, fmt: str, path: str) -> DataFrame:
    return spark.read.format(fmt).schema("u long, v long").load(path)


def write_edge_text(edges: DataFrame, path: str, comment: str = "% bipartite") -> None:
    """White-space separated edge list with a comment line, as public graph repositories have."""
    spark = edges.sparkSession
    head = spark.createDataFrame([(comment,)], "value string")
    edges.select(F.concat_ws(" ", "u", "v").alias("value")).unionByName(head).write.mode("overwrite").text(path)


def read_edge_text(spark: SparkSession, path: str) -> DataFrame:
    """Edges of such a list: comment and blank lines are dropped, further columns ignored, repeats removed."""
    lines = spark.read.text(path).where("value NOT RLIKE '^\\\\s*([%#].*)?$'")
    parts = F.split(F.trim("value"), r"\s+")
    return lines.select(parts[0].cast("long").alias("u"), parts[1].cast("long").alias("v")).distinct()


def write_partitioned(members: DataFrame, path: str, column: str = "alpha") -> None:
    """Rows in one folder per value of a column, so that a filter on it reads only its folders."""
    members.repartition(column).write.partitionBy(column).mode("overwrite").parquet(path)
