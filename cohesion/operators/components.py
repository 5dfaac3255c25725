"""Connected components by alternating large-star and small-star steps."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from cohesion.session import materialise

MAX_ROUNDS = 60


def _both_ways(edges: DataFrame) -> DataFrame:
    turned = F.array(F.struct(F.col("a").alias("n"), F.col("b").alias("m")), F.struct(F.col("b").alias("n"), F.col("a").alias("m")))
    return edges.select(F.explode(turned).alias("e")).select("e.n", "e.m")


def _large_star(edges: DataFrame) -> DataFrame:
    """Every neighbour larger than a vertex is tied to the least of the vertex and its neighbours."""
    near = _both_ways(edges)
    least = near.groupBy("n").agg(F.min("m").alias("least")).select("n", F.least("n", "least").alias("least"))
    least = materialise(least, "least")  # a join of plain exchanges: a vertex with very many edges can be split
    return near.where("m > n").join(least, "n").select(F.col("m").alias("a"), F.col("least").alias("b"))


def _small_star(edges: DataFrame) -> DataFrame:
    """A vertex and its smaller neighbours are tied to the least of those neighbours."""
    least = edges.groupBy("a").agg(F.min("b").alias("least"))
    moved = edges.join(least, "a").select(F.col("b").alias("a"), F.col("least").alias("b"))
    return moved.unionByName(least.select("a", F.col("least").alias("b")))


def _settled(edges: DataFrame) -> bool:
    """Whether every vertex is tied to one root that is tied to nothing itself."""
    ties = edges.groupBy("a").agg(F.count("*").alias("n"))
    roots = edges.select(F.col("b").alias("root")).distinct()
    return not ties.join(roots, F.col("a") == F.col("root"), "left").where("n > 1 OR root IS NOT NULL").head(1)


def connected_components(edges: DataFrame, a: str = "a", b: str = "b") -> DataFrame:
    """(vertex, component) of every vertex with an edge to another; component is its least vertex.

    Rows are pre-aggregated before each exchange, every round is written to the shared
    folder, and loops and repeated edges are ignored.  The number of rows never grows
    beyond that of the edges, so a star of any size stays a star.
    """
    low, high = F.least(F.col(a), F.col(b)), F.greatest(F.col(a), F.col(b))
    current = edges.where(F.col(a) != F.col(b)).select(high.alias("a"), low.alias("b")).distinct()
    current = materialise(current, "edges")
    for _ in range(MAX_ROUNDS):
        if _settled(current):
            break
        wide = _large_star(current).where("a != b").distinct()
        current = materialise(_small_star(wide).where("a != b").distinct(), "stars")
    else:
        raise RuntimeError(f"components did not settle in {MAX_ROUNDS} rounds")
    roots = current.select(F.col("b").alias("vertex")).distinct().select("vertex", F.col("vertex").alias("component"))
    return current.select(F.col("a").alias("vertex"), F.col("b").alias("component")).unionByName(roots)
