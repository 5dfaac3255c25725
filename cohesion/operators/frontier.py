"""Frontiers of maximal parameter pairs, predecessor values, clusters and groups."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from cohesion.functions.columns import takes_member

MODES = ("alpha", "threshold", "bridged")


def frontier(by_alpha: DataFrame, by_beta: DataFrame, delta: int = 0) -> DataFrame:
    """(vid, alpha, beta, pos): the maximal pairs of each vertex, alpha ascending.

    ``by_alpha`` holds every alpha up to ``delta``, so levels at fixed beta count beyond it only.
    """
    by_beta = by_beta.where(F.col("level") > delta)
    vid = F.when(F.col("side") == "U", F.col("key") * 2).otherwise(F.col("key") * 2 + 1).alias("vid")
    pairs = by_alpha.select(vid, F.col("k").alias("alpha"), F.col("level").alias("beta")).unionByName(by_beta.select(vid, F.col("level").alias("alpha"), F.col("k").alias("beta")))
    pairs = pairs.repartition("vid")  # one exchange for the grouping and both windows
    best = pairs.groupBy("vid", "alpha").agg(F.max("beta").alias("beta"))
    higher = Window.partitionBy("vid").orderBy(F.col("alpha").desc()).rowsBetween(Window.unboundedPreceding, -1)
    kept = best.withColumn("beyond", F.coalesce(F.max("beta").over(higher), F.lit(0))).where("beta > beyond")
    return kept.select("vid", "alpha", "beta", F.row_number().over(Window.partitionBy("vid").orderBy("alpha")).alias("pos"))


def predecessors(pairs: DataFrame, mode: str = "bridged", delta: int = 0) -> DataFrame:
    """gamma and bar of each frontier entry, over one window by vertex.

    alpha: gamma is the alpha of the entry before.  threshold and bridged: beyond delta it
    is the beta of the entry after.  bridged: bar is the vertex's largest alpha up to
    delta for entries beyond it; elsewhere, and in other modes, bar is 0.
    """
    return gammas(with_neighbours(pairs, delta), mode, delta)


def with_neighbours(pairs: DataFrame, delta: int) -> DataFrame:
    """Entries with pos, the alpha ``before``, the beta ``after`` and ``low``, the vertex's largest alpha up to delta; 0: none."""
    by_alpha = Window.partitionBy("vid").orderBy("alpha")
    if "pos" not in pairs.columns:
        pairs = pairs.withColumn("pos", F.row_number().over(by_alpha))
    low = F.max(F.when(F.col("alpha") <= delta, F.col("alpha"))).over(by_alpha.rowsBetween(Window.unboundedPreceding, 0))
    return pairs.withColumns({"before": F.coalesce(F.lag("alpha").over(by_alpha), F.lit(0)), "after": F.coalesce(F.lead("beta").over(by_alpha), F.lit(0)), "low": F.coalesce(low, F.lit(0))})


def gammas(entries: DataFrame, mode: str, delta: int) -> DataFrame:
    """The table of ``predecessors`` from entries with their neighbours; narrow."""
    if mode not in MODES:
        raise ValueError(f"unknown gamma mode {mode}")
    beyond = F.col("alpha") > delta
    gamma = F.col("before") if mode == "alpha" else F.when(beyond, F.col("after")).otherwise(F.col("before"))
    bar = F.when(beyond, F.col("low")).otherwise(0) if mode == "bridged" else F.lit(0)
    return entries.withColumn("gamma", gamma).withColumn("bar", bar).drop("before", "after", "low")


def clusters(pred: DataFrame) -> DataFrame:
    """(alpha, beta, gamma, n, members) of the classes of entries; members are the vids in order."""
    return pred.groupBy("alpha", "beta", "gamma").agg(F.count("*").alias("n"), F.array_sort(F.collect_list("vid")).alias("members"))


def core_from_clusters(pred: DataFrame, alpha: int, beta: int, mode: str = "alpha", delta: int = 0) -> DataFrame:
    """vids of the bi-core, each once in the exact modes, by predicates on the rows alone."""
    return pred.where((F.col("alpha") >= alpha) & (F.col("beta") >= beta) & takes_member(mode, alpha, beta, delta)).select("vid")


def groups(members: DataFrame) -> DataFrame:
    """(node_id, gamma, bar, n): atoms of the index, clusters within one component."""
    return members.groupBy("node_id", "gamma", "bar").agg(F.count("*").alias("n"))


def group_counts(members: DataFrame, delta: int) -> DataFrame:
    """(node_id, alpha, beta, n_groups, bound): groups of each node under its bound."""
    counted = members.groupBy("node_id", "alpha", "beta").agg(F.countDistinct("gamma", "bar").alias("n_groups"))
    return counted.withColumn("bound", F.when(F.col("alpha") <= delta, F.col("alpha")).otherwise(F.col("beta")).cast("long"))


def component_from_groups(members: DataFrame, labels: DataFrame, alpha: int, beta: int, mode: str = "bridged", delta: int = 0) -> DataFrame:
    """(comp, vid): the components of a core put together from whole groups, each vertex once in the exact modes.

    A group goes with the component around the vertex that its node is named by; labels
    (vid, comp) has these, for all vertices or only those.
    """
    atoms = members.groupBy("node_id", "alpha", "beta", F.col("comp").alias("name"), "gamma", "bar").agg(F.collect_list("vid").alias("vids"))
    taken = atoms.where((F.col("alpha") >= alpha) & (F.col("beta") >= beta) & takes_member(mode, alpha, beta, delta))
    placed = taken.join(labels.select(F.col("vid").alias("name"), F.col("comp").alias("around")), "name")
    return placed.select(F.col("around").alias("comp"), F.explode("vids").alias("vid"))
