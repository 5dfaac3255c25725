"""Bi-cores by iterated peeling, and their components: the online methods."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from cohesion.operators.components import connected_components
from cohesion.session import materialise
from cohesion.sources.graphs import check_positive, decode, encode

MAX_ROUNDS = 10_000


def bicore(edges: DataFrame, alpha: int, beta: int) -> DataFrame:
    """Edges of the largest subgraph whose upper degrees reach alpha and lower ones beta."""
    check_positive(alpha=alpha, beta=beta)
    current = materialise(edges.select("u", "v").distinct(), "peel")
    size = current.count()
    for _ in range(MAX_ROUNDS):
        if not size:
            return current
        upper = current.groupBy("u").agg(F.count("*").alias("n")).where(F.col("n") >= alpha).select("u")
        kept = current.join(upper, "u", "left_semi")
        lower = kept.groupBy("v").agg(F.count("*").alias("n")).where(F.col("n") >= beta).select("v")
        current = materialise(kept.join(lower, "v", "left_semi").select("u", "v"), "peel")
        before, size = size, current.count()
        if size == before:
            return current
    raise RuntimeError("peeling did not end")


def component_labels(edges: DataFrame) -> DataFrame:
    """(vid, comp) of every vertex with an edge; comp is the least vid of its component."""
    _, coded = encode(edges)
    return connected_components(coded, "u", "v").select(F.col("vertex").alias("vid"), F.col("component").alias("comp"))


def bicomponents(edges: DataFrame, alpha: int, beta: int) -> DataFrame:
    """(comp, vid, side, key) of the bi-core, one component per comp."""
    return decode(component_labels(bicore(edges, alpha, beta))).select("comp", "vid", "side", "key")


def core_search_online(edges: DataFrame, alpha: int, beta: int) -> DataFrame:
    """(comp, n_u, n_v, n_edges) of every component of the bi-core, nothing stored before."""
    core = bicore(edges, alpha, beta)
    labels = materialise(component_labels(core), "online-labels")
    sizes = decode(labels).groupBy("comp").agg(F.count_if(F.col("side") == "U").alias("n_u"), F.count_if(F.col("side") == "V").alias("n_v"))
    inner = core.join(decode(labels).where("side = 'U'").select(F.col("key").alias("u"), "comp"), "u").groupBy("comp").agg(F.count("*").alias("n_edges"))
    return sizes.join(inner, "comp").select("comp", "n_u", "n_v", "n_edges")


def community_online(edges: DataFrame, q: int, alpha: int, beta: int) -> DataFrame:
    """(vid, side, key) of the component of the bi-core that holds vertex q; empty if none does."""
    labels = bicomponents(edges, alpha, beta)
    home = labels.where(F.col("vid") == q).select("comp")
    return labels.join(home, "comp", "left_semi").select("vid", "side", "key")


def community_local(edges: DataFrame, q: int, alpha: int, beta: int) -> DataFrame:
    """As ``community_online``, but only what can be reached from q is peeled.

    Expansion skips vertices whose whole degree is too small for the core.
    """
    check_positive(alpha=alpha, beta=beta)
    upper = edges.groupBy("u").agg(F.count("*").alias("n")).where(F.col("n") >= alpha).select("u")
    lower = edges.groupBy("v").agg(F.count("*").alias("n")).where(F.col("n") >= beta).select("v")
    likely = materialise(edges.join(upper, "u", "left_semi").join(lower, "v", "left_semi").select("u", "v"), "likely")
    labels = materialise(component_labels(likely), "reach")
    home = labels.where(F.col("vid") == q).select("comp")
    reached = decode(labels.join(home, "comp", "left_semi")).where("side = 'U'").select(F.col("key").alias("u"))
    return community_online(likely.join(reached, "u", "left_semi").select("u", "v"), q, alpha, beta)


def induced(edges: DataFrame, answer: DataFrame) -> DataFrame:
    """Edges between the vertices (side, key) of an answer."""
    upper = answer.where("side = 'U'").select(F.col("key").alias("u"))
    lower = answer.where("side = 'V'").select(F.col("key").alias("v"))
    return edges.join(upper, "u", "left_semi").join(lower, "v", "left_semi").select("u", "v")


def overlap(edges: DataFrame, first: tuple[int, int], second: tuple[int, int]) -> DataFrame:
    """One row: vertices of two bi-cores in both, only the first, only the second."""
    one, two = (component_labels(bicore(edges, *p)).select("vid") for p in (first, second))
    sides = one.withColumn("a", F.lit(1)).join(two.withColumn("b", F.lit(1)), "vid", "full_outer")
    return sides.agg(
        F.count_if(F.col("a").isNotNull() & F.col("b").isNotNull()).alias("in_both"),
        F.count_if(F.col("b").isNull()).alias("first_only"),
        F.count_if(F.col("a").isNull()).alias("second_only"),
    )


def nested(inner: tuple[int, int], outer: tuple[int, int]) -> bool:
    """Whether the core of ``inner`` must lie in that of ``outer``."""
    return inner != outer and inner[0] >= outer[0] and inner[1] >= outer[1]


def dicore(arcs: DataFrame, k: int, l: int) -> DataFrame:
    """Arcs of the largest subgraph whose vertices have in-degree k and out-degree l at least."""
    check_positive(k=k, l=l)
    current = materialise(arcs.select("src", "dst").distinct(), "dicore")
    size = current.count()
    while size:
        into = current.groupBy("dst").agg(F.count("*").alias("n")).where(F.col("n") >= k).select(F.col("dst").alias("x"))
        out = current.groupBy("src").agg(F.count("*").alias("n")).where(F.col("n") >= l).select(F.col("src").alias("x"))
        good = materialise(into.join(out, "x", "left_semi"), "good")
        kept = current.join(good, F.col("src") == F.col("x"), "left_semi").join(good, F.col("dst") == F.col("x"), "left_semi")
        current = materialise(kept.select("src", "dst"), "dicore")
        before, size = size, current.count()
        if size == before:
            break
    return current
