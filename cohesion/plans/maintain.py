"""Index maintenance under batches of edge inserts and deletes.

Only the connected components (of the whole graph) that hold a touched vertex change.
They are decomposed again; members and links of the other components stay as they are,
but for gamma and bar, which are derived again if delta moves.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from cohesion.operators.frontier import predecessors
from cohesion.operators.links import prune
from cohesion.operators.peel import component_labels
from cohesion.plans.index import CohesionIndex, build_index
from cohesion.session import materialise


@dataclass
class Change:
    """A maintained index with the figures of the change."""

    index: CohesionIndex
    region_edges: int
    moved: DataFrame


def apply_edges(edges: DataFrame, inserts: DataFrame | None, deletes: DataFrame | None) -> DataFrame:
    """Edges minus deletes plus inserts, each once; an edge in both is inserted."""
    out = edges.select("u", "v")
    if deletes is not None:
        out = out.join(deletes.select("u", "v").distinct(), ["u", "v"], "left_anti")
    if inserts is not None:
        out = out.unionByName(inserts.select("u", "v"))
    return out.distinct()


def _touched(*parts: DataFrame | None) -> DataFrame:
    spread = [p.select(F.explode(F.array(F.col("u") * 2, F.col("v") * 2 + 1)).alias("vid")) for p in parts if p is not None]
    out = spread[0]
    for part in spread[1:]:
        out = out.unionByName(part)
    return out.distinct()


def affected(old_edges: DataFrame, new_edges: DataFrame, touched: DataFrame) -> DataFrame:
    """vids of the components that hold a touched vertex, in the old and the new graph together."""
    both = old_edges.select("u", "v").unionByName(new_edges.select("u", "v")).distinct()
    labels = materialise(component_labels(both), "base-components")
    home = labels.join(touched, "vid", "left_semi").select("comp").distinct()
    return labels.join(home, "comp", "left_semi").select("vid")


def moves(old: DataFrame, new: DataFrame) -> DataFrame:
    """(vid, from_node, to_node) of entries that appear or go; null on the missing side."""
    one = old.select("vid", F.col("node_id").alias("from_node"), F.col("node_id").alias("n"))
    two = new.select("vid", F.col("node_id").alias("to_node"), F.col("node_id").alias("n"))
    return one.join(two, ["vid", "n"], "full_outer").where(~F.col("from_node").eqNullSafe(F.col("to_node"))).select("vid", "from_node", "to_node")


def node_changes(old: DataFrame, new: DataFrame) -> DataFrame:
    """(node_id, state) with state same, resized, emptied or new."""
    one = old.groupBy("node_id").agg(F.count("*").alias("n_old"))
    two = new.groupBy("node_id").agg(F.count("*").alias("n_new"))
    state = F.when(F.col("n_old").isNull(), "new").when(F.col("n_new").isNull(), "emptied").when(F.col("n_old") == F.col("n_new"), "same").otherwise("resized")
    return one.join(two, "node_id", "full_outer").select("node_id", state.alias("state"))


def maintain(index: CohesionIndex, inserts: DataFrame | None = None, deletes: DataFrame | None = None, prune_mode: str = "per_level") -> Change:
    """The index of the changed graph, by rebuilding the affected region only."""
    if inserts is None and deletes is None:
        return Change(index, 0, index.members.limit(0).select("vid", F.col("node_id").alias("from_node"), F.col("node_id").alias("to_node")))
    edges = materialise(apply_edges(index.edges, inserts, deletes), "new-edges")
    region = materialise(affected(index.edges, edges, _touched(inserts, deletes)), "region")
    inner = materialise(edges.join(region.where("vid % 2 = 0").select(F.shiftright("vid", 1).alias("u")), "u", "left_semi").select("u", "v"), "region-edges")
    fresh = build_index(inner, index.gamma_mode, prune_mode)

    columns = ["vid", "alpha", "beta", "pos", "comp", "node_id"]
    kept = index.members.join(region, "vid", "left_anti").select(*columns)
    rest = kept.agg(F.max(F.least("alpha", "beta"))).first()[0] or 0
    delta = max(rest, fresh.delta)
    members = kept.unionByName(fresh.members.select(*columns))
    members = materialise(predecessors(members, index.gamma_mode, delta), "members")
    dead = index.members.join(region, "vid", "left_semi").select(F.col("node_id").alias("src")).distinct()
    links = index.links.join(dead, "src", "left_anti").unionByName(fresh.links.select(*index.links.columns))
    links = materialise(links, "links")
    out = CohesionIndex(members, links, delta, index.gamma_mode, edges)
    old = index.members.join(region, "vid", "left_semi")
    return Change(out, inner.count(), moves(old, fresh.members))


def maintain_vertex(index: CohesionIndex, vid: int, neighbours: list[int] | None = None) -> Change:
    """Insert a vertex with its neighbours' keys, or remove one (no neighbours) as a set of edges."""
    mine, other = ("u", "v") if vid % 2 == 0 else ("v", "u")
    key = vid // 2
    if neighbours is None:
        return maintain(index, deletes=index.edges.where(F.col(mine) == key))
    rows = index.spark.createDataFrame([(key, n) for n in neighbours], f"{mine} long, {other} long")
    return maintain(index, inserts=rows.select("u", "v"))


def rebuild(edges: DataFrame, inserts: DataFrame | None = None, deletes: DataFrame | None = None, gamma_mode: str = "bridged") -> CohesionIndex:
    """The baseline: the whole index anew."""
    return build_index(apply_edges(edges, inserts, deletes), gamma_mode)


def reprune(links: DataFrame, mode: str = "per_level") -> DataFrame:
    """Prune a patched link table again."""
    return prune(links.drop("kept"), mode)
