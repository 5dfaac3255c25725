"""Bi-core search with a planar index: a quadtree over the undominated nodes, and walks from them."""

from __future__ import annotations

from collections import defaultdict, deque
from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from cohesion.functions.columns import takes_member, zorder
from cohesion.operators.components import connected_components
from cohesion.plans.index import CohesionIndex
from cohesion.session import materialise
from cohesion.sources.graphs import check_positive, decode

#: Points of a leaf of the quadtree at most, unless they share all bits.
LEAF = 16
BITS = 16


def undominated_nodes(index: CohesionIndex) -> DataFrame:
    """(node_id, alpha, beta, comp) of nodes to which no link leads from a node that dominates them."""
    nodes = index.nodes()
    pairs = index.links.where("relation = 'direct'").select(F.explode(F.array(F.struct(F.col("src").alias("low"), F.col("dst").alias("high")), F.struct(F.col("dst").alias("low"), F.col("src").alias("high")))).alias("p")).select("p.low", "p.high")
    a, b = nodes.select(F.col("node_id").alias("low"), F.col("alpha").alias("la"), F.col("beta").alias("lb")), nodes.select(F.col("node_id").alias("high"), F.col("alpha").alias("ha"), F.col("beta").alias("hb"))
    below = pairs.join(a, "low").join(b, "high").where("ha >= la AND hb >= lb AND (ha > la OR hb > lb)").select(F.col("low").alias("node_id")).distinct()
    return nodes.join(below, "node_id", "left_anti").select("node_id", "alpha", "beta", "comp")


@dataclass
class PlanarIndex:
    """A quadtree over the seeds, as two tables, beside the summary.

    cells (depth, prefix, n, max_alpha, max_beta, leaf): the non-empty squares, a prefix being
    the first 2 * depth bits of the Z-order of (alpha, beta); a square with more than
    ``LEAF`` seeds is divided.  points (depth, prefix, node_id, alpha, beta): seeds by leaf.
    """

    base: CohesionIndex
    cells: DataFrame
    points: DataFrame

    @staticmethod
    def build(index: CohesionIndex, leaf: int = LEAF) -> "PlanarIndex":
        seeds = undominated_nodes(index).withColumn("z", zorder(F.col("alpha"), F.col("beta"), BITS))
        depths = F.array(*[F.struct(F.lit(d).alias("depth"), F.shiftright("z", 2 * (BITS - d)).alias("prefix")) for d in range(BITS + 1)])
        placed = materialise(seeds.select("node_id", "alpha", "beta", F.explode(depths).alias("c")).select("node_id", "alpha", "beta", "c.depth", "c.prefix"), "planar-depths")
        squares = placed.groupBy("depth", "prefix").agg(F.count("*").alias("n"), F.max("alpha").alias("max_alpha"), F.max("beta").alias("max_beta"))
        squares = squares.withColumn("leaf", (F.col("n") <= leaf) | (F.col("depth") == BITS))
        above = squares.where("NOT leaf").select((F.col("depth") + 1).alias("depth"), F.col("prefix").alias("up"))
        reached = squares.withColumn("up", F.shiftright("prefix", 2)).join(above, ["depth", "up"], "left_semi").drop("up").unionByName(squares.where("depth = 0"))
        cells = materialise(reached, "planar-cells")
        leaves = cells.where("leaf").select("depth", "prefix")
        points = placed.join(leaves, ["depth", "prefix"], "left_semi").select("depth", "prefix", "node_id", "alpha", "beta")
        return PlanarIndex(index, cells, materialise(points.repartitionByRange("depth", "prefix").sortWithinPartitions("depth", "prefix"), "planar-points"))

    def seeds(self, alpha: int, beta: int) -> DataFrame:
        """node_id of the undominated nodes in the query region; leaves whose best corner falls short are skipped."""
        leaves = self.cells.where(F.col("leaf") & (F.col("max_alpha") >= alpha) & (F.col("max_beta") >= beta)).select("depth", "prefix")
        inside = self.points.where((F.col("alpha") >= alpha) & (F.col("beta") >= beta))
        return inside.join(leaves, ["depth", "prefix"], "left_semi").select("node_id")

    def reached(self, alpha: int, beta: int) -> DataFrame:
        """(node_id, label) of the nodes of the region, by walks from the seeds.

        Each component has a seed: from any of its nodes the way up ends at one.
        """
        spark, rows = self.base.spark, self.base.adjacency()
        if rows is not None:
            near = defaultdict(list)
            for src, dst, a, b in rows:
                if a >= alpha and b >= beta:
                    near[src].append(dst)
                    near[dst].append(src)
            label: dict[str, str] = {}
            for start in sorted(r["node_id"] for r in self.seeds(alpha, beta).collect()):
                if start in label:
                    continue
                label[start], queue = start, deque([start])
                while queue:
                    for other in near[queue.popleft()]:
                        if other not in label:
                            label[other] = start
                            queue.append(other)
            return spark.createDataFrame(list(label.items()), "node_id string, label string")
        links = self.base.links.where(F.col("kept") & (F.col("mq_alpha") >= alpha) & (F.col("mq_beta") >= beta)).select("src", "dst")
        labels = materialise(connected_components(links, "src", "dst").select(F.col("vertex").alias("node_id"), F.col("component").alias("label")), "planar-labels")
        return labels.unionByName(self.seeds(alpha, beta).join(labels, "node_id", "left_anti").withColumn("label", F.col("node_id")))

    def core_search(self, alpha: int, beta: int) -> DataFrame:
        """(comp, vid, side, key) of every component of the core; comp is its least vid."""
        check_positive(alpha=alpha, beta=beta)
        rows = self.base.members.where((F.col("alpha") >= alpha) & (F.col("beta") >= beta) & takes_member(self.base.gamma_mode, alpha, beta, self.base.delta))
        rows = rows.join(self.reached(alpha, beta), "node_id").select("label", "vid")
        rows = materialise(rows.distinct() if self.base.gamma_mode == "threshold" else rows, "planar-answer")
        least = rows.groupBy("label").agg(F.min("vid").alias("comp"))
        return decode(rows.join(least, "label").select("comp", "vid")).select("comp", "vid", "side", "key")
