"""The summary index: nodes, links and locator as tables."""

from __future__ import annotations

import json
from collections import defaultdict, deque
from collections.abc import Callable
from dataclasses import dataclass, field
from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from cohesion.functions.columns import node_name, takes_member
from cohesion.operators.components import connected_components
from cohesion.operators.frontier import frontier, gammas, groups, with_neighbours
from cohesion.operators.levels import LOCAL_EDGES, PEEL_EDGES, core_levels
from cohesion.operators.links import array_links, candidate_links, prune
from cohesion.operators.nodes import array_entries, array_frontier, assign_nodes
from cohesion.session import materialise, once, simple_edges
from cohesion.sources.graphs import check_positive, decode

#: Links a driver walks over; beyond that searches label frames.
DRIVER_LINKS = 100_000
#: Distinct parameter pairs of a batch that travel to every task at once.
BATCH_PAIRS = 1000
ANSWER = "vid long, side string, key long"


@dataclass
class CohesionIndex:
    """Tables of an index.  members has the node contents; locator the same rows by vertex, if they are stored so.

    links and levels are made at their first use: membership and sizes need neither.
    """

    members: DataFrame
    links_from: DataFrame | Callable[[], DataFrame]
    delta: int
    gamma_mode: str
    edges: DataFrame
    levels_from: Callable[[], tuple[DataFrame, DataFrame]] | None = None
    locator: DataFrame | None = None
    _adjacency: list | None = field(default=None, repr=False)

    def entries(self, q: int) -> DataFrame:
        """Entries of one vertex, from the table in which they lie together."""
        return (self.members if self.locator is None else self.locator).where(F.col("vid") == q)

    @property
    def links(self) -> DataFrame:
        if not isinstance(self.links_from, DataFrame):
            self.links_from = self.links_from()
        return self.links_from

    @property
    def levels(self) -> tuple[DataFrame, DataFrame] | None:
        return self.levels_from and self.levels_from()

    @property
    def spark(self) -> SparkSession:
        return self.members.sparkSession

    def nodes(self) -> DataFrame:
        """(node_id, alpha, beta, comp, n_members)."""
        return self.members.groupBy("node_id", "alpha", "beta", "comp").agg(F.count("*").alias("n_members"))

    def groups(self) -> DataFrame:
        return groups(self.members)

    # -- search -----------------------------------------------------------------

    def _seed(self, q: int, alpha: int, beta: int) -> str | None:
        """A node of q inside the query region: any will do, as the component is connected."""
        row = self.entries(q).where((F.col("alpha") >= alpha) & (F.col("beta") >= beta)).select("node_id").head(1)
        return row[0]["node_id"] if row else None

    def _kept_links(self) -> DataFrame:
        return self.links.where("kept")

    def adjacency(self) -> list | None:
        """Kept links on the driver, once per index, if there are at most DRIVER_LINKS."""
        if self._adjacency is None:
            kept = self._kept_links().select("src", "dst", "mq_alpha", "mq_beta").limit(DRIVER_LINKS + 1)
            rows = [tuple(r) for r in kept.collect()]
            if len(rows) > DRIVER_LINKS:
                return None
            self._adjacency = rows
        return self._adjacency

    def reach(self, start: str, alpha: int, beta: int) -> list[str] | DataFrame:
        """Nodes connected to ``start`` inside the region; a list if the links are few, else a frame."""
        rows = self.adjacency()
        if rows is not None:
            near = defaultdict(list)
            for src, dst, a, b in rows:
                if a >= alpha and b >= beta:
                    near[src].append(dst)
                    near[dst].append(src)
            seen, queue = {start}, deque([start])
            while queue:
                for other in near[queue.popleft()]:
                    if other not in seen:
                        seen.add(other)
                        queue.append(other)
            return sorted(seen)
        part = self._kept_links().where((F.col("mq_alpha") >= alpha) & (F.col("mq_beta") >= beta))
        labels = materialise(connected_components(part, "src", "dst"), "reach")
        home = labels.where(F.col("vertex") == start).select("component")
        alone = self.spark.createDataFrame([(start,)], "node_id string")
        return labels.join(home, "component", "left_semi").select(F.col("vertex").alias("node_id")).unionByName(alone).distinct()

    def fetch(self, nodes: list[str] | DataFrame, alpha: int, beta: int) -> DataFrame:
        """Member rows that the search takes from the given nodes."""
        rows = self.members.where((F.col("alpha") >= alpha) & (F.col("beta") >= beta) & takes_member(self.gamma_mode, alpha, beta, self.delta))
        if isinstance(nodes, list):
            nodes = self.spark.createDataFrame([(n,) for n in nodes], "node_id string")
        return rows.join(nodes, "node_id", "left_semi").select("vid")

    def community(self, q: int, alpha: int, beta: int) -> DataFrame:
        """(vid, side, key) of the component of the (alpha, beta)-core that holds q; empty if none does."""
        check_positive(alpha=alpha, beta=beta)
        start = self._seed(q, alpha, beta)
        if start is None:
            return self.spark.createDataFrame([], ANSWER)
        found = self.fetch(self.reach(start, alpha, beta), alpha, beta)
        return decode(found.distinct() if self.gamma_mode == "threshold" else found)

    def access(self, q: int, alpha: int, beta: int) -> dict[str, int]:
        """What a search touches: nodes, groups, links, fetched rows and distinct rows."""
        start = self._seed(q, alpha, beta)
        if start is None:
            return dict.fromkeys(("nodes", "groups", "links", "fetched", "answer"), 0)
        nodes = self.reach(start, alpha, beta)
        named = self.spark.createDataFrame([(n,) for n in nodes], "node_id string") if isinstance(nodes, list) else nodes
        taken = self.members.where((F.col("alpha") >= alpha) & (F.col("beta") >= beta) & takes_member(self.gamma_mode, alpha, beta, self.delta)).join(named, "node_id", "left_semi")
        row = taken.agg(F.count("*").alias("fetched"), F.countDistinct("vid").alias("answer"), F.countDistinct("node_id", "gamma", "bar").alias("groups")).first()
        links = self._kept_links().where((F.col("mq_alpha") >= alpha) & (F.col("mq_beta") >= beta)).join(named.withColumnRenamed("node_id", "src"), "src", "left_semi").count()
        return {"nodes": named.count(), "groups": row["groups"], "links": links, "fetched": row["fetched"], "answer": row["answer"]}

    def communities(self, queries: DataFrame) -> DataFrame:
        """Answers (qid, vid) for queries (qid, q, alpha, beta), in one plan.

        One labelling of the region for each distinct parameter pair; queries find their
        component through the locator, and answers are shared by queries of a component.
        """
        pairs = queries.select(F.col("alpha").alias("qa"), F.col("beta").alias("qb")).distinct()
        n = pairs.count()
        if n > BATCH_PAIRS:  # the pairs of a plan are broadcast, so many of them are taken in parts
            parts = -(-n // BATCH_PAIRS) * 2
            part = F.pmod(F.xxhash64("alpha", "beta"), F.lit(parts))
            answers = [self.communities(queries.where(part == i)) for i in range(parts)]
            return reduce(DataFrame.unionByName, answers)
        region, labels = self._region(pairs)
        located = queries.join(region.select("qa", "qb", "vid", "label"), (F.col("qa") == F.col("alpha")) & (F.col("qb") == F.col("beta")) & (F.col("vid") == F.col("q"))).select("qid", "qa", "qb", "label").distinct()
        taken = self._taken(region).select("qa", "qb", "label", "vid").distinct()
        return located.join(taken, ["qa", "qb", "label"]).select("qid", "vid")

    def _region(self, pairs: DataFrame) -> tuple[DataFrame, DataFrame]:
        """Member rows inside the region of each pair (qa, qb), with the least node of their component."""
        name = lambda c: F.concat_ws("#", "qa", "qb", c)
        labels = self._walked(pairs)
        if labels is None:
            labels = self._labelled(pairs, name)
        rows = self.members.join(F.broadcast(pairs), (F.col("alpha") >= F.col("qa")) & (F.col("beta") >= F.col("qb")))
        rows = rows.withColumn("place", name("node_id")).join(labels, F.col("place") == F.col("vertex"), "left").withColumn("label", F.coalesce("component", "place"))
        return rows.drop("place", "vertex", "component"), labels

    def _walked(self, pairs: DataFrame) -> DataFrame | None:
        """The labels of ``_labelled`` by walks on the driver, if its links times the pairs are at most DRIVER_LINKS."""
        rows, asked = self.adjacency(), [tuple(r) for r in pairs.select("qa", "qb").limit(DRIVER_LINKS + 1).collect()]
        if rows is None or len(rows) * len(asked) > DRIVER_LINKS:
            return None
        out = []
        for alpha, beta in asked:
            root: dict[str, str] = {}
            for src, dst, a, b in rows:
                if a >= alpha and b >= beta:
                    ends = []
                    for end in (src, dst):
                        while (up := root.setdefault(end, end)) != end:
                            root[end] = end = root[up]
                        ends.append(end)
                    root[max(ends)] = min(ends)
            for node in sorted(root):
                end = node
                while root[end] != end:
                    end = root[end]
                root[node] = end
                out.append((f"{alpha}#{beta}#{node}", f"{alpha}#{beta}#{end}"))
        return self.spark.createDataFrame(out, "vertex string, component string")

    def _labelled(self, pairs: DataFrame, name) -> DataFrame:
        """(vertex, component) of the nodes with links inside the region of each pair."""
        inside = self._kept_links().join(F.broadcast(pairs), (F.col("mq_alpha") >= F.col("qa")) & (F.col("mq_beta") >= F.col("qb")))
        return materialise(connected_components(inside.select(name("src").alias("src"), name("dst").alias("dst")), "src", "dst"), "region-labels")

    def _taken(self, region: DataFrame) -> DataFrame:
        return region.where(takes_member(self.gamma_mode, F.col("qa"), F.col("qb"), self.delta))

    def core_search(self, alpha: int, beta: int) -> DataFrame:
        """(comp, vid, side, key) of every component of the core; comp is its least vid."""
        check_positive(alpha=alpha, beta=beta)
        pairs = self.spark.createDataFrame([(alpha, beta)], "qa int, qb int")
        region, _ = self._region(pairs)
        rows = self._taken(region).select("label", "vid").distinct()
        least = rows.groupBy("label").agg(F.min("vid").alias("comp"))
        return decode(rows.join(least, "label").select("comp", "vid")).select("comp", "vid", "side", "key")

    def core(self, alpha: int, beta: int) -> DataFrame:
        """vid of every vertex of the core, by the gamma test alone."""
        check_positive(alpha=alpha, beta=beta)
        rows = self.members.where((F.col("alpha") >= alpha) & (F.col("beta") >= beta) & takes_member(self.gamma_mode, alpha, beta, self.delta)).select("vid")
        return rows.distinct() if self.gamma_mode == "threshold" else rows

    def contains(self, q: int, alpha: int, beta: int) -> bool:
        return self._seed(q, alpha, beta) is not None

    def profile(self, q: int) -> DataFrame:
        """(alpha, beta, gamma, bar) of the entries of q."""
        return self.entries(q).select("alpha", "beta", "gamma", "bar")

    # -- figures and storage ------------------------------------------------------

    def stats(self) -> DataFrame:
        """One row: vertices, entries, nodes, groups, links, kept links, delta."""
        nodes = self.members.agg(
            F.countDistinct("vid").alias("vertices"), F.count("*").alias("entries"), F.countDistinct("node_id").alias("nodes"), F.countDistinct("node_id", "gamma", "bar").alias("groups")
        )
        links = self.links.agg(F.count("*").alias("links"), F.count_if("kept").alias("kept_links"))
        return nodes.join(F.broadcast(links)).withColumn("delta", F.lit(self.delta).cast("long"))

    def save(self, path: str) -> None:
        """Members clustered by (alpha, node, gamma), a locator by vertex, links by query pair, and the edges."""
        self.members.repartitionByRange("alpha", "node_id").sortWithinPartitions("alpha", "node_id", "gamma").write.mode("overwrite").parquet(f"{path}/members")
        self.members.repartitionByRange("vid").sortWithinPartitions("vid", "alpha").write.mode("overwrite").parquet(f"{path}/locator")
        self.links.repartitionByRange("mq_alpha", "mq_beta").sortWithinPartitions("mq_alpha", "mq_beta").write.mode("overwrite").parquet(f"{path}/links")
        self.edges.write.mode("overwrite").parquet(f"{path}/edges")
        meta = json.dumps({"delta": self.delta, "gamma_mode": self.gamma_mode})
        self.spark.createDataFrame([(meta,)], "value string").coalesce(1).write.mode("overwrite").text(f"{path}/meta")

    @staticmethod
    def load(spark: SparkSession, path: str) -> "CohesionIndex":
        meta = json.loads(spark.read.text(f"{path}/meta").first()["value"])
        tables = [spark.read.parquet(f"{path}/{name}") for name in ("members", "links", "edges", "locator")]
        return CohesionIndex(tables[0], tables[1], meta["delta"], meta["gamma_mode"], tables[2], locator=tables[3])


def shared_entries(edges: DataFrame) -> tuple[DataFrame, int]:
    """The table of ``array_entries`` and delta, once for the indexes of one written edge set."""

    def make() -> tuple[DataFrame, int]:
        found, delta = array_entries(edges)
        return materialise(found, "entries"), delta

    return once(edges, "entries", make)


def membership(edges: DataFrame, gamma_mode: str = "bridged") -> tuple[DataFrame, int]:
    """(entries (vid, alpha, beta, pos, gamma, bar), delta): what the gamma test of an index reads, without components.

    An index of the edges that is there already serves; larger edge sets build one.
    """
    edges = simple_edges(edges)
    if ("placed", "local") in edges.__dict__.get("_derived", {}) or once(edges, "count", edges.count) > PEEL_EDGES:
        index = build_index(edges, gamma_mode)
        return index.members, index.delta

    def make() -> tuple[DataFrame, int]:
        found, delta = array_frontier(edges)
        return materialise(with_neighbours(found, delta), "membership"), delta

    rows, delta = once(edges, "membership", make)
    return gammas(rows, gamma_mode, delta), delta


def build_index(edges: DataFrame, gamma_mode: str = "bridged", prune_mode: str = "per_level", method: str = "auto") -> CohesionIndex:
    """Index of a bipartite edge set (u, v): frontier, components, gamma, and at their first use levels and pruned links.

    Edge sets of at most ``LOCAL_EDGES`` go through arrays, larger ones through tables of levels.
    """
    edges = simple_edges(edges)
    if method == "auto":
        method = "local" if once(edges, "count", edges.count) <= LOCAL_EDGES else "fixpoint"

    # Nodes and links do not depend on gamma, and gamma is read off the neighbours of an entry: indexes of one written edge set share all of them.
    def place() -> tuple[DataFrame, DataFrame | None, int]:
        if method == "local":
            entries, delta = shared_entries(edges)
            placed = entries
        else:
            by_alpha, by_beta, delta = core_levels(edges, method)
            pairs = materialise(frontier(by_alpha, by_beta, delta), "frontier")
            placed, entries = materialise(assign_nodes(edges, pairs, by_alpha, by_beta, delta), "placed"), None
        placed = materialise(with_neighbours(placed.select("vid", "alpha", "beta", "comp"), delta), "members")
        return placed.withColumn("node_id", node_name(F.col("alpha"), F.col("beta"), F.col("comp"))), entries, delta

    placed, entries, delta = once(edges, ("placed", method), place)

    def links() -> DataFrame:
        found = once(edges, ("links", method), lambda: materialise(candidate_links(edges, placed) if entries is None else array_links(edges, entries), "links"))
        return once(edges, ("kept", method, prune_mode), lambda: materialise(prune(found, prune_mode), "links"))

    return CohesionIndex(gammas(placed, gamma_mode, delta), links, delta, gamma_mode, edges, lambda: core_levels(edges, method)[:2])
