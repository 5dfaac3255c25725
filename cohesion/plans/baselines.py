"""Comparison indexes.  All answer the same queries; they differ in what they store and fetch.

Each has ``community(q, alpha, beta)`` -> (vid, side, key), ``core_search`` -> (comp,
vid, side, key), ``stored()`` (vertex entries) and ``fetched(q, alpha, beta)``.
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import cached_property

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from cohesion.operators.frontier import frontier
from cohesion.operators.levels import LOCAL_EDGES, core_levels, peel_levels, shared_graph
from cohesion.operators.nodes import TASK_EDGES, _falling, fixed_edges, graph_labels, levels_by_place, reduced, threshold_labels
from cohesion.operators.peel import component_labels
from cohesion.session import materialise, once, simple_edges
from cohesion.sources.graphs import check_positive, decode


def _vid():
    return F.when(F.col("side") == "U", F.col("key") * 2).otherwise(F.col("key") * 2 + 1)


class _Searcher:
    def components(self, alpha: int, beta: int) -> DataFrame:
        raise NotImplementedError

    def core_search(self, alpha: int, beta: int) -> DataFrame:
        check_positive(alpha=alpha, beta=beta)
        return decode(self.components(alpha, beta)).select("comp", "vid", "side", "key")

    def community(self, q: int, alpha: int, beta: int) -> DataFrame:
        check_positive(alpha=alpha, beta=beta)
        labels = materialise(self.components(alpha, beta), "baseline-labels")
        return decode(labels.join(labels.where(F.col("vid") == q).select("comp"), "comp", "left_semi").select("vid"))


def _fits(edges: DataFrame) -> bool:
    """Whether a simple edge set goes to tasks as arrays."""
    return once(edges, "count", edges.count) <= LOCAL_EDGES


def _array_lists(edges: DataFrame) -> tuple[DataFrame, int]:
    """(dim, k, vid, level) in falling level order, one fixed parameter a task over the graph as arrays, and delta."""
    shared, delta = shared_graph(edges)

    def run(parts: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in parts:
            for number in part.column(0).to_pylist():
                dim, k = ("beta" if number >= delta else "alpha"), number % delta + 1
                graph = shared.value.turned() if dim == "beta" else shared.value
                own = levels_by_place(graph, peel_levels(graph, k))
                places = np.flatnonzero(own)
                places = places[_falling(own[places])]
                columns = [pa.repeat(dim, len(places)), pa.array(np.full(len(places), k, np.int32)), pa.array(graph.vids[places]), pa.array(own[places])]
                yield pa.RecordBatch.from_arrays(columns, ["dim", "k", "vid", "level"])

    return edges.sparkSession.range(0, 2 * delta, 1, max(1, 2 * delta)).mapInArrow(run, "dim string, k int, vid long, level int"), delta


class LevelListIndex(_Searcher):
    """For each fixed parameter up to delta the vertices in falling level order.

    A search takes the prefix of one list, which is the core, and walks its edges.
    """

    def __init__(self, edges: DataFrame, arrays: bool = True):
        self.edges = simple_edges(edges)
        if arrays and _fits(self.edges):  # tasks write whole lists in order
            lists, self.delta = _array_lists(self.edges)
            self.lists = materialise(lists, "level-lists")
            return
        by_alpha, by_beta, self.delta = core_levels(self.edges)
        rows = by_alpha.select(F.lit("alpha").alias("dim"), "k", _vid().alias("vid"), "level").unionByName(by_beta.select(F.lit("beta").alias("dim"), "k", _vid().alias("vid"), "level"))
        self.lists = materialise(rows.repartitionByRange("dim", "k").sortWithinPartitions("dim", "k", F.col("level").desc()), "level-lists")

    def core(self, alpha: int, beta: int) -> DataFrame:
        dim, k, level = ("alpha", alpha, beta) if alpha <= self.delta else ("beta", beta, alpha)
        return self.lists.where((F.col("dim") == dim) & (F.col("k") == k) & (F.col("level") >= level)).select("vid")

    def core_edges(self, alpha: int, beta: int) -> DataFrame:
        core = decode(materialise(self.core(alpha, beta), "core"))
        upper, lower = (core.where(F.col("side") == s).select(F.col("key").alias(c)) for s, c in (("U", "u"), ("V", "v")))
        return self.edges.join(upper, "u", "left_semi").join(lower, "v", "left_semi").select("u", "v")

    def components(self, alpha: int, beta: int) -> DataFrame:
        return component_labels(self.core_edges(alpha, beta))

    def stored(self) -> int:
        return self.lists.count()

    def fetched(self, q: int, alpha: int, beta: int) -> int:
        """Rows of the list prefix and edge ends inside the answer."""
        answer = self.community(q, alpha, beta).select(F.col("vid"))
        return self.core(alpha, beta).count() + _inner_edges(self.edges, answer)


def _inner_edges(edges: DataFrame, answer: DataFrame) -> int:
    named = decode(answer)
    upper, lower = (named.where(F.col("side") == s).select(F.col("key").alias(c)) for s, c in (("U", "u"), ("V", "v")))
    return edges.join(upper, "u", "left_semi").join(lower, "v", "left_semi").count()


_TREE = "k int, vid long, level int, comp long, pre int, post int, up_level int"


def _tree_task(part: pd.DataFrame, wanted: pd.DataFrame) -> pd.DataFrame:
    """The tree of components of one fixed parameter: each vertex with the node of its own level.

    A node is a component at a level that some vertex has as its own; its parent is the
    component of the next lower such level around it.  pre numbers nodes parents first, post
    is the last number below a node.
    """
    if not len(part) or not len(wanted):
        return pd.DataFrame({c.split()[0]: pd.Series(dtype="int64") for c in _TREE.split(", ")})
    return _tree(threshold_labels(part["a"].to_numpy(), part["b"].to_numpy(), part["level"].to_numpy(), wanted["level"].to_numpy()), wanted)


def _tree(labels: Iterator[tuple[int, np.ndarray, np.ndarray]], wanted: pd.DataFrame) -> pd.DataFrame:
    by_level = dict(iter(wanted.groupby("level")["vid"]))
    nodes, children, owners, tops = [], [], [], {}
    for level, vertices, comp in labels:
        vids = by_level[level].to_numpy()
        own = comp[np.searchsorted(vertices, vids)]
        merged: dict[int, list[int]] = {}
        for least, held in tops.items():
            merged.setdefault(int(comp[np.searchsorted(vertices, least)]), []).extend(held)
        first = len(nodes)
        found, number = np.unique(own, return_inverse=True)
        for c in found.tolist():
            children.append(merged.get(c, []))
            merged[c] = [len(nodes)]
            nodes.append((level, c))
        owners.append((vids, first + number))
        tops = merged
    pre, post, up = np.zeros(len(nodes), int), np.zeros(len(nodes), int), np.zeros(len(nodes), int)
    stack, at = [(n, 0) for held in tops.values() for n in held], 0
    while stack:
        node, over = stack.pop()
        if node < 0:
            post[~node] = at - 1
            continue
        pre[node], up[node], at = at, over, at + 1
        stack.append((~node, 0))
        stack += [(n, nodes[node][0]) for n in children[node]]
    vids, of = (np.concatenate([o[i] for o in owners]) for i in (0, 1))
    level, comp = np.array(nodes, dtype=np.int64).T
    return pd.DataFrame({"k": int(wanted["k"].iloc[0]), "vid": vids, "level": level[of], "comp": comp[of], "pre": pre[of], "post": post[of], "up_level": up[of]})


def _array_trees(edges: DataFrame, delta: int) -> DataFrame:
    """The trees of both sides, one fixed parameter a task over the graph as arrays."""
    shared, _ = shared_graph(edges)

    def run(parts: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for part in parts:
            for number in part["id"].tolist():
                dim, k = ("beta" if number >= delta else "alpha"), number % delta + 1
                graph = shared.value.turned() if dim == "beta" else shared.value
                levels = peel_levels(graph, k)
                own = levels_by_place(graph, levels)
                wanted = pd.DataFrame({"k": k, "vid": graph.vids[own > 0], "level": own[own > 0]})
                yield _tree(graph_labels(graph, *levels, wanted["level"].to_numpy()), wanted).assign(dim=dim).sort_values("pre", kind="stable")

    return edges.sparkSession.range(0, 2 * delta, 1, max(1, 2 * delta)).mapInPandas(run, f"{_TREE}, dim string")


class LevelTreeIndex(_Searcher):
    """For each fixed parameter up to delta a tree of components by falling level.

    members has each vertex once a tree, at the component of its own level.  nodes has the
    components with their interval of pre-order numbers and the level of their parent (0: none).
    A search climbs from the vertex's node to the last ancestor above the threshold, and the
    answer is one interval of members.
    """

    def __init__(self, edges: DataFrame, task_edges: int = TASK_EDGES):
        self.edges = simple_edges(edges)
        if task_edges == TASK_EDGES and _fits(self.edges):  # tasks write whole trees in order
            _, self.delta = shared_graph(self.edges)
            self.members = materialise(_array_trees(self.edges, self.delta), "level-trees")
            return
        by_alpha, by_beta, self.delta = core_levels(self.edges)
        reduce, tables = self.edges.count() > task_edges, []
        for dim, levels in (("alpha", by_alpha), ("beta", by_beta)):
            own = levels.select("k", _vid().alias("vid"), "level")
            fixed = materialise(fixed_edges(self.edges, levels, levels.select("k").distinct()), "tree-edges")
            fixed = reduced(fixed) if reduce else fixed
            own = materialise(own, "tree-levels")
            tables.append(fixed.groupBy("k").cogroup(own.groupBy("k")).applyInPandas(_tree_task, _TREE).withColumn("dim", F.lit(dim)))
        rows = tables[0].unionByName(tables[1])
        self.members = materialise(rows.repartitionByRange("dim", "k", "pre").sortWithinPartitions("dim", "k", "pre"), "level-trees")

    @cached_property
    def nodes(self) -> DataFrame:
        """The nodes, at their first use."""
        return materialise(self.members.select("dim", "k", "pre", "post", "level", "comp", "up_level").distinct(), "tree-nodes")

    def _tree(self, rows: DataFrame, alpha: int, beta: int) -> tuple[DataFrame, int]:
        """Rows of the tree that a query reads, and its threshold."""
        dim, k, least = ("alpha", alpha, beta) if alpha <= self.delta else ("beta", beta, alpha)
        return rows.where((F.col("dim") == dim) & (F.col("k") == k) & (F.col("level") >= least)), least

    def components(self, alpha: int, beta: int) -> DataFrame:
        nodes, least = self._tree(self.nodes, alpha, beta)
        tops = nodes.where(F.col("up_level") < least).select("comp", F.explode(F.sequence("pre", "post")).alias("pre"))
        return self._tree(self.members, alpha, beta)[0].select("vid", "pre").join(tops, "pre").select("vid", "comp")

    def _subtree(self, q: int, alpha: int, beta: int) -> tuple[DataFrame, int] | None:
        """(members of the component of q, how many nodes of the way up were read)."""
        members, least = self._tree(self.members, alpha, beta)
        row = members.where(F.col("vid") == q).select("pre").head(1)
        if not row:
            return None
        way = self._tree(self.nodes, alpha, beta)[0].where((F.col("pre") <= row[0]["pre"]) & (F.col("post") >= row[0]["pre"]))
        path = way.select("pre", "post", "up_level").collect()
        top = next(r for r in path if r["up_level"] < least)
        return members.where(F.col("pre").between(top["pre"], top["post"])), len(path)

    def community(self, q: int, alpha: int, beta: int) -> DataFrame:
        check_positive(alpha=alpha, beta=beta)
        found = self._subtree(q, alpha, beta)
        return decode((found[0] if found else self.members.limit(0)).select("vid"))

    def stored(self) -> int:
        return self.members.count()

    def fetched(self, q: int, alpha: int, beta: int) -> int:
        """Members of the interval and nodes of the way up to its top."""
        found = self._subtree(q, alpha, beta)
        return found[0].count() + found[1] if found else 0


class FrontierIndex(_Searcher):
    """Each vertex's frontier as an array; a search walks the graph and tests membership."""

    def __init__(self, edges: DataFrame):
        self.edges = simple_edges(edges)
        if _fits(self.edges):
            from cohesion.plans.index import shared_entries

            pairs, self.delta = shared_entries(self.edges)
        else:
            by_alpha, by_beta, self.delta = core_levels(self.edges)
            pairs = frontier(by_alpha, by_beta, self.delta)
        rows = pairs.groupBy("vid").agg(F.array_sort(F.collect_list(F.struct("alpha", "beta"))).alias("pairs"))
        self.pairs = materialise(rows, "frontiers")

    def core(self, alpha: int, beta: int) -> DataFrame:
        return self.pairs.where(F.exists("pairs", lambda p: (p["alpha"] >= alpha) & (p["beta"] >= beta))).select("vid")

    def components(self, alpha: int, beta: int) -> DataFrame:
        core = decode(materialise(self.core(alpha, beta), "core"))
        upper, lower = (core.where(F.col("side") == s).select(F.col("key").alias(c)) for s, c in (("U", "u"), ("V", "v")))
        return component_labels(self.edges.join(upper, "u", "left_semi").join(lower, "v", "left_semi"))

    def stored(self) -> int:
        return self.pairs.agg(F.sum(F.size("pairs"))).first()[0] or 0

    def fetched(self, q: int, alpha: int, beta: int) -> int:
        answer = self.community(q, alpha, beta).select("vid")
        return answer.count() + _inner_edges(self.edges, answer)


class NestedTreeIndex(_Searcher):
    """A vertex once for each maximal component, without gamma; a search unites all nodes of the region, with repeats.

    The nodes hang together by the unpruned links of the summary, which hold the nesting of
    components in both parameters; no separate tree is stored.
    """

    def __init__(self, edges: DataFrame):
        from cohesion.plans.index import build_index

        self.index = build_index(edges, "alpha", "none")

    def components(self, alpha: int, beta: int) -> DataFrame:
        pairs = self.index.spark.createDataFrame([(alpha, beta)], "qa int, qb int")
        region, _ = self.index._region(pairs)
        rows = materialise(region.select("label", "vid").distinct(), "nested")
        return rows.join(rows.groupBy("label").agg(F.min("vid").alias("comp")), "label").select("vid", "comp")

    def stored(self) -> int:
        return self.index.members.count()

    def fetched(self, q: int, alpha: int, beta: int) -> int:
        """Member rows of all nodes of the component, repeats included."""
        answer = self.community(q, alpha, beta).select("vid")
        return self.index.members.where((F.col("alpha") >= alpha) & (F.col("beta") >= beta)).join(answer, "vid", "left_semi").count()
