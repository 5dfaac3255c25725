"""Component of each frontier entry, and spanning forests."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from cohesion.functions.columns import node_name
from cohesion.operators.components import connected_components
from cohesion.operators.levels import LOCAL_EDGES, Adjacency, peel_levels, shared_graph, stable_order
from cohesion.session import materialise, once, simple_edges
from cohesion.sources.graphs import encode

#: Rows of a forest of one fixed parameter that a task labels in memory.
TASK_EDGES = 4_000_000
MAX_ROUNDS = 64


def threshold_labels(u: np.ndarray, v: np.ndarray, level: np.ndarray, thresholds: np.ndarray) -> Iterator[tuple[int, np.ndarray, np.ndarray]]:
    """(threshold, vertices, least vertex of each one's component) for falling thresholds.

    Edges join in bands of falling level; the labels of one band are the vertices of the next.
    """
    vertices, coded = np.unique(np.concatenate([u, v]), return_inverse=True)
    a, b = coded[: len(u)], coded[len(u) :]
    order = np.argsort(-level, kind="stable")
    a, b, level = a[order], b[order], level[order]
    label = np.arange(len(vertices))
    at = 0
    for threshold in sorted(set(thresholds.tolist()), reverse=True):
        stop = int(np.searchsorted(-level, -threshold, side="right"))
        x, y = label[a[at:stop]], label[b[at:stop]]
        at = stop
        while True:
            apart = x != y
            if not apart.any():
                break
            x, y = x[apart], y[apart]
            low, high = np.minimum(x, y), np.maximum(x, y)
            np.minimum.at(label, high, low)
            while True:  # pointer jumping
                further = label[label]
                if (further == label).all():
                    break
                label = further
            x, y = label[low], label[high]
        yield threshold, vertices, vertices[label]


def maximum_forest(edges: DataFrame) -> DataFrame:
    """Edges (a, b, level) of a spanning forest of largest total level, by rounds of best outgoing edges.

    Ties go to the largest ``tie`` (if there is such a column), then to the least (a, b).
    Ends may be of any orderable type.  Components double in size each round.
    """
    tie = F.col("tie") if "tie" in edges.columns else F.lit(0).alias("tie")
    current = materialise(edges.select("a", "b", "level", tie), "forest-edges")
    labels, chosen = None, None
    for _ in range(MAX_ROUNDS):
        if labels is None:
            open_edges = current.select("a", "b", "level", "tie", F.col("a").alias("ca"), F.col("b").alias("cb"))
        else:
            first = labels.select(F.col("vertex").alias("a"), F.col("component").alias("ca"))
            second = labels.select(F.col("vertex").alias("b"), F.col("component").alias("cb"))
            joined = current.join(first, "a", "left").join(second, "b", "left")
            open_edges = joined.select("a", "b", "level", "tie", F.coalesce("ca", "a").alias("ca"), F.coalesce("cb", "b").alias("cb"))
        open_edges = materialise(open_edges.where("ca != cb"), "open")
        if not open_edges.head(1):
            break
        ends = open_edges.select(F.explode(F.array("ca", "cb")).alias("c"), F.struct((-F.col("level")).alias("n"), (-F.col("tie")).alias("t"), "a", "b").alias("e"))
        best = ends.groupBy("c").agg(F.min("e").alias("e")).select("e.a", "e.b", (-F.col("e.n")).alias("level")).distinct()
        chosen = materialise(best if chosen is None else chosen.unionByName(best).distinct(), "chosen")
        labels = materialise(connected_components(chosen), "forest-labels")
        current = open_edges.select("a", "b", "level", "tie")
    return chosen if chosen is not None else current.select("a", "b", "level")


def fixed_edges(edges: DataFrame, levels: DataFrame, used: DataFrame) -> DataFrame:
    """(k, a, b, level) of the edges inside the cores of each used k; level is the least of the ends'."""
    _, coded = encode(edges)
    vid = F.when(F.col("side") == "U", F.col("key") * 2).otherwise(F.col("key") * 2 + 1)
    ends = levels.join(used, "k", "left_semi").select("k", vid.alias("vid"), "level")
    upper = coded.join(ends.select("k", F.col("vid").alias("u"), F.col("level").alias("lu")), "u")
    both = upper.join(ends.select("k", F.col("vid").alias("v"), F.col("level").alias("lv")), ["k", "v"])
    return both.select("k", F.col("u").alias("a"), F.col("v").alias("b"), F.least("lu", "lv").alias("level"))


def reduced(fixed: DataFrame) -> DataFrame:
    """Replace the edges of every k by a maximum forest: same components at every threshold."""
    place = lambda c: F.struct("k", F.col(c).alias("vid"))
    forest = maximum_forest(fixed.select(place("a").alias("a"), place("b").alias("b"), "level"))
    return forest.select(F.col("a.k").alias("k"), F.col("a.vid").alias("a"), F.col("b.vid").alias("b"), "level")


def labels_by_rounds(fixed: DataFrame, wanted: DataFrame) -> DataFrame:
    """(k, vid, level, comp) for the wanted (k, vid, level), all k at once, by falling levels.

    The labels of one level are the vertices of the next, so each edge is joined once, and
    no task holds the graph of a fixed parameter.
    """
    spark = fixed.sparkSession
    bands = sorted((r["level"] for r in fixed.select("level").union(wanted.select("level")).distinct().collect()), reverse=True)
    labels = spark.createDataFrame([], fixed.select("k", F.col("a").alias("vid"), F.col("a").alias("comp")).schema)
    out = spark.createDataFrame([], "k int, vid long, level int, comp long")
    asked = {r["level"] for r in wanted.select("level").distinct().collect()}
    for band in bands:
        new = fixed.where(F.col("level") == band)
        near = lambda c: labels.select("k", F.col("vid").alias(c), F.col("comp").alias(f"c{c}"))  # noqa: B023, E731
        moved = new.join(near("a"), ["k", "a"], "left").join(near("b"), ["k", "b"], "left")
        moved = materialise(moved.select("k", "a", "b", F.coalesce("ca", "a").alias("x"), F.coalesce("cb", "b").alias("y")), "band")
        joined = connected_components(moved.select(F.struct("k", F.col("x").alias("vid")).alias("x"), F.struct("k", F.col("y").alias("vid")).alias("y")), "x", "y")
        joined = joined.select(F.col("vertex.k").alias("k"), F.col("vertex.vid").alias("comp"), F.col("component.vid").alias("root"))
        fresh = moved.select("k", F.explode(F.array("a", "b")).alias("vid")).distinct().join(labels, ["k", "vid"], "left_anti").withColumn("comp", F.col("vid"))
        every = labels.unionByName(fresh.select("k", "vid", "comp"))
        labels = materialise(every.join(joined, ["k", "comp"], "left").select("k", "vid", F.coalesce("root", "comp").alias("comp")), "band-labels")
        if band in asked:
            out = out.unionByName(wanted.where(F.col("level") == band).join(labels, ["k", "vid"]).select("k", "vid", "level", "comp"))
    return out


def _label_task(part: pd.DataFrame, wanted: pd.DataFrame) -> pd.DataFrame:
    """Components of the wanted (vid, level) rows of one fixed parameter."""
    out = []
    if len(part) and len(wanted):
        by_level = dict(iter(wanted.groupby("level")["vid"]))
        labels = threshold_labels(part["a"].to_numpy(), part["b"].to_numpy(), part["level"].to_numpy(), wanted["level"].to_numpy())
        k = int(wanted["k"].iloc[0])
        for level, vertices, comp in labels:
            vids = by_level[level].to_numpy()
            out.append(pd.DataFrame({"k": np.int32(k), "vid": vids, "level": np.int32(level), "comp": comp[np.searchsorted(vertices, vids)]}))
    return pd.concat(out) if out else pd.DataFrame({"k": np.array([], "int32"), "vid": np.array([], "int64"), "level": np.array([], "int32"), "comp": np.array([], "int64")})


def _components_at(edges: DataFrame, levels: DataFrame, wanted: DataFrame, reduce: bool, task_edges: int) -> DataFrame:
    """(k, vid, level, comp) for the wanted (k, vid, level)."""
    if not reduce:
        return _components_in_arrays(edges, levels, wanted)
    fixed = materialise(reduced(fixed_edges(edges, levels, wanted.select("k").distinct())), "forests")
    largest = fixed.groupBy("k").agg(F.count("*").alias("n")).agg(F.max("n")).first()[0] or 0
    if largest > task_edges:
        return labels_by_rounds(fixed, wanted)
    return fixed.groupBy("k").cogroup(wanted.groupBy("k")).applyInPandas(_label_task, "k int, vid long, level int, comp long")


def _roots(label: np.ndarray, vertices: np.ndarray) -> np.ndarray:
    """Roots of the vertices in the forest of labels; the vertices are tied to them."""
    found = label[vertices]
    while True:
        further = label[found]
        if (further == found).all():
            label[vertices] = found
            return found
        found = further


def _unite(label: np.ndarray, a: np.ndarray, b: np.ndarray) -> None:
    """Tie the ends of edges to the least vertex of their components."""
    x, y = _roots(label, a), _roots(label, b)
    while True:
        apart = x != y
        if not apart.any():
            return
        x, y = x[apart], y[apart]
        low, high = np.minimum(x, y), np.maximum(x, y)
        np.minimum.at(label, high, low)
        while True:  # pointer jumping
            further = label[label[high]]
            if (further == label[high]).all():
                break
            label[high] = further
        x, y = label[low], label[high]


def _falling(level: np.ndarray) -> np.ndarray:
    """Stable order of levels, largest first."""
    return stable_order(int(level.max(initial=0)) - level)


def graph_labels(graph: Adjacency, level_u: np.ndarray, level_v: np.ndarray, thresholds: np.ndarray) -> Iterator[tuple[int, np.ndarray, np.ndarray]]:
    """As ``threshold_labels`` over the edges of a graph, the level of an edge being the least of its ends'."""
    wanted = sorted(set(thresholds.tolist()), reverse=True)
    everything = np.arange(len(graph.vids), dtype=np.int32)
    for threshold, label in _falling_labels(graph, level_u, level_v, wanted):
        yield threshold, graph.vids, graph.vids[_roots(label, everything)]


def _falling_labels(graph: Adjacency, level_u: np.ndarray, level_v: np.ndarray, thresholds: list[int]) -> Iterator[tuple[int, np.ndarray]]:
    """(threshold, forest of labels by place) for falling thresholds; edges join in bands of falling level."""
    level = np.minimum(np.repeat(level_u, np.diff(graph.start_u)), level_v[graph.near_u])
    inside = np.flatnonzero(level >= max(1, min(thresholds, default=1)))
    inside = inside[_falling(level[inside])]
    level = level[inside]
    a, b = np.repeat(graph.place_u, np.diff(graph.start_u))[inside], graph.place_v[graph.near_u[inside]]
    label, at = np.arange(len(graph.vids), dtype=np.int32), 0
    for threshold in thresholds:
        stop = int(np.searchsorted(-level, -threshold, side="right"))
        _unite(label, a[at:stop], b[at:stop])
        at = stop
        yield threshold, label


def forest_sizes(edges: DataFrame, levels: DataFrame, delta: int, turn: bool = False, arrays: bool | None = None) -> DataFrame:
    """(k, level, joins): edges of each level in a spanning forest of largest levels, for every fixed parameter up to delta.

    ``turn`` fixes the lower parameter, and only levels beyond delta count.
    """
    edges = simple_edges(edges)
    beyond = delta if turn else 0
    if arrays is None:
        arrays = once(edges, "count", edges.count) <= LOCAL_EDGES
    if not arrays:
        forest = reduced(fixed_edges(edges, levels.where(F.col("level") > beyond), levels.select("k").distinct()))
        return forest.groupBy("k", "level").agg(F.count("*").alias("joins"))
    shared, _ = shared_graph(edges)

    def run(parts: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in parts:
            for k in part.column(0).to_pylist():
                graph = shared.value.turned() if turn else shared.value
                own = peel_levels(graph, k, beyond + 1)
                found = np.unique(np.concatenate(own))
                found = found[found > beyond][::-1].astype(np.int32)
                everything = np.arange(len(graph.vids), dtype=np.int32)
                total = np.array([0, *(np.count_nonzero(label != everything) for _, label in _falling_labels(graph, *own, found.tolist()))])
                yield pa.RecordBatch.from_arrays([pa.array(np.full(len(found), k, np.int32)), pa.array(found), pa.array(np.diff(total))], ["k", "level", "joins"])

    return edges.sparkSession.range(1, delta + 1, 1, max(1, delta)).mapInArrow(run, "k int, level int, joins long")


def levels_by_place(graph: Adjacency, levels: tuple[np.ndarray, np.ndarray]) -> np.ndarray:
    out = np.zeros(len(graph.vids), np.int32)
    out[graph.place_u], out[graph.place_v] = levels
    return out


def entries_at(graph: Adjacency, ks: range, delta: int, turn: bool = False, homes: bool = True) -> Iterator[tuple[int, np.ndarray, np.ndarray, np.ndarray]]:
    """(k, place, level, place of the component) of the frontier entries at each fixed parameter of a range.

    Without ``homes`` components are not looked for, and each entry has its own place instead.

    An entry is a level that the vertex does not reach at k + 1.  ``turn`` fixes the lower
    parameter, and only levels beyond delta count, as the others lie at a fixed upper one.
    """
    if turn:
        graph = graph.turned()
    beyond = delta if turn else 0
    after = peel_levels(graph, ks.start, beyond + 1)
    for k in ks:
        levels, after = after, peel_levels(graph, k + 1, beyond + 1)
        own, next_own = levels_by_place(graph, levels), levels_by_place(graph, after)
        places = np.flatnonzero((own > next_own) & (own > beyond))
        places = places[_falling(own[places])].astype(np.int32)
        level, comp = own[places], np.empty(len(places), np.int32)
        if not homes:
            yield k, places, level, places
            continue
        for threshold, label in _falling_labels(graph, *levels, np.unique(level)[::-1].tolist()):
            some = slice(*np.searchsorted(-level, [-threshold, 1 - threshold]))
            comp[some] = _roots(label, places[some])
        yield k, places, level, comp


def array_frontier(edges: DataFrame) -> tuple[DataFrame, int]:
    """(vid, alpha, beta) of all frontier entries, and delta, as ``array_entries`` without components."""
    found, delta = array_entries(edges, homes=False)
    return found.select("vid", "alpha", "beta"), delta


def array_entries(edges: DataFrame, homes: bool = True) -> tuple[DataFrame, int]:
    """(vid, alpha, beta, comp, place, home, node) of all frontier entries with their components, and delta.

    A few fixed parameters a task over the graph as arrays.  place and home are vid and comp
    as dense numbers; node numbers the nodes of one fixed parameter.
    """
    spark = edges.sparkSession
    shared, delta = shared_graph(edges)
    length = max(1, delta // (2 * spark.sparkContext.defaultParallelism))  # neighbouring parameters share a peel
    runs = -(-delta // length)

    def run(parts: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in parts:
            for number in part.column(0).to_pylist():
                graph, turn, first = shared.value, number >= runs, number % runs * length + 1
                for k, place, level, home in entries_at(graph, range(first, min(first + length, delta + 1)), delta, turn, homes):
                    _, node = np.unique(level.astype(np.int64) * len(graph.vids) + home, return_inverse=True)
                    fixed = np.full(len(place), k, np.int32)
                    alpha, beta = (level, fixed) if turn else (fixed, level)
                    columns = (graph.vids[place], alpha, beta, graph.vids[home], place, home, node.astype(np.int32))
                    yield pa.RecordBatch.from_arrays([pa.array(c) for c in columns], ["vid", "alpha", "beta", "comp", "place", "home", "node"])

    numbers = spark.range(0, 2 * runs, 1, max(1, 2 * runs))
    return numbers.mapInArrow(run, "vid long, alpha int, beta int, comp long, place int, home int, node int"), delta


def _components_in_arrays(edges: DataFrame, levels: DataFrame, wanted: DataFrame) -> DataFrame:
    """(k, vid, level, comp) for the wanted (k, vid, level), one k in a task over the graph as arrays."""
    shared, _ = shared_graph(edges)
    vid = F.when(F.col("side") == "U", F.col("key") * 2).otherwise(F.col("key") * 2 + 1)

    def task(own: pd.DataFrame, wanted: pd.DataFrame) -> pd.DataFrame:
        out = [pd.DataFrame({"k": np.array([], "int32"), "vid": np.array([], "int64"), "level": np.array([], "int32"), "comp": np.array([], "int64")})]
        if len(own) and len(wanted):
            graph = shared.value
            sides = []
            for bit, keys in ((0, graph.keys_u), (1, graph.keys_v)):
                mine = own[own["vid"] % 2 == bit]
                sides.append(np.zeros(len(keys), np.int32))
                sides[-1][np.searchsorted(keys, mine["vid"].to_numpy() // 2)] = mine["level"].to_numpy()
            by_level = dict(iter(wanted.groupby("level")["vid"]))
            for level, vertices, comp in graph_labels(graph, *sides, wanted["level"].to_numpy()):
                vids = by_level[level].to_numpy()
                out.append(pd.DataFrame({"k": np.int32(wanted["k"].iloc[0]), "vid": vids, "level": np.int32(level), "comp": comp[np.searchsorted(vertices, vids)]}))
        return pd.concat(out)

    own = levels.select("k", vid.alias("vid"), "level")
    return own.groupBy("k").cogroup(wanted.groupBy("k")).applyInPandas(task, "k int, vid long, level int, comp long")


def assign_nodes(edges: DataFrame, pairs: DataFrame, by_alpha: DataFrame, by_beta: DataFrame, delta: int, reduce: bool | None = None, task_edges: int = TASK_EDGES) -> DataFrame:
    """(vid, alpha, beta, pos, comp, node_id): frontier entries with the component they stand for.

    comp is the least vid of the whole component.  Entries up to delta are labelled in the
    graph of their alpha, the others in that of their beta.  Graphs of at most
    ``LOCAL_EDGES`` go to tasks as arrays.  Of larger ones each fixed parameter is reduced to
    a maximum spanning forest first; one whose forest is too large for a task is labelled
    by rounds.
    """
    edges = simple_edges(edges)
    if reduce is None:
        reduce = once(edges, "count", edges.count) > LOCAL_EDGES
    low = pairs.where(F.col("alpha") <= delta).select(F.col("alpha").alias("k"), "vid", F.col("beta").alias("level"))
    high = pairs.where(F.col("alpha") > delta).select(F.col("beta").alias("k"), "vid", F.col("alpha").alias("level"))
    first = _components_at(edges, by_alpha, low, reduce, task_edges).select("vid", F.col("k").alias("alpha"), F.col("level").alias("beta"), "comp")
    second = _components_at(edges, by_beta, high, reduce, task_edges).select("vid", F.col("level").alias("alpha"), F.col("k").alias("beta"), "comp")
    found = pairs.join(first.unionByName(second), ["vid", "alpha", "beta"])
    return found.withColumn("node_id", node_name(F.col("alpha"), F.col("beta"), F.col("comp")))
