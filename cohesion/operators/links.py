"""Links between nodes of the summary graph, and their pruning."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from cohesion.functions.columns import node_name
from cohesion.operators.components import connected_components
from cohesion.operators import levels
from cohesion.operators.array_files import PART_ROWS, ArrayFiles, Shared, gathered
from cohesion.operators.levels import Adjacency, shared_graph, stable_order
from cohesion.operators.nodes import maximum_forest
from cohesion.session import materialise
from cohesion.sources.graphs import encode

#: Links up to which one task prunes in memory.
TASK_LINKS = 1_000_000
#: Edges of a task that looks for links, and those of them that are compared at once.
TASK_PAIRS = 400_000
EDGE_BATCH = 100_000
LINK_SCHEMA = "src string, dst string, mq_alpha int, mq_beta int, kind string, relation string, kept boolean"


def _tagged(pairs: DataFrame, kind: str) -> DataFrame:
    """Pairs of nodes (n, m as structs) as links with their max query pair and relation."""
    swap = F.col("n.node_id") > F.col("m.node_id")
    first, second = F.when(swap, F.col("m")).otherwise(F.col("n")), F.when(swap, F.col("n")).otherwise(F.col("m"))
    named = pairs.where("n.node_id != m.node_id").select(first.alias("n"), second.alias("m"))
    nested = ((F.col("n.alpha") >= F.col("m.alpha")) & (F.col("n.beta") >= F.col("m.beta"))) | ((F.col("n.alpha") <= F.col("m.alpha")) & (F.col("n.beta") <= F.col("m.beta")))
    return named.select(
        F.col("n.node_id").alias("src"), F.col("m.node_id").alias("dst"), F.least("n.alpha", "m.alpha").alias("mq_alpha"), F.least("n.beta", "m.beta").alias("mq_beta"),
        F.lit(kind).alias("kind"), F.when(nested, "direct").otherwise("co").alias("relation"),
    ).distinct()


def _node(alias: str = "n"):
    return F.struct("node_id", "alpha", "beta").alias(alias)


def links_same_vertex(members: DataFrame) -> DataFrame:
    """Links between the nodes of consecutive frontier entries of a vertex."""
    following = Window.partitionBy("vid").orderBy("alpha")
    return _tagged(members.select(_node(), F.lead(F.struct("node_id", "alpha", "beta")).over(following).alias("m")).where("m IS NOT NULL"), "same_vertex")


_ENTRY = ("alpha", "beta", "comp")
_STEP = [f"{end}_{c}" for end in "nm" for c in _ENTRY]
_STEP_SCHEMA = ", ".join(f"{c} {t}" for c, t in zip(_STEP, ("int", "int", "long") * 2))


def _first_pairs(rows: tuple[np.ndarray, np.ndarray], alpha: tuple[np.ndarray, np.ndarray], beta: tuple[np.ndarray, np.ndarray]) -> tuple[np.ndarray, np.ndarray]:
    """Pairs (i, j) of entries of the two staircases of each row that no other such pair dominates.

    For every alpha at which one of the two staircases steps, the first entry beyond it on
    both sides gives a pair; where several have the same least beta the one with the largest
    alpha stays.  All rows are searched at once, by (row, alpha).
    """
    width = 1 + max((int(a.max()) for a in alpha if len(a)), default=0)
    keys = [row.astype(np.int64) * width + a for row, a in zip(rows, alpha)]
    both = []
    for here, there in ((0, 1), (1, 0)):
        at = np.searchsorted(keys[there], keys[here])
        beyond = np.flatnonzero(at < len(keys[there]))
        beyond = beyond[rows[there][at[beyond]] == rows[here][beyond]]
        pair = (beyond, at[beyond])
        both.append((keys[here][beyond], pair[here], pair[there]))
    cut, i, j = (np.concatenate(parts) for parts in zip(*both))
    order = np.argsort(cut, kind="stable")
    i, j = i[order], j[order]
    low, row = np.minimum(beta[0][i], beta[1][j]), rows[0][i]
    last = np.ones(len(i), dtype=bool)
    last[:-1] = (row[1:] != row[:-1]) | (low[:-1] > low[1:])
    return i[last], j[last]


def _undominated(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Pairs of entries (n, m) of two staircases (x, y) that no other such pair dominates; each once a batch."""
    for batch in batches:
        entries, rows = [], []
        for column in batch.columns:
            entries.append([c.to_numpy() for c in column.flatten().flatten()])
            rows.append(np.repeat(np.arange(len(column)), column.value_lengths().to_numpy()))
        i, j = _first_pairs(tuple(rows), (entries[0][0], entries[1][0]), (entries[0][1], entries[1][1]))
        found = pd.DataFrame(dict(zip(_STEP, [c[i] for c in entries[0]] + [c[j] for c in entries[1]]))).drop_duplicates()
        yield pa.RecordBatch.from_pandas(found, preserve_index=False)


def links_edges(edges: DataFrame, members: DataFrame) -> DataFrame:
    """Links between nodes of the ends of an edge whose common pair no other such pair dominates.

    Each vertex carries its frontier as an array, and each distinct pair of arrays that an
    edge joins is compared once (``_undominated``).
    """
    _, coded = encode(edges)
    of_vertex = members.groupBy("vid").agg(F.array_sort(F.collect_list(F.struct("alpha", "beta", "comp"))).alias("stairs"))
    of_vertex = materialise(of_vertex, "stairs")
    # Vertices with equal staircases share a number, so edges carry two numbers and few distinct pairs are left.
    numbers = materialise(of_vertex.select("stairs").distinct().select("stairs", F.monotonically_increasing_id().alias("stair")), "stair-numbers")
    named = materialise(of_vertex.join(numbers, "stairs").select("vid", "stair"), "vertex-stairs")
    joined = coded.join(named.select(F.col("vid").alias("u"), F.col("stair").alias("sx")), "u").join(named.select(F.col("vid").alias("v"), F.col("stair").alias("sy")), "v")
    joined = joined.select("sx", "sy").distinct()
    joined = joined.join(numbers.select(F.col("stair").alias("sx"), F.col("stairs").alias("x")), "sx").join(numbers.select(F.col("stair").alias("sy"), F.col("stairs").alias("y")), "sy").select("x", "y")

    return _tagged(_named(joined.mapInArrow(_undominated, _STEP_SCHEMA)), "edge")


def _named(steps: DataFrame) -> DataFrame:
    """Pairs of nodes from pairs of entries, each once."""
    node = lambda c: F.struct(node_name(*[F.col(f"{c}_{x}") for x in _ENTRY]).alias("node_id"), F.col(f"{c}_alpha").alias("alpha"), F.col(f"{c}_beta").alias("beta"))
    return steps.select(*_STEP).distinct().select(node("n").alias("n"), node("m").alias("m"))


def candidate_links(edges: DataFrame, members: DataFrame) -> DataFrame:
    """All links; one found both ways counts as an edge link."""
    return _joint(links_same_vertex(members), links_edges(edges, members))


class Staircases:
    """The frontier entries of all vertices in lists by place, alpha ascending, with dense node numbers."""

    def __init__(self, n: int, delta: int, place: np.ndarray, alpha: np.ndarray, beta: np.ndarray, home: np.ndarray, node: np.ndarray):
        # Fixed parameters in the order in which a vertex meets them; each has numbered its own nodes.
        fixed = np.where(alpha <= delta, alpha, 2 * delta + 1 - beta)
        size = np.zeros(2 * delta + 2, np.int64)
        np.maximum.at(size, fixed + 1, node.astype(np.int64) + 1)
        number = np.cumsum(size)[fixed] + node
        self.nodes = np.zeros((3, int(size.sum())), np.int32)
        self.nodes[:, number] = alpha, beta, home
        order = stable_order(fixed)
        order = order[stable_order(place[order])]
        self.start = np.concatenate([[0], np.cumsum(np.bincount(place, minlength=n))])
        self.alpha, self.beta, self.number = alpha[order], beta[order], number[order]

    def of(self, places: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(row, entry) of the entries of each of the given places."""
        n = self.start[places + 1] - self.start[places]
        return np.repeat(np.arange(len(places)), n), np.repeat(self.start[places] - np.cumsum(n) + n, n) + np.arange(n.sum())

    def pairs(self, a: np.ndarray, b: np.ndarray) -> np.ndarray:
        """Codes of pairs of different node numbers, each once."""
        apart = a != b
        return np.unique(a[apart].astype(np.int64) * self.nodes.shape[1] + b[apart])

    def edge_pairs(self, graph: Adjacency, first: int, last: int) -> np.ndarray:
        """Pairs of nodes that the edges of a range of upper vertices link."""
        u = np.repeat(graph.place_u[first:last], np.diff(graph.start_u[first : last + 1]))
        return self.linked(u, graph.place_v[graph.near_u[graph.start_u[first] : graph.start_u[last]]])

    def linked(self, u: np.ndarray, v: np.ndarray) -> np.ndarray:
        """Pairs of nodes that edges between these places link."""
        out = [np.zeros(0, np.int64)]
        for at in range(0, len(u), EDGE_BATCH):
            rows, found = zip(*(self.of(x[at : at + EDGE_BATCH]) for x in (u, v)))
            i, j = _first_pairs(rows, tuple(self.alpha[f] for f in found), tuple(self.beta[f] for f in found))
            out.append(self.pairs(self.number[found[0][i]], self.number[found[1][j]]))
        return np.unique(np.concatenate(out))

    def vertex_pairs(self, first: int, last: int) -> np.ndarray:
        """Pairs of nodes of consecutive entries of a range of places."""
        at = np.arange(self.start[first], self.start[last])
        at = np.setdiff1d(at, self.start[first + 1 : last + 1] - 1, assume_unique=False)
        return self.pairs(self.number[at], self.number[at + 1])


def mapped_stairs(entries: DataFrame, n: int, delta: int) -> Shared:
    """``Staircases`` of a table of entries as arrays in files, sorted by tasks, a range of places each."""
    spark, files = entries.sparkSession, ArrayFiles(entries.sparkSession, "stairs")
    fixed = F.when(F.col("alpha") <= delta, F.col("alpha")).otherwise(2 * delta + 1 - F.col("beta"))
    size, rows = np.zeros(2 * delta + 2, np.int64), 0
    for row in entries.groupBy(fixed.alias("fixed")).agg(F.max("node").alias("node"), F.count("*").alias("n")).collect():
        size[row["fixed"] + 1] = row["node"] + 1
        rows += row["n"]
    first, total = np.cumsum(size), max(1, int(size.sum()))
    parts, node_parts = min(n, -(-rows // PART_ROWS)), -(-total // PART_ROWS)
    tops = np.arange(parts + 1, dtype=np.int64) * n // parts

    def numbers(alpha: np.ndarray, beta: np.ndarray, node: np.ndarray) -> np.ndarray:
        return first[np.where(alpha <= delta, alpha, 2 * delta + 1 - beta)] + node

    def code(place: np.ndarray, alpha: np.ndarray, beta: np.ndarray, node: np.ndarray) -> tuple[np.ndarray, list[np.ndarray]]:
        return np.searchsorted(tops, place, side="right") - 1, [place, alpha, beta, numbers(alpha, beta, node)]

    def lists(part: int, place: np.ndarray, alpha: np.ndarray, beta: np.ndarray, number: np.ndarray) -> list[np.ndarray]:
        order = np.lexsort((alpha, place))
        return [np.bincount(place - tops[part], minlength=tops[part + 1] - tops[part]).astype(np.int32), alpha[order], beta[order], number[order]]

    def node_code(alpha: np.ndarray, beta: np.ndarray, home: np.ndarray, node: np.ndarray) -> tuple[np.ndarray, list[np.ndarray]]:
        number, at = np.unique(numbers(alpha, beta, node), return_index=True)
        return number * node_parts // total, [number, alpha[at], beta[at], home[at]]

    def nodes(_: int, number: np.ndarray, alpha: np.ndarray, beta: np.ndarray, home: np.ndarray) -> list[np.ndarray]:
        _, at = np.unique(number, return_index=True)
        return [np.stack([alpha[at], beta[at], home[at]], axis=1)]

    files.add_parts(gathered(entries.select("place", "alpha", "beta", "node"), parts, 4, code, lists, ["count", "alpha", "beta", "number"]), count=np.int32, alpha=np.int32, beta=np.int32, number=np.int32)
    files.add_parts(gathered(entries.select("alpha", "beta", "home", "node"), node_parts, 4, node_code, nodes, ["nodes"]), nodes=np.int32)
    return Shared(files, _staircases)


def _staircases(arrays: dict[str, np.ndarray]) -> Staircases:
    stairs = object.__new__(Staircases)
    stairs.start = np.concatenate([[0], np.cumsum(arrays["count"], dtype=np.int64)])
    stairs.alpha, stairs.beta, stairs.number = (arrays[name] for name in ("alpha", "beta", "number"))
    stairs.nodes = arrays["nodes"].reshape(-1, 3).T
    return stairs


def array_links(edges: DataFrame, entries: DataFrame) -> DataFrame:
    """The table of ``candidate_links`` from ``array_entries``, ranges of vertices a task over graph and staircases as arrays.

    A vertex has at most as many entries as edges, so there are two rows an edge at most; of up to ``DRIVER_EDGES`` edges the driver collects them.
    """
    spark = edges.sparkSession
    shared, delta = shared_graph(edges)
    graph = shared.value
    if len(graph.near_u) > levels.DRIVER_EDGES:
        stairs = mapped_stairs(entries, len(graph.vids), delta)
    else:
        table = entries.select("place", "alpha", "beta", "home", "node").toArrow()
        stairs = spark.sparkContext.broadcast(Staircases(len(graph.vids), delta, *(c.to_numpy() for c in table.columns)))
    parts = max(8, len(graph.near_u) // TASK_PAIRS)
    tops = np.searchsorted(graph.start_u, np.linspace(0, len(graph.near_u), parts + 1).astype(np.int64)).tolist()
    mids = np.linspace(0, len(graph.vids), parts + 1).astype(np.int64).tolist()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in batch.column(0).to_pylist():
                graph, held = shared.value, stairs.value
                for kind, codes in (("edge", held.edge_pairs(graph, tops[part], tops[part + 1])), ("same_vertex", held.vertex_pairs(mids[part], mids[part + 1]))):
                    columns = [pa.repeat(kind, len(codes))]
                    for number in np.divmod(codes, max(1, held.nodes.shape[1])):
                        alpha, beta, home = held.nodes[:, number]
                        columns += [pa.array(alpha), pa.array(beta), pa.array(graph.vids[home])]
                    yield pa.RecordBatch.from_arrays(columns, ["kind", *_STEP])

    found = materialise(spark.range(0, parts, 1, parts).mapInArrow(run, f"kind string, {_STEP_SCHEMA}"), "link-steps")
    if not isinstance(stairs, Shared):
        stairs.unpersist()
    return step_links(found)


def step_links(found: DataFrame) -> DataFrame:
    """Links from pairs of entries with their kind."""
    return _joint(*(_tagged(_named(found.where(F.col("kind") == kind)), kind) for kind in ("same_vertex", "edge")))


def _joint(same_vertex: DataFrame, edge: DataFrame) -> DataFrame:
    both = same_vertex.unionByName(edge)
    return both.groupBy("src", "dst", "mq_alpha", "mq_beta", "relation").agg(F.min("kind").alias("kind"))


class _Union:
    def __init__(self, n: int):
        self.parent = list(range(n))

    def join(self, a: int, b: int) -> bool:
        parent = self.parent
        while parent[a] != a:
            parent[a] = a = parent[parent[a]]
        while parent[b] != b:
            parent[b] = b = parent[parent[b]]
        parent[max(a, b)] = min(a, b)
        return a != b


def spanning_forest(n: int, src: np.ndarray, dst: np.ndarray, ordered: np.ndarray) -> np.ndarray:
    """Of the links named by ``ordered``, best first, those that join components."""
    sets = _Union(n)
    return np.array([i for i, a, b in zip(ordered.tolist(), src[ordered].tolist(), dst[ordered].tolist()) if sets.join(a, b)], dtype=np.int64)


def _coded(links: pd.DataFrame) -> tuple[int, np.ndarray, np.ndarray]:
    names, ends = np.unique(np.concatenate([links["src"], links["dst"]]).astype(str), return_inverse=True)
    return len(names), ends[: len(links)], ends[len(links) :]


def _prune_global(links: pd.DataFrame) -> pd.DataFrame:
    """One pass over links in falling max query pair; only same-vertex links may go."""
    links = links.sort_values(["mq_alpha", "mq_beta", "src", "dst"], ascending=[False, False, True, True]).reset_index(drop=True)
    kept = (links["kind"] == "edge").to_numpy().copy()
    kept[spanning_forest(*_coded(links), np.arange(len(links)))] = True
    return links.assign(kept=kept)


def _prune_levels(links: pd.DataFrame, floor: int = 0) -> pd.DataFrame:
    """For each alpha level the spanning forest of largest beta over the links that reach it.

    The forest of a level lies in that of the level above and the links new at the level,
    so a link is looked at again only while it is in a forest.  Levels below ``floor`` are
    left as they are: links that a column ``kept`` keeps stay.
    """
    links = links.sort_values(["mq_beta", "mq_alpha", "src", "dst"], ascending=[False, False, True, True]).reset_index(drop=True)
    kept = links["kept"].to_numpy(dtype=bool).copy() if "kept" in links and floor else np.zeros(len(links), dtype=bool)
    n, src, dst = _coded(links)
    alpha, forest = links["mq_alpha"].to_numpy(), np.zeros(0, dtype=np.int64)
    for level in sorted(set(alpha.tolist()), reverse=True):
        if level < floor:
            break
        forest = spanning_forest(n, src, dst, np.sort(np.concatenate([forest, np.flatnonzero(alpha == level)])))
        kept[forest] = True
    return links.assign(kept=kept)


def prune(links: DataFrame, mode: str = "per_level", task_links: int = TASK_LINKS, floor: int = 0) -> DataFrame:
    """links with ``kept``: per_level keeps every component of every query connected.

    global is the single ordered pass; it can cut a query apart (an ablation), none keeps
    all.  Up to ``task_links`` links one task prunes in memory, beyond that distributed
    forests do; links are ordered alike, so both keep the same ones.
    """
    if mode == "none":
        return links.withColumn("kept", F.lit(True))
    if mode not in ("global", "per_level"):
        raise ValueError(f"unknown prune mode {mode}")
    links = materialise(links, "links")
    names = [c.split()[0] for c in LINK_SCHEMA.split(", ")]
    if links.count() <= task_links:
        task = _prune_global if mode == "global" else lambda pdf: _prune_levels(pdf, floor)
        return links.groupBy(F.lit(1).alias("one")).applyInPandas(lambda pdf: task(pdf)[names], LINK_SCHEMA)
    return _prune_distributed(links, mode).select(*names)


def _prune_distributed(links: DataFrame, mode: str) -> DataFrame:
    """The same forests by rounds; for per_level over (level, node) vertices, a link in each level it reaches."""
    plain = links.drop("kept")
    if mode == "global":
        forest = maximum_forest(plain.select(F.col("src").alias("a"), F.col("dst").alias("b"), F.col("mq_alpha").alias("level"), F.col("mq_beta").alias("tie")))
        found = forest.select(F.col("a").alias("src"), F.col("b").alias("dst"), F.lit(True).alias("chosen"))
        return plain.join(found, ["src", "dst"], "left").withColumn("kept", F.coalesce("chosen", F.lit(False)) | (F.col("kind") == "edge"))
    levels = plain.select(F.col("mq_alpha").alias("at")).distinct()
    spread = plain.withColumn("at", F.explode(F.sequence(F.lit(1), F.col("mq_alpha")))).join(levels, "at", "left_semi")
    place = lambda c: F.struct("at", F.col(c).alias("node"))
    forest = maximum_forest(spread.select(place("src").alias("a"), place("dst").alias("b"), F.col("mq_beta").alias("level"), F.col("mq_alpha").alias("tie")))
    found = forest.select(F.col("a.node").alias("src"), F.col("b.node").alias("dst")).distinct().withColumn("chosen", F.lit(True))
    return plain.join(found, ["src", "dst"], "left").withColumn("kept", F.coalesce("chosen", F.lit(False)))


def is_redundant(links: DataFrame, src: str, dst: str) -> bool:
    """Whether one link can go: its ends stay connected by other links whose max query pairs reach its own."""
    low, high = min(src, dst), max(src, dst)
    mine = (F.col("src") == low) & (F.col("dst") == high)
    row = links.where(mine).select("mq_alpha", "mq_beta").head(1)
    if not row:
        raise ValueError("no such link")
    part = links.where(~mine & (F.col("mq_alpha") >= row[0]["mq_alpha"]) & (F.col("mq_beta") >= row[0]["mq_beta"]))
    labels = connected_components(part, "src", "dst").where(F.col("vertex").isin(low, high))
    return labels.agg(F.count("*") == 2, F.countDistinct("component") == 1).first()[:] == (True, True)
