"""Core levels: for each fixed parameter of one side, the largest of the other side.

Two ways give the same table.  ``fixpoint_levels`` is distributed: all fixed parameters
at once, an h-index rule for lower and a k-th largest rule for upper vertices, each an
aggregate into (vertex, level) counts and a running sum over the distinct levels, so that
hubs never meet as rows.  ``local_levels`` peels arrays, one fixed parameter in a task;
it is used for edge sets up to ``LOCAL_EDGES``, a checked bound.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark import Broadcast
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from cohesion.operators.array_files import PART_ROWS, ArrayFiles, Shared, gathered
from cohesion.session import materialise, once, simple_edges

#: Edges that are peeled and labelled as arrays: 8 bytes an edge in files that tasks map, and up to 40 an edge while a task labels.
LOCAL_EDGES = 16_000_000
#: Edges that are peeled as arrays without labels: while it works a task holds some 30 bytes a vertex.
PEEL_EDGES = 64_000_000
#: Edges that the driver collects; the arrays of more are put together by tasks.
DRIVER_EDGES = 2_000_000
#: Edges of removed vertices that are looked up at once.
PEEL_BATCH = 2_000_000
MAX_ROUNDS = 1000


def stable_order(numbers: np.ndarray) -> np.ndarray:
    """Stable order of non-negative integers below 2**32, sorted by digits of 16 bits."""
    order = np.argsort((numbers & 0xFFFF).astype(np.uint16), kind="stable")
    if int(numbers.max(initial=0)) < 1 << 16:
        return order
    return order[np.argsort((numbers[order] >> 16).astype(np.uint16), kind="stable")]


class Adjacency:
    """Compressed neighbour lists of a bipartite edge set, by dense numbers in key order.

    vids are the vertices of both sides in order, place_u and place_v where each side's lie among them.
    """

    def __init__(self, u: np.ndarray, v: np.ndarray):
        self.keys_u, u = self._dense(u)
        self.keys_v, v = self._dense(v)
        self.start_u, self.near_u = self._near(u, v, len(self.keys_u))
        self.start_v, self.near_v = self._near(v, u, len(self.keys_v))
        vids = np.concatenate([self.keys_u * 2, self.keys_v * 2 + 1])
        by_vid = np.argsort(vids)
        place = np.empty(len(vids), np.int32)
        place[by_vid] = np.arange(len(vids), dtype=np.int32)
        self.vids, self.place_u, self.place_v = vids[by_vid], place[: len(self.keys_u)], place[len(self.keys_u) :]

    @staticmethod
    def _dense(keys: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        least = int(keys.min()) if len(keys) else 0
        span = int(keys.max()) - least + 1 if len(keys) else 0
        if span > 8 * len(keys):
            some = np.unique(keys)
            return some, np.searchsorted(some, keys).astype(np.int32)
        seen = np.zeros(span, dtype=bool)
        seen[keys - least] = True
        return np.flatnonzero(seen) + least, (np.cumsum(seen, dtype=np.int32) - 1)[keys - least]

    @staticmethod
    def _lists(ends: np.ndarray, n: int) -> tuple[np.ndarray, np.ndarray]:
        return stable_order(ends), np.concatenate([[0], np.cumsum(np.bincount(ends, minlength=n))])

    @classmethod
    def _near(cls, ends: np.ndarray, others: np.ndarray, n: int) -> tuple[np.ndarray, np.ndarray]:
        order, start = cls._lists(ends, n)
        return start, others[order]

    @staticmethod
    def edges_of(order: np.ndarray, start: np.ndarray, vertices: np.ndarray) -> np.ndarray:
        """Entries of the lists of the given vertices."""
        n = start[vertices + 1] - start[vertices]
        return order[np.repeat(start[vertices] - np.cumsum(n) + n, n) + np.arange(n.sum())]

    def turned(self) -> "Adjacency":
        """The same graph with its sides exchanged."""
        out = object.__new__(Adjacency)
        out.keys_u, out.start_u, out.near_u = self.keys_v, self.start_v, self.near_v
        out.keys_v, out.start_v, out.near_v = self.keys_u, self.start_u, self.near_u
        out.vids, out.place_u, out.place_v = self.vids, self.place_v, self.place_u
        return out


def _lower(degree: np.ndarray, left: np.ndarray, near: np.ndarray) -> np.ndarray:
    """Take one from the degree of each vertex still left for each time it is named; the vertices named."""
    near = near[left[near]]
    if 8 * len(near) < len(degree):
        named, n = np.unique(near, return_counts=True)
        degree[named] -= n
        return named
    n = np.bincount(near, minlength=len(degree))
    degree -= n
    return np.flatnonzero(n)


def _lower_near(degree: np.ndarray, left: np.ndarray, near: np.ndarray, start: np.ndarray, gone: np.ndarray) -> np.ndarray:
    """``_lower`` for the neighbours of removed vertices, at most ``PEEL_BATCH`` or one vertex's at once."""
    ends = np.cumsum(start[gone + 1] - start[gone])
    if not len(ends) or ends[-1] <= PEEL_BATCH:
        return _lower(degree, left, Adjacency.edges_of(near, start, gone))
    cuts = np.unique(np.searchsorted(ends, np.arange(0, ends[-1], PEEL_BATCH)))
    return np.unique(np.concatenate([_lower(degree, left, Adjacency.edges_of(near, start, some)) for some in np.split(gone, cuts[cuts > 0])]))


def _peel(graph: Adjacency, degree_u: np.ndarray, degree_v: np.ndarray, left_u: np.ndarray, left_v: np.ndarray, least_u: int, least_v: int) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """Remove vertices of too small degree until none is left; the vertices of each round."""
    gone_u, gone_v = np.flatnonzero(left_u & (degree_u < least_u)), np.flatnonzero(left_v & (degree_v < least_v))
    while len(gone_u) or len(gone_v):
        left_u[gone_u], left_v[gone_v] = False, False
        yield gone_u, gone_v
        gone_u, gone_v = _lower_near(degree_u, left_u, graph.near_v, graph.start_v, gone_v), _lower_near(degree_v, left_v, graph.near_u, graph.start_u, gone_u)
        gone_u, gone_v = gone_u[degree_u[gone_u] < least_u], gone_v[degree_v[gone_v] < least_v]


def _fresh(graph: Adjacency) -> tuple[np.ndarray, ...]:
    degrees = np.diff(graph.start_u), np.diff(graph.start_v)
    return *degrees, *(np.ones(len(d), dtype=bool) for d in degrees)


def peel_levels(graph: Adjacency, k: int, least: int = 1) -> tuple[np.ndarray, np.ndarray]:
    """(level of each upper, of each lower vertex) at upper parameter k; 0: in no core.  Levels below ``least`` are not told apart."""
    degree_u, degree_v, left_u, left_v = _fresh(graph)
    level_u, level_v = np.zeros(len(degree_u), np.int32), np.zeros(len(degree_v), np.int32)
    beta = least
    while True:
        for gone_u, gone_v in _peel(graph, degree_u, degree_v, left_u, left_v, k, beta):
            level_u[gone_u] = level_v[gone_v] = beta - 1
        rest = degree_v[left_v]
        if not len(rest):
            return level_u, level_v
        beta = int(rest.min()) + 1


def array_delta(graph: Adjacency) -> int:
    """Largest d whose (d, d)-core is not empty, by one peel of both sides under a rising bound."""
    degree_u, degree_v, left_u, left_v = _fresh(graph)
    delta = 0
    while True:
        for _ in _peel(graph, degree_u, degree_v, left_u, left_v, delta + 1, delta + 1):
            pass
        rest = [int(d[left].min()) for d, left in ((degree_u, left_u), (degree_v, left_v)) if left.any()]
        if not rest:
            return delta
        delta = min(rest)


def mapped_graph(edges: DataFrame) -> Shared:
    """The graph as arrays in files: vertices are numbered by the driver, neighbour lists sorted by tasks, a range of vertices each."""
    spark, files = edges.sparkSession, ArrayFiles(edges.sparkSession, "graph")
    keys, starts = [], []
    for side in ("u", "v"):
        table = edges.groupBy(side).agg(F.count("*").cast("int").alias("n")).toArrow()
        key, n = (c.to_numpy() for c in table.columns)
        order = np.argsort(key)
        keys.append(key[order])
        starts.append(np.concatenate([[0], np.cumsum(n[order], dtype=np.int64)]))
    vids = np.concatenate([keys[0] * 2, keys[1] * 2 + 1])
    by_vid = np.argsort(vids)
    place = np.empty(len(vids), np.int32)
    place[by_vid] = np.arange(len(vids), dtype=np.int32)
    files.add(spark, keys_u=keys[0], keys_v=keys[1], start_u=starts[0], start_v=starts[1], vids=vids[by_vid], place_u=place[: len(keys[0])], place_v=place[len(keys[0]) :])
    parts = -(-int(starts[0][-1]) // PART_ROWS) or 1
    for name, own, columns in (("near_u", 0, ("u", "v")), ("near_v", 1, ("v", "u"))):
        near = gathered(edges.select(*columns), parts, 2, _near_code(files, own, parts), _near_list, [name])
        files.add_parts(near, **{name: np.int32})
    return Shared(files, _adjacency)


def _near_code(files: ArrayFiles, own: int, parts: int):
    def code(ends: np.ndarray, others: np.ndarray) -> tuple[np.ndarray, list[np.ndarray]]:
        keys, start = [files.open(n) for n in ("keys_u", "keys_v")], files.open(("start_u", "start_v")[own])
        ends, others = np.searchsorted(keys[own], ends), np.searchsorted(keys[1 - own], others)
        return start[ends] * parts // start[-1], [ends, others]

    return code


def _near_list(_: int, ends: np.ndarray, others: np.ndarray) -> list[np.ndarray]:
    return [others[np.lexsort((others, ends))]]


def _adjacency(arrays: dict[str, np.ndarray]) -> Adjacency:
    graph = object.__new__(Adjacency)
    graph.__dict__.update(arrays)
    return graph


def shared_graph(edges: DataFrame) -> tuple[Broadcast | Shared, int]:
    """(the graph as arrays for tasks, delta) of a simple edge set of at most ``LOCAL_EDGES``, for peels ``PEEL_EDGES``."""

    def make() -> tuple[Broadcast | Shared, int]:
        if once(edges, "count", edges.count) > DRIVER_EDGES:
            shared = mapped_graph(edges)
            return shared, array_delta(shared.value)
        table = edges.select("u", "v").toArrow()
        graph = Adjacency(table.column("u").to_numpy(), table.column("v").to_numpy())
        return edges.sparkSession.sparkContext.broadcast(graph), array_delta(graph)

    return once(edges, "graph", make)


def local_levels(edges: DataFrame, upto: int | None = None, turn: bool = False) -> tuple[DataFrame, int]:
    """Levels (k, side, key, level) for k = 1..delta (or ``upto``) by tasks of one k each, and delta.

    ``turn`` fixes the lower parameter instead; sides are named as in the graph given.
    """
    spark = edges.sparkSession
    shared, delta = shared_graph(edges)

    def run(parts: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in parts:
            for k in part.column(0).to_pylist():
                graph = shared.value.turned() if turn else shared.value
                for side, keys, level in zip("VU" if turn else "UV", (graph.keys_u, graph.keys_v), peel_levels(graph, k)):
                    keys, level = keys[level > 0], level[level > 0]
                    yield pa.RecordBatch.from_arrays([pa.array(np.full(len(keys), k, np.int32)), pa.repeat(side, len(keys)), pa.array(keys), pa.array(level)], ["k", "side", "key", "level"])

    top = upto or delta
    numbers = spark.range(1, top + 1, 1, max(1, top)).select(F.col("id").cast("int").alias("k"))
    return numbers.mapInArrow(run, "k int, side string, key long, level int"), delta


def _rank_rule(counts: DataFrame, wanted: str) -> DataFrame:
    """Level of (k, x) from neighbour levels: ``wanted`` is the h-index or the k-th largest."""
    by_level = counts.groupBy("k", "x", "near").agg(F.count("*").alias("n"))
    above = Window.partitionBy("k", "x").orderBy(F.col("near").desc()).rowsBetween(Window.unboundedPreceding, 0)
    summed = by_level.withColumn("total", F.sum("n").over(above))
    if wanted == "h":
        return summed.groupBy("k", "x").agg(F.max(F.least("near", "total")).cast("int").alias("level"))
    return summed.where("total >= k").groupBy("k", "x").agg(F.max("near").cast("int").alias("level"))


def fixpoint_levels(edges: DataFrame, ks: list[int]) -> DataFrame:
    """Levels (k, side, key, level) for the given upper parameters; level 0 rows are left out.

    Levels start from degrees and only fall; the greatest fixpoint of the two rules is the
    core decomposition.  Every round is written to the shared folder.
    """
    spark = edges.sparkSession
    degree_u = edges.groupBy("u").agg(F.count("*").alias("d"))
    wide = edges.join(degree_u, "u").select("u", "v", F.explode(F.filter(F.array(*[F.lit(k) for k in ks]), lambda k: k <= F.col("d"))).alias("k"))
    wide = materialise(wide, "level-edges")
    lower = materialise(wide.groupBy("k", "v").agg(F.count("*").cast("int").alias("level")), "lower")
    state = None
    for _ in range(MAX_ROUNDS):
        near = wide.join(lower, ["k", "v"]).select("k", F.col("u").alias("x"), F.col("level").alias("near"))
        upper = materialise(_rank_rule(near, "k").select("k", F.col("x").alias("u"), "level"), "upper")
        near = wide.join(upper, ["k", "u"]).select("k", F.col("v").alias("x"), F.col("level").alias("near"))
        lower = materialise(_rank_rule(near, "h").select("k", F.col("x").alias("v"), "level"), "lower")
        row = lower.agg(F.count("*"), F.sum("level")).first()
        before, state = state, tuple(row)
        if state == before:
            up = upper.select("k", F.lit("U").alias("side"), F.col("u").alias("key"), "level")
            return up.unionByName(lower.select("k", F.lit("V").alias("side"), F.col("v").alias("key"), "level")).where("level > 0")
    raise RuntimeError("levels did not settle")


def turned(edges: DataFrame) -> DataFrame:
    """The same graph with its sides exchanged."""
    return edges.select(F.col("v").alias("u"), F.col("u").alias("v"))


def turn_levels(levels: DataFrame) -> DataFrame:
    """Levels of the turned graph with the sides named as in the original."""
    return levels.withColumn("side", F.when(F.col("side") == "U", "V").otherwise("U"))


def degeneracy(edges: DataFrame) -> int:
    """Largest d with a non-empty (d, d)-core, by doubling and bisection on shrinking cores."""
    from cohesion.operators.peel import bicore

    core, low, high = edges, 0, 1
    while True:
        found = bicore(core, high, high)
        if not found.head(1):
            break
        core, low, high = found, high, 2 * high
    while high - low > 1:
        mid = (low + high) // 2
        found = bicore(core, mid, mid)
        if found.head(1):
            core, low = found, mid
        else:
            high = mid
    return low


def beta_levels_peel(edges: DataFrame, alpha: int) -> DataFrame:
    """(side, key, level) at one fixed alpha by exact distributed peeling, each core inside the one before."""
    from cohesion.operators.peel import bicore

    core, beta, rows = bicore(edges, alpha, 1), 1, None
    while core.head(1):
        upper, lower = (core.select(F.lit(side).alias("side"), F.col(c).alias("key")).distinct() for side, c in (("U", "u"), ("V", "v")))
        part = upper.unionByName(lower).withColumn("level", F.lit(beta))
        rows = part if rows is None else rows.unionByName(part)
        beta += 1
        core = bicore(core, alpha, beta)
    rows = rows if rows is not None else edges.sparkSession.createDataFrame([], "side string, key long, level int")
    return rows.groupBy("side", "key").agg(F.max("level").alias("level"))


def core_levels(edges: DataFrame, method: str = "auto") -> tuple[DataFrame, DataFrame, int]:
    """(levels at fixed alpha, levels at fixed beta, delta), each level table for 1..delta."""
    simple = simple_edges(edges)
    if method == "auto":
        method = "local" if once(simple, "count", simple.count) <= LOCAL_EDGES else "fixpoint"

    def make() -> tuple[DataFrame, DataFrame, int]:
        if method == "local":
            by_alpha, delta = local_levels(simple)
            by_beta, _ = local_levels(simple, turn=True)
        else:
            delta = degeneracy(simple)
            ks = list(range(1, delta + 1))
            by_alpha = fixpoint_levels(simple, ks) if ks else local_levels(simple)[0]
            by_beta = turn_levels(fixpoint_levels(turned(simple), ks)) if ks else by_alpha
        return materialise(by_alpha, "levels-alpha"), materialise(by_beta, "levels-beta"), delta

    return once(simple, ("levels", method), make)


def core_catalog(by_alpha: DataFrame, by_beta: DataFrame, delta: int, edges: DataFrame | None = None) -> DataFrame:
    """(alpha, beta, n_u, n_v) of every non-empty core, from reverse running sums of level counts; with its edges also n_comp.

    A core has as many components as vertices less edges of a spanning forest, so level
    counts of the forests of largest levels give them by the same sums.
    """
    from cohesion.operators.nodes import forest_sizes

    from_alpha = by_alpha.select(F.col("k").alias("alpha"), F.col("level").alias("beta"), "side")
    from_beta = by_beta.where(F.col("level") > delta).select(F.col("level").alias("alpha"), F.col("k").alias("beta"), "side")

    def sizes(rows: DataFrame, fixed: str, free: str, least: int) -> DataFrame:
        counted = rows.groupBy(fixed, free).agg(F.count_if(F.col("side") == "U").alias("cu"), F.count_if(F.col("side") == "V").alias("cv"))
        top = counted.groupBy(fixed).agg(F.max(free).alias("top"))
        grid = top.select(fixed, F.explode(F.sequence(F.lit(least), F.col("top"))).alias(free))
        downward = Window.partitionBy(fixed).orderBy(F.col(free).desc()).rowsBetween(Window.unboundedPreceding, 0)
        filled = grid.join(counted, [fixed, free], "left")
        if edges is not None:
            joins = forest_sizes(edges, by_alpha if fixed == "alpha" else by_beta, delta, fixed == "beta")
            filled = filled.join(joins.select(F.col("k").alias(fixed), F.col("level").alias(free), "joins"), [fixed, free], "left")
        summed = filled.fillna(0).select("alpha", "beta", *[F.sum(c).over(downward).alias(c) for c in filled.columns if c not in (fixed, free)])
        found = summed.select("alpha", "beta", F.col("cu").alias("n_u"), F.col("cv").alias("n_v"), *[] if edges is None else ["joins"])
        return found if edges is None else found.withColumn("n_comp", F.col("n_u") + F.col("n_v") - F.col("joins")).drop("joins")

    low = sizes(from_alpha, "alpha", "beta", 1)
    return low.unionByName(sizes(from_beta, "beta", "alpha", delta + 1))
