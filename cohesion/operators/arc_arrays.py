"""Directed trusses as arrays: triangles by tasks, and the summary index of arcs.

Arcs in no triangle lie in the whole graph alone, at the least pair of parameters.  They are
kept by their number, so that only the others carry levels, entries and links of their own.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator
from dataclasses import dataclass
from itertools import permutations

import numpy as np
import pyarrow as pa
from pyspark import Broadcast
from pyspark.sql import DataFrame, SparkSession

from cohesion.operators.levels import Adjacency
from cohesion.operators.links import _STEP, _STEP_SCHEMA, Staircases, step_links
from cohesion.operators.nodes import _falling, _roots, _unite
from cohesion.session import materialise

#: Wedges that a task closes at once, and arcs of a part of a table.
WEDGE_BATCH = 1_000_000
PART_ARCS = 1_000_000
UNITE_BATCH = 2_000_000


def find(start: np.ndarray, near: np.ndarray, row: np.ndarray, value: np.ndarray) -> np.ndarray:
    """Place of each value in the sorted list of its row; -1: not there."""
    if not len(near):
        return np.full(len(row), -1)
    low, end = start[row], start[row + 1]
    high, last = end, len(near) - 1
    while (unsure := low < high).any():
        middle = (low + high) >> 1
        less = near[np.minimum(middle, last)] < value
        low, high = np.where(unsure & less, middle + 1, low), np.where(unsure & ~less, middle, high)
    return np.where((low < end) & (near[np.minimum(low, last)] == value), low, -1)


class ArcGraph:
    """Distinct arcs in the order of their ends; the number of an arc is its place.

    keys are the vertices; start and dst list the targets of each by dense number.
    """

    def __init__(self, src: np.ndarray, dst: np.ndarray):
        self.keys, ends = Adjacency._dense(np.concatenate([src, dst]))
        self.start, self.dst = self._lists(ends[: len(src)], ends[len(src) :], len(self.keys))

    @staticmethod
    def _lists(a: np.ndarray, b: np.ndarray, n: int) -> tuple[np.ndarray, np.ndarray]:
        code = a.astype(np.int64) * n + b
        code.sort()
        if len(code):
            code = code[np.concatenate([[True], code[1:] != code[:-1]])]
        start = np.searchsorted(code, np.arange(n + 1) * n)
        return start, (code - np.repeat(np.arange(n) * n, np.diff(start))).astype(np.int32)

    def sources(self, first: int = 0, last: int | None = None) -> np.ndarray:
        """Dense sources of a range of arcs."""
        last = len(self.dst) if last is None else last
        inside = np.clip(self.start, first, last)
        return np.repeat(np.arange(len(self.keys), dtype=np.int32), np.diff(inside))

    def source(self, arcs: np.ndarray) -> np.ndarray:
        return np.searchsorted(self.start, arcs, side="right") - 1

    def upward(self) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """(vertex of each rank, start, near): undirected edges from the end of lower rank, ranks by rising degree."""
        src, n = self.sources(), len(self.keys)
        degree = np.diff(self.start) + np.bincount(self.dst, minlength=n)
        order = np.argsort(degree, kind="stable")
        rank = np.empty(n, np.int32)
        rank[order] = np.arange(n, dtype=np.int32)
        a, b = rank[src], rank[self.dst]
        return order, *self._lists(np.minimum(a, b), np.maximum(a, b), n)


def close_wedges(start: np.ndarray, near: np.ndarray, first: int, last: int) -> Iterator[np.ndarray]:
    """Triangles (p, a, b) by rank whose edge from p to a has a place in the range; a few wedges at once."""
    places = np.arange(first, last)
    row = np.searchsorted(start, places, side="right") - 1
    width = start[row + 1] - places - 1
    before = np.concatenate([[0], np.cumsum(width)])
    at = 0
    while at < len(places):
        stop = max(at + 1, int(np.searchsorted(before, before[at] + WEDGE_BATCH, side="right")) - 1)
        n = width[at:stop]
        edge = np.repeat(places[at:stop], n)
        a, b = near[edge], near[edge + 1 + np.arange(len(edge)) - np.repeat(before[at:stop] - before[at], n)]
        closed = np.flatnonzero(find(start, near, a, b) >= 0)
        yield np.stack([np.repeat(row[at:stop], n)[closed], a[closed], b[closed]])
        at = stop


def listed_triangles(spark: SparkSession, graph: ArcGraph) -> DataFrame:
    """(p, a, b): the corners of each undirected triangle, by dense number; ranges of edges a task."""
    order, start, near = graph.upward()
    parts = max(spark.sparkContext.defaultParallelism, len(near) // PART_ARCS)
    wedges = np.concatenate([[0], np.cumsum(np.repeat(start[1:], np.diff(start)) - np.arange(len(near)) - 1)])
    tops = np.searchsorted(wedges, np.linspace(0, wedges[-1], parts + 1).astype(np.int64)[1:-1]).tolist()
    tops = [0, *tops, len(near)]
    shared = spark.sparkContext.broadcast((order, start, near))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in batch.column(0).to_pylist():
                order, start, near = shared.value
                for corners in close_wedges(start, near, tops[part], tops[part + 1]):
                    yield pa.RecordBatch.from_arrays([pa.array(order[c].astype(np.int32)) for c in corners], ["p", "a", "b"])

    found = materialise(spark.range(0, parts, 1, parts).mapInArrow(run, "p int, a int, b int"), "triangle-corners")
    shared.unpersist()
    return found


def arc_triangles(graph: ArcGraph, corners: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(numbers of the three arcs, whether it is cyclic) of every form of the triangles with these corners."""
    number = {(i, j): find(graph.start, graph.dst, corners[i], corners[j]) for i in range(3) for j in range(3) if i != j}
    forms = [(True, ((i, j), (j, k), (k, i))) for i, j, k in ((0, 1, 2), (0, 2, 1))]
    forms += [(False, ((i, j), (j, k), (i, k))) for i, j, k in permutations(range(3))]
    arcs, cyclic = [np.zeros((0, 3), np.int64)], [np.zeros(0, bool)]
    for kind, parts in forms:
        made = np.stack([number[p] for p in parts], axis=1)
        made = made[(made >= 0).all(axis=1)]
        arcs.append(made)
        cyclic.append(np.full(len(made), kind))
    return np.concatenate(arcs), np.concatenate(cyclic)


def _levels_at(held: "ArcTrusses", k: int) -> tuple[np.ndarray, np.ndarray]:
    """(level of each arc in triangles, of each vertex) at the first parameter k; 0: none."""
    own, reach = np.zeros(len(held.inside), np.int32), np.zeros(len(held.graph.keys), np.int32)
    if k - 1 < len(held.levels):
        some, kf = held.levels[k - 1]
        own[some] = kf + 1
        for ends in (held.src, held.dst):
            np.maximum.at(reach, ends, own)
        if k == 1:
            reach = np.maximum(reach, 1)
    return own, reach


@dataclass
class Entries:
    """Frontier entries of the arcs in triangles and of the vertices, by place (arcs first), alpha ascending.

    whole names the component of the whole graph at each vertex: the entry of an arc in no triangle.
    """

    place: np.ndarray
    alpha: np.ndarray
    beta: np.ndarray
    comp: np.ndarray
    whole: np.ndarray


class ArcTrusses:
    """Truss levels of the arcs in triangles (inside, with their ends), and what the index of all arcs is made of.

    levels has for each kc the arcs of its trusses by place in ``inside``, and their largest kf.
    """

    def __init__(self, graph: ArcGraph, inside: np.ndarray, levels: list[tuple[np.ndarray, np.ndarray]]):
        self.graph, self.inside, self.levels = graph, inside, levels
        self.src, self.dst = graph.source(inside), graph.dst[inside]

    def entries(self) -> Entries:
        """Both parameters shifted by one; a component is named by its least vid, 2 * arc or 2 * vertex + 1."""
        graph, n = self.graph, len(self.inside)
        whole, out = np.zeros(0, np.int64), [(np.zeros(0, np.int64),) * 4]
        after = _levels_at(self, 1)
        for k in range(1, max(1, len(self.levels)) + 1):
            (own, reach), after = after, _levels_at(self, k + 1)
            level = np.concatenate([own, reach])
            places = np.flatnonzero(level > np.concatenate(after))
            places = places[_falling(level[places])]
            order = _falling(own)
            a, b, rest = self.src[order], self.dst[order], -own[order]
            label, least, at = np.arange(len(graph.keys), dtype=np.int32), np.full(len(graph.keys), np.iinfo(np.int64).max), 0
            wanted = set(level[places].tolist()) | ({1} if k == 1 else set())
            for t in sorted(wanted, reverse=True):
                stop = int(np.searchsorted(rest, -t, side="right"))
                _unite(label, a[at:stop], b[at:stop])
                np.minimum.at(least, a[at:stop], 2 * self.inside[order[at:stop]])
                at = stop
                if k == t == 1:
                    for first in range(0, len(graph.dst), UNITE_BATCH):
                        last = min(first + UNITE_BATCH, len(graph.dst))
                        _unite(label, graph.sources(first, last), graph.dst[first:last])
                    some = np.diff(graph.start) > 0
                    least[some] = np.minimum(least[some], 2 * graph.start[:-1][some])
                root = _roots(label, np.arange(len(label), dtype=np.int32))
                name = np.where(root == np.arange(len(root)), 2 * graph.keys + 1, np.iinfo(np.int64).max)
                np.minimum.at(name, root, least)
                mine = places[level[places] == t]
                vertex = np.where(mine < n, self.src[np.minimum(mine, n - 1)] if n else 0, mine - n)
                out.append((mine, np.full(len(mine), k), np.full(len(mine), t), name[root[vertex]]))
                if k == t == 1:
                    whole = name[root]
        place, alpha, beta, comp = (np.concatenate(c) for c in zip(*out))
        order = np.lexsort([alpha, place])
        return Entries(place[order], alpha[order].astype(np.int32), beta[order].astype(np.int32), comp[order], whole)

    def steps(self, held: Entries) -> pa.Table:
        """Pairs of entries that links join, each once, with their kind.

        Arcs in no triangle have one entry, the same for all of a component, so one pair for each vertex stands for them.
        """
        graph, n = self.graph, len(self.inside)
        degree = np.diff(graph.start) + np.bincount(graph.dst, minlength=len(graph.keys))
        outside = np.flatnonzero(degree > sum(np.bincount(ends, minlength=len(graph.keys)) for ends in (self.src, self.dst)))
        names, pseudo = np.unique(held.whole[outside], return_inverse=True)
        first = n + len(graph.keys)
        one = np.ones(len(names), np.int32)
        place = np.concatenate([held.place, first + np.arange(len(names))])
        alpha, beta, comp = np.concatenate([held.alpha, one]), np.concatenate([held.beta, one]), np.concatenate([held.comp, names])
        comps, home = np.unique(comp, return_inverse=True)
        node = np.zeros(len(place), np.int64)
        for k in np.unique(alpha).tolist():
            mine = np.flatnonzero(alpha == k)
            _, node[mine] = np.unique(beta[mine].astype(np.int64) * len(comps) + home[mine], return_inverse=True)
        total = first + len(names)
        stairs = Staircases(total, int(alpha.max(initial=0)), place, alpha, beta, home, node)
        u = np.concatenate([np.arange(n), np.arange(n), first + pseudo])
        v = n + np.concatenate([self.src, self.dst, outside])
        tables = []
        for kind, codes in (("edge", stairs.linked(u, v)), ("same_vertex", stairs.vertex_pairs(0, total))):
            columns = [pa.repeat(kind, len(codes))]
            for number in np.divmod(codes, max(1, stairs.nodes.shape[1])):
                alpha_, beta_, home_ = stairs.nodes[:, number]
                columns += [pa.array(alpha_), pa.array(beta_), pa.array(comps[home_] if len(comps) else home_.astype(np.int64))]
            tables.append(pa.table(columns, names=["kind", *_STEP]))
        return pa.concat_tables(tables)


class ArcTables:
    """Tables of the trusses, made by tasks over ranges of arcs and entries held as arrays."""

    def __init__(self, spark: SparkSession, trusses: ArcTrusses):
        self.spark, self.trusses = spark, trusses
        self.shared = spark.sparkContext.broadcast(trusses)

    def _emit(self, make: Callable, schema: str, *more: Broadcast) -> DataFrame:
        n = len(self.trusses.graph.dst)
        parts = max(self.spark.sparkContext.defaultParallelism, n // PART_ARCS)
        tops = np.linspace(0, n, parts + 1).astype(np.int64).tolist()
        shared = (self.shared, *more)

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for batch in batches:
                for part in batch.column(0).to_pylist():
                    for columns in make(*[s.value for s in shared], part / parts, (part + 1) / parts, tops[part], tops[part + 1]):
                        yield pa.RecordBatch.from_arrays([pa.array(c) for c in columns], [c.split()[0] for c in schema.split(", ")])

        return self.spark.range(0, parts, 1, parts).mapInArrow(run, schema)

    def arcs(self) -> DataFrame:
        """(src, dst, arc) of all arcs."""

        def make(held, _low, _high, first, last):
            graph = held.graph
            yield graph.keys[graph.sources(first, last)], graph.keys[graph.dst[first:last]], np.arange(first, last)

        return self._emit(make, "src long, dst long, arc long")

    def levels(self) -> DataFrame:
        """(arc, kc, kf) of all arcs."""

        def make(held, low, high, first, last):
            rest = outside(held.inside, first, last)
            yield rest, np.zeros(len(rest), np.int32), np.zeros(len(rest), np.int32)
            for kc, (some, kf) in enumerate(held.levels):
                mine = slice(int(low * len(some)), int(high * len(some)))
                yield held.inside[some[mine]], np.full(len(some[mine]), kc, np.int32), kf[mine].astype(np.int32)

        return self._emit(make, "arc long, kc int, kf int")

    def members(self, held: Entries, delta: int) -> DataFrame:
        """The table of ``with_neighbours`` of all arcs and vertices; every entry knows its neighbours, so nothing is sorted."""
        trusses = self.trusses
        n, place, alpha = len(trusses.inside), held.place, held.alpha
        new = np.concatenate([[True], place[1:] != place[:-1]])[: len(place)]
        begin = np.maximum.accumulate(np.where(new, np.arange(len(place)), 0))
        before = np.where(new, 0, np.roll(alpha, 1))
        after = np.where(np.roll(new, -1), 0, np.roll(held.beta, -1))
        wide = int(alpha.max(initial=0)) + 1
        low = np.maximum.accumulate(place * wide + np.where(alpha <= delta, alpha, 0)) - place * wide
        vid = np.where(place < n, 2 * trusses.inside[np.minimum(place, n - 1)] if n else 0, 2 * trusses.graph.keys[np.maximum(place - n, 0)] + 1)
        pos = np.arange(len(place)) - begin + 1
        rows = (vid, alpha, held.beta, held.comp, *(c.astype(np.int32) for c in (pos, before, after, low)))
        shared = self.spark.sparkContext.broadcast((held.whole, rows))
        lows = 1 if delta >= 1 else 0

        def make(trusses, entries, low, high, first, last):
            graph, (whole, rows) = trusses.graph, entries
            mine = slice(int(low * len(rows[0])), int(high * len(rows[0])))
            yield [c[mine] for c in rows]
            rest = outside(trusses.inside, first, last)
            one = np.ones(len(rest), np.int32)
            yield 2 * rest, one, one, whole[graph.sources(first, last)[rest - first]], one, 0 * one, 0 * one, lows * one

        return self._emit(make, "vid long, alpha int, beta int, comp long, pos int, before int, after int, low int", shared)

    def links(self, held: Entries) -> DataFrame:
        """The table of ``candidate_links``."""
        return step_links(materialise(self.spark.createDataFrame(self.trusses.steps(held), f"kind string, {_STEP_SCHEMA}"), "link-steps"))


def outside(inside: np.ndarray, first: int, last: int) -> np.ndarray:
    """The arcs of a range that lie in no triangle."""
    rest = np.ones(last - first, bool)
    rest[inside[slice(*np.searchsorted(inside, [first, last]))] - first] = False
    return first + np.flatnonzero(rest)
