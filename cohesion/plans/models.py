"""Other two-parameter models: directed trusses, and a protocol for further ones."""

from __future__ import annotations

from collections.abc import Callable, Iterator
from dataclasses import dataclass
from functools import cached_property
from itertools import permutations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from cohesion.functions.columns import node_name, takes_member
from cohesion.operators.arc_arrays import ArcGraph, ArcTables, ArcTrusses, arc_triangles, listed_triangles
from cohesion.operators.components import connected_components
from cohesion.operators.frontier import frontier, gammas, predecessors
from cohesion.operators.levels import Adjacency
from cohesion.operators.links import candidate_links, prune
from cohesion.operators.nodes import assign_nodes
from cohesion.plans.index import CohesionIndex
from cohesion.session import materialise
from cohesion.sources.graphs import decode, dense_ids

#: Arcs that the driver collects as arrays (8 bytes each, about 50 while they are put in order), and triangles that are peeled as arrays.
LOCAL_ARCS = 24_000_000
LOCAL_TRIANGLES = 2_000_000


def triangles(arcs: DataFrame) -> DataFrame:
    """(kind, parts): every 3-cycle (cyclic) and transitive triangle (flow) with its three arcs (src, dst).

    Triangles are listed once from the undirected edges, each wedge at its end of lowest
    degree, so hubs do not blow up; the arcs between its corners then give its forms.
    """
    both = materialise(arcs.select(F.least("src", "dst").alias("x"), F.greatest("src", "dst").alias("y")).distinct(), "undirected")
    degree = both.select(F.explode(F.array("x", "y")).alias("n")).groupBy("n").agg(F.count("*").alias("d"))
    ranked = both.join(degree.select(F.col("n").alias("x"), F.col("d").alias("dx")), "x").join(degree.select(F.col("n").alias("y"), F.col("d").alias("dy")), "y")
    first = F.struct("dx", "x") < F.struct("dy", "y")
    low = materialise(ranked.select(F.when(first, F.col("x")).otherwise(F.col("y")).alias("p"), F.when(first, F.col("y")).otherwise(F.col("x")).alias("q")), "oriented")
    wedge = low.select("p", F.col("q").alias("a")).join(low.select("p", F.col("q").alias("b")), "p").where("a < b")
    closed = wedge.join(both.select(F.col("x").alias("a"), F.col("y").alias("b")), ["a", "b"])
    corners = materialise(closed.select(F.array_sort(F.array("p", "a", "b")).alias("t")), "triangles")
    sides = corners.select("t", F.explode(F.array(*[F.struct(F.col("t")[i].alias("src"), F.col("t")[j].alias("dst")) for i in range(3) for j in range(3) if i != j])).alias("s")).select("t", "s.src", "s.dst")
    present = sides.join(arcs.select("src", "dst"), ["src", "dst"]).groupBy("t").agg(F.collect_set(F.struct("src", "dst")).alias("arcs"))

    def arc(i: int, j: int):
        return F.struct(F.col("t")[i].alias("src"), F.col("t")[j].alias("dst"))

    forms = [("cyclic", ((i, j), (j, k), (k, i))) for i, j, k in ((0, 1, 2), (0, 2, 1))]
    forms += [("flow", ((i, j), (j, k), (i, k))) for i, j, k in permutations(range(3))]
    made = F.array(*[F.struct(F.lit(kind).alias("kind"), F.array(*[arc(*p) for p in parts]).alias("parts")) for kind, parts in forms])
    whole = F.filter(made, lambda m: F.forall(m["parts"], lambda p: F.array_contains("arcs", p)))
    return present.select(F.explode(whole).alias("m")).select("m.kind", "m.parts")


def arc_support(arcs: DataFrame) -> DataFrame:
    """(src, dst, cyclic, flow): 3-cycles and transitive triangles that hold each arc."""
    each = triangles(arcs).select("kind", F.explode("parts").alias("p"))
    counted = each.groupBy("p.src", "p.dst").agg(F.count_if(F.col("kind") == "cyclic").alias("cyclic"), F.count_if(F.col("kind") == "flow").alias("flow"))
    return arcs.select("src", "dst").join(counted, ["src", "dst"], "left").fillna(0, ["cyclic", "flow"])


def ditruss(arcs: DataFrame, kc: int, kf: int) -> DataFrame:
    """Arcs of the largest subgraph whose arcs each lie in kc cyclic and kf flow triangles at least."""
    current = materialise(arcs.select("src", "dst").distinct(), "truss")
    size = current.count()
    while size:
        kept = materialise(arc_support(current).where((F.col("cyclic") >= kc) & (F.col("flow") >= kf)).select("src", "dst"), "truss")
        before, size = size, kept.count()
        current = kept
        if size == before:
            break
    return current


@dataclass
class TwoParamModel:
    """What the index machinery needs of a model.

    core(a, b): the ids (item) of the core.  adjacency: rows (item, joint); items of a
    core that share a joint count as connected.  Parameters start at 1.
    """

    core: Callable[[int, int], DataFrame]
    adjacency: DataFrame


@dataclass
class ModelIndex:
    """The summary index of the items of a model: nodes, groups, links and locator.

    The index is built over the bipartite graph of items and joints.  A joint belongs to a
    core as soon as one of its items does, so it has a frontier, nodes and links like an
    item, and items that share a joint are connected through it.
    """

    index: CohesionIndex
    names: DataFrame

    @property
    def members(self) -> DataFrame:
        """Entries (vid = item, alpha, beta, gamma, bar, node_id) of the items."""
        rows = self.index.members.where(F.col("vid").bitwiseAND(1) == 0)
        return rows.withColumn("number", F.shiftright("vid", 1)).drop("vid").join(self.names, "number").drop("number").withColumnRenamed("item", "vid")

    def _named(self, answer: DataFrame) -> DataFrame:
        return answer.where("side = 'U'").select(F.col("key").alias("number")).join(self.names, "number").select("item")

    def core(self, a: int, b: int) -> DataFrame:
        """Items of a core, by the gamma test alone."""
        taken = self.index.members.where((F.col("alpha") >= a) & (F.col("beta") >= b) & takes_member(self.index.gamma_mode, a, b, self.index.delta))
        return self._named(decode(taken.select("vid").distinct()))

    def community(self, q: int, a: int, b: int) -> DataFrame:
        """Items connected to item q inside the core, by a walk over the summary; empty if q is not in it."""
        row = self.names.where(F.col("item") == q).head(1)
        return self._named(self.index.community(2 * row[0]["number"] if row else -2, a, b))


def index_of_levels(pairs: DataFrame, levels: DataFrame, gamma_mode: str = "bridged", prune_mode: str = "per_level") -> CohesionIndex:
    """Summary index of (item, joint) pairs and the levels (k, item, level) of items at every first parameter k.

    The table has all k, so nodes are found in the graphs of fixed k alone.
    """
    edges = materialise(pairs.select(F.col("item").alias("u"), F.col("joint").alias("v")).distinct(), "model-edges")
    upper = levels.select("k", F.lit("U").alias("side"), F.col("item").alias("key"), "level")
    reach = levels.join(edges, F.col("item") == F.col("u")).groupBy("k", "v").agg(F.max("level").alias("level"))
    by_alpha = materialise(upper.unionByName(reach.select("k", F.lit("V").alias("side"), F.col("v").alias("key"), "level")), "model-levels")
    none = by_alpha.limit(0)
    entries = materialise(frontier(by_alpha, none), "model-frontier")
    delta = entries.agg(F.max(F.least("alpha", "beta"))).first()[0] or 0
    top = entries.agg(F.max("alpha")).first()[0] or 0
    placed = materialise(assign_nodes(edges, entries, by_alpha, none, top), "model-placed")
    members = materialise(predecessors(placed, gamma_mode, delta), "model-members")
    links = materialise(prune(candidate_links(edges, members), prune_mode), "model-links")
    return CohesionIndex(members, links, delta, gamma_mode, edges)


def build_model_index(model: TwoParamModel, gamma_mode: str = "bridged", prune_mode: str = "per_level") -> ModelIndex:
    """Decompose a model by its nested cores, row by row, and build the summary index of its items.

    Items and joints get dense numbers, whatever integers they are.
    """
    spark = model.adjacency.sparkSession
    names = materialise(dense_ids(model.adjacency.select("item"), "number"), "items")
    joints = materialise(dense_ids(model.adjacency.select("joint"), "joint_number"), "joints")
    pairs = materialise(model.adjacency.join(names, "item").join(joints, "joint").select(F.col("number").alias("item"), F.col("joint_number").alias("joint")), "model-pairs")
    rows, a = spark.createDataFrame([], "k int, item long, level int"), 1
    while True:
        b, level = 1, None
        while True:
            found = materialise(model.core(a, b), "model-row")
            if not found.head(1):
                break
            part = found.select("item", F.lit(a).alias("k"), F.lit(b).alias("level"))
            level = part if level is None else level.unionByName(part)
            b += 1
        if level is None:
            break
        best = level.groupBy("k", "item").agg(F.max("level").alias("level")).join(names, "item").select("k", F.col("number").alias("item"), "level")
        rows = rows.unionByName(materialise(best, "model-levels"))
        a += 1
    return ModelIndex(index_of_levels(pairs, rows, gamma_mode, prune_mode), names)


def arc_adjacency(arcs: DataFrame) -> DataFrame:
    """(item, joint): arcs meet at the vertices they share (weak connectivity)."""
    return arcs.select(F.col("arc").alias("item"), F.explode(F.array("src", "dst")).alias("joint"))


def numbered_arcs(arcs: DataFrame) -> DataFrame:
    """(src, dst, arc): distinct arcs with dense numbers in the order of their ends."""
    return dense_ids(arcs.select("src", "dst"), "arc")


def peel_truss(corners: np.ndarray, cyclic: np.ndarray, n: int, kc: int) -> np.ndarray:
    """Largest kf of each of n arcs at cyclic parameter kc; -1: in no truss.  corners: the arcs of each triangle."""
    order, start = Adjacency._lists(corners.ravel(), n)
    count_c, count_f = (np.bincount(corners[kind].ravel(), minlength=n) for kind in (cyclic, ~cyclic))
    whole = np.ones(len(corners), dtype=bool)
    alive, level = np.ones(n, dtype=bool), np.full(n, -1)
    kf = 0
    while True:
        gone = np.flatnonzero(alive & ((count_c < kc) | (count_f < kf)))
        if not len(gone):
            rest = count_f[alive]
            if not len(rest):
                return level
            kf = int(rest.min()) + 1
            continue
        level[gone] = kf - 1
        alive[gone] = False
        cut = np.unique(Adjacency.edges_of(order, start, gone) // 3)
        cut = cut[whole[cut]]
        whole[cut] = False
        count_c = count_c - np.bincount(corners[cut[cyclic[cut]]].ravel(), minlength=n)
        count_f = count_f - np.bincount(corners[cut[~cyclic[cut]]].ravel(), minlength=n)


def local_truss_levels(arcs: DataFrame, listed: DataFrame) -> DataFrame:
    """(arc, kc, kf): the largest kf of each arc at every kc, by tasks of one kc each."""
    spark = arcs.sparkSession
    known = arcs.select("src", "dst", "arc").toPandas()
    ids = known["arc"].to_numpy()
    vertices = np.unique(known[["src", "dst"]].to_numpy())
    pair = lambda src, dst: np.searchsorted(vertices, src) * len(vertices) + np.searchsorted(vertices, dst)
    key = pair(known["src"].to_numpy(), known["dst"].to_numpy())
    order = np.argsort(key)
    ids, key = ids[order], key[order]
    ends = [F.expr(f"parts[{i}].{end}").alias(f"{end}{i}") for i in range(3) for end in ("src", "dst")]
    found = listed.select((F.col("kind") == "cyclic").alias("cyclic"), *ends).toPandas()
    corners = np.stack([np.searchsorted(key, pair(found[f"src{i}"].to_numpy(), found[f"dst{i}"].to_numpy())) for i in range(3)], axis=1)
    cyclic = found["cyclic"].to_numpy().astype(bool)
    top = int(peel_truss(corners, ~cyclic, len(ids), 0).max(initial=-1))
    shared = spark.sparkContext.broadcast((ids, corners, cyclic))

    def run(parts: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for part in parts:
            ids, corners, cyclic = shared.value
            for kc in part["kc"].tolist():
                level = peel_truss(corners, cyclic, len(ids), kc)
                some = level >= 0
                yield pd.DataFrame({"arc": ids[some], "kc": np.int32(kc), "kf": level[some].astype(np.int32)})

    numbers = spark.range(0, top + 1, 1, top + 1 or 1).select(F.col("id").cast("int").alias("kc"))
    return numbers.mapInPandas(run, "arc long, kc int, kf int")


def array_trusses(arcs: DataFrame) -> ArcTrusses | None:
    """Truss levels of arcs (repeats count once) as arrays; None if arcs or triangles are too many for them.

    Only arcs in triangles are peeled, one kc a task; the others are in the (0, 0)-truss alone.
    """
    spark = arcs.sparkSession
    arcs = materialise(arcs.select("src", "dst"), "plain-arcs")
    if arcs.count() > LOCAL_ARCS:
        arcs = materialise(arcs.distinct(), "plain-arcs")
        if arcs.count() > LOCAL_ARCS:
            return None
    table = arcs.toArrow()
    graph = ArcGraph(*(table.column(c).to_numpy() for c in ("src", "dst")))
    del table
    listed = listed_triangles(spark, graph)
    if listed.count() > LOCAL_TRIANGLES:
        return None
    found, cyclic = arc_triangles(graph, np.stack([c.to_numpy() for c in listed.toArrow().columns]))
    inside, corners = np.unique(found.ravel(), return_inverse=True)
    corners = corners.reshape(-1, 3)
    top = int(peel_truss(corners, ~cyclic, len(inside), 0).max(initial=0))
    shared = spark.sparkContext.broadcast((corners, cyclic, len(inside)))

    def run(parts: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for part in parts:
            for kc in part["id"].tolist():
                level = peel_truss(*shared.value, kc)
                some = np.flatnonzero(level >= 0)
                yield pd.DataFrame({"kc": np.int32(kc), "place": some, "kf": level[some].astype(np.int32)})

    rows = materialise(spark.range(0, top + 1, 1, top + 1).mapInPandas(run, "kc int, place long, kf int"), "truss-rows").toArrow()
    kc, place, kf = (c.to_numpy() for c in rows.columns)
    levels = []
    for k in range(top + 1):
        mine = np.flatnonzero(kc == k)
        mine = mine[np.argsort(place[mine])]
        levels.append((place[mine], kf[mine]))
    return ArcTrusses(graph, inside, levels)


def fixpoint_truss_levels(arcs: DataFrame) -> DataFrame:
    """The same table by distributed peeling inside the truss before; a value of kf that drops no arc is passed over."""
    spark = arcs.sparkSession
    rows, kc, outer = spark.createDataFrame([], "arc long, kc int, kf int"), 0, arcs.select("src", "dst")
    while True:
        outer = core = ditruss(outer, kc, 0)
        if not core.head(1):
            return rows.groupBy("arc", "kc").agg(F.max("kf").alias("kf"))
        while core.head(1):
            kf = arc_support(core).agg(F.min("flow")).first()[0]
            rows = rows.unionByName(core.join(arcs, ["src", "dst"]).select("arc", F.lit(kc).alias("kc"), F.lit(kf).cast("int").alias("kf")))
            core = ditruss(core, kc, kf + 1)
        kc += 1


def truss_levels(arcs: DataFrame, method: str = "auto") -> DataFrame:
    """(arc, kc, kf) of numbered arcs, both parameters growing until the truss is empty."""
    if method == "fixpoint":
        return fixpoint_truss_levels(arcs)
    listed = materialise(triangles(arcs), "triangle-arcs")
    if method == "local" or max(arcs.count(), listed.count()) <= LOCAL_TRIANGLES:
        return local_truss_levels(arcs, listed)
    return fixpoint_truss_levels(arcs)


class ArcFrontierIndex:
    """Arc frontiers of the directed truss; a search walks arcs that pass the membership test.

    Frontiers are whole.  A caller that needs small parameters only may name kc_max and
    kf_max; a query beyond them then raises.
    """

    def __init__(self, arcs: DataFrame, kc_max: int | None = None, kf_max: int | None = None, method: str = "auto"):
        trusses = array_trusses(arcs) if method == "auto" else None
        self.tables = trusses and ArcTables(arcs.sparkSession, trusses)
        self.arcs = materialise(self.tables.arcs() if self.tables else numbered_arcs(arcs.distinct()), "arcs")
        self.kc_max, self.kf_max = kc_max, kf_max

    @cached_property
    def levels(self) -> DataFrame:
        """(arc, kc, kf), at their first use."""
        levels = self.tables.levels() if self.tables else truss_levels(self.arcs)
        if self.kc_max is not None:
            levels = levels.where(F.col("kc") <= self.kc_max)
        if self.kf_max is not None:
            levels = levels.withColumn("kf", F.least("kf", F.lit(self.kf_max)))
        return materialise(levels, "truss-levels")

    @cached_property
    def pairs(self) -> DataFrame:
        """(arc, pairs): frontiers as arrays, at their first use."""
        return materialise(self.levels.groupBy("arc").agg(F.array_sort(F.collect_list(F.struct("kc", "kf"))).alias("pairs")), "arc-frontiers")

    def check(self, kc: int, kf: int) -> None:
        for name, k, most in (("kc", kc, self.kc_max), ("kf", kf, self.kf_max)):
            if most is not None and k > most:
                raise ValueError(f"{name}={k} is beyond {most}, to which this index was built")

    def core(self, kc: int, kf: int) -> DataFrame:
        """(src, dst, arc) of the truss."""
        self.check(kc, kf)
        member = self.levels.where((F.col("kc") == kc) & (F.col("kf") >= kf)).select("arc")  # one row an arc and kc
        return self.arcs.join(member, "arc", "left_semi").select("src", "dst", "arc")

    def community(self, vertex: int, kc: int, kf: int) -> DataFrame:
        """(src, dst) of the weakly connected piece of the truss at a vertex."""
        core = materialise(self.core(kc, kf), "truss-core")
        labels = materialise(connected_components(core, "src", "dst"), "truss-labels")
        home = labels.where(F.col("vertex") == vertex).select("component")
        inside = labels.join(home, "component", "left_semi").select(F.col("vertex").alias("src"))
        return core.join(inside, "src", "left_semi").select("src", "dst")


class ArcClassIndex:
    """Arcs merged by equal frontier and connection into classes; a search walks classes."""

    def __init__(self, base: ArcFrontierIndex):
        self.base = base
        named = base.pairs.join(base.arcs, "arc").withColumn("class", F.to_json("pairs"))
        ends = named.select("arc", "class", F.explode(F.array("src", "dst")).alias("n"))
        tied = ends.join(ends.groupBy("n", "class").agg(F.min("arc").alias("hub")), ["n", "class"])
        labels = materialise(connected_components(tied.select(F.col("arc").alias("x"), F.col("hub").alias("y")), "x", "y"), "class-labels")
        rows = named.join(labels, F.col("arc") == F.col("vertex"), "left").select("arc", "src", "dst", "pairs", F.coalesce("component", "arc").alias("class"))
        self.members = materialise(rows, "arc-classes")
        touch = self.members.select("class", F.explode(F.array("src", "dst")).alias("n")).distinct()
        self.touch = materialise(touch, "class-touch")
        self.classes = materialise(self.members.groupBy("class").agg(F.first("pairs").alias("pairs"), F.count("*").alias("n_arcs")), "classes")

    def community(self, vertex: int, kc: int, kf: int) -> DataFrame:
        self.base.check(kc, kf)
        member = self.classes.where(F.exists("pairs", lambda p: (p["kc"] >= kc) & (p["kf"] >= kf))).select("class")
        inside = materialise(self.touch.join(member, "class", "left_semi"), "touch")
        labels = materialise(connected_components(inside.select((F.col("class") * 2).alias("x"), (F.col("n") * 2 + 1).alias("y")), "x", "y"), "labels")
        home = labels.where(F.col("vertex") == 2 * vertex + 1).select("component")
        found = labels.join(home, "component", "left_semi").where("vertex % 2 = 0").select(F.shiftright("vertex", 1).alias("class"))
        return self.members.join(found, "class", "left_semi").select("src", "dst")


@dataclass
class TrussIndex:
    """Summary index of the directed truss: items are arcs, joints the vertices they meet at."""

    arcs: DataFrame
    index: CohesionIndex

    def community(self, vertex: int, kc: int, kf: int) -> DataFrame:
        """(src, dst) of the weakly connected piece of the (kc, kf)-truss at a vertex, by a walk over the summary."""
        if vertex < 0:
            return self.arcs.select("src", "dst").limit(0)
        found = self.index.community(2 * vertex + 1, kc + 1, kf + 1)
        return self.arcs.join(found.where("side = 'U'").select(F.col("key").alias("arc")), "arc", "left_semi").select("src", "dst")

    def pieces(self, kc: int, kf: int) -> DataFrame:
        """(piece, src, dst) of all pieces of a truss; piece is the least arc number of each."""
        found = self.index.core_search(kc + 1, kf + 1).where("side = 'U'")
        found = materialise(found.select("comp", F.col("key").alias("arc")), "pieces")  # of known size, so few of them meet the arcs without a shuffle
        least = found.groupBy("comp").agg(F.min("arc").alias("piece"))
        return found.join(self.arcs, "arc").join(least, "comp").select("piece", "src", "dst")


def truss_index(frontiers: ArcFrontierIndex, gamma_mode: str = "bridged", prune_mode: str = "per_level") -> TrussIndex:
    """The summary index over (kc, kf), both shifted by one so that 0 is a parameter."""
    whole = frontiers.kc_max is None and frontiers.kf_max is None
    if frontiers.tables and whole:
        return TrussIndex(frontiers.arcs, array_truss_index(frontiers, gamma_mode, prune_mode))
    levels = frontiers.levels.select((F.col("kc") + 1).alias("k"), F.col("arc").alias("item"), (F.col("kf") + 1).alias("level"))
    return TrussIndex(frontiers.arcs, index_of_levels(arc_adjacency(frontiers.arcs), levels, gamma_mode, prune_mode))


def array_truss_index(frontiers: ArcFrontierIndex, gamma_mode: str, prune_mode: str) -> CohesionIndex:
    """The tables of ``index_of_levels`` over arcs and vertices, from arrays."""
    tables = frontiers.tables
    held = tables.trusses.entries()
    delta = int(np.minimum(held.alpha, held.beta).max(initial=min(1, len(tables.trusses.graph.dst))))
    placed = materialise(tables.members(held, delta), "model-members").withColumn("node_id", node_name(F.col("alpha"), F.col("beta"), F.col("comp")))
    pairs = arc_adjacency(frontiers.arcs).select(F.col("item").alias("u"), F.col("joint").alias("v"))
    return CohesionIndex(gammas(placed, gamma_mode, delta), lambda: materialise(prune(tables.links(held), prune_mode), "model-links"), delta, gamma_mode, pairs)


def truss_community(index: TrussIndex, frontiers: ArcFrontierIndex, vertex: int, kc: int, kf: int) -> DataFrame:
    """(src, dst) of the piece of the (kc, kf)-truss at a vertex, through the summary."""
    frontiers.check(kc, kf)
    return index.community(vertex, kc, kf)


def undirected_core_model(edges: DataFrame) -> TwoParamModel:
    """A plug-in of ours: items are vertices; core(a, b) keeps vertices with degree a that lie on edges with b common neighbours."""
    both = edges.select("u", "v").where("u != v").select(F.least("u", "v").alias("x"), F.greatest("u", "v").alias("y")).distinct()

    def core(a: int, b: int) -> DataFrame:
        current = materialise(both, "plug")
        size = current.count()
        while size:
            turned = current.unionByName(current.select(F.col("y").alias("x"), F.col("x").alias("y")))
            common = turned.select(F.col("x").alias("m"), F.col("y").alias("x")).join(turned.select(F.col("x").alias("m"), "y"), "m").where("x < y")
            counts = common.groupBy("x", "y").agg(F.count("*").alias("n"))
            strong = current.join(counts, ["x", "y"], "left").where(F.coalesce("n", F.lit(0)) >= b - 1).select("x", "y")
            degree = strong.select(F.explode(F.array("x", "y")).alias("w")).groupBy("w").agg(F.count("*").alias("n")).where(F.col("n") >= a).select("w")
            kept = materialise(strong.join(degree, F.col("x") == F.col("w"), "left_semi").join(degree, F.col("y") == F.col("w"), "left_semi").select("x", "y"), "plug")
            before, size = size, kept.count()
            current = kept
            if size == before:
                break
        return current.select(F.explode(F.array("x", "y")).alias("item")).distinct()

    edges_numbered = dense_ids(both, "joint")
    return TwoParamModel(core, edges_numbered.select(F.explode(F.array("x", "y")).alias("item"), "joint"))


__all__ = ["triangles", "arc_support", "ditruss", "truss_levels", "TwoParamModel", "ModelIndex", "build_model_index", "ArcFrontierIndex", "ArcClassIndex", "TrussIndex", "truss_index", "truss_community", "undirected_core_model", "node_name"]
