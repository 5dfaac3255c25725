"""Search, comparison indexes, maintenance and directed models against brute force."""

from __future__ import annotations

import random

import pytest

from cohesion.operators import peel
from cohesion.plans import baselines as bl
from cohesion.plans import maintain as mt
from cohesion.plans import models as md
from cohesion.plans.index import build_index
from cohesion.plans.planar import PlanarIndex
from tests import graphs


def frame(spark, edges):
    return spark.createDataFrame(edges, "u long, v long")


def vids(df):
    rows = [r.vid for r in df.collect()]
    assert len(rows) == len(set(rows))
    return set(rows)


EDGES = graphs.blocks(21)


@pytest.fixture(scope="module")
def pairs():
    cores = graphs.all_pairs(EDGES)
    split = [p for p, part in cores.items() if len(set(graphs.components(part).values())) > 1]
    return cores, (split or list(cores))[-1]


@pytest.mark.parametrize("kind", ["online", "local", "summary", "planar", bl.LevelListIndex, bl.LevelTreeIndex, bl.FrontierIndex, bl.NestedTreeIndex])
def test_every_method_gives_the_same_components(spark, pairs, kind):
    cores, (a, b) = pairs
    labels = graphs.components(cores[a, b])
    q = max(labels)
    expected = {v for v, c in labels.items() if c == labels[q]}
    edges = frame(spark, EDGES)
    if kind == "online":
        assert vids(peel.community_online(edges, q, a, b)) == expected
    elif kind == "local":
        assert vids(peel.community_local(edges, q, a, b)) == expected
    elif kind == "planar":
        assert {r.vid: r.comp for r in PlanarIndex.build(build_index(edges)).core_search(a, b).collect()} == labels
    else:
        found = build_index(edges) if kind == "summary" else kind(edges)
        assert vids(found.community(q, a, b)) == expected
        assert {r.vid: r.comp for r in found.core_search(a, b).collect()} == labels
        if kind != "summary":
            assert found.fetched(q, a, b) >= len(expected) and found.stored() > 0


def test_swapped_sides_give_the_same_vertices(spark, pairs):
    cores, (a, b) = pairs
    turned = build_index(frame(spark, [(v, u) for u, v in EDGES]))
    assert {r.vid ^ 1 for r in turned.core_search(b, a).collect()} == set(graphs.components(cores[a, b]))


def test_batch_of_queries(spark, pairs):
    cores, (a, b) = pairs
    labels = graphs.components(cores[a, b])
    whole = graphs.components(cores[1, 1])
    asked = [(i, q, a, b) for i, q in enumerate(sorted(labels)[:5])] + [(90, max(whole), 1, 1), (91, 10**6, 1, 1)]
    out = build_index(frame(spark, EDGES)).communities(spark.createDataFrame(asked, "qid long, q long, alpha int, beta int"))
    found = {}
    for r in out.collect():
        found.setdefault(r.qid, []).append(r.vid)
    for qid, q, x, y in asked:
        of = labels if (x, y) == (a, b) else whole
        assert sorted(found.get(qid, [])) == sorted(v for v, c in of.items() if q in of and c == of[q])


WORKED = graphs.WORKED_EDGES


@pytest.mark.parametrize(
    "inserts, deletes",
    [([(5, 2)], None), (None, [(4, 4)]), (None, [(6, 6)]), ([(9, 9), (9, 1)], None), (None, WORKED[:4]), ([(20, 20)], WORKED), ([(1, 1)], [(1, 1)])],
)
def test_maintenance_equals_rebuild(spark, inserts, deletes):
    base = build_index(frame(spark, WORKED + [(50, 50), (51, 50)]))
    args = [frame(spark, x) if x else None for x in (inserts, deletes)]
    changed = mt.maintain(base, *args).index
    fresh = mt.rebuild(base.edges, *args)
    columns = ["vid", "alpha", "beta", "node_id", "gamma", "bar"]
    assert {tuple(r) for r in changed.members.select(*columns).collect()} == {tuple(r) for r in fresh.members.select(*columns).collect()}
    assert changed.delta == fresh.delta
    links = ["src", "dst", "mq_alpha", "mq_beta", "kept"]
    assert {tuple(r) for r in changed.links.select(*links).collect()} == {tuple(r) for r in fresh.links.select(*links).collect()}


def support(arcs):
    arcs = set(arcs)
    out = {}
    nodes = {x for a in arcs for x in a}
    for s, t in arcs:
        cyclic = sum((t, w) in arcs and (w, s) in arcs for w in nodes)
        flow = sum(((s, w) in arcs and (w, t) in arcs) + ((s, w) in arcs and (t, w) in arcs) + ((w, s) in arcs and (w, t) in arcs) for w in nodes)
        out[s, t] = (cyclic, flow)
    return out


def truss(arcs, kc, kf):
    arcs = set(arcs)
    while True:
        kept = {a for a, (c, f) in support(arcs).items() if c >= kc and f >= kf}
        if kept == arcs:
            return arcs
        arcs = kept


def digraph(seed: int, n: int = 8, p: float = 0.35):
    rng = random.Random(seed)
    return [(a, b) for a in range(n) for b in range(n) if a != b and rng.random() < p]


CASES = [[(0, 1), (1, 2), (2, 0)], [(0, 1), (1, 2), (0, 2)], [(a, b) for a in range(4) for b in range(4) if a != b], digraph(1), digraph(2)]


@pytest.mark.parametrize("arcs", CASES)
def test_arc_support(spark, arcs):
    df = spark.createDataFrame(arcs, "src long, dst long")
    assert {(r.src, r.dst): (r.cyclic, r.flow) for r in md.arc_support(df).collect()} == support(arcs)


def test_trusses_and_their_indexes(spark):
    arcs = digraph(5, 9, 0.45) + [(x + 20, y + 20) for x, y in digraph(6, 5, 0.7)]
    df = spark.createDataFrame(arcs, "src long, dst long")
    kc, kf = 1, 2
    expected = truss(arcs, kc, kf)
    assert {tuple(r) for r in md.ditruss(df, kc, kf).collect()} == expected
    base = md.ArcFrontierIndex(df, 2, 3)
    q = max(x for a in expected for x in a)
    near, seen = {q}, set()
    while near != seen:
        seen = set(near)
        near |= {x for a in expected if set(a) & near for x in a}
    piece = {a for a in expected if set(a) & near}
    summary = md.truss_index(base)
    for found in (base.community(q, kc, kf), md.ArcClassIndex(base).community(q, kc, kf), md.truss_community(summary, base, q, kc, kf)):
        assert {tuple(r) for r in found.collect()} == piece


def test_dicore(spark):
    arcs = digraph(9, 10, 0.4)
    kept = set(arcs)
    while True:
        good = {x for x in range(10) if sum(t == x for _, t in kept) >= 2 and sum(s == x for s, _ in kept) >= 2}
        left = {a for a in kept if set(a) <= good}
        if left == kept:
            break
        kept = left
    assert {tuple(r) for r in peel.dicore(spark.createDataFrame(arcs, "src long, dst long"), 2, 2).collect()} == kept


def test_plug_in_model(spark):
    rng = random.Random(4)
    edges = sorted({tuple(sorted(rng.sample(range(8), 2))) for _ in range(16)})
    model = md.undirected_core_model(spark.createDataFrame(edges, "u long, v long"))
    index = md.build_model_index(model)
    for a, b in ((1, 1), (2, 1), (2, 2)):
        core = {r.item for r in model.core(a, b).collect()}
        assert {r.item for r in index.core(a, b).collect()} == core
        if core:
            near, seen = {max(core)}, set()
            while near != seen:
                seen = set(near)
                near |= {x for e in edges if set(e) <= core and set(e) & near for x in e}
            assert {r.item for r in index.community(max(core), a, b).collect()} == near
