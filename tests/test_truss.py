"""Truss frontiers over the whole parameter grid, against brute force."""

from __future__ import annotations

import pytest

from cohesion.plans import models as md
from tests.test_methods import digraph, truss

ARCS = [(a, b) for a in range(6) for b in range(6) if a != b] + [(x + 4, y + 4) for x, y in digraph(5, 7, 0.5) if x + y > 1] + [(40, 41)]
ARCS = sorted(set(ARCS))


SMALL = [(a, b) for a in range(3) for b in range(3) if a != b] + [(2, 3)]


def grid(arcs):
    """{(kc, src, dst): largest kf}, both parameters until nothing is left."""
    out, kc = {}, 0
    while truss(arcs, kc, 0):
        kf, core = 0, truss(arcs, kc, 0)
        while core := truss(core, kc, kf):
            out |= {(kc, *arc): kf for arc in core}
            kf += 1
        kc += 1
    return out


def frame(spark, arcs=ARCS):
    return spark.createDataFrame(arcs, "src long, dst long")


@pytest.mark.parametrize("arcs, method", [(ARCS, "local"), (SMALL, "local"), (SMALL, "fixpoint")])
def test_levels_grow_until_the_truss_is_empty(spark, arcs, method):
    expected = grid(arcs)
    assert arcs == SMALL or max(kc for kc, _, _ in expected) > 2 and max(expected.values()) > 4
    numbered = md.numbered_arcs(frame(spark, arcs))
    levels = md.truss_levels(numbered, method).join(numbered, "arc")
    assert {(r.kc, r.src, r.dst): r.kf for r in levels.collect()} == expected


def test_communities_beyond_two_and_four(spark):
    base = md.ArcFrontierIndex(frame(spark))
    kc, kf = 3, 6
    piece = truss(ARCS, kc, kf)
    q = min(x for a in piece for x in a)
    assert piece
    for found in (base.community(q, kc, kf), md.ArcClassIndex(base).community(q, kc, kf), md.truss_community(md.truss_index(base), base, q, kc, kf)):
        assert {tuple(r) for r in found.collect()} == piece


def test_a_bounded_index_refuses_what_it_does_not_hold(spark):
    base = md.ArcFrontierIndex(frame(spark), 2, 4)
    for kc, kf in ((3, 0), (0, 5)):
        with pytest.raises(ValueError):
            base.community(0, kc, kf)


def test_summary_of_the_truss_has_nodes_and_links(spark):
    """Every piece of every truss, through the pruned summary."""
    arcs = [(x + 10 * b, y + 10 * b) for b in range(2) for x, y in digraph(9 + b, 6, 0.7)] + [(0, 10), (10, 20), (20, 0)]
    index = md.truss_index(md.ArcFrontierIndex(frame(spark, arcs)))
    assert index.index.links.where("kept").count() and index.index.nodes().count() > 3
    for kc, kf in ((0, 0), (0, 2), (1, 0), (1, 2), (2, 3)):
        core = truss(arcs, kc, kf)
        found = {}
        for r in index.pieces(kc, kf).collect():
            found.setdefault(r.piece, set()).add((r.src, r.dst))
        assert set().union(*found.values()) == core if core else not found
        ends = [{x for arc in piece for x in arc} for piece in found.values()]
        assert sum(map(len, ends)) == len(set().union(*ends))


PATH = [(x, x + 1) for x in range(50, 60)]


@pytest.mark.parametrize("arcs", [ARCS, ARCS + PATH + [(51, 53), (9, 50)], PATH, []])
def test_trusses_of_arrays_are_those_of_the_tables(spark, arcs):
    """Levels, entries with gamma, and pruned links, arcs in no triangle among them."""
    here, there = (md.ArcFrontierIndex(frame(spark, arcs * n), method=m) for m, n in (("auto", 2), ("tables", 1)))
    assert here.tables and not there.tables
    rows = lambda df, *columns: sorted(map(tuple, df.select(*columns).collect()))
    assert rows(here.arcs, "src", "dst", "arc") == rows(there.arcs, "src", "dst", "arc")
    assert rows(here.levels, "arc", "kc", "kf") == rows(there.levels, "arc", "kc", "kf")
    if not arcs:
        return
    one, two = md.truss_index(here), md.truss_index(there)
    columns = ["vid", "alpha", "beta", "pos", "comp", "node_id", "gamma", "bar"]
    assert one.index.delta == two.index.delta
    assert rows(one.index.members, *columns) == rows(two.index.members, *columns)
    links = ["src", "dst", "mq_alpha", "mq_beta", "kind", "relation", "kept"]
    assert rows(one.index.links, *links) == rows(two.index.links, *links)


def test_more_arcs_than_triangles_may_be_listed(spark, monkeypatch):
    """A graph is not peeled by rounds because of arcs that lie in no triangle."""
    monkeypatch.setattr(md, "LOCAL_TRIANGLES", 5)
    monkeypatch.setattr(md, "ditruss", None)
    base = md.ArcFrontierIndex(frame(spark, PATH + [(1, 2), (2, 3), (3, 1)]))
    assert {tuple(r) for r in md.truss_index(base).community(1, 1, 0).collect()} == {(1, 2), (2, 3), (3, 1)}
