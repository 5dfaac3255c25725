"""Levels and components of a whole graph held as arrays, shared by the indexes of one edge set."""

from __future__ import annotations

import random

import numpy as np
import pytest
from pyspark.sql import functions as F

from cohesion.contract import graph_cases as cases
from cohesion.operators.frontier import frontier
from cohesion.operators.levels import Adjacency, array_delta, core_levels, peel_levels
from cohesion.operators.links import array_links, candidate_links
from cohesion.operators.nodes import TASK_EDGES, array_entries, assign_nodes, entries_at, graph_labels, threshold_labels
from cohesion.plans import baselines
from cohesion.plans.baselines import FrontierIndex, LevelListIndex, LevelTreeIndex
from cohesion.plans.index import build_index, membership
from cohesion.session import materialise, simple_edges
from cohesion.sources import graphs as gr


def some_edges(seed: int) -> list[tuple[int, int]]:
    rng = random.Random(seed)
    return sorted({(rng.randrange(30) * 7, 3 * block + rng.randrange(9)) for block in range(6) for _ in range(35)})


def core(edges, alpha, beta):
    while True:
        up, low = ({x for x in {e[i] for e in edges} if sum(e[i] == x for e in edges) >= least} for i, least in ((0, alpha), (1, beta)))
        kept = [e for e in edges if e[0] in up and e[1] in low]
        if len(kept) == len(edges):
            return kept
        edges = kept


@pytest.mark.parametrize("seed", [1, 2])
def test_peeled_levels_are_those_of_the_cores(seed):
    edges = some_edges(seed)
    graph = Adjacency(*np.array(edges).T)
    for g, rows in ((graph, edges), (graph.turned(), [e[::-1] for e in edges])):
        for k in (1, 2, 4):
            up, low = peel_levels(g, k)
            for beta in range(1, max(low) + 2):
                left = core(rows, k, beta)
                assert {x for x, _ in left} == set(g.keys_u[up >= beta].tolist()) and {y for _, y in left} == set(g.keys_v[low >= beta].tolist())
    delta = array_delta(graph)
    assert core(edges, delta, delta) and not core(edges, delta + 1, delta + 1)


def test_graph_labels_are_threshold_labels():
    edges = some_edges(3)
    graph = Adjacency(*np.array(edges).T)
    up, low = peel_levels(graph, 2)
    u, v = np.array(edges).T
    level = np.minimum(up[np.searchsorted(graph.keys_u, u)], low[np.searchsorted(graph.keys_v, v)])
    inside, asked = level > 0, np.unique(low[low > 0])
    plain = {t: dict(zip(x.tolist(), c.tolist())) for t, x, c in threshold_labels(2 * u[inside], 2 * v[inside] + 1, level[inside], asked)}
    for t, vertices, comp in graph_labels(graph, up, low, asked):
        found = dict(zip(vertices.tolist(), comp.tolist()))
        assert {x: found[x] for x in plain[t]} == plain[t]


def test_indexes_of_one_edge_table_share_levels_nodes_and_links(spark):
    edges = simple_edges(spark.createDataFrame(some_edges(4), gr.EDGE_SCHEMA))
    one, two = build_index(edges, "alpha", "none"), build_index(edges, "threshold")
    assert one.edges is two.edges and one.levels[0] is two.levels[0]
    columns = ["vid", "alpha", "beta", "comp", "node_id"]
    assert sorted(one.members.select(*columns).collect()) == sorted(two.members.select(*columns).collect())
    assert one.links.count() == two.links.count() >= two.links.where("kept").count()


def test_levels_at_fixed_beta_add_nothing_up_to_delta(spark):
    by_alpha, by_beta, delta = core_levels(spark.createDataFrame(some_edges(5), gr.EDGE_SCHEMA))
    assert sorted(frontier(by_alpha, by_beta).collect()) == sorted(frontier(by_alpha, by_beta, delta).collect())


def test_inserted_pairs_meet_by_residue(spark, monkeypatch):
    edges = spark.createDataFrame([(u, v) for u in range(1, 160) for v in range(90) if (u + v) % 5 == 0], gr.EDGE_SCHEMA)
    monkeypatch.setattr(cases, "edges", lambda *_: edges)
    found = cases._inserts(spark, "")
    present = {tuple(r) for r in edges.collect()}
    wanted = {(u, v) for u, _ in present for _, v in present if (u * 13 + v * 7) % 389 == 11} - present
    assert wanted and sorted(map(tuple, found.collect())) == sorted(wanted)
    plan = found._jdf.queryExecution().optimizedPlan().toString()
    assert "Join Cross" not in plan and "rest#" in plan


@pytest.mark.parametrize("seed", [6, 7])
def test_entries_and_links_of_arrays_are_those_of_the_tables(spark, seed):
    edges = simple_edges(spark.createDataFrame(some_edges(seed) + [(1000 + i, 1000) for i in range(9)], gr.EDGE_SCHEMA))
    found, delta = array_entries(edges)
    found = materialise(found, "entries")
    by_alpha, by_beta, _ = core_levels(edges)
    placed = assign_nodes(edges, materialise(frontier(by_alpha, by_beta, delta), "pairs"), by_alpha, by_beta, delta, reduce=True)
    placed = materialise(placed, "placed")
    columns = ["vid", "alpha", "beta", "comp"]
    assert sorted(map(tuple, found.select(*columns).collect())) == sorted(map(tuple, placed.select(*columns).collect()))
    links = ["src", "dst", "mq_alpha", "mq_beta", "relation", "kind"]
    here, there = array_links(edges, found), candidate_links(edges, placed)
    assert here.count() and sorted(map(tuple, here.select(*links).collect())) == sorted(map(tuple, there.select(*links).collect()))


def test_links_are_made_at_their_first_use(spark):
    edges = simple_edges(spark.createDataFrame(some_edges(8), gr.EDGE_SCHEMA))
    index = build_index(edges)
    assert index.members.count() and not [key for key in edges._derived if key[0] in ("links", "kept", "levels")]
    assert index.links.where("kept").count() and ("kept", "local", "per_level") in edges._derived


def test_core_of_an_index_is_the_peeled_core(spark):
    edges = simple_edges(spark.createDataFrame(some_edges(9), gr.EDGE_SCHEMA))
    for mode in ("alpha", "threshold", "bridged"):
        index = build_index(edges, mode)
        for a, b in ((1, 1), (2, 3), (4, 2), (9, 9)):
            left = core(some_edges(9), a, b)
            assert sorted(r.vid for r in index.core(a, b).collect()) == sorted({2 * u for u, _ in left} | {2 * v + 1 for _, v in left})


def test_no_edges_give_an_empty_index(spark):
    index = build_index(spark.createDataFrame([], gr.EDGE_SCHEMA))
    assert index.members.count() == index.links.count() == index.delta == 0


def test_level_trees_of_arrays_are_those_of_the_tables(spark):
    edges = simple_edges(spark.createDataFrame(some_edges(10), gr.EDGE_SCHEMA))
    here, there = LevelTreeIndex(edges), LevelTreeIndex(edges, TASK_EDGES - 1)
    columns = ["dim", "k", "vid", "level", "comp", "up_level"]
    assert sorted(map(tuple, here.members.select(*columns).collect())) == sorted(map(tuple, there.members.select(*columns).collect()))


def test_labels_walked_on_the_driver_are_those_of_frames(spark, monkeypatch):
    index = build_index(simple_edges(spark.createDataFrame(some_edges(11), gr.EDGE_SCHEMA)))
    pairs = spark.createDataFrame([(1, 1), (3, 2), (4, 4)], "qa int, qb int")
    columns = ["qa", "qb", "vid", "alpha", "label"]
    walked = sorted(map(tuple, index._region(pairs)[0].select(*columns).collect()))
    monkeypatch.setattr(type(index), "_walked", lambda *_: None)
    assert walked and walked == sorted(map(tuple, index._region(pairs)[0].select(*columns).collect()))


def test_runs_of_parameters_give_the_entries_of_single_ones():
    graph = Adjacency(*np.array(some_edges(12)).T)
    delta = array_delta(graph)
    for turn in (False, True):
        together = list(entries_at(graph, range(1, delta + 1), delta, turn))
        for k, *found in together:
            ((_, *single),) = entries_at(graph, range(k, k + 1), delta, turn)
            assert all((x == y).all() for x, y in zip(found, single))


def test_sweeps_take_entries_without_components(spark, monkeypatch):
    """Sizes along a sweep are those of the peeled cores, and no index is built for them."""
    edges = simple_edges(spark.createDataFrame(some_edges(13), gr.EDGE_SCHEMA))
    monkeypatch.setattr(cases, "edges", lambda *_: edges)
    pairs = [(1, 1), (2, 3), (4, 2), (9, 9)]
    rows = lambda: sorted(tuple(r) for r in cases._sweep("g", pairs)(spark, "").select("step", "vertices", "edges").collect())
    left = [core(some_edges(13), *p) for p in pairs]
    expected = [(i, len({u for u, _ in c}) + len({v for _, v in c}), len(c)) for i, c in enumerate(left)]
    assert rows() == expected and ("placed", "local") not in edges._derived
    build_index(edges)
    edges._derived.pop("membership")
    assert rows() == expected and "membership" not in edges._derived


def test_frontiers_without_components_are_those_of_the_index(spark):
    edges = simple_edges(spark.createDataFrame(some_edges(14), gr.EDGE_SCHEMA))
    columns = ["vid", "alpha", "beta", "pos", "gamma", "bar"]
    found, delta = membership(edges)
    index = build_index(edges)
    assert delta == index.delta and sorted(map(tuple, found.select(*columns).collect())) == sorted(map(tuple, index.members.select(*columns).collect()))


def test_lists_and_trees_are_written_in_order_by_their_tasks(spark, monkeypatch):
    """No level table and no shuffle of the lists and trees; rows are those of the level tables."""
    edges = simple_edges(spark.createDataFrame(some_edges(15), gr.EDGE_SCHEMA))
    tables = LevelListIndex(edges, arrays=False)
    monkeypatch.setattr(baselines, "core_levels", None)
    lists, trees, fronts = LevelListIndex(edges), LevelTreeIndex(edges), FrontierIndex(edges)
    rows = lambda df: sorted(map(tuple, df.select("dim", "k", "vid", "level").collect()))
    assert rows(lists.lists) == rows(tables.lists) == rows(trees.members) and lists.delta == tables.delta
    assert fronts.stored() == build_index(edges).members.count()
    for rows_of, column, sign in ((lists.lists, "level", -1), (trees.members, "pre", 1)):
        for (part,) in rows_of.select(F.spark_partition_id()).distinct().collect():
            inside = [tuple(r) for r in rows_of.where(F.spark_partition_id() == part).select("dim", "k", column).collect()]
            for dim, k in {r[:2] for r in inside}:
                own = [sign * r[2] for r in inside if r[:2] == (dim, k)]
                assert own == sorted(own)


def test_arrays_in_files_are_those_of_the_driver(spark, monkeypatch):
    """Beyond ``DRIVER_EDGES`` the driver collects neither edges nor entries."""
    from cohesion.operators import array_files, levels, links
    from cohesion.operators.levels import shared_graph

    edges = simple_edges(spark.createDataFrame(some_edges(16) + [(1000 + i, 1000) for i in range(9)], gr.EDGE_SCHEMA))
    whole, delta = shared_graph(edges)
    entries = materialise(array_entries(edges)[0], "entries")
    columns = ["src", "dst", "mq_alpha", "mq_beta", "relation", "kind"]
    expected = sorted(map(tuple, array_links(edges, entries).select(*columns).collect()))
    monkeypatch.setattr(levels, "DRIVER_EDGES", 0)
    for module in (levels, links):
        monkeypatch.setattr(module, "PART_ROWS", 40)
    monkeypatch.setattr(array_files, "PACK_ROWS", 30)
    edges._derived.pop("graph")
    mapped, found = shared_graph(edges)
    assert isinstance(mapped, array_files.Shared) and found == delta
    for name in ("keys_u", "keys_v", "start_u", "start_v", "place_u", "place_v", "vids"):
        assert (getattr(mapped.value, name) == getattr(whole.value, name)).all()
    for start, near in (("start_u", "near_u"), ("start_v", "near_v")):
        for a, b in zip(getattr(whole.value, start)[:-1], getattr(whole.value, start)[1:]):
            assert sorted(getattr(whole.value, near)[a:b]) == getattr(mapped.value, near)[a:b].tolist()
    monkeypatch.setattr(links, "Staircases", type("Mapped", (links.Staircases,), {"__init__": None}))
    assert expected == sorted(map(tuple, array_links(edges, entries).select(*columns).collect()))


def test_peels_in_batches_are_those_at_once(monkeypatch):
    from cohesion.operators import levels

    graph = Adjacency(*np.array(some_edges(17)).T)
    whole = [peel_levels(graph, k) for k in (1, 2, 4)]
    monkeypatch.setattr(levels, "PEEL_BATCH", 5)
    for k, (up, low) in zip((1, 2, 4), whole):
        again = peel_levels(graph, k)
        assert (again[0] == up).all() and (again[1] == low).all()
