from __future__ import annotations

import pytest

from cohesion.operators import levels as lv
from cohesion.operators.frontier import clusters, frontier, predecessors
from cohesion.plans.index import CohesionIndex, build_index
from tests import graphs


def frame(spark, edges):
    return spark.createDataFrame(edges, "u long, v long")


def vid(name: str) -> int:
    return 2 * int(name[1:]) + (name[0] == "v")


def name(v: int) -> str:
    return f"{'v' if v % 2 else 'u'}{v // 2}"


FRONTIERS = {
    "u1 u2 v2 v3": ([(1, 4), (3, 3), (4, 2)], [0, 1, 3]),
    "u3": ([(1, 4), (3, 3)], [0, 1]),
    "u4": ([(1, 4), (2, 3), (4, 1)], [0, 1, 2]),
    "u5": ([(1, 4)], [0]),
    "u6 v7 v8": ([(2, 3), (3, 1)], [0, 2]),
    "u7 u8": ([(2, 3)], [0]),
    "v1": ([(3, 3), (4, 2)], [0, 3]),
    "v4": ([(2, 3), (4, 2)], [0, 2]),
    "v5": ([(4, 1)], [0]),
    "v6": ([(2, 2), (4, 1)], [0, 2]),
}


@pytest.fixture(scope="module")
def worked(spark):
    return frame(spark, graphs.WORKED_EDGES)


def test_frontiers_of_the_worked_example(worked):
    by_alpha, by_beta, delta = lv.core_levels(worked)
    assert delta == 3
    rows = predecessors(frontier(by_alpha, by_beta), "alpha").collect()
    found = {}
    for r in sorted(rows, key=lambda r: (r.vid, r.alpha)):
        found.setdefault(name(r.vid), []).append(((r.alpha, r.beta), r.gamma))
    expected = {v: list(zip(*pair)) for vs, pair in FRONTIERS.items() for v in vs.split()}
    assert found == expected


@pytest.mark.parametrize("mode, n", [("alpha", 12), ("threshold", 10), ("bridged", 12)])
def test_groups_and_queries_of_the_worked_example(worked, mode, n):
    index = build_index(worked, mode)
    assert index.groups().count() == n
    assert index.nodes().count() == 8
    assert index.links.count() == 12
    assert index.links.where("kept").count() == 7
    answer = {name(r.vid) for r in index.community(vid("u2"), 1, 3).collect()}
    assert answer == {"u1", "u2", "u3", "u4", "u5", "v1", "v2", "v3", "v4"}
    assert index.community(vid("v5"), 1, 2).count() == 0
    access = index.access(vid("u1"), 1, 2)
    assert access["answer"] == 15
    assert access["fetched"] == {"alpha": 15, "threshold": 21, "bridged": 15}[mode]
    comps = index.core_search(1, 3).collect()
    assert {r.comp for r in comps} == {vid("u1"), vid("u6")}


def test_clusters_hold_every_entry(worked):
    by_alpha, by_beta, _ = lv.core_levels(worked)
    pred = predecessors(frontier(by_alpha, by_beta), "alpha")
    assert sum(r.n for r in clusters(pred).collect()) == 33


def test_clusters_name_their_members(worked):
    by_alpha, by_beta, _ = lv.core_levels(worked)
    found = {(r.alpha, r.beta, r.gamma): r for r in clusters(predecessors(frontier(by_alpha, by_beta), "alpha")).collect()}
    expected = {}
    for vs, (pairs, before) in FRONTIERS.items():
        for pair, gamma in zip(pairs, before):
            expected.setdefault((*pair, gamma), []).extend(map(vid, vs.split()))
    assert {key: r.members for key, r in found.items()} == {key: sorted(vids) for key, vids in expected.items()}
    assert all(r.n == len(r.members) for r in found.values())


@pytest.mark.parametrize("make, seed", [(graphs.blocks, 1), (graphs.blocks, 2), (graphs.sparse, 3), (graphs.sparse, 4)])
def test_levels_agree_with_peeling(spark, make, seed):
    edges = make(seed)
    cores = graphs.all_pairs(edges)
    df = frame(spark, edges)
    _, delta = lv.local_levels(df)
    assert delta == max(min(p) for p in cores) == lv.degeneracy(df)
    expected = {}
    for (a, b), part in cores.items():
        if a <= delta:
            for u, v in part:
                for key in ((a, "U", u), (a, "V", v)):
                    expected[key] = max(expected.get(key, 0), b)
    for levels in (lv.local_levels(df)[0], lv.fixpoint_levels(df, list(range(1, delta + 1)))):
        assert {(r.k, r.side, r.key): r.level for r in levels.collect()} == expected


@pytest.mark.parametrize("make, seed, bound", [(graphs.blocks, 1, 0), (graphs.sparse, 3, lv.LOCAL_EDGES)])
def test_catalog_counts_components(spark, make, seed, bound, monkeypatch):
    from cohesion.operators import nodes

    edges = make(seed)
    expected = {pair: (len({u for u, _ in part}), len({v for _, v in part}), len(set(graphs.components(part).values()))) for pair, part in graphs.all_pairs(edges).items()}
    df = lv.simple_edges(frame(spark, edges))
    monkeypatch.setattr(nodes, "LOCAL_EDGES", bound)
    assert {(r.alpha, r.beta): (r.n_u, r.n_v, r.n_comp) for r in lv.core_catalog(*lv.core_levels(df), df).collect()} == expected


def check_everything(index: CohesionIndex, edges, exact: bool = True):
    """Every component of every core comes back from any of its vertices, each vertex once."""
    members = index.members.collect()
    kept = [(r.src, r.dst, r.mq_alpha, r.mq_beta) for r in index.links.where("kept").collect()]
    for (a, b), part in graphs.all_pairs(edges).items():
        labels = graphs.components(part)
        near = {}
        for s, t, x, y in kept:
            if x >= a and y >= b:
                near.setdefault(s, set()).add(t)
                near.setdefault(t, set()).add(s)
        for comp in set(labels.values()):
            start = next(m.node_id for m in members if m.vid == comp and m.alpha >= a and m.beta >= b)
            seen, queue = {start}, [start]
            while queue:
                for other in near.get(queue.pop(), ()):
                    if other not in seen:
                        seen.add(other)
                        queue.append(other)
            taken = []
            for m in members:
                if m.node_id in seen and m.alpha >= a and m.beta >= b:
                    low = m.alpha <= index.delta or index.gamma_mode == "alpha"
                    if (m.gamma < a) if low else (m.gamma < b and (index.gamma_mode == "threshold" or m.bar < a)):
                        taken.append(m.vid)
            assert set(taken) == {v for v, c in labels.items() if c == comp}
            assert not exact or len(taken) == len(set(taken))


@pytest.mark.parametrize("mode", ["alpha", "threshold", "bridged"])
@pytest.mark.parametrize("edges", [graphs.pruning_counterexample(), graphs.blocks(7), graphs.sparse(8)])
def test_every_component_is_reached(spark, mode, edges):
    check_everything(build_index(frame(spark, edges), mode), edges, exact=mode != "threshold")


def test_distributed_path_agrees(spark):
    from cohesion.operators.nodes import assign_nodes

    edges = graphs.blocks(11)
    df = frame(spark, edges)
    by_alpha, by_beta, delta = lv.core_levels(df, "fixpoint")
    pairs = frontier(by_alpha, by_beta)
    plain, reduced = ({tuple(r) for r in assign_nodes(df, pairs, by_alpha, by_beta, delta, reduce=x).collect()} for x in (False, True))
    assert plain == reduced and plain
    check_everything(build_index(df, "bridged", method="fixpoint"), edges)


def test_save_and_load(spark, worked, tmp_path):
    index = build_index(worked)
    index.save(f"file://{tmp_path}/index")
    again = CohesionIndex.load(spark, f"file://{tmp_path}/index")
    assert {tuple(r) for r in again.members.collect()} == {tuple(r) for r in index.members.collect()}
    assert again.community(vid("u2"), 1, 3).count() == 9


def test_empty_and_bad_input(spark):
    index = build_index(frame(spark, []))
    assert index.delta == 0
    assert index.community(0, 1, 1).count() == 0
    with pytest.raises(ValueError):
        index.community(0, 0, 1)
