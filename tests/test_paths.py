"""Local and distributed paths give the same tables; ids are exact beyond 2**53."""

from __future__ import annotations

import random

import pytest
from pyspark.sql import functions as F

from cohesion.operators import links as ln
from cohesion.operators import nodes as nd
from cohesion.operators.frontier import frontier
from cohesion.operators.levels import core_levels
from cohesion.operators.relational import salted_join
from cohesion.plans.index import build_index
from cohesion.session import materialise
from cohesion.sources import graphs as gr

BIG = (1 << 60) + 3


@pytest.fixture(scope="module")
def blocks(spark):
    """Two dense blocks with noise between them: many components, some far-away keys."""
    rng = random.Random(6)
    rows = {(BIG + 100 * b + i, BIG + 200 * b + j) for b in range(2) for i in range(5) for j in range(4) if rng.random() < 0.7}
    rows |= {(BIG + 100 * rng.randrange(2) + rng.randrange(5), BIG + 200 * rng.randrange(2) + rng.randrange(4)) for _ in range(2)}
    return materialise(spark.createDataFrame(sorted(rows), gr.EDGE_SCHEMA), "blocks")


def rows_of(df):
    return sorted(map(tuple, df.collect()))


def test_large_keys_survive(spark, blocks):
    vertices, coded = gr.encode(blocks)
    assert {r.key for r in vertices.where("side = 'U'").collect()} == {r.u for r in blocks.collect()}
    assert {r.key for r in vertices.where("side = 'V'").collect()} == {r.v for r in blocks.collect()}
    index = build_index(blocks)
    least = min(r.u for r in blocks.collect())
    assert {r.key for r in index.community(2 * least, 1, 1).where("side = 'U'").collect()} <= {r.u for r in blocks.collect()}


def test_node_assignment_paths_agree(blocks):
    by_alpha, by_beta, delta = core_levels(blocks)
    pairs = materialise(frontier(by_alpha, by_beta), "pairs")
    one, forest, rounds = (nd.assign_nodes(blocks, pairs, by_alpha, by_beta, delta, **how) for how in ({"reduce": False}, {"reduce": True}, {"reduce": True, "task_edges": 3}))
    columns = ["vid", "alpha", "beta", "comp", "node_id"]
    assert rows_of(one.select(*columns)) == rows_of(forest.select(*columns)) == rows_of(rounds.select(*columns))


@pytest.mark.parametrize("mode", ["global", "per_level"])
def test_prune_paths_agree(blocks, mode):
    links = build_index(blocks, prune_mode="none").links.drop("kept")
    columns = ["src", "dst", "kept"]
    here, there = ln.prune(links, mode).select(*columns), ln.prune(links, mode, task_links=0).select(*columns)
    assert rows_of(here) == rows_of(there)


def test_one_link_is_redundant_if_others_reach_as_far(spark):
    rows = [("a", "b", 2, 2), ("b", "c", 3, 3), ("a", "c", 2, 3), ("c", "d", 1, 1), ("a", "d", 1, 2)]
    links = spark.createDataFrame(rows, "src string, dst string, mq_alpha int, mq_beta int")
    assert ln.is_redundant(links, "b", "a")
    assert not ln.is_redundant(links, "b", "c")
    assert not ln.is_redundant(links, "a", "d") and ln.is_redundant(links, "c", "d")


def test_salted_join_keeps_clashing_columns(spark):
    left = spark.createDataFrame([(1, 2), (1, 3)], "k int, salt int")
    right = spark.createDataFrame([(1, "x")], "k int, y string")
    assert rows_of(salted_join(left, right, ["k"])) == [(1, 2, "x"), (1, 3, "x")]


def test_dense_ids_are_dense_and_ordered(spark):
    df = spark.createDataFrame([(i * 7 % 13, f"k{i % 5}") for i in range(60)], "a int, b string").repartition(5)
    found = gr.dense_ids(df).orderBy("id").collect()
    assert [r.id for r in found] == list(range(len(found))) and [(r.a, r.b) for r in found] == sorted({(r.a, r.b) for r in df.collect()})
