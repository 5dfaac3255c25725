"""Small graphs and in-memory brute force for the cohesion engine."""

from __future__ import annotations

import random

WORKED = {1: [1, 2, 3, 4], 2: [1, 2, 3, 4], 3: [1, 2, 3], 4: [2, 4, 5, 6], 5: [3], 6: [6, 7, 8], 7: [7, 8], 8: [7, 8]}
WORKED_EDGES = [(u, v) for u, vs in WORKED.items() for v in vs]


def pruning_counterexample():
    """Two complete blocks joined by paths that only some parameter pairs allow."""
    edges = [(x, y) for x in (0, 1, 2) for y in (0, 1, 2)] + [(x, y) for x in (10, 11, 12) for y in (10, 11, 12)]
    return edges + [(0, 20), (5, 20), (6, 20), (10, 21), (5, 21), (7, 21)]


def blocks(seed: int):
    rng = random.Random(seed)
    edges, at = set(), 0
    for _ in range(rng.randint(3, 5)):
        n, m = rng.randint(2, 4), rng.randint(2, 4)
        edges |= {(at + i, at + j) for i in range(n) for j in range(m)}
        at += 5
    for _ in range(rng.randint(4, 14)):
        edges.add((rng.randrange(at), rng.randrange(at)))
    return sorted(edges)


def sparse(seed: int):
    rng = random.Random(seed)
    n, m = rng.randint(5, 14), rng.randint(5, 14)
    return sorted({(rng.randrange(n), rng.randrange(m)) for _ in range(rng.randint(8, 50))})


def core(edges, a, b):
    edges = set(edges)
    while True:
        du, dv = {}, {}
        for u, v in edges:
            du[u] = du.get(u, 0) + 1
            dv[v] = dv.get(v, 0) + 1
        kept = {(u, v) for u, v in edges if du[u] >= a and dv[v] >= b}
        if kept == edges:
            return edges
        edges = kept


def components(edges):
    """Component (least vid) of each vid."""
    parent = {}

    def root(x):
        parent.setdefault(x, x)
        while parent[x] != x:
            parent[x] = parent[parent[x]]
            x = parent[x]
        return x

    for u, v in edges:
        a, b = root(2 * u), root(2 * v + 1)
        parent[max(a, b)] = min(a, b)
    return {x: root(x) for x in list(parent)}


def all_pairs(edges):
    """{(a, b): edges of the core} of every non-empty core."""
    out, a = {}, 1
    while core(edges, a, 1):
        b = 1
        while found := core(edges, a, b):
            out[a, b] = found
            b += 1
        a += 1
    return out
