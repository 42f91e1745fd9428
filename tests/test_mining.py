"""The miner against every vertex subset of the two-graph fixture, under every preset."""

from __future__ import annotations

from collections import Counter, defaultdict
from itertools import combinations

import pytest

from cohesion.functions.density import degree_floor, density
from cohesion.operators import closure, mine, prepare

GRAPHS = {
    1: ("abbcde", [(0, 1), (0, 2), (0, 3), (1, 3), (1, 4), (2, 3), (2, 4), (2, 5), (4, 5)]),
    2: ("abbccd", [(0, 5), (1, 5), (2, 3), (3, 4), (3, 5), (4, 5)]),
}
RULES = [*("diameter", "combination", "vertex_connectivity", "failed_vertex", "subgraph_connectivity")]
PRESETS = {"full": mine.FULL, "predecessor": mine.PREDECESSOR, "unpruned": mine.UNPRUNED} | {r: mine.FULL.without(r) for r in RULES}


def brute(gamma: str, min_sup: int) -> tuple[dict[str, int], dict[str, int]]:
    g, found = density(gamma), defaultdict(set)
    for graph, (labels, edges) in GRAPHS.items():
        linked = {frozenset(e) for e in edges}
        for n in range(1, len(labels) + 1):
            for members in combinations(range(len(labels)), n):
                if all(sum(frozenset((u, v)) in linked for v in members) >= degree_floor(g, n - 1) for u in members):
                    found["".join(labels[m] for m in members)].add(graph)
    frequent = {p: len(s) for p, s in found.items() if len(s) >= min_sup}
    closed = {p: s for p, s in frequent.items() if not any(len(q) > len(p) and t >= s and not Counter(p) - Counter(q) for q, t in frequent.items())}
    return frequent, closed


@pytest.fixture(scope="module")
def db(spark):
    vertices = [(g, i, x) for g, (labels, _) in GRAPHS.items() for i, x in enumerate(labels)]
    edges = [(g, b, a) for g, (_, pairs) in GRAPHS.items() for a, b in [*pairs, pairs[0], (0, 0)]]
    return prepare.normalise(spark.createDataFrame(vertices, "graph_id long, vid long, label string"), spark.createDataFrame(edges, "graph_id long, src long, dst long")).kept()


def read(frame) -> dict[str, int]:
    return {"".join(r.pattern): r.strict_support for r in frame.collect()}


@pytest.mark.parametrize("name", PRESETS)
def test_presets_agree_with_brute_force(db, name):
    frequent, closed = brute("0.5", 2)
    got = mine.mine_frequent(db, 2, "0.5", PRESETS[name])
    assert read(got) == frequent
    assert read(closure.closed_in_order(got)) == closed == {"abd": 2, "bcd": 2}


@pytest.mark.parametrize("gamma", ["0.5", "0.6", "1"])
def test_closures_agree(db, gamma):
    frequent, closed = brute(gamma, 1)
    got = mine.mine_frequent(db, 1, gamma)
    assert read(got) == frequent
    assert all(read(close(got)) == closed for close in closure.CLOSURES.values())


def test_index_cells(db):
    assert prepare.index_cells(db).first().asDict() == {"label_cells": 32, "adjacency_cells": 30}
    assert prepare.index_cells(prepare.reduce_database(db, 2)).first().label_cells == 28


def test_empty_database(spark):
    empty = prepare.normalise(spark.createDataFrame([], "graph_id long, vid long, label string"), spark.createDataFrame([], "graph_id long, src long, dst long"))
    assert mine.mine_closed(empty, 1).collect() == []
