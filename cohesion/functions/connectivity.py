"""Measures and codes of small vertex sets: cuts, diameters, exact topology.

They serve as checks of the search and as contrasts to it; none is part of the mining path.
"""

from __future__ import annotations

from collections.abc import Iterator
from itertools import permutations

from cohesion.operators.kernel import bits


def edge_connectivity(near: list[int], members: int) -> int:
    """Fewest edges whose removal splits ``members``, by contracting the vertex added last, phase by phase."""
    weight = {u: {v: 1 for v in bits(near[u] & members)} for u in bits(members)}
    if len(weight) < 2:
        return 0
    best = None
    while len(weight) > 1:
        start = next(iter(weight))
        order, pull = [start], dict(weight[start])
        while len(order) < len(weight):
            u = max((v for v in weight if v not in order), key=lambda v: pull.get(v, 0))
            cut = pull.get(u, 0)
            order.append(u)
            for v, w in weight[u].items():
                pull[v] = pull.get(v, 0) + w
        best = cut if best is None else min(best, cut)
        last, before = order[-1], order[-2]
        for v, w in weight.pop(last).items():
            weight[v].pop(last, None)
            if v != before:
                weight[before][v] = weight[v][before] = weight[before].get(v, 0) + w
    return best


def within_two(near: list[int], members: int) -> bool:
    """Whether any two of ``members`` are at most two steps apart inside the set."""
    for u in bits(members):
        reach = near[u] & members
        for t in bits(near[u] & members):
            reach |= near[t]
        if members & ~reach & ~(1 << u):
            return False
    return True


def connected(near: list[int], members: int) -> bool:
    seen, edge = 0, members & -members
    while edge:
        seen |= edge
        reach = 0
        for u in bits(edge):
            reach |= near[u]
        edge = reach & members & ~seen
    return seen == members


def matrix_code(labels: list[str], near: list[int], members: int) -> str:
    """The greatest string of labels and upper adjacency over all orders of ``members``: equal just for isomorphic sets.

    It takes a factorial number of orders, which is what the label patterns do without.
    """
    best = ""
    for order in permutations(bits(members)):
        rows = (labels[u] + "".join("1" if near[u] >> v & 1 else "0" for v in order[:i]) for i, u in enumerate(order))
        best = max(best, " ".join(rows))
    return best


def subsets(near: list[int], largest: int) -> Iterator[int]:
    """Every connected vertex set of at most ``largest`` vertices, each once."""

    def grow(members: int, allowed: int, reach: int, k: int) -> Iterator[int]:
        yield members
        if k < largest:
            for v in bits(reach & allowed):
                allowed &= ~(1 << v)
                yield from grow(members | 1 << v, allowed, (reach | near[v]) & ~members & ~(1 << v), k + 1)

    for u in range(len(near)):
        later = -1 << (u + 1)
        yield from grow(1 << u, later, near[u], 1)
