"""Exact arithmetic and the pruning rules on small graphs."""

from __future__ import annotations

from fractions import Fraction

import pytest

from cohesion.functions.density import degree_floor, density, least_support, min_cut_bound
from cohesion.operators.mine import FULL, UNPRUNED, candidates

HALF = Fraction(1, 2)


def near(n: int, edges: list[tuple[int, int]]) -> list[int]:
    out = [0] * n
    for a, b in edges:
        out[a] |= 1 << b
        out[b] |= 1 << a
    return out


def test_ceiling_is_exact():
    assert degree_floor(density("0.56"), 25) == 14
    assert [degree_floor(HALF, n) for n in (0, 1, 2, 3)] == [0, 1, 1, 2]


@pytest.mark.parametrize("gamma", ["0.4", "1.2"])
def test_gamma_is_checked(gamma):
    with pytest.raises(ValueError):
        density(gamma)


def test_supports():
    assert least_support("30%", 7) == 3
    assert least_support(4, 7) == 4
    with pytest.raises(ValueError):
        least_support(0, 7)


def test_cut_bound():
    assert [min_cut_bound(n) for n in (1, 2, 3, 4)] == [0, 1, 1, 2]


def test_path_leaves_its_far_end_reachable():
    path = near(3, [(0, 1), (1, 2)])
    assert candidates(path, 1, 0b111, 0, 1, HALF, UNPRUNED) == 0b110
    assert candidates(path, 1, 0b111, 0, 1, HALF, FULL) == 0b110
    assert candidates(path, 1, 0b111, 0, 1, Fraction(1), FULL) == 0b010


def test_distance_three_is_pruned():
    path = near(4, [(0, 1), (1, 2), (2, 3)])
    assert candidates(path, 1, 0b1111, 0, 1, HALF, FULL) & 0b1000 == 0
