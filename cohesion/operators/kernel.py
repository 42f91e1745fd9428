"""The search inside a task: vertex sets as integers, candidates, pruning rules, growth.

Positions of a unit are numbered in order of label and vid; a set of them is an integer's bits. An
instance grows by later positions only, so every set is made once.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator
from dataclasses import dataclass, fields, replace
from fractions import Fraction
from functools import cached_property

import pyarrow as pa

from cohesion.functions.density import degree_floor

#: Candidates that each rule took away, in the order of ``Rules``' first and last three (diameter and combination count as one).
CUTS = ("far", "weak", "failed", "hopeless")
STATE = "graph_id long, part int, pattern array<string>, members binary, valid binary, strict boolean, open boolean, " + ", ".join(f"{c} int" for c in CUTS)
_CHUNK = 8192
_KINDS = (pa.int64(), pa.int32(), pa.list_(pa.string()), pa.binary(), pa.binary(), pa.bool_(), pa.bool_(), *(pa.int32() for _ in CUTS))
_NAMES = ("graph_id", "part", "pattern", "members", "valid", "strict", "open", *CUTS)


@dataclass(frozen=True)
class Rules:
    """Which prunings run; ``incremental`` narrows the parent's candidates instead of starting anew."""

    diameter: bool = True
    combination: bool = True
    vertex_connectivity: bool = True
    failed_vertex: bool = True
    subgraph_connectivity: bool = True
    incremental: bool = True

    @cached_property
    def any(self) -> bool:
        """Whether any rule may take a candidate away."""
        return self.diameter or self.vertex_connectivity or self.failed_vertex or self.subgraph_connectivity

    def without(self, rule: str) -> Rules:
        off = {rule: False} | ({"combination": False} if rule == "diameter" else {})
        return replace(self, **off)


FULL = Rules()
PREDECESSOR = Rules(incremental=False)
UNPRUNED = Rules(**{f.name: False for f in fields(Rules)})


def bits(mask: int) -> Iterator[int]:
    while mask:
        low = mask & -mask
        yield low.bit_length() - 1
        mask ^= low


def is_dense(near: list[int], members: int, k: int, gamma: Fraction) -> bool:
    """Whether every one of the k members has the least number of neighbours inside."""
    need = degree_floor(gamma, k - 1)
    return all((near[u] & members).bit_count() >= need for u in bits(members))


def is_critical(degree: int, k: int, gamma: Fraction) -> bool:
    """A member whose degree is just the bound of k members and below that of k + 1."""
    return degree == degree_floor(gamma, k - 1) != degree_floor(gamma, k)


def narrowed(near: list[int], members: int, parent: int, last: int, k: int, gamma: Fraction, rules: Rules) -> tuple[int, tuple[int, int, int, int]]:
    """The positions after ``last`` that may still join ``members`` (of size k), and what each rule took."""
    after = -1 << (last + 1)
    everything = (1 << len(near)) - 1
    valid = (parent if rules.incremental else everything) & after
    if not rules.any:
        return valid, (0, 0, 0, 0)
    begun = valid.bit_count()
    if rules.diameter:
        usable = members | (everything & after) if rules.combination else everything
        for u in (last,) if rules.incremental else bits(members):
            first = near[u] & usable
            reach = first
            for t in bits(first):
                reach |= near[t]
            valid &= reach
    near_by = valid.bit_count()
    while rules.vertex_connectivity and valid:
        bad = 0
        for v in bits(valid):
            inside, outside = (near[v] & members).bit_count(), (near[v] & valid).bit_count()
            if inside + outside < degree_floor(gamma, k + outside):
                bad |= 1 << v
        if not bad:
            break
        valid &= ~bad
    left = valid.bit_count()
    failed = hopeless = 0
    if valid and (rules.failed_vertex or rules.subgraph_connectivity):
        for u in bits(members):
            degree, growth = (near[u] & members).bit_count(), (near[u] & valid).bit_count()
            if rules.failed_vertex and not growth and is_critical(degree, k, gamma):
                valid, failed = 0, left
                break
            if rules.subgraph_connectivity and degree + growth < degree_floor(gamma, k - 1 + growth):
                valid, hopeless = 0, left
                break
    return valid, (begun - near_by, near_by - left, failed, hopeless)


def candidates(near: list[int], members: int, parent: int, last: int, k: int, gamma: Fraction, rules: Rules) -> int:
    """The positions after ``last`` that may still join ``members`` (of size k), as a mask."""
    return narrowed(near, members, parent, last, k, gamma, rules)[0]


class Unit:
    """A unit's labels, adjacency masks and roots, from its row."""

    def __init__(self, cells: list[dict], links: list[dict]):
        place = {c["vid"]: i for i, c in enumerate(cells)}
        self.labels = [c["label"] for c in cells]
        self.vids = [c["vid"] for c in cells]
        self.near = [0] * len(cells)
        for e in links:
            a, b = place.get(e["src"]), place.get(e["dst"])
            if a is not None and b is not None:
                self.near[a] |= 1 << b
                self.near[b] |= 1 << a
        self.roots = sum(1 << i for i, c in enumerate(cells) if c["root"])
        self.all = (1 << len(cells)) - 1
        self.width = (len(cells) + 7) // 8

    def children(self, pattern: list[str], members: int, among: int, parent: int, gamma: Fraction, rules: Rules) -> Iterator[tuple]:
        """(pattern, members, candidates, strict, cuts) of every set with one of ``among`` added."""
        k = len(pattern) + 1
        for v in bits(among):
            grown = members | 1 << v
            rest, cuts = narrowed(self.near, grown, parent, v, k, gamma, rules)
            yield [*pattern, self.labels[v]], grown, rest, is_dense(self.near, grown, k, gamma), cuts


def dense_with(near: list[int], members: int, among: int, k: int, gamma: Fraction) -> int:
    """Those of ``among`` that make ``members`` a dense set of k: all are tested at once, as bits."""
    need = degree_floor(gamma, k - 1)
    reached = [among] + [0] * need  # by the least number of neighbours among the members
    for u in bits(members):
        degree = (near[u] & members).bit_count()
        if degree + 1 < need:
            return 0
        if degree < need:
            reached[0] &= near[u]
        for n in range(need, 0, -1):
            reached[n] |= reached[n - 1] & near[u]
    return reached[need] & reached[0]


def patterns_to(size: int, gamma: Fraction, rules: Rules) -> Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]:
    """graph_id, pattern: the dense patterns of at most ``size`` vertices of each unit, none of their sets.

    Smaller sets are walked one by one, as ``rules`` leave them; what may join the last ones is tested as bits.
    """

    def found(unit: Unit) -> set[tuple[str, ...]]:
        ranges: dict[str, int] = {}
        for i, x in enumerate(unit.labels):
            ranges[x] = ranges.get(x, 0) | 1 << i
        out, waiting = set(), [([], 0, unit.roots, unit.all)]
        while waiting:
            pattern, members, among, parent = waiting.pop()
            if len(pattern) + 1 == size:
                hits = dense_with(unit.near, members, among, size, gamma)
                while hits:
                    label = unit.labels[(hits & -hits).bit_length() - 1]
                    out.add((*pattern, label))
                    hits &= ~ranges[label]
                continue
            for grown, m, rest, dense, _ in unit.children(pattern, members, among, parent, gamma, rules):
                if dense:
                    out.add(tuple(grown))
                if rest:
                    waiting.append((grown, m, rest, rest))
        return out

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for data in batches:
            for graph, cells, links in zip(*(data.column(n).to_pylist() for n in ("graph_id", "cells", "links")), strict=True):
                rows = sorted(found(Unit(cells, links)))
                for at in range(0, len(rows), _CHUNK):
                    part = [list(p) for p in rows[at : at + _CHUNK]]
                    yield pa.RecordBatch.from_arrays([pa.array([graph] * len(part), pa.int64()), pa.array(part, pa.list_(pa.string()))], names=["graph_id", "pattern"])

    return run


def grow(gamma: Fraction, rules: Rules, first: bool, depth: int, budget: int) -> Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]:
    """Grows what lies in a unit's rows, level by level, at most ``depth`` levels.

    Rows come sorted by unit, each unit (kind 0) before its instances (kind 1). A row's growth ends
    at the level at which it has made ``budget`` sets; those of its sets that may still grow are marked open.
    """

    def levels(unit: Unit, start: tuple, among: int, parent: int) -> Iterator[tuple]:
        level, made = [(start[0], start[1], among, parent)], 0
        for step in range(1, depth + 1):
            nxt = [child for p, m, c, q in level for child in unit.children(p, m, c, q, gamma, rules)]
            made += len(nxt)
            stop = step == depth or made >= budget
            for child in nxt:
                yield (*child, stop and child[2] > 0)
            if stop:
                return
            level = [(p, m, rest, rest) for p, m, rest, _, _ in nxt if rest]
            if not level:
                return

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        unit, key, out = None, None, []

        def flush() -> pa.RecordBatch:
            return pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*out, strict=True), _KINDS, strict=True)], names=_NAMES)

        for data in batches:
            kinds, graphs, parts, patterns, sets, valids = (data.column(n).to_pylist() for n in ("kind", "graph_id", "part", "pattern", "members", "valid"))
            for i, kind in enumerate(kinds):
                if kind == 0:
                    unit, key = Unit(data.column("cells")[i].as_py(), data.column("links")[i].as_py()), (graphs[i], parts[i])
                    if not first:
                        continue
                    made = levels(unit, ([], 0), unit.roots, unit.all)
                else:
                    c = int.from_bytes(valids[i], "little")
                    made = levels(unit, (patterns[i], int.from_bytes(sets[i], "little")), c, c)
                for pattern, members, rest, strict, cuts, open_ in made:
                    out.append((*key, pattern, members.to_bytes(unit.width, "little"), rest.to_bytes(unit.width, "little") if rest else b"", strict, open_, *cuts))
                    if len(out) >= _CHUNK:
                        yield flush()
                        out = []
        if out:
            yield flush()

    return run
