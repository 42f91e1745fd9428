"""Baselines and contrasts beside the miner: other enumerations, other notions of density and of sameness, other engines."""

from __future__ import annotations

from collections import defaultdict
from collections.abc import Callable, Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from cohesion.functions.connectivity import connected, edge_connectivity, matrix_code, subsets, within_two
from cohesion.functions.density import density, least_support
from cohesion.operators.kernel import FULL, Rules, Unit, is_dense
from cohesion.operators.mine import Mined, mine_closed
from cohesion.operators.prepare import GraphDatabase, clique_edges, reduce_vertices, vertex_index
from cohesion.operators.units import root_units
from cohesion.plans.lineage import stored


def _per_unit(units: DataFrame, work: Callable[[Unit, int], list[tuple]], schema: str) -> DataFrame:
    """Rows (graph_id first) that ``work`` makes of each unit."""
    names = [c.split()[0] for c in schema.split(", ")]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for data in batches:
            for graph, cells, links in zip(*(data.column(n).to_pylist() for n in ("graph_id", "cells", "links")), strict=True):
                rows = work(Unit(cells, links), graph)
                for at in range(0, len(rows), 8192):
                    yield pa.RecordBatch.from_arrays([pa.array(c) for c in zip(*rows[at : at + 8192], strict=True)], names=names)

    return units.select("graph_id", "cells", "links").mapInArrow(run, schema)


def all_cliques(db: GraphDatabase, min_sup: int | str) -> DataFrame:
    """Frequent closed cliques by a path of their own: a candidate is a later vertex adjacent to all members.

    Maximal cliques suffice for supports: a pattern's graphs are those in which a maximal clique includes it.
    """
    least = least_support(min_sup, db.graphs)

    def work(unit: Unit, graph: int) -> list[tuple]:
        found, waiting = set(), [((), -1, unit.all)]
        while waiting:
            pattern, last, among = waiting.pop()
            while among:
                v = (among & -among).bit_length() - 1
                among &= among - 1
                grown = (*pattern, unit.labels[v])
                found.add(grown)
                rest = unit.near[v] & among
                if rest:
                    waiting.append((grown, v, rest))
        return [(graph, list(p)) for p in sorted(found)]

    rows = _per_unit(root_units(reduce_vertices(db, least)), work, "graph_id long, pattern array<string>").distinct()
    return rows.groupBy("pattern").agg(F.count("*").alias("strict_support")).filter(F.col("strict_support") >= least).withColumn("size", F.size("pattern").cast("long"))


def every_graph(db: GraphDatabase, gamma: str | float = "0.5") -> DataFrame:
    """Closed patterns of all graphs of a relational database: one whose labels are unique within each graph."""
    repeated = db.vertices.groupBy("graph_id", "label").count().filter("count > 1").limit(1).count()
    if repeated:
        raise ValueError("labels repeat within a graph: this database is not relational")
    return mine_closed(clique_edges(db, db.graphs) if density(gamma) == 1 else db, "100%", gamma)


def unordered_walk(db: GraphDatabase, largest: int, seen: bool) -> DataFrame:
    """size, sets: vertex sets met by appending any vertex to any set, with or without a table of those seen.

    Without the table a set of k vertices is met k! times; the ordered growth of the miner needs neither.
    """
    index = vertex_index(db).select("graph_id", "pos")
    level = index.select("graph_id", F.array("pos").alias("members"))
    counts = None
    for size in range(1, largest + 1):
        if size > 1:
            grown = level.join(index, "graph_id").filter(~F.array_contains("members", F.col("pos")))
            level = grown.select("graph_id", F.array_sort(F.concat("members", F.array("pos"))).alias("members"))
            level = stored(level.distinct() if seen else level)
        row = level.agg(F.lit(size).cast("long").alias("size"), F.count("*").alias("sets"))
        counts = row if counts is None else counts.unionByName(row)
    return counts


def exact_topology(db: GraphDatabase, min_sup: int | str, largest: int = 3) -> DataFrame:
    """code, support: frequent connected subgraphs told apart by labels and edges, by the code of their matrices."""
    least = least_support(min_sup, db.graphs)

    def work(unit: Unit, graph: int) -> list[tuple]:
        return [(graph, code) for code in sorted({matrix_code(unit.labels, unit.near, s) for s in subsets(unit.near, largest)})]

    whole = root_units(reduce_vertices(db, least), two_steps=False, roots=1 << 30)
    rows = _per_unit(whole, work, "graph_id long, code string").distinct()
    return rows.groupBy("code").agg(F.count("*").alias("support")).filter(F.col("support") >= least)


def shape_checks(mined: Mined, gamma: str | float) -> DataFrame:
    """Per size: embeddings, and how many of them break a bound that dense sets keep (none does).

    The bounds: diameter two at most, a cut of half the vertices at least, connected.
    """
    g = density(gamma)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for data in batches:
            sizes, far, thin, loose, least = [], [], [], [], []
            for cells, links, sets in zip(*(data.column(n).to_pylist() for n in ("cells", "links", "sets")), strict=True):
                unit = Unit(cells, links)
                for raw in sets:
                    m = int.from_bytes(raw, "little")
                    k, cut = m.bit_count(), edge_connectivity(unit.near, m)
                    if is_dense(unit.near, m, k, g):
                        sizes.append(k)
                        far.append(not within_two(unit.near, m))
                        thin.append(k > 1 and cut < k // 2)
                        loose.append(not connected(unit.near, m))
                        least.append(cut)
            yield pa.RecordBatch.from_arrays([pa.array(sizes, pa.int64()), *(pa.array(c, pa.int64()) for c in (map(int, far), map(int, thin), map(int, loose), least))], names=["size", "far", "thin", "loose", "cut"])

    sets = mined.instances.filter("strict").groupBy("graph_id", "part").agg(F.collect_list("members").alias("sets"))
    rows = mined.units.join(sets, ["graph_id", "part"]).select("cells", "links", "sets").mapInArrow(run, "size long, far long, thin long, loose long, cut long")
    return rows.groupBy("size").agg(F.count("*").alias("embeddings"), F.sum("far").alias("far"), F.sum("thin").alias("thin"), F.sum("loose").alias("loose"), F.min("cut").alias("least_cut"))


def min_cut_patterns(db: GraphDatabase, min_sup: int | str, cut: int, largest: int = 4) -> DataFrame:
    """pattern, support: the contrast that calls a connected set dense if no ``cut - 1`` edges split it."""
    least = least_support(min_sup, db.graphs)

    def work(unit: Unit, graph: int) -> list[tuple]:
        dense = (s for s in subsets(unit.near, largest) if s & (s - 1) == 0 or edge_connectivity(unit.near, s) >= cut)
        return [(graph, list(p)) for p in sorted({tuple(unit.labels[i] for i in range(len(unit.near)) if s >> i & 1) for s in dense})]

    whole = root_units(reduce_vertices(db, least), two_steps=False, roots=1 << 30)
    rows = _per_unit(whole, work, "graph_id long, pattern array<string>").distinct()
    return rows.groupBy("pattern").agg(F.count("*").alias("strict_support")).filter(F.col("strict_support") >= least).withColumn("size", F.size("pattern").cast("long"))


def partitioned(db: GraphDatabase, min_sup: int | str, gamma: str | float = "0.5", rules: Rules = FULL, parts: int = 4) -> DataFrame:
    """Frequent patterns in two passes over ``parts`` groups of whole graphs, with two exchanges in all.

    Strict support adds up over groups, so a frequent pattern reaches its share of the threshold in one group at
    least: the first pass searches each group for itself at that share, the second counts the union of
    what was found, walking only along its prefixes. Closedness does not add up; it is for the answer alone.
    """
    g, total = density(gamma), db.graphs
    least = least_support(min_sup, total)
    whole = stored(root_units(reduce_vertices(db, least), two_steps=False, roots=1 << 30).withColumn("group", F.pmod(F.xxhash64("graph_id"), F.lit(parts)).cast("int")))
    sizes = {r.group: r.n for r in whole.groupBy("group").agg(F.count("*").alias("n")).collect()}  # ``parts`` rows

    def local(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: dict[int, list[Unit]] = defaultdict(list)
        for data in batches:
            for group, cells, links in zip(*(data.column(n).to_pylist() for n in ("group", "cells", "links")), strict=True):
                held[group].append(Unit(cells, links))
        for group, units in held.items():
            share = max(1, -(-least * sizes[group] // total))
            level: dict[tuple, list] = {(): [(unit, 0, unit.all) for unit in units]}
            while level:
                nxt, strict = defaultdict(list), defaultdict(set)
                for pattern, sets in level.items():
                    for unit, members, among in sets:
                        for grown, m, rest, dense, _ in unit.children(list(pattern), members, among, among, g, rules):
                            nxt[tuple(grown)].append((unit, m, rest))
                            if dense:
                                strict[tuple(grown)].add(id(unit))
                nxt = {p: s for p, s in nxt.items() if len({id(u) for u, *_ in s}) >= share}
                out = [list(p) for p in nxt if len(strict[p]) >= share]
                if out:
                    yield pa.RecordBatch.from_arrays([pa.array(out, pa.list_(pa.string()))], names=["pattern"])
                level = {p: [x for x in s if x[2]] for p, s in nxt.items()}
                level = {p: s for p, s in level.items() if s}

    found = stored(whole.repartition(parts, "group").mapInArrow(local, "pattern array<string>").distinct())
    # Patterns of an answer: they are the broadcast trie that the second pass walks.
    wanted = {tuple(r.pattern) for r in found.collect()}
    prefixes = whole.sparkSession.sparkContext.broadcast({p[:n] for p in wanted for n in range(1, len(p) + 1)})

    def work(unit: Unit, graph: int) -> list[tuple]:
        out, waiting = set(), [((), 0, unit.all)]
        while waiting:
            pattern, members, among = waiting.pop()
            for grown, m, rest, dense, _ in unit.children(list(pattern), members, among, among, g, rules):
                p = tuple(grown)
                if p in prefixes.value:
                    if dense and p in wanted:
                        out.add(p)
                    if rest:
                        waiting.append((p, m, rest))
        return [(graph, list(p)) for p in sorted(out)]

    rows = _per_unit(whole, work, "graph_id long, pattern array<string>")
    return rows.groupBy("pattern").agg(F.count_distinct("graph_id").alias("strict_support")).filter(F.col("strict_support") >= least).withColumn("size", F.size("pattern").cast("long"))
