"""Frequent patterns of at most three vertices, from pairs of labels instead of a listing of vertex sets.

A dense set of three is a path or a triangle (least degree one) or a triangle (least degree two). If a pattern
of three is in m graphs, each of its occurrences has an edge to the rest in each of them, so one of its two label
pairs is linked in m / 2 graphs at least, and in all m where all three must be linked. What these pairs
do not connect is in no answer; the rest is looked for, vertex by vertex, in every graph.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from cohesion.functions.density import degree_floor, density, least_support
from cohesion.operators.groups import frequent_paths, label_cells, linked_pairs
from cohesion.operators.kernel import bits
from cohesion.operators.prepare import GraphDatabase, label_support, reduce_vertices
from cohesion.plans.lineage import small, stored

#: Vertices of a block; a task holds the edges among three blocks of a graph as bits.
BLOCK = 8192


def named_edges(db: GraphDatabase) -> DataFrame:
    """graph_id, src, dst, a, b: edges with the labels of both ends; edges that dangle are left out."""
    ends = small(db.vertices.select("graph_id", F.col("vid").alias("src"), F.col("label").alias("a")))
    other = ends.select("graph_id", F.col("src").alias("dst"), F.col("a").alias("b"))
    return db.edges.join(ends, ["graph_id", "src"]).join(other, ["graph_id", "dst"]).select("graph_id", "src", "dst", "a", "b")


def pair_support(named: DataFrame) -> DataFrame:
    """a, b, n: the graphs in which two labels a <= b are linked."""
    return named.select("graph_id", F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).distinct().groupBy("a", "b").agg(F.count("*").alias("n"))


def _both_ways(pairs: DataFrame) -> DataFrame:
    """a, b and b, a of each pair of labels, one row if they are equal."""
    return pairs.select("a", "b").unionByName(pairs.filter("a != b").select(F.col("b").alias("a"), F.col("a").alias("b")))


def _linked_by(named: DataFrame, pairs: DataFrame) -> DataFrame:
    """The edges whose labels are one of ``pairs`` (a <= b)."""
    low, high = F.least("a", "b"), F.greatest("a", "b")
    return named.withColumns({"low": low, "high": high}).join(pairs.select(F.col("a").alias("low"), F.col("b").alias("high")), ["low", "high"], "left_semi").drop("low", "high")


def _found_paths(named: DataFrame, pairs: DataFrame, least: int) -> DataFrame:
    """graph_id, pattern: label triples of two edges that meet, of those triples that pairs in least / 2 graphs connect."""
    warm = _both_ways(pairs.filter(F.col("n") * 2 >= least))
    meet = warm.join(warm.withColumnRenamed("b", "c"), "a").filter("b <= c")
    wanted = stored(meet.select(F.array_sort(F.array("a", "b", "c")).alias("pattern")).distinct())
    places = F.explode(F.array(*(F.struct(F.col("pattern")[i].alias("a"), F.col("pattern")[j].alias("b")) for i, j in ((0, 1), (0, 2), (1, 2)))))
    useful = stored(_linked_by(named, wanted.select(places.alias("p")).select("p.*").distinct()))
    arcs = useful.select("graph_id", F.explode(F.array(F.struct(F.col("src").alias("mid"), F.col("a").alias("x"), F.col("dst").alias("end"), F.col("b").alias("y")), F.struct(F.col("dst").alias("mid"), F.col("b").alias("x"), F.col("src").alias("end"), F.col("a").alias("y")))).alias("e")).select("graph_id", "e.*")
    other = arcs.select("graph_id", "mid", F.col("end").alias("far"), F.col("y").alias("z"))
    met = arcs.join(other, ["graph_id", "mid"]).filter("end < far").select("graph_id", F.array_sort(F.array("x", "y", "z")).alias("pattern")).distinct()
    return met.join(wanted, "pattern", "left_semi")


def clique_triples(labels: list[str], near: list[int]) -> set[tuple[str, str, str]]:
    """Label triples that have a triangle; positions stand in order of label. A pair's edges are walked until each third label is met."""
    masks: dict[str, int] = {}
    for i, x in enumerate(labels):
        masks[x] = masks.get(x, 0) | 1 << i
    found = set()
    for x, xs in masks.items():
        for y, ys in masks.items():
            missing = -1 << ((ys & -ys).bit_length() - 1)
            for v in bits(xs if y >= x else 0):
                for w in bits(near[v] & ys & -1 << (v + 1)):
                    hits = near[v] & near[w] & missing & -1 << (w + 1)
                    while hits:
                        z = labels[(hits & -hits).bit_length() - 1]
                        found.add((x, y, z))
                        missing &= ~masks[z]
                        hits &= ~masks[z]
                if not missing & (1 << len(labels)) - 1:
                    break
    return found


def _masks(places: int, src: np.ndarray, dst: np.ndarray) -> list[int]:
    """Neighbours of each position as an integer's bits, from edges of positions."""
    ends, others = np.concatenate([src, dst]), np.concatenate([dst, src])
    order = np.argsort(ends, kind="stable")
    others, begins = others[order], np.searchsorted(ends[order], np.arange(places + 1))
    near, row = [0] * places, np.zeros(places, np.uint8)
    for v in np.flatnonzero(np.diff(begins)):
        here = others[begins[v] : begins[v + 1]]
        row[here] = 1
        near[v] = int.from_bytes(np.packbits(row, bitorder="little").tobytes(), "little")
        row[here] = 0
    return near


def _triangles(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Rows come sorted by graph and blocks (r, s, t): vertices (label given) before edges."""
    key, cells, links = None, [], []

    def done() -> Iterator[pa.RecordBatch]:
        if links:
            cells.sort()
            vids = np.array([v for _, v in cells], np.int64)
            order = np.argsort(vids)
            src, dst = (order[np.searchsorted(vids, np.concatenate(c), sorter=order)] for c in zip(*links, strict=True))
            out = [list(p) for p in sorted(clique_triples([x for x, _ in cells], _masks(len(cells), src, dst)))]
            for at in range(0, len(out), 8192):
                part = out[at : at + 8192]
                yield pa.RecordBatch.from_arrays([pa.array([key[0]] * len(part), pa.int64()), pa.array(part, pa.list_(pa.string()))], names=["graph_id", "pattern"])

    for batch in batches:
        keys = np.stack([batch.column(n).to_numpy().astype(np.int64) for n in ("graph_id", "r", "s", "t")])
        cuts = np.flatnonzero(np.any(np.diff(keys, axis=1, prepend=keys[:, :1] - 1), axis=0))
        for x, y in zip(cuts, [*cuts[1:], batch.num_rows], strict=True):
            if tuple(keys[:, x]) != key:
                yield from done()
                key, cells, links = tuple(keys[:, x].tolist()), [], []
            run = batch.slice(x, y - x)
            edges = int(run.column("label").null_count)  # they stand last
            whole = y - x - edges
            cells += zip(run.column("label").slice(0, whole).to_pylist(), run.column("src").slice(0, whole).to_pylist(), strict=True)
            if edges:
                links.append((run.column("src").slice(whole).to_numpy(), run.column("dst").slice(whole).to_numpy()))
    yield from done()


def _found_cliques(db: GraphDatabase, named: DataFrame, block: int) -> DataFrame:
    """graph_id, pattern: label triples that have a triangle.

    A graph's vertices are dealt into blocks, and every three blocks (repeated ones too) meet in one task, which holds
    the edges among 3 * ``block`` vertices or so, however large the graph. A triangle is met where its three blocks are.
    """
    parts = db.vertices.groupBy("graph_id").agg(F.ceil(F.count("*") / block).cast("int").alias("parts"))
    each = F.explode(F.sequence(F.lit(0), F.col("parts") - 1))
    own = lambda vid: F.pmod(F.xxhash64(vid), F.col("parts")).cast("int")
    vertices = db.vertices.join(parts, "graph_id").withColumn("p", each).withColumn("q", each).filter("p <= q")
    vertices = vertices.select("graph_id", F.array_sort(F.array(own("vid"), "p", "q")).alias("k"), "label", F.col("vid").alias("src"), F.lit(None).cast("long").alias("dst"))
    edges = named.join(parts, "graph_id").withColumn("p", each)
    edges = edges.select("graph_id", F.array_sort(F.array(own("src"), own("dst"), "p")).alias("k"), F.lit(None).cast("string").alias("label"), "src", "dst")
    rows = vertices.unionByName(edges).select("graph_id", *(F.col("k")[i].alias(c) for i, c in enumerate("rst")), "label", "src", "dst")
    tasks = int(named.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    together = rows.repartition(tasks, "graph_id", "r", "s", "t").sortWithinPartitions("graph_id", "r", "s", "t", F.col("label").isNull())
    return together.mapInArrow(_triangles, "graph_id long, pattern array<string>").distinct()


def _frequent_in_groups(db: GraphDatabase, ones: DataFrame, least: int, block: int) -> DataFrame:
    """``frequent_to_three`` for paths, where the edges come from groups and no graph has a label twice; what is stored is never one row per edge."""
    labels, starts = label_cells(db)
    pairs = stored(linked_pairs(labels, starts, -(-least // 2), block))
    threes = frequent_paths(labels, starts, pairs, least)
    sizes = ((1, ones), (2, pairs.select(F.array("a", "b").alias("pattern"), "n")), (3, threes))
    each = [rows.filter(F.col("n") >= least).select("pattern", F.lit(size).cast("long").alias("size"), F.col("n").alias("strict_support")) for size, rows in sizes]
    return each[0].unionByName(each[1]).unionByName(each[2])


def frequent_to_three(db: GraphDatabase, min_sup: int | str, gamma: str | float = "0.5", block: int = BLOCK) -> DataFrame:
    """pattern, size, strict_support: the frequent patterns of one to three vertices, as the search gives them."""
    least = least_support(min_sup, db.graphs)
    kept = reduce_vertices(db, least)
    if db.groups is not None and degree_floor(density(gamma), 2) == 1:
        ones = stored(label_support(kept).select(F.array("label").alias("pattern"), F.col("rough_support").alias("n")))
        if ones.agg(F.coalesce(F.sum("n"), F.lit(0))).first()[0] == kept.vertices.count():
            return _frequent_in_groups(kept, ones, least, block)
    named = named_edges(kept)
    pairs = stored(pair_support(named))
    if degree_floor(density(gamma), 2) == 1:
        threes = _found_paths(named, pairs, least)
    else:
        threes = _found_cliques(kept, _linked_by(named, pairs.filter(F.col("n") >= least)), block)
    ones = label_support(kept).select(F.array("label").alias("pattern"), F.col("rough_support").alias("n"))
    twos = pairs.select(F.array("a", "b").alias("pattern"), "n")
    counted = ones.unionByName(twos).unionByName(threes.groupBy("pattern").agg(F.count("*").alias("n"))).filter(F.col("n") >= least)
    return stored(counted.select("pattern", F.size("pattern").cast("long").alias("size"), F.col("n").alias("strict_support")))
