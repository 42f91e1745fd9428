"""Patterns of at most three vertices in graphs whose edges are the pairs of vertices that share a group.

Where a label stands at one vertex of a graph at most, a label pair is linked in the graphs in which both are in one
group, and three labels are a path in those graphs in which two of their three pairs are linked. So no edge is
made: label pairs are counted in blocks, and of those in half the least support the set of their graphs is
kept, as bits. Triples that two such pairs connect are counted from these sets; the third pair's set is made from the labels' groups.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator
from math import ceil, sqrt

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from cohesion.operators.prepare import GraphDatabase
from cohesion.plans.lineage import small, stored
from cohesion.sources.graphs import _runs

#: Labels of a block; label pairs counted at once; bytes of linked pairs that meet in a task; paths tested and rows handed on at once, fewer where sets have more than one word.
BLOCK, PAIRS, LINKS, PATHS, ROWS = 8192, 1 << 23, 24 << 20, 1 << 18, 65_536
#: A graph that links fewer than one in so many of the pairs counted at once is added place by place; so many blocks there are where labels are not far too few.
SPARSE, LEAST_BLOCKS = 32, 6


def label_cells(db: GraphDatabase) -> tuple[DataFrame, np.ndarray]:
    """label, cells: numbers of the groups that a label is in, graph by graph; with the first number of each graph and the number after the last."""
    order = Window.partitionBy("graph_id").orderBy("key")
    ranks = stored(db.groups.select("graph_id", "key").distinct().withColumn("rank", F.row_number().over(order)))
    sizes = ranks.groupBy("graph_id").agg(F.count("*")).orderBy("graph_id").collect()
    starts = np.concatenate([[0], np.cumsum([n for _, n in sizes], dtype=np.int64)]).astype(np.int64)
    begins = db.groups.sparkSession.createDataFrame([(g, int(at)) for (g, _), at in zip(sizes, starts)], "graph_id long, at long")
    cells = ranks.join(begins, "graph_id").select("graph_id", "key", (F.col("at") + F.col("rank") - 1).cast("int").alias("cell"))
    members = db.groups.join(small(cells), ["graph_id", "key"]).select("graph_id", "vid", "cell")
    named = members.join(db.vertices, ["graph_id", "vid"]).select("label", "cell")
    return stored(named.groupBy("label").agg(F.sort_array(F.collect_set("cell")).alias("cells"))), starts


def _words(graphs: int) -> int:
    return -(-graphs // 64)


def _bytes(sets: np.ndarray) -> pa.Array:
    """Rows of words as binary values."""
    data = np.ascontiguousarray(sets)
    ends = np.arange(len(data) + 1, dtype=np.int32) * (data.shape[1] * 8)
    return pa.Array.from_buffers(pa.binary(), len(data), [None, pa.py_buffer(ends.tobytes()), pa.py_buffer(data.tobytes())])


def _sets(column: pa.Array, words: int) -> np.ndarray:
    """Binary values of equal length as rows of words."""
    column = column.combine_chunks() if isinstance(column, pa.ChunkedArray) else column
    begin = column.offset * words * 8
    return np.frombuffer(column.buffers()[2] or b"", np.uint64, len(column) * words, begin).reshape(-1, words) if len(column) else np.zeros((0, words), np.uint64)


def _size(sets: np.ndarray) -> np.ndarray:
    return np.bitwise_count(sets).sum(axis=1, dtype=np.int64)


def _counted(a: tuple[np.ndarray, np.ndarray], b: tuple[np.ndarray, np.ndarray], shape: tuple[int, int], starts: np.ndarray) -> tuple[np.ndarray, list[tuple]]:
    """How many graphs link each pair of rows, and each graph's groups: (graph, numbers, begins and ends in a and in b). a, b: (numbers, rows) in order of number."""
    number, first = np.unique(a[0], return_index=True)
    a_end = np.append(first[1:], len(a[0]))
    b_begin, b_end = np.searchsorted(b[0], number), np.searchsorted(b[0], number, "right")
    graph = np.searchsorted(starts, number, "right") - 1
    cuts = [*np.flatnonzero(np.diff(graph, prepend=-1)).tolist(), len(number)]
    n, linked, runs = np.zeros(shape, np.min_scalar_type(len(starts))), np.zeros(shape, bool), []
    for x, y in zip(cuts, cuts[1:]):
        here = (first[x:y], a_end[x:y], b_begin[x:y], b_end[x:y])
        runs.append((int(graph[x]), number[x:y], *here))
        wide = here[3] - here[2]
        if SPARSE * int(((here[1] - here[0]) * wide).sum()) < n.size:
            many = np.repeat(wide, here[1] - here[0])
            rows, low = a[1][here[0][0] : here[1][-1]], np.repeat(here[2], here[1] - here[0])
            others = b[1][np.arange(many.sum()) + np.repeat(low - (np.cumsum(many) - many), many)]
            n.reshape(-1)[np.repeat(rows, many).astype(np.int64) * shape[1] + others] += 1  # places that stand here twice rise by one
            continue
        for p, q, r, s in zip(*(c.tolist() for c in here)):
            if r < s:
                linked[np.ix_(a[1][p:q], b[1][r:s])] = True
        np.add(n, linked, out=n, casting="unsafe")
        linked[:] = False
    return n, runs


def _graphs_of(i: np.ndarray, j: np.ndarray, a: tuple, b: tuple, shape: tuple[int, int], runs: list[tuple], words: int) -> np.ndarray:
    """The graphs that link row i of a and row j of b, as bits."""
    out = np.zeros((len(i), words * 8), np.uint8)
    for graph, number, a_begin, a_end, b_begin, b_end in runs:
        has = []
        for (cells, rows), begin, end, count in ((a, a_begin, a_end, shape[0]), (b, b_begin, b_end, shape[1])):
            bits, part = np.zeros((count, len(number)), bool), slice(begin[0], end[-1])
            known = np.minimum(np.searchsorted(number, cells[part]), len(number) - 1)
            both = number[known] == cells[part]
            bits[rows[part][both], known[both]] = True
            has.append(np.packbits(bits, axis=1))
        hit = np.zeros(len(i), bool)
        for byte in range(has[0].shape[1]):
            hit |= (has[0][i, byte] & has[1][j, byte]) != 0
        out[hit, graph >> 3] |= np.uint8(1 << (graph & 7))
    return out.view(np.uint64)


def _linked(starts: np.ndarray, half: int) -> Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]:
    """Label pairs of two blocks that ``half`` graphs link, with these graphs."""
    words = _words(len(starts) - 1)

    def found(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for run in _runs(batches, ("p", "q")):
            same = run.column("p")[0] == run.column("q")[0]
            lists, labels, right = run.column("cells").combine_chunks(), run.column("label").combine_chunks(), run.column("side").to_numpy()
            cells, owner = lists.flatten().to_numpy(), pc.list_parent_indices(lists).to_numpy()
            order = np.argsort(cells, kind="stable")
            cells, owner = cells[order], owner[order]
            left = len(labels) if same else int((~right).sum())  # the left side stands first
            first = 0 if same else left
            step = max(1, PAIRS // max(1, len(labels) - first))
            for begin in range(0, left, step):
                end, base = min(left, begin + step), begin if same else first
                mine, other = (owner >= begin) & (owner < end), owner >= base
                a, b = (cells[mine], owner[mine] - begin), (cells[other], owner[other] - base)
                shape = (end - begin, len(labels) - base)
                if not shape[1] or not len(a[0]):
                    continue
                n, runs = _counted(a, b, shape, starts)
                at = np.flatnonzero(n.ravel() >= half)
                if same:
                    at = at[at % shape[1] > at // shape[1]]
                for x in range(0, len(at), max(1, ROWS // words)):
                    i, j = np.divmod(at[x : x + max(1, ROWS // words)], shape[1])
                    columns = [labels.take(pa.array(i + begin)), labels.take(pa.array(j + base)), pa.array(n[i, j].astype(np.int64)), _bytes(_graphs_of(i, j, a, b, shape, runs, words))]
                    yield pa.RecordBatch.from_arrays(columns, names=["a", "b", "n", "graphs"])

    return found


def linked_pairs(labels: DataFrame, starts: np.ndarray, half: int, block: int = BLOCK) -> DataFrame:
    """a, b, n, graphs: the label pairs a < b that ``half`` graphs link, their number and the graphs as bits. Each two blocks of labels meet in a task."""
    count = labels.count()
    parts = max(1, ceil(count / block), min(LEAST_BLOCKS, ceil(8 * count / block)))
    each = labels.withColumn("own", F.pmod(F.xxhash64("label"), F.lit(parts)).cast("int")).withColumn("other", F.explode(F.sequence(F.lit(0), F.lit(parts - 1))))
    placed = each.select(F.least("own", "other").alias("p"), F.greatest("own", "other").alias("q"), (F.col("own") > F.col("other")).alias("side"), "label", "cells")
    together = placed.repartition(_tasks(labels, parts * (parts + 1) // 2), "p", "q").sortWithinPartitions("p", "q", "side")
    pairs = together.mapInArrow(_linked(starts, half), "a string, b string, n long, graphs binary")
    return pairs.select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b"), "n", "graphs")


def _tasks(frame: DataFrame, keys: int) -> int:
    tasks = int(frame.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    return max(tasks, min(keys, 16 * tasks))


def _paths(words: int, least: int) -> Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]:
    """Label triples of three blocks that two pairs connect: with n if the third pair is there too, else middle first and the pairs' graphs."""

    def rows(names: pa.Array, ends: tuple[np.ndarray, ...], n: np.ndarray | None, sets: tuple[np.ndarray, ...] = ()) -> Iterator[pa.RecordBatch]:
        most = max(1, ROWS // words)
        for at in range(0, len(ends[0]), most):
            part = slice(at, at + most)
            labels = [names.take(pa.array(x[part])) for x in ends]
            count = len(labels[0])
            more = [pa.array(n[part]), *[pa.nulls(count, pa.binary())] * 2] if n is not None else [pa.nulls(count, pa.int64()), *(_bytes(s[part]) for s in sets)]
            yield pa.RecordBatch.from_arrays([*labels, *more], names=["a", "b", "c", "n", "one", "other"])

    def found(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for run in _runs(batches, ("r", "s", "t")):
            blocks = [run.column(k)[0].as_py() for k in "rst"]
            coded = pa.concat_arrays([run.column(k).combine_chunks() for k in "ab"]).dictionary_encode()
            names = sorted(coded.dictionary.to_pylist())
            place = {x: i for i, x in enumerate(names)}
            rank = np.array([place[x] for x in coded.dictionary.to_pylist()], np.int64)
            names, ends = pa.array(names), rank[coded.indices.to_numpy()]
            count, edges = len(names), run.num_rows
            src, dst = ends[:edges], ends[edges:]
            own = np.zeros(count, np.int64)
            own[src], own[dst] = run.column("p").to_numpy(), run.column("q").to_numpy()
            sets = _sets(run.column("graphs"), words)
            order = np.argsort(src * count + dst)
            src, dst, sets = src[order], dst[order], sets[order]
            pairs = src * count + dst
            # Every edge from both ends, in order of middle, block of the end, end.
            slot = np.searchsorted(sorted(set(blocks)), own)
            arcs = np.concatenate([(src * 3 + slot[dst]) * count + dst, (dst * 3 + slot[src]) * count + src])
            order = np.argsort(arcs)
            arcs, edge = arcs[order], order % edges
            group, end = arcs // count, arcs % count
            begins = np.searchsorted(group, np.arange(3 * count + 1))
            mid = group // 3
            for block in sorted(set(blocks)):
                rest = blocks.copy()
                rest.remove(block)
                y, z = (sorted(set(blocks)).index(x) for x in rest)
                one = np.flatnonzero((own[mid] == block) & (group % 3 == y))
                low = one + 1 if y == z else begins[mid[one] * 3 + z]
                many = begins[mid[one] * 3 + z + 1] - low
                done = np.cumsum(many)
                at = 0
                while at < len(one):
                    upto = max(at + 1, int(np.searchsorted(done, (done[at - 1] if at else 0) + max(1, PATHS // words), "right")))
                    m = many[at:upto]
                    if m.any():
                        left = np.repeat(one[at:upto], m)
                        right = np.arange(m.sum()) + np.repeat(low[at:upto] - (np.cumsum(m) - m), m)
                        yield from tested(names, count, mid[left], end[left], end[right], sets, edge[left], edge[right], pairs)
                    at = upto

    def tested(names: pa.Array, count: int, mid: np.ndarray, x: np.ndarray, y: np.ndarray, sets: np.ndarray, left: np.ndarray, right: np.ndarray, pairs: np.ndarray) -> Iterator[pa.RecordBatch]:
        wanted = np.minimum(x, y) * count + np.maximum(x, y)
        third = np.minimum(np.searchsorted(pairs, wanted), len(pairs) - 1)
        closed = pairs[third] == wanted
        # No graph but those of the two pairs has the triple; three pairs are counted at their first label.
        use = np.flatnonzero((~closed | (mid < np.minimum(x, y))) & (_size(sets[left] | sets[right]) >= least))
        mid, x, y, left, right, third, closed = (c[use] for c in (mid, x, y, left, right, third, closed))
        p, q, r = sets[left[closed]], sets[right[closed]], sets[third[closed]]
        n = _size(p & q | r & (p | q))
        enough = n >= least
        a, b, c = (v[closed][enough] for v in (mid, np.minimum(x, y), np.maximum(x, y)))
        yield from rows(names, (a, b, c), n[enough])
        yield from rows(names, (mid[~closed], x[~closed], y[~closed]), None, (sets[left[~closed]], sets[right[~closed]]))

    return found


def _third_pairs(starts: np.ndarray, least: int) -> Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]:
    """Counts the triples whose third pair few graphs link, from the groups of its two labels."""
    words, numbers = _words(len(starts) - 1), int(starts[-1])

    def found(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for begin in range(0, whole.num_rows, 1024):
                batch = whole.slice(begin, 1024)
                keys = [pc.list_parent_indices(batch.column(k)).to_numpy().astype(np.int64) * numbers + batch.column(k).flatten().to_numpy() for k in ("here", "there")]
                every = np.sort(np.concatenate(keys))
                row, cell = np.divmod(every[1:][every[1:] == every[:-1]], max(1, numbers))
                graph = np.searchsorted(starts, cell, "right") - 1
                linked = np.zeros((batch.num_rows, words * 8), np.uint8)
                np.bitwise_or.at(linked, (row, graph >> 3), (1 << (graph & 7)).astype(np.uint8))
                p, q, r = _sets(batch.column("one"), words), _sets(batch.column("other"), words), linked.view(np.uint64)
                n = _size(p & q | r & (p | q))
                enough = pa.array(np.flatnonzero(n >= least))
                yield pa.RecordBatch.from_arrays([*(batch.column(k).take(enough) for k in "abc"), pa.array(n).take(enough)], names=["a", "b", "c", "n"])

    return found


def frequent_paths(labels: DataFrame, starts: np.ndarray, pairs: DataFrame, least: int, links: int = LINKS) -> DataFrame:
    """pattern, n: the label triples that are a path in ``least`` graphs; ``pairs`` has what half as many graphs link."""
    words = _words(len(starts) - 1)
    parts = max(1, ceil(sqrt(9 * pairs.count() * (24 + 8 * words) / links)))
    own = lambda x: F.pmod(F.xxhash64(x), F.lit(parts)).cast("int")
    each = pairs.select("a", "b", "graphs", own("a").alias("p"), own("b").alias("q"), F.explode(F.sequence(F.lit(0), F.lit(parts - 1))).alias("x"))
    placed = each.withColumn("k", F.array_sort(F.array("p", "q", "x"))).select(*(F.col("k")[i].alias(c) for i, c in enumerate("rst")), "a", "b", "p", "q", "graphs")
    together = placed.repartition(_tasks(pairs, parts * (parts + 1) * (parts + 2) // 6), "r", "s", "t").sortWithinPartitions("r", "s", "t")
    found = stored(together.mapInArrow(_paths(words, least), "a string, b string, c string, n long, one binary, other binary"))
    cells = small(labels)
    open_ = found.filter("n is null").drop("n").join(cells.select(F.col("label").alias("b"), F.col("cells").alias("here")), "b").join(cells.select(F.col("label").alias("c"), F.col("cells").alias("there")), "c")
    late = stored(open_.mapInArrow(_third_pairs(starts, least), "a string, b string, c string, n long").select(F.array_sort(F.array("a", "b", "c")).alias("pattern"), "n"))
    return found.filter("n is not null").select(F.array("a", "b", "c").alias("pattern"), "n").unionByName(late)
