"""Units, indexes, contrasts, exploration, builders, text and streams on small databases with known answers."""

from __future__ import annotations

import random
from collections import Counter, defaultdict
from datetime import datetime, timedelta
from itertools import combinations
from math import comb

import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from cohesion import queries
from cohesion.functions.connectivity import edge_connectivity, matrix_code, subsets, within_two
from cohesion.functions.density import degree_floor, density, min_cut_bound, pattern_text
from cohesion.operators import closure, contrast, explore, groups, index, kernel, mine, prepare, triples, units
from cohesion.plans.lineage import small
from cohesion.sources import graphs, transactions
from cohesion.streaming import graphs as streams

SF = "/root/testdata/sf0.001"


def near(n, edges):
    out = [0] * n
    for a, b in edges:
        out[a] |= 1 << b
        out[b] |= 1 << a
    return out


def made(seed, count=6, n=9, labels="abc", p=0.45):
    r = random.Random(seed)
    return {g: ([r.choice(labels) for _ in range(n)], [e for e in combinations(range(n), 2) if r.random() < p]) for g in range(count)}


def database(spark, given):
    vertices = [(g, i, x) for g, (labels, _) in given.items() for i, x in enumerate(labels)]
    edges = [(g, a, b) for g, (_, pairs) in given.items() for a, b in pairs]
    return prepare.normalise(spark.createDataFrame(vertices, "graph_id long, vid long, label string"), spark.createDataFrame(edges, "graph_id long, src long, dst long")).kept()


def brute(given, gamma, min_sup):
    g, found = density(gamma), defaultdict(set)
    for graph, (labels, edges) in given.items():
        arcs = near(len(labels), edges)
        for n in range(1, len(labels) + 1):
            for members in combinations(range(len(labels)), n):
                mask = sum(1 << m for m in members)
                if all((arcs[u] & mask).bit_count() >= degree_floor(g, n - 1) for u in members):
                    found["".join(sorted(labels[m] for m in members))].add(graph)
    return {p: len(s) for p, s in found.items() if len(s) >= min_sup}


def read(frame):
    return {"".join(r.pattern): r.strict_support for r in frame.collect()}


@pytest.fixture(scope="module")
def given():
    return made(11)


@pytest.fixture(scope="module")
def db(spark, given):
    return database(spark, given)


@pytest.mark.parametrize("gamma", ["0.5", "0.8"])
@pytest.mark.parametrize("roots", [2, 512])
def test_blocks_of_roots_give_the_same_answer(db, given, gamma, roots):
    assert read(mine.search(db, 3, gamma, roots=roots).frequent) == brute(given, gamma, 3)


def test_steps_of_few_levels_and_shared_units_give_the_same_answer(db, given, monkeypatch):
    monkeypatch.setattr(mine, "STEP_SETS", 1)
    monkeypatch.setattr(mine, "SPLIT", 3)
    m = mine.search(db, 3, "0.5")
    assert m.steps > 2 and read(m.frequent) == brute(given, "0.5", 3)
    monkeypatch.undo()
    whole = mine.search(db, 3, "0.5")
    assert whole.steps == 1 and (whole.visited, whole.cuts) == (m.visited, m.cuts)


def test_large_graph_is_dealt_out(spark):
    r = random.Random(3)
    edges = {(a, min(2999, a + r.randrange(1, 30))) for a in range(3000) for _ in range(3)}
    given = {0: ([f"L{i % 7}" for i in range(3000)], [e for e in edges if e[0] < e[1]])}
    db = database(spark, given)
    made_units = units.root_units(db)
    sizes = made_units.select(F.size("cells").alias("n"), F.size(F.filter("cells", lambda c: c["root"])).alias("roots")).collect()
    assert len(sizes) == 6 and sum(s.roots for s in sizes) == 3000
    got = mine.search(db, 1, "1", max_size=3)
    arcs = near(3000, given[0][1])
    triangles = {"".join(sorted(given[0][0][x] for x in (a, b, c))) for a, b in given[0][1] for c in kernel.bits(arcs[a] & arcs[b]) if c > b}
    assert {p for p in read(got.frequent) if len(p) == 6} == triangles


def test_empty_and_impossible(spark, db):
    empty = prepare.normalise(spark.createDataFrame([], "graph_id long, vid long, label string"), spark.createDataFrame([], "graph_id long, src long, dst long"))
    assert mine.search(empty, 1).frequent.count() == 0 and contrast.partitioned(empty, 1).count() == 0
    assert mine.search(db, 7).frequent.count() == 0


@pytest.mark.parametrize("labels", [[(1, 1, None)], [(1, 1, "a"), (1, 1, "b")]])
def test_vertices_need_one_label(spark, labels):
    bad = prepare.normalise(spark.createDataFrame(labels, "graph_id long, vid long, label string"), spark.createDataFrame([], "graph_id long, src long, dst long"))
    with pytest.raises(Exception, match="label"):
        bad.vertices.collect()


def test_dangling_edges_and_lost_graphs(spark):
    vertices = spark.createDataFrame([(1, 1, "a"), (1, 2, "a"), (2, 1, "b")], "graph_id long, vid long, label string")
    edges = spark.createDataFrame([(1, 2, 1), (1, 1, 2), (1, 1, 1), (1, 2, 9), (3, 1, 2)], "graph_id long, src long, dst long")
    db = prepare.normalise(vertices, edges).kept()
    assert [tuple(r) for r in db.edges.collect()] == [(1, 1, 2)]
    reduced = prepare.reduce_database(prepare.GraphDatabase(vertices, db.edges, 2), 1)
    assert reduced.graphs == 2 and mine.search(reduced, "100%").frequent.count() == 0


def test_labels_with_bars_print_apart(spark):
    rows = spark.createDataFrame([(["a|b"],), (["a", "b"],), (["a\\", "b"],)], "pattern array<string>")
    assert len({r[0] for r in rows.select(pattern_text("pattern")).collect()}) == 3


# Indexes


@pytest.fixture(scope="module")
def built(spark, db, tmp_path_factory):
    return index.build_index(db, 2, str(tmp_path_factory.mktemp("index") / "i"))


def test_one_index_serves_every_higher_threshold(spark, given, built):
    for least in (2, 3, 5):
        opened = index.open_index(spark, built.path, least)
        assert read(mine.mine_frequent(opened.database(), least)) == brute(given, "0.5", least)
    with pytest.raises(ValueError, match="2 or more"):
        index.open_index(spark, built.path, 1)


@pytest.mark.parametrize("storage", index.STORAGE)
def test_lookups_agree_in_every_tier(built, given, storage):
    hosts = {r.graph_id: (r.start_pos, r.end_pos) for r in built.hosts_of("b", storage).collect()}
    order = {g: sorted(range(9), key=lambda i: (labels[i], i)) for g, (labels, _) in given.items()}
    want = {g: [p for p, i in enumerate(order[g]) if given[g][0][i] == "b"] for g in given}
    assert hosts == {g: (p[0], p[-1]) for g, p in want.items() if p}
    at = {i: p for p, i in enumerate(order[0])}
    linked = sorted(at[b if a == order[0][4] else a] for a, b in given[0][1] if order[0][4] in (a, b))
    assert built.neighbours_of(0, 4, storage).first().neighbours == linked


def test_label_lookup_reads_one_bucket(built):
    plan = built.hosts_of("b")._jdf.queryExecution().executedPlan().toString()
    assert "PartitionFilters: [isnotnull(bucket" in plan


def test_index_measures(db, tmp_path):
    m = index.measure_index(db, 2, str(tmp_path / "m"))
    assert m["bytes"] > 0 and m["seconds"] > 0 and m["adjacency_cells"] == 2 * db.edges.count()


# Contrasts


def test_other_engines_agree(db, given):
    want = brute(given, "0.5", 3)
    assert read(contrast.partitioned(db, 3, "0.5", parts=3)) == want
    cliques = read(contrast.all_cliques(db, 3))
    assert cliques == brute(given, "1", 3)


def test_walks_without_order(db):
    seen = {r["size"]: r.sets for r in contrast.unordered_walk(db, 3, True).collect()}
    met = {r["size"]: r.sets for r in contrast.unordered_walk(db, 3, False).collect()}
    assert seen == {1: 54, 2: 6 * 36, 3: 6 * 84} and met == {1: 54, 2: 6 * 72, 3: 6 * 504}


def test_every_graph_needs_unique_labels(db):
    with pytest.raises(ValueError, match="repeat"):
        contrast.every_graph(db)


def test_edge_connectivity():
    two = near(8, [*combinations(range(4), 2), *combinations(range(4, 8), 2), (3, 4)])
    assert edge_connectivity(two, 255) == 1 and not kernel.is_dense(two, 255, 8, density("0.5"))
    assert edge_connectivity(near(3, [(0, 1), (1, 2)]), 7) == 1 == min_cut_bound(3)
    ring = near(5, [(i, (i + 1) % 5) for i in range(5)])
    assert edge_connectivity(ring, 31) == 2 and within_two(ring, 31)
    assert kernel.is_dense(ring, 31, 5, density("0.5")) and not kernel.is_dense(ring, 31, 5, density("0.6"))
    for seed in range(30):
        r = random.Random(seed)
        arcs = near(6, [e for e in combinations(range(6), 2) if r.random() < 0.6])
        cuts = [sum((arcs[u] & ~side & 63).bit_count() for u in kernel.bits(side)) for side in range(1, 63)]
        assert edge_connectivity(arcs, 63) == min(cuts)


def test_bounds_of_dense_sets(db, given):
    rows = contrast.shape_checks(mine.search(db, 1, "0.5"), "0.5").collect()
    assert rows and all(r.far == r.thin == r.loose == 0 and r.least_cut >= r["size"] // 2 for r in rows)


def test_matrix_codes_tell_topologies_apart():
    path, triangle = near(3, [(0, 1), (1, 2)]), near(3, [(0, 1), (1, 2), (0, 2)])
    turned = near(3, [(0, 2), (1, 2)])
    assert matrix_code(list("aaa"), path, 7) == matrix_code(list("aaa"), turned, 7) != matrix_code(list("aaa"), triangle, 7)
    assert len(list(subsets(path, 3))) == 6 and len(list(subsets(triangle, 3))) == 7


def test_exact_topology(db, given):
    got = {r.code: r.support for r in contrast.exact_topology(db, 2, 3).collect()}
    want = defaultdict(set)
    for g, (labels, edges) in given.items():
        arcs = near(9, edges)
        for n in (1, 2, 3):
            for members in combinations(range(9), n):
                mask = sum(1 << m for m in members)
                if n == 1 or all(arcs[m] & mask for m in members):
                    want[matrix_code(labels, arcs, mask)].add(g)
    assert got == {c: len(s) for c, s in want.items() if len(s) >= 2}


# Rules


def test_incremental_candidates_hold_the_full_ones():
    r, g = random.Random(9), density("0.5")
    for _ in range(200):
        arcs = near(10, [e for e in combinations(range(10), 2) if r.random() < 0.4])
        members, parent, k = 0, 1023, 0
        for v in sorted(r.sample(range(10), 4)):
            if not parent >> v & 1:
                break
            members, k = members | 1 << v, k + 1
            full = kernel.candidates(arcs, members, parent, v, k, g, mine.PREDECESSOR)
            parent = kernel.candidates(arcs, members, parent, v, k, g, mine.FULL)
            assert full & ~parent == 0


def test_counters_and_presets(db):
    full = mine.search(db, 2, "0.6")
    for rule in ("diameter", "combination", "vertex_connectivity", "failed_vertex", "subgraph_connectivity"):
        other = mine.search(db, 2, "0.6", mine.FULL.without(rule))
        assert sum(other.visited) >= sum(full.visited) and read(other.frequent) == read(full.frequent)
    assert sum(full.cuts.values()) and not any(mine.search(db, 2, "0.6", mine.UNPRUNED).cuts.values())


@pytest.mark.parametrize("rules", [mine.PREDECESSOR, mine.FULL])
@pytest.mark.parametrize("gamma", ["0.5", "0.8"])
def test_every_set_inside_a_clique_is_visited(spark, rules, gamma):
    # So cliques of one label bound from below what candidate_routines must visit (README, F2).
    r, size = random.Random(4), 7
    given = {g: (list("a" * size + "abcb"), [*combinations(range(size), 2), *((a, b) for b in range(size, size + 4) for a in range(b) if r.random() < 0.3)]) for g in range(2)}
    seen = {"".join(p.pattern): p.instances for p in mine.search(database(spark, given), 2, gamma, rules).lattice.collect()}
    assert all(seen["a" * k] >= 2 * comb(size, k) for k in range(1, size + 1))


# Exploration


def test_embeddings_are_all_dense_sets(db, given):
    m = mine.search(db, 3, "0.5")
    wanted = closure.closed_in_order(m.frequent)
    got = Counter((r.graph_id, tuple(r.vids)) for r in explore.embeddings(m, wanted).collect())
    names, g, want = {"".join(r.pattern) for r in wanted.collect()}, density("0.5"), set()
    for graph, (labels, edges) in given.items():
        arcs = near(9, edges)
        for n in range(1, 10):
            for members in combinations(range(9), n):
                mask = sum(1 << i for i in members)
                if "".join(sorted(labels[i] for i in members)) in names and kernel.is_dense(arcs, mask, n, g):
                    want.add((graph, members))
    assert got == Counter(want)


def test_annotation_takes_the_majority(spark):
    patterns = spark.createDataFrame([(["a", "b", "c"],), (["a", "d"],), (["e"],)], "pattern array<string>")
    known = spark.createDataFrame([("b", 1), ("c", 1), ("d", 0)], "label string, value long")
    assert [tuple(r) for r in explore.annotated(patterns, known).collect()] == [("a", 1, 2)]


def test_broadcasts_are_checked_by_bytes(spark):
    rows = spark.range(4).select(F.array_repeat(F.repeat(F.lit("x"), 1000), 10).alias("v"))
    assert "UnresolvedHint broadcast" in small(rows)._jdf.queryExecution().logical().toString()
    assert "UnresolvedHint broadcast" not in small(rows, most=10_000)._jdf.queryExecution().logical().toString()


# Builders, text, streams


def test_synthetic_graphs_are_seeded(spark):
    def rows(n):
        db = graphs.synthetic(spark, graphs=12, seed=5).vertices.repartition(n)
        return sorted(map(tuple, db.collect()))

    assert rows(1) == rows(5) and rows(1) != sorted(map(tuple, graphs.synthetic(spark, graphs=12, seed=6).vertices.collect()))
    planted = mine.search(graphs.synthetic(spark, graphs=40, patterns=2, size=5, noise=0).kept(), "50%", "0.5", max_size=4)
    assert planted.frequent.agg(F.max("size")).first()[0] == 4


def test_page_graphs(spark, tmp_path):
    html = "<div><p>a<br>b</p><p>c</p></div><img>"
    spark.createDataFrame([(1, "u", html), (2, "u", None), (3, "u", "no element")], "page_id long, url string, html string").write.parquet(str(tmp_path / "pages.parquet"))
    db = graphs.pages(spark, str(tmp_path))
    assert [r.label for r in db.vertices.orderBy("vid").collect()] == ["div", "p", "br", "p", "img"]
    assert sorted((r.src, r.dst) for r in db.edges.collect()) == [(0, 1), (0, 3), (0, 4), (1, 2), (1, 3)]


def test_blocks_of_series_equal_one_block(spark):
    r = random.Random(1)
    series = spark.createDataFrame([(g, v, b, r.random()) for g in (1, 2) for v in range(30) for b in range(25) if r.random() < 0.9], "graph_id long, vid long, bucket long, value double")
    edges = lambda block: sorted(map(tuple, graphs._blocked(series, graphs.correlated(0.3, 10), block).collect()))
    joined = series.alias("a").join(series.alias("b"), ["graph_id", "bucket"]).filter("a.vid < b.vid").groupBy("graph_id", F.col("a.vid").alias("src"), F.col("b.vid").alias("dst")).agg(F.corr("a.value", "b.value").alias("r"), F.count("*").alias("n"))
    want = sorted((x.graph_id, x.src, x.dst) for x in joined.filter("n >= 10 and round(r, 9) >= 0.3").collect())
    assert edges(7) == edges(256) == want and want


def test_graph_text_round_trip(spark, tmp_path):
    vertices = spark.createDataFrame([(1, 1, "a b%|\n"), (1, 2, "t # 5"), (2, 7, ""), (3, 1, "é")], "graph_id long, vid long, label string")
    edges = spark.createDataFrame([(1, 1, 2)], "graph_id long, src long, dst long")
    transactions.write(prepare.normalise(vertices, edges), str(tmp_path / "g"))
    back = transactions.read(spark, str(tmp_path / "g"))
    assert sorted(map(tuple, back.vertices.collect())) == sorted(map(tuple, vertices.collect())) and [tuple(r) for r in back.edges.collect()] == [(1, 1, 2)]


def test_streams_drop_late_and_repeated_rows(spark, tmp_path):
    begin = datetime(2024, 1, 1)
    row = lambda i, minutes, user: (i, begin + timedelta(minutes=minutes), user, "x")
    kind = "event_id long, ts timestamp, user_id long, event_type string"
    files = [[row(1, 0, 1), row(2, 10, 2), row(2, 10, 2)], [row(3, 400, 1)], [row(6, 401, 1)], [row(4, 5, 3), row(5, 900, 1)]]
    for n, rows in enumerate(files):
        spark.createDataFrame(rows, kind).coalesce(1).write.parquet(str(tmp_path / f"part{n}"))
    import os
    import shutil

    (tmp_path / "in").mkdir()
    for n in range(4):
        name = next(f for f in os.listdir(tmp_path / f"part{n}") if f.endswith(".parquet"))
        shutil.copy(tmp_path / f"part{n}" / name, tmp_path / "in" / f"{n}.parquet")
        os.utime(tmp_path / "in" / f"{n}.parquet", (1_700_000_000 + n * 10,) * 2)
    rows = streams.finished(streams.tumbling(streams.event_stream(spark, str(tmp_path / "in"))), "test").collect()
    assert sorted((r.events, r.users) for r in rows) == [(2, [1]), (2, [1, 2])]


def test_golden_counts_of_the_ablation(spark):
    db = queries._base(spark, "/root/testdata/sf0.01")
    assert sum(mine.search(db, "30%", "0.5").visited) == 5993
    assert sum(mine.search(db, "30%", "0.5", mine.UNPRUNED).visited) == 6617
    assert sum(mine.search(db, "30%", "0.8", mine.FULL.without("vertex_connectivity")).visited) == 5453
    baskets = graphs.baskets(spark, "/root/testdata/sf0.01", customers=60).kept()
    assert sum(mine.search(baskets, 31, "0.5").visited) == 14368
    assert sum(mine.search(baskets, 31, "0.5", mine.FULL.without("diameter")).visited) == 103043


def test_small_sets_are_counted_beyond_the_limit_of_recursive_rows(spark, tmp_path):
    turns = spark.range(1200 * 18).selectExpr("id div 18 as conv_id", "id % 18 as turn", "'user' as role", "cast(id as string) as text")
    turns.write.parquet(str(tmp_path / "conversations.parquet"))
    got = {r["size"]: r.sets for r in queries.sql_enumerate_small(spark, str(tmp_path)).collect()}
    assert got == {1: 1200 * 18, 2: 1200 * 153, 3: 1200 * 816}


def shuffled(frame):
    """Columns of every exchange of a plan, as text."""
    plan = frame._jdf.queryExecution().executedPlan().toString()
    return [line for line in plan.splitlines() if "Exchange" in line]


def test_met_pairs_come_from_their_first_group_alone(spark):
    r = random.Random(5)
    given = {(r.randrange(2), r.randrange(40), r.choice("abcde") + str(r.randrange(3))) for _ in range(600)}
    items = spark.createDataFrame([(g, v, k, None if k == "a0" else 1) for g, v, k in sorted(given)] * 2, "graph_id long, vid long, k string, n int")
    want = sorted({(g, a, b) for g, a, k in given for h, b, m in given if g == h and k == m != "a0" and a < b})
    for block in (1024, 7):
        assert sorted(map(tuple, graphs.met(items, ["k", "n"], block).collect())) == want


def test_days_edges_are_not_shuffled(spark):
    assert not any("src" in line for line in shuffled(graphs.event_days(spark, SF).edges))
    assert not any("src" in line for line in shuffled(queries.event_prop_graph(spark, SF)))
    hours = spark.createDataFrame([(datetime(2024, 1, 1, 5), "x", [3, 1, 2]), (datetime(2024, 1, 1, 6), "x", [1, 2]), (datetime(2024, 1, 1, 6), None, [4, 1])], "start timestamp, event_type string, users array<long>")
    edges = streams.day_graphs(hours).edges
    assert sorted((r.src, r.dst) for r in edges.collect()) == [(1, 2), (1, 3), (1, 4), (2, 3)]
    assert not any("src" in line for line in shuffled(edges))


def read_paths(frame):
    return " ".join(frame.inputFiles())


def test_queries_of_one_answer_make_it_anew(spark, monkeypatch):
    made_ = []
    search = mine.search
    monkeypatch.setattr(mine, "search", lambda *a, **b: made_.append(a) or search(*a, **b))
    for name in ("comovers", "pattern_histogram", "pattern_multiplicity", "relative_supports", "top_per_size"):
        queries.QUERIES[name](spark, SF)
    assert len(made_) == 5 and not queries._held


def test_floors_and_the_random_database_come_from_given_tables(spark):
    assert "lineitem.parquet" in read_paths(queries.QUERIES["degree_floors"](spark, SF))
    db = graphs.noisy_orders(spark, SF)
    assert "lineitem.parquet" in read_paths(queries.QUERIES["profile_synthetic"](spark, SF))
    inside = F.col("src") >= F.col("dst") - F.col("dst") % 100_000_000
    n = {r[0]: r[1] for r in db.edges.groupBy(inside).count().collect()}
    sizes = db.vertices.groupBy("graph_id", F.floor(F.col("vid") / 100_000_000).alias("o")).count().groupBy("graph_id").agg(F.sum(F.expr("count * (count - 1) / 2")).alias("own"), F.sum("count").alias("n")).agg(F.sum("own"), F.sum(F.expr("n * (n - 1) / 2"))).first()
    assert 0.87 < n[True] / sizes[0] < 0.93 and 0.03 < n[False] / (sizes[1] - sizes[0]) < 0.07


def test_vectors_are_moved_one_a_row(spark, tmp_path):
    r = random.Random(3)
    rows = [(i, [r.gauss(0, 1) for _ in range(6)] if i % 17 else None, i % 3 if i % 13 else None) for i in range(300)]
    spark.createDataFrame(rows, "vec_id long, embedding array<float>, label int").write.parquet(str(tmp_path / "embeddings.parquet"))
    db = graphs.vectors(spark, str(tmp_path), 0.3)
    kept = {x.vec_id: x.embedding for x in spark.read.parquet(str(tmp_path / "embeddings.parquet")).filter("label is not null and embedding is not null").collect()}
    dot = lambda a, b: sum(x * y for x, y in zip(a, b))
    want = sorted((a % 10, a, b) for a, b in combinations(sorted(kept), 2) if a % 10 == b % 10 and round(dot(kept[a], kept[b]) / (dot(kept[a], kept[a]) * dot(kept[b], kept[b])) ** 0.5, 9) >= 0.3)
    assert sorted(map(tuple, db.edges.collect())) == want
    lines = spark.read.parquet(str(tmp_path / "embeddings.parquet")).filter("label is not null and embedding is not null").selectExpr("vec_id % 10 graph_id", "vec_id vid", "embedding points")
    assert sorted(map(tuple, graphs._products(lines, graphs.alike(0.3), 7).collect())) == want
    plan = db.edges._jdf.queryExecution().executedPlan().toString()
    assert "collect_list" not in plan and "posexplode" not in plan


def test_near_copies_move_no_runs_as_text(spark):
    db = graphs.near_copies(spark, SF)
    assert not any("key" in line for line in shuffled(db.edges))
    keys = [(1, [5, 7, 9]), (2, [7, 5]), (3, [7, -4]), (4, [7]), (2, [9, 5])]
    rows = spark.createDataFrame(keys, "vid long, keys array<long>").selectExpr("1 as graph_id", "vid", "keys").coalesce(1)
    bundles = rows.mapInArrow(graphs._bundled(3), "graph_id int, bucket int, keys binary, vids binary").repartition(1)
    got = bundles.mapInArrow(graphs._sharing(3), "graph_id int, src long, dst long, n long").collect()
    assert sorted(map(tuple, got)) == [(1, 1, 2, 2)]  # 5 and 9; 7 has four


def test_edges_of_rare_label_pairs_are_in_no_clique(spark):
    db = database(spark, made(9))
    less = prepare.clique_edges(db, 4)
    answer = lambda d: sorted(map(tuple, mine.text(mine.mine_closed(d, 4, "1")).collect()))
    assert less.edges.count() <= db.edges.count() and answer(less) == answer(db)
    db = database(spark, {0: (list("abc"), [(0, 1), (1, 2)]), 1: (list("abc"), [(0, 1), (0, 2)])})
    assert sorted(map(tuple, prepare.clique_edges(db, 2).edges.collect())) == [(0, 0, 1), (1, 0, 1)]


def not_searched(*_, **__):
    raise AssertionError("the sets of three are listed")


@pytest.mark.parametrize(("seed", "labels", "p", "least"), [(3, "abcd", 0.4, 3), (4, "abcdefghi", 0.3, 2), (5, "ab", 0.3, 4), (6, "abcdefgh", 0.45, 3)])
def test_paths_of_frequent_pairs_are_all_patterns_of_three(spark, seed, labels, p, least):
    some = made(seed, 6, 8, labels, p)
    want = {q: n for q, n in brute(some, "0.5", least).items() if len(q) <= 3}
    assert any(len(q) == 3 for q in want) and read(triples.frequent_to_three(database(spark, some), least, "0.5")) == want


def test_events_list_no_sets_of_three(spark, monkeypatch):
    monkeypatch.setattr(mine, "search", not_searched)
    assert queries.QUERIES["closed_events_max3"](spark, SF).count() == 15


def test_a_pattern_may_need_two_pairs_of_half_its_support(spark):
    # Each pair of labels is linked in four of six graphs, and the path stands in all six.
    paths = ([(0, 1), (1, 2)], [(0, 1), (0, 2)], [(0, 2), (1, 2)])
    some = database(spark, {g: (list("abc"), paths[g % 3]) for g in range(6)})
    assert read(triples.frequent_to_three(some, 6)) == {"a": 6, "b": 6, "c": 6, "abc": 6}


@pytest.mark.parametrize("block", [2, 3, 8192])
@pytest.mark.parametrize(("seed", "labels", "gamma"), [(7, "abc", "1"), (8, "abcd", "0.8"), (9, "a", "0.6")])
def test_triangles_of_blocks_are_all_cliques_of_three(spark, seed, labels, gamma, block):
    some = made(seed, 5, 9, labels, 0.6)
    want = {q: n for q, n in brute(some, gamma, 3).items() if len(q) <= 3}
    assert any(len(q) == 3 for q in want) and read(triples.frequent_to_three(database(spark, some), 3, gamma, block)) == want


def test_vectors_list_no_sets_of_three(spark, monkeypatch):
    monkeypatch.setattr(mine, "search", not_searched)
    assert queries.QUERIES["closed_vectors_max3"](spark, SF).count() == 64


@pytest.mark.parametrize("rules", [mine.FULL, mine.UNPRUNED, mine.PREDECESSOR])
@pytest.mark.parametrize(("gamma", "size"), [("0.5", 3), ("0.6", 4), ("1", 3), ("0.8", 1)])
def test_supports_without_sets_equal_the_search(db, given, rules, gamma, size):
    want = {p: n for p, n in brute(given, gamma, 3).items() if len(p) <= size}
    assert read(mine.supports(db, 3, gamma, rules, size)) == want == read(mine.mine_frequent(db, 3, gamma, rules, size))


def test_dense_with_tests_each_vertex():
    r = random.Random(5)
    for _ in range(300):
        n, gamma = r.randint(2, 9), density(r.choice(["0.5", "0.6", "0.8", "1"]))
        arcs = near(n, [e for e in combinations(range(n), 2) if r.random() < 0.6])
        members = r.getrandbits(n)
        k, others = members.bit_count() + 1, (1 << n) - 1 & ~members
        want = sum(1 << v for v in kernel.bits(others) if kernel.is_dense(arcs, members | 1 << v, k, gamma))
        assert kernel.dense_with(arcs, members, others, k, gamma) == want


def test_speed_up_stores_no_sets(spark, monkeypatch):
    monkeypatch.setattr(mine, "search", not_searched)
    assert [r.share for r in queries.QUERIES["speed_up"](spark, SF).collect()] == ["60%", "40%"]


def grouped(spark, seed, count=6, labels=8, keys=9, size=3, twice=False):
    """A database whose edges are the pairs that share a key, and the same as labels and edges."""
    r, given, items = random.Random(seed), {}, []
    for g in range(count):
        names = [f"{chr(97 + i)}" for i in range(labels) if r.random() < 0.9] + (["a"] if twice else [])
        members = [(k, v) for k in range(keys) for v in r.sample(range(len(names)), min(size, len(names)))]
        given[g] = (names, sorted({(v, w) for k, v in members for m, w in members if k == m and v < w}))
        items += [(g, v, k) for k, v in members]
    plain = database(spark, given)
    keyed = graphs.keyed(spark.createDataFrame(items * 2, "graph_id long, vid long, k long"), ["k"])
    return given, prepare.GraphDatabase(plain.vertices, plain.edges, groups=keyed).kept()


@pytest.mark.parametrize("block", [3, 8192])
@pytest.mark.parametrize(("seed", "count", "labels", "keys", "size", "least"), [(1, 6, 8, 3, 3, 3), (2, 9, 7, 5, 3, 5), (3, 4, 11, 4, 3, 2), (4, 70, 6, 4, 2, 14), (5, 260, 5, 2, 2, 14)])
def test_groups_give_the_patterns_of_their_edges(spark, monkeypatch, seed, count, labels, keys, size, least, block):
    some, db = grouped(spark, seed, count, labels, keys, size)
    monkeypatch.setattr(triples, "named_edges", not_searched)
    want = {q: n for q, n in brute(some, "0.5", least).items() if len(q) <= 3}
    got = triples.frequent_to_three(db, least, "0.5", block)
    assert any(len(q) == 3 for q in want) and read(got) == want and got.count() == len(want)
    assert read(closure.closed_in_order(got, 3)) == read(closure.closed_by_definition(got))


@pytest.mark.parametrize("links", [64, 1 << 20])
def test_paths_meet_in_one_task_of_three_blocks(spark, links):
    some, db = grouped(spark, 7, 5, 14, 8, 3)
    labels, starts = groups.label_cells(db)
    found = groups.frequent_paths(labels, starts, groups.linked_pairs(labels, starts, 1, 4), 2, links).collect()
    assert sorted(("".join(r.pattern), r.n) for r in found) == sorted((q, n) for q, n in brute(some, "0.5", 2).items() if len(q) == 3)


@pytest.mark.parametrize("paths", [1, 7, 1 << 18])
@pytest.mark.parametrize("blocks", [[0, 0, 0], [0, 0, 1], [0, 1, 1], [0, 1, 2]])
def test_each_triple_of_three_blocks_is_met_once(monkeypatch, blocks, paths):
    monkeypatch.setattr(groups, "PATHS", paths)
    r = random.Random(10)
    own, some = {x: blocks[i % 3] for i, x in enumerate("abcdefghi")}, {e: r.randrange(1, 16) for e in combinations("abcdefghi", 2) if r.random() < 0.6}
    columns = {k: [x] * len(some) for k, x in zip("rst", blocks)} | {"a": [a for a, _ in some], "b": [b for _, b in some], "p": [own[a] for a, _ in some], "q": [own[b] for _, b in some]}
    rows = pa.RecordBatch.from_pydict(columns | {"graphs": pa.array([x.to_bytes(8, "little") for x in some.values()], pa.binary())})
    got = [tuple(x.values()) for b in groups._paths(1, 2)(iter([rows])) for x in b.to_pylist()]
    want = []
    for t in combinations("abcdefghi", 3):
        there = [e for e in combinations(t, 2) if e in some]
        if sorted(own[x] for x in t) == blocks and len(there) > 1:
            p, q, *z = (some[e] for e in there)
            if z and (n := (p & q | z[0] & (p | q)).bit_count()) >= 2:
                want.append((*t, n))
            elif not z and (p | q).bit_count() >= 2:
                mid = next(x for x in t if all(x in e for e in there))
                want.append((mid, list(t), sorted((p, q))))
    told = [(a, b, c, n) if n else (a, sorted((a, b, c)), sorted(int.from_bytes(x, "little") for x in sets)) for a, b, c, n, *sets in got]
    assert want and sorted(told, key=repr) == sorted(want, key=repr)


def test_a_label_twice_in_a_graph_is_looked_for_by_vertex(spark):
    some, db = grouped(spark, 8, 6, 6, 4, 2, twice=True)
    want = {q: n for q, n in brute(some, "0.5", 2).items() if len(q) <= 3}
    assert read(triples.frequent_to_three(db, 2)) == want


@pytest.mark.parametrize("sparse", [0, 32, 1 << 40])
def test_blocks_of_pairs_are_counted_the_same(monkeypatch, sparse):
    monkeypatch.setattr(groups, "SPARSE", sparse)
    r = random.Random(9)
    starts = [0, 4, 5, 9]
    has = [sorted(r.sample(range(9), r.randint(0, 5))) for _ in range(12)]
    lists = pa.RecordBatch.from_pydict({"p": [0] * 12, "q": [0] * 12, "side": [False] * 12, "label": [f"u{i:02}" for i in range(12)], "cells": pa.array(has, pa.list_(pa.int32()))})
    graph = lambda c: sum(c >= s for s in starts) - 1
    want = {(i, j): sorted({graph(c) for c in set(has[i]) & set(has[j])}) for i, j in combinations(range(12), 2)}
    for pairs in (1, 30, 1 << 24):
        monkeypatch.setattr(groups, "PAIRS", pairs)
        rows = pa.Table.from_batches(groups._linked(np.array(starts), 2)(iter([lists]))).to_pylist()
        got = {(int(x["a"][1:]), int(x["b"][1:])): [g for g in range(3) if x["graphs"][0] >> g & 1] for x in rows}
        assert got == {k: v for k, v in want.items() if len(v) >= 2} and all(x["n"] == len(got[int(x["a"][1:]), int(x["b"][1:])]) for x in rows)


def test_event_days_store_no_edges(spark, monkeypatch):
    monkeypatch.setattr(triples, "named_edges", not_searched)
    monkeypatch.setattr(graphs, "_first_met", not_searched)
    assert queries.QUERIES["closed_events_max3"](spark, SF).count() == 15


def test_the_largest_patterns_are_closed_without_a_join(spark):
    for seed in range(4):
        r = random.Random(seed)
        rows = {"".join(sorted(r.choice("abc") for _ in range(r.randint(1, 3)))): r.randint(1, 4) for _ in range(14)}
        some = spark.createDataFrame([(list(p), len(p), n) for p, n in rows.items()], "pattern array<string>, size long, strict_support long")
        assert read(closure.closed_in_order(some, 3)) == read(closure.closed_in_order(some)) == read(closure.closed_naive(some))
