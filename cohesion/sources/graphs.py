"""Graph databases built from ordinary tables; each builder returns normalised vertices and edges."""

from __future__ import annotations

from collections.abc import Callable, Iterator
from dataclasses import replace
from html.parser import HTMLParser

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from cohesion.operators.prepare import GraphDatabase, normalise
from cohesion.plans.lineage import stored

#: Series and vectors of a graph that are multiplied with others at once; members of a group that are paired at once, rows of edges handed on at once.
BLOCK, VECTORS, MEMBERS, EDGES = 256, 1024, 1024, 65_536


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def _linked(items: DataFrame, keys: list[str], keep: Callable[[DataFrame], DataFrame]) -> DataFrame:
    """Pairs src < dst of vertices of one graph that share ``keys``, reduced by ``keep``."""
    other = items.withColumnRenamed("vid", "dst")
    pairs = items.withColumnRenamed("vid", "src").join(other, ["graph_id", *keys]).filter("src < dst")
    return keep(pairs)


def _shared(least: int) -> Callable[[DataFrame], DataFrame]:
    def keep(pairs: DataFrame) -> DataFrame:
        if least == 1:
            return pairs.select("graph_id", "src", "dst").distinct()
        return pairs.groupBy("graph_id", "src", "dst").agg(F.count("*").alias("n")).filter(F.col("n") >= least).select("graph_id", "src", "dst")

    return keep


def _runs(batches: Iterator[pa.RecordBatch], keys: tuple[str, ...]) -> Iterator[pa.Table]:
    """Rows that follow each other with equal ``keys``, as one table each."""
    held: list[pa.RecordBatch] = []
    for batch in batches:
        if not batch.num_rows:
            continue
        new = np.zeros(batch.num_rows - 1, bool)
        for k in keys:
            column = batch.column(k)
            new |= pc.not_equal(column[1:], column[:-1]).to_numpy(zero_copy_only=False)
        cuts = [0, *(np.flatnonzero(new) + 1).tolist(), batch.num_rows]
        for begin, end in zip(cuts, cuts[1:]):
            part = batch.slice(begin, end - begin)
            if held and any(part.column(k)[0].as_py() != held[0].column(k)[0].as_py() for k in keys):
                yield pa.Table.from_batches(held).combine_chunks()
                held = []
            held.append(part)
    if held:
        yield pa.Table.from_batches(held).combine_chunks()


def _edge_batches(found: Iterator[tuple[int, np.ndarray, np.ndarray]]) -> Iterator[pa.RecordBatch]:
    """Edges (graph, ends, ends) in batches of about ``EDGES`` rows."""
    held, rows = [], 0

    def flush() -> Iterator[pa.RecordBatch]:
        if held:
            graph, src, dst = (np.concatenate(c) for c in zip(*held, strict=True))
            for at in range(0, len(src), EDGES):
                yield pa.RecordBatch.from_arrays([pa.array(c[at : at + EDGES]) for c in (graph, src, dst)], names=["graph_id", "src", "dst"])

    for graph, a, b in found:
        held.append((np.full(len(a), graph, np.int64), np.minimum(a, b), np.maximum(a, b)))
        rows += len(a)
        if rows >= EDGES:
            yield from flush()
            held, rows = [], 0
    yield from flush()


def _in_blocks(rows: DataFrame, keys: list[str], block: int) -> DataFrame:
    """``rows`` (keys, vid, more) dealt into blocks of their group, once per pair a <= b of blocks (side: 1 for b), and sorted by pair."""
    sizes = rows.groupBy(*keys).agg(F.ceil(F.count("*") / block).cast("int").alias("parts"))
    dealt = rows.join(sizes, keys).withColumn("own", F.pmod(F.xxhash64("vid"), F.col("parts")).cast("int"))
    each = dealt.withColumn("other", F.explode(F.sequence(F.lit(0), F.col("parts") - 1)))
    least, most = F.least("own", "other"), F.greatest("own", "other")
    placed = each.withColumns({"a": least, "b": most, "side": F.col("own") > F.col("other")}).drop("parts", "own", "other")
    tasks = int(rows.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    return placed.repartition(tasks, *keys, "a", "b").sortWithinPartitions(*keys, "a", "b", "side")


def _first_met(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """The pairs of a group that share none of the keys before the group's own: each edge of a graph comes from one group."""

    def holders(earlier: pa.ListArray) -> dict[str, np.ndarray]:
        values, rows = earlier.flatten().dictionary_encode(), pc.list_parent_indices(earlier).to_numpy()
        codes = values.indices.to_numpy()
        order = np.argsort(codes, kind="stable")
        begins = np.searchsorted(codes[order], np.arange(len(values.dictionary) + 1))
        return {k: rows[order[begins[i] : begins[i + 1]]] for i, k in enumerate(values.dictionary.to_pylist())}

    def found() -> Iterator[tuple[int, np.ndarray, np.ndarray]]:
        for run in _runs(batches, ("graph_id", "key", "a", "b")):
            graph, same = run.column("graph_id")[0].as_py(), run.column("a")[0] == run.column("b")[0]
            vids, right = run.column("vid").to_numpy(), run.column("side").to_numpy()
            earlier = run.column("earlier").combine_chunks()
            if len(vids) < 2:
                continue
            sides = ([np.arange(len(vids))] * 2) if same else [np.flatnonzero(~right), np.flatnonzero(right)]
            new = np.ones([len(x) for x in sides], bool)
            if same:
                new = np.triu(new, 1)
            x, y = (holders(earlier.take(pa.array(at))) for at in sides) if not same else [holders(earlier)] * 2
            for key in x.keys() & y.keys():
                new[np.ix_(x[key], y[key])] = False
            i, j = np.nonzero(new)
            yield graph, vids[sides[0][i]], vids[sides[1][j]]

    return _edge_batches(found())


def keyed(items: DataFrame, keys: list[str]) -> DataFrame:
    """graph_id, vid, key: the groups of each vertex; rows that lack one of ``keys`` are in none."""
    return items.dropna(subset=[*keys, "vid", "graph_id"]).select("graph_id", "vid", F.to_json(F.struct(*keys)).alias("key"))


def met(items: DataFrame, keys: list[str], block: int = MEMBERS) -> DataFrame:
    """graph_id, src, dst: the vertices (graph_id, vid) of ``items`` that share ``keys``, each pair once.

    A pair is made only in the first group that holds both, so pairs are neither shuffled nor kept: a
    row carries the earlier groups of its vertex, and a group beyond ``block`` is paired block by block.
    """
    rows = keyed(items, keys)
    groups = rows.groupBy("graph_id", "vid").agg(F.array_sort(F.collect_set("key")).alias("groups"))
    each = groups.select("graph_id", F.col("vid").cast("long").alias("vid"), "groups", F.posexplode("groups").alias("i", "key"))
    lists = each.select("graph_id", "vid", "key", F.slice("groups", F.lit(1), F.col("i")).alias("earlier"))
    return _in_blocks(lists, ["graph_id", "key"], block).mapInArrow(_first_met, "graph_id long, src long, dst long")


def dialogues(spark: SparkSession, sf_dir: str, least: int = 2) -> GraphDatabase:
    """Turns of a conversation, labelled by role, linked by at least ``least`` shared words."""
    turns = table(spark, sf_dir, "conversations").filter("role is not null")
    words = F.filter(F.array_distinct(F.split(F.lower("text"), "[^a-zà-ÿ]+")), lambda w: F.length(w) >= 2)
    items = turns.select(F.col("conv_id").alias("graph_id"), F.col("turn").alias("vid"), F.explode(words).alias("word")).distinct()
    return normalise(turns.select(F.col("conv_id").alias("graph_id"), F.col("turn").alias("vid"), F.col("role").alias("label")), _linked(items, ["word"], _shared(least)), closed=True)


DIALOGUES_SQL = """
turns AS (SELECT conv_id AS graph_id, turn AS vid, min(role) AS label FROM conversations WHERE role IS NOT NULL GROUP BY ALL),
words AS (SELECT DISTINCT conv_id AS graph_id, turn AS vid, unnest(regexp_split_to_array(lower(text), '[^a-zà-ÿ]+')) AS word FROM conversations WHERE role IS NOT NULL),
edges AS (SELECT a.graph_id, a.vid AS src, b.vid AS dst FROM words a JOIN words b USING (graph_id, word)
  WHERE a.vid < b.vid AND len(word) >= 2 GROUP BY ALL HAVING count(*) >= {least}),
vertices AS (SELECT graph_id, vid, label FROM turns)
"""


def basket_items(spark: SparkSession, sf_dir: str, customers: int | None = None) -> DataFrame:
    """o_orderkey, graph_id (customer's year), vid (part): what each order holds; of all customers or those below an id."""
    orders = table(spark, sf_dir, "orders").filter(F.col("o_custkey") < customers if customers else F.lit(True)).select("o_orderkey", (F.col("o_custkey") * 10000 + F.year("o_orderdate")).alias("graph_id"))
    lines = table(spark, sf_dir, "lineitem").select(F.col("l_orderkey").alias("o_orderkey"), F.col("l_partkey").alias("vid")).distinct()
    return orders.join(lines, "o_orderkey")


def baskets(spark: SparkSession, sf_dir: str, label: str = "p_type", customers: int | None = None) -> GraphDatabase:
    """Parts of a customer's year, labelled by ``label``, linked if one order holds both; of all customers or those below an id."""
    items = basket_items(spark, sf_dir, customers)
    parts = table(spark, sf_dir, "part").select(F.col("p_partkey").alias("vid"), F.col(label).alias("label"))
    return normalise(items.select("graph_id", "vid").distinct().join(parts, "vid"), _linked(items, ["o_orderkey"], _shared(1)), closed=True)


BASKETS_SQL = """
items AS (SELECT DISTINCT o_orderkey, o_custkey * 10000 + year(o_orderdate) AS graph_id, l_partkey AS vid
  FROM orders JOIN lineitem ON l_orderkey = o_orderkey),
edges AS (SELECT DISTINCT a.graph_id, a.vid AS src, b.vid AS dst FROM items a JOIN items b USING (o_orderkey) WHERE a.vid < b.vid),
vertices AS (SELECT DISTINCT graph_id, vid, {label}::VARCHAR AS label FROM items JOIN part ON p_partkey = vid)
"""


def event_days(spark: SparkSession, sf_dir: str) -> GraphDatabase:
    """Users of a day (its number since 1970), linked if they did the same kind of thing in the same hour."""
    items = event_items(table(spark, sf_dir, "events"))
    vertices = items.select("graph_id", "vid", F.concat(F.lit("u"), F.col("vid").cast("string")).alias("label")).distinct()
    db = normalise(vertices, met(items, ["hour", "event_type"]), closed=True, once=True)
    return replace(db, groups=keyed(items, ["hour", "event_type"]))


def event_items(events: DataFrame) -> DataFrame:
    """graph_id, hour, event_type, vid: who did what in which hour of which day; rows without a user or a time are left out."""
    rows = events.filter("ts is not null and user_id is not null")
    return rows.select(F.unix_date(F.to_date("ts")).cast("long").alias("graph_id"), F.hour("ts").alias("hour"), "event_type", F.col("user_id").alias("vid")).distinct()


EVENT_DAYS_SQL = """
items AS (SELECT DISTINCT date_diff('day', DATE '1970-01-01', ts::DATE) AS graph_id, hour(ts) AS hour, event_type, user_id AS vid FROM events),
edges AS (SELECT DISTINCT a.graph_id, a.vid AS src, b.vid AS dst FROM items a JOIN items b USING (graph_id, hour, event_type) WHERE a.vid < b.vid),
vertices AS (SELECT DISTINCT graph_id, vid, 'u' || vid AS label FROM items)
"""


def _related(measure: Callable[[np.ndarray, np.ndarray, np.ndarray, np.ndarray], np.ndarray]) -> Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]:
    """Edges between two blocks of series: dense matrices over the buckets that either has, or vectors as they are."""

    def found(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple[int, np.ndarray, np.ndarray]]:
        for run in _runs(batches, ("graph_id", "a", "b")):
            same, vids, right = run.column("a")[0] == run.column("b")[0], run.column("vid").to_numpy(), run.column("side").to_numpy()
            values, has = _dense(run.column("points").combine_chunks())
            x, y = (slice(None), slice(None)) if same else (~right, right)
            if len(vids[x]) and len(vids[y]):
                near = measure(values[x], has[x], values[y], has[y])
                i, j = np.nonzero(np.triu(near, 1) if same else near)
                yield run.column("graph_id")[0].as_py(), vids[x][i], vids[y][j]

    return lambda batches: _edge_batches(found(batches))


def _dense(points: pa.ListArray) -> tuple[np.ndarray, np.ndarray]:
    """Values and marks of presence, a series a row: points are (bucket, value), or the values of buckets 0, 1, ..."""
    rows, flat = pc.list_parent_indices(points).to_numpy(), points.flatten()
    if pa.types.is_struct(flat.type):
        buckets, at = np.unique(flat.field("bucket").to_numpy(zero_copy_only=False), return_inverse=True)
        width, flat = len(buckets), flat.field("value")
    else:
        lengths = pc.list_value_length(points).to_numpy(zero_copy_only=False)
        at, width = np.arange(len(rows)) - np.repeat(np.cumsum(lengths) - lengths, lengths), int(lengths.max(initial=0))
    values, has = np.zeros((len(points), width)), np.zeros((len(points), width))
    values[rows, at], has[rows, at] = flat.to_numpy(zero_copy_only=False), 1
    return values, has


def _blocked(series: DataFrame, measure, block: int = BLOCK) -> DataFrame:
    """Edges among the series (graph_id, vid, bucket, value) of each graph, by products of blocks.

    A graph's series are dealt into blocks; each pair of blocks is multiplied in one task.
    """
    return _products(series.groupBy("graph_id", "vid").agg(F.collect_list(F.struct("bucket", "value")).alias("points")), measure, block)


def _products(lines: DataFrame, measure, block: int) -> DataFrame:
    """The same of lines (graph_id, vid, points). A row holds one line, so a batch of rows stays small whatever the block."""
    rows = lines.select(F.col("graph_id").cast("long").alias("graph_id"), F.col("vid").cast("long").alias("vid"), "points").dropna(subset=["graph_id", "vid"])
    return _in_blocks(rows, ["graph_id"], block).mapInArrow(_related(measure), "graph_id long, src long, dst long")


def correlated(theta: float, common: int):
    """Whether the correlation over the buckets that both series have reaches ``theta``, rounded to nine places."""

    def measure(x: np.ndarray, hx: np.ndarray, y: np.ndarray, hy: np.ndarray) -> np.ndarray:
        x, y = ((v - (v.sum(1) / np.maximum(h.sum(1), 1))[:, None]) * h for v, h in ((x, hx), (y, hy)))
        n = hx @ hy.T
        sx, sy, sxy, sxx, syy = x @ hy.T, hx @ y.T, x @ y.T, x**2 @ hy.T, hx @ (y**2).T
        with np.errstate(divide="ignore", invalid="ignore"):
            r = (n * sxy - sx * sy) / np.sqrt((n * sxx - sx**2) * (n * syy - sy**2))
        return (n >= common) & (np.round(np.nan_to_num(r, nan=-2.0), 9) >= theta)

    return measure


def alike(theta: float):
    """Whether the cosine of two vectors reaches ``theta``, rounded to nine places."""

    def measure(x: np.ndarray, hx: np.ndarray, y: np.ndarray, hy: np.ndarray) -> np.ndarray:
        with np.errstate(divide="ignore", invalid="ignore"):
            r = (x @ y.T) / np.sqrt((x**2).sum(1)[:, None] * (y**2).sum(1)[None, :])
        return np.round(np.nan_to_num(r, nan=-2.0), 9) >= theta

    return measure


def correlation_edges(series: DataFrame, theta: float, common: int) -> DataFrame:
    """Pairs of a graph's series (graph_id, vid, bucket, value) whose correlation reaches ``theta``."""
    return _blocked(series, correlated(theta, common))


def sold(spark: SparkSession, sf_dir: str) -> DataFrame:
    """graph_id (year), bucket (week), vid, label (brand) and v (price) of every line."""
    lines = table(spark, sf_dir, "lineitem").select("l_partkey", "l_shipdate", F.year("l_shipdate").alias("graph_id"), F.weekofyear("l_shipdate").alias("bucket"), F.col("l_extendedprice").cast("double").alias("v"))
    brands = table(spark, sf_dir, "part").select(F.col("p_partkey").alias("l_partkey"), F.regexp_replace("p_brand", "[^0-9]", "").cast("long").alias("vid"), F.col("p_brand").alias("label"))
    return lines.filter("graph_id is not null").join(brands, "l_partkey")


def market(spark: SparkSession, sf_dir: str, theta: float = 0.2, common: int = 20) -> GraphDatabase:
    """Brands of a year, linked where their weekly revenues correlate."""
    rows = sold(spark, sf_dir)
    series = rows.groupBy("graph_id", "vid", "bucket").agg(F.sum("v").alias("value"))
    return normalise(rows.select("graph_id", "vid", "label").distinct(), correlation_edges(series, theta, common), closed=True)


MARKET_SQL = """
sold AS (SELECT year(l_shipdate) AS graph_id, weekofyear(l_shipdate) AS bucket, l_extendedprice::DOUBLE AS v,
    regexp_replace(p_brand, '[^0-9]', '', 'g')::BIGINT AS vid, p_brand AS label
  FROM lineitem JOIN part ON l_partkey = p_partkey),
series AS (SELECT graph_id, vid, bucket, sum(v) AS value FROM sold GROUP BY ALL),
edges AS (SELECT a.graph_id, a.vid AS src, b.vid AS dst FROM series a JOIN series b USING (graph_id, bucket)
  WHERE a.vid < b.vid GROUP BY ALL HAVING count(*) >= {common} AND round(corr(a.value, b.value), 9) >= {theta}),
vertices AS (SELECT DISTINCT graph_id, vid, label FROM sold)
"""


def co_supply(spark: SparkSession, sf_dir: str, least: int = 11) -> GraphDatabase:
    """Suppliers of a brand, labelled by region, linked by at least ``least`` shared parts."""
    number: Column = F.regexp_replace("p_brand", "[^0-9]", "").cast("long")
    parts = table(spark, sf_dir, "part").select(F.col("p_partkey").alias("l_partkey"), number.alias("graph_id"))
    items = table(spark, sf_dir, "lineitem").select("l_partkey", F.col("l_suppkey").alias("vid")).distinct().join(parts, "l_partkey")
    places = table(spark, sf_dir, "nation").join(table(spark, sf_dir, "region"), F.col("n_regionkey") == F.col("r_regionkey"))
    labels = table(spark, sf_dir, "supplier").join(places, F.col("s_nationkey") == F.col("n_nationkey")).select(F.col("s_suppkey").alias("vid"), F.col("r_name").alias("label"))
    return normalise(items.select("graph_id", "vid").distinct().join(labels, "vid"), _linked(items, ["l_partkey"], _shared(least)))


CO_SUPPLY_SQL = """
items AS (SELECT DISTINCT l_partkey, l_suppkey AS vid, regexp_replace(p_brand, '[^0-9]', '', 'g')::BIGINT AS graph_id FROM lineitem JOIN part ON l_partkey = p_partkey),
edges AS (SELECT a.graph_id, a.vid AS src, b.vid AS dst FROM items a JOIN items b USING (graph_id, l_partkey) WHERE a.vid < b.vid GROUP BY ALL HAVING count(*) >= {least}),
vertices AS (SELECT DISTINCT graph_id, vid, r_name AS label FROM items JOIN supplier ON vid = s_suppkey JOIN nation ON s_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey)
"""


def weekly(spark: SparkSession, sf_dir: str, weeks: int = 8) -> DataFrame:
    """graph_id (year * 10 + half), vid, bucket (week), value: brands' revenues, as trailing means over ``weeks`` rows."""
    rows = sold(spark, sf_dir).select("vid", F.date_trunc("week", "l_shipdate").cast("date").alias("week"), "v")
    sums = rows.groupBy("vid", "week").agg(F.sum("v").alias("v"))
    trailing = Window.partitionBy("vid").orderBy("week").rowsBetween(1 - weeks, 0)
    half = F.year("week") * 10 + F.when(F.month("week") <= 6, 1).otherwise(2)
    return sums.select(half.cast("long").alias("graph_id"), "vid", F.unix_date("week").cast("long").alias("bucket"), F.avg("v").over(trailing).alias("value"))


def market_smooth(spark: SparkSession, sf_dir: str, theta: float = 0.6, common: int = 20) -> GraphDatabase:
    """Brands of a half-year, linked where the trailing means of their revenues correlate."""
    series = weekly(spark, sf_dir)
    vertices = series.select("graph_id", "vid", F.col("vid").cast("string").alias("label")).distinct()
    return normalise(vertices, correlation_edges(series, theta, common), closed=True)


MARKET_SMOOTH_SQL = """
sums AS (SELECT regexp_replace(p_brand, '[^0-9]', '', 'g')::BIGINT AS vid, date_trunc('week', l_shipdate)::DATE AS week, sum(l_extendedprice::DOUBLE) AS v
  FROM lineitem JOIN part ON l_partkey = p_partkey WHERE l_shipdate IS NOT NULL GROUP BY ALL),
series AS (SELECT year(week) * 10 + CASE WHEN month(week) <= 6 THEN 1 ELSE 2 END AS graph_id, vid, date_diff('day', DATE '1970-01-01', week) AS bucket,
  avg(v) OVER (PARTITION BY vid ORDER BY week ROWS BETWEEN 7 PRECEDING AND CURRENT ROW) AS value FROM sums),
edges AS (SELECT a.graph_id, a.vid AS src, b.vid AS dst FROM series a JOIN series b USING (graph_id, bucket)
  WHERE a.vid < b.vid GROUP BY ALL HAVING count(*) >= {common} AND round(corr(a.value, b.value), 9) >= {theta}),
vertices AS (SELECT DISTINCT graph_id, vid, vid::VARCHAR AS label FROM series)
"""


def vectors(spark: SparkSession, sf_dir: str, theta: float = 0.3, groups: int = 10) -> GraphDatabase:
    """Vectors dealt into graphs by id, labelled by class, linked where their cosine reaches ``theta``."""
    rows = table(spark, sf_dir, "embeddings").select((F.col("vec_id") % groups).cast("long").alias("graph_id"), F.col("vec_id").alias("vid"), F.col("label").cast("string").alias("label"), "embedding").filter("label is not null")
    lines = rows.filter("embedding is not null").select("graph_id", "vid", F.col("embedding").alias("points"))
    return normalise(rows.select("graph_id", "vid", "label"), _products(lines, alike(theta), VECTORS), closed=True, once=True)


VECTORS_SQL = """
vertices AS (SELECT vec_id % {groups} AS graph_id, vec_id AS vid, label::VARCHAR AS label FROM embeddings WHERE label IS NOT NULL),
edges AS (SELECT a.vec_id % {groups} AS graph_id, a.vec_id AS src, b.vec_id AS dst FROM embeddings a JOIN embeddings b ON a.vec_id % {groups} = b.vec_id % {groups} AND a.vec_id < b.vec_id
  WHERE a.label IS NOT NULL AND b.label IS NOT NULL AND round(list_cosine_similarity(a.embedding::DOUBLE[], b.embedding::DOUBLE[]), 9) >= {theta})
"""


class _Elements(HTMLParser):
    """Elements in order, each with its parent and its sibling before it; void elements have no content."""

    #: Elements that HTML closes by themselves.
    VOID = frozenset("area base br col embed hr img input link meta source track wbr".split())

    def __init__(self):
        super().__init__()
        self.tags, self.links, self.path = [], [], [[None, None]]  # element, its last child so far

    def handle_starttag(self, tag, attrs):
        n, above = len(self.tags), self.path[-1]
        self.tags.append(tag)
        self.links += [(x, n) for x in dict.fromkeys(above) if x is not None]
        above[1] = n
        if tag not in self.VOID:
            self.path.append([n, None])

    def handle_endtag(self, tag):
        for at in range(len(self.path) - 1, 0, -1):
            if self.tags[self.path[at][0]] == tag:
                del self.path[at:]
                return


def _parsed(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    pair = pa.list_(pa.struct([("src", pa.int64()), ("dst", pa.int64())]))
    for batch in batches:
        tags, links = [], []
        for html in batch.column("html").to_pylist():
            reader = _Elements()
            reader.feed(html or "")
            tags.append(reader.tags)
            links.append([{"src": a, "dst": b} for a, b in reader.links])
        yield pa.RecordBatch.from_arrays([batch.column("graph_id"), pa.array(tags, pa.list_(pa.string())), pa.array(links, pair)], names=["graph_id", "tags", "links"])


def pages(spark: SparkSession, sf_dir: str) -> GraphDatabase:
    """Elements of a page, labelled by tag, linked with their parent and the sibling before them."""
    read = table(spark, sf_dir, "pages").select(F.col("page_id").cast("long").alias("graph_id"), "html").filter("graph_id is not null").mapInArrow(_parsed, "graph_id long, tags array<string>, links array<struct<src:bigint,dst:bigint>>")
    vertices = read.select("graph_id", F.posexplode("tags").alias("vid", "label"))
    return normalise(vertices, read.select("graph_id", F.explode("links").alias("e")).select("graph_id", "e.src", "e.dst"), closed=True)


def _bundled(buckets: int) -> Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]:
    """A batch's keys (graph_id, vid, keys) by graph and bucket of the key: keys as bytes, vids as packed differences."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            graphs, lists = batch.column("graph_id").to_numpy(), batch.column("keys")
            keys, rows = lists.flatten().to_numpy(), pc.list_parent_indices(lists).to_numpy()
            at = graphs[rows].astype(np.int64) * buckets + (keys.view(np.uint64) % np.uint64(buckets)).astype(np.int64)
            order = np.argsort(at, kind="stable")
            at, keys, vids = at[order], keys[order], batch.column("vid").to_numpy()[rows[order]]
            cuts = np.flatnonzero(np.diff(at, prepend=-1))
            out = [(int(at[x] // buckets), int(at[x] % buckets), keys[x:y].tobytes(), pa.compress(np.diff(vids[x:y], prepend=0).tobytes(), "zstd", asbytes=True)) for x, y in zip(cuts, [*cuts[1:], len(at)])]
            if out:
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*out, strict=True), (pa.int32(), pa.int32(), pa.binary(), pa.binary()), strict=True)], names=["graph_id", "bucket", "keys", "vids"])

    return run


def _sharing(most: int) -> Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]:
    """graph_id, src, dst, n: pairs of vids that share n of the task's keys, of keys in 2 to ``most`` vids."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: dict[int, list[tuple[np.ndarray, np.ndarray]]] = {}
        for batch in batches:
            for graph, keys, vids in zip(*(batch.column(n).to_pylist() for n in ("graph_id", "keys", "vids")), strict=True):
                held.setdefault(graph, []).append((np.frombuffer(keys, np.int64), np.cumsum(np.frombuffer(pa.decompress(vids, len(keys), "zstd", asbytes=True), np.int64))))
        for graph in list(held):
            keys, vids = (np.concatenate(c) for c in zip(*held.pop(graph), strict=True))
            order = np.lexsort((vids, keys))
            keys, vids = keys[order], vids[order]
            once = np.ones(len(keys), bool)
            once[1:] = (keys[1:] != keys[:-1]) | (vids[1:] != vids[:-1])
            keys, vids = keys[once], vids[once]
            begins = np.flatnonzero(np.concatenate([[True], keys[1:] != keys[:-1]]))
            lengths = np.diff(np.append(begins, len(keys)))
            ends = [(vids[begins[lengths == n] + i], vids[begins[lengths == n] + j]) for n in range(2, most + 1) for i in range(n) for j in range(i + 1, n)]
            src, dst = (np.concatenate(c) for c in zip(*ends, strict=True))
            order = np.lexsort((dst, src))
            src, dst = src[order], dst[order]
            first = np.flatnonzero(np.concatenate([[True], (src[1:] != src[:-1]) | (dst[1:] != dst[:-1])])) if len(src) else np.zeros(0, np.int64)
            counts = np.diff(np.append(first, len(src)))
            for at in range(0, len(first), EDGES):
                here = first[at : at + EDGES]
                yield pa.RecordBatch.from_arrays([pa.array(np.full(len(here), graph, np.int32)), pa.array(src[here]), pa.array(dst[here]), pa.array(counts[at : at + EDGES].astype(np.int64))], names=["graph_id", "src", "dst", "n"])

    return run


def near_copies(spark: SparkSession, sf_dir: str, shared: int = 20, most: int = 10) -> GraphDatabase:
    """Documents under two views: graph 1 links those that share ``shared`` rare 4-word runs, graph 2 those that share a rare line.

    Rare means in 2 to ``most`` documents, so pairs are made of short lists only. Documents without any link are left out.
    Runs and lines are moved as their 64-bit hashes, bundled by bucket, once; a task counts the pairs of its buckets.
    """
    docs = table(spark, sf_dir, "documents").select(F.col("doc_id").cast("long").alias("vid"), "text").filter("vid is not null and text is not null")
    words = F.array_remove(F.split(F.lower("text"), "[^a-z0-9]+"), "")
    run = lambda i: F.xxhash64(*(F.get("w", i + k) for k in range(4)))
    runs = docs.select("vid", words.alias("w")).filter(F.size("w") >= 4).select(F.lit(1).alias("graph_id"), "vid", F.array_distinct(F.transform(F.sequence(F.lit(0), F.size("w") - 4), run)).alias("keys"))
    long = F.filter(F.split("text", "\n"), lambda x: F.length(x) >= 20)
    lines = docs.select(F.lit(2).alias("graph_id"), "vid", F.array_distinct(F.transform(long, lambda x: F.xxhash64(x))).alias("keys")).filter(F.size("keys") > 0)
    tasks = int(spark.conf.get("spark.sql.shuffle.partitions"))
    bundles = runs.unionByName(lines).mapInArrow(_bundled(2 * tasks), "graph_id int, bucket int, keys binary, vids binary")
    pairs = bundles.repartition(tasks, "bucket").mapInArrow(_sharing(most), "graph_id int, src long, dst long, n long")
    edges = stored(pairs.groupBy("graph_id", "src", "dst").agg(F.sum("n").alias("n")).filter(F.col("n") >= F.when(F.col("graph_id") == 1, shared).otherwise(1)).select("graph_id", "src", "dst"))
    linked = edges.select(F.explode(F.array("src", "dst")).alias("vid")).distinct()
    vertices = linked.select(F.explode(F.array(F.lit(1), F.lit(2))).alias("graph_id"), "vid", F.col("vid").cast("string").alias("label"))
    return normalise(vertices, edges, closed=True, once=True)


NEAR_COPIES_SQL = """
cleaned AS (SELECT doc_id, list_filter(regexp_split_to_array(lower(text), '[^a-z0-9]+'), lambda x: x <> '') AS w FROM documents WHERE text IS NOT NULL),
items AS (SELECT DISTINCT 1 AS graph_id, doc_id AS vid, unnest(list_transform(generate_series(1, len(w) - 3), lambda i: array_to_string(w[i:i + 3], ' '))) AS key FROM cleaned WHERE len(w) >= 4
  UNION SELECT DISTINCT 2, doc_id, key FROM (SELECT doc_id, unnest(string_split(text, chr(10))) AS key FROM documents) WHERE len(key) >= 20),
rare AS (SELECT graph_id, key FROM items GROUP BY ALL HAVING count(*) BETWEEN 2 AND {most}),
held AS (SELECT i.* FROM items i JOIN rare USING (graph_id, key)),
edges AS MATERIALIZED (SELECT graph_id, a.vid AS src, b.vid AS dst FROM held a JOIN held b USING (graph_id, key) WHERE a.vid < b.vid GROUP BY ALL HAVING count(*) >= CASE WHEN graph_id = 1 THEN {shared} ELSE 1 END),
linked AS (SELECT src AS vid FROM edges UNION SELECT dst FROM edges),
vertices AS (SELECT g.graph_id, vid, vid::VARCHAR AS label FROM linked, (SELECT unnest([1, 2]) AS graph_id) g)
"""


def co_purchase(spark: SparkSession, sf_dir: str, least: int = 3) -> GraphDatabase:
    """Customers of a brand, labelled by market segment, linked by at least ``least`` shared parts of the brand."""
    number: Column = F.regexp_replace("p_brand", "[^0-9]", "").cast("long")
    parts = table(spark, sf_dir, "part").select(F.col("p_partkey").alias("l_partkey"), number.alias("graph_id"))
    orders = table(spark, sf_dir, "orders").select(F.col("o_orderkey").alias("l_orderkey"), F.col("o_custkey").alias("vid"))
    items = table(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey").join(orders, "l_orderkey").select("l_partkey", "vid").distinct().join(parts, "l_partkey")
    labels = table(spark, sf_dir, "customer").select(F.col("c_custkey").alias("vid"), F.col("c_mktsegment").alias("label"))
    return normalise(items.select("graph_id", "vid").distinct().join(labels, "vid"), _linked(items, ["l_partkey"], _shared(least)))


CO_PURCHASE_SQL = """
items AS (SELECT DISTINCT l_partkey, o_custkey AS vid, regexp_replace(p_brand, '[^0-9]', '', 'g')::BIGINT AS graph_id
  FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN part ON l_partkey = p_partkey),
edges AS (SELECT a.graph_id, a.vid AS src, b.vid AS dst FROM items a JOIN items b USING (graph_id, l_partkey) WHERE a.vid < b.vid GROUP BY ALL HAVING count(*) >= {least}),
vertices AS (SELECT DISTINCT graph_id, vid, c_mktsegment AS label FROM items JOIN customer ON vid = c_custkey)
"""


def synthetic(spark: SparkSession, graphs: int = 200, labels: int = 50, size: int = 6, patterns: int = 20, vertices: int = 20, seed: int = 7, noise: float = 0.05) -> GraphDatabase:
    """A seeded random database: ``graphs`` graphs of about ``vertices`` vertices over ``labels`` labels.

    ``patterns`` label groups of about ``size`` are drawn once; a graph holds some of them, each as a dense
    group of its vertices, and random edges among all. A graph is made from the seed and its number
    alone, so any task makes the same one.
    """
    kind = pa.list_(pa.struct([("src", pa.int64()), ("dst", pa.int64())]))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        drawn = np.random.default_rng(seed)
        pool = [drawn.integers(0, labels, max(2, drawn.poisson(size))) for _ in range(patterns)]
        for batch in batches:
            tags, links = [], []
            for g in batch.column("id").to_pylist():
                r = np.random.default_rng([seed, g])
                wanted, own, edges = max(1, r.poisson(vertices)), [], set()
                while len(own) < wanted:
                    group = pool[min(int(r.exponential(patterns / 4)), patterns - 1)]
                    at = range(len(own), len(own) + len(group))
                    own += [f"L{x}" for x in group.tolist()]
                    edges |= {(a, b) for a in at for b in at if a < b and r.random() < 0.9}
                edges |= {(a, b) for a in range(len(own)) for b in range(a + 1, len(own)) if r.random() < noise}
                tags.append(own)
                links.append([{"src": a, "dst": b} for a, b in sorted(edges)])
            yield pa.RecordBatch.from_arrays([batch.column("id"), pa.array(tags, pa.list_(pa.string())), pa.array(links, kind)], names=["graph_id", "tags", "links"])

    made = spark.range(graphs).mapInArrow(run, "graph_id long, tags array<string>, links array<struct<src:bigint,dst:bigint>>")
    rows = made.select("graph_id", F.posexplode("tags").alias("vid", "label"))
    return normalise(rows, made.select("graph_id", F.explode("links").alias("e")).select("graph_id", "e.src", "e.dst"), closed=True)


def noisy_orders(spark: SparkSession, sf_dir: str, seed: int = 7, dense: int = 90, noise: int = 5) -> GraphDatabase:
    """A seeded random database over the given orders: parts of a customer's orders of a year, once per order, over 50 labels.

    Two parts of one order are linked in ``dense`` of 100 cases, two of different orders in ``noise``, as
    a digest of the seed and both says; so any task makes the same edges.
    """
    items = basket_items(spark, sf_dir)
    rows = items.select("graph_id", "o_orderkey", (F.col("o_orderkey") * 100_000_000 + F.col("vid")).alias("vid"), F.concat(F.lit("L"), F.col("vid") % 50).alias("label"))
    cells = rows.groupBy("graph_id").agg(F.array_sort(F.collect_list(F.struct("vid", "o_orderkey"))).alias("cells"))
    ends = cells.select("graph_id", F.explode(F.transform("cells", lambda a, i: F.struct(a.alias("a"), F.slice("cells", i + 2, F.size("cells")).alias("to")))).alias("e"))
    pairs = ends.select("graph_id", F.col("e.a").alias("a"), F.explode("e.to").alias("b"))
    drawn = F.conv(F.substring(F.md5(F.concat_ws(":", F.lit(seed), F.col("a.vid"), F.col("b.vid"))), 1, 8), 16, 10).cast("long") % 100
    edges = pairs.filter(drawn < F.when(F.col("a.o_orderkey") == F.col("b.o_orderkey"), dense).otherwise(noise))
    return normalise(rows.select("graph_id", "vid", "label"), edges.select("graph_id", F.col("a.vid").alias("src"), F.col("b.vid").alias("dst")), closed=True, once=True)


NOISY_ORDERS_SQL = """
held AS (SELECT DISTINCT o_custkey * 10000 + year(o_orderdate) AS graph_id, o_orderkey, o_orderkey * 100000000 + l_partkey AS vid, 'L' || l_partkey % 50 AS label FROM orders JOIN lineitem ON l_orderkey = o_orderkey),
edges AS (SELECT a.graph_id, a.vid AS src, b.vid AS dst FROM held a JOIN held b USING (graph_id)
  WHERE a.vid < b.vid AND ('0x' || md5(concat_ws(':', 7, a.vid, b.vid))[1:8])::BIGINT % 100 < CASE WHEN a.o_orderkey = b.o_orderkey THEN 90 ELSE 5 END),
vertices AS (SELECT graph_id, vid, label FROM held)
"""


def replicated(db: GraphDatabase, times: int) -> GraphDatabase:
    """``times`` copies of every graph, under new graph ids."""
    copies = F.explode(F.sequence(F.lit(0), F.lit(times - 1)))

    def again(frame: DataFrame) -> DataFrame:
        return frame.withColumn("copy", copies).withColumn("graph_id", F.col("graph_id") * times + F.col("copy")).drop("copy")

    return GraphDatabase(again(db.vertices), again(db.edges), db.count and db.count * times, db.largest)
