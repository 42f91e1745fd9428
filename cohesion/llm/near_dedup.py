"""Near duplicates: fast similarity sketches, banding, exact verification, components.

A document is the set of its word shingles. Its sketch has ``COORDINATES`` values: in round after
round every shingle is thrown into one hashed bin, a bin keeps the least value of the first round
that reached it, and the rounds end when all bins are filled; bins still empty after as many rounds
as there are bins take the least hash of the whole set. A coordinate of two sets agrees with the
probability of their Jaccard similarity. Runs of ``ROWS`` coordinates form ``BANDS`` bands; at the
least similarity linked, 0.8, no band of a pair agrees with probability
(1 - 0.8**6)**42 = 3e-6.

Links are found per band bucket without making all pairs:

1. texts with equal sets are one class, named by the key of the set;
2. each class is compared with the smallest member (pivot) of its buckets: first with the
   smallest of these pivots, then with the others from which it is still separate;
3. members of buckets that still lie in several components meet on their rarest shingles: any two
   similar sets share one of the few that are posted, so no pair is lost, and texts that have only
   frequent passages in common never meet. Those that meet are compared on their full sets.

So every pair that shares a bucket is either decided on its full sets or already connected. Components come from alternating star contractions.

Defined results: a null or wordless text has an empty set, is linked with nothing and is its own
component; texts of fewer than k words have their whole sequence as one shingle; rows that repeat
a doc_id are each treated by their own text; a null doc_id never represents a component (its row gets
the component's smallest doc_id, or null if it has none, and is not ``kept``), but its text links.
``deduplicated`` keeps one row per component, whatever doc_ids repeat or are null. Other columns are
ignored; an empty table gives no rows.
"""

from __future__ import annotations

from collections.abc import Iterator
from hashlib import blake2b

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import BinaryType, StructField, StructType

from cohesion.llm.words import SPACE, column_bytes, grouped, mix, scan, shingles
from cohesion.plans.lineage import cut, small, stored

ROWS, BANDS = 6, 42
COORDINATES = ROWS * BANDS
#: Least similarity that links, as an exact fraction.
LEAST = (80, 100)

_SEEDS = mix(np.arange(1, 2 * COORDINATES + 1, dtype=np.uint64) * np.uint64(0xD1342543DE82EF95))
_BINS = np.uint64(COORDINATES)
_HALF = np.uint64(32)
_FEW = 24
#: In place of a null doc_id where rows of a class are ordered.
_LAST = (1 << 63) - 1
#: Hashed places in which the shingles of yet separate members are counted: a fixed size.
TALLY_BITS = 18
#: Parities of hashed shingles that each posted member carries.
MAP_BITS = 2048


def _bins(h: np.ndarray) -> np.ndarray:
    return (((h >> _HALF) * _BINS) >> _HALF).astype(np.int64)  # grows with h, so sorted h is sorted by bin


def sketch(elements: np.ndarray) -> np.ndarray:
    """The ``COORDINATES`` winners of a non-empty set of 64-bit elements."""
    out, empty = np.zeros(COORDINATES, np.uint64), np.ones(COORDINATES, bool)
    if len(elements) < _FEW:  # all rounds at once
        h = mix(elements[None, :] ^ _SEEDS[:COORDINATES, None])
        bins, rounds = _bins(h).ravel(), np.repeat(np.arange(COORDINATES), len(elements))
        order = np.lexsort((h.ravel(), rounds, bins))
        at, first = np.unique(bins[order], return_index=True)
        out[at], empty[at] = h.ravel()[order[first]], False
    else:
        for i in range(COORDINATES):
            h = mix(elements ^ _SEEDS[i])
            h.sort()
            bins = _bins(h)
            first = np.flatnonzero(np.diff(bins, prepend=-1))
            at = bins[first]
            new = empty[at]
            out[at[new]] = h[first[new]]
            empty[at] = False
            if not empty.any():
                break
    for b in np.flatnonzero(empty):
        out[b] = mix(elements ^ _SEEDS[COORDINATES + b]).min()
    return out


def band_hashes(sketches: np.ndarray) -> np.ndarray:
    """One hash per band, which differs between bands of equal content."""
    parts = sketches.reshape(-1, BANDS, ROWS)
    out = np.broadcast_to(np.arange(BANDS, dtype=np.uint64), parts.shape[:2])
    for j in range(ROWS):
        out = mix(out * np.uint64(0x9E3779B97F4A7C15) + parts[:, :, j])
    return out


def set_keys(sets: list[np.ndarray]) -> pa.Array:
    """A key of each sorted set; null if it is empty."""
    return pa.array([blake2b(s.tobytes(), digest_size=16).digest() if len(s) else None for s in sets], pa.binary())


def keyed(docs: DataFrame, k: int) -> DataFrame:
    """``docs`` with the key of each text's set as another column, ``set_key``."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            at = 0
            for group in grouped((t.lower() for t in column_bytes(batch)), SPACE):
                part = batch.slice(at, len(group))
                yield pa.RecordBatch.from_arrays([*part.columns, set_keys([np.unique(shingles(words, k)) for words in group])], names=[*part.schema.names, "set_key"])
                at += len(group)

    return docs.mapInArrow(run, StructType([*docs.schema.fields, StructField("set_key", BinaryType())]))


def _signatures(k: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            ids, at = batch.column("doc_id"), 0
            for group in grouped((t.lower() for t in column_bytes(batch)), SPACE):
                sets = [np.unique(shingles(words, k)) for words in group]
                full = [i for i, s in enumerate(sets) if len(s)]
                bands = band_hashes(np.array([sketch(sets[i]) for i in full])).view(np.int64) if full else np.empty((0, BANDS), np.int64)
                sizes = np.zeros(len(sets), np.int64)
                sizes[full] = BANDS
                yield pa.RecordBatch.from_arrays(
                    [
                        ids.slice(at, len(sets)),
                        pa.array([len(s) for s in sets], pa.int64()),
                        set_keys(sets),
                        pa.ListArray.from_arrays(pa.array(np.concatenate([[0], np.cumsum(sizes)]), pa.int32()), pa.array(bands.ravel())),
                    ],
                    names=["doc_id", "n_shingles", "set_key", "bands"],
                )
                at += len(sets)

    return run


def signatures(docs: DataFrame, k: int) -> DataFrame:
    """doc_id, set size, key of the set, and its band hashes, in one pass without a shuffle."""
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").mapInArrow(_signatures(k), "doc_id long, n_shingles long, set_key binary, bands array<long>")


def _compare(k: int, least: tuple[int, int]):
    def full_set(text: str | None) -> set:
        words = (text or "").encode().lower().split()
        n = min(k, len(words))
        return set(zip(*(words[j:] for j in range(n)), strict=False)) if n else set()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        last: tuple[str | None, set] = (None, set())
        for batch in batches:
            both, union = [], []
            for text, other in zip(batch.column("text_a").to_pylist(), batch.column("text_b").to_pylist(), strict=True):
                if last[0] is None or other != last[0]:
                    last = (other, full_set(other))
                mine = full_set(text)
                shared = len(mine & last[1])
                both.append(shared)
                union.append(len(mine) + len(last[1]) - shared)
            yield pa.RecordBatch.from_arrays(
                [batch.column("a"), batch.column("b"), pa.array([u > 0 and least[1] * s >= least[0] * u for s, u in zip(both, union, strict=True)], pa.bool_()), pa.array([1 - s / u if u else 1.0 for s, u in zip(both, union, strict=True)], pa.float64())],
                names=["a", "b", "linked", "distance"],
            )

    return run


def class_texts(keys: DataFrame, docs: DataFrame, classes: DataFrame, k: int) -> DataFrame:
    """set_key, text: one text of each class of ``keys`` (set_key).

    ``classes`` (set_key, d) names a doc_id of each class; which of its rows has the text is told by
    the set's key again. Only the texts asked for are kept and moved.
    """
    wanted = cut(keys.distinct().join(classes.select("set_key", "d"), "set_key"))
    rows = docs.select(F.coalesce(F.col("doc_id").cast("long"), F.lit(_LAST)).alias("d"), "text").join(small(wanted.select("d").distinct()), "d", "left_semi")
    return stored(keyed(rows, k).join(small(wanted), ["set_key", "d"], "left_semi").dropDuplicates(["set_key", "d"]).select("set_key", "text"))


def paired_texts(pairs: DataFrame, docs: DataFrame, classes: DataFrame, k: int) -> DataFrame:
    """Pairs (a, b) of classes with a text of each; b may be one hot pivot, which the join's skew handling splits."""
    texts = class_texts(pairs.select(F.explode(F.array("a", "b")).alias("set_key")), docs, classes, k)
    return pairs.select("a", "b").join(texts.toDF("a", "text_a"), "a").join(texts.toDF("b", "text_b"), "b")


def compared(pairs: DataFrame, docs: DataFrame, classes: DataFrame, k: int, least: tuple[int, int] = LEAST) -> DataFrame:
    """a, b, linked, distance: pairs of classes compared on their full shingle sets."""
    return paired_texts(pairs, docs, classes, k).mapInArrow(_compare(k, least), "a binary, b binary, linked boolean, distance double")


def _set(text: str | None, k: int) -> np.ndarray:
    return np.unique(shingles(scan((text or "").encode().lower(), SPACE)[0], k))


def _tally(k: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        counts = np.zeros(1 << TALLY_BITS, np.int64)
        for batch in batches:
            for text in batch.column("text").to_pylist():
                counts += np.bincount((_set(text, k) >> np.uint64(64 - TALLY_BITS)).astype(np.int64), minlength=len(counts))
        at = np.flatnonzero(counts)
        yield pa.RecordBatch.from_arrays([pa.array(at, pa.int64()), pa.array(counts[at])], names=["place", "n"])

    return run


def _prefixes(k: int, tally, least: tuple[int, int]):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            index, tokens, places, sizes, maps = [], [], [], [], []
            for i, text in enumerate(batch.column("text").to_pylist()):
                mine = _set(text, k)
                n = len(mine)
                first = n - -(-least[0] * n // least[1]) + 1
                rarest = np.lexsort((mine, tally.value[(mine >> np.uint64(64 - TALLY_BITS)).astype(np.int64)]))[:first]
                odd = np.bincount((mine & np.uint64(MAP_BITS - 1)).astype(np.int64), minlength=MAP_BITS) & 1
                index.append(np.full(len(rarest), i))
                tokens.append(mine[rarest])
                places.append(np.arange(len(rarest)))
                sizes.append(np.full(len(rarest), n))
                maps.append(np.packbits(odd.astype(bool), bitorder="little").view(np.int64).tolist())
            if index:
                rows = pa.array(np.concatenate(index), pa.int64())
                columns = [pa.array(np.concatenate(tokens).view(np.int64)), batch.column("a").take(rows), batch.column("c_a").take(rows), pa.array(np.concatenate(places), pa.int64()), pa.array(np.concatenate(sizes), pa.int64()), pa.array(maps, pa.list_(pa.int64())).take(rows)]
                yield pa.RecordBatch.from_arrays(columns, names=["token", "a", "c", "place", "n", "odd"])

    return run


def similar_candidates(members: DataFrame, docs: DataFrame, classes: DataFrame, k: int, least: tuple[int, int] = LEAST) -> DataFrame:
    """Pairs (a, b) of ``members`` (a, c_a) of different c_a, among them every pair similar enough.

    In a common order of shingles, a set of n that is similar to a set of m >= n shares 8/9 of its own shingles
    and 4/5 of the other's with it, so one of its first n / 9 or so is one of the other's first m / 5 or so. The order
    is from rare to frequent, by counts of ``2**TALLY_BITS`` hashed places over the members: what many
    members have in common comes last, and sets that have little else never meet. Where two meet, the
    join's condition leaves out what cannot be similar, and loses nothing: by the sizes, by the shingles
    that follow the one they met on, and by the ``MAP_BITS`` parities of their hashed shingles, of which no more can
    differ than shingles do.
    """
    texts = class_texts(members.select(F.col("a").alias("set_key")), docs, classes, k).withColumnRenamed("set_key", "a")
    held = stored(members.select("a", "c_a").distinct().join(texts, "a"))
    counts = np.zeros(1 << TALLY_BITS, np.int64)
    # 2**TALLY_BITS rows at most, whatever the members' number.
    for row in held.mapInArrow(_tally(k), "place long, n long").groupBy("place").agg(F.sum("n").alias("n")).toLocalIterator():
        counts[row.place] = row.n
    shared = held.sparkSession.sparkContext.broadcast(counts)
    posts = stored(held.mapInArrow(_prefixes(k, shared, least), "token long, a binary, c binary, place long, n long, odd array<long>"))
    again = posts.groupBy("token").agg(F.count("*").alias("m")).filter("m > 1").select("token")
    posts = stored(posts.join(again, "token", "left_semi"))
    top, all_ = 2 * least[0], least[0] + least[1]
    x = posts.filter(F.col("place") <= F.col("n") - F.ceil(top * F.col("n") / all_)).alias("x")
    y = posts.alias("y")
    smaller = (F.col("x.n") < F.col("y.n")) | ((F.col("x.n") == F.col("y.n")) & (F.col("x.a") < F.col("y.a")))
    sizes = F.col("x.n") * least[1] >= F.col("y.n") * least[0]
    rest = all_ * F.least(F.col("x.n") - F.col("x.place"), F.col("y.n") - F.col("y.place")) >= least[0] * (F.col("x.n") + F.col("y.n"))
    differ = F.aggregate(F.zip_with("x.odd", "y.odd", lambda p, q: F.bit_count(p.bitwiseXOR(q))), F.lit(0), lambda s, v: s + v)
    parities = all_ * differ <= (least[1] - least[0]) * (F.col("x.n") + F.col("y.n"))
    rows = x.join(y, (F.col("x.token") == F.col("y.token")) & (F.col("x.c") != F.col("y.c")) & smaller & sizes & rest & parities)
    return rows.select(F.col("x.a").alias("a"), F.col("y.a").alias("b")).distinct()


def components(links: DataFrame) -> DataFrame:
    """node, component (the smallest node reachable) for the nodes of ``links`` (a, b).

    Stars are contracted in turn at larger and at smaller neighbours until nothing changes; each
    round is cut. Nothing is collected but a count and a checksum per round.
    """

    def ranked(edges: DataFrame) -> DataFrame:
        return edges.groupBy("u").agg(F.least(F.col("u"), F.min("v")).alias("m"))

    edges = cut(links.filter("a != b").select(F.greatest("a", "b").alias("u"), F.least("a", "b").alias("v")).distinct())
    before = None
    while True:
        both = edges.union(edges.select("v", "u"))
        edges = both.join(ranked(both), "u").filter("v > u").select(F.col("v").alias("u"), F.col("m").alias("v")).filter("u != v").distinct()
        near = edges.groupBy("u").agg(F.min("v").alias("m"))
        edges = cut(edges.join(near, "u").select(F.explode(F.array(F.struct("v", "m"), F.struct(F.col("u").alias("v"), "m"))).alias("e")).select(F.col("e.v").alias("u"), F.col("e.m").alias("v")).filter("u != v").distinct())
        now = edges.agg(F.count("*"), F.sum(F.xxhash64("u", "v").cast("decimal(20,0)"))).first()
        if now == before:
            return edges.select(F.col("u").alias("node"), F.col("v").alias("component"))
        before = now


def placed_rows(docs: DataFrame, k: int = 5, least: tuple[int, int] = LEAST) -> DataFrame:
    """doc_id, n_shingles, set_key, component_id and first per row of ``docs`` (doc_id, text).

    ``first`` rows are those of the component's smallest doc_id (or null) and, of its classes with
    that doc_id, the one with the smallest key: one row, unless the very doc_id and set repeat.
    """
    marks = stored(signatures(docs, k))
    filled = marks.filter("n_shingles > 0").withColumn("d", F.coalesce("doc_id", F.lit(_LAST)))
    classes = stored(filled.groupBy("set_key").agg(F.min("d").alias("d"), F.min("doc_id").alias("least_id"), F.count("*").alias("copies")))
    heads = filled.join(classes.select("set_key", "d"), ["set_key", "d"], "left_semi").dropDuplicates(["d", "set_key"])
    spots = heads.select(F.col("set_key").alias("a"), "n_shingles", F.explode("bands").alias("bucket"))
    full = spots.groupBy("bucket").agg(F.min(F.struct(F.col("a").alias("b"), F.col("n_shingles").alias("n_b"))).alias("p"), F.count("*").alias("n")).filter("n > 1").select("bucket", "p.*")
    members = stored(spots.join(full, "bucket").filter("a != b").select("bucket", "a", F.col("n_shingles").alias("n_a"), "b", "n_b"))

    possible = F.col("n_a") * least[1] >= F.col("n_b") * least[0]
    possible &= F.col("n_b") * least[1] >= F.col("n_a") * least[0]
    pivots = members.filter(possible).groupBy("a", "b").agg(F.first("n_a").alias("n_a"))
    nearest = cut(pivots.groupBy("a").agg(F.min("b").alias("b")))
    found = stored(compared(nearest, docs, classes, k, least))
    parts = components(found.filter("linked"))

    def placed(frame: DataFrame, side: str, tree: DataFrame) -> DataFrame:
        return frame.join(tree.select(F.col("node").alias(side), F.col("component").alias(f"c_{side}")), side, "left").withColumn(f"c_{side}", F.coalesce(f"c_{side}", side))

    apart = placed(placed(pivots.select("a", "b").join(nearest, ["a", "b"], "left_anti"), "a", parts), "b", parts).filter("c_a != c_b")
    more = stored(compared(cut(apart.select("a", "b")), docs, classes, k, least))
    if more.filter("linked").limit(1).count():
        parts = components(found.filter("linked").select("a", "b").union(more.filter("linked").select("a", "b")))

    # Buckets in which members (the pivot apart) still lie in several components.
    here = placed(members, "a", parts)
    split = here.groupBy("bucket").agg(F.min("c_a").alias("low"), F.max("c_a").alias("high")).filter("low < high").select("bucket")
    separate = cut(here.join(split, "bucket").select("a", "c_a").distinct())
    if separate.limit(1).count():
        rest = cut(similar_candidates(separate, docs, classes, k, least))
        last = stored(compared(rest, docs, classes, k, least)).filter("linked")
        if last.limit(1).count():
            parts = components(found.union(more).filter("linked").select("a", "b").union(last.select("a", "b")))

    nodes = parts.select(F.col("node").alias("set_key"), "component").union(parts.select(F.col("component").alias("node"), "component").distinct())
    linked = cut(nodes.join(classes.select("set_key", "d", "least_id"), "set_key"))
    tops = linked.groupBy("component").agg(F.min(F.struct("d", "set_key")).alias("top"), F.min("least_id").alias("component_id"))
    named = linked.join(small(cut(tops)), "component").select("set_key", F.col("top.set_key").alias("top"), "component_id")
    alone = classes.filter("copies > 1").join(small(linked.select("set_key")), "set_key", "left_anti").select("set_key", F.col("set_key").alias("top"), F.col("least_id").alias("component_id"))
    out = marks.select("doc_id", "n_shingles", "set_key").join(named.union(alone).withColumn("named", F.lit(True)), "set_key", "left")
    first = F.col("named").isNull() | ((F.col("set_key") == F.col("top")) & F.col("doc_id").eqNullSafe(F.col("component_id")))
    return out.select("doc_id", "n_shingles", "set_key", F.coalesce("component_id", F.when(F.col("named").isNull(), F.col("doc_id"))).alias("component_id"), first.alias("first"))


def near_duplicates(docs: DataFrame, k: int = 5, least: tuple[int, int] = LEAST) -> DataFrame:
    """doc_id, n_shingles, component_id, kept per row of ``docs`` (doc_id, text)."""
    return placed_rows(docs, k, least).select("doc_id", "n_shingles", "component_id", (F.col("first") & F.col("doc_id").isNotNull()).alias("kept"))


def deduplicated(docs: DataFrame, k: int = 5) -> DataFrame:
    """``docs`` with one row of each group of near duplicates, one of its smallest doc_id."""
    known = F.coalesce(F.col("doc_id").cast("long"), F.lit(_LAST)).alias("_d")
    rows = stored(placed_rows(docs, k).select(known, "set_key", "first"))
    shared = cut(rows.groupBy("_d").count().filter((F.col("count") > 1) | (F.col("_d") == _LAST)).select("_d"))
    gone = rows.filter(~F.col("first")).select("_d").union(shared).distinct()
    # The row goes through as one column, so that no name of its own can clash.
    every = docs.select(F.struct(*(F.col(f"`{n}`") for n in docs.columns)).alias("whole"), "text", known)
    whole = every.join(small(cut(gone)), "_d", "left_anti").select("whole.*")
    if not shared.limit(1).count():
        return whole
    # A doc_id that several rows have, or none, doesn't tell which row to remove: the set's key does.
    own = keyed(every.join(small(shared), "_d", "left_semi"), k)
    firsts = cut(rows.filter(F.col("first") & F.col("set_key").isNotNull()).join(small(shared), "_d", "left_semi").select("set_key", "_d").distinct())
    one = own.join(small(firsts), ["set_key", "_d"], "left_semi").dropDuplicates(["set_key"])
    return whole.unionByName(one.select("whole.*")).unionByName(own.filter("set_key is null").select("whole.*"))


#: The same answer by a shingle join and label propagation along links, for small tables.
SQL = r"""
WITH RECURSIVE split AS (
  SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') AS w FROM documents
), sets AS (
  SELECT doc_id, CASE WHEN len(w) = 0 THEN [] WHEN len(w) = 1 THEN [w[1:1]] ELSE list_distinct(list_transform(generate_series(1, len(w) - 1), lambda i: w[i:i + 1])) END AS s FROM split
), grams AS MATERIALIZED (
  SELECT doc_id, len(s) AS n, unnest(s) AS g FROM sets
), links AS MATERIALIZED (
  SELECT a.doc_id AS a, b.doc_id AS b FROM grams a JOIN grams b USING (g) WHERE a.doc_id <> b.doc_id
  GROUP BY a.doc_id, b.doc_id, a.n, b.n HAVING 100 * count(*) >= 80 * (a.n + b.n - count(*))
), reach(doc_id, other) AS (
  SELECT doc_id, doc_id FROM sets UNION SELECT r.doc_id, l.b FROM reach r JOIN links l ON r.other = l.a
)
SELECT s.doc_id, len(s.s)::BIGINT AS n_shingles, min(r.other) AS component_id, min(r.other) = s.doc_id AS kept
FROM sets s JOIN reach r USING (doc_id) GROUP BY s.doc_id, s.s
"""
