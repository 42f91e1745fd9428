"""Benchmark decontamination: SimHash of item-sized windows, Hamming blocks, exact verification.

Texts and items are reduced to words of digits, a-z (after lower-casing A-Z) and non-ASCII
characters, and to runs of ``k`` words (shingles). A window of a document has as many words as the
item that it is held against; a document shorter than the item is itself the one window. A shingle
weighs its count times 1 + ln(items / items with it). A hit is a window whose exact weighted similarity with
an item, the sum of the lesser over the sum of the greater weights, is ``least`` or more.

1. Every hit shares at least ``least`` of the item's weight, so it holds one of the item's rarest
   shingles, those that are left out last when the item's weight is cut to below ``least``. Only these are posted, and
   only windows around a posted shingle are tried, each against the items posted there: a phrase that many items
   share costs nothing where the items have rarer ones, and no window is held against items it shares nothing with.
2. The window's 64-bit SimHash (signed bits of its shingles by weight) meets the item's in ``BLOCKS`` blocks
   of 16 bits: of two fingerprints within ``RADIUS`` at least one block differs in at most ``SLACK`` bits, so the blocks
   lose no pair within the radius. At a similarity of 0.8 a bit differs with probability 0.15, so that
   more than ``RADIUS`` of 64 differ in about one of 1500 such windows; a test measures the recall.
3. What is within the radius is verified by its exact weighted similarity.

The benchmark is collected in blocks of at most ``ITEMS`` items and about ``ITEM_BYTES`` bytes; a larger one is
searched block by block, so that what each task holds stays bounded. Weights are counted over the
whole benchmark.

Defined results: null or wordless texts and items match nothing; an item of fewer than k words is
one shingle; repeated items each match; repeated rows are each searched; null ids are kept.
"""

from __future__ import annotations

from collections import Counter, defaultdict
from collections.abc import Iterator
from math import log

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from cohesion.llm.words import NOT_ALNUM, column_bytes, grouped, shingles

SHINGLE, LEAST = 5, 0.8
RADIUS, BLOCKS = 19, 4
SLACK = RADIUS // BLOCKS
ITEMS, ITEM_BYTES = 50_000, 1 << 26
#: Windows whose fingerprints are made at once.
_CHUNK = 4096
HITS = "doc_id long, item_id long, start_word long, end_word long, similarity double, hamming int"

_BITS = np.arange(64, dtype=np.uint64)
_ONES = np.array([bin(i).count("1") for i in range(1 << 16)], np.uint8)


def fingerprints(sums: np.ndarray) -> np.ndarray:
    """SimHash values of rows of 64 signed sums."""
    return ((np.round(sums, 9) > 0).astype(np.uint64) << _BITS).sum(axis=1, dtype=np.uint64)


def signed_bits(hashes: np.ndarray) -> np.ndarray:
    return ((hashes[:, None] >> _BITS) & np.uint64(1)).astype(np.float64) * 2 - 1


def within(marks: np.ndarray, mark: np.uint64, radius: int = RADIUS) -> tuple[np.ndarray, np.ndarray]:
    """Places of the ``marks`` within the radius of ``mark``, and their distances.

    Only fingerprints that agree with it in one block up to the slack are summed up.
    """
    away = _ONES[(marks ^ mark)[:, None].view(np.uint16).reshape(-1, BLOCKS)]
    met = np.flatnonzero((away <= radius // BLOCKS).any(axis=1))
    total = away[met].sum(axis=1, dtype=np.int64)
    return met[total <= radius], total[total <= radius]


class Block:
    """A bounded set of items, and what finds them; items of equal words are one."""

    def __init__(self, ids: list, words: list[np.ndarray], weights: dict[int, float], k: int = SHINGLE, least: float = LEAST):
        self.k, self.least, self.ids, self.weights = k, least, ids, weights
        same: dict[bytes, list] = defaultdict(list)
        for i, w in zip(ids, words, strict=True):
            if len(w):
                same[w.tobytes()].append(i)
        self.names = list(same.values())
        self.lengths = [len(w) // 8 for w in same]
        known = np.array(sorted(g for g in weights if g >= 0), np.uint64)
        self.known, self.known_weights, self.rare = known, np.array([weights[int(g)] for g in known]), weights[-1]
        self.sets, self.totals, self.marks = [], [], np.zeros(len(same), np.uint64)
        posted: dict[int, dict[int, list[int]]] = defaultdict(lambda: defaultdict(list))
        for i, raw in enumerate(same):
            grams, counts = np.unique(shingles(np.frombuffer(raw, np.uint64), k), return_counts=True)
            weight = self.weigh(grams)
            self.sets.append((grams, counts, weight))
            self.totals.append(float((counts * weight).sum()))
            self.marks[i] = fingerprints((signed_bits(grams) * (counts * weight)[:, None]).sum(axis=0)[None, :])[0]
            order = np.lexsort((grams, -weight))  # the rarest first
            left = self.totals[i] - np.cumsum((counts * weight)[order])
            most = int(np.argmax(left < least * self.totals[i] - 1e-9)) + 1
            for g in grams[order[:most]].tolist():
                posted[min(k, self.lengths[i])][g].append(i)
        self.posted = {}
        for n, lists in posted.items():
            tokens = np.array(sorted(lists), np.uint64)
            sizes = [len(lists[int(g)]) for g in tokens]
            self.posted[n] = (tokens, np.concatenate([[0], np.cumsum(sizes)]), np.array([i for g in tokens for i in lists[int(g)]], np.int64))

    def weigh(self, grams: np.ndarray) -> np.ndarray:
        """Weights of shingles; one that no item has weighs as one that a single item has."""
        if not len(self.known):
            return np.full(len(grams), self.rare)
        at = np.minimum(np.searchsorted(self.known, grams), len(self.known) - 1)
        return np.where(self.known[at] == grams, self.known_weights[at], self.rare)

    def similarity(self, grams: np.ndarray, item: int) -> float:
        mine, n = np.unique(grams, return_counts=True)
        theirs, m, weight = self.sets[item]
        at = np.minimum(np.searchsorted(theirs, mine), len(theirs) - 1)
        both = theirs[at] == mine
        lesser = float((np.minimum(n[both], m[at[both]]) * weight[at[both]]).sum())
        return lesser / (float((n * self.weigh(mine)).sum()) + self.totals[item] - lesser)

    def hits(self, words: np.ndarray) -> list[tuple[object, int, int, float, int]]:
        """Best window per item: (item id, start, end, similarity, hamming), in the items' order."""
        best: dict[int, tuple] = {}
        for k, (tokens, offsets, items) in self.posted.items():
            if len(words) < k:
                continue
            grams = shingles(words, k)
            at = np.minimum(np.searchsorted(tokens, grams), len(tokens) - 1)
            anchors = np.flatnonzero(tokens[at] == grams)
            if len(anchors):
                near: dict[int, list[int]] = defaultdict(list)
                for p in anchors.tolist():
                    for i in items[offsets[at[p]] : offsets[at[p] + 1]].tolist():
                        near[i].append(p)
                for i, places in near.items():
                    found = self._best(grams, len(words), k, np.array(places), i)
                    if found:
                        best[i] = found
        return [(name, *best[i]) for i in sorted(best) for name in self.names[i]]

    def _best(self, grams, n_words, k, places, item) -> tuple | None:
        """The most similar window around ``places``, the first of equals."""
        length = min(self.lengths[item], n_words)
        size, out = length - k + 1, None  # shingles per window
        low, high = np.maximum(places - size + 1, 0), np.minimum(places, n_words - length)
        for a, b in _merged(low, high):
            for start in range(a, b + 1, _CHUNK):
                stop = min(b, start + _CHUNK - 1)
                region = grams[start : stop + size]
                sums = np.zeros((len(region) + 1, 64))
                np.cumsum(signed_bits(region) * self.weigh(region)[:, None], axis=0, out=sums[1:])
                met, away = within(fingerprints(sums[size:] - sums[:-size]), self.marks[item])
                for w, d in zip(met.tolist(), away.tolist(), strict=True):
                    score = self.similarity(region[w : w + size], item)
                    if score >= self.least and (out is None or score > out[2]):
                        out = (start + w, start + w + length, score, d)
        return out


def _merged(low: np.ndarray, high: np.ndarray) -> Iterator[tuple[int, int]]:
    """The union of ranges of ascending bounds, both inclusive; empty ranges are left out."""
    held = None
    for a, b in zip(low.tolist(), high.tolist(), strict=True):
        if a > b:
            continue
        if held and a <= held[1] + 1:
            held = (held[0], max(held[1], b))
        else:
            if held:
                yield held
            held = (a, b)
    if held:
        yield held


def blocks(benchmark: DataFrame, k: int = SHINGLE, least: float = LEAST, most: int = ITEMS) -> Iterator[Block]:
    """The benchmark in bounded blocks; the weights of a block's shingles cover all items."""
    items = benchmark.select(F.col("item_id").cast("long").alias("item_id"), "text")
    n, size = items.agg(F.count("*"), F.coalesce(F.sum(F.octet_length("text")), F.lit(0))).first()
    parts = max(1, -(-n // most), -(-size // ITEM_BYTES))
    grams = items.mapInArrow(_item_grams(k), "gram long").groupBy("gram").count() if parts > 1 else None
    for part in range(parts):
        chosen = items if parts == 1 else items.filter(F.pmod(F.xxhash64("item_id", "text"), F.lit(parts)) == part)
        rows = sorted(chosen.collect(), key=lambda r: (r.item_id is None, r.item_id or 0, r.text or ""))
        words = [next(grouped([(r.text or "").encode().lower()], NOT_ALNUM))[0] for r in rows]
        if grams is None:
            counted = Counter(g for w in words for g in set(shingles(w, k).tolist()))
        else:
            own = chosen.mapInArrow(_item_grams(k), "gram long").distinct()
            counted = {r.gram % (1 << 64): r["count"] for r in grams.join(own, "gram", "left_semi").collect()}
        weights = {g: 1 + log(max(n, 1) / c) for g, c in counted.items()}
        weights[-1] = 1 + log(max(n, 1))
        yield Block([r.item_id for r in rows], words, weights, k, least)


def _item_grams(k: int):
    def run(batches):
        for batch in batches:
            for group in grouped((t.lower() for t in column_bytes(batch)), NOT_ALNUM):
                grams = np.concatenate([np.unique(shingles(w, k)) for w in group])
                yield pa.RecordBatch.from_arrays([pa.array(grams.view(np.int64))], names=["gram"])

    return run


def _groups(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple[pa.RecordBatch, list[np.ndarray]]]:
    for batch in batches:
        at = 0
        for group in grouped((t.lower() for t in column_bytes(batch)), NOT_ALNUM):
            yield batch.slice(at, len(group)), group
            at += len(group)


def leaks(docs: DataFrame, benchmark: DataFrame, k: int = SHINGLE, least: float = LEAST) -> DataFrame:
    """One row per document and item that it holds: the best window, in words from 0."""
    rows, out = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text"), None
    kinds = [pa.int64(), pa.int64(), pa.int64(), pa.int64(), pa.float64(), pa.int32()]
    for block in blocks(benchmark, k, least):
        shared = docs.sparkSession.sparkContext.broadcast(block)

        def run(batches, shared=shared):
            for batch, group in _groups(batches):
                found = [(d, *hit) for d, words in zip(batch.column("doc_id").to_pylist(), group, strict=True) for hit in shared.value.hits(words)]
                if found:
                    yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*found, strict=True), kinds, strict=True)], names=["doc_id", "item_id", "start_word", "end_word", "similarity", "hamming"])

        part = rows.mapInArrow(run, HITS)
        out = part if out is None else out.unionByName(part)
    return out


def decontaminated(docs: DataFrame, benchmark: DataFrame, k: int = SHINGLE, least: float = LEAST) -> DataFrame:
    """``docs`` without the rows that hold a benchmark item; one pass per block, no shuffle."""
    for block in blocks(benchmark, k, least):
        shared = docs.sparkSession.sparkContext.broadcast(block)

        def run(batches, shared=shared):
            for batch, group in _groups(batches):
                yield batch.filter(pa.array([not shared.value.hits(words) for words in group], pa.bool_()))

        docs = docs.mapInArrow(run, docs.schema)
    return docs
