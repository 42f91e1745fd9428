"""Quality classifier: hashed word n-grams, logistic regression, follow-the-regularised-leader.

Features are the hashed words and pairs of neighbouring words of a text (as written: case and
punctuation tell junk apart), their shapes, and a few hashed bins of ratios. A text's vector has
the value 1 / sqrt(number of distinct features) at each, so a score is one sparse dot product and
long texts don't outweigh short ones.

Training is sequential by nature: per-coordinate FTRL-proximal with L1 and L2, over at most
``TRAIN_ROWS`` labelled rows (the documented bound) in the order of a hash of the doc_id, for
``EPOCHS`` passes in one task. The weights, ``2**BITS`` at most, are the only thing collected. The
scores cover every row.

Defined results: null and empty texts have the bias as their only feature and get a score too; rows
with a null label or doc_id are not learnt from; of labels or texts that clash on a doc_id the least is learnt, once; with no
label to learn from, every score is 0.5. Label, language, source and doc_id are no inputs.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from cohesion.llm.words import SPACE, column_bytes, mix, scan
from cohesion.plans.lineage import stored

BITS = 18
TRAIN_ROWS = 12_000
EPOCHS = 2
ALPHA, BETA, L1, L2 = 0.5, 1.0, 0.02, 0.1

_MASK = np.uint64((1 << BITS) - 1)
_PAIR = np.uint64(0x9E3779B97F4A7C15)
_SHAPE = np.zeros(256, np.uint8)  # lower, upper, digit, other ASCII, non-ASCII
_SHAPE[:128] = 3
_SHAPE[48:58], _SHAPE[65:91], _SHAPE[97:123], _SHAPE[128:] = 2, 1, 0, 4


def features(texts: list[bytes]) -> list[np.ndarray]:
    """Sorted distinct feature indices of each text; index 0 is the bias."""
    buffer = b"\n".join(texts)
    hashes, start, end = scan(buffer, SPACE)
    bounds = np.cumsum([0, *(len(t) + 1 for t in texts)])
    cut = np.searchsorted(start, bounds)
    data = _SHAPE[np.frombuffer(buffer, np.uint8)] if len(start) else np.empty(0, np.uint8)
    first, final = (data[start], data[end - 1]) if len(start) else (data, data)
    shape = (first.astype(np.uint64) * np.uint64(8) + final) * np.uint64(32) + np.minimum(end - start, 31).astype(np.uint64)
    out = []
    for a, b in zip(cut[:-1], cut[1:], strict=True):
        words = hashes[a:b]
        if not len(words):
            out.append(np.zeros(1, np.int64))
            continue
        pairs = mix(words[:-1] * _PAIR + words[1:])
        n = len(words)
        ratios = [
            int(10 * len(np.unique(words)) / n),
            int(20 * np.count_nonzero(words[1:] == words[:-1]) / n),
            int(20 * np.count_nonzero(final[a:b] == 3) / n),
            int(20 * np.count_nonzero(first[a:b] == 1) / n),
            int(np.log2(n)),
            int(2 * (end[a:b] - start[a:b]).mean()),
        ]
        own = mix(np.array([(i << 8) | min(r, 255) for i, r in enumerate(ratios, 1)], np.uint64) * _PAIR)
        h = np.concatenate([words, pairs, mix(np.unique(shape[a:b]) + np.uint64(1 << 40)), own])
        out.append(np.unique(np.append((h & _MASK), np.uint64(0)).astype(np.int64)))
    return out


class Leader:
    """FTRL-proximal state of a binary logistic regression over ``2**BITS`` coordinates."""

    def __init__(self):
        self.z, self.n = np.zeros(1 << BITS), np.zeros(1 << BITS)

    def weights(self, at=slice(None)) -> np.ndarray:
        z, n = self.z[at], self.n[at]
        return np.where(np.abs(z) <= L1, 0, (np.sign(z) * L1 - z) / ((BETA + np.sqrt(n)) / ALPHA + L2))

    def learn(self, at: np.ndarray, label: int) -> None:
        x = 1 / np.sqrt(len(at))
        w = self.weights(at)
        gradient = (sigmoid(x * w.sum()) - label) * x
        step = (np.sqrt(self.n[at] + gradient**2) - np.sqrt(self.n[at])) / ALPHA
        self.z[at] += gradient - step * w
        self.n[at] += gradient**2


def sigmoid(x):
    return 1 / (1 + np.exp(-np.clip(x, -30, 30)))


def _train(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    rows: list[tuple[int, np.ndarray]] = []
    for batch in batches:
        labels, texts = batch.column("label").to_pylist(), column_bytes(batch)
        for at in range(0, len(texts), 256):
            rows.extend(zip(labels[at : at + 256], features(texts[at : at + 256]), strict=True))
    if rows:
        leader = Leader()
        for _ in range(EPOCHS):
            for label, at in rows:
                leader.learn(at, label)
        w = leader.weights()
        at = np.flatnonzero(w)
        yield pa.RecordBatch.from_arrays([pa.array(at), pa.array(w[at])], names=["at", "weight"])


def trained(docs: DataFrame, labels: DataFrame, most: int = TRAIN_ROWS) -> np.ndarray:
    """Weights learnt from the labelled ``docs``: rows (doc_id, text) and (doc_id, label)."""
    known = labels.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("label").cast("int").alias("label")).filter("doc_id is not null and label in (0, 1)").groupBy("doc_id").agg(F.min("label").alias("label"))
    order = F.xxhash64("doc_id")
    chosen = known.orderBy(order, "doc_id").limit(most)
    texts = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text")
    rows = stored(texts.join(F.broadcast(stored(chosen)), "doc_id").groupBy("doc_id", "label").agg(F.min("text").alias("text")))
    learnt = rows.repartition(1).sortWithinPartitions(order, "doc_id").select("label", "text").mapInArrow(_train, "at long, weight double").toPandas()
    out = np.zeros(1 << BITS)
    out[learnt["at"].to_numpy(np.int64)] = learnt["weight"].to_numpy(float)
    return out


def scored(docs: DataFrame, weights: np.ndarray) -> DataFrame:
    """doc_id and score (0 to 1) of every row."""
    shared = docs.sparkSession.sparkContext.broadcast(weights.astype(np.float64))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        w = shared.value
        for batch in batches:
            texts, at, ids = column_bytes(batch), 0, batch.column("doc_id")
            while at < len(texts):
                to, size = at, 0
                while to < len(texts) and size < 1 << 20:
                    size += len(texts[to])
                    to += 1
                scores = [float(sigmoid(w[f].sum() / np.sqrt(len(f)))) for f in features(texts[at:to])]
                yield pa.RecordBatch.from_arrays([ids.slice(at, to - at), pa.array(scores, pa.float64())], names=["doc_id", "score"])
                at = to

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").mapInArrow(run, "doc_id long, score double")


def held_out(doc_id) -> F.Column:
    """Whether labels of this document are kept from training."""
    return F.coalesce(F.crc32(doc_id.cast("string").cast("binary")) % 3 == 1, F.lit(False))


def quality(docs: DataFrame, labels: DataFrame) -> DataFrame:
    """doc_id, held_out, score, predicted of every row; learnt from the rows not held out."""
    known = labels.select("doc_id", F.col("quality").alias("label")).filter(~held_out(F.col("doc_id")))
    out = scored(docs, trained(docs, known))
    return out.select("doc_id", held_out(F.col("doc_id")).alias("held_out"), "score", (F.col("score") >= 0.5).cast("int").alias("predicted"))
