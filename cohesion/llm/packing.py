"""Packing along a space-filling curve.

Each document's token ids are hashed to signed directions, summed and scaled to the unit sphere of
``DIMENSIONS`` coordinates, so that no length saturates them; the Hilbert index of that point orders documents so that neighbours on the curve have
like content. One range shuffle by this key (with a hash of the doc_id behind it, so that a group
of copies of any size spreads over ranges) brings neighbours together; each range is then sorted
and cut into sequences of ``capacity`` ids. What is left at a range's end is cut into sequences
whose lengths are powers of two, so no sequence needs padding.

The bounds of the ranges come from a sample of the keys (``SAMPLE`` documents expected). They steer
the balance of the tasks only: any bounds give a whole and correct packing.

Defined results: a null text is empty; an empty text is the end id alone; rows that repeat a doc_id
are packed each; a null doc_id is kept as null; other columns are ignored; an empty table gives no
pieces.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from cohesion.llm.tokens import encoder
from cohesion.llm.words import mix

CAPACITY = 1024
END = 0
DIMENSIONS, BITS = 4, 10
SAMPLE = 20_000
#: Ranges per shuffle partition: many small ones even out the hashing of ranges to partitions.
FINENESS = 16

ENCODED = "key long, doc_id long, check long, n_tokens long, ids binary"
PIECES = "doc_id long, start long, length long, ids binary, doc_tokens long, sequence_id long, offset long"


def hilbert_index(points: np.ndarray, bits: int = BITS) -> np.ndarray:
    """Position on the Hilbert curve of rows of integer coordinates below ``2**bits``."""
    x = points.T.astype(np.int64).copy()
    dims = len(x)
    level = 1 << (bits - 1)
    while level > 1:  # undo the rotations of each level, largest first
        low = level - 1
        for d in range(dims):
            high = (x[d] & level) != 0
            swap = np.where(high, 0, (x[0] ^ x[d]) & low)
            x[0] = np.where(high, x[0] ^ low, x[0] ^ swap)
            x[d] ^= swap
        level >>= 1
    for d in range(1, dims):  # Gray code over the dimensions
        x[d] ^= x[d - 1]
    flip = np.zeros_like(x[0])
    level = 1 << (bits - 1)
    while level > 1:
        flip = np.where((x[-1] & level) != 0, flip ^ (level - 1), flip)
        level >>= 1
    x ^= flip
    index = np.zeros_like(x[0])
    for bit in range(bits - 1, -1, -1):
        for d in range(dims):
            index = (index << 1) | ((x[d] >> bit) & 1)
    return index


def directions(vocabulary: int) -> np.ndarray:
    """A signed direction per token id, from its hash."""
    h = mix(np.arange(1, vocabulary + 1, dtype=np.uint64))
    return np.stack([((h >> np.uint64(7 * d)) & np.uint64(127)).astype(np.float32) - 63.5 for d in range(DIMENSIONS)], axis=1) / 37


def unit_points(ids: list[np.ndarray], table: np.ndarray) -> np.ndarray:
    """Each document's summed directions, by their own norm; a zero sum stays zero."""
    sums = np.array([table[x].sum(axis=0, dtype=np.float64) for x in ids]).reshape(-1, DIMENSIONS)
    norms = np.linalg.norm(sums, axis=1, keepdims=True)
    return sums / np.where(norms > 0, norms, 1)


def curve_keys(ids: list[np.ndarray], doc_ids: np.ndarray, table: np.ndarray) -> np.ndarray:
    """Hilbert index of each document's projected vector, then 16 bits of its doc_id's hash."""
    points = unit_points(ids, table)
    cells = np.clip((points / 2 + 0.5) * (1 << BITS), 0, (1 << BITS) - 1).astype(np.int64)
    return (hilbert_index(cells) << 16) | (mix(doc_ids.view(np.uint64)) >> np.uint64(48)).astype(np.int64)


def _encode(bounds: list[int] | None, vocabulary: str | None, narrow: str):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encode, lengths = encoder(vocabulary)
        table = directions(len(lengths))
        if len(lengths) > 1 << (8 * int(narrow[-1])):
            raise ValueError("this vocabulary needs wide=True")
        for whole in batches:
            for at in range(0, whole.num_rows, 512):
                batch = whole.slice(at, 512)
                ids = [np.array([*encode(text or ""), END], narrow) for text in batch.column("text").to_pylist()]
                doc_ids = np.asarray(batch.column("doc_id").fill_null(-1), np.int64)
                keys = curve_keys(ids, doc_ids, table)
                columns = [pa.array(keys), batch.column("doc_id")]
                names = ["key", "doc_id"]
                if bounds is not None:
                    raw = [x.tobytes() for x in ids]
                    columns = [pa.array(np.searchsorted(bounds, keys, "right").astype(np.int32)), *columns, pa.array([zlib.crc32(x) for x in raw], pa.int64()), pa.array([len(x) for x in ids], pa.int64()), pa.array(raw, pa.binary())]
                    names = ["range", *names, "check", "n_tokens", "ids"]
                yield pa.RecordBatch.from_arrays(columns, names=names)

    return run


class _Packer:
    """Cuts a stream of documents into sequences; holds at most one open sequence."""

    def __init__(self, capacity: int, first: int):
        self.capacity, self.next, self.open, self.used = capacity, first, [], 0

    def add(self, doc_id, ids: np.ndarray) -> Iterator[tuple]:
        at, total = 0, len(ids)
        while at < total:
            take = min(self.capacity - self.used, total - at)
            self.open.append((doc_id, at, ids[at : at + take], total))
            self.used += take
            at += take
            if self.used == self.capacity:
                yield from self._close(self.open)
                self.open, self.used = [], 0

    def _close(self, parts: list[tuple]) -> Iterator[tuple]:
        offset = 0
        for doc_id, start, ids, total in parts:
            yield doc_id, start, len(ids), ids.tobytes(), total, self.next, offset
            offset += len(ids)
        self.next += 1

    def rest(self) -> Iterator[tuple]:
        """The open sequence as sequences of powers of two, the largest first."""
        waiting = self.open[::-1]
        while self.used:
            room = 1 << (self.used.bit_length() - 1)
            self.used -= room
            parts = []
            while room:
                doc_id, start, ids, total = waiting.pop()
                if len(ids) > room:
                    waiting.append((doc_id, start + room, ids[room:], total))
                    ids = ids[:room]
                parts.append((doc_id, start, ids, total))
                room -= len(ids)
            yield from self._close(parts)
        self.open = []


def _pack(capacity: int, narrow: str):
    kinds = [pa.int64(), pa.int64(), pa.int64(), pa.binary(), pa.int64(), pa.int64(), pa.int64()]
    names = ["doc_id", "start", "length", "ids", "doc_tokens", "sequence_id", "offset"]

    def batch(rows: list[tuple]) -> pa.RecordBatch:
        return pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*rows, strict=True), kinds, strict=True)], names=names)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        packer, rows = _Packer(capacity, TaskContext.get().partitionId() << 40), []
        for part in batches:
            for doc_id, ids in zip(part.column("doc_id").to_pylist(), part.column("ids").to_pylist(), strict=True):
                rows.extend(packer.add(doc_id, np.frombuffer(ids, narrow).astype("<u4")))
                if len(rows) >= 2000:
                    yield batch(rows)
                    rows = []
        rows.extend(packer.rest())
        if rows:
            yield batch(rows)

    return run


def packed(docs: DataFrame, capacity: int = CAPACITY, vocabulary: str | None = None, wide: bool = False) -> DataFrame:
    """Pieces of sequences of at most ``capacity`` ids (``ids``: little-endian 32-bit), all documents.

    ``wide`` moves ids in 32 bits, for vocabularies beyond 65,536 ids; else in 16.
    """
    spark, narrow = docs.sparkSession, "<u4" if wide else "<u2"
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text")
    n = rows.count()
    share = min(1.0, SAMPLE / max(n, 1))
    wanted = max(1, int(spark.conf.get("spark.sql.shuffle.partitions"))) * FINENESS
    sample = rows.sample(share, seed=11) if share < 1 else rows
    cuts = sample.mapInArrow(_encode(None, vocabulary, narrow), "key long, doc_id long").agg(F.percentile_approx("key", [i / wanted for i in range(1, wanted)], 10 * wanted)).first()[0] if n and wanted > 1 else []
    encoded = rows.mapInArrow(_encode(list(cuts or []), vocabulary, narrow), f"range int, {ENCODED}")
    near = encoded.repartition("range").sortWithinPartitions("range", "key", "doc_id", "check")
    return near.select("doc_id", "ids").mapInArrow(_pack(capacity, narrow), PIECES)
