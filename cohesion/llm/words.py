"""Byte-level word scanning and hashing shared by the operators that work on word shingles.

A buffer of UTF-8 bytes is cut into words by a table of separator bytes, and each word gets a
64-bit hash from one running polynomial, so a batch of documents costs a handful of NumPy passes.
Buffers are handled in slices that end at separators: memory stays bounded for very long texts.
"""

from __future__ import annotations

from collections.abc import Iterable, Iterator

import numpy as np
import pyarrow as pa

SLICE = 1 << 18
_random = np.random.default_rng(20240229)
_BYTE = _random.integers(1, 1 << 63, 256, dtype=np.uint64) | np.uint64(1)
_STEP = np.uint64(0x9E3779B97F4A7C15 | 1)
_BACK = np.uint64(pow(int(_STEP), -1, 1 << 64))
_powers: dict[str, np.ndarray] = {}

#: Separators of the two word definitions: ASCII white space, and every ASCII byte but 0-9 and a-z
#: (texts are lower-cased before the second is used).
SPACE = np.zeros(256, bool)
SPACE[[9, 10, 11, 12, 13, 32]] = True
NOT_ALNUM = np.zeros(256, bool)
NOT_ALNUM[:128] = True
NOT_ALNUM[[*range(48, 58), *range(97, 123)]] = False


def _power(base: np.uint64, n: int) -> np.ndarray:
    have = _powers.get(str(base))
    if have is None or len(have) < n:
        steps = np.full(max(n, SLICE + 1), base, np.uint64)
        steps[0] = 1
        have = _powers[str(base)] = np.cumprod(steps, dtype=np.uint64)
    return have[:n]


def mix(h: np.ndarray) -> np.ndarray:
    """A bijective finaliser of 64-bit values."""
    h = (h ^ (h >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    h = (h ^ (h >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return h ^ (h >> np.uint64(31))


def _slice(data: np.ndarray, separator: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    word = np.empty(len(data) + 2, np.int8)
    word[0] = word[-1] = 0
    word[1:-1] = ~separator[data]
    edge = np.diff(word)
    start, end = np.flatnonzero(edge == 1), np.flatnonzero(edge == -1)
    total = np.zeros(len(data) + 1, np.uint64)
    np.cumsum(_BYTE[data] * _power(_STEP, len(data)), out=total[1:])
    return mix((total[end] - total[start]) * _power(_BACK, len(data))[start] if len(start) else total[:0]), start, end


def scan(buffer: bytes, separator: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Hash, start and end (bytes, end exclusive) of every word of ``buffer``, in order."""
    data = np.frombuffer(buffer, np.uint8)
    parts, at = [], 0
    while at < len(data):
        to = min(len(data), at + SLICE)
        if to < len(data):
            gaps = np.flatnonzero(separator[data[at:to]])
            if len(gaps):
                to = at + int(gaps[-1]) + 1
            else:  # one word longer than a slice
                while to < len(data) and not separator[data[to]]:
                    to += 1
        h, start, end = _slice(data[at:to], separator)
        parts.append((h, start + at, end + at))
        at = to
    if not parts:
        return np.empty(0, np.uint64), np.empty(0, np.int64), np.empty(0, np.int64)
    return tuple(np.concatenate(x) for x in zip(*parts, strict=True))


def shingles(words: np.ndarray, k: int) -> np.ndarray:
    """Hashes of all runs of ``k`` words, in order; of the whole sequence if it is shorter."""
    n = len(words)
    if not n:
        return words
    k = min(k, n)
    out = np.zeros(n - k + 1, np.uint64)
    for j in range(k):
        out = mix(out * _STEP + words[j : n - k + 1 + j])
    return out


def grouped(texts: Iterable[bytes], separator: np.ndarray, most: int = SLICE) -> Iterator[list[np.ndarray]]:
    """Word hashes of each text, for groups of texts of about ``most`` bytes."""
    held, size = [], 0
    for text in texts:
        held.append(text)
        size += len(text) + 1
        if size >= most:
            yield _split(held, separator)
            held, size = [], 0
    if held:
        yield _split(held, separator)


def _split(texts: list[bytes], separator: np.ndarray) -> list[np.ndarray]:
    hashes, start, _ = scan(b"\n".join(texts), separator)
    bounds = np.cumsum([0, *(len(t) + 1 for t in texts)])
    return np.split(hashes, np.searchsorted(start, bounds[1:-1]))


def column_bytes(batch: pa.RecordBatch, name: str = "text") -> list[bytes]:
    """UTF-8 bytes of a string column; null is empty."""
    return [x or b"" for x in batch.column(name).cast(pa.binary()).to_pylist()]
