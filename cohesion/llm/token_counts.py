"""Token counts by offset-mapped attribution.

A document is encoded whole, once. The byte lengths of its tokens, summed up and counted in code
points, are the token spans: a token reaches from the character of its first byte to the character of its last, so a
character whose bytes lie in several tokens belongs to the span of each. The sections' bounds are
spans too; both are sorted, so their interval join is one merge. A token that reaches into several sections is a crossing
token, and a stated rule gives it to one of them:

``start``  the section that holds its first character (the default),
``end``    the section that holds its last character,
``most``   the section that holds most of its characters; among equals the earliest.

Sections are the lines of a text, each with the newline that ends it, so they cover the text without
gap or overlap and every token belongs to exactly one section: section counts add up to the
document's count under every rule. ``attributed`` takes any other columns as fields: they are encoded
joined, as one document, with the field bounds as sections.

Defined results: a null or empty text has no token and no section (an empty field has a section of
no tokens); repeated rows are each counted; an empty table gives no rows; ids may be null; a field may be
named twice, or be ``doc_id`` itself, and is read as text; other columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from cohesion.llm.tokens import encoder

RULES = ("start", "end", "most")
SECTIONS = "doc_id long, section long, start_char long, end_char long, tokens long, crossing long"


def owners(starts: np.ndarray, ends: np.ndarray, bounds: np.ndarray, rule: str = "start") -> tuple[np.ndarray, np.ndarray]:
    """Section of each token (spans from ``starts`` to ``ends``) and whether it crosses a bound.

    ``bounds`` are the sections' ends, ascending; the first section starts at 0.
    """
    first = np.searchsorted(bounds, starts, "right")
    last = np.searchsorted(bounds, ends - 1, "right")
    crossing = first != last
    if rule == "start":
        return first, crossing
    if rule == "end":
        return last, crossing
    if rule != "most":
        raise ValueError(f"rule must be one of {RULES}")
    own, left = first.copy(), np.concatenate([[0], bounds[:-1]])
    for t in np.flatnonzero(crossing):
        s = np.arange(first[t], last[t] + 1)
        own[t] = s[np.argmax(np.minimum(bounds[s], ends[t]) - np.maximum(left[s], starts[t]))]
    return own, crossing


def char_spans(raw: np.ndarray, lengths: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Spans in code points of tokens of ``lengths`` bytes each, which together are the UTF-8 bytes ``raw``."""
    char = np.cumsum((raw & 0xC0) != 0x80) - 1
    ends = np.cumsum(lengths)
    return char[ends - lengths], char[ends - 1] + 1


def _attribute(rule: str, vocabulary: str | None, parts: int | None):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encode, lengths = encoder(vocabulary)
        for whole in batches:
            for at in range(0, whole.num_rows, 256):
                batch = whole.slice(at, 256)
                columns: list[list[np.ndarray]] = [[] for _ in range(5)]
                index = []
                fields = [batch.column(1 + c).to_pylist() for c in range(parts or 1)]
                for i, values in enumerate(zip(*fields, strict=True)):
                    text = "".join(v or "" for v in values)
                    raw = np.frombuffer(text.encode(), np.uint8)
                    if parts is None:
                        bounds = np.flatnonzero(raw[(raw & 0xC0) != 0x80] == 10) + 1
                        if len(text) and (not len(bounds) or bounds[-1] != len(text)):
                            bounds = np.append(bounds, len(text))
                    else:
                        bounds = np.cumsum([len(v or "") for v in values])
                    if not len(bounds):
                        continue
                    starts, ends = char_spans(raw, lengths[encode(text)]) if text else (np.empty(0, np.int64),) * 2
                    own, crossing = owners(starts, ends, bounds, rule)
                    index += [i] * len(bounds)
                    for c, v in zip(columns, (np.arange(len(bounds)), np.concatenate([[0], bounds[:-1]]), bounds, np.bincount(own, minlength=len(bounds)), np.bincount(own[crossing], minlength=len(bounds))), strict=True):
                        c.append(v)
                if index:
                    ids = batch.column("doc_id").take(pa.array(index, pa.int64()))
                    yield pa.RecordBatch.from_arrays([ids, *(pa.array(np.concatenate(c), pa.int64()) for c in columns)], names=["doc_id", "section", "start_char", "end_char", "tokens", "crossing"])

    return run


def attributed(docs: DataFrame, rule: str = "start", vocabulary: str | None = None, fields: list[str] | None = None) -> DataFrame:
    """One row per section (line of ``text``, or field): its code points, tokens and crossing tokens."""
    if rule not in RULES:
        raise ValueError(f"rule must be one of {RULES}")
    names = ["text"] if fields is None else fields
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), *(F.col(f"`{n}`").cast("string").alias(f"field_{i}") for i, n in enumerate(names)))
    return rows.mapInArrow(_attribute(rule, vocabulary, None if fields is None else len(fields)), SECTIONS)
