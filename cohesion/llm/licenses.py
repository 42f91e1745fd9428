"""License scan by diagonal voting.

Templates and documents are reduced to words of digits, a-z (after lower-casing A-Z) and non-ASCII
characters. Every run of ``k`` words of a document (2 words for the short phrases, ``k`` for the
notices) is hashed and joined to the positions at which a template has it. A match at document word
p and template word q votes for the diagonal p - q; votes are counted by document, template and
diagonal, neighbouring diagonals of a notice (words added or left out) are merged, and the words
under a merged diagonal are verified: a phrase must stand there whole; of a notice, the share of
its runs that are present must reach ``LEAST_SHARE``.

The templates are a fixed list, so the table of their runs is broadcast; runs that no template has
are dropped where they are hashed (the join's semi-join, pushed below it), so only votes move.

Defined results: null, empty and wordless texts have no words and no labels; repeated rows are each
scanned (rows are told apart by a row mark, not by doc_id); extra columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from cohesion.llm.words import NOT_ALNUM, column_bytes, grouped, scan, shingles
from cohesion.plans.lineage import stored

RUN = 4
LEAST_SHARE = 0.7
#: Diagonals of one notice at most so far apart are one place.
NEIGHBOUR = 8

#: Base phrases and their labels.
PHRASES = {"mit license": "mit", "apache license": "apache", "general public license": "gpl"}

#: Notices of public licences (label, text), as their owners publish them.
NOTICES = [
    ("mit", "Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files (the \"Software\"), to deal in the Software without restriction, including without limitation the rights to use, copy, modify, merge, publish, distribute, sublicense, and/or sell copies of the Software"),
    ("apache", "Licensed under the Apache License, Version 2.0 (the \"License\"); you may not use this file except in compliance with the License. You may obtain a copy of the License at"),
    ("gpl", "This program is free software: you can redistribute it and/or modify it under the terms of the GNU General Public License as published by the Free Software Foundation"),
    ("bsd", "Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met"),
    ("isc", "Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby granted, provided that the above copyright notice and this permission notice appear in all copies"),
    ("mpl", "This Source Code Form is subject to the terms of the Mozilla Public License, v. 2.0"),
    ("unlicense", "This is free and unencumbered software released into the public domain"),
    ("cc-by-nc", "Licensed under CC BY-NC 4.0"),
    ("cc-by-sa", "Licensed under CC BY-SA 4.0"),
    ("cc-by", "Licensed under CC BY 4.0"),
]


def template_words(text: str) -> np.ndarray:
    return scan(text.lower().encode(), NOT_ALNUM)[0]


def templates() -> list[tuple[int, str, bool, int, np.ndarray]]:
    """(id, label, is phrase, run length, word hashes) of every template."""
    out = [(label, True, 2, template_words(text)) for text, label in PHRASES.items()]
    out += [(label, False, RUN, template_words(text)) for label, text in NOTICES]
    return [(i, *t) for i, t in enumerate(out)]


def template_runs(spark: SparkSession) -> DataFrame:
    """k, run, template, label, phrase, place, runs: the positions of every template's runs."""
    rows = [(k, int(g), i, label, phrase, at, len(w) - k + 1) for i, label, phrase, k, w in templates() for at, g in enumerate(shingles(w, k).view(np.int64))]
    return spark.createDataFrame(rows, "k int, run long, template int, label string, phrase boolean, place long, runs long")


def _runs(known: dict[int, np.ndarray]):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            at = 0
            for group in grouped((t.lower() for t in column_bytes(batch)), NOT_ALNUM):
                sizes = np.array([len(w) for w in group])
                words = np.concatenate(group)
                owner = np.repeat(np.arange(len(group)), sizes)
                first = np.cumsum(sizes) - sizes
                votes: list[list] = [[] for _ in group]
                for k, table in known.items():
                    if len(words) < k:
                        continue
                    runs = shingles(words, k)
                    near = np.minimum(np.searchsorted(table, runs), len(table) - 1)
                    hit = np.flatnonzero((table[near] == runs) & (owner[: len(runs)] == owner[k - 1 :]))
                    for p in hit:
                        d = owner[p]
                        votes[d].append({"k": k, "run": int(runs[p].view(np.int64)), "at": int(p - first[d])})
                kind = pa.list_(pa.struct([("k", pa.int32()), ("run", pa.int64()), ("at", pa.int64())]))
                yield pa.RecordBatch.from_arrays([batch.column("doc_id").slice(at, len(group)), pa.array(sizes, pa.int64()), pa.array(votes, kind)], names=["doc_id", "n_words", "votes"])
                at += len(group)

    return run


def places(rows: DataFrame) -> DataFrame:
    """Verified places (row, template, label, phrase, first_word, share) of rows (row, votes)."""
    table = F.broadcast(template_runs(rows.sparkSession))
    votes = rows.select("row", F.explode("votes").alias("v")).select("row", "v.*").join(table, ["k", "run"])
    by_diagonal = votes.groupBy("row", "template", "label", "phrase", "runs", (F.col("at") - F.col("place")).alias("diagonal")).agg(F.countDistinct("place").alias("n"))
    # A phrase is verified by its own diagonal: all its runs lie there.
    phrases = by_diagonal.filter("phrase and n = runs").select("row", "template", "label", "phrase", F.col("diagonal").alias("first_word"), F.lit(1.0).alias("share"))
    order = Window.partitionBy("row", "template").orderBy("diagonal")
    merged = (
        by_diagonal.filter("not phrase")
        .withColumn("apart", (F.col("diagonal") - F.lag("diagonal").over(order) > NEIGHBOUR).cast("int"))
        .withColumn("band", F.sum(F.coalesce("apart", F.lit(0))).over(order))
        .select("row", "template", "diagonal", "band")
    )
    seen = votes.filter("not phrase").withColumn("diagonal", F.col("at") - F.col("place")).join(merged, ["row", "template", "diagonal"])
    notices = (
        seen.groupBy("row", "template", "label", "phrase", "band")
        .agg(F.greatest(F.min("at"), F.lit(0)).alias("first_word"), (F.countDistinct("place") / F.first("runs")).alias("share"))
        .filter(F.col("share") >= LEAST_SHARE)
        .select("row", "template", "label", "phrase", "first_word", "share")
    )
    return phrases.unionByName(notices)


def scanned(docs: DataFrame) -> DataFrame:
    """doc_id, n_words, n_base, first_word, last_word, base_labels, labels, score per row."""
    known: dict[int, list[np.ndarray]] = {}
    for _, _, _, k, w in templates():
        known.setdefault(k, []).append(shingles(w, k))
    tables = {k: np.unique(np.concatenate(v)) for k, v in known.items()}
    rows = stored(docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").mapInArrow(_runs(tables), "doc_id long, n_words long, votes array<struct<k int, run long, at long>>").withColumn("row", F.monotonically_increasing_id()))
    voted = rows.filter(F.size("votes") > 0).select("row", "votes")
    base = F.col("phrase")
    found = places(voted).groupBy("row").agg(
        F.count(F.when(base, 1)).alias("n_base"),
        F.min(F.when(base, F.col("first_word"))).alias("first_word"),
        F.max(F.when(base, F.col("first_word"))).alias("last_word"),
        F.array_join(F.sort_array(F.collect_set(F.when(base, F.col("label")))), ",").alias("base_labels"),
        F.array_join(F.sort_array(F.collect_set("label")), ",").alias("labels"),
        F.max("share").alias("score"),
    )
    out = rows.select("row", "doc_id", "n_words").join(found, "row", "left")
    return out.select("doc_id", "n_words", F.coalesce("n_base", F.lit(0)).cast("long").alias("n_base"), "first_word", "last_word", F.coalesce("base_labels", F.lit("")).alias("base_labels"), F.coalesce("labels", F.lit("")).alias("labels"), F.coalesce("score", F.lit(0.0)).alias("score"))
