"""Quality rules: a table of thresholds compiled into one projection of Spark functions.

``measured`` counts, per text, what the rules need, with array and string functions only: words,
characters in words, symbols, repeated lines, words in repeated 3-word windows, stop words.
``RULES`` is the table: a rule's name, a ratio of two measures (or one measure) and its bounds. The
whole table becomes one column per rule and one verdict, in one projection without a user function.
Words and lines are bound to lambda variables: wherever the optimiser moves the verdict, even into a
filter, a text is cut once.

Repeated windows are found in time n log n for any text: their 64-bit hashes are sorted, equal
neighbours give the repeated ones, and positions are looked up in that set while it is small, else
by sorting hash and position together.

Defined results: a null or empty text has zero words and fails; rows are judged one by one, so
repeated rows agree; other columns pass through ``passed`` untouched.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: Frequent function words of English, German, French and Spanish.
STOP_WORDS = (
    "a and are as at be but by for from has have in is it not of on or that the this to was were with "
    "als am auf aus bei das dem den der des die ein eine für ich im ist mit nicht sich sie und von zu "
    "au aux ce dans des du elle en est et il la le les ne pas pour que qui sur un une "
    "al como con de del el es las lo los no para por se su una y"
).split()

#: name, numerator, denominator (None: the numerator itself), least, most. None: no bound.
RULES: list[tuple[str, str, str | None, float | None, float | None]] = [
    ("word_length", "word_chars", "n_words", 2.0, 15.0),
    ("symbols", "n_symbols", "n_words", None, 0.15),
    ("stop_words", "n_stop_words", "n_words", 0.04, None),
    ("repeated_lines", "n_dup_lines", "n_lines", None, 0.4),
    ("listed_lines", "n_listed_lines", "n_lines", None, 0.9),
]

#: Sets of repeated windows up to this size are searched, larger ones sorted; both are exact.
_SEARCHED = 24


def let(value: Column, body) -> Column:
    """``body`` of ``value``, which is computed once however often the body uses it."""
    return F.transform(F.array(value), body)[0]


def repeated_window_words(words: Column, size: int = 3) -> Column:
    """Number of words inside windows of ``size`` words that occur at least twice in ``words``."""

    def covered(places: Column) -> Column:  # length of the union of [p, p + size) over ascending places
        start = F.struct(F.lit(0).alias("n"), F.lit(-size).alias("p"))
        return F.aggregate(places, start, lambda a, p: F.struct((a["n"] + F.least(F.lit(size), p - a["p"])).alias("n"), p.alias("p")), lambda a: a["n"])

    def by_search(hashes: Column, again: Column) -> Column:
        marked = F.transform(hashes, lambda h, i: F.when(F.array_contains(again, h), i).otherwise(-1))
        return covered(F.filter(marked, lambda p: p >= 0))

    def by_sort(hashes: Column) -> Column:
        placed = F.sort_array(F.transform(hashes, lambda h, i: F.struct(h.alias("h"), i.alias("i"))))
        twice = let(placed, lambda s: F.filter(F.transform(s, lambda x, j: F.when((F.get(s, j - 1)["h"] == x["h"]) | (F.get(s, j + 1)["h"] == x["h"]), x["i"]).otherwise(-1)), lambda p: p >= 0))
        return covered(F.sort_array(twice))

    def of(hashes: Column) -> Column:
        again = let(F.sort_array(hashes), lambda s: F.array_distinct(F.filter(s, lambda h, j: h == F.get(s, j + 1))))
        return let(again, lambda r: F.when(F.size(r) == 0, 0).when(F.size(r) <= _SEARCHED, by_search(hashes, r)).otherwise(by_sort(hashes)))

    windows = F.transform(F.slice(words, 1, F.size(words) - (size - 1)), lambda w, i: F.xxhash64(w, *(words[i + j] for j in range(1, size))))
    return F.when(F.size(words) <= size, 0).otherwise(let(windows, of)).cast("long")


def running(values: Column, combine, back: bool = False, sizes: tuple[int, ...] = (512,)) -> Column:
    """Running totals of an array under an associative ``combine``; from the end if ``back``.

    The array is cut into chunks, each summed up by itself, and the chunks' totals are summed up in the
    same way: no array that grows element by element is longer than a chunk, so time follows the length.
    """
    if back:
        return F.reverse(running(F.reverse(values), combine, sizes=sizes))

    def grown(part: Column) -> Column:
        return F.aggregate(F.slice(part, F.lit(2), F.size(part)), F.slice(part, 1, 1), lambda a, x: F.concat(a, F.array(combine(F.element_at(a, -1), x))))

    if not sizes:
        return let(values, grown)

    def of(s: Column) -> Column:
        chunks = F.transform(F.sequence(F.lit(0), F.floor((F.size(s) - 1) / sizes[0]).cast("int")), lambda c: grown(F.slice(s, c * sizes[0] + 1, F.lit(sizes[0]))))

        def joined(parts: Column) -> Column:
            totals = running(F.transform(parts, lambda part: F.get(part, F.size(part) - 1)), combine, sizes=sizes[1:])
            return let(totals, lambda t: F.flatten(F.transform(parts, lambda part, c: F.when(c == 0, part).otherwise(F.transform(part, lambda x: combine(F.get(t, c - 1), x))))))

        return F.when(F.size(s) <= sizes[0], grown(s)).otherwise(let(chunks, joined))

    return let(values, of)


def measured(text: Column) -> Column:
    """A struct of the measures of a text, all long; its words and its lines are cut once."""
    whole = F.coalesce(text, F.lit(""))
    word = r"[^\x20\x09-\x0D]"

    def counts(w: Column, lines: Column) -> Column:
        each = {
            "n_words": F.size(w),
            "word_chars": F.length(F.array_join(w, "")),
            "n_symbols": F.length(F.regexp_replace(whole, r"[^#*$%&|<>]+", "")),
            "n_lines": F.size(lines),
            "n_dup_lines": F.size(lines) - F.size(F.array_distinct(lines)),
            "n_listed_lines": F.size(F.filter(lines, lambda line: line.rlike(r"^[\x20\x09]*([*•-]|[0-9]+[.)])"))),
            "n_repeat_words": repeated_window_words(w),
            "n_stop_words": F.size(F.filter(w, lambda x: x.isin(STOP_WORDS))),
        }
        return F.struct(*(value.cast("long").alias(name) for name, value in each.items()))

    words = F.array_remove(F.split(whole, r"[\x20\x09-\x0D]+"), "")
    lines = F.filter(F.split(whole, "\n"), lambda line: line.rlike(word))
    return let(words, lambda w: let(lines, lambda rows: counts(w, rows)))


def compiled(m: Column, rules=RULES) -> dict[str, Column]:
    """One boolean per rule over the measures ``m``: true where the rule holds."""
    out = {}
    for name, top, bottom, least, most in rules:
        value = F.try_divide(m[top], m[bottom]) if bottom else m[top].cast("double")
        held = [value >= least] * (least is not None) + [value <= most] * (most is not None)
        test = held[0] if len(held) == 1 else held[0] & held[1]
        out[f"rule_{name}"] = F.coalesce(test, F.lit(False))
    return out


def base_failed(m: Column) -> Column:
    return (m["n_words"] < 50) | (100 * m["n_repeat_words"] > 50 * m["n_words"])


def verdict(m: Column, rules=RULES) -> Column:
    """Whether the measures ``m`` pass the base test and every rule."""
    out = ~base_failed(m)
    for test in compiled(m, rules).values():
        out &= test
    return out


def judged(docs: DataFrame, rules=RULES) -> DataFrame:
    """doc_id, the measures, ``base_failed``, a column per rule, and ``kept``."""
    m = F.col("m")
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), measured(F.col("text")).alias("m"))
    return rows.select("doc_id", "m.*", base_failed(m).alias("base_failed"), *(test.alias(name) for name, test in compiled(m, rules).items()), verdict(m, rules).alias("kept"))


def summary(docs: DataFrame) -> DataFrame:
    """The counts and verdict per document."""
    return judged(docs).select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept")


def passed(docs: DataFrame, rules=RULES) -> DataFrame:
    """The rows of ``docs`` that the rules keep: one filter whose condition cuts each text once."""
    return docs.filter(let(measured(F.col("text")), lambda m: verdict(m, rules)))


_WORD = r"[^ \t\n\x0B\f\r]"
SQL = rf"""
WITH split AS (
  SELECT row_number() OVER () AS r, doc_id,
         regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+') AS w,
         list_filter(string_split(coalesce(text, ''), chr(10)), lambda l: regexp_matches(l, '[^\x20\x09-\x0D]')) AS lines,
         len(regexp_replace(coalesce(text, ''), '[^#*$%&|<>]+', '', 'g')) AS n_symbols
  FROM documents
), windows AS (
  SELECT r, unnest(generate_series(1, len(w) - 2)) AS i, unnest(list_zip(w[1:len(w) - 2], w[2:len(w) - 1], w[3:])) AS g FROM split WHERE len(w) >= 3
), again AS (
  SELECT r, i FROM (SELECT r, i, count(*) OVER (PARTITION BY r, g) AS n FROM windows) WHERE n > 1
), covered AS (
  SELECT r, count(DISTINCT p) AS n FROM (SELECT r, unnest([i, i + 1, i + 2]) AS p FROM again) GROUP BY r
), counted AS (
  SELECT doc_id, len(w)::BIGINT AS n_words, len(array_to_string(w, ''))::BIGINT AS word_chars, n_symbols::BIGINT AS n_symbols,
         (len(lines) - len(list_distinct(lines)))::BIGINT AS n_dup_lines, coalesce(c.n, 0)::BIGINT AS n_repeat_words,
         len(lines) AS n_lines,
         len(list_filter(w, lambda x: list_contains([{", ".join(f"'{s}'" for s in dict.fromkeys(STOP_WORDS))}], x))) AS n_stop_words,
         len(list_filter(lines, lambda l: regexp_matches(l, '^[\x20\x09]*([*•-]|[0-9]+[.)])'))) AS n_listed_lines
  FROM split LEFT JOIN covered c USING (r)
), based AS (
  SELECT *, (n_words < 50 OR 100 * n_repeat_words > 50 * n_words) AS base_failed FROM counted
)
SELECT doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed,
       coalesce(NOT base_failed {"".join(f" AND {t} / {b}" + (f" BETWEEN {lo} AND {hi}" if lo is not None and hi is not None else f" >= {lo}" if lo is not None else f" <= {hi}") for _, t, b, lo, hi in RULES)}, false) AS kept
FROM based
"""
