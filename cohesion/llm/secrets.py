"""Secret scan with Spark functions only: three patterns and two character Markov models.

Base spans are the leftmost non-overlapping matches of the patterns of ``BASE``, kept where their
group is long enough. Spark has no function that returns match positions, so a text is split by the
pattern and its matches are extracted; the running lengths of pieces and matches, in time that follows
their number, are the positions.

``random`` spans are added: words of key characters, 16 or more, that no base span touches and whose
log-likelihood per character under a Markov model of random strings exceeds that under a model of
ordinary identifiers by ``LEAST_RATIO``. Both models count character pairs of labelled samples with
add-one smoothing: ``samples`` makes them (random strings from digests; identifiers from word lists, numbers and runs of one character),
and a caller may give others, rows (text, random). The model is ``CLASSES**2`` numbers.

Positions are code points, end exclusive. Defined results: null and empty texts have no span;
repeated rows are each scanned; extra columns are ignored.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from cohesion.llm.quality_rules import let, running

#: Kind, pattern, group, least length of the group.
BASE = [
    ("assign", r"""(?i:(password|passwd|secret|token|api_?key))["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", 2, 6),
    ("access", r"AKIA[A-Z0-9]+", 0, 20),
    ("hex", r"[0-9a-f]{24,}", 0, 24),
]
KINDS = [*(k for k, *_ in BASE), "random"]
CANDIDATE, LEAST_LENGTH = r"[A-Za-z0-9+/_=-]{16,}", 16
LEAST_RATIO = 0.8
_FAR = 1 << 62
#: Characters of the models; all others are one more class.
ALPHABET = "abcdefghijklmnopqrstuvwxyzABCDEFGHIJKLMNOPQRSTUVWXYZ0123456789+/_=-"
CLASSES = len(ALPHABET) + 1

#: Parts of ordinary identifiers and long words.
PARTS = (
    "get set make read write open close load save find count list table index value name key user file path "
    "line text word page time date size type order item part number first last next start end min max total "
    "input output buffer stream event state model data base cache node tree graph edge path config version "
    "verantwortlich keit heit ung schaft lich gesell technisch entwick lung mente ción amiento ation ement "
    "ingly tional ative ization environment international responsib ility understand communication development"
).split()


def spans_of(text: Column, kind: str, pattern: str, group: int, least: int) -> Column:
    """Array of (start, rank, end, kind) of the pattern's matches whose group is long enough."""
    rank = KINDS.index(kind)
    found = F.regexp_extract_all(text, F.lit(pattern), F.lit(0))
    parts = F.regexp_extract_all(text, F.lit(pattern), F.lit(group)) if group else found
    gaps = F.transform(F.split(text, pattern), lambda p: F.length(p))

    def placed(lengths: Column, gap: Column) -> Column:
        # Match i ends after i + 1 gaps and i + 1 matches.
        ends = running(F.transform(lengths, lambda n, i: gap[i] + n), lambda a, b: a + b)
        return let(ends, lambda e: F.transform(lengths, lambda n, i: F.struct((e[i] - n).cast("long").alias("start"), F.lit(rank).alias("rank"), e[i].cast("long").alias("end"), F.lit(kind).alias("kind"))))

    every = let(F.transform(found, lambda m: F.length(m)), lambda lengths: let(gaps, lambda gap: placed(lengths, gap)))
    fits = let(F.transform(parts, lambda m: F.length(m) >= least), lambda ok: let(every, lambda s: F.filter(s, lambda x, i: ok[i])))
    none = F.array().cast("array<struct<start:bigint,rank:int,end:bigint,kind:string>>")
    return F.when(text.rlike(pattern), fits).otherwise(none)


def samples(spark: SparkSession, n: int = 4000) -> DataFrame:
    """Labelled strings (text, random): digests in two alphabets; identifiers of word parts, numbers, and runs of one character."""
    ids = spark.range(n)
    digest = F.sha2(F.concat(F.lit("sample-"), F.col("id").cast("string")), 256)
    strings = ids.select(F.explode(F.array(F.substring(F.base64(F.unhex(digest)), 1, 40), F.substring(digest, 1, 40))).alias("text"), F.lit(True).alias("random"))
    parts = F.array(*map(F.lit, PARTS))
    pick = lambda salt: F.element_at(parts, (F.pmod(F.xxhash64("id", F.lit(salt)), F.lit(len(PARTS))) + 1).cast("int"))
    number = F.lpad(F.pmod(F.xxhash64("id", F.lit(14)), F.lit(10**16)).cast("string"), 16, "0")
    run = F.repeat(F.substring(F.lit(ALPHABET), (F.col("id") % len(ALPHABET) + 1).cast("int"), F.lit(1)), 24)
    joined = F.array(F.concat_ws("_", pick(1), pick(2), pick(3)), F.concat(pick(4), F.initcap(pick(5)), F.initcap(pick(6))), F.concat(pick(7), pick(8), pick(9)), F.concat_ws("-", pick(10), pick(11)), F.upper(F.concat_ws("_", pick(12), pick(13))), number, run)
    return strings.unionByName(ids.select(F.explode(joined).alias("text"), F.lit(False).alias("random")))


def classes(text: Column) -> Column:
    """Class of each character: its place in the alphabet, or the last class."""
    place = F.transform(F.split(text, ""), lambda c: F.instr(F.lit(ALPHABET), c))
    return F.transform(place, lambda p: F.when(p > 0, p - 1).otherwise(CLASSES - 1))


def pairs(text: Column) -> Column:
    """Index of each pair of neighbouring characters, class by class."""
    return let(classes(text), lambda c: F.transform(F.slice(c, 1, F.greatest(F.size(c) - 1, F.lit(0))), lambda a, i: a * CLASSES + c[i + 1]))


def trained(labelled: DataFrame) -> list[float]:
    """Per pair of classes, the log-likelihood ratio of random strings to ordinary identifiers."""
    counted = labelled.filter("text is not null").select("random", F.explode(pairs(F.col("text"))).alias("pair")).groupBy("pair").agg(F.count(F.when(F.col("random"), 1)).alias("r"), F.count(F.when(~F.col("random"), 1)).alias("o"))
    every = labelled.sparkSession.range(CLASSES * CLASSES).select(F.col("id").cast("int").alias("pair"))
    table = every.join(counted, "pair", "left").select("pair", (F.coalesce("r", F.lit(0)) + 1).alias("r"), (F.coalesce("o", F.lit(0)) + 1).alias("o"), F.floor(F.col("pair") / CLASSES).alias("from"))
    sums = table.groupBy("from").agg(F.sum("r").alias("sr"), F.sum("o").alias("so"))
    ratio = F.log(F.col("r") / F.col("sr")) - F.log(F.col("o") / F.col("so"))
    # CLASSES**2 rows, whatever the samples' size.
    return [row.ratio for row in table.join(sums, "from").select("pair", ratio.alias("ratio")).orderBy("pair").collect()]


def free(spans: Column, base: Column) -> Column:
    """Those of ``spans`` (in order) that no base span touches: one sort and two scans."""

    def of(every: Column) -> Column:
        is_base = lambda s: s["rank"] < len(BASE)
        before = running(F.transform(every, lambda s: F.when(is_base(s), s["end"]).otherwise(0)), lambda a, b: F.greatest(a, b))
        after = running(F.transform(every, lambda s: F.when(is_base(s), s["start"]).otherwise(_FAR)), lambda a, b: F.least(a, b), back=True)
        # A base span sorts before a candidate of its start, so no candidate touches one that the scans leave out.
        return let(before, lambda p: let(after, lambda n: F.filter(every, lambda s, i: ~is_base(s) & (p[i] <= s["start"]) & (n[i] >= s["end"]))))

    return F.when(F.size(base) == 0, spans).otherwise(let(F.sort_array(F.concat(base, spans)), of))


def random_spans(text: Column, ratios: Column) -> Column:
    """Candidate words that look random."""
    placed = spans_of(text, "random", CANDIDATE, 0, LEAST_LENGTH)
    words = F.regexp_extract_all(text, F.lit(CANDIDATE), F.lit(0))

    def score(word: Column) -> Column:
        return let(pairs(word), lambda p: F.aggregate(p, F.lit(0.0), lambda s, i: s + ratios[i]) / F.size(p))

    def chosen(words: Column, spans: Column) -> Column:
        return F.filter(spans, lambda s, i: score(words[i]) >= LEAST_RATIO)

    return let(words, lambda w: let(placed, lambda s: chosen(w, s)))


def found(docs: DataFrame, labelled: DataFrame | None = None) -> DataFrame:
    """doc_id, base and spans: arrays of (start, rank, end, kind) in order of start, then kind."""
    spark = docs.sparkSession
    ratios = F.array(*map(F.lit, trained(labelled if labelled is not None else samples(spark))))
    text = F.coalesce(F.col("text"), F.lit(""))
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), text.alias("text"))
    base = rows.withColumn("base", F.sort_array(F.concat(*(spans_of(F.col("text"), *b) for b in BASE))))
    none = F.array().cast("array<struct<start:bigint,rank:int,end:bigint,kind:string>>")
    # A cheap test first: most texts have no candidate.
    maybe = F.col("text").rlike(CANDIDATE)
    more = base.withColumn("more", F.when(maybe, random_spans(F.col("text"), ratios)).otherwise(none))
    return more.withColumn("more", F.when(F.size("more") > 0, free(F.col("more"), F.col("base"))).otherwise(none)).select("doc_id", "base", F.sort_array(F.concat("base", "more")).alias("spans"))


def summary(docs: DataFrame, labelled: DataFrame | None = None) -> DataFrame:
    """Counts per base kind, a digest of the base spans, and all spans, per document."""
    rows = found(docs, labelled)
    joined = lambda c: F.array_join(F.transform(c, lambda s: F.concat_ws(":", s["kind"], s["start"].cast("string"), s["end"].cast("string"))), ",")

    def count(kind: str) -> Column:
        return F.size(F.filter("base", lambda s: s["kind"] == kind)).cast("long").alias(f"n_{kind}")

    return rows.select("doc_id", *(count(kind) for kind, *_ in BASE), F.sha2(joined("base"), 256).alias("base_sha256"), joined("spans").alias("spans"))
