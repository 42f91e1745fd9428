"""Personal data by anchor expansion.

One Aho-Corasick pass finds anchors: at-signs, schemes, plus signs before digits, digits beside
dots or other digits, country codes before a check digit, and words that announce an account. A deterministic parser expands each anchor
to the left and to the right as far as a value of its kind may reach and validates what it found.
Every parser takes time in proportion to what it reads, and reads a character once per kind: a run of
any length that fails is passed over whole.

The four base kinds give exactly the leftmost non-overlapping matches of their patterns over the
whole text. Kinds of our own: ``login`` (user and password, of any length, in front of a host after a
scheme), ``iban`` (as long as its country's are, in groups of four or whole, checked modulo 97) and ``account`` (a number of 6 to 18 digits after a word that announces an account).

Spans are in code points, end exclusive. Defined results: null and empty texts have none; repeated
rows are each scanned; other columns pass through ``redacted`` untouched; an empty table gives none.
"""

from __future__ import annotations

import re
from collections.abc import Iterator
from hashlib import sha256

import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: The base kinds in their order, with their patterns.
BASE = {
    "email": re.compile(r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(?:\.[A-Za-z0-9-]+)+"),
    "ip": re.compile(r"[0-9]+(?:\.[0-9]+)(?:\.[0-9]+)(?:\.[0-9]+)"),
    "card": re.compile(r"[0-9](?:[\x20-]?[0-9])+"),
    "phone": re.compile(r"\+[0-9][\x20().0-9-]+[0-9]"),
}
OWN = ("login", "iban", "account")
KINDS = (*BASE, *OWN)
#: Words in front of an account number.
CUES = ("account", "acct", "konto", "compte", "cuenta")

#: Countries and the length of their international account numbers.
IBAN_LENGTHS = dict(zip(*[iter(
    "AD 24 AE 23 AL 28 AT 20 AZ 28 BA 20 BE 16 BG 22 BH 22 BR 29 BY 28 CH 21 CR 22 CY 28 CZ 24 DE 22 DK 18 DO 28 "
    "EE 20 EG 29 ES 24 FI 18 FO 18 FR 27 GB 22 GE 22 GI 23 GL 18 GR 27 GT 28 HR 21 HU 28 IE 22 IL 23 IQ 23 IS 26 "
    "IT 27 JO 30 KW 30 KZ 20 LB 28 LC 32 LI 21 LT 20 LU 20 LV 21 LY 25 MC 27 MD 24 ME 22 MK 19 MR 27 MT 31 MU 30 "
    "NL 18 NO 15 PK 24 PL 28 PS 29 PT 25 QA 29 RO 24 RS 22 SA 24 SC 31 SE 24 SI 19 SK 24 SM 27 ST 25 SV 28 TL 23 "
    "TN 24 TR 26 UA 29 VA 22 VG 24 XK 20".split()
)] * 2, strict=True))

_ALNUM = "0123456789ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz"
_LOCAL = frozenset(_ALNUM + "._%+-")
_HOST = re.compile(r"[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]++)++")
_DIGITS = frozenset("0123456789")
_DOTTED = re.compile(r"[0-9]++(?:\.[0-9]++)*+")
_SPACED = re.compile(r"[0-9](?:[\x20-]?[0-9])*+")
_LOGIN = re.compile(r"://([^\s/@:]++:[^\s/@]++)@[A-Za-z0-9]")
_ACCOUNT = re.compile(r"[a-z]++(?:\x20?(?:number|no\.?|nr\.?|#))?\x20?[:#]?\x20?([0-9](?:[\x20-]?[0-9]){5,17})(?![0-9])", re.IGNORECASE | re.ASCII)
_automaton = None


def automaton():
    """Anchors and what they announce; built once per worker."""
    global _automaton
    if _automaton is None:
        import ahocorasick

        auto = ahocorasick.Automaton()
        auto.add_word("@", ("email", 1))
        auto.add_word("://", ("login", 3))
        for d in "0123456789":
            auto.add_word(f"+{d}", ("phone", 2))
            auto.add_word(f"{d}.", ("ip", 2))
            for e in "0123456789":
                for gap in ("", " ", "-"):
                    auto.add_word(f"{d}{gap}{e}", ("card", 2 + len(gap)))
            for country in IBAN_LENGTHS:
                auto.add_word(country + d, ("iban", 3))
        for cue in CUES:
            for form in (cue, cue.capitalize(), cue.upper()):
                auto.add_word(form, ("account", len(cue)))
        auto.make_automaton()
        _automaton = auto
    return _automaton


def luhn(digits: str) -> bool:
    odd = sum(map(int, digits[-1::-2]))
    return (odd + sum(sum(divmod(2 * int(d), 10)) for d in digits[-2::-2])) % 10 == 0


def valid(kind: str, found: str) -> bool:
    """The check that a match of a base kind must pass."""
    if kind == "ip":
        return all(int(x) <= 255 if len(x) < 12 else int(x.lstrip("0")[:12] or 0) <= 255 for x in found.split("."))
    if kind == "email":
        return True
    digits = re.sub("[^0-9]", "", found)
    return 16 <= len(digits) <= 19 and luhn(digits) if kind == "card" else 8 <= len(digits) <= 15


def _iban_end(text: str, start: int) -> int | None:
    """Where the account number that begins at ``start`` ends, if one does."""
    digits, at = [], start
    for n in range(int(IBAN_LENGTHS[text[start : start + 2]])):
        if n and n % 4 == 0 and text[at : at + 1] == " ":
            at += 1
        c = text[at : at + 1]
        if not c or c not in _ALNUM or c.islower():
            return None
        digits.append(str(int(c, 36)))
        at += 1
    whole = at == len(text) or not text[at].isalnum()
    return at if whole and int("".join(digits[4:] + digits[:4])) % 97 == 1 else None


def _left(text: str, at: int, floor: int, inside: frozenset) -> int:
    while at > floor and text[at - 1] in inside:
        at -= 1
    return at


def spans(text: str) -> list[tuple[str, int, int]]:
    """(kind, start, end) of all kinds, by kind as listed, then start."""
    if not text:
        return []
    out: dict[str, list[tuple[int, int]]] = {k: [] for k in KINDS}
    seen = dict.fromkeys(KINDS, 0)  # up to where the kind's parser has read
    for last, (kind, length) in automaton().iter(text):
        start = last + 1 - length
        if start < seen[kind]:
            continue
        if kind == "email":  # the local part reaches back to the sign or the match before
            low = _left(text, start, seen[kind], _LOCAL)
            m = _HOST.match(text, start + 1) if low < start else None
            if m:
                out[kind].append((low, m.end()))
            seen[kind] = m.end() if m else start + 1
        elif kind == "ip":  # a chain of numbers and single dots is cut into fours
            m = _DOTTED.match(text, _left(text, start, seen[kind], _DIGITS))
            ends = [*(m.start() + i for i, c in enumerate(m.group()) if c == "."), m.end()]
            starts = [m.start(), *(e + 1 for e in ends)]
            found = [(starts[i - 3], ends[i]) for i in range(3, len(ends), 4)]
            out[kind] += [(a, b) for a, b in found if valid(kind, text[a:b])]
            seen[kind] = m.end()
        elif kind == "card":  # the first pair of a chain is its beginning
            m = _SPACED.match(text, start)
            if valid(kind, m.group()):
                out[kind].append(m.span())
            seen[kind] = m.end()
        elif kind == "phone":
            m = BASE[kind].match(text, start)
            if m and valid(kind, m.group()):
                out[kind].append(m.span())
        elif kind == "login":
            m = _LOGIN.match(text, start)
            if m:
                out[kind].append(m.span(1))
                seen[kind] = m.end()
        elif start == 0 or not text[start - 1].isalnum():
            if kind == "iban":
                end = _iban_end(text, start)
                if end:
                    out[kind].append((start, end))
                    seen[kind] = end
            else:
                m = _ACCOUNT.match(text, start)
                if m:
                    out[kind].append(m.span(1))
                    seen[kind] = m.end()
    return [(k, a, b) for k in KINDS for a, b in out[k]]


def _find(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    kind = pa.list_(pa.struct([("kind", pa.string()), ("start", pa.int64()), ("end", pa.int64())]))
    for whole in batches:
        for at in range(0, whole.num_rows, 2048):
            batch = whole.slice(at, 2048)
            found = [[{"kind": k, "start": a, "end": b} for k, a, b in spans(t)] for t in batch.column("text").to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array(found, kind)], names=["doc_id", "spans"])


def found(docs: DataFrame) -> DataFrame:
    """doc_id and its spans (kind, start, end) for every row of ``docs``."""
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").mapInArrow(_find, "doc_id long, spans array<struct<kind string, start long, end long>>")


def mask(text: str) -> str:
    """``text`` with every span replaced by its kind in brackets; overlapping spans become one."""
    parts, at = [], 0
    for a, b, kind in sorted((a, b, k) for k, a, b in spans(text)):
        if a >= at:
            parts += [text[at:a], f"[{kind}]"]
        at = max(at, b)
    return "".join([*parts, text[at:]])


def redacted(docs: DataFrame) -> DataFrame:
    """``docs`` with personal data masked in ``text``; ``n_chars``, if there, follows the text."""
    names = docs.columns

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for at in range(0, whole.num_rows, 2048):
                batch = whole.slice(at, 2048)
                texts = [t and mask(t) for t in batch.column("text").to_pylist()]
                columns = [pa.array(texts, pa.string()) if n == "text" else batch.column(n) for n in names]
                yield pa.RecordBatch.from_arrays(columns, names=names)

    out = docs.mapInArrow(run, docs.schema)
    if "n_chars" not in names:
        return out
    return out.withColumn("n_chars", F.when(F.col("text").isNotNull(), F.length("text")).otherwise(F.col("n_chars")).cast(docs.schema["n_chars"].dataType))


def digest(rows: list[tuple[str, int, int]]) -> str:
    return sha256(",".join(f"{k}:{a}:{b}" for k, a, b in rows).encode()).hexdigest()


def summary(docs: DataFrame) -> DataFrame:
    """Counts per base kind, a digest of the base spans, and all spans, per document."""
    rows = found(docs)
    text = lambda kinds: F.array_join(F.transform(F.filter("spans", lambda s: s["kind"].isin(*kinds)), lambda s: F.concat_ws(":", s["kind"], s["start"].cast("string"), s["end"].cast("string"))), ",")

    def count(kind: str) -> Column:
        return F.size(F.filter("spans", lambda s: s["kind"] == kind)).cast("long").alias(f"n_{kind}")

    counts = [count(kind) for kind in BASE]
    return rows.select("doc_id", *counts, F.sha2(text(BASE), 256).alias("base_sha256"), text(KINDS).alias("spans"))
