"""The operators over whole small tables, held against plain Python that shares none of their code."""

from __future__ import annotations

import re
import zlib
from collections import Counter, defaultdict
from hashlib import sha256
from math import log

import pytest

pytest.importorskip("cohesion.llm")
from cohesion.llm import decontamination, licenses, packing, pii, quality_model, secrets, token_counts  # noqa: E402
from cohesion.llm import queries as q  # noqa: E402

SF = "/root/testdata/sf0.001"
SPACED = re.compile(r"[^\x20\x09-\x0D]+")
LETTERED = re.compile(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+")
ODD = [None, "", " \n\t", "é", "x" * 100_000, "mit license " * 3000, "<|endoftext|> <|im_end|>", "a@b.c " * 2000, "퟿\U0001f600 password: hunter22222", "one\n\n\n\ntwo\n \n\n\tend\n\n"]


def lowered(text):
    return re.sub("[A-Z]", lambda m: m.group().lower(), text or "")


@pytest.fixture(scope="module")
def docs(spark):
    """The documents of the smallest table and odd texts, one of them twice."""
    given = spark.read.parquet(f"{SF}/documents.parquet").select("doc_id", "text", "lang")
    odd = spark.createDataFrame([(10_000_000 + i, t, "x") for i, t in enumerate([*ODD, ODD[5]])], "doc_id long, text string, lang string")
    return given.unionByName(odd).repartition(3).cache()


@pytest.fixture(scope="module")
def texts(docs):
    return {r.doc_id: r.text for r in docs.collect()}


def test_secrets_base_spans(docs, texts):
    base = [
        ("assign", re.compile(r"""(?i:(?:password|passwd|secret|token|api_?key))["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", re.ASCII), 1, 6),
        ("access", re.compile("AKIA[A-Z0-9]+"), 0, 20),
        ("hex", re.compile("[0-9a-f]+"), 0, 24),
    ]
    got = {r.doc_id: r for r in secrets.summary(docs).collect()}
    assert set(got) == set(texts)
    for i, text in texts.items():
        want = sorted((m.start(), rank, m.end(), kind) for rank, (kind, p, g, least) in enumerate(base) for m in p.finditer(text or "") if len(m.group(g)) >= least)
        joined = ",".join(f"{k}:{a}:{b}" for a, _, b, k in want)
        assert got[i].base_sha256 == sha256(joined.encode()).hexdigest()
        assert [got[i].n_assign, got[i].n_access, got[i].n_hex] == [sum(s[3] == k for s in want) for k, *_ in base]
        mine = [s for s in got[i].spans.split(",") if s]
        assert set(filter(None, joined.split(","))) <= set(mine)
        assert mine == sorted(mine, key=lambda s: (int(s.split(":")[1]), secrets.KINDS.index(s.split(":")[0])))


def test_markov_ratio_separates_random_strings(spark):
    rows = [(1, "key q8Zx3LmP0vTy7RwK2nBd end"), (2, "see internationalization_of_environments2 end"), (3, "call get_first_page_number_of_file2 end")]
    got = {r.doc_id: r.spans for r in secrets.summary(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert got == {1: "random:4:24", 2: "", 3: ""}


def test_packing_keeps_every_id(docs, texts):
    from cohesion import _tokenizer_assets
    from tokenizers import Tokenizer

    reference = Tokenizer.from_file(_tokenizer_assets.path("byte_bpe_50k.json"))
    reference.encode_special_tokens = True
    pieces, sequences = defaultdict(list), defaultdict(list)
    for r in packing.packed(docs).collect():
        pieces[r.doc_id].append(r)
        sequences[r.sequence_id].append(r)
    assert set(pieces) == set(texts)
    for i, text in texts.items():
        ids = [*reference.encode(text or "", add_special_tokens=False).ids, 0]
        parts = sorted(pieces[i], key=lambda r: r.start)
        assert [r.start for r in parts] == [sum(p.length for p in parts[:n]) for n in range(len(parts))]
        assert b"".join(r.ids for r in parts) == b"".join(x.to_bytes(4, "little") for x in ids)
        assert {r.doc_tokens for r in parts} == {len(ids)}
    for parts in sequences.values():
        parts.sort(key=lambda r: r.offset)
        assert [r.offset for r in parts] == [sum(p.length for p in parts[:n]) for n in range(len(parts))]
        total = sum(p.length for p in parts)
        assert total <= 1024 and total & (total - 1) == 0


def test_packing_query_checksums(spark):
    whole = {(r.doc_id, r.start): zlib.crc32(r.ids) for r in packing.packed(spark.read.parquet(f"{SF}/documents.parquet")).collect()}
    assert {(r.doc_id, r.start): r.ids_crc32 for r in q.op6_packing(spark, SF).collect()} == whole


def test_packing_key_does_not_depend_on_length(texts):
    import numpy as np
    from cohesion.llm.tokens import encoder

    encode, lengths = encoder(None)
    table = packing.directions(len(lengths))
    once = [np.array(encode(t)) for i, t in sorted(texts.items()) if i < 10_000_000 and t and encode(t)]
    same = np.zeros(len(once), np.int64)
    keys = [packing.curve_keys([np.tile(x, n) for x in once], same, table) for n in (1, 30)]
    assert len(once) > 100 and (keys[0] == keys[1]).mean() > 0.95  # a cell's bound may fall between two roundings
    points = packing.unit_points(once, table)
    assert (abs(points) < 1).all()
    assert (packing.unit_points([np.array([], np.int64)], table) == 0).all()


def test_license_base_places(docs, texts):
    phrases = {("mit", "license"): "mit", ("apache", "license"): "apache", ("general", "public", "license"): "gpl"}
    got = {r.doc_id: r for r in licenses.scanned(docs).collect()}
    assert set(got) == set(texts)
    for i, text in texts.items():
        words = LETTERED.findall(lowered(text))
        at = [(p, label) for phrase, label in phrases.items() for p in range(len(words)) if tuple(words[p : p + len(phrase)]) == phrase]
        row, starts = got[i], [p for p, _ in at]
        assert (row.n_words, row.n_base) == (len(words), len(at))
        assert (row.first_word, row.last_word) == ((min(starts), max(starts)) if at else (None, None))
        labels = sorted({label for _, label in at})
        assert row.base_labels == ",".join(labels) and set(labels) <= set(row.labels.split(","))
        assert row.labels == ",".join(sorted(set(filter(None, row.labels.split(","))))) and 0 <= row.score <= 1


def test_altered_notice_is_found_by_neighbouring_diagonals(spark):
    words = licenses.NOTICES[0][1].split()
    rows = [(1, "some code here " + " ".join([*words[:15], "indeed", *words[15:]]) + " more"), (2, " ".join(words[:10]))]
    got = {r.doc_id: r.labels for r in licenses.scanned(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert got == {1: "mit", 2: ""}


def weighted_hits(texts, items, k=5, least=0.8):
    """(doc, item) pairs whose best item-sized window is similar enough, by trying every window."""
    def grams(words):
        n = min(k, len(words))
        return [tuple(words[j : j + n]) for j in range(len(words) - n + 1)] if n else []

    cut = {i: LETTERED.findall(lowered(t)) for i, t in items.items()}
    held = Counter(g for w in cut.values() for g in set(grams(w)))
    weight = lambda g: 1 + log(len(items) / held.get(g, 1))
    out = set()
    by_gram = defaultdict(set)
    for i, w in cut.items():
        for g in grams(w):
            by_gram[g].add(i)
    for d, text in texts.items():
        words = LETTERED.findall(lowered(text))
        near = set()
        for n in {min(k, len(w)) for w in cut.values() if w}:
            for p in range(len(words) - n + 1):
                near |= by_gram.get(tuple(words[p : p + n]), set())
        for i in near:
            theirs = Counter(grams(cut[i]))
            for p in range(len(words) - len(cut[i]) + 1):
                mine = Counter(grams(words[p : p + len(cut[i])]))
                lesser = sum(n * weight(g) for g, n in (mine & theirs).items())
                greater = sum(n * weight(g) for g, n in (mine | theirs).items())
                if lesser >= least * greater - 1e-9:
                    out.add((d, i))
                    break
    return out


def test_benchmark_hits_equal_every_window(spark, docs, texts):
    benchmark = spark.read.parquet(f"{SF}/benchmark.parquet")
    items = {r.item_id: r.text for r in benchmark.collect()}
    want = weighted_hits({i: t for i, t in texts.items() if i < 10_000_000}, items)
    got = {(r.doc_id, r.item_id) for r in decontamination.leaks(docs, benchmark).collect()}
    assert want and got == want
    kept = {r.doc_id for r in decontamination.decontaminated(docs, benchmark).collect()}
    assert kept == set(texts) - {d for d, _ in want}


def test_documents_shorter_than_an_item_are_held_against_it_whole(spark):
    items = {r.item_id: r.text for r in spark.read.parquet(f"{SF}/benchmark.parquet").collect()}
    cut = {i: LETTERED.findall(lowered(t)) for i, t in items.items()}
    held = Counter(g for w in cut.values() for g in {tuple(w[j : j + 5]) for j in range(len(w) - 4)})
    weigh = lambda c: sum(n * (1 + log(len(items) / held.get(g, 1))) for g, n in c.items())
    grams = lambda w: Counter(tuple(w[j : j + 5]) for j in range(len(w) - 4))
    rows, want = [], {}
    for i, words in sorted(cut.items()):
        for part in (0.97, 0.9, 0.5):
            for short in (words[: int(len(words) * part)], words[len(words) - int(len(words) * part) :]):
                if 5 <= len(short) < len(words):
                    d = len(rows)
                    rows.append((d, " ".join(short)))
                    for j, longer in cut.items():
                        n = min(len(short), len(longer))
                        alike = [weigh(a & b) / weigh(a | b) for a, b in ((grams(short[p : p + n]), grams(longer)) for p in range(len(short) - n + 1)) if a & b]
                        if alike and max(alike) >= 0.8:
                            want[d, j] = max(alike)
    docs, benchmark = spark.createDataFrame(rows, "doc_id long, text string"), spark.read.parquet(f"{SF}/benchmark.parquet")
    found = decontamination.leaks(docs, benchmark).collect()
    assert want and {(r.doc_id, r.item_id) for r in found} == set(want)
    assert all(abs(r.similarity - want[r.doc_id, r.item_id]) < 1e-9 and (r.start_word, r.end_word) == (0, len(rows[r.doc_id][1].split())) for r in found)
    assert {r.doc_id for r in decontamination.decontaminated(docs, benchmark).collect()} == {d for d, _ in rows} - {d for d, _ in want}


def test_benchmark_in_blocks_gives_the_same_hits(spark, docs):
    benchmark = spark.read.parquet(f"{SF}/benchmark.parquet")
    whole = next(decontamination.blocks(benchmark))
    parts = list(decontamination.blocks(benchmark, most=max(1, len(whole.ids) // 3)))
    assert len(parts) > 1 and sorted(i for b in parts for i in b.ids) == sorted(whole.ids)
    for block in parts:
        assert all(abs(whole.weights[g] - w) < 1e-9 for g, w in block.weights.items())


def test_pii_base_spans_over_all_texts(docs, texts):
    got = {r.doc_id: r for r in pii.summary(docs).collect()}

    def fine(kind, found):
        digits = [int(c) for c in found if c in "0123456789"]
        if kind == "ip":
            return all(int(x) <= 255 for x in found.split("."))
        if kind == "card":
            return 16 <= len(digits) <= 19 and sum(sum(divmod(2 * x, 10)) if n % 2 else x for n, x in enumerate(digits[::-1])) % 10 == 0
        return kind == "email" or 8 <= len(digits) <= 15

    patterns = {
        "email": r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+",
        "ip": r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)",
        "card": r"[0-9]([\x20-]?[0-9])+",
        "phone": r"\+[0-9][\x20().0-9-]+[0-9]",
    }
    assert set(got) == set(texts)
    for i, text in texts.items():
        if text and len(text) == 100_000:
            want = []  # the plain pattern is quadratic on it, and it holds no anchor
        else:
            want = [(k, m.start(), m.end()) for k, p in patterns.items() for m in re.finditer(p, text or "") if fine(k, m.group())]
        joined = ",".join(f"{k}:{a}:{b}" for k, a, b in want)
        assert got[i].base_sha256 == sha256(joined.encode()).hexdigest()
        assert [got[i].n_email, got[i].n_ip, got[i].n_card, got[i].n_phone] == [sum(s[0] == k for s in want) for k in patterns]
        assert set(filter(None, joined.split(","))) <= set(got[i].spans.split(","))


def test_classifier_on_held_out_rows(spark):
    docs, labels = (spark.read.parquet(f"/root/testdata/sf0.01/{t}.parquet") for t in ("documents", "labels"))
    truth = {r.doc_id: r.quality for r in labels.collect()}
    got = quality_model.quality(docs, labels).collect()
    assert len(got) == docs.count()
    out = []
    for r in got:
        assert r.held_out == (zlib.crc32(str(r.doc_id).encode()) % 3 == 1) and 0 <= r.score <= 1 and r.predicted == (r.score >= 0.5)
        if r.held_out and truth.get(r.doc_id) is not None:
            out.append((r.predicted, truth[r.doc_id]))
    share = max(Counter(t for _, t in out).values()) / len(out)
    right = sum(p == t for p, t in out) / len(out)
    assert right >= max(0.9, share + 0.02), (right, share, len(out))


def test_labels_of_held_out_rows_are_never_read(spark):
    docs, labels = (spark.read.parquet(f"{SF}/{t}.parquet") for t in ("documents", "labels"))
    from pyspark.sql import functions as F

    turned = labels.withColumn("quality", F.when(quality_model.held_out(F.col("doc_id")), 1 - F.col("quality")).otherwise(F.col("quality")))
    score = lambda known: {r.doc_id: r.score for r in quality_model.quality(docs, known).collect()}
    assert score(labels) == score(turned)


@pytest.fixture(scope="module")
def reference():
    from cohesion import _tokenizer_assets
    from tokenizers import Tokenizer

    out = Tokenizer.from_file(_tokenizer_assets.path("byte_bpe_50k.json"))
    out.encode_special_tokens = True
    return out


def shares(offsets, bounds, rule):
    """Tokens and crossing tokens per section, token by token, from the reference's offsets."""
    own, crossing = [0] * len(bounds), [0] * len(bounds)
    left = [0, *bounds[:-1]]
    for start, end in offsets:
        held = [(min(end, b) - max(start, a), n) for n, (a, b) in enumerate(zip(left, bounds)) if min(end, b) > max(start, a)]
        chosen = {"start": held[0], "end": held[-1], "most": max(held, key=lambda h: (h[0], -h[1]))}[rule][1]
        own[chosen] += 1
        crossing[chosen] += len(held) > 1
    return own, crossing


def test_offsets_are_those_of_the_reference(texts, reference):
    import numpy as np
    from cohesion.llm.tokens import encoder

    encode, lengths = encoder(None)
    for text in [t for t in texts.values() if t][:200] + ["a\n\n  \U0001f600\n\t\U0001f468\u200d\U0001f469 \u00e9x"]:
        start, end = token_counts.char_spans(np.frombuffer(text.encode(), np.uint8), lengths[encode(text)])
        assert list(zip(start.tolist(), end.tolist())) == reference.encode(text, add_special_tokens=False).offsets


@pytest.mark.parametrize("rule", token_counts.RULES)
def test_token_counts_by_line(docs, texts, reference, rule):
    got = defaultdict(list)
    for r in token_counts.attributed(docs, rule).collect():
        got[r.doc_id].append(r)
    crossed = 0
    for i, text in texts.items():
        lines = re.findall(r"[^\n]*\n|[^\n]+", text or "")
        bounds = [sum(map(len, lines[: n + 1])) for n in range(len(lines))] if len(lines) < 500 else None
        rows = sorted(got.get(i, []), key=lambda r: r.section)
        assert [r.end_char - r.start_char for r in rows] == [len(x) for x in lines]
        if bounds:
            want = shares(reference.encode(text, add_special_tokens=False).offsets, bounds, rule)
            assert ([r.tokens for r in rows], [r.crossing for r in rows]) == want
            crossed += sum(want[1])
    assert crossed


@pytest.mark.parametrize("rule", token_counts.RULES)
def test_token_counts_by_field(spark, reference, rule):
    rows = [(1, "Hello wor", "ld, and", " on \U0001f600"), (2, None, "", "x"), (3, "", None, None), (None, "a" * 50, "a" * 7, "\n\n"), (4, "wor", "l", "d")]
    frame = spark.createDataFrame(rows, "doc_id long, text string, tokens string, section string")
    got = defaultdict(list)
    for r in token_counts.attributed(frame, rule, fields=["text", "tokens", "section"]).collect():
        got[r.doc_id].append(r)
    for i, *fields in rows:
        parts = [f or "" for f in fields]
        bounds = [sum(map(len, parts[: n + 1])) for n in range(3)]
        want = shares(reference.encode("".join(parts), add_special_tokens=False).offsets, bounds, rule)
        found = sorted(got[i], key=lambda r: r.section)
        assert ([r.tokens for r in found], [r.crossing for r in found]) == want
        assert [(r.start_char, r.end_char) for r in found] == list(zip([0, *bounds[:-1]], bounds))
    twice = token_counts.attributed(frame, rule, fields=["text", "text", "doc_id"]).filter("doc_id = 4").orderBy("section").collect()
    assert [r.end_char for r in twice] == [3, 6, 7]


def test_pipeline_stages(spark):
    import corpus_pipeline as p

    docs = spark.read.parquet(f"{SF}/documents.parquet")
    rows = {r.doc_id: r.text for r in docs.collect()}
    kept = {r.doc_id for r in q.op2_quality_rules(spark, SF).collect() if r.kept}
    out, seen = docs, rows
    for name, stage in p.STAGES[:-1]:
        out = stage(spark, out, SF).cache()
        assert out.columns == docs.columns
        now = {r.doc_id: r.text for r in out.collect()}
        if name == "quality_rules":
            assert set(now) == kept
        elif name == "near_dedup":
            sets = {}
            for i, text in seen.items():
                w = SPACED.findall(lowered(text))
                sets[i] = {tuple(w[j : j + min(5, len(w))]) for j in range(max(1, len(w) - 4))} if w else set()
            group = {i: i for i in sets}

            def root(i):
                while group[i] != i:
                    i = group[i]
                return i

            ids = sorted(sets)
            for n, a in enumerate(ids):
                for b in ids[n + 1 :]:
                    if sets[a] and 100 * len(sets[a] & sets[b]) >= 80 * len(sets[a] | sets[b]):
                        x, y = sorted((root(a), root(b)))
                        group[y] = x
            assert set(now) == {i for i in ids if root(i) == i}
        elif name == "decontamination":
            items = {r.item_id: r.text for r in spark.read.parquet(f"{SF}/benchmark.parquet").collect()}
            assert set(now) == set(seen) - {d for d, _ in weighted_hits(seen, items)}
        else:
            assert now == {i: t and pii.mask(t) for i, t in seen.items()}
        seen = now
    packed = p.STAGES[-1][1](spark, out, SF).collect()
    total = Counter()
    for r in packed:
        total[r.doc_id] += r.length
    assert total == {r.doc_id: r.doc_tokens for r in packed} and set(total) == set(seen)
