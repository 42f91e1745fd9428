"""Training-data operators against plain Python on small tables with odd rows."""

from __future__ import annotations

import re
from hashlib import sha256

import pytest

pytest.importorskip("cohesion.llm")
from cohesion.llm import chat, near_dedup, pii, quality_rules, secrets  # noqa: E402

TEXTS = [None, "", "  ", "one", "The cat and the dog are at it. " * 20, "mail a.b@c.org or +49 30 1234567 at 10.0.0.256, 192.168.1.1", "card 4111 1111 1111 1111 é x@y"]


@pytest.fixture(scope="module")
def docs(spark):
    return spark.createDataFrame([(i, t, "x") for i, t in enumerate([*TEXTS, TEXTS[4]])], "doc_id long, text string, spans string")


def test_pii_base_spans(docs):
    got = {r.doc_id: r for r in pii.summary(docs).collect()}
    assert len(got) == len(TEXTS) + 1
    for i, text in enumerate(TEXTS):
        spans = [(k, m.start(), m.end()) for k, p in pii.BASE.items() for m in p.finditer(text or "") if pii.valid(k, m.group())]
        assert got[i].base_sha256 == sha256(",".join(f"{k}:{a}:{b}" for k, a, b in spans).encode()).hexdigest()
        assert [got[i][f"n_{k}"] for k in pii.BASE] == [sum(s[0] == k for s in spans) for k in pii.BASE]


def test_redaction_masks_and_keeps_columns(docs):
    out = pii.redacted(docs)
    assert out.columns == docs.columns
    texts = {r.doc_id: r.text for r in out.collect()}
    assert texts[0] is None and "192.168.1.1" not in texts[5] and "[email]" in texts[5]


def test_chat_round_trip(spark):
    rows = [(1, 0, "us\\er\n", "a <|im_end|> <\\| b"), (1, 1, "assistant", None), (2, 0, "assistant", "<|im_start|>assistant ok")]
    turns = spark.createDataFrame(rows, "conv_id long, turn long, role string, text string")
    got = {r.conv_id: [(t.role, t.text) for t in r.turns] for r in chat.read_back(chat.rendered(chat.folded(chat.turn_events(turns)))).collect()}
    assert got == {1: [("us\\er\n", "a <|im_end|> <\\| b"), ("assistant", "")], 2: [("assistant", "<|im_start|>assistant ok")]}


def test_near_duplicates_of_small_texts(docs):
    got = {r.doc_id: (r.n_shingles, r.component_id, r.kept) for r in near_dedup.near_duplicates(docs, 2).collect()}
    assert got[0] == (0, 0, True) and got[2] == (0, 2, True) and got[3] == (1, 3, True)
    assert got[7][1:] == (4, False)


def test_quality_counts(docs):
    got = {r.doc_id: r for r in quality_rules.summary(docs).collect()}
    assert got[0].n_words == 0 and got[0].base_failed and not got[0].kept
    assert got[4].n_words == len(re.findall(r"[^\x20\x09-\x0D]+", TEXTS[4])) and got[4].n_repeat_words == got[4].n_words


def test_secrets_cover_empty_and_null(docs):
    assert secrets.summary(docs).count() == len(TEXTS) + 1


def test_empty_tables(spark):
    none = spark.createDataFrame([], "doc_id long, text string")
    assert pii.summary(none).count() == quality_rules.summary(none).count() == near_dedup.near_duplicates(none, 2).count() == 0


@pytest.mark.parametrize("number", ["ES91 2100 0418 4502 0005 1332", "BE68 5390 0754 7034", "DE89370400440532013000", "NO93 8601 1117 947"])
@pytest.mark.parametrize("behind", ["", " EUR 500", " BIC GEBABEBB", " 5000 EUR", " ACCOUNT HOLDER", " BE68 5390 0754 7034", "."])
@pytest.mark.parametrize("before", ["", "IBAN: ", "AB13 3456 7890 "])
def test_account_number_ends_where_its_check_holds(before, number, behind):
    text = f"{before}{number}{behind}"
    found = [text[a:b] for k, a, b in pii.spans(text) if k == "iban"]
    assert found == [number, *([behind.strip()] if "BE68" in behind else [])]


@pytest.mark.parametrize("user, password", [("u", "p"), ("u", "p" * 65), ("u" * 65, "p:q"), ("é" * 5000, "!" * 100_000)])
def test_login_of_any_length(user, password):
    text = f"see ftp://a/b ://x:y z://{user}:{password}@host/ and more"
    assert [text[a:b] for k, a, b in pii.spans(text) if k == "login"] == [f"{user}:{password}"]
    assert pii.spans("://u:" * 20_000 + "@host") == [] == pii.spans("://" + "u" * 1_000_000)


def test_near_duplicates_by_text_where_doc_ids_repeat_or_lack(spark):
    def near(stem, n):  # n texts, each with one word of its own at the end
        return [" ".join([f"{stem}{i}" for i in range(30)] + [f"{stem}x{j}"]) for j in range(n)]

    a, b, c, d = near("a", 2), near("b", 2), near("c", 2), near("d", 2)
    lone = [" ".join(f"{s}{i}" for i in range(9)) for s in "pq"]
    rows = [(1, a[0]), (5, a[1]), (5, lone[0]), (7, lone[1]), (7, b[0]), (8, b[1]), (9, c[0]), (9, c[0]), (9, c[1]), (None, d[0]), (None, d[0]), (None, d[1]), (None, ""), (11, None), (11, None)]
    docs = spark.createDataFrame(rows, "doc_id long, text string").repartition(3)
    order = lambda r: (r[0] is None, r[0] or 0, r[1] or "")
    kept = sorted(((r.doc_id, r.text) for r in near_dedup.deduplicated(docs, 2).collect()), key=order)
    assert len(kept) == 9
    groups = [{(1, a[0])}, {(5, lone[0])}, {(7, lone[1])}, {(7, b[0])}, {(9, c[0]), (9, c[1])}, {(None, d[0]), (None, d[1])}, {(None, "")}, {(11, None)}]
    assert [sum(r in g for r in kept) for g in groups] == [1, 1, 1, 1, 1, 1, 1, 2] and kept == sorted((r for r in kept if any(r in g for g in groups)), key=order)
    got = sorted((r.doc_id or 0, r.n_shingles, r.component_id or 0, r.kept) for r in near_dedup.near_duplicates(docs, 2).collect())
    assert [r for r in got if r[0] in (1, 5, 7, 8)] == [(1, 30, 1, True), (5, 8, 5, True), (5, 30, 1, False), (7, 8, 7, True), (7, 30, 7, True), (8, 30, 7, False)]


def test_letters_alone_get_a_verdict_from_the_models(spark):
    rows = [(1, "key qZxLmPvTyRwKnBdHs end"), (2, "environmentally_responsible get_first_page_number"), (3, "z" * 24 + " " + "-" * 32), (4, "4952935900253052")]
    got = {r.doc_id: r.spans for r in secrets.summary(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert got == {1: "random:4:21", 2: "", 3: "", 4: ""}
