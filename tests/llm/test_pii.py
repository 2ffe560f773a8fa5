"""Personal data: the whole query against plain patterns, and what the trees add."""

import hashlib
import re

import pytest

from spanlex.llm import common, pii

DIR = "/root/testdata/sf0.01"


def plain(text):
    """Base spans by the contract's patterns as they stand."""
    digits = lambda m: re.sub("[^0-9]", "", m)
    rules = (
        ("email", r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+", lambda m: True),
        ("ip", r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)", lambda m: all(int(p) <= 255 for p in m.split("."))),
        ("card", r"[0-9]([\x20-]?[0-9])+", lambda m: 13 <= len(digits(m)) <= 19 and sum(sum(divmod(2 * int(c), 10)) if k % 2 else int(c) for k, c in enumerate(reversed(digits(m)))) % 10 == 0),
        ("phone", r"\+[0-9][\x20().0-9-]+[0-9]", lambda m: 9 <= len(digits(m)) <= 15),
    )
    return [(k, m.start(), m.end()) for k, pattern, ok in rules for m in re.finditer(pattern, text) if ok(m[0])]


def test_query_has_the_base_spans_of_plain_patterns(spark):
    texts = {r.doc_id: r.text or "" for r in common.table(spark, DIR, "documents").select("doc_id", "text").collect()}
    rows = pii.op2_pii(spark, DIR).collect()
    assert len(rows) == len(texts)
    for r in rows:
        own = plain(texts[r.doc_id])
        said = [f"{k}:{a}:{b}" for k, a, b in own]
        assert [r.n_email, r.n_ip, r.n_card, r.n_phone] == [sum(k == x for k, *_ in own) for x in pii.BASE_KINDS]
        assert r.base_sha256 == hashlib.sha256(",".join(said).encode()).hexdigest() and set(said) <= set(r.spans.split(","))


@pytest.fixture(scope="module")
def model():
    return pii.fit()


RIGHT = {
    "my ssn is 123-45-6789 ok": ("ssn", "123-45-6789"), "tel 030 1234567 bitte": ("local_phone", "030 1234567"), "host fe80::1 here": ("ipv6", "fe80::1"),
    "mail " + "x" * 700 + " (at) site (dot) com": ("masked_email", "x" * 700 + " (at) site (dot) com"), "card 4111 1111 1111 1112 was": ("card_typo", "4111 1111 1111 1112"),
    "konto DE89 3704 0044 0532 0130 00 x": ("iban", "DE89 3704 0044 0532 0130 00"),
}


@pytest.mark.parametrize("text", RIGHT)
def test_trees_add(model, text):
    assert [(pii.KINDS[k], text[a:b]) for k, a, b in pii.find_spans(text, model)] == [RIGHT[text]]


@pytest.mark.parametrize("text", ["at 12:30:45 it was", "order 9807915762804490 of it", "version 2023-10-11 of it", "isbn 978 3 16 148410 0", "page 12 of 40"])
def test_trees_refuse(model, text):
    assert pii.find_spans(text, model) == []


def test_thresholds_are_calibrated(model):
    for kind, r in model.report.items():
        print(kind, r)
        assert r["precision"] >= pii.PRECISION and r["recall"] >= 0.7
    assert sum(r["threshold"] < 1 for r in model.report.values()) >= 3


def test_mined_proposals_are_of_the_corpus_and_teach(spark, model):
    docs = common.table(spark, DIR, "documents")
    mined = pii.mine(docs)
    assert 0 < len(mined) <= pii.MINED and mined == pii.mine(docs.repartition(7))
    texts = [r.text or "" for r in docs.collect()]
    assert all(any(t in x for x in texts) for t, *_ in mined[:20])
    taught = pii.fit(mined)
    before, after = (sum(len(pii.find_spans(t, m)) for t, *_ in mined) for m in (model, taught))
    assert after <= before


def test_nothing_and_long(spark, model):
    docs = spark.createDataFrame([(1, None), (2, ""), (2, "tel 030 1234567"), (None, "1" * 200000), (4, "a@b.c " * 50000)], "doc_id long, text string")
    rows = {(r.doc_id, len(r.spans)) for r in pii.find_personal_data(docs, model=model).collect()}
    assert rows == {(1, 0), (2, 0), (2, 1), (None, 0), (4, 50000)}
    assert pii.find_personal_data(docs.limit(0)).count() == 0 and pii.mine(docs.limit(0)) == []
