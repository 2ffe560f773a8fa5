"""Counts of mentions that are never listed."""

import random

import numpy as np
import pyarrow as pa
import pytest

from spanlex.operators import counting, evaluate, kernel
from spanlex.plans import queries
from spanlex.plans.extract import derive, extract_with_index, index_of

TAUS = ("0.5", "0.7", "0.9")


@pytest.mark.parametrize("match", ["exact", "overlap"])
@pytest.mark.parametrize("sliced", [False, True])
def test_counts_are_those_of_the_list(spark, monkeypatch, match, sliced):
    """Entities that differ in a rare token, in none, or have copies of a token; truth of entities that aren't there and beside what is found."""
    if sliced:
        monkeypatch.setattr(kernel, "SLICE_BYTES", 2000)
        monkeypatch.setattr(counting, "KNOWN_TOKENS", 2)
    r = random.Random(3)
    words = [f"w{i}" for i in range(6)]
    entities = [(i, [f"c{i % 40}", *r.choices(words, k=r.randint(1, 4))]) for i in range(90)] + [(90, ["w0", "w1"]), (91, ["w0", "w1"]), (92, ["c1", "c1", "w2"]), (93, []), (94, ["zz", "zz", "zz"])]
    rules = [(1, ["w1"], ["p", "q"]), (2, ["w2", "w3"], ["w5"])]
    docs = [(d, [t for _ in range(12) for t in [f"c{r.randint(0, 45)}", *r.choices([*words, "p", "q", "x", "zz"], k=r.randint(2, 5))]]) for d in range(12)] + [(12, []), (13, ["c1", "c1", "w2", "c1"])]
    truth = [(d, r.randint(0, 30), r.randint(1, 4), r.randint(0, 100)) for d in range(12) for _ in range(60)] + [(13, 0, 3, 92), (13, 0, 3, 92), (13, 1, 2, 999)]
    e = spark.createDataFrame(entities, "entity_id long, tokens array<string>")
    d = spark.createDataFrame(docs, "doc_id long, tokens array<string>")
    t = spark.createDataFrame(truth, "doc_id long, p int, l int, entity_id long")
    forms = derive(e, spark.createDataFrame(rules, "rule_id long, lhs array<string>, rhs array<string>"))
    found = extract_with_index(d, index_of(forms), TAUS[0], execution="kernel")
    got = {x.tau: tuple(x)[1:] for x in counting.quality_by_counts(d, forms, t, TAUS, match).collect()}
    for tau in TAUS:
        want = tuple(evaluate.quality(found.where(f"score >= {tau} - 1e-12"), t, match).first())
        assert got[tau] == want and want[0] > 0


@pytest.mark.parametrize("name", ["quality_orders_jaccard", "quality_orders_rule", "quality_orders_rule_overlap"])
def test_orders_list_no_mentions(spark, monkeypatch, name):
    """No query of the orders makes rows of mentions, which grow with the square of the table."""
    monkeypatch.setattr(queries, "extract_with_index", None)
    rows = queries.queries()[name](spark, "/root/testdata/sf0.001").collect()
    assert sorted(x.tau for x in rows) == ["0.7", "0.8", "0.9"] and all(x.n_found >= x.n_hit > 0 for x in rows)


def test_what_stands_for_own_tokens(spark):
    assert spark.sql("SELECT xxhash64('') AS h").first()["h"] == counting.NO_TOKEN


def test_common_words_bring_no_pairs(spark, monkeypatch):
    """Words that all entities share bring windows and classes together only with a rarer token: few pairs are verified."""
    pairs, real = [], kernel.Kernel._overlap
    monkeypatch.setattr(kernel.Kernel, "_overlap", lambda self, *a: pairs.append(len(a[1])) or real(self, *a))

    days = 50
    forms = [[counting.NO_TOKEN, 1000 + d, 1, 2, 3, 4] for d in range(days)]
    ix = counting._index(np.arange(days), pa.array([[f] for f in forms], pa.list_(pa.list_(pa.int64()))))
    own = kernel.Kernel(ix, counting.Bounds(counting.Tau.parse("0.7")), kernel.GROUPS)
    text = np.array([t for d in range(days) for t in (1000 + d, 1, 2, 3, 4, 9)])
    found = own.mentions(kernel.Batch(ix, text, np.array([0, len(text)])))
    assert len(found[0]) >= days and sum(pairs) < 5 * len(found[0])
