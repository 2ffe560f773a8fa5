"""What the perplexity bands of op3 reject among labelled rows, and that their sides are measured apart."""

import pytest

from spanlex.llm import common, perplexity

DIR = "/root/testdata/sf0.01"


def test_labelled_rows(spark):
    docs = common.table(spark, DIR, "documents").repartition(4)
    truth = {r.doc_id: r.quality for r in common.table(spark, DIR, "labels").collect()}
    rows = [(r.kept, truth[r.doc_id]) for r in perplexity.judge(docs).collect() if r.doc_id in truth and not r.base_failed]
    junk, good = ([k for k, q in rows if q == want] for want in (0, 1))
    print(f"junk kept {sum(junk)} of {len(junk)}, good lost {len(good) - sum(good)} of {len(good)}")
    assert sum(junk) <= 0.4 * len(junk) and sum(good) >= 0.95 * len(good)


def test_sides_apart(spark):
    rows = [("en", 1.0 - 0.02 * k) for k in range(50)] + [("en", 1.0 + 0.1 * k) for k in range(1, 50)]
    low, high = perplexity.bands(spark.createDataFrame(rows, "lang string, log_perplexity double"))["en"]
    assert high - 1 == pytest.approx(5 * (1 - low), rel=0.1)
