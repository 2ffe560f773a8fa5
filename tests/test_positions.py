"""Position lists in one pass."""

import random

import numpy as np
import pytest

from spanlex.functions.bounds import Bounds, Tau
from spanlex.operators import baselines, kernel, positions
from spanlex.plans import queries
from spanlex.plans.extract import derive, index_of


@pytest.mark.parametrize("rows", [1 << 21, 50])
def test_sweep_is_the_join(spark, monkeypatch, rows):
    for m in (kernel, positions.kernel):
        monkeypatch.setattr(m, "MOST_ROWS", rows)
    r = random.Random(5)
    words = [f"w{i}" for i in range(9)]
    entities = [(i, r.choices(words, k=r.randint(1, 5))) for i in range(25)]
    docs = [(d, r.choices([*words, "x", "y"], k=r.choice((0, 3, 40)))) for d in range(12)]
    e = spark.createDataFrame(entities, "entity_id long, tokens array<string>")
    d = spark.createDataFrame(docs, "doc_id long, tokens array<string>")
    ix = index_of(derive(e, spark.createDataFrame([(1, ["w1"], ["w2", "w3"])], "rule_id long, lhs array<string>, rhs array<string>")))
    taus = {t: Bounds(Tau.parse(t)) for t in ("0.6", "0.8", "1")}
    got = {x.tau: x for x in positions.sweep(d, ix.in_memory(), taus).groupBy("tau").sum("mentions", "scores").collect()}
    for t, b in taus.items():
        want = [x.score for x in baselines.extract_by_positions(d, ix.derived, b, ix.order).collect()]
        assert got[t]["sum(mentions)"] == len(want) > 0 and np.isclose(got[t]["sum(scores)"], sum(want))


def test_positions_sweep_shuffles_no_lists(spark, monkeypatch):
    """Neither lists nor documents are written: only the sums of tasks are exchanged."""
    monkeypatch.setattr(queries.baselines, "extract_by_positions", None)
    out = queries.queries()["positions_sweep"](spark, "/root/testdata/sf0.001")
    plan = out._jdf.queryExecution().executedPlan().toString()
    assert "Window" not in plan and "Join" not in plan and out.count() == 5
