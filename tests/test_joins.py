import datetime as dt
import random

import pytest
from pyspark.sql import functions as F

from spanlex.functions.bounds import Bounds, Tau
from spanlex.functions.text import tokenize
from spanlex.operators import baselines, joins
from spanlex.plans import workloads as W
from spanlex.plans.extract import derive, extract_with_index, index_of, load_index, write_index
from spanlex.streaming import state

T0 = dt.datetime(2024, 1, 1)


@pytest.mark.parametrize("width", [1, 7, 1000])
def test_overlapping_as_brute_force(spark, width):
    rng = random.Random(1)
    rows = list({(d, rng.randrange(40), rng.randrange(1, 9), rng.randrange(4)) for d in (1, 2) for _ in range(40)})
    got = sorted(map(tuple, joins.overlapping(spark.createDataFrame(rows, "doc_id long, p int, l int, entity_id long"), width).collect()))
    want = sorted((*a, *b[1:]) for a in rows for b in rows if a[0] == b[0] and a[3] != b[3] and (a[1], a[3]) < (b[1], b[3]) and b[1] < a[1] + a[2])
    assert got == want


@pytest.mark.parametrize("bucket", [60, 3600, 10**9])
def test_as_of_as_brute_force(spark, bucket):
    rng = random.Random(2)
    at = lambda: T0 + dt.timedelta(seconds=rng.randrange(0, 20_000, 50))
    left = [(i, rng.choice((1, 1, 1, 2, 3, None)), at() if rng.random() > 0.1 else None) for i in range(80)]
    right = [(rng.choice((1, 1, 1, 2, None)), at(), rng.choice((None, 1, 2, 3))) for _ in range(80)] + [(1, None, 9)]
    found = joins.as_of(spark.createDataFrame(left, "i int, k int, ts timestamp"), spark.createDataFrame(right, "k int, ts timestamp, v int"), "k", "ts", F.col("v"), bucket)

    def latest(k, t):
        return max(((x, v) for a, x, v in right if None not in (k, t, a, x, v) and a == k and x <= t), default=(None, None))[1]

    assert {r.i: r.found for r in found.collect()} == {i: latest(k, t) for i, k, t in left}


def test_as_of_empty(spark):
    left, right = spark.createDataFrame([(1, T0)], "k int, ts timestamp"), spark.createDataFrame([], "k int, ts timestamp, v int")
    assert [r.found for r in joins.as_of(left, right, "k", "ts", F.col("v")).collect()] == [None]
    assert joins.as_of(left.limit(0), right, "k", "ts", F.col("v")).count() == 0


def test_index_survives_writing(spark, tmp_path):
    e, r, docs = W.example(spark)
    ix = index_of(derive(e, r))
    write_index(ix, str(tmp_path / "ix"))
    for execution in ("kernel", "relational"):
        a, b = (sorted(map(tuple, extract_with_index(tokenize(docs), x, "0.7", execution=execution).select("doc_id", "p", "l", "entity_id", "overlap").collect())) for x in (ix, load_index(spark, str(tmp_path / "ix"))))
        assert a == b and len(a) == 11


def test_many_rules_as_brute_force(spark):
    e, r = W.bench(spark, "/root/testdata/sf0.001", 7, many=True)
    derived = derive(e.where("entity_id < 300"), r)
    docs = W.documents(spark, "/root/testdata/sf0.001").where("array_contains(tokens, 'the')").orderBy("doc_id").limit(6)
    key = lambda df: sorted((x.doc_id, x.p, x.l, x.entity_id, round(x.score, 6)) for x in df.collect())
    assert derived.groupBy("entity_id").count().agg(F.max("count")).first()[0] > 4
    assert key(extract_with_index(docs, index_of(derived), "0.6")) == key(baselines.brute_force(docs, derived, Bounds(Tau.parse("0.6"))))


def test_stream_state(spark, tmp_path):
    rows = [(1, T0), (1, T0 + dt.timedelta(hours=2)), (2, None), (1, T0 + dt.timedelta(hours=1)), (2, T0)]
    schema = "entity_id long, ts timestamp"
    spark.createDataFrame(rows, schema).repartition(3).write.parquet(str(tmp_path / "in"))
    stream = spark.readStream.schema(schema).option("maxFilesPerTrigger", 1).parquet(str(tmp_path / "in"))
    state.run_updates(state.first_and_last(stream, watermark="40 days"), str(tmp_path / "out"), str(tmp_path / "state"))
    last = {}
    for r in spark.read.schema(state.SPAN).parquet(str(tmp_path / "out")).collect():
        last[r.entity_id] = max(last.get(r.entity_id, (0,)), (r.n, r.first_ts, r.last_ts), key=lambda x: x[0])
    assert last == {1: (3, T0, T0 + dt.timedelta(hours=2)), 2: (2, T0, T0)}
