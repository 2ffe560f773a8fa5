import itertools
import random
from fractions import Fraction

import pytest

from spanlex.functions import measures
from spanlex.functions.bounds import Bounds, Tau, window_range
from spanlex.functions.text import segment, tokenize
from spanlex.operators import baselines, candidates, evaluate, kernel
from spanlex.operators.rules import combinations
from spanlex.plans import queries
from spanlex.plans import workloads as W
from spanlex.plans.extract import derive, extract_mentions, extract_with_index, index_of, save_postings
from spanlex.sources.tables import read_rules


@pytest.fixture(scope="module")
def example(spark):
    e, r, docs = W.example(spark)
    return index_of(derive(e, r)), tokenize(docs)


def key(df):
    return sorted((r.doc_id, r.p, r.l, r.entity_id, round(r.score, 6)) for r in df.collect())


def test_derived_sizes(example):
    ix, _ = example
    assert {r.entity_id: r["count"] for r in ix.derived.groupBy("entity_id").count().collect()} == {1: 1, 2: 2, 3: 4, 4: 3}


@pytest.mark.parametrize(("tau", "n"), [("0.6", 24), ("0.7", 11), ("0.8", 6), ("0.9", 3), ("1", 3)])
def test_example_counts(spark, example, tau, n):
    ix, docs = example
    want = key(baselines.brute_force(docs, ix.derived, Bounds(Tau.parse(tau))))
    assert len(want) == n
    for s in kernel.STRATEGIES:
        assert key(extract_with_index(docs, ix, tau, strategy=s, execution="kernel")) == want


def test_relational_and_positions(example):
    ix, docs = example
    b = Bounds(Tau.parse("0.7"))
    want = key(baselines.brute_force(docs, ix.derived, b))
    assert key(extract_with_index(docs, ix, "0.7", execution="relational")) == want
    assert key(baselines.extract_by_positions(docs, ix.derived, b)) == want


@pytest.mark.parametrize("strategy", kernel.STRATEGIES)
@pytest.mark.parametrize("semantics", ["bag", "set"])
def test_joins_are_the_kernel(spark, strategy, semantics):
    """Repeated tokens in entities and documents, where bags and sets differ."""
    rng = random.Random(4)
    e = spark.createDataFrame([(i, [rng.choice("abcdef") for _ in range(rng.randint(1, 4))]) for i in range(20)], "entity_id long, tokens array<string>")
    docs = spark.createDataFrame([(i, [rng.choice("abcdefxy") for _ in range(rng.randint(0, 20))]) for i in range(15)], "doc_id long, tokens array<string>")
    ix = index_of(derive(e, None))
    limit = 7 if semantics == "set" else None
    got, want = (key(extract_with_index(docs, ix, "0.7", strategy=strategy, semantics=semantics, max_window=limit, execution=x)) for x in ("relational", "kernel"))
    assert got == want and got


def test_every_combination(spark):
    """policy="all" against every way to rewrite, on overlapping and nested sites."""
    rules = [(1, ["a", "b"], ["x"]), (2, ["b", "c"], ["y", "z"]), (3, ["c"], ["u"]), (4, ["a"], ["v", "w"]), (5, ["a", "b", "c"], ["q"])]
    entities = [(1, list("abc")), (2, list("abcab")), (3, list("d")), (4, list("cc"))]
    e = spark.createDataFrame(entities, "entity_id long, tokens array<string>")
    r = spark.createDataFrame(rules, "rule_id long, lhs array<string>, rhs array<string>")
    got = {i: set() for i, _ in entities}
    for x in derive(e, r, policy="all").collect():
        got[x.entity_id].add(tuple(x.tokens))
    assert got == {i: measures.rewrites(t, [(a, b) for _, a, b in rules]) for i, t in entities}
    spans = [(0, 2), (1, 3), (2, 3), (0, 1), (0, 3)]
    assert len(list(combinations(3, spans))) == sum(all(p[1] <= q[0] or q[1] <= p[0] for p, q in itertools.combinations(c, 2)) for k in range(6) for c in itertools.combinations(spans, k))
    with pytest.raises(Exception, match="more than 2 derived"):
        derive(e, r, policy="all", max_derived=2).collect()
    assert derive(e, r, policy="all", max_derived=2, on_overflow="truncate").groupBy("entity_id").count().where("count > 2").count() == 0


def test_index_of_nothing_and_numbers(spark, example, tmp_path):
    from spanlex.plans.extract import load_index, write_index

    ix, docs = example
    write_index(ix, f"file://{tmp_path}/index")
    again = load_index(spark, f"file://{tmp_path}/index")
    assert (again.shortest, again.longest, again.text_bytes, again.n_forms) == (ix.shortest, ix.longest, ix.text_bytes, ix.n_forms)
    assert key(extract_with_index(docs, again, "0.7")) == key(extract_with_index(docs, ix, "0.7", execution="relational")) == key(extract_with_index(docs, again, "0.7", execution="relational"))


def test_university_postings(example):
    ix, _ = example
    rows = ix.postings.where("token = 'university'").collect()
    assert {r.n for r in rows} == {4} and sorted(e.pos for r in rows for e in r.entries) == [2, 2, 2, 3, 3]


def test_deltas_replay(example):
    ix, docs = example
    fronts = candidates.window_prefixes(docs, ix.order, 2, 6, Bounds(Tau.parse("0.7")))
    again = candidates.replay(candidates.deltas(fronts), fronts.select("doc_id", "p", "l").distinct())
    assert sorted(map(tuple, again.collect())) == sorted(map(tuple, fronts.select("doc_id", "p", "l", "rank").collect()))


def test_cost_by_joins_is_that_of_the_kernel(spark, example):
    """The count of entries by its definition over joins, and that of the kernel."""
    ix, docs = example
    b = Bounds(Tau.parse("0.7"))
    low, high = window_range(b, ix.shortest, ix.longest)
    row = evaluate.accessed_entries(docs, ix.order, ix.postings, b, low, high, ix.longest).first().asDict()
    assert {x: kernel.run(docs, ix.in_memory(), b, x, output="accessed").first().entries for x in kernel.STRATEGIES} == {x: row[x] for x in kernel.STRATEGIES}


def test_bucketed_postings_are_joined_where_they_are(spark, example):
    ix, _ = example
    spark.sql("DROP TABLE IF EXISTS postings_by_token")
    save_postings(ix, "postings_by_token", 4)
    try:
        t = spark.table("postings_by_token")
        both = t.join(t.select("token", "entity_id").withColumnRenamed("entity_id", "other").hint("merge"), "token")
        assert "Exchange" not in both._jdf.queryExecution().executedPlan().toString() and t.count() == ix.postings.count()
    finally:
        spark.sql("DROP TABLE postings_by_token")


def test_rule_files(spark, tmp_path):
    (tmp_path / "r.tsv").write_text("New York\tNY\t0.5\nUniv.\tUniversity\n\tx\n")
    (tmp_path / "r.csv").write_text("New York,NY,0.5\nUniv.,University\n")
    (tmp_path / "r.json").write_text('{"lhs": "New York", "rhs": "NY", "weight": 0.5}\n{"lhs": "Univ.", "rhs": "University"}\n')
    (tmp_path / "r.txt").write_text("New York <=> NY\nnothing\nUniv. <=> University\n")
    want = [(["new", "york"], ["ny"], 0.5), (["univ"], ["university"], 1.0)]
    for f in ("tsv", "csv", "json"):
        assert sorted((r.lhs, r.rhs, r.weight) for r in read_rules(spark, f"file://{tmp_path}/r.{f}", f).collect()) == want
    assert sorted((r.lhs, r.rhs) for r in read_rules(spark, f"file://{tmp_path}/r.txt", "text").collect()) == [x[:2] for x in want]


def test_approximate_counts(spark):
    from spanlex.plans.surface import q_approximate

    for r in q_approximate(spark, "/root/testdata/sf0.001").collect():
        assert abs(r.approximate - r.exact) <= 0.1 * r.exact and abs(r.by_sketch - r.exact) <= 0.1 * r.exact


def test_replay_over_gaps(spark):
    """Tokens leave at lengths whose windows are not listed."""
    rows = [(1, 0, 2, 5), (1, 0, 4, 6), (1, 0, 4, 5), (1, 1, 3, 7)]
    fronts = spark.createDataFrame(rows, "doc_id long, p int, l int, rank int")
    again = candidates.replay(candidates.deltas(fronts), fronts.select("doc_id", "p", "l").distinct())
    assert sorted(map(tuple, again.collect())) == sorted(rows)


def test_fuzzy_extraction_is_the_definition(spark):
    e = spark.createDataFrame([(1, ["auckland", "nz", "data"]), (2, ["university", "press"]), (3, ["amazon"])], "entity_id long, tokens array<string>")
    texts = ["the aukland nz data school", "universty press of amazn", "press university", "amazon nz auckland data", "", "datas nz"]
    docs = spark.createDataFrame([(i, t.split()) for i, t in enumerate(texts)], "doc_id long, tokens array<string>")
    for tau in ("0.6", "0.8"):
        want = []
        for i, t in enumerate(texts):
            t = t.split()
            for p in range(len(t)):
                for l in range(1, len(t) - p + 1):
                    for r in e.collect():
                        score = measures.fuzzy_jaccard(r.tokens, t[p : p + l])
                        if score >= Fraction(tau):
                            want.append((i, p, l, r.entity_id, round(float(score), 6)))
        assert want and key(baselines.fuzzy_extract(docs, e, tau)) == sorted(want)


def test_empty_inputs(spark):
    e = spark.createDataFrame([], "entity_id long, tokens array<string>")
    docs = spark.createDataFrame([(1, None), (2, "")], "doc_id long, text string")
    assert extract_mentions(docs, e, None, "0.8").count() == 0


def test_offsets_and_segments(spark):
    docs = spark.createDataFrame([(1, "A b--cd, e"), (2, None)], "doc_id long, text string")
    rows = {r.doc_id: r for r in tokenize(docs, keep_offsets=True).collect()}
    assert rows[1].tokens == ["a", "b", "cd", "e"] and rows[1].offsets == [0, 2, 5, 9] and rows[2].tokens == []
    parts = sorted(map(tuple, segment(tokenize(docs), 3, 1).select("doc_id", "segment_start", "own_length", "tokens").collect()))
    assert parts[0] == (1, 0, 3, ["a", "b", "cd", "e"]) and parts[1] == (1, 3, 1, ["e"])


def test_table_function(spark, example):
    from spanlex.functions.table_functions import register_extract

    ix, docs = example
    register_extract(spark, ix.in_memory(), "mentions_of")
    got = spark.sql("SELECT doc_id, m.* FROM {docs}, LATERAL mentions_of(tokens, transform(tokens, t -> xxhash64(t)), '0.7') m", docs=docs)
    assert key(got) == key(extract_with_index(docs, ix, "0.7"))
    assert spark.sql("SELECT * FROM mentions_of(CAST(NULL AS array<string>), CAST(NULL AS array<bigint>), '0.7')").count() == 0


def test_weights(spark, example):
    from spanlex.operators.verify import verify_weighted

    ix, docs = example
    b = Bounds(Tau.parse("0.8"))
    found = kernel.run(docs, ix.in_memory(), b, output="candidates")
    want = key(extract_with_index(docs, ix, "0.8"))
    weigh = lambda w: spark.createDataFrame([(i, w) for i in range(1, 6)], "rule_id long, weight double")
    assert key(verify_weighted(found, docs, ix.derived, weigh(1.0), b)) == want
    assert {m[3] for m in key(verify_weighted(found, docs, ix.derived, weigh(0.1), b))} == {1}


@pytest.mark.parametrize("strategy", kernel.STRATEGIES)
def test_candidate_queries_shuffle_no_windows(spark, strategy):
    """While the index fits in memory, windows never leave their task, and the rows are those of the joins."""
    d = "/root/testdata/sf0.001"
    got = queries.queries()[f"candidates_{strategy}"](spark, d)
    assert "Generate" not in got._jdf.queryExecution().executedPlan().toString()
    ix, b, low, high = queries._setup(spark, d)
    want = candidates.generate(W.documents(spark, d), ix.order, ix.postings, b, low, high, ix.longest, strategy)
    rows = lambda x: sorted(tuple(r) for r in x.collect())
    assert rows(got) == rows(want)


@pytest.mark.parametrize("semantics", ["bag", "set"])
@pytest.mark.parametrize(("tau", "measure"), [("0.4", "jaccard"), ("0.7", "jaccard"), ("0.8", "dice"), ("0.9", "cosine"), ("2", "overlap")])
def test_groups_are_the_joins(spark, monkeypatch, semantics, tau, measure):
    """Groups of tokens lose nothing: repeated tokens, forms of one token, more copies than groups tell apart, and many slices."""
    monkeypatch.setattr(kernel, "SLICE_BYTES", 300)
    rng = random.Random(5)
    e = [(i, [rng.choice("abcdef") for _ in range(rng.randint(1, 6))]) for i in range(25)] + [(50, ["a"] * 11), (51, ["a"] * 9 + ["b"])]
    docs = [(i, [rng.choice("abcdefxy") for _ in range(rng.randint(0, 25))]) for i in range(12)] + [(20, ["a"] * 14 + ["b"] * 3), (21, [])]
    ix = index_of(derive(spark.createDataFrame(e, "entity_id long, tokens array<string>"), None))
    assert len(list(ix.slices())) > 2
    d = spark.createDataFrame(docs, "doc_id long, tokens array<string>")
    limit = 12 if semantics == "set" or measure == "overlap" else None
    got, want = (sorted(tuple(r) for r in extract_with_index(d, ix, tau, measure=measure, semantics=semantics, max_window=limit, **o).collect()) for o in ({"strategy": "groups"}, {"execution": "kernel"}))
    assert got == want and got


@pytest.mark.parametrize("truth", [W.truth, W.conversations_truth])
def test_truth_sends_pieces_not_documents(spark, truth):
    """The join of places and chunks has the tokens of the chunk as its key; no place carries its document."""
    plan = truth(spark, "/root/testdata/sf0.001")._jdf.queryExecution().optimizedPlan().toString()
    joins = [x for x in plan.splitlines() if "Join Inner" in x]
    assert joins and all("chunk#" in x for x in joins)


def test_quality_extracts_once(spark, monkeypatch):
    """Three thresholds and all counts come from one extraction."""
    calls, real = [], queries.extract_with_index
    monkeypatch.setattr(queries, "extract_with_index", lambda *a, **o: calls.append(a) or real(*a, **o))
    rows = queries.queries()["quality_conversations_rule"](spark, "/root/testdata/sf0.001").collect()
    assert len(rows) == 3 and len(calls) == 1


def test_bytes_of_an_index_follow_from_counts(spark, monkeypatch):
    from spanlex.operators import kernel

    e = spark.createDataFrame([(1, ["a", "b", "a"]), (2, ["b", "c"]), (7, ["d"])], "entity_id long, tokens array<string>")
    r = spark.createDataFrame([(1, ["b"], ["x", "y"]), (2, ["d"], ["a"])], "rule_id long, lhs array<string>, rhs array<string>")
    for entities in (e, e.limit(0)):
        ix = index_of(derive(entities, r))
        m, size = ix.in_memory(), ix.array_bytes()
        assert size["all"] == m.nbytes
        assert size["plain"] == sum(getattr(m, x).nbytes for x in ("plain_at", "plain_n", "plain_place", "plain_entity"))
        assert size["clustered"] == sum(getattr(m, x).nbytes for x in ("list_at", "list_n", "list_entity", "list_least", "list_entries"))
    # An index beyond what a task may hold is measured, too.
    monkeypatch.setattr(kernel, "BROADCAST_BYTES", 0)
    assert not index_of(derive(e, r)).fits_in_memory and index_of(derive(e, r)).array_bytes()["all"] > 0


def test_fuzzy_extraction_of_repeats_and_many_likenesses(spark, monkeypatch):
    """Tokens that resemble several others, stand more than once on either side and come in slices."""
    rng = random.Random(5)
    words = ["abcde", "abcdx", "abcdef", "bcdef", "d1001", "d1002", "d1012", "s1", "zz", "é̂abcd"]
    e = [(i, [rng.choice(words) for _ in range(rng.randint(1, 6))]) for i in range(25)]
    docs = [(i, [rng.choice([*words, "other"]) for _ in range(rng.randint(0, 14))]) for i in range(12)]
    frames = spark.createDataFrame(docs, "doc_id long, tokens array<string>"), spark.createDataFrame([*e, (99, [])], "entity_id long, tokens array<string>")
    for tau in ("0.7", "0.8"):
        want = [(i, p, l, k, round(float(x), 6)) for i, t in docs for p in range(len(t)) for l in range(1, len(t) - p + 1) for k, form in e if (x := measures.fuzzy_jaccard(form, t[p : p + l])) >= Fraction(tau)]
        for most in (kernel.SLICE_BYTES, 2000):
            monkeypatch.setattr(kernel, "SLICE_BYTES", most)
            found = baselines.fuzzy_extract(*frames, tau)
            assert key(found) == sorted(want) and want
            # Places and entities aren't joined as rows.
            assert "Join" not in found._jdf.queryExecution().toString()


def test_windows_of_long_documents_come_in_pieces(spark):
    """Windows over the edges of pieces are those of whole documents, and no row of a window holds a document."""
    from pyspark.sql import functions as F

    rng = random.Random(6)
    e = spark.createDataFrame([(i, [rng.choice("abcdefgh") for _ in range(3)]) for i in range(9)], "entity_id long, tokens array<string>")
    sizes = (0, 1, 2, 63, 64, 65, 66, 128, 131, 300)
    docs = spark.createDataFrame([(n, [rng.choice("abcdefghxyz") for _ in range(n)]) for n in sizes], "doc_id long, tokens array<string>")
    ix, b = index_of(derive(e, None)), Bounds(Tau.parse("0.8"))
    got, want = (key(extract_with_index(docs, ix, "0.8", execution=x)) for x in ("relational", "kernel"))
    assert got == want and got
    pieces = candidates.window_prefixes(docs, ix.order, *window_range(b, 3, 3), b)
    plan = pieces._jdf.queryExecution().optimizedPlan().toString()
    assert not any("explode(sequence(0, (size(valid" in line for line in plan.splitlines()), plan
    assert pieces.agg(F.max("p")).first()[0] > 2 * candidates.PIECE


def test_words_are_matched_like_the_definition():
    """Likeness of words to tokens of a dictionary, with edits at every place and beyond ASCII."""
    import pyarrow as pa

    from spanlex.operators import fuzzy

    rng = random.Random(7)
    known = list(dict.fromkeys("".join(rng.choice("abé") for _ in range(rng.randint(1, 16))) for _ in range(60)))
    words = list(dict.fromkeys([*known[:9], "", *("".join(c if rng.random() < 0.85 else rng.choice(["", "x", c + "é", "b\U00010348"]) for c in rng.choice(known)) for _ in range(400))]))
    for delta in ("0.8", "0.55", "1"):
        like = fuzzy.Likeness(pa.array(known), Fraction(delta))
        got = [(words[w], known[t], Fraction(int(same), int(of))) for w, t, same, of in zip(*like.rows(pa.array(words)), strict=True)]
        want = [(w, t, x) for w in words for t in known if (x := measures.edit_similarity(w, t)) >= Fraction(delta)]
        assert sorted(got) == sorted(want) and len(want) >= 9


def test_fuzzy_quality_takes_one_pass(spark, tmp_path):
    """Findings and truth come from one pass over documents, which are cut into tokens once and brought together as counts only."""
    from pyspark.sql import functions as F

    import __spark_entry__ as entry
    from spanlex.operators import evaluate
    from spanlex.plans import workloads as W

    words = [f"{a}{b}word" for a in "abcd" for b in "efghi"]
    rng = random.Random(8)
    items = [(i, " ".join(rng.choice(words) for _ in range(22))) for i in range(6)]
    texts = [None, "", *(" ".join(rng.sample(t.split(), 3) + t.split()[k : k + 9] + [t.split()[0][:-1]]) for _, t in items for k in (0, 5, 9))]
    spark.createDataFrame(items, "item_id long, text string").write.parquet(f"{tmp_path}/benchmark.parquet")
    spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string").write.parquet(f"{tmp_path}/documents.parquet")
    d = str(tmp_path)
    got = entry.queries()["quality_fuzzy"](spark, d)
    plan = got._jdf.queryExecution().optimizedPlan().toString()
    assert "Join" not in plan and plan.count("documents") <= 1 and plan.count("regexp_extract_all") == 1, plan
    found = baselines.fuzzy_extract(W.documents(spark, d), W.bench(spark, d)[0], "0.7")
    want = [(t, *evaluate.quality(found.where(F.col("score") >= float(t) - 1e-12), W.truth(spark, d)).first()) for t in ("0.7", "0.8", "0.9")]
    assert sorted(map(tuple, got.collect())) == want and all(x[1] and x[2] and x[3] for x in want)


def test_fuzzy_extraction_finds_sequences_as_they_are(spark):
    """Beside the fuzzy ones: of several lengths, nested, twice the same, over repeats, with nulls, never over the end of a document."""
    docs = [(1, ["a", "b", "a", "b", "c"]), (2, ["c", "a"]), (3, ["b", None, "c"]), (4, []), (5, None)]
    exact = [(1, ["a", "b"]), (2, ["a", "b", "a"]), (3, ["a", "b"]), (4, ["c"]), (5, ["c", "b"]), (6, []), (7, ["b", "c"])]
    rows = "doc_id long, tokens array<string>", "entity_id long, tokens array<string>"
    e = spark.createDataFrame([(8, ["abcde"])], rows[1])
    for entities in (e, e.where("false")):
        got = baselines.fuzzy_extract(spark.createDataFrame(docs, rows[0]), entities, "0.8", exact=spark.createDataFrame(exact, rows[1]))
        want = [(i, p, len(s), k, None) for i, t in docs for k, s in exact if s for p in range(len(t or [])) if t[p : p + len(s)] == s]
        assert sorted(map(tuple, got.collect())) == sorted(want)


def test_fuzzy_windows_hold_enough_tokens(monkeypatch):
    """Windows around two tokens of an entity are made only where they hold something like as many of its tokens as their length asks for."""
    import numpy as np

    from spanlex.operators import fuzzy

    made, real = [], fuzzy.FuzzyKernel._windows
    monkeypatch.setattr(fuzzy.FuzzyKernel, "_windows", lambda self, *a: (made.append(real(self, *a)), made[-1])[1])
    rng = random.Random(4)
    rows = [[at + rng.randrange(k) for at, k in ((0, 8), (8, 8), (16, 6), (22, 30), (52, 40))] for _ in range(2000)]
    index = fuzzy.FuzzyIndex(np.arange(2000), np.arange(2001) * 5, np.array(rows).ravel(), 92)
    own = fuzzy.FuzzyKernel(index, Bounds(Tau.parse("0.7")))
    same = np.arange(92)
    own.meet(fuzzy.Near.make((same, same, np.ones(92, np.int64), np.ones(92, np.int64)), 92))
    text = np.array(rows[:300]).ravel()
    p, l, e, score = own.mentions(text, np.array([0, len(text)]))
    want = {(x, n, k) for x in range(len(text)) for n in range(2, 9) if x + n <= len(text) for k in _likely(rows, text[x : x + n]) if 10 * (o := measures.overlap(rows[k], text[x : x + n].tolist(), "bag")) >= 7 * (5 + n - o)}
    assert set(zip(p.tolist(), l.tolist(), e.tolist(), strict=True)) == want and len(p) == len(want) > 300
    assert sum(map(len, made)) < 3 * len(want)


def _likely(rows, window):
    """Rows that hold at least three of the tokens of a window."""
    held = set(window.tolist())
    return [k for k, r in enumerate(rows) if len(held.intersection(r)) > 2]
