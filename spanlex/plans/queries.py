"""Queries by name over a folder of tables, with the SQL that must give the same rows."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions import bounds as B
from ..functions import measures
from ..functions.table_functions import register_extract
from ..functions.text import tokenize
from ..operators import baselines, candidates, counting, derive, evaluate, kernel, positions, verify
from ..operators import rules as R
from ..session import cut, shared_path, ship
from ..sources.tables import table, visible_text
from ..streaming.extract import extract_stream, run_once
from . import workloads as W
from .extract import Index, extract_with_index, index_of, load_index, write_index
from .extract import derive as derive_forms

TAUS = (60, 70, 75, 80, 85, 90, 100)
Query = Callable[[SparkSession, str], DataFrame]


def _derived(s: SparkSession, d: str, k: int = 4, rules: bool = True) -> DataFrame:
    e, r = W.bench(s, d, k)
    return derive_forms(e, r if rules else None)


_indexes: dict[tuple, Index] = {}
#: (entities, rules, documents) and truth of each corpus.
CORPORA = {"part": (W.part, W.part_truth, W.part_sql), "conversations": (W.conversations, W.conversations_truth, W.conversations_sql), "orders": (W.orders, W.orders_truth, W.orders_sql)}
#: Thresholds of the sweeps.
SWEEP = ("0.7", "0.75", "0.8", "0.85", "0.9")


def _cached(s: SparkSession, key: tuple, make: Callable[[], DataFrame]) -> Index:
    """The offline stage, done once per session, folder and dictionary; thresholds come later."""
    key = (s.sparkContext.applicationId, *key)
    if key not in _indexes:
        _indexes[key] = index_of(make())
    return _indexes[key]


def _index(s: SparkSession, d: str, k: int = 4, rules: bool = True) -> Index:
    return _cached(s, (d, k, rules), lambda: _derived(s, d, k, rules))


def corpus_index(s: SparkSession, d: str, name: str, rules: bool = True, fifths: int = 5) -> Index:
    """Index over the entities of a corpus, or over the first fifths of them by id."""

    def make() -> DataFrame:
        e, r, _ = CORPORA[name][0](s, d)
        return derive_forms(e.where(F.pmod("entity_id", F.lit(5)) < fifths) if fifths < 5 else e, r if rules else None)

    return _cached(s, (d, name, rules, fifths), make)


def _mentions(s: SparkSession, d: str, tau: object = "0.8", k: int = 4, rules: bool = True, **options: object) -> DataFrame:
    return extract_with_index(W.documents(s, d), _index(s, d, k, rules), tau, **options)


def _rows(m: DataFrame) -> DataFrame:
    return m.select("doc_id", "p", "l", "entity_id", F.round("score", 6).alias("score"))


def _extract(tau: object, **options: object) -> Query:
    return lambda s, d: _rows(_mentions(s, d, tau, **options))


def _form(c: str = "tokens"):  # noqa: ANN202
    return F.array_join(c, " ")


def _index_parts(s: SparkSession, d: str) -> tuple[DataFrame, DataFrame]:
    ix = _index(s, d)
    return ix.derived, ix.order


def _setup(s: SparkSession, d: str, tau: str = "0.8"):  # noqa: ANN202
    ix = _index(s, d)
    b = B.Bounds(B.Tau.parse(tau))
    return ix, b, *B.window_range(b, ix.shortest, ix.longest)


def q_tokenize(s, d):
    return W.documents(s, d).select("doc_id", F.posexplode("tokens").alias("pos", "token"))


def q_applicable(s, d):
    e, r = W.bench(s, d)
    return R.applicable_rules(e, r).select("entity_id", "rule_id", "direction", "start", "stop", _form("replacement").alias("replacement"))


def q_sites(s, d):
    e, r = W.bench(s, d)
    return R.rule_sites(R.applicable_rules(e, r)).select("entity_id", "start", "stop", "weight")


def q_edges(s, d):
    e, r = W.bench(s, d, 7, many=True)
    return R.site_edges(R.rule_sites(R.applicable_rules(e, r)))


def _many_sites(s, d):
    """Sites of seven-word entities to which many rules apply; some overlap."""
    e, r = W.bench(s, d, 7, many=True)
    return R.rule_sites(R.applicable_rules(e, r))


def q_greedy(s, d):
    return R.select_sites(_many_sites(s, d)).select("entity_id", F.explode("sites").alias("x")).select("entity_id", "x.start", "x.stop", "x.weight")


def q_exact_sites(s, d):
    """The greatest weight of disjoint sites of an entity, beside that of the greedy choice."""
    total = lambda policy, name: R.select_sites(_many_sites(s, d), policy).select("entity_id", F.aggregate("sites", F.lit(0), lambda a, x: a + x["weight"]).cast("long").alias(name))
    return total("exact", "weight").join(total("greedy", "greedy"), "entity_id")


def q_all_forms(s, d):
    """Forms of every entity under every combination of disjoint sites."""
    e, r = W.bench(s, d, 7, many=True)
    return derive_forms(e, r, "all").groupBy("entity_id").agg(F.count("*").alias("forms"), F.max("n").alias("longest"))


def q_derived(s, d):
    return _derived(s, d).select("entity_id", _form().alias("form"), "n")


def q_order(s, d):
    return _index_parts(s, d)[1].select("token", "freq", "rank")


def q_positions(s, d):
    derived, order = _index_parts(s, d)
    return derive.token_positions(derived, order).join(derived.select("derived_id", _form().alias("form")), "derived_id").select("entity_id", "form", "n", "token", "pos")


def q_postings(s, d):
    derived, order = _index_parts(s, d)
    return derive.build_postings(derived, order, clustered=False).groupBy("token", "n").agg(F.count("*").alias("entries"), F.countDistinct("entity_id").alias("origins"), F.min("pos").alias("min_pos"))


def q_clustered(s, d):
    derived, order = _index_parts(s, d)
    return derive.build_postings(derived, order).select("token", "n", "entity_id", "min_pos", F.size("entries").cast("long").alias("entries"))


def q_window_range(s, d):
    ix = _index(s, d)
    rows = [(t, *B.window_range(B.Bounds(B.Tau.parse((t, 100))), ix.shortest, ix.longest)) for t in TAUS]
    return s.createDataFrame(rows, "tau int, low int, high int")


def q_valid(s, d):
    _, order = _index_parts(s, d)
    marked = derive.mark_valid(q_tokenize(s, d), order)
    return marked.groupBy("doc_id").agg(F.count("*").alias("n_tokens"), F.count("rank").alias("n_valid"))


def q_windows(s, d):
    _, _, low, high = _setup(s, d)
    return candidates.enumerate_windows(W.documents(s, d), low, high).groupBy("doc_id").agg(F.count("*").alias("n_windows"), F.max("l").alias("longest"))


def q_candidates(strategy: str) -> Query:
    """Candidates of a strategy: in one narrow pass, or by joins where the index is beyond what every task may hold."""

    def q(s, d):
        ix, b, low, high = _setup(s, d)
        docs = W.documents(s, d)
        if ix.fits_in_memory:
            return kernel.run(docs, ix.in_memory(), b, strategy, output="candidates")
        return candidates.generate(docs, ix.order, ix.postings, b, low, high, ix.longest, strategy)

    return q


def q_deltas(s, d):
    ix, b, low, high = _setup(s, d)
    return candidates.deltas(candidates.window_prefixes(W.documents(s, d), ix.order, low, high, b))


def q_origins(s, d):
    """Origins among the candidates of a document, each once for a window however many of its forms match."""
    return q_candidates("deferred")(s, d).groupBy("doc_id").agg(F.count("*").alias("pairs"), F.countDistinct("entity_id").alias("origins"))


def q_replay(s, d):
    ix, b, low, high = _setup(s, d)
    fronts = candidates.window_prefixes(W.documents(s, d), ix.order, low, high, b)
    return candidates.replay(candidates.deltas(fronts), fronts.select("doc_id", "p", "l").distinct())


def q_substring_postings(s, d):
    ix, b, low, high = _setup(s, d)
    out = candidates.substring_postings(candidates.window_prefixes(W.documents(s, d), ix.order, low, high, b))
    return out.select("doc_id", "rank", "l", F.size("starts").cast("long").alias("n_starts"))


def q_exact(s, d):
    e, _ = W.bench(s, d)
    return baselines.exact_match(W.documents(s, d), e)


def q_positions_baseline(s, d):
    ix = _index(s, d)
    return _rows(baselines.extract_by_positions(W.documents(s, d), ix.derived, B.Bounds(B.Tau.parse("0.8")), ix.order))


def q_brute_example(s, d):
    """Mentions of the names of parts, with rules for their words, in the different names with types, by the definition alone."""
    names = W.part_names(s, d).withColumnRenamed("id", "entity_id")
    forms = cut(derive_forms(names, W.part_word_rules(s)))
    return _rows(baselines.brute_force(W.part_names(s, d, typed=True).withColumnRenamed("id", "doc_id"), forms, B.Bounds(B.Tau.parse("0.7"))))


def q_fuzzy(s, d):
    e, _ = W.bench(s, d)
    return _rows(baselines.fuzzy_extract(W.documents(s, d, dealt=True), e, "0.8", dealt=True))


def _fuzzy_quality(s, d, corpus: str | None) -> DataFrame:
    """The same for the fuzzy measure, in one pass over documents; without a corpus it finds the truth, too."""
    if corpus:
        entities, _, docs = CORPORA[corpus][0](s, d)
        truth = CORPORA[corpus][1](s, d).select("doc_id", "p", "l", "entity_id", F.lit(None).cast("double").alias("score"))
        rows = baselines.fuzzy_extract(docs, entities, "0.7").unionByName(truth)
    else:
        rows = baselines.fuzzy_extract(W.documents(s, d, dealt=True), W.bench(s, d)[0], "0.7", exact=W.chunks(s, d, 4), dealt=True)
    return evaluate.quality_by_score(rows, ("0.7", "0.8", "0.9"))


def q_quality(kind: str, match: str = "exact", corpus: str | None = None) -> Query:
    """Precision, recall and F at three thresholds; without a corpus, of the benchmark's dictionary in documents."""

    def q(s, d):
        if kind == "fuzzy":
            return _fuzzy_quality(s, d, corpus)
        truth = CORPORA[corpus][1](s, d) if corpus else W.truth(s, d)
        if corpus == "orders":  # mentions grow with the square of the table
            entities, rules, docs = W.orders(s, d)
            forms = cut(derive_forms(entities, rules if kind == "rule" else None).select("entity_id", "tokens"))
            return counting.quality_by_counts(docs, forms, truth, ("0.7", "0.8", "0.9"), match)
        truth = cut(truth)
        docs = CORPORA[corpus][0](s, d)[2] if corpus else W.documents(s, d)
        # What is found at the least threshold, with its best scores, holds what is found at the others.
        ix = corpus_index(s, d, corpus, kind == "rule") if corpus else _index(s, d, 4, kind == "rule")
        every = cut(extract_with_index(docs, ix, "0.7", strategy=kernel.GROUPS))
        out = None
        for tau in ("0.7", "0.8", "0.9"):
            found = every.where(F.col("overlap") * _RATIOS[tau][1] >= F.col("union_size") * _RATIOS[tau][0])
            one = evaluate.quality(found, truth, match).select(F.lit(tau).alias("tau"), "*")
            out = one if out is None else out.unionByName(one)
        return out

    return q


def _stacked(parts: list[DataFrame]) -> DataFrame:
    out = parts[0]
    for p in parts[1:]:
        out = out.unionByName(p)
    return out


def q_strategies(s, d):
    """Mentions of each strategy at five thresholds."""
    docs, ix = cut(W.documents(s, d)), _index(s, d)
    return _stacked([extract_with_index(docs, ix, t, strategy=x, execution="kernel").agg(F.lit(t).alias("tau"), F.lit(x).alias("strategy"), F.count("*").alias("mentions"), F.round(F.sum("score"), 4).alias("scores")) for t in SWEEP for x in kernel.STRATEGIES])


def q_accessed_sweep(s, d):
    """Index entries that each strategy reads, at five thresholds."""
    docs, ix = cut(W.documents(s, d)), _index(s, d)
    runs = [(t, x, kernel.run(docs, ix.in_memory(), B.Bounds(B.Tau.parse(t)), x, output="accessed")) for t in SWEEP for x in kernel.STRATEGIES]
    return _stacked([r.agg(F.lit(t).alias("tau"), F.lit(x).alias("strategy"), F.sum("entries").alias("entries"), F.round(F.avg("entries"), 4).alias("per_document")) for t, x, r in runs])


def q_positions_sweep(s, d):
    """Mentions of the position-list baseline at five thresholds: in one narrow pass, or by joins where the index is beyond what every task may hold."""
    docs, ix = W.documents(s, d), _index(s, d)
    if ix.fits_in_memory:
        rows = positions.sweep(docs, ix.in_memory(), {t: B.Bounds(B.Tau.parse(t)) for t in SWEEP})
        return rows.groupBy("tau").agg(F.sum("mentions").alias("mentions"), F.round(F.sum("scores"), 4).alias("scores"))
    docs = cut(docs)
    return _stacked([baselines.extract_by_positions(docs, ix.derived, B.Bounds(B.Tau.parse(t)), ix.order).agg(F.lit(t).alias("tau"), F.count("*").alias("mentions"), F.round(F.sum("score"), 4).alias("scores")) for t in SWEEP])


def q_corpus(name: str, tau: str) -> Query:
    """Mentions of the dictionary that comes with another corpus."""
    return lambda s, d: _rows(extract_with_index(CORPORA[name][0](s, d)[2], corpus_index(s, d, name), tau, strategy=kernel.GROUPS))


def q_sets(s, d):
    """Mentions with distinct tokens, in windows of at most SET_WINDOW tokens."""
    return _rows(_mentions(s, d, "0.8", semantics="set", max_window=SET_WINDOW))


SET_WINDOW = 6


def q_index_sizes(s, d):
    """Rows of plain and clustered postings, and bytes of the arrays of the index, for each corpus."""
    parts = []
    for name in ("documents", *CORPORA):
        ix = corpus_index(s, d, name) if name in CORPORA else _index(s, d)
        flat = ix.postings.agg(F.sum(F.size("entries")).alias("plain_entries"), F.count("*").alias("origin_groups"), F.countDistinct("token", "n").alias("length_groups"), F.countDistinct("token").alias("tokens"))
        parts.append(flat.select(F.lit(name).alias("corpus"), "*"))
    return _stacked(parts)


def q_index_bytes(s, d):
    """Bytes of each part of the index in memory and as Parquet, for each corpus."""
    rows = []
    for name in ("documents", *CORPORA):
        ix = corpus_index(s, d, name) if name in CORPORA else _index(s, d)
        path = shared_path(s, "index")
        write_index(ix, path)
        ix = load_index(s, path)  # what is counted was made once
        size = ix.array_bytes()
        stored = evaluate.index_size(f"{path}/postings", ix.postings)["bytes"]
        rows.append((name, ix.text_bytes, size["plain"], size["clustered"], size["all"], stored))
    return s.createDataFrame(rows, "corpus string, text_bytes long, plain_bytes long, clustered_bytes long, memory_bytes long, parquet_bytes long")


def q_brute(s, d):
    """Mentions in the worked example's document and in all test items, by the definition alone."""
    ix = _index(s, d)
    docs = tokenize(table(s, d, "benchmark").select(F.col("item_id").alias("doc_id"), "text"))
    return _rows(baselines.brute_force(docs, ix.derived, B.Bounds(B.Tau.parse("0.8"))))


def q_accessed(s, d):
    """Index entries that each strategy reads, for every document with a window that may be similar to anything."""
    docs, ix, b = cut(W.documents(s, d)), _index(s, d), B.Bounds(B.Tau.parse("0.8"))
    each = [kernel.run(docs, ix.in_memory(), b, x, output="accessed").withColumnRenamed("entries", x) for x in kernel.STRATEGIES]
    out = each[0].where("enumerate > 0")
    for e in each[1:]:
        out = out.join(e, "doc_id")
    return out


def q_prefix_operations(s, d):
    _, _, low, high = _setup(s, d)
    n = F.size("tokens").cast("long")
    inside = sum((F.greatest(n - l + 1, F.lit(0)) for l in range(low, high + 1)), F.lit(0).cast("long"))
    return W.documents(s, d).select("doc_id", (n * (high - low)).alias("shared"), (n * (n + 1) / 2).cast("long").alias("all_substrings"), inside.alias("in_range"))


def q_statistics(s, d):
    e, r = W.bench(s, d)
    return evaluate.dataset_statistics(W.documents(s, d), e, r, R.applicable_rules(e, r))


def q_funnel(s, d):
    """Windows, candidates and accepted mentions per document."""
    ix, b, low, high = _setup(s, d)
    docs = W.documents(s, d)
    w = candidates.enumerate_windows(docs, low, high).groupBy("doc_id").agg(F.count("*").alias("windows"))
    c = kernel.run(docs, ix.in_memory(), b, output="candidates").groupBy("doc_id").agg(F.count("*").alias("candidates"))
    m = kernel.run(docs, ix.in_memory(), b).groupBy("doc_id").agg(F.count("*").alias("accepted"))
    return w.join(c, "doc_id", "left").join(m, "doc_id", "left").na.fill(0)


def q_index_entries(s, d):
    derived, order = _index_parts(s, d)
    flat, clustered = derive.build_postings(derived, order, clustered=False), derive.build_postings(derived, order)
    return flat.agg(F.count("*").alias("plain_entries")).crossJoin(clustered.agg(F.count("*").alias("origin_groups"), F.countDistinct("token", "n").alias("length_groups"), F.countDistinct("token").alias("tokens")))


def q_scaling(s, d):
    """Entities and mentions of nested fifths of the largest dictionary, at one threshold."""
    docs, parts = cut(W.orders(s, d)[2]), []
    for f in range(1, 6):
        ix = corpus_index(s, d, "orders", fifths=f)
        n = ix.derived.agg(F.countDistinct("entity_id").alias("entities"))
        parts.append(extract_with_index(docs, ix, "0.75").agg(F.lit(20 * f).alias("percent"), F.count("*").alias("mentions")).crossJoin(n))
    return _stacked(parts)


def q_scaling_taus(s, d):
    """Mentions of nested fifths of the benchmark's dictionary at five thresholds."""
    e, r = W.bench(s, d)
    docs, parts = cut(W.documents(s, d)), []
    for f in range(1, 6):
        ix = _cached(s, (d, "fifths", f), lambda f=f: derive_forms(e.where(F.pmod("entity_id", F.lit(5)) < f), r))
        parts += [extract_with_index(docs, ix, t).agg(F.lit(20 * f).alias("percent"), F.lit(t).alias("tau"), F.count("*").alias("mentions")) for t in SWEEP]
    return _stacked(parts)


# Mentions joined to other tables.
def q_by_entity(s, d):
    return _mentions(s, d).groupBy("entity_id").agg(F.count("*").alias("mentions"), F.countDistinct("doc_id").alias("docs"), F.round(F.max("score"), 6).alias("best"))


def q_rollup(s, d):
    m = _mentions(s, d).join(table(s, d, "documents").select("doc_id", "lang", "source"), "doc_id")
    return m.rollup("lang", "source").agg(F.count("*").alias("mentions"), F.countDistinct("entity_id").alias("entities"))


def q_cube(s, d):
    m = _mentions(s, d).join(table(s, d, "documents").select("doc_id", "lang"), "doc_id").withColumn("class", (F.col("entity_id") % 5).cast("int"))
    return m.cube("lang", "class").agg(F.count("*").alias("mentions"))


def q_semi(s, d):
    return table(s, d, "documents").join(_mentions(s, d).select("doc_id"), "doc_id", "left_semi").select("doc_id", "lang")


def q_anti(s, d):
    return table(s, d, "documents").join(_mentions(s, d).select("doc_id"), "doc_id", "left_anti").groupBy("lang").agg(F.count("*").alias("docs"))


def q_missed(s, d):
    keys = ["doc_id", "p", "l", "entity_id"]
    return W.truth(s, d).join(_mentions(s, d), keys, "left_anti").groupBy("class").agg(F.count("*").alias("missed"))


def q_topk(s, d):
    return q_by_entity(s, d).orderBy(F.desc("mentions"), "entity_id").limit(20)


def q_best_per_document(s, d):
    w = Window.partitionBy("doc_id").orderBy(F.desc(F.round("score", 6)), F.desc("l"), "p", "entity_id")
    return _rows(_mentions(s, d).withColumn("k", F.row_number().over(w)).where("k <= 3"))


def q_gaps(s, d):
    w = Window.partitionBy("doc_id").orderBy("p", "l", "entity_id")
    return _mentions(s, d).select("doc_id", "p", "l", "entity_id", (F.col("p") - F.lag("p").over(w)).alias("gap"))


def q_quality_labels(s, d):
    m = _mentions(s, d).join(table(s, d, "labels"), "doc_id")
    return m.groupBy("quality", "toxic").agg(F.count("*").alias("mentions"))


def q_sales(s, d):
    """Revenue of the parts that are mentioned in the lists of their brand, by brand and first word of the part's name."""
    m = extract_with_index(W.part(s, d)[2], corpus_index(s, d, "part"), "0.9", strategy=kernel.GROUPS).select("entity_id").distinct()
    sold = table(s, d, "lineitem").groupBy("l_partkey").agg(F.sum(F.round(F.col("l_extendedprice") * (1 - F.col("l_discount")) * 100).cast("long")).alias("cents"))
    named = table(s, d, "part").select("p_partkey", "p_brand", W.tokens(F.col("p_name")).alias("t")).where(F.size("t") > 0)
    return named.join(m, F.col("p_partkey") == F.col("entity_id")).join(sold, F.col("p_partkey") == F.col("l_partkey")).groupBy("p_brand", F.element_at("t", 1).alias("word")).agg(F.count("*").alias("parts"), F.sum("cents").alias("revenue_cents"))


def q_pages(s, d):
    """Mentions in the visible text of pages."""
    docs = table(s, d, "pages").select(F.col("page_id").alias("doc_id"), visible_text(F.col("html")).alias("text"))
    return _rows(extract_with_index(tokenize(docs), _index(s, d), "0.8"))


def q_json(s, d):
    return table(s, d, "events").select("event_type", F.from_json("props", "k int")["k"].alias("k")).groupBy("event_type").agg(F.count("*").alias("n"), F.sum("k").alias("sum_k"), F.max("k").alias("max_k"))


def q_hours(s, d):
    m = _mentions(s, d).join(table(s, d, "events").select(F.col("event_id").alias("doc_id"), "ts"), "doc_id")
    return m.groupBy(F.date_trunc("hour", "ts").alias("hour")).agg(F.count("*").alias("mentions"))


def _measured(pairs: DataFrame, scores: dict[str, Callable]) -> DataFrame:
    """pairs (keys, form, span) with measures of form and span in Python instead of them, rounded."""
    ship(pairs.sparkSession)
    keys = [c for c in pairs.columns if c not in ("form", "span")]

    def work(batches):  # noqa: ANN001, ANN202
        for pdf in batches:
            both = [(list(a), list(b)) for a, b in zip(pdf["form"], pdf["span"], strict=True)]
            yield pdf[keys].assign(**{c: [round(float(f(a, b)), 6) for a, b in both] for c, f in scores.items()})

    return pairs.mapInPandas(work, ", ".join([f"{c} long" for c in keys] + [f"{c} double" for c in scores]))


_PART_RULES = [(a.split(), b.split()) for a, b in W.PART_WORDS.items()]


def q_case(s, d):
    """Plain, fuzzy and rule-expanded Jaccard of each different name with type and the same as others might write it: with phrases for
    words, with a letter less in the last word, or the other way round with its first word abbreviated."""
    t = F.col("form")
    spelled = F.concat(F.slice(t, F.lit(1), F.size(t) - 1), F.array(F.expr("left(element_at(form, -1), greatest(1, length(element_at(form, -1)) - 1))")))
    turned = F.reverse(F.concat(F.array(F.left(t[0], F.lit(3))), F.slice(t, F.lit(2), F.size(t))))
    kind = F.pmod("id", F.lit(3))
    pairs = W.part_names(s, d, typed=True).withColumnRenamed("tokens", "form").withColumn("span", F.when(kind == 0, W.part_phrased(t)).when(kind == 1, spelled).otherwise(turned))
    rule = lambda a, b: measures.rule_jaccard(sorted(measures.rewrites(a, _PART_RULES)), b)
    return _measured(pairs.select(F.col("id").alias("pair"), "form", "span"), {"plain": measures.jaccard, "fuzzy": measures.fuzzy_jaccard, "rule": rule})


def q_stream(s, d):
    """Mentions from a finished stream over documents."""
    docs = table(s, d, "documents").select("doc_id", "text")
    source, sink = shared_path(s, "in"), shared_path(s, "out")
    docs.repartition(4, "doc_id").write.parquet(source)
    stream = s.readStream.schema("doc_id long, text string").option("maxFilesPerTrigger", 2).parquet(source)
    run_once(extract_stream(stream, _index(s, d), "0.8"), sink, shared_path(s, "state"))
    return _rows(s.read.schema(kernel.MENTION).parquet(sink))


def q_udtf(s, d):
    """The same mentions through the table function of SQL."""
    register_extract(s, _index(s, d).in_memory())
    return s.sql("SELECT doc_id, m.p, m.l, m.entity_id, round(m.score, 6) AS score FROM {docs}, LATERAL extract_mentions(tokens, transform(tokens, t -> xxhash64(t)), '0.8') m", docs=W.documents(s, d))


def q_weighted(s, d):
    """Mentions at 0.8 where every rewriting costs a tenth of the score."""
    ix, b, _, _ = _setup(s, d)
    docs = W.documents(s, d)
    found = kernel.run(docs, ix.in_memory(), b, output="candidates")
    weights = W.bench(s, d)[1].select("rule_id", F.lit(0.9).alias("weight"))
    return _rows(verify.verify_weighted(found, docs, ix.derived, weights, b))


def q_two_sided(s, d):
    """Rules on both sides against rules on the entity only, for names of parts and those with the same last word, of which every
    second one is written with phrases."""
    names = W.part_names(s, d).withColumn("last", F.element_at("tokens", -1))
    span = F.when(F.pmod("id", F.lit(2)) == 1, W.part_phrased(F.col("tokens"))).otherwise(F.col("tokens"))
    pairs = names.select(F.col("id").alias("entity_id"), F.col("tokens").alias("form"), "last").join(names.select(F.col("id").alias("span_id"), span.alias("span"), "last"), "last").drop("last")
    one = lambda a, b: measures.rule_jaccard(list(measures.rewrites(a, _PART_RULES)), b)
    return _measured(pairs, {"one_sided": one, "two_sided": lambda a, b: measures.two_sided_rule_jaccard(a, b, _PART_RULES)})


def q_normalize(s, d):
    return R.normalize_rules(W.bench(s, d)[1]).select("rule_id", _form("lhs").alias("lhs"), _form("rhs").alias("rhs"))


def q_rules_union(s, d):
    """Rules of two dictionaries as one set of pairs."""
    sides = lambda k: W.bench(s, d, k)[1].select(_form("lhs").alias("lhs"), _form("rhs").alias("rhs"))
    return sides(4).union(sides(5)).distinct()


def q_length_filter(s, d):
    """Derived forms by length with the window sizes that may be similar."""
    ix, b, low, high = _setup(s, d)
    n = F.col("n")
    fits = F.col("l").between(b.column("min_size", n, ix.longest, None), b.column("max_size", n, ix.longest, None))
    return ix.derived.groupBy("n").agg(F.count("*").alias("forms")).withColumn("l", F.explode(F.sequence(F.lit(low), F.lit(high)))).where(fits)


def q_prefix_filter(s, d):
    """Distinct tokens among each form's rarest, of which a similar window holds one."""
    ix, b, _, _ = _setup(s, d)
    flat = derive.token_positions(ix.derived, ix.order).where(F.col("pos") <= b.column("prefix_len", F.col("n"), ix.longest))
    return flat.groupBy("token", "n").agg(F.count("*").alias("entries"))


def q_language(s, d):
    keep = table(s, d, "documents").where("lang IN ('de', 'fr')").select("doc_id", "text")
    return _rows(extract_with_index(tokenize(keep), _index(s, d), "0.8"))


def q_found_truth(s, d):
    keys = ["doc_id", "p", "l", "entity_id"]
    return _mentions(s, d).select(*keys).intersect(W.truth(s, d).select(*keys))


def q_best_per_position(s, d):
    w = Window.partitionBy("doc_id", "p").orderBy(F.desc(F.round("score", 6)), F.desc("l"), "entity_id")
    return _rows(_mentions(s, d).withColumn("k", F.row_number().over(w)).where("k = 1"))


def q_islands(s, d):
    """One mention per cluster of overlapping windows."""
    return _rows(evaluate.best_non_overlapping(_mentions(s, d)))


def q_grouping_sets(s, d):
    m = _mentions(s, d).join(table(s, d, "documents").select("doc_id", "lang", "source"), "doc_id")
    return m.groupingSets([["lang"], ["source"], []], "lang", "source").agg(F.count("*").alias("mentions"), F.grouping_id().cast("int").alias("level"))


def queries() -> dict[str, Query]:
    out: dict[str, Query] = {
        "tokenize": q_tokenize, "applicable_rules": q_applicable, "rule_sites": q_sites, "site_edges": q_edges,
        "greedy_sites": q_greedy, "exact_sites": q_exact_sites, "all_combinations": q_all_forms, "derived_dictionary": q_derived, "token_order": q_order,
        "token_positions": q_positions, "postings": q_postings, "clustered_postings": q_clustered, "window_range": q_window_range,
        "valid_tokens": q_valid, "enumerate_windows": q_windows, "exact_match": q_exact, "extract_by_positions": q_positions_baseline,
        "brute_force_example": q_brute_example, "fuzzy_jaccard": q_fuzzy, "accessed_entries": q_accessed, "prefix_operations": q_prefix_operations,
        "dataset_statistics": q_statistics, "funnel": q_funnel, "index_entries": q_index_entries, "scaling_entities": q_scaling,
        "valid_token_deltas": q_deltas, "replay_deltas": q_replay, "substring_postings": q_substring_postings,
        "agg_mentions_by_entity": q_by_entity, "agg_rollup_lang_source": q_rollup, "agg_cube": q_cube, "join_semi_docs_with_mentions": q_semi,
        "join_anti_docs_without": q_anti, "set_missed_truth": q_missed, "topk_entities": q_topk, "topk_per_document": q_best_per_document,
        "win_gap_between_mentions": q_gaps, "mentions_by_label": q_quality_labels, "sales_by_brand_word": q_sales, "extract_pages": q_pages,
        "fn_json": q_json, "mentions_by_hour": q_hours, "case_study": q_case, "stream_equals_batch": q_stream,
    }
    out |= {f"extract_mentions_{t}": _extract((t, 100)) for t in TAUS}
    out |= {f"candidates_{x}": q_candidates(x) for x in ("enumerate", "clustered", "incremental", "deferred")}
    out |= {f"extract_{x}": _extract("0.8", strategy=x, execution="kernel") for x in kernel.STRATEGIES}
    out |= {"extract_relational": _extract("0.8", execution="relational"), "extract_tight": _extract("0.8", bounds="tight"), "plain_jaccard": _extract("0.8", rules=False), "extract_dice": _extract("0.8", measure="dice"), "extract_cosine": _extract("0.8", measure="cosine"), "extract_k7": _extract("0.8", k=7)}
    out |= {
        "extract_part_70": q_corpus("part", "0.7"), "extract_part_80": q_corpus("part", "0.8"), "extract_part_90": q_corpus("part", "0.9"), "extract_conversations_70": q_corpus("conversations", "0.7"), "extract_conversations_80": q_corpus("conversations", "0.8"),
        "extract_orders_80": q_corpus("orders", "0.8"), "extract_sets": q_sets, "strategy_sweep": q_strategies, "accessed_sweep": q_accessed_sweep, "positions_sweep": q_positions_sweep, "scaling_thresholds": q_scaling_taus,
        "index_sizes": q_index_sizes, "index_bytes": q_index_bytes, "brute_force": q_brute, "origin_candidates": q_origins,
        "extract_udtf": q_udtf, "weighted_rules": q_weighted, "two_sided_demo": q_two_sided, "normalize_rules": q_normalize, "set_rules_union": q_rules_union, "length_filter": q_length_filter, "prefix_filter": q_prefix_filter,
        "filter_language": q_language, "set_found_intersect_truth": q_found_truth, "win_best_per_position": q_best_per_position, "win_greedy_non_overlap": q_islands, "agg_grouping_sets": q_grouping_sets,
    }
    kinds = {"jaccard": "plain", "fuzzy": "fuzzy", "rule": "rule"}
    out |= {f"quality_{name}": q_quality(k) for name, k in kinds.items()} | {f"quality_{name}_overlap": q_quality(k, "overlap") for name, k in kinds.items() if k != "fuzzy"}
    out |= {f"quality_{c}_{name}": q_quality(k, "exact", c) for c in CORPORA for name, k in kinds.items() if (c, k) != ("orders", "fuzzy")}
    out |= {f"quality_{c}_rule_overlap": q_quality("rule", "overlap", c) for c in CORPORA}
    return out


def _m(num: int = 4, den: int = 5, **options: object) -> str:
    return "WITH RECURSIVE " + W.mentions_sql(num, den, **options)


def _b(k: int = 4, **options: object) -> str:
    return "WITH RECURSIVE " + W.bench_sql(k, **options)


_ORDER = W.ORDER_SQL
#: Thresholds of SWEEP as ratios.
_RATIOS = {"0.7": (7, 10), "0.75": (3, 4), "0.8": (4, 5), "0.85": (17, 20), "0.9": (9, 10)}


def _p(tau: str = "0.8", base: str | None = None) -> str:
    """The CTEs of windows, prefixes, candidates and mentions."""
    return "WITH RECURSIVE " + W.prefixes_sql(*_RATIOS[tau], base or W.bench_sql())


def _union(parts: list[str]) -> str:
    return " UNION ALL ".join(f"SELECT * FROM ({x})" for x in parts)


_BENCHMARK = "SELECT item_id AS doc_id, regexp_extract_all(lower(coalesce(text, '')), '[\\p{L}\\p{N}]+') AS tokens FROM benchmark"
_PAGES = f"SELECT page_id AS doc_id, regexp_extract_all(lower({W.VISIBLE_SQL}), '[\\p{{L}}\\p{{N}}]+') AS tokens FROM pages"
_ACCESSED = """, groups AS (SELECT token, n, sum(entries) AS size FROM lists GROUP BY ALL),
met AS (SELECT doc_id, p, l, tok, n, size, l BETWEEN greatest(1, n * {0} // {1}) AND (n * {1} + {0} - 1) // {0} AS fits FROM front JOIN groups ON tok = token),
place AS (SELECT DISTINCT doc_id, p, tok, n, size FROM met WHERE fits), once AS (SELECT DISTINCT doc_id, tok, n, size FROM met WHERE fits)"""
_SETS = f"""WITH RECURSIVE {W.bench_sql()},
f AS (SELECT entity_id, list_distinct(tokens) AS t, row_number() OVER () AS form FROM forms), ft AS (SELECT entity_id, form, len(t) AS n, unnest(t) AS tok FROM f),
w AS (SELECT doc_id, p, l, list_distinct(tokens[p + 1 : p + l]) AS t FROM (SELECT doc_id, tokens, unnest(range(len(tokens))) AS p FROM docs), (SELECT unnest(range(1, {SET_WINDOW + 1})) AS l) WHERE p + l <= len(tokens)),
wt AS (SELECT doc_id, p, l, len(t) AS m, unnest(t) AS tok FROM w),
ov AS (SELECT doc_id, p, l, m, entity_id, form, n, count(*) AS ov FROM wt JOIN ft USING (tok) GROUP BY ALL)
SELECT doc_id, p, l, entity_id, round(max(ov / (n + m - ov)), 6) AS score FROM ov WHERE 5 * ov >= 4 * (n + m - ov) GROUP BY ALL"""
_SUBSETS = """, line2 AS (SELECT *, row_number() OVER (PARTITION BY entity_id ORDER BY start, stop) AS k2 FROM sites),
sub AS (SELECT DISTINCT entity_id, CAST(0 AS BIGINT) AS k, CAST(0 AS BIGINT) AS e, CAST(0 AS BIGINT) AS w FROM sites
  UNION SELECT s.entity_id, s.k + 1, CASE take WHEN 1 THEN x.stop ELSE s.e END, s.w + take * x.weight FROM sub s JOIN line2 x ON x.entity_id = s.entity_id AND x.k2 = s.k + 1, (SELECT unnest([0, 1]) AS take) WHERE take = 0 OR x.start >= s.e)
SELECT entity_id, max(w) AS weight, CAST(any_value(g) AS BIGINT) AS greedy FROM sub JOIN (SELECT entity_id, sum(weight) AS g FROM chosen GROUP BY entity_id) USING (entity_id) GROUP BY entity_id"""
_COMBINATIONS = """, line2 AS (SELECT *, row_number() OVER (PARTITION BY entity_id ORDER BY start, stop) AS k2 FROM sites),
every AS (SELECT entity_id, CAST(0 AS BIGINT) AS k, CAST(0 AS BIGINT) AS e, CAST([] AS VARCHAR[]) AS done FROM entities
  UNION SELECT s.entity_id, s.k + 1, CASE WHEN a.r IS NULL THEN s.e ELSE x.stop END, CASE WHEN a.r IS NULL THEN s.done ELSE s.done || t.tokens[s.e + 1 : x.start] || a.r END
  FROM every s JOIN line2 x ON x.entity_id = s.entity_id AND x.k2 = s.k + 1 JOIN entities t ON t.entity_id = s.entity_id
  JOIN (SELECT entity_id, start, stop, r FROM app UNION ALL SELECT entity_id, start, stop, CAST(NULL AS VARCHAR[]) FROM sites) a ON a.entity_id = x.entity_id AND a.start = x.start AND a.stop = x.stop WHERE a.r IS NULL OR x.start >= s.e),
final AS (SELECT DISTINCT s.entity_id, s.done || t.tokens[s.e + 1 :] AS form FROM every s JOIN entities t USING (entity_id) WHERE s.k = (SELECT count(*) FROM sites x WHERE x.entity_id = s.entity_id))
SELECT entity_id, count(*) AS forms, CAST(max(len(form)) AS INT) AS longest FROM final GROUP BY entity_id"""


def oracle_sql() -> dict[str, str]:
    rows = "SELECT doc_id, p, l, entity_id, round(score, 6) AS score FROM mentions"
    at8 = f"{_m()} {rows}"
    out = {
        "tokenize": r"SELECT doc_id, unnest(range(len(t))) AS pos, unnest(t) AS token FROM (SELECT doc_id, regexp_extract_all(lower(coalesce(text, '')), '[\p{L}\p{N}]+') AS t FROM documents)",
        "applicable_rules": f"{_b()} SELECT entity_id, rule_id, direction, start, stop, array_to_string(r, ' ') AS replacement FROM app",
        "rule_sites": f"{_b()} SELECT * FROM sites",
        "site_edges": f"{_b(7, many=True)} SELECT a.entity_id, a.start AS a_start, a.stop AS a_stop, b.start AS b_start, b.stop AS b_stop FROM sites a JOIN sites b ON a.entity_id = b.entity_id AND a.stop <= b.start",
        "greedy_sites": f"{_b(7, many=True)} SELECT * FROM chosen",
        "derived_dictionary": f"{_b()} SELECT entity_id, array_to_string(tokens, ' ') AS form, len(tokens) AS n FROM forms",
        "token_order": f"{_b()}{_ORDER} SELECT * FROM ord",
        "token_positions": f"{_b()}{_ORDER} SELECT entity_id, array_to_string(tokens, ' ') AS form, n, token, pos FROM tp",
        "postings": f"{_b()}{_ORDER} SELECT token, n, count(*) AS entries, count(DISTINCT entity_id) AS origins, min(pos) AS min_pos FROM tp GROUP BY ALL",
        "clustered_postings": f"{_b()}{_ORDER} SELECT token, n, entity_id, min(pos) AS min_pos, count(*) AS entries FROM tp GROUP BY ALL",
        "window_range": f"{_b()} SELECT t AS tau, greatest(1, min(len(tokens)) * t // 100) AS low, (max(len(tokens)) * 100 + t - 1) // t AS high FROM forms, (SELECT unnest({list(TAUS)}) AS t) GROUP BY t",
        "valid_tokens": f"{_b()} SELECT doc_id, count(*) AS n_tokens, count(*) FILTER (tok IN (SELECT unnest(tokens) FROM forms)) AS n_valid FROM (SELECT doc_id, unnest(tokens) AS tok FROM docs) GROUP BY doc_id",
        "enumerate_windows": f"{_b()}, lim AS (SELECT greatest(1, min(len(tokens)) * 4 // 5) AS lo, (max(len(tokens)) * 5 + 3) // 4 AS hi FROM forms) SELECT doc_id, count(*) AS n_windows, max(l) AS longest FROM (SELECT doc_id, unnest(range(len(tokens) - l + 1)) AS p, l FROM docs, (SELECT unnest(range(lo, hi + 1)) AS l FROM lim) WHERE len(tokens) >= l) GROUP BY doc_id",
        "exact_match": f"{_b()}, dt AS (SELECT doc_id, tokens AS t, unnest(range(len(tokens))) AS p FROM docs) SELECT doc_id, p, len(tokens) AS l, entity_id FROM dt JOIN entities ON t[p + 1] = tokens[1] AND t[p + 1 : p + len(tokens)] = tokens",
        "prefix_operations": f"{_b()}, lim AS (SELECT greatest(1, min(len(tokens)) * 4 // 5) AS lo, (max(len(tokens)) * 5 + 3) // 4 AS hi FROM forms) SELECT doc_id, len(tokens) * (hi - lo) AS shared, len(tokens) * (len(tokens) + 1) // 2 AS all_substrings, CAST(list_sum([greatest(0, len(tokens) - l + 1) for l in range(lo, hi + 1)]) AS BIGINT) AS in_range FROM docs, lim",
        "dataset_statistics": f"{_b()} SELECT (SELECT count(*) FROM docs) AS n_docs, (SELECT round(avg(len(tokens)), 6) FROM docs) AS avg_doc, (SELECT count(*) FROM entities) AS n_entities, (SELECT round(avg(len(tokens)), 6) FROM entities) AS avg_entity, (SELECT count(*) FROM rules) AS n_rules, round((SELECT count(*) FROM (SELECT DISTINCT entity_id, rule_id FROM app)) / (SELECT count(*) FROM entities), 6) AS avg_rules",
        "index_entries": f"{_b()}{_ORDER} SELECT count(*) AS plain_entries, count(DISTINCT (token, n, entity_id)) AS origin_groups, count(DISTINCT (token, n)) AS length_groups, count(DISTINCT token) AS tokens FROM tp",
        "agg_mentions_by_entity": f"{_m()} SELECT entity_id, count(*) AS mentions, count(DISTINCT doc_id) AS docs, round(max(score), 6) AS best FROM mentions GROUP BY ALL",
        "agg_rollup_lang_source": f"{_m()} SELECT lang, source, count(*) AS mentions, count(DISTINCT entity_id) AS entities FROM mentions JOIN documents USING (doc_id) GROUP BY ROLLUP (lang, source)",
        "agg_cube": f"{_m()}, c AS (SELECT lang, CAST(entity_id % 5 AS INT) AS class FROM mentions JOIN documents USING (doc_id)) SELECT lang, class, count(*) AS mentions FROM c GROUP BY CUBE (lang, class)",
        "join_semi_docs_with_mentions": f"{_m()} SELECT doc_id, lang FROM documents WHERE doc_id IN (SELECT doc_id FROM mentions)",
        "join_anti_docs_without": f"{_m()} SELECT lang, count(*) AS docs FROM documents WHERE doc_id NOT IN (SELECT doc_id FROM mentions) GROUP BY lang",
        "topk_entities": f"{_m()} SELECT entity_id, count(*) AS mentions, count(DISTINCT doc_id) AS docs, round(max(score), 6) AS best FROM mentions GROUP BY ALL ORDER BY mentions DESC, entity_id LIMIT 20",
        "topk_per_document": f"{_m()} SELECT doc_id, p, l, entity_id, score FROM ({rows}) QUALIFY row_number() OVER (PARTITION BY doc_id ORDER BY score DESC, l DESC, p, entity_id) <= 3",
        "win_gap_between_mentions": f"{_m()} SELECT doc_id, p, l, entity_id, p - lag(p) OVER (PARTITION BY doc_id ORDER BY p, l, entity_id) AS gap FROM mentions",
        "mentions_by_label": f"{_m()} SELECT quality, toxic, count(*) AS mentions FROM mentions JOIN labels USING (doc_id) GROUP BY ALL",
        "mentions_by_hour": f"{_m()} SELECT date_trunc('hour', ts) AS hour, count(*) AS mentions FROM mentions JOIN events ON event_id = doc_id GROUP BY ALL",
        "fn_json": "SELECT event_type, count(*) AS n, CAST(sum(CAST(json_extract(props, '$.k') AS INT)) AS BIGINT) AS sum_k, max(CAST(json_extract(props, '$.k') AS INT)) AS max_k FROM events GROUP BY ALL",
        "sales_by_brand_word": f"{_p('0.9', W.part_sql())}, found AS (SELECT DISTINCT entity_id FROM mentions), sold AS (SELECT l_partkey, sum(CAST(round(l_extendedprice * (1 - l_discount) * 100) AS BIGINT)) AS cents FROM lineitem GROUP BY l_partkey), called AS (SELECT p_partkey, p_brand, regexp_extract_all(lower(p_name), '[\\p{{L}}\\p{{N}}]+') AS t FROM part) SELECT p_brand, t[1] AS word, count(*) AS parts, CAST(sum(cents) AS BIGINT) AS revenue_cents FROM called JOIN found ON p_partkey = entity_id JOIN sold ON p_partkey = l_partkey WHERE len(t) > 0 GROUP BY ALL",
        "set_missed_truth": _m() + _TRUTH + " SELECT class, count(*) AS missed FROM truth ANTI JOIN mentions USING (doc_id, p, l, entity_id) GROUP BY class",
        "plain_jaccard": f"{_m(rules=False)} {rows}", "extract_dice": f"{_m(measure='dice')} {rows}", "extract_cosine": f"{_m(measure='cosine')} {rows}", "extract_k7": f"{_m(k=7)} {rows}",
        "normalize_rules": f"{_b()} SELECT min(rule_id) AS rule_id, arg_min(a, rule_id) AS lhs, arg_min(b, rule_id) AS rhs FROM (SELECT rule_id, lhs, rhs, array_to_string(lhs, ' ') AS a, array_to_string(rhs, ' ') AS b FROM rules WHERE lhs <> rhs) GROUP BY CASE WHEN lhs < rhs THEN [lhs, rhs] ELSE [rhs, lhs] END",
        "set_rules_union": "WITH r4 AS (WITH RECURSIVE " + W.bench_sql(4) + " SELECT lhs, rhs FROM rules), r5 AS (WITH RECURSIVE " + W.bench_sql(5) + " SELECT lhs, rhs FROM rules) SELECT array_to_string(lhs, ' ') AS lhs, array_to_string(rhs, ' ') AS rhs FROM (SELECT * FROM r4 UNION SELECT * FROM r5)",
        "length_filter": f"{_b()}, g AS (SELECT CAST(len(tokens) AS INT) AS n, count(*) AS forms FROM forms GROUP BY 1), lim AS (SELECT greatest(1, min(n) * 4 // 5) AS lo, (max(n) * 5 + 3) // 4 AS hi FROM g) SELECT n, forms, CAST(l AS INT) AS l FROM (SELECT g.*, unnest(range(lo, hi + 1)) AS l FROM g, lim) WHERE l BETWEEN greatest(1, n * 4 // 5) AND (n * 5 + 3) // 4",
        "prefix_filter": f"{_b()}{_ORDER} SELECT token, n, count(*) AS entries FROM tp WHERE pos <= n - (n * 4 + 4) // 5 + 1 GROUP BY ALL",
        "filter_language": f"{_m()} {rows} WHERE doc_id IN (SELECT doc_id FROM documents WHERE lang IN ('de', 'fr'))",
        "set_found_intersect_truth": _m() + _TRUTH + " SELECT doc_id, p, l, entity_id FROM mentions INTERSECT SELECT doc_id, p, l, entity_id FROM truth",
        "win_best_per_position": f"{_m()} SELECT * FROM ({rows}) QUALIFY row_number() OVER (PARTITION BY doc_id, p ORDER BY score DESC, l DESC, entity_id) = 1",
        "win_greedy_non_overlap": f"{_m()}, m AS ({rows}), reach AS (SELECT *, max(p + l) OVER (PARTITION BY doc_id ORDER BY p, l ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS q FROM m), isl AS (SELECT *, sum(CASE WHEN p < q THEN 0 ELSE 1 END) OVER (PARTITION BY doc_id ORDER BY p, l ROWS UNBOUNDED PRECEDING) AS i FROM reach) SELECT doc_id, p, l, entity_id, score FROM isl QUALIFY row_number() OVER (PARTITION BY doc_id, i ORDER BY score DESC, l DESC, p, entity_id) = 1",
        "agg_grouping_sets": f"{_m()} SELECT lang, source, count(*) AS mentions, CAST(grouping(lang, source) AS INT) AS level FROM mentions JOIN documents USING (doc_id) GROUP BY GROUPING SETS ((lang), (source), ())",
        "exact_sites": _b(7, many=True) + _SUBSETS, "all_combinations": _b(7, many=True) + _COMBINATIONS, "extract_sets": _SETS,
        "origin_candidates": f"{_p()} SELECT doc_id, count(*) AS pairs, count(DISTINCT entity_id) AS origins FROM cand GROUP BY doc_id",
        "valid_token_deltas": f"{_p()}, x AS (SELECT *, lag(l) OVER w AS prev, lead(l) OVER w AS next, max(l) OVER (PARTITION BY doc_id, p) AS last FROM front WINDOW w AS (PARTITION BY doc_id, p, rank ORDER BY l)) SELECT doc_id, p, l, rank, 1 AS op FROM x WHERE prev IS NULL OR prev < l - 1 UNION ALL SELECT doc_id, p, l + 1, rank, -1 FROM x WHERE l < last AND (next IS NULL OR next > l + 1)",
        "replay_deltas": f"{_p()} SELECT doc_id, p, l, rank FROM front",
        "substring_postings": f"{_p()} SELECT doc_id, rank, l, count(*) AS n_starts FROM front GROUP BY ALL",
        "accessed_entries": f"{_p()}{_ACCESSED.format(4, 5)} SELECT doc_id, sum(size) AS enumerate, coalesce(sum(size) FILTER (fits), 0) AS clustered, coalesce(any_value(i), 0) AS incremental, coalesce(any_value(o), 0) AS deferred FROM met LEFT JOIN (SELECT doc_id, sum(size) AS i FROM place GROUP BY doc_id) USING (doc_id) LEFT JOIN (SELECT doc_id, sum(size) AS o FROM once GROUP BY doc_id) USING (doc_id) GROUP BY doc_id",
        "funnel": f"{_p()}, n AS (SELECT doc_id, CAST(list_sum([greatest(0, len(tokens) - l + 1) for l in range(lo, hi + 1)]) AS BIGINT) AS windows FROM docs, lim) SELECT doc_id, windows, coalesce(c, 0) AS candidates, coalesce(m, 0) AS accepted FROM n LEFT JOIN (SELECT doc_id, count(*) AS c FROM cand GROUP BY doc_id) USING (doc_id) LEFT JOIN (SELECT doc_id, count(*) AS m FROM mentions GROUP BY doc_id) USING (doc_id) WHERE windows > 0",
        "weighted_rules": f"{_p()}, sc AS (SELECT doc_id, p, l, entity_id, ov / (n + l - ov) * pow(0.9, used) AS score FROM po JOIN (SELECT form, entity_id, used FROM f JOIN whole USING (entity_id, tokens)) USING (form, entity_id) WHERE 5 * ov >= 4 * (n + l - ov)) SELECT doc_id, p, l, entity_id, round(max(score), 6) AS score FROM sc WHERE score >= 0.8 - 1e-12 GROUP BY ALL",
        "extract_pages": f"{_p(base=W.bench_sql(docs=_PAGES))} {rows}", "brute_force": f"{_p(base=W.bench_sql(docs=_BENCHMARK))} {rows}", "brute_force_example": f"{_p('0.7', W.part_names_sql())} {rows}",
        "strategy_sweep": _union([f"{_p(t)} SELECT '{t}' AS tau, unnest({list(kernel.STRATEGIES)}) AS strategy, mentions, scores FROM (SELECT count(*) AS mentions, round(sum(score), 4) AS scores FROM mentions)" for t in SWEEP]),
        "positions_sweep": _union([f"{_p(t)} SELECT '{t}' AS tau, count(*) AS mentions, round(sum(score), 4) AS scores FROM mentions" for t in SWEEP]),
        "accessed_sweep": _union([f"{_p(t)}{_ACCESSED.format(*_RATIOS[t])}, x AS (SELECT (SELECT count(*) FROM docs) AS d, [(SELECT sum(size) FROM met), (SELECT sum(size) FROM met WHERE fits), (SELECT sum(size) FROM place), (SELECT sum(size) FROM once)] AS e), y AS (SELECT d, unnest({list(kernel.STRATEGIES)}) AS strategy, unnest(e) AS e FROM x) SELECT '{t}' AS tau, strategy, CAST(e AS BIGINT) AS entries, round(e / d, 4) AS per_document FROM y" for t in SWEEP]),
        "scaling_entities": f"{_p('0.75', W.orders_sql())}, x AS (SELECT unnest(range(1, 6)) AS f) SELECT CAST(20 * f AS INT) AS percent, (SELECT count(*) FROM mentions WHERE entity_id % 5 < f) AS mentions, (SELECT count(*) FROM entities WHERE entity_id % 5 < f) AS entities FROM x",
        "scaling_thresholds": _union([f"{_p(t)}, x AS (SELECT unnest(range(1, 6)) AS f) SELECT CAST(20 * f AS INT) AS percent, '{t}' AS tau, (SELECT count(*) FROM mentions WHERE entity_id % 5 < f) AS mentions FROM x" for t in SWEEP]),
        "index_sizes": _union([f"WITH RECURSIVE {base}{_ORDER} SELECT '{name}' AS corpus, count(*) AS plain_entries, count(DISTINCT (token, n, entity_id)) AS origin_groups, count(DISTINCT (token, n)) AS length_groups, count(DISTINCT token) AS tokens FROM tp" for name, base in (("documents", W.bench_sql()), *((c, x[2]()) for c, x in CORPORA.items()))]),
    }
    out |= {f"candidates_{x}": f"{_p()} SELECT doc_id, p, l, entity_id FROM cand" for x in kernel.STRATEGIES}
    out |= {f"extract_{c}_{t}": f"{_p(f'0.{t[0]}', CORPORA[c][2]())} {rows}" for c, t in (("part", "70"), ("part", "80"), ("part", "90"), ("conversations", "70"), ("conversations", "80"), ("orders", "80"))}
    for match in ("exact", "overlap"):
        end = "" if match == "exact" else "_overlap"
        out |= {f"quality_{name}{end}": _quality(lambda r: W.bench_sql(rules=r) + _TRUTH, name == "rule", match) for name in ("rule", "jaccard")}
    for c, x in CORPORA.items():
        out |= {f"quality_{c}_{name}": _quality(x[2], name == "rule", "exact") for name in ("rule", "jaccard")} | {f"quality_{c}_rule_overlap": _quality(x[2], True, "overlap")}
    out |= {f"extract_mentions_{t}": f"{_m(t, 100)} {rows}" for t in TAUS}
    out |= dict.fromkeys((*(f"extract_{x}" for x in kernel.STRATEGIES), "extract_relational", "extract_tight", "extract_by_positions", "stream_equals_batch", "extract_udtf"), at8)
    return out


_TRUTH = """,
truth AS (SELECT doc_id, p, len(c.tokens) AS l, entity_id, CAST(class AS INT) AS class FROM (SELECT doc_id, tokens AS t, unnest(range(len(tokens))) AS p FROM docs) d
  JOIN chunks c ON t[p + 1] = c.tokens[1] AND t[p + 1 : p + len(c.tokens)] = c.tokens)"""


def _quality(base: Callable[[bool], str], rules: bool, match: str) -> str:
    """Measures at three thresholds; base gives the CTEs of a dictionary, of its documents and of truth."""
    touch = "f.p < t.p + t.l AND t.p < f.p + f.l"
    counts = {
        "exact": "(SELECT count(*) FROM fo) AS n_found, (SELECT count(*) FROM tr) AS n_truth, (SELECT count(*) FROM fo SEMI JOIN tr USING (doc_id, p, l, entity_id)) AS n_hit, (SELECT count(*) FROM fo SEMI JOIN tr USING (doc_id, p, l, entity_id)) AS n_recalled",
        "overlap": f"(SELECT count(*) FROM (SELECT DISTINCT f.* FROM fo f JOIN tr t ON f.doc_id = t.doc_id AND {touch})) AS n_found, (SELECT count(*) FROM tr) AS n_truth, (SELECT count(*) FROM (SELECT DISTINCT f.* FROM fo f JOIN tr t ON f.doc_id = t.doc_id AND f.entity_id = t.entity_id AND {touch})) AS n_hit, (SELECT count(*) FROM (SELECT DISTINCT t.* FROM fo f JOIN tr t ON f.doc_id = t.doc_id AND f.entity_id = t.entity_id AND {touch})) AS n_recalled",
    }[match]
    parts = []
    for tau in ("0.7", "0.8", "0.9"):
        parts.append(f"""{_p(tau, base(rules))}, fo AS (SELECT DISTINCT doc_id, p, l, entity_id FROM mentions), tr AS (SELECT DISTINCT doc_id, p, l, entity_id FROM truth),
n AS (SELECT {counts}), r AS (SELECT *, coalesce(n_hit / nullif(n_found, 0), 0) AS a, coalesce(n_recalled / nullif(n_truth, 0), 0) AS b FROM n)
SELECT '{tau}' AS tau, n_found, n_truth, n_hit, n_recalled, round(a, 6) AS precision, round(b, 6) AS recall, round(coalesce(2 * a * b / nullif(a + b, 0), 0), 6) AS f FROM r""")
    return _union(parts)
