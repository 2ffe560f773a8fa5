"""Queries over the operators, functions and streams around extraction, with their SQL."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions import bounds as B
from ..functions import measures
from ..operators import joins, kernel, verify
from ..session import cut, shared_path, ship
from ..sources.tables import table, visible_text
from ..streaming import state
from ..streaming.extract import extract_stream, mention_counts, run_complete, run_once, run_version
from . import workloads as W
from .extract import derive, extract_with_index, index_of, load_index, write_index
from .queries import Query, _b, _index, _m, _mentions, _p, _rows, _setup, corpus_index

LANGUAGES = ("en", "fr", "de", "es")
#: Bins of the overlap join; at least as wide as most windows.
BIN = 16
#: The overlap measure: common tokens, and the longest window.
COMMON, LONGEST = 3, 6


def _timed(s, d) -> DataFrame:  # noqa: ANN001
    return _mentions(s, d).join(table(s, d, "events").select(F.col("event_id").alias("doc_id"), "ts", "user_id"), "doc_id")


def q_scan(s, d):
    return table(s, d, "documents").select("doc_id", "lang", "source", "n_chars").where("n_chars BETWEEN 100 AND 5000 AND lang IS NOT NULL AND source LIKE '%'")


def q_index_roundtrip(s, d):
    """Mentions from an index that was written and read again."""
    path = shared_path(s, "index")
    write_index(_index(s, d), path)
    return _rows(extract_with_index(W.documents(s, d), load_index(s, path), "0.8"))


def q_distinct(s, d):
    m = _mentions(s, d).join(table(s, d, "documents").select("doc_id", "lang"), "doc_id")
    return m.groupBy("lang").agg(F.countDistinct("doc_id").alias("docs"), F.countDistinct("entity_id").alias("entities"), F.max_by("entity_id", F.struct(F.round("score", 6), "entity_id")).alias("best_entity"))


def q_percentiles(s, d):
    per = _mentions(s, d).groupBy("doc_id").agg(F.count("*").alias("n")).join(table(s, d, "documents").select("doc_id", "lang"), "doc_id")
    return per.groupBy("lang").agg(F.round(F.percentile("n", F.lit(0.5)), 6).alias("median"), F.round(F.percentile("n", F.lit(0.9)), 6).alias("p90"))


def q_pivot(s, d):
    m = _mentions(s, d).join(table(s, d, "documents").select("doc_id", "lang", "source"), "doc_id")
    return m.groupBy("source").pivot("lang", list(LANGUAGES)).count().na.fill(0)


def q_full(s, d):
    """Mentions that only one of two strategies finds, and those of both."""
    keys = ["doc_id", "p", "l", "entity_id"]
    a, b = (_mentions(s, d, strategy=x).select(*keys, F.lit(1).alias(x)) for x in ("enumerate", "deferred"))
    side = F.when(F.col("enumerate").isNull(), "deferred").when(F.col("deferred").isNull(), "enumerate").otherwise("both")
    return a.join(b, keys, "full").groupBy(side.alias("side")).agg(F.count("*").alias("n"))


def q_overlapping(s, d):
    return joins.overlapping(_mentions(s, d, "0.7"), BIN)


def q_as_of(s, d):
    """Mentions with the latest event of the same user before the document's."""
    e = table(s, d, "events")
    m = _timed(s, d).select("doc_id", "p", "l", "entity_id", "user_id", "ts")
    return joins.as_of(m, e.where("event_type = 'view'").select("user_id", "ts", "event_id"), "user_id", "ts", F.col("event_id")).select("doc_id", "p", "l", "entity_id", F.col("found").alias("view_id"))


def q_sales_of_mentions(s, d):
    """Mentions of part names and the revenue of the part that gave the name, by customer's region."""
    m = extract_with_index(W.part(s, d)[2], corpus_index(s, d, "part"), "0.9", strategy=kernel.GROUPS).groupBy("entity_id").agg(F.count("*").alias("mentions"))
    line = table(s, d, "lineitem").select("l_orderkey", "l_partkey", F.round(F.col("l_extendedprice") * (1 - F.col("l_discount")) * 100).cast("long").alias("cents"))
    sold = line.join(m, F.col("l_partkey") == F.col("entity_id")).join(table(s, d, "orders").select("o_orderkey", "o_custkey"), F.col("l_orderkey") == F.col("o_orderkey"))
    nation = table(s, d, "nation").join(table(s, d, "region"), F.col("n_regionkey") == F.col("r_regionkey")).select("n_nationkey", "r_name")
    placed = sold.join(table(s, d, "customer").select("c_custkey", "c_nationkey"), F.col("o_custkey") == F.col("c_custkey")).join(nation, F.col("c_nationkey") == F.col("n_nationkey"))
    return placed.groupBy("r_name", "entity_id", "mentions").agg(F.sum("cents").alias("revenue_cents"))


def q_rank(s, d):
    per = _mentions(s, d).join(table(s, d, "documents").select("doc_id", "lang"), "doc_id").groupBy("lang", "entity_id").agg(F.count("*").alias("n"))
    w = Window.partitionBy("lang").orderBy(F.desc("n"))
    return per.select("lang", "entity_id", "n", F.rank().over(w).alias("rank"), F.dense_rank().over(w).alias("dense"), F.ntile(4).over(Window.partitionBy("lang").orderBy(F.desc("n"), "entity_id")).alias("quarter"))


def q_running(s, d):
    w = Window.partitionBy("doc_id").orderBy("p", "l", "entity_id").rowsBetween(Window.unboundedPreceding, 0)
    return _mentions(s, d).select("doc_id", "p", "l", "entity_id", F.count("*").over(w).alias("so_far"))


def q_range_frame(s, d):
    """Mentions that start in the twenty tokens up to this one."""
    w = Window.partitionBy("doc_id").orderBy("p").rangeBetween(-20, 0)
    return _mentions(s, d).select("doc_id", "p", "l", "entity_id", F.count("*").over(w).alias("near"))


def q_string(s, d):
    """Initials, which abbreviation rules are made of, and spelling distances of entities."""
    e, _ = W.bench(s, d)
    t = F.col("tokens")
    plain = lambda x: F.regexp_replace(x, "[^a-z0-9]", "_")
    return e.select("entity_id", F.array_join(F.transform(t, lambda x: F.left(x, F.lit(1))), "").alias("initials"), F.levenshtein(plain(t[0]), plain(t[1])).alias("distance"), F.translate(F.array_join(t, " "), "aeiou", "*****").alias("masked"), F.length(F.array_join(t, " ")).alias("length"))


def q_markup(s, d):
    text = visible_text(F.col("html"))
    return table(s, d, "pages").select("page_id", F.length(text).alias("length"), F.md5(F.encode(text, "utf-8")).alias("digest"))


def q_date(s, d):
    return table(s, d, "events").groupBy(F.to_date("ts").alias("day"), F.hour("ts").alias("hour")).agg(F.count("*").alias("n"), F.max(F.datediff(F.to_date("ts"), F.lit("2020-01-01").cast("date"))).alias("age"))


def q_bounds(s, d):
    """Bounds at seven thresholds for every number of tokens that a turn of a conversation has."""
    n = cut(W.tokenize(table(s, d, "conversations").select(F.col("conv_id").alias("doc_id"), "text")).select(F.size("tokens").alias("n")).where("n > 0").distinct())
    longest = n.agg(F.max("n")).first()[0] or 1
    parts = []
    for tau in (60, 70, 75, 80, 85, 90, 100):
        b = B.Bounds(B.Tau.parse((tau, 100)))
        parts.append(n.select(F.lit(tau).alias("tau"), "n", *(b.column(k, F.col("n"), longest).alias(k) for k in ("min_size", "max_size", "need", "prefix_len"))))
    out = parts[0]
    for p in parts[1:]:
        out = out.unionByName(p)
    return out


def q_arrays(s, d):
    t = F.col("tokens")
    half = F.ceil(F.size(t) / 2).cast("int")
    head, tail = F.slice(t, F.lit(1), half), F.slice(t, half + 1, F.size(t))
    return W.documents(s, d).select("doc_id", F.size(F.array_distinct(t)).alias("distinct"), F.size(F.array_intersect(head, tail)).alias("common"), F.size(F.array_except(head, tail)).alias("only_head"), F.size(F.array_union(head, tail)).alias("either"), F.array_join(F.slice(F.array_sort(F.array_distinct(head)), 1, 3), " ").alias("first"), F.exists(t, lambda x: x == "the").alias("has_the"))


def q_maps(s, d):
    """Counts of each document's tokens as a map."""
    n = W.documents(s, d).select("doc_id", F.explode("tokens").alias("token")).groupBy("doc_id", "token").agg(F.count("*").alias("n"))
    m = n.groupBy("doc_id").agg(F.map_from_entries(F.collect_list(F.struct("token", "n"))).alias("m"))  # a document's tokens at most
    return m.select("doc_id", F.size("m").alias("keys"), F.array_max(F.map_values("m")).alias("most"), F.coalesce(F.col("m")["the"], F.lit(0)).alias("n_the"))


def q_to_json(s, d):
    return _mentions(s, d).select("doc_id", F.to_json(F.struct("p", "l", "entity_id")).alias("mention"))


def q_verify(s, d):
    ix, b, _, high = _setup(s, d)
    docs = W.documents(s, d)
    return _rows(verify.verify(kernel.run(docs, ix.in_memory(), b, output="candidates"), docs, ix.derived, b, max(ix.longest, high)))


def q_rule_jaccard(s, d):
    """Rule-expanded score of every entity against its unaltered words."""
    pairs = W.chunks(s, d, 4).select("entity_id", F.col("tokens").alias("span")).join(_index(s, d).derived.select("entity_id", F.col("tokens").alias("form")), "entity_id")
    return verify.scored(pairs, B.Bounds(B.Tau.parse("0.8"))).groupBy("entity_id").agg(F.round(F.max("score"), 6).alias("score"))


def q_udf(s, d):
    """Scores of mentions by a function on Arrow batches."""
    ship(s)

    @F.pandas_udf("double")
    def score(forms, spans):  # noqa: ANN001, ANN202
        return pd.Series([float(measures.rule_jaccard([list(f) for f in fs], list(t))) for fs, t in zip(forms, spans, strict=True)])

    forms = _index(s, d).derived.groupBy("entity_id").agg(F.collect_list("tokens").alias("forms"))  # max_derived at most
    m = _mentions(s, d).select("doc_id", "p", "l", "entity_id").join(forms, "entity_id").join(W.documents(s, d), "doc_id")
    return m.select("doc_id", "p", "l", "entity_id", F.round(score("forms", F.slice("tokens", F.col("p") + 1, F.col("l"))), 6).alias("score"))


def q_density(s, d):
    """Tokens of mentions for each token of a document, by an aggregate function on Arrow batches; a group is one document."""
    ship(s)

    @F.pandas_udf("double")
    def density(l: pd.Series, n: pd.Series) -> float:  # noqa: E741
        return float(l.sum() / n.max())

    m = _mentions(s, d).join(W.documents(s, d).select("doc_id", F.size("tokens").alias("n")), "doc_id")
    return m.groupBy("doc_id").agg(F.round(density("l", "n"), 6).alias("density"))


def q_many(s, d):
    """Seven-word entities to which many rules apply."""
    e, r = W.bench(s, d, 7, many=True)
    return _rows(extract_with_index(W.documents(s, d), index_of(derive(e, r)), "0.8"))


def q_many_cut(s, d):
    """The same with at most 64 forms an entity."""
    e, r = W.bench(s, d, 7, many=True)
    return _rows(extract_with_index(W.documents(s, d), index_of(derive(e, r, max_derived=64, on_overflow="truncate")), "0.8"))


def q_overlap(s, d):
    return _rows(_mentions(s, d, str(COMMON), measure="overlap", max_window=LONGEST))


def _counts(**window: str) -> Query:
    """Mentions per entity and window of event time, from a stream of mentions that comes file by file."""

    def q(s, d):
        path, sink = shared_path(s, "in"), shared_path(s, "out")
        _timed(s, d).select("entity_id", "ts").repartition(4).write.parquet(path)
        stream = s.readStream.schema("entity_id long, ts timestamp").option("maxFilesPerTrigger", 2).parquet(path)
        run_complete(mention_counts(stream, watermark="400 days", **window), sink, shared_path(s, "state"))
        return s.read.schema("start timestamp, end timestamp, entity_id long, n long").parquet(sink).select("start", "entity_id", "n")

    return q


def q_late(s, d):
    """Mentions per entity and hour where some come after the watermark has passed their hour: those are dropped, all others counted once."""
    path, sink, state_path = shared_path(s, "in"), shared_path(s, "out"), shared_path(s, "state")
    m = cut(_timed(s, d).select("doc_id", "entity_id", "ts"))
    on_time = m.where(f"doc_id % {LATE} <> 0")
    limit = on_time.agg(F.max("ts") - F.expr("INTERVAL 2 HOURS")).first()[0]
    end = on_time.agg((F.max("ts") + F.expr("INTERVAL 10 DAYS")).alias("ts")).select(F.lit(-1).cast("long").alias("entity_id"), "ts")
    for rows in (on_time.select("entity_id", "ts"), m.where(f"doc_id % {LATE} = 0").where(F.col("ts") < F.lit(limit)).select("entity_id", "ts"), end):
        rows.coalesce(1).write.mode("append").parquet(path)
        run_once(mention_counts(s.readStream.schema("entity_id long, ts timestamp").parquet(path)), sink, state_path)
    return s.read.schema("start timestamp, end timestamp, entity_id long, n long").parquet(sink).select("start", "entity_id", "n")


#: One document in so many comes late.
LATE = 5


def _stream(s, d, copies: int = 1) -> DataFrame:  # noqa: ANN001
    """documents with the time of the event of the same number as a stream of files, one at a time; each row in `copies` files."""
    path = shared_path(s, "in")
    docs = table(s, d, "documents").select("doc_id", "text").join(table(s, d, "events").select(F.col("event_id").alias("doc_id"), "ts"), "doc_id")
    for _ in range(copies):
        docs.coalesce(2).write.mode("append").parquet(path)
    return s.readStream.schema("doc_id long, text string, ts timestamp").option("maxFilesPerTrigger", 1).parquet(path)


def q_redelivered(s, d):
    """Mentions of a stream in which every document comes again in a later file."""
    sink = shared_path(s, "out")
    once = state.drop_redelivered(_stream(s, d, 2), watermark="400 days")
    run_once(extract_stream(once.drop("ts"), _index(s, d), "0.8"), sink, shared_path(s, "state"))
    return _rows(s.read.schema(kernel.MENTION).parquet(sink))


def q_versions(s, d):
    """Mentions of a stream whose dictionary gets its rules after the first half of the documents has come."""
    path, sink, state_path = shared_path(s, "in"), shared_path(s, "out"), shared_path(s, "state")
    docs = table(s, d, "documents").select("doc_id", "text")
    for version, half in ((1, "doc_id % 2 = 0"), (2, "doc_id % 2 <> 0")):
        docs.where(half).coalesce(2).write.mode("append").parquet(path)
        run_version(s.readStream.schema("doc_id long, text string").parquet(path), _index(s, d, 4, version == 2), "0.8", version, sink, state_path)
    return s.read.schema(kernel.MENTION + ", version int").parquet(sink).select("version", "doc_id", "p", "l", "entity_id", F.round("score", 6).alias("score"))


def q_listagg(s, d):
    """The documents of each entity as one string."""
    m = _mentions(s, d).select("entity_id", "doc_id").distinct()
    return s.sql("SELECT entity_id, listagg(CAST(doc_id AS string), ',') WITHIN GROUP (ORDER BY doc_id) AS docs FROM {m} GROUP BY entity_id", m=m)


def q_approximate(s, d):
    """Different tokens of documents by language: exact, by HyperLogLog++, and by sketches of sources that are merged."""
    t = W.documents(s, d).join(table(s, d, "documents").select("doc_id", "lang", "source"), "doc_id").select("lang", "source", F.explode("tokens").alias("token"))
    sketches = t.groupBy("lang", "source").agg(F.hll_sketch_agg("token", 14).alias("k")).groupBy("lang").agg(F.hll_sketch_estimate(F.hll_union_agg("k")).alias("by_sketch"))
    return t.groupBy("lang").agg(F.countDistinct("token").alias("exact"), F.approx_count_distinct("token", 0.02).alias("approximate")).join(sketches, "lang")


def q_first_last(s, d):
    """Per entity the first and last time and the number of mentions, from a stream of mentions with state; its files are in no order of time, so the watermark is wide."""
    path, sink = shared_path(s, "in"), shared_path(s, "out")
    _timed(s, d).select("entity_id", "ts").repartition(4).write.parquet(path)
    stream = s.readStream.schema("entity_id long, ts timestamp").option("maxFilesPerTrigger", 2).parquet(path)
    state.run_updates(state.first_and_last(stream, watermark="400 days"), sink, shared_path(s, "state"))
    updates = s.read.schema(state.SPAN + ", batch int").parquet(sink)
    return updates.groupBy("entity_id").agg(F.max_by(F.struct("first_ts", "last_ts", "n"), "n").alias("x")).select("entity_id", "x.*")


def queries() -> dict[str, Query]:
    return {
        "scan_documents": q_scan, "index_roundtrip": q_index_roundtrip, "agg_distinct_docs": q_distinct, "agg_percentiles": q_percentiles, "agg_pivot": q_pivot,
        "join_full_strategy_diff": q_full, "join_overlapping_mentions": q_overlapping, "join_asof_events": q_as_of, "join_mentions_sales": q_sales_of_mentions,
        "win_rank_entities": q_rank, "win_running_mentions": q_running, "win_range_frame": q_range_frame, "fn_string": q_string, "strip_markup": q_markup,
        "fn_date": q_date, "fn_bounds": q_bounds, "fn_arrays": q_arrays, "fn_maps": q_maps, "fn_to_json": q_to_json, "verify": q_verify, "rule_jaccard": q_rule_jaccard,
        "udf_rule_jaccard": q_udf, "udaf_mention_density": q_density, "extract_many_rules": q_many, "extract_many_rules_64": q_many_cut, "extract_overlap": q_overlap,
        "stream_tumbling_counts": _counts(), "stream_sliding_counts": _counts(slide="15 minutes"), "stream_session_counts": _counts(gap="30 minutes"), "stream_late_rows": q_late, "stream_dictionary_change": q_versions,
        "stream_redelivered": q_redelivered, "stream_first_last": q_first_last, "agg_listagg": q_listagg, "agg_approximate": q_approximate,
    }


_TIMED = ", tm AS (SELECT m.*, ts, user_id FROM mentions m JOIN events ON event_id = doc_id)"
_COMMON_SQL = "list_sum(list_transform(list_distinct(f.tokens), lambda x: least(len(list_filter(f.tokens, lambda y: y = x)), len(list_filter(c.tokens, lambda y: y = x)))))"


def oracle_sql() -> dict[str, str]:
    rows = "SELECT doc_id, p, l, entity_id, round(score, 6) AS score FROM mentions"
    at8 = f"{_m()} {rows}"
    langs = ", ".join(f"count(*) FILTER (lang = '{x}') AS {x}" for x in LANGUAGES)
    return {
        "scan_documents": "SELECT doc_id, lang, source, n_chars FROM documents WHERE n_chars BETWEEN 100 AND 5000 AND lang IS NOT NULL AND source LIKE '%'",
        "index_roundtrip": at8, "verify": at8, "udf_rule_jaccard": at8,
        "agg_distinct_docs": f"{_m()} SELECT lang, count(DISTINCT doc_id) AS docs, count(DISTINCT entity_id) AS entities, arg_max(entity_id, (round(score, 6), entity_id)) AS best_entity FROM mentions JOIN documents USING (doc_id) GROUP BY lang",
        "agg_percentiles": f"{_m()} SELECT lang, round(quantile_cont(n, 0.5), 6) AS median, round(quantile_cont(n, 0.9), 6) AS p90 FROM (SELECT doc_id, count(*) AS n FROM mentions GROUP BY doc_id) JOIN documents USING (doc_id) GROUP BY lang",
        "agg_pivot": f"{_m()} SELECT source, {langs} FROM mentions JOIN documents USING (doc_id) GROUP BY source",
        "join_full_strategy_diff": f"{_m()} SELECT 'both' AS side, count(*) AS n FROM mentions",
        "join_overlapping_mentions": f"{_m(7, 10)} SELECT a.doc_id, a.p, a.l, a.entity_id, b.p AS other_p, b.l AS other_l, b.entity_id AS other_id FROM mentions a JOIN mentions b ON a.doc_id = b.doc_id AND a.entity_id <> b.entity_id AND b.p < a.p + a.l AND (b.p > a.p OR b.p = a.p AND b.entity_id > a.entity_id)",
        "join_asof_events": f"{_m()}{_TIMED}, v AS (SELECT user_id, ts, max(event_id) AS view_id FROM events WHERE event_type = 'view' GROUP BY ALL) SELECT doc_id, p, l, entity_id, view_id FROM tm ASOF LEFT JOIN v ON tm.user_id = v.user_id AND tm.ts >= v.ts",
        "join_mentions_sales": f"{_p('0.9', W.part_sql())}, n AS (SELECT entity_id, count(*) AS mentions FROM mentions GROUP BY ALL) SELECT r_name, entity_id, mentions, CAST(sum(CAST(round(l_extendedprice * (1 - l_discount) * 100) AS BIGINT)) AS BIGINT) AS revenue_cents FROM n JOIN lineitem ON l_partkey = entity_id JOIN orders ON o_orderkey = l_orderkey JOIN customer ON c_custkey = o_custkey JOIN nation ON n_nationkey = c_nationkey JOIN region ON r_regionkey = n_regionkey GROUP BY ALL",
        "win_rank_entities": f"{_m()}, n AS (SELECT lang, entity_id, count(*) AS n FROM mentions JOIN documents USING (doc_id) GROUP BY ALL) SELECT lang, entity_id, n, CAST(rank() OVER (PARTITION BY lang ORDER BY n DESC) AS INT) AS rank, CAST(dense_rank() OVER (PARTITION BY lang ORDER BY n DESC) AS INT) AS dense, CAST(ntile(4) OVER (PARTITION BY lang ORDER BY n DESC, entity_id) AS INT) AS quarter FROM n",
        "win_running_mentions": f"{_m()} SELECT doc_id, p, l, entity_id, count(*) OVER (PARTITION BY doc_id ORDER BY p, l, entity_id ROWS UNBOUNDED PRECEDING) AS so_far FROM mentions",
        "win_range_frame": f"{_m()} SELECT doc_id, p, l, entity_id, count(*) OVER (PARTITION BY doc_id ORDER BY p RANGE BETWEEN 20 PRECEDING AND CURRENT ROW) AS near FROM mentions",
        "fn_string": f"{_b()} SELECT entity_id, array_to_string(list_transform(tokens, lambda x: left(x, 1)), '') AS initials, levenshtein(regexp_replace(tokens[1], '[^a-z0-9]', '_', 'g'), regexp_replace(tokens[2], '[^a-z0-9]', '_', 'g')) AS distance, translate(array_to_string(tokens, ' '), 'aeiou', '*****') AS masked, length(array_to_string(tokens, ' ')) AS length FROM entities",
        "strip_markup": f"SELECT page_id, length(t) AS length, md5(t) AS digest FROM (SELECT page_id, {W.VISIBLE_SQL} AS t FROM pages)",
        "fn_date": "SELECT CAST(ts AS DATE) AS day, CAST(hour(ts) AS INT) AS hour, count(*) AS n, CAST(max(date_diff('day', DATE '2020-01-01', CAST(ts AS DATE))) AS INT) AS age FROM events GROUP BY 1, 2",
        "fn_bounds": "SELECT tau, n, greatest(1, n * tau // 100) AS min_size, (n * 100 + tau - 1) // tau AS max_size, (n * tau + 99) // 100 AS need, n - (n * tau + 99) // 100 + 1 AS prefix_len FROM (SELECT unnest([60, 70, 75, 80, 85, 90, 100]) AS tau), (SELECT DISTINCT CAST(len(regexp_extract_all(lower(coalesce(text, '')), '[\\p{L}\\p{N}]+')) AS INT) AS n FROM conversations) WHERE n > 0",
        "fn_arrays": f"{_b()} SELECT doc_id, len(list_distinct(tokens)) AS distinct, len(list_intersect(h, t)) AS common, len(list_distinct(list_filter(h, lambda x: NOT list_contains(t, x)))) AS only_head, len(list_distinct(h || t)) AS either, array_to_string(list_sort(list_distinct(h))[1:3], ' ') AS first, list_contains(tokens, 'the') AS has_the FROM (SELECT doc_id, tokens, tokens[1 : (len(tokens) + 1) // 2] AS h, tokens[(len(tokens) + 1) // 2 + 1 :] AS t FROM docs)",
        "fn_maps": f"{_b()} SELECT doc_id, count(*) AS keys, max(n) AS most, coalesce(max(n) FILTER (tok = 'the'), 0) AS n_the FROM (SELECT doc_id, tok, count(*) AS n FROM (SELECT doc_id, unnest(tokens) AS tok FROM docs) GROUP BY ALL) GROUP BY doc_id",
        "fn_to_json": f"{_m()} SELECT doc_id, '{{\"p\":' || p || ',\"l\":' || l || ',\"entity_id\":' || entity_id || '}}' AS mention FROM mentions",
        "rule_jaccard": f"{_b()} SELECT entity_id, round(max(o / (len(ft) + len(ct) - o)), 6) AS score FROM (SELECT entity_id, f.tokens AS ft, c.tokens AS ct, {_COMMON_SQL} AS o FROM chunks c JOIN forms f USING (entity_id)) GROUP BY entity_id",
        "udaf_mention_density": f"{_m()} SELECT doc_id, round(sum(l) / max(len(tokens)), 6) AS density FROM mentions JOIN docs USING (doc_id) GROUP BY doc_id",
        "extract_many_rules": f"{_p(base=W.bench_sql(7, many=True))} {rows}",
        "extract_overlap": f"{_m(COMMON, LONGEST, measure='overlap')} {rows}",
        "stream_sliding_counts": f"{_m()}{_TIMED} SELECT time_bucket(INTERVAL 15 MINUTES, ts) - INTERVAL 15 MINUTES * k AS start, entity_id, count(*) AS n FROM tm, (SELECT unnest(range(4)) AS k) GROUP BY ALL",
        "stream_session_counts": f"{_m()}{_TIMED}, g AS (SELECT entity_id, ts, CASE WHEN ts < lag(ts) OVER w + INTERVAL 30 MINUTES THEN 0 ELSE 1 END AS new FROM tm WINDOW w AS (PARTITION BY entity_id ORDER BY ts)), i AS (SELECT *, sum(new) OVER (PARTITION BY entity_id ORDER BY ts) AS k FROM g) SELECT min(ts) AS start, entity_id, count(*) AS n FROM i GROUP BY entity_id, k",
        "stream_tumbling_counts": f"{_m()}{_TIMED} SELECT date_trunc('hour', ts) AS start, entity_id, count(*) AS n FROM tm GROUP BY ALL",
        "stream_late_rows": f"{_m()}{_TIMED} SELECT date_trunc('hour', ts) AS start, entity_id, count(*) AS n FROM tm WHERE doc_id % {LATE} <> 0 GROUP BY ALL",
        "stream_dictionary_change": f"SELECT 1 AS version, * FROM ({_m(rules=False)} {rows} WHERE doc_id % 2 = 0) UNION ALL SELECT 2, * FROM ({_m()} {rows} WHERE doc_id % 2 <> 0)",
        "agg_listagg": f"{_m()} SELECT entity_id, string_agg(CAST(doc_id AS VARCHAR), ',' ORDER BY doc_id) AS docs FROM (SELECT DISTINCT entity_id, doc_id FROM mentions) GROUP BY entity_id",
        "stream_redelivered": f"{_m()} {rows} WHERE doc_id IN (SELECT event_id FROM events)",
        "stream_first_last": f"{_m()}{_TIMED} SELECT entity_id, min(ts) AS first_ts, max(ts) AS last_ts, count(*) AS n FROM tm GROUP BY entity_id",
    }
