"""Accuracy and cost measures."""

from __future__ import annotations

import time
from collections.abc import Callable, Iterable

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.bounds import Bounds
from . import candidates

#: Tokens of a bin in which spans meet.
BIN = 16


def quality(found: DataFrame, truth: DataFrame, match: str = "exact") -> DataFrame:
    """One row (n_found, n_truth, n_hit, n_recalled, precision, recall, f). exact: the same span and entity; overlap: spans of the
    entity that share a token, where only findings that touch a truth span count for precision."""
    keys = ["doc_id", "p", "l", "entity_id"]
    f, t = found.select(*keys).distinct(), truth.select(*keys).distinct()
    if match == "exact":
        hits = f.join(t, keys, "left_semi")
        counts = f.agg(F.count("*").alias("n_found")).crossJoin(t.agg(F.count("*").alias("n_truth"))).crossJoin(hits.agg(F.count("*").alias("n_hit"))).withColumn("n_recalled", F.col("n_hit"))
    else:
        # Spans that touch share a token, hence a bin of tokens; what meets in two bins is counted once below.
        bins = F.explode(F.sequence(F.floor(F.col("p") / BIN), F.floor((F.col("p") + F.col("l") - 1) / BIN))).alias("bin")
        span = lambda d, s: d.select("doc_id", "entity_id", F.col("p").alias(f"{s}p"), (F.col("p") + F.col("l")).alias(f"{s}q"), bins)
        touch = (F.col("ap") < F.col("bq")) & (F.col("bp") < F.col("aq"))
        a, b = span(f, "a"), span(t, "b")
        near = a.join(b.select("doc_id", "bin", F.col("entity_id").alias("other"), "bp", "bq"), ["doc_id", "bin"]).where(touch)
        judged = near.select("doc_id", "entity_id", "ap", "aq").distinct()
        right = near.where("entity_id = other")
        counts = judged.agg(F.count("*").alias("n_found")).crossJoin(t.agg(F.count("*").alias("n_truth"))).crossJoin(right.select("doc_id", "entity_id", "ap", "aq").distinct().agg(F.count("*").alias("n_hit"))).crossJoin(right.select("doc_id", "other", "bp", "bq").distinct().agg(F.count("*").alias("n_recalled")))
    return measured(counts)


def quality_by_score(rows: DataFrame, taus: Iterable[str]) -> DataFrame:
    """What `quality` says of exact matches, a row for each threshold, from one pass over rows (doc_id, p, l, entity_id, score): findings
    with their scores, and the truth as rows without one."""
    one = rows.groupBy("doc_id", "p", "l", "entity_id").agg(F.max("score").alias("score"), F.max(F.col("score").isNull()).alias("true"))
    count = lambda c: F.count(F.when(c, 1))
    counts = []
    for tau in taus:
        good = F.col("score") >= float(tau) - 1e-12
        hit = count(good & F.col("true"))
        counts.append(F.struct(F.lit(tau).alias("tau"), count(good).alias("n_found"), count(F.col("true")).alias("n_truth"), hit.alias("n_hit"), hit.alias("n_recalled")))
    return measured(one.agg(F.array(*counts).alias("x")).select(F.inline("x")))


def measured(counts: DataFrame) -> DataFrame:
    """Counts with precision, recall and F."""
    p = F.coalesce(F.try_divide("n_hit", "n_found"), F.lit(0.0))
    r = F.coalesce(F.try_divide("n_recalled", "n_truth"), F.lit(0.0))
    return counts.withColumns({"precision": F.round(p, 6), "recall": F.round(r, 6), "f": F.round(F.coalesce(F.try_divide(2 * p * r, p + r), F.lit(0.0)), 6)})


def accessed_entries(docs: DataFrame, order: DataFrame, postings: DataFrame, bounds: Bounds, low: int, high: int, longest: int) -> DataFrame:
    """(doc_id, enumerate, clustered, incremental, deferred): index entries that each strategy reads, from the data and not from accumulators.

    enumerate charges whole lists per window; clustered only groups of fitting lengths; incremental each group once per place
    and token; deferred once per document and token. Every one counts a part of what the one before counts.
    """
    fronts = candidates.window_prefixes(docs, order, low, high, bounds).select("doc_id", "p", "l", "rank")
    n = F.col("n")
    sizes = postings.groupBy("token", "n").agg(F.sum(F.size("entries")).alias("size")).join(order.select("token", "rank"), "token").select("rank", "n", "size")
    fits = F.col("l").between(bounds.column("min_size", n, longest, None), bounds.column("max_size", n, longest, None))
    met = fronts.join(sizes, "rank").withColumn("fits", fits)
    # Sums by document happen at each level of de-duplication: (window, token, group) > (place, token, group) > (token, group).
    per_place = met.groupBy("doc_id", "p", "rank", "n").agg(F.first("size").alias("size"), F.count("*").alias("windows"), F.sum(F.col("fits").cast("int")).alias("fitting"))
    per_doc = per_place.groupBy("doc_id", "rank", "n").agg(F.first("size").alias("size"), F.sum("windows").alias("windows"), F.sum("fitting").alias("fitting"), F.sum((F.col("fitting") > 0).cast("int")).alias("places"))
    return per_doc.groupBy("doc_id").agg(
        F.sum(F.col("size") * F.col("windows")).alias("enumerate"), F.sum(F.col("size") * F.col("fitting")).alias("clustered"),
        F.sum(F.col("size") * F.col("places")).alias("incremental"), F.sum(F.col("size") * (F.col("places") > 0).cast("int")).alias("deferred"),
    )


def index_size(path: str, df: DataFrame) -> dict[str, int]:
    """Rows of an index table, and bytes of its files, asked of the file system that holds them."""
    spark = df.sparkSession
    p = spark._jvm.org.apache.hadoop.fs.Path(path)
    return {"rows": df.count(), "bytes": p.getFileSystem(spark._jsc.hadoopConfiguration()).getContentSummary(p).getLength()}


def dataset_statistics(docs: DataFrame, entities: DataFrame, rules: DataFrame, applicable: DataFrame) -> DataFrame:
    """One row: documents, entities, rules, mean tokens of a document and of an entity, mean rules that apply to an entity."""
    a = docs.agg(F.count("*").alias("n_docs"), F.round(F.avg(F.size("tokens")), 6).alias("avg_doc"))
    b = entities.agg(F.count("*").alias("n_entities"), F.round(F.avg(F.size("tokens")), 6).alias("avg_entity"))
    c = rules.agg(F.count("*").alias("n_rules"))
    d = applicable.select("entity_id", "rule_id").distinct().agg(F.count("*").alias("n_applicable"))
    return a.crossJoin(b).crossJoin(c).crossJoin(d).withColumn("avg_rules", F.round(F.try_divide("n_applicable", "n_entities"), 6)).drop("n_applicable")


def timed(make: Callable[[], DataFrame], n_docs: int) -> dict[str, float]:
    """Seconds of a run into the sink that keeps nothing, and milliseconds a document."""
    start = time.perf_counter()
    make().write.format("noop").mode("overwrite").save()
    s = time.perf_counter() - start
    return {"seconds": s, "ms_per_document": 1000 * s / max(1, n_docs)}


def best_non_overlapping(mentions: DataFrame) -> DataFrame:
    """One mention per cluster of overlapping windows of a document: the best score, then the longer, the leftmost, the least entity."""
    from pyspark.sql import Window

    w = Window.partitionBy("doc_id").orderBy("p", "l")
    reach = F.max(F.col("p") + F.col("l")).over(w.rowsBetween(Window.unboundedPreceding, -1))
    island = F.sum(F.when(F.col("p") < reach, 0).otherwise(1)).over(w.rowsBetween(Window.unboundedPreceding, 0))
    best = F.row_number().over(Window.partitionBy("doc_id", "island").orderBy(F.desc("score"), F.desc("l"), "p", "entity_id"))
    return mentions.withColumn("reach", reach).withColumn("island", island).withColumn("k", best).where("k = 1").drop("reach", "island", "k")
