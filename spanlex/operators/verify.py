"""Exact scores of candidates, as joins."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import measures
from ..functions.bounds import Bounds


def scored(pairs: DataFrame, bounds: Bounds, semantics: str = "bag") -> DataFrame:
    """pairs with columns form and span (token arrays), plus overlap, union_size, score, accepted."""
    o = (measures.set_overlap if semantics == "set" else measures.bag_overlap)(F.col("form"), F.col("span"))
    n, m = measures.size(F.col("form"), semantics), measures.size(F.col("span"), semantics)
    out = pairs.withColumns({"overlap": o.cast("int"), "n_e": n, "n_s": m})
    score = {
        "jaccard": F.col("overlap") / (F.col("n_e") + F.col("n_s") - F.col("overlap")),
        "dice": 2 * F.col("overlap") / (F.col("n_e") + F.col("n_s")),
        "cosine": F.col("overlap") / F.sqrt(F.col("n_e") * F.col("n_s")),
        "overlap": F.col("overlap").cast("double"),
    }[bounds.measure]
    return out.withColumns({"union_size": F.col("n_e") + F.col("n_s") - F.col("overlap"), "score": score, "accepted": bounds.accept_column(F.col("overlap").cast("long"), F.col("n_e").cast("long"), F.col("n_s").cast("long"))}).drop("n_e", "n_s")


def with_spans(rows: DataFrame, docs: DataFrame) -> DataFrame:
    """rows (doc_id, p, l, ...) with span, the tokens of the window. A document is sent once for all of its rows."""
    rest = [c for c in rows.columns if c != "doc_id"]
    per = rows.groupBy("doc_id").agg(F.collect_list(F.struct(*rest)).alias("rows"))  # windows of one document
    # Spans are cut before rows are dealt out, so that no row carries the document.
    cut = F.transform("rows", lambda r: F.struct(r.alias("r"), F.slice("tokens", r["p"] + 1, r["l"]).alias("span")))
    each = per.join(docs.select("doc_id", "tokens"), "doc_id").select("doc_id", F.explode(cut).alias("x"))
    return each.select("doc_id", *(F.col(f"x.r.{c}").alias(c) for c in rest), F.col("x.span").alias("span"))


def verify(candidates: DataFrame, docs: DataFrame, derived: DataFrame, bounds: Bounds, longest: int, semantics: str = "bag", limit: int | None = None, early_stop: bool = True) -> DataFrame:
    """Mentions of (doc_id, p, l, entity_id) candidates: the best form of each, the least derived_id among equals.

    Spans are cut out of the documents before they meet the forms. With early_stop, a form whose distinct tokens can't reach the
    overlap that a window of this size needs is left out by a cheaper count, before copies are counted.
    """
    spans = with_spans(candidates.select("doc_id", "p", "l", "entity_id"), docs)
    m = measures.size(F.col("span"), semantics)
    pairs = spans.withColumn("m", m).join(derived.select("entity_id", "derived_id", "n", F.col("tokens").alias("form")), "entity_id")
    pairs = pairs.where(F.col("m").between(bounds.column("min_size", F.col("n"), longest, None), bounds.column("max_size", F.col("n"), longest, limit)))
    if early_stop:
        # Every copy of a common token is a token of the span, so tokens of the span that the form lacks count against it at once.
        lacks = F.size(F.filter("span", lambda t: ~F.array_contains("form", t))) if semantics == "bag" else F.size(F.array_except("span", "form"))
        pairs = pairs.where(F.col("m") - lacks >= bounds.column("need", F.col("m"), longest))
    good = scored(pairs.drop("m", "n"), bounds, semantics).where("accepted")
    best = good.groupBy("doc_id", "p", "l", "entity_id").agg(F.max(F.struct("score", (-F.col("derived_id")).alias("neg"), "overlap", "union_size")).alias("b"))
    return best.select("doc_id", "p", "l", "entity_id", (-F.col("b.neg")).alias("derived_id"), "b.overlap", "b.union_size", "b.score")


def form_weights(derived: DataFrame, weights: DataFrame) -> DataFrame:
    """(derived_id, weight): the product over the rules that made a form; rules without a weight count as 1."""
    used = derived.select("derived_id", F.explode_outer("applied").alias("rule_id")).join(weights.select("rule_id", "weight"), "rule_id", "left")
    return used.groupBy("derived_id").agg(F.product(F.coalesce("weight", F.lit(1.0))).alias("weight"))


def verify_weighted(candidates: DataFrame, docs: DataFrame, derived: DataFrame, weights: DataFrame, bounds: Bounds) -> DataFrame:
    """Mentions whose best score times the weight of its form reaches the threshold. With weights of at most 1 the unweighted
    candidates lose nothing, as the weighted score is never above the plain one."""
    forms = derived.join(form_weights(derived, weights), "derived_id").select("entity_id", "derived_id", "weight", F.col("tokens").alias("form"))
    spans = with_spans(candidates, docs).join(forms, "entity_id")
    good = scored(spans, bounds).where("accepted").withColumn("weighted", F.col("score") * F.col("weight"))
    return good.where(F.col("weighted") >= bounds.tau.num / bounds.tau.den - 1e-12).groupBy("doc_id", "p", "l", "entity_id").agg(F.max("weighted").alias("score"))
