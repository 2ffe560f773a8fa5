"""Derived dictionary and token order."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..session import cut

FORMS = "array<struct<tokens:array<string>,applied:array<bigint>>>"


def _numbered(rows: DataFrame, max_derived: int) -> DataFrame:
    """(entity_id, derived_id, tokens, n, applied) of rows (entity_id, tokens, applied): equal sequences of an entity are one, that of the fewest rules."""
    one = rows.groupBy("entity_id", "tokens").agg(F.min(F.struct(F.size("applied").alias("k"), "applied")).alias("a"))
    place = Window.partitionBy("entity_id").orderBy("tokens")
    return one.select("entity_id", (F.col("entity_id") * max_derived + F.row_number().over(place) - 1).alias("derived_id"), "tokens", F.size("tokens").alias("n"), F.col("a.applied").alias("applied"))


def derive_all(entities: DataFrame, sites: DataFrame, max_derived: int = 4096, on_overflow: str = "error") -> DataFrame:
    """The same as derive_dictionary over every combination of disjoint sites, of which there may be exponentially many.

    A form is built from the left: it carries the end of its last rewritten span, and a site takes on only the forms that end before it.
    """
    part = "struct<at:int,tokens:array<string>,applied:array<bigint>>"
    both = entities.where("size(tokens) > 0").select("entity_id", "tokens").join(sites.groupBy("entity_id").agg(F.array_sort(F.collect_list(F.struct("start", "stop", "alternatives"))).alias("sites")), "entity_id", "left")
    begin = F.array(F.struct(F.lit(0).alias("at"), F.array().cast("array<string>").alias("tokens"), F.array().cast("array<bigint>").alias("applied"))).cast(f"array<{part}>")

    def step(forms, s):  # noqa: ANN001, ANN202
        fits = F.filter(forms, lambda f: f["at"] <= s["start"])
        gap = lambda f: F.slice("tokens", f["at"] + 1, s["start"] - f["at"])
        more = F.flatten(F.transform(fits, lambda f: F.transform(s["alternatives"], lambda a: F.struct(s["stop"].alias("at"), F.concat(f["tokens"], gap(f), a["replacement"]).alias("tokens"), F.concat(f["applied"], F.array(a["rule_id"])).alias("applied")))))
        every = F.concat(forms, more.cast(f"array<{part}>"))
        if on_overflow == "truncate":
            return F.slice(every, 1, max_derived)
        return F.when(F.size(every) <= max_derived, every).otherwise(F.raise_error(F.lit(f"an entity has more than {max_derived} derived forms")).cast(f"array<{part}>"))

    empty = F.array().cast("array<struct<start:int,stop:int,alternatives:array<struct<rule_id:bigint,direction:string,replacement:array<string>>>>>")
    done = F.aggregate(F.coalesce("sites", empty), begin, step)
    rows = both.select("entity_id", "tokens", F.explode(done).alias("f")).select("entity_id", F.concat("f.tokens", F.slice("tokens", F.col("f.at") + 1, F.size("tokens"))).alias("tokens"), "f.applied")
    return _numbered(rows, max_derived)


def derive_dictionary(entities: DataFrame, chosen: DataFrame, max_derived: int = 4096, on_overflow: str = "error") -> DataFrame:
    """(entity_id, derived_id, tokens, n, applied): per entity the product over its chosen sites of keeping the span and
    each alternative; the original is always among them; equal sequences of an entity are one.

    derived_id is entity_id * max_derived + place of the sequence among the sorted ones, so it depends on content alone.
    More than max_derived sequences raise an error, or are cut to that many with on_overflow="truncate".
    """
    both = entities.where("size(tokens) > 0").select("entity_id", "tokens").join(chosen, "entity_id", "left")
    start = F.struct(F.lit(0).alias("at"), F.array(F.struct(F.array().cast("array<string>").alias("tokens"), F.array().cast("array<bigint>").alias("applied"))).cast(FORMS).alias("forms"))

    def step(acc, s):  # noqa: ANN001, ANN202
        gap = F.slice("tokens", acc["at"] + 1, s["start"] - acc["at"])
        own = F.array(F.struct(F.slice("tokens", s["start"] + 1, s["stop"] - s["start"]).alias("tokens"), F.array().cast("array<bigint>").alias("applied")))
        ways = F.concat(own, F.transform(s["alternatives"], lambda a: F.struct(a["replacement"].alias("tokens"), F.array(a["rule_id"]).alias("applied"))))
        forms = F.flatten(F.transform(acc["forms"], lambda f: F.transform(ways, lambda w: F.struct(F.concat(f["tokens"], gap, w["tokens"]).alias("tokens"), F.concat(f["applied"], w["applied"]).alias("applied")))))
        if on_overflow == "truncate":
            forms = F.slice(forms, 1, max_derived)
        else:
            forms = F.when(F.size(forms) <= max_derived, forms).otherwise(F.raise_error(F.lit(f"an entity has more than {max_derived} derived forms")).cast(FORMS))
        return F.struct(s["stop"].alias("at"), forms.cast(FORMS).alias("forms"))

    done = F.aggregate(F.coalesce("sites", F.array().cast(chosen.schema["sites"].dataType.simpleString())), start, step, lambda acc: F.transform(acc["forms"], lambda f: F.struct(F.concat(f["tokens"], F.slice("tokens", acc["at"] + 1, F.size("tokens"))).alias("tokens"), f["applied"].alias("applied"))))
    rows = both.select("entity_id", F.explode(done).alias("f")).select("entity_id", "f.tokens", "f.applied")
    return _numbered(rows, max_derived)


def token_order(derived: DataFrame) -> DataFrame:
    """(token, freq, rank): rank 1 is the rarest token of the derived dictionary, ties by the token.

    Rows are dealt out by ranges of (frequency, token), sampled from the data, and sorted there; the size of each range
    tells where its ranks start. No task sorts more than its range, however many tokens share a frequency or a prefix.
    """
    freq = derived.select(F.explode("tokens").alias("token")).groupBy("token").agg(F.count("*").alias("freq"))
    ranged = cut(freq.repartitionByRange("freq", "token").withColumn("range", F.spark_partition_id()))
    before = Window.orderBy("range").rowsBetween(Window.unboundedPreceding, -1)  # a row for each range
    offsets = ranged.groupBy("range").agg(F.count("*").alias("k")).select("range", F.coalesce(F.sum("k").over(before), F.lit(0)).alias("offset"))
    place = F.row_number().over(Window.partitionBy("range").orderBy("freq", "token"))
    return ranged.join(F.broadcast(offsets), "range").select("token", "freq", (F.col("offset") + place).cast("int").alias("rank"))


def mark_valid(tokens: DataFrame, order: DataFrame) -> DataFrame:
    """Rows (doc_id, pos, token) with rank, null for tokens that no derived form holds."""
    return tokens.join(order.select("token", "rank"), "token", "left")


def token_positions(derived: DataFrame, order: DataFrame) -> DataFrame:
    """(entity_id, derived_id, n, token, pos): place of the first copy of each token of a form in the global order, from 1."""
    rows = derived.select("entity_id", "derived_id", "n", F.explode("tokens").alias("token")).join(order.select("token", "rank"), "token")
    place = Window.partitionBy("derived_id").orderBy("rank")
    return rows.withColumn("pos", F.row_number().over(place)).groupBy("entity_id", "derived_id", "n", "token").agg(F.min("pos").alias("pos"))


def build_postings(derived: DataFrame, order: DataFrame, clustered: bool = True) -> DataFrame:
    """Plain: (token, n, entity_id, derived_id, pos). Clustered: one row per token, length and origin, (token, n, entity_id, min_pos, entries)."""
    flat = token_positions(derived, order)
    if not clustered:
        return flat.select("token", "n", "entity_id", "derived_id", "pos")
    return flat.groupBy("token", "n", "entity_id").agg(F.min("pos").alias("min_pos"), F.array_sort(F.collect_list(F.struct("pos", "derived_id"))).alias("entries"))
