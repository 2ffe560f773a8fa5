"""Readers: given tables, rule files, visible text of markup."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def read_rules(spark: SparkSession, path: str, format: str = "tsv") -> DataFrame:  # noqa: A002
    """Rules as (rule_id, lhs, rhs, weight): tsv or csv lines `left<sep>right[<sep>weight]`, json lines, text lines `left <=> right`, or parquet. Ids follow the sorted pairs."""
    from ..functions.text import tokens

    if format in ("tsv", "csv"):
        raw = spark.read.schema("lhs string, rhs string, weight double").option("sep", "\t" if format == "tsv" else ",").csv(path)
    elif format == "json":
        raw = spark.read.schema("lhs string, rhs string, weight double").json(path)
    elif format == "text":
        sides = F.split("value", r"\s*<=>\s*")
        raw = spark.read.text(path).where(F.size(sides) == 2).select(sides[0].alias("lhs"), sides[1].alias("rhs"), F.lit(None).cast("double").alias("weight"))
    elif format == "parquet":
        return spark.read.schema("rule_id long, lhs array<string>, rhs array<string>, weight double").parquet(path)
    else:
        raise ValueError(f"no rule format {format}")
    both = raw.select(tokens(F.col("lhs")).alias("lhs"), tokens(F.col("rhs")).alias("rhs"), F.coalesce("weight", F.lit(1.0)).alias("weight"))
    ok = both.where("size(lhs) > 0 AND size(rhs) > 0").groupBy("lhs", "rhs").agg(F.max("weight").alias("weight"))
    return ok.select(F.xxhash64("lhs", "rhs").alias("rule_id"), "lhs", "rhs", "weight")


def visible_text(html: Column) -> Column:
    """Text of a page without scripts, styles, comments and tags; the common entities decoded."""
    out = F.regexp_replace(html, r"(?is)<(script|style)\b.*?</\1\s*>|<!--.*?-->", " ")
    out = F.regexp_replace(out, r"<[^>]*>", " ")
    for entity, char in (("&lt;", "<"), ("&gt;", ">"), ("&quot;", '"'), ("&nbsp;", " "), ("&amp;", "&")):
        out = F.replace(out, F.lit(entity), F.lit(char))
    return out
