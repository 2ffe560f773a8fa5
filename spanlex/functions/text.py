"""Tokens: maximal runs of letters and digits of the lower-cased text, by built-in functions."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

# Fixed value: the token pattern.
TOKEN = r"[\p{L}\p{N}]+"


def tokens(text: Column, lower: bool = True) -> Column:
    """array<string>; null text gives an empty array."""
    text = F.coalesce(text, F.lit(""))
    return F.regexp_extract_all(F.lower(text) if lower else text, F.lit(TOKEN), 0)


def tokenize(df: DataFrame, text: str = "text", doc_id: str = "doc_id", lower: bool = True, keep_offsets: bool = False) -> DataFrame:
    """(doc_id, tokens[, offsets]); offsets are 0-based code points of each token's start, from the lengths of what lies between."""
    own = df.select(F.col(f"`{doc_id}`").alias("doc_id"), F.coalesce(F.col(f"`{text}`"), F.lit("")).alias("text"))
    out = own.select("doc_id", tokens(F.col("text"), lower).alias("tokens"), "text")
    if not keep_offsets:
        return out.drop("text")
    gaps = F.split(F.lower("text") if lower else F.col("text"), TOKEN)
    steps = F.arrays_zip(F.transform("tokens", F.length).alias("t"), F.slice(F.transform(gaps, F.length), F.lit(1), F.size("tokens")).alias("g"))
    at = F.aggregate(steps, F.struct(F.lit(0).alias("end"), F.array().cast("array<int>").alias("starts")), lambda a, s: F.struct((a["end"] + s["g"] + s["t"]).alias("end"), F.concat(a["starts"], F.array(a["end"] + s["g"])).alias("starts")))
    return out.select("doc_id", "tokens", at["starts"].alias("offsets"))


def segment(docs: DataFrame, size: int, overlap: int) -> DataFrame:
    """(doc_id, segment_start, own_length, tokens): cuts of `size` tokens that take `overlap` more along, so each window up to overlap + 1 tokens lies whole where it starts."""
    n = F.size("tokens")
    starts = F.sequence(F.lit(0), F.greatest(n - 1, F.lit(0)), F.lit(size))
    cut = docs.select("doc_id", "tokens", F.explode(starts).alias("segment_start"))
    return cut.select("doc_id", "segment_start", F.least(F.lit(size), n - F.col("segment_start")).alias("own_length"), F.slice("tokens", F.col("segment_start") + 1, size + overlap).alias("tokens"))
