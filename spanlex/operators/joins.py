"""Joins that Spark has no operator for: overlapping spans and as-of."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def overlapping(mentions: DataFrame, width: int) -> DataFrame:
    """(doc_id, p, l, entity_id, other_p, other_l, other_id): pairs of mentions of different entities in one document that share
    a token, the one that starts first on the left; of those that start together, the lesser entity.

    Places are dealt into bins of `width` tokens and only pairs that meet in a bin are compared, so a long document is spread
    over as many keys as it has bins. The right side stands in the bin of its start only, so each pair is met once.
    """
    keys = mentions.select("doc_id", "p", "l", "entity_id")
    bins = F.sequence(F.floor(F.col("p") / width), F.floor((F.col("p") + F.col("l") - 1) / width))
    left = keys.withColumn("bin", F.explode(bins))
    right = keys.select("doc_id", F.col("p").alias("other_p"), F.col("l").alias("other_l"), F.col("entity_id").alias("other_id"), F.floor(F.col("p") / width).alias("bin"))
    later = (F.col("other_p") > F.col("p")) | ((F.col("other_p") == F.col("p")) & (F.col("other_id") > F.col("entity_id")))
    touch = later & (F.col("other_p") < F.col("p") + F.col("l")) & (F.col("entity_id") != F.col("other_id"))
    return left.join(right, ["doc_id", "bin"]).where(touch).drop("bin")


def as_of(left: DataFrame, right: DataFrame, key: str, ts: str, value: Column, bucket_seconds: int = 86_400) -> DataFrame:
    """left with a column `found`: of the rows of right with the same key and a time not after left's, the value of the latest,
    of equal times the greatest value; null if there is none, or if left's key or time is null.

    A key's rows are sorted within buckets of time, so one busy key is spread over tasks; what a bucket opens with is the
    newest value of the buckets before it, found from one row per key and bucket.
    """
    bucket = F.floor(F.unix_timestamp(F.col(ts)) / bucket_seconds)
    held = right.where(F.col(key).isNotNull() & F.col(ts).isNotNull()).select(F.col(key).alias("_key"), bucket.alias("_bucket"), F.col(ts).alias("_ts"), value.alias("_value"))
    asked = left.select(F.struct("*").alias("_row"), F.col(key).alias("_key"), bucket.alias("_bucket"), F.col(ts).alias("_ts"))
    both = held.select("_key", "_bucket", "_ts", "_value", F.lit(None).cast(asked.schema["_row"].dataType).alias("_row"), F.lit(0).alias("_side"))
    both = both.unionByName(asked.withColumns({"_value": F.lit(None).cast(held.schema["_value"].dataType), "_side": F.lit(1)}))
    inside = Window.partitionBy("_key", "_bucket").orderBy("_ts", "_side", "_value").rowsBetween(Window.unboundedPreceding, 0)
    seen = both.withColumn("_in", F.last("_value", ignorenulls=True).over(inside)).where("_side = 1")
    # One row per key and bucket, whatever the key holds.
    ends = both.groupBy("_key", "_bucket").agg(F.max_by("_value", F.when(F.col("_value").isNotNull(), F.struct("_ts", "_value"))).alias("_end"))
    before = Window.partitionBy("_key").orderBy("_bucket").rowsBetween(Window.unboundedPreceding, -1)
    opens = ends.select(F.col("_key").alias("_k"), F.col("_bucket").alias("_b"), F.last("_end", ignorenulls=True).over(before).alias("_open"))
    out = seen.join(opens, (F.col("_key") == F.col("_k")) & (F.col("_bucket") == F.col("_b")), "left")
    return out.select("_row.*", F.coalesce("_in", "_open").alias("found"))
