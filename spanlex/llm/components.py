"""Connected components over an edge table, by large and small stars."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import common

#: Rounds after which something must be wrong; the number of rounds grows with the logarithm of the longest path.
MOST_ROUNDS = 60


def _large_star(edges: DataFrame) -> DataFrame:
    """Each vertex hands its larger neighbours to the least vertex it knows."""
    both = edges.select("u", "v").union(edges.select(F.col("v").alias("u"), F.col("u").alias("v")))
    least = both.groupBy("u").agg(F.least(F.min("v"), F.col("u")).alias("m"))
    return both.where("v > u").join(least, "u").select(F.col("v").alias("u"), F.col("m").alias("v"))


def _small_star(edges: DataFrame) -> DataFrame:
    """Each vertex hands its smaller neighbours, and itself, to the least of them."""
    down = edges.select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v")).where("u > v")
    least = down.groupBy("u").agg(F.min("v").alias("m"))
    hand = down.join(least, "u").where("v > m").select(F.col("v").alias("u"), F.col("m").alias("v"))
    return hand.union(least.select("u", F.col("m").alias("v"))).distinct()


def components(edges: DataFrame) -> DataFrame:
    """(vertex, root): for every vertex of an edge (u long, v long) the least vertex it can reach.

    Aggregates and joins only: no neighbour list is gathered, hot centres are
    split by adaptive joins, and each round is cut by a checkpoint. Ends when
    a round changes nothing. Loops, repeated edges and an empty table are fine;
    edges with a null end are dropped.
    """
    edges = common.cut(edges.where("u IS NOT NULL AND v IS NOT NULL AND u <> v").select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v")).distinct())
    seen = None
    for _ in range(MOST_ROUNDS):
        mark = edges.agg(F.count("*").alias("n"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)")).alias("s")).first()
        if mark == seen or not mark["n"]:
            break
        seen = mark
        edges = common.cut(_small_star(_large_star(edges)))
    else:
        raise RuntimeError("the stars did not come to rest")
    return edges.select(F.col("u").alias("vertex"), F.col("v").alias("root")).union(edges.select(F.col("v"), F.col("v")).distinct())
