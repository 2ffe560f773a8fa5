"""Candidates as joins: for indexes too large for every task, and as the ablation's plain forms."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.bounds import Bounds

#: Places of a piece of a document whose windows are made together.
PIECE = 64


def enumerate_windows(docs: DataFrame, low: int, high: int) -> DataFrame:
    """(doc_id, tokens, p, l) of every window of low to high tokens."""
    n = F.size("tokens")
    at = docs.where(n >= low).select("doc_id", "tokens", F.explode(F.sequence(F.lit(0), n - low)).alias("p"))
    return at.select("doc_id", "tokens", "p", F.explode(F.sequence(F.lit(low), F.least(F.lit(high), n - F.col("p")))).alias("l"))


def ranked(docs: DataFrame, order: DataFrame) -> DataFrame:
    """(doc_id, valid): valid holds per place the rank, or for tokens that no form holds a number below zero that is their own.

    One row a token meets the order, by its hash or, while the order is small, where it is; then a document's numbers come
    together in one shuffle, without its text.
    """
    rows = docs.select("doc_id", F.posexplode("tokens").alias("pos", "token")).join(order.select("token", "rank"), "token", "left")
    number = F.coalesce(F.col("rank").cast("long"), -1 - F.shiftrightunsigned(F.xxhash64("token"), 2))
    own = rows.select("doc_id", "pos", number.alias("r")).groupBy("doc_id").agg(F.array_sort(F.collect_list(F.struct("pos", "r"))).alias("v"))
    return own.select("doc_id", F.transform("v", lambda x: x["r"]).alias("valid"))


def window_prefixes(docs: DataFrame, order: DataFrame, low: int, high: int, bounds: Bounds, semantics: str = "bag") -> DataFrame:
    """(doc_id, p, l, size, rank) of the distinct valid tokens in the prefix of each window that can be similar to anything."""
    rank = ranked(docs, order).select("doc_id", "valid")
    n = F.size("valid")
    # Pieces of PIECE places with what their windows hold: a row of a window never carries the document, since Spark keeps all rows of
    # an explode at once.
    piece = F.transform(F.sequence(F.lit(0), n - low, F.lit(PIECE)), lambda s: F.struct(s.alias("s"), F.least(F.lit(PIECE), n - low + 1 - s).alias("k"), F.slice("valid", s + 1, PIECE + high - 1).alias("valid")))
    own = rank.where(n >= low).select("doc_id", F.explode(piece).alias("x")).select("doc_id", "x.s", "x.k", "x.valid")
    at = own.select("doc_id", "s", "valid", F.explode(F.sequence(F.lit(0), F.col("k") - 1)).alias("i"))
    w = at.select("doc_id", "valid", "i", (F.col("s") + F.col("i")).alias("p"), F.explode(F.sequence(F.lit(low), F.least(F.lit(high), n - F.col("i")))).alias("l"))
    span = F.slice("valid", F.col("i") + 1, F.col("l"))
    span = F.array_distinct(span) if semantics == "set" else span
    sized = w.select("doc_id", "p", "l", span.alias("span")).withColumn("size", F.size("span"))
    own = F.array_sort(F.filter("span", lambda r: r > 0))
    need = bounds.column("need", F.col("size"), high)
    front = sized.select("doc_id", "p", "l", "size", own.alias("own"), need.alias("need")).where(F.size("own") >= F.col("need"))
    return front.select("doc_id", "p", "l", "size", F.explode(F.array_distinct(F.slice("own", F.lit(1), F.size("own") - F.col("need") + 1)).cast("array<int>")).alias("rank"))


def reachable(postings: DataFrame, order: DataFrame, low: int, high: int, bounds: Bounds, longest: int, limit: int | None = None) -> DataFrame:
    """(rank, size, entity_id): clustered postings within their prefix, with the window sizes they fit written out, so that size is a key and not a range."""
    n = F.col("n")
    inside = postings.where(F.col("min_pos") <= bounds.column("prefix_len", n, longest))
    a = F.greatest(bounds.column("min_size", n, longest, None), F.lit(low))
    b = F.least(bounds.column("max_size", n, longest, limit), F.lit(high))
    return inside.where(a <= b).select("token", "entity_id", F.explode(F.sequence(a, b)).alias("size")).join(order.select("token", "rank"), "token").select("rank", "size", "entity_id").distinct()


def generate(docs: DataFrame, order: DataFrame, postings: DataFrame, bounds: Bounds, low: int, high: int, longest: int, strategy: str = "deferred", limit: int | None = None, semantics: str = "bag") -> DataFrame:
    """(doc_id, p, l, entity_id) by joins. enumerate reads plain postings and filters after the join; clustered joins on token
    and size; incremental first gathers the windows of a place, deferred those of a document, by token and size, so that a
    list is met once for each of them."""
    fronts = window_prefixes(docs, order, low, high, bounds, semantics)
    if strategy == "enumerate":
        flat = postings.select("token", "n", "entity_id", F.explode("entries").alias("e")).select("token", "n", "entity_id", "e.pos").join(order.select("token", "rank"), "token")
        met = fronts.join(flat, "rank")
        n = F.col("n")
        kept = met.where((F.col("pos") <= bounds.column("prefix_len", n, longest)) & F.col("size").between(bounds.column("min_size", n, longest, None), bounds.column("max_size", n, longest, limit)))
        return kept.select("doc_id", "p", "l", "entity_id").distinct()
    lists = reachable(postings, order, low, high, bounds, longest, limit)
    if strategy == "clustered":
        return fronts.join(lists, ["rank", "size"]).select("doc_id", "p", "l", "entity_id").distinct()
    if strategy not in ("incremental", "deferred"):
        raise ValueError(f"no strategy {strategy}")
    owner = ["doc_id", "p"] if strategy == "incremental" else ["doc_id"]
    gathered = fronts.groupBy(*owner, "rank", "size").agg(F.collect_set(F.struct("p", "l")).alias("windows"))  # windows of a document at most
    return gathered.join(lists, ["rank", "size"]).select("doc_id", F.explode("windows").alias("w"), "entity_id").select("doc_id", "w.p", "w.l", "entity_id").distinct()


def substring_postings(fronts: DataFrame) -> DataFrame:
    """(doc_id, rank, l, starts): per document, token and length the windows whose prefix holds the token."""
    return fronts.groupBy("doc_id", "rank", "l").agg(F.array_sort(F.collect_set("p")).alias("starts"))


def deltas(fronts: DataFrame) -> DataFrame:
    """(doc_id, p, l, rank, op): tokens that come (+1) into the valid prefix at length l, or have left it (-1) there."""
    here = Window.partitionBy("doc_id", "p", "rank").orderBy("l")
    last = F.max("l").over(Window.partitionBy("doc_id", "p"))
    rows = fronts.withColumns({"prev": F.lag("l").over(here), "next": F.lead("l").over(here), "last": last})
    come = rows.where("prev IS NULL OR prev < l - 1").select("doc_id", "p", "l", "rank", F.lit(1).alias("op"))
    gone = rows.where("l < last AND (next IS NULL OR next > l + 1)").select("doc_id", "p", (F.col("l") + 1).alias("l"), "rank", F.lit(-1).alias("op"))
    return come.unionByName(gone)


def replay(changes: DataFrame, lengths: DataFrame) -> DataFrame:
    """The prefixes again from their changes: running sums of op per token over all lengths (doc_id, p, l) of a place. A token may leave
    at a length whose window holds too few valid tokens to be listed, so lengths of changes are run over, too."""
    keys = ["doc_id", "p", "l"]
    every = lengths.select(*keys, F.lit(1).alias("listed")).unionByName(changes.select(*keys, F.lit(0).alias("listed"))).groupBy(*keys).agg(F.max("listed").alias("listed"))
    tokens = changes.select("doc_id", "p", "rank").distinct()
    grid = tokens.join(every, ["doc_id", "p"]).join(changes, [*keys, "rank"], "left")
    run = F.sum(F.coalesce("op", F.lit(0))).over(Window.partitionBy("doc_id", "p", "rank").orderBy("l").rowsBetween(Window.unboundedPreceding, 0))
    return grid.select(*keys, "rank", "listed", run.alias("held")).where("held > 0 AND listed = 1").select(*keys, "rank")
