"""SimHash near duplicates at a stated similarity: bit-sliced comparison, then an exact check.

Two texts are linked if their fingerprints over five-word shingles differ in at most RADIUS bits
and their sets of shingles have a Jaccard similarity of `similarity` or more.

1. One narrow pass gives each row a hash of its words (its class), a 64-bit fingerprint and KEYS
   keys, each made of the least shingles under HASHES hash functions. Two texts at similarity s
   share a key but for a chance of (1 - s**HASHES)**KEYS: 7e-7 at 0.8. Equal texts become one
   row before anything is compared.
2. Classes meet under their keys; keys of more than TILE classes are dealt out as pairs of tiles.
   Bit planes and carry-save counters (simhash.links) find fingerprints within RADIUS bits, and a
   group gives out a spanning forest of them, never all pairs. Texts at 0.8 differ in 9.7 bits on
   average, with a deviation of 2.9, so RADIUS lies over four deviations out.
3. The trees of these forests are clusters of texts that may be similar. Each text is sent to its
   cluster once; clusters of more than CLUSTER shingles are pairs of tiles again. There every text
   is held against those it may link to on whole shingle sets, and a forest of true links remains.

Words are those of simhash.fingerprint. Texts of fewer words than a shingle are one shingle; null
and empty texts are copies of each other. Shingles are compared by 64-bit hashes. Very long texts
are read whole; an empty table gives no rows; columns named like those used inside don't matter.
"""

from __future__ import annotations

import uuid
from collections.abc import Iterator
from fractions import Fraction

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import common
from .components import components
from .simhash import LOWER, TILE, forest

SHINGLE, SIMILARITY, RADIUS = 5, Fraction(4, 5), 22
KEYS, HASHES = 20, 3
#: Shingles that one side of a group of texts holds, about.
CLUSTER = 1 << 20
_SEEDS = np.random.default_rng(23).integers(1, 1 << 63, KEYS * HASHES, np.int64).astype(np.uint64) * np.uint64(2) + np.uint64(1)


def _words(text: str) -> list[bytes]:
    return text.encode().translate(LOWER).split()


def text_class(text: str) -> int:
    """Hash of the words of a text, as a signed long."""
    h = xxhash.xxh64_intdigest(b" ".join(_words(text)), 7)
    return h - (1 << 64) if h >> 63 else h


def grams(text: str, shingle: int = SHINGLE) -> np.ndarray:
    """Hashes of the shingles of a text in order, repeats included."""
    words = _words(text)
    if not words:
        return np.zeros(0, np.uint64)
    h = np.fromiter(map(xxhash.xxh64_intdigest, words), np.uint64, len(words))
    k = min(shingle, len(h))
    out = np.zeros(len(h) - k + 1, np.uint64)
    for i in range(k):
        out = (out ^ h[i : i + len(out)]) * np.uint64(0x9E3779B97F4A7C15)
        out ^= out >> np.uint64(29)
    out *= np.uint64(0xBF58476D1CE4E5B9)
    return out ^ (out >> np.uint64(32))


def shingles(text: str, shingle: int = SHINGLE) -> np.ndarray:
    """Sorted hashes of the distinct shingles of a text."""
    return np.unique(grams(text, shingle))


def fingerprint_of(h: np.ndarray) -> np.uint64:
    """A bit is set if it is in over half of the hashes; zero of none."""
    ones = np.zeros(64, np.int64)
    for at in range(0, len(h), 65536):
        ones += np.unpackbits(h[at : at + 65536].view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(0, dtype=np.int64)
    return np.packbits(2 * ones > len(h), bitorder="little").view(np.uint64)[0]


def keys_of(own: np.ndarray) -> np.ndarray:
    """KEYS hashes, each of the least of the distinct shingles under HASHES functions."""
    if not len(own):
        return np.zeros(KEYS, np.int64)
    least = np.full(KEYS * HASHES, np.iinfo(np.uint64).max, np.uint64)
    for at in range(0, len(own), 4096):
        x = own[at : at + 4096, None] * _SEEDS
        np.minimum(least, (x ^ (x >> np.uint64(31))).min(0), out=least)
    out = np.arange(1, KEYS + 1, dtype=np.uint64)
    for part in least.reshape(KEYS, HASHES).T:
        out = (out ^ part) * np.uint64(0x9E3779B97F4A7C15)
        out ^= out >> np.uint64(29)
    return out.view(np.int64)


_KEY_NAMES = [f"k{i}" for i in range(KEYS)]


def _marked(docs: DataFrame, shingle: int) -> DataFrame:
    """(doc_id, cls, n, fp, k0, k1, ...) of docs (doc_id, text); n counts distinct shingles."""

    def run(batch: pa.RecordBatch) -> pa.RecordBatch:
        texts = common.strings(batch.column(1))
        n, fp, keys = [], [], []
        for t in texts:
            h = grams(t, shingle)
            own = np.unique(h)
            n.append(len(own)), fp.append(fingerprint_of(h)), keys.append(keys_of(own))
        columns = np.array(keys, np.int64).reshape(-1, KEYS).T
        return pa.RecordBatch.from_arrays(
            [batch.column(0).cast(pa.int64()), pa.array(map(text_class, texts), pa.int64()), pa.array(n, pa.int32()), pa.array(np.array(fp, np.uint64).view(np.int64)), *map(pa.array, columns)], names=["doc_id", "cls", "n", "fp", *_KEY_NAMES]
        )

    return common.map_texts(docs, run, "doc_id long, cls long, n int, fp long, " + ", ".join(f"{k} long" for k in _KEY_NAMES))


def _clusters(classes: DataFrame, radius: int, tile: int) -> DataFrame:
    """(vertex, root) of classes that chains of shared keys and near fingerprints join."""
    keyed = classes.select("cls", "fp", F.explode(F.array(*_KEY_NAMES)).alias("key"))
    sizes = keyed.groupBy("key").agg(F.count("*").alias("k")).where("k > 1")
    split = sizes.where(F.col("k") > tile).select("key", F.ceil(F.col("k") / tile).cast("int").alias("tiles"))

    def compare(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        def pairs() -> Iterator[tuple[np.ndarray, np.ndarray]]:
            for cls, fp in common.groups(batches, ("key", "a", "b"), ("cls", "fp")):
                if len(cls) > 1:
                    i, j = forest(fp.to_numpy().view(np.uint64), radius)
                    own = cls.to_numpy()
                    yield own[i], own[j]

        yield from common.edges(pairs())

    found = common.in_tiles(keyed.join(sizes.select("key"), "key", "left_semi"), "key", split, "cls").mapInArrow(compare, "u long, v long")
    return components(found)


def similar_forest(fps: np.ndarray, sets: list[np.ndarray], radius: int, similarity: Fraction) -> tuple[np.ndarray, np.ndarray]:
    """Spanning forest of the true links between texts with these fingerprints and sorted sets of shingles."""
    a, b = similarity.numerator, similarity.denominator
    n = np.array([len(s) for s in sets])
    left = np.arange(len(sets))
    front: list[int] = []
    out: list[tuple[np.ndarray, np.ndarray]] = []
    while len(left):
        if not front:
            front, left = [int(left[0])], left[1:]
        i = front.pop()
        near = (np.bitwise_count(fps[left] ^ fps[i]) <= radius) & (np.minimum(n[left], n[i]) * b >= np.maximum(n[left], n[i]) * a)
        some = left[near]
        linked = some[:0]
        for at in range(0, len(some), 1024):
            part = some[at : at + 1024]
            both = np.zeros(len(part), np.int64)
            full = np.flatnonzero(n[part])
            if len(full) and n[i]:
                flat = np.concatenate([sets[j] for j in part[full]])
                hit = sets[i][np.minimum(np.searchsorted(sets[i], flat), n[i] - 1)] == flat
                both[full] = np.add.reduceat(hit, np.cumsum(n[part[full]]) - n[part[full]])
            linked = np.concatenate((linked, part[both * b >= a * (n[part] + n[i] - both)]))
        if len(linked):
            out.append((np.full(len(linked), i), linked))
            front += linked.tolist()
            left = left[~np.isin(left, linked)]
    return tuple(np.concatenate(x) for x in zip(*out, strict=True)) if out else (left, left)


def _verified(members: DataFrame, texts: DataFrame, shingle: int, radius: int, similarity: Fraction, cluster: int) -> DataFrame:
    """Links (u, v) that connect what true links connect; members is (cls, doc_id, n, fp, root), texts (cls, doc_id, text)."""
    one = members.select(F.col("cls").alias("c"), F.col("doc_id").alias("d"), "n", "fp", "root")
    held = texts.join(one, (texts["cls"] == one["c"]) & texts["doc_id"].eqNullSafe(one["d"])).select("root", "cls", "fp", "text")
    held = common.cut(held.dropDuplicates(["cls"]))
    sizes = members.groupBy("root").agg(F.sum("n").alias("k")).where(F.col("k") > cluster).select("root", F.ceil(F.col("k") / cluster).cast("int").alias("tiles"))

    def check(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        def pairs() -> Iterator[tuple[np.ndarray, np.ndarray]]:
            for cls, fp, text in common.groups(batches, ("root", "a", "b"), ("cls", "fp", "text")):
                i, j = similar_forest(fp.to_numpy().view(np.uint64), [shingles(t or "", shingle) for t in text.to_pylist()], radius, similarity)
                own = cls.to_numpy()
                yield own[i], own[j]

        yield from common.edges(pairs())

    return common.in_tiles(held, "root", sizes, "cls").mapInArrow(check, "u long, v long")


def similar_classes(docs: DataFrame, shingle: int = SHINGLE, similarity: Fraction = SIMILARITY, radius: int = RADIUS, tile: int = TILE, cluster: int = CLUSTER) -> tuple[DataFrame, DataFrame]:
    """Of docs (doc_id, text): its rows as (doc_id, cls), cls a hash of their words; and every class with its least id and the
    least class that links of similar texts reach, as (cls, doc_id, root)."""
    marked = common.cut(_marked(docs, shingle))
    classes = common.cut(marked.groupBy("cls").agg(F.min("doc_id").alias("doc_id"), *(F.first(c).alias(c) for c in ("n", "fp", *_KEY_NAMES))))
    trees = _clusters(classes, radius, tile)
    members = common.cut(classes.join(trees, classes["cls"] == trees["vertex"]).select("cls", "doc_id", "n", "fp", "root"))

    def classed(batch: pa.RecordBatch) -> pa.RecordBatch:
        return pa.RecordBatch.from_arrays([pa.array(map(text_class, common.strings(batch.column(1))), pa.int64()), batch.column(0).cast(pa.int64()), batch.column(1).cast(pa.string())], names=["cls", "doc_id", "text"])

    texts = common.map_texts(docs, classed, "cls long, doc_id long, text string")
    roots = components(_verified(members, texts, shingle, radius, similarity, cluster))
    named = classes.join(roots, classes["cls"] == roots["vertex"], "left").select("cls", "doc_id", F.coalesce("root", "cls").alias("root"))
    return marked.select("doc_id", "cls"), named


def drop_similar(docs: DataFrame, text: str = "text", doc_id: str = "doc_id", **options: object) -> DataFrame:
    """One row of docs of each group of similar texts: that of the least id, then of the least hash of its words.

    Rows are told apart by id and words, and rows without an id come last; of rows that share both, one stays. Every column
    passes as it is. options are those of similar_classes.
    """
    from pyspark.sql.functions import pandas_udf

    common.ship(docs.sparkSession)

    @pandas_udf("long")
    def hashed(s):  # noqa: ANN001, ANN202
        import pandas as pd

        return pd.Series([text_class(t or "") for t in s], dtype="int64")

    rows, classes = similar_classes(common.plain(docs, doc_id, text).toDF("doc_id", "text"), **options)
    order = F.struct(F.col("doc_id").isNull().alias("none"), "doc_id", "cls")
    kept = common.cut(classes.groupBy("root").agg(F.min(order).alias("kept")).select("kept.doc_id", "kept.cls"))
    i, c = (f"_{x}_{uuid.uuid4().hex}" for x in ("id", "cls"))
    some = rows.groupBy("doc_id", "cls").agg(F.count("*").alias("k"))
    both = common.cut(some.join(kept.toDF(i, c), some["doc_id"].eqNullSafe(F.col(i)) & (some["cls"] == F.col(c)), "left").where(F.col(c).isNull() | (F.col("k") > 1)).select(F.col(c).isNull().alias("gone"), F.col("doc_id").alias(i), F.col("cls").alias(c)))
    gone, twice = both.where("gone").select(i, c), both.where("NOT gone").select(i, c)
    mark = docs.withColumn(c, hashed(F.col(f"`{text}`")))
    same = lambda other: F.col(f"`{doc_id}`").eqNullSafe(other[i]) & (mark[c] == other[c])
    left = mark.join(gone, same(gone), "left_anti")
    # Few kept rows share id and words with others, so they are found first and only they are thinned out.
    if twice.isEmpty():
        return left.drop(c)
    once = left.join(twice, same(twice), "left_anti")
    rest = left.join(twice, same(twice), "left_semi").dropDuplicates([doc_id, c])
    return once.unionByName(rest).drop(c)
