"""SimHash near duplicates by bit-sliced comparison.

1. One narrow pass makes a 64-bit fingerprint of each text.
2. Equal fingerprints become one row, summed before the shuffle.
3. Fingerprints within `radius` bits agree in at least blocks - radius of
   `blocks` blocks, so they meet under at least one key made of that many
   blocks: no link is lost. Keys shared by more than TILE fingerprints are
   split into tiles, and each pair of tiles is a group of its own. The number
   of blocks sets the length of the keys, never what is found: with more
   documents, more blocks keep the groups of a key small.
4. A group stands its fingerprints up as bit planes: word k of plane b holds bit
   b of 64 fingerprints. Against one fingerprint, differing bits of 64 others are
   added at once by carry-save counters; blocks of others in which every counter
   is over the radius are given up before the remaining planes. A group gives
   out a spanning forest of its links, never all pairs.
5. Stars give each fingerprint the least document it can reach.

Null and empty texts have fingerprint zero and link like any other. Repeated
rows give repeated results. Rows with a null id are fingerprinted and stay in
the result, but name no component: their component_id is the least non-null id
they reach, or null. Very long texts are read whole, an empty table gives no
rows, and columns named like those used inside don't matter.
"""

from __future__ import annotations

import itertools
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import common
from .components import components

#: Fingerprints of one key that are compared in one group; larger keys are split.
TILE = 2048
LOWER = bytes.maketrans(bytes(range(65, 91)), bytes(range(97, 123)))


def fingerprint(text: str, shingle: int = 4) -> int:
    words = text.encode().translate(LOWER).split()
    if not words:
        return 0
    joined = b" ".join(words)
    ends = np.cumsum([len(w) + 1 for w in words]) - 1
    n = max(1, len(words) - shingle + 1)
    stops = ends[min(shingle, len(words)) - 1 :].tolist()
    starts = [0, *(ends[: n - 1] + 1).tolist()]
    digest = xxhash.xxh64_intdigest
    h = np.fromiter((digest(joined[a:b], 42) for a, b in zip(starts, stops, strict=True)), np.uint64, n)
    ones = np.zeros(64, np.int64)
    for at in range(0, n, 65536):
        ones += np.unpackbits(h[at : at + 65536].view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(0, dtype=np.int64)
    return int(np.packbits(2 * ones > n, bitorder="little").view(np.uint64)[0])


def fingerprints(docs: DataFrame, text: str = "text", doc_id: str = "doc_id", shingle: int = 4) -> DataFrame:
    """(doc_id, fp): fp is the 64 bits as a signed long."""

    def run(batch: pa.RecordBatch) -> pa.RecordBatch:
        f = np.array([fingerprint(t, shingle) for t in common.strings(batch.column(1))], np.uint64).view(np.int64)
        return pa.RecordBatch.from_arrays([batch.column(0).cast(pa.int64()), pa.array(f)], names=["doc_id", "fp"])

    return common.map_texts(common.plain(docs, doc_id, text), run, "doc_id long, fp long")


def _keys(radius: int, blocks: int) -> list:
    """One column per choice of blocks - radius blocks: their bits, with the number of the choice on top."""
    edges = [round(64 * k / blocks) for k in range(blocks + 1)]
    part = [F.shiftrightunsigned("fp", a).bitwiseAND(F.lit((1 << (b - a)) - 1)) for a, b in zip(edges, edges[1:], strict=False)]
    return [F.xxhash64(F.lit(k), *(part[i] for i in choice)) for k, choice in enumerate(itertools.combinations(range(blocks), blocks - radius))]


def planes(fps: np.ndarray) -> np.ndarray:
    """(64, words): bit j of planes[b, w] is bit b of fingerprint 64 * w + j; the last word is filled up with zeros."""
    n = -(-len(fps) // 64) * 64
    bits = np.unpackbits(np.concatenate((fps, np.zeros(n - len(fps), np.uint64))).view(np.uint8).reshape(n, 8), axis=1, bitorder="little")
    return np.packbits(np.ascontiguousarray(bits.T), axis=1, bitorder="little").view(np.uint64).reshape(64, n // 64)


#: Planes that are added between two looks at which blocks can still hold a link.
STEP = 8


def links(left: np.ndarray, right: np.ndarray, radius: int) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """Pairs (i, j) with left[i] and right[j] at most `radius` bits apart, by bit-sliced counters.

    Counters are `width` bit planes that hold min(differing bits, 2**width - 1)
    for 64 fingerprints a word; a counter that runs over stays marked as over.
    """
    wide = planes(right)
    width = int(radius).bit_length()
    step = max(1, (1 << 20) // max(1, wide.shape[1]))
    ones = np.uint64(0xFFFFFFFFFFFFFFFF)
    for at in range(0, len(left), step):
        own = left[at : at + step]
        rows, words = np.divmod(np.arange(len(own) * wide.shape[1]), wide.shape[1])
        count = [np.zeros(len(rows), np.uint64) for _ in range(width)]
        over = np.zeros(len(rows), np.uint64)
        for b in range(64):
            flip = np.where((own >> np.uint64(b)) & np.uint64(1), ones, np.uint64(0))
            carry = wide[b][words] ^ flip[rows]
            for k in range(width):
                count[k], carry = count[k] ^ carry, count[k] & carry
            over |= carry
            if b % STEP == STEP - 1:
                alive = np.flatnonzero(_within(count, over, radius))
                if len(alive) < len(rows):
                    rows, words, over, count = rows[alive], words[alive], over[alive], [c[alive] for c in count]
                if not len(rows):
                    break
        if len(rows):
            hit = np.unpackbits(_within(count, over, radius).view(np.uint8).reshape(-1, 8), axis=1, bitorder="little")
            r, j = np.nonzero(hit)
            i, j = rows[r] + at, words[r] * 64 + j
            ok = j < len(right)
            yield i[ok], j[ok]


def _within(count: list[np.ndarray], over: np.ndarray, radius: int) -> np.ndarray:
    """Bit mask of counters that are at most radius."""
    above, equal = over.copy(), ~over
    for k in range(len(count) - 1, -1, -1):
        if radius >> k & 1:
            equal &= count[k]
        else:
            above |= equal & count[k]
            equal &= ~count[k]
    return ~above


def forest(fps: np.ndarray, radius: int) -> tuple[np.ndarray, np.ndarray]:
    """Places (i, j) of a forest that connects what chains of links connect.

    A tree grows from one fingerprint by what isn't reached yet, so a dense group costs little more
    than its size. Fingerprints that link to nothing are found many at a time.
    """
    if len(fps) <= 48:  # below a word of a plane: counts of differing bits at once
        i, j = np.nonzero(np.triu(np.bitwise_count(fps[:, None] ^ fps[None, :]) <= radius, 1))
        return i, j
    left, batch = np.arange(len(fps)), 1
    out: list[tuple[np.ndarray, np.ndarray]] = [(left[:0], left[:0])]

    def reach(own: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(i, j): each j that is left once, with a place of own that links to it."""
        found = list(links(fps[own], fps[left], radius))
        if not found:
            return left[:0], left[:0]
        i, j = (np.concatenate(x) for x in zip(*found, strict=True))
        j, at = np.unique(j, return_index=True)
        return own[i[at]], left[j]

    while len(left):
        own = left[:batch]
        found = [(i, j) for i, j in links(fps[own], fps[left], radius)]
        i, j = (np.concatenate(x) for x in zip(*found, strict=True))
        i = i[i != j]
        if not len(i):
            left, batch = left[len(own) :], min(512, 2 * batch)
            continue
        first = own[i.min()]
        alone = np.setdiff1d(own, own[i])
        left = left[~np.isin(left, np.append(alone, first))]
        front, batch = np.array([first]), 1
        while len(front) and len(left):
            i, j = reach(front[:64])
            out.append((i, j))
            left = left[~np.isin(left, j)]
            front = np.concatenate((front[64:], j))
    return tuple(np.concatenate(x) for x in zip(*out, strict=True))


def fingerprint_links(fps: DataFrame, radius: int = 4, blocks: int | None = None, tile: int = TILE) -> DataFrame:
    """(u, v): links between distinct fingerprints (column fp) that connect what chains of links connect.

    `blocks` defaults to radius + 2: keys of two blocks. More blocks make longer
    keys, smaller groups and more rows; any number above the radius is exact.
    """
    common.ship(fps.sparkSession)
    blocks = blocks or radius + 2
    keyed = fps.select("fp", F.explode(F.array(*_keys(radius, blocks))).alias("key"))
    split = keyed.groupBy("key").agg(F.count("*").alias("n")).where(F.col("n") > tile).select("key", F.ceil(F.col("n") / tile).cast("int").alias("tiles"))

    def compare(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        def pairs() -> Iterator[tuple[np.ndarray, np.ndarray]]:
            for (fp,) in common.groups(batches, ("key", "a", "b"), ("fp",)):
                if len(fp) > 1:
                    own = fp.to_numpy()
                    i, j = forest(own.view(np.uint64), radius)
                    yield own[i], own[j]

        yield from common.edges(pairs())

    return common.in_tiles(keyed, "key", split, "fp").mapInArrow(compare, "u long, v long")


def near_duplicates(docs: DataFrame, text: str = "text", doc_id: str = "doc_id", shingle: int = 4, radius: int = 4, blocks: int | None = None) -> DataFrame:
    """(doc_id, fp, component_id) for every row of docs."""
    marked = common.cut(fingerprints(docs, text, doc_id, shingle))
    classes = common.cut(marked.groupBy("fp").agg(F.min("doc_id").alias("least")))
    roots = components(fingerprint_links(classes.select("fp"), radius, blocks))
    named = classes.join(roots, classes["fp"] == roots["vertex"], "left").select(classes["fp"], "least", F.coalesce("root", "fp").alias("root"))
    least = named.groupBy("root").agg(F.min("least").alias("component_id"))
    by_fp = named.join(least, "root").select("fp", "component_id")
    return marked.join(by_fp, "fp").select("doc_id", "fp", "component_id")


def op4_simhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    """near_duplicates over the whole of documents."""
    found = near_duplicates(common.table(spark, sf_dir, "documents"))
    return found.select("doc_id", F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id")
