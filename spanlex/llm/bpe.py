"""Byte-level BPE, encoding and decoding.

Two tiers: a minimal perfect hash over the vocabulary resolves pre-tokens that
are tokens as they stand; the others are merged by a heap of neighbouring pairs
over a linked list of bytes, in n log n for n bytes. Pre-tokens seen last are
remembered per process, up to MEMO of them.

The vocabulary file is read on the driver, its path is a parameter, and its
ranks go to every task: as many as the file has, whatever the corpus holds.
One narrow pass, no shuffle. Null and empty texts have no ids. Repeated rows
give repeated results; null ids stay; very long texts are read whole; an empty
table gives no rows; other columns, whatever their names, aren't looked at. Ids
outside the vocabulary can't be decoded and raise KeyError.
"""

from __future__ import annotations

import base64
import hashlib
import heapq
import re
from collections.abc import Iterable
from functools import lru_cache
from itertools import chain

import numpy as np
import pyarrow as pa
import regex
import xxhash
from pyspark.sql import DataFrame, SparkSession

from . import common

#: Pre-tokens that a process remembers; when full, it starts anew.
MEMO = 150_000
_MIX = 0x9E3779B97F4A7C15
_MASK = (1 << 64) - 1


class PerfectHash:
    """Minimal perfect hash by displacement: keys fall into buckets of four on average, and each bucket, from the
    largest on, takes the first displacement that sends its keys to free slots. Buckets of one key name their slot."""

    def __init__(self, keys: list[bytes]) -> None:
        n = max(1, len(keys))
        self.n, self.buckets = n, max(1, n // 4)
        h = np.fromiter(map(xxhash.xxh3_64_intdigest, keys), np.uint64, len(keys))
        bucket = (h % np.uint64(self.buckets)).astype(np.int64)
        order = np.argsort(bucket, kind="stable")
        cuts = np.searchsorted(bucket[order], np.arange(self.buckets + 1))
        self.shift = np.zeros(self.buckets, np.int64)
        self.slot_key = np.full(n, -1, np.int64)
        free = np.ones(n, bool)
        sizes = np.diff(cuts)
        spare = None
        for b in np.argsort(-sizes, kind="stable"):
            own = order[cuts[b] : cuts[b + 1]]
            if len(own) == 0:
                break
            if len(own) == 1:
                spare = iter(np.flatnonzero(free).tolist()) if spare is None else spare
                slot = next(spare)
                self.shift[b], self.slot_key[slot] = -slot - 1, own[0]
                continue
            for first in range(0, 1 << 22, 64):
                d = np.arange(first, first + 64, dtype=np.uint64)
                slots = self._slot(h[own][:, None], d[None, :])
                good = free[slots].all(0)
                for k in np.flatnonzero(good):
                    if len(set(slots[:, k].tolist())) == len(own):
                        break
                else:
                    continue
                self.shift[b] = first + int(k)
                free[slots[:, k]] = False
                self.slot_key[slots[:, k]] = own
                break
            else:
                raise ValueError("no displacement found; are keys repeated?")

    def _slot(self, h: np.ndarray, d: np.ndarray) -> np.ndarray:
        x = (h ^ ((d + np.uint64(1)) * np.uint64(_MIX))) * np.uint64(0xBF58476D1CE4E5B9)
        return ((x ^ (x >> np.uint64(32))) % np.uint64(self.n)).astype(np.int64)

    def find(self, wanted: list[bytes]) -> np.ndarray:
        """For each item the number of the only key it can be; the caller compares."""
        h = np.fromiter(map(xxhash.xxh3_64_intdigest, wanted), np.uint64, len(wanted))
        d = self.shift[(h % np.uint64(self.buckets)).astype(np.int64)]
        slot = np.where(d < 0, -d - 1, self._slot(h, np.maximum(d, 0).astype(np.uint64)))
        return self.slot_key[slot]


def merge(piece: bytes, rank: dict[bytes, int]) -> list[int]:
    """Ids of a piece: of all neighbouring pairs that are tokens the one of least rank, leftmost first, is joined, until none is left.

    A heap entry is one number: rank, start and end of the joined pair, high to low.
    """
    n = len(piece)
    bits = n.bit_length()
    low = (1 << bits) - 1
    stop = list(range(1, n + 2))  # where the part that starts here ends; 0 for no part
    before = list(range(-1, n))
    get = rank.get
    heap = [(r << bits | i) << bits | i + 2 for i in range(n - 1) if (r := get(piece[i : i + 2])) is not None]
    heapq.heapify(heap)
    pop, push = heapq.heappop, heapq.heappush
    while heap:
        entry = pop(heap)
        i, end = entry >> bits & low, entry & low
        mid = stop[i]
        if not mid or mid >= end or stop[mid] != end:
            continue
        stop[i], stop[mid] = end, 0
        if end < n:
            before[end] = i
            if (r := get(piece[i : stop[end]])) is not None:
                push(heap, (r << bits | i) << bits | stop[end])
        if (p := before[i]) >= 0 and (r := get(piece[p:end])) is not None:
            push(heap, (r << bits | p) << bits | end)
    out, i = [], 0
    while i < n:
        out.append(rank[piece[i : stop[i]]])
        i = stop[i]
    return out


@lru_cache(8)
def _ranges(wanted: str) -> str:
    """The code points below 0x10000 that the class `wanted` of the regex module holds, as ranges for a class of the re module."""
    every = "".join(map(chr, (*range(0xD800), *range(0xE000, 0x10000))))
    return "".join(f"\\u{ord(m[0][0]):04x}-\\u{ord(m[0][-1]):04x}" for m in _spans(regex.finditer(wanted, every)))


def _spans(found: Iterable) -> Iterable[tuple[str]]:
    """Runs of neighbouring code points of single-character matches, as one-item tuples of first and last."""
    first = last = None
    for m in found:
        c = ord(m[0])
        if last is not None and c == last + 1:
            last = c
            continue
        if first is not None:
            yield (chr(first) + chr(last),)
        first = last = c
    if first is not None:
        yield (chr(first) + chr(last),)


@lru_cache(4)
def splitter(pattern: str):  # noqa: ANN201
    """findall of the pattern. Texts without code points from 0x10000 on go through the re module, with property classes
    written out as ranges, which is faster; others through the regex module."""
    wide, slow = re.compile("[\U00010000-\U0010ffff]").search, regex.compile(pattern).findall
    out, inside, i = [], False, 0
    while i < len(pattern):
        m = re.match(r"\\[pP]\{[^}]*\}|\\[sS]|\\.|.", pattern[i:], re.DOTALL)
        token = m[0]
        if token in ("\\S",) or token.startswith("\\P"):
            if inside:
                return slow
            out.append(f"[^{_ranges(token.lower())}]" if token == "\\S" else f"[^{_ranges('\\p' + token[2:])}]")
        elif token == "\\s" or token.startswith("\\p"):
            out.append(_ranges(token) if inside else f"[{_ranges(token)}]")
        else:
            inside = token == "[" or inside and token != "]"
            out.append(token)
        i += len(token)
    fast = re.compile("".join(out)).findall
    return lambda text: slow(text) if wide(text) else fast(text)


class Codec:
    def __init__(self, ranks: dict[bytes, int], pattern: str) -> None:
        self.rank = ranks
        self.tokens = list(ranks)
        self.ids = np.array(list(ranks.values()))
        self.hash = PerfectHash(self.tokens)
        self.bytes_of = {r: t for t, r in ranks.items()}
        self.split = splitter(pattern)
        self.memo: dict[str, tuple[int, ...]] = {}
        self.older: dict[str, tuple[int, ...]] = {}

    def _learn(self, pieces: set[str]) -> None:
        """Put all pieces into memo; when it is full, it becomes the older one, from which what is still used comes back."""
        if len(self.memo) > MEMO // 2:
            self.memo, self.older = {}, self.memo
        memo, older, todo = self.memo, self.older, []
        for t in pieces:
            if t not in memo:
                if t in older:
                    memo[t] = older[t]
                else:
                    todo.append(t)
        if not todo:
            return
        raw = [t.encode() for t in todo]
        for text, piece, k in zip(todo, raw, self.hash.find(raw).tolist(), strict=True):
            memo[text] = (int(self.ids[k]),) if self.tokens[k] == piece else tuple(merge(piece, self.rank))

    def encode(self, texts: list[str]) -> list[list[int]]:
        split = [self.split(t) for t in texts]
        self._learn(set(chain.from_iterable(split)))
        get = self.memo.__getitem__
        return [list(chain.from_iterable(map(get, x))) for x in split]

    def decode(self, ids: Iterable[int]) -> bytes:
        return b"".join(map(self.bytes_of.__getitem__, ids))


def read_ranks(path: str) -> dict[bytes, int]:
    """Token bytes and ranks of a rank file: base64 and number on each line."""
    with open(path, "rb") as f:
        return {base64.b64decode(a): int(b) for a, b in (line.split() for line in f if line.strip())}


_codecs: dict[str, Codec] = {}


class Shared:
    """What tasks need to make a codec, once per process."""

    def __init__(self, spark: SparkSession, path: str, pattern: str) -> None:
        ranks = read_ranks(path)
        self.name = hashlib.sha256(repr((sorted(ranks.items()), pattern)).encode()).hexdigest()
        self.n_ids = max(ranks.values(), default=-1) + 1
        self.sent, self.pattern = spark.sparkContext.broadcast(ranks), pattern

    def codec(self) -> Codec:
        if self.name not in _codecs:
            _codecs[self.name] = Codec(self.sent.value, self.pattern)
        return _codecs[self.name]

    def __getstate__(self) -> dict:
        return self.__dict__


@lru_cache(1)
def default_vocabulary() -> tuple[str, str]:
    """(path of the rank file, pattern of pre-tokens) of the installed multilingual vocabulary."""
    from spanlex import _tokenizer_assets

    return _tokenizer_assets.path("byte_bpe_multi_50k.tiktoken"), _tokenizer_assets.PATTERN


def encode(docs: DataFrame, path: str | None = None, pattern: str | None = None, text: str = "text", doc_id: str = "doc_id") -> DataFrame:
    """(doc_id, ids array<int>) per row."""
    shared = Shared(docs.sparkSession, path or default_vocabulary()[0], pattern or default_vocabulary()[1])

    def run(batch: pa.RecordBatch) -> pa.RecordBatch:
        ids = shared.codec().encode(common.strings(batch.column(1)))
        return pa.RecordBatch.from_arrays([batch.column(0).cast(pa.int64()), pa.array(ids, pa.list_(pa.int32()))], names=["doc_id", "ids"])

    return common.map_texts(common.plain(docs, doc_id, text), run, "doc_id long, ids array<int>", 256)


def decode(encoded: DataFrame, path: str | None = None, pattern: str | None = None) -> DataFrame:
    """(doc_id, data binary) of (doc_id, ids); null ids decode to no bytes."""
    shared = Shared(encoded.sparkSession, path or default_vocabulary()[0], pattern or default_vocabulary()[1])

    def run(batch: pa.RecordBatch) -> pa.RecordBatch:
        codec = shared.codec()
        return pa.RecordBatch.from_arrays([batch.column(0), pa.array([codec.decode(x or ()) for x in batch.column(1).to_pylist()], pa.binary())], names=["doc_id", "data"])

    return common.map_texts(common.plain(encoded, "doc_id", "ids"), run, "doc_id long, data binary", 256)


def round_trip(docs: DataFrame, path: str | None = None, pattern: str | None = None, text: str = "text", doc_id: str = "doc_id") -> DataFrame:
    """Digests of each row's ids and of the bytes they decode to; ids stay in the task that made them."""
    shared = Shared(docs.sparkSession, path or default_vocabulary()[0], pattern or default_vocabulary()[1])
    sha = lambda b: hashlib.sha256(b).hexdigest()

    def run(batch: pa.RecordBatch) -> pa.RecordBatch:
        codec = shared.codec()
        ids = codec.encode(common.strings(batch.column(1)))
        return pa.RecordBatch.from_arrays(
            [batch.column(0).cast(pa.int64()), pa.array([len(x) for x in ids], pa.int64()), pa.array([sha(",".join(map(str, x)).encode()) for x in ids]), pa.array([sha(codec.decode(x)) for x in ids])],
            names=["doc_id", "n_tokens", "ids_sha256", "decoded_sha256"],
        )

    return common.map_texts(common.plain(docs, doc_id, text), run, "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string", 256)


def op10_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    """round_trip over the whole of documents."""
    return round_trip(common.table(spark, sf_dir, "documents"))
