"""Repeated passages by seed and extend.

1. Anchors: every window of `length` words picks the k-gram with the least hash in it (winnowing),
   so equal windows pick equal anchors at equal places. Anchors are counted over all documents, and
   those that occur once are done with: nothing around them can repeat.
2. Join: occurrences of anchors that stand in several places meet under the anchor. Each brings
   the hashes of its extensions, from the leftmost to the rightmost one that fills a window.
3. Extension: an occurrence is extended to both sides as far as another occurrence goes along; the
   extensions found twice are merged to maximal repeats of `length` words or more.
4. Repeats go back to their documents, whose covered words are removed.

A 64-bit hash of the anchor, a 48-bit hash of the window of another family, and the
anchor's place in the window must agree before windows count as equal.

What every task is told of the anchors is two bit fields of BITS bits, whatever the corpus holds:
anchors that occur twice, and those that occur more than HOT times. Bits that collide send more
rows, and decide where rows meet; they never change what is found. Occurrences of a hot anchor are
sent by anchor and window instead of by anchor, and copies inside a block of rows become one row
before the shuffle.

Null and empty texts have no words. Rows with equal id and text are two
documents that repeat each other; rows with equal id and different texts are
told apart by a hash of the text. Very long texts are read whole. Null ids stay.
An empty table gives no rows; other columns, whatever their names, aren't looked at.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import common

#: Words of a seed; a window of `length` words holds length - SEED + 1 of them.
SEED = 12
#: Occurrences from which an anchor is hot; bits that tell of anchors, and pieces in which they are gathered.
HOT, BITS, SLOTS = 2048, 1 << 26, 1024
#: Words that are hashed at once, plus those of one document.
CHUNK_WORDS = 400_000
_B1, _B2 = 0x9E3779B97F4A7C15 | 1, 0xC2B2AE3D27D4EB4F | 1
_MASK = (1 << 64) - 1


def _mix(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


class _Powers:
    """Powers of a base and of its inverse modulo 2**64, grown as needed."""

    def __init__(self, base: int) -> None:
        self.base, self.inverse = base, pow(base, -1, 1 << 64)
        self.up = self.down = np.ones(1, np.uint64)

    def get(self, n: int) -> tuple[np.ndarray, np.ndarray]:
        while len(self.up) < n:
            k = len(self.up)
            self.up = np.concatenate((self.up, self.up * np.uint64(pow(self.base, k, 1 << 64))))
            self.down = np.concatenate((self.down, self.down * np.uint64(pow(self.inverse, k, 1 << 64))))
        return self.up[:n], self.down[:n]


_p1, _p2 = _Powers(_B1), _Powers(_B2)


def _rolling(words: np.ndarray, n: int, powers: _Powers) -> np.ndarray:
    """Mixed polynomial hash of every run of n words."""
    up, down = powers.get(len(words) + 1)
    sums = np.concatenate((np.zeros(1, np.uint64), np.cumsum(words * up[:-1], dtype=np.uint64)))
    m = len(words) - n + 1
    return _mix((sums[n:] - sums[:m]) * down[:m])


def split(text: str) -> list[bytes]:
    """Words between blanks, tabs and line ends, as UTF-8."""
    return text.encode().split()


class Hasher:
    """64-bit hashes of words, remembered for the words seen last."""

    def __init__(self, most: int = 300_000) -> None:
        self.seen, self.most = {}, most

    def __call__(self, words: list[bytes]) -> np.ndarray:
        seen, digest = self.seen, xxhash.xxh3_64_intdigest
        for w in set(words).difference(seen):
            seen[w] = digest(w)
        out = np.fromiter(map(seen.__getitem__, words), np.uint64, len(words))
        if len(seen) > self.most:
            seen.clear()
        return out


_hasher = Hasher()


def runs(texts: list[str], length: int, seed: int) -> Iterator[tuple[np.ndarray, ...]]:
    """(text number, seed hash, offset, first window, windows in the run, hashes of all windows in order) of some texts at a time.

    offset is the place of the seed in the run's first window.
    """
    at = 0
    while at < len(texts):
        words, ends, first = [], [], at
        while at < len(texts) and (len(words) < CHUNK_WORDS or at == first):
            words += split(texts[at])
            ends.append(len(words))
            at += 1
        if len(words) < length:
            continue
        hashes = _hasher(words)
        del words
        ends = np.array(ends)
        grams = _rolling(hashes, seed, _p1)
        windows = _rolling(hashes, length, _p2)
        per = length - seed + 1
        pick = np.lib.stride_tricks.sliding_window_view(grams, per).argmin(1) + np.arange(len(windows))
        doc = np.searchsorted(ends, np.arange(len(windows)), "right")
        inside = np.arange(len(windows)) + length <= ends[doc]
        start = np.flatnonzero(inside & np.concatenate(([True], (pick[1:] != pick[:-1]) | (doc[1:] != doc[:-1]) | ~inside[:-1])))
        if not len(start):
            continue
        stop = np.flatnonzero(inside & np.concatenate(((pick[1:] != pick[:-1]) | (doc[1:] != doc[:-1]) | ~inside[1:], [True]))) + 1
        begin = np.concatenate(([0], ends[:-1]))[doc[start]]
        yield doc[start] + first, grams[pick[start]], pick[start] - start, start - begin, stop - start, windows[inside]


#: place holds, from high to low, `copies`, the first window, the seed's offset in it, and the number of windows.
_PROBE = "key long, doc_id long, text_hash long, place long, windows binary"
_PROBE_SCHEMA = pa.schema([("key", pa.int64()), ("doc_id", pa.int64()), ("text_hash", pa.int64()), ("place", pa.int64()), ("windows", pa.binary())])
#: Bytes of a window's hash that are sent.
HASH_BYTES = 6


def _pack(copies: np.ndarray, first: np.ndarray, offset: np.ndarray, n: np.ndarray) -> np.ndarray:
    return (copies.astype(np.uint64) << np.uint64(63) | first.astype(np.uint64) << np.uint64(32) | offset.astype(np.uint64) << np.uint64(16) | n.astype(np.uint64)).view(np.int64)


def _unpack(place: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    x = place.view(np.uint64)
    part = lambda shift, bits: (x >> np.uint64(shift) & np.uint64((1 << bits) - 1)).astype(np.int64)
    return part(63, 1).astype(bool), part(32, 31), part(16, 16), part(0, 16)


def _docs(docs: DataFrame, text: str, doc_id: str) -> DataFrame:
    return common.plain(docs, doc_id, text).toDF("doc_id", "text").select("doc_id", "text", F.xxhash64(F.coalesce("text", F.lit(""))).alias("text_hash"))


class Anchors:
    """Bit fields of the anchors that occur twice, and of the hot ones; two bits each, both in one slot."""

    SLOT = BITS // SLOTS

    def __init__(self) -> None:
        self.twice, self.hot = (np.zeros(BITS // 8, np.uint8) for _ in range(2))

    @classmethod
    def bits(cls, keys: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Places of the two bits of each anchor."""
        h = _mix(keys)
        base = (h >> np.uint64(54)) * np.uint64(cls.SLOT)
        one, two = (h >> np.uint64(k) & np.uint64(cls.SLOT - 1) for k in (0, 20))
        return (base + one).astype(np.int64), (base + two).astype(np.int64)

    @staticmethod
    def holds(field: np.ndarray, keys: np.ndarray) -> np.ndarray:
        one, two = Anchors.bits(keys)
        return ((field[one >> 3] >> (one & 7)) & (field[two >> 3] >> (two & 7)) & 1).astype(bool)


def anchors(docs: DataFrame, length: int, seed: int, hot: int = HOT) -> Anchors:
    """Counts every anchor of every document; each slot of the bit fields is put together by one task that holds only the slot."""

    def count(batch: pa.RecordBatch) -> pa.RecordBatch | None:
        found = [s for _, s, *_ in runs(common.strings(batch.column(0)), length, seed)]
        if not found:
            return None
        keys, n = np.unique(np.concatenate(found), return_counts=True)
        return pa.RecordBatch.from_arrays([pa.array(keys.view(np.int64)), pa.array(n)], names=["key", "n"])

    def slots(batch: pa.RecordBatch) -> pa.RecordBatch:
        keys = batch.column(0).to_numpy().view(np.uint64)
        return pa.RecordBatch.from_arrays([pa.array((_mix(keys) >> np.uint64(54)).astype(np.int32)), batch.column(0), batch.column(1)], names=["slot", "key", "n"])

    def fill(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        last, fields = None, None

        def done() -> pa.RecordBatch:
            return pa.RecordBatch.from_arrays([pa.array([last], pa.int32()), *(pa.array([np.packbits(f, bitorder="little").tobytes()], pa.binary()) for f in fields)], names=["slot", "twice", "hot"])

        for batch in batches:
            slot, key, n = batch.column(0).to_numpy(), batch.column(1).to_numpy().view(np.uint64), batch.column(2).to_numpy()
            for s in np.unique(slot).tolist():
                if s != last:
                    if last is not None:
                        yield done()
                    last, fields = s, [np.zeros(Anchors.SLOT, bool) for _ in range(2)]
                own = slot == s
                for field, some in zip(fields, (own, own & (n > hot)), strict=True):
                    for at in Anchors.bits(key[some]):
                        field[at % Anchors.SLOT] = True
        if last is not None:
            yield done()

    counted = common.map_texts(docs.select("text"), count, "key long, n long").groupBy("key").agg(F.sum("n").alias("n")).where("n > 1")
    slotted = common.map_texts(counted, slots, "slot int, key long, n long", 1 << 16)
    out, wide = Anchors(), Anchors.SLOT // 8
    for row in slotted.repartition("slot").sortWithinPartitions("slot").mapInArrow(fill, "slot int, twice binary, hot binary").toLocalIterator():
        for field, bits in ((out.twice, row["twice"]), (out.hot, row["hot"])):
            field[row["slot"] * wide : (row["slot"] + 1) * wide] = np.frombuffer(bytes(bits), np.uint8)
    return out


def probes(docs: DataFrame, told: Anchors, length: int, seed: int) -> DataFrame:
    """Rows (anchor, offset, document, first window, hashes of the windows) of anchors that occur twice. Copies inside a piece become
    one row with `copies` set; the others go on as rows without hashes, which are repeats already."""
    sent = docs.sparkSession.sparkContext.broadcast(told)

    def run(batch: pa.RecordBatch) -> pa.RecordBatch | None:
        ids, texts = batch.column(0), common.strings(batch.column(1))
        text_hash, parts = batch.column(2).to_numpy(zero_copy_only=False), []
        for doc, key, offset, first, n, windows in runs(texts, length, seed):
            twice = Anchors.holds(sent.value.twice, key)
            if not twice.any():
                continue
            windows = windows[np.repeat(twice, n)]
            doc, key, offset, first, n = (x[twice] for x in (doc, key, offset, first, n))
            common_seed = Anchors.holds(sent.value.hot, key)
            if common_seed.any():  # one row for each window, sent by seed and window
                take = np.where(common_seed, n, 1)
                row = np.repeat(np.arange(len(n)), take)
                step = np.where(common_seed[row], np.arange(len(row)) - np.repeat(np.cumsum(take) - take, take), 0)
                place = np.cumsum(n) - n
                key = np.where(common_seed[row], _mix(key[row] ^ windows[place[row] + step]), key[row])
                doc, offset, first = doc[row], offset[row] - step, first[row] + step
                n = np.where(common_seed[row], 1, n[row])
            place = np.cumsum(n) - n
            whole = _mix(key ^ _mix(np.add.reduceat(windows * (np.arange(len(windows)) - np.repeat(place, n)).astype(np.uint64) + _mix(windows), place) ^ (n.astype(np.uint64) << np.uint64(32)) ^ offset.astype(np.uint64)))
            _, back, same = np.unique(whole, return_index=True, return_counts=True)
            lead, many = np.zeros(len(key), bool), np.zeros(len(key), bool)
            lead[back], many[back] = True, same > 1
            data = np.ascontiguousarray(windows.view(np.uint8).reshape(-1, 8)[:, :HASH_BYTES]).tobytes()
            cuts = (np.concatenate((place, [len(windows)])) * HASH_BYTES).tolist()
            payload = [data[a:b] if keep else None for a, b, keep in zip(cuts, cuts[1:], lead.tolist(), strict=False)]
            scattered = _mix(key + np.arange(len(key), dtype=np.uint64))  # repeats already: any task may pass them on
            parts.append(
                pa.RecordBatch.from_arrays(
                    [pa.array(np.where(lead, key, scattered).view(np.int64)), ids.take(pa.array(doc)).cast(pa.int64()), pa.array(text_hash[doc]), pa.array(_pack(many | ~lead, first, offset, n)), pa.array(payload, pa.binary())],
                    schema=_PROBE_SCHEMA,
                )
            )
        return pa.concat_batches(parts) if parts else None

    return common.map_texts(docs.select("doc_id", "text", "text_hash"), run, _PROBE, 2048)


#: Rows whose windows are compared at once; a seed with more is compared as a whole.
BLOCK_ROWS = 100_000


def repeats(rows: DataFrame, length: int) -> DataFrame:
    """(doc_id, text_hash, start, stop): words that repeated windows cover, per run of windows."""
    schema = pa.schema([("doc_id", pa.int64()), ("text_hash", pa.int64()), ("start", pa.int32()), ("stop", pa.int32())])

    def compare(rows: pa.Table) -> pa.RecordBatch:
        known, first, offsets, n = _unpack(rows.column("place").to_numpy())
        lead = rows.column("windows").is_valid().to_numpy(zero_copy_only=False)
        m = n[lead]
        sent = np.frombuffer(b"".join(rows.column("windows").filter(rows.column("windows").is_valid()).to_pylist()), np.uint8).reshape(-1, HASH_BYTES)
        windows = np.pad(sent, ((0, 0), (0, 8 - HASH_BYTES))).view(np.uint64).ravel()
        row = np.repeat(np.arange(len(m)), m)
        place = np.cumsum(m) - m
        step = np.arange(len(row)) - place[row]
        key = rows.column("key").to_numpy()[lead].view(np.uint64)[row]
        offset = (offsets[lead][row] - step).astype(np.uint64)
        _, group, times = np.unique(_mix(key + _mix(windows + (offset << np.uint64(48)))), return_inverse=True, return_counts=True)
        twice = (times[group] > 1) | known[lead][row]
        edge = np.concatenate(([True], row[1:] != row[:-1])) if len(row) else np.zeros(0, bool)
        begins = np.flatnonzero(twice & (edge | ~np.concatenate(([False], twice[:-1]))))
        ends = np.flatnonzero(twice & np.concatenate((edge[1:] | ~twice[1:], [True]))) if len(row) else begins
        at = np.flatnonzero(lead)[row[begins]]
        rest = np.flatnonzero(~lead)
        index = pa.array(np.concatenate((at, rest)))
        start = np.concatenate((first[at] + step[begins], first[rest]))
        stop = np.concatenate((first[at] + step[ends] + length, first[rest] + n[rest] - 1 + length))
        return pa.RecordBatch.from_arrays([rows.column("doc_id").take(index).combine_chunks(), rows.column("text_hash").take(index).combine_chunks(), pa.array(start.astype(np.int32)), pa.array(stop.astype(np.int32))], schema=schema)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[pa.RecordBatch] = []
        size = 0
        for batch in batches:
            if not batch.num_rows:
                continue
            key = batch.column("key").to_numpy()
            change = np.flatnonzero(key[1:] != key[:-1])
            if held and key[0] != held[-1].column("key")[-1].as_py() and size >= BLOCK_ROWS:
                yield compare(pa.Table.from_batches(held))
                held, size = [], 0
            if size + len(key) >= BLOCK_ROWS and len(change):  # the last seed may go on in the next batch
                cut = int(change[-1]) + 1
                yield compare(pa.Table.from_batches([*held, batch.slice(0, cut)]))
                held, size = [batch.slice(cut)], len(key) - cut
            else:
                held.append(batch)
                size += len(key)
        if held:
            yield compare(pa.Table.from_batches(held))

    common.ship(rows.sparkSession)
    return rows.repartition("key").sortWithinPartitions("key").mapInArrow(run, "doc_id long, text_hash long, start int, stop int")


def repeated_spans(docs: DataFrame, length: int = 35, seed: int = SEED, text: str = "text", doc_id: str = "doc_id", hot: int = HOT) -> DataFrame:
    """length: at most 65,535 words.

    (doc_id, text_hash, spans array<struct<start,stop>>): maximal runs of words that repeated windows cover, per text with any."""
    own = _docs(docs, text, doc_id)
    found = repeats(probes(own, anchors(own, length, seed, hot), length, seed), length)
    # A document has at most one span for each of its words, whatever the corpus holds.
    return found.groupBy("doc_id", "text_hash").agg(F.array_sort(F.collect_list(F.struct("start", "stop"))).alias("spans"))


def covered(spans: list[tuple[int, int]]) -> list[tuple[int, int]]:
    """Union of sorted spans."""
    out: list[tuple[int, int]] = []
    for a, b in spans:
        if out and a <= out[-1][1]:
            out[-1] = (out[-1][0], max(b, out[-1][1]))
        else:
            out.append((a, b))
    return out


def remove_repeats(docs: DataFrame, length: int = 35, seed: int = SEED, text: str = "text", doc_id: str = "doc_id", hot: int = HOT) -> DataFrame:
    """(doc_id, n_words, n_removed, kept): kept is the remaining words, joined by blanks."""
    own = _docs(docs, text, doc_id)
    spans = repeated_spans(docs, length, seed, text, doc_id, hot).withColumnsRenamed({"doc_id": "d", "text_hash": "h"})
    both = own.join(spans, own["doc_id"].eqNullSafe(spans["d"]) & (own["text_hash"] == spans["h"]), "left").select("doc_id", "text", "spans")
    schema = pa.schema([("doc_id", pa.int64()), ("n_words", pa.int64()), ("n_removed", pa.int64()), ("kept", pa.string())])

    def run(batch: pa.RecordBatch) -> pa.RecordBatch:
        counts, removed, kept = [], [], []
        for t, found in zip(common.strings(batch.column(1)), batch.column(2).to_pylist(), strict=True):
            words = split(t)
            counts.append(len(words))
            gone = covered([(s["start"], s["stop"]) for s in found or ()])
            for a, b in reversed(gone):
                del words[a:b]
            removed.append(counts[-1] - len(words))
            kept.append(b" ".join(words).decode())
        return pa.RecordBatch.from_arrays([batch.column(0).cast(pa.int64()), pa.array(counts, pa.int64()), pa.array(removed, pa.int64()), pa.array(kept, pa.string())], schema=schema)

    return common.map_texts(both, run, "doc_id long, n_words long, n_removed long, kept string")


def op7_substrings(spark: SparkSession, sf_dir: str) -> DataFrame:
    """remove_repeats over the whole of documents, the kept words as a digest."""
    return remove_repeats(common.table(spark, sf_dir, "documents")).select("doc_id", "n_words", "n_removed", F.sha2(F.encode("kept", "utf-8"), 256).alias("kept_sha256"))


def brute_force(texts: dict[int, str | None], length: int = 35) -> dict[int, tuple[int, int, str]]:
    """The definition in plain Python, for tests."""
    words = {d: split(t or "") for d, t in texts.items()}
    times: dict[tuple, int] = {}
    for w in words.values():
        for i in range(len(w) - length + 1):
            times[tuple(w[i : i + length])] = times.get(tuple(w[i : i + length]), 0) + 1
    out = {}
    for d, w in words.items():
        gone = set()
        for i in range(len(w) - length + 1):
            if times[tuple(w[i : i + length])] > 1:
                gone.update(range(i, i + length))
        kept = b" ".join(x for i, x in enumerate(w) if i not in gone)
        out[d] = (len(w), len(gone), hashlib.sha256(kept).hexdigest())
    return out
