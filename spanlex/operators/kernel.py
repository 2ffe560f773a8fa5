"""One pass over documents with the index in memory: candidates and verified mentions of a batch of documents, as arrays.

Tokens are known by the 64-bit hash that Spark's xxhash64 gives them; tokens of the dictionary that share a hash are refused
when the index is made. Index, windows, prefixes, candidates and scores are flat arrays; there is no step per window or token.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator
from dataclasses import dataclass, fields
from itertools import combinations

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.bounds import Bounds, window_range
from ..session import ship

MENTION = "doc_id long, p int, l int, entity_id long, derived_id long, overlap int, union_size int, score double"
CANDIDATE = "doc_id long, p int, l int, entity_id long"
STRATEGIES = ("enumerate", "clustered", "incremental", "deferred")
#: For dictionaries of common words: windows meet forms by three of their rarest tokens instead of one. It gives mentions only.
GROUPS = "groups"
#: Bytes of arrays that go to every task; above them, extraction joins by shuffle.
BROADCAST_BYTES = 256 << 20
#: Bytes of arrays of a slice of a dictionary, about; the driver makes and a task holds one slice at a time.
SLICE_BYTES = 32 << 20
#: Array bytes of an index for each byte of its text, at most about; what is decided before the index is made goes by this.
BYTES_PER_TEXT = 5
#: Tokens of a batch, and rows that a step expands to at once, about.
BATCH_TOKENS, MOST_ROWS = 1 << 16, 1 << 21
#: Copies of a token that a form or window tells apart.
_COPIES = 1 << 16
#: Tokens of a group at most, one less where strings have over _SPARE tokens that need not be common; copies that groups tell apart,
#: further copies of a token count as the last of these; entries of a sieve as a power of two, at most.
_GROUP, _SPARE, _GROUP_COPIES, _SIEVE = 4, 4, 8, 24
#: Pairs that are verified at once, so that their columns stay in a processor's cache.
_PAIRS = 1 << 15
_NONE = np.iinfo(np.int32).max


def _starts(counts: np.ndarray) -> np.ndarray:
    return np.concatenate(([0], np.cumsum(counts)))


def _spread(counts: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """For runs of these lengths: the run of each element and its place in the run."""
    run = np.repeat(np.arange(len(counts)), counts)
    return run, np.arange(len(run)) - np.repeat(np.cumsum(counts) - counts, counts)


def _parts(counts: np.ndarray) -> Iterator[slice]:
    """Slices of runs that have about MOST_ROWS elements together."""
    ends, at = np.cumsum(counts), 0
    while at < len(counts):
        stop = max(at + 1, int(np.searchsorted(ends, (ends[at - 1] if at else 0) + MOST_ROWS, "right")))
        yield slice(at, stop)
        at = stop


def _edges(*sorted_columns: np.ndarray) -> np.ndarray:
    """Places where a run of equal rows of sorted columns starts."""
    change = np.ones(len(sorted_columns[0]), bool)
    if len(change):
        change[1:] = np.logical_or.reduce([c[1:] != c[:-1] for c in sorted_columns])
    return np.flatnonzero(change)


def _copies(rows: np.ndarray) -> np.ndarray:
    """rows of ranks with each later copy of a rank told apart from the first."""
    out = rows.astype(np.int64) * _COPIES
    for j in range(1, rows.shape[1]):
        out[:, j] += (rows[:, :j] == rows[:, j, None]).sum(1)
    return out


@dataclass
class MemoryIndex:
    """Flat arrays. Tokens: sorted hashes with their rank, from 1 for the rarest. Forms stand by origin, `forms_of` says where an
    origin's begin, `spans` where the tokens of a form begin. Postings stand by rank and length: plain ones (length, place, origin),
    and clustered ones (length, origin, least place, number of plain ones)."""

    hashes: np.ndarray
    ranks: np.ndarray
    entities: np.ndarray
    forms_of: np.ndarray
    form_ids: np.ndarray
    spans: np.ndarray
    tokens: np.ndarray
    plain_at: np.ndarray
    plain_n: np.ndarray
    plain_place: np.ndarray
    plain_entity: np.ndarray
    list_at: np.ndarray
    list_n: np.ndarray
    list_entity: np.ndarray
    list_least: np.ndarray
    list_entries: np.ndarray
    semantics: str = "bag"

    @property
    def nbytes(self) -> int:
        return sum(v.nbytes for f in fields(self) if isinstance(v := getattr(self, f.name), np.ndarray))

    @property
    def lengths(self) -> tuple[int, int]:
        n = np.diff(self.spans)
        return (int(n.min()), int(n.max())) if len(n) else (0, 0)

    @classmethod
    def of(cls, entity_ids: np.ndarray, form_ids: np.ndarray, offsets: np.ndarray, tokens: pa.StringArray, hashes: np.ndarray, semantics: str = "bag", rarest: int | None = None, postings: bool = True) -> MemoryIndex:
        """From forms: their origins and ids, where the tokens of each begin, and all tokens with their hashes. `rarest` is a hash that
        counts as the rarest whatever its frequency. Groups do without postings."""
        order = np.lexsort((form_ids, entity_ids))
        run, step = _spread(np.diff(offsets)[order])
        flat = offsets[:-1][order][run] + step
        coded = tokens.dictionary_encode()
        code = coded.indices.to_numpy(zero_copy_only=False).astype(np.int64)
        known = len(coded.dictionary)
        by_code = np.zeros(known, np.int64)
        by_code[code] = hashes
        if len(np.unique(by_code)) < known:
            raise ValueError("two tokens of the dictionary have the same 64-bit hash")
        rank_of = np.zeros(known, np.int32)
        freq = np.bincount(code, minlength=known)
        if rarest is not None:
            freq[by_code == rarest] = 0
        rank_of[pc.sort_indices(pa.table({"f": pa.array(freq), "t": coded.dictionary}), [("f", "ascending"), ("t", "ascending")]).to_numpy()] = np.arange(1, known + 1, dtype=np.int32)
        rank = rank_of[code][flat]
        by_form = np.lexsort((rank, run))
        rank, run = rank[by_form], run[by_form]
        first = np.zeros(len(rank), bool)
        first[_edges(run, rank)] = True
        if semantics == "set":
            rank, run, first = rank[first], run[first], first[first]
        n = np.bincount(run, minlength=len(order))
        spans = _starts(n)
        entities, forms_of = np.unique(entity_ids[order], return_index=True)
        entity = np.searchsorted(entities, entity_ids[order])[run]
        place = np.arange(len(run)) - spans[run] + 1
        size = n[run]
        rows = np.flatnonzero(first if postings else np.zeros(0, bool))
        rows = rows[np.lexsort((place[rows], entity[rows], size[rows], rank[rows]))]
        r, s, e, q = rank[rows], size[rows], entity[rows], place[rows]
        at = _edges(r, s, e)
        by_hash = np.argsort(by_code)
        where = np.arange(known + 2)
        small = lambda x: x.astype(np.int32)
        return cls(
            by_code[by_hash], rank_of[by_hash], entities, np.append(forms_of, len(order)), form_ids[order], spans, small(rank),
            np.searchsorted(r, where), s.astype(np.uint16), q.astype(np.uint16), small(e),
            np.searchsorted(r[at], where), s[at].astype(np.uint16), small(e[at]), q[at].astype(np.uint16), small(np.diff(np.append(at, len(r)))), semantics,
        )

    def ranked(self, hashes: np.ndarray) -> np.ndarray:
        """Rank of each token, 0 for those that no form holds."""
        if not len(self.hashes):
            return np.zeros(len(hashes), np.int32)
        at = np.minimum(np.searchsorted(self.hashes, hashes), len(self.hashes) - 1)
        return np.where(self.hashes[at] == hashes, self.ranks[at], 0).astype(np.int32)


def array_bytes(known: int, origins: int, forms: int, tokens: int, plain: int, lists: int) -> dict[str, int]:
    """Bytes of the arrays of a MemoryIndex over bags with so many different tokens, origins, forms, tokens of forms, plain and clustered postings."""
    at = 8 * (known + 2)
    out = {"plain": at + plain * (2 + 2 + 4), "clustered": at + lists * (2 + 4 + 2 + 4)}
    return out | {"all": out["plain"] + out["clustered"] + known * (8 + 4) + 8 * origins + 8 * (origins + 1) + 8 * forms + 8 * (forms + 1) + 4 * tokens}


@dataclass
class Windows:
    """Of the windows that hold enough valid tokens to be similar to anything: place, length, size and, one row for each distinct
    valid token of a window's prefix, the number of the window and the rank."""

    p: np.ndarray
    l: np.ndarray
    size: np.ndarray
    row: np.ndarray
    rank: np.ndarray


class Batch:
    """Documents as one sequence of ranks; `end` is where the document of a place ends, `before` where its token stood last."""

    def __init__(self, index: MemoryIndex, hashes: np.ndarray, offsets: np.ndarray) -> None:
        n = np.diff(offsets)
        self.offsets, self.rank = offsets, index.ranked(hashes)
        self.doc, _ = _spread(n)
        self.end = np.repeat(offsets[1:], n)
        self.before = np.full(len(hashes), -1, np.int64)
        if index.semantics == "set":
            order = np.lexsort((hashes, self.doc))
            again = np.ones(len(order), bool)
            again[_edges(self.doc[order], hashes[order])] = False
            self.before[order[1:][again[1:]]] = order[:-1][again[1:]]


@dataclass
class Groups:
    """Forms by groups of `size` tokens: the keys in order, where the forms of each begin, the forms, and a sieve in front of the keys.
    A window never needs more than its `front` rarest tokens."""

    size: int
    front: int
    key: np.ndarray
    at: np.ndarray
    form: np.ndarray
    sieve: np.ndarray
    shift: np.uint64

    @classmethod
    def make(cls, size: int, front: int, key: np.ndarray, form: np.ndarray) -> Groups:
        order = np.argsort(key, kind="stable")
        key = key[order]
        edge = _edges(key)
        bits = max(8, min(_SIEVE, len(edge).bit_length() + 3))
        shift, sieve = np.uint64(64 - bits), np.zeros(1 << bits, bool)
        sieve[key >> shift] = True
        return cls(size, front, key[edge], np.append(edge, len(key)).astype(np.int32), form[order], sieve, shift)

    def meet(self, codes: list[np.ndarray], front: np.ndarray, more: np.ndarray | None) -> tuple[np.ndarray, np.ndarray]:
        """(row, number of the key) for all groups of the first `front` columns of each row that are keys; `more` is added to each group."""
        rows, keys = [np.zeros(0, np.int64)], [np.zeros(0, np.uint64)]
        every = len(front)

        def step(sums: np.ndarray | None, first: int, left: int) -> None:
            for c in range(first, most - left + 1):
                if left > 1:
                    step(codes[c] if sums is None else sums + codes[c], c + 1, left - 1)
                    continue
                some = reach[c]
                key = codes[c] if sums is None else sums + codes[c]
                key = key if more is None else key + more
                key = key if some is None else key[some]
                hit = np.flatnonzero(self.sieve[key >> self.shift])
                rows.append(hit if some is None else some[hit])
                keys.append(key[hit])

        most = min(int(front.max()) if every else 0, len(codes))
        reach = [None if len(some := np.flatnonzero(front > c)) == every else some for c in range(most)]
        if most >= self.size:
            step(None, 0, self.size)
        row, key = np.concatenate(rows), np.concatenate(keys)
        at = np.minimum(np.searchsorted(self.key, key), len(self.key) - 1)
        met = np.flatnonzero(self.key[at] == key)
        return row[met], at[met]


class Kernel:
    """Extraction by one strategy at one threshold."""

    def __init__(self, index: MemoryIndex, bounds: Bounds, strategy: str = "deferred", max_window: int | None = None, home: np.ndarray | None = None) -> None:
        """home: for groups, the number in the batch of the one document in which an origin is looked for."""
        if strategy not in (*STRATEGIES, GROUPS):
            raise ValueError(f"no strategy {strategy}")
        if index.semantics == "set" and max_window is None:
            raise ValueError("a window of any length may have few distinct tokens: sets need max_window")
        self.index, self.bounds, self.strategy, self.sets = index, bounds, strategy, index.semantics == "set"
        if not len(index.form_ids):
            self.low, self.high = 1, 0
        elif self.sets:
            self.low, self.high = window_range(bounds, *index.lengths, max_window)[0], max_window
        else:
            self.low, self.high = window_range(bounds, *index.lengths, max_window)
        self.longest = index.lengths[1]
        top = max(self.high, self.longest)
        sizes = range(1, top + 1)
        self.need = np.array([1, *map(bounds.need, sizes)])
        self.prefix = np.array([0, *map(bounds.prefix_len, sizes)])
        self.least = np.array([1, *map(bounds.min_size, sizes)])
        self.most = np.array([0, *(bounds.max_size(n, max_window) for n in sizes)])
        # Lengths of forms that fit a window of some size.
        n = np.arange(1, self.longest + 1)
        self.from_n = 1 + np.searchsorted(self.most[n], np.arange(top + 1), "left")
        self.to_n = np.searchsorted(self.least[n], np.arange(top + 1), "right")
        self.home = home
        form = np.repeat(np.arange(len(index.form_ids)), np.diff(index.spans))
        #: Whether a form holds a token more than once.
        self.repeats = np.bincount(form, minlength=len(index.form_ids)) > np.bincount(form[_edges(form, index.tokens)], minlength=len(index.form_ids))
        if strategy == GROUPS:
            self._index_groups()
        self.list_key = np.repeat(np.arange(len(index.list_at) - 1), np.diff(index.list_at)) * (self.longest + 1) + index.list_n if len(index.list_n) else np.zeros(0, np.int64)

    # Windows and their prefixes.

    def windows(self, batch: Batch) -> Windows:
        """A window longer by one token keeps the rarest tokens of the shorter one and takes the new token in where it belongs, at
        all places at once. A prefix never needs more of them than the longest window's. With fresh strategies every window is
        sorted on its own."""
        shared = self.strategy in ("incremental", "deferred")
        found: list[tuple[np.ndarray, ...]] = []
        rows: list[tuple[np.ndarray, np.ndarray]] = []
        count = 0
        for l, p, known, size, rarest in self._places(batch, int(self.prefix.max()) if shared else 0):
            front = known - self.need[size] + 1
            if shared:
                columns = [c[p] for c in rarest[: int(front.max())]]
            else:
                columns = list(np.sort(self._ranks(batch, p, l, _NONE), 1)[:, : int(front.max())].T)
            last = np.zeros(len(p), np.int32)
            for c, own in enumerate(columns):
                some = np.flatnonzero((front > c) & (own != last))
                rows.append((some + count, own[some]))
                last = own
            found.append((p, np.full(len(p), l), size))
            count += len(p)
        none = np.zeros(0, np.int64)
        p, l, size = (np.concatenate(x) for x in zip(*found, strict=True)) if found else (none, none, none)
        row, rank = (np.concatenate(x) for x in zip(*rows, strict=True)) if rows else (none, none)
        return Windows(p, l, size.astype(np.int64), row, rank.astype(np.int64))

    def _places(self, batch: Batch, keep: int) -> Iterator[tuple[int, np.ndarray, np.ndarray, np.ndarray, list[np.ndarray]]]:
        """For each length the places of windows that hold enough valid tokens, their numbers of valid tokens and sizes, and for all
        places the `keep` rarest tokens in order, until the next length."""
        n = len(batch.rank)
        rarest = [np.full(n, _NONE, np.int32) for _ in range(keep)]
        known, size = np.zeros(n, np.int32), np.zeros(n, np.int32)
        for l in range(1, min(self.high, n) + 1):
            m = n - l + 1
            known, size, rarest = known[:m], size[:m], [c[:m] for c in rarest]
            comes = batch.rank[l - 1 :]
            new = batch.before[l - 1 :] < np.arange(m) if self.sets else np.True_
            valid = (comes > 0) & new
            known += valid
            size += new
            carry = np.where(valid, comes, _NONE)
            for c in rarest:
                later = np.maximum(c, carry)
                np.minimum(c, carry, out=c)
                carry = later
            if l < self.low:
                continue
            p = np.flatnonzero((known >= self.need[size]) & (np.arange(m) + l <= batch.end[:m]))
            if len(p):
                yield l, p, known[p], size[p], rarest

    def _ranks(self, batch: Batch, p: np.ndarray, l: int | np.ndarray, other: int) -> np.ndarray:
        """Ranks of windows as rows; `other` stands for unknown tokens, places beyond the window and, for sets, later copies."""
        wide = int(np.max(l)) if np.size(l) else 0
        at = p[:, None] + np.arange(wide)
        inside = np.arange(wide) < np.reshape(l, (-1, 1))
        at = np.minimum(at, len(batch.rank) - 1)
        ok = inside & (batch.rank[at] > 0)
        if self.sets:
            ok &= batch.before[at] < p[:, None]
        return np.where(ok, batch.rank[at], other)

    # Candidates.

    def candidates(self, batch: Batch) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
        """(place, length, size, origin) of windows and origins that share a prefix token, each once, in order."""
        w = self.windows(batch)
        number, entity = {"enumerate": self._enumerate, "clustered": self._clustered}.get(self.strategy, self._ranges)(batch, w)
        if not len(number):
            return number, number, number, number
        # Windows stand by length, so their numbers are put in the order of places first.
        order = np.lexsort((w.l, w.p))
        place = np.empty(len(order), np.int64)
        place[order] = np.arange(len(order))
        both = np.unique(place[number] * len(self.index.entities) + entity)
        number, entity = np.divmod(both, len(self.index.entities))
        number = order[number]
        return w.p[number], w.l[number], w.size[number], entity

    def _gather(self, counts: np.ndarray, step: Callable[[slice, np.ndarray, np.ndarray], tuple[np.ndarray, np.ndarray]]) -> tuple[np.ndarray, np.ndarray]:
        """(window, origin) of all parts; a part is dealt with by `step` with the run and the place of each element, and thinned out."""
        out = []
        for part in _parts(counts):
            number, entity = step(part, *_spread(counts[part]))
            if len(number):
                out.append(np.unique(number * len(self.index.entities) + entity))
        both = np.concatenate(out) if out else np.zeros(0, np.int64)
        return np.divmod(both, max(1, len(self.index.entities)))

    def _enumerate(self, batch: Batch, w: Windows) -> tuple[np.ndarray, np.ndarray]:
        """Every entry of the list of every prefix token of every window."""
        ix = self.index
        counts = np.diff(ix.plain_at)[w.rank]

        def step(part: slice, run: np.ndarray, at: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
            entry = ix.plain_at[w.rank[part]][run] + at
            n, size = ix.plain_n[entry], w.size[w.row[part]][run]
            ok = (ix.plain_place[entry] <= self.prefix[n]) & (self.least[n] <= size) & (size <= self.most[n])
            return w.row[part][run[ok]], ix.plain_entity[entry[ok]].astype(np.int64)

        return self._gather(counts, step)

    def _groups(self, rank: np.ndarray, from_n: np.ndarray, to_n: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Where the clustered entries of a rank with these lengths start, and how many there are."""
        key = rank * (self.longest + 1)
        a, b = np.searchsorted(self.list_key, key + from_n, "left"), np.searchsorted(self.list_key, key + to_n, "right")
        return a, np.maximum(0, b - a)

    def _clustered(self, batch: Batch, w: Windows) -> tuple[np.ndarray, np.ndarray]:
        """For every prefix token of every window the groups of fitting lengths, one entry for each origin."""
        ix, size = self.index, w.size[w.row]
        start, counts = self._groups(w.rank, self.from_n[size], self.to_n[size])

        def step(part: slice, run: np.ndarray, at: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
            entry = start[part][run] + at
            ok = ix.list_least[entry] <= self.prefix[ix.list_n[entry]]
            return w.row[part][run[ok]], ix.list_entity[entry[ok]].astype(np.int64)

        return self._gather(counts, step)

    def deltas(self, w: Windows) -> tuple[np.ndarray, ...]:
        """(place, rank, first, last): runs of lengths at which a token is in the prefix at a place: it comes at the first and is gone
        after the last. Rows are numbers of windows, which follow each other in a run."""
        order = np.lexsort((w.l[w.row], w.rank, w.p[w.row]))
        row, rank = w.row[order], w.rank[order]
        p, l = w.p[row], w.l[row]
        start = _edges(p, rank, l - np.arange(len(l)))
        stop = np.append(start[1:], len(row)) - 1
        return p[start], rank[start], row[start], row[stop]

    def _ranges(self, batch: Batch, w: Windows) -> tuple[np.ndarray, np.ndarray]:
        """Lists meet runs of lengths instead of windows: incremental reads a list for each run of a place, deferred once for each
        token of a document, for all places at which it is in a prefix."""
        if not len(w.row):
            return w.row, w.row
        ix = self.index
        p, rank, first, last = self.deltas(w)
        small, large = w.size[first], w.size[last]
        if self.strategy == "incremental":
            start, counts = self._groups(rank, self.from_n[small], self.to_n[large])
            entry_n, entry_entity, entry_least = ix.list_n, ix.list_entity, ix.list_least
        else:
            # What the lists of a document hold within their prefixes, by (document, token), read once.
            order = np.lexsort((rank, batch.doc[p]))
            p, rank, first, last, small, large = (x[order] for x in (p, rank, first, last, small, large))
            edge = _edges(batch.doc[p], rank)
            lo, hi = np.minimum.reduceat(small, edge), np.maximum.reduceat(large, edge)
            at, n_of = self._groups(rank[edge], self.from_n[lo], self.to_n[hi])
            run, step = _spread(n_of)
            entry = at[run] + step
            ok = ix.list_least[entry] <= self.prefix[ix.list_n[entry]]
            run, entry = run[ok], entry[ok]
            entry_n, entry_entity, entry_least = ix.list_n[entry], ix.list_entity[entry], None
            key = run * (self.longest + 1) + entry_n
            own = np.repeat(np.arange(len(edge)), np.diff(np.append(edge, len(p)))) * (self.longest + 1)
            start = np.searchsorted(key, own + self.from_n[small], "left")
            counts = np.maximum(0, np.searchsorted(key, own + self.to_n[large], "right") - start)
        # The number of the window at a place and length.
        where = np.full((len(batch.rank), self.high - self.low + 1), -1, np.int32)
        where[w.p, w.l - self.low] = np.arange(len(w.p))
        l1, l2 = w.l[first], w.l[last]

        def step(part: slice, run: np.ndarray, at: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
            entry = start[part][run] + at
            n = entry_n[entry].astype(np.int64)
            a, b = l1[part][run], l2[part][run]
            if not self.sets:
                a, b = np.maximum(a, self.least[n]), np.minimum(b, self.most[n])
            ok = a <= b
            if entry_least is not None:
                ok &= entry_least[entry] <= self.prefix[n]
            a, b, run, entry, n = a[ok], b[ok], run[ok], entry[ok], n[ok]
            each, more = _spread(b - a + 1)
            number = where[p[part][run[each]], a[each] + more - self.low].astype(np.int64)
            entity = entry_entity[entry[each]].astype(np.int64)
            if self.sets:
                size = w.size[number]
                ok = (self.least[n[each]] <= size) & (size <= self.most[n[each]])
                number, entity = number[ok], entity[ok]
            return number, entity

        return self._gather(counts, step)

    # Verification.

    def mentions(self, batch: Batch) -> tuple[np.ndarray, ...]:
        """(place, length, origin, form, overlap, union, score) of accepted pairs, each with its best form, the least id among equals."""
        if self.strategy == GROUPS:
            return self._mentions_by_groups(batch)
        p, l, size, entity = self.candidates(batch)
        ix, out = self.index, []
        counts = np.diff(ix.forms_of)[entity] if len(entity) else np.zeros(0, np.int64)
        for part in _parts(counts * (8 * max(1, self.high))):
            run, step = _spread(counts[part])
            run += part.start
            form = ix.forms_of[entity[run]] + step
            n = ix.spans[form + 1] - ix.spans[form]
            ok = (self.least[n] <= size[run]) & (size[run] <= self.most[n])
            run, form, n = run[ok], form[ok], n[ok]
            o = self._overlap(batch, p[run], l[run], form, n)
            ok = self._accepts(o, n, size[run])
            run, form, n, o = run[ok], form[ok], n[ok], o[ok]
            score = self._score(o, n, size[run])
            best = np.lexsort((form, -score, run))
            best = best[_edges(run[best])]
            run = run[best]
            out.append((p[run], l[run], ix.entities[entity[run]], ix.form_ids[form[best]], o[best], n[best] + size[run] - o[best], score[best]))
        none = np.zeros(0, np.int64)
        return tuple(np.concatenate(x) for x in zip(*out, strict=True)) if out else (none,) * 6 + (np.zeros(0),)

    # Groups. A window of m tokens and a form of n are similar from some number t of common tokens on. The g rarest of these, g <= t, are
    # among all but the t - g most frequent tokens of either, so groups of g of those miss nothing and meet far fewer forms than
    # single tokens do. Forms stand by t, and a window of m tokens looks for the forms of each length under the t of both.

    @staticmethod
    def _coded(element: np.ndarray) -> np.ndarray:
        """A random number for each element; that of a group is their sum. Groups that share one only bring forms that verification refuses."""
        out = (element.astype(np.uint64) + np.uint64(1)) * np.uint64(0x9E3779B97F4A7C15)
        out = (out ^ (out >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
        out = (out ^ (out >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
        return out ^ (out >> np.uint64(31))

    def _at_home(self, home: np.ndarray) -> np.ndarray:
        return self._coded(home.astype(np.int64) - (1 << 62))

    def _index_groups(self) -> None:
        """Forms by groups of tokens, copies told apart."""
        ix = self.index
        n = np.diff(ix.spans)
        self.n_of, self.origin = n.astype(np.int32), np.repeat(np.arange(len(ix.entities), dtype=np.int32), np.diff(ix.forms_of))
        edge = _edges(np.repeat(np.arange(len(n)), n), ix.tokens)
        copy = np.arange(len(ix.tokens)) - np.repeat(edge, np.diff(np.append(edge, len(ix.tokens))))
        code = self._coded(ix.tokens.astype(np.int64) * _GROUP_COPIES + np.minimum(copy, _GROUP_COPIES - 1))
        #: By sizes of windows and forms: common tokens that make them similar, 0 where no number does.
        self.common = np.zeros((self.high + 1, self.longest + 1), np.int64)
        for k in np.unique(n):
            for m in range(int(self.least[k]), min(int(self.most[k]), self.high) + 1):
                t = max(1, self.bounds.required_overlap(int(k), m))
                self.common[m, k] = t if t <= min(m, k) else 0
        self.groups: dict[int, Groups] = {}
        for t in map(int, np.unique(self.common[self.common > 0])):
            sizes, lengths = np.nonzero(self.common == t)
            spare = int(max(sizes.max(), lengths.max())) - t
            g = min(t, _GROUP if spare <= _SPARE else _GROUP - 1)
            keys, forms = [np.zeros(0, np.uint64)], [np.zeros(0, np.int32)]
            for k in np.unique(lengths):
                form = np.flatnonzero(n == k).astype(np.int32)
                home = np.uint64(0) if self.home is None else self._at_home(self.home[self.origin[form]])
                for places in combinations(range(int(k) - t + g), g):
                    keys.append(sum(code[ix.spans[form] + a] for a in places) + home)
                    forms.append(form)
            self.groups[t] = Groups.make(g, int(sizes.max()) - t + g, np.concatenate(keys), np.concatenate(forms))

    def _mentions_by_groups(self, batch: Batch) -> tuple[np.ndarray, ...]:
        ix, out = self.index, []
        none = np.zeros(0, np.int64)
        keep = max((x.front for x in self.groups.values()), default=0)
        for l, p, known, size, rarest in self._places(batch, keep) if keep else ():
            codes: list[np.ndarray] = []
            last, copy = np.zeros(len(p), np.int64), np.zeros(len(p), np.int64)
            for c in range(min(int(known.max()), keep)):
                own = rarest[c][p].astype(np.int64)
                copy = np.where(own == last, np.minimum(copy + 1, _GROUP_COPIES - 1), 0)
                codes.append(self._coded(own * _GROUP_COPIES + copy))
                last = own
            home = None if self.home is None else self._at_home(batch.doc[p])
            found = []
            for m in np.unique(size):
                for t in np.unique(self.common[m][self.common[m] > 0]):
                    groups = self.groups[int(t)]
                    rows, which = groups.meet(codes, np.where(size == m, known - t + groups.size, 0), home)
                    counts = (groups.at[which + 1] - groups.at[which]).astype(np.int64)
                    for part in _parts(counts):
                        run, step = _spread(counts[part])
                        window, form = rows[part][run], groups.form[groups.at[which[part]][run] + step]
                        ok = self.common[m][self.n_of[form]] == t
                        if home is not None:
                            ok &= self.home[self.origin[form]] == batch.doc[p[window]]
                        both = np.sort(window[ok] * len(ix.form_ids) + form[ok])
                        both = both[_edges(both)]
                        for at in range(0, len(both), _PAIRS):
                            window, form = np.divmod(both[at : at + _PAIRS], len(ix.form_ids))
                            n = self.n_of[form]
                            o = self._overlap(batch, p[window], l, form, n)
                            ok = self._accepts(o, n.astype(np.int64), m)
                            found.append((both[at : at + _PAIRS][ok], o[ok]))
            if found:
                both, o = (np.concatenate(x) for x in zip(*found, strict=True))
                order = np.argsort(both, kind="stable")
                window, form = np.divmod(both[order], len(ix.form_ids))
                n, m, o, entity = self.n_of[form].astype(np.int64), size[window].astype(np.int64), o[order], self.origin[form]
                score, edge = self._score(o, n, m), _edges(window, entity)
                if len(edge) < len(window):  # of an origin's forms the best, the first of equals
                    counts = np.diff(np.append(edge, len(window)))
                    best = np.flatnonzero(score == np.repeat(np.maximum.reduceat(score, edge), counts))
                    edge = best[_edges(window[best], entity[best])]
                p_own, n, m, o = p[window[edge]], n[edge], m[edge], o[edge]
                out.append((p_own, np.full(len(edge), l), ix.entities[entity[edge]], ix.form_ids[form[edge]], o, n + m - o, score[edge]))
        return tuple(np.concatenate(x) for x in zip(*out, strict=True)) if out else (none,) * 6 + (np.zeros(0),)

    def _overlap(self, batch: Batch, p: np.ndarray, l: int | np.ndarray, form: np.ndarray, n: np.ndarray) -> np.ndarray:
        """Common tokens of windows and forms; copies count as often as both hold them."""
        if not len(p):
            return np.zeros(0, np.int64)
        ix, both = self.index, np.zeros(len(p), np.int64)
        wide, long = int(n.max()), int(np.max(l))
        spans = [batch.rank[np.minimum(p + x, len(batch.rank) - 1)] if np.size(l) == 1 or x < int(np.min(l)) else np.where(x < l, batch.rank[np.minimum(p + x, len(batch.rank) - 1)], 0) for x in range(long)]
        start = ix.spans[form]
        for j in range(wide):
            token = np.where(j < n, ix.tokens[np.minimum(start + j, len(ix.tokens) - 1)], -1)
            same = spans[0] == token
            for column in spans[1:]:
                same |= column == token
            both += same
        if not self.sets and len(again := np.flatnonzero(self.repeats[form])):
            both[again] = self._overlap_of_copies(batch, p[again], l if np.size(l) == 1 else l[again], form[again], n[again])
        return both

    def _overlap_of_copies(self, batch: Batch, p: np.ndarray, l: int | np.ndarray, form: np.ndarray, n: np.ndarray) -> np.ndarray:
        """The same for forms that hold a token more than once."""
        wide = int(n.max())
        at = np.minimum(self.index.spans[form][:, None] + np.arange(wide), len(self.index.tokens) - 1)
        forms = _copies(np.where(np.arange(wide) < n[:, None], self.index.tokens[at], -1))
        spans = _copies(self._ranks(batch, p, l, 0))
        both = np.zeros(len(p), np.int64)
        for j in range(wide):
            both += ((spans == forms[:, j, None]) & (forms[:, j, None] > 0)).any(1)
        return both

    def _accepts(self, o: np.ndarray, n: np.ndarray, m: np.ndarray) -> np.ndarray:
        a, b = self.bounds.tau.num, self.bounds.tau.den
        if self.bounds.measure == "jaccard":
            return (o > 0) & (b * o >= a * (n + m - o))
        if self.bounds.measure == "dice":
            return (o > 0) & (2 * b * o >= a * (n + m))
        if self.bounds.measure == "cosine":
            return (o > 0) & ((b * o) ** 2 >= a * a * n * m)
        return b * o >= a

    def _score(self, o: np.ndarray, n: np.ndarray, m: np.ndarray) -> np.ndarray:
        if self.bounds.measure == "dice":
            return 2 * o / (n + m)
        if self.bounds.measure == "cosine":
            return o / np.sqrt(n * m)
        return o / (n + m - o) if self.bounds.measure == "jaccard" else o.astype(np.float64)

    # Cost.

    def accessed(self, batch: Batch) -> np.ndarray:
        """Index entries that the strategy reads for each document: enumerate whole lists for each window, clustered groups of fitting
        lengths, incremental such a group once for each place, deferred once for each document."""
        ix, w = self.index, self.windows(batch)
        n_docs = len(batch.offsets) - 1
        if not len(w.row):
            return np.zeros(n_docs, np.int64)
        at = _edges(self.list_key)
        entries = np.add.reduceat(ix.list_entries.astype(np.int64), at)
        group_rank, group_n = np.divmod(self.list_key[at], self.longest + 1)
        group_at = np.searchsorted(group_rank, np.arange(len(ix.list_at)))
        out = np.zeros(n_docs, np.int64)
        seen: list[np.ndarray] = []
        counts = np.diff(group_at)[w.rank]
        for part in _parts(counts):
            run, step = _spread(counts[part])
            group = group_at[w.rank[part]][run] + step
            row = w.row[part][run]
            n, size, doc = group_n[group], w.size[row], batch.doc[w.p[row]]
            fits = np.ones(len(n), bool) if self.strategy == "enumerate" else (self.least[n] <= size) & (size <= self.most[n])
            if self.strategy in ("enumerate", "clustered"):
                out += np.bincount(doc[fits], entries[group[fits]], n_docs).astype(np.int64)
            else:
                owner = w.p[row] if self.strategy == "incremental" else doc
                seen.append(np.unique(owner[fits] * len(at) + group[fits]))
        if seen:
            owner, group = np.divmod(np.unique(np.concatenate(seen)), len(at))
            out += np.bincount(batch.doc[owner] if self.strategy == "incremental" else owner, entries[group], n_docs).astype(np.int64)
        return out


#: Bytes that a task reads of a large table, about; tables of fewer than these for each core are dealt out anew.
TASK_BYTES = 128 << 20


def spread_out(docs: DataFrame) -> DataFrame:
    """A small table may stand in one row group, which is one task however many cores there are: it is dealt out by document.
    Larger tables have row groups enough and are not shuffled, nor are streams."""
    if docs.isStreaming:
        return docs
    cores = docs.sparkSession.sparkContext.defaultParallelism
    size = int(docs._jdf.queryExecution().optimizedPlan().stats().sizeInBytes())
    return docs.repartition(4 * cores, "doc_id") if size < cores * TASK_BYTES else docs


def hashed(tokens: str = "tokens"):  # noqa: ANN201
    """The tokens as the kernel knows them."""
    return F.transform(F.coalesce(tokens, F.array().cast("array<string>")), lambda t: F.xxhash64(t))


def documents_of(batch: pa.RecordBatch) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray]]:
    """(rows, hashes, offsets) of some documents of a batch (doc_id, hashes) at a time, BATCH_TOKENS tokens or one document."""
    column = batch.column(1)
    offsets = column.offsets.to_numpy().astype(np.int64)
    values = column.values.to_numpy(zero_copy_only=False)
    at = 0
    while at < batch.num_rows:
        stop = max(at + 1, int(np.searchsorted(offsets, offsets[at] + BATCH_TOKENS, "right")) - 1)
        yield np.arange(at, stop), values[offsets[at] : offsets[stop]], offsets[at : stop + 1] - offsets[at]
        at = stop


def made(index: MemoryIndex, bounds: Bounds, strategy: str, max_window: int | None) -> Kernel:
    """The kernel over an index, made once by the tasks of a Python worker, which hold the same broadcast index, and gone with it."""
    key, own = (bounds, strategy, max_window), getattr(index, "own", None)
    if own is None or own[0] != key:
        own = index.own = (key, Kernel(index, bounds, strategy, max_window))
    return own[1]


def run(docs: DataFrame, index: MemoryIndex, bounds: Bounds, strategy: str = "deferred", max_window: int | None = None, output: str = "mentions") -> DataFrame:
    """Narrow pass over (doc_id, tokens); also for streams. output: mentions, candidates, or accessed (entries read per document)."""
    if index.nbytes > BROADCAST_BYTES:
        raise ValueError(f"{index.nbytes} bytes of index exceed what every task may hold ({BROADCAST_BYTES}); use execution='relational'")
    if strategy == GROUPS and output != "mentions":
        raise ValueError("groups give mentions only")
    ship(docs.sparkSession)
    sent = docs.sparkSession.sparkContext.broadcast(index)
    Kernel(index, bounds, strategy, max_window)  # an option that doesn't fit is an error here, not in a task
    schema = {"mentions": MENTION, "candidates": CANDIDATE, "accessed": "doc_id long, entries long"}[output]
    kinds = {"long": pa.int64(), "int": pa.int32(), "double": pa.float64()}
    names, types = zip(*(x.split() for x in schema.split(", ")), strict=True)

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        kernel = made(sent.value, bounds, strategy, max_window)
        for part in batches:
            for rows, hashes, offsets in documents_of(part):
                batch = Batch(kernel.index, hashes, offsets)
                if output == "accessed":
                    doc, columns = np.arange(len(rows)), [kernel.accessed(batch)]
                else:
                    if output == "mentions":
                        p, *rest = kernel.mentions(batch)
                    else:
                        p, l, _, entity = kernel.candidates(batch)
                        rest = [l, kernel.index.entities[entity] if len(entity) else entity]
                    doc = batch.doc[p]
                    columns = [p - offsets[doc], *rest]
                if len(doc):
                    ids = part.column(0).take(pa.array(rows[doc]))
                    yield pa.RecordBatch.from_arrays([ids.cast(pa.int64()), *(pa.array(c).cast(kinds[t]) for c, t in zip(columns, types[1:], strict=True))], names=names)

    return spread_out(docs.select("doc_id", "tokens")).select("doc_id", hashed().alias("hashes")).mapInArrow(work, schema)
