"""Fuzzy Jaccard over documents in one narrow pass, as arrays.

The different tokens of a batch are matched with those of the dictionary first; the pass then knows, for each token of a document,
the tokens of the dictionary that it resembles. A window that is similar to an entity of n tokens matches at least `need(n)` of
them, so two of any n - need + 2 of them: documents meet entities by pairs of their rarest tokens, and by single ones where one
match may do.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass
from fractions import Fraction
from itertools import combinations

import numpy as np
import pyarrow as pa

from ..functions.bounds import Bounds
from .kernel import MOST_ROWS, _edges, _parts, _spread, _starts

#: Scores this near to the threshold are computed again as ratios.
_CLOSE = 1e-9


#: Of the polynomial that tells pieces of tokens apart; what it takes for equal is compared again.
_BASE = 0x9E3779B97F4A7C15


#: Bits of a sieve of numbers, in front of a search for them.
_SIEVE = 20


def _different(keys: np.ndarray) -> np.ndarray:
    """The different numbers in order. np.unique goes by a hash table in some versions, which takes ten times as long on millions of them."""
    keys = np.sort(keys)
    return keys[_edges(keys)]


def _sieved(keys: np.ndarray) -> np.ndarray:
    return (keys.astype(np.uint64) * np.uint64(_BASE)) >> np.uint64(64 - _SIEVE)


def _by_size(words: pa.Array) -> dict[int, tuple[np.ndarray, np.ndarray]]:
    """By length: places of the words of that length, and a row of code points for each place in a word."""
    text = words.to_pylist()
    sizes = np.fromiter(map(len, text), np.int64, len(text))
    points = np.frombuffer("".join(text).encode("utf-32-le", "surrogatepass"), np.uint32)
    starts, order = _starts(sizes), np.argsort(sizes, kind="stable")
    at = np.append(_edges(sizes[order]), len(order))
    return {int(sizes[own[0]]): (own, points[starts[own] + np.arange(sizes[own[0]])[:, None]]) for own in (order[x:y] for x, y in zip(at[:-1], at[1:], strict=True))}


def _sums(points: np.ndarray) -> list[np.ndarray]:
    """Polynomials of the first 0, 1, ... code points of each word."""
    out = [np.zeros(points.shape[1], np.uint64)]
    for row in points:
        out.append(out[-1] * np.uint64(_BASE) + row + np.uint64(1))
    return out


def _piece(sums: list[np.ndarray], q: int, w: int) -> np.ndarray:
    return sums[q + w] - sums[q] * np.uint64(pow(_BASE, w, 1 << 64))


class Likeness:
    """Tokens of a dictionary, to be met by words at an edit similarity of delta or more.

    With at most m edits, one of m + 1 pieces of a token stays whole in the word, and for one such piece, the i-th from 0 on, at most i
    edits lie before it and m - i behind it, which leaves it few places.
    """

    def __init__(self, tokens: pa.Array, delta: Fraction) -> None:
        self.delta = delta
        self.sizes = _by_size(tokens)
        self.sums = {n: _sums(points) for n, (_, points) in self.sizes.items()}
        self.tables: dict[tuple[int, int, int], tuple[np.ndarray, np.ndarray]] = {}

    def _table(self, n: int, at: int, w: int) -> tuple[np.ndarray, np.ndarray]:
        """(pieces in order, column of the token of each) of the tokens of n code points."""
        if (n, at, w) not in self.tables:
            key = _piece(self.sums[n], at, w)
            order = np.argsort(key, kind="stable")
            self.tables[n, at, w] = key[order], order
        return self.tables[n, at, w]

    def rows(self, words: pa.Array) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
        """(word, token, same, of): the pairs at a similarity of same / of, by word and token."""
        found = [np.zeros((4, 0), np.int64)]
        for size, (own, points) in _by_size(words).items():
            sums = None
            for n, (tokens, letters) in self.sizes.items():
                most = int((1 - self.delta) * max(n, size))
                if abs(n - size) > most:
                    continue
                sums = _sums(points) if sums is None else sums
                for key in self._met(sums, n, size, most):
                    word, token = np.divmod(key, len(tokens))
                    for x in range(0, len(key), MOST_ROWS // 8):
                        a, b = word[x : x + MOST_ROWS // 8], token[x : x + MOST_ROWS // 8]
                        edits = _edits(letters[:, b], points[:, a], most)
                        ok = np.flatnonzero(edits <= most)
                        of = np.full(len(ok), max(n, size))
                        found.append(np.stack([own[a[ok]], tokens[b[ok]], of - edits[ok], of]))
        every = np.concatenate(found, axis=1)
        every = every[:, np.lexsort((every[1], every[0]))]
        return tuple(every[:, _edges(every[0], every[1])])

    def _met(self, sums: list[np.ndarray], n: int, size: int, most: int) -> Iterator[np.ndarray]:
        """Pairs of columns of words and of tokens that share a piece, each as one number, some at a time."""
        out, count = [np.zeros(0, np.int64)], len(self.sizes[n][0])
        for i in range(most + 1):
            at = i * n // (most + 1)
            w = (i + 1) * n // (most + 1) - at
            keys, column = self._table(n, at, w)
            for q in range(at + max(-i, size - n - most + i), at + min(i, size - n + most - i) + 1):
                if q < 0 or q + w > size:
                    continue
                key = _piece(sums, q, w)
                start = np.searchsorted(keys, key)
                met = np.flatnonzero(keys[np.minimum(start, count - 1)] == key)
                counts = np.searchsorted(keys, key[met], "right") - start[met]
                for part in _parts(counts):
                    run, step = _spread(counts[part])
                    out.append(met[part][run] * count + column[start[met[part]][run] + step])
                    if sum(map(len, out)) > MOST_ROWS:
                        yield np.concatenate(out)
                        out = [np.zeros(0, np.int64)]
        yield np.concatenate(out)


def _edits(a: np.ndarray, b: np.ndarray, most: int) -> np.ndarray:
    """Edit distances of columns of code points, as far as they are at most `most`; more where they are more."""
    n, size = len(a), len(b)
    far = np.full(a.shape[1], most + 1, np.int32)
    last = {j: np.full(a.shape[1], j, np.int32) for j in range(min(size, most) + 1)}
    for i in range(1, n + 1):
        row = {}
        for j in range(max(0, i - most), min(size, i + most) + 1):
            if j == 0:
                row[0] = np.full(a.shape[1], i, np.int32)
                continue
            row[j] = np.minimum(np.minimum(last.get(j, far), row.get(j - 1, far)) + 1, last.get(j - 1, far) + (a[i - 1] != b[j - 1]))
        last = row
    return last.get(size, far)


@dataclass
class Near:
    """For each known word of documents what it resembles: number, and similarity as same / of. place: by word its run, or -1."""

    place: np.ndarray
    at: np.ndarray
    token: np.ndarray
    same: np.ndarray
    of: np.ndarray

    @classmethod
    def make(cls, rows: tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray], words: int) -> Near:
        at = _edges(rows[0])
        place = np.full(words, -1, np.int64)
        place[rows[0][at]] = np.arange(len(at))
        return cls(place, np.append(at, len(rows[0])), *rows[1:])


class Exact:
    """Sequences of tokens that are looked for as they are."""

    def __init__(self, entity_ids: np.ndarray, offsets: np.ndarray, numbers: np.ndarray, words: pa.Array) -> None:
        self.words, self.steps, n = words, [], np.diff(offsets)
        self.ids = entity_ids
        #: Sequences of each length by the number of their last step.
        self.ends: dict[int, tuple[np.ndarray, np.ndarray]] = {}
        left, state = np.flatnonzero(n > 0), np.zeros(len(n), np.int64)
        while len(left):
            k = len(self.steps)
            keys, state[left] = np.unique(state[left] * (len(words) + 1) + numbers[offsets[left] + k], return_inverse=True)
            self.steps.append(keys)
            done = left[n[left] == k + 1]
            order = done[np.argsort(state[done], kind="stable")]
            self.ends[k + 1] = state[order], order
            left = left[n[left] > k + 1]

    def find(self, numbers: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """(place, length, entity) of the sequences in documents, where `numbers` has those of known words and else -1."""
        out = [np.zeros((3, 0), np.int64)]
        doc, _ = _spread(np.diff(offsets))
        end = offsets[1:][doc]
        p = np.flatnonzero(numbers >= 0)
        state = np.zeros(len(p), np.int64)
        for k, keys in enumerate(self.steps):
            ok = p + k < end[p]
            p, state = p[ok], state[ok]
            key = np.where(numbers[p + k] >= 0, state * (len(self.words) + 1) + numbers[p + k], -1)
            state = np.minimum(np.searchsorted(keys, key), len(keys) - 1)
            ok = keys[state] == key
            p, state = p[ok], state[ok]
            ends, entities = self.ends[k + 1]
            start = np.searchsorted(ends, state)
            run, step = _spread(np.searchsorted(ends, state, "right") - start)
            out.append(np.stack([p[run], np.full(len(run), k + 1), self.ids[entities[start[run] + step]]]))
        return tuple(np.concatenate(out, axis=1))


@dataclass
class FuzzyIndex:
    """Entities with their tokens as numbers, rarest first."""

    entities: np.ndarray
    spans: np.ndarray
    tokens: np.ndarray
    known: int

    def sorted(self, frequent: np.ndarray) -> FuzzyIndex:
        """The same by how frequent tokens are."""
        run, _ = _spread(np.diff(self.spans))
        return FuzzyIndex(self.entities, self.spans, self.tokens[np.lexsort((self.tokens, frequent[self.tokens], run))], self.known)


class FuzzyKernel:
    def __init__(self, index: FuzzyIndex, bounds: Bounds) -> None:
        self.index, self.tau = index, bounds.tau.ratio
        n = np.diff(index.spans)
        self.n = n
        top = int(n.max()) if len(n) else 0
        a, b = bounds.tau.num, bounds.tau.den
        sizes = np.arange(top + 1)
        self.need = np.maximum(1, -(-sizes * a // b))
        self.low, self.high = np.maximum(1, -(-sizes * a // b)), sizes * b // a
        self.most = int(self.high[n].max()) if len(n) else 0
        self.ratio = (a, b)
        #: By numbers of tokens of an entity and of a window: the tokens of the entity that the window holds something like, at least.
        self.enough = np.maximum(self.need[:, None], -(-(sizes[:, None] + np.arange(self.most + 1)) * a // (a + b)))
        self.single, self.pair = self._keys(1), self._keys(2)

    def meet(self, near: Near) -> None:
        """From now on the words of documents are those of `near`."""
        self.near = near
        # All that a token of a document resembles is of one family, so most pairs of places are settled by their families.
        self.family = self._families()
        a, b = np.divmod(self.pair[0], max(1, self.index.known))
        self.kin = _different(self._key(self.family[a], self.family[b]))
        self.sieve = np.zeros(1 << _SIEVE, bool)
        self.sieve[_sieved(self.kin)] = True

    def _families(self) -> np.ndarray:
        """For each token of the dictionary the least token that likeness to the same tokens of documents leads to."""
        near = self.near
        family = np.arange(self.index.known)
        while len(near.token):
            least = np.repeat(np.minimum.reduceat(family[near.token], near.at[:-1]), np.diff(near.at))
            before = family.copy()
            np.minimum.at(family, near.token, least)
            family = family[family]
            if (family == before).all():
                break
        return family

    def _keys(self, size: int) -> tuple[np.ndarray, np.ndarray]:
        """(keys in order, entity of each) of entities that are met by `size` tokens."""
        own = np.minimum(self.need[self.n], 2) == size
        reach = np.where(own, self.n - self.need[self.n] + size, 0)
        keys, entities = [np.zeros(0, np.int64)], [np.zeros(0, np.int64)]
        for places in combinations(range(int(reach.max()) if len(reach) else 0), size):
            e = np.flatnonzero(reach > places[-1])
            keys.append(self._key(*(self.index.tokens[self.index.spans[e] + x] for x in places)))
            entities.append(e)
        key, entity = np.concatenate(keys), np.concatenate(entities)
        order = np.lexsort((entity, key))
        order = order[_edges(key[order], entity[order])]
        return key[order], entity[order]

    def _key(self, a: np.ndarray, b: np.ndarray | None = None) -> np.ndarray:
        return a if b is None else np.minimum(a, b) * self.index.known + np.maximum(a, b)

    def mentions(self, words: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
        """(place, length, entity, score) of the windows of documents that are similar to an entity."""
        none = np.zeros(0, np.int64)
        ix, near, total = self.index, self.near, len(words)
        if not len(near.token) or not total or not len(self.n):
            return none, none, none, np.zeros(0)
        doc, _ = _spread(np.diff(offsets))
        self.begin, self.end = offsets[:-1][doc], offsets[1:][doc]
        at = near.place[words]
        some = np.flatnonzero(at >= 0)
        run, step = _spread(np.diff(near.at)[at[some]])
        row = near.at[at[some]][run] + step
        place, token = some[run], near.token[row]
        self.counts = np.bincount(place, minlength=total)
        self.starts = _starts(self.counts)
        self.token_at = token
        # Places of each token of the dictionary in order, with the row that tells its similarity.
        occ = token * total + place
        order = np.argsort(occ)
        self.total, self.occ, self.occ_row = total, np.append(occ[order], np.iinfo(np.int64).max), np.append(row[order], 0)
        windows = [none]
        for i, j, e in self._met(some):
            i, j, e = self._likely(i, j, e)
            windows.append(self._windows(i, j, e))
            if sum(map(len, windows)) > MOST_ROWS:
                windows = [_different(np.concatenate(windows))]
        key = _different(np.concatenate(windows))
        out = []
        for a in range(0, len(key), MOST_ROWS // 8):
            place_l, e = np.divmod(key[a : a + MOST_ROWS // 8], len(self.n))
            p, l = np.divmod(place_l, self.most + 1)
            if 2 * self.most >= 64:
                ok = self._enough(p, p + l, e, self.enough[self.n[e], l])
                p, l, e = p[ok], l[ok], e[ok]
            few = max(1, MOST_ROWS // (max(1, int(self.n[e].max()) if len(e) else 1) * max(1, self.most)))
            for b in range(0, len(p), few):
                x = slice(b, b + few)
                score = self._scores(p[x], l[x], e[x])
                good = score >= 0
                out.append((p[x][good], l[x][good], ix.entities[e[x][good]], score[good]))
        return tuple(np.concatenate(x) for x in zip(*out, strict=True)) if out else (none, none, none, np.zeros(0))

    def _met(self, some: np.ndarray) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray]]:
        """(first place, last place, entity) where tokens of a key stand, some at a time."""

        def look(keys: tuple[np.ndarray, np.ndarray], key: np.ndarray, i: np.ndarray, j: np.ndarray) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray]]:
            start = np.searchsorted(keys[0], key)
            met = np.flatnonzero(keys[0][np.minimum(start, len(keys[0]) - 1)] == key)
            counts = np.searchsorted(keys[0], key[met], "right") - start[met]
            for part in _parts(counts):
                run, step = _spread(counts[part])
                e = keys[1][start[met[part]][run] + step]
                own_i, own_j = i[met[part]][run], j[met[part]][run]
                ok = own_j - own_i < self.high[self.n[e]]
                yield own_i[ok], own_j[ok], e[ok]

        if len(self.single[0]):
            for part in _parts(self.counts[some]):
                run, step = _spread(self.counts[some[part]])
                i = some[part][run]
                yield from look(self.single, self.token_at[self.starts[i] + step], i, i)
        if len(self.pair[0]):
            for gap in range(1, self.most):
                i = some[some + gap < self.total]
                i = i[(self.counts[i + gap] > 0) & (i + gap < self.end[i])]
                both = self._key(*(self.family[self.token_at[self.starts[x]]] for x in (i, i + gap)))
                ok = self.sieve[_sieved(both)]
                i, both = i[ok], both[ok]
                i = i[self.kin[np.minimum(np.searchsorted(self.kin, both), len(self.kin) - 1)] == both]
                counts = self.counts[i] * self.counts[i + gap]
                for part in _parts(counts):
                    run, step = _spread(counts[part])
                    a = i[part][run]
                    first, second = np.divmod(step, self.counts[a + gap])
                    yield from look(self.pair, self._key(self.token_at[self.starts[a] + first], self.token_at[self.starts[a + gap] + second]), a, a + gap)

    def _enough(self, start: np.ndarray, stop: np.ndarray, e: np.ndarray, need: np.ndarray) -> np.ndarray:
        """Numbers of the rows where at least `need` tokens of the entity have something like them at places from start to stop."""
        ix, left = self.index, np.arange(len(e))
        have = np.zeros(len(e), np.int64)
        for c in range(int(self.n[e].max()) if len(e) else 0):
            inside = left[self.n[e[left]] > c]
            token = ix.tokens[ix.spans[e[inside]] + c] * self.total
            have[inside] += self.occ[np.searchsorted(self.occ, token + start[inside])] < token + stop[inside]
            left = left[have[left] + np.maximum(0, self.n[e[left]] - c - 1) >= need[left]]
        return left

    def _likely(self, i: np.ndarray, j: np.ndarray, e: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        high = self.high[self.n[e]]
        ok = self._enough(np.maximum(self.begin[i], j - high + 1), np.minimum(self.end[i], i + high), e, self.need[self.n[e]])
        return i[ok], j[ok], e[ok]

    def _windows(self, i: np.ndarray, j: np.ndarray, e: np.ndarray) -> np.ndarray:
        """Windows that hold places i and j and may be similar to the entity, each with it as one number."""
        found = [np.zeros(0, np.int64)]
        high = self.high[self.n[e]]
        first = np.maximum(self.begin[i], j - high + 1)
        counts = i - first + 1
        stand = self._standing(first, np.minimum(self.end[i], i + high), e) if 2 * self.most < 64 else None
        for part in _parts(counts * np.maximum(1, high)):
            run, step = _spread(counts[part])
            p, own = first[part][run] + step, e[part][run]
            least = np.maximum(self.low[self.n[own]], j[part][run] - p + 1)
            lengths = np.maximum(0, np.minimum(self.high[self.n[own]], self.end[p] - p) - least + 1)
            each, more = _spread(lengths)
            if stand is not None:  # tokens of the entity that a window holds something like
                l, at = least[each] + more, part.start + run[each]
                inside = ((np.int64(1) << l) - 1) << (p[each] - first[at])
                have = np.zeros(len(each), np.int8)
                for bits in stand:
                    have += (bits[at] & inside) != 0
                ok = have >= self.enough[self.n[own[each]], l]
                each, more = each[ok], more[ok]
            found.append(_different((p[each] * (self.most + 1) + least[each] + more) * len(self.n) + own[each]))
        return np.concatenate(found)

    def _standing(self, first: np.ndarray, stop: np.ndarray, e: np.ndarray) -> np.ndarray:
        """A row for each token of the entities: the places from first to stop where something like it stands, as bits."""
        ix, n = self.index, self.n[e]
        out = np.zeros((int(n.max()) if len(e) else 0, len(e)), np.int64)
        for c, bits in enumerate(out):
            left = np.flatnonzero(n > c)
            token = ix.tokens[ix.spans[e[left]] + c] * self.total
            at = np.searchsorted(self.occ, token + first[left])
            while len(left):
                ok = self.occ[at] < token + stop[left]
                left, token, at = left[ok], token[ok], at[ok]
                bits[left] |= np.int64(1) << (self.occ[at] - token - first[left])
                at += 1
        return out

    def _scores(self, p: np.ndarray, l: np.ndarray, e: np.ndarray) -> np.ndarray:
        """Fuzzy Jaccard of each window and entity, -1 below the threshold."""
        ix, n = self.index, self.n[e]
        if not len(p):
            return np.zeros(0)
        wide, long = int(n.max()), int(l.max())
        rows = np.full((len(p), wide, long), -1, np.int64)
        for c in range(wide):
            token = ix.tokens[np.minimum(ix.spans[e] + c, len(ix.tokens) - 1)] * self.total
            at = np.searchsorted(self.occ, token + p)
            for x in range(long):
                here = self.occ[at] == token + p + x
                rows[:, c, x] = np.where(here & (c < n) & (x < l), self.occ_row[at], -1)
                at += here
        sim = np.where(rows >= 0, self.near.same[rows] / self.near.of[rows], 0.0)
        most = np.minimum(sim.max(2).sum(1), sim.max(1).sum(1))
        rest, least = sim.copy(), np.zeros(len(p))
        every = np.arange(len(p))
        for _ in range(min(wide, long)):
            c, x = np.divmod(rest.reshape(len(p), -1).argmax(1), long)
            least += rest[every, c, x]
            rest[every, c, :] = 0
            rest[every, :, x] = 0
        tau, size = float(self.tau), n + l
        score, upper = least / (size - least), most / (size - most)
        whole = (least == np.rint(least)) & ((sim == 0) | (sim == 1)).all((1, 2))
        # A greedy matching that weighs as much as no matching can exceed is the best one.
        sure = most - least < _CLOSE
        out = np.where(score >= tau, score, -1.0)
        a, b = self.ratio
        out[sure & whole] = np.where(b * least >= a * (size - least), score, -1.0)[sure & whole]
        out[upper < tau - _CLOSE] = -1.0
        for k in np.flatnonzero((upper >= tau - _CLOSE) & ~(sure & (whole | (np.abs(score - tau) > _CLOSE)))):
            out[k] = self._exact(rows[k, : n[k], : l[k]])
        return out

    def _exact(self, rows: np.ndarray) -> float:
        """The score by the best matching, as ratios; over subsets of the shorter side."""
        if rows.shape[0] > rows.shape[1]:
            rows = rows.T
        if rows.shape[0] > 16:
            raise ValueError("the exact matching takes at most 16 tokens on the shorter side")
        best = {0: Fraction(0)}
        for x in range(rows.shape[1]):
            step = dict(best)
            for c in np.flatnonzero(rows[:, x] >= 0):
                weight = Fraction(int(self.near.same[rows[c, x]]), int(self.near.of[rows[c, x]]))
                for mask, v in best.items():
                    if not mask >> int(c) & 1 and step.get(mask | 1 << int(c), Fraction(-1)) < v + weight:
                        step[mask | 1 << int(c)] = v + weight
            best = step
        o = max(best.values())
        score = o / (sum(rows.shape) - o)
        return float(score) if score >= self.tau else -1.0
