"""Window prefixes kept up as windows grow and slide, and what changes between lengths."""

from __future__ import annotations

from bisect import bisect_left, insort
from collections.abc import Iterator, Sequence

from ..functions.bounds import Bounds


class PrefixState:
    """Ranks of one window in order, with copies. Only valid tokens are kept in `ranks`: unknown ones are rarer than all
    others, so they fill the front of the prefix and only their number matters."""

    __slots__ = ("length", "ranks")

    def __init__(self, tokens: Sequence[int] = ()) -> None:
        self.length = len(tokens)
        self.ranks = sorted(t for t in tokens if t > 0)

    def extend(self, token: int) -> PrefixState:
        """The window with one more token on the right."""
        out = PrefixState()
        out.length, out.ranks = self.length + 1, self.ranks.copy()
        if token > 0:
            insort(out.ranks, token)
        return out

    def migrate(self, leaves: int, comes: int) -> PrefixState:
        """The window of the same length one place to the right."""
        out = PrefixState()
        out.length, out.ranks = self.length, self.ranks.copy()
        if leaves > 0:
            del out.ranks[bisect_left(out.ranks, leaves)]
        if comes > 0:
            insort(out.ranks, comes)
        return out

    def valid_prefix(self, bounds: Bounds) -> list[int]:
        """Valid tokens among the prefix: all but need - 1 of the valid ones, as unknown tokens come first."""
        return self.ranks[: max(0, len(self.ranks) - bounds.need(self.length) + 1)]


def windows(tokens: Sequence[int], low: int, high: int) -> Iterator[tuple[int, int, PrefixState]]:
    """(p, l, state) of every window: the first length of a place by migration, longer ones by extension."""
    n, base = len(tokens), None
    for p in range(n - low + 1):
        base = PrefixState(tokens[p : p + low]) if base is None else base.migrate(tokens[p - 1], tokens[p + low - 1])
        state = base
        yield p, low, state
        for l in range(low + 1, min(high, n - p) + 1):
            state = state.extend(tokens[p + l - 1])
            yield p, l, state


def valid_token_deltas(tokens: Sequence[int], low: int, high: int, bounds: Bounds) -> Iterator[tuple[int, int, int, int]]:
    """(p, l, token, +1 or -1): the valid prefix at the first length in full, then its changes from length to length, as sets."""
    held: set[int] = set()
    for p, l, state in windows(tokens, low, high):
        now = set(state.valid_prefix(bounds))
        if l == low:
            held = set()
        yield from ((p, l, t, 1) for t in sorted(now - held))
        yield from ((p, l, t, -1) for t in sorted(held - now))
        held = now


def ordered_prefix(ranks: Sequence[int], bounds: Bounds) -> list[int]:
    """Prefix from scratch of a window whose tokens all have ranks."""
    return sorted(ranks)[: bounds.prefix_len(len(ranks))]


def overlap(a: Sequence[int], b: Sequence[int]) -> int:
    """Common items of two sorted lists with copies, by merging."""
    i = j = out = 0
    while i < len(a) and j < len(b):
        if a[i] == b[j]:
            out, i, j = out + 1, i + 1, j + 1
        elif a[i] < b[j]:
            i += 1
        else:
            j += 1
    return out
