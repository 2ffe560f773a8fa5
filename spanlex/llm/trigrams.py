"""Boolean trigram queries from regular expressions, and the index that answers them."""

from __future__ import annotations

from dataclasses import dataclass
from re import _constants as C
from re import _parser

import numpy as np

#: Strings a part of an expression may stand for before it no longer counts as literal.
MAX_EXACT = 64
_FOLD = np.arange(256, dtype=np.uint8)
_FOLD[65:91] += 32


@dataclass(frozen=True)
class Query:
    """kind: "any" (no condition), "tri" (one trigram), "and", "or"."""

    kind: str
    parts: tuple = ()

    def __str__(self) -> str:
        if self.kind == "any":
            return "*"
        if self.kind == "tri":
            return self.parts[0].decode("latin-1")
        return "(" + {"and": " & ", "or": " | "}[self.kind].join(map(str, self.parts)) + ")"


ANY = Query("any")


def _join(kind: str, queries) -> Query:
    """and/or of queries, with "any" absorbed: neutral in an and, dominant in an or."""
    flat: dict[Query, None] = {}
    for q in queries:
        if q.kind == "any":
            if kind == "or":
                return ANY
            continue
        flat.update(dict.fromkeys(q.parts if q.kind == kind else (q,)))
    return ANY if not flat else next(iter(flat)) if len(flat) == 1 else Query(kind, tuple(flat))


def _literals(exact: set[bytes]) -> Query:
    return _join("or", (_join("and", (Query("tri", (s[i : i + 3],)) for i in range(len(s) - 2))) for s in sorted(exact)))


def _fold(code: int) -> bytes:
    return chr(code).encode().lower() if code < 128 else chr(code).encode()


def _class(items) -> set[bytes] | None:
    out: set[bytes] = set()
    for op, arg in items:
        if op is C.LITERAL:
            out.add(_fold(arg))
        elif op is C.RANGE and arg[1] - arg[0] < 16:
            out.update(_fold(x) for x in range(arg[0], arg[1] + 1))
        else:
            return None
    return out if len(out) <= 16 else None


def _walk(nodes) -> tuple[set[bytes] | None, Query]:
    """(every string the sequence can be, or None if not few; what must hold of a match)."""
    need, run, whole = [], {b""}, True

    def flush() -> None:
        need.append(_literals(run))

    for op, arg in nodes:
        exact, query = None, ANY
        if op is C.LITERAL:
            exact = {_fold(arg)}
        elif op is C.IN:
            exact = _class(arg)
        elif op is C.SUBPATTERN:
            exact, query = _walk(arg[3])
        elif op is C.ATOMIC_GROUP:
            exact, query = _walk(arg)
        elif op is C.BRANCH:
            ways = [_walk(x) for x in arg[1]]
            if all(e is not None for e, _ in ways):
                exact = set().union(*(e for e, _ in ways))
            query = _join("or", (q if e is None else _literals(e) for e, q in ways))
        elif op in (C.AT, C.ASSERT, C.ASSERT_NOT):
            exact = {b""}
        elif op in (C.MAX_REPEAT, C.MIN_REPEAT, C.POSSESSIVE_REPEAT):
            least, most, body = arg
            inner, q = _walk(body)
            if inner is not None and most == 1 and least == 0:
                exact = inner | {b""}
            elif inner is not None and least == most and len(inner) == 1 and least <= 32:
                exact = {next(iter(inner)) * least}
            elif least:
                query = q if inner is None else _literals(inner)
        if exact is not None and len(run) * len(exact) <= MAX_EXACT:
            run = {a + b for a in run for b in exact}
            continue
        whole = False
        flush()
        if exact is not None:
            run = exact
        else:
            need.append(query)
            run = {b""}
    if whole:
        return run, _literals(run)
    flush()
    return None, _join("and", need)


def trigram_query(pattern: str) -> Query:
    """What trigrams (bytes of UTF-8, A-Z lower-cased) a text with a match must hold; ANY if nothing follows."""
    return _walk(_parser.parse(pattern))[1]


def query_trigrams(query: Query) -> set[bytes]:
    if query.kind == "tri":
        return {query.parts[0]}
    return set().union(*map(query_trigrams, query.parts)) if query.parts else set()


class TrigramIndex:
    """Postings of the trigrams that some query uses, over one block of texts.

    The queries are known before the scan, so a block needs no other postings;
    a posting list holds increasing positions of texts in the block.
    """

    def __init__(self, vocabulary: list[bytes]) -> None:
        self.vocabulary = sorted(vocabulary)
        self._ids = np.zeros(1 << 24, np.uint16)
        for k, t in enumerate(self.vocabulary, 1):
            self._ids[t[0] << 16 | t[1] << 8 | t[2]] = k

    def postings(self, texts: list[bytes]) -> dict[bytes, np.ndarray]:
        data = _FOLD[np.frombuffer(b"\0\0".join(texts), np.uint8)]
        if len(data) < 3:
            return {}
        wide = data.astype(np.uint32)
        ids = self._ids[wide[:-2] << 16 | wide[1:-1] << 8 | wide[2:]]
        at = np.flatnonzero(ids)
        starts = np.cumsum([0, *(len(x) + 2 for x in texts[:-1])])
        pairs = np.unique(ids[at].astype(np.int64) * len(texts) + np.searchsorted(starts, at, "right") - 1)
        which, text = np.divmod(pairs, len(texts))
        cuts = np.searchsorted(which, np.arange(1, len(self.vocabulary) + 2))
        return {t: text[cuts[k] : cuts[k + 1]] for k, t in enumerate(self.vocabulary)}


def candidates(query: Query, postings: dict[bytes, np.ndarray], n: int) -> np.ndarray:
    """Texts that may match: lists are intersected from the shortest on, alternatives united."""
    if query.kind == "any":
        return np.arange(n)
    if query.kind == "tri":
        return postings.get(query.parts[0], np.empty(0, np.int64))
    found = [candidates(q, postings, n) for q in query.parts]
    if query.kind == "or":
        return np.unique(np.concatenate(found))
    found.sort(key=len)
    out = found[0]
    for x in found[1:]:
        if not len(out):
            break
        out = np.intersect1d(out, x, assume_unique=True)
    return out
