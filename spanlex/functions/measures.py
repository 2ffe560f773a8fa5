"""Similarity of token sequences: plain, rule-expanded and fuzzy, as Python functions and, where one exists, as columns."""

from __future__ import annotations

from collections import Counter
from collections.abc import Sequence
from fractions import Fraction

from pyspark.sql import Column
from pyspark.sql import functions as F


def overlap(a: Sequence[str], b: Sequence[str], semantics: str = "bag") -> int:
    if semantics == "set":
        return len(set(a) & set(b))
    return sum((Counter(a) & Counter(b)).values())


def _sizes(a: Sequence[str], b: Sequence[str], semantics: str) -> tuple[int, int]:
    return (len(set(a)), len(set(b))) if semantics == "set" else (len(a), len(b))


def jaccard(a: Sequence[str], b: Sequence[str], semantics: str = "bag") -> Fraction:
    o, (n, m) = overlap(a, b, semantics), _sizes(a, b, semantics)
    return Fraction(o, n + m - o) if n + m else Fraction(0)


def dice(a: Sequence[str], b: Sequence[str], semantics: str = "bag") -> Fraction:
    n, m = _sizes(a, b, semantics)
    return Fraction(2 * overlap(a, b, semantics), n + m) if n + m else Fraction(0)


def cosine(a: Sequence[str], b: Sequence[str], semantics: str = "bag") -> float:
    n, m = _sizes(a, b, semantics)
    return overlap(a, b, semantics) / (n * m) ** 0.5 if n and m else 0.0


def rule_jaccard(forms: Sequence[Sequence[str]], span: Sequence[str], semantics: str = "bag") -> Fraction:
    """The best plain score of any derived form."""
    return max((jaccard(f, span, semantics) for f in forms), default=Fraction(0))


def rewrites(tokens: Sequence[str], rules: Sequence[tuple[Sequence[str], Sequence[str]]]) -> set[tuple[str, ...]]:
    """Every form of a token sequence in which each token is rewritten at most once, by either side of a rule; exponential."""
    sides = [(tuple(a), tuple(b)) for x, y in rules for a, b in ((x, y), (y, x)) if a]
    tails: list[set[tuple[str, ...]]] = [set() for _ in tokens] + [{()}]
    for k in range(len(tokens) - 1, -1, -1):
        tails[k] = {(tokens[k], *t) for t in tails[k + 1]}
        for a, b in sides:
            if tuple(tokens[k : k + len(a)]) == a:
                tails[k] |= {b + t for t in tails[k + len(a)]}
    return tails[0]


def two_sided_rule_jaccard(a: Sequence[str], b: Sequence[str], rules: Sequence[tuple[Sequence[str], Sequence[str]]], semantics: str = "bag") -> Fraction:
    """The best plain score of a form of a and a form of b: what applying rules to both sides would give, for short sequences."""
    right = rewrites(b, rules)
    return max(jaccard(x, y, semantics) for x in rewrites(a, rules) for y in right)


def edit_distance(a: str, b: str) -> int:
    row = list(range(len(b) + 1))
    for i, x in enumerate(a, 1):
        last, row[0] = row[0], i
        for j, y in enumerate(b, 1):
            last, row[j] = row[j], min(row[j] + 1, row[j - 1] + 1, last + (x != y))
    return row[-1]


def edit_similarity(a: str, b: str) -> Fraction:
    return 1 - Fraction(edit_distance(a, b), max(len(a), len(b), 1))


def fuzzy_overlap(a: Sequence[str], b: Sequence[str], delta: Fraction = Fraction(4, 5)) -> Fraction:
    """Weight of the best one-to-one matching of tokens of edit similarity delta or more; exact, over subsets of the shorter side."""
    short, long = (a, b) if len(a) <= len(b) else (b, a)
    if len(short) > 16:
        raise ValueError("the exact matching takes at most 16 tokens on the shorter side")
    best = {0: Fraction(0)}
    for t in long:
        w = [(k, s) for k, x in enumerate(short) if (s := edit_similarity(t, x)) >= delta]
        step = dict(best)
        for mask, v in best.items():
            for k, s in w:
                if not mask >> k & 1 and step.get(mask | 1 << k, Fraction(-1)) < v + s:
                    step[mask | 1 << k] = v + s
        best = step
    return max(best.values())


def fuzzy_jaccard(a: Sequence[str], b: Sequence[str], delta: Fraction = Fraction(4, 5)) -> Fraction:
    o = fuzzy_overlap(a, b, delta)
    return o / (len(a) + len(b) - o) if len(a) + len(b) else Fraction(0)


def bag_overlap(a: Column, b: Column) -> Column:
    """Common tokens of two arrays with multiplicity, by built-in functions."""
    return F.aggregate(F.array_distinct(a), F.lit(0), lambda acc, t: acc + F.least(F.size(F.filter(a, lambda x: x == t)), F.size(F.filter(b, lambda x: x == t))))


def set_overlap(a: Column, b: Column) -> Column:
    return F.size(F.array_intersect(a, b))


def size(a: Column, semantics: str = "bag") -> Column:
    return F.size(F.array_distinct(a)) if semantics == "set" else F.size(a)
