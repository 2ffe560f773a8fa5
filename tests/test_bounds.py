import random
from fractions import Fraction

import numpy as np
import pyarrow as pa
import pytest

from spanlex.functions import measures
from spanlex.functions.bounds import Bounds, Tau, count_prefix_operations, window_range
from spanlex.operators import kernel, prefix
from spanlex.operators.kernel import BYTES_PER_TEXT, STRATEGIES, Batch, Kernel, MemoryIndex
from spanlex.operators.prefix import PrefixState, ordered_prefix, valid_token_deltas, windows
from spanlex.operators.rules import best_spans, greedy_spans
from spanlex.plans.workloads import CASES


@pytest.mark.parametrize("tau", ["0.6", "0.7", "0.8", "0.9", "1"])
def test_prefix_is_exact(tau):
    b = Bounds(Tau.parse(tau))
    for n in range(1, 65):
        t = Fraction(tau)
        assert b.prefix_len(n) == n - -(-t.numerator * n // t.denominator) + 1


def test_worked_range_and_operations():
    b = Bounds(Tau.parse("0.8"))
    assert window_range(b, 2, 4) == (1, 5)
    got = count_prefix_operations(1000, 1, 5)
    assert got["shared"] == 4000 and got["all_substrings"] == 500_500


@pytest.mark.parametrize("measure", ["jaccard", "dice", "cosine"])
def test_filters_lose_nothing(measure):
    rng = random.Random(4)
    for tau in ("0.6", "0.75", "0.8", "0.9"):
        b = Bounds(Tau.parse(tau), measure)
        for _ in range(1500):
            x, y = ([rng.randint(1, 6) for _ in range(rng.randint(1, 9))] for _ in range(2))
            o = measures.overlap(x, y)
            if b.accepts(o, len(x), len(y)):
                assert b.compatible(len(x), len(y)) and o >= b.required_overlap(len(x), len(y))
                assert set(ordered_prefix(x, b)) & set(ordered_prefix(y, b))


def test_extend_and_migrate_give_fresh_prefixes():
    rng = random.Random(2)
    b = Bounds(Tau.parse("0.7"))
    for _ in range(60):
        ids = [rng.choice((-1, 1, 2, 3, 4, 5)) for _ in range(rng.randint(3, 20))]
        held = set()
        deltas = list(valid_token_deltas(ids, 2, 5, b))
        for p, l, state in windows(ids, 2, 5):
            assert state.ranks == PrefixState(ids[p : p + l]).ranks
            held = set() if l == 2 else held
            for q, m, t, op in deltas:
                if (q, m) == (p, l):
                    (held.add if op > 0 else held.discard)(t)
            assert held == set(state.valid_prefix(b))


def test_greedy_can_be_beaten():
    spans = [(0, 2, 2), (1, 3, 3), (2, 4, 2)]
    assert sum(spans[k][2] for k in greedy_spans(spans)) == 3
    assert sum(spans[k][2] for k in best_spans(spans)) == 4


def test_fuzzy():
    a, b = "auckland nz".split(), "aukland nz".split()
    assert measures.fuzzy_overlap(a, b) == Fraction(15, 8)
    assert measures.fuzzy_jaccard(["amazon"], ["amzn"]) == 0


def _index(forms, semantics="bag"):
    """An index of (entity, form, tokens) whose tokens are letters, known by their numbers."""
    flat = [t for *_, f in forms for t in f]
    offsets = np.cumsum([0, *(len(f) for *_, f in forms)])
    return MemoryIndex.of(np.array([e for e, *_ in forms]), np.array([f for _, f, _ in forms]), offsets, pa.array(flat, pa.string()), np.array([ord(t) for t in flat], np.int64), semantics)


def _batch(index, docs):
    return Batch(index, np.array([ord(t) for d in docs for t in d], np.int64), np.cumsum([0, *map(len, docs)]))


def _brute(docs, forms, bounds, longest, semantics):
    """Every accepted (place, length, entity): form, overlap, union by the definition."""
    out, base = {}, 0
    for d in docs:
        for p in range(len(d)):
            for l in range(1, min(longest, len(d) - p) + 1):
                for e, f, tokens in forms:
                    span = d[p : p + l]
                    n, m = (len(set(tokens)), len(set(span))) if semantics == "set" else (len(tokens), l)
                    o = measures.overlap(tokens, span, semantics)
                    if bounds.accepts(o, n, m):
                        score = {"jaccard": o / (n + m - o), "dice": 2 * o / (n + m), "cosine": o / (n * m) ** 0.5, "overlap": float(o)}[bounds.measure]
                        key = (base + p, l, e)
                        if key not in out or (-score, f) < (-out[key][0], out[key][1]):
                            out[key] = (score, f, o, n + m - o)
        base += len(d)
    return {k: v[1:] for k, v in out.items()}


@pytest.mark.parametrize("semantics", ["bag", "set"])
@pytest.mark.parametrize(("measure", "tau"), [("jaccard", "0.5"), ("jaccard", "0.7"), ("jaccard", "0.8"), ("jaccard", "0.9"), ("jaccard", "1"), ("dice", "0.8"), ("cosine", "0.8"), ("overlap", "2")])
def test_strategies_find_what_brute_force_finds(measure, tau, semantics):
    rng = random.Random(7)
    forms = [(e, 3 * e + k, [rng.choice("abcdefgh") for _ in range(rng.randint(1, 5))]) for e in range(12) for k in range(rng.randint(1, 3))]
    index = _index(forms, semantics)
    docs = [[rng.choice("abcdefghxyz") for _ in range(rng.randint(0, 25))] for _ in range(40)] + [[], ["a"] * 12]
    longest = 9 if semantics == "set" or measure == "overlap" else None
    bounds = Bounds(Tau.parse(tau), measure)
    want = _brute(docs, forms, bounds, longest or 40, semantics)
    entries = []
    for strategy in STRATEGIES:
        k = Kernel(index, bounds, strategy, longest)
        batch = _batch(index, docs)
        p, l, e, f, o, u, _ = k.mentions(batch)
        got = {(int(a), int(b), int(c)): (int(d), int(x), int(y)) for a, b, c, d, x, y in zip(p, l, e, f, o, u, strict=True)}
        assert len(got) == len(p) and got == want
        found = list(zip(*(x.tolist() for x in k.candidates(batch)), strict=True))
        assert len(set(found)) == len(found) and found == sorted(found)
        entries.append((found, k.accessed(batch).sum()))
    assert all(x[0] == entries[0][0] for x in entries) and [x[1] for x in entries] == sorted((x[1] for x in entries), reverse=True)


def test_batches_do_not_matter():
    rng = random.Random(3)
    forms = [(e, e, [rng.choice("abcdef") for _ in range(rng.randint(2, 4))]) for e in range(9)]
    index, docs = _index(forms), [[rng.choice("abcdefxy") for _ in range(30)] for _ in range(6)]
    k = Kernel(index, Bounds(Tau.parse("0.7")))
    together = k.mentions(_batch(index, docs))
    alone = [k.mentions(_batch(index, [d])) for d in docs]
    assert np.array_equal(together[0], np.concatenate([x[0] + 30 * i for i, x in enumerate(alone)])) and np.array_equal(together[3], np.concatenate([x[3] for x in alone]))


def test_prefixes_are_kept_up_as_from_scratch():
    """Extension and migration of one window, the kernel's windows and its deltas all give the prefix that sorting gives."""
    rng = random.Random(5)
    forms = [(e, e, [rng.choice("abcdefgh") for _ in range(rng.randint(2, 6))]) for e in range(15)]
    index, bounds = _index(forms), Bounds(Tau.parse("0.7"))
    doc = [rng.choice("abcdefghxyz") for _ in range(60)]
    batch = _batch(index, [doc])
    ranks = batch.rank.tolist()
    k = Kernel(index, bounds)
    w = k.windows(batch)
    held = {(int(p), int(l)): [] for p, l in zip(w.p, w.l, strict=True)}
    for row, r in zip(w.row.tolist(), w.rank.tolist(), strict=True):
        held[int(w.p[row]), int(w.l[row])].append(r)
    states = {(p, l): s for p, l, s in prefix.windows(ranks, k.low, k.high)}
    assert len(states) == sum(len(ranks) - l + 1 for l in range(k.low, k.high + 1))
    for (p, l), s in states.items():
        valid = sorted(r for r in ranks[p : p + l] if r > 0)
        front = sorted(set(valid[: max(0, len(valid) - bounds.need(l) + 1)]))
        assert sorted(set(s.valid_prefix(bounds))) == front == sorted(held.get((p, l), []))
    again = {}
    for p, r, a, b in zip(*(x.tolist() for x in k.deltas(w)), strict=True):
        for l in range(int(w.l[a]), int(w.l[b]) + 1):
            again.setdefault((p, l), []).append(r)
    assert {key: sorted(v) for key, v in again.items()} == {key: sorted(v) for key, v in held.items() if v}
    now, changes = {}, list(prefix.valid_token_deltas(ranks, k.low, k.high, bounds))
    for p in range(len(ranks) - k.low + 1):
        own: set = set()
        for l in range(k.low, min(k.high, len(ranks) - p) + 1):
            for q, m, t, op in changes:
                if (q, m) == (p, l):
                    own = own | {t} if op > 0 else own - {t}
            now[p, l] = set(own)
    assert all(now[key] == set(held.get(key, [])) for key in now)


def test_sets_need_a_longest_window():
    with pytest.raises(ValueError, match="max_window"):
        Kernel(_index([(1, 1, ["a"])], "set"), Bounds(Tau.parse("0.8")))


def test_index_is_small():
    rng = random.Random(1)
    words = ["".join(rng.choice("abcdefghij") for _ in range(7)) for _ in range(3000)]
    forms = [(e, e, [rng.choice(words) for _ in range(5)]) for e in range(4000)]
    flat = [t for *_, f in forms for t in f]
    numbers = {t: i for i, t in enumerate(words)}
    index = MemoryIndex.of(np.arange(4000), np.arange(4000), np.arange(0, 20001, 5), pa.array(flat), np.array([numbers[t] for t in flat], np.int64))
    text = sum(len(" ".join(f)) for *_, f in forms)
    assert index.nbytes <= BYTES_PER_TEXT * text


def test_two_sided_rules():
    rules = [(["a"], ["b", "c"])]
    assert measures.rewrites(["a", "x"], rules) == {("a", "x"), ("b", "c", "x")}
    assert measures.two_sided_rule_jaccard(["a"], ["b", "c"], rules) == 1
    assert measures.rewrites([], rules) == {()} and measures.two_sided_rule_jaccard([], [], rules) == 0
    # A span is rewritten too, so rules on both sides never score less than rules on the entity.
    for span in (["a", "c"], ["b", "c", "a"]):
        assert measures.two_sided_rule_jaccard(["a", "a"], span, rules) >= measures.rule_jaccard(list(measures.rewrites(["a", "a"], rules)), span)


def test_case_study():
    """The values published for three pairs."""
    want = {1: (0, 0, 1), 2: (Fraction(3, 8), Fraction(31, 57), Fraction(5, 7)), 3: (Fraction(1, 6), Fraction(17, 46), Fraction(3, 4))}
    for i, e, rules, span in CASES:
        e, span = e.split(), span.split()
        forms = [list(f) for f in measures.rewrites(e, [(a.split(), b.split()) for a, b in rules])]
        assert (measures.jaccard(e, span), measures.fuzzy_jaccard(e, span), measures.rule_jaccard(forms, span)) == want[i]
    assert [round(float(x), 2) for x in want[2] + want[3]] == [0.38, 0.54, 0.71, 0.17, 0.37, 0.75]


def _front(ranks, tau="0.8"):
    return PrefixState(ranks).valid_prefix(Bounds(Tau.parse(tau)))


def test_extend_and_migrate_as_published():
    """Tokens 3 to 7 of the example document have ranks 10, 3, 5, 18, 2; each operator is also shown with one rank changed."""
    t3, t4, t5, t6, t7 = 10, 3, 5, 18, 2
    b = Bounds(Tau.parse("0.8"))
    three = PrefixState([t3, t4, t5])
    assert three.valid_prefix(b) == [t4]
    four = three.extend(t6)
    assert four.valid_prefix(b) == [t4] and three.extend(2).valid_prefix(b) == [2]
    assert four.extend(t7).valid_prefix(b) == [t7, t4] and four.extend(10).valid_prefix(b) == [t4, t5]
    assert four.migrate(t3, t7).valid_prefix(b) == [t7] and four.migrate(t3, 10).valid_prefix(b) == [t4]
    early = PrefixState([1, t4, t5, t6])
    assert early.valid_prefix(b) == [1] and early.migrate(1, t7).valid_prefix(b) == [t7] and early.migrate(1, 10).valid_prefix(b) == [t4]


def test_deltas_as_published():
    """At 0.6 the valid tokens of the window's lengths 1 to 4 are {t3}, {t4}, {t4, t5}, {t4, t5}; changes are -t3 +t4, then +t5, then none."""
    t3, t4, t5, t6 = 10, 3, 5, 18
    b = Bounds(Tau.parse("0.6"))
    assert [_front([t3, t4, t5, t6][:l], "0.6") for l in range(1, 5)] == [[t3], [t4], [t4, t5], [t4, t5]]
    changes = [x for x in valid_token_deltas([t3, t4, t5, t6], 1, 4, b) if x[0] == 0]
    assert changes == [(0, 1, t3, 1), (0, 2, t4, 1), (0, 2, t3, -1), (0, 3, t5, 1)]


def test_site_choice_as_published():
    """Entity a b c d: three rules for {a, b}, one each for {c} and {d}; rules for {b, c} and {a} conflict with the first."""
    spans = [(0, 2, 3), (2, 3, 1), (3, 4, 1), (1, 3, 1), (0, 1, 1)]
    assert greedy_spans(spans) == best_spans(spans) == [0, 1, 2]
    assert sum(spans[k][2] for k in greedy_spans(spans)) == 5


def test_groups_bring_few_pairs(monkeypatch):
    """Where all words are common, windows meet the forms that share enough tokens for the sizes of both, and few others; what stands by
    groups is made once for all tasks of a worker."""
    pairs, real = [], kernel.Kernel._overlap
    monkeypatch.setattr(kernel.Kernel, "_overlap", lambda self, *a: pairs.append(len(a[1])) or real(self, *a))
    rng = random.Random(3)
    forms = [(i, i, [chr(at + rng.randrange(k)) for at, k in ((100, 8), (200, 8), (300, 6), (400, 9), (500, 20))]) for i in range(3000)]
    index, bounds = _index(forms), Bounds(Tau.parse("0.7"))
    batch = _batch(index, [[t for _, _, f in forms[:200] for t in f]])
    want = Kernel(index, bounds).mentions(batch)
    pairs.clear()
    got = kernel.made(index, bounds, kernel.GROUPS, None).mentions(batch)
    assert kernel.made(index, bounds, kernel.GROUPS, None) is kernel.made(index, bounds, kernel.GROUPS, None)
    rows = [sorted(zip(*(c.tolist() for c in x), strict=True)) for x in (got, want)]
    assert rows[0] == rows[1] and sum(pairs) < 2 * len(rows[0])
