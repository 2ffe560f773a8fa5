"""Decontamination against brute force: BM25 of every passage and item, retrieval and the whole query."""

import numpy as np
import pytest

from spanlex.llm import common, decontaminate as D

DIR = "/root/testdata/sf0.001"


def rows(spark, name, sf_dir=DIR):
    return [(r[0], r.text) for r in common.table(spark, sf_dir, name).select(f"{'item' if name == 'benchmark' else 'doc'}_id", "text").collect()]


def distance(part, window):
    """Cells one by one."""
    last = [0] * (len(window) + 1)
    for k, w in enumerate(part, 1):
        row = [k]
        for j, x in enumerate(window, 1):
            row.append(min(last[j - 1] + (x != w), last[j] + 1, row[-1] + 1))
        last = row
    return min(last)


def plain(items, docs):
    """Every (document, item id, best overlap) by scoring every passage against every item."""
    stats = D.Statistics.of(t for _, t in items if t)
    found = {}
    own = [(i, stats.impacts(D.words(t)), [D.words(p) for p in D.parts_of(t)]) for i, t in items if D.words(t or "")]
    seg = max(32, *(len(D.words(t or "")) for _, t in items))
    for d, t in docs:
        x = D.words(t or "")
        for s in range(max(1, -(-len(x) // seg) - 1)):
            here = set(x[s * seg : (s + 2) * seg])
            window = x[max(0, (s - 1) * seg) : (s + 3) * seg]
            for i, impacts, (q, a) in own:
                score = sum(v for w, v in impacts.items() if w in here)
                if score >= 0.5 * sum(impacts.values()) - 1e-9:
                    wrong = distance(q, window), distance(a, window)
                    share = 1 - sum(wrong) / (len(q) + len(a))
                    if share >= 0.8 and wrong[0] <= len(q) / 2 and wrong[1] <= len(a) / 2:
                        found[d, i] = max(share, found.get((d, i), 0))
    return found


def test_query_is_what_brute_force_finds(spark):
    items = rows(spark, "benchmark")
    docs = rows(spark, "documents")
    got = {(r.doc_id, r.item_id): r.overlap for r in D.op8_decontaminate(spark, DIR).collect()}
    want = plain(items, docs)
    assert got and got.keys() == want.keys() and all(abs(got[k] - want[k]) < 1e-9 for k in got)


@pytest.mark.parametrize("seed", range(4))
def test_search_loses_no_score(seed):
    rng = np.random.default_rng(seed)
    word = lambda: f"w{int(rng.zipf(1.4)) % 400}"
    items = [(k, " ".join(word() for _ in range(int(rng.integers(1, 60))))) for k in range(90)]
    docs = [[word() for _ in range(int(rng.integers(0, 700)))] for _ in range(12)] + [[]]
    docs += [D.words(t) for _, t in items[:20]]
    stats = D.Statistics.of(t for _, t in items)
    part = D.build(items, stats)
    ids = [np.array([part.vocabulary.get(w, len(part.vocabulary)) for w in x], np.int64) for x in docs]
    layer = part.layers[0]
    where, term, doc, first = D.passages(ids, layer.segment)
    got = {(int(doc[p]), int(first[p]), j): s for p, j, s in zip(*(x.tolist() for x in layer.search(where, term)), strict=True)}
    want = {}
    for d, s in zip(doc.tolist(), first.tolist(), strict=True):
        here = set(docs[d][s * layer.segment : (s + 2) * layer.segment])
        for j, (_, t) in enumerate(items):
            impacts = stats.impacts(D.words(t))
            score = sum(v for w, v in impacts.items() if w in here)
            if score >= 0.5 * sum(impacts.values()) - 1e-9:
                want[d, s, j] = score
    assert got.keys() == want.keys() and all(abs(got[k] - want[k]) < 1e-6 for k in got)


def test_statistics_are_those_of_all_items_however_they_are_cut(spark, monkeypatch):
    docs, items = common.table(spark, DIR, "documents"), common.table(spark, DIR, "benchmark")
    whole = sorted(map(tuple, D.find_leaks(docs, items).collect()))
    monkeypatch.setattr(D, "PART_BYTES", 900)
    monkeypatch.setattr(D, "LAYER", 8)
    assert sorted(r[:2] for r in whole) == sorted(tuple(r)[:2] for r in D.find_leaks(docs, items).collect())


def test_edits_and_parts(spark):
    item = "Where does the small river run past the old mill? It runs by the silver brook and then down to the sea."
    w = item.split()
    for k in range(len(w)):  # any one word changed is still a leak
        text = " ".join([*("x" * 40), *w[:k], "changed", *w[k + 1 :], "tail"])
        assert D.leaks(D.build([(1, item)], D.Statistics.of([item])), [D.words(text)]), k
    question = " ".join(w[:10])
    other = question + " nobody has ever seen where any of it goes at all"
    assert not D.leaks(D.build([(1, item)], D.Statistics.of([item])), [D.words(other)])
    assert D.parts_of("One. Two") == ("One.", " Two") and D.parts_of("One") == ("One", "")
    assert D.edits(np.array([1, 2, 3]), np.array([9, 1, 3, 9])) == 1 and D.edits(np.array([1, 2]), np.zeros(0, np.int64)) == 2
