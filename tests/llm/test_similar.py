"""The near-duplicate stage of the pipeline against brute force at a similarity of 0.8 on five-word shingles."""

import numpy as np
import pytest

import corpus_pipeline
from spanlex.llm import similar, simhash



class Forest:
    def __init__(self, n):
        self.up = list(range(n))

    def root(self, x):
        while self.up[x] != x:
            x = self.up[x]
        return x

    def join(self, a, b):
        a, b = self.root(a), self.root(b)
        self.up[max(a, b)] = min(a, b)


def plain_shingles(text):
    w = text.encode().lower().split()
    return {tuple(w[i : i + 5]) for i in range(max(1, len(w) - 4))} if w else set()


def brute_force(rows):
    """Places of the rows that stay of (id, text)."""
    sets = [plain_shingles(t or "") for _, t in rows]
    tree = Forest(len(rows))
    for i, a in enumerate(sets):
        for j in range(i):
            if min(len(a), len(sets[j])) * 5 >= max(len(a), len(sets[j])) * 4 and 5 * len(a & sets[j]) >= 4 * len(a | sets[j]):
                tree.join(i, j)
    best = {}
    for k, (d, t) in enumerate(rows):
        best[tree.root(k)] = min(best.get(tree.root(k), (True, 0, 0, 0)), (d is None, d or 0, similar.text_class(t or ""), k))
    return sorted(b[-1] for b in best.values())


@pytest.mark.parametrize("limits", [{}, {"tile": 4, "cluster": 400}])
def test_stage_drops_what_brute_force_drops(spark, limits):
    rng = np.random.default_rng(11)
    notice = [f"notice{i}" for i in range(60)]
    texts = []
    for g in range(12):
        base = [f"w{x}" for x in rng.integers(0, 4000, int(rng.integers(20, 200)))]
        for _ in range(9):
            own = list(base)
            for at in rng.integers(0, len(own), int(rng.integers(0, 1 + len(own) // 25))):
                own[at] = f"x{rng.integers(1 << 30)}"
            texts.append(" ".join(own + (notice if g % 3 == 0 else [])))
    texts += ["", None, " \t", "Two words", "two WORDS", "two other", " ".join(notice), " ".join(notice[:-8]), " ".join(notice[:-20])]
    rows = [(i, t) for i, t in enumerate(texts)]
    rng.shuffle(rows)
    rows = [(int(i), t) for i, t in rows]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    want = {rows[k][0] for k in brute_force(rows)}
    got = [r.doc_id for r in similar.drop_similar(docs, **limits).collect()]
    assert len(got) == len(set(got)) and set(got) == want


def test_stage_tells_rows_of_one_id_apart(spark):
    rows = [(7, "a b c d e f"), (7, "other words stand in this one here"), (5, "a b c d e f"), (None, "A b c d e f"), (None, "x y"), (None, "x y"), (9, "one"), (9, "one")]
    docs = spark.createDataFrame([(*r, "k") for r in rows], "doc_id long, text string, cls string")
    got = corpus_pipeline.one_of_each(spark, docs, "").collect()
    assert sorted(((r.doc_id, r.text) for r in got), key=str) == [(5, "a b c d e f"), (7, "other words stand in this one here"), (9, "one"), (None, "x y")]
    assert corpus_pipeline.one_of_each(spark, docs.limit(0), "").count() == 0


@pytest.mark.parametrize("n", [40, 300])
def test_forest_connects_as_brute_force(n):
    rng = np.random.default_rng(n)
    fps = np.repeat(rng.integers(0, 1 << 63, n // 4, np.int64), 4).astype(np.uint64)
    fps[n // 3 :] ^= np.uint64(1) << rng.integers(0, 64, len(fps) - n // 3).astype(np.uint64)
    fps[-n // 4 :] = fps[0] ^ (np.uint64(1) << np.arange(n // 4, dtype=np.uint64) % np.uint64(64))
    got, want = Forest(len(fps)), Forest(len(fps))
    for i, j in zip(*simhash.forest(fps, 2), strict=True):
        assert int(fps[i] ^ fps[j]).bit_count() <= 2
        got.join(int(i), int(j))
    for i in range(len(fps)):
        for j in range(i):
            if int(fps[i] ^ fps[j]).bit_count() <= 2:
                want.join(i, j)
    assert [got.root(i) for i in range(len(fps))] == [want.root(i) for i in range(len(fps))]


def test_near_copies_of_documents(spark):
    """Of all pairs of different texts at 0.8 or more in sf0.01, by brute force over shared shingles, none is told apart."""
    docs = {r.doc_id: r.text or "" for r in spark.read.parquet("/root/testdata/sf0.01/documents.parquet").collect()}
    want = {list(docs)[k] for k in brute_force(list(docs.items()))}
    got = {r.doc_id for r in corpus_pipeline.one_of_each(spark, spark.read.parquet("/root/testdata/sf0.01/documents.parquet"), "").select("doc_id").collect()}
    assert got == want
