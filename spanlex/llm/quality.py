"""Quality classifier by positive-unlabelled learning.

Trusted positives are labelled rows of quality 1, unlabelled text is a sample of all documents. Rows of
quality 0 are never used. The class prior is estimated from both: a network that tells positives from
unlabelled text is fitted on one half, and on the other half the share of unlabelled text over a cut,
divided by that of positives, is taken at the cut whose confidence bound is least. The classifier, a
small network, minimises the non-negative unbiased risk: the positives' part of the unlabelled risk is
subtracted, and where what is left falls below zero the step goes the other way. Its outputs become
probabilities by the same risk under the logistic loss, which is convex in a slope and a shift.

Fitting uses at most FIT_ROWS positives and 2 * FIT_ROWS unlabelled rows, chosen by the least hashes
of the id; every document is scored. Rows whose crc32(id) mod 4 is HELD_OUT are
never fitted on. Features come from the text alone.

Null and empty texts have a score (of the features of no text); very long texts are read whole. Repeated
rows give repeated results; null ids are never fitted on, stay in the result and are
not held out. Without positives all scores are 0. An empty table gives no rows; other columns pass as
they are or aren't looked at, whatever their names.
"""

from __future__ import annotations

from collections import Counter
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from . import common

FIT_ROWS, THRESHOLD, FOLDS, HELD_OUT = 3000, 0.7, 4, 2
HIDDEN, STEPS, RATE, DECAY = 12, 200, 0.02, 1e-2
#: Classes of characters whose neighbours are counted.
LOWER, UPPER, DIGIT, BLANK, LINE, POINT, MARK, OTHER = range(8)
_CLASS = np.full(0x250, OTHER, np.uint8)
for _c in range(0x250):
    _s = chr(_c)
    _CLASS[_c] = LOWER if _s.islower() else UPPER if _s.isupper() else DIGIT if _s.isdigit() else LINE if _s == "\n" else BLANK if _s.isspace() else POINT if _s in ".,;:!?'\"()-" else MARK if _c < 128 else OTHER
N_FEATURES = 64 + 12


def features(text: str) -> np.ndarray:
    """Square roots of the shares of neighbouring character classes, and counts of words and lines."""
    points = np.frombuffer(text.encode("utf-32-le"), np.uint32)
    c = np.where(points < 0x250, _CLASS[np.minimum(points, 0x24F)], OTHER)
    pairs = np.bincount(c[:-1].astype(np.intp) * 8 + c[1:], minlength=64) / max(1, len(c) - 1)
    words = text.split()
    n = max(1, len(words))
    tally = Counter(words)
    lines = [x for x in text.split("\n") if x.strip()]
    longest = max(map(len, words), default=0)
    loud = sum(w.isupper() and len(w) > 1 for w in words)
    odd = sum(not w[-1].isalnum() and w[-1] not in ".,;:!?\"')" for w in words)
    more = [
        np.log1p(n), np.log1p(len(text)), len(tally) / n, max(tally.values(), default=0) / n, sum(map(len, words)) / n / 10, min(longest, 200) / 100,
        loud / n, odd / n, len(set(lines)) / max(1, len(lines)), sum(w.endswith("!!") for w in words) / n, sum(a == b for a, b in zip(words, words[1:], strict=False)) / n, len(set(zip(words, words[1:], words[2:], strict=False))) / max(1, len(words) - 2),
    ]
    return np.concatenate((np.sqrt(pairs), more)).astype(np.float32)


@dataclass
class Model:
    mean: np.ndarray
    scale: np.ndarray
    w1: np.ndarray
    b1: np.ndarray
    w2: np.ndarray
    b2: float
    slope: float = 1.0
    shift: float = 0.0
    prior: float = 0.0

    def raw(self, x: np.ndarray) -> np.ndarray:
        return np.tanh(np.clip((x - self.mean) / self.scale, -8, 8) @ self.w1 + self.b1) @ self.w2 + self.b2

    def score(self, x: np.ndarray) -> np.ndarray:
        if not self.prior:
            return np.zeros(len(x))
        return 1 / (1 + np.exp(-np.clip(self.slope * self.raw(x) + self.shift, -30, 30)))


def _network(positive: np.ndarray, unlabelled: np.ndarray, prior: float | None, seed: int = 5) -> Model:
    """Adam on all rows at once; sigmoid loss, whose positive and negative sides add up to one. Without a prior the network
    tells positives from unlabelled rows, with one it minimises the non-negative unbiased risk."""
    both = np.concatenate((positive, unlabelled))
    mean, scale = both.mean(0), both.std(0) + 1e-3
    rng = np.random.default_rng(seed)
    m = Model(mean, scale, rng.normal(0, 1 / np.sqrt(N_FEATURES), (N_FEATURES, HIDDEN)), np.zeros(HIDDEN), rng.normal(0, 1 / np.sqrt(HIDDEN), HIDDEN), 0.0)
    norm = lambda x: np.clip((x - mean) / scale, -8, 8)
    xp, xu = norm(positive), norm(unlabelled)
    moment = [[np.zeros_like(p, dtype=float), np.zeros_like(p, dtype=float)] for p in (m.w1, m.b1, m.w2, np.zeros(1))]
    for step in range(1, STEPS + 1):
        hp, hu = np.tanh(xp @ m.w1 + m.b1), np.tanh(xu @ m.w1 + m.b1)
        sp, su = (1 / (1 + np.exp(-np.clip(h @ m.w2 + m.b2, -30, 30))) for h in (hp, hu))
        # Loss of calling a positive negative is its s, of calling it positive 1 - s.
        dp, du = sp * (1 - sp) / len(sp), su * (1 - su) / len(su)
        if prior is None:
            gp, gu = -dp, du
        elif su.mean() - prior * sp.mean() >= 0:
            gp, gu = -2 * prior * dp, du
        else:
            gp, gu = prior * dp, -du
        grads = [np.zeros_like(m.w1), np.zeros(HIDDEN), np.zeros(HIDDEN), np.zeros(1)]
        for x, h, g in ((xp, hp, gp), (xu, hu, gu)):
            back = np.outer(g, m.w2) * (1 - h * h)
            grads[0] += x.T @ back
            grads[1] += back.sum(0)
            grads[2] += h.T @ g
            grads[3] += g.sum()
        grads[0] += DECAY * m.w1
        grads[2] += DECAY * m.w2
        moves = []
        for g, mv in zip(grads, moment, strict=True):
            mv[0][...] = 0.9 * mv[0] + 0.1 * g
            mv[1][...] = 0.999 * mv[1] + 0.001 * g * g
            moves.append(RATE * (mv[0] / (1 - 0.9**step)) / (np.sqrt(mv[1] / (1 - 0.999**step)) + 1e-8))
        m.w1, m.b1, m.w2, m.b2 = m.w1 - moves[0], m.b1 - moves[1], m.w2 - moves[2], m.b2 - float(moves[3][0])
    return m


#: Chance that the bound on the prior's error is wrong.
DOUBT = 0.1


def estimate_prior(positive: np.ndarray, unlabelled: np.ndarray) -> float:
    """Share of positives among the unlabelled rows, from positives and unlabelled rows alone: the mean over both halves."""
    found = []
    for k in (0, 1):
        net = _network(positive[k::2], unlabelled[k::2], None)
        sp, su = np.sort(net.raw(positive[1 - k :: 2])), np.sort(net.raw(unlabelled[1 - k :: 2]))
        cuts = np.unique(sp)
        p, u = (1 - np.searchsorted(s, cuts) / len(s) for s in (sp, su))
        doubt = sum(np.sqrt(np.log(4 / DOUBT) / (2 * len(s))) for s in (sp, su))
        at = int(np.argmin((u + doubt) / p))
        found.append(u[at] / p[at])
    return float(np.clip(np.mean(found), 0.02, 0.98))


def fit(positive: np.ndarray, unlabelled: np.ndarray) -> Model:
    """The model of trusted positives and unlabelled rows; with fewer than four of either, one that scores all 0."""
    if min(len(positive), len(unlabelled)) < 4:
        return Model(np.zeros(N_FEATURES), np.ones(N_FEATURES), np.zeros((N_FEATURES, HIDDEN)), np.zeros(HIDDEN), np.zeros(HIDDEN), 0.0)
    prior = estimate_prior(positive, unlabelled)
    m = _network(positive, unlabelled, prior)
    m.prior = prior
    m.slope, m.shift = _scaled(m.raw(positive), m.raw(unlabelled), prior)
    return m


def _scaled(positive: np.ndarray, unlabelled: np.ndarray, prior: float) -> tuple[float, float]:
    """Newton steps for slope and shift under the unbiased logistic risk. The loss of a positive less that of a negative is
    linear, so the risk is mean(log(1 + exp(z))) of unlabelled less prior * mean(z) of positive outputs; a small ridge."""
    pull = prior * np.array([positive.mean(), 1.0])
    x = np.stack((unlabelled, np.ones(len(unlabelled))), 1)
    ridge = np.array([1e-3, 1e-6])
    w = np.zeros(2)
    for _ in range(50):
        p = 1 / (1 + np.exp(-np.clip(x @ w, -30, 30)))
        h = (x * (p * (1 - p))[:, None]).T @ x / len(x) + np.diag(ridge)
        move = np.linalg.solve(h, pull - x.T @ p / len(x) - ridge * w)
        w += np.clip(move, -1, 1)
        if np.abs(move).max() < 1e-9:
            break
    return float(w[0]), float(w[1])


def fold(doc_id: Column) -> Column:
    return F.crc32(doc_id.cast("string").cast("binary")) % FOLDS


def train(docs: DataFrame, labels: DataFrame, text: str = "text", doc_id: str = "doc_id", rows: int = FIT_ROWS) -> Model:
    """Chosen ids are at most 3 * rows and go to every task; features of chosen texts come back."""
    own = common.plain(docs, doc_id, text).toDF("doc_id", "text")
    rank = F.xxhash64("doc_id", F.lit("fit"))
    free = lambda df: df.where(F.col("doc_id").isNotNull() & (fold(F.col("doc_id")) != HELD_OUT)).select("doc_id").distinct()
    least = lambda df, n: df.orderBy(rank, "doc_id").limit(n)
    positive = least(free(common.plain(labels, "doc_id", "quality").where("quality = 1")), rows).withColumn("role", F.lit("p"))
    unlabelled = least(free(own), 2 * rows).withColumn("role", F.lit("u"))
    chosen = positive.unionByName(unlabelled).groupBy("doc_id").agg(F.concat_ws(",", F.array_sort(F.collect_set("role"))).alias("roles"))
    spark = docs.sparkSession
    picked = spark.createDataFrame(chosen.toArrow().to_pandas(), "doc_id long, roles string")  # at most 3 * rows short rows

    def run(batch: pa.RecordBatch) -> pa.RecordBatch:
        x = [features(t).tolist() for t in common.strings(batch.column(1))]
        return pa.RecordBatch.from_arrays([batch.column(0).cast(pa.int64()), batch.column(2).cast(pa.string()), pa.array(x, pa.list_(pa.float32()))], names=["doc_id", "roles", "x"])

    found = common.map_texts(own.join(F.broadcast(picked), "doc_id").select("doc_id", "text", "roles"), run, "doc_id long, roles string, x array<float>").toArrow().to_pandas()
    x = np.array(found["x"].tolist(), np.float32).reshape(-1, N_FEATURES)
    order = np.lexsort((*x.T[:3], found["doc_id"].to_numpy())) if len(x) else np.zeros(0, int)
    x, roles = x[order].astype(np.float64), found["roles"].to_numpy()[order]
    has = lambda r: np.array([r in s.split(",") for s in roles], bool)
    return fit(x[has("p")], x[has("u")])


def score(docs: DataFrame, model: Model, text: str = "text", doc_id: str = "doc_id", threshold: float = THRESHOLD) -> DataFrame:
    """(doc_id, held_out, score, predicted) for every row."""
    sent = docs.sparkSession.sparkContext.broadcast(model)

    def run(batch: pa.RecordBatch) -> pa.RecordBatch:
        x = np.stack([features(t) for t in common.strings(batch.column(1))]).astype(np.float64)
        return pa.RecordBatch.from_arrays([batch.column(0).cast(pa.int64()), pa.array(sent.value.score(x), pa.float64())], names=["doc_id", "score"])

    scored = common.map_texts(common.plain(docs, doc_id, text), run, "doc_id long, score double")
    return scored.select("doc_id", F.coalesce(fold(F.col("doc_id")) == HELD_OUT, F.lit(False)).alias("held_out"), "score", (F.col("score") >= threshold).cast("int").alias("predicted"))


def keep_good(docs: DataFrame, model: Model, text: str = "text", threshold: float = THRESHOLD) -> DataFrame:
    """docs without the rows that score below the threshold; columns pass as they are."""
    from pyspark.sql.functions import pandas_udf

    common.ship(docs.sparkSession)
    sent = docs.sparkSession.sparkContext.broadcast(model)

    @pandas_udf("boolean")
    def good(s):  # noqa: ANN001, ANN202
        import pandas as pd

        out = [sent.value.score(np.stack([features(t or "") for t in s.iloc[at : at + 512]]).astype(np.float64)) >= threshold for at in range(0, len(s), 512)]
        return pd.Series(np.concatenate(out) if out else np.zeros(0, bool))

    return docs.where(good(docs[text]))


def op9_classifier(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Fit on documents and labels, score the whole of documents."""
    docs = common.table(spark, sf_dir, "documents")
    return score(docs, train(docs, common.table(spark, sf_dir, "labels")))
