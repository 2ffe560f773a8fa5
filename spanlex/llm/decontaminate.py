"""Benchmark decontamination: BM25 inverted index of the test items, searched with block-max WAND.

Every passage of every document is a query against the items. A passage is two neighbouring
segments of as many words as the longest item of a layer has, so an item lies whole in some passage. An item is
retrieved if its BM25 score reaches LEAST_SCORE of the score its own text gets.

Items stand in layers of like thresholds. A layer has postings (term, item, impact) in compressed
rows, cut into blocks of BLOCK items with the largest impact of each. Terms are numbered by their
largest impact, so the terms of a passage come in the order WAND wants:

1. the pivot of a passage is the first term at which the sum of largest impacts reaches the least
   threshold of the layer; postings before the pivot can't retrieve anything alone and are not read;
2. blocks met from the pivot on are bounded by their own maxima there and by the largest impacts
   before the pivot, then by their maxima of all terms; blocks below their threshold are left out;
3. items of the blocks that remain are scored exactly.

Nothing at or above the threshold is lost. Passages of a batch take these steps together.

Retrieved items are verified by alignment: the overlap of a part is one less the share of its words
that must be changed, left out or put in to find it in and around the passage. A document leaks an
item if the overlap of question and answer together is `least` or more and that of each LEAST_PART.
The answer is what follows the last question mark, or else the last sentence; an item of one
sentence has no answer.

The items are the stated query set and go to every task in parts of at most PART_BYTES of text; with
more items there are more passes over the documents. Term statistics are those of all items, so the
cut changes nothing. Documents are never shuffled.

Words are runs of letters and digits, lower-cased. Null and empty documents or items match nothing.
Very long texts are read whole. Repeated rows give repeated results, null ids stay, empty tables give
no rows, and other columns, whatever their names, are not looked at.
"""

from __future__ import annotations

import re
from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import common

K1, B = 1.2, 0.75
LEAST_SCORE, LEAST_OVERLAP, LEAST_PART = 0.5, 0.8, 0.5
#: Items per block and per layer, the fewest words of a segment, and text of the items that one pass takes along.
BLOCK, LAYER, LEAST_SEGMENT, PART_BYTES = 8, 4096, 32, 32 << 20
#: Scores are compared with this much room for rounding.
ROOM = 1 - 1e-9
_WORD = re.compile(r"[^\W_]+")


def words(text: str) -> list[str]:
    return _WORD.findall(text.lower())


def parts_of(text: str) -> tuple[str, str]:
    """(question, answer): up to the last question mark and after it; without one, the last sentence is the answer."""
    at = text.rfind("?")
    if 0 <= at < len(text.strip()) - 1:
        return text[: at + 1], text[at + 1 :]
    ends = [m.end() for m in re.finditer(r"[.!?](?=\s+\S)", text)]
    return (text[: ends[-1]], text[ends[-1] :]) if ends else (text, "")


@dataclass
class Statistics:
    """Items, mean words of an item, and items that hold a word."""

    n: int
    mean: float
    df: dict[str, int]

    @classmethod
    def of(cls, texts: Iterator[str]) -> Statistics:
        df: Counter = Counter()
        n = total = 0
        for t in texts:
            if x := words(t):
                n += 1
                total += len(x)
                df.update(set(x))
        return cls(n, total / max(1, n), dict(df))

    def impacts(self, x: list[str]) -> dict[str, float]:
        """What each word of an item adds to the score of a passage that holds it."""
        norm = K1 * (1 - B + B * len(x) / self.mean)
        return {t: float(np.log(1 + (self.n - self.df[t] + 0.5) / (self.df[t] + 0.5)) * tf * (K1 + 1) / (tf + norm)) for t, tf in Counter(x).items()}


def _spread(counts: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """For runs of these lengths: the run of each element and its place in the run."""
    run = np.repeat(np.arange(len(counts)), counts)
    return run, np.arange(len(run)) - np.repeat(np.cumsum(counts) - counts, counts)


class Layer:
    """Postings of items of like thresholds: `rank` numbers the terms of the part by their largest impact here."""

    def __init__(self, n_terms: int, items: list[int], terms: list[np.ndarray], impacts: list[np.ndarray], longest: int) -> None:
        self.items, self.segment = np.array(items), max(longest, LEAST_SEGMENT)
        self.need = np.array([LEAST_SCORE * x.sum() for x in impacts])
        self.n_blocks = -(-len(items) // BLOCK)
        self.least = np.minimum.reduceat(self.need, np.arange(0, len(items), BLOCK))
        term, impact = np.concatenate(terms), np.concatenate(impacts)
        item = np.repeat(np.arange(len(items)), [len(t) for t in terms])
        most = np.zeros(n_terms)
        np.maximum.at(most, term, impact)
        own = np.flatnonzero(most)
        own = own[np.argsort(most[own], kind="stable")]
        self.rank = np.full(n_terms + 1, -1, np.int64)  # the last place is that of words no item holds
        self.rank[own] = np.arange(len(own))
        self.most = most[own]
        order = np.lexsort((item, self.rank[term]))
        term, self.item, self.impact = self.rank[term][order], item[order], impact[order]
        self.keys, self.starts = np.unique(term * self.n_blocks + self.item // BLOCK, return_index=True)
        self.maxima = np.maximum.reduceat(self.impact, self.starts)
        self.starts = np.append(self.starts, len(self.item))
        self.rows = np.searchsorted(self.keys, np.arange(len(own) + 1) * self.n_blocks)

    def search(self, passage: np.ndarray, term: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """(passage, item, score) that reach the threshold, of occurrences of terms in passages."""
        none = np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(0)
        rank = self.rank[term]
        pair = np.unique(passage[rank >= 0] * len(self.most) + rank[rank >= 0])
        if not len(pair):
            return none
        passage, rank = np.divmod(pair, len(self.most))
        edge = np.flatnonzero(np.concatenate(([True], passage[1:] != passage[:-1])))
        sizes = np.diff(np.append(edge, len(passage)))
        total = np.cumsum(self.most[rank])
        before = np.repeat(total[edge] - self.most[rank[edge]], sizes)
        pivot = total - before >= self.least.min() * ROOM
        late = np.flatnonzero(pivot)
        if not len(late):
            return none
        run, step = _spread(self.rows[rank[late] + 1] - self.rows[rank[late]])
        row = self.rows[rank[late]][run] + step
        spot, back = np.unique(passage[late][run] * self.n_blocks + self.keys[row] % self.n_blocks, return_inverse=True)
        bound = np.bincount(back, self.maxima[row])
        at, block = np.divmod(spot, self.n_blocks)
        early = np.add.reduceat(np.where(pivot, 0, self.most[rank]), edge)
        number = np.searchsorted(passage[edge], at)
        some = np.flatnonzero(bound + early[number] >= self.least[block] * ROOM)
        out = []
        for k in range(0, len(some), 8192):
            out.append(self._score(some[k : k + 8192], block, number, edge, sizes, rank))
        if not out:
            return none
        n, item, score = (np.concatenate(x) for x in zip(*out, strict=True))
        return passage[edge][n], self.items[item], score

    def _score(self, some: np.ndarray, block: np.ndarray, number: np.ndarray, edge: np.ndarray, sizes: np.ndarray, rank: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """(number of the passage, item, score) in these pairs of a passage and a block."""
        run, step = _spread(sizes[number[some]])
        wanted = rank[edge[number[some]][run] + step] * self.n_blocks + block[some][run]
        row = np.minimum(np.searchsorted(self.keys, wanted), len(self.keys) - 1)
        hit = self.keys[row] == wanted
        run, row = run[hit], row[hit]
        alive = np.bincount(run, self.maxima[row], len(some)) >= self.least[block[some]] * ROOM
        run, row = run[alive[run]], row[alive[run]]
        entry, step = _spread(self.starts[row + 1] - self.starts[row])
        posting = self.starts[row][entry] + step
        score = np.bincount(run[entry] * BLOCK + self.item[posting] % BLOCK, self.impact[posting], len(some) * BLOCK).reshape(-1, BLOCK)
        need = np.append(self.need, np.full(self.n_blocks * BLOCK - len(self.need), np.inf)).reshape(-1, BLOCK)[block[some]]
        k, j = np.nonzero(score >= need * ROOM)
        return number[some[k]], block[some[k]] * BLOCK + j, score[k, j]


@dataclass
class Part:
    """Items that go to every task together: their ids, the words of their questions and answers as terms, and the layers."""

    vocabulary: dict[str, int]
    ids: list
    question: list[np.ndarray]
    answer: list[np.ndarray]
    layers: list[Layer]


def build(items: list[tuple], stats: Statistics) -> Part:
    """Index of items (id, text) with the statistics of all of them; items without words are left out."""
    items = [x for x in items if words(x[1])]
    split = [[words(p) for p in parts_of(t)] for _, t in items]
    vocabulary = {t: k for k, t in enumerate(sorted({w for parts in split for x in parts for w in x}))}
    numbers = lambda x: np.array([vocabulary[w] for w in x], np.int64)
    impacts = [stats.impacts(words(t)) for _, t in items]
    terms, values = [numbers(x) for x in impacts], [np.array(list(x.values())) for x in impacts]
    order = sorted(range(len(items)), key=lambda j: (values[j].sum(), j))
    layers = []
    for k in range(0, len(order), LAYER):
        own = order[k : k + LAYER]
        layers.append(Layer(len(vocabulary), own, [terms[j] for j in own], [values[j] for j in own], max(len(words(items[j][1])) for j in own)))
    return Part(vocabulary, [i for i, _ in items], [numbers(q) for q, _ in split], [numbers(a) for _, a in split], layers)


def passages(docs: list[np.ndarray], segment: int) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """(passage, term) of every place in a passage, and (document, first segment) of every passage."""
    n = np.array([max(1, -(-len(x) // segment)) for x in docs], np.int64)
    count = np.maximum(1, n - 1)  # the last segment alone lies within the passage before it
    base = np.cumsum(count) - count
    owner, place = _spread(np.array([len(x) for x in docs], np.int64))
    term = np.concatenate(docs) if docs else np.zeros(0, np.int64)
    own = place // segment
    first, second = own < count[owner], own > 0
    where = np.concatenate((base[owner[first]] + own[first], base[owner[second]] + own[second] - 1))
    return where, np.concatenate((term[first], term[second])), *_spread(count)


def edits(part: np.ndarray, window: np.ndarray) -> int:
    """Fewest words to change, leave out or put in to find `part` somewhere in `window`."""
    along = np.arange(len(window) + 1)
    row = np.zeros(len(window) + 1, np.int64)
    for k, w in enumerate(part, 1):
        best = np.minimum(row[:-1] + (window != w), row[1:] + 1)
        row = np.minimum.accumulate(np.concatenate(([k], best)) - along) + along
    return int(row.min())


def leaks(part: Part, docs: list[list[str]], least: float = LEAST_OVERLAP) -> list[tuple]:
    """(document, item id, score, question overlap, answer overlap, overlap), the best passage of each item."""
    get, unknown = part.vocabulary.get, len(part.vocabulary)
    ids = [np.fromiter((get(w, unknown) for w in x), np.int64, len(x)) for x in docs]
    best: dict[tuple[int, int], tuple] = {}
    for layer in part.layers:
        where, term, doc, first = passages(ids, layer.segment)
        for p, j, score in zip(*(x.tolist() for x in layer.search(where, term)), strict=True):
            d, at = int(doc[p]), int(first[p]) * layer.segment
            window = ids[d][max(0, at - layer.segment) : at + 3 * layer.segment]
            q, a = part.question[j], part.answer[j]
            wrong = edits(q, window), edits(a, window)
            share = 1 - sum(wrong) / (len(q) + len(a))
            own = [1 - w / len(x) if len(x) else None for w, x in zip(wrong, (q, a), strict=True)]
            if share >= least and all(o is None or o >= LEAST_PART for o in own) and ((d, j) not in best or (share, score) > (best[d, j][-1], best[d, j][2])):
                best[d, j] = (d, part.ids[j], score, *own, share)
    return [best[k] for k in sorted(best)]


SCHEMA = "doc_id long, item_id long, score double, question_overlap double, answer_overlap double, overlap double"


def _parts(items: DataFrame, text: str, item_id: str) -> Iterator[Part]:
    """The index in parts. The driver holds the words of the items with their counts, and the text of one part."""
    rows = common.plain(items, item_id, text).toDF("i", "t").where("t IS NOT NULL").orderBy(F.col("i").asc_nulls_last(), "t")
    stats = Statistics.of(r["t"] for r in rows.select("t").toLocalIterator())
    held: list[tuple] = []
    size = 0
    for r in rows.toLocalIterator():
        if held and size + len(r["t"]) > PART_BYTES:
            yield build(held, stats)
            held, size = [], 0
        held.append((r["i"], r["t"]))
        size += len(r["t"])
    if held and stats.n:
        yield build(held, stats)


def find_leaks(docs: DataFrame, items: DataFrame, least: float = LEAST_OVERLAP, text: str = "text", doc_id: str = "doc_id", item_text: str = "text", item_id: str = "item_id") -> DataFrame:
    """One row per document and item that it holds."""
    spark = docs.sparkSession
    common.ship(spark)
    fields = pa.schema([("doc_id", pa.int64()), ("item_id", pa.int64()), *((k, pa.float64()) for k in ("score", "question_overlap", "answer_overlap", "overlap"))])
    out = spark.createDataFrame([], SCHEMA)
    for part in _parts(items, item_text, item_id):
        sent = spark.sparkContext.broadcast(part)

        def run(batch: pa.RecordBatch, sent=sent) -> pa.RecordBatch | None:  # noqa: ANN001
            found = leaks(sent.value, [words(t) for t in common.strings(batch.column(1))], least)
            if not found:
                return None
            d, *rest = zip(*found, strict=True)
            return pa.RecordBatch.from_arrays([batch.column(0).take(pa.array(d)).cast(pa.int64()), *(pa.array(x, f.type) for x, f in zip(rest, list(fields)[1:], strict=True))], schema=fields)

        one = common.map_texts(common.plain(docs, doc_id, text), run, SCHEMA, 256)
        out = one if out.isLocal() else out.unionByName(one)
    return out


def drop_leaks(docs: DataFrame, items: DataFrame, least: float = LEAST_OVERLAP, text: str = "text") -> DataFrame:
    """docs without the rows that hold an item; other columns pass as they are."""
    from pyspark.sql.functions import pandas_udf

    spark = docs.sparkSession
    common.ship(spark)
    keep = None
    for part in _parts(items, "text", "item_id"):
        sent = spark.sparkContext.broadcast(part)

        @pandas_udf("boolean")
        def clean(s, sent=sent):  # noqa: ANN001, ANN202
            import pandas as pd

            out = np.ones(len(s), bool)
            for at in range(0, len(s), 256):
                for d, *_ in leaks(sent.value, [words(t or "") for t in s.iloc[at : at + 256]], least):
                    out[at + d] = False
            return pd.Series(out)

        keep = clean(docs[text]) if keep is None else keep & clean(docs[text])
    return docs if keep is None else docs.where(keep)


def op8_decontaminate(spark: SparkSession, sf_dir: str) -> DataFrame:
    """find_leaks of all of benchmark in the whole of documents."""
    return find_leaks(common.table(spark, sf_dir, "documents"), common.table(spark, sf_dir, "benchmark"))
