"""Quality rules with a Kneser-Ney model over characters.

Spark counts all character 5-grams of all texts per language and, from those, the continuation counts
of the shorter ones; modified Kneser-Ney smoothing is a few joins by context and by shorter n-gram. The
log probabilities of the 5-grams are kept in sorted hash arrays; a document is rejected if its perplexity
leaves the band of its language.

Latin letters lose case and accents, and digits, signs and symbols fall into a class each; every other
character stands for itself, so each script has its own n-grams. The model has an entry for every
different 5-gram of the corpus, so it grows with it. Tasks are told PART entries at a time; a corpus with
more of them is read once for each part, and the sums of a document are carried along.

Counting sums inside each task, then once by (language, 5-gram). As the model is made of the texts that
it judges, every 5-gram of theirs is in it. Languages not in LANGUAGES share one model.

Null and empty texts have no words, fail the base rule and are not kept. Very long texts are read whole.
Repeated rows give repeated results; null ids stay null; an empty table gives
no rows; other columns, whatever their names, aren't looked at.
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import common

ORDER = 5
LANGUAGES = ("en", "de", "fr", "es")
#: How far a band reaches to each side of the median, in robust standard deviations of that side, and at least in nats.
WIDTH, LEAST_WIDTH = 3.5, 0.05
#: Entries of the model that every task holds at a time, 12 bytes each, and different n-grams that a task counts before it gives them out.
PART, HELD = 1 << 24, 1 << 20
BREAK, SPACE, DIGIT, POINT, SYMBOL, OTHER = 0, 27, 28, 29, 30, 31
_SYMBOLS = frozenset("#*$%&|<>")


@lru_cache(1)
def _folding() -> np.ndarray:
    """Class of each code point below 0x250; letters lose case and accents."""
    import unicodedata

    out = np.full(0x250, OTHER, np.uint8)
    for c in range(0x250):
        s = chr(c)
        base = unicodedata.normalize("NFD", s)[0].lower()
        if "a" <= base <= "z":
            out[c] = ord(base) - 96
        elif s.isspace():
            out[c] = SPACE
        elif s.isdigit():
            out[c] = DIGIT
        elif s in _SYMBOLS:
            out[c] = SYMBOL
        elif not s.isalpha():
            out[c] = POINT
    return out


def symbols(text: str) -> np.ndarray:
    """What each character counts as: its class below 0x250, itself beyond; ORDER - 1 breaks stand before the first."""
    points = np.frombuffer(text.encode("utf-32-le"), np.uint32)
    fold = _folding()
    own = np.where(points < len(fold), fold[np.minimum(points, len(fold) - 1)], points)
    return np.concatenate((np.zeros(ORDER - 1, np.uint32), own.astype(np.uint32)))


def grams(own: np.ndarray) -> np.ndarray:
    """A 64-bit hash of the n-gram that ends at each character after the breaks."""
    n = len(own) - ORDER + 1
    x = np.zeros(n, np.uint64)
    for k in range(ORDER):
        x = (x ^ own[k : k + n]) * np.uint64(0x9E3779B97F4A7C15)
        x ^= x >> np.uint64(29)
    return x * np.uint64(0xBF58476D1CE4E5B9)


def _language(lang: str | None) -> int:
    return LANGUAGES.index(lang) if lang in LANGUAGES else len(LANGUAGES)


class _Counts:
    """Counts of the n-grams of one language: hashes, numbers, and the symbols of each."""

    def __init__(self) -> None:
        self.hashes, self.n, self.own = np.zeros(0, np.uint64), np.zeros(0, np.int64), np.zeros((0, ORDER), np.uint32)

    def add(self, texts: list[str]) -> None:
        each = [symbols(t) for t in texts]
        flat = np.concatenate(each)
        begins = np.cumsum([len(x) for x in each]) - [len(x) for x in each]
        whole = np.ones(len(flat) - ORDER + 1, bool)
        for k in range(1, ORDER):  # no n-gram goes over from one text to the next
            whole[begins[1:] - k] = False
        hashes, at, n = np.unique(np.where(whole, grams(flat), np.uint64(0)), return_index=True, return_counts=True)
        if not whole.all():
            hashes, at, n = hashes[1:], at[1:], n[1:]
        own = flat[at[:, None] + np.arange(ORDER)]
        both = np.concatenate((self.hashes, hashes))
        self.hashes, first, back = np.unique(both, return_index=True, return_inverse=True)
        self.n = np.bincount(back, np.concatenate((self.n, n))).astype(np.int64)
        self.own = np.concatenate((self.own, own))[first]

    def rows(self, lang: int) -> Iterator[pa.RecordBatch]:
        for i in range(0, len(self.n), 65536):
            own = self.own[i : i + 65536]
            # Classes become the characters from the blank on that they don't hide: no text has them as themselves.
            text = np.ascontiguousarray(np.where(own < 0x250, own + 0x21, own)).view(f"<U{ORDER}").ravel()
            yield pa.RecordBatch.from_arrays([pa.array(np.full(len(own), lang, np.int32)), pa.array(text.tolist(), pa.string()), pa.array(self.hashes[i : i + 65536].view(np.int64)), pa.array(self.n[i : i + 65536])], names=["lang", "g", "h", "c"])


def count_ngrams(docs: DataFrame, text: str = "text", lang: str = "lang") -> DataFrame:
    """(lang int, g string, h long, c long): occurrences of each n-gram per language over all texts, and its hash."""
    common.ship(docs.sparkSession)

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sums: dict[int, _Counts] = {}
        for batch in common.pieces(batches):
            by: dict[int, list[str]] = {}
            for t, g in zip(common.strings(batch.column(0)), batch.column(1).to_pylist(), strict=True):
                if t:
                    by.setdefault(_language(g), []).append(t)
            for g, texts in by.items():
                own = sums.setdefault(g, _Counts())
                own.add(texts)
                if len(own.n) > HELD:
                    yield from sums.pop(g).rows(g)
        for g, own in sums.items():
            yield from own.rows(g)

    parts = common.plain(docs, text, lang).mapInArrow(count, "lang int, g string, h long, c long")
    return parts.groupBy("lang", "g", "h").agg(F.sum("c").alias("c"))


def discounts(times: dict[int, int]) -> tuple[float, float, float]:
    """The three discounts of the modified method, from how many n-grams occur one to four times."""
    n1, n2, n3, n4 = (float(times.get(k, 0)) for k in (1, 2, 3, 4))
    if not n1 or not n2:
        return 0.5, 0.75, 0.9
    y = n1 / (n1 + 2 * n2)
    return tuple(min(max(d, 0.05), k - 0.05) for k, d in ((1, 1 - 2 * y * n2 / n1), (2, 2 - 3 * y * n3 / n2), (3, 3 - 4 * y * n4 / n3 if n3 else 2.0)))


def probabilities(counted: DataFrame) -> DataFrame:
    """(lang, g, h, p) of every n-gram: the probability of its last character after the others, by interpolated modified Kneser-Ney."""
    spark = counted.sparkSession
    tables = {ORDER: counted}
    for k in range(ORDER - 1, 0, -1):  # a shorter n-gram counts the different characters before it
        tables[k] = common.cut(tables[k + 1].groupBy("lang", F.substring("g", 2, k).alias("g")).agg(F.count("*").alias("c")))
    few = None
    for k, t in tables.items():
        one = t.where("c <= 4").groupBy("lang", "c").agg(F.count("*").alias("times")).select(F.lit(k).alias("k"), "lang", "c", "times")
        few = one if few is None else few.unionByName(one)
    seen: dict[tuple[int, int], dict[int, int]] = {}
    for r in few.collect():  # four numbers a language and length
        seen.setdefault((r["k"], r["lang"]), {})[r["c"]] = r["times"]
    kinds = {r["lang"]: r["n"] for r in tables[1].groupBy("lang").agg(F.count("*").alias("n")).collect()}
    below = None
    for k in range(1, ORDER + 1):
        rows = [(g, *discounts(seen.get((k, g), {})), 1 / (n + 1)) for g, n in kinds.items()]
        own = tables[k].join(F.broadcast(spark.createDataFrame(rows, "lang int, d1 double, d2 double, d3 double, least double")), "lang")
        own = own.withColumn("d", F.when(F.col("c") == 1, F.col("d1")).when(F.col("c") == 2, F.col("d2")).otherwise(F.col("d3"))).withColumns({"before": F.substring("g", 1, k - 1), "after": F.substring("g", 2, k - 1)})
        total = own.groupBy("lang", "before").agg(F.sum("c").alias("total"), F.sum("d").alias("left"))
        own = own.join(total, ["lang", "before"])
        own = own.withColumn("rest", F.col("least")) if below is None else own.join(below, ["lang", "after"])
        own = own.withColumn("p", (F.col("c") - F.col("d") + F.col("left") * F.col("rest")) / F.col("total"))
        below = own.select("lang", F.col("g").alias("after"), F.col("p").alias("rest"))
    return own.select("lang", "g", "h", "p")


class Model:
    """Sorted hashes and log probabilities of a part of the n-grams of each language."""

    def __init__(self, lang: np.ndarray, hashes: np.ndarray, logs: np.ndarray) -> None:
        self.by: dict[int, tuple[np.ndarray, np.ndarray]] = {}
        for g in np.unique(lang):
            h, v = hashes[lang == g], logs[lang == g]
            order = np.argsort(h)
            self.by[int(g)] = h[order], v[order].astype(np.float32)

    def total(self, texts: list[str], lang: int) -> np.ndarray:
        """Sum of the log probabilities of the n-grams of each text that are in this part."""
        hashes, logs = self.by.get(lang, (np.zeros(0, np.uint64), None))
        if not len(hashes):
            return np.zeros(len(texts))
        each = [grams(symbols(t)) for t in texts]
        wanted, back = np.unique(np.concatenate(each), return_inverse=True)
        at = np.minimum(np.searchsorted(hashes, wanted), len(hashes) - 1)
        value = np.where(hashes[at] == wanted, logs[at], 0).astype(np.float64)[back]
        n = np.array([len(x) for x in each])
        return np.bincount(np.repeat(np.arange(len(texts)), n), value, len(texts))


def models(docs: DataFrame, text: str = "text", lang: str = "lang", part: int = PART) -> Iterator[Model]:
    """The model of the texts in parts of about `part` entries, by hash."""
    logs = common.cut(probabilities(common.cut(count_ngrams(docs, text, lang))).select("lang", "h", F.log("p").alias("v")))
    parts = max(1, -(-logs.count() // part))
    for k in range(parts):
        own = (logs if parts == 1 else logs.where(F.pmod("h", F.lit(parts)) == k)).toArrow()
        yield Model(own.column("lang").to_numpy(), own.column("h").to_numpy().view(np.uint64), own.column("v").to_numpy())


def base_rules(text: str) -> tuple[int, int, int, int, int]:
    """(n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words) of a text."""
    words = text.encode().split()
    n = len(words)
    chars = len(text) - sum(map(text.count, " \t\n\r\x0b\x0c"))
    symbols = sum(map(text.count, _SYMBOLS))
    seen: set[str] = set()
    dup = 0
    for line in text.split("\n"):
        if line in seen:
            dup += 1
        elif line.strip(" \t\r\x0b\x0c"):
            seen.add(line)
    repeat = 0
    windows = list(zip(words, words[1:], words[2:], strict=False))
    if len(set(windows)) < len(windows):
        once: set = set()
        more: set = set()
        for w in windows:
            (more if w in once else once).add(w)
        end = 0
        for i, w in enumerate(windows):
            if w in more:
                repeat += i + 3 - max(i, end)
                end = i + 3
    return n, chars, symbols, dup, repeat


RULES = ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words")
SCORED = "doc_id long, lang string, " + "".join(f"{k} long, " for k in RULES) + "log_perplexity double"


def _totals(rows: DataFrame, model: Model) -> DataFrame:
    """rows (doc_id, lang, text, total) with the sums of this part added."""
    sent = rows.sparkSession.sparkContext.broadcast(model)

    def run(batch: pa.RecordBatch) -> pa.RecordBatch:
        texts, langs = common.strings(batch.column(2)), np.array([_language(g) for g in batch.column(1).to_pylist()])
        total = batch.column(3).to_numpy(zero_copy_only=False).copy()
        for g in np.unique(langs):
            at = np.flatnonzero(langs == g)
            total[at] += sent.value.total([texts[i] for i in at], int(g))
        return pa.RecordBatch.from_arrays([*batch.columns[:3], pa.array(total)], names=["doc_id", "lang", "text", "total"])

    return common.map_texts(rows, run, "doc_id long, lang string, text string, total double")


def score(docs: DataFrame, parts: Iterator[Model], text: str = "text", lang: str = "lang", doc_id: str = "doc_id") -> DataFrame:
    """Base counts and log perplexity of each document; empty texts have none."""
    rows = common.plain(docs, doc_id, lang, text).toDF("doc_id", "lang", "text").select(F.col("doc_id").cast("long").alias("doc_id"), F.col("lang").cast("string").alias("lang"), F.col("text").cast("string").alias("text"), F.lit(0.0).alias("total"))
    last = None
    for model in parts:
        rows, last = (rows if last is None else common.cut(_totals(rows, last))), model
    if last is not None:
        rows = _totals(rows, last)

    def run(batch: pa.RecordBatch) -> pa.RecordBatch:
        texts = common.strings(batch.column(2))
        rules = list(zip(*map(base_rules, texts), strict=True))
        total = batch.column(3).to_numpy(zero_copy_only=False)
        each = pa.array([-v / len(t) if t else None for t, v in zip(texts, total.tolist(), strict=True)], pa.float64())
        return pa.RecordBatch.from_arrays([*batch.columns[:2], *(pa.array(r, pa.int64()) for r in rules), each], names=["doc_id", "lang", *RULES, "log_perplexity"])

    return common.map_texts(rows, run, SCORED)


def _group(lang: str = "lang"):  # noqa: ANN202
    return F.when(F.col(lang).isin(*LANGUAGES), F.col(lang)).otherwise(F.lit("other"))


def bands(scored: DataFrame, width: float = WIDTH, least: float = LEAST_WIDTH) -> dict[str, tuple[float, float]]:
    """Per language the lower and upper log perplexity: median minus and plus `width` robust deviations, each of its own side.

    Medians come from exact counts per thousandth of a nat, so a language sends
    a few thousand rows to the driver at any size and runs agree bit for bit.
    """
    bins = scored.where("log_perplexity IS NOT NULL").groupBy(_group().alias("g"), F.floor(F.col("log_perplexity") * 1000).cast("int").alias("bin")).count().collect()
    out = {}
    for g in sorted({r["g"] for r in bins}):
        x, n = (np.array(v, dtype=np.float64) for v in zip(*sorted((r["bin"], r["count"]) for r in bins if r["g"] == g), strict=True))
        mid = _median(x, n)
        low, high = (max(width * 1.4826 * _median(np.abs(x - mid)[side], n[side]) / 1000, least) for side in (x <= mid, x >= mid))
        out[g] = (mid / 1000 - low, mid / 1000 + high)
    return out


def _median(x: np.ndarray, n: np.ndarray) -> float:
    order = np.argsort(x, kind="stable")
    return float(x[order][np.searchsorted(n[order].cumsum(), n.sum() / 2)])


def judge(docs: DataFrame, text: str = "text", lang: str = "lang", doc_id: str = "doc_id", width: float = WIDTH, part: int = PART) -> DataFrame:
    """Base counts, base_failed, perplexity and kept for each document."""
    scored = common.cut(score(docs, models(docs, text, lang, part), text, lang, doc_id))
    limits = bands(scored, width)
    low = high = F.lit(None).cast("double")
    for g, (a, b) in limits.items():
        low, high = F.when(_group() == g, F.lit(a)).otherwise(low), F.when(_group() == g, F.lit(b)).otherwise(high)
    failed = (F.col("n_words") < 50) | (100 * F.col("n_repeat_words") > 50 * F.col("n_words"))
    inside = F.coalesce(F.col("log_perplexity").between(low, high), F.lit(False))
    return scored.select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", failed.alias("base_failed"), (~failed & inside).alias("kept"), F.exp("log_perplexity").alias("perplexity"))


def op3_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    """judge over the whole of documents."""
    return judge(common.table(spark, sf_dir, "documents"))
