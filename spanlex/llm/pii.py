"""Personal data by candidate boosting.

High-recall generators propose spans, which may overlap; boosted trees score each
from its format and its context; a calibrated threshold per kind selects. Of
selected spans that overlap the likelier stays, then the longer. The spans of the
four base kinds that pass their checks always stay; the trees add those of the
wider kinds, among them card numbers with a wrong digit.

The trees learn from two bounded sets: TRAIN_ROWS invented candidates per wider
kind, right and wrong ones, whose contexts sometimes mislead and whose every
other proposal is a wrong one; and up to MINED distinct proposals of the corpus
itself, those of the least hashes, which count as wrong: in running text most
numbers are nobody's. Thresholds keep PRECISION on rows that no tree was fitted
on, and `Model.report` has precision and recall there.

Two narrow passes over the texts, no shuffle of them. Null and empty texts have no
spans; very long ones are read whole; repeated rows give repeated results; a null
id stays null; an empty table gives no rows; other columns pass as they are or
aren't looked at, whatever their names.
"""

from __future__ import annotations

import hashlib
import ipaddress
import random
import re
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import common
from .boosting import Boosted, Isotonic

BASE_KINDS = ("email", "ip", "card", "phone")
MORE_KINDS = ("masked_email", "local_phone", "iban", "ssn", "ipv6", "card_typo")
KINDS = BASE_KINDS + MORE_KINDS
#: Invented candidates per kind, and proposals of the corpus that count as wrong; half of them are for calibration.
TRAIN_ROWS, MINED = 1200, 1200
#: Share of selected spans that must be right on the calibration half.
PRECISION = 0.95

# The four base patterns. Runs that are as long as they can be are
# possessive, so no text makes them scan a run twice.
_DOMAIN = re.compile(r"[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]++)++")
_LOCAL = frozenset("ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789._%+-")
_IP = re.compile(r"(?<![0-9])[0-9]++\.[0-9]++\.[0-9]++\.[0-9]++")
_CARD = re.compile(r"[0-9](?:[\x20-]?[0-9])++")
_PHONE = re.compile(r"\+[0-9][\x20().0-9-]+[0-9]")
# Generators of the wider kinds: what could be one, however long; lengths are limited only where the format has a length.
_MASKED = re.compile(r"(?<![A-Za-z0-9._%+-])[A-Za-z0-9._%+-]++(?: ?[(\[{] ?(?i:at) ?[)\]}] ?| (?i:at) )[A-Za-z0-9-]++(?: ?[(\[{] ?(?i:dot) ?[)\]}] ?[A-Za-z0-9-]++| (?i:dot) [A-Za-z0-9-]++|\.[A-Za-z0-9-]++)++")
_LOCAL_PHONE = re.compile(r"(?<![0-9A-Za-z+.,-])\(?[0-9]++\)?(?:[ ./-]{1,2}+\(?[0-9]++\)?)*+(?![0-9A-Za-z])")
_IBAN = re.compile(r"(?<![A-Za-z0-9])[A-Z]{2}[0-9]{2}(?: ?[A-Z0-9]{4}){2,7}(?: ?[A-Z0-9]{1,3})?(?![A-Za-z0-9])")
_SSN = re.compile(r"(?<![0-9-])[0-9]{3}[- ][0-9]{2}[- ][0-9]{4}(?![0-9-])")
_IPV6 = re.compile(r"(?<![0-9A-Za-z:])(?:[0-9A-Fa-f]{0,4}:){2,8}[0-9A-Fa-f]{0,4}(?![0-9A-Za-z:])")
_DIGIT = re.compile("[0-9]")
_SEVEN = re.compile(r"[0-9](?:[ ./()-]{0,3}[0-9]){6}")
_AT = re.compile(r"(?i)[(\[{] ?at ?[)\]}]| at \S+ ?[(\[{ ]dot")

Span = tuple[int, int, int]  # number of the kind, start, end


def luhn(digits: str) -> bool:
    total = 0
    for k, c in enumerate(reversed(digits)):
        v = ord(c) - 48
        total += v if k % 2 == 0 else (2 * v - 9 if v > 4 else 2 * v)
    return total % 10 == 0


def _digits(text: str) -> str:
    return "".join(c for c in text if "0" <= c <= "9")


def base_spans(text: str) -> list[Span]:
    """Spans of the four base kinds by kind, then start: leftmost, not overlapping within a kind, failing ones dropped."""
    out: list[Span] = []
    at, end = text.find("@"), 0
    while at >= 0:
        start = at
        while start > end and text[start - 1] in _LOCAL:
            start -= 1
        if start < at and (m := _DOMAIN.match(text, at + 1)):
            end = m.end()
            out.append((0, start, end))
        at = text.find("@", max(at + 1, end))
    if not _DIGIT.search(text):
        return out
    if "." in text:
        out += [(1, *m.span()) for m in _IP.finditer(text) if all(len(p.lstrip("0")) <= 3 and int(p.lstrip("0") or "0") <= 255 for p in m[0].split("."))]
    out += [(2, *m.span()) for m in _CARD.finditer(text) if 13 <= len(d := _digits(m[0])) <= 19 and luhn(d)]
    if "+" in text:
        out += [(3, *m.span()) for m in _PHONE.finditer(text) if 9 <= len(_digits(m[0])) <= 15]
    return out


def proposals(text: str) -> list[Span]:
    """Every span that a generator of the wider kinds proposes; spans may overlap."""
    out: list[Span] = []
    if _AT.search(text):
        out += [(4, *m.span()) for m in _MASKED.finditer(text)]
    if _DIGIT.search(text) and _SEVEN.search(text):
        out += [(5, *m.span()) for m in _LOCAL_PHONE.finditer(text) if 7 <= len(_digits(m[0])) <= 15]
        out += [(6, *m.span()) for m in _IBAN.finditer(text)]
        out += [(7, *m.span()) for m in _SSN.finditer(text)]
        out += [(9, *m.span()) for m in _CARD.finditer(text) if 13 <= len(d := _digits(m[0])) <= 19 and not luhn(d)]
    if ":" in text:
        out += [(8, *m.span()) for m in _IPV6.finditer(text) if m.end() - m.start() > 2]
    return out


# Words that tell a kind in its context, and words that speak against any.
HINTS = {
    "email": ("mail", "contact", "write", "kontakt", "correo", "courriel"),
    "phone": ("phone", "tel", "call", "mobile", "fax", "telefon", "telefono", "appel"),
    "card": ("card", "visa", "credit", "karte", "carte", "tarjeta", "pay"),
    "iban": ("iban", "account", "bank", "konto", "compte", "cuenta"),
    "ssn": ("ssn", "social", "security", "number", "taxpayer"),
    "ip": ("ip", "host", "server", "address", "login", "from"),
    "none": ("version", "isbn", "order", "invoice", "part", "page", "figure", "date", "score", "ratio", "ref", "item", "build", "chapter", "time"),
}
_HINT_RE = [re.compile(r"\b(?:" + "|".join(v) + r")", re.IGNORECASE | re.ASCII) for v in HINTS.values()]
CONTEXT = 32


def _is_ipv6(s: str) -> bool:
    try:
        return bool(ipaddress.IPv6Address(s))
    except ValueError:
        return False


def features(text: str, span: Span) -> list[float]:
    kind, a, b = span
    s, before, after = text[a:b], text[max(0, a - CONTEXT) : a], text[b : b + CONTEXT]
    d = _digits(s)
    letters = sum(c.isalpha() for c in s)
    groups = [len(x) for x in re.findall("[0-9]+", s)]
    packed = re.sub("[^A-Z0-9]", "", s)
    iban = len(packed) >= 15 and packed[:2].isalpha() and int("".join(str(int(c, 36)) for c in packed[4:] + packed[:4])) % 97 == 1
    year = any(len(g) == 4 and g[:2] in ("19", "20") for g in re.findall("[0-9]+", s))
    return [
        *(float(kind == k) for k in range(len(KINDS))),
        float(len(s)), float(len(d)), float(letters), len(d) / len(s), float(len(groups)), float(max(groups, default=0)), float(min(groups, default=0)),
        float(13 <= len(d) <= 19 and luhn(d)), float(iban), float(year), *(float(s.count(c)) for c in ":-. /"), float("::" in s), float(kind == 8 and _is_ipv6(s)), float(s[0] in "(0"), float(s[0] in "3456"), float(d[:3] in ("000", "666") or d[:1] == "9"),
        *(float(bool(r.search(before))) for r in _HINT_RE), *(float(bool(r.search(after))) for r in _HINT_RE),
        float(before[-1:].isalnum()), float(after[:1].isalnum()), float(before[-1:] in "#$=/"), float(after[:1] in "%/="),
    ]


def _iban(rng: random.Random, right: bool) -> str:
    body, land = "".join(rng.choice("0123456789") for _ in range(18)), rng.choice(("DE", "FR", "ES", "GB", "NL"))
    check = 98 - int("".join(str(int(c, 36)) for c in body + land + "00")) % 97
    s = f"{land}{(check if right else (check + rng.randint(1, 90)) % 97 + 2):02d}{body}"
    return " ".join(s[i : i + 4] for i in range(0, len(s), 4)) if rng.random() < 0.5 else s


def _typo(rng: random.Random, s: str) -> str:
    k = rng.choice([i for i, c in enumerate(s) if c.isdigit()])
    return s[:k] + rng.choice([c for c in "0123456789" if c != s[k]]) + s[k + 1 :]


def _card(rng: random.Random) -> str:
    body = rng.choice("3456") + "".join(rng.choice("0123456789") for _ in range(14))
    s = next(body + c for c in "0123456789" if luhn(body + c))
    return " ".join(s[i : i + 4] for i in range(0, 16, 4)) if rng.random() < 0.5 else s


def _invented(rng: random.Random, kind: int, right: bool) -> str:
    n = lambda k: "".join(rng.choice("0123456789") for _ in range(k))
    w = lambda: "".join(rng.choice("abcdefghijklmnoprstuvw") for _ in range(rng.randint(3, 9)))
    h = lambda k: "".join(rng.choice("0123456789abcdef") for _ in range(k))
    if kind == 4:
        l, r = rng.choice((("(", ")"), ("[", "]"), ("{", "}")))
        at, dot = rng.choice(((f" {l}at{r} ", f" {l}dot{r} "), (f"{l}at{r}", f"{l}dot{r}"), (f" {l}AT{r} ", "."), (" at ", " dot ")))
        return f"{w()}{rng.choice(('.', '_', '', '-'))}{w()}{at}{w()}{dot}{rng.choice(('com', 'org', 'de', 'fr', 'es'))}" if right else rng.choice((f"{w()} {l}at{r} {n(2)}.{n(2)}", f"{w()} at {w()}.{w()}", f"{w()} at {n(2)}.{n(2)} dot {w()}"))
    if kind == 5:
        good = (f"{n(3)}-{n(3)}-{n(4)}", f"({n(3)}) {n(3)}-{n(4)}", f"0{n(3)} {n(3)} {n(4)}", f"0{n(2)}/{n(4)} {n(3)}", f"0{n(2)} {n(7)}", f"0{n(9)}", f"0{n(1)} {n(2)} {n(2)} {n(2)} {n(2)}")
        bad = (f"20{n(2)}-{n(2)}-{n(2)}", f"19{n(2)}.{n(2)}.{n(2)}", f"{n(3)}.{n(3)}.{n(3)}", f"{n(4)} {n(4)} {n(2)}", f"{n(5)} {n(3)} {n(3)}", n(rng.randint(7, 12)), f"{n(2)}/{n(2)}/20{n(2)}", f"{n(3)}-{n(3)}-{n(4)}")
        return rng.choice(good if right else bad)
    if kind == 6:
        return _iban(rng, right)
    if kind == 7:
        return f"{rng.randint(1, 665):03d}-{n(2)}-{n(4)}" if right else rng.choice((f"{rng.choice(('000', '666', '9' + n(2)))}-{n(2)}-{n(4)}", f"{n(3)} {n(2)} {n(4)}", f"{n(3)}-{n(2)}-{n(4)}"))
    if kind == 8:
        good = (":".join(h(4) for _ in range(8)), f"fe80::{h(rng.randint(1, 4))}", f"2001:db8::{h(4)}:{h(rng.randint(1, 4))}", f"2{h(3)}:{h(4)}:{h(2)}::{h(1)}")
        return rng.choice(good) if right else rng.choice((":".join(n(2) for _ in range(rng.randint(3, 4))), ":".join(h(2) for _ in range(6)), f"{n(1)}:{n(2)}:{n(2)}", f"{h(2)}::"))
    return _typo(rng, _card(rng)) if right else next(s for s in iter(lambda: n(rng.choice((13, 15, 16, 16, 18))), None) if not luhn(s))


#: The hints that go with a wider kind.
_OWN = {4: "email", 5: "phone", 6: "iban", 7: "ssn", 8: "ip", 9: "card"}


def _sentence(rng: random.Random, kind: int, right: bool) -> tuple[str, str]:
    """An invented text and the span in it; the hint before the span fits its label in three of four and misleads in one of twelve."""
    told = rng.random()
    side = right if told < 0.75 else not right if told < 0.83 else None
    word = rng.choice(HINTS[_OWN[kind]] if side else HINTS["none"] if side is False else ("thing", "was", "ist", "pour", "todo"))
    s = _invented(rng, kind, right)
    return f"{rng.choice(('the', 'und', 'le', 'con', 'and'))} {word}{rng.choice((': ', ' ', ' is ', ' '))}{s}{rng.choice(('.', ' and', ',', ' ', chr(10)))} of it", s


@dataclass
class Model:
    """The trees, per wider kind the calibration with the least probability that selects, and how they did on the calibration half."""

    trees: Boosted
    kept: dict[int, tuple[Isotonic, float]]
    report: dict[str, dict[str, float]] = field(default_factory=dict)

    def probabilities(self, text: str, spans: list[Span]) -> list[float]:
        raw = self.trees.raw(np.array([features(text, p) for p in spans]))
        return [float(self.kept[p[0]][0](np.array([r]))[0]) for p, r in zip(spans, raw, strict=True)]


def fit(mined: list[tuple[str, int, int, int]] = ()) -> Model:
    """From invented sentences and from proposals (text, kind, start, end) of the corpus, which count as wrong."""
    rng, x, y, kinds = random.Random(11), [], [], []
    for kind in _OWN:
        for k in range(TRAIN_ROWS):
            right = k % 2 == 0
            text, s = _sentence(rng, kind, right)
            for p in proposals(text):
                x.append(features(text, p)), kinds.append(p[0])
                y.append(float(right and p[0] == kind and text[p[1] : p[2]] == s))
    for text, *p in sorted(mined):
        x.append(features(text, tuple(p))), kinds.append(p[0]), y.append(0.0)
    X, Y, K = np.array(x), np.array(y), np.array(kinds)
    half = np.random.default_rng(7).random(len(Y)) < 0.5
    trees = Boosted(trees=60).fit(X[half], Y[half])
    raw, kept, report = trees.raw(X), {}, {}
    for kind in _OWN:
        at = ~half & (K == kind)
        iso = Isotonic().fit(raw[at], Y[at])
        p = iso(raw[at])
        good = [t for t in np.unique(p[p > 0]) if Y[at][p >= t].mean() >= PRECISION]
        least = float(min(good)) if good else 2.0
        kept[kind] = (iso, least)
        chosen = p >= least
        report[KINDS[kind]] = {"threshold": least, "precision": float(Y[at][chosen].mean()) if chosen.any() else 0.0, "recall": float(chosen[Y[at] > 0].mean())}
    return Model(trees, kept, report)


def mine(docs: DataFrame, text: str = "text", rows: int = MINED) -> list[tuple[str, int, int, int]]:
    """Distinct proposals of the corpus, with the text around them, that overlap no base span: those of the `rows` least hashes."""

    def run(batch: pa.RecordBatch) -> pa.RecordBatch | None:
        found = set()
        for t in common.strings(batch.column(0)):
            if more := proposals(t):
                base = base_spans(t)
                for kind, a, b in more:
                    if all(b <= x or y <= a for _, x, y in base):
                        start = max(0, a - 2 * CONTEXT)
                        found.add((t[start : b + 2 * CONTEXT], kind, a - start, b - start))
        return pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*sorted(found), strict=True), (pa.string(), pa.int32(), pa.int32(), pa.int32()), strict=True)], names=["t", "kind", "a", "b"]) if found else None

    every = common.map_texts(common.plain(docs, text), run, "t string, kind int, a int, b int", 256).distinct()
    return [tuple(r) for r in every.orderBy(F.xxhash64("t", "kind", "a"), "t", "kind", "a").limit(rows).collect()]


def train(docs: DataFrame, text: str = "text") -> Model:
    return fit(mine(docs, text))


def find_spans(text: str, model: Model) -> list[Span]:
    """Base spans by kind and start, then the selected spans of the wider kinds, likewise; of overlapping ones the likelier, then the longer, stays."""
    base = base_spans(text)
    taken = sorted((a, b) for _, a, b in base)
    more = [p for p in proposals(text) if all(p[2] <= a or b <= p[1] for a, b in taken)]
    if not more:
        return base
    chosen = sorted((-q, p[1] - p[2], p) for p, q in zip(more, model.probabilities(text, more), strict=True) if q >= model.kept[p[0]][1])
    out: list[Span] = []
    for *_, p in chosen:
        if all(p[2] <= a or b <= p[1] for _, a, b in out):
            out.append(p)
    return base + sorted(out)


def redact(text: str, spans: list[Span]) -> str:
    """The text with each span, or run of overlapping ones, replaced by the kind of its first."""
    out, at = [], 0
    for kind, a, b in sorted(spans, key=lambda s: (s[1], s[0])):
        if a >= at:
            out += [text[at:a], f"[{KINDS[kind].upper()}]"]
        at = max(at, b)
    return "".join(out) + text[at:]


_SPANS = pa.list_(pa.struct([("kind", pa.string()), ("start", pa.int32()), ("end", pa.int32())]))


def find_personal_data(docs: DataFrame, text: str = "text", doc_id: str = "doc_id", model: Model | None = None) -> DataFrame:
    """(doc_id, spans, redacted) per row; without a model one is trained on docs."""
    sent = docs.sparkSession.sparkContext.broadcast(model or train(docs, text))

    def scan(batch: pa.RecordBatch) -> pa.RecordBatch:
        texts = common.strings(batch.column(1))
        found = [find_spans(t, sent.value) for t in texts]
        spans = [[{"kind": KINDS[k], "start": a, "end": b} for k, a, b in x] for x in found]
        clean = [redact(t, x) if x else t for t, x in zip(texts, found, strict=True)]
        return pa.RecordBatch.from_arrays([batch.column(0).cast(pa.int64()), pa.array(spans, _SPANS), pa.array(clean, pa.string())], names=["doc_id", "spans", "redacted"])

    return common.map_texts(common.plain(docs, doc_id, text), scan, "doc_id long, spans array<struct<kind:string,start:int,end:int>>, redacted string", 256)


def redact_documents(docs: DataFrame, text: str = "text", model: Model | None = None) -> DataFrame:
    """docs with `text` redacted; null stays null, other columns pass as they are. Without a model one is trained on docs."""
    common.ship(docs.sparkSession)
    sent = docs.sparkSession.sparkContext.broadcast(model or train(docs, text))
    from pyspark.sql.functions import pandas_udf

    @pandas_udf("string")
    def clean(s):  # noqa: ANN001, ANN202
        import pandas as pd

        return pd.Series([t if t is None else redact(t, x) if (x := find_spans(t, sent.value)) else t for t in s], dtype=object)

    clean_col = clean(docs[text])
    return docs.withColumn(text, clean_col)


def op2_pii(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Digest of find_personal_data over the whole of documents."""
    fields = [("doc_id", pa.int64()), *((f"n_{k}", pa.int64()) for k in BASE_KINDS), ("base_sha256", pa.string()), ("spans", pa.string())]

    def digest(batch: pa.RecordBatch) -> pa.RecordBatch:
        rows = []
        for doc, spans in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
            said = [(s["kind"], f"{s['kind']}:{s['start']}:{s['end']}") for s in spans]
            own = ",".join(x for k, x in said if k in BASE_KINDS)
            rows.append({"doc_id": doc} | {f"n_{b}": sum(k == b for k, _ in said) for b in BASE_KINDS} | {"base_sha256": hashlib.sha256(own.encode()).hexdigest(), "spans": ",".join(x for _, x in said)})
        return pa.RecordBatch.from_pylist(rows, pa.schema(fields))

    found = find_personal_data(common.table(spark, sf_dir, "documents")).select("doc_id", "spans")
    return common.map_texts(found, digest, "doc_id long, n_email long, n_ip long, n_card long, n_phone long, base_sha256 string, spans string")
