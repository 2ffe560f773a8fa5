"""Secret scan by trigram index: a Boolean trigram query from each rule, postings
intersected per block of texts, candidates verified by the rule itself.

Rules without a mandatory trigram scan every text. Blocks are independent, so
the scan is one narrow pass: no shuffle, and a lost task is redone alone.

Null and empty texts have no spans. Repeated rows give repeated results. Rows
with a null id keep it. Very long texts are read whole, an empty table gives no
rows, and columns other than the two named ones, whatever their names, are not read.
"""

from __future__ import annotations

import hashlib
import re
from dataclasses import dataclass

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession

from . import common
from .trigrams import TrigramIndex, candidates, query_trigrams, trigram_query


@dataclass(frozen=True)
class Rule:
    """A match counts if its group (0: all of it) has at least that many characters."""

    kind: str
    pattern: str
    group: int = 0
    least: int = 1


def either_case(words: str) -> str:
    """The pattern with each ASCII letter in either case, and no other case folding."""
    return re.sub("[a-z]", lambda m: f"[{m[0].upper()}{m[0]}]", words)


BASE_RULES = (
    Rule("assign", f"({either_case('password|passwd|secret|token|api_?key')})" + r"""["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", 2, 12),
    Rule("access", "AKIA[A-Z0-9]+", 0, 18),
    Rule("hex", "[0-9a-f]+", 0, 16),
)
MORE_RULES = (
    Rule("private_key", "-----BEGIN [A-Z ]*PRIVATE KEY-----"),
    Rule("forge_token", "gh[pousr]_[A-Za-z0-9]+", 0, 36),
    Rule("chat_token", "xox[abprs]-[A-Za-z0-9-]+", 0, 15),
    Rule("cloud_key", "AIza[A-Za-z0-9_-]+", 0, 39),
    Rule("live_key", "[sr]k_live_[A-Za-z0-9]+", 0, 24),
    Rule("web_token", r"eyJ[A-Za-z0-9_-]+\.eyJ[A-Za-z0-9_-]+\.[A-Za-z0-9_-]+", 0, 40),
)
RULES = BASE_RULES + MORE_RULES
SCHEMA = "doc_id long, spans array<struct<kind:string,start:int,end:int>>"
_SPANS = pa.list_(pa.struct([("kind", pa.string()), ("start", pa.int32()), ("end", pa.int32())]))


def _verifier(rule: Rule) -> str:
    """The pattern; a bare run of one class, which is always as long as it can be, takes its least length into the pattern."""
    return f"{rule.pattern[:-1]}{{{rule.least},}}" if re.fullmatch(r"\[[^\]\\]+\]\+", rule.pattern) and not rule.group else rule.pattern


class Scanner:
    def __init__(self, rules: tuple[Rule, ...]) -> None:
        self.rules = [(k, r, re.compile(_verifier(r)), trigram_query(r.pattern)) for k, r in enumerate(rules)]
        self.index = TrigramIndex(sorted(set().union(*(query_trigrams(q) for *_, q in self.rules))))

    def scan(self, texts: list[str]) -> list[list[tuple[int, int, int]]]:
        """For each text its spans (start, number of the rule, end), in this order."""
        out: list[list[tuple[int, int, int]]] = [[] for _ in texts]
        postings = self.index.postings([x.encode() for x in texts])
        for k, rule, regex, query in self.rules:
            for i in candidates(query, postings, len(texts)):
                out[i] += [(m.start(), k, m.end()) for m in regex.finditer(texts[i]) if m.end(rule.group) - m.start(rule.group) >= rule.least]
        for spans in out:
            spans.sort()
        return out


_scanners: dict[tuple[Rule, ...], Scanner] = {}


def scanner(rules: tuple[Rule, ...]) -> Scanner:
    if rules not in _scanners:
        _scanners[rules] = Scanner(rules)
    return _scanners[rules]


def find_secrets(docs: DataFrame, text: str = "text", doc_id: str = "doc_id", rules: tuple[Rule, ...] = RULES) -> DataFrame:
    """(doc_id, spans): per row the spans of all rules by start, then by the rules' order; ends are exclusive code points."""

    def scan(batch: pa.RecordBatch) -> pa.RecordBatch:
        found = scanner(rules).scan(common.strings(batch.column(1)))
        spans = [[{"kind": rules[k].kind, "start": a, "end": b} for a, k, b in x] for x in found]
        return pa.RecordBatch.from_arrays([batch.column(0).cast(pa.int64()), pa.array(spans, _SPANS)], names=["doc_id", "spans"])

    return common.map_texts(common.plain(docs, doc_id, text), scan, SCHEMA)


def op1_secrets(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Digest of find_secrets over the whole of documents."""
    base = [r.kind for r in BASE_RULES]
    schema = "doc_id long, n_assign long, n_access long, n_hex long, base_sha256 string, spans string"

    def digest(batch: pa.RecordBatch) -> pa.RecordBatch:
        rows = []
        for doc, spans in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
            said = [(s["kind"], f"{s['kind']}:{s['start']}:{s['end']}") for s in spans]
            own = ",".join(x for k, x in said if k in base)
            rows.append({"doc_id": doc} | {f"n_{b}": sum(k == b for k, _ in said) for b in base} | {"base_sha256": hashlib.sha256(own.encode()).hexdigest(), "spans": ",".join(x for _, x in said)})
        return pa.RecordBatch.from_pylist(rows, pa.schema([("doc_id", pa.int64()), *((f"n_{b}", pa.int64()) for b in base), ("base_sha256", pa.string()), ("spans", pa.string())]))

    return common.map_texts(find_secrets(common.table(spark, sf_dir, "documents")), digest, schema)


def op1_sql() -> str:
    """The same in DuckDB: starts follow from the lengths of matches and of what lies between them."""
    columns, spans = [], []
    for k, r in enumerate(RULES):
        p = r.pattern.replace("'", "''")
        columns.append(f"regexp_extract_all(t, '{p}') AS m{k}, regexp_extract_all(t, '{p}', {r.group}) AS g{k}, string_split_regex(t, '{p}') AS p{k}")
        at = f"coalesce(list_sum([length(x) for x in p{k}[1:i]]), 0) + coalesce(list_sum([length(x) for x in m{k}[1:i-1]]), 0)"
        spans.append(f"[{{'s': CAST({at} AS BIGINT), 'k': {k}, 'n': '{r.kind}', 'e': CAST({at} AS BIGINT) + length(m{k}[i])}} for i in range(1, len(m{k}) + 1) if length(g{k}[i]) >= {r.least}]")
    said = "[x.n || ':' || x.s || ':' || x.e for x in {}]"
    n = len(BASE_RULES)
    counts = ", ".join(f"len([x for x in a if x.k = {k}]) AS n_{r.kind}" for k, r in enumerate(BASE_RULES))
    both = " || ".join(spans)
    return f"""
WITH d AS (SELECT doc_id, coalesce(text, '') AS t FROM documents),
m AS (SELECT doc_id, {", ".join(columns)} FROM d),
s AS (SELECT doc_id, list_sort({both}) AS a FROM m)
SELECT doc_id, {counts}, sha256(array_to_string({said.format(f"[y for y in a if y.k < {n}]")}, ',')) AS base_sha256,
       array_to_string({said.format("a")}, ',') AS spans
FROM s"""
