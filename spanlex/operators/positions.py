"""Position lists as arrays: the baseline of extract_by_positions in one narrow pass, with the index in memory and nothing shuffled."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from ..functions.bounds import Bounds
from ..session import ship
from . import kernel
from .kernel import Batch, Kernel, MemoryIndex, _edges, _parts, _spread, _starts


class Positions:
    """Mentions from position lists for each document and form at one threshold."""

    def __init__(self, index: MemoryIndex, bounds: Bounds) -> None:
        self.own, self.index = Kernel(index, bounds), index
        n = np.diff(index.spans)
        form, place = _spread(n)
        first = np.zeros(len(form), bool)
        first[_edges(form, index.tokens)] = True
        # Distinct tokens of forms, and for each token the forms of which it is among the rarest.
        self.tokens, self.tokens_at = index.tokens[first].astype(np.int64), _starts(np.bincount(form[first], minlength=len(n)))
        rare = first & (place < self.own.prefix[n][form])
        order = np.argsort(index.tokens[rare], kind="stable")
        self.rare_of = form[rare][order]
        self.rare_at = np.searchsorted(index.tokens[rare][order], np.arange(len(index.hashes) + 2))

    def mentions(self, batch: Batch) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]]:
        """(place, length, origin, score), the documents of some pairs at a time."""
        known = len(self.index.hashes) + 1
        places = np.flatnonzero(batch.rank)
        key = batch.doc[places] * known + batch.rank[places]
        order = np.argsort(key, kind="stable")
        occ, places = key[order], places[order]
        held = np.unique(occ)
        doc, rank = np.divmod(held, known)
        run, step = _spread(np.diff(self.rare_at)[rank])
        forms = len(self.index.form_ids)
        doc, form = np.divmod(np.unique(doc[run] * forms + self.rare_of[self.rare_at[rank][run] + step]), max(1, forms))
        # Windows of an origin may come from several of its forms, which are in one part, as are all of a document.
        size = np.bincount(doc, np.diff(self.tokens_at)[form] * 8, len(batch.offsets) - 1).astype(np.int64) if len(doc) else np.zeros(0, np.int64)
        edge = np.searchsorted(doc, np.arange(len(size) + 1))
        for part in _parts(size):
            some = slice(edge[part.start], edge[part.stop])
            if some.start < some.stop:
                yield self._found(batch, doc[some], form[some], occ, places, known)

    def _found(self, batch: Batch, doc: np.ndarray, form: np.ndarray, occ: np.ndarray, places: np.ndarray, known: int) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
        ix, own = self.index, self.own
        run, step = _spread(np.diff(self.tokens_at)[form])
        want = doc[run] * known + self.tokens[self.tokens_at[form][run] + step]
        start = np.searchsorted(occ, want, "left")
        each, step = _spread(np.searchsorted(occ, want, "right") - start)
        pair, pos = run[each], places[start[each] + step]
        order = np.lexsort((pos, pair))
        pair, pos = pair[order], pos[order]
        # Runs of as many positions as a similar window needs, found by looking ahead.
        n = (ix.spans[form + 1] - ix.spans[form])[pair]
        ahead = np.arange(len(pos)) + own.need[n] - 1
        ok = ahead < len(pos)
        every, at = pair, pos
        pair, pos, n, ahead = pair[ok], pos[ok], n[ok], ahead[ok]
        end = at[ahead]
        ok = (every[ahead] == pair) & (end - pos < own.most[n])
        pair, pos, n, end = pair[ok], pos[ok], n[ok], end[ok]
        first = np.maximum(batch.offsets[doc[pair]], end - own.most[n] + 1)
        row, step = _spread(np.maximum(0, pos - first + 1))
        p = first[row] + step
        low = np.maximum(own.least[n[row]], end[row] - p + 1)
        high = np.minimum(own.most[n[row]], batch.end[p] - p) if len(p) else low
        each, step = _spread(np.maximum(0, high - low + 1))
        top, forms = own.high + 1, len(ix.form_ids)
        spans = np.unique((p[each] * top + low[each] + step) * forms + form[pair[row[each]]])
        out = []
        for at in range(0, len(spans), few := max(1, kernel.MOST_ROWS // (8 * max(1, own.high)))):
            window, f = np.divmod(spans[at : at + few], forms)
            p, l = np.divmod(window, top)
            m = ix.spans[f + 1] - ix.spans[f]
            o = own._overlap(batch, p, l, f, m)
            good = own._accepts(o, m, l)
            out.append((window[good], np.searchsorted(ix.forms_of, f[good], "right") - 1, own._score(o, m, l)[good]))
        none = np.zeros(0, np.int64)
        window, entity, score = (np.concatenate(x) for x in zip(*out, strict=True)) if out else (none, none, np.zeros(0))
        best = np.lexsort((-score, entity, window))
        best = best[_edges(window[best], entity[best])]
        return *np.divmod(window[best], top), ix.entities[entity[best]], score[best]


def sweep(docs: DataFrame, index: MemoryIndex, bounds: dict[str, Bounds]) -> DataFrame:
    """(tau, mentions, scores) of some documents each: one pass over (doc_id, tokens) for all thresholds. Jaccard of bags only."""
    ship(docs.sparkSession)
    sent = docs.sparkSession.sparkContext.broadcast(index)

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        every = {t: Positions(sent.value, b) for t, b in bounds.items()}
        count, total = dict.fromkeys(bounds, 0), dict.fromkeys(bounds, 0.0)
        for part in batches:
            for _, hashes, offsets in kernel.documents_of(part):
                batch = Batch(sent.value, hashes, offsets)
                for t, own in every.items():
                    for _, _, _, score in own.mentions(batch):
                        count[t] += len(score)
                        total[t] += float(score.sum())
        yield pa.RecordBatch.from_arrays([pa.array(list(count)), pa.array(list(count.values()), pa.int64()), pa.array(list(total.values()), pa.float64())], names=["tau", "mentions", "scores"])

    return kernel.spread_out(docs.select("doc_id", "tokens")).select("doc_id", kernel.hashed().alias("hashes")).mapInArrow(work, "tau string, mentions long, scores double")
