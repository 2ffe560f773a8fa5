"""Operators with state over streams of documents and mentions."""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import DataFrame
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

SPAN = "entity_id long, first_ts timestamp, last_ts timestamp, n long"


def drop_redelivered(docs: DataFrame, doc_id: str = "doc_id", ts: str = "ts", watermark: str = "10 minutes") -> DataFrame:
    """Each document once, though its source may deliver it again within the watermark."""
    return docs.withWatermark(ts, watermark).dropDuplicatesWithinWatermark([doc_id])


def first_and_last(mentions: DataFrame, ts: str = "ts", watermark: str = "10 minutes", idle_ms: int = 86_400_000) -> DataFrame:
    """Per entity its first and last time and number of mentions, put out anew whenever they change (update mode).

    State is three numbers an entity, whatever the stream holds. Mentions later than the watermark are dropped. An entity that
    the watermark has passed by `idle_ms` leaves the state; if it comes back, it counts from there. Null times only count.
    """

    def step(key: tuple, parts: Iterator, state: GroupState) -> Iterator:
        import pandas as pd

        if state.hasTimedOut:
            state.remove()
            return
        first, last, n = state.get if state.exists else (None, None, 0)
        for part in parts:
            times = part[ts].dropna()
            n += len(part)
            if len(times):
                a, b = int(times.min().value // 1000), int(times.max().value // 1000)
                first, last = a if first is None else min(first, a), b if last is None else max(last, b)
        state.update((first, last, n))
        state.setTimeoutTimestamp(max((last or 0) // 1000, state.getCurrentWatermarkMs()) + idle_ms)
        at = lambda us: pd.NaT if us is None else pd.Timestamp(us, unit="us")
        yield pd.DataFrame({"entity_id": [key[0]], "first_ts": [at(first)], "last_ts": [at(last)], "n": [n]})

    return mentions.withWatermark(ts, watermark).groupBy("entity_id").applyInPandasWithState(step, SPAN, "first long, last long, n long", "update", GroupStateTimeout.EventTimeTimeout)


def run_updates(stream: DataFrame, path: str, checkpoint: str) -> None:
    """All that is there now; each batch of updates into a folder of its own, so that a repeated batch replaces itself."""

    def keep(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(f"{path}/batch={number}")

    stream.writeStream.outputMode("update").option("checkpointLocation", checkpoint).trigger(availableNow=True).foreachBatch(keep).start().awaitTermination()
