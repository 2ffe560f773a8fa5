"""Extraction and counts over a stream of documents."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.text import tokenize
from ..plans.extract import Index, extract_with_index


def extract_stream(docs: DataFrame, index: Index, tau: object, **options: object) -> DataFrame:
    """Mentions of a streaming docs(doc_id, text): stateless, the same kernel as in batch."""
    return extract_with_index(tokenize(docs), index, tau, **options)


def mention_counts(mentions: DataFrame, ts: str = "ts", watermark: str = "10 minutes", size: str = "1 hour", slide: str | None = None, gap: str | None = None) -> DataFrame:
    """Mentions per entity and window of event time: tumbling, sliding with `slide`, or sessions with `gap`. Rows later than the watermark are dropped in append mode."""
    timed = mentions.withWatermark(ts, watermark)
    w = F.session_window(ts, gap) if gap else F.window(ts, size, slide) if slide else F.window(ts, size)
    name = "session_window" if gap else "window"
    return timed.groupBy(w, "entity_id").agg(F.count("*").alias("n")).select(F.col(f"{name}.start").alias("start"), F.col(f"{name}.end").alias("end"), "entity_id", "n")


def run_once(stream: DataFrame, path: str, checkpoint: str) -> None:
    """Everything that is there now into Parquet under path."""
    stream.writeStream.format("parquet").option("path", path).option("checkpointLocation", checkpoint).trigger(availableNow=True).outputMode("append").start().awaitTermination()


def run_complete(stream: DataFrame, path: str, checkpoint: str) -> None:
    """All counts so far after each batch; the last batch's stay under path."""

    def keep(batch: DataFrame, _: int) -> None:
        batch.write.mode("overwrite").parquet(path)

    stream.writeStream.outputMode("complete").option("checkpointLocation", checkpoint).trigger(availableNow=True).foreachBatch(keep).start().awaitTermination()


def run_version(docs: DataFrame, index: Index, tau: object, version: int, path: str, checkpoint: str, **options: object) -> None:
    """Mentions of what has come since the last run under this checkpoint, by one version of the dictionary, which they carry along.

    Extraction has no state, so a new version of the dictionary takes over between two runs and no document is read twice.
    """
    run_once(extract_stream(docs, index, tau, **options).withColumn("version", F.lit(version)), path, checkpoint)
