"""The list recogniser over a stream of documents: the batch functions in one map stage, then counts, copies, joins and first sightings.

A list is read when its query starts, or for every batch by `refreshed`. What a query remembers is bounded by a
watermark, but for `first_seen`, whose state is a row a company and ends after `keep` without a sighting.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StreamingQuery

from orgspan.match import scan
from orgspan.text import tokens

SCHEMA = "doc_id long, ts timestamp, text string"


def read(spark: SparkSession, folder: str, files_at_once: int = 100) -> DataFrame:
    """Documents (doc_id, ts, text) as their Parquet files arrive."""
    return spark.readStream.schema(SCHEMA).option("maxFilesPerTrigger", files_at_once).parquet(folder)


def mentions(documents: DataFrame, forms: DataFrame) -> DataFrame:
    """(doc_id, ts, sent_no, start, len, surface) of documents, streamed or not; forms is a batch table (form), read now."""
    parts = F.filter(F.split(F.coalesce("text", F.lit("")), tokens.SENTENCE_END, -1), lambda s: F.trim(s) != "")
    sents = documents.select(F.struct("doc_id", "ts").alias("doc_id"), F.posexplode(parts).alias("sent_no", "s")).select("doc_id", "sent_no", tokens.tokenize(F.col("s")).alias("tokens"))
    found = scan.walk_with_words(sents, forms)
    return found.select("doc_id.doc_id", "doc_id.ts", "sent_no", "start", "len", "surface")


def without_copies(documents: DataFrame, late: str = "2 hours") -> DataFrame:
    """The first of documents of equal text within the watermark."""
    return documents.withColumn("_digest", F.sha2(F.coalesce("text", F.lit("")), 256)).withWatermark("ts", late).dropDuplicatesWithinWatermark(["_digest"]).drop("_digest")


def counts(found: DataFrame, length: str = "1 hour", slide: str | None = None, late: str = "2 hours") -> DataFrame:
    """(start, surface, n) a window of time; rows later than the watermark are dropped."""
    window = F.window(F.col("ts"), length, slide) if slide else F.window(F.col("ts"), length)
    return found.withWatermark("ts", late).groupBy(window.alias("w"), "surface").agg(F.count("*").alias("n")).select(F.col("w.start").alias("start"), "surface", "n")


def near_events(found: DataFrame, events: DataFrame, span: str = "1 hour", late: str = "2 hours") -> DataFrame:
    """Mentions with the events (event_key, event_ts) of their surface up to `span` after them; both sides forget by watermark."""
    left, right = found.withWatermark("ts", late), events.withWatermark("event_ts", late)
    return left.join(right, F.expr(f"surface = event_key and event_ts >= ts and event_ts <= ts + interval {span}"))


def first_seen(found: DataFrame, keep_ms: int = 30 * 24 * 3_600_000, late: str = "2 hours") -> DataFrame:
    """(surface, ts): a company's first sighting, once, and again where it has not been seen for `keep_ms` of the stream's time."""

    def run(key: tuple, batches: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
        if state.hasTimedOut:
            state.remove()
            return
        ends = [(batch["ts"].min(), batch["ts"].max()) for batch in batches]
        known = state.exists
        state.update((True,))
        state.setTimeoutTimestamp(max(max(b for _, b in ends).value // 1_000_000, state.getCurrentWatermarkMs()) + keep_ms)
        if not known:
            yield pd.DataFrame({"surface": [key[0]], "ts": [min(a for a, _ in ends)]})

    return found.select("surface", "ts").withWatermark("ts", late).groupBy("surface").applyInPandasWithState(run, "surface string, ts timestamp", "seen boolean", "append", "EventTimeTimeout")


def refreshed(documents: DataFrame, forms: Callable[[SparkSession], DataFrame], sink: Callable[[DataFrame, int], None], checkpoint: str) -> StreamingQuery:
    """Mentions of every batch by the list as it then is, handed to `sink` with the batch's number; started over what has arrived."""

    def run(batch: DataFrame, number: int) -> None:
        sink(mentions(batch, forms(batch.sparkSession)), number)

    return documents.writeStream.foreachBatch(run).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
