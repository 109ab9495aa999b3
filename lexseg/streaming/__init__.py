"""Streams: windowed counts of events, word counts and segmentation of lines as they arrive; all functions take batches, too."""

from __future__ import annotations

from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import sentences, tokens, unspaced
from ..operators.decode import cheapest
from ..operators.lattice import fragments_of


def late(events: DataFrame, watermark: str | None) -> DataFrame:
    """Streams get a watermark, on timestamps of the session's zone; batches stay as they are."""
    return events.withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", watermark) if watermark and events.isStreaming else events


def windowed(events: DataFrame, size: str, slide: str | None = None, watermark: str | None = "2 hours") -> DataFrame:
    """(start, event_type, n) in tumbling or sliding windows."""
    over = F.window("ts", size, slide) if slide else F.window("ts", size)
    counted = late(events, watermark).groupBy(over.alias("w"), "event_type").agg(F.count("*").alias("n"))
    return counted.select(F.col("w.start").alias("start"), "event_type", "n")


def sessions(events: DataFrame, gap: str, watermark: str | None = "2 hours") -> DataFrame:
    """(user_id, start, n) of each user's sessions."""
    counted = late(events, watermark).groupBy(F.session_window("ts", gap).alias("w"), "user_id").agg(F.count("*").alias("n"))
    return counted.select("user_id", F.col("w.start").alias("start"), "n")


def followed(events: DataFrame, first: str, second: str, within: str, watermark: str | None = "2 hours") -> DataFrame:
    """(user_id, first_id, second_id): a user's events of one type and of another up to `within` later.

    In a stream, rows wait no longer than the watermark and `within`; pairs are given as soon as they meet."""
    a = late(events, watermark).where(F.col("event_type") == first).select("user_id", F.col("ts").alias("first_ts"), F.col("event_id").alias("first_id"))
    b = late(events, watermark).where(F.col("event_type") == second).select(F.col("user_id").alias("user"), F.col("ts").alias("second_ts"), F.col("event_id").alias("second_id"))
    return a.join(b, F.expr(f"user_id = user and second_ts >= first_ts and second_ts <= first_ts + interval {within}")).select("user_id", "first_id", "second_id")


def numbered(conversations: DataFrame) -> DataFrame:
    """Turns as documents: the id is conv_id * 1000 + turn."""
    return conversations.select((F.col("conv_id") * 1000 + F.col("turn")).alias("doc_id"), "text")


def word_counts(docs: DataFrame) -> DataFrame:
    """Running word counts; in a stream the state holds one row a word."""
    return tokens(sentences(docs)).groupBy("word").agg(F.count("*").alias("n"))


def segmented(docs: DataFrame, costs, unknown: int) -> DataFrame:
    """(doc_id, line_no, words): step 1 of each line by itself, without shuffle or state. costs: decode.sent_lexicon()."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        table, longest = costs.value
        for batch in batches:
            words = [[w for frag in fragments_of(line) for w in cheapest(frag, table, longest, unknown)] for line in batch.column(2).to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(words, pa.list_(pa.string()))], names=["doc_id", "line_no", "words"])

    return unspaced(sentences(docs)).mapInArrow(run, "doc_id long, line_no int, words array<string>")
