"""Streaming twins: a run tracker with constant state a key, windows, and an index that grows by segments."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from strandex.operators.blocks import encode_index
from strandex.operators.lists import build_postings, tokenize

RUN_SCHEMA = "key string, start long, stop long, open boolean"


def _track(key: tuple, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
    """Closed runs as they end; the open one as it stands, marked open."""
    start, last = state.get if state.exists else (None, None)
    done = []
    ids = sorted(set(pd.concat([b["id"] for b in batches]).tolist()))
    for i in ids:
        if start is None:
            start = last = i
        elif i == last + 1:
            last = i
        elif i > last + 1:
            done.append((key[0], start, last, False))
            start = last = i
    state.update((start, last))
    done.append((key[0], start, last, True))
    yield pd.DataFrame(done, columns=["key", "start", "stop", "open"])


def track_runs(stream: DataFrame, key: str, ident: str) -> DataFrame:
    """Runs of consecutive ids per key of a stream in which ids rise: the streaming form of find_runs. State is two numbers."""
    rows = stream.select(F.col(key).cast("string").alias("key"), F.col(ident).cast("long").alias("id"))
    return rows.groupBy("key").applyInPandasWithState(_track, RUN_SCHEMA, "start long, last long", "append", GroupStateTimeout.NoTimeout)


def windowed(stream: DataFrame, ts: str, size: str, slide: str | None = None, late: str | None = "1 hour") -> DataFrame:
    """(start, event_type, n, v): counts and sums in tumbling or sliding windows; rows later than the watermark are dropped. late None:
    the stream has its watermark already."""
    w = F.window(ts, size, slide) if slide else F.window(ts, size)
    stream = stream.withWatermark(ts, late) if late else stream
    out = stream.groupBy(w.alias("w"), "event_type").agg(F.count(F.lit(1)).alias("n"), F.sum("event_id").alias("v"))
    return out.select(F.col("w.start").cast("timestamp_ntz").alias("start"), "event_type", "n", "v")


def sessions(stream: DataFrame, ts: str, gap: str, late: str = "1 hour") -> DataFrame:
    """(user_id, start, n): sessions that end after a gap without events."""
    out = stream.withWatermark(ts, late).groupBy(F.session_window(ts, gap).alias("w"), "user_id").agg(F.count(F.lit(1)).alias("n"))
    return out.select("user_id", F.col("w.start").cast("timestamp_ntz").alias("start"), "n")


def windowed_once(stream: DataFrame, ts: str, ident: str, size: str, late: str = "1 hour") -> DataFrame:
    """As windowed(), with events that are delivered again inside the watermark counted once."""
    return windowed(stream.withWatermark(ts, late).dropDuplicatesWithinWatermark([ident]), ts, size, late=None)


def trending_terms(stream: DataFrame, ts: str, text: str, size: str = "1 hour") -> DataFrame:
    """(start, term, n): how often terms are asked for in a window, for a cache that follows the log."""
    terms = stream.select(ts, F.explode(F.regexp_extract_all(F.lower(text), F.lit("[a-zß-ÿ]+"), F.lit(0))).alias("term"))
    out = terms.withWatermark(ts, "1 hour").groupBy(F.window(ts, size).alias("w"), "term").agg(F.count(F.lit(1)).alias("n"))
    return out.select(F.col("w.start").cast("timestamp_ntz").alias("start"), "term", "n")


def segment_writer(path: str, vocab: DataFrame, codec: str = "hybrid_word"):
    """A foreachBatch function that appends each micro-batch of documents (doc_id from 1, text) as an index segment.

    Segments never renumber older ones. A replayed batch overwrites its own segment, so the index gets every batch once.
    """

    def write(batch: DataFrame, number: int) -> None:
        postings = build_postings(tokenize(batch, "doc_id", "text")).join(vocab.select("term", "term_id"), "term").select("term_id", "doc_id", "tf")
        encode_index(postings, codec).write.mode("overwrite").parquet(f"{path}/segment={number}")

    return write


def compact_segments(index: DataFrame, codec: str = "hybrid_word") -> DataFrame:
    """One segment of all: lists are decoded, merged and cut into blocks again."""
    from strandex.operators.blocks import decode_index

    return encode_index(decode_index(index), codec)
