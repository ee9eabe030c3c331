"""Streaming queries over the given tables, run until their input is used up."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from strandex.operators.blocks import decode_index
from strandex.operators.lists import build_vocab
from strandex.plans.collections import document_postings
from strandex.plans.scratch import own_folder, written
from strandex.sources.tables import read_table
from strandex.streaming.runs import compact_segments, segment_writer, sessions, track_runs, trending_terms, windowed, windowed_once


def _stream(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """A given table as a file stream: its files are the micro-batches."""
    schema = read_table(spark, sf_dir, name).schema
    # Event time is a zoned timestamp in Structured Streaming; the tables hold times without zone, read as session time.
    zoned = {f.name: F.col(f.name).cast("timestamp") for f in schema if f.dataType.typeName() == "timestamp_ntz"}
    stream = spark.readStream.schema(schema).option("pathGlobFilter", "*.parquet").parquet(f"{sf_dir}/{name}.parquet*")
    return stream.withColumns(zoned) if zoned else stream


def _drained(spark: SparkSession, df: DataFrame, mode: str = "append") -> DataFrame:
    root = f"{own_folder(spark)}/stream-{uuid.uuid4().hex}"
    if mode == "append":
        spark_query = df.writeStream.outputMode(mode).format("parquet").option("path", f"{root}/out").option("checkpointLocation", f"{root}/at").trigger(availableNow=True).start()
    else:  # a whole result each time: the last batch stands
        spark_query = df.writeStream.outputMode(mode).option("checkpointLocation", f"{root}/at").trigger(availableNow=True).foreachBatch(lambda batch, _: batch.write.mode("overwrite").parquet(f"{root}/out")).start()
    spark_query.awaitTermination()
    return spark.read.schema(df.schema).parquet(f"{root}/out")


def stream_run_tracker(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = _drained(spark, track_runs(_stream(spark, sf_dir, "events"), "event_type", "event_id"))
    # A run that was open between batches is told again when it has grown: its last form stands.
    return found.groupBy("key", "start").agg(F.max("stop").alias("stop"))


def stream_tumbling(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _drained(spark, windowed(_stream(spark, sf_dir, "events"), "ts", "1 day", late="60 days"), "complete")


def stream_sliding(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _drained(spark, windowed(_stream(spark, sf_dir, "events"), "ts", "2 days", "1 day", late="60 days"), "complete")


def stream_session(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _drained(spark, sessions(_stream(spark, sf_dir, "events"), "ts", "6 hours", late="60 days"), "complete")


def stream_incremental_index(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Documents arrive as a stream, become segments, and are merged: the postings of the lists with 32 numbers or more."""
    vocab = written(build_vocab(document_postings(spark, sf_dir)).filter("df >= 32"), "vocab")
    root = f"{own_folder(spark)}/index-{uuid.uuid4().hex}"
    docs = _stream(spark, sf_dir, "documents").select((F.col("doc_id") + 1).alias("doc_id"), "text")
    q = docs.writeStream.option("checkpointLocation", f"{root}/at").trigger(availableNow=True).foreachBatch(segment_writer(f"{root}/segments", vocab)).start()
    q.awaitTermination()
    merged = decode_index(compact_segments(spark.read.parquet(f"{root}/segments").drop("segment")))
    return merged.join(vocab.select("term_id", "term"), "term_id").select("term", (F.col("doc_id") - 1).alias("doc_id"), "tf")


def _arrivals(spark: SparkSession, sf_dir: str, twice: bool = False) -> DataFrame:
    """Events that arrive in four files, one a micro-batch: every fourth event each, so that later files hold earlier times. twice: the
    second file is delivered again at the end."""
    root = f"{own_folder(spark)}/arrivals-{uuid.uuid4().hex}"
    events = read_table(spark, sf_dir, "events").withColumn("ts", F.col("ts").cast("timestamp"))
    for n in (0, 1, 2, 3, *((1,) if twice else ())):
        events.filter(F.col("event_id") % 4 == n).coalesce(1).write.mode("append").parquet(root)
    return spark.readStream.schema(events.schema).option("maxFilesPerTrigger", 1).parquet(root)


def stream_late_rows(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Day windows with a watermark of twelve days: rows of windows that the batch before has closed are dropped, and windows that are
    still open at the end are not told."""
    return _drained(spark, windowed(_arrivals(spark, sf_dir), "ts", "1 day", late="12 days"))


def stream_once_each(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Events delivered twice count once."""
    return _drained(spark, windowed_once(_arrivals(spark, sf_dir, True), "ts", "event_id", "1 day", late="60 days"), "complete")


def stream_trending_terms(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Terms of user turns by hour, with a turn a minute."""
    turns = _stream(spark, sf_dir, "conversations").filter("role = 'user'")
    turns = turns.select(F.timestamp_seconds(F.col("conv_id") * 60 + F.col("turn")).alias("ts"), "text")
    return _drained(spark, trending_terms(turns, "ts", "text"), "complete")


QUERIES = {f.__name__: f for f in (stream_run_tracker, stream_tumbling, stream_sliding, stream_session, stream_incremental_index, stream_late_rows, stream_once_each, stream_trending_terms)}
_POST = "tok AS (SELECT doc_id, unnest(regexp_extract_all(lower(text), '[a-zß-ÿ]+')) AS term FROM documents), post AS (SELECT term, doc_id, CAST(count(*) AS INTEGER) AS tf FROM tok GROUP BY 1, 2)"
SQL = {
    "stream_run_tracker": """WITH i AS (SELECT event_type AS key, event_id, event_id - row_number() OVER (PARTITION BY event_type ORDER BY event_id) AS i FROM events)
        SELECT key, min(event_id) AS start, max(event_id) AS stop FROM i GROUP BY key, i""",
    "stream_tumbling": "SELECT date_trunc('day', ts) AS start, event_type, count(*) AS n, CAST(sum(event_id) AS BIGINT) AS v FROM events GROUP BY 1, 2",
    "stream_sliding": """WITH w AS (SELECT unnest([date_trunc('day', ts), date_trunc('day', ts) - INTERVAL 1 DAY]) AS start, event_type, event_id FROM events)
        SELECT CAST(start AS TIMESTAMP) AS start, event_type, count(*) AS n, CAST(sum(event_id) AS BIGINT) AS v FROM w GROUP BY 1, 2""",
    "stream_session": """WITH g AS (SELECT user_id, ts, CASE WHEN ts > lag(ts) OVER w + INTERVAL 6 HOURS OR lag(ts) OVER w IS NULL THEN 1 ELSE 0 END AS nw FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts)),
        s AS (SELECT user_id, ts, sum(nw) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS s FROM g)
        SELECT user_id, min(ts) AS start, count(*) AS n FROM s GROUP BY user_id, s""",
    "stream_late_rows": """WITH e AS (SELECT *, event_id % 4 AS b, date_trunc('day', ts) AS start FROM events),
        m AS (SELECT b, max(max(ts)) OVER (ORDER BY b) - INTERVAL 12 DAYS AS mark FROM e GROUP BY b),
        live AS (SELECT e.* FROM e LEFT JOIN m ON e.b = m.b + 2 WHERE mark IS NULL OR start + INTERVAL 1 DAY > mark)
        SELECT start, event_type, count(*) AS n, CAST(sum(event_id) AS BIGINT) AS v FROM live WHERE start + INTERVAL 1 DAY <= (SELECT max(mark) FROM m) GROUP BY 1, 2""",
    "stream_trending_terms": """WITH t AS (SELECT make_timestamp(CAST((conv_id * 60 + turn) AS BIGINT) * 1000000) AS ts, unnest(regexp_extract_all(lower(text), '[a-zß-ÿ]+')) AS term FROM conversations WHERE role = 'user')
        SELECT date_trunc('hour', ts) AS start, term, count(*) AS n FROM t GROUP BY 1, 2""",
    "stream_incremental_index": f"WITH {_POST}, big AS (SELECT term FROM post GROUP BY term HAVING count(*) >= 32) SELECT term, doc_id, tf FROM post SEMI JOIN big USING (term)",
}
SQL["stream_once_each"] = SQL["stream_tumbling"]
