"""Gaps, runs, token streams and block cutting as window expressions."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

#: Numbers of a list inside this range are one chunk; chunks are independent, which bounds every group of a window.
CHUNK = 1 << 20


def chunk_of(number: Column, size: int | None = None) -> Column:
    return F.floor((number - 1) / (size or CHUNK)).cast("int")


def with_gaps(postings: DataFrame, convention: str = "plain", key: str = "term_id", chunk: int | None = None) -> DataFrame:
    """postings (key, doc_id, ...) with gap. Numbers count from 1, and the first gap of a list is taken from 0.

    plain: differences as they are, at least 1; minus_one: less one. With chunk, lists are cut at multiples of it, gaps begin anew
    at each chunk's base, and the column chunk is added. A group of the window is a chunk of a list, however long the list is.
    """
    less = 0 if convention == "plain" else 1
    rows = postings.withColumn("_c", chunk_of(F.col("doc_id"), chunk))
    before = F.lag("doc_id").over(Window.partitionBy(key, "_c").orderBy("doc_id"))
    if chunk:
        gap = F.col("doc_id") - F.coalesce(before, F.col("_c").cast("long") * chunk) - less
        return rows.withColumn("gap", gap).withColumnRenamed("_c", "chunk")
    # Between chunks a list's last number is carried: one row a chunk.
    ends = rows.groupBy(key, "_c").agg(F.max("doc_id").alias("_end"))
    ends = ends.select(key, "_c", F.coalesce(F.lag("_end").over(Window.partitionBy(key).orderBy("_c")), F.lit(0)).alias("_from"))
    out = rows.withColumn("_prev", before).join(ends, [key, "_c"])
    return out.withColumn("gap", F.col("doc_id") - F.coalesce("_prev", "_from") - less).select(*postings.columns, "gap")


def find_runs(postings: DataFrame, least: int = 1, key: str = "term_id") -> DataFrame:
    """(key, start, stop, n): maximal stretches of consecutive numbers of at least `least`.

    Runs are found inside chunks; those that touch a chunk's edge are joined: two a chunk at most."""
    w = Window.partitionBy(key, "_c").orderBy("doc_id")
    rows = postings.select(key, "doc_id", chunk_of(F.col("doc_id")).alias("_c"))
    islands = rows.withColumn("_island", F.col("doc_id") - F.row_number().over(w))
    parts = islands.groupBy(key, "_c", "_island").agg(F.min("doc_id").alias("start"), F.max("doc_id").alias("stop"))
    return over_chunk_edges(parts, key).withColumn("n", F.col("stop") - F.col("start") + 1).filter(F.col("n") >= least).select(key, "start", "stop", "n")


def run_gaps(runs: DataFrame, key: str = "term_id") -> DataFrame:
    """Maximal runs (key, start, stop, n) with gap, from the end of the run before; the first one's is taken from 0."""
    rows = runs.withColumn("_c", chunk_of(F.col("start")))
    before = F.lag("stop").over(Window.partitionBy(key, "_c").orderBy("start"))
    ends = rows.groupBy(key, "_c").agg(F.max("stop").alias("_end"))
    ends = ends.select(key, "_c", F.coalesce(F.lag("_end").over(Window.partitionBy(key).orderBy("_c")), F.lit(0)).alias("_from"))
    out = rows.withColumn("_prev", before).join(ends, [key, "_c"])
    return out.withColumn("gap", F.col("start") - F.coalesce("_prev", "_from")).select(key, "start", "stop", "n", "gap")


def merged_intervals(intervals: DataFrame, key: str, within: Column) -> DataFrame:
    """(key, start, stop): maximal intervals; those that overlap or touch are one. within: intervals with another value of it
    are known not to meet, which bounds the groups."""
    rows = intervals.select(key, "start", "stop", within.alias("_in"))
    w = Window.partitionBy(key, "_in").orderBy("start", "stop")
    before = F.max("stop").over(w.rowsBetween(Window.unboundedPreceding, -1))
    marked = rows.withColumn("_new", F.coalesce(F.col("start") > before + 1, F.lit(True)).cast("int"))
    groups = marked.withColumn("_g", F.sum("_new").over(w.rowsBetween(Window.unboundedPreceding, 0)))
    return groups.groupBy(key, "_in", "_g").agg(F.min("start").alias("start"), F.max("stop").alias("stop")).drop("_in", "_g")


def over_chunk_edges(intervals: DataFrame, key: str, chunk: int | None = None) -> DataFrame:
    """(key, start, stop): intervals (key, _c, start, stop) that are maximal in their chunk _c, joined where they go on in the next."""
    size = chunk or CHUNK
    low = F.col("_c").cast("long") * size
    at_edge = (F.col("start") == low + 1) | (F.col("stop") == low + size)
    return merged_intervals(intervals, key, F.when(at_edge, F.lit(-1)).otherwise(F.col("_c")))


def cut_at_chunks(intervals: DataFrame, chunk: int | None = None) -> DataFrame:
    """intervals (..., start, stop) cut where chunks meet, with the chunk _c."""
    rest, size = [c for c in intervals.columns if c not in ("start", "stop")], chunk or CHUNK
    rows = intervals.select(*rest, "start", "stop", F.explode(F.sequence(chunk_of(F.col("start"), size), chunk_of(F.col("stop"), size))).alias("_c"))
    low = F.col("_c").cast("long") * size
    return rows.select(*rest, "_c", F.greatest("start", low + 1).alias("start"), F.least("stop", low + size).alias("stop"))


def tokens_of(gaps: DataFrame, least_run: int, key: str = "term_id") -> DataFrame:
    """(key, seq, kind, value, last_doc, n_docs) from rows (key, doc_id, gap) with plain gaps: stretches of at least
    `least_run` ones are one token of kind run, all else are tokens of kind gap. seq counts from 1."""
    # A run of consecutive numbers is a gap that leads to its first one, and ones; from number 1 on it is ones alone.
    runs = find_runs(gaps, 1, key).withColumn("_ones", F.col("n") - (F.col("start") > 1).cast("long")).filter(F.col("_ones") >= least_run)
    kind = lambda name: F.lit(name).alias("kind")
    long = runs.select(key, kind("run"), F.col("_ones").alias("value"), F.col("stop").alias("last_doc"), F.col("_ones").alias("n_docs"))
    # Which ones are in a long run: a run's start is carried to the numbers that follow it, chunk by chunk.
    starts = runs.select(key, F.explode(F.sequence(chunk_of(F.col("start")), chunk_of(F.col("stop")))).alias("_c"), "start", "stop")
    starts = starts.select(key, "_c", F.greatest("start", F.col("_c").cast("long") * CHUNK + 1).alias("doc_id"), F.lit(None).cast("long").alias("gap"), "start", "stop")
    rows = gaps.select(key, chunk_of(F.col("doc_id")).alias("_c"), "doc_id", "gap", F.lit(None).cast("long").alias("start"), F.lit(None).cast("long").alias("stop"))
    w = Window.partitionBy(key, "_c").orderBy("doc_id", F.col("gap").asc_nulls_first()).rowsBetween(Window.unboundedPreceding, 0)
    held = rows.unionByName(starts).withColumns({"_stop": F.last("stop", True).over(w), "_start": F.last("start", True).over(w)}).filter("gap IS NOT NULL")
    inside = F.coalesce((F.col("gap") == 1) & (F.col("doc_id") <= F.col("_stop")) & (F.col("doc_id") >= F.col("_start")), F.lit(False))
    rest = held.filter(~inside).select(key, kind("gap"), F.col("gap").alias("value"), F.col("doc_id").alias("last_doc"), F.lit(1).cast("long").alias("n_docs"))
    return _in_sequence(long.unionByName(rest), key)


def _in_sequence(tokens: DataFrame, key: str) -> DataFrame:
    """tokens with seq, their place in the list: the place in the chunk, and how many are in the chunks before."""
    rows = tokens.withColumn("_c", chunk_of(F.col("last_doc")))
    size = rows.groupBy(key, "_c").agg(F.count(F.lit(1)).alias("_n"))
    upto = F.sum("_n").over(Window.partitionBy(key).orderBy("_c"))
    size = size.select(key, "_c", (upto - F.col("_n")).alias("_before"))
    inside = F.row_number().over(Window.partitionBy(key, "_c").orderBy("last_doc"))
    out = rows.withColumn("_i", inside).join(size, [key, "_c"])
    return out.select(key, (F.col("_i") + F.col("_before")).cast("long").alias("seq"), "kind", "value", "last_doc", "n_docs")


def cut_blocks(tokens: DataFrame, size: int = 128, unit: str = "tokens", key: str = "term_id") -> DataFrame:
    """(key, block_no, last_doc, n_tokens, n_docs). unit tokens: blocks of `size` tokens, a run counting once; docs: blocks of
    `size` numbers, where tokens must be single numbers."""
    if unit not in ("tokens", "docs"):
        raise ValueError(f"no unit {unit!r}")
    block = F.floor((F.col("seq") - 1) / size).cast("int")
    return tokens.groupBy(key, block.alias("block_no")).agg(F.max("last_doc").alias("last_doc"), F.count(F.lit(1)).alias("n_tokens"), F.sum("n_docs").alias("n_docs"))


def vbyte_bytes(value: Column) -> Column:
    """Bytes of a number in the byte coder."""
    out = F.lit(1)
    for k in range(1, 9):
        out = F.when(value >= (1 << 7 * k), k + 1).otherwise(out)
    return out


def floor_log2(value: Column) -> Column:
    return F.length(F.bin(value)) - 1
