"""Measures: space, savings, distributions, decode rates and query times. All return small tables."""

from __future__ import annotations

import time

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from strandex.functions.coders import CODERS
from strandex.operators.blocks import BLOCK, HEADER_BYTES, block_sizes
from strandex.operators.gaps import CHUNK, over_chunk_edges, vbyte_bytes
from strandex.operators.intersect_order import pieces, unpacked
from strandex.plans.scratch import written

#: Numbers that a task sorts as one array, about; a chunk of a list more at most.
BUCKET = 1 << 21


def space(index: DataFrame, label: str, with_headers: bool = False, header_bytes: int = HEADER_BYTES) -> DataFrame:
    """(doc_order, codec, bytes, docids, blocks, bits_per_docid) of an index's document layer."""
    size = F.sum(F.octet_length("doc_payload")) + (F.count(F.lit(1)) * header_bytes if with_headers else 0)
    out = index.groupBy("codec").agg(size.cast("long").alias("bytes"), F.sum("n_docs").alias("docids"), F.count(F.lit(1)).alias("blocks"))
    return out.select(F.lit(label).alias("doc_order"), "codec", "bytes", "docids", "blocks", F.round(8 * F.col("bytes") / F.col("docids"), 6).alias("bits_per_docid"))


def spaces(postings: DataFrame, codecs: tuple[str, ...], label: str, with_headers: bool = False, size: int = BLOCK) -> DataFrame:
    """As space() of the lists' indexes in several coders. Lists are moved and sorted once for all, and no payload leaves a task."""
    out = block_sizes(postings, codecs, size).groupBy("codec").agg(F.sum("bytes").alias("bytes"), F.sum("docids").alias("docids"), F.sum("blocks").alias("blocks"))
    out = out.withColumn("bytes", F.col("bytes") + F.col("blocks") * HEADER_BYTES) if with_headers else out
    return out.select(F.lit(label).alias("doc_order"), "codec", "bytes", "docids", "blocks", F.round(8 * F.col("bytes") / F.col("docids"), 6).alias("bits_per_docid"))


def run_space(runs: DataFrame, least_run: int = 3) -> DataFrame:
    """(codec, bytes, docids) of the byte coder and its hybrid, from maximal runs with gaps: a run is the gap that leads to it, unless that
    is a one itself, and ones."""
    ones = F.col("n") - (F.col("gap") > 1).cast("long")
    lead = lambda b: F.when(F.col("gap") > 1, b).otherwise(0)
    plain = lead(vbyte_bytes(F.col("gap") - 1)) + ones
    hybrid = lead(vbyte_bytes(F.col("gap"))) + F.when(ones >= least_run, vbyte_bytes(ones) + 1).otherwise(ones)
    total = runs.agg(F.sum(plain).cast("long").alias("vbyte"), F.sum(hybrid).cast("long").alias("hybrid_vbyte"), F.sum("n").cast("long").alias("docids"))
    return total.select(F.explode(F.array(*[F.struct(F.lit(c).alias("codec"), F.col(c).alias("bytes")) for c in ("vbyte", "hybrid_vbyte")])).alias("e"), "docids").select("e.*", "docids")


def savings(cells: DataFrame, doc_order: str, codec: str) -> DataFrame:
    """cells with saving, 1 - bytes / bytes of the given cell."""
    base = cells.filter((F.col("doc_order") == doc_order) & (F.col("codec") == codec)).select(F.col("bytes").alias("_base"))
    return cells.join(F.broadcast(base)).withColumn("saving", F.round(1 - F.col("bytes") / F.col("_base"), 6)).drop("_base")


def gap_histogram(gaps: DataFrame, cap: int = 16) -> DataFrame:
    """(gap, n, share) of gaps; those from `cap` on are one bucket."""
    counts = gaps.groupBy(F.least("gap", F.lit(cap).cast("long")).alias("gap")).agg(F.count(F.lit(1)).alias("n"))
    return _shared(counts, "n")


def run_histogram(runs: DataFrame) -> DataFrame:
    """(bucket, runs, docids): bucket k has runs of 2**k up to 2**(k+1) - 1 numbers."""
    return runs.groupBy((F.length(F.bin("n")) - 1).cast("int").alias("bucket")).agg(F.count(F.lit(1)).alias("runs"), F.sum("n").alias("docids"))


def _shared(counts: DataFrame, n: str) -> DataFrame:
    total = counts.agg(F.sum(n).alias("_t"))
    return counts.join(F.broadcast(total)).withColumn("share", F.round(F.col(n) / F.col("_t"), 6)).drop("_t")


def consecutive_share(gaps: DataFrame, one: int = 1) -> DataFrame:
    """(consecutive, gaps, share): gaps that join neighbours; one is 1 for plain gaps and 0 for those less one."""
    out = gaps.agg(F.sum((F.col("gap") == one).cast("long")).alias("consecutive"), F.count(F.lit(1)).alias("gaps"))
    return out.withColumn("share", F.round(F.col("consecutive") / F.col("gaps"), 6))


def policy_share(runs: DataFrame, least: tuple[int, ...] = (3, 28, 32)) -> DataFrame:
    """(least_run, docids, share): what part of all numbers lies in runs that a policy can capture."""
    grid = runs.sparkSession.createDataFrame([(x,) for x in least], "least_run long")
    total = runs.agg(F.sum("n").alias("_t"))
    out = runs.join(F.broadcast(grid), F.col("n") >= F.col("least_run"), "right").groupBy("least_run").agg(F.coalesce(F.sum("n"), F.lit(0)).alias("docids"))
    return out.join(F.broadcast(total)).withColumn("share", F.round(F.col("docids") / F.col("_t"), 6)).drop("_t")


def _dealt(entries: int, tasks: int):
    """Postings of signatures under new numbers, as sorted arrays by group of lists and chunk: (bucket, chunk, terms, docs)."""
    buckets = max(tasks, entries // BUCKET)

    def run(batches):
        for batch in pieces(batches, 1):
            ranks, sizes = unpacked(batch.column(1))
            docs = np.repeat(batch.column(0).to_numpy() - 1, sizes)
            chunk, term = docs // CHUNK, ranks.astype(np.int64)
            bucket = (term * 40503 + chunk * 2654435761) % (1 << 32) * buckets >> 32
            at = np.lexsort((docs, term, bucket, chunk))
            docs, chunk, term, bucket = docs[at], chunk[at], term[at], bucket[at]
            cut = np.flatnonzero((np.diff(bucket) != 0) | (np.diff(chunk) != 0)) + 1
            ends = [(a, b) for a, b in zip([0, *cut.tolist()], [*cut.tolist(), len(docs)]) if b > a]
            rows = [(int(bucket[a]), int(chunk[a]), np.diff(term[a:b], prepend=0).astype(np.int32).tobytes(), (docs[a:b] % CHUNK).astype(np.int32).tobytes()) for a, b in ends]
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(list(zip(*rows)) or [()] * 4, (pa.int32(), pa.int32(), pa.binary(), pa.binary()))], ["bucket", "chunk", "terms", "docs"])

    return run


def _bucket_runs(least: tuple[int, ...]):
    """Of a bucket: a row of sums over runs that touch no other chunk, and a row for each run that may go on in the next one."""

    def run(table: pa.Table) -> pa.Table:
        sums, edges = np.zeros(2 + len(least), np.int64), []
        chunks = table["chunk"].to_numpy()
        for c in np.unique(chunks).tolist():
            part = table.filter(pa.array(chunks == c))
            term = np.concatenate([np.cumsum(np.frombuffer(x, np.int32), dtype=np.int64) for x in part["terms"].to_pylist()])
            key = np.sort(term * CHUNK + np.concatenate([np.frombuffer(x, np.int32) for x in part["docs"].to_pylist()]))
            cut = np.flatnonzero((np.diff(key) != 1) | (key[1:] % CHUNK == 0))
            start, stop = key[np.append(0, cut + 1)], key[np.append(cut, len(key) - 1)]
            n, low = stop - start + 1, start % CHUNK
            edge = (low == 0) & (c > 0) | (stop % CHUNK == CHUNK - 1)
            held = n[~edge]
            ones = int((held - 1).sum()) + int((low[~edge] == 0).sum())
            sums += [int(held.sum()), ones, *(int(held[held >= k].sum()) for k in least)]
            edges += zip((start[edge] // CHUNK).tolist(), [c] * int(edge.sum()), (low[edge] + c * CHUNK + 1).tolist(), (stop[edge] % CHUNK + c * CHUNK + 1).tolist())
        rows = [(None, None, None, None, sums.tolist()), *((*e, None) for e in edges)]
        kinds = (pa.int32(), pa.int32(), pa.int64(), pa.int64(), pa.list_(pa.int64()))
        return pa.Table.from_arrays([pa.array(c, k) for c, k in zip(zip(*rows), kinds)], ["term_id", "_c", "start", "stop", "sums"])

    return run


def order_shares(forward: DataFrame, order: DataFrame, entries: int, least: tuple[int, ...] = (3, 28, 32)) -> dict[str, float]:
    """consecutive_share and policy_share of the lists of documents (old_id, sig) under an order (old_id, new_id): consecutive_share and
    in_runs_of_k. entries: how many numbers the lists have, at least about; the sorted arrays of a task follow from it.

    Numbers are moved as arrays, by list and chunk, and sorted as arrays; only runs at a chunk's edge become rows."""
    spark = forward.sparkSession
    rows = forward.join(order, "old_id").select("new_id", "sig")
    rows = rows.mapInArrow(_dealt(entries, int(spark.conf.get("spark.sql.shuffle.partitions"))), "bucket int, chunk int, terms binary, docs binary")
    found = written(rows.groupBy("bucket").applyInArrow(_bucket_runs(least), "term_id int, _c int, start long, stop long, sums array<long>"), "runs")
    inside = found.filter("sums IS NOT NULL").agg(*[F.coalesce(F.sum(F.get("sums", i)), F.lit(0)) for i in range(2 + len(least))]).first()
    n = F.col("stop") - F.col("start") + 1
    sums = [F.sum(n), F.sum(n - (F.col("start") > 1).cast("long")), *[F.sum(F.when(n >= k, n)) for k in least]]
    edge = over_chunk_edges(found.filter("sums IS NULL").drop("sums"), "term_id").agg(*[F.coalesce(s, F.lit(0)) for s in sums]).first()
    total, ones, *held = (a + b for a, b in zip(inside, edge))
    shares = spark.range(1).select(*[F.coalesce(F.round(F.lit(x).cast("long") / F.lit(total).cast("long"), 6), F.lit(0.0)) for x in (ones, *held)]).first() if total else [0.0] * (1 + len(least))
    return dict(zip(("consecutive_share", *(f"in_runs_of_{k}" for k in least)), map(float, shares)))


def block_counts(blocks: DataFrame) -> DataFrame:
    """(blocks, tokens, docids) of cut blocks."""
    return blocks.agg(F.count(F.lit(1)).alias("blocks"), F.sum("n_tokens").cast("long").alias("tokens"), F.sum("n_docs").cast("long").alias("docids"))


def _timed(mode: str, repeats: int):
    def run(batches):
        for rows in batches:
            out = []
            for codec, g in rows.groupby("codec"):
                coder, docids = CODERS[codec], int(g["n_docs"].sum())
                data, n, base = g["doc_payload"].tolist(), g["n_docs"].to_numpy(), g["base"].to_numpy()
                for turn in range(repeats):
                    began = time.perf_counter_ns()
                    (coder.intervals_many if mode == "implicit" else coder.decode_many)(data, n, base)
                    out.append((codec, turn, docids, time.perf_counter_ns() - began))
            yield pd.DataFrame(out, columns=["codec", "turn", "docids", "ns"])

    return run


def decode_rate(index: DataFrame, mode: str = "explicit", repeats: int = 3) -> DataFrame:
    """(codec, mode, docids, ns, mega_per_s): numbers represented a second of decoding, the median turn; timed inside the task."""
    timed = index.select("codec", "base", "last_doc", "n_docs", "doc_payload").mapInPandas(_timed(mode, repeats), "codec string, turn int, docids long, ns long")
    turns = timed.groupBy("codec", "turn").agg(F.sum("docids").alias("docids"), F.sum("ns").alias("ns"))
    out = turns.groupBy("codec").agg(F.max("docids").alias("docids"), F.percentile("ns", 0.5).cast("long").alias("ns"))
    return out.select("codec", F.lit(mode).alias("mode"), "docids", "ns", F.round(F.col("docids") * 1000.0 / F.col("ns"), 3).alias("mega_per_s"))


def frame_profile(index: DataFrame) -> DataFrame:
    """(codec, width, blocks, exceptions): frame blocks by slot width, from their first header."""
    first = F.conv(F.hex(F.substring("doc_payload", 1, 4)), 16, 10).cast("long")
    head = index.filter(F.col("codec").isin("pfor", "newpfd", "optpfd", "hybrid_frame")).select("codec", first.alias("h"))
    head = head.filter(F.col("h") < (1 << 31) + F.when(F.col("codec") == "hybrid_frame", 0).otherwise(1 << 31))
    return head.groupBy("codec", F.shiftright("h", 26).cast("int").alias("width")).agg(F.count(F.lit(1)).alias("blocks"), F.sum(F.shiftright("h", 3).bitwiseAND(F.lit(255))).alias("exceptions"))


def time_queries(run, n_queries: int, label: dict[str, str]) -> dict:
    """Wall milliseconds a query of a search that run() carries out."""
    began = time.perf_counter()
    run()
    return {**label, "ms_per_query": round(1000 * (time.perf_counter() - began) / max(1, n_queries), 4)}
