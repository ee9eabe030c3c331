"""Searches over block indexes and their relational twins.

The searches carry a batch of queries to the blocks of its terms. search_and, search_or and search_wand meet them range by
range, as arrays (ranges.py). search_raw moves a cursor a list document by document and counts what that costs; it is the measure
of work that the coders and orders are compared by, a shard a group. The relational searches say the same as joins, groups
and windows over postings or intervals.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from strandex.operators.accumulators import SLICE_DOCS, accumulator
from strandex.operators.blocks import SHARD_DOCS, decode_index, headers, tasks
from strandex.operators.cursors import Blocks, Cursor, Work, intersect, top_k, unite
from strandex.operators.gaps import chunk_of, cut_at_chunks, find_runs, merged_intervals, over_chunk_edges
from strandex.operators.ranges import FOUND, RANGE_DOCS, searcher
from strandex.plans.scratch import written

#: Queries that travel with the code at once; larger logs are cut into batches.
QUERY_BATCH = 20_000
#: Pairs of query and posting that a task of a relational search meets.
TASK_HITS = 1 << 20
#: Numbers in a slice of the sweep over run ends.
SWEEP_DOCS = 1 << 12


def idf_milli(n_docs: int, df: int) -> int:
    return int(math.floor(1000 * math.log(1 + n_docs / df) + 0.5))


def plan_queries(query_terms: DataFrame, vocab: DataFrame, n_docs: int) -> DataFrame:
    """(query_id, term, term_id, df, idf, pos, n_terms, n_known): known terms, each once, the rarest first."""
    one = query_terms.select("query_id", "term").distinct()
    asked = one.groupBy("query_id").agg(F.count(F.lit(1)).cast("int").alias("n_terms"))
    known = one.join(vocab.select("term", "term_id", "df"), "term")
    known = known.withColumn("idf", F.round(1000 * F.log(1 + F.lit(float(n_docs)) / F.col("df"))).cast("long"))
    w = Window.partitionBy("query_id")
    known = known.withColumn("pos", F.row_number().over(w.orderBy("df", "term"))).withColumn("n_known", F.count(F.lit(1)).over(w).cast("int"))
    return known.join(asked, "query_id").select("query_id", "term", "term_id", "df", "idf", "pos", "n_terms", "n_known")


Query = tuple[int, list[int], list[int], bool]


def _queries(plan: DataFrame, *more: str) -> tuple[list[Query], pd.DataFrame]:
    """(query, term ids, idfs, all terms known) of a batch, and its rows."""
    rows = plan.select("query_id", "term_id", "idf", "pos", (F.col("n_terms") == F.col("n_known")).alias("all"), *more).toPandas().sort_values(["query_id", "pos"])
    queries = [(int(q), g["term_id"].tolist(), g["idf"].tolist(), bool(g["all"].iloc[0])) for q, g in rows.groupby("query_id", sort=True)]
    return queries, rows


def _batches(plan: DataFrame) -> Iterator[DataFrame]:
    """The plan in batches of some QUERY_BATCH queries: what the driver holds does not grow with the log."""
    n = -(-plan.select("query_id").distinct().count() // QUERY_BATCH)
    if n <= 1:
        yield plan
        return
    plan = written(plan.withColumn("_batch", F.expr(f"pmod(xxhash64(query_id), {n})")), "batches")
    for b in range(n):
        yield plan.filter(F.col("_batch") == b).drop("_batch")


def _lists(rows: pd.DataFrame) -> dict[int, Blocks]:
    out = {}
    for term, g in rows.sort_values(["term_id", "first_doc"], kind="stable").groupby("term_id", sort=False):
        out[int(term)] = Blocks(g["last_doc"].to_numpy(), g["base"].to_numpy(), g["n_docs"].to_numpy(), g["max_tf"].to_numpy(), g["codec"].tolist(), g["doc_payload"].tolist(), g["tf_payload"].tolist())
    return out


_FOUND = "shard int, query_id long, start long, stop long, score long, ints long, docs long, blocks long, total long"


def _shard_search(batch: list[Query], kind: str, k: int, lazy: bool, shard_docs: int):
    """All queries of a batch against the blocks of one shard."""

    def shard(rows: pd.DataFrame) -> pd.DataFrame:
        number, lists, found = int(rows["shard"].iloc[0]), _lists(rows), []
        low = number * shard_docs
        for query, terms, idfs, known in batch:
            if kind == "and" and not (known and all(t in lists for t in terms)):
                continue
            work = Work()
            cursors = [Cursor(lists[t], work, i, lazy) for t, i in zip(terms, idfs) if t in lists]
            if not cursors:
                continue
            if kind == "and":
                got = [(a + low, b + low, None) for a, b in intersect(cursors)]
            elif kind == "or":
                got = [(a + low, b + low, None) for a, b in unite(cursors)]
            else:
                got = [(d + low, d + low, s) for s, d in top_k(cursors, k, kind == "block_max")]
            found += [(number, query, a, b, s, None, None, None, None) for a, b, s in got]
            found.append((number, query, None, None, None, work.ints, work.docs, work.blocks, work.total))
        names = [x.split()[0] for x in _FOUND.split(", ")]
        return pd.DataFrame(found, columns=names).astype({n: "Int64" for n in names[1:]} | {"shard": "int32"})

    return shard


def _run(index: DataFrame, plan: DataFrame, kind: str, k: int, lazy: bool, shard_docs: int) -> DataFrame:
    """Rows of _FOUND: results have a start; one row a query and shard without it carries the counters."""
    wanted = plan.select("term_id").distinct()
    cols = ["shard", "term_id", "base", "first_doc", "last_doc", "n_docs", "max_tf", "codec", "doc_payload", "tf_payload"]
    if kind in ("and", "or"):
        index = index.withColumn("tf_payload", F.lit(None).cast("binary"))  # Boolean searches read no frequencies
    blocks = index.select(*cols).join(wanted, "term_id", "left_semi")
    out = None
    for batch in _batches(plan):
        part = blocks.groupBy("shard").applyInPandas(_shard_search(_queries(batch)[0], kind, k, lazy, shard_docs), _FOUND)
        out = part if out is None else out.unionByName(part)
    return out


def _list_bounds(index: DataFrame, plan: DataFrame, k: int) -> DataFrame:
    """(term_id, most, kth): the largest frequency of each asked list, and the k-th largest of its blocks' largest ones (0 where it has
    fewer blocks), from headers alone. Counted by frequency first, so that no list is ever one group of blocks."""
    counted = headers(index).join(plan.select("term_id").distinct(), "term_id", "left_semi").groupBy("term_id", "max_tf").agg(F.count(F.lit(1)).alias("n"))
    upto = F.sum("n").over(Window.partitionBy("term_id").orderBy(F.desc("max_tf")))
    return counted.withColumn("upto", upto).groupBy("term_id").agg(F.max("max_tf").alias("most"), F.coalesce(F.max(F.when(F.col("upto") >= k, F.col("max_tf"))), F.lit(0)).alias("kth"))


def _least_frequencies(rows: pd.DataFrame, seeds: pd.Series) -> pd.DataFrame:
    """(term_id, need): blocks whose largest frequency is under need cannot lift a document to the k best of any query."""
    bound = rows["most"] * rows["idf"]
    others = bound.groupby(rows["query_id"]).transform("sum") - bound
    need = np.ceil((rows["query_id"].map(seeds) - others) / rows["idf"].clip(lower=1))
    return need.clip(lower=0).astype("int64").groupby(rows["term_id"]).min().rename("need").reset_index()


def _run_ranges(index: DataFrame, plan: DataFrame, kind: str, k: int, shard_docs: int, range_docs: int) -> DataFrame:
    """Rows of FOUND. A task sorts the blocks of its shards by range and reads them as a stream."""
    spark, ranked = index.sparkSession, kind in ("wand", "block_max")
    cols = ["shard", "term_id", "base", "first_doc", "last_doc", "n_docs", "max_tf", "codec", "doc_payload"]
    if ranked:
        cols.append("tf_payload")  # Boolean searches read no frequencies
        plan = plan.join(_list_bounds(index, plan, k), "term_id")
    range_docs, outs = min(range_docs, shard_docs), []
    batches = list(_batches(plan))
    for batch in batches:
        queries, rows = _queries(batch, *(("most", "kth") if ranked else ()))
        seeds, list_tf = np.zeros(len(queries), np.int64), {}
        wanted = rows[["term_id"]].drop_duplicates().assign(need=0)
        if ranked and len(rows):
            reach = (rows["kth"] * rows["idf"]).groupby(rows["query_id"]).max().sort_index()
            seeds, list_tf = reach.to_numpy(np.int64), dict(zip(rows["term_id"].tolist(), rows["most"].tolist()))
            wanted = _least_frequencies(rows, reach)
        need = spark.createDataFrame([(int(t), int(x)) for t, x in wanted[["term_id", "need"]].itertuples(index=False)], "term_id int, need long")
        blocks = index.select(*cols).join(F.broadcast(need), "term_id").filter(F.col("max_tf") >= F.col("need")).drop("need")  # a batch's terms
        part = lambda c: F.floor((F.col(c) - 1) / range_docs).cast("int")
        cut = blocks.select(F.col("shard"), F.explode(F.sequence(part("first_doc"), part("last_doc"))).alias("part"), *cols[1:])
        sorted_ = cut.repartition(tasks(spark), "shard").sortWithinPartitions("shard", "part", "term_id", "first_doc")
        found = sorted_.mapInArrow(searcher(queries, kind, k, shard_docs, range_docs, seeds, list_tf), FOUND)
        outs.append(found if len(batches) == 1 else written(found, "found"))
    out = outs[0]
    for more in outs[1:]:
        out = out.unionByName(more)
    return out


def counters(found: DataFrame) -> DataFrame:
    """(query_id, ints_decoded, docs_represented, blocks_opened, blocks_total) of a search's raw rows."""
    return found.filter("start IS NULL").groupBy("query_id").agg(F.sum("ints").alias("ints_decoded"), F.sum("docs").alias("docs_represented"), F.sum("blocks").alias("blocks_opened"), F.sum("total").alias("blocks_total"))


def search_raw(index: DataFrame, plan: DataFrame, kind: str, k: int = 10, lazy: bool = False, shard_docs: int = SHARD_DOCS) -> DataFrame:
    """Results and counters of a cursor search: kind and, or, wand or block_max."""
    return _run(index, plan, kind, k, lazy, shard_docs)


def _over_edges(found: DataFrame, shard_docs: int) -> DataFrame:
    """Intervals that are maximal in their shard, joined where they go on in the next one: only those at an edge meet others, and
    only they are moved. The others stay as they were written."""
    found = written(found.select("shard", "query_id", "start", "stop"), "found")
    low = F.col("shard").cast("long") * shard_docs
    at_edge = (F.col("start") == low + 1) | (F.col("stop") == low + shard_docs)
    return found.filter(~at_edge).select("query_id", "start", "stop").unionByName(merged_intervals(found.filter(at_edge), "query_id", F.lit(0)))


def search_and(index: DataFrame, plan: DataFrame, shard_docs: int = SHARD_DOCS, range_docs: int = RANGE_DOCS) -> DataFrame:
    """(query_id, start, stop): what all terms of a query share, as maximal intervals; shards meet at their edges."""
    return _over_edges(_run_ranges(index, plan, "and", 0, shard_docs, range_docs), shard_docs)


def search_or(index: DataFrame, plan: DataFrame, shard_docs: int = SHARD_DOCS, range_docs: int = RANGE_DOCS) -> DataFrame:
    """(query_id, start, stop): what any term of a query has, as maximal intervals; shards meet at their edges."""
    return _over_edges(_run_ranges(index, plan, "or", 0, shard_docs, range_docs), shard_docs)


def cursor_search(index: DataFrame, plan: DataFrame, kind: str, k: int = 10, lazy: bool = False, shard_docs: int = SHARD_DOCS) -> DataFrame:
    """As search_and, search_or or search_wand, with cursors that move document by document."""
    found = search_raw(index, plan, kind, k, lazy, shard_docs).filter("start IS NOT NULL")
    if kind in ("and", "or"):
        return _over_edges(found, shard_docs)
    return best_of(found.select("query_id", F.col("start").alias("doc_id"), "score"), k)


def best_of(scored: DataFrame, k: int) -> DataFrame:
    """(query_id, rank, doc_id, score): the k best of each query, ties to the smaller number."""
    w = Window.partitionBy("query_id").orderBy(F.desc("score"), "doc_id")
    return scored.withColumn("rank", F.row_number().over(w)).filter(F.col("rank") <= k).select("query_id", "rank", "doc_id", "score")


def search_wand(index: DataFrame, plan: DataFrame, k: int = 10, block_max: bool = False, shard_docs: int = SHARD_DOCS, range_docs: int = RANGE_DOCS) -> DataFrame:
    """(query_id, rank, doc_id, score): the k best a query, by skipping what cannot reach the k-th best score."""
    found = _run_ranges(index, plan, "block_max" if block_max else "wand", k, shard_docs, range_docs)
    return best_of(found.select("query_id", F.col("start").alias("doc_id"), "score"), k)


def _joined(postings: DataFrame, plan: DataFrame, key: str, found) -> DataFrame:
    """found(postings with the queries that ask for them), batch by batch.

    Postings are dealt by key, a document or a slice of them, and meet a broadcast batch of queries: what a query has in a document
    is in one task, so that postings are moved, and pairs of query and posting never. Tasks are as many as the pairs need."""
    spark, out = postings.sparkSession, None
    size = postings.groupBy("term_id").agg(F.count(F.lit(1)).alias("_n"))
    for batch in _batches(plan):
        pairs = size.join(F.broadcast(batch), "term_id").agg(F.sum("_n")).first()[0] or 0
        dealt = postings.repartition(max(tasks(spark), -(-pairs // TASK_HITS)), key)
        part = found(dealt.join(F.broadcast(batch), "term_id"))
        out = part if out is None else out.unionByName(part)
    return out


def ranked_relational(postings: DataFrame, plan: DataFrame, k: int = 10) -> DataFrame:
    """As search_wand, by scoring every posting."""
    score = F.sum(F.col("tf") * F.col("idf")).alias("score")
    return _joined(postings, plan.select("query_id", "term_id", "idf"), "doc_id", lambda hits: best_of(hits.groupBy("query_id", "doc_id").agg(score), k))


def and_relational(postings: DataFrame, plan: DataFrame) -> DataFrame:
    """(query_id, doc_id): a join and a count."""
    full = plan.filter("n_known = n_terms").select("query_id", "term_id", "n_terms")
    counted = lambda hits: hits.groupBy("query_id", "doc_id", "n_terms").agg(F.count(F.lit(1)).alias("n"))
    return _joined(postings, full, "doc_id", lambda hits: counted(hits).filter("n = n_terms").select("query_id", "doc_id"))


def or_relational(postings: DataFrame, plan: DataFrame) -> DataFrame:
    """(query_id, doc_id), each once."""
    return _joined(postings, plan.select("query_id", "term_id"), "doc_id", lambda hits: hits.select("query_id", "doc_id").distinct())


def _merged(intervals: DataFrame, chunk: int | None = None) -> DataFrame:
    """(query_id, start, stop): maximal intervals of rows (query_id, _c, start, stop), each inside its chunk."""
    inner = intervals.withColumn("_q", F.struct("query_id", "_c"))
    inner = merged_intervals(inner, "_q", F.lit(0)).select("_q.*", "start", "stop")
    return over_chunk_edges(inner, "query_id", chunk)


def and_intervals(postings: DataFrame, plan: DataFrame) -> DataFrame:
    """(query_id, start, stop) from the lists' runs: a sweep over run ends, slice by slice, finds where all terms are open. Runs are dealt
    by slice, so that their ends meet where they are made."""
    full = plan.filter("n_known = n_terms").select("query_id", "term_id", "n_terms")
    end = lambda at, step: F.struct(at.alias("at"), F.lit(step).alias("step"))

    def swept(runs: DataFrame) -> DataFrame:
        ends = runs.select("query_id", "n_terms", "_c", F.explode(F.array(end(F.col("start"), 1), end(F.col("stop") + 1, -1))).alias("e"))
        ends = ends.groupBy("query_id", "n_terms", "_c", F.col("e.at").alias("at")).agg(F.sum("e.step").alias("step"))
        w = Window.partitionBy("query_id", "_c").orderBy("at")
        opened = ends.withColumns({"open": F.sum("step").over(w), "next": F.lead("at").over(w)})
        return opened.filter("open = n_terms AND next > at").select("query_id", "_c", F.col("at").alias("start"), (F.col("next") - 1).alias("stop"))

    runs = written(cut_at_chunks(find_runs(postings).drop("n"), SWEEP_DOCS), "runs")
    return _merged(_joined(runs, full, "_c", swept), SWEEP_DOCS)


def or_intervals(postings: DataFrame, plan: DataFrame) -> DataFrame:
    """(query_id, start, stop): the union of the lists' runs, none written out."""
    runs = cut_at_chunks(find_runs(postings).drop("n")).join(plan.select("query_id", "term_id"), "term_id")
    return _merged(runs.select("query_id", "_c", "start", "stop"))


def taat(postings: DataFrame, plan: DataFrame, kind: str = "and", slice_docs: int = SLICE_DOCS) -> DataFrame:
    """Term at a time: the accumulators (query_id, doc_id, score) of a slice of documents meet one list after the other, in the
    task that holds the slice."""
    if kind == "and":
        plan = plan.filter("n_known = n_terms")
    rows = postings.select(F.floor((F.col("doc_id") - 1) / slice_docs).cast("int").alias("slice"), F.col("term_id").cast("int").alias("term_id"), F.col("doc_id").cast("long").alias("doc_id"), F.col("tf").cast("long").alias("tf"))
    out = None
    for batch in _batches(plan):
        asked = rows.join(F.broadcast(batch.select("term_id").distinct()), "term_id", "left_semi").select(*rows.columns)
        dealt = asked.repartition(tasks(postings.sparkSession), "slice").sortWithinPartitions("slice", "term_id", "doc_id")
        part = dealt.mapInArrow(accumulator(_queries(batch)[0], kind, slice_docs), "query_id long, doc_id long, score long")
        out = part if out is None else out.unionByName(part)
    return out


def and_blockwise(index: DataFrame, plan: DataFrame, shard_docs: int = SHARD_DOCS, bucket: int = 1 << 12) -> DataFrame:
    """(query_id, doc_id): the rarest list's intervals pick the blocks of the other lists by header; only those are decoded."""
    full = plan.filter("n_known = n_terms")
    head = headers(index).select("shard", "term_id", "block_no", "first_doc", "last_doc")
    buckets = lambda a, b: F.explode(F.sequence(F.floor(F.col(a) / bucket), F.floor(F.col(b) / bucket))).alias("bucket")
    lead = head.join(full.filter("pos = 1").select("query_id", "term_id"), "term_id").select("query_id", "shard", F.col("first_doc").alias("lo"), F.col("last_doc").alias("hi"), buckets("first_doc", "last_doc"))
    rest = head.join(full.select("query_id", "term_id"), "term_id").select("query_id", "shard", "term_id", "block_no", "first_doc", "last_doc", buckets("first_doc", "last_doc"))
    near = rest.join(lead, ["query_id", "shard", "bucket"]).filter("first_doc <= hi AND last_doc >= lo")
    near = written(near.select("shard", "term_id", "block_no").distinct(), "near")  # from headers alone, before any payload is read
    blocks = index.join(near, ["shard", "term_id", "block_no"], "left_semi")
    return and_relational(decode_index(blocks, shard_docs=shard_docs), full)


def next_geq_lookup(index: DataFrame, targets: DataFrame) -> DataFrame:
    """As-of form of the header lookup: for targets (term_id, d) the first block of the list whose last number is at least d.

    Looked up inside chunks; a chunk whose last block ends before a target lends the first block of a later one."""
    none = F.lit(None).cast("long")
    blocks = headers(index).select("term_id", F.col("last_doc").alias("d"), "block_no")
    chunk = chunk_of(F.col("d")).alias("_c")
    both = blocks.select("term_id", chunk, "d", "block_no").unionByName(targets.select("term_id", chunk, "d", none.alias("block_no")))
    # One row a chunk that has blocks or targets: the first block of the chunks after it.
    firsts = both.groupBy("term_id", "_c").agg(F.min("block_no").alias("_first"))
    # From the end on, so that a row's value is carried to it: a frame that reaches to the end is read anew for every row.
    later = Window.partitionBy("term_id").orderBy(F.desc("_c")).rowsBetween(Window.unboundedPreceding, -1)
    firsts = firsts.select("term_id", "_c", F.last("_first", ignorenulls=True).over(later).alias("_later"))
    w = Window.partitionBy("term_id", "_c").orderBy(F.desc("d"), F.col("block_no").desc_nulls_last()).rowsBetween(Window.unboundedPreceding, Window.currentRow)
    found = both.withColumn("_in", F.last("block_no", ignorenulls=True).over(w)).filter("block_no IS NULL").join(firsts, ["term_id", "_c"])
    return found.select("term_id", "d", F.coalesce("_in", "_later").alias("block"))
