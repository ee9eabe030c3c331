"""The experiments over the given tables, as long tables (doc_order, codec, algorithm, metric, value)."""

from __future__ import annotations

from collections.abc import Iterator
from functools import partial

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from strandex.functions.coders import MAIN
from strandex.functions.coders.bytewise import HybridVByte
from strandex.operators import caching, gaps, measures, search
from strandex.operators.blocks import BLOCK, encode_index
from strandex.operators.intersect_order import forward_of, keyed, pair_ranks, rules_of
from strandex.operators.lists import build_vocab
from strandex.operators.orders import apply_order, order_by_columns, order_original, rank_lists
from strandex.plans import collections as c
from strandex.plans.queries import corpus_of
from strandex.plans.scratch import written
from strandex.sources.tables import read_table

#: The unordered collection, the content order that stands for the address order, and the intersection order over it.
ORDERS = ("original", "lang_text", "intersection")
#: The orders of the other collections: pages by address, rows of lineitem as they are and sorted by column.
COLLECTION_ORDERS = {"documents": ORDERS, "pages": ("original", "url", "intersection"), "lineitem": ("original", "sorted")}
_LONG = "doc_order string, codec string, algorithm string, metric string, value double"


def lists_under(spark: SparkSession, sf_dir: str, order: str, least: int, threshold: int = 8, collection: str = "documents", base: str = "lang_text", **options) -> DataFrame:
    """(term_id, doc_id, tf) of the lists with `least` numbers under an order; intersection is built over the base order, of pages over
    that by address."""
    if collection == "lineitem":
        return c.numbered(c.lineitem_lists(spark, sf_dir, sort=order == "sorted"), least)
    if collection == "pages":
        raw = written(c.page_postings(spark, sf_dir), "postings")
        vocab = written(build_vocab(raw).filter(F.col("df") >= least), "vocab")
        ids = read_table(spark, sf_dir, "pages").select("page_id")
        new = written(order_original(ids, "page_id") if order == "original" else c.base_order(spark, sf_dir, "url"), "order")
        if order == "intersection":
            few = raw.join(vocab.select("term"), "term", "left_semi")
            new = written(c.intersection_over(few, vocab, few.select(F.col("doc_id").alias("query_id"), "term").limit(0), new, threshold, ranking="length", **options), "order")
        return written(c.with_ids(c.renumbered(raw, new), vocab), "lists")
    if order != "intersection":
        return corpus_of(spark, sf_dir, order).lists(least)
    corpus = corpus_of(spark, sf_dir, base)
    log = c.turn_log(spark, sf_dir, corpus.vocab)
    big = corpus.vocab.filter(F.col("df") >= least)
    new = written(c.intersection_over(corpus.raw.join(big.select("term"), "term", "left_semi"), big, log, corpus.order, threshold, **options), "order")
    return written(c.with_ids(c.renumbered(corpus.raw, new), corpus.vocab, least), "lists")


def _long(spark: SparkSession, rows: list[tuple]) -> DataFrame:
    return spark.createDataFrame(rows, _LONG)


class Forward:
    """Documents, or pages, with the ranks of their lists of `least` numbers or more: what orders are planned over and measured on."""

    def __init__(self, spark: SparkSession, sf_dir: str, least: int, collection: str = "documents", ranking: str = "pairs"):
        self.spark, self.sf_dir, self.pages = spark, sf_dir, collection == "pages"
        if self.pages:
            raw = written(c.page_postings(spark, sf_dir), "postings")
            vocab = build_vocab(raw)
        else:
            corpus = corpus_of(spark, sf_dir)
            raw, vocab = corpus.raw, corpus.vocab
        big = written(vocab.filter(F.col("df") >= least), "vocab")
        log = big.select(F.lit(0).cast("long").alias("query_id"), "term").limit(0) if self.pages else c.turn_log(spark, sf_dir, vocab)
        rank = written(rank_lists(log, big, ranking="length" if self.pages else ranking), "ranks")
        self.docs = written(forward_of(raw.select("term", "doc_id"), rank), "forward")
        self.entries, self.from_pair = self.docs.agg(F.sum(F.size("sig"))).first()[0] or 0, pair_ranks(rank)
        self._orders: dict = {}

    def order(self, name: str) -> DataFrame:
        """A base order."""
        if name not in self._orders:
            if not self.pages:
                new = corpus_of(self.spark, self.sf_dir, name).order
            elif name == "original":
                new = written(order_original(read_table(self.spark, self.sf_dir, "pages").select("page_id"), "page_id"), "order")
            else:
                new = written(c.base_order(self.spark, self.sf_dir, name), "order")
            self._orders[name] = new
        return self._orders[name]

    def intersections(self, threshold: int, bases: tuple[str, ...], threshold_on: str = "residual") -> Iterator[tuple[str, DataFrame]]:
        """(base, order) of the intersection order over each base order. The rules are planned once, as they do not depend on the base."""
        rules = rules_of(self.docs, threshold, self.from_pair, threshold_on=threshold_on)
        placed = written(keyed(self.docs, rules), "placed")
        never = {"round": len(rules), "depth": 0}
        for base in bases:
            known = self.order(base).withColumnRenamed("new_id", "base").join(placed, "old_id", "left").fillna(never)
            yield base, written(order_by_columns(known, "old_id", ["round", F.col("depth").desc(), "base"]), "order")

    def shares(self, order: DataFrame) -> dict[str, float]:
        return measures.order_shares(self.docs, order, self.entries)


def distributions(spark: SparkSession, sf_dir: str, least: int = 128, collection: str = "documents", orders: tuple[str, ...] | None = None) -> DataFrame:
    """Share of gaps of one, and what part of the numbers lies in runs that each policy captures, by order."""
    rows = []
    forward = Forward(spark, sf_dir, least, collection) if collection != "lineitem" else None
    for order in orders or COLLECTION_ORDERS[collection]:
        if forward is None:
            lists = written(lists_under(spark, sf_dir, order, least, collection=collection), "lists")
            rows.append((order, "", collection, "consecutive_share", float(measures.consecutive_share(gaps.with_gaps(lists)).first()["share"])))
            rows += [(order, "", collection, f"in_runs_of_{r.least_run}", float(r.share)) for r in measures.policy_share(gaps.find_runs(lists)).collect()]
            continue
        new = next(forward.intersections(8, ("url" if forward.pages else "lang_text",)))[1] if order == "intersection" else forward.order(order)
        rows += [(order, "", collection, metric, share) for metric, share in forward.shares(new).items()]
    return _long(spark, rows)


def space_matrix(
    spark: SparkSession, sf_dir: str, least: int = 128, codecs: tuple[str, ...] = MAIN, orders: tuple[str, ...] | None = None, with_headers: bool = False,
    collection: str = "documents", size: int = BLOCK, **options,
) -> DataFrame:
    """Bits a number and bytes, by order and coder. size: tokens in a block; a number above all lists' lengths packs whole lists."""
    rows = []
    for order in orders or COLLECTION_ORDERS[collection]:
        lists = lists_under(spark, sf_dir, order, least, collection=collection, **(options if order == "intersection" else {}))
        found = {r.codec: r for r in measures.spaces(lists, codecs, order, with_headers, size).collect()}
        for codec in codecs:
            r = found[codec]
            rows += [(order, codec, collection, "bytes", float(r.bytes)), (order, codec, collection, "bits_per_docid", r.bits_per_docid), (order, codec, collection, "blocks", float(r.blocks))]
    return _long(spark, rows)


def decode_matrix(spark: SparkSession, sf_dir: str, least: int = 128, codecs: tuple[str, ...] = MAIN, orders: tuple[str, ...] = ORDERS, asked: bool = True) -> DataFrame:
    """Millions of numbers a second, implicit where the coder keeps runs. asked: only lists that the turn log asks for."""
    corpus, rows = corpus_of(spark, sf_dir), []
    big = corpus.vocab.filter(F.col("df") >= least)
    big = big.join(corpus.plan("turn_log").select("term_id").distinct(), "term_id", "left_semi") if asked else big
    lists = written(c.with_ids(corpus.raw, written(big, "vocab")), "lists")
    for order in orders:
        new = next(Forward(spark, sf_dir, least).intersections(8, ("lang_text",)))[1] if order == "intersection" else corpus_of(spark, sf_dir, order).order
        index = written(encode_index(apply_order(lists, new), codecs, with_tf=False), "index")
        runs = [codec for codec in codecs if codec.startswith("hybrid")]
        rates = {("explicit", r.codec): r.mega_per_s for r in measures.decode_rate(index).collect()}
        rates |= {("implicit", r.codec): r.mega_per_s for r in measures.decode_rate(index.filter(F.col("codec").isin(runs)), "implicit").collect()} if runs else {}
        rows += [(order, codec, mode, "mega_per_s", float(rates[mode, codec])) for codec in codecs for mode in ("explicit", "implicit") if (mode, codec) in rates]
    return _long(spark, rows)


def query_matrix(spark: SparkSession, sf_dir: str, codecs: tuple[str, ...] = MAIN[1:], orders: tuple[str, ...] = ORDERS, algorithms: tuple[str, ...] = ("and", "wand", "block_max", "or"), shard_docs: int = 4096, log: str = "turn_log") -> DataFrame:
    """Milliseconds a query by the range searches, and the cursors' work counters, by order, coder and algorithm."""
    corpus = corpus_of(spark, sf_dir)
    plan = corpus.plan(log)
    asked, n = plan.select("term_id").distinct(), plan.select("query_id").distinct().count()
    rows = []
    for order in orders:
        lists = written(lists_under(spark, sf_dir, order, 2).join(asked, "term_id", "left_semi"), "asked")
        for codec in codecs:
            index = written(encode_index(lists, codec, shard_docs=shard_docs), "index")
            for algorithm in algorithms:
                found = {"and": search.search_and, "or": search.search_or}.get(algorithm) or partial(search.search_wand, block_max=algorithm == "block_max")
                timed = measures.time_queries(lambda: written(found(index, plan, shard_docs=shard_docs), "found"), n, {})  # noqa: B023
                work = search.counters(search.search_raw(index, plan, algorithm, shard_docs=shard_docs)).agg(F.avg("ints_decoded").alias("i"), F.avg("blocks_opened").alias("b")).first()
                rows += [(order, codec, algorithm, "ms_per_query", timed["ms_per_query"]), (order, codec, algorithm, "ints_decoded", float(work.i or 0)), (order, codec, algorithm, "blocks_opened", float(work.b or 0))]
    return _long(spark, rows)


def wand_work(spark: SparkSession, sf_dir: str, **grid) -> DataFrame:
    return query_matrix(spark, sf_dir, algorithms=("wand",), **grid).filter("metric <> 'ms_per_query'")


def cache_sweep(spark: SparkSession, sf_dir: str, grid: tuple[int, ...] = (10, 20, 50, 100, 200, 500), codecs: tuple[str, ...] = ("word9", "hybrid_word"), threshold: int = 8) -> DataFrame:
    """Bytes of the most asked lists and the requests they serve, by number of lists, order and coder. The intersection order
    is built for those lists alone, anew for each number."""
    corpus = corpus_of(spark, sf_dir)
    log = written(c.turn_log(spark, sf_dir, corpus.vocab), "log")
    popular = written(caching.term_popularity(log), "popular")
    rows = []
    for q in grid:
        chosen = popular.filter(F.col("rank") <= q)
        hot = written(corpus.raw.join(chosen.select("term"), "term", "left_semi"), "hot")
        new = c.order_intersection(hot.select("term", "doc_id"), chosen.select("term", F.col("rank").cast("int").alias("rank")), corpus.order, threshold)
        for name, order in (("lang_text", corpus.order), ("intersection", new)):
            lists = written(c.with_ids(c.renumbered(hot, order), corpus.vocab), "lists")
            for codec in codecs:
                rows.append((name, codec, f"top{q}", "bytes", float(measures.space(encode_index(lists, codec, with_tf=False), name).first()["bytes"])))
        rows.append(("", "", f"top{q}", "hit_ratio", float(caching.hit_ratio(log, caching.top_q(popular, [q])).first()["hit_ratio"])))
    return _long(spark, rows)


_OUTSIDE = ("pef", "eliasfano", "interpolative", "gamma", "delta", "golomb", "rice", "pfor", "newpfd", "word16", "rle", "word_rle", "hybrid_word", "hybrid_frame")


def outside_baselines(spark: SparkSession, sf_dir: str, least: int = 128) -> DataFrame:
    """Space of the run-aware coders beside Elias-Fano, partitioned Elias-Fano, interpolative and bit coders."""
    return space_matrix(spark, sf_dir, least, _OUTSIDE, ORDERS[1:])


def order_ablation(
    spark: SparkSession, sf_dir: str, least: int = 128, thresholds: tuple[int | None, ...] = (1, 8, 32, 128, None), rankings: tuple[str, ...] = ("pairs", "length", "popularity"),
    measured_on: tuple[str, ...] = ("residual", "full"), bases: tuple[str, ...] = ("original", "lang_text"),
) -> DataFrame:
    """Share of gaps of one by threshold (None: above all intersections), ranking of lists, what the threshold counts, and base order."""
    found = {}
    for ranking in rankings:
        forward = Forward(spark, sf_dir, least, ranking=ranking)
        for m in thresholds:
            for on in measured_on if m else measured_on[:1]:
                for base, new in forward.intersections(m or 1 << 40, bases, on):
                    found[base, m, ranking, on] = forward.shares(new)["consecutive_share"]
    cells = [(base, m, ranking, on) for base in bases for m in thresholds for ranking in rankings for on in (measured_on if m else measured_on[:1])]
    return _long(spark, [(f"intersection over {x[0]}, M={x[1] or 'infinite'}", "", f"{x[2]},{x[3]}", "consecutive_share", found[x]) for x in cells])


def short_run_ablation(spark: SparkSession, sf_dir: str, least: int = 128, least_runs: tuple[int, ...] = (2, 3, 4, 8)) -> DataFrame:
    """Byte hybrid size by shortest run, by expression; and the word coders with and without short runs."""
    lists = lists_under(spark, sf_dir, "lang_text", least)
    g = written(gaps.with_gaps(lists), "gaps")
    rows = []
    for k in least_runs:
        size = gaps.tokens_of(g, k).agg(F.sum(gaps.vbyte_bytes(F.col("value")) + (F.col("kind") == "run").cast("int")).alias("b")).first()["b"]
        rows.append(("lang_text", HybridVByte.name, f"least_run={k}", "bytes", float(size)))
    for codec in ("word9", "word_rle", "hybrid_word"):
        rows.append(("lang_text", codec, "", "bytes", float(measures.space(encode_index(lists, codec, with_tf=False), "lang_text").first()["bytes"])))
    return _long(spark, rows)


def extensions(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Column lists over sorted rows and graph lists: space of run-aware coders beside word-aligned bitmaps."""
    rows = []
    for name, lists in (("lineitem", c.lineitem_lists(spark, sf_dir)), ("graph", written(c.supplier_graph(spark, sf_dir), "graph"))):
        codecs = ("wah", "vbyte", "pef", "hybrid_vbyte", "hybrid_word", "hybrid_frame")
        found = {r.codec: r.bytes for r in measures.spaces(c.numbered(lists), codecs, name).collect()}
        rows += [(name, codec, "", "bytes", float(found[codec])) for codec in codecs]
    return _long(spark, rows)


def space_breakdown(spark: SparkSession, sf_dir: str, least: int = 128, orders: tuple[str, ...] = ORDERS) -> DataFrame:
    """What the word hybrid wins and loses against the nine-case coder, in bits a number: plain gaps in place of gaps less one, runs, and
    the ends of blocks (against whole lists in one block)."""
    rows, whole = [], 1 << 30
    for order in orders:
        lists = lists_under(spark, sf_dir, order, least)
        bits = lambda codec, size: measures.space(encode_index(lists, codec, size=size, with_tf=False), order).first()["bits_per_docid"]  # noqa: B023, E731
        cells = {f"{codec},{name}": bits(codec, size) for codec in ("word9", "word_rle", "hybrid_word") for name, size in (("blocks", BLOCK), ("whole", whole))}
        plain = measures.space(encode_index(lists, "word9_plain", size=whole, with_tf=False), order).first()["bits_per_docid"]
        rows += [(order, k.partition(",")[0], k.partition(",")[2], "bits_per_docid", v) for k, v in cells.items()]
        rows.append((order, "word9_plain", "whole", "bits_per_docid", plain))
    return _long(spark, rows)


def _small(function, **grid):
    """A workload on a grid that suits small tables, as a registered query."""

    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        return function(spark, sf_dir, **grid)

    run.__doc__ = function.__doc__
    return run


QUERIES = {
    "workload_distributions": _small(distributions, least=8, orders=("original", "random", "lang_text", "intersection")),
    "workload_distributions_pages": _small(distributions, least=8, collection="pages"),
    "workload_distributions_lineitem": _small(distributions, least=8, collection="lineitem"),
    "workload_space": _small(space_matrix, least=8, orders=ORDERS[1:]),
    "workload_space_headers": _small(space_matrix, least=8, codecs=("vbyte", "word9", "hybrid_word"), orders=ORDERS[1:], with_headers=True),
    "workload_space_lineitem": _small(space_matrix, least=8, codecs=("vbyte", "word9", "hybrid_vbyte", "hybrid_word"), collection="lineitem"),
    "workload_space_breakdown": _small(space_breakdown, least=8, orders=ORDERS[1:2]),
    "workload_decode": _small(decode_matrix, least=8, codecs=("vbyte", "hybrid_vbyte"), orders=ORDERS[1:]),
    "workload_queries": _small(query_matrix, codecs=("word9", "hybrid_word"), orders=ORDERS[1:2], algorithms=("and", "or")),
    "workload_queries_passages": _small(query_matrix, codecs=("hybrid_word",), orders=ORDERS[1:2], algorithms=("and",), log="passage_log"),
    "workload_wand_work": _small(wand_work, codecs=("word9", "hybrid_word"), orders=ORDERS[1:]),
    "workload_cache": _small(cache_sweep, grid=(10, 50)),
    "workload_outside_baselines": _small(outside_baselines, least=8),
    "workload_order_ablation": _small(order_ablation, least=8),
    "workload_short_runs": _small(short_run_ablation, least=8, least_runs=(2, 3)),
    "workload_extensions": _small(extensions),
}
