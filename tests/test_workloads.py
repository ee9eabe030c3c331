"""The experiments: every one runs, and their figures move as the methods say."""

import pytest

from strandex.plans import workloads


@pytest.mark.parametrize("name", sorted(workloads.QUERIES))
def test_workloads_run(name, spark, sf):
    rows = workloads.QUERIES[name](spark, sf).collect()
    assert rows and all(r.value is not None and r.value >= 0 for r in rows)


def _cells(df, metric="bits_per_docid"):
    return {(r.doc_order, r.codec): r.value for r in df.collect() if r.metric == metric}


def test_space_by_order(spark, sf):
    """The byte hybrid gains from the content order and again from the intersection order, the plain byte coder from neither."""
    got = _cells(workloads.space_matrix(spark, sf.replace("0.001", "0.01"), least=32, codecs=("vbyte", "hybrid_vbyte", "interpolative")))
    for codec in ("hybrid_vbyte", "interpolative"):
        assert got["original", codec] > got["lang_text", codec] > got["intersection", codec]
    assert abs(got["original", "vbyte"] - got["intersection", "vbyte"]) < 0.3


def test_run_aware_words_on_plain_gaps(spark, sf):
    """On plain gaps and whole lists the run-aware word coders never lose; what blocks and gaps less one are worth is told beside."""
    rows = workloads.space_breakdown(spark, sf.replace("0.001", "0.01"), least=32).collect()
    got = {(r.doc_order, r.codec, r.algorithm): r.value for r in rows}
    for order in workloads.ORDERS:
        assert got[order, "hybrid_word", "whole"] <= got[order, "word_rle", "whole"] <= got[order, "word9_plain", "whole"]
        assert got[order, "hybrid_word", "whole"] <= got[order, "hybrid_word", "blocks"]


def test_long_runs(spark, sf):
    """Sorted column lists: the byte and the word hybrid are below their plain coders. The frame hybrid's short blocks beside runs of 32
    cost about what its runs win on small tables; it is ahead on larger ones (README)."""
    codecs = ("vbyte", "word9", "optpfd", "hybrid_vbyte", "hybrid_word", "hybrid_frame")
    got = _cells(workloads.space_matrix(spark, sf, least=8, codecs=codecs, collection="lineitem", orders=("sorted",)))
    for plain, hybrid in (("vbyte", "hybrid_vbyte"), ("word9", "hybrid_word")):
        assert got["sorted", hybrid] < 0.95 * got["sorted", plain]
    assert got["sorted", "hybrid_frame"] < 1.03 * got["sorted", "optpfd"]


def test_runs_save_wand_work(spark, sf):
    """Runs count once: the run-aware coder decodes fewer integers, and fewer under the intersection order than under the base."""
    small = sf.replace("0.001", "0.01")
    rows = workloads.wand_work(spark, small, codecs=("vbyte", "hybrid_vbyte"), orders=workloads.ORDERS[1:]).collect()
    got = {(r.doc_order, r.codec): r.value for r in rows if r.metric == "ints_decoded"}
    assert got["lang_text", "hybrid_vbyte"] < got["lang_text", "vbyte"]
    assert got["intersection", "hybrid_vbyte"] < got["lang_text", "hybrid_vbyte"]


def test_cache_sweep(spark, sf):
    """The order that is built for the cached lists alone makes them smaller, and more lists serve more requests."""
    rows = workloads.cache_sweep(spark, sf.replace("0.001", "0.01"), grid=(10, 50), codecs=("hybrid_vbyte",)).collect()
    got = {(r.doc_order, r.algorithm, r.metric): r.value for r in rows}
    for q in ("top10", "top50"):
        assert got["intersection", q, "bytes"] < got["lang_text", q, "bytes"]
    assert got["", "top10", "hit_ratio"] < got["", "top50", "hit_ratio"]


def test_shares_of_sorted_arrays(spark, monkeypatch):
    """Runs in chunks and over their edges, and lists that end where the next begins, against the windows."""
    import random

    from strandex.operators import gaps, measures

    monkeypatch.setattr(gaps, "CHUNK", 16)
    monkeypatch.setattr(measures, "CHUNK", 16)
    monkeypatch.setattr(measures, "BUCKET", 50)
    rng = random.Random(3)
    docs = [(d, sorted(rng.sample(range(1, 8), rng.randint(0, 5)) + ([8] if d > 3 else []))) for d in range(1, 101)]
    new = rng.sample(range(1, 101), 100)
    forward = spark.createDataFrame(docs, "old_id long, sig array<int>")
    for ids in (range(1, 101), new):
        order = spark.createDataFrame(list(enumerate(ids, 1)), "old_id long, new_id long")
        lists = spark.createDataFrame([(t, i) for (_, sig), i in zip(docs, ids) for t in sig], "term_id int, doc_id long")
        want = {"consecutive_share": measures.consecutive_share(gaps.with_gaps(lists)).first()["share"]}
        want |= {f"in_runs_of_{r.least_run}": r.share for r in measures.policy_share(gaps.find_runs(lists)).collect()}
        assert measures.order_shares(forward, order, sum(len(s) for _, s in docs)) == want
    assert set(measures.order_shares(forward.limit(0), order, 0).values()) == {0.0}


def test_orders_share_postings(spark, sf):
    """Postings and vocabulary do not depend on the order: they are written once for all corpora of the same tables."""
    from strandex.plans.queries import corpus_of

    a, b = corpus_of(spark, sf, "original"), corpus_of(spark, sf, "random")
    assert a.raw is b.raw and a.vocab is b.vocab and a.order is not b.order


def test_rules_are_planned_once_for_all_bases(spark, sf, monkeypatch):
    """The rules do not depend on the base order, and the shares are those of the lists under each order."""
    from strandex.operators import gaps, measures

    calls, plan = [], workloads.rules_of
    monkeypatch.setattr(workloads, "rules_of", lambda *a, **b: calls.append(a) or plan(*a, **b))
    got = [r.value for r in workloads.order_ablation(spark, sf, least=8, thresholds=(8,), rankings=("length",), measured_on=("residual",)).collect()]
    lists = [workloads.lists_under(spark, sf, "intersection", 8, 8, base=base, ranking="length") for base in ("original", "lang_text")]
    assert got == [measures.consecutive_share(gaps.with_gaps(x)).first()["share"] for x in lists] and len(calls) == 1


def test_coders_share_sorted_lists(spark, sf, monkeypatch):
    """Two coders' blocks from one pass are those of two passes, and decoding rates ask for one index an order."""
    from strandex.operators.blocks import encode_index
    from strandex.plans.queries import corpus_of

    lists, codecs = corpus_of(spark, sf).lists(8), ("vbyte", "hybrid_vbyte")
    rows = lambda index: sorted(map(tuple, index.drop("tf_payload").collect()), key=repr)
    assert rows(encode_index(lists, codecs, with_tf=False)) == rows(encode_index(lists, "vbyte", with_tf=False).union(encode_index(lists, "hybrid_vbyte", with_tf=False)))
    calls = []
    monkeypatch.setattr(workloads, "encode_index", lambda *a, **b: calls.append(a) or encode_index(*a, **b))
    rates = workloads.decode_matrix(spark, sf, least=8, codecs=codecs, orders=("lang_text",)).collect()
    assert [(r.codec, r.algorithm) for r in rates] == [("vbyte", "explicit"), ("hybrid_vbyte", "explicit"), ("hybrid_vbyte", "implicit")] and len(calls) == 1


def test_lists_keep_their_own_numbers(spark):
    """Two suppliers whose names share a hash of 30 bits, and a part, stay two lists; rare lists go by their length."""
    from strandex.operators import measures
    from strandex.plans import collections as c

    lists = spark.createDataFrame([("5849", 7, 1), ("26045", 7, 1), ("26045", 9, 1)], "term string, doc_id long, tf int")
    got = {r.codec: (r.bytes, r.docids, r.blocks) for r in measures.spaces(c.numbered(lists), ("vbyte", "wah"), "graph").collect()}
    assert got == {"vbyte": (3, 3, 2), "wah": (8, 3, 2)}
    assert [tuple(r) for r in c.numbered(lists, 2).orderBy("doc_id").collect()] == [(1, 7, 1), (1, 9, 1)]


def test_sizes_of_many_lists(spark, monkeypatch):
    """Lists that are dealt as arrays and coded together take the bytes of an index, in shards of several chunks, whatever a task holds at once."""
    import random

    from strandex.operators import blocks
    from strandex.operators.blocks import block_sizes, encode_index

    rng = random.Random(5)
    rows = [(t, d) for t in range(1, 60) for d in {x + k for x in rng.sample(range(1, 3000000), rng.choice((1, 3, 40))) for k in range(rng.choice((1, 2, 35, 200)))}]
    lists = spark.createDataFrame([(t, d, 1) for t, d in rows], "term_id int, doc_id long, tf int")
    codecs = ("wah", "vbyte", "pef", "interpolative", "word9", "optpfd", "hybrid_vbyte", "hybrid_word", "hybrid_frame")
    for piece, group, size in ((1 << 19, 1 << 17, 128), (500, 64, 16)):
        monkeypatch.setattr(blocks, "PIECE", piece)
        monkeypatch.setattr(blocks, "GROUP", group)
        want = {codec: [sum(len(r.doc_payload) for r in x), len(rows), len(x)] for codec in codecs for x in [encode_index(lists, codec, size, with_tf=False, shard_docs=1 << 21).collect()]}
        got = {codec: [0, 0, 0] for codec in codecs}
        for r in block_sizes(lists, codecs, size, 1 << 21).collect():
            got[r.codec] = [a + b for a, b in zip(got[r.codec], r[1:])]
        assert got == want
    assert block_sizes(lists.limit(0), codecs).collect() == []


def test_sizes_code_no_list_alone(monkeypatch):
    """Short lists cost time by their number where each is coded by itself: their blocks are coded together."""
    import numpy as np
    import pyarrow as pa

    from strandex.functions.coders.base import Coder
    from strandex.operators import blocks

    alone = blocks.CODERS["word9"].encode(np.array([3, 900]))
    monkeypatch.setattr(Coder, "encode", lambda *a: pytest.fail("a block by itself"))
    rows = pa.RecordBatch.from_arrays([pa.array([t for t in range(500) for _ in (0, 1)]), pa.array([3, 900] * 500)], ["term_id", "doc_id"])
    dealt = sorted((b for b in blocks._dealt(8, 1 << 20)([rows])), key=lambda b: b.column(0)[0].as_py())
    codecs = ("vbyte", "word9", "hybrid_vbyte", "hybrid_word")
    got = {r["codec"]: (r["docids"], r["blocks"], r["bytes"]) for b in blocks._sizer(codecs, 128, 1 << 20)(dealt) for r in b.to_pylist()}
    assert set(got) == set(codecs) and got["word9"] == (1000, 500, 500 * len(alone))


def test_order_ablation_takes_every_factor(monkeypatch):
    """The registered query runs all thresholds, rankings of lists, what the threshold counts, and base orders."""
    planned = []

    class Forward:
        def __init__(self, spark, sf_dir, least, ranking):
            self.ranking = ranking

        def intersections(self, m, bases, on):
            planned.extend((self.ranking, m, on, base) for base in bases)
            return [(base, None) for base in bases]

        def shares(self, order):
            return {"consecutive_share": 0.5}

    monkeypatch.setattr(workloads, "Forward", Forward)
    monkeypatch.setattr(workloads, "_long", lambda spark, rows: rows)
    assert len(workloads.QUERIES["workload_order_ablation"](None, "")) == len(set(planned)) == 54
    assert {x[0] for x in planned} == {"pairs", "length", "popularity"} and {x[2] for x in planned} == {"residual", "full"}
    assert {x[1] for x in planned} == {1, 8, 32, 128, 1 << 40} and {x[3] for x in planned} == {"original", "lang_text"}
