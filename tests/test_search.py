"""Cursors and searches against plain sets."""

import random

import numpy as np
import pytest

from strandex.functions.coders import CODERS
from strandex.operators.blocks import block_cuts, decode_index, encode_index, exploded, open_index, write_index
from strandex.operators.cursors import END, Blocks, Cursor, Work, intersect, top_k, unite


def blocks_of(docs, codec, tf=None, size=128):
    docs, base, start, rows = np.array(docs, np.int64), 0, 0, []
    tf = np.ones(len(docs), np.int64) if tf is None else np.array(tf)
    from strandex.functions.coders.bytewise import encode_bytes

    for stop in block_cuts(docs, 0, CODERS[codec].least_run, size, "tokens").tolist():
        part = docs[start:stop]
        rows.append((int(part[-1]), base, len(part), int(tf[start:stop].max()), codec, CODERS[codec].encode(part, base), encode_bytes(tf[start:stop] - 1)))
        base, start = int(part[-1]), stop
    last, bases, n, top, codecs, data, freq = zip(*rows)
    return Blocks(np.array(last), np.array(bases), np.array(n), np.array(top), list(codecs), list(data), list(freq))


@pytest.mark.parametrize("codec", ["vbyte", "word9", "optpfd", "interpolative", "pef", "hybrid_vbyte", "hybrid_word", "hybrid_frame"])
def test_next_geq(codec):
    docs = [5, *range(100, 200), 250]
    c = Cursor(blocks_of(docs, codec), Work())
    assert [c.next_geq(t) for t in (1, 5, 100, 150, 150, 151, 199, 200, 251)] == [5, 5, 100, 150, 150, 151, 199, 250, END]
    rng = np.random.default_rng(1)
    docs = np.cumsum(np.where(rng.random(3000) < 0.6, 1, rng.geometric(0.05, 3000)))
    for lazy in (False, True):
        c, t = Cursor(blocks_of(docs, codec, size=32), Work(), lazy=lazy), 0
        while t <= docs[-1]:
            t += int(rng.integers(0, 60))
            k = np.searchsorted(docs, t)
            assert c.next_geq(t) == (docs[k] if k < len(docs) else END)
        assert c.work.blocks <= c.work.total


def test_union_of_intervals():
    a = [*range(1, 11), *range(20, 26), 40]
    b = [*range(8, 20), 26, *range(41, 46)]
    cursors = [Cursor(blocks_of(x, "hybrid_vbyte"), Work()) for x in (a, b)]
    assert unite(cursors) == [(1, 26), (40, 45)]


@pytest.mark.parametrize("codec", ["vbyte", "hybrid_vbyte", "hybrid_word", "hybrid_frame"])
def test_searches_against_sets(codec):
    rng = random.Random(6)
    for turn in range(25):
        lists = []
        for _ in range(rng.randint(1, 4)):
            docs = set()
            while len(docs) < rng.randint(5, 300):
                at = rng.randint(1, 900)
                docs |= set(range(at, at + rng.choice([1, 1, 5, 40])))
            lists.append(sorted(docs))
        lists.sort(key=len)
        tf = [[rng.randint(1, 6) for _ in x] for x in lists]
        cursors = lambda: [Cursor(blocks_of(x, codec, f, 16), Work(), 100 + 7 * i) for i, (x, f) in enumerate(zip(lists, tf))]  # noqa: B023, E731
        spread = lambda found: [d for a, b in found for d in range(a, b + 1)]
        assert spread(intersect(cursors())) == sorted(set.intersection(*map(set, lists)))
        assert spread(unite(cursors())) == sorted(set.union(*map(set, lists)))
        scores = {}
        for i, (x, f) in enumerate(zip(lists, tf)):
            for d, n in zip(x, f):
                scores[d] = scores.get(d, 0) + n * (100 + 7 * i)
        want = sorted(((s, d) for d, s in scores.items()), key=lambda x: (-x[0], x[1]))[:10]
        assert top_k(cursors(), 10) == want
        assert top_k(cursors(), 10, block_max=True) == want


def test_runs_save_work():
    docs = list(range(1, 50_000))
    work = {}
    for codec in ("vbyte", "hybrid_vbyte"):
        w = Work()
        intersect([Cursor(blocks_of([7, 30_000, 49_000], codec), w), Cursor(blocks_of(docs, codec), w)])
        work[codec] = w
    assert work["hybrid_vbyte"].ints < work["vbyte"].ints and work["hybrid_vbyte"].total < work["vbyte"].total


def test_index_on_disk(spark, tmp_path):
    rows = [(t, d, 1 + d % 3) for t in (1, 2) for d in range(1, 700, t) if d % 97]
    postings = spark.createDataFrame(rows, "term_id int, doc_id long, tf int")
    for codec in ("hybrid_word", "pef"):
        path = f"{tmp_path}/{codec}"
        write_index(encode_index(postings, codec, size=32, shard_docs=256), path)
        index = open_index(spark, path)
        assert sorted(map(tuple, decode_index(index, shard_docs=256).collect())) == sorted(rows)
        runs = decode_index(index, "implicit", shard_docs=256)
        assert sorted(map(tuple, exploded(runs).collect())) == sorted((t, d) for t, d, _ in rows)
        if codec == "hybrid_word":
            assert runs.filter("term_id = 1").count() < 200  # the other list has no runs
        plan = index.filter("shard = 1 AND term_id = 2").select("first_doc")._jdf.queryExecution().toString()
        assert "PartitionFilters: [isnotnull(shard" in plan and "doc_payload" not in plan.split("Physical")[1]


def test_connector_and_functions(spark, tmp_path):
    from strandex.functions.sql import register
    from strandex.sources.connector import register as register_source

    register(spark), register_source(spark)
    rows = [(t, d, 1) for t in (1, 2) for d in (*range(1, 60), 80)]
    write_index(encode_index(spark.createDataFrame(rows, "term_id int, doc_id long, tf int"), "hybrid_vbyte"), f"{tmp_path}/i")
    found = spark.read.format("strandex").load(f"{tmp_path}/i").filter("term_id = 2").orderBy("start").collect()
    assert [(r.start, r.stop) for r in found] == [(1, 59), (80, 80)]
    one = spark.sql("SELECT run_decode('hybrid_word', run_encode('hybrid_word', array(3L, 4L, 9L)), 3L) AS d, run_size('vbyte', array(1L, 200L)) AS s").first()
    assert one.d == [3, 4, 9] and one.s == 24
    runs = spark.sql("SELECT * FROM run_intervals('hybrid_vbyte', X'05000A', 11L)").collect()
    assert [(r.start, r.stop) for r in runs] == [(5, 5), (6, 15)]
    assert spark.sql("SELECT header FROM run_explain(X'3C5C02C4BD191418') ORDER BY word_no").collect()[1][0] == 11


def test_empty_and_unknown(spark):
    from strandex.operators import search

    empty = spark.createDataFrame([], "term_id int, doc_id long, tf int")
    assert encode_index(empty, "hybrid_frame").count() == 0
    vocab = spark.createDataFrame([("a", 1, 2), ("b", 2, 1)], "term string, term_id int, df long")
    log = spark.createDataFrame([(1, "a"), (1, "zz"), (2, "a"), (2, "a"), (3, "zz")], "query_id long, term string")
    plan = search.plan_queries(log, vocab, 10)
    postings = spark.createDataFrame([(1, 4, 1), (1, 5, 2), (2, 5, 1)], "term_id int, doc_id long, tf int")
    index = encode_index(postings, "hybrid_vbyte")
    assert [tuple(r) for r in search.search_and(index, plan).collect()] == [(2, 4, 5)]
    assert sorted(tuple(r) for r in search.search_or(index, plan).collect()) == [(1, 4, 5), (2, 4, 5)]
    with pytest.raises(ValueError):
        encode_index(postings, "nothing")


def _random_index(spark, rng, codec, n_docs, shard_docs):
    """Lists with runs, rare and common ones, over several shards; queries with missing terms."""
    lists = {}
    for term in range(1, 9):
        docs, want = set(), rng.choice([3, 40, 400])
        while len(docs) < want:
            at = rng.randint(1, n_docs)
            docs |= set(range(at, min(n_docs, at + rng.choice([0, 0, 4, 60])) + 1))
        lists[term] = {d: rng.choice([1, 1, 1, 2, 3, 9]) for d in docs}
    rows = [(t, d, f) for t, x in lists.items() for d, f in x.items()]
    index = encode_index(spark.createDataFrame(rows, "term_id int, doc_id long, tf int"), codec, size=8, shard_docs=shard_docs)
    queries = {q: sorted(rng.sample(range(1, 9), rng.randint(1, 4))) for q in range(1, 25)}
    plan = [(q, t, 100 + 13 * t, p, len(ts) + (q % 7 == 0), len(ts)) for q, ts in queries.items() for p, t in enumerate(ts, 1)]
    return lists, queries, index, spark.createDataFrame(plan, "query_id long, term_id int, idf long, pos int, n_terms int, n_known int")


@pytest.mark.parametrize("codec,range_docs", [("hybrid_word", 64), ("word9", 300), ("hybrid_frame", 1 << 15), ("vbyte", 17)])
def test_ranges_against_sets(spark, codec, range_docs, monkeypatch):
    from strandex.operators import search

    rng = random.Random(range_docs)
    n_docs, shard_docs = 2000, 600
    lists, queries, index, plan = _random_index(spark, rng, codec, n_docs, shard_docs)
    index = index.persist()
    spread = lambda rows: {q: [d for r in sorted(rows) if r.query_id == q for d in range(r.start, r.stop + 1)] for q in queries}
    unions = {q: sorted(set().union(*(lists[t] for t in ts))) for q, ts in queries.items()}
    both = {q: sorted(set.intersection(*(set(lists[t]) for t in ts))) if q % 7 else [] for q, ts in queries.items()}
    options = {"shard_docs": shard_docs, "range_docs": range_docs}
    found = search.search_or(index, plan, **options).collect()
    assert spread(found) == unions
    for q in queries:  # maximal
        own = sorted((r.start, r.stop) for r in found if r.query_id == q)
        assert all(b[0] > a[1] + 1 for a, b in zip(own, own[1:]))
    assert spread(search.search_and(index, plan, **options).collect()) == both
    best = {}
    for q, ts in queries.items():
        score = {}
        for t in ts:
            for d, f in lists[t].items():
                score[d] = score.get(d, 0) + f * (100 + 13 * t)
        best[q] = sorted(((-s, d) for d, s in score.items()))[:3]
    for block_max in (False, True):
        got = {q: [] for q in queries}
        for r in sorted(search.search_wand(index, plan, 3, block_max, **options).collect(), key=lambda r: r.rank):
            got[r.query_id].append((-r.score, r.doc_id))
        assert got == best
    monkeypatch.setattr(search, "QUERY_BATCH", 7)
    assert spread(search.search_or(index, plan, **options).collect()) == unions
    assert spread(search.cursor_search(index, plan, "and", shard_docs=shard_docs, lazy=True).collect()) == both


def test_interval_arrays():
    from strandex.operators.ranges import cut, join

    rng = random.Random(8)
    for _ in range(200):
        sets = [{a + k for a in rng.sample(range(1, 60), rng.randint(0, 6)) for k in range(rng.randint(1, 9))} for _ in range(2)]
        pairs = []
        for s in sets:
            x = np.array(sorted(s), np.int64)
            pairs.append(join(x, x))
        spread = lambda p: [d for a, b in zip(*p) for d in range(a, b + 1)]
        assert spread(cut(*pairs)) == sorted(sets[0] & sets[1])
        assert spread(join(*(np.concatenate(x) for x in zip(*pairs)))) == sorted(sets[0] | sets[1])


def test_bounds_close_blocks(spark):
    """Blocks that cannot reach the best are not opened, by headers alone and by blocks."""
    from strandex.operators import search

    rows = [(1, d, 50 if d % 97 == 0 else 1) for d in range(1, 4001)] + [(2, d, 1) for d in range(1, 4001, 3)]
    index = encode_index(spark.createDataFrame(rows, "term_id int, doc_id long, tf int"), "vbyte", size=16, shard_docs=4000)
    plan = spark.createDataFrame([(1, 1, 100, 1, 2, 2), (1, 2, 100, 2, 2, 2)], "query_id long, term_id int, idf long, pos int, n_terms int, n_known int")
    bounds = {r.term_id: (r.most, r.kth) for r in search._list_bounds(index, plan, 10).collect()}
    assert bounds == {1: (50, 50), 2: (1, 1)}
    import pandas as pd

    need = search._least_frequencies(pd.DataFrame({"query_id": [1, 1], "term_id": [1, 2], "idf": [100, 100], "most": [50, 1]}), pd.Series({1: 5000}))
    assert dict(zip(need.term_id, need.need)) == {1: 49, 2: 0}
    best = search.search_wand(index, plan, 10, shard_docs=4000).collect()
    assert [r.doc_id for r in sorted(best, key=lambda r: r.rank)] == sorted([97 * i for i in range(1, 42)], key=lambda d: (-(50 + (d % 3 == 1)), d))[:10]


def test_intervals_leave_a_task_in_bounded_pieces(monkeypatch):
    """What a task of the range search holds of its result does not grow with the number of queries."""
    import pyarrow as pa

    from strandex.operators import ranges

    monkeypatch.setattr(ranges, "TOLD_ROWS", 100)
    docs = np.arange(1, 601, 2)
    kinds = {"shard": pa.int32(), "part": pa.int32(), "term_id": pa.int32(), "base": pa.int64(), "first_doc": pa.int64(), "last_doc": pa.int64(), "n_docs": pa.int64(), "max_tf": pa.int32(), "codec": pa.string(), "doc_payload": pa.binary()}
    row = dict(zip(kinds, ([0], [0], [1], [0], [1], [int(docs[-1])], [len(docs)], [1], ["vbyte"], [CODERS["vbyte"].encode(docs, 0)])))
    batch = pa.RecordBatch.from_arrays([pa.array(row[k], t) for k, t in kinds.items()], list(kinds))
    queries = [(q, [1], [1], True) for q in range(7)]
    told = list(ranges.searcher(queries, "or", 0, 1024, 1024, np.zeros(7, np.int64), {})(iter([batch])))
    assert sum(x.num_rows for x in told) == 7 * len(docs) and max(x.num_rows for x in told) < 100 + len(docs)


def test_pairs_of_query_and_document_are_not_moved(spark, sf):
    """The relational searches deal postings, never the pairs that a join with the queries makes of them."""
    from strandex.operators import search
    from strandex.plans.queries import corpus_of

    corpus = corpus_of(spark, sf)
    for found in (search.and_relational, search.or_relational):
        plan = found(corpus.asked(), corpus.plan())._jdf.queryExecution().executedPlan().toString()
        assert "hashpartitioning(doc_id" in plan and "hashpartitioning(query_id" not in plan


def test_searches_ask_for_every_hundredth_conversation(spark, sf):
    from strandex.plans import collections as c
    from strandex.plans.queries import QUERIES, corpus_of

    vocab = corpus_of(spark, sf).vocab
    asked = {r.query_id for r in c.search_log(spark, sf, vocab).collect()}
    assert asked == {r.query_id for r in c.turn_log(spark, sf, vocab).collect() if r.query_id // 1000 % 100 == 0}
    assert {r.query_id for r in QUERIES["or_docs"](spark, sf).select("query_id").distinct().collect()} == asked
