"""Windows over lists, chunk by chunk, against plain loops."""

import random

import pytest

from strandex.operators import gaps, search
from strandex.operators.blocks import encode_index, headers


def _runs(docs):
    out = []
    for d in sorted(docs):
        if out and out[-1][1] == d - 1:
            out[-1][1] = d
        else:
            out.append([d, d])
    return [tuple(x) for x in out]


def _tokens(docs, least):
    plain, before = [], 0
    for d in sorted(docs):
        plain.append((d - before, d))
        before = d
    out, i = [], 0
    while i < len(plain):
        j = i
        while j < len(plain) and plain[j][0] == 1:
            j += 1
        if j - i >= least:
            out.append(("run", j - i, plain[j - 1][1], j - i))
            i = j
        else:
            for k in range(i, max(j, i + 1)):
                out.append(("gap", plain[k][0], plain[k][1], 1))
            i = max(j, i + 1)
    return out


@pytest.fixture(scope="module")
def lists():
    rng = random.Random(2)
    out = {1: set(range(1, 200)), 2: {500}, 3: set(range(33, 49)) | {60}}
    for t in range(4, 9):
        docs = set()
        while len(docs) < rng.choice([20, 120]):
            at = rng.randint(1, 400)
            docs |= set(range(at, at + rng.choice([1, 1, 2, 5, 40])))
        out[t] = docs
    return out


@pytest.mark.parametrize("chunk", [1, 16, 1 << 20])
def test_chunks_do_not_show(spark, lists, chunk, monkeypatch):
    monkeypatch.setattr(gaps, "CHUNK", chunk)
    rows = spark.createDataFrame([(t, d) for t, x in lists.items() for d in x], "term_id int, doc_id long").persist()
    got = {}
    for r in gaps.find_runs(rows).collect():
        assert r.n == r.stop - r.start + 1
        got.setdefault(r.term_id, []).append((r.start, r.stop))
    assert {t: sorted(x) for t, x in got.items()} == {t: _runs(x) for t, x in lists.items()}
    plain = gaps.with_gaps(rows)
    for t, x in lists.items():
        ordered = sorted(x)
        want = {d: d - b for b, d in zip([0, *ordered], ordered)}
        assert {r.doc_id: r.gap for r in plain.filter(f"term_id = {t}").collect()} == want
    for least in (1, 3, 30):
        told = {}
        for r in gaps.tokens_of(plain, least).collect():
            told.setdefault(r.term_id, []).append((r.seq, r.kind, r.value, r.last_doc, r.n_docs))
        for t, x in lists.items():
            assert [y[1:] for y in sorted(told[t])] == _tokens(x, least) and [y[0] for y in sorted(told[t])] == list(range(1, len(told[t]) + 1))


@pytest.mark.parametrize("chunk", [16, 1 << 20])
def test_lookups_and_interval_searches(spark, lists, chunk, monkeypatch):
    monkeypatch.setattr(gaps, "CHUNK", chunk)
    rows = spark.createDataFrame([(t, d, 1) for t, x in lists.items() for d in x], "term_id int, doc_id long, tf int").persist()
    index = encode_index(rows, "vbyte", size=8).persist()
    ends = {}
    for r in headers(index).collect():
        ends.setdefault(r.term_id, []).append((r.last_doc, r.block_no))
    targets = spark.createDataFrame([(t, d) for t in lists for d in range(1, 470, 3)], "term_id int, d long")
    for r in search.next_geq_lookup(index, targets).collect():
        assert r.block == min((b for e, b in ends[r.term_id] if e >= r.d), default=None)
    queries = {1: [1, 3], 2: [2, 4], 3: [4, 5, 6], 4: [7]}
    plan = spark.createDataFrame([(q, t, i + 1, len(ts), len(ts)) for q, ts in queries.items() for i, t in enumerate(ts)], "query_id long, term_id int, pos int, n_terms int, n_known int")
    for found, many in ((search.and_intervals(rows, plan), set.intersection), (search.or_intervals(rows, plan), set.union)):
        got = {q: [] for q in queries}
        for r in found.collect():
            got[r.query_id].append((r.start, r.stop))
        assert {q: sorted(x) for q, x in got.items()} == {q: _runs(many(*(lists[t] for t in ts))) for q, ts in queries.items()}


def test_running_totals(spark):
    from pyspark.sql import functions as F

    from strandex.operators.ranks import running_total

    rng = random.Random(1)
    values = [(i, rng.randint(0, 50)) for i in range(500)]
    got = running_total(spark.createDataFrame(values, "i long, v long"), [F.desc("i")], F.col("v"), "upto").collect()
    total = {i: sum(v for j, v in values if j >= i) for i, _ in values}
    assert {r.i: r.upto for r in got} == total
