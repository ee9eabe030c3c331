"""Renumbering: worked examples, brute force and the claims about intersections."""

import random

import pytest

from strandex.operators.intersect_order import by_head, order_greedy_path, order_intersection, plan_rules, replay
from strandex.operators.orders import order_sequential, rank_lists

A = [10, 30, 65, 66, 67, 70, 98]
B = [20, 30, 66, 70, 99, 101]
SEQUENTIAL = [10, 30, 65, 66, 67, 70, 98, 20, 99, 101]
DEEPEST_FIRST = [30, 66, 70, 10, 65, 67, 98, 20, 99, 101]


def _tables(spark, lists):
    docs = sorted({d for x in lists for d in x})
    postings = spark.createDataFrame([(f"t{i}", d) for i, x in enumerate(lists) for d in x], "term string, doc_id long")
    ranks = spark.createDataFrame([(f"t{i}", i + 1) for i in range(len(lists))], "term string, rank int")
    base = spark.createDataFrame([(d, i + 1) for i, d in enumerate(docs)], "old_id long, new_id long")
    return postings, ranks, base


def _by_new(order):
    return [r.old_id for r in order.orderBy("new_id").collect()]


def test_worked_examples(spark):
    postings, ranks, base = _tables(spark, [A, B])
    assert _by_new(order_sequential(postings, ranks, base)) == SEQUENTIAL
    assert _by_new(order_intersection(postings, ranks, base, 4)) == SEQUENTIAL
    for m in (1, 3):
        assert _by_new(order_intersection(postings, ranks, base, m)) == DEEPEST_FIRST


def brute(lists, least):
    """The process as told, on sets: residual threshold, tails by length."""
    queue, fixed, out = [(i, list(x)) for i, x in enumerate(lists)], set(), []
    queue = [(i, set(x)) for i, x in queue]
    while queue:
        chain, common = [queue[0]], [queue[0][1] - fixed]
        for item in queue[1:]:
            both = common[-1] & item[1]
            if len(both) < least:
                break
            chain.append(item), common.append(both)
        stop = 1 if len(chain) == 1 else 2
        for depth in range(len(chain), stop - 1, -1):
            new = sorted(common[depth - 1] - fixed)
            out += new
            fixed |= set(new)
        tails = [(i, set(lists[i]) - fixed) for i, _ in (chain if len(chain) > 1 else [])]
        rest = [(i, s - fixed) for i, s in queue[len(chain) :]] + tails
        queue = sorted([(i, s) for i, s in rest if s], key=lambda x: (-len(x[1]), x[0]))
    return out


def test_against_brute_force(spark):
    rng = random.Random(4)
    for least in (1, 2, 5, 99):
        lists = [sorted(rng.sample(range(60), rng.randint(3, 40))) for _ in range(7)]
        sigs = {}
        for d in range(60):
            s = tuple(i + 1 for i, x in enumerate(lists) if d in x)
            if s:
                sigs.setdefault(s, []).append(d)
        rules = plan_rules(sorted((s, len(x)) for s, x in sigs.items()), least)
        placed = {s: replay(s, by_head(rules), len(rules)) for s in sigs}
        keyed = sorted((placed[s][0], -placed[s][1], d) for s, x in sigs.items() for d in x)
        assert [d for *_, d in keyed] == brute(lists, least)


def test_strategies_agree_and_prefixes_are_runs(spark):
    rng = random.Random(8)
    lists = [sorted(rng.sample(range(1, 90), 50)) for _ in range(4)]
    postings, ranks, base = _tables(spark, lists)
    orders = [_by_new(order_intersection(postings, ranks, base, 3, strategy=s)) for s in ("local", "global", "sharded")]
    assert orders[0] == orders[1] == orders[2]
    assert sorted(orders[0]) == sorted({d for x in lists for d in x})
    new = {d: i + 1 for i, d in enumerate(orders[0])}
    common = set(lists[0])
    for x in lists[1:]:
        common &= set(x)
        if len(common) < 3:
            break
        assert sorted(new[d] for d in common) == list(range(1, len(common) + 1))


def test_threshold_above_all_is_sequential(spark):
    rng = random.Random(2)
    lists = [sorted(rng.sample(range(50), 20)) for _ in range(5)]
    postings, ranks, base = _tables(spark, lists)
    for how in ("fifo", "rank"):
        assert _by_new(order_intersection(postings, ranks, base, 10**6, reinsertion=how)) == _by_new(order_sequential(postings, ranks, base))
    full = order_intersection(postings, ranks, base, 2, threshold_on="full")
    assert sorted(_by_new(full)) == sorted({d for x in lists for d in x})


def test_unselected_documents_keep_their_order(spark):
    postings, ranks, base = _tables(spark, [A, B, [1, 2, 3]])
    assert _by_new(order_intersection(postings, ranks.filter("rank <= 2"), base, 1))[-3:] == [1, 2, 3]


def test_list_ranking(spark):
    log = [(1, "a"), (1, "b"), (2, "a"), (2, "b"), (2, "c"), (3, "b"), (3, "c"), (4, "a"), (4, "b")]
    vocab = spark.createDataFrame([("a", 5), ("b", 9), ("c", 7), ("d", 20), ("e", 3)], "term string, df long")
    ranked = rank_lists(spark.createDataFrame(log, "query_id long, term string"), vocab)
    assert [r.term for r in ranked.orderBy("rank").collect()] == ["a", "b", "c", "d", "e"]


def test_errors_and_path():
    with pytest.raises(ValueError):
        plan_rules([((1,), 1)], 0)
    assert order_greedy_path({"x": [1, 3], "y": [2]}, [1, 2, 3]) == [1, 3, 2]
    with pytest.raises(ValueError):
        order_greedy_path({}, list(range(3000)))


def test_auto_keeps_the_order_beyond_the_local_bound(spark, monkeypatch):
    from strandex.operators import intersect_order

    rng = random.Random(5)
    postings, ranks, base = _tables(spark, [sorted(rng.sample(range(1, 90), 50)) for _ in range(4)])
    want = _by_new(order_intersection(postings, ranks, base, 3, strategy="local"))
    monkeypatch.setattr(intersect_order, "LOCAL_SIGNATURES", 3)
    assert _by_new(order_intersection(postings, ranks, base, 3, shard_docs=16)) == want
    with pytest.raises(ValueError):
        order_intersection(postings, ranks, base, 3, threshold_on="full")


@pytest.mark.parametrize("entries", [0, 40, 10**6])
def test_global_rules_with_a_rest_for_the_driver(spark, monkeypatch, entries):
    """The driver plans over no more ranks than it may hold, and the rules are those planned over all of them."""
    from strandex.operators import intersect_order

    rng = random.Random(3)
    sigs = [sorted(rng.sample(range(1, 13), rng.randint(0, 6))) for _ in range(150)] + [[1, 2, 3]] * 9
    weights = {s: sum(tuple(x) == s for x in sigs) for s in map(tuple, sigs) if s}
    table = spark.createDataFrame([(s,) for s in sigs], "sig array<int>")
    want = {least: plan_rules(sorted(weights.items()), least, (3, 7)) for least in (1, 4, 10**6)}
    plan, held = intersect_order.plan_packed, []
    monkeypatch.setattr(intersect_order, "LOCAL_ENTRIES", entries)
    monkeypatch.setattr(intersect_order, "LOOK_AHEAD", 2)
    monkeypatch.setattr(intersect_order, "plan_packed", lambda ranks, *a, **b: held.append(len(ranks)) or plan(ranks, *a, **b))
    for least, rules in want.items():
        assert intersect_order.rules_of(table, least, (3, 7), strategy="auto" if entries == 40 else "global") == rules
    assert all(n <= entries for n in held)


def test_signatures_are_placed_together_as_one_by_one():
    import numpy as np

    from strandex.operators.intersect_order import place

    rng = random.Random(12)
    sigs = [tuple(sorted(rng.sample(range(1, 90), rng.randint(0, 9)))) for _ in range(400)]
    rules = plan_rules([(s, 1) for s in sorted(set(sigs)) if s], 3)[:-5]
    assert len(rules) > 40
    rounds, depths = place(np.array([r for s in sigs for r in s], np.int32), np.array([len(s) for s in sigs]), rules)
    assert list(zip(rounds.tolist(), depths.tolist())) == [replay(s, by_head(rules), len(rules)) for s in sigs]


def test_pieces_of_signatures(monkeypatch):
    """Nothing is lost where batches are cut, and only a single row has more ranks than a piece may have."""
    import pyarrow as pa

    from strandex.operators import intersect_order

    monkeypatch.setattr(intersect_order, "PIECE", 5)
    sigs = [[], [1, 2], [3], [1, 2, 3, 4, 5, 6, 7], [], [2], [1, 2, 3, 4], [9], []]
    batch = pa.RecordBatch.from_arrays([pa.array(range(9)), pa.array(sigs, pa.list_(pa.int32()))], ["id", "sig"])
    got = list(intersect_order.pieces([batch.slice(1), batch.slice(9)], 1))
    assert [x for b in got for x in b.column(1).to_pylist()] == sigs[1:]
    sizes = [intersect_order.unpacked(b.column(1)) for b in got]
    assert all(len(ranks) == n.sum() and (n.sum() <= 5 or len(n) == 1) for ranks, n in sizes)


def test_full_threshold_by_jobs(spark, monkeypatch):
    """The full threshold gives the same rules by jobs on arrays as on the driver, over rewritten tables too."""
    import random

    from strandex.operators import intersect_order as io

    rng = random.Random(3)
    docs = [(sorted(rng.sample(range(1, 8), rng.randint(1, 5))),) for _ in range(120)]
    sigs = spark.createDataFrame(docs, "sig array<int>").coalesce(2)
    monkeypatch.setattr(io, "LOOK_AHEAD", 2)
    for least, pairs in ((30, ()), (9, (2, 3))):
        local = io.rules_of(sigs, least, pairs, threshold_on="full", strategy="local")
        assert io.rules_of(sigs, least, pairs, threshold_on="full", strategy="global") == local
    assert io.rules_of(sigs, 9, (2, 3), strategy="local") != io.rules_of(sigs, 9, (2, 3), threshold_on="full", strategy="local")
