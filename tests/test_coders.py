"""Worked examples to the byte and word, and round trips with every coder."""

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from strandex.functions.bits import expand, runs_of, token_intervals, tokens
from strandex.functions.coders import CODERS
from strandex.functions.coders.bitwise import PartitionedEliasFano
from strandex.functions.coders.bytewise import HybridVByte
from strandex.functions.coders.frames import HybridFrame, OptPatchedFrame, PatchedFrame

MIXED = np.cumsum([98, 112, 5, 68] + [1] * 28 + [13, 1, 9, 1, 4, 1, 8])


def test_word_example():
    assert CODERS["word9"].encode_values(np.array([98, 112, 117, 121])).hex() == "3c5c3af9"


def test_mixed_example():
    assert CODERS["hybrid_vbyte"].encode(MIXED).hex() == "62700544001c0d010901040108"
    assert CODERS["hybrid_word"].encode(MIXED).hex() == "3c5c02c4bd191418"
    assert [len(CODERS[c].encode(MIXED)) for c in ("word_rle", "vbyte")] == [12, 39]


def test_frame_exceptions():
    values = np.full(128, 3)
    values[[5, 40, 41, 120]] = 78, 110, 160, 91
    coder = PatchedFrame()
    width = coder.width(values)
    assert width == 2 and {5, 40, 41, 120} <= set(coder.chain(values, width))
    assert len(coder.chain(values, width)) > 4  # distances above three ask for exceptions in between
    assert len(OptPatchedFrame().encode_values(values)) < len(values)
    for c in ("pfor", "newpfd", "optpfd"):
        assert np.array_equal(CODERS[c].decode_values(CODERS[c].encode_values(values), 128), values)


EDGES = [[], [1], [9], [2**28 - 1], list(range(2, 500, 2)), np.cumsum([2**k for k in range(26)]).tolist()]
EDGES += [list(range(s, s + n)) for n in (2, 3, 27, 28, 29, 31, 32, 33, 55, 56, 57, 84, 127, 128, 129, 2**14) for s in (1, 6)]
EDGES += [[3, *range(10, 10 + n), 10 + n + 5] for n in (2, 3, 27, 28, 29, 31, 32, 33, 56, 57)]


@pytest.mark.parametrize("name", sorted(CODERS))
def test_round_trip(name):
    coder = CODERS[name]
    for docs in EDGES:
        for base in (0, 11):
            a = np.array(docs, np.int64) + base
            data = coder.encode(a, base)
            assert np.array_equal(coder.decode(data, len(a), base), a)
            assert np.array_equal(expand(*coder.intervals(data, len(a), base)), a)


@settings(max_examples=60, deadline=None)
@given(st.lists(st.integers(1, 3000) | st.just(1), min_size=1, max_size=400), st.sampled_from(sorted(CODERS)))
def test_round_trip_random(gaps, name):
    docs = np.cumsum(gaps)
    assert np.array_equal(CODERS[name].decode(CODERS[name].encode(docs), len(docs)), docs)


@settings(max_examples=60, deadline=None)
@given(st.lists(st.integers(1, 300) | st.just(1), min_size=1, max_size=400))
def test_sizes_and_policies(gaps):
    docs = np.cumsum(gaps)
    size = {n: len(CODERS[n].encode(docs)) for n in ("hybrid_word", "word_rle")}
    plain9 = len(CODERS["word9"].encode_values(np.array(gaps)))
    plain_bytes = len(CODERS["rle"].encode(docs)) and sum(1 if g < 128 else 2 for g in gaps)
    assert size["hybrid_word"] <= size["word_rle"] <= plain9
    assert len(CODERS["hybrid_vbyte"].encode(docs)) <= plain_bytes
    assert CODERS["vbyte4"].encode(docs) == CODERS["vbyte"].encode(docs)
    for least in (2, 3, 8):
        coder = HybridVByte(least)
        assert np.array_equal(coder.decode(coder.encode(docs), len(docs)), docs)
        assert np.array_equal(expand(*token_intervals(*tokens(np.array(gaps), least), 0)), docs)


def test_run_thresholds():
    n = lambda c, k: len(CODERS[c].encode(np.arange(6, 6 + k)))
    assert n("hybrid_vbyte", 3) == 3 and n("hybrid_vbyte", 4) == 3  # the first gap is 6; 2 ones stay, 3 become a run
    is_run, value = CODERS["hybrid_frame"].decode_tokens(HybridFrame().encode(np.arange(1, 33)), 32)
    assert is_run.tolist() == [True] and value.tolist() == [32]
    assert not CODERS["hybrid_frame"].decode_tokens(HybridFrame().encode(np.arange(1, 32)), 31)[0].any()
    assert len(CODERS["hybrid_word"].encode(np.arange(1, 29))) == 4  # one word that ends the list
    assert len(CODERS["hybrid_word"].encode(np.arange(1, 28 * 1000 + 1))) == 4  # one count


def test_limits():
    for c in ("word9", "word16", "hybrid_word"):
        with pytest.raises(ValueError):
            CODERS[c].encode(np.array([2**28 + 1]))
    with pytest.raises(ValueError):
        CODERS["vbyte"].encode(np.array([5, 5]))
    with pytest.raises(ValueError):
        CODERS["hybrid_vbyte"].encode(np.array([0, 1]))


def test_optimal_partitions_are_no_larger():
    rng = np.random.default_rng(3)
    for _ in range(10):
        docs = np.cumsum(np.where(rng.random(600) < 0.7, 1, rng.geometric(0.01, 600)))
        best, fixed = PartitionedEliasFano(0.03), CODERS["pef"]
        cost = lambda coder: sum(coder.cost(b - a, int(docs[b - 1]) - (int(docs[a - 1]) if a else 0)) + coder.FIXED for a, b in zip([0, *coder.cuts(docs, 0)], coder.cuts(docs, 0)))
        assert cost(best) <= cost(fixed) * 1.04
        assert np.array_equal(best.decode(best.encode(docs), len(docs)), docs)


def test_runs_of():
    a, b = runs_of(np.array([1, 2, 3, 7, 9, 10]))
    assert a.tolist() == [1, 7, 9] and b.tolist() == [3, 7, 10]


@pytest.mark.parametrize("name", sorted(CODERS))
def test_many_blocks_at_once(name):
    coder, rng = CODERS[name], np.random.default_rng(9)
    lists = [np.cumsum(np.where(rng.random(n) < 0.7, 1, rng.geometric(0.02, n))) + b for n, b in zip((1, 40, 128, 300, 2, 57), (0, 5, 900, 0, 77, 3))]
    bases = np.array([0, 5, 900, 0, 77, 3])
    data, ns = [coder.encode(x, int(b)) for x, b in zip(lists, bases)], np.array([len(x) for x in lists])
    assert np.array_equal(coder.decode_many(data, ns, bases), np.concatenate(lists))
    assert np.array_equal(expand(*coder.intervals_many(data, ns, bases)), np.concatenate(lists))
    assert len(coder.decode_many([], ns[:0], bases[:0])) == 0


@settings(max_examples=60, deadline=None)
@given(st.lists(st.lists(st.integers(1, 3000) | st.just(1), min_size=1, max_size=200), min_size=1, max_size=12), st.sampled_from(sorted(CODERS)))
def test_many_blocks_are_blocks_one_by_one(blocks, name):
    parts, bases = [np.cumsum(gaps) + 100 * k for k, gaps in enumerate(blocks)], 100 * np.arange(len(blocks))
    want = [CODERS[name].encode(p, int(b)) for p, b in zip(parts, bases)]
    data, sizes = CODERS[name].encode_many(np.concatenate(parts), np.array([len(p) for p in parts]), bases)
    assert data == b"".join(want) and sizes.tolist() == [len(w) for w in want]
