"""Searches range by range: the blocks of a shard stream by in order of their numbers, and all queries of a batch meet one range
of numbers at a time, as arrays.

A task holds the blocks that overlap one range of RANGE_DOCS numbers, never a whole shard, and decodes those that a query can
need, all of one coder in one pass. What is carried from range to range is small: an open interval, or the k best, a query.

and: the queries' lists are cut against each other as intervals, the spans of their blocks first, so that blocks whose
neighbours are missing in another list stay closed. or: intervals are sorted and joined. wand: with the k-th best score as
threshold, lists whose bounds together stay under it lend no candidates, and candidates that the bounds of the other lists
cannot lift over it go before those are looked up. block_max: bounds are taken by block, for candidates and for the choice of
the blocks that are opened.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa

from strandex.functions.coders import CODERS
from strandex.functions.coders.bytewise import decode_bytes

#: Numbers in a range. A task holds the asked lists' postings of so many documents.
RANGE_DOCS = 1 << 15
FOUND = "shard int, query_id long, start long, stop long, score long"
_NAMES = [x.split()[0] for x in FOUND.split(", ")]
_NONE = np.zeros(0, np.int64)
#: Intervals that a task holds before it passes them on, whatever the number of queries.
TOLD_ROWS = 1 << 18


def cut(a: tuple[np.ndarray, np.ndarray], b: tuple[np.ndarray, np.ndarray]) -> tuple[np.ndarray, np.ndarray]:
    """What two lists of disjoint rising intervals share."""
    first = np.searchsorted(b[1], a[0])
    n = np.maximum(np.searchsorted(b[0], a[1], side="right") - first, 0)
    of = np.repeat(np.arange(len(n)), n)
    at = np.arange(len(of)) - np.repeat(np.cumsum(n) - n, n) + first[of]
    return np.maximum(a[0][of], b[0][at]), np.minimum(a[1][of], b[1][at])


def join(start: np.ndarray, stop: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Maximal intervals of any intervals; those that touch are one."""
    if not len(start):
        return start, stop
    order = np.argsort(start, kind="stable")
    start, far = start[order], np.maximum.accumulate(stop[order])
    new = np.append(True, start[1:] > far[:-1] + 1)
    return start[new], far[np.append(new[1:], True)]


class Range:
    """The blocks of the asked lists that overlap the numbers low to high of a shard."""

    def __init__(self, rows: pa.Table, low: int, high: int):
        get = lambda name: rows.column(name).to_numpy()
        term, first = get("term_id"), get("first_doc")
        order = np.lexsort((first, term))
        self.rows, self.low, self.high = rows.take(pa.array(order)), low, high
        self.first, self.last, self.max_tf, self.n, self.base = first[order], *(get(x)[order] for x in ("last_doc", "max_tf", "n_docs", "base"))
        terms, at = np.unique(term[order], return_index=True)
        self.blocks = dict(zip(terms.tolist(), zip(at.tolist(), [*at[1:].tolist(), len(term)])))
        self.codec = self.rows.column("codec").to_pylist()
        self.opened = 0

    def _by_codec(self, wanted: np.ndarray) -> Iterator[tuple]:
        for codec in dict.fromkeys(self.codec):
            at = np.array([i for i in wanted.tolist() if self.codec[i] == codec], np.int64)
            yield CODERS[codec], at, self.rows.column("doc_payload").take(pa.array(at)).to_pylist()

    def _placed(self, block: np.ndarray, *values: np.ndarray) -> list[np.ndarray]:
        """Values by block, each with the place where a block's begin in offsets."""
        order = np.argsort(block, kind="stable")
        self.offsets = np.append(0, np.cumsum(np.bincount(block, minlength=len(self.first))))
        return [v[order] for v in values]

    def open_intervals(self, wanted: np.ndarray) -> None:
        parts = []
        for coder, at, data in self._by_codec(wanted):
            n = self.n[at]
            start, stop = coder.intervals_many(data, n, self.base[at])
            block = at[np.searchsorted(np.cumsum(n), np.cumsum(stop - start + 1))]
            within = (stop >= self.low) & (start <= self.high)
            parts.append((block[within], np.maximum(start, self.low)[within], np.minimum(stop, self.high)[within]))
        block, start, stop = (np.concatenate(x) for x in zip(*parts)) if parts else (_NONE,) * 3
        self.start, self.stop = self._placed(block, start, stop)
        self.opened += len(wanted)

    def open_postings(self, wanted: np.ndarray) -> None:
        parts = []
        for coder, at, data in self._by_codec(wanted):
            n = self.n[at]
            docs = coder.decode_many(data, n, self.base[at])
            raw = self.rows.column("tf_payload").take(pa.array(at)).to_pylist()
            if all(f is not None for f in raw):
                tf = decode_bytes(b"".join(raw)) + 1
            else:
                tf = np.concatenate([decode_bytes(f) + 1 if f is not None else np.ones(k, np.int64) for f, k in zip(raw, n.tolist())] or [_NONE])
            block = np.repeat(at, n)
            within = (docs >= self.low) & (docs <= self.high)
            parts.append((block[within], docs[within], tf[within]))
        block, docs, tf = (np.concatenate(x) for x in zip(*parts)) if parts else (_NONE,) * 3
        self.docs, self.tf = self._placed(block, docs, tf)
        self.opened += len(wanted)

    def of(self, values: np.ndarray, term: int) -> np.ndarray:
        a, b = self.blocks[term]
        return values[self.offsets[a] : self.offsets[b]]

    def spans(self, term: int) -> tuple[np.ndarray, np.ndarray]:
        a, b = self.blocks[term]
        return self.first[a:b], self.last[a:b]


def _touched(spans: tuple[np.ndarray, np.ndarray], by: tuple[np.ndarray, np.ndarray]) -> np.ndarray:
    """Which spans meet one of the intervals."""
    return np.searchsorted(by[0], spans[1], side="right") > np.searchsorted(by[1], spans[0])


def find_and(r: Range, queries: list[tuple]) -> Iterator[tuple[int, np.ndarray, np.ndarray]]:
    live, need = [], np.zeros(len(r.first), bool)
    for k, (_, terms, _, known) in enumerate(queries):
        if not known or not all(t in r.blocks for t in terms):
            continue
        both = join(*r.spans(terms[0]))
        for t in terms[1:]:
            both = cut(both, join(*r.spans(t)))
        if len(both[0]):
            live.append(k)
            for t in terms:
                a, b = r.blocks[t]
                need[a:b] |= _touched(r.spans(t), both)
    r.open_intervals(np.flatnonzero(need))
    lists: dict[int, tuple[np.ndarray, np.ndarray]] = {}
    for k in live:
        both = None
        for t in queries[k][1]:
            if t not in lists:
                lists[t] = r.of(r.start, t), r.of(r.stop, t)
            both = lists[t] if both is None else cut(both, lists[t])
            if not len(both[0]):
                break
        if len(both[0]):
            yield k, *join(*both)


def find_or(r: Range, queries: list[tuple]) -> Iterator[tuple[int, np.ndarray, np.ndarray]]:
    r.open_intervals(np.arange(len(r.first)))
    lists = {t: (r.of(r.start, t), r.of(r.stop, t)) for t in r.blocks}
    for k, (_, terms, _, _) in enumerate(queries):
        held = [lists[t] for t in terms if t in lists]
        if held:
            start, stop = join(np.concatenate([a for a, _ in held]), np.concatenate([b for _, b in held]))
            if len(start):
                yield k, start, stop


def _bounds_near(r: Range, a: int, b: int, other: int) -> np.ndarray:
    """For the blocks a to b, the largest max_tf among the other list's blocks that overlap them, 0 where none does."""
    c, d = r.blocks[other]
    lo = np.searchsorted(r.last[c:d], r.first[a:b])
    hi = np.searchsorted(r.first[c:d], r.last[a:b], side="right")
    edges = np.minimum(np.stack((lo, np.maximum(lo, hi)), axis=1).ravel(), d - c)
    most = np.maximum.reduceat(np.append(r.max_tf[c:d], 0), edges)[::2]
    return np.where(hi > lo, most, 0)


def find_top(r: Range, queries: list[tuple], best: dict[int, tuple[np.ndarray, np.ndarray]], seeds: np.ndarray, list_tf: dict[int, int], k_best: int, block_max: bool) -> None:
    """Moves the k best of every query, (scores, numbers) in best, on by one range.

    seeds: scores that the k best of a query are known to reach; list_tf: the largest frequency of each list."""
    live, need = [], np.zeros(len(r.first), bool)
    for k, (_, terms, idfs, _) in enumerate(queries):
        held = [(t, i, list_tf[t] * i) for t, i in zip(terms, idfs) if t in r.blocks]
        if not held:
            continue
        least = max(int(seeds[k]) - 1, int(best[k][0][-1]) if k in best and len(best[k][0]) == k_best else -1)
        if sum(x[2] for x in held) <= least:
            continue
        live.append((k, held, least))
        for t, i, _ in held:
            a, b = r.blocks[t]
            if block_max and least >= 0:
                most = r.max_tf[a:b] * i
                for u, j, _ in held:
                    if u != t:
                        most = most + _bounds_near(r, a, b, u) * j
                need[a:b] |= most > least
            else:
                need[a:b] = True
    r.open_postings(np.flatnonzero(need))
    for k, held, least in live:
        held.sort(key=lambda x: -x[2])
        # From the list with the smallest bound on: what the lists from here to the end can add.
        rest = np.append(np.cumsum([x[2] for x in held][::-1])[::-1], 0)
        lead = next((n for n in range(len(held) + 1) if rest[n] <= least), len(held))
        docs = np.concatenate([r.of(r.docs, t) for t, _, _ in held[:lead]])
        score = np.concatenate([r.of(r.tf, t) * i for t, i, _ in held[:lead]])
        if lead > 1:
            docs, at = np.unique(docs, return_inverse=True)
            score = np.bincount(at, weights=score, minlength=len(docs)).astype(np.int64)
        if block_max and least >= 0 and lead < len(held):
            near = np.zeros(len(docs), np.int64)
            for t, i, _ in held[lead:]:
                a, b = r.blocks[t]
                at = np.minimum(np.searchsorted(r.last[a:b], docs), b - a - 1)
                near += np.where((r.first[a:b][at] <= docs) & (docs <= r.last[a:b][at]), r.max_tf[a:b][at] * i, 0)
            keep = score + near > least
            docs, score = docs[keep], score[keep]
        for n in range(lead, len(held)):
            keep = score + rest[n] > least
            docs, score = docs[keep], score[keep]
            t, i, _ = held[n]
            d, f = r.of(r.docs, t), r.of(r.tf, t)
            if len(d) and len(docs):
                at = np.minimum(np.searchsorted(d, docs), len(d) - 1)
                score = score + np.where(d[at] == docs, f[at] * i, 0)
        keep = score > least
        docs, score = docs[keep], score[keep]
        if not len(docs):
            continue
        if k in best:
            score, docs = np.concatenate((best[k][0], score)), np.concatenate((best[k][1], docs))
        if len(docs) > 4 * k_best:  # all that tie with the k-th best stay for the sort
            level = np.partition(score, len(score) - k_best)[len(score) - k_best]
            score, docs = score[score >= level], docs[score >= level]
        top = np.lexsort((docs, -score))[:k_best]
        best[k] = score[top], docs[top]


def _ranges(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple[int, int, pa.Table]]:
    """(shard, range, rows) of batches sorted by shard and range."""
    held, key = [], None
    for batch in batches:
        if not batch.num_rows:
            continue
        keys = np.stack((batch.column(0).to_numpy(), batch.column(1).to_numpy()))
        edges = [0, *(np.flatnonzero((np.diff(keys) != 0).any(axis=0)) + 1).tolist(), batch.num_rows]
        for a, b in zip(edges, edges[1:]):
            here = int(keys[0, a]), int(keys[1, a])
            if held and here != key:
                yield *key, pa.Table.from_batches(held)
                held = []
            key = here
            held.append(batch.slice(a, b - a))
    if held:
        yield *key, pa.Table.from_batches(held)


def searcher(queries: list[tuple], kind: str, k_best: int, shard_docs: int, range_docs: int, seeds: np.ndarray, list_tf: dict[int, int]):
    """For mapInArrow: rows of FOUND from blocks sorted by shard and range. Intervals are maximal inside their shard."""
    ids = np.array([q[0] for q in queries], np.int64)

    def told(shard: int, k: np.ndarray, start: np.ndarray, stop: np.ndarray, score: np.ndarray | None) -> pa.RecordBatch:
        low, none = shard * shard_docs, pa.nulls(len(k), pa.int64())
        numbers = [pa.array(np.full(len(k), shard), pa.int32()), pa.array(ids[k]), pa.array(start + low), pa.array(stop + low), none if score is None else pa.array(score)]
        return pa.RecordBatch.from_arrays(numbers, _NAMES)

    def run(batches):
        shard, open_, best = None, {}, {}

        def closed() -> Iterator[pa.RecordBatch]:
            if open_:
                k = np.array(list(open_))
                yield told(shard, k, *np.array(list(open_.values()), np.int64).T, None)
            if best:
                size = [len(x[0]) for x in best.values()]
                score, docs = (np.concatenate(x) for x in zip(*best.values()))
                yield told(shard, np.repeat(list(best), size), docs, docs, score)
            open_.clear(), best.clear()

        for number, part, rows in _ranges(batches):
            if number != shard:
                yield from closed()
                shard = number
            r = Range(rows, part * range_docs + 1, (part + 1) * range_docs)
            if kind in ("wand", "block_max"):
                find_top(r, queries, best, seeds, list_tf, k_best, kind == "block_max")
                continue
            out: tuple[list, list, list] = ([], [], [])
            n = 0
            for k, start, stop in (find_and if kind == "and" else find_or)(r, queries):
                before = open_.pop(k, None)
                if before:  # the last interval of the ranges before: it goes on here, or it is done
                    if before[1] + 1 == start[0]:
                        start[0] = before[0]
                    else:
                        start, stop = np.append(before[0], start), np.append(before[1], stop)
                open_[k] = int(start[-1]), int(stop[-1])
                out[0].append(np.full(len(start) - 1, k)), out[1].append(start[:-1]), out[2].append(stop[:-1])
                n += len(start) - 1
                if n >= TOLD_ROWS:
                    yield told(shard, *(np.concatenate(x) for x in out), None)
                    out, n = ([], [], []), 0
            if out[0]:
                yield told(shard, *(np.concatenate(x) for x in out), None)
        yield from closed()

    return run
