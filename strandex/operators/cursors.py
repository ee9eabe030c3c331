"""Cursors over the coded lists of one shard, and the document-at-a-time searches that use them.

A list is its headers and payloads. next_geq() looks up the block in the headers and opens it only if the answer can lie in
it. An opened block is a pair of arrays of intervals; a coder that keeps runs gives whole runs, so that skipping through
one costs a comparison, and a coder without runs gives intervals of one number.
"""

from __future__ import annotations

import heapq
from dataclasses import dataclass, field

import numpy as np

from strandex.functions.coders import CODERS, RUN_AWARE
from strandex.functions.coders.bytewise import decode_bytes

END = 1 << 62
#: Opened blocks that a list keeps.
KEPT_BLOCKS = 4096


@dataclass
class Work:
    """What a query has cost: integers decoded (a run is one), documents they stand for, and blocks opened."""

    ints: int = 0
    docs: int = 0
    blocks: int = 0
    total: int = 0


@dataclass
class Blocks:
    """One list of a shard. Arrays run over its blocks; last rises."""

    last: np.ndarray
    base: np.ndarray
    n: np.ndarray
    max_tf: np.ndarray
    codec: list[str]
    payload: list[bytes]
    tf: list[bytes | None]
    opened: dict[int, tuple] = field(default_factory=dict)
    freq: dict[int, np.ndarray] = field(default_factory=dict)

    def open(self, b: int) -> tuple[np.ndarray, np.ndarray, np.ndarray | None, int]:
        """(starts, stops, place of each interval's first number, integers) of a block; decoded once a shard."""
        got = self.opened.get(b)
        if got is None:
            if len(self.opened) >= KEPT_BLOCKS:
                self.opened.clear(), self.freq.clear()
            coder = CODERS[self.codec[b]]
            n, base, last = int(self.n[b]), int(self.base[b]), int(self.last[b])
            if coder.name in RUN_AWARE:
                start, stop = coder.intervals(self.payload[b], n, base, last)
            else:
                start = stop = coder.decode(self.payload[b], n, base, last)
            size = stop - start + 1
            got = self.opened[b] = (start, stop, np.cumsum(size) - size, len(start))
        return got

    def tf_at(self, b: int, k: int) -> int:
        got = self.freq.get(b)
        if got is None:
            raw = self.tf[b]
            got = self.freq[b] = decode_bytes(raw) + 1 if raw is not None else np.ones(int(self.n[b]), np.int64)
        return int(got[k])


class Cursor:
    """A place in a list: doc, and stop, the end of the run that doc is in."""

    def __init__(self, blocks: Blocks, work: Work, idf: int = 0, lazy: bool = False):
        self.blocks, self.work, self.idf, self.lazy = blocks, work, idf, lazy
        self.block, self.at, self.doc, self.stop, self.bound = -1, 0, 0, 0, int(blocks.max_tf.max()) * idf
        self.seen = 0
        work.total += len(blocks.last)

    def _open(self, b: int) -> None:
        self.block = b
        self.starts, self.stops, self.places, n = self.blocks.open(b)
        self.work.blocks += 1
        self.seen = 0
        if not self.lazy:
            self.work.ints += n
            self.work.docs += int(self.blocks.n[b])

    def next_geq(self, d: int) -> int:
        if d <= self.doc:
            return self.doc
        if d <= self.stop:  # inside the run that was reached before
            self.doc = d
            return d
        last = self.blocks.last
        b = self.block if self.block >= 0 and last[self.block] >= d else int(np.searchsorted(last, d))
        if b >= len(last):
            self.doc = self.stop = END
            return END
        if b != self.block:
            self._open(b)
        self.at = int(np.searchsorted(self.stops, d))
        if self.lazy and self.at >= self.seen:
            self.work.ints += self.at + 1 - self.seen
            self.work.docs += int(self.places[self.at] - (self.places[self.seen] if self.seen < len(self.places) else 0)) + 1
            self.seen = self.at + 1
        self.doc = max(d, int(self.starts[self.at]))
        self.stop = int(self.stops[self.at])
        return self.doc

    def tf(self) -> int:
        return self.blocks.tf_at(self.block, int(self.places[self.at]) + self.doc - int(self.starts[self.at]))

    def block_of(self, d: int) -> int:
        """The block that would hold d, by headers alone."""
        return int(np.searchsorted(self.blocks.last, d))


def intersect(cursors: list[Cursor]) -> list[tuple[int, int]]:
    """Intervals that all lists share; the first list, the rarest one, drives."""
    out: list[tuple[int, int]] = []
    d = cursors[0].next_geq(1)
    while d < END:
        top = max(c.next_geq(d) for c in cursors)
        if top == d:
            stop = min(c.stop for c in cursors)
            if out and out[-1][1] == d - 1:
                out[-1] = (out[-1][0], stop)
            else:
                out.append((d, stop))
            top = stop + 1
        d = cursors[0].next_geq(top) if top < END else END
    return out


def unite(cursors: list[Cursor]) -> list[tuple[int, int]]:
    """Maximal intervals that any list covers: from a run's end to whichever list goes on there, until none does."""
    out = []
    d = min(c.next_geq(1) for c in cursors)
    while d < END:
        end = max(c.stop for c in cursors if c.doc == d)
        grown = True
        while grown:
            grown = False
            for c in cursors:
                if c.next_geq(end + 1) == end + 1:
                    end, grown = c.stop, True
        out.append((d, end))
        d = min(c.doc for c in cursors)
    return out


def top_k(cursors: list[Cursor], k: int, block_max: bool = False) -> list[tuple[int, int]]:
    """The k best (score, doc), ties to the smaller number, skipping what cannot reach them."""
    best: list[tuple[int, int]] = []  # (score, -doc), the worst first
    least = -1
    for c in cursors:
        c.next_geq(1)
    while True:
        cursors.sort(key=lambda c: c.doc)
        total, pivot = 0, -1
        for i, c in enumerate(cursors):
            if c.doc == END:
                break
            total += c.bound
            if total > least:
                pivot = i
                break
        if pivot < 0:
            return sorted(((s, -d) for s, d in best), key=lambda x: (-x[0], x[1]))
        d = cursors[pivot].doc
        while pivot + 1 < len(cursors) and cursors[pivot + 1].doc == d:
            pivot += 1
        if block_max:
            total, far = 0, END
            for c in cursors[: pivot + 1]:
                b = c.block_of(d)
                if b < len(c.blocks.last):
                    total += int(c.blocks.max_tf[b]) * c.idf
                    far = min(far, int(c.blocks.last[b]) + 1)
            if total <= least:
                if pivot + 1 < len(cursors):
                    far = min(far, cursors[pivot + 1].doc)
                far = max(far, d + 1)
                for c in cursors[: pivot + 1]:
                    if far < END:
                        c.next_geq(far)
                    else:
                        c.doc = c.stop = END
                continue
        if cursors[0].doc == d:
            score = sum(c.tf() * c.idf for c in cursors if c.doc == d)
            if len(best) < k:
                heapq.heappush(best, (score, -d))
            elif score > best[0][0]:
                heapq.heapreplace(best, (score, -d))
            if len(best) == k:
                least = best[0][0]
            for c in cursors:
                if c.doc == d:
                    c.next_geq(d + 1)
        else:
            for c in cursors[:pivot]:
                if c.doc < d:
                    c.next_geq(d)
                    break
