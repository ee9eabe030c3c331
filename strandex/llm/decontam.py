"""Benchmark decontamination by q-gram lemma filtering.

Items of the benchmark are cut into overlapping segments. A stretch of text within E edits of a segment of m letters keeps
at least m - Q + 1 - Q * E of its q-grams, all on neighbouring diagonals. So the texts are scanned for the segments'
q-grams, hits are counted in overlapping diagonal bands, and regions that reach the bound are verified by banded alignment.
Texts and items are compared by their letters and digits in lower case.

The benchmark is the query set: it is read in blocks of a bounded number of characters, and each block meets all rows.

Defined cases: a null text is empty and hits nothing; items without letters hit nothing; an item shorter than a segment is one
segment; repeated rows are reported row by row, repeated items each under their id, items without an id under -1; an empty table on either side gives an
empty result; columns beside ids and texts are not read.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from strandex.llm.common import settle, table

Q = 10
SEGMENT, STRIDE = 64, 32
#: One edit in so many letters.
LETTERS_PER_EDIT = 16
#: Characters of the benchmark in a block, and bytes of text scanned at once.
BLOCK_CHARS = 4_000_000
PIECE = 1 << 18
BITMAP_BITS = 23
#: Pairs of a hit and an entry that are held at once.
HITS = 1 << 20
_DROP = bytes(c for c in range(128) if not chr(c).isalnum())
_SAME = bytes(range(256))


def letters(text: str | None) -> bytes:
    return (text or "").lower().encode().translate(_SAME, _DROP)


def qgram_hashes(data: np.ndarray) -> np.ndarray:
    """64-bit hashes of all stretches of Q bytes."""
    a = data.astype(np.uint64)
    two = (a[:-1] << np.uint64(8)) | a[1:]
    four = (two[:-2] << np.uint64(16)) | two[2:]
    eight = (four[:-4] << np.uint64(32)) | four[4:]
    h = eight[: len(data) - Q + 1] * np.uint64(0x9E3779B97F4A7C15)
    h ^= two[Q - 2 :] * np.uint64(0xC2B2AE3D27D4EB4F)
    h ^= h >> np.uint64(32)
    h *= np.uint64(0xD6E8FEB86659FD93)
    return h


def budget(m: int) -> int:
    return m // LETTERS_PER_EDIT


def bound(m: int, edits: int) -> int:
    return max(1, m - Q + 1 - Q * edits)


class Segments:
    """The distinct segments of some items, with a table of their q-grams. items: those that have the segment."""

    def __init__(self, items: list[tuple[int, str]]):
        held: dict[bytes, list[int]] = {}
        for item, raw in items:
            data = letters(raw)
            if len(data) < Q:
                continue
            last = max(0, len(data) - SEGMENT)
            for piece in {data[at : at + SEGMENT] for at in {*range(0, last + 1, STRIDE), last}}:
                held.setdefault(piece, []).append(item)
        self.text, self.items = list(held), [sorted(set(x)) for x in held.values()]
        self.edits, self.least = [], []
        for piece in self.text:
            e = budget(len(piece))
            while e and len(piece) - Q + 1 - Q * e < 1:
                e -= 1
            self.edits.append(e), self.least.append(bound(len(piece), e))
        hashes = [qgram_hashes(np.frombuffer(t, np.uint8)) for t in self.text]
        h = np.concatenate(hashes) if hashes else np.zeros(0, np.uint64)
        seg = np.repeat(np.arange(len(hashes)), [len(x) for x in hashes]) if hashes else np.zeros(0, np.int64)
        off = np.concatenate([np.arange(len(x)) for x in hashes]) if hashes else np.zeros(0, np.int64)
        order = np.argsort(h, kind="stable")
        self.seg, self.off = seg[order].astype(np.int64), off[order].astype(np.int64)
        self.keys, self.first, self.count = np.unique(h[order], return_index=True, return_counts=True)
        self.bitmap = np.zeros(1 << BITMAP_BITS, bool)
        self.bitmap[(self.keys >> np.uint64(64 - BITMAP_BITS)).astype(np.int64)] = True
        self.edits_of, self.least_of = np.array(self.edits, np.int64), np.array(self.least, np.int64)
        self.fewest = int(self.least_of.min()) if len(self.least_of) else 1
        self.width = int(self.edits_of.max()) + 1 if len(self.edits_of) else 1

    def hits(self, data: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Places in data whose q-gram a segment has, and the q-gram's number."""
        places, grams = [], []
        for at in range(0, len(data) - Q + 1, PIECE):
            h = qgram_hashes(data[at : at + PIECE + Q - 1])
            maybe = np.flatnonzero(self.bitmap[(h >> np.uint64(64 - BITMAP_BITS)).astype(np.int64)])
            k = np.searchsorted(self.keys, h[maybe])
            k[k == len(self.keys)] = 0
            good = self.keys[k] == h[maybe]
            places.append(maybe[good] + at), grams.append(k[good])
        return (np.concatenate(places), np.concatenate(grams)) if places else (np.zeros(0, np.int64),) * 2

    def regions(self, places: np.ndarray, grams: np.ndarray) -> Iterator[tuple[int, int, int]]:
        """(segment, lowest diagonal, highest diagonal) of the bands that reach their bound. Places rise.

        A band's hits lie close together, so the places are worked off in stretches that hold HITS pairs of a hit and an
        entry, or a single band's: memory does not grow with the text, also where text and segments repeat a few letters."""
        n = self.count[grams]
        if int(n.sum()) < self.fewest:
            return
        lines = 2 * self.width
        reach = lines + self.width + SEGMENT  # from a band's lowest diagonal to its last hit
        sums = np.append(0, np.cumsum(n))
        top = int(places[-1]) // lines + SEGMENT // lines + 2
        band, from_place = 0, 0
        while band < top:
            if from_place < len(places):  # bands that end before the next hit are empty
                band = max(band, (int(places[from_place]) - reach + SEGMENT) // lines)
            low = int(np.searchsorted(places, band * lines - SEGMENT))
            if low == len(places):
                return
            far = int(np.searchsorted(sums, sums[low] + HITS, side="right")) - 1
            stop = top if far >= len(places) else max(band + 1, (int(places[far]) - reach + SEGMENT) // lines)
            high = int(np.searchsorted(places, stop * lines - SEGMENT + reach))
            yield from self._bands(places[low:high], grams[low:high], n[low:high], lines, band, stop)
            band, from_place = stop, int(np.searchsorted(places, stop * lines - SEGMENT))

    def _bands(self, places: np.ndarray, grams: np.ndarray, n: np.ndarray, lines: int, begin: int, stop: int) -> Iterator[tuple[int, int, int]]:
        """regions() of the bands from begin to before stop."""
        if int(n.sum()) < self.fewest:
            return
        entry = np.repeat(self.first[grams], n) + (np.arange(int(n.sum())) - np.repeat(np.cumsum(n) - n, n))
        seg, off = self.seg[entry], self.off[entry]
        diagonal = np.repeat(places, n) - off
        edits = self.edits_of[seg]
        band = (diagonal + SEGMENT) // lines  # never negative
        # A band has `lines` diagonals and `edits` more of the next one.
        both = np.concatenate((np.arange(len(seg)), np.flatnonzero(((diagonal + SEGMENT) % lines < edits) & (band > 0))))
        of = band[both].copy()
        of[len(seg) :] -= 1
        within = (of >= begin) & (of < stop)
        both, of = both[within], of[within] - begin
        width = stop - begin
        key = np.unique((seg[both] * width + of) * SEGMENT + off[both]) // SEGMENT
        groups, count = np.unique(key, return_counts=True)
        s = groups // width
        enough = count >= self.least_of[s]
        for g, i in zip(groups[enough].tolist(), s[enough].tolist()):
            low = (g % width + begin) * lines - SEGMENT
            yield i, low, low + lines - 1 + self.edits[i]


def banded_distance(pattern: bytes, text: bytes, low: int, high: int, most: int) -> tuple[int, int, int] | None:
    """The best (edits, start, end) of the pattern in text with its diagonals between low and high, give or take the edits;
    None beyond `most` edits."""
    a = max(0, low)
    exact = text.find(pattern, a, max(0, high) + len(pattern))
    if exact >= 0:
        return 0, exact, exact + len(pattern)
    if not most:
        return None
    first, width = low - most, high - low + 2 * most + 1
    far = most + 1
    cost = np.full(width, 0, np.int32)  # row 0: an alignment may start at any text place
    start = first + np.arange(width)
    cost[(start < 0) | (start > len(text))] = far
    # The text from diagonal `first` on, padded where there is none; padding never equals a pattern byte.
    span = width + len(pattern)
    lead = max(0, -first)
    padded = np.zeros(span, np.uint8)
    piece = np.frombuffer(text[max(0, first) : max(0, first + span)], np.uint8)
    padded[lead : lead + len(piece)] = piece[: span - lead]
    ramp = np.arange(width, dtype=np.int32)
    for i, c in enumerate(pattern):
        here = padded[i : i + width]
        swap, swap_start = cost + (here != c), start
        skip = np.append(cost[1:] + 1, far)  # a pattern letter without a text letter
        skip_start = np.append(start[1:], 0)
        new = np.where(skip < swap, skip, swap)
        new_start = np.where(skip < swap, skip_start, swap_start)
        # A text letter without a pattern letter: a running minimum along the row.
        flat = new - ramp
        best = np.minimum.accumulate(flat)
        fresh = np.flatnonzero(np.append(True, flat[1:] < best[:-1]))
        owner = fresh[np.searchsorted(fresh, ramp, side="right") - 1]
        cost, start = (best + ramp).astype(np.int32), new_start[owner]
        if cost.min() > most:
            return None
    k = int(cost.argmin())
    end = min(len(text), first + k + len(pattern))
    return (int(cost[k]), int(max(0, start[k])), end) if cost[k] <= most else None


def original_spans(text: str, spans: list[tuple[int, int]]) -> list[tuple[int, int]]:
    """Places in letters() of a text, as places in the text by code point."""
    ends = np.cumsum([len(letters(c)) for c in text])
    return [(int(np.searchsorted(ends, a, side="right")), int(np.searchsorted(ends, max(a, b - 1), side="right")) + 1) for a, b in spans]


def _scan(items: list[tuple[int, str]]):
    made = []

    def run(batches):
        if not made:
            made.append(Segments(items))
        segments = made[0]
        for batch in batches:
            held, size, out = [], 0, []

            def flush():
                joined = np.frombuffer(b"\0".join(x[2] for x in held) + b"\0", np.uint8)
                starts = np.cumsum([0, *[len(x[2]) + 1 for x in held]])
                places, grams = segments.hits(joined)
                doc = np.searchsorted(starts, places, side="right") - 1
                for d, k, n in zip(*np.unique(doc, return_index=True, return_counts=True)):
                    ident, text, data = held[d]
                    found: dict[int, tuple[int, int, int]] = {}  # segment -> edits and hull of its places
                    for s, low, high in segments.regions(places[k : k + n] - starts[d], grams[k : k + n]):
                        if got := banded_distance(segments.text[s], data, low, high, segments.edits[s]):
                            e, a, b = found.get(s, got)
                            found[s] = min(e, got[0]), min(a, got[1]), max(b, got[2])
                    by_item: dict[int, list[tuple[int, int, int]]] = {}
                    for s, got in found.items():
                        for item in segments.items[s]:
                            by_item.setdefault(item, []).append(got)
                    if by_item:
                        hulls = {item: (min(x[1] for x in got), max(x[2] for x in got)) for item, got in by_item.items()}
                        spans = dict(zip(hulls, original_spans(text.as_py(), list(hulls.values()))))
                        out.extend((ident, item, len(got), sum(x[0] for x in got), *spans[item]) for item, got in sorted(by_item.items()))
                held.clear()

            for ident, text in zip(batch.column(0).to_pylist(), batch.column(1)):
                data = letters(text.as_py())
                if len(data) >= Q:
                    held.append((ident, text, data))
                    size += len(data)
                    if size > 4 * PIECE:
                        flush()
                        size = 0
            if held:
                flush()
            cols = list(zip(*out)) or [()] * 6
            yield pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in cols], ["doc_id", "item_id", "n_segments", "edits", "start", "end"])

    return run


def _blocks(benchmark: DataFrame) -> Iterator[list[tuple[int, str]]]:
    """The benchmark's items, at most BLOCK_CHARS characters at a time, or what a single small bucket of them holds."""
    items = benchmark.select(F.col("item_id").cast("long").alias("i"), F.col("text").cast("string").alias("t")).filter("t IS NOT NULL")
    n = max(1, -(-(items.agg(F.sum(F.length("t"))).first()[0] or 0) // BLOCK_CHARS))
    blocks: list[list[int]] = [[]]
    if n > 1:
        items = settle(items.withColumn("b", F.expr(f"pmod(xxhash64(i, t), {16 * n})")), "items")
        room = BLOCK_CHARS
        for r in items.groupBy("b").agg(F.sum(F.length("t")).alias("c")).orderBy("b").collect():  # 16 rows a block
            if r.c > room and blocks[-1]:
                blocks.append([])
                room = BLOCK_CHARS
            blocks[-1].append(r.b)
            room -= r.c
    for block in blocks:
        chosen = items.filter(F.col("b").isin(block)) if block else items
        yield sorted((-1 if r.i is None else r.i, r.t) for r in chosen.select("i", "t").collect())


def contaminated(docs: DataFrame, benchmark: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, item_id, n_segments, edits, start, end): a row for each document row and item that share a passage.

    n_segments: segments of the item found; edits: their edits; start, end: the hull of the places, in code points of the
    text."""
    rows = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text"))
    out = None
    for items in _blocks(benchmark):
        found = rows.mapInArrow(_scan(items), "doc_id long, item_id long, n_segments long, edits long, start long, end long")
        out = found if out is None else out.unionByName(found)
    return out


def _free_of(items: list[tuple[int, str]], text_at: int):
    scan = _scan(items)

    def run(batches):
        for batch in batches:
            numbered = pa.RecordBatch.from_arrays([pa.array(range(batch.num_rows), pa.int64()), batch.column(text_at).cast(pa.string())], ["doc_id", "text"])
            hit = {x for found in scan([numbered]) for x in found.column(0).to_pylist()}
            yield batch.filter(pa.array([i not in hit for i in range(batch.num_rows)], pa.bool_()))

    return run


def kept_documents(docs: DataFrame, benchmark: DataFrame, text_col: str = "text") -> DataFrame:
    """docs without those that hold a benchmark passage: rows pass the scan, nothing is joined or shuffled."""
    for items in _blocks(benchmark):
        docs = docs.mapInArrow(_free_of(items, docs.columns.index(text_col)), docs.schema)
    return docs


def op5_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The documents that hold passages of the benchmark, by item."""
    return contaminated(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))
