"""Coders of 32-bit words: four header bits say how the 28 data bits are shared, first value most significant."""

from __future__ import annotations

from itertools import groupby

import numpy as np

from strandex.functions.bits import bit_lengths, gap_runs
from strandex.functions.coders.base import LIMIT, Coder, RunCoder, rebased

#: Fixed values: (values, bits) of the nine cases, by header.
NINE = ((1, 28), (2, 14), (3, 9), (4, 7), (5, 5), (7, 4), (9, 3), (14, 2), (28, 1))
ONES = 8
#: The slot widths of the sixteen cases, by header.
SIXTEEN = (
    (1,) * 28, (2,) * 7 + (1,) * 14, (1,) * 7 + (2,) * 7 + (1,) * 7, (1,) * 14 + (2,) * 7, (2,) * 14, (4,) + (3,) * 8, (3,) + (4,) * 4 + (3,) * 3, (4,) * 7,
    (5,) * 4 + (4,) * 2, (4,) * 2 + (5,) * 4, (6,) * 3 + (5,) * 2, (5,) * 2 + (6,) * 3, (7,) * 4, (10,) + (9,) * 2, (14,) * 2, (28,),
)


def _check(values: np.ndarray) -> None:
    if len(values) and int(values.max()) >= LIMIT:
        raise ValueError("a value needs more than the 28 data bits of a word")


def _ends(n: int, heads: np.ndarray | None) -> np.ndarray:
    """Where the block of each of n values ends; heads: where blocks begin, one from 0 on if not given."""
    if heads is None:
        return np.full(n, n)
    stops = np.append(heads[1:], n)
    return np.repeat(stops, stops - heads)


def _walked(nexts: np.ndarray) -> np.ndarray:
    """The places that are met from 0 on, going from each to the next."""
    at, n, follow, met = 0, len(nexts), nexts.tolist(), []
    while at < n:
        met.append(at)
        at = follow[at]
    return np.array(met, np.int64)


def nine_cases(values: np.ndarray, heads: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray]:
    """(case, first value) of each word of the greedy packing, of blocks that begin at heads. A block's last word may be partly filled,
    but not one of single bits."""
    _check(values)
    n, bits, end = len(values), bit_lengths(values), _ends(len(values), heads)
    best, place = np.zeros(n, np.int64), np.arange(n)
    for case, (count, width) in enumerate(NINE):
        bad = np.append(0, np.cumsum(bits > width))
        fits = bad[np.minimum(place + count, end)] == bad[:n]
        if case == ONES:
            fits &= place + count <= end
        best[fits] = case
    starts = _walked(np.minimum(place + np.array([c for c, _ in NINE])[best], end))
    return best[starts], starts


def _filled(values: np.ndarray, starts: np.ndarray, count: int, width: int, top: int, end: np.ndarray | None = None) -> np.ndarray:
    """Words whose `count` values of `width` bits begin at starts, the first one ending at bit `top`. end: where the block of each value ends."""
    at = starts[:, None] + np.arange(count)
    part = np.where(at < (len(values) if end is None else end[starts][:, None]), values[np.minimum(at, max(0, len(values) - 1))], 0).astype(np.uint64)
    return np.bitwise_or.reduce(part << (top - width * np.arange(1, count + 1)).astype(np.uint64), axis=1)


def _slots(words: np.ndarray, count: int, width: int, top: int) -> np.ndarray:
    shift = (top - width * np.arange(1, count + 1)).astype(np.uint64)
    return ((words[:, None] >> shift) & np.uint64((1 << width) - 1)).astype(np.int64)


def _words(data: bytes) -> np.ndarray:
    return np.frombuffer(data, ">u4").astype(np.uint64)


def _bytes(words: np.ndarray) -> bytes:
    return words.astype(">u4").tobytes()


class Word9(Coder):
    name = "word9"

    def encode_values(self, values):
        return self._packed(values)[0]

    def joined(self, gaps, heads):
        return self._packed(gaps if self.plain else gaps - 1, heads)

    def _packed(self, values, heads=None):
        cases, starts = nine_cases(values, heads)
        out, end = np.zeros(len(cases), np.uint64), _ends(len(values), heads)
        for case, (count, width) in enumerate(NINE):
            at = cases == case
            out[at] = np.uint64(case << 28) | _filled(values, starts[at], count, width, 28, end)
        return _bytes(out), 4 * np.diff(np.searchsorted(starts, np.append(0 if heads is None else heads, len(values))))

    def decode_values(self, data, n):
        words = _words(data)
        head = (words >> np.uint64(28)).astype(np.int64)
        counts = np.array([c for c, _ in NINE])[head]
        first = np.cumsum(counts) - counts
        out = np.zeros(int(counts.sum()), np.int64)
        for case, (count, width) in enumerate(NINE):
            at = head == case
            if at.any():
                out[first[at][:, None] + np.arange(count)] = _slots(words[at], count, width, 28)
        return out[:n]

    def values_many(self, payloads, ns):
        words = _words(b"".join(payloads))
        counts = np.array([c for c, _ in NINE])[(words >> np.uint64(28)).astype(np.int64)]
        flat = self.decode_values(b"".join(payloads), int(counts.sum()))
        # A block's last word may be padded: what is over its numbers goes.
        ends = np.cumsum([len(p) // 4 for p in payloads], dtype=np.int64)
        room = np.diff(np.append(0, np.append(0, np.cumsum(counts))[ends]))
        within = np.arange(len(flat)) - np.repeat(np.cumsum(room) - room, room)
        return flat[within < np.repeat(ns, room)]


class Word9Plain(Word9):
    """Nine cases on differences as they are: what the run-aware word coders start from."""

    name, plain = "word9_plain", True


_RUNS_16 = [[(w, len(list(g))) for w, g in groupby(case)] for case in SIXTEEN]


def sixteen_cases(bits: list[int]) -> list[int]:
    """Cases of the words that hold values of these bit lengths, for short lists."""
    out, at, n = [], 0, len(bits)
    while at < n:
        for case, runs in enumerate(_RUNS_16):
            k = at
            for width, count in runs:
                if k < n and max(bits[k : k + count]) > width:
                    break
                k += count
            else:
                break
        out.append(case)
        at += len(SIXTEEN[case])
    return out


def sixteen_many(bits: np.ndarray, heads: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(case, first value) of each word that holds values of these bit lengths, of blocks that begin at heads."""
    n, end, place = len(bits), _ends(len(bits), heads), np.arange(len(bits))
    bad = {w: np.append(0, np.cumsum(bits > w)) for w in sorted({w for runs in _RUNS_16 for w, _ in runs})}
    best = np.full(n, len(SIXTEEN) - 1)
    for case in range(len(SIXTEEN) - 1, -1, -1):
        fits, k = np.ones(n, bool), place
        for width, count in _RUNS_16[case]:
            stop = np.minimum(k + count, end)
            fits &= bad[width][stop] == bad[width][k]
            k = stop
        best[fits] = case
    starts = _walked(np.minimum(place + np.array([len(c) for c in SIXTEEN])[best], end))
    return best[starts], starts


class Word16(Coder):
    name = "word16"

    def joined(self, gaps, heads):
        return self.packed_many(gaps - 1, heads)

    def packed_many(self, values, heads):
        """Payloads of blocks of values that begin at heads, joined, and the bytes of each."""
        _check(values)
        cases, starts = sixteen_many(bit_lengths(values), heads)
        out, end = np.zeros(len(starts), np.uint64), _ends(len(values), heads)
        for case in np.unique(cases).tolist():
            at, width = cases == case, np.array(SIXTEEN[case])
            place = starts[at][:, None] + np.arange(len(width))
            part = np.where(place < end[starts[at]][:, None], values[np.minimum(place, len(values) - 1)], 0).astype(np.uint64)
            out[at] = np.uint64(case << 28) | np.bitwise_or.reduce(part << (28 - np.cumsum(width)).astype(np.uint64), axis=1)
        return _bytes(out), 4 * np.diff(np.searchsorted(starts, np.append(heads, len(values))))

    def encode_values(self, values):
        _check(values)
        n, bits = len(values), bit_lengths(values)
        if n < 200:
            out, at, plain = [], 0, values.tolist()
            for case in sixteen_cases(bits.tolist()):
                word, top = case << 28, 28
                for width, v in zip(SIXTEEN[case], plain[at:]):
                    top -= width
                    word |= v << top
                out.append(word)
                at += len(SIXTEEN[case])
            return np.array(out, ">u4").tobytes()
        best = np.full(n, len(SIXTEEN) - 1)
        ok = {w: np.append(np.append(bits <= w, True), np.ones(28, bool)) for widths in SIXTEEN for w in widths}
        for case in range(len(SIXTEEN) - 1, -1, -1):
            fits = np.ones(n, bool)
            for j, w in enumerate(SIXTEEN[case]):
                fits &= ok[w][j : j + n]
            best[fits] = case
        jump, at, starts = [len(SIXTEEN[c]) for c in best.tolist()], 0, []
        while at < n:
            starts.append(at)
            at += jump[at]
        starts = np.array(starts, np.int64)
        cases, out = best[starts], np.zeros(len(starts), np.uint64)
        for case in np.unique(cases).tolist():
            at, width = cases == case, np.array(SIXTEEN[case])
            place = starts[at][:, None] + np.arange(len(width))
            part = np.where(place < n, values[np.minimum(place, n - 1)], 0).astype(np.uint64)
            out[at] = np.uint64(case << 28) | np.bitwise_or.reduce(part << (28 - np.cumsum(width)).astype(np.uint64), axis=1)
        return _bytes(out)

    def decode_values(self, data, n):
        words = _words(data)
        head = (words >> np.uint64(28)).astype(np.int64)
        counts = np.array([len(c) for c in SIXTEEN])[head]
        first = np.cumsum(counts) - counts
        out = np.zeros(int(counts.sum()), np.int64)
        for case in np.unique(head).tolist():
            at, width = head == case, np.array(SIXTEEN[case])
            part = (words[at][:, None] >> (28 - np.cumsum(width)).astype(np.uint64)) & ((np.uint64(1) << width.astype(np.uint64)) - np.uint64(1))
            out[first[at][:, None] + np.arange(len(width))] = part
        return out[:n]


def _all_ones(cases: np.ndarray, heads: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray]:
    """(first, length) of the stretches of words that hold 28 ones. heads: the first words of blocks."""
    return gap_runs(cases == ONES, 1, heads)


class SimpleRunWord(RunCoder):
    """Nine cases; two or more words of ones in a row become one word that counts them (header 9)."""

    name, least_run = "word_rle", 56
    COUNT = 9

    def encode_values(self, gaps):
        cases, starts = nine_cases(gaps)
        out = np.zeros(len(cases), np.uint64)
        for case, (count, width) in enumerate(NINE):
            at = cases == case
            out[at] = np.uint64(case << 28) | _filled(gaps, starts[at], count, width, 28)
        keep = np.ones(len(cases), bool)
        for first, n in zip(*_all_ones(cases)):
            if n > 1:
                out[first] = (self.COUNT << 28) | int(n)
                keep[first + 1 : first + n] = False
        return _bytes(out[keep])

    def decode_tokens(self, data, n):
        return _word_tokens(_words(data), n, {h: (False, c, w, 28) for h, (c, w) in enumerate(NINE)}, lambda w, h: np.where(h == self.COUNT, 28 * (w & np.uint64(LIMIT - 1)).astype(np.int64), 0), lambda w, h: h)


class HybridWord(RunCoder):
    """Eighteen cases: seven plain ones, eight in which 28 ones come first, and three behind header 15."""

    name, least_run = "hybrid_word", 28
    #: Header of the plain form of a nine-case number, and of the form behind 28 ones.
    PLAIN = {0: 0, 1: 1, 2: 2, 3: 3, 5: 4, 6: 5, 7: 6}
    AFTER = {0: 7, 1: 8, 2: 9, 3: 10, 5: 11, 6: 12, 7: 13, 4: 14}
    MORE, FIVE, COUNT, END = 15, 16, 17, 18
    MOST = 1 << 26

    def encode_values(self, gaps):
        return self.joined(gaps, np.zeros(1, np.int64))[0] if len(gaps) else b""

    def joined(self, gaps, heads):
        cases, starts = nine_cases(gaps, heads)
        out, keep, joint = np.zeros(len(cases), np.uint64), np.ones(len(cases), bool), np.zeros(len(cases), bool)
        end, block = _ends(len(gaps), heads), np.searchsorted(starts, np.append(heads, len(gaps)))
        stop = np.repeat(block[1:], np.diff(block))
        first, n = _all_ones(cases, block[:-1])
        ahead, lone = first[(n == 1) & (first + 1 < stop[first])], first[(n == 1) & (first + 1 == stop[first])]
        keep[ahead], joint[ahead + 1], out[lone] = False, True, (15 << 28) | (1 << 27)
        for first, n in zip(first[n > 1].tolist(), n[n > 1].tolist()):
            keep[first : first + n] = False
            keep[first : first + -(-n // self.MOST)] = True
            for k in range(-(-n // self.MOST)):
                part = min(self.MOST, n - k * self.MOST)
                out[first + k] = (15 << 28) | (1 << 26) | (part - 1)
        for case, (count, width) in enumerate(NINE[:ONES]):
            for behind in (False, True):
                at = (cases == case) & (joint == behind)
                if at.any():
                    top = 26 if case == 4 and not behind else 28
                    head = (self.AFTER[case] if behind else self.PLAIN.get(case, 15)) << 28
                    out[at] = np.uint64(head) | _filled(gaps, starts[at], count, width, top, end)
        return _bytes(out[keep]), 4 * np.diff(np.append(0, np.cumsum(keep))[block])

    def decode_tokens(self, data, n):
        forms = {h: (False, *NINE[c], 28) for c, h in self.PLAIN.items()} | {h: (True, *NINE[c], 28) for c, h in self.AFTER.items()}
        forms[self.FIVE] = (False, *NINE[4], 26)

        def kind(words, head):
            low = (words >> np.uint64(26)).astype(np.int64) & 3
            return np.where(head < 15, head, np.where(low >= 2, self.END, np.where(low == 1, self.COUNT, self.FIVE)))

        def run(words, kinds):
            many = 28 * ((words & np.uint64(self.MOST - 1)).astype(np.int64) + 1)
            return np.where(kinds == self.COUNT, many, np.where(kinds == self.END, 28, 0))

        return _word_tokens(_words(data), n, forms, run, kind)


def _word_tokens(words, n, forms, run_of, kind_of):
    """Tokens of words. forms: kind -> (28 ones first, values, width, top); run_of: the ones of words that hold nothing else."""
    kinds = kind_of(words, (words >> np.uint64(28)).astype(np.int64))
    runs = run_of(words, kinds)
    count, ahead = np.zeros(32, np.int64), np.zeros(32, np.int64)
    for k, (first, values, _, _) in forms.items():
        count[k], ahead[k] = values, int(first)
    alone = (runs > 0).astype(np.int64)
    size = count[kinds] + ahead[kinds] + alone
    place = np.cumsum(size) - size
    value, is_run = np.zeros(int(size.sum()), np.int64), np.zeros(int(size.sum()), bool)
    for k, (first, values, width, top) in forms.items():
        at = kinds == k
        if at.any():
            value[place[at][:, None] + int(first) + np.arange(values)] = _slots(words[at], values, width, top)
            if first:
                value[place[at]], is_run[place[at]] = 28, True
    lone = alone > 0
    value[place[lone]], is_run[place[lone]] = runs[lone], True
    # No gap is 0: padding goes, wherever the last word left it.
    live = value > 0
    return is_run[live], value[live]


class Wah(Coder):
    """Word-aligned bitmaps: literal words of 31 bits, and fill words that count equal groups."""

    name = "wah"
    FILL, ONE, MOST = 1 << 31, 1 << 30, (1 << 30) - 1

    def encode(self, docs, base=0):
        docs = np.asarray(docs, np.int64) - base - 1
        if not len(docs):
            return b""
        groups = docs // 31
        number, first = np.unique(groups, return_index=True)
        bits = np.bitwise_or.reduceat(np.uint64(1) << (30 - docs % 31).astype(np.uint64), first)
        full = bits == (1 << 31) - 1
        out, at, k = [], 0, 0
        number, bits, full = number.tolist(), bits.tolist(), full.tolist()
        while k < len(number):
            if number[k] > at:
                out += self._fills(number[k] - at, 0)
                at = number[k]
            if full[k]:
                end = k
                while end < len(number) and full[end] and number[end] == at + end - k:
                    end += 1
                out += self._fills(end - k, self.ONE)
                at, k = at + end - k, end
            else:
                out.append(bits[k])
                at, k = at + 1, k + 1
        return np.array(out, ">u4").tobytes()

    def joined(self, gaps, heads):
        at = rebased(gaps, np.diff(np.append(heads, len(gaps))), np.zeros(len(heads), np.int64)) - 1
        group, head = at // 31, np.zeros(len(gaps), bool)
        head[heads] = True
        first = np.flatnonzero(head | (np.diff(group, prepend=-1) != 0))
        bits = np.bitwise_or.reduceat(np.uint64(1) << (30 - at % 31).astype(np.uint64), first)
        number, head, full = group[first], head[first], bits == (1 << 31) - 1
        empty = np.where(head, number, np.diff(number, prepend=0) - 1)  # groups without numbers before each one
        if int(empty.max()) > self.MOST:
            return None
        # Full groups that follow one another are one fill.
        begins = ~(full & np.append(False, full[:-1]) & ~head & (empty == 0))
        place = np.flatnonzero(begins)
        word = np.where(full[place], self.FILL | self.ONE | np.diff(np.append(place, len(number))), bits[place].astype(np.int64))
        ends = np.cumsum(1 + (empty[place] > 0))
        out = np.zeros(int(ends[-1]), np.int64)
        out[ends - 1] = word
        gap = empty[place] > 0
        out[ends[gap] - 2] = self.FILL | empty[place][gap]
        return out.astype(">u4").tobytes(), 4 * np.diff(np.append(0, ends)[np.append(np.flatnonzero(head[place]), len(place))])

    def _fills(self, n, bit):
        return [self.FILL | bit | min(self.MOST, n - k) for k in range(0, n, self.MOST)]

    def decode(self, data, n, base=0, last=None):
        words = np.frombuffer(data, ">u4").astype(np.int64)
        fill = words >= self.FILL
        size = np.where(fill, words & self.MOST, 1)
        first = (np.cumsum(size) - size) * 31
        literal = ~fill
        bits = (words[literal][:, None] >> np.arange(30, -1, -1)) & 1
        row, col = np.nonzero(bits)
        ones = fill & ((words & self.ONE) > 0)
        spans = [np.arange(a, a + 31 * k) for a, k in zip(first[ones].tolist(), size[ones].tolist())]
        return np.sort(np.concatenate([first[literal][row] + col, *spans]) if spans else first[literal][row] + col) + base + 1
