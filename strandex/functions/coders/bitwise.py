"""Bit-aligned coders, and those that use the range a block lies in."""

from __future__ import annotations

import struct

import numpy as np

from strandex.functions.bits import bit_lengths, pack_fixed, packed_bytes, put_fixed, read_codes, unpack_fixed, write_codes
from strandex.functions.coders.base import Coder, rebased


def _bits(data: bytes) -> np.ndarray:
    return np.unpackbits(np.frombuffer(data, np.uint8))


def _next_one(bits: np.ndarray) -> list[int]:
    """The place of the first one at or after each place."""
    ones = np.flatnonzero(bits)
    at = np.searchsorted(ones, np.arange(len(bits)))
    return np.append(ones, len(bits))[at].tolist()


class Gamma(Coder):
    """The length of the number in zeros, then the number. Takes plain gaps."""

    name, plain = "gamma", True

    def encode_values(self, values):
        n = bit_lengths(values)
        return np.packbits(write_codes(values, 2 * n - 1)).tobytes()

    def decode_values(self, data, n):
        bits = _bits(data)
        one, at, starts, sizes = _next_one(bits), 0, [], []
        for _ in range(n):
            q = one[at]
            starts.append(q), sizes.append(q - at + 1)
            at = 2 * q - at + 1
        return read_codes(bits, np.array(starts, np.int64), np.array(sizes, np.int64))


class Delta(Coder):
    """The length in gamma code, then the number without its leading one. Takes plain gaps."""

    name, plain = "delta", True

    def encode_values(self, values):
        n = bit_lengths(values)
        codes, sizes = np.empty(2 * len(values), np.int64), np.empty(2 * len(values), np.int64)
        codes[::2], sizes[::2] = n, 2 * bit_lengths(n) - 1
        codes[1::2], sizes[1::2] = values - (np.int64(1) << np.maximum(n - 1, 0)), n - 1
        return np.packbits(write_codes(codes, sizes)).tobytes()

    def decode_values(self, data, n):
        bits = _bits(data)
        one, flat, at, starts, sizes = _next_one(bits), bits.tolist(), 0, [], []
        for _ in range(n):
            q = one[at]
            end = 2 * q - at + 1
            size = int("".join(map(str, flat[q:end])), 2) - 1
            starts.append(end), sizes.append(size)
            at = end + size
        sizes = np.array(sizes, np.int64)
        return read_codes(bits, np.array(starts, np.int64), sizes) + (np.int64(1) << sizes)


class Golomb(Coder):
    """Quotient in unary, remainder in truncated binary, by a divisor near 0.69 of the mean; it leads the block in 4 bytes."""

    name = "golomb"

    def divisor(self, values: np.ndarray) -> int:
        return max(1, round(0.69 * float(values.mean() + 1))) if len(values) else 1

    def encode_values(self, values):
        b = self.divisor(values)
        k = (b - 1).bit_length()
        short = (1 << k) - b
        q, r = values // b, values % b
        codes, sizes = np.empty(2 * len(values), np.int64), np.empty(2 * len(values), np.int64)
        codes[::2], sizes[::2] = 1, q + 1
        codes[1::2], sizes[1::2] = np.where(r < short, r, r + short), np.where(r < short, max(0, k - 1), k) if b > 1 else 0
        return struct.pack(">I", b) + np.packbits(write_codes(codes, sizes)).tobytes()

    def decode_values(self, data, n):
        (b,) = struct.unpack_from(">I", data)
        k = (b - 1).bit_length()
        short = (1 << k) - b
        bits = _bits(data[4:])
        one, flat, at, out = _next_one(bits), bits.tolist(), 0, []
        for _ in range(n):
            q = one[at]
            end, r = q + 1, 0
            if b > 1:
                for x in flat[end : end + k - 1]:
                    r = 2 * r + x
                end += k - 1
                if r >= short:
                    r = 2 * r + flat[end] - short
                    end += 1
            out.append((q - at) * b + r)
            at = end
        return np.array(out, np.int64)


class Rice(Golomb):
    """A Golomb code whose divisor is a power of two."""

    name = "rice"

    def divisor(self, values):
        mean = 0.69 * float(values.mean() + 1) if len(values) else 1
        return 1 << max(0, int(np.floor(np.log2(mean))) if mean >= 1 else 0)


class Interpolative(Coder):
    """The middle number in the range that its place leaves it, then both halves; a half that its range forces takes no bit."""

    name = "interpolative"

    def encode(self, docs, base=0):
        docs = np.asarray(docs, np.int64)
        self.gaps(docs, base)
        if not len(docs):
            return b""
        d, codes, sizes = docs.tolist(), [], []
        stack = [(0, len(d) - 1, base + 1, d[-1])]
        while stack:
            i, j, lo, hi = stack.pop()
            if i > j or hi - lo == j - i:
                continue
            m = (i + j) // 2
            low, high = lo + m - i, hi - (j - m)
            codes.append(d[m] - low), sizes.append((high - low).bit_length())
            stack += [(m + 1, j, d[m] + 1, hi), (i, m - 1, lo, d[m] - 1)]
        return struct.pack(">Q", d[-1])[3:] + np.packbits(write_codes(np.array(codes, np.int64), np.array(sizes, np.int64))).tobytes()

    def decode(self, data, n, base=0, last=None):
        if not n:
            return np.zeros(0, np.int64)
        out = [0] * n
        whole, size = int.from_bytes(data[5:], "big"), 8 * (len(data) - 5)
        stack = [(0, n - 1, base + 1, int.from_bytes(data[:5], "big"))]
        while stack:
            i, j, lo, hi = stack.pop()
            if i > j:
                continue
            if hi - lo == j - i:
                out[i : j + 1] = range(lo, hi + 1)
                continue
            m = (i + j) // 2
            low, high = lo + m - i, hi - (j - m)
            k = (high - low).bit_length()
            size -= k
            out[m] = d = low + ((whole >> size) & ((1 << k) - 1))
            stack += [(m + 1, j, d + 1, hi), (i, m - 1, lo, d - 1)]
        return np.array(out, np.int64)


def _fano_sizes(n: int, span: int) -> tuple[int, int]:
    """(low bits, bits of the upper bitmap) of n numbers below span."""
    low = max(0, (span // n).bit_length() - 1) if n else 0
    return low, n + (span >> low) + 1


def _fano(values: np.ndarray, span: int) -> bytes:
    low, size = _fano_sizes(len(values), span)
    upper = np.zeros(size, np.uint8)
    upper[(values >> low) + np.arange(len(values))] = 1
    return pack_fixed(values & ((1 << low) - 1), low) + np.packbits(upper).tobytes()


def _unfano(data: bytes, at: int, n: int, span: int) -> tuple[np.ndarray, int]:
    low, size = _fano_sizes(n, span)
    part = unpack_fixed(data, low, n, at)
    at += packed_bytes(n, low)
    upper = np.flatnonzero(np.unpackbits(np.frombuffer(data, np.uint8, (size + 7) // 8, at), count=size))
    return ((upper - np.arange(n)) << low) | part, at + (size + 7) // 8


class EliasFano(Coder):
    """Low bits as they are, high parts in unary; 5 bytes in front hold the range."""

    name = "eliasfano"

    def encode(self, docs, base=0):
        docs = np.asarray(docs, np.int64)
        self.gaps(docs, base)
        if not len(docs):
            return b""
        span = int(docs[-1]) - base
        return struct.pack(">Q", span)[3:] + _fano(docs - base - 1, span)

    def decode(self, data, n, base=0, last=None):
        if not n:
            return np.zeros(0, np.int64)
        return _unfano(data, 5, n, int.from_bytes(data[:5], "big"))[0] + base + 1


class PartitionedEliasFano(Coder):
    """Partitions, each as nothing (all its range), as a bitmap or as Elias-Fano, whichever is least.

    Without eps partitions have 128 numbers; with it, they are cut by a shortest path over windows whose costs grow by 1 + eps.
    """

    name, SIZE, FIXED = "pef", 128, 72  # FIXED: bits that a partition costs beside its content

    def __init__(self, eps: float | None = None):
        self.eps = eps

    @staticmethod
    def cost(n: int, span: int) -> int:
        if n == span:
            return 0
        low, size = _fano_sizes(n, span)
        return min(span, n * low + size)

    def cuts(self, docs: np.ndarray, base: int) -> list[int]:
        n = len(docs)
        if self.eps is None:
            return [*range(self.SIZE, n, self.SIZE), n]
        d = [base, *docs.tolist()]
        best, come = [0] + [1 << 60] * n, [0] * (n + 1)
        limits, most = [], float(self.cost(n, d[-1] - base) + self.FIXED)
        x = float(self.FIXED + 1)
        while x < most * (1 + self.eps):
            limits.append(x)
            x *= 1 + self.eps
        ends = [0] * len(limits)
        for i in range(n):
            for w, limit in enumerate(limits):
                ends[w] = max(ends[w], i + 1)
                while ends[w] < n and self.cost(ends[w] - i, d[ends[w]] - d[i]) + self.FIXED < limit:
                    ends[w] += 1
                c = best[i] + self.cost(ends[w] - i, d[ends[w]] - d[i]) + self.FIXED
                if c < best[ends[w]]:
                    best[ends[w]], come[ends[w]] = c, i
        out, at = [], n
        while at:
            out.append(at)
            at = come[at]
        return out[::-1]

    def encode(self, docs, base=0):
        docs = np.asarray(docs, np.int64)
        self.gaps(docs, base)
        out, before, start = [], base, 0
        for stop in self.cuts(docs, base) if len(docs) else ():
            part = docs[start:stop] - before - 1
            span = int(part[-1]) + 1
            low, size = _fano_sizes(len(part), span)
            kind = 0 if len(part) == span else 1 if span <= len(part) * low + size else 2
            body = b""
            if kind == 1:
                bits = np.zeros(span, np.uint8)
                bits[part] = 1
                body = np.packbits(bits).tobytes()
            elif kind == 2:
                body = _fano(part, span)
            out += [struct.pack(">BII", kind, stop - start, span), body]
            before, start = int(docs[stop - 1]), stop
        return b"".join(out)

    def joined(self, gaps, heads):
        if self.eps is not None:
            return None
        ns = np.diff(np.append(heads, len(gaps)))
        cut = np.flatnonzero((np.arange(len(gaps)) - np.repeat(heads, ns)) % self.SIZE == 0)  # where partitions begin
        n = np.diff(np.append(cut, len(gaps)))
        part = rebased(gaps, n, np.zeros(len(cut), np.int64)) - 1
        span = part[cut + n - 1] + 1
        low = np.maximum(0, bit_lengths(span // n) - 1)
        upper = n + (span >> low) + 1
        kind = np.where(n == span, 0, np.where(span <= n * low + upper, 1, 2))
        lows = (n * low + 7) // 8
        size = 9 + np.where(kind == 0, 0, np.where(kind == 1, (span + 7) // 8, lows + (upper + 7) // 8))
        at = np.cumsum(size) - size
        bits = np.zeros(8 * int(size.sum()), np.uint8)
        for offset, value, width in ((0, kind, 8), (8, n, 32), (40, span, 32)):
            put_fixed(bits, 8 * at + offset, value, np.full(len(n), width))
        body, within, form = np.repeat(8 * (at + 9), n), np.arange(len(gaps)) - np.repeat(cut, n), np.repeat(kind, n)
        bits[(body + part)[form == 1]] = 1
        fano = form == 2
        body, within, part, width = body[fano], within[fano], part[fano], np.repeat(low, n)[fano]
        put_fixed(bits, body + within * width, part & ((1 << width) - 1), width)
        bits[body + 8 * np.repeat(lows, n)[fano] + (part >> width) + within] = 1
        return np.packbits(bits).tobytes(), np.add.reduceat(size, np.searchsorted(cut, heads))

    def decode(self, data, n, base=0, last=None):
        at, out = 0, []
        while at < len(data):
            kind, count, span = struct.unpack_from(">BII", data, at)
            at += 9
            if kind == 0:
                part = np.arange(span)
            elif kind == 1:
                part = np.flatnonzero(np.unpackbits(np.frombuffer(data, np.uint8, (span + 7) // 8, at), count=span))
                at += (span + 7) // 8
            else:
                part, at = _unfano(data, at, count, span)
            out.append(part + base + 1)
            base += span
        return np.concatenate(out) if out else np.zeros(0, np.int64)
