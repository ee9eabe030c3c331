"""Bit packing on NumPy arrays, most significant bit first."""

from __future__ import annotations

import numpy as np

U64 = np.uint64


def bit_lengths(values: np.ndarray) -> np.ndarray:
    """Bits of each value; 0 has none."""
    v = values.astype(np.uint64)
    if not len(v) or int(v.max()) < 1 << 53:  # a double holds these as they are: its exponent tells
        return np.frexp(v.astype(np.float64))[1].astype(np.int64)
    out = np.zeros(len(v), np.int64)
    for shift in (32, 16, 8, 4, 2, 1):
        big = v >= U64(1) << U64(shift)
        out += np.where(big, shift, 0)
        v = np.where(big, v >> U64(shift), v)
    return out + (v > 0)


def pack_fixed(values: np.ndarray, width: int) -> bytes:
    if not width or not len(values):
        return b""
    shifts = np.arange(width - 1, -1, -1, dtype=np.uint64)
    return np.packbits(((values.astype(np.uint64)[:, None] >> shifts) & U64(1)).astype(np.uint8).ravel()).tobytes()


def unpack_fixed(data: bytes, width: int, n: int, at: int = 0) -> np.ndarray:
    if not width or not n:
        return np.zeros(n, np.int64)
    bits = np.unpackbits(np.frombuffer(data, np.uint8, (n * width + 7) // 8, at), count=n * width).reshape(n, width)
    return bits.astype(np.int64) @ (np.int64(1) << np.arange(width - 1, -1, -1, dtype=np.int64))


def packed_bytes(n: int, width: int) -> int:
    return (n * width + 7) // 8


def write_codes(codes: np.ndarray, lengths: np.ndarray) -> np.ndarray:
    """The bits of codes written one after the other; a code wider than 64 bits has leading zeros."""
    lengths = np.asarray(lengths, np.int64)
    total = int(lengths.sum())
    ends = np.cumsum(lengths)
    shift = np.repeat(ends, lengths) - 1 - np.arange(total)
    wide = np.repeat(np.asarray(codes, np.uint64), lengths)
    return np.where(shift < 64, (wide >> np.minimum(shift, 63).astype(np.uint64)) & U64(1), U64(0)).astype(np.uint8)


def read_codes(bits: np.ndarray, starts: np.ndarray, lengths: np.ndarray) -> np.ndarray:
    """The numbers at given places of a bit array."""
    out = np.zeros(len(starts), np.int64)
    padded = np.append(bits, np.zeros(64, bits.dtype))
    for k in range(int(lengths.max()) if len(lengths) else 0):
        live = k < lengths
        out = np.where(live, out * 2 + padded[np.minimum(starts + k, len(padded) - 1)], out)
    return out


def runs_of(docs: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(start, stop) of the maximal stretches of consecutive numbers."""
    if not len(docs):
        return docs, docs
    cut = np.flatnonzero(np.diff(docs) != 1)
    return docs[np.append(0, cut + 1)], docs[np.append(cut, len(docs) - 1)]


def gap_runs(gaps: np.ndarray, least: int, heads: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray]:
    """(place, length) of the maximal stretches of gaps of 1 that are at least `least` long. heads: where lists begin, which ends a stretch."""
    one = gaps == 1
    goes_on = one[1:] & one[:-1]
    if heads is not None:
        goes_on[heads[heads > 0] - 1] = False
    first, last = one.copy(), one.copy()
    first[1:] &= ~goes_on
    last[:-1] &= ~goes_on
    start, stop = np.flatnonzero(first), np.flatnonzero(last) + 1
    keep = stop - start >= least
    return start[keep], (stop - start)[keep]


def tokens(gaps: np.ndarray, least: int) -> tuple[np.ndarray, np.ndarray]:
    """(is_run, value): plain gaps, with each long stretch of ones as one token that holds its length."""
    return placed_tokens(gaps, least)[1:]


def placed_tokens(gaps: np.ndarray, least: int, heads: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(place, is_run, value): tokens of lists that begin at heads, and where each one's first gap is."""
    start, length = gap_runs(gaps, least, heads)
    inside = np.zeros(len(gaps) + 1, np.int64)
    inside[start] += 1
    inside[start + length] -= 1
    keep = np.cumsum(inside)[:-1] == 0
    keep[start] = True
    value, is_run = gaps.copy(), np.zeros(len(gaps), bool)
    value[start], is_run[start] = length, True
    return np.flatnonzero(keep), is_run[keep], value[keep]


def spread(starts: np.ndarray, sizes: np.ndarray) -> np.ndarray:
    """The places start, start + 1, ... of every stretch, one after the other."""
    return np.repeat(starts - (np.cumsum(sizes) - sizes), sizes) + np.arange(int(sizes.sum()))


def put_fixed(bits: np.ndarray, at: np.ndarray, values: np.ndarray, widths: np.ndarray) -> None:
    """Writes each value with its own width into a bit array, from bit `at` on."""
    for k in range(int(widths.max()) if len(widths) else 0):
        live = np.flatnonzero(widths > k)
        bits[at[live] + k] = (values[live] >> (widths[live] - 1 - k)) & 1


def token_intervals(is_run: np.ndarray, value: np.ndarray, base: int) -> tuple[np.ndarray, np.ndarray]:
    """(start, stop) of every token of a list whose last number before it is base."""
    stop = base + np.cumsum(value)
    return np.where(is_run, stop - value + 1, stop), stop


def expand(start: np.ndarray, stop: np.ndarray) -> np.ndarray:
    """All numbers of intervals, in order."""
    n = stop - start + 1
    total = int(n.sum())
    return np.repeat(start - np.append(0, np.cumsum(n)[:-1]), n) + np.arange(total)
