"""Byte-aligned coders: seven data bits a byte, low ones first; the top bit says that more bytes follow."""

from __future__ import annotations

import numpy as np

from strandex.functions.bits import bit_lengths, placed_tokens, tokens
from strandex.functions.coders.base import Coder, RunCoder


def byte_counts(values: np.ndarray) -> np.ndarray:
    return np.maximum(1, (bit_lengths(values) + 6) // 7)


def encode_bytes(values: np.ndarray) -> bytes:
    n = byte_counts(values)
    ends = np.cumsum(n)
    out = np.zeros(int(ends[-1]) if len(ends) else 0, np.uint8)
    for k in range(int(n.max()) if len(n) else 0):
        live = n > k
        part = (values[live] >> (7 * k)) & 127
        out[(ends - n)[live] + k] = part | np.where(n[live] > k + 1, 128, 0)
    return out.tobytes()


def _gather(raw: np.ndarray) -> np.ndarray:
    ends = np.flatnonzero(raw < 128)
    if not len(ends):
        return np.zeros(0, np.int64)
    starts = np.append(0, ends[:-1] + 1)
    within = np.arange(len(raw)) - np.repeat(starts, ends - starts + 1)
    return np.add.reduceat((raw & 127).astype(np.int64) << (7 * within), starts)


def decode_bytes(data: bytes) -> np.ndarray:
    return _gather(np.frombuffer(data, np.uint8))


def decode_bytes_by_four(data: bytes) -> np.ndarray:
    """As decode_bytes, but four bytes without a flag are taken at once."""
    raw = np.frombuffer(data, np.uint8)
    whole = len(raw) // 4 * 4
    words = raw[:whole].view("<u4")
    if not (words & np.uint32(0x80808080)).any() and not (raw[whole:] & 128).any():
        return raw.astype(np.int64)
    clear = (words & np.uint32(0x80808080)) == 0
    clear[1:] &= raw[3:whole - 1:4] < 128  # a value that began in the word before reaches into this one
    easy = np.append(np.repeat(clear, 4), np.zeros(len(raw) - whole, bool))
    place = np.cumsum(raw < 128) - 1
    out = np.empty(int(place[-1]) + 1 if len(place) else 0, np.int64)
    out[place[easy]] = raw[easy]
    rest = raw[~easy]
    out[place[~easy][rest < 128]] = _gather(rest)
    return out


class VByte(Coder):
    name = "vbyte"

    def encode_values(self, values):
        return encode_bytes(values)

    def joined(self, gaps, heads):
        return encode_bytes(gaps - 1), np.add.reduceat(byte_counts(gaps - 1), heads)

    def decode_values(self, data, n):
        return decode_bytes(data)

    def values_many(self, payloads, ns):
        return self.decode_values(b"".join(payloads), int(ns.sum()))


class VByteQuad(VByte):
    name = "vbyte4"

    def decode_values(self, data, n):
        return decode_bytes_by_four(data)


class HybridVByte(RunCoder):
    """At least three ones in a row become a zero byte and their number; zero is no gap."""

    name, least_run = "hybrid_vbyte", 3

    def __init__(self, least_run: int = 3):
        self.least_run = least_run

    def encode_values(self, gaps):
        is_run, value = tokens(gaps, self.least_run)
        stream = np.zeros(len(value) + int(is_run.sum()), np.int64)
        stream[np.arange(len(value)) + np.cumsum(is_run)] = value
        return encode_bytes(stream)

    def joined(self, gaps, heads):
        place, is_run, value = placed_tokens(gaps, self.least_run, heads)
        stream = np.zeros(len(value) + int(is_run.sum()), np.int64)
        at = np.arange(len(value)) + np.cumsum(is_run)
        stream[at] = value
        return encode_bytes(stream), np.add.reduceat(byte_counts(stream), (at - is_run)[np.searchsorted(place, heads)])

    def decode_tokens(self, data, n):
        stream = decode_bytes_by_four(data)
        mark = stream == 0
        is_run = np.append(False, mark[:-1]) if len(mark) else mark
        return is_run[~mark], stream[~mark]


class RunLength(Coder):
    """(difference, repetitions) pairs: what run-length coding alone costs on lists."""

    name, plain = "rle", True

    def encode_values(self, gaps):
        cut = np.flatnonzero(np.diff(gaps)) + 1
        start = np.append(0, cut) if len(gaps) else cut
        pairs = np.empty(2 * len(start), np.int64)
        pairs[::2], pairs[1::2] = gaps[start], np.diff(np.append(start, len(gaps)))
        return encode_bytes(pairs)

    def decode_values(self, data, n):
        pairs = decode_bytes(data)
        return np.repeat(pairs[::2], pairs[1::2])
