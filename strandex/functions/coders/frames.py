"""Patched frames of reference: blocks of 128 values in slots of b bits, with exceptions for what does not fit.

A block's header has 32 bits: width 6, first exception 7, run flag 1, values less one 7, exceptions 8, 3 spare.
"""

from __future__ import annotations

import struct

import numpy as np

from strandex.functions.bits import bit_lengths, pack_fixed, packed_bytes, placed_tokens, put_fixed, spread, tokens, unpack_fixed
from strandex.functions.coders.base import Coder, RunCoder
from strandex.functions.coders.words import Word16, sixteen_cases, sixteen_many

FRAME = 128
_WORD16 = Word16()


def _header(width: int, first: int, n: int, exceptions: int) -> bytes:
    return struct.pack(">I", width << 26 | first << 19 | (n - 1) << 11 | exceptions << 3)


def _read_header(data: bytes, at: int) -> tuple[int, int, int, int]:
    (h,) = struct.unpack_from(">I", data, at)
    return h >> 26, h >> 19 & 127, (h >> 11 & 127) + 1, h >> 3 & 255


class PatchedFrame(Coder):
    """Slots of exceptions hold the distance to the next exception; where it does not fit, a value in between becomes an
    exception too. The values of exceptions follow in 32 bits each."""

    name = "pfor"

    def values_many(self, payloads, ns):
        return self.decode_values(b"".join(payloads), int(ns.sum()))

    def __init__(self, share: float = 0.1):
        self.share = share

    def width(self, block: np.ndarray) -> int:
        bits = np.sort(bit_lengths(block))
        return int(bits[max(0, int(np.ceil(len(bits) * (1 - self.share))) - 1)])

    def chain(self, block: np.ndarray, width: int) -> list[int]:
        """Places of the exceptions, forced ones included."""
        most = (1 << width) - 1
        out: list[int] = []
        for at in np.flatnonzero(bit_lengths(block) > width).tolist():
            while out and at - out[-1] > most:
                out.append(out[-1] + most)
            out.append(at)
        return out

    def encode_values(self, values):
        out = []
        for i in range(0, len(values), FRAME):
            block = values[i : i + FRAME]
            width = self.width(block)
            if not width and (block > 0).any():
                width = 1
            at = self.chain(block, width)
            slots = block.copy()
            for a, b in zip(at, [*at[1:], None]):
                slots[a] = b - a if b is not None else 0
            out += [_header(width, at[0] if at else 0, len(block), len(at)), pack_fixed(slots, width), block[at].astype(">u4").tobytes()]
        return b"".join(out)

    def decode_values(self, data, n):
        at, out = 0, []
        while at < len(data):
            width, first, count, exceptions = _read_header(data, at)
            at += 4
            block = unpack_fixed(data, width, count, at)
            at += packed_bytes(count, width)
            if exceptions:
                place, places = first, []
                for _ in range(exceptions):
                    places.append(place)
                    place += int(block[place])
                block[places] = np.frombuffer(data, ">u4", exceptions, at)
                at += 4 * exceptions
            out.append(block)
        return np.concatenate(out) if out else np.zeros(0, np.int64)


class NewPatchedFrame(PatchedFrame):
    """Slots keep the low bits of exceptions; their places and high bits follow as 16-case words."""

    name = "newpfd"

    def encode_block(self, block: np.ndarray, width: int) -> bytes:
        at = np.flatnonzero(bit_lengths(block) > width)
        low = block & ((1 << width) - 1)
        patch = b""
        if len(at):
            patch = _WORD16.encode_values(np.concatenate((np.diff(at, prepend=0), (block[at] >> width))))
        return _header(width, len(patch) // 4 & 127, len(block), len(at)) + struct.pack(">B", len(patch) // 4 >> 7) + pack_fixed(low, width) + patch

    def encode_values(self, values):
        return b"".join(self.encode_block(values[i : i + FRAME], self.width(values[i : i + FRAME])) for i in range(0, len(values), FRAME))

    def read_block(self, data: bytes, at: int) -> tuple[np.ndarray, int]:
        width, words, count, exceptions = _read_header(data, at)
        words |= data[at + 4] << 7
        at += 5
        block = unpack_fixed(data, width, count, at)
        at += packed_bytes(count, width)
        if exceptions:
            patch = _WORD16.decode_values(data[at : at + 4 * words], 2 * exceptions)
            block[np.cumsum(patch[:exceptions])] += patch[exceptions:] << width
        return block, at + 4 * words

    def decode_values(self, data, n):
        at, out = 0, []
        while at < len(data):
            block, at = self.read_block(data, at)
            out.append(block)
        return np.concatenate(out) if out else np.zeros(0, np.int64)


class OptPatchedFrame(NewPatchedFrame):
    """The width of each block is the one that makes it smallest; objective "speed" charges every exception besides."""

    name = "optpfd"

    def __init__(self, objective: str = "size"):
        super().__init__()
        self.charge = {"size": 0, "speed": 16}[objective]

    def width(self, block):
        bits = bit_lengths(block)
        most, n = (int(bits.max()) if len(bits) else 0), len(block)
        best, least = most, n * most
        # The widths near the one that leaves a tenth of the values out come first, so that the bound cuts early.
        guess = super().width(block)
        for width in sorted(range(most), key=lambda w: abs(w - guess)):
            at = np.flatnonzero(bits > width)
            patch = np.concatenate((bit_lengths(np.diff(at, prepend=0)), bits[at] - width))
            # Words hold 28 bits of data in 32, and no value takes less than one.
            if n * width + self.charge * len(at) + int(np.maximum(patch, 1).sum()) * 32 / 28 >= least:
                continue
            cost = n * width + self.charge * len(at) + 32 * len(sixteen_cases(patch.tolist()))
            if cost < least:
                best, least = width, cost
        return best

    def joined(self, gaps, heads):
        ns = np.diff(np.append(heads, len(gaps)))
        cut = np.flatnonzero((np.arange(len(gaps)) - np.repeat(heads, ns)) % FRAME == 0)
        data, sizes = self.frames_many(gaps - 1, cut)
        return data, np.add.reduceat(sizes, np.searchsorted(cut, heads))

    def widths_many(self, values: np.ndarray, heads: np.ndarray) -> np.ndarray:
        """width() of many blocks of values that begin at heads: all blocks try their next width at once."""
        n, bits = np.diff(np.append(heads, len(values))), bit_lengths(values)
        frame = np.repeat(np.arange(len(n)), n)
        within = np.arange(len(values)) - heads[frame]
        most = np.maximum.reduceat(bits, heads)
        guess = np.sort(frame * 64 + bits)[heads + np.maximum(0, np.ceil(n * (1 - self.share)).astype(np.int64) - 1)] % 64
        best, least = most.copy(), n * most
        # By width: how many values are over it, and by how many bits. With a bit for each place, a patch takes no less.
        wide = int(most.max()) + 1
        over = np.bincount(frame * wide + bits, minlength=len(n) * wide).reshape(-1, wide)[:, ::-1].cumsum(axis=1)[:, ::-1]
        over = np.append(over[:, 1:], np.zeros((len(n), 1), np.int64), axis=1)
        patch = over + over[:, ::-1].cumsum(axis=1)[:, ::-1]
        bound = n[:, None] * np.arange(wide) + self.charge * over + 32 * -(-patch // 28)
        rows = np.arange(len(n))
        for step in sorted(range(-wide, wide), key=abs):
            width = guess + step
            live = (width >= 0) & (width < most)
            live &= bound[rows, np.where(live, width, 0)] < least
            if not live.any():
                continue
            at = spread(heads[live], n[live])
            at = at[bits[at] > width[frame[at]]]
            owner, count = frame[at], np.bincount(frame[at], minlength=len(n))
            gap = bit_lengths(np.where(np.diff(owner, prepend=-1) != 0, within[at], np.diff(at, prepend=0)))
            high = bits[at] - width[owner]
            patch = np.bincount(owner, np.maximum(gap, 1) + np.maximum(high, 1), len(n)).astype(np.int64)
            live &= n * width + self.charge * count + 32 * -(-patch // 28) < least
            if not live.any():
                continue
            keep, chosen = live[owner], np.flatnonzero(live)
            pairs, first = self._pairs(gap[keep], high[keep], count[chosen])
            words = np.diff(np.searchsorted(sixteen_many(pairs, first)[1], np.append(first, len(pairs))))
            cost = n[chosen] * width[chosen] + self.charge * count[chosen] + 32 * words
            less = cost < least[chosen]
            best[chosen[less]], least[chosen[less]] = width[chosen[less]], cost[less]
        return best

    @staticmethod
    def _pairs(ahead: np.ndarray, behind: np.ndarray, count: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Block by block, the block's `count` values of one array and then those of the other; and where each block begins."""
        first = 2 * (np.cumsum(count) - count)
        out = np.empty(len(ahead) + len(behind), np.int64)
        out[spread(first, count)], out[spread(first + count, count)] = ahead, behind
        return out, first

    def frames_many(self, values: np.ndarray, heads: np.ndarray) -> tuple[bytes, np.ndarray]:
        """encode_block() of many blocks of values that begin at heads, each in its best width: payloads, joined, and the bytes of each."""
        if not len(heads):
            return b"", np.zeros(0, np.int64)
        n, width = np.diff(np.append(heads, len(values))), self.widths_many(values, heads)
        frame = np.repeat(np.arange(len(n)), n)
        within, wide = np.arange(len(values)) - heads[frame], width[frame]
        at = np.flatnonzero(bit_lengths(values) > wide)
        owner, count = frame[at], np.bincount(frame[at], minlength=len(n))
        patched, words = np.flatnonzero(count), np.zeros(len(n), np.int64)
        patch = b""
        if len(at):
            ahead = np.where(np.diff(owner, prepend=-1) != 0, within[at], np.diff(at, prepend=0))
            patch, size = _WORD16.packed_many(*self._pairs(ahead, values[at] >> wide[at], count[patched]))
            words[patched] = size // 4
        packed = (n * width + 7) // 8
        sizes = 5 + packed + 4 * words
        place = np.cumsum(sizes) - sizes
        bits = np.zeros(8 * int(sizes.sum()), np.uint8)
        head = width << 26 | (words & 127) << 19 | (n - 1) << 11 | count << 3
        put_fixed(bits, 8 * place, head, np.full(len(n), 32))
        put_fixed(bits, 8 * place + 32, words >> 7, np.full(len(n), 8))
        put_fixed(bits, 8 * (place[frame] + 5) + within * wide, values & ((1 << wide) - 1), wide)
        out = np.packbits(bits)
        out[spread(place + 5 + packed, 4 * words)] = np.frombuffer(patch, np.uint8)
        return out.tobytes(), sizes


class HybridFrame(RunCoder):
    """Runs of 32 ones or more are header-only blocks: the flag and 31 bits of length. What is between them goes to blocks of
    up to 128 plain gaps."""

    name, least_run = "hybrid_frame", 32
    FLAG = 1 << 31

    def __init__(self, objective: str = "size"):
        self.frame = OptPatchedFrame(objective)

    def encode_values(self, gaps):
        is_run, value = tokens(gaps, self.least_run)
        cut = np.flatnonzero(np.diff(is_run.astype(np.int8), prepend=2))
        out = []
        for a, b in zip(cut.tolist(), [*cut[1:].tolist(), len(value)]):
            if is_run[a]:
                out += [struct.pack(">I", self.FLAG | int(v)) for v in value[a:b]]
            else:
                for i in range(a, b, FRAME):
                    block = value[i : min(b, i + FRAME)]
                    out.append(self.frame.encode_block(block, self.frame.width(block)))
        return b"".join(out)

    def joined(self, gaps, heads):
        place, is_run, value = placed_tokens(gaps, self.least_run, heads)
        head = np.zeros(len(place), bool)
        head[np.searchsorted(place, heads)] = True
        begins = head | is_run | np.append(True, is_run[:-1])  # runs stand alone, values between them are cut into frames
        within = np.arange(len(place)) - np.maximum.accumulate(np.where(begins, np.arange(len(place)), 0))
        cut = np.flatnonzero(within % FRAME == 0)
        run = is_run[cut]
        plain, inner = value[~is_run], np.cumsum(~is_run) - 1
        data, held = self.frame.frames_many(plain, inner[cut[~run]])
        sizes = np.full(len(cut), 4)
        sizes[~run] = held
        at = np.cumsum(sizes) - sizes
        out = np.zeros(int(sizes.sum()), np.uint8)
        out[spread(at[~run], held)] = np.frombuffer(data, np.uint8)
        out[spread(at[run], sizes[run])] = np.frombuffer((value[cut[run]] | self.FLAG).astype(">u4").tobytes(), np.uint8)
        return out.tobytes(), np.add.reduceat(sizes, np.searchsorted(cut, np.flatnonzero(head)))

    def decode_tokens(self, data, n):
        at, flags, values = 0, [], []
        while at < len(data):
            if data[at] & 128:
                (h,) = struct.unpack_from(">I", data, at)
                block, at = np.array([h & (self.FLAG - 1)], np.int64), at + 4
                flags.append(np.ones(1, bool))
            else:
                block, at = self.frame.read_block(data, at)
                flags.append(np.zeros(len(block), bool))
            values.append(block)
        return (np.concatenate(flags), np.concatenate(values)) if values else (np.zeros(0, bool), np.zeros(0, np.int64))
