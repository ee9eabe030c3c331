from __future__ import annotations

import numpy as np

from strandex.functions.bits import expand, runs_of, token_intervals

#: Numbers inside a shard stay below this, so that every gap fits the 28 data bits of a word.
LIMIT = 1 << 28


def rebased(gaps: np.ndarray, sizes: np.ndarray, bases: np.ndarray) -> np.ndarray:
    """Running sums of plain gaps that begin anew, from its base, in every group of `sizes` gaps."""
    total = np.append(0, np.cumsum(gaps))
    start = np.cumsum(sizes) - sizes
    return total[1:] + np.repeat(bases - total[start], sizes)


class Coder:
    name = ""
    #: True: differences are stored as they are; False: less one.
    plain = False
    #: Shortest run that becomes a token; 0 where runs are not told apart.
    least_run = 0

    def gaps(self, docs: np.ndarray, base: int) -> np.ndarray:
        gaps = np.diff(docs, prepend=base)
        if len(gaps) and int(gaps.min()) < 1:
            raise ValueError("numbers must rise, and the first must be above the base")
        return gaps if self.plain else gaps - 1

    def encode(self, docs: np.ndarray, base: int = 0) -> bytes:
        return self.encode_values(self.gaps(np.asarray(docs, np.int64), base))

    def encode_many(self, docs: np.ndarray, ns: np.ndarray, bases: np.ndarray) -> tuple[bytes, np.ndarray]:
        """encode() of many blocks with numbers: their payloads, joined, and the bytes of each."""
        heads = np.cumsum(ns) - ns
        if not len(heads):
            return b"", np.zeros(0, np.int64)
        gaps = np.diff(docs, prepend=0)
        gaps[heads] = docs[heads] - bases
        if int(gaps.min()) < 1:
            raise ValueError("numbers must rise, and the first must be above the base")
        found = self.joined(gaps, heads)
        if found is None:
            parts = [self.encode(docs[a : a + n], b) for a, n, b in zip(heads.tolist(), ns.tolist(), bases.tolist())]
            return b"".join(parts), np.array([len(x) for x in parts], np.int64)
        return found

    def joined(self, gaps: np.ndarray, heads: np.ndarray) -> tuple[bytes, np.ndarray] | None:
        """encode_many() from plain gaps of blocks that begin at heads; coders that can code them in one pass say how."""
        return None

    def decode(self, data: bytes, n: int, base: int = 0, last: int | None = None) -> np.ndarray:
        values = self.decode_values(data, n)
        return base + np.cumsum(values if self.plain else values + 1)

    def intervals(self, data: bytes, n: int, base: int = 0, last: int | None = None) -> tuple[np.ndarray, np.ndarray]:
        """(start, stop), rising; adjacent ones may touch."""
        return runs_of(self.decode(data, n, base, last))

    def intervals_many(self, payloads: list[bytes], ns: np.ndarray, bases: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """intervals() of many blocks, one after the other; coders that can decode them in one pass say how."""
        values = self.values_many(payloads, ns)
        if values is None:
            found = [self.intervals(d, n, b) for d, n, b in zip(payloads, ns.tolist(), bases.tolist())]
            return (np.concatenate([a for a, _ in found]), np.concatenate([b for _, b in found])) if found else (np.zeros(0, np.int64),) * 2
        stop = rebased(values if self.plain else values + 1, ns, bases)
        return stop, stop

    def decode_many(self, payloads: list[bytes], ns: np.ndarray, bases: np.ndarray) -> np.ndarray:
        """The numbers of many blocks, one after the other."""
        values = self.values_many(payloads, ns)
        if values is None:
            found = [self.decode(d, n, b) for d, n, b in zip(payloads, ns.tolist(), bases.tolist())]
            return np.concatenate(found) if found else np.zeros(0, np.int64)
        return rebased(values if self.plain else values + 1, ns, bases)

    def values_many(self, payloads: list[bytes], ns: np.ndarray) -> np.ndarray | None:
        return None

    def encode_values(self, values: np.ndarray) -> bytes:
        raise NotImplementedError

    def decode_values(self, data: bytes, n: int) -> np.ndarray:
        raise NotImplementedError

    def bits(self, docs: np.ndarray, base: int = 0) -> int:
        return 8 * len(self.encode(docs, base))


class RunCoder(Coder):
    """Plain differences, long runs as one token."""

    plain = True

    def decode_tokens(self, data: bytes, n: int) -> tuple[np.ndarray, np.ndarray]:
        """(is_run, value) of the tokens that hold n numbers."""
        raise NotImplementedError

    def intervals(self, data, n, base=0, last=None):
        return token_intervals(*self.decode_tokens(data, n), base)

    #: True where the tokens of joined payloads are the joined tokens.
    joins = True

    def intervals_many(self, payloads, ns, bases):
        if not self.joins:
            return super().intervals_many(payloads, ns, bases)
        is_run, value = self.decode_tokens(b"".join(payloads), int(ns.sum()))
        # Tokens hold ns numbers a block in turn: where the running count of numbers is, so is the block.
        held = np.cumsum(np.where(is_run, value, 1))
        sizes = np.diff(np.append(0, np.searchsorted(held, np.cumsum(ns)) + 1)) if len(ns) else np.zeros(0, np.int64)
        stop = rebased(value, sizes, bases)
        return np.where(is_run, stop - value + 1, stop), stop

    def decode_many(self, payloads, ns, bases):
        return expand(*self.intervals_many(payloads, ns, bases))

    def decode(self, data, n, base=0, last=None):
        return expand(*self.intervals(data, n, base))
