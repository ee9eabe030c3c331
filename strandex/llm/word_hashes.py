"""Words of many texts at once, as arrays: 64-bit hashes of their lower case and places in code points.

Words are longest stretches without space, tab, line feed, vertical tab, form feed or carriage return. Texts are joined and
hashed in one pass over their bytes, so that nothing is done word by word in Python. A letter whose lower case has several
code points stays as it is, so that places in the lower case are places in the text.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np

_BASE = np.uint64(0x9E3779B97F4A7C15)
#: Characters that are hashed together; one longer text is a group of its own.
GROUP_CHARS = 1 << 22


def mixed(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> np.uint64(31))) * np.uint64(0xBF58476D1CE4E5B9)
    return x ^ (x >> np.uint64(29))


def powers(base: np.uint64, n: int) -> np.ndarray:
    out = np.full(n, base, np.uint64)
    out[:1] = 1
    return np.multiply.accumulate(out)


def lower(text: str) -> str:
    low = text.lower()
    return low if len(low) == len(text) else "".join(c.lower() if len(c.lower()) == 1 else c for c in text)


@dataclass
class Words:
    """Arrays over the words of some texts, text after text. doc: the text's number; line: rises at every line feed and text."""

    hash: np.ndarray
    start: np.ndarray
    end: np.ndarray
    doc: np.ndarray
    line: np.ndarray
    n_docs: int


def words_of(texts: list[str]) -> Words:
    lowered = [lower(t) for t in texts]
    raw = np.frombuffer("\n".join([*lowered, ""]).encode(), np.uint8)
    space = (raw == 32) | ((raw >= 9) & (raw <= 13))
    edge = np.diff(space.astype(np.int8), prepend=1, append=1)
    start, end = np.flatnonzero(edge == -1), np.flatnonzero(edge == 1)
    if not len(start):
        none = np.zeros(0, np.int64)
        return Words(none.astype(np.uint64), none, none, none, none, len(texts))
    # Bytes are weighted by their place in the word; what is before the first word is cut off.
    body, blank = raw[start[0] :], space[start[0] :]
    first = start - start[0]
    size = np.diff(np.append(first, len(body)))
    within = np.arange(len(body)) - np.repeat(first, size)
    within[blank] = 0
    terms = (body.astype(np.uint64) + np.uint64(1)) * powers(_BASE, int(within.max()) + 1)[within]
    terms[blank] = 0
    h = mixed(np.add.reduceat(terms, first) + (end - start).astype(np.uint64))
    # Code points before each byte, and where each text begins.
    point = np.cumsum((raw & 0xC0) != 0x80)
    lengths = np.array([len(t) + 1 for t in lowered], np.int64)
    begins = np.cumsum(lengths) - lengths
    start_point, end_point = point[start] - 1, point[end - 1]
    doc = np.searchsorted(begins, start_point, side="right") - 1
    line = np.searchsorted(np.flatnonzero(raw == 10), start)
    return Words(h, start_point - begins[doc], end_point - begins[doc], doc, line, len(texts))


def over(x: np.ndarray, size: int, join) -> np.ndarray:
    """join over every stretch of `size` places, from stretches of doubled sizes. join(left, right, size of right)."""
    if len(x) < size:
        return x[:0]
    out, done, have, width = None, 0, x, 1
    while True:
        if size & width:
            out = have if out is None else join(out[: len(out) - width], have[done:], width)
            done += width
        if done == size:
            return out
        have, width = join(have[: len(have) - width], have[width:], width), 2 * width


def rolled(h: np.ndarray, size: int, base: np.uint64) -> np.ndarray:
    """A hash of every `size` words in a row."""
    return mixed(over(h, size, lambda a, b, n: a * np.uint64(pow(int(base), n, 1 << 64)) + b))


def digests(h: np.ndarray, first: np.ndarray, base: np.uint64) -> np.ndarray:
    """A hash of each stretch of words; stretches begin at first and end where the next one begins."""
    if not len(first):
        return np.zeros(0, np.uint64)
    size = np.diff(np.append(first, len(h)))
    within = np.arange(len(h)) - np.repeat(first, size)
    return mixed(np.add.reduceat(h * powers(base, int(size.max()))[within], first) + size.astype(np.uint64))


def groups(texts: list[str], limit: int = GROUP_CHARS):
    """(from, to) of groups of texts with at most `limit` characters together, or a single longer one."""
    at, held = 0, 0
    for i, t in enumerate(texts):
        if i > at and held + len(t) > limit:
            yield at, i
            at, held = i, 0
        held += len(t)
    if at < len(texts):
        yield at, len(texts)
