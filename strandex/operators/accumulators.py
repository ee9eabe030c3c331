"""Term-at-a-time accumulators: a slice of documents at a time, an array of scores and one of counts a query."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa

#: Documents in a slice. A task holds the asked postings of one slice.
SLICE_DOCS = 1 << 11
#: Rows of a result that a task holds before it passes them on.
TOLD_ROWS = 1 << 18


def _slices(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple[int, list[np.ndarray]]]:
    """(slice, term ids, numbers, frequencies) of batches sorted by slice."""
    held, key = [], None
    for batch in batches:
        cols = [c.to_numpy(zero_copy_only=False) for c in batch.columns]
        edges = np.flatnonzero(np.diff(cols[0])) + 1
        for a, b in zip([0, *edges.tolist()], [*edges.tolist(), batch.num_rows]):
            if a == b:
                continue
            if held and int(cols[0][a]) != key:
                yield key, [np.concatenate(x) for x in zip(*held)]
                held = []
            key = int(cols[0][a])
            held.append([c[a:b] for c in cols[1:]])
    if held:
        yield key, [np.concatenate(x) for x in zip(*held)]


def accumulator(queries: list[tuple], kind: str, slice_docs: int):
    """For mapInArrow: (query_id, doc_id, score) from rows (slice, term_id, doc_id, tf) sorted by slice and term."""

    def told(rows: list[tuple]) -> pa.RecordBatch:
        return pa.RecordBatch.from_arrays([pa.array(np.concatenate(x)) for x in zip(*rows)], ["query_id", "doc_id", "score"])

    def run(batches):
        score, seen = np.zeros(slice_docs, np.int64), np.zeros(slice_docs, np.int32)
        for number, (term, docs, tf) in _slices(batches):
            low = number * slice_docs + 1
            terms, at = np.unique(term, return_index=True)
            lists = dict(zip(terms.tolist(), zip(at.tolist(), [*at[1:].tolist(), len(term)])))
            rows, n = [], 0
            for query, asked, idfs, _ in queries:
                held = [(lists[t], idf) for t, idf in zip(asked, idfs) if t in lists]
                if not held or kind == "and" and len(held) < len(asked):
                    continue
                score[:], seen[:] = 0, 0
                for (a, b), idf in held:
                    here = docs[a:b] - low
                    score[here] += tf[a:b] * idf
                    seen[here] += 1
                found = np.flatnonzero(seen == len(asked) if kind == "and" else seen)
                if len(found):
                    rows.append((np.full(len(found), query, np.int64), found + low, score[found]))
                    n += len(found)
                if n >= TOLD_ROWS:
                    yield told(rows)
                    rows, n = [], 0
            if rows:
                yield told(rows)

    return run
