"""Renumbering by intersections: documents of the deepest intersection of a chain of lists get consecutive numbers.

All that the rounds look at is a document's signature, the ranks of the selected lists that hold it. So the rounds are planned
over distinct signatures with weights, as rules (chain of lists, least depth), and the rules are replayed for every document:
its place is the first round that takes it, then the depth of the chain that holds it, then its place in the base order.

Rounds: the head of the queue is intersected with its followers while M or more documents are left. A chain of one list numbers
all its documents. A longer chain numbers those in its first two lists or more, deepest first; what is left of its lists goes
back to the queue.
"""

from __future__ import annotations

from collections.abc import Iterable, Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from strandex.operators.orders import order_by_columns
from strandex.plans.scratch import written

#: Signatures that one task, or the driver, plans over.
LOCAL_SIGNATURES = 200_000
#: Ranks in all signatures that auto and global bring to the driver at once, as one array of four bytes each.
LOCAL_ENTRIES = 1 << 23
#: Followers looked at in one job by the global strategy.
LOOK_AHEAD = 64
#: Rules that are replayed in one pass over a batch.
RULES = 32
#: Ranks of signatures that a task looks at at once.
PIECE = 1 << 18
#: Counts by rank are moved in pieces of so many ranks.
SLICE = 1 << 16
#: Counts of a task, by kind and slice; and the round of a signature that no rule has taken.
COUNTS, NEVER = "kind int, slice int, n binary", 1 << 40
Rule = tuple[list[int], int]


def _queue(waiting: np.ndarray, tails: np.ndarray, residual: np.ndarray, from_pair: np.ndarray, reinsertion: str) -> np.ndarray:
    """The queue after tails come back, without lists of which nothing is left. waiting keeps its order; ranks marked in from_pair that
    were not used stay in front."""
    waiting, tails = waiting[residual[waiting] > 0], tails[residual[tails] > 0]
    if reinsertion == "fifo":
        return np.concatenate((waiting, tails))
    if reinsertion == "rank":
        return np.sort(np.concatenate((waiting, tails)))
    rest = np.concatenate((waiting[~from_pair[waiting]], tails))
    return np.concatenate((waiting[from_pair[waiting]], rest[np.lexsort((rest, -residual[rest]))]))


def _marks(from_pair: Iterable[int], top: int) -> np.ndarray:
    marks = np.zeros(top + 1, bool)
    marks[[r for r in from_pair if r <= top]] = True
    return marks


def plan_rules(
    signatures: list[tuple[tuple[int, ...], int]], least: int, from_pair: Iterable[int] = (), reinsertion: str = "length_desc", threshold_on: str = "residual",
    max_rounds: int | None = None,
) -> list[Rule]:
    """Rules of all rounds from (signature, weight) pairs. Ranks count from 1."""
    sizes = np.array([len(s) for s, _ in signatures], np.int64)
    ranks = np.fromiter((r for s, _ in signatures for r in s), np.int32, int(sizes.sum()))
    return plan_packed(ranks, sizes, np.array([w for _, w in signatures], np.int64), least, _marks(from_pair, int(ranks.max(initial=0))), reinsertion, threshold_on, max_rounds)


def plan_packed(
    ranks: np.ndarray, sizes: np.ndarray, weight: np.ndarray, least: int, pairs: np.ndarray, reinsertion: str = "length_desc", threshold_on: str = "residual",
    max_rounds: int | None = None, queue: np.ndarray | None = None,
) -> list[Rule]:
    """As plan_rules, of signatures one after the other in ranks, sizes long. pairs: marks by rank. queue: as rounds before have left it.

    A list is held as the places of the signatures that have it: memory and time follow the signatures' lengths, not lists
    times signatures."""
    if least < 1:
        raise ValueError("the threshold is at least 1")
    n, top = len(sizes), len(pairs) - 1
    first = np.cumsum(sizes) - sizes
    places = np.repeat(np.arange(n, dtype=np.int32), sizes)[np.argsort(ranks, kind="stable")]
    begin = np.append(0, np.cumsum(np.bincount(ranks, minlength=top + 1)))
    residual = np.bincount(ranks, np.repeat(weight, sizes), top + 1).astype(np.int64)
    content: dict[int, np.ndarray] = {}
    unfixed, marked, pairs = np.ones(n, bool), np.zeros(n, bool), pairs.copy()
    member = lambda r: places[begin[r] : begin[r + 1]]

    def shared(a: np.ndarray, b: np.ndarray) -> np.ndarray:
        marked[a] = True
        both = b[marked[b]]
        marked[a] = False
        return both

    queue, rules = np.flatnonzero(residual) if queue is None else queue, []
    while len(queue) and (max_rounds is None or len(rules) < max_rounds):
        head, chain = content.get(int(queue[0]), member(queue[0])), 1
        depth = head[unfixed[head]] if threshold_on == "residual" else head
        for r in queue[1:].tolist():
            depth = shared(depth, content.get(r, member(r)))
            if int(weight[depth].sum()) < least:
                break
            chain += 1
        chain, waiting = queue[:chain], queue[chain:]
        taken = member(chain[0]) if len(chain) == 1 else shared(member(chain[0]), member(chain[1]))
        taken = taken[unfixed[taken]]
        rules.append((chain.tolist(), 1 if len(chain) == 1 else 2))
        unfixed[taken] = False
        of = np.repeat(taken, sizes[taken])
        at = np.arange(len(of)) - np.repeat(np.cumsum(sizes[taken]) - sizes[taken], sizes[taken]) + first[of]
        np.subtract.at(residual, ranks[at], weight[of])
        for r in chain.tolist():
            content[r] = member(r)[unfixed[member(r)]]
        pairs[chain] = False
        queue = _queue(waiting, chain if len(chain) > 1 else chain[:0], residual, pairs, reinsertion)
    return rules


def by_head(rules: list[Rule]) -> dict[int, list[tuple[int, list[int], int]]]:
    """Rules with their numbers, by the list that their chain begins with."""
    out: dict[int, list[tuple[int, list[int], int]]] = {}
    for k, (chain, least) in enumerate(rules):
        out.setdefault(chain[0], []).append((k, chain, least))
    return out


def replay(signature: tuple[int, ...], heads: dict[int, list[tuple[int, list[int], int]]], n_rules: int) -> tuple[int, int]:
    """(round, depth) at which a signature is taken; (n_rules, 0) if never. Only rules whose first list has it are looked at."""
    has, best = set(signature), (n_rules, 0)
    for r in signature:
        for k, chain, least in heads.get(r, ()):
            if k >= best[0]:
                break
            depth = next((i for i, x in enumerate(chain) if x not in has), len(chain))
            if depth >= least:
                best = k, depth
                break
    return best


def forward_of(postings: DataFrame, list_rank: DataFrame) -> DataFrame:
    """(old_id, sig): documents with the ascending ranks of the selected lists that hold them, if any do."""
    return postings.join(list_rank.select("term", "rank"), "term").groupBy(F.col("doc_id").alias("old_id")).agg(F.array_sort(F.collect_set("rank")).alias("sig"))


def signatures_of(forward: DataFrame, base: DataFrame) -> DataFrame:
    """(old_id, base, sig): all documents of a base order with their signatures."""
    return base.select("old_id", F.col("new_id").alias("base")).join(forward, "old_id", "left").withColumn("sig", F.coalesce("sig", F.array().cast("array<int>")))


def unpacked(sig: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """(ranks, sizes) of a column of signatures."""
    return sig.flatten().to_numpy(zero_copy_only=False), np.diff(sig.offsets.to_numpy()).astype(np.int64)


def pieces(batches: Iterable[pa.RecordBatch], column: int) -> Iterator[pa.RecordBatch]:
    """Batches cut so that the signatures of a piece have at most PIECE ranks, or it is one row: a task's arrays are bounded by that."""
    for batch in batches:
        ends, a = np.cumsum(unpacked(batch.column(column))[1]), 0
        while a < len(ends):
            b = max(a + 1, int(np.searchsorted(ends, PIECE + (ends[a - 1] if a else 0), "right")))
            yield batch.slice(a, b - a)
            a = b


def _held(ranks: np.ndarray, sizes: np.ndarray, names: np.ndarray) -> np.ndarray:
    """Which of the lists `names` hold each document: a row a document."""
    column = np.full(int(max(ranks.max(initial=0), names.max(initial=0))) + 1, -1, np.int32)
    column[names] = np.arange(len(names))
    at = column[ranks]
    hit = at >= 0
    out = np.zeros((len(sizes), len(names)), bool)
    out[np.repeat(np.arange(len(sizes)), sizes)[hit], at[hit]] = True
    return out


def place(ranks: np.ndarray, sizes: np.ndarray, rules: list[Rule]) -> tuple[np.ndarray, np.ndarray]:
    """(round, depth) at which every signature is taken, as replay() has them, of all signatures at once."""
    rounds, depths, left = np.full(len(sizes), len(rules), np.int64), np.zeros(len(sizes), np.int64), np.arange(len(sizes))
    for k in range(0, len(rules), RULES):
        names = np.array(sorted({r for chain, _ in rules[k : k + RULES] for r in chain}), np.int64)
        held, open_ = _held(ranks, sizes, names), np.ones(len(sizes), bool)
        for i, (chain, least) in enumerate(rules[k : k + RULES], k):
            cols = np.searchsorted(names, chain)
            taken = np.flatnonzero(open_ & held[:, cols[:least]].all(axis=1))
            rounds[left[taken]] = i
            depths[left[taken]] = np.logical_and.accumulate(held[np.ix_(taken, cols)], axis=1).sum(axis=1)
            open_[taken] = False
        ranks, sizes, left = ranks[np.repeat(open_, sizes)], sizes[open_], left[open_]
        if not len(left):
            break
    return rounds, depths


def keyed(sigs: DataFrame, rules: list[Rule]) -> DataFrame:
    """sigs with the columns round and depth in place of sig."""
    rest = [c for c in sigs.columns if c != "sig"]

    def run(batches):
        for batch in pieces(batches, len(rest)):
            rounds, depths = place(*unpacked(batch.column(len(rest))), rules)
            yield pa.RecordBatch.from_arrays([*batch.columns[: len(rest)], pa.array(rounds), pa.array(depths)], [*rest, "round", "depth"])

    return sigs.select(*rest, "sig").mapInArrow(run, ", ".join([*(f"{c} long" for c in rest), "round long", "depth long"]))


def _open(ranks: np.ndarray, sizes: np.ndarray, taken: list[list[int]]) -> tuple[np.ndarray, np.ndarray]:
    """The signatures that have no set of lists of `taken` whole."""
    if not taken:
        return ranks, sizes
    names = np.array(sorted({r for x in taken for r in x}), np.int64)
    held, open_ = _held(ranks, sizes, names), np.ones(len(sizes), bool)
    for x in taken:
        open_ &= ~held[:, np.searchsorted(names, x)].all(axis=1)
    return ranks[np.repeat(open_, sizes)], sizes[open_]


def _left(left: DataFrame, taken: list[list[int]]) -> DataFrame:
    def run(batches):
        for batch in pieces(batches, 0):
            ranks, sizes = _open(*unpacked(batch.column(0)), taken)
            yield pa.RecordBatch.from_arrays([pa.ListArray.from_arrays(pa.array(np.append(0, np.cumsum(sizes)), pa.int32()), pa.array(ranks, pa.int32()))], ["sig"])

    return left.mapInArrow(run, "sig array<int>") if taken else left


def _counts(left: DataFrame, taken: list[list[int]], ahead: np.ndarray, top: int) -> dict[int, np.ndarray]:
    """Of what no set of `taken` has whole: 0: documents by the number of leading lists of `ahead` that hold them; 1 and 2: documents by
    rank, of those in the first list and of those in the first two. Without `ahead`, 1 is of all."""

    def run(batches):
        depths, by_rank = np.zeros(len(ahead) + 1, np.int64), {1: np.zeros(top + 1, np.int64), 2: np.zeros(top + 1, np.int64)}
        for batch in pieces(batches, 0):
            ranks, sizes = _open(*unpacked(batch.column(0)), taken)
            names = np.sort(ahead)
            held = _held(ranks, sizes, names)[:, np.searchsorted(names, ahead)]
            depth = np.logical_and.accumulate(held, axis=1).sum(axis=1)
            depths += np.bincount(depth, minlength=len(depths))
            for k in (1, 2) if len(ahead) else (1,):
                by_rank[k] += np.bincount(ranks[np.repeat(depth >= k, sizes)] if len(ahead) else ranks, minlength=top + 1)
        yield _count_rows(depths, by_rank)

    return _totals(left.mapInArrow(run, COUNTS), len(ahead), top)


def _count_rows(depths: np.ndarray, by_rank: dict[int, np.ndarray]) -> pa.RecordBatch:
    rows = [(0, 0, depths.tobytes())]
    rows += [(k, i // SLICE, n[i : i + SLICE].tobytes()) for k, n in by_rank.items() for i in range(0, len(n), SLICE) if n[i : i + SLICE].any()]
    return pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows), (pa.int32(), pa.int32(), pa.binary()))], ["kind", "slice", "n"])


def _totals(counts: DataFrame, ahead: int, top: int) -> dict[int, np.ndarray]:
    """The sums of what tasks have counted."""

    def total(rows: pd.DataFrame) -> pd.DataFrame:
        n = sum(np.frombuffer(x, np.int64) for x in rows["n"])
        return pd.DataFrame({"kind": rows["kind"][:1], "slice": rows["slice"][:1], "n": [n.tobytes()]})

    out = {0: np.zeros(ahead + 1, np.int64), 1: np.zeros(top + 1, np.int64), 2: np.zeros(top + 1, np.int64)}
    for k, i, n in counts.groupBy("kind", "slice").applyInPandas(total, COUNTS).collect():
        out[k][i * SLICE : (i + 1) * SLICE] = np.frombuffer(n, np.int64)
    return out


def _plan_global(sigs: DataFrame, least: int, from_pair, reinsertion: str, max_rounds: int | None) -> list[Rule]:
    """The same rules with one job a round, until what is left is small enough for the driver, which plans the other rounds. The driver
    sees counts by depth and by list. Written tables hold what was left, and are written anew when half of it is gone."""
    left = sigs.filter(F.size("sig") > 0).select("sig")
    top = left.agg(F.max(F.array_max("sig"))).first()[0] or 0
    residual = _counts(left, [], np.zeros(0, np.int64), top)[1]
    queue, rules, pairs, taken, entries = np.flatnonzero(residual), [], _marks(from_pair, top), [], int(residual.sum())
    while len(queue) and (max_rounds is None or len(rules) < max_rounds):
        if residual.sum() <= LOCAL_ENTRIES:
            ranks, sizes = unpacked(_left(left, taken).toArrow().column(0).combine_chunks())
            return rules + plan_packed(ranks, sizes, np.ones(len(sizes), np.int64), least, pairs, reinsertion, max_rounds=max_rounds and max_rounds - len(rules), queue=queue)
        if 2 * residual.sum() <= entries or len(taken) > LOOK_AHEAD:
            left, taken, entries = written(_left(left, taken), "signatures"), [], int(residual.sum())
        ahead = LOOK_AHEAD
        while True:
            chain = queue[:ahead]
            found = _counts(left, taken, chain, top)
            at_least = np.cumsum(found[0][::-1])[::-1]
            j = next((d - 1 for d in range(2, len(chain) + 1) if at_least[d] < least), len(chain))
            if j < len(chain) or len(chain) == len(queue):
                break
            ahead *= 2
        chain, waiting = queue[:j], queue[j:]
        rules.append((chain.tolist(), 1 if j == 1 else 2))
        taken.append(rules[-1][0][: rules[-1][1]])
        residual -= found[rules[-1][1]]
        pairs[chain] = False
        queue = _queue(waiting, chain if j > 1 else chain[:0], residual, pairs, reinsertion)
    return rules


def _plan_full(sigs: DataFrame, least: int, from_pair, reinsertion: str, max_rounds: int | None) -> list[Rule]:
    """The rules with the threshold on lists as they were when last used, taken documents included, with one job a round and more where chains
    are long. Written tables hold all signatures with the round that took them; the driver sees counts by depth and by list."""
    left = sigs.filter(F.size("sig") > 0).select("sig", F.lit(NEVER).cast("long").alias("taken"))
    top = left.agg(F.max(F.array_max("sig"))).first()[0] or 0
    residual = _counts(left.select("sig"), [], np.zeros(0, np.int64), top)[1]
    queue, rules, pairs, used, start = np.flatnonzero(residual), [], _marks(from_pair, top), np.full(top + 1, -1, np.int64), 0
    while len(queue) and (max_rounds is None or len(rules) < max_rounds):
        if len(rules) - start > LOOK_AHEAD:
            left, start = written(_marked(left, rules[start:], start), "signatures"), len(rules)
        ahead = LOOK_AHEAD
        while True:
            chain = queue[:ahead]
            found = _full_counts(left, rules[start:], start, chain, used[chain], top)
            at_least = np.cumsum(found[0][::-1])[::-1]
            j = next((d - 1 for d in range(2, len(chain) + 1) if at_least[d] < least), len(chain))
            if j < len(chain) or len(chain) == len(queue):
                break
            ahead *= 2
        chain, waiting = queue[:j], queue[j:]
        used[chain] = len(rules)
        rules.append((chain.tolist(), 1 if j == 1 else 2))
        residual -= found[rules[-1][1]]
        pairs[chain] = False
        queue = _queue(waiting, chain if j > 1 else chain[:0], residual, pairs, reinsertion)
    return rules


def _rounds(ranks: np.ndarray, sizes: np.ndarray, taken: np.ndarray, rules: list[Rule], start: int) -> np.ndarray:
    """The round that took each signature, once `rules` from round `start` on are known too."""
    rounds, _ = place(ranks, sizes, rules)
    return np.where((taken == NEVER) & (rounds < len(rules)), rounds + start, taken)


def _marked(left: DataFrame, rules: list[Rule], start: int) -> DataFrame:
    def run(batches):
        for batch in pieces(batches, 0):
            taken = _rounds(*unpacked(batch.column(0)), batch.column(1).to_numpy(), rules, start)
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(taken)], ["sig", "taken"])

    return left.mapInArrow(run, "sig array<int>, taken long")


def _full_counts(left: DataFrame, rules: list[Rule], start: int, ahead: np.ndarray, used: np.ndarray, top: int) -> dict[int, np.ndarray]:
    """As _counts, but 0 counts taken documents too, in the lists that had them when last used, in the rounds `used`."""

    def run(batches):
        depths, by_rank = np.zeros(len(ahead) + 1, np.int64), {1: np.zeros(top + 1, np.int64), 2: np.zeros(top + 1, np.int64)}
        names = np.sort(ahead)
        for batch in pieces(batches, 0):
            ranks, sizes = unpacked(batch.column(0))
            taken = _rounds(ranks, sizes, batch.column(1).to_numpy(), rules, start)
            held = _held(ranks, sizes, names)[:, np.searchsorted(names, ahead)]
            depth = np.logical_and.accumulate(held & (taken[:, None] > used), axis=1).sum(axis=1)
            depths += np.bincount(depth, minlength=len(depths))
            first = np.logical_and.accumulate(held[:, :2], axis=1).sum(axis=1)
            for k in (1, 2):
                by_rank[k] += np.bincount(ranks[np.repeat((first >= k) & (taken == NEVER), sizes)], minlength=top + 1)
        yield _count_rows(depths, by_rank)

    return _totals(left.mapInArrow(run, COUNTS), len(ahead), top)


def rules_of(sigs: DataFrame, least: int, from_pair: Iterable[int] = (), reinsertion: str = "length_desc", threshold_on: str = "residual", max_rounds: int | None = None, strategy: str = "auto") -> list[Rule]:
    """The rules of all rounds from a table with signatures (sig), by the strategies local, global or auto."""
    if least < 1:
        raise ValueError("the threshold is at least 1")
    distinct = sigs.filter(F.size("sig") > 0).groupBy("sig").agg(F.count(F.lit(1)).alias("w"))
    if strategy == "auto":
        small = threshold_on == "full" or (sigs.agg(F.sum(F.size("sig"))).first()[0] or 0) <= LOCAL_ENTRIES
        strategy = "local" if small and distinct.limit(LOCAL_SIGNATURES + 1).count() <= LOCAL_SIGNATURES else "global"
    if strategy == "global":
        return (_plan_global if threshold_on == "residual" else _plan_full)(sigs, least, from_pair, reinsertion, max_rounds)
    rows = distinct.limit(LOCAL_SIGNATURES + 1).toArrow().combine_chunks()
    if len(rows) > LOCAL_SIGNATURES:
        raise ValueError("too many signatures for the local strategy")
    ranks, sizes = unpacked(rows["sig"].combine_chunks())
    return plan_packed(ranks, sizes, rows["w"].to_numpy(), least, _marks(from_pair, int(ranks.max(initial=0))), reinsertion, threshold_on, max_rounds)


def pair_ranks(list_rank: DataFrame) -> list[int]:
    """The ranks of lists that pairs have lent."""
    return [r.rank for r in list_rank.filter("from_pair").select("rank").collect()] if "from_pair" in list_rank.columns else []


def order_intersection(postings: DataFrame, list_rank: DataFrame, base: DataFrame, least: int, reinsertion: str = "length_desc", threshold_on: str = "residual", max_rounds: int | None = None, strategy: str = "auto", shard_docs: int = 1 << 20) -> DataFrame:
    """The intersection order (old_id, new_id).

    postings (term, doc_id), list_rank (term, rank[, from_pair]) of the selected lists, base an order; documents of no selected
    list come last. strategy: local plans on the driver over at most LOCAL_SIGNATURES signatures, global with one job a
    round until at most LOCAL_ENTRIES ranks are left (full threshold: to the end), sharded independently in slices of the base order; auto takes local
    while signatures and ranks are that few, else global, which has the same rules.
    """
    from_pair = pair_ranks(list_rank)
    sigs = written(signatures_of(forward_of(postings, list_rank), base), "sigs")
    if strategy == "sharded":

        def shard(rows: pd.DataFrame) -> pd.DataFrame:
            keys = [tuple(s) for s in rows["sig"]]
            weights: dict[tuple[int, ...], int] = {}
            for k in keys:
                if k:
                    weights[k] = weights.get(k, 0) + 1
            rules = plan_rules(sorted(weights.items()), least, from_pair, reinsertion, threshold_on, max_rounds)
            heads = by_head(rules)
            known = {k: replay(k, heads, len(rules)) for k in set(keys)}
            return pd.DataFrame({"old_id": rows["old_id"], "base": rows["base"], "shard": rows["shard"], "round": [known[k][0] for k in keys], "depth": [known[k][1] for k in keys]})

        sliced = sigs.withColumn("shard", F.floor((F.col("base") - 1) / shard_docs).cast("long"))
        placed = sliced.groupBy("shard").applyInPandas(shard, "old_id long, base long, shard long, round long, depth long")
        return order_by_columns(placed, "old_id", ["shard", "round", F.col("depth").desc(), "base"])
    rules = rules_of(sigs, least, from_pair, reinsertion, threshold_on, max_rounds, strategy)
    return order_by_columns(keyed(sigs, rules), "old_id", ["round", F.col("depth").desc(), "base"])


def order_greedy_path(lists: dict[str, list[int]], docs: list[int]) -> list[int]:
    """Nearest neighbours by Jaccard of the lists that hold each document: a yardstick for a few documents only."""
    if len(docs) > 2000:
        raise ValueError("the path is for 2,000 documents at most")
    terms = {d: {t for t, docs_ in lists.items() if d in set(docs_)} for d in docs}
    left, out = list(docs[1:]), docs[:1]
    while left:
        here = terms[out[-1]]
        near = max(left, key=lambda d: (len(here & terms[d]) / max(1, len(here | terms[d])), -d))
        left.remove(near)
        out.append(near)
    return out
