"""Near-duplicates by b-bit MinHash, confirmed on full shingle sets.

One pass over the texts gives each document the digest of its shingle set, the keys of its bands and a packed signature that
holds the low bits of each minimum. Documents with equal sets form a class, and the class's smallest id stands for it from
there on. Classes that share a band key are candidates; instead of all pairs of a key, each class meets two hubs of the key.
Bit counts of the packed signatures estimate the similarity, corrected for chance collisions of the low bits; pairs far
below the threshold go, all others are confirmed on full sets. Keys whose classes then still lie in different components
are compared across components in full, so that no link between components is lost. Links are joined to components by
alternating star steps.

With bands of 4 out of 128 minima, a pair at similarity 0.8 shares no band with probability 5e-8. Shingles are compared by
64-bit hash.

Defined cases: a null text is empty; a document without words is linked with nothing; ids name documents, and rows that share
one are a class member each; rows without an id are linked with nothing, get no component and are kept; an empty table gives
an empty result; columns beside id and text are not read.
"""

from __future__ import annotations

import math

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from strandex.llm.common import settle, table

BANDS, ROWS, LOW_BITS = 32, 4, 4
MINIMA = BANDS * ROWS
#: Confirmed are pairs whose estimate is at most this far below the threshold: 4.6 standard deviations.
SLACK = 0.17
NO_ID = -(1 << 63)
#: Distinct words whose hash a Python worker remembers.
WORD_CACHE = 500_000
_LOWER = bytes(c + 32 if 65 <= c <= 90 else c for c in range(256))
_SEEDS = np.random.default_rng(20240229)
_MUL = (_SEEDS.integers(0, 1 << 32, MINIMA, dtype=np.uint64) | np.uint64(1)).astype(np.uint32)
_ADD = _SEEDS.integers(0, 1 << 32, MINIMA, dtype=np.uint64).astype(np.uint32)
_PLACE = _SEEDS.integers(0, 1 << 63, 64, dtype=np.uint64) | np.uint64(1)
_EMPTY = np.zeros(0, np.uint64)


def _mix(h: np.ndarray) -> np.ndarray:
    h = (h ^ (h >> np.uint64(31))) * np.uint64(0x9E3779B97F4A7C15)
    h = (h ^ (h >> np.uint64(29))) * np.uint64(0xBF58476D1CE4E5B9)
    return h ^ (h >> np.uint64(32))


class _Words(dict):
    def __missing__(self, word: bytes) -> int:
        if len(self) >= WORD_CACHE:
            self.clear()
        self[word] = h = xxhash.xxh3_64_intdigest(word)
        return h


class Shingler:
    """Sorted distinct 64-bit shingle hashes of a text."""

    def __init__(self, width: int):
        self.width, self.words = width, _Words()

    def __call__(self, text: str | None) -> np.ndarray:
        words = (text or "").encode().translate(_LOWER).split()
        n, k = len(words), self.width
        if not n:
            return _EMPTY
        if n < k:
            return np.array([xxhash.xxh3_64_intdigest(b" ".join(words), seed=77)], np.uint64)
        h = np.fromiter(map(self.words.__getitem__, words), np.uint64, n)
        total = h[: n - k + 1] * _PLACE[0]
        for i in range(1, k):
            total = total + h[i : n - k + 1 + i] * _PLACE[i]
        return np.unique(_mix(total))


def minima(shingles: np.ndarray) -> np.ndarray:
    """MINIMA minima of 32 bits."""
    low = (shingles & np.uint64(0xFFFFFFFF)).astype(np.uint32)
    out = np.full(MINIMA, 0xFFFFFFFF, np.uint32)
    for i in range(0, len(low), 1024):
        np.minimum(out, (low[i : i + 1024, None] * _MUL + _ADD).min(axis=0), out=out)
    return out


def band_keys(mins: np.ndarray) -> np.ndarray:
    parts = mins.reshape(BANDS, ROWS).astype(np.uint64)
    key = np.arange(1, BANDS + 1, dtype=np.uint64) * np.uint64(0x9E3779B97F4A7C15)
    for i in range(ROWS):
        key = _mix(key ^ (parts[:, i] * _PLACE[8 + i]))
    return key.view(np.int64)


def packed(mins: np.ndarray) -> np.ndarray:
    """The low bits of all minima, in words of 64 bits."""
    per = 64 // LOW_BITS
    low = (mins.astype(np.uint64) & np.uint64((1 << LOW_BITS) - 1)).reshape(-1, per)
    return np.bitwise_or.reduce(low << (np.arange(per, dtype=np.uint64) * np.uint64(LOW_BITS)), axis=1).view(np.int64)


def _sign(width: int):
    def run(batches):
        shingler = Shingler(width)
        for batch in batches:
            ids, ns, d1, d2, keys, sigs = [], [], [], [], [], []
            for i, text in zip(batch.column(0).to_pylist(), batch.column(1)):
                s = shingler(text.as_py())
                ids.append(i), ns.append(len(s))
                if not len(s):
                    d1.append(None), d2.append(None), keys.append(None), sigs.append(None)
                    continue
                digest = np.frombuffer(xxhash.xxh3_128_digest(s.tobytes()), np.int64)
                m = minima(s)
                d1.append(int(digest[0])), d2.append(int(digest[1])), keys.append(band_keys(m)), sigs.append(packed(m))
            yield pa.RecordBatch.from_arrays(
                [pa.array(ids, pa.int64()), pa.array(ns, pa.int64()), pa.array(d1, pa.int64()), pa.array(d2, pa.int64()), pa.array(keys, pa.list_(pa.int64())), pa.array(sigs, pa.list_(pa.int64()))],
                ["doc_id", "n_shingles", "d1", "d2", "bands", "sig"],
            )

    return run


def signed(docs: DataFrame, width: int) -> DataFrame:
    """docs (doc_id, text) -> set size, set digest, band keys and packed signature."""
    return docs.mapInArrow(_sign(width), "doc_id long, n_shingles long, d1 long, d2 long, bands array<long>, sig array<long>")


def estimate(a: Column, b: Column) -> Column:
    """Similarity by bit counts of two packed signatures, corrected for chance collisions."""
    lanes = sum(1 << i for i in range(0, 64, LOW_BITS))
    differ = F.lit(0)
    for i in range(MINIMA * LOW_BITS // 64):
        x = F.get(a, F.lit(i)).bitwiseXOR(F.get(b, F.lit(i)))
        for shift in (1, 2):  # a lane's lowest bit is set if any of its four differ
            x = x.bitwiseOR(F.shiftrightunsigned(x, shift))
        differ = differ + F.bit_count(x.bitwiseAND(F.lit(lanes)))
    chance = 1.0 / (1 << LOW_BITS)
    return ((F.lit(1.0) - differ / F.lit(float(MINIMA))) - chance) / (1 - chance)


def _sets(width: int):
    def run(batches):
        shingler = Shingler(width)
        for batch in batches:
            ids, ns, sets, held = [], [], [], 0
            for i, text in zip(batch.column(0).to_pylist(), batch.column(1)):
                s = shingler(text.as_py())
                ids.append(i), ns.append(len(s)), sets.append(s.tobytes())
                held += len(sets[-1])
                if held > 16 << 20:
                    yield pa.RecordBatch.from_arrays([pa.array(ids, pa.int64()), pa.array(ns, pa.int64()), pa.array(sets, pa.binary())], ["id", "n", "items"])
                    ids, ns, sets, held = [], [], [], 0
            yield pa.RecordBatch.from_arrays([pa.array(ids, pa.int64()), pa.array(ns, pa.int64()), pa.array(sets, pa.binary())], ["id", "n", "items"])

    return run


def _exploded(batches):
    """(s, rep): a row for each shingle of each set."""
    for batch in batches:
        for i, items in zip(batch.column(0).to_pylist(), batch.column(1)):
            values = _unpacked(items.as_py()).view(np.int64)
            yield pa.RecordBatch.from_arrays([pa.array(values), pa.array(np.full(len(values), i, np.int64))], ["s", "rep"])


def _unpacked(items: bytes) -> np.ndarray:
    return np.frombuffer(items, np.uint64)


def _confirm(percent: int):
    def run(batches):
        for batch in batches:
            cols = [batch.column(i) for i in range(6)]
            ok, last = [], (None, None)
            for i in range(batch.num_rows):
                a, na, nb = cols[0][i].as_py(), cols[2][i].as_py(), cols[4][i].as_py()
                if percent * max(na, nb) > 100 * min(na, nb):
                    ok.append(False)
                    continue
                if last[0] != a:
                    last = (a, _unpacked(cols[3][i].as_py()))
                x, y = last[1], _unpacked(cols[5][i].as_py())
                both = np.concatenate((x, y))
                both.sort(kind="stable")
                shared = int((both[1:] == both[:-1]).sum())
                ok.append(100 * shared >= percent * (na + nb - shared))
            keep = pa.array(ok, pa.bool_())
            yield pa.RecordBatch.from_arrays([cols[0].filter(keep), cols[1].filter(keep)], ["u", "v"])

    return run


def confirmed(pairs: DataFrame, sets: DataFrame, percent: int) -> DataFrame:
    """The pairs (u, v) whose full sets reach the threshold."""
    of = lambda end, n: sets.select(F.col("id").alias(end), F.col("n").alias(f"n{n}"), F.col("items").alias(f"items{n}"))
    both = pairs.select("u", "v").join(of("v", 2), "v").join(of("u", 1), "u")
    return both.select("u", "v", "n1", "items1", "n2", "items2").mapInArrow(_confirm(percent), "u long, v long")


def components(links: DataFrame) -> DataFrame:
    """(node, component) of the nodes of links (u, v): the smallest node that can be reached.

    Alternating star steps: neighbours above a node move to its smallest neighbour, then those below it do, until nothing
    moves. Each step groups by node with partial aggregation; each round is written, so lineage stays short.
    """
    edges = settle(links.select(F.greatest("u", "v").alias("a"), F.least("u", "v").alias("b")).filter("a <> b").distinct(), "edges")
    mark = lambda e: e.agg(F.count(F.lit(1)), F.sum(F.xxhash64("a", "b").cast("decimal(38,0)"))).first()
    before = mark(edges)
    while before[0]:
        both = edges.unionByName(edges.select(F.col("b").alias("a"), F.col("a").alias("b")))
        least = both.groupBy("a").agg(F.min("b").alias("m")).select("a", F.least("m", "a").alias("m"))
        large = both.join(least, "a").filter("b > a").select(F.col("b").alias("a"), F.col("m").alias("b"))
        large = large.filter("a <> b").distinct()
        down = large.groupBy("a").agg(F.min("b").alias("m"))
        small = large.join(down, "a").select(F.explode(F.array(F.struct(F.col("b").alias("a"), F.col("m").alias("b")), F.struct("a", F.col("m").alias("b")))).alias("e")).select("e.*")
        edges = settle(small.filter("a <> b").distinct(), "edges")
        after = mark(edges)
        if after == before:
            break
        before = after
    return edges.groupBy(F.col("a").alias("node")).agg(F.min("b").alias("component"))


def _labelled(rows: DataFrame, comps: DataFrame) -> DataFrame:
    return rows.join(comps.withColumnRenamed("node", "rep"), "rep", "left").withColumn("component", F.coalesce("component", "rep"))


def clustered(docs: DataFrame, width: int = 5, percent: int = 80, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, n_shingles, component_id, kept): one row per row of docs."""
    texts = docs.select(F.coalesce(F.col(id_col).cast("long"), F.lit(NO_ID)).alias("doc_id"), F.col(text_col).cast("string").alias("text"))
    sign = settle(signed(texts, width), "signed")
    known = F.col("doc_id") != NO_ID
    real = sign.filter((F.col("n_shingles") > 0) & known)
    classes = settle(real.groupBy("d1", "d2").agg(F.min("doc_id").alias("rep")), "classes")
    reps = classes.select("d1", "d2", F.col("rep").alias("doc_id")).join(real, ["doc_id", "d1", "d2"]).select(F.col("doc_id").alias("rep"), "n_shingles", "bands", "sig").dropDuplicates(["rep"])

    banded = reps.select("rep", F.explode("bands").alias("key"))
    turn = F.struct(F.xxhash64("rep").alias("h"), "rep")
    hubs = banded.groupBy("key").agg(F.min("rep").alias("hub"), F.max("rep").alias("top"), F.min(turn).alias("other")).filter("hub <> top").select("key", "hub", F.col("other.rep").alias("other"))
    shared = settle(banded.join(hubs, "key"), "shared")  # only classes that share a key, and its two hubs
    # Written, so that the joins with it have exchanges of their own and a large family's hub can be split over tasks.
    sigs = settle(reps.select("rep", "n_shingles", "sig"), "sigs")

    def candidates(pairs: DataFrame) -> DataFrame:
        near = estimate(F.col("s1"), F.col("s2")) >= percent / 100 - SLACK
        sized = percent * F.greatest("n1", "n2") <= 100 * F.least("n1", "n2")
        a = sigs.select(F.col("rep").alias("u"), F.col("n_shingles").alias("n1"), F.col("sig").alias("s1"))
        b = sigs.select(F.col("rep").alias("v"), F.col("n_shingles").alias("n2"), F.col("sig").alias("s2"))
        return pairs.join(b, "v").join(a, "u").filter(sized & near).select("u", "v")

    met = shared.select(F.explode(F.array_distinct(F.array("hub", "other"))).alias("hub"), "rep").filter("hub <> rep")
    met = settle(candidates(met.select(F.least("hub", "rep").alias("u"), F.greatest("hub", "rep").alias("v")).distinct()), "pairs")

    ids = shared.select(F.col("rep").alias("doc_id")).distinct()
    sets = settle(texts.join(ids, "doc_id", "left_semi").mapInArrow(_sets(width), "id long, n long, items binary").dropDuplicates(["id"]), "sets")
    links = settle(confirmed(met, sets, percent), "links")
    comps = settle(components(links), "components")

    # Classes of keys that are not yet in one component are open: what lies across components is compared in full.
    placed = settle(_labelled(shared.select("key", "rep"), comps), "placed")
    mixed = lambda rows, key: rows.groupBy(key).agg(F.min("component").alias("lo"), F.max("component").alias("hi")).filter("lo <> hi").select(key)
    open_ = settle(placed.join(mixed(placed, "key"), "key").select("rep", "component").distinct().join(sigs.withColumnRenamed("n_shingles", "n"), "rep"), "open")
    # Prefixes: with shingles ordered from rare to common, two sets that reach the threshold share one among the first
    # n - percent * n + 1 of each; what follows the first shared one bounds the rest, by its place in either order.
    items = settle(sets.join(open_.select(F.col("rep").alias("id")), "id", "left_semi").select("id", "items").mapInArrow(_exploded, "s long, rep long"), "items")
    often = items.groupBy("s").agg(F.count(F.lit(1)).alias("c")).filter("c > 1")
    ranked = items.join(often, "s", "left").withColumn("i", F.row_number().over(Window.partitionBy("rep").orderBy(F.coalesce("c", F.lit(1)), "s")))
    heads = ranked.filter("c IS NOT NULL").drop("c").join(open_, "rep").filter(100 * (F.col("i") - 1) <= (100 - percent) * F.col("n"))
    heads = settle(heads.select("s", "i", "rep", "component", "n", "sig"), "heads")
    # Every join reads written tables, so that its exchanges are its own and the rows of a hot shingle can be split over tasks.
    heads = settle(heads.join(settle(mixed(heads, "s"), "mixed"), "s"), "heads")
    # Sets that reach the threshold have sizes of the same step or of neighbouring ones: each row meets its own step and the next.
    step = F.floor(F.log(F.col("n")) / F.lit(math.log(100 / percent) * 1.0001 if percent < 100 else 1e-9)).cast("long")
    a, b = (heads.select("s", step.alias("step"), *[F.col(c).alias(f"{c}{k}") for c in ("i", "rep", "component", "n", "sig")]) for k in (1, 2))
    a = a.withColumn("step", F.explode(F.array(F.col("step"), F.col("step") + 1)))
    common = F.least(F.col("n1") - F.col("i1"), F.col("n2") - F.col("i2")) + 1
    can = ((100 + percent) * common >= percent * (F.col("n1") + F.col("n2"))) & (estimate(F.col("sig1"), F.col("sig2")) >= percent / 100 - SLACK)
    across = a.join(b, ["s", "step"]).filter((F.col("component1") != F.col("component2")) & can)
    u, v = F.least("rep1", "rep2").alias("u"), F.greatest("rep1", "rep2").alias("v")
    across = settle(across.select(u, v).distinct().join(met, ["u", "v"], "left_anti"), "across")
    if across.limit(1).count():
        comps = settle(components(links.unionByName(confirmed(across, sets, percent))), "components")

    member = sign.select("doc_id", "n_shingles", "d1", "d2").join(classes, ["d1", "d2"], "left").withColumn("rep", F.coalesce("rep", "doc_id"))
    out = _labelled(member, comps)
    return out.select(F.when(known, F.col("doc_id")).alias("doc_id"), "n_shingles", F.when(known, F.col("component")).alias("component_id"), (~known | (F.col("doc_id") == F.col("component"))).alias("kept"))


def kept_documents(docs: DataFrame, width: int = 5, percent: int = 80) -> DataFrame:
    """docs without those that have an earlier document in their group. Rows of one id stay or go together."""
    gone = clustered(docs, width, percent).filter("NOT kept").select("doc_id").distinct()
    return docs.join(gone, "doc_id", "left_anti")


def op3_near_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Per document: doc_id, n_shingles, component_id, kept; 4-word shingles, similarity of 80 % or more."""
    return clustered(table(spark, sf_dir, "documents"), width=4, percent=80)
