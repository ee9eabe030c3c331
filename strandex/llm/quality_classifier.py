"""Quality classifier by importance resampling.

Two generative models over hashed n-grams, words and word pairs, are fitted: one of the target text (documents labelled good),
one of the raw text (all documents). A document's importance is the ratio of the likelihoods that the two give a passage of LENGTH of
its words, so that long documents don't outweigh short ones. Standard Gumbel noise on the log importance makes its top k a
sample without replacement whose chances follow the importance. k is a budget: a number or a share of the documents; by
default, as many as reach the log importance, without noise, of all but GOOD_LOST of the good documents held out of the fit.

A few words that are far off the target do not move a mean. So the lowest word ratios of a document are looked at beside it:
where their mean is under a level, learned from held-out good and toxic labels, the document ranks behind all others.

The raw model counts every n-gram of every document. Counts live in a fixed number of buckets, so what the driver gathers
does not grow with the input. The target model is fitted on at most FIT_ROWS labelled rows, chosen by hash.

Defined cases: a null or wordless text has the log ratio of nothing, 0; without usable labels every document is kept; rows
that share an id are drawn by their own text; an empty table gives an empty result; label rows without id are ignored.
"""

from __future__ import annotations

import math
import re

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from strandex.llm.common import settle, table

WORD_BITS, PAIR_BITS = 18, 14
BUCKETS = (1 << WORD_BITS) + (1 << PAIR_BITS)
SMOOTH = 1.0
#: Labelled rows that the models and the level are fitted on, at most; half of them are held out for the level.
FIT_ROWS = 24_000
#: The share of held-out good documents that may fall below the level.
GOOD_LOST = 0.002
#: Words of the passage that a document's importance stands for.
LENGTH = 20
#: A document's lowest word ratios that are averaged, the share of held-out good documents that may lie under the level of this
#: average, and what such a document's key loses: more than the means of two documents can differ by.
LOWEST = 3
LOW_LOST = 0.005
BEHIND = 40.0 * LENGTH
WORD_CACHE = 300_000
_TOKENS = re.compile(r"\w+|[^\w\s]+")


class _Hashes(dict):
    def __missing__(self, word: str) -> int:
        if len(self) >= WORD_CACHE:
            self.clear()
        self[word] = h = xxhash.xxh3_64_intdigest(word)
        return h


def buckets(text: str | None, hashes: dict) -> np.ndarray:
    """The buckets of a text's words and word pairs."""
    tokens = _TOKENS.findall((text or "").lower())
    h = np.fromiter(map(hashes.__getitem__, tokens), np.uint64, len(tokens))
    pair = (h[:-1] * np.uint64(0x9E3779B97F4A7C15) + h[1:]) * np.uint64(0xBF58476D1CE4E5B9)
    return np.concatenate(((h >> np.uint64(64 - WORD_BITS)).astype(np.int64), (pair >> np.uint64(64 - PAIR_BITS)).astype(np.int64) + (1 << WORD_BITS)))


def _count(batches):
    """(kind, bucket, n) of a partition; kind 0: all documents, 1: those of the fit."""
    hashes, raw, fit = _Hashes(), np.zeros(BUCKETS, np.int64), np.zeros(BUCKETS, np.int64)
    for batch in batches:
        for text, target in zip(batch.column(0), batch.column(1).to_pylist()):
            found = np.bincount(buckets(text.as_py(), hashes), minlength=BUCKETS) if len(text.as_py() or "") > 100_000 else None
            for counts in (raw, fit) if target else (raw,):
                if found is None:
                    np.add.at(counts, buckets(text.as_py(), hashes), 1)
                else:
                    counts += found
    for kind, counts in enumerate((raw, fit)):
        at = np.flatnonzero(counts)
        yield pa.RecordBatch.from_arrays([pa.array(np.full(len(at), kind), pa.int32()), pa.array(at, pa.int64()), pa.array(counts[at], pa.int64())], ["kind", "bucket", "n"])


def log_ratios(raw: np.ndarray, target: np.ndarray) -> np.ndarray:
    """log p_target - log p_raw of every bucket; words and pairs are a distribution each."""
    out = np.zeros(BUCKETS, np.float64)
    for part in (slice(0, 1 << WORD_BITS), slice(1 << WORD_BITS, BUCKETS)):
        r, t = raw[part] + SMOOTH, target[part] + SMOOTH
        out[part] = np.log(t / t.sum()) - np.log(r / r.sum())
    return out.astype(np.float32)


def lowest(ratios: np.ndarray) -> float:
    """The mean of the LOWEST smallest ratios; missing ones count 0."""
    few = np.partition(ratios, LOWEST - 1)[:LOWEST] if len(ratios) > LOWEST else ratios
    return float(few.sum(dtype=np.float64)) / LOWEST


def _score(ratios: np.ndarray, text_at: int, names: tuple[str, str]):
    """Adds the mean ratio of a word and the mean of the lowest ones to batches."""

    def run(batches):
        hashes = _Hashes()
        for batch in batches:
            out, low = [], []
            for text in batch.column(text_at):
                found = ratios[buckets(text.as_py(), hashes)]
                words = (len(found) + 1) // 2
                out.append(float(found.sum(dtype=np.float64)) / words if words else 0.0)
                low.append(lowest(found[:words]))
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(out, pa.float64()), pa.array(low, pa.float64())], [*batch.schema.names, *names])

    return run


def with_ratio(docs: DataFrame, ratios: np.ndarray, text_col: str = "text", names: tuple[str, str] = ("_ratio", "_low")) -> DataFrame:
    """docs with two more columns: the mean log ratio a word, and the mean of the lowest words."""
    schema = T.StructType([*docs.schema.fields, *[T.StructField(n, T.DoubleType()) for n in names]])
    return docs.mapInArrow(_score(ratios, docs.columns.index(text_col), names), schema)


def low_level(good: np.ndarray, toxic: np.ndarray) -> float:
    """The level under which most of toxic and at most LOW_LOST of good lie: the largest difference of the two shares."""
    if not len(good) or not len(toxic):
        return float("-inf")
    at = np.unique(np.concatenate((good, toxic)))
    lost, caught = (np.searchsorted(np.sort(x), at, side="left") / len(x) for x in (good, toxic))
    gain = np.where(lost <= LOW_LOST, caught - lost, -1.0)
    best = int(gain.argmax())
    return float(at[best]) if gain[best] > 0 else float("-inf")


def fit_labels(labels: DataFrame, rows: int = FIT_ROWS) -> DataFrame:
    """(id, good, toxic, held): at most `rows` labelled ids, by hash; held ones set the level, the others fit the target."""
    one = labels.filter("doc_id IS NOT NULL").groupBy(F.col("doc_id").cast("long").alias("id")).agg(F.min(F.coalesce(F.col("quality") > 0, F.lit(False)) & ~F.coalesce(F.col("toxic") > 0, F.lit(False))).alias("good"), F.max(F.coalesce(F.col("toxic") > 0, F.lit(False))).alias("toxic"))
    order = F.xxhash64(F.lit(9), "id")
    return one.orderBy(order, "id").limit(rows).withColumn("held", F.expr("pmod(xxhash64(10, id), 2) = 1"))


def gumbel(seed: int | Column, *columns) -> Column:
    """Standard Gumbel noise that depends on the seed and the columns alone."""
    u = (F.shiftrightunsigned(F.xxhash64(F.lit(seed), *columns), 11).cast("double") + 0.5) / float(1 << 53)
    return -F.log(-F.log(u))


def cutoff(keys: DataFrame, k: int, bins: int = 4096) -> float:
    """The k-th largest key. Each pass counts keys by bin and goes into the bin that holds it: no sort, no collected rows."""
    low, high, above = keys.agg(F.min("key"), F.max("key")).first()[:] + (0,)
    if low is None or k <= 0:
        return float("inf")
    for _ in range(8):
        if not low < high:
            break
        width = (high - low) / bins
        place = F.least(F.floor((F.col("key") - low) / width), F.lit(bins - 1))
        found = keys.filter(F.col("key").between(low, high)).groupBy(place.alias("b")).agg(F.count(F.lit(1)).alias("n"), F.min("key").alias("lo"), F.max("key").alias("hi")).orderBy(F.desc("b")).collect()
        for r in found:
            if above + r.n >= k:
                low, high = r.lo, r.hi
                break
            above += r.n
        else:
            return found[-1].lo
    return low


class Model:
    """Log ratios of the buckets, the level of the lowest ones, and the labelled rows (doc_id, good, toxic, held) that these and
    the level of the keys come from."""

    def __init__(self, docs: DataFrame, labels: DataFrame, id_col: str = "doc_id", text_col: str = "text", fit_rows: int = FIT_ROWS):
        self.marks = F.broadcast(settle(fit_labels(labels, fit_rows), "fit").withColumnRenamed("id", "doc_id"))  # fit_rows rows at most
        rows = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text"))
        fit = F.coalesce(F.col("good") & ~F.col("held"), F.lit(False))
        counted = rows.join(self.marks, "doc_id", "left").select("text", fit.alias("fit")).mapInArrow(_count, "kind int, bucket long, n long")
        found = counted.groupBy("kind", "bucket").agg(F.sum("n").alias("n")).toArrow()  # 2 * BUCKETS rows at most
        kind, bucket, n = (found.column(c).to_numpy() for c in ("kind", "bucket", "n"))
        raw, target = (np.bincount(bucket[kind == k], weights=n[kind == k], minlength=BUCKETS).astype(np.float64) for k in (0, 1))
        self.ratios = log_ratios(raw, target) if target.sum() else np.zeros(BUCKETS, np.float32)
        held = with_ratio(rows.join(self.marks.filter("held AND (good OR toxic)").select("doc_id", "good"), "doc_id"), self.ratios)
        held = held.groupBy("doc_id").agg(F.min("good").alias("good"), F.min("_low").alias("_low")).toPandas()  # one row a label
        good = held["good"].to_numpy(dtype=bool)
        self.low = low_level(held["_low"].to_numpy()[good], held["_low"].to_numpy()[~good])


def log_importance(ratio: Column, behind: Column) -> Column:
    return ratio * float(LENGTH) - F.when(behind, F.lit(BEHIND)).otherwise(0.0)


def key_of(importance: Column, ident: Column, text: Column, seed: int | Column) -> Column:
    return importance + gumbel(seed, ident.cast("long"), F.xxhash64(F.coalesce(text.cast("string"), F.lit(""))))


def drawn(
    docs: DataFrame, model: Model, id_col: str = "doc_id", text_col: str = "text", k: int | None = None, share: float | None = None, seed: int = 0
) -> tuple[DataFrame, float]:
    """(doc_id, log_ratio, log_importance, key) of all documents, and the key that the k drawn ones reach.

    k, or a share of the documents, is the budget; without either it follows from the held-out labels."""
    rows = docs.select(F.col(id_col).alias("doc_id"), F.col(text_col).cast("string").alias("text"))
    scored = with_ratio(rows, model.ratios).withColumn("behind", F.col("_low") < F.lit(model.low))
    scored = scored.withColumn("log_importance", log_importance(F.col("_ratio"), F.col("behind")))
    keys = scored.select("doc_id", F.col("_ratio").alias("log_ratio"), "log_importance", key_of(F.col("log_importance"), F.col("doc_id"), F.col("text"), seed).alias("key"), "behind")
    keys = settle(keys, "keys")
    if share is not None:
        k = math.ceil(share * keys.count())
    elif k is None:
        good = keys.join(model.marks, "doc_id").filter("held AND good AND NOT behind").groupBy("doc_id").agg(F.min("log_importance").alias("v"))
        good = good.toPandas()["v"].to_numpy()  # one row a label
        level = float(np.quantile(good, GOOD_LOST)) if len(good) else float("-inf")
        k = keys.filter(F.col("log_importance") >= level).count()
    return keys.drop("behind"), cutoff(keys, k)


def kept_documents(docs: DataFrame, labels: DataFrame, id_col: str = "doc_id", text_col: str = "text", seed: int = 0, **budget) -> DataFrame:
    """docs without those that were not drawn. The texts are scored once more on their way: nothing is joined or shuffled."""
    model = Model(docs, labels, id_col, text_col)
    _, least = drawn(docs, model, id_col, text_col, seed=seed, **budget)
    free = "_" * max(map(len, docs.columns))  # longer than any column's name
    ratio, low = f"{free}_ratio", f"{free}_low"
    again = with_ratio(docs, model.ratios, text_col, (ratio, low))
    importance = log_importance(F.col(ratio), F.col(low) < F.lit(model.low))
    return again.filter(key_of(importance, F.col(id_col), F.col(text_col), seed) >= least).drop(ratio, low)


def op9_quality_classifier(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The documents that are kept, with log ratio and key."""
    docs = table(spark, sf_dir, "documents")
    keys, least = drawn(docs, Model(docs, table(spark, sf_dir, "labels")))
    return keys.filter(F.col("key") >= least).select("doc_id", "log_ratio", "key", F.lit(True).alias("kept"))
