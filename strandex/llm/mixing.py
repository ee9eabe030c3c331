"""Mixing sources to target weights by pivotal dependent rounding.

Every source gets a target in words. A document's copies are target / source size, a whole part and a fraction. The
fractions are settled in pairs: words move from one document to the other, by a random amount whose mean is zero, until
one of the two is whole; the other one meets the next document. So the words of a source stay at its target but for
the one document that is left at the end. Documents are dealt to leaves of a bounded number of rows, each leaf hands its
open document upwards, and a tree of fixed fan-in settles those.

Defined cases: a null text has size 0; a null source is a source, ranked last; rows that share id and source are mixed as
one unit; rows without an id are a unit each, named by their place in a written table; documents of size 0 are taken 0 times; an
empty table gives an empty result.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from strandex.llm.common import n_words, settle, table, text_of

#: Rows in a leaf of the reduction tree, and open documents that one inner node settles.
LEAF_ROWS = 512
FAN_IN = 256
#: Up to this number of sources, their table is broadcast (some 60 bytes a row); beyond it, it is joined by shuffle.
BROADCAST_SOURCES = 20_000
MOST_COPIES = 3
#: Stands for a missing id.
NO_ID = -(1 << 63)


def sized(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", source_col: str = "source") -> DataFrame:
    """(doc_id, source, size): the words of each row."""
    return docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(source_col).cast("string").alias("source"), n_words(text_of(text_col)).alias("size"))


def source_targets(sizes: DataFrame, weights=(1, 2, 3), most: int = MOST_COPIES) -> DataFrame:
    """(source, source_size, units, target) from rows (source, size).

    Sources in code-point order, null last, weigh `weights` in turn and share all words. A source's target stops at
    `most` times its size, and what is over goes to the others by weight. Closed form: with sources ordered by
    cap / weight, those before the first whose share at the common level is under its cap are full.
    """
    scale = int(np.lcm.reduce(weights))
    per = sizes.groupBy("source").agg(F.sum("size").alias("source_size"), F.count(F.lit(1)).alias("units"))
    # One row a source from here on: the windows without keys see no documents.
    per = per.withColumn("place", F.row_number().over(Window.orderBy(F.col("source").asc_nulls_last())))
    per = per.withColumn("weight", F.element_at(F.array(*[F.lit(int(w)) for w in weights]), (F.col("place") - 1) % len(weights) + 1).cast("long"))
    per = per.withColumn("cap", F.col("source_size") * most).withColumn("level", F.col("cap").cast("decimal(38,0)") * (F.lit(scale) / F.col("weight")).cast("long"))
    before = Window.orderBy("level", "place").rowsBetween(Window.unboundedPreceding, -1)
    whole = Window.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing).orderBy("level", "place")
    per = per.withColumns(
        {
            "left_words": F.sum("source_size").over(whole) - F.coalesce(F.sum("cap").over(before), F.lit(0)),
            "left_weight": F.sum("weight").over(whole) - F.coalesce(F.sum("weight").over(before), F.lit(0)),
        }
    )
    full = F.col("cap").cast("decimal(38,0)") * F.col("left_weight") <= F.col("left_words").cast("decimal(38,0)") * F.col("weight")
    per = per.withColumn("full", full)
    # The first source that isn't full fixes the level that it shares with all after it.
    first = Window.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing).orderBy("level", "place")
    pick = lambda c: F.first(F.when(~F.col("full"), F.col(c)), ignorenulls=True).over(first)
    per = per.withColumns({"words_at": pick("left_words"), "weight_at": pick("left_weight")})
    share = (F.col("words_at") * F.col("weight")).cast("double") / F.col("weight_at").cast("double")
    return per.select("source", "source_size", "units", F.when(F.col("full"), F.col("cap").cast("double")).otherwise(share).alias("target"))


def _coin(a: int, b: int, seed: int) -> float:
    """A number in [0, 1) that depends on the two ids and the seed alone."""
    x = (a * 0x9E3779B97F4A7C15 ^ b * 0xC2B2AE3D27D4EB4F ^ (seed + 1) * 0x165667B19E3779F9) & 0xFFFFFFFFFFFFFFFF
    x = ((x ^ x >> 30) * 0xBF58476D1CE4E5B9) & 0xFFFFFFFFFFFFFFFF
    x = ((x ^ x >> 27) * 0x94D049BB133111EB) & 0xFFFFFFFFFFFFFFFF
    return ((x ^ x >> 31) >> 11) / float(1 << 53)


#: The share of a group's words that is held back while the larger documents settle among themselves.
POOL_SHARE = 0.3


def _snap(p: float) -> float:
    return 0.0 if p < 1e-9 else 1.0 if p > 1 - 1e-9 else p


def _in_pairs(ids, sizes, out, order, seed: int) -> int:
    """Settles out[order] pair by pair; the place of the one that stays open, or -1."""
    held = -1
    for i in order:
        if not 0 < out[i] < 1:
            continue
        if held < 0:
            held = i
            continue
        a, b = held, i
        sa, sb = float(sizes[a]), float(sizes[b])
        up, down = min((1 - out[a]) * sa, out[b] * sb), min(out[a] * sa, (1 - out[b]) * sb)
        move = up if _coin(int(ids[a]), int(ids[b]), seed) * (up + down) < down else -down
        out[a], out[b] = _snap(out[a] + move / sa), _snap(out[b] - move / sb)
        held = a if 0 < out[a] < 1 else b if 0 < out[b] < 1 else -1
    return held


def _against_pool(ids, sizes, out, one: int, pool: np.ndarray, seed: int) -> np.ndarray:
    """Settles one document against a pool whose parts all give way along p * (1 - p); the pool's open rest."""
    turn = 0
    while 0 < out[one] < 1 and len(pool):
        p = out[pool]
        way = p * (1 - p)
        mass, size = float((sizes[pool] * way).sum()), float(sizes[one])
        up = min((1 - out[one]) * size, float((1 / (1 - p)).min()) * mass)
        down = min(out[one] * size, float((1 / p).min()) * mass)
        move = up if _coin(int(ids[one]), int(ids[pool[0]]), seed + 7919 * (turn + 1)) * (up + down) < down else -down
        out[one] = _snap(out[one] + move / size)
        out[pool] = [_snap(x) for x in p - move / mass * way]
        pool = pool[(out[pool] > 0) & (out[pool] < 1)]
        turn += 1
    return pool


def pivot(ids, sizes, parts, seed: int) -> np.ndarray:
    """Parts after pairwise settling; all but one at most are 0 or 1. sum(size * part) and each part's mean stay.

    Sizes fall in the given order. The small documents that hold POOL_SHARE of the words wait as a pool while the large
    ones settle in pairs; the large one that stays open then settles against the pool, and the pool is settled likewise.
    So the document that is left at the end is a small one.
    """
    out, sizes = np.array(parts, dtype=float), np.asarray(sizes)
    left = np.flatnonzero((out > 0) & (out < 1))
    held = -1
    while len(left):
        words = np.cumsum(sizes[left][::-1])
        n_pool = int(np.searchsorted(words, POOL_SHARE * words[-1], side="right")) if len(left) > 3 else 0
        head, pool = left[: len(left) - n_pool], left[len(left) - n_pool :]
        held = _in_pairs(ids, sizes, out, [held, *head] if held >= 0 else head, seed)
        left = _against_pool(ids, sizes, out, held, pool, seed) if held >= 0 and n_pool else pool
        held = held if held >= 0 and 0 < out[held] < 1 else -1
    return out


_UNIT = "unit long, source string, size long, copies long, part double, leaf long, leaves long"


def _settle_group(seed: int):
    def run(rows: pd.DataFrame) -> pd.DataFrame:
        rows = rows.sort_values(["size", "unit"], ascending=[False, True], kind="stable").reset_index(drop=True)
        part = pivot(rows["unit"].to_numpy(), rows["size"].to_numpy(), rows["part"].to_numpy(), seed)
        if len(rows) and rows["leaves"].iloc[0] <= 1:  # the root: the one document left is drawn
            part = np.array([x if x in (0.0, 1.0) else float(_coin(int(u), 0, seed) < x) for u, x in zip(rows["unit"], part)])
        whole = (part <= 0) | (part >= 1)
        return rows.assign(copies=rows["copies"] + np.where(whole, part, 0).astype("int64"), part=np.where(whole, np.nan, part))

    return run


def copies_of(units: DataFrame, seed: int = 0, leaf_rows: int = LEAF_ROWS, fan_in: int = FAN_IN) -> DataFrame:
    """(unit, source, copies) of units (unit, source, size, source_size, units, target)."""
    rate = F.when(F.col("source_size") > 0, F.col("target") / F.col("source_size")).otherwise(0.0)
    units = units.withColumn("rate", rate).select(
        F.col("unit").cast("long").alias("unit"), "source", "size", F.floor("rate").cast("long").alias("copies"),
        F.when(F.col("size") > 0, F.col("rate") - F.floor("rate")).otherwise(0.0).alias("part"),
        F.ceil(F.col("units") / leaf_rows).cast("long").alias("leaves"),
    )
    units = units.withColumn("leaf", F.expr("pmod(xxhash64(unit, 17), greatest(leaves, 1L))"))
    open_ = units.select(*_names())
    done: list[DataFrame] = []
    while True:
        most = open_.agg(F.max("leaves")).first()[0] or 1
        level = settle(open_.groupBy("source", "leaf").applyInPandas(_settle_group(seed + len(done)), _UNIT), "mix")
        settled = level.filter(F.isnan("part") | F.col("part").isNull())
        done.append(settled.select("unit", "source", "copies"))
        if most <= 1:
            break
        open_ = level.filter(~F.isnan("part") & F.col("part").isNotNull() & (F.col("leaves") > 1)).withColumns({"leaf": F.floor(F.col("leaf") / fan_in).cast("long"), "leaves": F.ceil(F.col("leaves") / fan_in).cast("long")}).select(*_names())
    out = done[0]
    for d in done[1:]:
        out = out.unionByName(d)
    return out


def _names() -> list[str]:
    return [x.split()[0] for x in _UNIT.split(", ")]


def named(rows: DataFrame, id_col: str = "doc_id") -> DataFrame:
    """rows with the column unit: the id, or, where it is missing, a number below all ids. To be written before it is used twice."""
    return rows.withColumn("unit", F.coalesce(F.col(id_col).cast("long"), F.lit(NO_ID) + F.monotonically_increasing_id()))


def mix(sizes: DataFrame, weights=(1, 2, 3), most: int = MOST_COPIES, seed: int = 0) -> DataFrame:
    """Each row of sizes (doc_id, source, size, unit) with source_size, target and copies. Without a unit, sizes are written with one."""
    if "unit" not in sizes.columns:
        sizes = settle(named(sizes), "sizes")
    per = settle(source_targets(sizes, weights, most), "targets")
    few = per.count() <= BROADCAST_SOURCES
    # A null-safe key that costs no nested loop: the flag tells a null source from an empty one.
    keyed = lambda df: df.withColumns({"_null": F.col("source").isNull(), "_name": F.coalesce("source", F.lit(""))})
    side = keyed(per).drop("source")
    side = F.broadcast(side) if few else side
    units = sizes.groupBy("unit", "source").agg(F.sum("size").alias("size"))
    units = keyed(units).join(side, ["_null", "_name"]).drop("_null", "_name")
    decided = copies_of(units, seed)
    out = keyed(sizes).join(side, ["_null", "_name"])
    decided = keyed(decided).select("unit", "_null", "_name", "copies")
    return out.join(decided, ["unit", "_null", "_name"]).select("doc_id", "source", "size", "source_size", "target", "copies", "unit")


def mixed_documents(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", source_col: str = "source", **options) -> DataFrame:
    """Documents with the column copies, in place of one of that name; those taken 0 times are left out."""
    names = {c: f"_c{i}" for i, c in enumerate(docs.columns) if c != "copies"}
    held = docs.select(*[F.col(c).alias(n) for c, n in names.items()])
    ident, source = F.col(names[id_col]), F.col(names[source_col]).cast("string")
    known = held.filter(ident.isNotNull()).withColumn("_unit", ident.cast("long"))
    # Rows without an id are written with their units; all others are found again by their id.
    loose = settle(named(held.filter(ident.isNull()), names[id_col]).withColumnRenamed("unit", "_unit"), "loose")
    both = known.unionByName(loose)
    sizes = settle(both.select(F.col("_unit").alias("doc_id"), source.alias("source"), n_words(text_of(names[text_col])).alias("size"), F.col("_unit").alias("unit")), "sizes")
    taken = mix(sizes, **options).filter("copies > 0").select(F.col("unit").alias("_unit"), F.col("source").alias("_src"), F.col("copies").alias("_copies"))
    # Ids are joined alone; the source is compared after it, so that no source becomes a hot key.
    keyed = both.join(taken.dropDuplicates(["_unit", "_src"]), "_unit").filter(source.eqNullSafe(F.col("_src")))
    return keyed.select(*[F.col(n).alias(c) for c, n in names.items()], F.col("_copies").alias("copies"))


def op10_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Per document: doc_id, size, source_size, target, taken."""
    sizes = settle(named(sized(table(spark, sf_dir, "documents"))), "sizes")
    return mix(sizes).select("doc_id", "size", "source_size", "target", (F.col("copies") * F.col("size")).alias("taken"))
