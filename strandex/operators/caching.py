"""List caches: which lists are asked for, what they weigh, and what they serve."""

from __future__ import annotations

from pyspark import StorageLevel
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from strandex.operators.ranks import global_rank, running_total


def term_popularity(query_terms: DataFrame) -> DataFrame:
    """(term, n, rank): terms by how many queries ask for them."""
    return global_rank(query_terms.groupBy("term").agg(F.count(F.lit(1)).alias("n")), [F.desc("n"), F.asc("term")], "rank")


def top_q(popularity: DataFrame, grid: list[int]) -> DataFrame:
    """(q, term, rank) for every q of a grid."""
    spark = popularity.sparkSession
    sizes = spark.createDataFrame([(q,) for q in grid], "q long")
    return popularity.join(F.broadcast(sizes), F.col("rank") <= F.col("q")).select("q", "term", "rank")


def hit_ratio(query_terms: DataFrame, chosen: DataFrame, unit: str = "term") -> DataFrame:
    """(q, hits, total, hit_ratio). unit term: requests for a term that the cache serves; query: queries served in full."""
    grid = chosen.select("q").distinct()
    asked = query_terms.join(F.broadcast(grid))
    marked = asked.join(chosen.select("q", "term", F.lit(1).alias("hit")), ["q", "term"], "left").withColumn("hit", F.coalesce("hit", F.lit(0)))
    if unit == "query":
        marked = marked.groupBy("q", "query_id").agg(F.min("hit").alias("hit"))
    out = marked.groupBy("q").agg(F.sum("hit").cast("long").alias("hits"), F.count(F.lit(1)).alias("total"))
    return out.withColumn("hit_ratio", F.round(F.col("hits") / F.col("total"), 6))


def fit_budget(sizes: DataFrame, budget: int) -> DataFrame:
    """(term, rank, bytes, used): lists in rank order while their sum stays in the budget."""
    summed = running_total(sizes.select("term", "rank", "bytes"), [F.asc("rank")], F.col("bytes"), "used")
    return summed.filter(F.col("used") <= budget).select("term", "rank", "bytes", "used")


def pin_lists(index: DataFrame, term_ids: DataFrame) -> DataFrame:
    """The blocks of some lists, kept by the executors on memory and disk."""
    return index.join(term_ids.select("term_id").distinct(), "term_id", "left_semi").persist(StorageLevel.MEMORY_AND_DISK)
