"""Document orders: tables (old_id, new_id), new ids dense from 1."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from strandex.operators.ranks import global_rank


def order_by_columns(df: DataFrame, id_col: str, columns: Sequence[str | Column]) -> DataFrame:
    """Documents sorted by columns, ties by id."""
    order = [F.col(c).asc() if isinstance(c, str) else c for c in columns]
    named = df.select(F.col(id_col).alias("old_id"), *[c for c in df.columns if c != id_col])
    return global_rank(named, [*order, F.col("old_id").asc()], "new_id", ["old_id"])


def order_original(df: DataFrame, id_col: str = "doc_id") -> DataFrame:
    return order_by_columns(df.select(id_col), id_col, [])


def order_random(df: DataFrame, id_col: str = "doc_id", seed: int = 0) -> DataFrame:
    """By a digest of seed and id: the same everywhere."""
    keyed = df.select(id_col, F.md5(F.concat(F.lit(f"{seed}:"), F.col(id_col).cast("string"))).alias("_h"))
    return order_by_columns(keyed, id_col, ["_h"])


def order_url(pages: DataFrame, id_col: str = "page_id", variant: str = "raw") -> DataFrame:
    """By address; host_path leaves scheme and www. out."""
    url = F.col("url") if variant == "raw" else F.regexp_replace("url", "^[a-z]+://(www\\.)?", "")
    return order_by_columns(pages.select(id_col, url.alias("_u")), id_col, ["_u"])


def order_sequential(postings: DataFrame, list_rank: DataFrame, base: DataFrame) -> DataFrame:
    """The lists in rank order, each numbering what those before it left: the documents by the smallest rank among their lists,
    then in base order; documents of no list come last. postings (term, doc_id), list_rank (term, rank), base an order."""
    first = postings.join(list_rank, "term").groupBy(F.col("doc_id").alias("old_id")).agg(F.min("rank").alias("_r"))
    keyed = base.join(first, "old_id", "left")
    return order_by_columns(keyed, "old_id", [F.col("_r").asc_nulls_last(), F.col("new_id").asc()])


def order_pair_first(postings: DataFrame, first: str, second: str, base: DataFrame) -> DataFrame:
    """Documents of both lists, then those of the first alone, then those of the second, then the others."""
    has = lambda t: F.max((F.col("term") == t).cast("int"))
    marks = postings.filter(F.col("term").isin(first, second)).groupBy(F.col("doc_id").alias("old_id")).agg(has(first).alias("_a"), has(second).alias("_b"))
    group = F.when((F.col("_a") == 1) & (F.col("_b") == 1), 0).when(F.col("_a") == 1, 1).when(F.col("_b") == 1, 2).otherwise(3)
    return order_by_columns(base.join(marks, "old_id", "left").withColumn("_g", group), "old_id", ["_g", "new_id"])


def apply_order(postings: DataFrame, order: DataFrame) -> DataFrame:
    """postings with new ids for old ones."""
    return postings.join(order, postings["doc_id"] == order["old_id"]).drop("doc_id", "old_id").withColumnRenamed("new_id", "doc_id")


def rank_lists(query_terms: DataFrame, vocab: DataFrame, first_n: int = 10_000, least_pairs: int = 2, ranking: str = "pairs") -> DataFrame:
    """(term, rank, from_pair). query_terms (query_id, term), vocab (term, df).

    pairs: term pairs of the first queries by falling frequency lend both their lists, once each; then all other lists by
    falling length. length and popularity rank by those alone.
    """
    lists = vocab.select("term", "df")
    if ranking == "length":
        keyed = lists.select("term", F.lit(None).cast("long").alias("_p"), F.col("df").alias("_n"))
    elif ranking == "popularity":
        asked = query_terms.groupBy("term").agg(F.count(F.lit(1)).alias("_q"))
        keyed = lists.join(asked, "term", "left").select("term", F.lit(None).cast("long").alias("_p"), (F.coalesce("_q", F.lit(0)) * (1 << 40) + F.col("df")).alias("_n"))
    else:
        ids = query_terms.select("query_id").distinct().orderBy("query_id").limit(first_n)
        some = query_terms.join(ids, "query_id", "left_semi").select("query_id", "term").distinct()
        a, b = some.select("query_id", F.col("term").alias("t1")), some.select("query_id", F.col("term").alias("t2"))
        pairs = a.join(b, "query_id").filter("t1 < t2").groupBy("t1", "t2").agg(F.count(F.lit(1)).alias("n")).filter(F.col("n") >= least_pairs)
        placed = global_rank(pairs, [F.desc("n"), F.asc("t1"), F.asc("t2")], "_k")
        side = lambda k, t: F.struct((F.col("_k") * 2 + k).alias("p"), F.col(t).alias("term"))
        both = placed.select(F.explode(F.array(side(0, "t1"), side(1, "t2"))).alias("e")).select("e.*")
        keyed = lists.join(both.groupBy("term").agg(F.min("p").alias("_p")), "term", "left").select("term", "_p", F.col("df").alias("_n"))
    out = global_rank(keyed, [F.col("_p").asc_nulls_last(), F.desc("_n"), F.asc("term")], "rank")
    return out.select("term", F.col("rank").cast("int").alias("rank"), F.col("_p").isNotNull().alias("from_pair"))
