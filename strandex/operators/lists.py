"""Inverted lists as rows: tokens, postings, vocabulary, and lists from columns or edges.

A list is never one row: a posting is a row (term, doc_id, tf), so that a list of any length is spread over partitions.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from strandex.operators.ranks import global_rank

#: A term is a stretch of these letters in the lower-case text.
LETTERS = "[a-zß-ÿ]+"


def terms_of(text: Column) -> Column:
    return F.regexp_extract_all(F.lower(text), F.lit(LETTERS), F.lit(0))


def stripped(html: Column) -> Column:
    """The text between tags."""
    return F.regexp_replace(html, "<[^>]*>", " ")


def tokenize(df: DataFrame, id_col: str, text: str | Column) -> DataFrame:
    """(doc_id, pos, term): no shuffle, no Python."""
    text = F.col(text) if isinstance(text, str) else text
    return df.select(F.col(id_col).cast("long").alias("doc_id"), F.posexplode(terms_of(text)).alias("pos", "term"))


def build_postings(tokens: DataFrame, positions: bool = False) -> DataFrame:
    """(term, doc_id, tf[, positions]): one shuffle, on partly counted rows."""
    aggs = [F.count(F.lit(1)).cast("int").alias("tf")] + ([F.array_sort(F.collect_list("pos")).alias("positions")] if positions else [])
    return tokens.groupBy("term", "doc_id").agg(*aggs)


def postings_in_place(df: DataFrame, id_col: str, text: str | Column) -> DataFrame:
    """(term, doc_id, tf) where a document is one row: terms are counted inside the row, so nothing is shuffled at all."""
    text = F.col(text) if isinstance(text, str) else text
    terms = F.array_sort(terms_of(text))
    rows = df.select(F.col(id_col).cast("long").alias("doc_id"), terms.alias("ts"))
    # In a sorted list, a term's count is the distance between its first place and the next term's.
    rows = rows.select("doc_id", "ts", F.filter(F.sequence(F.lit(1), F.size("ts")), lambda i: (F.size("ts") > 0) & ((i == 1) | (F.element_at("ts", i) != F.get("ts", i - 2)))).alias("at"))
    rows = rows.filter(F.size("ts") > 0)
    pairs = F.transform("at", lambda a, i: F.struct(F.element_at("ts", a).alias("term"), (F.coalesce(F.get("at", i + 1), F.size("ts") + 1) - a).cast("int").alias("tf")))
    return rows.select("doc_id", F.explode(pairs).alias("p")).select("p.term", "doc_id", "p.tf")


def index_columns(df: DataFrame, row_id: str, columns: dict[str, Column]) -> DataFrame:
    """(term, doc_id, tf): a list of row numbers for every value of every column; terms are name=value."""
    pairs = [F.concat(F.lit(f"{name}="), c.cast("string")) for name, c in columns.items()]
    return df.select(F.explode(F.array(*pairs)).alias("term"), F.col(row_id).cast("long").alias("doc_id"), F.lit(1).alias("tf"))


def index_edges(df: DataFrame, src: Column, dst: Column) -> DataFrame:
    """(term, doc_id, tf): a list of neighbours for every node of a graph."""
    return df.select(src.cast("string").alias("term"), dst.cast("long").alias("doc_id"), F.lit(1).alias("tf")).distinct()


def build_vocab(postings: DataFrame) -> DataFrame:
    """(term, term_id, df, cf, max_tf): ids from 1 by falling df, then term. Ranks need no window over one partition."""
    v = postings.groupBy("term").agg(F.count(F.lit(1)).alias("df"), F.sum("tf").cast("long").alias("cf"), F.max("tf").alias("max_tf"))
    ranked = global_rank(v, [F.desc("df"), F.asc("term")], "term_id")
    return ranked.select("term", F.col("term_id").cast("int").alias("term_id"), "df", "cf", "max_tf")


def filter_lists(postings: DataFrame, vocab: DataFrame, least: int) -> DataFrame:
    """The postings of lists that have at least `least` numbers, with their term ids."""
    return postings.join(vocab.filter(F.col("df") >= least).select("term", "term_id"), "term")
