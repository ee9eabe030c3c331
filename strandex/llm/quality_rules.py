"""Line-first cleaning with built-in functions alone.

Every line is judged by itself. Removed are lines without letters, lines that no mark of punctuation ends, navigation (separators
between items, or arrows of a path), boilerplate, lines of symbols and shouting. What is left is the cleaned text; a
document that loses too much of its text is rejected, as is one that fails the base rules (too short, or too repetitive).

Defined cases: a null text has no words, no lines and is rejected; an empty table gives an empty result; repeated rows
are judged row by row; columns beside id and text are not read.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from strandex.llm.common import let, table, text_of, words_of

#: Fixed values of the base rules.
MIN_WORDS = 50
MOST_REPEATED = 50
SYMBOLS = "#*$%&|<>"
WINDOW_WORDS = 3
#: Rules for a line. ENDS: marks that end a sentence, CLOSERS: quotes, brackets and blanks that may follow them. NAV_BARS: separators in
#: a navigation line.
ENDS, CLOSERS = ".!?:;…。！？", " \t\x0b\x0c\r\"'”’»)]"
NAV_SIGNS, NAV_BARS = "|»›•·→", 3
SYMBOL_SHARE = 0.08
SHOUT_SHARE = 0.5
SHOUT_LETTERS = 20
BOILERPLATE = (
    "cookie policy|privacy policy|terms of (use|service)|terms and conditions|all rights reserved|enable javascript|javascript is disabled|lorem ipsum"
    "|click here|sign up now|sign in to|log in to|subscribe to our|subscribe now|share this|follow us on"
    "|skip to (main )?content|back to top|read more|is licensed under the|permission is hereby granted"
)
#: The share of a text's non-blank characters that must be left.
KEEP_SHARE = 0.5


def _sole(text: Column, kept_class: str) -> Column:
    """Number of the text's characters that are in a character class."""
    return F.length(F.regexp_replace(text, f"[^{kept_class}]+", ""))


def _signs(text: Column, signs: str) -> Column:
    """Number of the text's characters that are among the given ones."""
    return F.length(text) - F.length(F.translate(text, signs, ""))


def line_fails(line: Column) -> Column:
    """True for a line without letters or a closing mark, and for navigation, boilerplate, symbols and shouting. Blank ones pass."""
    size = F.length(line)
    upper = _sole(line, r"\p{Lu}")
    letters = _sole(line, r"\p{L}")
    return (size > 0) & (
        ~F.rlike(line, F.lit(r"\p{L}"))
        | ~F.right(F.rtrim(line, F.lit(CLOSERS)), F.lit(1)).isin(*ENDS)
        | (_signs(line, NAV_SIGNS) >= NAV_BARS)
        | (_signs(line, SYMBOLS) > SYMBOL_SHARE * size)
        | F.when(F.rlike(line, F.lit(r"\p{Lu}{2}")), (letters >= SHOUT_LETTERS) & (upper > SHOUT_SHARE * letters)).otherwise(False)
        | F.rlike(line, F.lit(f"(?i)({BOILERPLATE})"))
    )


def repeated_words(words: Column) -> Column:
    """Words inside windows of three words that the list holds twice or more, each word once.

    Windows are compared by 64-bit hash. Only lists with a repeated hash sort (hash, place) pairs.
    """
    last = F.size(words) - WINDOW_WORDS
    hashed = F.when(last < 1, F.array().cast("array<bigint>")).otherwise(F.transform(F.sequence(F.lit(1), last + 1), lambda i: F.xxhash64(*[F.element_at(words, i + k) for k in range(WINDOW_WORDS)])))

    def covered(pairs: Column) -> Column:
        at = lambda i: F.get(pairs, i)["h"]
        twin = F.filter(pairs, lambda p, i: (p["h"] == at(i + 1)) | ((i > 0) & (p["h"] == at(i - 1))))
        places = F.sort_array(F.transform(twin, lambda p: p["i"]))
        start = F.struct(F.lit(-WINDOW_WORDS).alias("at"), F.lit(0).alias("n"))
        return F.aggregate(places, start, lambda s, i: F.struct(i.alias("at"), (s["n"] + F.least(F.lit(WINDOW_WORDS), i - s["at"])).alias("n")), lambda s: s["n"])

    def count(hs: Column) -> Column:
        pairs = F.sort_array(F.transform(hs, lambda h, i: F.struct(h.alias("h"), i.alias("i"))))
        return F.when(F.size(F.array_distinct(hs)) == F.size(hs), F.lit(0)).otherwise(let(pairs, covered))

    return let(hashed, count).cast("long")


def measured(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, text, words measures, cleaned): one row per row of docs."""
    text = text_of(text_col)
    base = docs.select(F.col(id_col).alias("doc_id"), text.alias("_t"))
    lines = F.filter(F.split("_t", "\n"), lambda x: F.rlike(x, F.lit(r"[^\x20\x09-\x0D]")))
    of_lines = lambda ls: F.struct(
        (F.size(ls) - F.size(F.array_distinct(ls))).cast("long").alias("n_dup_lines"),
        F.array_join(F.filter(ls, lambda x: ~line_fails(x)), "\n").alias("cleaned"),
        F.aggregate(ls, F.lit(0), lambda n, x: n + F.length(x)).alias("line_chars"),
    )
    of_words = lambda ws: F.struct(
        F.size(ws).cast("long").alias("n_words"),
        F.length(F.array_join(ws, "")).cast("long").alias("word_chars"),
        repeated_words(ws).alias("n_repeat_words"),
    )
    return base.select(
        "doc_id", "_t", let(words_of(F.col("_t")), of_words).alias("_w"), let(lines, of_lines).alias("_l"),
        _signs(F.col("_t"), SYMBOLS).cast("long").alias("n_symbols"),
    )


def judged(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", keep_share: float = KEEP_SHARE) -> DataFrame:
    """One row per row of docs: doc_id, measures, base_failed, kept, cleaned (the text without its failed lines)."""
    m = measured(docs, id_col, text_col).select(
        "doc_id", F.col("_w.n_words").alias("n_words"), F.col("_w.word_chars").alias("word_chars"), "n_symbols",
        F.col("_l.n_dup_lines").alias("n_dup_lines"), F.col("_w.n_repeat_words").alias("n_repeat_words"),
        F.col("_l.line_chars").alias("line_chars"), F.col("_l.cleaned").alias("cleaned"),
    )
    failed = (F.col("n_words") < MIN_WORDS) | (100 * F.col("n_repeat_words") > MOST_REPEATED * F.col("n_words"))
    left = F.length(F.replace(F.col("cleaned"), F.lit("\n"), F.lit("")))
    m = m.withColumn("base_failed", failed).withColumn("left_chars", left.cast("long"))
    return m.withColumn("kept", ~F.col("base_failed") & (F.col("left_chars") >= keep_share * F.col("line_chars")))


def clean(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", keep_share: float = KEEP_SHARE) -> DataFrame:
    """(doc_id, text) of the kept documents, without their failed lines."""
    return judged(docs, id_col, text_col, keep_share).filter("kept").select("doc_id", F.col("cleaned").alias(text_col))


def op4_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Per document: the measures, base_failed and kept; left_chars counts what the line rules leave."""
    return judged(table(spark, sf_dir, "documents")).select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept", "left_chars")


OP4_SQL = r"""
WITH d AS (SELECT doc_id, coalesce(text, '') AS t FROM documents),
w AS (
  SELECT doc_id, t, regexp_extract_all(t, '[^\x20\x09-\x0D]+') AS ws,
         list_filter(string_split(t, chr(10)), lambda x: regexp_matches(x, '[^\x20\x09-\x0D]')) AS ls FROM d),
win AS (
  SELECT doc_id, unnest(range(1, len(ws) - 1)) AS i, ws FROM w WHERE len(ws) >= 3),
key AS (
  SELECT doc_id, i, ws[i] || chr(32) || ws[i + 1] || chr(32) || ws[i + 2] AS g FROM win),
twin AS (
  SELECT doc_id, i FROM (SELECT doc_id, i, count(*) OVER (PARTITION BY doc_id, g) AS n FROM key) WHERE n > 1),
cover AS (
  SELECT doc_id, count(DISTINCT i + k) AS n FROM twin, (VALUES (0), (1), (2)) AS o(k) GROUP BY doc_id),
judged AS (
  SELECT doc_id, t, ls, ws, list_filter(ls, lambda x: NOT (
      NOT regexp_matches(x, '\p{L}')
      OR right(rtrim(x, ' ' || chr(9) || chr(11) || chr(12) || chr(13) || '"''”’»)]'), 1) NOT IN ('.', '!', '?', ':', ';', '…', '。', '！', '？')
      OR length(regexp_replace(x, '[^|»›•·→]+', '', 'g')) >= 3
      OR length(regexp_replace(x, '[^#*$%&|<>]+', '', 'g')) > 0.08 * length(x)
      OR (regexp_matches(x, '\p{Lu}{2}') AND length(regexp_replace(x, '\P{L}+', '', 'g')) >= 20
          AND length(regexp_replace(x, '\P{Lu}+', '', 'g')) > 0.5 * length(regexp_replace(x, '\P{L}+', '', 'g')))
      OR regexp_matches(x, '(?i)('
        || 'cookie policy|privacy policy|terms of (use|service)|terms and conditions|all rights reserved|enable javascript|javascript is disabled|lorem ipsum'
        || '|click here|sign up now|sign in to|log in to|subscribe to our|subscribe now|share this|follow us on'
        || '|skip to (main )?content|back to top|read more|is licensed under the|permission is hereby granted)')
    )) AS good FROM w),
m AS (
  SELECT j.doc_id, CAST(len(ws) AS BIGINT) AS n_words, CAST(length(array_to_string(ws, '')) AS BIGINT) AS word_chars,
         CAST(length(regexp_replace(t, '[^#*$%&|<>]+', '', 'g')) AS BIGINT) AS n_symbols,
         CAST(len(ls) - len(list_distinct(ls)) AS BIGINT) AS n_dup_lines,
         CAST(coalesce(c.n, 0) AS BIGINT) AS n_repeat_words,
         CAST(coalesce(list_sum(list_transform(ls, lambda x: length(x))), 0) AS BIGINT) AS line_chars,
         CAST(coalesce(list_sum(list_transform(good, lambda x: length(x))), 0) AS BIGINT) AS left_chars
  FROM judged j LEFT JOIN cover c ON j.doc_id = c.doc_id)
SELECT doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words,
       n_words < 50 OR 100 * n_repeat_words > 50 * n_words AS base_failed,
       NOT (n_words < 50 OR 100 * n_repeat_words > 50 * n_words) AND left_chars >= 0.5 * line_chars AS kept, left_chars
FROM m
"""
