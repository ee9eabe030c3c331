"""Substring dedup: units of text are normalised and hashed, and of each unit the earliest place stays.

Units are whole lines of at least `line_words` words, and stretches of `window` words at every offset, so that a shared
passage is found however it is wrapped and wherever it stands in a line. Words are compared in lower case. A unit that
an earlier place holds too, by document id, text hash and place, is a repeat and is removed; the repeats of a document are
merged, so a longer passage is one span. Places are kept in code points of the original text, from a unit's first word to its last.

Hashing every stretch globally is too many rows, so a first pass finds where repeats can be. The least hash of the short
grams in a stretch depends on the stretch's words alone, so equal stretches have equal least grams. Only these least grams, some
7 in 100 words, are counted; a stretch whose least gram occurs at one place only is alone. The others are compared in two steps.
Neighbouring stretches with one least gram are a block, which is compared as a whole by 128 bits of hash: what repeats an earlier block
is done with. Of the blocks that are left, each the first of its kind, those that share their least gram with another one differ
from it at an end, and their stretches are compared one by one. Nothing that repeats is lost: the earliest place of a stretch is in
a block that is the first of its kind.

A text whose words another document has too, all of them in order, is a repeat as a whole; it lends no other units, so large groups
of copies cost a row each.

Defined cases: a null text has no words; rows that share id and text are one row; rows without an id come first; an empty
table gives an empty result; columns beside id and text are left alone.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from strandex.llm.common import settle, table, text_of
from strandex.llm.word_hashes import Words, digests, groups, mixed, over, powers, rolled, words_of

#: Words in a stretch and in a gram, and the fewest words of a line that is a unit. Shorter lines are greetings, list marks and stock
#: phrases, which repeat by chance; with line_words=1 they are units, too.
WINDOW, GRAM, LINE_WORDS = 50, 25, 20
NO_ID = -(1 << 63)
_BASES = np.uint64(0xC2B2AE3D27D4EB4F), np.uint64(0xD6E8FEB86659FD93)
_SPANS = "array<struct<start:int,end:int>>"
_UNIT = "id long, h long, start int, end int, h1 long, h2 long"


def least_grams(w: Words, window: int = WINDOW, gram: int = GRAM) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Of every `window` words in a row: the least gram, and whether they are in one text. Then the grams of all places."""
    grams = rolled(w.hash, gram, _BASES[0])
    least = over(grams, window - gram + 1, lambda a, b, n: np.minimum(a, b))
    whole = w.doc[: len(least)] == w.doc[len(w.doc) - len(least) :]
    return least, whole, grams


def anchors(w: Words, window: int = WINDOW, gram: int = GRAM) -> tuple[np.ndarray, np.ndarray]:
    """(text, gram) of the places that hold the least gram of a stretch around them; a gram at several places of a text is
    there twice."""
    least, whole, grams = least_grams(w, window, gram)
    if not whole.any():
        return np.zeros(0, np.int64), np.zeros(0, np.uint64)
    edge = np.zeros(window - gram, np.uint64)
    around = over(np.concatenate((edge, np.where(whole, least, np.uint64(0)), edge)), window - gram + 1, lambda a, b, n: np.maximum(a, b))
    at = np.flatnonzero(around == grams)
    doc, g = w.doc[at], grams[at]
    order = np.lexsort((g, doc))
    doc, g = doc[order], g[order]
    third = np.zeros(len(g), bool)
    third[2:] = (g[2:] == g[:-2]) & (doc[2:] == doc[:-2])
    return doc[~third], g[~third]


def _listed(doc: np.ndarray, n_docs: int, *columns) -> list[pa.Array]:
    """Columns that run over items sorted by text, as one list a text."""
    offsets = pa.array(np.append(0, np.cumsum(np.bincount(doc, minlength=n_docs))).astype(np.int32))
    return [pa.ListArray.from_arrays(offsets, c) for c in columns]


def _signed(x: np.ndarray) -> pa.Array:
    return pa.array(x.view(np.int64))


_ROW = "id long, h long, words int, d1 long, d2 long, start int, end int, l_start array<int>, l_end array<int>, l1 array<long>, l2 array<long>, grams array<long>"
_NAMES = [c.split()[0] for c in _ROW.split(", ")]


def _units(window: int, gram: int, line_words: int):
    """A row a text: its digest and hull, its lines, and its least grams."""

    def of_group(texts: list[str]) -> list[pa.Array]:
        w = words_of(texts)
        n = np.bincount(w.doc, minlength=w.n_docs)
        first = (np.cumsum(n) - n)[n > 0]
        hull, marks = np.zeros((2, w.n_docs), np.int64), np.zeros((2, w.n_docs), np.uint64)
        if len(first):
            hull[0, n > 0], hull[1, n > 0] = w.start[first], w.end[first + n[n > 0] - 1]
            marks[0, n > 0], marks[1, n > 0] = digests(w.hash, first, _BASES[0]), digests(mixed(w.hash), first, _BASES[1])
        begin = np.flatnonzero(np.diff(w.line, prepend=-1))
        size = np.diff(np.append(begin, len(w.hash)))
        l1, l2 = digests(w.hash, begin, _BASES[0]), digests(mixed(w.hash), begin, _BASES[1])
        keep = size >= line_words
        begin, stop = begin[keep], (begin + size - 1)[keep]
        lines = _listed(w.doc[begin], w.n_docs, pa.array(w.start[begin], pa.int32()), pa.array(w.end[stop], pa.int32()), _signed(l1[keep]), _signed(l2[keep]))
        doc, g = anchors(w, window, gram)
        return [pa.array(n, pa.int32()), _signed(marks[0]), _signed(marks[1]), pa.array(hull[0], pa.int32()), pa.array(hull[1], pa.int32()), *lines, *_listed(doc, w.n_docs, _signed(g))]

    def run(batches):
        for batch in batches:
            texts = batch.column(2).to_pylist()
            for a, b in groups(texts):
                yield pa.RecordBatch.from_arrays([*(batch.column(i).slice(a, b - a) for i in (0, 1)), *of_group(texts[a:b])], _NAMES)

    return run


_BLOCK = "id long, h long, start int, end int, n int, gram long, twice boolean, h1 long, h2 long"


def _sums(h: np.ndarray, base: np.uint64) -> tuple[np.ndarray, np.ndarray]:
    """Running sums of weighted hashes, and what takes the weight of a place out again."""
    return np.append(np.uint64(0), np.cumsum(h * powers(base, len(h)))), powers(np.uint64(pow(int(base), -1, 1 << 64)), len(h) + 1)


def _between(sums: tuple[np.ndarray, np.ndarray], first: np.ndarray, stop: np.ndarray) -> np.ndarray:
    """A hash of the words from first to before stop; such stretches may overlap."""
    total, undo = sums
    return mixed((total[stop] - total[first]) * undo[first] + (stop - first).astype(np.uint64))


def _tagged(gram: np.ndarray, doc: np.ndarray) -> np.ndarray:
    return gram ^ mixed(doc.astype(np.uint64) + np.uint64(1))


def _blocks(window: int, gram: int):
    """The blocks of texts whose least gram is among the given ones. n: stretches; twice: the text holds the gram at several places."""

    def of_group(texts: list[str], known: pa.ListArray):
        w = words_of(texts)
        least, whole, _ = least_grams(w, window, gram)
        doc = w.doc[: len(least)]
        of = np.repeat(np.arange(len(texts)), known.value_lengths().to_numpy())
        wanted = _tagged(known.flatten().to_numpy(zero_copy_only=False).view(np.uint64), of)
        at = np.flatnonzero(whole & np.isin(_tagged(least, doc), wanted))
        if not len(at):
            return None
        new = np.append(True, (np.diff(at) != 1) | (least[at[1:]] != least[at[:-1]]) | (doc[at[1:]] != doc[at[:-1]]))
        first, last = at[new], at[np.append(new[1:], True)]
        held, g = anchors(w, window, gram)
        again = np.append(False, (g[1:] == g[:-1]) & (held[1:] == held[:-1]))
        twice = np.isin(_tagged(least[first], doc[first]), _tagged(g[again], held[again]))
        stop = last + window
        h1, h2 = _between(_sums(w.hash, _BASES[0]), first, stop), _between(_sums(mixed(w.hash), _BASES[1]), first, stop)
        return doc[first], [pa.array(w.start[first], pa.int32()), pa.array(w.end[stop - 1], pa.int32()), pa.array(last - first + 1, pa.int32()), _signed(least[first]), pa.array(twice), _signed(h1), _signed(h2)]

    def run(batches):
        for batch in batches:
            texts = batch.column(2).to_pylist()
            for a, b in groups(texts):
                found = of_group(texts[a:b], batch.column(3).slice(a, b - a))
                if found:
                    rows = pa.array(found[0] + a)
                    yield pa.RecordBatch.from_arrays([batch.column(0).take(rows), batch.column(1).take(rows), *found[1]], [c.split()[0] for c in _BLOCK.split(", ")])

    return run


def _windows(window: int):
    """The stretches of texts that lie in the given blocks: lists of where they start, and how many stretches they have."""

    def run(batches):
        for batch in batches:
            texts = batch.column(2).to_pylist()
            for a, b in groups(texts):
                w = words_of(texts[a:b])
                starts, counts = (batch.column(i).slice(a, b - a) for i in (3, 4))
                of = np.repeat(np.arange(b - a), starts.value_lengths().to_numpy())
                n = counts.flatten().to_numpy(zero_copy_only=False).astype(np.int64)
                # Words are sorted by text and place, so a pair of both is found by one search.
                wide = np.int64(max(map(len, texts[a:b])) + 1)
                first = np.searchsorted(w.doc * wide + w.start, of * wide + starts.flatten().to_numpy(zero_copy_only=False))
                at = np.repeat(first - np.cumsum(n) + n, n) + np.arange(int(n.sum()))
                h1, h2 = rolled(w.hash, window, _BASES[0]), rolled(mixed(w.hash), window, _BASES[1])
                for i in range(0, len(at), 1 << 16):
                    s = at[i : i + (1 << 16)]
                    rows = pa.array(w.doc[s] + a)
                    yield pa.RecordBatch.from_arrays(
                        [batch.column(0).take(rows), batch.column(1).take(rows), pa.array(w.start[s], pa.int32()), pa.array(w.end[s + window - 1], pa.int32()), _signed(h1[s]), _signed(h2[s])],
                        ["id", "h", "start", "end", "h1", "h2"],
                    )

    return run


def _again(units: DataFrame, label: str) -> DataFrame:
    """(id, h, start, end) of the units (id, h, start, end, h1, h2) that are not the first of their hash."""
    place = F.struct("id", "h", "start", "end")
    # Written first, so that the join reads two exchanges of its own and a hot unit's rows can be split over tasks.
    first = settle(units.groupBy("h1", "h2").agg(F.min(place).alias("first"), F.count(F.lit(1)).alias("n")).filter("n > 1").drop("n"), label)
    return units.join(first, ["h1", "h2"]).filter(place != F.col("first")).select("id", "h", "start", "end")


def _texts(docs: DataFrame, id_col: str, text_col: str) -> DataFrame:
    """(id, h, text): a row is named by its id and its text's hash."""
    text = text_of(text_col)
    return docs.select(F.coalesce(F.col(id_col).cast("long"), F.lit(NO_ID)).alias("id"), F.xxhash64(text).alias("h"), text.alias("text"))


def repeats(
    docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", window: int = WINDOW, gram: int = GRAM, line_words: int = LINE_WORDS
) -> DataFrame:
    """(id, h, start, end): the places that repeat an earlier one. They overlap."""
    texts = _texts(docs, id_col, text_col)
    rows = settle(texts.mapInArrow(_units(window, gram, line_words), _ROW), "units")
    long = F.col("words") >= window
    copied = rows.filter(long).groupBy("d1", "d2").agg(F.min(F.struct("id", "h")).alias("first"), F.count(F.lit(1)).alias("n")).filter("n > 1")
    copied = settle(copied.select("d1", "d2", F.col("first.id").alias("id1"), F.col("first.h").alias("h1")), "copied")
    marked = rows.join(copied, ["d1", "d2"], "left")
    later = long & F.coalesce((F.col("id") > F.col("id1")) | ((F.col("id") == F.col("id1")) & (F.col("h") > F.col("h1"))), F.lit(False))
    copies, own = marked.filter(later).select("id", "h", "start", "end"), marked.filter(~later)

    zipped = F.arrays_zip("l_start", "l_end", "l1", "l2")
    lines = own.filter(F.size("l1") > 0).select("id", "h", F.explode(zipped).alias("u"))
    lines = lines.select("id", "h", F.col("u.l_start").alias("start"), F.col("u.l_end").alias("end"), F.col("u.l1").alias("h1"), F.col("u.l2").alias("h2"))
    found = _again(settle(lines, "lines"), "first-lines")

    key = F.xxhash64("id", "h")  # texts that share a key only lend each other candidates
    grams = settle(own.filter(F.size("grams") > 0).select(key.alias("k"), F.explode("grams").alias("gram")), "grams")
    often = settle(grams.groupBy("gram").agg(F.count(F.lit(1)).alias("n")).filter("n > 1").select("gram"), "often")
    held = grams.join(often, "gram").groupBy("k").agg(F.collect_set("gram").alias("grams"))
    hit = texts.withColumn("k", key).join(held, "k").select("id", "h", "text", "grams")
    blocks = settle(hit.mapInArrow(_blocks(window, gram), _BLOCK), "blocks")
    place = F.struct("id", "h", "start", "end")
    firsts = blocks.groupBy("h1", "h2").agg(F.min(F.struct("id", "h", "start", "end", "n", "gram", "twice")).alias("f"), F.count(F.lit(1)).alias("n"))
    firsts = settle(firsts.select("h1", "h2", "n", "f"), "first-blocks")
    whole = blocks.select("id", "h", "start", "end", "h1", "h2").join(firsts.filter("n > 1").select("h1", "h2", F.struct("f.id", "f.h", "f.start", "f.end").alias("first")), ["h1", "h2"])
    whole = whole.filter(place != F.col("first")).select("id", "h", "start", "end")

    left = firsts.select("f.*")
    shared = settle(left.groupBy("gram").agg(F.count(F.lit(1)).alias("c"), F.max("twice").alias("t")).filter("c > 1 OR t").select("gram"), "shared-grams")
    open_ = left.join(shared, "gram").groupBy("id", "h").agg(F.sort_array(F.collect_set(F.struct("start", "n"))).alias("b"))
    open_ = open_.select("id", "h", F.col("b.start").alias("starts"), F.col("b.n").alias("counts"))
    some = texts.join(open_, ["id", "h"]).select("id", "h", "text", "starts", "counts")
    windows = settle(some.mapInArrow(_windows(window), _UNIT), "windows")
    return found.unionByName(whole).unionByName(_again(windows, "first-windows")).unionByName(copies)


def merged(found: DataFrame) -> DataFrame:
    """(id, h, spans): the places of a document in order, overlapping ones as one."""
    none = F.array().cast(_SPANS)
    state = F.struct(none.alias("out"), F.lit(-1).alias("a"), F.lit(-1).alias("b"))
    span = lambda s: F.array(F.struct(s["a"].alias("start"), s["b"].alias("end")))

    def step(s, x):
        inside = x["start"] <= s["b"]
        closed = F.when(inside | (s["b"] < 0), s["out"]).otherwise(F.concat(s["out"], span(s)))
        return F.struct(
            closed.alias("out"), F.when(inside, s["a"]).otherwise(x["start"]).alias("a"),
            F.when(inside, F.greatest(s["b"], x["end"])).otherwise(x["end"]).alias("b"),
        )

    places = F.sort_array(F.collect_set(F.struct("start", "end")))
    return found.groupBy("id", "h").agg(places.alias("p")).select("id", "h", F.aggregate("p", state, step, lambda s: F.concat(s["out"], span(s))).alias("spans"))


def deduplicated(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", **options) -> DataFrame:
    """docs with repeated units cut out of the text, and the column removed: their spans (start, end) in the old text."""
    cut = merged(repeats(docs, id_col, text_col, **options)).withColumnsRenamed({"id": "_i", "h": "_h", "spans": "_cut"})
    names = {c: f"_c{i}" for i, c in enumerate(docs.columns)}
    held = docs.select(*[F.col(c).alias(n) for c, n in names.items()])
    idc, textc = names[id_col], names[text_col]
    held = held.withColumns({"_i": F.coalesce(F.col(idc).cast("long"), F.lit(NO_ID)), "_h": F.xxhash64(text_of(textc))})
    both = held.join(cut, ["_i", "_h"], "left")
    piece = lambda a, n: F.substring(F.col(textc), a + 1, n)
    rest = F.aggregate(
        "_cut", F.struct(F.lit(0).alias("at"), F.lit("").alias("out")),
        lambda s, x: F.struct(x["end"].alias("at"), F.concat(s["out"], piece(s["at"], x["start"] - s["at"])).alias("out")),
        lambda s: F.concat(s["out"], piece(s["at"], F.lit(2147483647))),
    )
    new = F.when(F.col("_cut").isNull(), F.col(textc)).otherwise(rest)
    columns = [(new if c == text_col else F.col(n)).alias(c) for c, n in names.items()]
    return both.select(*columns, F.coalesce("_cut", F.array().cast(_SPANS)).alias("removed"))


def op8_substring_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The documents that lose passages or lines: how many, how many characters, and the places."""
    s = F.col("spans")
    return merged(repeats(table(spark, sf_dir, "documents"))).select(
        F.when(F.col("id") != NO_ID, F.col("id")).alias("doc_id"), F.size(s).cast("long").alias("n_removed"),
        F.aggregate(s, F.lit(0).cast("long"), lambda n, x: n + x["end"] - x["start"]).alias("removed_chars"),
        F.array_join(F.transform(s, lambda x: F.concat(x["start"].cast("string"), F.lit(":"), x["end"].cast("string"))), ",").alias("spans"),
    )


#: From the definition: every line of 20 words and every stretch of 50 words is compared in full, word by word.
OP8_SQL = r"""
WITH d AS (
  SELECT doc_id, coalesce(text, '') AS t, regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+') AS ws,
         regexp_extract_all(coalesce(text, ''), '[\x20\x09-\x0D]+') AS gaps,
         regexp_matches(coalesce(text, ''), '^[\x20\x09-\x0D]') AS led FROM documents),
p AS (
  SELECT doc_id, i, ws[i] AS w,
         CASE WHEN led THEN gaps[i] WHEN i > 1 THEN gaps[i - 1] ELSE '' END AS gap
  FROM (SELECT *, unnest(range(1, len(ws) + 1)) AS i FROM d)),
q AS (
  SELECT doc_id, i, lower(w) AS w, contains(gap, chr(10)) AS breaks,
         sum(length(gap) + length(w)) OVER (PARTITION BY doc_id ORDER BY i) AS stop, length(w) AS n FROM p),
z AS (
  SELECT doc_id, i, w, CAST(stop - n AS BIGINT) AS start, CAST(stop AS BIGINT) AS stop,
         sum(CASE WHEN breaks THEN 1 ELSE 0 END) OVER (PARTITION BY doc_id ORDER BY i) AS line FROM q),
lines AS (
  SELECT doc_id, min(start) AS start, max(stop) AS stop, string_agg(w, ' ' ORDER BY i) AS u
  FROM z GROUP BY doc_id, line HAVING count(*) >= 20),
a AS (SELECT doc_id, list(w ORDER BY i) AS ws, list(start ORDER BY i) AS ss, list(stop ORDER BY i) AS es FROM z GROUP BY doc_id),
stretches AS (
  SELECT doc_id, ss[i] AS start, es[i + 49] AS stop, array_to_string(ws[i:i + 49], ' ') AS u
  FROM (SELECT *, unnest(range(1, len(ws) - 48)) AS i FROM a WHERE len(ws) >= 50)),
again AS (
  SELECT doc_id, start, stop FROM (SELECT *, row_number() OVER (PARTITION BY u ORDER BY doc_id, start) AS k FROM lines) WHERE k > 1
  UNION
  SELECT doc_id, start, stop FROM (SELECT *, row_number() OVER (PARTITION BY u ORDER BY doc_id, start) AS k FROM stretches) WHERE k > 1),
far AS (
  SELECT *, max(stop) OVER (PARTITION BY doc_id ORDER BY start, stop ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS before FROM again),
isl AS (
  SELECT *, sum(CASE WHEN before IS NULL OR start > before THEN 1 ELSE 0 END) OVER (PARTITION BY doc_id ORDER BY start, stop) AS g FROM far),
spans AS (SELECT doc_id, g, min(start) AS start, max(stop) AS stop FROM isl GROUP BY doc_id, g)
SELECT doc_id, count(*) AS n_removed, CAST(sum(stop - start) AS BIGINT) AS removed_chars,
       string_agg(start || ':' || stop, ',' ORDER BY start) AS spans
FROM spans GROUP BY doc_id
"""
