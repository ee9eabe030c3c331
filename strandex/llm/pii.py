"""Personal data with built-in functions alone: patterns propose spans, checksums confirm them, nearby words weigh in.

Base kinds email, ip, card and phone are kept whenever their own test holds. Two more kinds are added: iban, confirmed by
its remainder modulo 97, and idnum (a grouped national number), which has no checksum and is kept only if words near it
lift its score to the threshold. Every span has a score: the kind's prior, raised by each context word in the window.

A pattern's places are found without a position function: the pieces between matches and the matches themselves have
known lengths, and their running sum is the place. All patterns give the same matches as the plain ones in the docstring of
base_spans, but start only where a match can start, so that long texts cost linear time.

Defined cases: a null text is empty and has no spans; an empty table gives an empty result; repeated rows are treated row by
row; columns beside id and text are not read.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from strandex.llm.common import let, table, text_of

BASE_KINDS = ("email", "ip", "card", "phone")
KINDS = (*BASE_KINDS, "iban", "idnum")

_LOCAL = "A-Za-z0-9._%+-"
#: Possessive groups stay off the Java stack, however long the match is.
PATTERNS = {
    "email": rf"(?:(?<![{_LOCAL}])|\G)[{_LOCAL}]++@[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]++)++",
    "ip": r"(?<![0-9])[0-9]++(?:\.[0-9]++){3}",
    "card": r"(?<![0-9])(?<![0-9][ -])[0-9](?:[ -]?[0-9]){15,18}+(?![ -]?[0-9])",
    "phone": r"\+[0-9][ ().0-9-]+[0-9]",
    "iban": r"(?<![A-Za-z0-9])[A-Z]{2}[0-9]{2}(?: ?[A-Z0-9]{4}){2,7}(?: ?[A-Z0-9]{1,3})?(?![A-Za-z0-9])",
    "idnum": r"(?<![0-9A-Za-z-])[0-9]{3}-[0-9]{2}-[0-9]{4}(?![0-9A-Za-z-])",
}
#: A cheap test that every text with a match passes.
HINTS = {
    "email": lambda t: F.contains(t, F.lit("@")),
    "ip": lambda t: F.rlike(t, F.lit(r"[0-9]\.[0-9]")),
    "card": lambda t: F.rlike(t, F.lit(r"[0-9](?:[ -]?[0-9]){15}")),
    "phone": lambda t: F.contains(t, F.lit("+")),
    "iban": lambda t: F.rlike(t, F.lit(r"[A-Z]{2}[0-9]{2}")),
    "idnum": lambda t: F.rlike(t, F.lit(r"[0-9]-[0-9]{2}-[0-9]")),
}
PRIOR = {"email": 0.9, "ip": 0.6, "card": 0.8, "phone": 0.6, "iban": 0.9, "idnum": 0.3}
CONTEXT = {
    "email": ("mail", "contact"),
    "ip": ("ip", "host", "address"),
    "card": ("card", "credit", "visa"),
    "phone": ("phone", "call", "tel", "fax"),
    "iban": ("iban", "account", "bank"),
    "idnum": ("ssn", "social", "security", "passport", "tax"),
}
CONTEXT_CHARS = 40
CONTEXT_STEP = 0.25
THRESHOLD = 0.5


def _digits(x: Column) -> Column:
    return F.regexp_replace(x, "[^0-9]", "")


def luhn(digits: Column) -> Column:
    """True if the digits pass the Luhn test."""
    value = lambda c: F.ascii(c) - 48
    doubled = lambda d: F.when(d > 4, d * 2 - 9).otherwise(d * 2)
    total = F.aggregate(F.transform(F.split(F.reverse(digits), ""), lambda c, i: F.when(c == "", 0).when(i % 2 == 1, doubled(value(c))).otherwise(value(c))), F.lit(0), lambda s, d: s + d)
    return total % 10 == 0


def mod97(iban: Column) -> Column:
    """True if the number that the rearranged code spells leaves 1 when divided by 97."""
    plain = F.replace(iban, F.lit(" "), F.lit(""))
    turned = F.concat(F.substring(plain, 5, 64), F.substring(plain, 1, 4))
    step = lambda s, c: F.when(c == "", s).when(c.between("0", "9"), (s * 10 + F.ascii(c) - 48) % 97).otherwise((s * 100 + F.ascii(c) - 55) % 97)
    return F.aggregate(F.split(turned, ""), F.lit(0), step) == 1


def _octet(x: Column) -> Column:
    return F.length(F.regexp_replace(x, "^0+(?=.)", "")) <= 3


CONFIRM = {
    "email": lambda m: F.lit(True),
    "ip": lambda m: F.forall(F.split(m, r"\."), lambda p: _octet(p) & (F.when(_octet(p), F.right(p, F.lit(3)).cast("int")).otherwise(999) <= 255)),
    "card": lambda m: luhn(_digits(m)),
    "phone": lambda m: F.length(_digits(m)).between(8, 15),
    "iban": lambda m: F.length(F.replace(m, F.lit(" "), F.lit(""))).between(15, 34) & mod97(m),
    "idnum": lambda m: ~m.rlike("^(000|666|9)"),
}
_SPANS = "array<struct<start:int,end:int,score:double>>"


def _lengths_to_spans(pieces: Column, found: Column) -> Column:
    """Places of the matches: running sums of the lengths of pieces and matches."""
    start = F.struct(F.lit(0).alias("at"), F.array().cast("array<struct<start:int,end:int,m:string>>").alias("out"))

    def step(s, pm):
        begin = s["at"] + F.length(pm["p"])
        end = begin + F.length(pm["m"])
        return F.struct(end.alias("at"), F.concat(s["out"], F.array(F.struct(begin.alias("start"), end.alias("end"), pm["m"].alias("m")))).alias("out"))

    pairs = F.filter(F.arrays_zip(pieces.alias("p"), found.alias("m")), lambda x: x["m"].isNotNull())
    return F.aggregate(pairs, start, step, lambda s: s["out"])


def matches(text: Column, kind: str) -> Column:
    """Confirmed matches of a kind, as (start, end, m) in code points."""
    pattern = PATTERNS[kind]
    none = F.array().cast("array<struct<start:int,end:int,m:string>>")
    spans = let(F.struct(F.split(text, pattern, -1).alias("p"), F.regexp_extract_all(text, F.lit(pattern), F.lit(0)).alias("m")), lambda x: _lengths_to_spans(x["p"], x["m"]))
    return F.when(HINTS[kind](text), F.filter(spans, lambda s: CONFIRM[kind](s["m"]))).otherwise(none)


def scored(text: Column, kind: str) -> Column:
    """(start, end, score) of a kind; kinds beyond the base need the threshold."""
    words = "|".join(CONTEXT[kind])

    def score(s):
        left = F.greatest(s["start"] - CONTEXT_CHARS, F.lit(0))
        near = F.concat(F.substring(text, left + 1, s["start"] - left), F.lit(" "), F.substring(text, s["end"] + 1, F.lit(CONTEXT_CHARS)))
        return F.struct(s["start"].alias("start"), s["end"].alias("end"), F.least(F.lit(1.0), PRIOR[kind] + CONTEXT_STEP * F.regexp_count(near, F.lit(rf"(?i)\b(?:{words})"))).alias("score"))

    found = F.transform(matches(text, kind), score)
    return (found if kind in BASE_KINDS else F.filter(found, lambda s: s["score"] >= THRESHOLD)).cast(_SPANS)


def detected(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, text, one column of spans a kind), one row per row of docs.

    base_spans, leftmost and non-overlapping per kind: email [A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(.[A-Za-z0-9-]+)+; ip four
    groups of digits joined by dots, each at most 255; card 16 to 19 digits with single blanks or hyphens, passing Luhn;
    phone + and 8 to 15 digits among blanks, brackets, dots and hyphens.
    """
    base = docs.select(F.col(id_col).alias("doc_id"), text_of(text_col).alias("_t"))
    return base.select("doc_id", "_t", *[scored(F.col("_t"), k).alias(k) for k in KINDS])


def _joined(kinds) -> Column:
    def shown(kind):
        return lambda s: F.concat(F.lit(f"{kind}:"), s["start"].cast("string"), F.lit(":"), s["end"].cast("string"))

    return F.array_join(F.concat(*[F.transform(F.col(k), shown(k)) for k in kinds]), ",")


def redacted_text() -> Column:
    """The text of a row of detected() with each span replaced by its kind in angle brackets.

    Overlapping spans of different kinds are replaced as one, named after the first.
    """

    def named(kind):
        return lambda s: F.struct(s["start"].alias("a"), s["end"].alias("b"), F.lit(kind).alias("k"))

    every = F.sort_array(F.concat(*[F.transform(F.col(k), named(k)) for k in KINDS]))
    start = F.struct(F.lit(0).alias("at"), F.lit("").alias("out"))

    def step(s, x):
        cut = F.concat(s["out"], F.substring(F.col("_t"), s["at"] + 1, x["a"] - s["at"]), F.lit("<"), F.upper(x["k"]), F.lit(">"))
        return F.struct(F.greatest(s["at"], x["b"]).alias("at"), F.when(x["a"] >= s["at"], cut).otherwise(s["out"]).alias("out"))

    done = F.aggregate(every, start, step, lambda s: F.concat(s["out"], F.substring(F.col("_t"), s["at"] + 1, F.lit(2147483647))))
    return F.when(sum([F.size(k) for k in KINDS[1:]], F.size(KINDS[0])) == 0, F.col("_t")).otherwise(done)


def redact(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """docs with personal data in the text replaced; other columns as they are, a null text stays null."""
    names = {c: f"_c{i}" for i, c in enumerate(docs.columns)}
    held = docs.select(*[F.col(c).alias(n) for c, n in names.items()]).withColumn("_t", text_of(names[text_col]))
    found = held.select("*", *[scored(F.col("_t"), k).alias(k) for k in KINDS])
    new = F.when(F.col(names[text_col]).isNull(), F.lit(None).cast("string")).otherwise(redacted_text())
    return found.select(*[(new if c == text_col else F.col(n)).alias(c) for c, n in names.items()])


def op2_pii(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Per document: counts of the base kinds, the digest of their spans, all spans, and how many these are."""
    found = detected(table(spark, sf_dir, "documents"))
    return found.select(
        "doc_id", *[F.size(k).cast("long").alias(f"n_{k}") for k in BASE_KINDS],
        F.sha2(_joined(BASE_KINDS), 256).alias("base_sha256"), _joined(KINDS).alias("spans"),
        sum([F.size(k) for k in KINDS[1:]], F.size(KINDS[0])).cast("long").alias("n_found"),
    )
