"""Repeated lines and passages against a plain scan of all lines and stretches of words."""

import random
import re

import numpy as np

from strandex.llm import substring_dedup, word_hashes
from strandex.llm.common import WORD
from tests.llm.test_operators import frame

_WORDS = re.compile(WORD)


def _plain(texts, window, line_words):
    """Characters that lie in a line, or in a stretch of words, which an earlier place holds."""
    seen, out = set(), []
    for t in texts:
        t = t or ""
        places = [m.span() for m in _WORDS.finditer(t)]
        units = [(places[i], places[i + window - 1], i, i + window) for i in range(len(places) - window + 1)]
        at = 0
        for line in t.split("\n"):
            inside = [i for i, (a, _) in enumerate(places) if at <= a < at + len(line)]
            if len(inside) >= line_words:
                units.append((places[inside[0]], places[inside[-1]], inside[0], -inside[-1] - 1))
            at += len(line) + 1
        gone = set()
        for first, last, i, j in units:
            key = (j < 0, *(t[a:b].lower() for a, b in places[i : abs(j)]))
            if key in seen:
                gone |= set(range(first[0], last[1]))
            seen.add(key)
        out.append(gone)
    return out


def _chars(rows):
    return {(r.id, c) for r in rows for s in r.spans for c in range(s.start, s.end)}


def _found(spark, texts, **options):
    return substring_dedup.merged(substring_dedup.repeats(frame(spark, texts), **options)).collect()


def test_lines_and_passages(spark):
    """Passages inside lines, wrapped, cut, in other case; periodic texts; copies with other blanks."""
    rng = random.Random(3)
    words = lambda n: [rng.choice("abcdefghijé") + str(rng.randrange(3000)) for _ in range(n)]
    common = [words(n) for n in (50, 61, 308, 49, 22)]
    texts = []
    for _ in range(30):
        parts = words(rng.randrange(80))
        for _ in range(rng.randrange(3)):
            c = rng.choice(common)
            a = rng.randrange(len(c) // 3)
            parts += rng.choice([c, c, c[a:], [w.upper() for w in c], ["\n", *c, "\n"]]) + words(rng.randrange(1, 30))
        texts.append("".join(w + rng.choice([" ", " ", "  ", "\n", "\t"]) if w != "\n" else w for w in parts))
    texts += [texts[3], "x y " * 60, None, " ".join(words(400)), texts[5] + " é", texts[3].replace(" ", "  ").upper(), "a b c " * 50, "z\x0c\n " * 3]
    for options in ({}, {"line_words": 1}, {"window": 30, "gram": 11, "line_words": 5}):
        got = _chars(_found(spark, texts, **options))
        plain = _plain(texts, options.get("window", substring_dedup.WINDOW), options.get("line_words", substring_dedup.LINE_WORDS))
        want = {(i, c) for i, g in enumerate(plain) for c in g}
        assert want and got == want


def test_one_passage_is_one_span(spark):
    same = " ".join(f"word{i}" for i in range(61))
    texts = [f"before {same} after it", f"other words stand {same} here", "short"]
    (row,) = _found(spark, texts)
    assert row.id == 1 and [texts[1][s.start : s.end] for s in row.spans] == [same]


def test_short_lines(spark):
    """Lines of every length, with copies of whole texts, blanks and case."""
    texts = ["MIT License\nown text\n\n}", "}\n mit  LICENSE \nmore text", "MIT License\nown text\n\n}", None, "\n \n", "alone here\nalone here"]
    got = {r.id: [texts[r.id][s.start : s.end] for s in r.spans] for r in _found(spark, texts, line_words=1)}
    assert got == {1: ["}", "mit  LICENSE"], 2: ["MIT License", "own text", "}"], 5: ["alone here"]}
    assert not _found(spark, texts)


def test_cut_texts(spark):
    long = " ".join(f"word{i}" for i in range(25))
    texts = [f"short\n{long}\nend one", f"{long.upper()}  \nend two", f"a\n\n{long}\n{long}", "short\nend"]
    out = {r.doc_id: r for r in substring_dedup.deduplicated(frame(spark, texts)).collect()}
    assert out[0].text == texts[0] and out[3].text == texts[3]
    assert out[1].text == "  \nend two" and out[2].text == "a\n\n\n"
    assert [texts[1][s.start : s.end] for s in out[1].removed] == [long.upper()]
    assert len(out[2].removed) == 2


def test_rows_that_share_ids(spark):
    """Rows without an id come first; rows of one id are told apart by their text; equal rows are one."""
    same = " ".join(f"word{i}" for i in range(55))
    docs = spark.createDataFrame([(None, same), (7, "x " + same), (7, same + " y"), (7, same + " y"), (3, same)], "doc_id long, text string")
    out = substring_dedup.merged(substring_dedup.repeats(docs))
    found = {(r.id, len(r.spans)) for r in out.collect()}
    assert found == {(7, 1), (3, 1)} and out.count() == 3


def test_words_as_arrays():
    texts = ["", " Ab\tcd\n\nÉé x", "İ ΑΣ Σ", "\x0b", "a" * 70_000 + " a", "ab cd"]
    w = word_hashes.words_of(texts)
    places = [(i, *m.span()) for i, t in enumerate(texts) for m in _WORDS.finditer(t)]
    assert list(zip(w.doc.tolist(), w.start.tolist(), w.end.tolist())) == places
    of = {}
    for h, (i, a, b) in zip(w.hash.tolist(), places):
        of.setdefault(word_hashes.lower(texts[i])[a:b], set()).add(h)
    assert all(len(x) == 1 for x in of.values()) and len(set.union(*of.values())) == len(of)
    assert (np.diff(w.line) >= 0).all() and len(set(w.line[w.doc == 1].tolist())) == 2
    assert list(word_hashes.groups(["a" * 5, "b", "c" * 9, "", "d"], 6)) == [(0, 2), (2, 3), (3, 5)]
