"""Token counts by a linear longest-match automaton.

Greedy word-piece splitting takes the longest piece that starts each rest of a word. The automaton walks a trie of the
pieces; where it cannot go on, a failure link leads to the node that stands for what remains after popping the longest
pieces, and a number kept beside the link says how many pieces that pops. So a word's length in pieces needs one pass over
its bytes and builds no piece.

Words are stretches of letters, digits and underscores, or single other signs; white space parts words. A word begins with
a word-initial piece and goes on with continuation pieces; a word that cannot be split counts as one unknown piece.

Defined cases: a null text has 0 tokens; an empty table gives an empty result; repeated rows are counted row by row; columns
beside id and text are not read.
"""

from __future__ import annotations

import json
import re

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from strandex.llm.common import table

#: A public byte-level vocabulary; a parameter, never copied here.
VOCABULARY = "/opt/tokenizers/byte_bpe_50k.json"
WORD_CACHE = 300_000
_WORDS = re.compile(r"\w+|[^\w\s]")


def _byte_names() -> dict[str, int]:
    """The signs by which byte-level vocabularies write bytes: printable ones stand for themselves, the others follow from
    code point 256 on."""
    shown = [*range(33, 127), *range(161, 173), *range(174, 256)]
    rest = [b for b in range(256) if b not in shown]
    return {chr(b): b for b in shown} | {chr(256 + i): b for i, b in enumerate(rest)}


def load_pieces(path: str) -> tuple[list[bytes], list[bytes]]:
    """(word-initial pieces, continuation pieces) of a byte-level vocabulary file. Pieces that begin with a blank are
    word-initial; single bytes are both."""
    names = _byte_names()
    first, later = set(), set()
    try:
        with open(path, encoding="utf-8") as f:
            vocab = json.load(f)["model"]["vocab"]
    except (OSError, ValueError, KeyError, TypeError) as e:
        raise ValueError(f"{path} is no vocabulary file of a byte-level tokenizer (JSON with model.vocab); name another one as vocabulary") from e
    for piece in vocab:
        if all(c in names for c in piece):
            data = bytes(names[c] for c in piece)
            (first if data[:1] == b" " else later).add(data.removeprefix(b" "))
    single = {bytes([b]) for b in range(256)}
    return sorted((first | single) - {b""}), sorted(later | single)


class Automaton:
    """Piece counts of words. Node 0 is the start of a word, node 1 the start of a rest."""

    def __init__(self, first: list[bytes], later: list[bytes]):
        self.next: list[dict[int, int]] = [{}, {}]
        ends: dict[int, bool] = {}
        for root, pieces in ((0, first), (1, later)):
            for piece in pieces:
                node = root
                for b in piece:
                    there = self.next[node].get(b)
                    if there is None:
                        there = len(self.next)
                        self.next.append({})
                        self.next[node][b] = there
                    node = there
                ends[node] = True
        # fail[v]: where the walk stands after popping from v; pops[v]: how many pieces. -1: v's string has no split.
        self.fail, self.pops = [-1] * len(self.next), [0] * len(self.next)
        queue = [(0, b, v) for b, v in self.next[0].items()] + [(1, b, v) for b, v in self.next[1].items()]
        for parent, b, v in queue:
            queue.extend((v, c, w) for c, w in self.next[v].items())
            if v in ends:  # the whole string is a piece: pop it, and stand at the start of a rest
                self.fail[v], self.pops[v] = 1, 1
                continue
            z, n = self.fail[parent], self.pops[parent]
            while z != -1 and b not in self.next[z]:
                n, z = n + self.pops[z], self.fail[z]
            if z != -1:
                self.fail[v], self.pops[v] = self.next[z][b], n

    def count(self, word: bytes) -> int:
        node = total = 0
        for b in word:
            while (there := self.next[node].get(b)) is None:
                total += self.pops[node]
                node = self.fail[node]
                if node == -1:
                    return 1
            node = there
        while node > 1:
            total += self.pops[node]
            node = self.fail[node]
        return total if node == 1 else 1 if word else 0


def _counter(first: list[bytes], later: list[bytes]):
    made = []

    class Counts(dict):
        def __missing__(self, word: str) -> int:
            if len(self) >= WORD_CACHE:
                self.clear()
            self[word] = n = made[0].count(word.encode())
            return n

    def run(batches):
        if not made:
            made.append(Automaton(first, later))
        counts = Counts()
        for batch in batches:
            n, words = [], []
            for text in batch.column(1):
                found = _WORDS.findall(text.as_py() or "")
                words.append(len(found))
                n.append(sum(map(counts.__getitem__, found)))
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(n, pa.int64()), pa.array(words, pa.int64())], ["doc_id", "n_tokens", "n_pretokens"])

    return run


def counted(docs: DataFrame, vocabulary: str = VOCABULARY, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, n_tokens, n_pretokens) for each row of docs. The vocabulary, read on the driver, is at most a few MB."""
    rows = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text"))
    return rows.mapInArrow(_counter(*load_pieces(vocabulary)), "doc_id long, n_tokens long, n_pretokens long")


def op7_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Tokens of every document."""
    return counted(table(spark, sf_dir, "documents"))
