"""Secret scans with a linear-chain conditional random field.

Tokens are tagged as begin, inside or outside of a secret by their shape, their neighbours and features of the whole text,
and decoded by Viterbi. Base spans (assignments to names such as password, access keys, long hexadecimal runs) are found by
pattern and always stay; the field adds the spans that they do not cover.

The field is trained on windows of at most TRAIN_ROWS documents, chosen by the hash of their ids and cut from the whole texts by
the tasks that hold them, so that the driver sees windows alone. Into some of them invented secrets are set in the forms in
which secrets appear. A text in which no token could pay for the way out of the outside state and back has the
outside state everywhere; only the other texts need the full decoding, which gives the same tags. Of the tagged spans those
stay whose path is likelier than the outside state by LEAST_GAIN.

Defined cases: a null text is empty and has no spans; an empty table gives an empty result; repeated rows are tagged row by row, and
of rows that share an id one lends windows; columns beside id and text are not read.
"""

from __future__ import annotations

import hashlib
import random
import re
import string

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from strandex.llm.common import table

BASE_KINDS = ("assign", "access", "hex")
KINDS = (*BASE_KINDS, "field")
#: Documents that lend windows to the training, windows of each, and tokens in a window.
TRAIN_ROWS = 400
WINDOWS = 8
WINDOW = 28
#: Log-odds against the outside state that a tagged span must reach.
LEAST_GAIN = 4.0
TOKEN_CACHE = 400_000

_ASSIGN = re.compile(r"""(password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", re.I | re.A)
_ASSIGN_HINTS = ("passw", "secret", "token", "apikey", "api_key")
_ACCESS = re.compile(r"AKIA[A-Z0-9]+")
_HEX = re.compile(r"[0-9a-f]{24,}")
_TOKEN = re.compile(r"[\w+/\-]+(?:\.[\w+/\-]+)*|[^\w\s]")  # a sentence's full stop is a token of its own
_KEYWORDS = frozenset("password passwd pwd secret token api_key apikey api key access auth authorization bearer credential credentials private_key".split())
_PREFIXES = ("akia", "ghp_", "sk-", "xox", "eyj", "aiza", "glpat-")


def base_spans(text: str) -> list[tuple[str, int, int]]:
    """Spans of the base kinds: leftmost and non-overlapping within a kind, matches that fail dropped."""
    out = []
    low = text.lower()
    if any(h in low for h in _ASSIGN_HINTS):
        out += [("assign", m.start(), m.end()) for m in _ASSIGN.finditer(text) if len(m[2]) >= 6]
    if "AKIA" in text:
        out += [("access", m.start(), m.end()) for m in _ACCESS.finditer(text) if m.end() - m.start() >= 20]
    out += [("hex", m.start(), m.end()) for m in _HEX.finditer(text)]
    return sorted(out, key=lambda s: (s[1], BASE_KINDS.index(s[0])))


def shape(token: str) -> tuple[int, ...]:
    """The features of a token by itself, as indices into a fixed list."""
    n = len(token)
    if n == 1 and not token.isalnum():
        return (0, 1 + min("=:\"'#,.|".find(token), 7)) if token in "=:\"'#,.|" else (0,)
    low = token.lower()
    found = [9 + min(n // 4, 10)]
    digits = sum(c.isdigit() for c in token)
    if low in _KEYWORDS:
        found.append(20)
    if token.isalpha():
        found.append(21 if token.islower() else 22 if token.isupper() else 23 if token[1:].islower() else 24)
    else:
        found.append(25)
        found.append(26 + min(4, 5 * digits // n))
        if any(c.isupper() for c in token) and any(c.islower() for c in token):
            found.append(31)
        if n >= 8:
            if all(c in string.hexdigits for c in token):
                found.append(32)
            found.append(33 + min(4, len(set(token)) // 5))
            turns = sum(a.isdigit() != b.isdigit() for a, b in zip(token, token[1:]))
            found.append(38 if turns >= 4 else 39)
            if any(c in "._-/" for c in token):
                found.append(40)
    if low.startswith(_PREFIXES):
        found.append(41)
    if not token.isascii():
        found.append(42)
    return tuple(found)


SHAPES = 43
#: Buckets of a word's identity, beside its shape; what is not a word has none.
WORDS = 128
SIZE = SHAPES + WORDS
#: A token's own features, those of the two before and of the one after, and those of the text.
PARTS = 4
TEXT_FEATURES = 8
N_FEATURES = PARTS * SIZE + TEXT_FEATURES


def features(token: str) -> tuple[int, ...]:
    """Shape and, for a word, identity."""
    found = shape(token)
    if len(token) > 1 and token.isalpha():
        found += (SHAPES + xxhash.xxh3_64_intdigest(token.lower()) % WORDS,)
    return found


def text_features(text: str) -> np.ndarray:
    """What kind of file a text looks like: assignments, code, settings, markup, prose."""
    n, lines = max(1, len(text)), text.count("\n") + 1
    signs = text.count("=") + text.count(":")
    return np.array(
        [1.0, "=" in text, text.count("{") + text.count(";") > n / 200, n > 2000, signs > 0.3 * lines, "://" in text, "<" in text and "</" in text, text.count(". ") > n / 400],
        np.float64,
    )


class _Types(dict):
    """Token -> number of its feature set."""

    def __init__(self):
        self.sets: dict[tuple[int, ...], int] = {}
        self.rows: list[tuple[int, ...]] = []

    def __missing__(self, token: str) -> int:
        if len(self) >= TOKEN_CACHE:
            self.clear()
        found = features(token)
        k = self.sets.get(found)
        if k is None:
            k = self.sets[found] = len(self.rows)
            self.rows.append(found)
        self[token] = k
        return k


OUT, BEGIN, INSIDE = 0, 1, 2
_FORBIDDEN = -30.0


class Field:
    """Weights (features x 3) and transitions (3 x 3); an inside tag never follows an outside one."""

    def __init__(self, weights: np.ndarray, moves: np.ndarray):
        self.weights, self.moves = weights, moves
        self.types = _Types()
        self.own: np.ndarray = np.zeros((0, PARTS, 3))
        base = moves[OUT, OUT]
        self.step = max(0.0, moves[1:, 1:].max() - base)
        self.pay = max(0.0, moves[OUT, BEGIN] + moves[1:, OUT].max() - 2 * base - self.step)

    def scores(self, tokens: list[str], text: str) -> np.ndarray:
        ids = np.fromiter(map(self.types.__getitem__, tokens), np.int64, len(tokens))
        if len(self.own) < len(self.types.rows):
            w = self.weights[: PARTS * SIZE].reshape(PARTS, SIZE, 3)
            self.own = np.concatenate([self.own, [w[:, list(r)].sum(axis=1) for r in self.types.rows[len(self.own) :]]])
        s = self.own[ids, 0] + text_features(text) @ self.weights[PARTS * SIZE :]
        s[1:] += self.own[ids[:-1], 1]
        s[2:] += self.own[ids[:-2], 2]
        s[:-1] += self.own[ids[1:], 3]
        return s

    def tags(self, tokens: list[str], text: str, least_gain: float = LEAST_GAIN) -> np.ndarray | None:
        """The best tags, without secrets that gain less than least_gain over the outside state; None where all are outside."""
        if not tokens:
            return None
        s = self.scores(tokens, text)
        gain = np.maximum(s[:, BEGIN], s[:, INSIDE]) - s[:, OUT] + self.step
        if not (gain > -self.pay - 1e-9).any():
            return None
        tags = self.viterbi(s)
        for a, b in self.secrets(tags):
            if self.gain(s, tags, a, b) < least_gain:
                tags[a:b] = OUT
        return tags

    @staticmethod
    def secrets(tags: np.ndarray) -> list[tuple[int, int]]:
        """(from, to) of the tagged secrets, in tokens."""
        out: list[list[int]] = []
        for i in np.flatnonzero(tags).tolist():
            if tags[i] == BEGIN or not out:
                out.append([i, i + 1])
            else:
                out[-1][1] = i + 1
        return [(a, b) for a, b in out]

    def gain(self, s: np.ndarray, tags: np.ndarray, a: int, b: int) -> float:
        """How much likelier, in log, the tags are than with the outside state from a to before b."""
        other = tags.copy()
        other[a:b] = OUT
        near = slice(max(0, a - 1), min(len(tags), b + 1))
        sums = [s[np.arange(near.start, near.stop), t[near]].sum() + self.moves[t[near][:-1], t[near][1:]].sum() for t in (tags, other)]
        return float(sums[0] - sums[1])

    def viterbi(self, s: np.ndarray) -> np.ndarray:
        (oo, ob, oi), (bo, bb, bi), (io, ib, ii) = self.moves.tolist()
        back, best = [], (0.0, 0.0, _FORBIDDEN)
        first = True
        for so, sb, si in s.tolist():
            if first:
                best, first = (so, sb, si + _FORBIDDEN), False
                continue
            o, b, i = best
            co, cb, ci = (o + oo, b + bo, i + io), (o + ob, b + bb, i + ib), (o + oi, b + bi, i + ii)
            mo, mb, mi = max(co), max(cb), max(ci)
            back.append((co.index(mo), cb.index(mb), ci.index(mi)))
            best = (mo + so, mb + sb, mi + si)
        tags = [best.index(max(best))]
        for b in reversed(back):
            tags.append(b[tags[-1]])
        return np.array(tags[::-1])


def field_spans(field: Field, text: str) -> list[tuple[int, int]]:
    """Places of the tagged secrets of a text."""
    tags = field.tags(_TOKEN.findall(text), text)
    if tags is None or not tags.any():
        return []
    places = [m.span() for m in _TOKEN.finditer(text)]
    return [(places[a][0], places[b - 1][1]) for a, b in field.secrets(tags)]


def _several(rng: random.Random, some) -> tuple[list[str], str]:
    """What stands before a secret of several tokens, and the secret."""
    letters = string.ascii_letters + string.digits
    name = rng.choice(["password", "secret", "token", "api_key", "Password", "auth", "credential", "private_key"])
    lead = rng.choice([f"{name}=", f"{name} = ", f"{name}: ", f'{name}="', f'{name}: "', f"{name} is "])
    kind = rng.randrange(4)
    if kind == 0:  # padded base64
        return lead, some(letters + "+/", 20, 60) + rng.choice(["=", "=="])
    if kind == 1:  # a user's password in an address
        return rng.choice(["", "url ", "url=", "connect to "]), some(string.ascii_lowercase, 3, 8) + ":" + some(letters, 8, 20) + "@" + some(string.ascii_lowercase, 3, 9) + rng.choice([".example.com", ".internal", "-db.local"])
    if kind == 2:  # signs that part tokens
        return lead, some(letters, 4, 9) + rng.choice("$!~:%^&*") + "".join(some(letters, 2, 8) + rng.choice("$!~:%^&*#") for _ in range(rng.randint(1, 3))) + some(string.digits, 2, 4)
    what = rng.choice(["RSA PRIVATE KEY", "PRIVATE KEY", "EC PRIVATE KEY"])
    lines = [some(letters + "+/", 48, 64) for _ in range(rng.randint(1, 6))]
    return rng.choice(["", "key: "]), "\n".join([f"-----BEGIN {what}-----", *lines[:-1], lines[-1] + rng.choice(["", "=", "=="]), f"-----END {what}-----"])


def _invented(rng: random.Random) -> tuple[str, str, str]:
    """What stands before a secret in one of the usual forms, the secret, and what closes it."""
    letters = string.ascii_letters + string.digits
    some = lambda signs, a, b: "".join(rng.choice(signs) for _ in range(rng.randint(a, b)))
    if rng.random() < 0.45:
        lead, value = _several(rng, some)
        return lead, value, '"' if lead.endswith('"') else ""
    kind = rng.randrange(6)
    value = [some("0123456789abcdef", 24, 64), some(letters, 16, 44), "AKIA" + some(string.ascii_uppercase + string.digits, 16, 16), "ghp_" + some(letters, 30, 36), "eyJ" + some(letters, 20, 40) + "." + some(letters + "_-", 20, 50), some(letters + "_-", 20, 40)][kind]
    if not any(c.isdigit() for c in value):
        value = value[:-3] + some(string.digits, 3, 3)
    name = rng.choice(["password", "secret", "token", "api_key", "TOKEN", "Password", "auth", "access_key", "credential", "private_key"])
    named = [f"{name}=", f"{name} = ", f'{name}="', f'{name} = "', f"{name}: ", f'{name}: "', "Bearer ", f'"{name}": "']
    lead = rng.choice(named + ["Authorization: Bearer ", "key ", ""] if kind in (2, 3, 4) else named)
    return lead, value, '"' if lead.endswith('"') else ""


def _not_inside(cut: int, tags: list[int]) -> int:
    """The last place up to cut where no secret is cut in two."""
    while cut < len(tags) and tags[cut] == INSIDE:
        cut -= 1
    return cut


Window = tuple[list[str], list[int], np.ndarray]


def cut_windows(text: str, rng: random.Random, n: int = WINDOWS) -> list[Window]:
    """(tokens, tags, text features) of windows at random places of a text; base spans are secrets."""
    own, places, out = base_spans(text), [(m.group(), m.span()) for m in _TOKEN.finditer(text)], []
    told = text_features(text)
    for _ in range(n if places else 0):
        at = rng.randrange(len(places))
        part = places[at : at + WINDOW]
        tags, last = [OUT] * len(part), None
        near = [(x, y) for _, x, y in own if x < part[-1][1][1] and part[0][1][0] < y]
        for i, (_, (a, b)) in enumerate(part):
            of = next(((x, y) for x, y in near if x <= a and b <= y), None)
            if of and of != last and b - a >= 12:  # the name and its sign come before the value
                tags[i], last = BEGIN, of
            elif of and of == last:
                tags[i] = INSIDE
        out.append(([t for t, _ in part], tags, told))
    return out


def _harmless(rng: random.Random) -> str:
    """What is no secret but looks like one."""
    return rng.choice(
        [
            "2024-05-17", "1234567", "www.example.com/a/long/path", f"item-{rng.randrange(10**6)}", "".join(rng.choice("aeiounrst") for _ in range(22)),
            str(rng.randrange(10**15, 10**16)), f"192.168.10.{rng.randrange(256)}", f"anna.{rng.randrange(100)}@post.example.org",
            f"+{rng.randrange(1, 99)} ({rng.randrange(100, 999)}) {rng.randrange(100, 999)}-{rng.randrange(1000, 9999)}",
        ]
    )


def training_windows(windows: list[Window], seed: int = 5) -> list[Window]:
    """Some windows with an invented secret set in, some with harmless things that look alike, the others as they are."""
    rng = random.Random(seed)
    out = []
    for tokens, tags, told in windows or cut_windows("no secret stands here, only a few plain words.", rng, 120):
        draw = rng.random()
        if draw < 0.45:
            lead, value, tail = (_TOKEN.findall(x) for x in _invented(rng))
            new, marks = lead + value + tail, [OUT] * len(lead) + [BEGIN] + [INSIDE] * (len(value) - 1) + [OUT] * len(tail)
        elif draw < 0.6:
            new = _TOKEN.findall(_harmless(rng))
            marks = [OUT] * len(new)
        else:
            new, marks = [], []
        cut = _not_inside(rng.randrange(len(tokens) + 1), tags)
        tokens, tags = tokens[:cut] + new + tokens[cut:], tags[:cut] + marks + tags[cut:]
        out.append((tokens[: WINDOW + 12], tags[: WINDOW + 12], told))
    return out


def train(windows: list[Window], seed: int = 5, epochs: int = 80, rate: float = 0.15, decay: float = 3e-4) -> Field:
    """Maximum likelihood by forward-backward sums over all windows at once, with adaptive steps."""
    windows = training_windows(windows, seed)
    types, n, length = _Types(), len(windows), max(len(w[0]) for w in windows)
    ids, y, live = np.zeros((n, length), int), np.zeros((n, length), int), np.zeros((n, length), bool)
    for k, (tokens, tags, _) in enumerate(windows):
        m = len(tokens)
        ids[k, :m], y[k, :m], live[k, :m] = [types[t] for t in tokens], tags, True
    told = np.stack([w[2] for w in windows])
    table = np.zeros((len(types.rows), SIZE))
    for k, row in enumerate(types.rows):
        table[k, list(row)] = 1
    # A part looks at the token so many places before; the last one at the token after.
    back = (0, 1, 2, -1)
    seen = [(slice(max(0, b), length + min(0, b)), slice(max(0, -b), length - max(0, b))) for b in back]
    w, t = np.zeros((N_FEATURES, 3)), np.zeros((3, 3))
    banned = np.zeros((3, 3))
    banned[OUT, INSIDE] = _FORBIDDEN
    gold = np.eye(3)[y] * live[..., None]
    pairs = live[:, 1:]
    gold_moves = np.einsum("kti,ktj->ij", gold[:, :-1] * pairs[..., None], gold[:, 1:])
    sums = [np.zeros_like(w), np.zeros_like(w), np.zeros_like(t), np.zeros_like(t)]
    for epoch in range(1, epochs + 1):
        s = np.broadcast_to((told @ w[PARTS * SIZE :])[:, None, :], (n, length, 3)).copy()
        for p, (to, of) in enumerate(seen):
            s[:, to] += (table @ w[p * SIZE : (p + 1) * SIZE])[ids[:, of]] * live[:, of, None]
        moves = t + banned
        a, b = np.empty_like(s), np.zeros_like(s)
        a[:, 0] = s[:, 0] + np.array([0, 0, _FORBIDDEN])
        for i in range(1, length):
            step = np.logaddexp.reduce(a[:, i - 1, :, None] + moves, axis=1) + s[:, i]
            a[:, i] = np.where(live[:, i, None], step, a[:, i - 1])
        z = np.logaddexp.reduce(a[:, -1], axis=1)
        for i in range(length - 2, -1, -1):
            step = np.logaddexp.reduce(moves + (s[:, i + 1] + b[:, i + 1])[:, None, :], axis=2)
            b[:, i] = np.where(live[:, i + 1, None], step, 0)
        rest = gold - np.exp(a + b - z[:, None, None]) * live[..., None]
        joint = np.exp(a[:, :-1, :, None] + moves + (s[:, 1:] + b[:, 1:])[:, :, None, :] - z[:, None, None, None]) * pairs[..., None, None]
        slope = np.empty_like(w)
        for p, (to, of) in enumerate(seen):
            at, r = ids[:, of].ravel(), (rest[:, to] * live[:, of, None]).reshape(-1, 3)
            slope[p * SIZE : (p + 1) * SIZE] = table.T @ np.stack([np.bincount(at, r[:, c], len(table)) for c in range(3)], axis=1)
        slope[PARTS * SIZE :] = told.T @ rest.sum(axis=1)
        for g, value, m1, m2 in ((slope / n - decay * w, w, sums[0], sums[1]), ((gold_moves - joint.sum((0, 1))) / n - decay * t, t, sums[2], sums[3])):
            m1 += 0.1 * (g - m1)
            m2 += 0.01 * (g * g - m2)
            value += rate * (m1 / (1 - 0.9**epoch)) / (np.sqrt(m2 / (1 - 0.99**epoch)) + 1e-8)
    return Field(w, t + banned)


def _scan(weights: np.ndarray, moves: np.ndarray):
    def run(batches):
        field = Field(weights, moves)
        for batch in batches:
            cols: list[list] = [[] for _ in range(5)]
            for text in batch.column(1):
                text = text.as_py() or ""
                base = base_spans(text)
                more = [("field", a, b) for a, b in field_spans(field, text) if not any(x < b and a < y for _, x, y in base)]
                told = lambda spans: ",".join(f"{k}:{a}:{b}" for k, a, b in spans)
                for c, k in zip(cols, BASE_KINDS):
                    c.append(sum(s[0] == k for s in base))
                cols[3].append(hashlib.sha256(told(base).encode()).hexdigest())
                cols[4].append(told(sorted(base + more, key=lambda s: (s[1], KINDS.index(s[0])))))
            yield pa.RecordBatch.from_arrays([batch.column(0), *[pa.array(c, pa.int64()) for c in cols[:3]], *[pa.array(c, pa.string()) for c in cols[3:]]], ["doc_id", "n_assign", "n_access", "n_hex", "base_sha256", "spans"])

    return run


_WINDOW = "h long, k int, tokens array<string>, tags array<int>, told array<double>"


def _cut(batches):
    for batch in batches:
        rows = []
        for h, text in zip(batch.column(0).to_pylist(), batch.column(1)):
            cut = cut_windows(text.as_py(), random.Random(h))
            rows += [(h, k, tokens, tags, told.tolist()) for k, (tokens, tags, told) in enumerate(cut)]
        kinds = [pa.int64(), pa.int32(), pa.list_(pa.string()), pa.list_(pa.int32()), pa.list_(pa.float64())]
        cols = list(zip(*rows)) or [()] * 5
        yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(cols, kinds)], ["h", "k", "tokens", "tags", "told"])


def trained(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", rows: int = TRAIN_ROWS) -> Field:
    """A field trained on windows of at most `rows` documents, chosen by the hash of the id. The driver gets 8 bytes a document
    that is chosen, and then its windows."""
    named = docs.filter(F.col(text_col).isNotNull()).select(F.xxhash64(F.lit(6), F.col(id_col)).alias("h"), F.col(text_col).cast("string").alias("t"))
    chosen = [r.h for r in named.select("h").distinct().orderBy("h").limit(rows).collect()]
    cut = named.filter(F.col("h").isin(chosen)).mapInArrow(_cut, _WINDOW)
    one = cut.groupBy("h", "k").agg(F.min(F.struct("tokens", "tags", "told")).alias("w")).orderBy("h", "k").select("w.*").collect()
    return train([(r.tokens, r.tags, np.array(r.told)) for r in one])


def secrets(docs: DataFrame, field: Field | None = None, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, n_assign, n_access, n_hex, base_sha256, spans) of each row of docs."""
    field = field or trained(docs, id_col, text_col)
    rows = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text"))
    return rows.mapInArrow(_scan(field.weights, field.moves), "doc_id long, n_assign long, n_access long, n_hex long, base_sha256 string, spans string")


def op6_secret_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Per document: counts of the base kinds, the digest of their spans, all spans, and how many these are."""
    found = secrets(table(spark, sf_dir, "documents"))
    return found.withColumn("n_found", F.when(F.col("spans") == "", 0).otherwise(F.size(F.split("spans", ","))).cast("long"))
