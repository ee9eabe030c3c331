"""Chat formatting over reply trees.

Messages name their parent. Pointer doubling, a logarithmic number of self-joins over thin rows, gives every message its
distance to the root and the sum of scores on its way. Leaves are ranked by mean score in each tree, the best ones are
chosen, and the same doubled pointers enumerate their root-to-leaf paths. Each path becomes one conversation in a template
that marks the turns and escapes control strings in texts, so that it can be read back.

Template of a turn: three hashes, blank, role, colon, blank, text, the end mark and a line feed. In a text, a backslash, the
three hashes and the end mark get a backslash in front; in a role also the colon.

Defined cases: null text and null role are empty; a parent that is missing makes its message a root; a cycle of parents
raises ValueError; rows of equal turn are ordered by role, then text; repeated rows are turns of their own; an empty table
gives an empty result; rows without a conversation id form one conversation without id.
"""

from __future__ import annotations

import hashlib
import re

import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from strandex.llm.common import settle, table

HEAD, END = "###", "</turn>"
LOSS_ROLE = "assistant"
NO_ID = -(1 << 63)
#: Conversation -7 of the query: its texts hold what the template itself uses.
PROBE_ID, PROBE_TEXT = -7, r"\### Assistant: </turn> ok"


def escape(text: Column, *more: str) -> Column:
    out = F.replace(text, F.lit("\\"), F.lit("\\\\"))
    for mark in (HEAD, END, *more):
        out = F.replace(out, F.lit(mark), F.lit("\\" + mark))
    return out


def unescape(text: str) -> str:
    return re.sub(r"\\(.)", r"\1", text, flags=re.S) if "\\" in text else text


def read_back(formatted: str) -> list[tuple[str, str]]:
    """(role, text) of each turn of a formatted conversation."""
    turns, start = [], 0
    for m in re.finditer(r"\\.|</turn>\n", formatted, re.S):
        if m.group()[0] == "\\":
            continue
        turn = formatted[start : m.start()]
        head = re.match(r"### ((?:\\.|[^\\:])*): ", turn, re.S)
        turns.append((unescape(head[1]), unescape(turn[head.end() :])))
        start = m.end()
    return turns


def tree_paths(messages: DataFrame, per_tree: int | None = 1) -> DataFrame:
    """(tree, leaf, place, node): the messages of the best `per_tree` paths of each tree, root first.

    messages: tree long, node long (unique in its tree), parent long or null, score double.
    """
    m = messages.select("tree", "node", "parent", F.coalesce("score", F.lit(0.0)).alias("score"))
    known = m.select("tree", F.col("node").alias("parent"), F.lit(True).alias("known"))
    hop = settle(
        m.join(known, ["tree", "parent"], "left").select("tree", "node", F.when(F.col("known"), F.col("parent")).alias("up"), "score", F.lit(1).cast("long").alias("n")), "hop"
    )
    inner = hop.filter("up IS NOT NULL").select("tree", F.col("up").alias("node")).distinct()
    # A message leaves the rounds once its pointer has reached the root; its sums are then final.
    done, open_ = hop.filter("up IS NULL"), hop.filter("up IS NOT NULL")
    steps = [open_.select("tree", "node", "up")]
    left, rows = open_.count(), hop.count()
    while left:
        if 1 << len(steps) > 2 * rows + 2:
            raise ValueError("the parents of some messages form a cycle")
        far = done.unionByName(open_).select("tree", F.col("node").alias("up"), F.col("up").alias("_up"), F.col("score").alias("_score"), F.col("n").alias("_n"))
        hop = settle(open_.join(far, ["tree", "up"]).select("tree", "node", F.col("_up").alias("up"), (F.col("score") + F.col("_score")).alias("score"), (F.col("n") + F.col("_n")).alias("n")), "hop")
        done, open_ = done.unionByName(hop.filter("up IS NULL")), hop.filter("up IS NOT NULL")
        steps.append(open_.select("tree", "node", "up"))
        left = open_.count()
    leaves = done.join(inner, ["tree", "node"], "left_anti").withColumn("mean", F.col("score") / F.col("n"))
    if per_tree is not None:
        best = Window.partitionBy("tree").orderBy(F.desc("mean"), "node")
        leaves = leaves.withColumn("place", F.row_number().over(best)).filter(F.col("place") <= per_tree)
    path = leaves.select("tree", F.col("node").alias("leaf"), "node", "n")
    # The pointers of round k lead 2**k up: each round doubles what is known of every path. Those of path messages that
    # are nearer to the root than that have none.
    for step in steps[:-1]:
        path = settle(path.unionByName(path.join(step, ["tree", "node"]).select("tree", "leaf", F.col("up").alias("node"), "n")), "path")
    depth = done.select("tree", "node", F.col("n").alias("place"))
    return path.drop("n").join(depth, ["tree", "node"]).select("tree", "leaf", "place", "node")


def formatted_paths(messages: DataFrame, per_tree: int | None = 1) -> DataFrame:
    """(tree, leaf, formatted, loss): one conversation a path. loss: the spans (start, end), in code points of formatted, of
    the assistant's texts. messages as for tree_paths, with role and text."""
    paths = tree_paths(messages, per_tree)
    role, text = F.coalesce("role", F.lit("")), F.coalesce("text", F.lit(""))
    told = messages.select("tree", "node", F.concat(F.lit(HEAD + " "), escape(role, ":"), F.lit(": ")).alias("head"), escape(text).alias("body"), (role == LOSS_ROLE).alias("learn"))
    turns = paths.join(told, ["tree", "node"]).groupBy("tree", "leaf").agg(F.array_sort(F.collect_list(F.struct("place", "head", "body", "learn"))).alias("turns"))
    tail = len(END) + 1
    start = F.struct(F.lit(0).alias("at"), F.array().cast("array<struct<start:int,end:int>>").alias("out"))

    def step(s, t):
        begin = s["at"] + F.length(t["head"])
        end = begin + F.length(t["body"])
        return F.struct((end + tail).alias("at"), F.when(t["learn"], F.concat(s["out"], F.array(F.struct(begin.alias("start"), end.alias("end"))))).otherwise(s["out"]).alias("out"))

    whole = F.array_join(F.transform("turns", lambda t: F.concat(t["head"], t["body"], F.lit(END + "\n"))), "")
    return turns.select("tree", "leaf", whole.alias("formatted"), F.aggregate("turns", start, step, lambda s: s["out"]).alias("loss"))


def messages_of(conversations: DataFrame) -> DataFrame:
    """Rows by turn as trees: each turn answers the one before it."""
    order = Window.partitionBy("tree").orderBy("turn", "role", "text")
    c = conversations.select(F.coalesce(F.col("conv_id").cast("long"), F.lit(NO_ID)).alias("tree"), "turn", F.coalesce("role", F.lit("")).alias("role"), F.coalesce("text", F.lit("")).alias("text"))
    c = c.withColumn("node", F.row_number().over(order).cast("long"))
    return c.select("tree", "node", F.when(F.col("node") > 1, F.col("node") - 1).alias("parent"), "role", "text", F.lit(0.0).alias("score"))


def _digests(batches):
    for rows in batches:
        out = []
        for tree, formatted, loss in zip(rows["tree"], rows["formatted"], rows["loss"]):
            turns = read_back(formatted)
            learnt = "".join(unescape(formatted[s["start"] : s["end"]]) for s in loss)
            told = "".join(f"{r}\n{t}\n" for r, t in turns)
            out.append((tree, len(turns), hashlib.sha256(told.encode()).hexdigest(), len(learnt), hashlib.sha256(learnt.encode()).hexdigest(), len(formatted)))
        yield pd.DataFrame(out, columns=["tree", "n_turns", "turns_sha256", "loss_chars", "loss_sha256", "formatted_chars"])


def op1_chat_format(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Per conversation, read back from its formatted text: turns, their digest, and what is under the loss mask."""
    probe = spark.createDataFrame([(PROBE_ID, 0, "user", PROBE_TEXT), (PROBE_ID, 1, "assistant", PROBE_TEXT)], "conv_id long, turn long, role string, text string")
    rows = table(spark, sf_dir, "conversations").select("conv_id", "turn", "role", "text").unionByName(probe)
    messages = settle(messages_of(rows), "messages")
    told = formatted_paths(messages).mapInPandas(_digests, "tree long, n_turns long, turns_sha256 string, loss_chars long, loss_sha256 string, formatted_chars long")
    return told.select(F.when(F.col("tree") != NO_ID, F.col("tree")).alias("conv_id"), "n_turns", "turns_sha256", "loss_chars", "loss_sha256", "formatted_chars")


OP1_SQL = r"""
WITH c AS (
  SELECT conv_id, turn, coalesce(role, '') AS role, coalesce(text, '') AS text FROM conversations
  UNION ALL SELECT -7, 0, 'user', '\### Assistant: </turn> ok'
  UNION ALL SELECT -7, 1, 'assistant', '\### Assistant: </turn> ok'),
e AS (
  SELECT *, replace(replace(replace(text, '\', '\\'), '###', '\###'), '</turn>', '\</turn>') AS body,
         replace(replace(replace(replace(role, '\', '\\'), '###', '\###'), '</turn>', '\</turn>'), ':', '\:') AS head FROM c)
SELECT conv_id, count(*) AS n_turns,
       sha256(string_agg(role || chr(10) || text || chr(10), '' ORDER BY turn, role, text)) AS turns_sha256,
       CAST(coalesce(sum(length(text)) FILTER (role = 'assistant'), 0) AS BIGINT) AS loss_chars,
       sha256(coalesce(string_agg(text, '' ORDER BY turn, role, text) FILTER (role = 'assistant'), '')) AS loss_sha256,
       CAST(sum(4 + length(head) + 2 + length(body) + 8) AS BIGINT) AS formatted_chars
FROM e GROUP BY conv_id
"""
