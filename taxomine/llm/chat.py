"""Chat formatting from reply trees.

Messages (tree_id, msg_id, parent_id, role, text, score) form trees. Iterated self-joins double the length
of ancestor pointers, so a path of n messages takes log2(n) joins. Leaves are ranked by the summed
score of their branch, and the messages of each chosen branch become one conversation string.

Edge cases: null text and null role are empty; a null score is 0; a null tree_id is one tree, and tree_id has any type;
a parent that does not exist makes its child a root; of rows with one (tree_id, msg_id) that with the highest score, then
the lowest parent, role and text (nulls last) stays (``linear_messages`` numbers rows itself, so repeated turns stay separate turns,
ordered by turn, role and text, nulls first); a null msg_id is a message without answers; a message whose
ancestors form a cycle belongs to no root-to-leaf path; branches with equal score and depth rank by their leaf's msg_id; a very long
text is one turn like others; an empty table gives an empty result. Extra columns are ignored.
"""

from __future__ import annotations

import hashlib
import re
from collections.abc import Iterator
from functools import reduce

import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql.types import StructType

from taxomine.session import cut

# Fixed values of the template: turn marks, and the strings of other templates that are escaped as well.
OPEN, CLOSE, ESC = "<|turn|>", "<|end|>", "␛"
CONTROL = re.compile(r"<\||<s>|</s>|\[INST\]|\[/INST\]|<<SYS>>|<</SYS>>")
LOSS_ROLE = "assistant"


def escape(text: str) -> str:
    """Break every control string after its first character; reversible."""
    return CONTROL.sub(lambda m: m[0][0] + ESC + m[0][1:], text.replace(ESC, ESC + ESC))


def unescape(text: str) -> str:
    return re.sub(f"{ESC}({ESC}?)", r"\1", text)


def format_turns(turns: list[tuple[str, str]]) -> tuple[str, list[int]]:
    """The conversation as one string, and its loss mask as flat [start, end, ...] code point spans."""
    parts, spans, at = [], [], 0
    for role, text in turns:
        head, body = f"{OPEN}{len(escape(role))}:{escape(role)}\n", escape(text)
        if role == LOSS_ROLE:
            spans += [at + len(head), at + len(head) + len(body)]
        parts += [head, body, CLOSE, "\n"]
        at += len(head) + len(body) + len(CLOSE) + 1
    return "".join(parts), spans


def parse_turns(formatted: str) -> list[tuple[str, str]]:
    """The inverse of format_turns. Marks cannot occur inside escaped texts."""
    turns = []
    for block in formatted.split(CLOSE + "\n")[:-1]:
        size, _, rest = block.removeprefix(OPEN).partition(":")
        turns.append((unescape(rest[: int(size)]), unescape(rest[int(size) + 1 :])))
    return turns


def linear_messages(conversations: DataFrame) -> DataFrame:
    """Conversation rows as reply trees: each turn answers the one before it."""
    order = Window.partitionBy("conv_id").orderBy(*[F.col(c).asc_nulls_first() for c in ("turn", "role", "text")])
    return conversations.select(
        F.col("conv_id").alias("tree_id"), (n := F.row_number().over(order)).cast("long").alias("msg_id"),
        F.when(n > 1, n - 1).cast("long").alias("parent_id"), "role", "text", F.lit(0.0).alias("score"))


def single_messages(messages: DataFrame) -> DataFrame:
    """One row of each (tree_id, msg_id); see the module's docstring."""
    order = [F.coalesce("score", F.lit(0.0)).desc(), *[F.col(c).asc_nulls_last() for c in ("parent_id", "role", "text")]]
    place = F.row_number().over(Window.partitionBy("tree_id", "msg_id").orderBy(*order))
    rows = messages.select("tree_id", "msg_id", "parent_id", "role", "text", "score")
    return rows.withColumn("place", place).where("place = 1").drop("place")


def best_branches(messages: DataFrame, top: int = 1, numbered: bool = False) -> tuple[DataFrame, DataFrame]:
    """(paths, messages): the ``top`` branches of each tree, and the messages table they refer to.

    paths has tree, branch (1 is best), leaf, msg_id, back (0 at the leaf). Rank: summed score, then
    depth, then lower leaf id. numbered: (tree_id, msg_id) is known to be unique, so no row is looked at twice.
    """
    messages = messages if numbered else single_messages(messages)
    key = F.coalesce(F.concat(F.lit("k"), F.col("tree_id").cast("string")), F.lit("null"))
    msgs = cut(messages.select(key.alias("tree"), "tree_id", "msg_id", "parent_id", "role", "text", F.coalesce("score", F.lit(0.0)).alias("score")), "chat-messages")
    links = msgs.select("tree", "msg_id", "parent_id", "score")
    known = links.select("tree", F.col("msg_id").alias("parent_id"), F.lit(True).alias("_is"))
    state = links.join(known, ["tree", "parent_id"], "left").select(
        "tree", "msg_id", F.when(F.col("_is"), F.col("parent_id")).alias("up"), F.lit(1).cast("long").alias("depth"), "score")
    state = cut(state, "chat-links")
    parents = state.where("up is not null").select("tree", F.col("up").alias("msg_id")).distinct()
    jumps, finished = [], [state.where("up is null")]
    largest = state.groupBy("tree").count().agg(F.max("count")).first()[0] or 0
    going = state.where("up is not null")
    while going.limit(1).count() and len(jumps) <= int(largest).bit_length():
        jumps.append(going.select("tree", "msg_id", "up"))
        # Only messages whose pointer has not reached the root are joined again.
        known = reduce(DataFrame.unionByName, finished, going)
        a, b = going.alias("a"), known.alias("b")
        joined = a.join(b, (F.col("a.tree") == F.col("b.tree")) & (F.col("a.up") == F.col("b.msg_id")))
        moved = cut(joined.select(
            "a.tree", "a.msg_id", "b.up", (F.col("a.depth") + F.col("b.depth")).alias("depth"),
            (F.col("a.score") + F.col("b.score")).alias("score")), "chat-jump")
        finished.append(moved.where("up is null"))
        going = moved.where("up is not null")
    state = reduce(DataFrame.unionByName, finished)
    leaves = state.join(parents, ["tree", "msg_id"], "left_anti")
    rank = F.row_number().over(Window.partitionBy("tree").orderBy(F.col("score").desc(), F.col("depth").desc(), "msg_id"))
    paths = leaves.withColumn("branch", rank).where(F.col("branch") <= top)
    paths = paths.select("tree", "branch", F.col("msg_id").alias("leaf"), "msg_id", F.lit(0).cast("long").alias("back"))
    for k, jump in enumerate(jumps):
        step = paths.join(jump, ["tree", "msg_id"]).select("tree", "branch", "leaf", F.col("up").alias("msg_id"), (F.col("back") + (1 << k)).alias("back"))
        paths = cut(paths.unionByName(step), "chat-paths")  # each step reads paths twice, so its plan would double
    return paths, msgs


CONVERSATION = "branch int, formatted string, loss_spans array<int>, n_turns bigint"


def _formatted(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        rows = {"tree_id": batch["tree_id"], "branch": batch["branch"], "formatted": [], "loss_spans": [], "n_turns": []}
        for turns in batch["turns"]:
            pairs = [(t["role"].as_py() or "", t["text"].as_py() or "") for t in turns]
            text, spans = format_turns(pairs)
            rows["formatted"].append(text)
            rows["loss_spans"].append(spans)
            rows["n_turns"].append(len(pairs))
        yield pa.RecordBatch.from_arrays(
            [rows["tree_id"], rows["branch"], pa.array(rows["formatted"], pa.string()), pa.array(rows["loss_spans"], pa.list_(pa.int32())), pa.array(rows["n_turns"], pa.int64())],
            names=list(rows))


def format_trees(messages: DataFrame, top: int = 1, numbered: bool = False) -> DataFrame:
    """tree_id, branch, formatted, loss_spans, n_turns: the best branches of every tree, formatted. numbered: see best_branches."""
    paths, msgs = best_branches(messages, top, numbered)
    full = paths.join(msgs, ["tree", "msg_id"])
    if not numbered:  # a tree has one message at most without msg_id, a root and a leaf
        full = full.unionByName(paths.where("msg_id is null").join(msgs.where("msg_id is null").drop("msg_id"), "tree"))
    grouped = full.groupBy("tree", "branch").agg(
        F.first("tree_id").alias("tree_id"), F.sort_array(F.collect_list(F.struct((-F.col("back")).alias("at"), "role", "text"))).alias("turns"))
    grouped = grouped.select("tree_id", "branch", "turns")
    return grouped.mapInArrow(_formatted, StructType([grouped.schema["tree_id"], *StructType.fromDDL(CONVERSATION).fields]))


DIGEST = "n_turns bigint, turns_sha256 string, loss_chars bigint, loss_sha256 string, formatted_chars bigint"


def _digested(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        out = {"n_turns": [], "turns_sha256": [], "loss_chars": [], "loss_sha256": [], "formatted_chars": []}
        for text, spans in zip(batch["formatted"].to_pylist(), batch["loss_spans"].to_pylist(), strict=True):
            turns = parse_turns(text)
            loss = "".join(unescape(text[a:b]) for a, b in zip(spans[::2], spans[1::2], strict=True))
            out["n_turns"].append(len(turns))
            out["turns_sha256"].append(hashlib.sha256("".join(f"{r}\n{t}\n" for r, t in turns).encode()).hexdigest())
            out["loss_chars"].append(len(loss))
            out["loss_sha256"].append(hashlib.sha256(loss.encode()).hexdigest())
            out["formatted_chars"].append(len(text))
        yield pa.RecordBatch.from_arrays([batch["conv_id"], *map(pa.array, out.values())] if batch.num_rows else [batch["conv_id"], *[pa.array([], t) for t in (pa.int64(), pa.string(), pa.int64(), pa.string(), pa.int64())]], names=["conv_id", *out])


def digest(formatted: DataFrame) -> DataFrame:
    """What is read back from formatted strings and their loss spans."""
    rows = formatted.select(F.col("tree_id").alias("conv_id"), "formatted", "loss_spans")
    return rows.mapInArrow(_digested, StructType([rows.schema["conv_id"], *StructType.fromDDL(DIGEST).fields]))
