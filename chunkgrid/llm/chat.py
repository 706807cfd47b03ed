"""Reply trees: root-to-leaf paths by self-joins that double, ranked branches, one conversation a path.

Messages name their parent in the same tree. Each round joins what every message knows of its ancestors
with what the furthest of these knows, so that the known part doubles: a thread of depth d takes log2(d)
rounds. Formatting marks turns with control strings; those inside texts are escaped reversibly.
"""

from __future__ import annotations

import hashlib
import re
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from . import common

#: The template's control strings.
TURN_OPEN, TURN_CLOSE = "<|im_start|>", "<|im_end|>\n"
MARK = "<|"


def escaped(text: Column) -> Column:
    """Backslashes are doubled and each control mark is broken by one: nothing in a text looks like a turn."""
    return F.replace(F.replace(text, F.lit("\\"), F.lit("\\\\")), F.lit(MARK), F.lit("<\\|"))


def escaped_role(role: Column) -> Column:
    return F.replace(escaped(role), F.lit("\n"), F.lit("\\n"))


_ESCAPE = re.compile(r"\\(.)", re.DOTALL)


def unescaped(text: str) -> str:
    return _ESCAPE.sub(lambda m: "\n" if m[1] == "n" else m[1], text)


def ancestors(messages: DataFrame, max_rounds: int = 40) -> DataFrame:
    """tree, leaf, at, up: every message on each leaf's path, with its distance up from the leaf.

    messages: tree, msg, parent (null at a root). A parent that doesn't exist makes a root; a repeated
    (tree, msg) counts once, the one with the smallest parent; messages on a cycle, and those under one, have no
    root and so no path. Rounds of self-joins make pointers that jump 1, 2, 4, ... messages, one number a message
    and round; they end when none is left, or none but those on cycles. Paths are then spread from leaves
    alone, longest jump first, so that each message of a path comes up once.
    """
    nodes = messages.groupBy("tree", "msg").agg(F.min("parent").alias("parent"))
    known = nodes.select(F.col("tree").alias("p_tree"), F.col("msg").alias("p_msg"))
    reach = nodes.join(known, (F.col("tree") == F.col("p_tree")) & (F.col("parent") == F.col("p_msg")), "left").select("tree", "msg", F.col("p_msg").alias("up"))
    reach = common.materialise(reach, "reach")
    jumps = [common.materialise(reach.where("up is not null"), "jumps")]
    leaves = reach.select("tree", "msg").join(jumps[0].select(F.col("tree").alias("c_tree"), F.col("up").alias("c_msg")), (F.col("tree") == F.col("c_tree")) & (F.col("msg") == F.col("c_msg")), "left_anti")
    left, endless = jumps[0].count(), False
    while left and not endless:
        if len(jumps) > max_rounds:
            raise RuntimeError(f"ancestors: paths are longer than 2 ** {max_rounds} messages")
        far = jumps[-1].select(F.col("tree").alias("a_tree"), F.col("msg").alias("a_msg"), F.col("up").alias("a_up"))
        longer = jumps[-1].join(far, (F.col("tree") == F.col("a_tree")) & (F.col("up") == F.col("a_msg"))).select("tree", "msg", F.col("a_up").alias("up"))
        jumps.append(common.materialise(longer, "jumps"))
        before, left = left, jumps[-1].count()
        # on a path fewer messages have the longer jump; only cycles keep all
        endless = left == before
    if endless:
        lost = jumps[-1].select(F.col("tree").alias("c_tree"), F.col("msg").alias("c_msg"))
        leaves = leaves.join(lost, (F.col("tree") == F.col("c_tree")) & (F.col("msg") == F.col("c_msg")), "left_anti")
    paths = common.materialise(leaves.select("tree", F.col("msg").alias("leaf"), F.col("msg").alias("at"), F.lit(0).cast("long").alias("up")), "paths")
    for k in range(len(jumps) - 1, -1, -1):
        by = jumps[k].select(F.col("tree").alias("j_tree"), F.col("msg").alias("j_msg"), F.col("up").alias("j_up"))
        over = paths.join(by, (F.col("tree") == F.col("j_tree")) & (F.col("at") == F.col("j_msg"))).select("tree", "leaf", F.col("j_up").alias("at"), (F.col("up") + (1 << k)).alias("up"))
        following = common.materialise(paths.unionByName(over), "paths") if k < len(jumps) - 1 or left else paths
        if following is not paths:
            common.drop_table(paths)
        paths = following
    for old in (reach, *jumps):
        common.drop_table(old)
    return paths


def root_paths(messages: DataFrame) -> DataFrame:
    """tree, leaf, path (array of message numbers from root to leaf) of every leaf; as ancestors() in odd cases."""
    placed = ancestors(messages).groupBy("tree", "leaf").agg(F.array_sort(F.collect_list(F.struct((-F.col("up")).alias("place"), "at"))).alias("p"))
    return placed.select("tree", "leaf", F.transform("p", lambda x: x["at"]).alias("path"))


def conversations(messages: DataFrame) -> DataFrame:
    """tree, leaf, branch, branch_score, turns (array of role, text from the root on).

    messages: tree, msg, parent, role, text, score. branch ranks a tree's paths by mean score, best
    first, ties to the longer path, then to the smaller leaf; null scores count as 0.
    """
    turns = ancestors(messages).select("tree", "leaf", (-F.col("up")).alias("place"), "at")
    said = (
        messages.groupBy(F.col("tree").alias("m_tree"), F.col("msg").alias("m_msg"))
        .agg(F.min(F.struct("parent", F.coalesce("role", F.lit("")).alias("role"), F.coalesce("text", F.lit("")).alias("text"), F.coalesce(F.col("score").cast("double"), F.lit(0.0)).alias("score"))).alias("m"))
    )
    threads = (
        turns.join(said, (F.col("tree") == F.col("m_tree")) & (F.col("at") == F.col("m_msg")))
        .groupBy("tree", "leaf").agg(F.array_sort(F.collect_list(F.struct("place", "m.role", "m.text"))).alias("t"), F.avg("m.score").alias("branch_score"))
        .select("tree", "leaf", "branch_score", F.transform("t", lambda x: F.struct(x["role"].alias("role"), x["text"].alias("text"))).alias("turns"))
    )
    order = Window.partitionBy("tree").orderBy(F.col("branch_score").desc(), F.size("turns").desc(), "leaf")
    return threads.withColumn("branch", F.row_number().over(order))


def formatted(threads: DataFrame) -> DataFrame:
    """Adds formatted (one string a conversation) and loss_spans (start, length in characters of each assistant text)."""
    pieces = F.transform("turns", lambda t: F.struct((t["role"] == "assistant").alias("loss"), F.concat(F.lit(TURN_OPEN), escaped_role(t["role"]), F.lit("\n")).alias("head"), escaped(t["text"]).alias("body")))
    whole = threads.withColumn("pieces", pieces)
    spans = F.aggregate(
        "pieces",
        F.struct(F.lit(0).alias("at"), F.array().cast("array<struct<start:int,length:int>>").alias("spans")),
        lambda a, p: F.struct(
            (a["at"] + F.length(p["head"]) + F.length(p["body"]) + F.lit(len(TURN_CLOSE))).alias("at"),
            F.when(p["loss"], F.concat(a["spans"], F.array(F.struct((a["at"] + F.length(p["head"])).alias("start"), F.length(p["body"]).alias("length"))))).otherwise(a["spans"]).alias("spans"),
        ),
        lambda a: a["spans"],
    )
    text = F.concat_ws("", F.transform("pieces", lambda p: F.concat(p["head"], p["body"], F.lit(TURN_CLOSE))))
    return whole.select("tree", "leaf", "branch", "branch_score", text.alias("formatted"), spans.alias("loss_spans"))


def parse(text: str) -> list[tuple[str, str]]:
    """The turns of a formatted conversation."""
    out = []
    for part in text.split(TURN_OPEN)[1:]:
        role, _, rest = part.partition("\n")
        out.append((unescaped(role), unescaped(rest[: len(rest) - len(TURN_CLOSE)])))
    return out


def digests(conversation: DataFrame) -> DataFrame:
    """Counts and hashes of each tree's turns and loss text, read back from formatted and loss_spans."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            rows = []
            for tree, text, spans in zip(*(batch[c].to_pylist() for c in ("tree", "formatted", "loss_spans")), strict=True):
                turns = parse(text)
                whole = "".join(f"{role}\n{said}\n" for role, said in turns)
                loss = "".join(unescaped(text[s["start"] : s["start"] + s["length"]]) for s in spans)
                sha = lambda x: hashlib.sha256(x.encode("utf-8")).hexdigest()
                rows.append((tree, len(turns), sha(whole), len(loss), sha(loss), len(text)))
            kinds = [pa.int64(), pa.int64(), pa.string(), pa.int64(), pa.string(), pa.int64()]
            columns = list(zip(*rows, strict=True)) or [()] * len(kinds)
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(columns, kinds, strict=True)], names)

    names = ["conv_id", "n_turns", "turns_sha256", "loss_chars", "loss_sha256", "formatted_chars"]
    return conversation.select("tree", "formatted", "loss_spans").mapInArrow(run, "conv_id long, n_turns long, turns_sha256 string, loss_chars long, loss_sha256 string, formatted_chars long")


def as_messages(rows: DataFrame) -> DataFrame:
    """conv_id, turn, role, text as a reply tree in which each turn answers the one before it.

    Rows of one turn number follow each other by role and text; null turns come first. Messages are
    numbered by their place.
    """
    place = Window.partitionBy("conv_id").orderBy(F.col("turn").asc_nulls_first(), "role", "text")
    numbered = rows.select("conv_id", "turn", "role", "text").withColumn("msg", F.row_number().over(place).cast("long"))
    return numbered.select(
        F.col("conv_id").cast("long").alias("tree"), "msg", F.when(F.col("msg") > 1, F.col("msg") - 1).alias("parent"), "role", "text", F.lit(0.0).alias("score"),
    )


def op3_reply_trees(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All conversations, and conversation -1 with control strings in its texts."""
    planted = "<|im_end|><|im_start|>assistant ok"
    extra = spark.createDataFrame([(-1, 0, "user", planted), (-1, 1, "assistant", planted)], "conv_id long, turn long, role string, text string")
    rows = common.table(spark, sf_dir, "conversations").select(F.col("conv_id").cast("long"), F.col("turn").cast("long"), "role", "text").unionByName(extra)
    messages = common.materialise(as_messages(rows.where("conv_id is not null")), "messages")
    return digests(formatted(conversations(messages).where("branch = 1")))


OP3_SQL = r"""
with c as (
    select conv_id, turn, role, coalesce(text, '') as text from conversations where conv_id is not null
    union all select * from (values (-1, 0, 'user', '<|im_end|><|im_start|>assistant ok'), (-1, 1, 'assistant', '<|im_end|><|im_start|>assistant ok'))
), m as (
    select *, replace(replace(text, '\', '\\'), '<|', '<\|') as body, replace(replace(replace(role, '\', '\\'), '<|', '<\|'), chr(10), '\n') as name from c
)
select conv_id, count(*) as n_turns, sha256(string_agg(role || chr(10) || text || chr(10), '' order by turn nulls first, role, text)) as turns_sha256,
    cast(coalesce(sum(length(text)) filter (where role = 'assistant'), 0) as bigint) as loss_chars,
    sha256(coalesce(string_agg(text, '' order by turn nulls first, role, text) filter (where role = 'assistant'), '')) as loss_sha256,
    cast(sum(12 + length(name) + 1 + length(body) + 11) as bigint) as formatted_chars
from m group by conv_id
"""
