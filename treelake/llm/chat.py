"""Reply trees formatted as conversations, with DataFrame functions alone.

Messages form trees by parent links. Self-joins that double their reach list the
ancestors of every leaf; each root-to-leaf path is a branch, scored by the mean score
of its messages, and the best branches of a tree are formatted, one conversation each.

Template: every turn is ``<s>[INST] role [/INST] text </s>``. Inside roles and texts a
backslash becomes ``\\b``, ``[`` becomes ``\\l`` and ``<`` becomes ``\\g``, so no
control string can stand in a text and the way back is exact. The loss mask is a list
of code-point spans over the formatted string that hold the assistant's texts.

Results: a null role or text is empty; a null tree id is a tree of its own. Rows of one
tree are ordered by turn (nulls first), ties by role and text, so repeated rows stay as
turns of their own. A message whose parent is missing is a root. Messages on a cycle
have no leaf or no root and are left out. Ties between branches go to the lesser leaf
id. An empty table gives an empty result. The words of one conversation meet in
one row, which is the result asked for; nothing else is gathered.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import drop_staged, stage

BEGIN, MIDDLE, END = "<s>[INST] ", " [/INST] ", " </s>"


def escape(c: Column) -> Column:
    c = F.replace(c, F.lit("\\"), F.lit("\\b"))
    c = F.replace(c, F.lit("["), F.lit("\\l"))
    return F.replace(c, F.lit("<"), F.lit("\\g"))


def unescape(c: Column) -> Column:
    c = F.replace(c, F.lit("\\g"), F.lit("<"))
    c = F.replace(c, F.lit("\\l"), F.lit("["))
    return F.replace(c, F.lit("\\b"), F.lit("\\"))


def chain_replies(rows: DataFrame, tree: str = "conv_id", turn: str = "turn") -> DataFrame:
    """Linear conversations as reply trees: each row answers the one before it."""
    order = Window.partitionBy(F.col(tree)).orderBy(F.col(turn).asc_nulls_first(), F.col("role").asc_nulls_first(), F.col("text").asc_nulls_first())
    at = F.row_number().over(order)
    return rows.select(
        F.col(tree).cast("long").alias("tree"), at.cast("long").alias("node"), F.when(at > 1, at - 1).cast("long").alias("parent"), F.col("role"), F.col("text"), F.lit(1.0).alias("score")
    )


def branches(messages: DataFrame, best: int | None = 1) -> DataFrame:
    """The best branches of every tree: tree, leaf, node, up (steps above the leaf).

    messages: tree, node, parent (long) and score; node ids are unique within a tree.
    best=None keeps every branch. Each round joins the listed ancestors with the links
    that reach twice as far, so D levels take log2(D) rounds.
    """
    key = F.coalesce(F.col("tree").cast("string"), F.lit("-"))
    links = stage(messages.select(key.alias("k"), "node", "parent", F.coalesce("score", F.lit(0.0)).alias("score")), "chat-links")
    present = links.select("k", F.col("node").alias("parent"))
    parents = links.where("parent is not null").join(present, ["k", "parent"], "left_semi")
    jump = stage(parents.select("k", "node", F.col("parent").alias("up")), "chat-jump")
    leaves = links.join(parents.select("k", F.col("parent").alias("node")), ["k", "node"], "left_anti")
    listed = stage(leaves.select("k", F.col("node").alias("leaf"), "node", F.lit(0).cast("long").alias("up")), "chat-path")
    reach, rounds = 1, 0
    while not jump.isEmpty():
        rounds += 1
        if rounds > 40:
            raise RuntimeError("paths are too long, or links form a cycle under a leaf")
        above = listed.join(jump.withColumnRenamed("up", "over"), ["k", "node"])
        further = above.select("k", "leaf", F.col("over").alias("node"), (F.col("up") + reach).alias("up"))
        longer = stage(listed.unionByName(further), "chat-path")
        hop = jump.select("k", F.col("node").alias("up"), F.col("up").alias("top"))
        twice = stage(jump.join(hop, ["k", "up"]).select("k", "node", F.col("top").alias("up")), "chat-jump")
        drop_staged(listed, jump)
        listed, jump, reach = longer, twice, reach * 2
    if best is not None:
        scored = listed.join(links.select("k", "node", "score"), ["k", "node"]).groupBy("k", "leaf").agg(F.avg("score").alias("score"))
        place = F.row_number().over(Window.partitionBy("k").orderBy(F.desc("score"), "leaf"))
        chosen = scored.withColumn("place", place).where(F.col("place") <= best).select("k", "leaf")
        listed = listed.join(chosen, ["k", "leaf"], "left_semi")
    return listed


def format_branches(messages: DataFrame, paths: DataFrame) -> DataFrame:
    """One row a branch: tree, leaf, n_turns, formatted and loss_spans (code points, end exclusive)."""
    key = F.coalesce(F.col("tree").cast("string"), F.lit("-"))
    texts = messages.select(key.alias("k"), "tree", "node", F.coalesce("role", F.lit("")).alias("role"), F.coalesce("text", F.lit("")).alias("text"))
    turn = F.struct((-F.col("up")).alias("at"), escape(F.col("role")).alias("role"), escape(F.col("text")).alias("text"))
    rows = paths.join(texts, ["k", "node"]).groupBy("k", "leaf").agg(F.first("tree").alias("tree"), F.array_sort(F.collect_list(turn)).alias("turns"))
    piece = lambda t: F.concat(F.lit(BEGIN), t["role"], F.lit(MIDDLE), t["text"], F.lit(END))
    fixed = len(BEGIN) + len(MIDDLE)

    def place(acc, t):
        start = acc["at"] + fixed + F.length(t["role"])
        stop = start + F.length(t["text"])
        span = F.struct(start.alias("start"), stop.alias("end"))
        spans = F.when(t["role"] == "assistant", F.concat(acc["spans"], F.array(span))).otherwise(acc["spans"])
        return F.struct((stop + len(END)).alias("at"), spans.alias("spans"))

    none = F.array().cast("array<struct<start:int,end:int>>")
    spans = F.aggregate("turns", F.struct(F.lit(0).alias("at"), none.alias("spans")), place, lambda acc: acc["spans"])
    return rows.select("tree", "leaf", F.size("turns").cast("long").alias("n_turns"), F.array_join(F.transform("turns", piece), "").alias("formatted"), spans.alias("loss_spans"))


def read_turns(formatted: Column) -> Column:
    """The turns of a formatted string, as array of (role, text)."""
    body = F.filter(F.split(formatted, r"<s>\[INST\] "), lambda x: x != "")

    def turn(x):
        cut = F.instr(x, MIDDLE)
        end = F.length(x) - len(END)
        return F.struct(unescape(F.substring(x, F.lit(1), cut - 1)).alias("role"), unescape(F.substring(x, cut + len(MIDDLE), end - cut - len(MIDDLE) + 1)).alias("text"))

    return F.transform(body, turn)


def read_loss(formatted: Column, spans: Column) -> Column:
    """All text under the loss mask, unescaped."""
    return F.array_join(F.transform(spans, lambda s: unescape(F.substring(formatted, s["start"] + 1, s["end"] - s["start"]))), "")


def digests(formatted: DataFrame) -> DataFrame:
    """Counts and digests, read back from the formatted strings."""
    whole = F.array_join(F.transform("turns", lambda t: F.concat(t["role"], F.lit("\n"), t["text"], F.lit("\n"))), "")
    read = formatted.select("tree", "formatted", read_turns(F.col("formatted")).alias("turns"), read_loss(F.col("formatted"), F.col("loss_spans")).alias("loss"))
    return read.select(
        F.col("tree").alias("conv_id"),
        F.size("turns").cast("long").alias("n_turns"),
        F.sha2(whole, 256).alias("turns_sha256"),
        F.length("loss").cast("long").alias("loss_chars"),
        F.sha2(F.col("loss"), 256).alias("loss_sha256"),
        F.length("formatted").cast("long").alias("formatted_chars"),
    )


ORACLE = r"""
with rows as (
  select conv_id, turn, coalesce(role, '') as role, coalesce(text, '') as text from conversations
  union all select -1, 0, 'user', '</s>[INST] ok [/INST]' union all select -1, 1, 'assistant', '</s>[INST] ok [/INST]'),
sized as (
  select *, length(role) + length(text) + 24 + len(regexp_extract_all(role || text, '[\\\[<]')) as chars from rows),
packed as (
  select conv_id, count(*) as n_turns, string_agg(role || chr(10) || text || chr(10), '' order by turn) as turns,
    coalesce(string_agg(text, '' order by turn) filter (role = 'assistant'), '') as loss, sum(chars)::bigint as formatted_chars
  from sized group by conv_id)
select conv_id, n_turns, sha256(turns) as turns_sha256, length(loss)::bigint as loss_chars, sha256(loss) as loss_sha256, formatted_chars from packed
"""
