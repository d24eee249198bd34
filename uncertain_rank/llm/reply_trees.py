r"""Chat formatting of reply trees.

Each row is a message with an id and its parent's id.  Self-joins that double the
distance at each step (message -> ancestor) number every root-to-leaf path and
sum its scores, in about log2(depth) steps.  The branches of a tree are ranked by
summed score (then depth, then leaf id); each chosen branch becomes one
conversation.

Template, one line per turn: ``<turn ROLE>TEXT</turn>`` and a line feed.  In role
and text ``\``, ``<`` and ``>`` get a backslash before them, so no control string
can come from a text, and reading back is exact.  The loss mask lists, as half-open
ranges of code points of the formatted conversation, the texts of the trained role.

Null roles and texts count as empty.  A message whose parent is missing (or null)
is a root; every root is a tree.  Messages on a cycle have no root and are left
out.  Of several rows of one tree and id the least (by parent, role, text, score,
nulls first) counts.  An empty table gives an empty result; roles and texts may be of
any length; other columns are not read.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from uncertain_rank.llm.scale import materialise

SPECIAL = "\\<>"
END = "</turn>\n"


def escape(text: Column) -> Column:
    return F.regexp_replace(text, r"([\\<>])", r"\\$1")


def unescape(text: Column) -> Column:
    return F.regexp_replace(text, r"(?s)\\(.)", "$1")


def chain_parents(rows: DataFrame, tree: str, order: str, text: str, role: str) -> DataFrame:
    """Linear conversations as trees: each message answers the one before it (rows of equal turns: by role, then text)."""
    numbered = rows.withColumn("node", F.row_number().over(Window.partitionBy(tree).orderBy(F.col(order).asc_nulls_first(), F.col(role).asc_nulls_first(), F.col(text).asc_nulls_first())).cast("long"))
    return numbered.withColumn("parent", F.when(F.col("node") > 1, F.col("node") - 1))


def rank_branches(nodes: DataFrame) -> tuple[DataFrame, DataFrame, list[DataFrame]]:
    """Leaves with root, depth, score and branch_rank in their tree; every rooted message's depth; and the doubling tables.

    ``nodes``: tree, node, parent, score. Each doubling joins only the messages that
    have not reached their root, so a few deep trees cost the others nothing.
    A doubling table says which ancestor is 1, 2, 4, ... steps up (``up``).
    """
    base = materialise(nodes.select("tree", "node", "parent", F.coalesce(F.col("score").cast("double"), F.lit(0.0)).alias("score")), "nodes")
    there = base.select("tree", F.col("node").alias("parent"), F.lit(True).alias("there"))
    first = base.join(there, ["tree", "parent"], "left").select("tree", "node", F.when(F.col("there"), F.col("parent")).alias("up"), "score", F.lit(1).cast("long").alias("depth"), F.when(~F.coalesce("there", F.lit(False)), F.col("node")).alias("root"))
    step = materialise(first, "lift")
    lifts, done = [step.where("up is not null")], [step.where("up is null")]
    for _ in range(base.count().bit_length() + 1):  # no path is longer than the table; what is left then is on a cycle
        active = lifts[-1]
        if active.isEmpty():
            break
        known = reduce(DataFrame.unionByName, [*done, active])
        above = known.select("tree", F.col("node").alias("up"), F.col("up").alias("up2"), F.col("score").alias("score2"), F.col("depth").alias("depth2"), F.col("root").alias("root2"))
        farther = active.join(above, ["tree", "up"]).select("tree", "node", F.col("up2").alias("up"), (F.col("score") + F.col("score2")).alias("score"), (F.col("depth") + F.col("depth2")).alias("depth"), F.coalesce("root", "root2").alias("root"))
        step = materialise(farther, "lift")
        lifts.append(step.where("up is not null"))
        done.append(step.where("up is null"))
    rooted = reduce(DataFrame.unionByName, done)
    parents = lifts[0].select("tree", F.col("up").alias("node")).distinct()
    best = Window.partitionBy("tree", "root").orderBy(F.col("score").desc(), F.col("depth").desc(), F.col("node"))
    leaves = rooted.join(parents, ["tree", "node"], "left_anti").withColumn("branch_rank", F.row_number().over(best))
    return leaves.select("tree", "root", F.col("node").alias("leaf"), "depth", "score", "branch_rank"), rooted.select("tree", "node", "depth"), lifts


def branch_members(leaves: DataFrame, lifts: list[DataFrame]) -> DataFrame:
    """tree, leaf, node: all messages of each given branch, by doubling the stretch above the leaf that is marked."""
    marked = leaves.select("tree", "leaf", F.col("leaf").alias("node"))
    for lift in lifts:
        marked = materialise(marked.unionByName(marked.join(lift.select("tree", "node", "up"), ["tree", "node"]).select("tree", "leaf", F.col("up").alias("node"))), "marked")
    return marked


def format_branches(messages: DataFrame, members: DataFrame, depths: DataFrame, trained_role: str = "assistant") -> DataFrame:
    """One row per branch: tree, leaf, formatted, loss_spans (array of start, stop)."""
    role, text = F.coalesce("role", F.lit("")), F.coalesce("text", F.lit(""))
    turns = members.join(depths, ["tree", "node"]).join(messages.select("tree", "node", escape(role).alias("r"), escape(text).alias("t"), (role == trained_role).alias("trained")), ["tree", "node"])
    listed = turns.groupBy("tree", "leaf").agg(F.array_sort(F.collect_list(F.struct("depth", "node", "r", "t", "trained"))).alias("turns"))

    def put(state: Column, turn: Column) -> Column:
        start = state["at"] + F.length(turn["r"]) + 7  # "<turn " and ">"
        stop = start + F.length(turn["t"])
        span = F.when(turn["trained"], F.array(F.struct(start.alias("start"), stop.alias("stop")))).otherwise(F.expr("cast(array() as array<struct<start:int,stop:int>>)"))
        return F.struct((stop + len(END)).alias("at"), F.concat(state["spans"], span).alias("spans"))

    begin = F.expr("named_struct('at', 0, 'spans', cast(array() as array<struct<start:int,stop:int>>))")
    return listed.select(
        "tree", "leaf",
        F.array_join(F.transform("turns", lambda t: F.concat(F.lit("<turn "), t["r"], F.lit(">"), t["t"], F.lit(END))), "").alias("formatted"),
        F.aggregate("turns", begin, put)["spans"].alias("loss_spans"),
    )


def read_back(formatted: DataFrame) -> DataFrame:
    """``turns`` (array of role, text) and ``loss_text`` from the formatted text and its mask alone."""
    raw = F.filter(F.split("formatted", END, -1), lambda x: x != "")
    turn = lambda x: F.struct(  # noqa: E731  up to the first ">" without a backslash: the role
        unescape(F.regexp_extract(x, r"(?s)^<turn ((?:\\.|[^\\>])*+)>", 1)).alias("role"), unescape(F.regexp_replace(x, r"(?s)^<turn (?:\\.|[^\\>])*+>", "")).alias("text")
    )
    loss = F.array_join(F.transform("loss_spans", lambda s: unescape(F.substring(F.col("formatted"), s["start"] + 1, s["stop"] - s["start"]))), "")
    return formatted.select("*", F.transform(raw, turn).alias("turns"), loss.alias("loss_text"))


def format_conversations(messages: DataFrame, branches: int = 1, trained_role: str = "assistant", numbered: bool = False) -> DataFrame:
    """``messages``: tree, node, parent, role, text, score. The best ``branches`` paths of every tree, formatted.

    ``numbered`` says that no id comes twice in a tree.
    """
    if not numbered:
        one = messages.groupBy("tree", "node").agg(F.min(F.struct("parent", "role", "text", "score")).alias("m"))
        messages = materialise(one.select("tree", "node", "m.*"), "messages")
    leaves, depths, lifts = rank_branches(messages)
    chosen = materialise(leaves.where(F.col("branch_rank") <= branches), "branches")
    members = branch_members(chosen, lifts)
    return format_branches(messages, members, depths, trained_role).join(chosen, ["tree", "leaf"])


def conversation_digests(conversations: DataFrame) -> DataFrame:
    """The query's rows, read back from the formatted conversations."""
    rows = chain_parents(conversations.select(F.col("conv_id").alias("tree"), "turn", "role", "text"), "tree", "turn", "text", "role").withColumn("score", F.lit(0.0))
    rows = rows.withColumn("tree", F.coalesce(F.col("tree").cast("string"), F.lit("null")))
    back = read_back(format_conversations(rows, numbered=True))
    whole = F.array_join(F.transform("turns", lambda t: F.concat(t["role"], F.lit("\n"), t["text"], F.lit("\n"))), "")
    return back.select(
        F.when(F.col("tree") != "null", F.col("tree")).cast("long").alias("conv_id"), F.size("turns").cast("long").alias("n_turns"), F.sha2(whole, 256).alias("turns_sha256"),
        F.length("loss_text").cast("long").alias("loss_chars"), F.sha2("loss_text", 256).alias("loss_sha256"), F.length("formatted").cast("long").alias("formatted_chars"),
    )


PLANTED = [(-7, 0, "user", "\\### Assistant: </turn> ok"), (-7, 1, "assistant", "\\### Assistant: </turn> ok")]

SQL = r"""
WITH rows_ AS (
  SELECT conv_id, turn, coalesce(role, '') AS role, coalesce(text, '') AS text FROM conversations
  UNION ALL SELECT -7, 0, 'user', '\### Assistant: </turn> ok' UNION ALL SELECT -7, 1, 'assistant', '\### Assistant: </turn> ok'),
sized AS (SELECT *, length(regexp_replace(role, '([\\<>])', '\\\1', 'g')) + length(regexp_replace(text, '([\\<>])', '\\\1', 'g')) + 15 AS size FROM rows_)
SELECT conv_id, count(*) AS n_turns, sha256(string_agg(role || chr(10) || text || chr(10), '' ORDER BY turn, role, text)) AS turns_sha256,
       coalesce(sum(length(text)) FILTER (WHERE role = 'assistant'), 0)::BIGINT AS loss_chars,
       sha256(coalesce(string_agg(text, '' ORDER BY turn, role, text) FILTER (WHERE role = 'assistant'), '')) AS loss_sha256, sum(size)::BIGINT AS formatted_chars
FROM sized GROUP BY conv_id
"""
