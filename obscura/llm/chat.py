"""Chat formatting of reply trees, with DataFrame functions only.

A reply tree has a row for each message. Root-to-leaf paths are enumerated by
self-joins that double their reach each time: jump table k leads from a message to
its 2**k-th ancestor, so a tree of depth d takes log2(d) joins and the rows that
result are the messages of the paths asked for. Branches are ranked by the mean
score of their messages; each chosen path is formatted as one conversation.

The template puts ``<|turn|>``, the role and a line feed before each text and
``<|end|>`` behind it. In roles and texts every backslash is doubled and a backslash
is put behind the first character of every control string, so that no control
string is left in them; a line feed in a role becomes ``\\n``. Undoing this gives
back every text.

Defined results: a null text or role is empty; rows that share a turn are ordered
by role and text; a null conversation id is a conversation of its own; a message
whose parent is missing is a root; messages on a cycle have no root and are in no
path; ties between branches go to the least leaf; an empty table gives no row.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from obscura.llm.common import settle

#: Control strings of this and of common templates, which texts must not smuggle in. Fixed values.
TURN, END = "<|turn|>", "<|end|>"
_OPENERS = r"<(?=\||/?s>|</?SYS>>)|\[(?=/?INST\])"
_ESCAPED = r"(<|\[)\\(?=\||/?s>|</?SYS>>|/?INST\])"


def escape(text: Column) -> Column:
    return F.regexp_replace(F.replace(text, F.lit("\\"), F.lit("\\\\")), f"({_OPENERS})", r"$1\\")


def unescape(text: Column) -> Column:
    return F.replace(F.regexp_replace(text, _ESCAPED, "$1"), F.lit("\\\\"), F.lit("\\"))


def linear(turns: DataFrame) -> DataFrame:
    """Conversations without branches as reply trees: each turn answers the one before."""
    order = Window.partitionBy("conv_id").orderBy("turn", F.coalesce("role", F.lit("")), F.coalesce("text", F.lit("")))
    placed = turns.select("conv_id", F.row_number().over(order).cast("bigint").alias("node"), "role", "text")
    return placed.select("conv_id", "node", F.when(F.col("node") > 1, F.col("node") - 1).alias("parent"), "role", "text", F.lit(0.0).alias("score"))


def jumps(nodes: DataFrame) -> list[DataFrame]:
    """Jump tables: the k-th has (tree, node, above) for each message with a 2**k-th ancestor."""
    largest = nodes.groupBy("tree").count().agg(F.max("count")).first()[0] or 1
    known = nodes.select("tree", F.col("node").alias("above"))
    step = settle(nodes.where("parent is not null").select("tree", "node", F.col("parent").alias("above")).join(known, ["tree", "above"]).select("tree", "node", "above"), "jump")
    tables = []
    for _ in range(int(largest).bit_length()):  # longer paths can only run in a circle
        if step.isEmpty():
            break
        tables.append(step)
        next_ = step.select("tree", F.col("node").alias("above"), F.col("above").alias("beyond"))
        step = settle(step.join(next_, ["tree", "above"]).select("tree", "node", F.col("beyond").alias("above")), "jump")
    return tables


def paths(nodes: DataFrame) -> DataFrame:
    """(tree, leaf, node, up): the messages of every root-to-leaf path, ``up`` steps above its leaf."""
    answered = nodes.select("tree", F.col("parent").alias("node")).dropna()
    found = nodes.join(answered, ["tree", "node"], "left_anti").select("tree", F.col("node").alias("leaf"), "node", F.lit(0).cast("bigint").alias("up"))
    tables = jumps(nodes)
    for k in range(len(tables) - 1, -1, -1):
        both = F.array(F.struct(F.col("node").alias("node"), F.col("up").alias("up")), F.when(F.col("above").isNotNull(), F.struct(F.col("above").alias("node"), (F.col("up") + (1 << k)).alias("up"))))
        found = found.join(tables[k], ["tree", "node"], "left").select("tree", "leaf", F.explode(F.filter(both, lambda x: x.isNotNull())).alias("x")).select("tree", "leaf", "x.node", "x.up")
    return found


def format_trees(messages: DataFrame, branches: int = 1) -> DataFrame:
    """conv_id, leaf, score, formatted and loss of the ``branches`` best paths of each tree.

    ``messages`` has conv_id, node, parent, role, text and score; ``loss`` lists the
    spans [start, stop) of assistant texts in ``formatted``, in code points.
    """
    none = F.lit(-(1 << 63)).cast("bigint")
    nodes = settle(
        messages.select(
            F.coalesce(F.col("conv_id").cast("bigint"), none).alias("tree"),
            F.col("conv_id").cast("bigint").alias("conv_id"),
            F.col("node").cast("bigint").alias("node"),
            F.col("parent").cast("bigint").alias("parent"),
            F.coalesce("role", F.lit("")).alias("role"),
            F.coalesce("text", F.lit("")).alias("text"),
            F.coalesce(F.col("score").cast("double"), F.lit(0.0)).alias("score"),
        ),
        "messages",
    )
    keys = nodes.select("tree", "node", F.col("parent").alias("p"))
    top = keys.join(nodes.select("tree", F.col("node").alias("p"), F.lit(1).alias("has")), ["tree", "p"], "left").select("tree", "node", F.col("has").isNull().alias("root"))
    placed = paths(nodes.select("tree", "node", "parent"))
    full = placed.join(nodes, ["tree", "node"]).join(top, ["tree", "node"])
    whole = Window.partitionBy("tree", "leaf")
    mean = full.withColumn("mean", F.avg("score").over(whole)).withColumn("rooted", F.max("root").over(whole)).where("rooted")
    rank = F.dense_rank().over(Window.partitionBy("tree").orderBy(F.desc("mean"), "leaf"))
    chosen = mean.withColumn("rank", rank).where(F.col("rank") <= branches)
    role = F.replace(escape(F.col("role")), F.lit("\n"), F.lit("\\n"))
    pieces = chosen.select(
        "tree", "conv_id", "leaf", "mean", "up", (F.col("role") == "assistant").alias("learn"),
        F.concat(F.lit(TURN), role, F.lit("\n")).alias("head"), escape(F.col("text")).alias("body"),
    )
    down = Window.partitionBy("tree", "leaf").orderBy(F.desc("up"))
    size = F.length("head") + F.length("body") + len(END)
    ends = F.sum(size).over(down)
    laid = pieces.withColumn("stop", ends - len(END)).withColumn("start", F.col("stop") - F.length("body"))
    turn = F.struct((-F.col("up")).alias("at"), F.concat("head", "body", F.lit(END)).alias("piece"), "learn", "start", "stop")
    grouped = laid.groupBy("tree", "leaf").agg(F.first("conv_id").alias("conv_id"), F.first("mean").alias("score"), F.sort_array(F.collect_list(turn)).alias("turns"))
    loss = F.transform(F.filter("turns", lambda t: t["learn"]), lambda t: F.struct(t["start"].alias("start"), t["stop"].alias("stop")))
    return grouped.select("conv_id", "leaf", "score", F.array_join(F.transform("turns", lambda t: t["piece"]), "").alias("formatted"), loss.alias("loss"))


def read_back(formatted: DataFrame) -> DataFrame:
    """conv_id, leaf, formatted, turns (role, text) and loss_text, from the formatted text and its mask."""
    pieces = F.slice(F.split("formatted", rf"\Q{TURN}\E"), 2, 1 << 30)

    def turn(x: Column) -> Column:
        at = F.instr(x, "\n")
        role = unescape(F.replace(F.substr(x, F.lit(1), at - 1), F.lit("\\n"), F.lit("\n")))
        return F.struct(role.alias("role"), unescape(F.substr(x, at + 1, F.length(x) - at - len(END))).alias("text"))

    spans = F.transform("loss", lambda s: unescape(F.substr(F.col("formatted"), (s["start"] + 1).cast("int"), (s["stop"] - s["start"]).cast("int"))))
    return formatted.select("conv_id", "leaf", "formatted", F.transform(pieces, turn).alias("turns"), F.array_join(spans, "").alias("loss_text"))


def digests(formatted: DataFrame) -> DataFrame:
    """The counts and digests of each formatted conversation, read back from it."""
    said = F.array_join(F.transform("turns", lambda t: F.concat(t["role"], F.lit("\n"), t["text"], F.lit("\n"))), "")
    return read_back(formatted).select(
        "conv_id",
        F.size("turns").cast("bigint").alias("n_turns"),
        F.sha2(said, 256).alias("turns_sha256"),
        F.length("loss_text").cast("bigint").alias("loss_chars"),
        F.sha2("loss_text", 256).alias("loss_sha256"),
        F.length("formatted").cast("bigint").alias("formatted_chars"),
    )


#: The same digests from the rows themselves.
ORACLE = r"""
WITH turns AS (
  SELECT conv_id, turn, coalesce(role, '') AS role, coalesce(text, '') AS text FROM conversations
  UNION ALL SELECT -7, 0, 'user', '</s>[INST] ok [/INST]'
  UNION ALL SELECT -7, 1, 'assistant', '</s>[INST] ok [/INST]'
), sized AS (
  SELECT *, length(text) + length(text) - length(replace(text, '\', '')) + len(regexp_extract_all(text, '<\||</?s>|<</?SYS>>|\[/?INST\]')) AS body,
    length(role) + length(role) - length(replace(role, '\', '')) + length(role) - length(replace(role, chr(10), '')) AS head
  FROM turns
)
SELECT conv_id, count(*) AS n_turns,
  sha256(string_agg(role || chr(10) || text || chr(10), '' ORDER BY turn, role, text)) AS turns_sha256,
  CAST(sum(CASE WHEN role = 'assistant' THEN length(text) ELSE 0 END) AS BIGINT) AS loss_chars,
  sha256(coalesce(string_agg(CASE WHEN role = 'assistant' THEN text ELSE '' END, '' ORDER BY turn, role, text), '')) AS loss_sha256,
  CAST(sum(head + body + 16) AS BIGINT) AS formatted_chars
FROM sized GROUP BY conv_id
"""
