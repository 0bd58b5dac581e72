"""Reply trees to formatted conversations, with DataFrame operations only.

Messages name their parent. Iterative self-joins double the distance that every message's pointer
covers, so that trees of depth n settle in about log2(n) rounds; each round has one row per message,
which adds up the scores on the way to the root. Leaves are ranked within their tree by that sum, and
only the paths of the chosen leaves are listed, by the same pointers. Each chosen path becomes one
conversation. Only identifiers travel in the rounds; texts join at the end.

Template: ``<|turn|>ROLE<|text|>TEXT<|end|>`` per turn. Inside roles and texts a backslash is written
``\\b`` and a bar ``\\p``, so no control string can occur there and reading back is exact.

Cases: null roles and texts count as empty; a message whose parent is missing or is itself is a root;
messages on a cycle, and their replies, have no root and are left out, as are messages without an
identifier; of rows that repeat an identifier in a tree the least by (parent, role, text) stands; null
scores count as zero, equal sums are ranked by leaf; repeated messages of a linear conversation all
stay, ordered by turn, role, text; a null conversation id is one conversation; an empty table gives an
empty result; extra columns are ignored.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import cut

#: The control strings of the template.
TURN, TEXT, END = "<|turn|>", "<|text|>", "<|end|>"


def escape(text: Column) -> Column:
    return F.replace(F.replace(text, F.lit("\\"), F.lit("\\b")), F.lit("|"), F.lit("\\p"))


def unescape(text: Column) -> Column:
    return F.replace(F.replace(text, F.lit("\\p"), F.lit("|")), F.lit("\\b"), F.lit("\\"))


def linear_messages(turns: DataFrame, conversation: str = "conv_id", turn: str = "turn", role: str = "role", text: str = "text") -> DataFrame:
    """Messages (tree, node, parent, role, text, score) of flat conversations: each turn replies to the one before."""
    picked = turns.select(F.col(conversation).alias("tree"), F.col(turn).alias("__turn"), F.coalesce(F.col(role), F.lit("")).alias("role"), F.coalesce(F.col(text), F.lit("")).alias("text"))
    node = F.row_number().over(Window.partitionBy("tree").orderBy("__turn", "role", "text")).cast("long")
    return picked.withColumn("node", node).select("tree", "node", F.when(F.col("node") > 1, F.col("node") - 1).alias("parent"), "role", "text", F.lit(0.0).alias("score"))


def _keyed(messages: DataFrame) -> DataFrame:
    """One row per message of a tree, under a key that is never null."""
    key = F.coalesce(F.col("tree").cast("string"), F.lit("\0")).alias("tree_key")
    least = F.min(F.struct("parent", F.coalesce("role", F.lit("")).alias("role"), F.coalesce("text", F.lit("")).alias("text"), "score", "tree")).alias("m")
    return messages.where("node is not null").groupBy(key, "node").agg(least).select("tree_key", "node", "m.*")


def rooted(nodes: DataFrame) -> tuple[DataFrame, list[DataFrame]]:
    """Every message's way to its root: ((tree_key, node, up, total), pointers by level).

    nodes: (tree_key, node, parent, score). up is null where a root was reached; total then is the sum
    of scores from the root to the message. Level r holds (tree_key, node, up) with up the ancestor
    2**r steps away, where there is one. After r rounds all messages less than 2**r deep are settled, so
    a round that settles none leaves only messages on or below cycles.
    """
    parents = nodes.select("tree_key", F.col("node").alias("parent"), F.col("node").alias("there"))
    named = nodes.where("parent is not null and parent <> node").join(parents, ["tree_key", "parent"], "left").select("tree_key", "node", F.col("there").alias("up"), F.coalesce("score", F.lit(0.0)).cast("double").alias("total"))
    roots = nodes.where("parent is null or parent = node").select("tree_key", "node", F.lit(None).cast(nodes.schema["node"].dataType).alias("up"), F.coalesce("score", F.lit(0.0)).cast("double").alias("total"))
    state = cut(roots.unionByName(named))
    levels: list[DataFrame] = []
    left = state.where("up is not null").count()
    while left:
        unsettled = state.where("up is not null")
        levels.append(unsettled.select("tree_key", "node", "up"))
        ahead = state.select("tree_key", F.col("node").alias("up"), F.col("up").alias("further"), F.col("total").alias("more"))
        moved = unsettled.join(ahead, ["tree_key", "up"]).select("tree_key", "node", F.col("further").alias("up"), (F.col("total") + F.col("more")).alias("total"))
        state = cut(state.where("up is null").unionByName(moved))
        before, left = left, state.where("up is not null").count()
        if left == before:
            break
    return state, levels


def paths(messages: DataFrame, best: int | None = None) -> DataFrame:
    """(tree_key, leaf, path_rank, path_score, node, distance): the messages of the best root-to-leaf paths of each tree; None keeps all."""
    nodes = cut(_keyed(messages).select("tree_key", "node", "parent", "score"))
    state, levels = rooted(nodes)
    settled = state.where("up is null")
    leaves = settled
    if levels:
        replied = levels[0].select("tree_key", F.col("up").alias("node")).distinct()
        leaves = settled.join(replied, ["tree_key", "node"], "left_anti")
    rank = F.row_number().over(Window.partitionBy("tree_key").orderBy(F.desc("path_score"), "leaf"))
    found = leaves.select("tree_key", F.col("node").alias("leaf"), F.col("total").alias("path_score")).withColumn("path_rank", rank)
    found = found if best is None else found.where(F.col("path_rank") <= best)
    found = found.select("tree_key", "leaf", "path_rank", "path_score", F.col("leaf").alias("node"), F.lit(0).cast("long").alias("distance"))
    for r, jump in enumerate(levels):
        here, there = F.struct("node", "distance"), F.struct(F.col("up").alias("node"), (F.col("distance") + F.lit(1 << r)).alias("distance"))
        steps = F.when(F.col("up").isNull(), F.array(here)).otherwise(F.array(here, there))
        found = found.join(jump, ["tree_key", "node"], "left").select("tree_key", "leaf", "path_rank", "path_score", F.explode(steps).alias("s")).select("tree_key", "leaf", "path_rank", "path_score", "s.*")
    return found


def conversations(messages: DataFrame, best: int | None = 1) -> DataFrame:
    """One row per chosen path: tree, leaf, path_rank, path_score, formatted, turn_spans, loss_spans.

    best: paths kept per tree, by falling score; None keeps all. turn_spans: per turn the (start,
    length) in code points of formatted that its text takes, as escaped there, and whether it is
    learned from (assistant turns). loss_spans: those that are.
    """
    found = paths(messages, best)
    parts = _keyed(messages).select("tree_key", "node", "tree", F.concat(F.lit(TURN), escape("role"), F.lit(TEXT)).alias("head"), escape("text").alias("body"), (F.col("role") == "assistant").alias("learn"))
    way = Window.partitionBy("tree_key", "leaf").orderBy(F.desc("distance"))
    size = F.char_length("head") + F.char_length("body") + F.lit(len(END))
    before = F.coalesce(F.sum(size.cast("long")).over(way.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    placed = found.join(parts, ["tree_key", "node"]).withColumn("start", (before + F.char_length("head")).cast("long"))
    turn = F.struct((-F.col("distance")).alias("order"), "head", "body", "start", "learn")
    rows = placed.groupBy("tree_key", "leaf").agg(F.first("tree").alias("tree"), F.first("path_rank").alias("path_rank"), F.first("path_score").alias("path_score"), F.sort_array(F.collect_list(turn)).alias("turns"))
    formatted = F.array_join(F.transform("turns", lambda t: F.concat(t.head, t.body, F.lit(END))), "")
    spans = F.transform("turns", lambda t: F.struct(t.start.alias("start"), F.char_length(t.body).cast("long").alias("length"), t.learn.alias("learn")))
    out = rows.select("tree", "leaf", "path_rank", "path_score", formatted.alias("formatted"), spans.alias("turn_spans"))
    learned = F.transform(F.filter("turn_spans", lambda s: s.learn), lambda s: F.struct(s.start.alias("start"), s.length.alias("length")))
    return out.withColumn("loss_spans", learned)


def read_back(formatted: Column) -> Column:
    """array<struct<role, text>> of a formatted conversation."""
    return F.transform(raw_turns(formatted), lambda t: F.struct(unescape(t.role).alias("role"), unescape(t.text).alias("text")))


def raw_turns(formatted: Column) -> Column:
    """The same with roles and texts as escaped."""
    turns = F.split(F.left(formatted, F.char_length(formatted) - len(END)), r"<\|end\|>", -1)

    def turn(t: Column) -> Column:
        head = F.instr(t, TEXT)
        return F.struct(F.substring(t, F.lit(len(TURN) + 1), head - len(TURN) - 1).alias("role"), F.substring(t, head + len(TEXT), F.char_length(t)).alias("text"))

    return F.when(F.char_length(formatted) >= len(END), F.transform(turns, turn)).otherwise(F.array().cast("array<struct<role:string,text:string>>"))


def under_mask(formatted: Column, turn_spans: Column) -> Column:
    """The unescaped texts under the loss mask, in order, joined; linear in the length of the conversation."""
    learned = F.zip_with(raw_turns(formatted), turn_spans, lambda t, s: F.when(s.learn, unescape(F.left(t.text, s.length.cast("int")))))
    return F.array_join(learned, "")
