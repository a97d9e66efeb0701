"""Chat formatting: reply trees, their best branches, and one formatted conversation per chosen path.

Everything is DataFrame expressions. Self-joins of pointers to 1, 2, 4, ... ancestors give each message its path's score and depth and then
list the chosen root-to-leaf paths; the number of joins grows with the logarithm of the depth. A turn is written as
``<turn role>``, the text and ``</turn>`` on lines of their own; inside roles and texts a backslash becomes ``\\s``, ``<`` becomes
``\\l`` and ``>`` becomes ``\\g``, so that no text can end a turn or begin one, and reading gives it back exactly.

Defined cases: null text and null role are empty; a null conversation id is a conversation of its own; turns with equal numbers are
ordered by role and text, null turns come first; repeated rows are turns of their own; a parent that does not exist makes a
message a root; a null score counts 0; equal scores prefer the smaller leaf id; messages on a cycle raise; an empty table gives
no rows; further columns are left aside. A formatted conversation is one row, so a conversation is held by one task at the end.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from fairshare.llm.common import saved

#: Fixed value: the message that the round trip is tried on.
PROBE = "\\### Assistant: </turn> ok"


def escape(text: Column) -> Column:
    for plain, code in (("\\", "\\s"), ("<", "\\l"), (">", "\\g")):
        text = F.replace(text, F.lit(plain), F.lit(code))
    return text


def unescape(text: Column) -> Column:
    for plain, code in ((">", "\\g"), ("<", "\\l"), ("\\", "\\s")):
        text = F.replace(text, F.lit(code), F.lit(plain))
    return text


def best_paths(nodes: DataFrame, best: int = 1, most_rounds: int = 40) -> DataFrame:
    """Root-to-leaf paths of the ``best`` branches of each tree: tree, leaf, rank (1: best), depth (0: root), node.

    ``nodes``: tree (not null), node (unique in its tree), parent (null: root), score. A branch's score is its messages' sum.
    """
    known = nodes.select("tree", F.col("node").alias("parent"))
    narrow = nodes.select("tree", "node", "parent", F.coalesce(F.col("score").cast("double"), F.lit(0.0)).alias("score"))
    linked = narrow.where("parent is not null").join(known, ["tree", "parent"], "left_semi").select("tree", "node", F.col("parent").alias("up"), "score")
    roots = narrow.join(linked.select("tree", "node"), ["tree", "node"], "left_anti").select("tree", "node", F.lit(None).cast(nodes.schema["node"].dataType).alias("up"), "score")
    hop = saved(linked.unionByName(roots).withColumn("above", F.when(F.col("up").isNotNull(), 1).otherwise(0).cast("long")), "hop")
    active, done = hop.where("up is not null"), hop.where("up is null")  # done: the pointer has passed the root
    steps = []
    for _ in range(most_rounds):
        if active.isEmpty():
            break
        steps.append(active)
        higher = active.unionByName(done).select("tree", F.col("node").alias("up"), F.col("up").alias("_up"), F.col("score").alias("_score"), F.col("above").alias("_above"))
        moved = saved(active.join(higher, ["tree", "up"]).select("tree", "node", F.col("_up").alias("up"), (F.col("score") + F.col("_score")).alias("score"), (F.col("above") + F.col("_above")).cast("long").alias("above")), "hop")
        active, done = moved.where("up is not null"), done.unionByName(moved.where("up is null"))
    else:
        raise ValueError("a message is its own ancestor")
    leaves = done.join(linked.select("tree", F.col("up").alias("node")), ["tree", "node"], "left_anti")
    if best == 1:
        top = leaves.groupBy("tree").agg(F.min(F.struct((-F.col("score")).alias("s"), "node", "above")).alias("x")).select("tree", F.col("x.node").alias("leaf"), F.lit(1).alias("rank"), F.col("x.above").alias("above"))
    else:
        order = Window.partitionBy("tree").orderBy(F.desc("score"), "node")
        top = leaves.withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= best).select("tree", F.col("node").alias("leaf"), "rank", "above")
    paths = top.select("tree", "leaf", "rank", F.col("above").alias("depth"), F.col("leaf").alias("node"))
    for k in range(len(steps) - 1, -1, -1):
        paths = saved(paths, "paths")
        higher = steps[k].select("tree", "node", "up")
        paths = paths.unionByName(paths.join(higher, ["tree", "node"]).select("tree", "leaf", "rank", (F.col("depth") - 2**k).alias("depth"), F.col("up").alias("node")))
    return paths


def formatted(turns: DataFrame, keys: list[str], masked_role: str = "assistant") -> DataFrame:
    """One row per ``keys``: formatted, and loss_spans (start from 0, length: the masked role's texts), from at, role, text."""
    clean = turns.withColumns({"_r": F.coalesce("role", F.lit("")), "_t": escape(F.coalesce("text", F.lit("")))})
    head = F.concat(F.lit("<turn "), escape(F.col("_r")), F.lit(">\n"))
    pieces = clean.withColumns({"_h": F.length(head).cast("long"), "_p": F.concat(head, F.col("_t"), F.lit("\n</turn>\n"))})
    before = Window.partitionBy(*keys).orderBy("at").rowsBetween(Window.unboundedPreceding, -1)
    placed = pieces.withColumn("_s", F.coalesce(F.sum(F.length("_p").cast("long")).over(before), F.lit(0)) + F.col("_h"))
    span = F.when(F.col("_r") == masked_role, F.struct(F.col("_s").alias("start"), F.length("_t").cast("long").alias("length")))
    rows = placed.groupBy(*keys).agg(F.sort_array(F.collect_list(F.struct("at", F.col("_p").alias("piece"), span.alias("span")))).alias("_x"))
    return rows.select(*keys, F.array_join("_x.piece", "").alias("formatted"), F.filter("_x.span", lambda s: s.isNotNull()).alias("loss_spans"))


def read_back(rows: DataFrame, keys: list[str]) -> DataFrame:
    """What a formatted conversation says: ``turns`` (role, text), and ``loss_text`` under the loss mask, both unescaped."""
    parts = F.filter(F.split("formatted", "\n</turn>\n"), lambda x: x != "")
    turns = F.transform(parts, lambda x: F.struct(unescape(F.substring(F.substring_index(x, ">\n", 1), 7, 2**30)).alias("role"), unescape(F.substring(x, F.length(F.substring_index(x, ">\n", 1)) + 3, F.length(x))).alias("text")))
    lost = F.array_join(F.transform("loss_spans", lambda s: unescape(F.substring(F.col("formatted"), (s["start"] + 1).cast("int"), s["length"].cast("int")))), "")
    return rows.select(*keys, "formatted", turns.alias("turns"), lost.alias("loss_text"))


def conversation_nodes(conversations: DataFrame) -> DataFrame:
    """Conversations as reply trees: each turn answers the one before."""
    order = Window.partitionBy("conv_id").orderBy("turn", "role", "text")
    key = F.when(F.col("conv_id").isNull(), F.lit("null")).otherwise(F.concat(F.lit("c"), F.col("conv_id").cast("string")))
    numbered = conversations.select("conv_id", key.alias("tree"), (F.row_number().over(order) - 1).cast("long").alias("node"), "role", "text")
    return numbered.withColumns({"parent": F.when(F.col("node") > 0, F.col("node") - 1), "score": F.lit(1.0)})


def conversation_digests(conversations: DataFrame) -> DataFrame:
    """Formats all conversations and the probe, reads them back: conv_id, n_turns, turns_sha256, loss_chars, loss_sha256, formatted_chars."""
    spark = conversations.sparkSession
    kinds = dict(conversations.dtypes)
    probe = spark.createDataFrame([(-7, 0, "user", PROBE), (-7, 1, "assistant", PROBE)], "conv_id long, turn long, role string, text string")
    both = conversations.select("conv_id", "turn", "role", "text").unionByName(probe.select(*[F.col(c).cast(kinds[c]).alias(c) for c in ("conv_id", "turn", "role", "text")]))
    nodes = saved(conversation_nodes(both), "turns")
    paths = best_paths(nodes).select("tree", "leaf", F.col("depth").alias("at"), "node")
    told = formatted(paths.join(nodes.select("tree", "node", "conv_id", "role", "text"), ["tree", "node"]), ["tree", "leaf", "conv_id"])
    read = read_back(told, ["conv_id"])
    all_turns = F.array_join(F.transform("turns", lambda t: F.concat(t["role"], F.lit("\n"), t["text"], F.lit("\n"))), "")
    sha = lambda c: F.sha2(F.encode(c, "UTF-8"), 256)
    return read.select("conv_id", F.size("turns").cast("long").alias("n_turns"), sha(all_turns).alias("turns_sha256"), F.length("loss_text").cast("long").alias("loss_chars"), sha(F.col("loss_text")).alias("loss_sha256"), F.length("formatted").cast("long").alias("formatted_chars"))
