"""Conversations from reply trees.

Root-to-leaf paths come from iterated self-joins: every message holds a pointer to an ancestor, its distance and the
score on the way, and each join doubles the distance, so a chain of n messages takes log2(n) joins of n rows. Leaves
of a tree are ranked by the mean score of their paths, and only chosen leaves are followed back, by the same pointers.
Each chosen path is written as one text:

    [TURN role]
    text
    [/TURN]

Control strings inside a text get a backslash in front (one more if backslashes precede them), which reading back
removes; roles are percent-encoded. A line feed parts texts from control strings, so neither can extend the other.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from groupdeal.llm.common import materialize

#: Control strings of the template and of common chat formats, as one pattern.
CONTROL = r"\[/?TURN|\[/?INST\]|</?s>|<</?SYS>>|<\|[a-z_]+\|>"
_TURN = r"(?s)\[TURN ([^\]]*)\]\n(.*?)\n\[/TURN\]\n"


def escape(text: Column) -> Column:
    return F.regexp_replace(text, rf"(\\*)({CONTROL})", r"\\$1$2")


def unescape(text: Column) -> Column:
    return F.regexp_replace(text, rf"\\(\\*)({CONTROL})", r"$1$2")


def chain(turns: DataFrame) -> DataFrame:
    """Messages of linear conversations as trees: every turn replies to the one before it.

    Ties in a turn are ordered by role and text; nodes are numbered from 0 in that order.
    """
    order = Window.partitionBy("conv_id").orderBy("turn", "role", "text")
    t = turns.withColumn("node", F.row_number().over(order).cast("bigint") - 1)
    return t.select(F.col("conv_id").alias("tree"), "node", F.when(F.col("node") > 0, F.col("node") - 1).alias("parent"), "role", "text", F.lit(0.0).alias("score"))


def distinct_messages(messages: DataFrame) -> DataFrame:
    """One row a (tree, node): of several, the one with the least (parent, role, text, score), nulls first."""
    x = F.struct("parent", "role", "text", F.coalesce(F.col("score"), F.lit(0.0)).alias("score"))
    return messages.groupBy("tree", "node").agg(F.min(x).alias("x")).select("tree", "node", "x.*")


def _jump(a: DataFrame, b: DataFrame, on: str) -> DataFrame:
    """``a`` joined with the pointers ``b`` of the node that ``on`` names; trees join null-safely."""
    b = b.select(F.col("tree").alias("_t"), F.col("node").alias("_n"), F.col("up").alias("_up"), F.col("far").alias("_far"), F.col("sum").alias("_sum"))
    return a.join(b, F.col("tree").eqNullSafe(F.col("_t")) & (F.col(on) == F.col("_n")))


def pointers(messages: DataFrame) -> tuple[list[DataFrame], DataFrame]:
    """Pointer tables and the leaves that reach a root.

    Table k holds ``(tree, node, up, far, sum)``: the ancestor 2^k above a message (``far`` = 2^k), and the score of
    the messages before it; messages that are closer to their root are in no such table. Leaves have ``length`` and
    mean ``score`` of their paths. A message whose parent is missing is a root; messages on a cycle reach none.
    """
    m = materialize(messages.select("tree", "node", "parent", "score"), "messages")
    known = m.select(F.col("tree").alias("_k"), F.col("node").alias("_p"))
    p = m.join(known, F.col("tree").eqNullSafe(F.col("_k")) & (F.col("parent") == F.col("_p")), "left").select("tree", "node", F.col("_p").alias("up"), F.lit(1).cast("bigint").alias("far"), F.col("score").alias("sum"))
    p = materialize(p, "pointers")
    inner = p.where("up IS NOT NULL AND up <> node").select(F.col("tree").alias("_t"), F.col("up").alias("_n")).distinct()
    leaves = p.select("tree", "node").join(inner, F.col("tree").eqNullSafe(F.col("_t")) & (F.col("node") == F.col("_n")), "left_anti").withColumn("leaf", F.lit(True))
    largest = m.groupBy("tree").count().agg(F.max("count")).first()[0] or 0
    tables, done = [p.where("up IS NOT NULL")], p.where("up IS NULL").select("tree", "node", "far", "sum")
    ends = done
    for _ in range(int(largest).bit_length()):  # a path has at most as many nodes as its tree; only cycles go on
        at = tables[-1]
        # those whose pointer has reached an end of a known sum are done; the others double
        step = materialize(_jump(at, at, "up").select("tree", "node", F.col("_up").alias("up"), (F.col("far") + F.col("_far")).alias("far"), (F.col("sum") + F.col("_sum")).alias("sum")), "pointers")
        near = materialize(_jump(at, ends.withColumn("up", F.lit(None).cast(at.schema["up"].dataType)), "up").select("tree", "node", (F.col("far") + F.col("_far")).alias("far"), (F.col("sum") + F.col("_sum")).alias("sum")), "reached")
        ends = ends.union(near)
        if step.isEmpty():
            break
        tables.append(step)
    reached = leaves.select(F.col("tree").alias("_t"), F.col("node").alias("_n")).join(ends, F.col("tree").eqNullSafe(F.col("_t")) & (F.col("node") == F.col("_n")))
    return tables, reached.select("tree", F.col("node").alias("leaf"), F.col("far").alias("length"), (F.col("sum") / F.col("far")).alias("score"))


def follow(chosen: DataFrame, tables: list[DataFrame]) -> DataFrame:
    """``(..., node, pos)``: every message of the chosen ``(tree, leaf, ...)``, ``pos`` 0 at the leaf and falling to the
    root. A distance is a sum of powers of two, so from the widest pointers to the narrowest each ancestor comes once."""
    d = chosen.withColumns({"node": F.col("leaf"), "pos": F.lit(0).cast("bigint")})
    for t in reversed(tables):
        further = _jump(d, t, "node").withColumns({"node": F.col("_up"), "pos": F.col("pos") - F.col("_far")}).select(*d.columns)
        d = materialize(d.union(further), "path-nodes")
    return d


def format_trees(messages: DataFrame, best: int | None = 1, loss_role: str = "assistant") -> DataFrame:
    """One row per chosen path: ``tree, leaf, rank, score, n_turns, formatted, loss_spans``.

    ``messages(tree, node, parent, role, text, score)``; ``best`` paths of a tree are kept by falling score, then
    leaf (None: all). Null role or text: empty; null score: 0. Rows that share tree and node are one message. ``loss_spans`` are (start, length) in code points, from 1, of the
    escaped texts of ``loss_role``. An empty table gives no row; other columns are not read.
    """
    messages = materialize(distinct_messages(messages.select("tree", "node", "parent", "role", "text", "score")), "replies")
    tables, leaves = pointers(messages)
    ranked = leaves.withColumn("rank", F.row_number().over(Window.partitionBy("tree").orderBy(F.col("score").desc(), "leaf")))
    if best is not None:
        ranked = ranked.where(F.col("rank") <= best)
    steps = follow(ranked.select("tree", "leaf", "rank", "score"), tables).withColumnRenamed("node", "_n")
    said = messages.select(F.col("tree").alias("_t"), F.col("node").alias("_m"), F.coalesce("role", F.lit("")).alias("role"), escape(F.coalesce("text", F.lit(""))).alias("body"))
    turns = steps.join(said, F.col("tree").eqNullSafe(F.col("_t")) & (F.col("_n") == F.col("_m"))).select("tree", "leaf", "rank", "score", F.struct("pos", "role", "body", F.concat(F.lit("[TURN "), F.url_encode("role"), F.lit("]\n")).alias("head")).alias("x"))
    g = turns.groupBy("tree", "leaf", "rank", "score").agg(F.array_sort(F.collect_list("x")).alias("xs"))
    spans = F.expr(
        "aggregate(xs, named_struct('at', 0L, 'out', cast(array() AS array<struct<start: bigint, length: bigint>>)), (s, x) -> named_struct('at', s.at + length(x.head) + length(x.body) + 9, "
        f"'out', CASE WHEN x.role = '{loss_role}' THEN concat(s.out, array(named_struct('start', s.at + length(x.head) + 1, 'length', cast(length(x.body) AS bigint)))) ELSE s.out END), s -> s.out)"
    )
    text = F.array_join(F.transform("xs", lambda x: F.concat(x["head"], x["body"], F.lit("\n[/TURN]\n"))), "")
    return g.select("tree", "leaf", "rank", "score", F.size("xs").cast("bigint").alias("n_turns"), text.alias("formatted"), spans.alias("loss_spans"))


def read_turns(formatted: Column) -> Column:
    """Array of (role, text) that a formatted text holds."""
    roles, texts = F.regexp_extract_all(formatted, F.lit(_TURN), 1), F.regexp_extract_all(formatted, F.lit(_TURN), 2)
    return F.zip_with(roles, texts, lambda r, t: F.struct(F.url_decode(r).alias("role"), unescape(t).alias("text")))


def read_loss(formatted: Column, spans: Column) -> Column:
    """All text under the loss mask, unescaped."""
    return F.array_join(F.transform(spans, lambda s: unescape(F.substring(formatted, s["start"].cast("int"), s["length"].cast("int")))), "")
