"""Conversations from reply trees.

Root-to-leaf paths come from iterative self-joins that double their reach: round i holds, for each message, its 2^i-th
ancestor, and for each leaf its nearest 2^i ancestors; joining the two gives the next round. A tree of depth D takes
log2 D rounds, and a leaf meets each of its ancestors exactly once. Only ids move in the rounds; text joins at the end.

A branch's score is the mean score of its scored messages; branches of one root are ranked by score (highest first),
then by the lesser leaf id, and the best `per_root` are formatted as one conversation each.

Input: message_id, parent_id (null for a root), role, text, score (may be null).

Defined cases: a message whose parent does not exist is a root; rows repeating a message_id count once (the least
parent, role and text, null last); rows with a null message_id are left out; messages on or under a cycle of parents
have no root and are left out; null role prints as "unknown", null text as the empty text; a branch without any score
ranks as 0; empty tables give empty results; other columns are ignored.
"""

from __future__ import annotations

import math

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from relvec.session import stored

PER_ROOT = 2
TEMPLATE = ("<|", "|>\n", "\n")


def messages_of_conversations(conversations: DataFrame) -> DataFrame:
    """Reply-tree rows of (conv_id, turn, role, text). An odd turn answers the turn before it; even turns from 2 on take up
    an odd turn, two of them each (2 and 4 turn 1, 6 and 8 turn 3), as when an answer is followed up twice, so that trees
    branch. The score of an assistant's message is its number of characters, other messages have none."""
    key = lambda turn: F.concat_ws(":", F.col("conv_id").cast("string"), turn.cast("string"))
    turn = F.col("turn")
    taken = F.when(turn % 2 != 0, turn - 1).otherwise(F.expr("2 * ((turn - 2) div 4) + 1"))
    return conversations.where("conv_id is not null and turn is not null").select(
        key(turn).alias("message_id"), F.when(turn > 0, key(taken)).alias("parent_id"), "role", "text",
        F.when(F.col("role") == "assistant", F.length("text").cast("double")).alias("score"),
    )


def _once(messages: DataFrame) -> DataFrame:
    rows = messages.select("message_id", "parent_id", "role", "text", F.col("score").cast("double").alias("score")).where("message_id is not null")
    order = Window.partitionBy("message_id").orderBy(*[F.col(c).asc_nulls_last() for c in ("parent_id", "role", "text", "score")])
    return rows.withColumn("__nth", F.row_number().over(order)).where("__nth = 1").drop("__nth")


def paths(messages: DataFrame) -> DataFrame:
    """(leaf, root, node, up): every message of every root-to-leaf path; up counts the steps from the leaf."""
    ids = messages.select(F.col("message_id").alias("node"), F.col("parent_id").alias("parent"))
    known = ids.select(F.col("node").alias("parent"))
    links = stored(ids.join(known, "parent", "left_semi").select("node", "parent").where("node <> parent"), "reply-links")
    loops = ids.where("node = parent").select("node")
    roots = ids.join(links.select("node"), "node", "left_anti").join(loops, "node", "left_anti").select("node")
    leaves = ids.select("node").join(links.select(F.col("parent").alias("node")), "node", "left_anti")
    n = links.count()
    jump, reach = links.withColumnRenamed("parent", "up_node"), leaves.select(F.col("node").alias("leaf"), "node", F.lit(0).cast("long").alias("up"))
    # on a cycle jumps never run out, so rounds end where no acyclic chain could be longer
    for i in range(math.ceil(math.log2(n + 1)) + 1 if n else 0):
        far = reach.join(jump, "node").select("leaf", F.col("up_node").alias("node"), (F.col("up") + 2**i).alias("up"))
        reach = stored(reach.unionByName(far), "reply-reach")
        other = jump.select(F.col("node").alias("up_node"), F.col("up_node").alias("next"))
        jump = stored(jump.join(other, "up_node").select("node", F.col("next").alias("up_node")), "reply-jump")
        if jump.isEmpty():
            break
    top = reach.join(roots, "node", "left_semi").groupBy("leaf").agg(F.min("node").alias("root"))
    return reach.join(top, "leaf").select("leaf", "root", "node", "up")


def ranked_branches(messages: DataFrame) -> tuple[DataFrame, DataFrame]:
    """The path rows, and (root, leaf, branch_score, branch_rank, n_messages)."""
    p = stored(paths(messages), "reply-paths")
    scored = p.join(messages.select(F.col("message_id").alias("node"), "score"), "node").groupBy("root", "leaf")
    total = scored.agg(F.coalesce(F.avg("score"), F.lit(0.0)).alias("branch_score"), F.count("*").alias("n_messages"))
    order = Window.partitionBy("root").orderBy(F.col("branch_score").desc(), "leaf")
    return p, total.withColumn("branch_rank", F.row_number().over(order))


def format_trees(messages: DataFrame, per_root: int = PER_ROOT, template: tuple[str, str, str] = TEMPLATE) -> DataFrame:
    """(root, leaf, branch_rank, branch_score, n_messages, conversation): one row for each chosen branch."""
    once = stored(_once(messages), "reply-messages")
    p, ranked = ranked_branches(once)
    chosen = ranked.where(F.col("branch_rank") <= per_root)
    open_, close, end = (F.lit(t) for t in template)
    line = F.concat(open_, F.coalesce("role", F.lit("unknown")), close, F.coalesce("text", F.lit("")), end)
    lines = once.select(F.col("message_id").alias("node"), line.alias("line"))
    rows = p.join(chosen, ["root", "leaf"]).join(lines, "node")
    keys = ["root", "leaf", "branch_rank", "branch_score", "n_messages"]
    gathered = rows.groupBy(*keys).agg(F.sort_array(F.collect_list(F.struct((-F.col("up")).alias("at"), "line"))).alias("lines"))
    return gathered.select(*keys, F.concat_ws("", "lines.line").alias("conversation"))


SQL = """
WITH RECURSIVE m AS (
  SELECT conv_id, turn, role, text FROM conversations WHERE conv_id IS NOT NULL AND turn IS NOT NULL
), n AS (
  SELECT conv_id::VARCHAR || ':' || turn::VARCHAR AS id,
         CASE WHEN turn > 0 THEN conv_id::VARCHAR || ':' || (CASE WHEN turn % 2 <> 0 THEN turn - 1 ELSE 2 * ((turn - 2) // 4) + 1 END)::VARCHAR END AS parent,
         '<|' || coalesce(role, 'unknown') || '|>' || chr(10) || coalesce(text, '') || chr(10) AS line,
         CASE WHEN role = 'assistant' THEN length(text)::DOUBLE END AS score
  FROM m
), walk AS (
  SELECT id AS root, id, line AS conversation, coalesce(score, 0) AS total, (score IS NOT NULL)::BIGINT AS scored, 1::BIGINT AS n_messages
  FROM n WHERE parent IS NULL OR parent NOT IN (SELECT id FROM n)
  UNION ALL
  SELECT w.root, n.id, w.conversation || n.line, w.total + coalesce(n.score, 0), w.scored + (n.score IS NOT NULL)::BIGINT, w.n_messages + 1
  FROM walk w JOIN n ON n.parent = w.id
), branch AS (
  SELECT root, id AS leaf, CASE WHEN scored > 0 THEN total / scored ELSE 0 END AS branch_score, n_messages, conversation
  FROM walk WHERE id NOT IN (SELECT parent FROM n WHERE parent IS NOT NULL)
)
SELECT root, leaf, k::INTEGER AS branch_rank, branch_score, n_messages, conversation
FROM (SELECT *, row_number() OVER (PARTITION BY root ORDER BY branch_score DESC, leaf) AS k FROM branch) WHERE k <= 2
"""
