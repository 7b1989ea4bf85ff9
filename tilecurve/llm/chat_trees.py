"""Reply trees formatted as training conversations.

Messages form trees by parent links.  Pointer-doubling self-joins tell every node its distance
to the root and the score on the way, in rounds up to the logarithm of the depth; a row holds
ids and sums only.  Branches are ranked by score (then by length and leaf), the chosen leaves
alone get their path by the same jumps, and each path is formatted as one conversation.

A round that brings no further node to a root ends the search: a node of depth d has ancestors
of every smaller depth, so what is left then hangs on a cycle.

Template: `<s>` + for each turn `[role]` text `[/]` + `</s>`, role and text with `\\` as `\\e`,
`<` as `\\l` and `[` as `\\b`, roles also with `]` as `\\c`.  An escaped text holds no `<` or `[`, so no control string can
appear inside it, and undoing `\\l`, `\\b`, `\\e` in this order is exact.

Null text and null roles are empty; texts are kept whole, however long.  Messages without a parent in the table are roots; rows
that repeat (tree, node) count once, with the smallest (parent, role, text); rows without a node
are dropped.  Nodes on a cycle, or below one, have no root and are dropped.  Branches of equal score and length
rank by the smaller leaf.  Columns of other names are ignored.  An empty table gives an empty
result.  Only DataFrame functions run here.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from tilecurve.llm.common import materialise, placed, table

LEARNED_ROLE = "assistant"
MARKED_TEXT = "</s>[INST] ok [/INST]"


def escape(text: Column) -> Column:
    t = F.replace(F.coalesce(text, F.lit("")), F.lit("\\"), F.lit("\\e"))
    return F.replace(F.replace(t, F.lit("<"), F.lit("\\l")), F.lit("["), F.lit("\\b"))


def unescape(text: Column) -> Column:
    t = F.replace(F.replace(text, F.lit("\\l"), F.lit("<")), F.lit("\\b"), F.lit("["))
    return F.replace(t, F.lit("\\e"), F.lit("\\"))


def unescape_role(role: Column) -> Column:
    return unescape(F.replace(role, F.lit("\\c"), F.lit("]")))


def escape_role(role: Column) -> Column:
    return F.replace(escape(role), F.lit("]"), F.lit("\\c"))


def parse_turns(formatted: Column) -> Column:
    """The array of (role, text) of a formatted conversation."""
    body = F.substr(formatted, F.lit(4), F.char_length(formatted) - 7)
    parts = F.filter(F.split(body, r"\[/\]"), lambda p: p != "")
    return F.transform(
        parts,
        lambda p: F.struct(
            unescape_role(F.substr(p, F.lit(2), F.instr(p, "]") - 2)).alias("role"),
            unescape(F.substr(p, F.instr(p, "]") + 1)).alias("text"),
        ),
    )


def _at(tree: str, node: str) -> Column:
    """Rows of (tree, from_node) met with a row of (t, n)."""
    return F.col(tree).eqNullSafe(F.col("t")) & (F.col(node) == F.col("n"))


def _doubled(messages: DataFrame) -> list[DataFrame]:
    """Round r: tree, node, up (the ancestor 2**r links above, null if there is none), depth and
    score (links walked and their scores: up to the root where up is null)."""
    nodes = messages.where("node IS NOT NULL").groupBy("tree", "node").agg(F.min(F.struct("parent", "score")).alias("m")).select("tree", "node", "m.parent", "m.score")
    known = nodes.select(F.col("tree").alias("t"), F.col("node").alias("n"))
    linked = nodes.join(known, _at("tree", "parent"), "left")
    first = linked.select("tree", "node", F.col("n").alias("up"), F.lit(1).cast("long").alias("depth"), F.coalesce("score", F.lit(0.0)).cast("double").alias("score"))
    rounds = [materialise(first, "links")]
    open_ = rounds[0].where("up IS NOT NULL").count()
    while open_:
        now = rounds[-1]
        above = now.select(F.col("tree").alias("t"), F.col("node").alias("n"), F.col("up").alias("up2"), F.col("depth").alias("depth2"), F.col("score").alias("score2"))
        met = now.where("up IS NOT NULL").join(above, _at("tree", "up"))
        longer = met.select("tree", "node", F.col("up2").alias("up"), (F.col("depth") + F.col("depth2")).alias("depth"), (F.col("score") + F.col("score2")).alias("score"))
        rounds.append(materialise(longer.unionByName(now.where("up IS NULL")), "links"))
        still = rounds[-1].where("up IS NOT NULL").count()
        if still == open_:
            break
        open_ = still
    return rounds


def branches(rounds: list[DataFrame]) -> DataFrame:
    """One row a leaf with a root: tree, leaf, depth (nodes on the path), score (sum along it)."""
    reached = rounds[-1].where("up IS NULL").select("tree", F.col("node").alias("leaf"), "depth", "score")
    parents = rounds[0].where("up IS NOT NULL").select(F.col("tree").alias("t"), F.col("up").alias("n")).distinct()
    return reached.join(parents, _at("tree", "leaf"), "left_anti")


def path_nodes(chosen: DataFrame, rounds: list[DataFrame]) -> DataFrame:
    """chosen: tree, leaf, depth and more.  One row for each node on a path, with its place `at` from the root.

    Round r adds to the last 2**r nodes of each path the 2**r above them.
    """
    steps = chosen.withColumn("node", F.col("leaf")).withColumn("at", F.col("depth") - 1)
    for k, links in enumerate(rounds):
        above = links.where("up IS NOT NULL").select(F.col("tree").alias("t"), F.col("node").alias("n"), "up")
        more = steps.join(above, _at("tree", "node")).withColumn("node", F.col("up")).withColumn("at", F.col("at") - (1 << k))
        more = more.select(steps.columns)
        # above the last round there is nothing left to reach
        steps = materialise(steps.unionByName(more), "steps") if k + 1 < len(rounds) else steps.unionByName(more)
    return steps


def ranked_branches(found: DataFrame, most: int | None = None) -> DataFrame:
    """Adds rank within the tree: by score, then longer, then smaller leaf; keeps the first `most`.

    Without `most` a tree of any number of branches is ranked by range partitions and offsets.
    """
    if most is None:
        keyed = found.withColumn("_s", -F.col("score")).withColumn("_d", -F.col("depth"))
        return placed(keyed, "tree", ["_s", "_d", "leaf"], "rank").withColumn("rank", (F.col("rank") + 1).cast("int")).drop("_s", "_d")
    by = Window.partitionBy("tree").orderBy(F.desc("score"), F.desc("depth"), "leaf")
    return found.withColumn("rank", F.row_number().over(by)).where(F.col("rank") <= most)


def root_paths(messages: DataFrame) -> DataFrame:
    """messages: tree, node, parent, score.  One row per leaf: tree, leaf, path (nodes from the root), score."""
    rounds = _doubled(messages)
    steps = path_nodes(branches(rounds), rounds)
    path = F.transform(F.sort_array(F.collect_list(F.struct("at", "node"))), lambda x: x["node"])
    return steps.groupBy("tree", "leaf", "score").agg(path.alias("path"))


def conversations(messages: DataFrame, most: int | None = None) -> DataFrame:
    """messages: tree, node, parent, score, role, text.  One formatted conversation per chosen path."""
    rounds = _doubled(messages)
    chosen = materialise(ranked_branches(branches(rounds), most), "branches")
    texts = messages.where("node IS NOT NULL").groupBy("tree", "node").agg(F.min(F.struct("parent", F.coalesce("role", F.lit("")).alias("role"), F.coalesce("text", F.lit("")).alias("text"))).alias("m"))
    texts = texts.select(F.col("tree").alias("t"), F.col("node").alias("n"), "m.role", "m.text")
    met = path_nodes(chosen, rounds).join(texts, _at("tree", "node"))
    turns = met.groupBy("tree", "leaf", "rank", "score").agg(F.sort_array(F.collect_list(F.struct("at", "role", "text"))).alias("turns"))
    one = lambda t: F.concat(F.lit("["), escape_role(t["role"]), F.lit("]"), escape(t["text"]), F.lit("[/]"))
    formatted = F.concat(F.lit("<s>"), F.array_join(F.transform("turns", one), ""), F.lit("</s>"))
    return turns.select("tree", "leaf", "rank", "score", formatted.alias("formatted"))


def read_back(formatted: DataFrame) -> DataFrame:
    """Digests of what the formatted conversations hold."""
    parsed = formatted.withColumn("turns", parse_turns(F.col("formatted")))
    flat = F.array_join(F.transform("turns", lambda t: F.concat(t["role"], F.lit("\n"), t["text"], F.lit("\n"))), "")
    loss = F.array_join(F.transform(F.filter("turns", lambda t: t["role"] == LEARNED_ROLE), lambda t: t["text"]), "")
    return parsed.select(
        "*",
        F.size("turns").cast("long").alias("n_turns"),
        F.sha2(flat, 256).alias("turns_sha256"),
        F.char_length(loss).cast("long").alias("loss_chars"),
        F.sha2(loss, 256).alias("loss_sha256"),
        F.char_length("formatted").cast("long").alias("formatted_chars"),
    ).drop("turns")


def chained(rows: DataFrame) -> DataFrame:
    """Rows of (conv_id, turn, role, text) as trees with one branch: each turn replies to the one before.

    Rows that share a turn stay, in the order of role and text.
    """
    by = Window.partitionBy("conv_id").orderBy("turn", "role", "text")
    numbered = rows.withColumn("node", F.row_number().over(by).cast("long"))
    parent = F.when(F.col("node") > 1, F.col("node") - 1)
    return numbered.select(F.col("conv_id").alias("tree"), "node", parent.alias("parent"), F.lit(0.0).alias("score"), "role", "text")


def op5_reply_trees(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = table(spark, sf_dir, "conversations").select("conv_id", "turn", "role", "text")
    planted = spark.range(2).select(
        F.lit(-7).cast("long").alias("conv_id"),
        F.col("id").alias("turn"),
        F.when(F.col("id") == 0, F.lit("user")).otherwise(F.lit(LEARNED_ROLE)).alias("role"),
        F.lit(MARKED_TEXT).alias("text"),
    )
    out = read_back(conversations(chained(rows.unionByName(planted)), most=1))
    return out.select(F.col("tree").alias("conv_id"), "n_turns", "turns_sha256", "loss_chars", "loss_sha256", "formatted_chars")


_SQL = rf"""
WITH r AS (SELECT conv_id, turn, coalesce(role, '') AS role, coalesce(text, '') AS text FROM conversations
  UNION ALL SELECT -7, 0, 'user', '{MARKED_TEXT}' UNION ALL SELECT -7, 1, 'assistant', '{MARKED_TEXT}')
SELECT conv_id, count(*) AS n_turns, sha256(string_agg(role || chr(10) || text || chr(10), '' ORDER BY turn, role, text)) AS turns_sha256,
  CAST(coalesce(sum(length(text)) FILTER (role = 'assistant'), 0) AS BIGINT) AS loss_chars,
  sha256(coalesce(string_agg(text, '' ORDER BY turn, role, text) FILTER (role = 'assistant'), '')) AS loss_sha256,
  CAST(7 + sum(5 + 2 * length(role) - length(regexp_replace(role, '[\\\[<\]]', '', 'g')) + 2 * length(text) - length(regexp_replace(text, '[\\\[<]', '', 'g'))) AS BIGINT) AS formatted_chars
FROM r GROUP BY conv_id"""

QUERIES = {"op5_reply_trees": op5_reply_trees}
SQL = {"op5_reply_trees": _SQL}
