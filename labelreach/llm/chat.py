r"""Chat formatting of reply trees.

Messages form trees by (node, parent). Root-to-leaf paths come from iterative self-joins with doubling: after round j
every leaf is linked to its ancestors less than 2^j steps away, and jump pointers of 2^j steps are joined with
themselves, so a thread of n messages takes log2(n) rounds and the links are as many as the paths have messages. Branches
of a tree are ranked by the mean score of their messages, and each chosen path becomes one formatted conversation.

The template writes a turn as ``<|turn|>role<|says|>text<|done|>``. Control strings inside roles and texts are escaped
reversibly: a backslash becomes ``\e`` and each control string a backslash and a digit, so no control string of the
output stems from a text. The loss mask is a list of (start, length) in code points over assistant texts.

Defined cases: null roles and texts are empty; a message whose parent isn't there is a root; a cycle of replies is an
error; rows that repeat a turn are all kept, ordered by turn, role and text; a null conversation id is one conversation;
an empty table gives an empty result; other columns don't travel.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from .common import settle

TURN, SAYS, DONE = "<|turn|>", "<|says|>", "<|done|>"
# Strings that must not come out of a text unescaped.
CONTROL = [TURN, SAYS, DONE, "<s>", "</s>", "[INST]", "[/INST]", "<<SYS>>", "<</SYS>>"]
MAX_ROUNDS = 40


def escaped(text: Column) -> Column:
    out = F.replace(text, F.lit("\\"), F.lit("\\e"))
    for i, c in enumerate(CONTROL):
        out = F.replace(out, F.lit(c), F.lit(f"\\{i}"))
    return out


def unescaped(text: Column) -> Column:
    out = text
    for i, c in enumerate(CONTROL):
        out = F.replace(out, F.lit(f"\\{i}"), F.lit(c))
    return F.replace(out, F.lit("\\e"), F.lit("\\"))


def threads(rows: DataFrame, conv: str = "conv_id", turn: str = "turn") -> DataFrame:
    """Linear conversations as trees: tree, node (place in the conversation), parent, role, text, score."""
    place = F.row_number().over(Window.partitionBy(conv).orderBy(turn, "role", "text")).cast("long") - 1
    nodes = rows.select(F.col(conv).cast("string").alias("tree"), place.alias("node"), "role", "text")
    return nodes.select("tree", "node", F.when(F.col("node") > 0, F.col("node") - 1).alias("parent"), "role", "text", F.lit(0.0).alias("score"))


def paths(nodes: DataFrame) -> DataFrame:
    """(tree, leaf, node, up): every message of each root-to-leaf path, and its distance from the leaf."""
    slim = settle(nodes.select(F.coalesce("tree", F.lit("")).alias("tree"), "node", "parent"), "nodes")
    known = slim.select("tree", F.col("node").alias("parent"))
    jump = settle(slim.filter("parent IS NOT NULL").join(known, ["tree", "parent"], "left_semi").select("tree", "node", F.col("parent").alias("to")), "jump")
    parents = jump.select("tree", F.col("to").alias("node")).distinct()
    links = slim.join(parents, ["tree", "node"], "left_anti").select("tree", F.col("node").alias("leaf"), "node", F.lit(0).cast("long").alias("up"))
    step, rounds, has_nodes = 1, 0, not slim.isEmpty()
    while has_nodes and not jump.isEmpty():
        rounds += 1
        if rounds > MAX_ROUNDS:
            raise ValueError("replies form a cycle")
        links = settle(links.union(links.join(jump, ["tree", "node"]).select("tree", "leaf", F.col("to").alias("node"), F.col("up") + step)), "links")
        onward = jump.select("tree", F.col("node").alias("to"), F.col("to").alias("far"))
        jump = settle(jump.join(onward, ["tree", "to"]).select("tree", "node", F.col("far").alias("to")), "jump")
        step *= 2
    if has_nodes and links.isEmpty():
        raise ValueError("replies form a cycle")
    return links


def format_trees(nodes: DataFrame, best: int | None = None, learned_role: str = "assistant") -> DataFrame:
    """tree, leaf, branch (rank by mean score, ties to the smaller leaf), formatted, n_turns, loss (spans); the ``best``
    branches of each tree, or all."""
    named = nodes.withColumn("tree", F.coalesce("tree", F.lit("")))
    steps = paths(nodes).join(named.select("tree", "node", F.coalesce("role", F.lit("")).alias("role"), F.coalesce("text", F.lit("")).alias("text"), "score"), ["tree", "node"])
    body = escaped(F.col("text"))
    head = F.concat(F.lit(TURN), escaped(F.col("role")), F.lit(SAYS))
    steps = steps.select("tree", "leaf", "up", "score", (F.col("role") == learned_role).alias("learned"), head.alias("head"), body.alias("body"))
    whole = F.length("head") + F.length("body") + len(DONE)
    in_path = Window.partitionBy("tree", "leaf").orderBy(F.desc("up"))
    steps = steps.withColumn("start", F.sum(whole).over(in_path) - whole + F.length("head"))
    turn = F.struct(F.col("start"), F.concat("head", "body", F.lit(DONE)).alias("text"), F.length("body").alias("length"), "learned")
    made = steps.groupBy("tree", "leaf").agg(F.avg("score").alias("score"), F.sort_array(F.collect_list(turn)).alias("turns"))
    made = made.select(
        "tree", "leaf", "score", F.size("turns").cast("long").alias("n_turns"),
        F.array_join(F.transform("turns", lambda t: t["text"]), "").alias("formatted"),
        F.transform(F.filter("turns", lambda t: t["learned"]), lambda t: F.struct(t["start"].alias("start"), t["length"].alias("length"))).alias("loss"),
    )
    rank = F.row_number().over(Window.partitionBy("tree").orderBy(F.desc("score"), "leaf"))
    if best is not None:
        ranked = made.select("tree", "leaf", "score").withColumn("branch", rank).filter(F.col("branch") <= best).drop("score")
        return made.join(ranked, ["tree", "leaf"])
    return made.withColumn("branch", rank)


def read_back(formatted: DataFrame) -> DataFrame:
    """Adds turns (array of role, text) and learned (all text under the loss mask), both parsed from ``formatted``."""
    parts = F.filter(F.split("formatted", r"\Q" + TURN + r"\E"), lambda x: x != "")
    turn = lambda x: F.struct(unescaped(F.substring_index(x, SAYS, 1)).alias("role"), unescaped(F.substring_index(F.substring_index(x, SAYS, -1), DONE, 1)).alias("text"))
    spans = F.transform("loss", lambda s: unescaped(F.substring(F.col("formatted"), s["start"] + 1, s["length"])))
    return formatted.withColumns({"turns": F.transform(parts, turn), "learned": F.array_join(spans, "")})


def oracle() -> str:
    """DuckDB SQL of the query's digest columns."""
    quote = lambda s: "'" + s.replace("'", "''") + "'"

    def esc(x: str) -> str:
        x = f"replace({x}, '\\', '\\e')"
        for i, c in enumerate(CONTROL):
            x = f"replace({x}, {quote(c)}, '\\{i}')"
        return x

    marks = len(TURN) + len(SAYS) + len(DONE)
    said = "</s>[INST] ok [/INST]"
    return f"""
WITH m AS (SELECT conv_id, turn, coalesce(role, '') AS role, coalesce(text, '') AS text FROM conversations
  UNION ALL SELECT -1, 0, 'user', {quote(said)} UNION ALL SELECT -1, 1, 'assistant', {quote(said)})
SELECT conv_id, count(*)::BIGINT AS n_turns,
  sha256(string_agg(role || chr(10) || text || chr(10), '' ORDER BY turn, role, text)) AS turns_sha256,
  coalesce(sum(length(text)) FILTER (role = 'assistant'), 0)::BIGINT AS loss_chars,
  sha256(coalesce(string_agg(text, '' ORDER BY turn, role, text) FILTER (role = 'assistant'), '')) AS loss_sha256,
  sum(length({esc('role')}) + length({esc('text')}) + {marks})::BIGINT AS formatted_chars
FROM m GROUP BY conv_id"""
