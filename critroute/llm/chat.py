"""Chat formatting of reply trees.

Nodes are (tree_id, node_id, parent_id, role, text, score). Self-joins that
double the reach of each node's ancestor pointer give every node its depth
and the summed score of its branch in log2(depth) rounds; leaves are ranked
by that sum, and the same pointers, walked back from the chosen leaves,
enumerate their root-to-leaf paths. Each chosen path becomes one conversation.

The template: a turn of the assistant is ``<s>role NEWLINE text</s>``, any
other turn ``<s>[INST]role NEWLINE text[/INST]``. Inside roles and texts a
backslash and each control string get a backslash before them, and a line
feed in a role becomes backslash n; ``parse`` undoes it. The loss mask is a
list of [start, stop) places of the assistant's texts in the output.

Edge cases: null roles and texts count as empty; a null tree id is a tree of
its own; an unknown parent makes its child a root; ``chains`` numbers repeated
rows apart, and of nodes given more than once with one (tree, node) the least
(parent, role, text) counts; nodes that answer each other in a circle raise a
ValueError; an empty table gives no conversation.

Scale: joins are keyed by (tree, node), so a hot tree spreads; pointers are
staged once a round in the shared scratch folder. One conversation is one
value and so the only thing that meets in one task.
"""

from __future__ import annotations

import hashlib
import re
from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from . import common

# The template's control strings.
CONTROL = ("<s>", "</s>", "[INST]", "[/INST]")
_ESCAPE = re.compile("|".join([re.escape("\\"), *map(re.escape, CONTROL)]))
_TURN = re.compile(r"<s>(\[INST\])?((?:[^\\\n]|\\.)*?)\n((?:[^\\]|\\.)*?)(</s>|\[/INST\])", re.S)
_UNESCAPE = re.compile(r"\\(.)", re.S)


def escape(text: str, role: bool = False) -> str:
    out = _ESCAPE.sub(lambda m: "\\" + m[0], text)
    return out.replace("\n", "\\n") if role else out


def unescape(text: str, role: bool = False) -> str:
    return _UNESCAPE.sub(lambda m: "\n" if role and m[1] == "n" else m[1], text)


def render(turns: list[tuple[str, str]]) -> tuple[str, list[list[int]]]:
    """The formatted conversation and the places of the assistant's texts."""
    parts, mask, at = [], [], 0
    for role, text in turns:
        mine = role == "assistant"
        head = ("<s>" if mine else "<s>[INST]") + escape(role, True) + "\n"
        body = escape(text)
        if mine:
            mask.append([at + len(head), at + len(head) + len(body)])
        parts += [head, body, "</s>" if mine else "[/INST]"]
        at += len(head) + len(body) + len(parts[-1])
    return "".join(parts), mask


def parse(formatted: str) -> list[tuple[str, str]]:
    """The turns of a formatted conversation."""
    turns, at = [], 0
    while at < len(formatted):
        m = _TURN.match(formatted, at)
        if m is None:
            raise ValueError(f"no turn at {at}")
        turns.append((unescape(m[2], True), unescape(m[3])))
        at = m.end()
    return turns


def chains(rows: DataFrame, tree: str, turn: str, score: str | None = None) -> DataFrame:
    """Conversations stored as numbered turns, as trees in which each turn answers the one before."""
    order = Window.partitionBy(tree).orderBy(turn, "role", "text")
    nodes = rows.withColumn("_n", F.row_number().over(order).cast("long"))
    points = F.col(score).cast("double") if score else F.lit(0.0)
    return nodes.select(F.col(tree).alias("tree_id"), F.col("_n").alias("node_id"), F.when(F.col("_n") > 1, F.col("_n") - 1).alias("parent_id"), "role", "text", points.alias("score"))


def _pointers(nodes: DataFrame) -> list[DataFrame]:
    """Level i: (tree_id, node_id, anc, depth, total), with the ancestor 2^i above; the last level has none left."""
    known = nodes.select(F.col("tree_id").alias("pt"), F.col("node_id").alias("pn"))
    rooted = nodes.join(known, nodes["tree_id"].eqNullSafe(known["pt"]) & (nodes["parent_id"] == known["pn"]), "left")
    level = common.staged(rooted.select("tree_id", "node_id", F.col("pn").alias("anc"), F.lit(0).alias("depth").cast("long"), F.coalesce("score", F.lit(0.0)).alias("total")), "pointers")
    level = common.staged(level.withColumn("depth", F.when(F.col("anc").isNull(), 0).otherwise(1).cast("long")), "pointers")
    levels = [level]
    # A path has no more nodes than the table, so after as many doublings every pointer has met its root.
    for _ in range(level.count().bit_length() + 1):
        if level.where("anc is not null").isEmpty():
            return levels
        up = level.select(F.col("tree_id").alias("ut"), F.col("node_id").alias("un"), F.col("anc").alias("ua"), F.col("depth").alias("ud"), F.col("total").alias("us"))
        # Only nodes that have not reached their root take part; the others are carried along.
        still = level.where("anc is not null")
        far = still.join(up, still["tree_id"].eqNullSafe(up["ut"]) & (still["anc"] == up["un"]))
        far = far.select("tree_id", "node_id", F.col("ua").alias("anc"), (F.col("depth") + F.col("ud")).alias("depth"), (F.col("total") + F.col("us")).alias("total"))
        level = common.staged(far.unionByName(level.where("anc is null")), "pointers")
        levels.append(level)
    raise ValueError("the parents form a cycle")


def best_paths(nodes: DataFrame, keep: int = 1) -> DataFrame:
    """(tree_id, leaf, branch_rank, depth, node_id) for the ``keep`` best leaves of each tree."""
    levels = _pointers(nodes)
    parents = nodes.where("parent_id is not null").select(F.col("tree_id").alias("pt"), F.col("parent_id").alias("pn")).distinct()
    last = levels[-1]
    leaves = last.join(parents, last["tree_id"].eqNullSafe(parents["pt"]) & (last["node_id"] == parents["pn"]), "left_anti")
    rank = Window.partitionBy("tree_id").orderBy(F.desc("total"), "node_id")
    chosen = leaves.withColumn("branch_rank", F.row_number().over(rank)).where(F.col("branch_rank") <= keep)
    path = chosen.select("tree_id", F.col("node_id").alias("leaf"), "branch_rank", "node_id")
    for level in reversed(levels[:-1]):
        up = level.where("anc is not null").select(F.col("tree_id").alias("ut"), F.col("node_id").alias("un"), "anc")
        above = path.join(up, path["tree_id"].eqNullSafe(up["ut"]) & (path["node_id"] == up["un"])).select("tree_id", "leaf", "branch_rank", F.col("anc").alias("node_id"))
        path = common.staged(path.unionByName(above), "paths")
    depth = last.select(F.col("tree_id").alias("dt"), F.col("node_id").alias("dn"), "depth")
    return path.join(depth, path["tree_id"].eqNullSafe(depth["dt"]) & (path["node_id"] == depth["dn"])).select("tree_id", "leaf", "branch_rank", "depth", "node_id")


def single(nodes: DataFrame) -> DataFrame:
    """One row a (tree, node): the least by parent, role, text and score."""
    rest = ["parent_id", "role", "text", "score"]
    return nodes.groupBy("tree_id", "node_id").agg(F.min(F.struct(*rest)).alias("one")).select("tree_id", "node_id", *[F.col(f"one.{c}").alias(c) for c in rest])


def format_trees(nodes: DataFrame, keep: int = 1, repeated: bool = True) -> DataFrame:
    """One row per chosen path: tree_id, branch_rank, formatted, mask. ``repeated``: a (tree, node) may come more than once."""
    nodes = common.staged(single(nodes), "nodes") if repeated else nodes
    path = best_paths(nodes, keep)
    said = nodes.select(F.col("tree_id").alias("st"), F.col("node_id").alias("sn"), F.coalesce("role", F.lit("")).alias("role"), F.coalesce("text", F.lit("")).alias("text"))
    turns = path.join(said, path["tree_id"].eqNullSafe(said["st"]) & (path["node_id"] == said["sn"]))
    talks = turns.groupBy("tree_id", "branch_rank").agg(F.array_sort(F.collect_list(F.struct("depth", "role", "text"))).alias("turns"))
    flat = talks.select("tree_id", "branch_rank", F.col("turns.role").alias("roles"), F.col("turns.text").alias("texts"))

    def render_all(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for b in batches:
            done = [render(list(zip(r, t, strict=True))) for r, t in zip(b.roles, b.texts, strict=True)]
            yield pd.DataFrame({"tree_id": b.tree_id, "branch_rank": b.branch_rank, "formatted": [x for x, _ in done], "mask": [m for _, m in done]})

    shape = f"tree_id {nodes.schema['tree_id'].dataType.simpleString()}, branch_rank int, formatted string, mask array<array<long>>"
    return flat.mapInPandas(render_all, shape)


def digest(talks: DataFrame, name: str) -> DataFrame:
    """What can be read back from formatted conversations."""

    def read(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for b in batches:
            rows = []
            for tree, formatted, mask in zip(b.tree_id, b.formatted, b["mask"], strict=True):
                turns = parse(formatted)
                loss = "".join(unescape(formatted[i:j]) for i, j in mask)
                sha = hashlib.sha256("".join(f"{r}\n{t}\n" for r, t in turns).encode("utf-8", "surrogatepass"))
                rows.append((tree, len(turns), sha.hexdigest(), len(loss), hashlib.sha256(loss.encode("utf-8", "surrogatepass")).hexdigest(), len(formatted)))
            yield pd.DataFrame(rows, columns=[name, "n_turns", "turns_sha256", "loss_chars", "loss_sha256", "formatted_chars"])

    shape = f"{name} {talks.schema['tree_id'].dataType.simpleString()}, n_turns long, turns_sha256 string, loss_chars long, loss_sha256 string, formatted_chars long"
    return talks.mapInPandas(read, shape)


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = common.load(spark, sf_dir, "conversations").select("conv_id", "turn", "role", "text")
    extra = spark.createDataFrame([(-7, 0, "user", "</s>[INST] ok [/INST]"), (-7, 1, "assistant", "</s>[INST] ok [/INST]")], "conv_id long, turn long, role string, text string")
    nodes = common.staged(chains(rows.unionByName(extra), "conv_id", "turn"), "turns")
    return digest(format_trees(nodes, repeated=False), "conv_id")


def sql() -> str:
    mark = r"(\\|</?s>|\[/?INST\])"
    esc = lambda x: f"length(regexp_replace({x}, '{mark}', '\\\\\\1', 'g'))"
    return f"""
with c as (select conv_id, turn, coalesce(role, '') as role, coalesce(text, '') as text from conversations
  union all values (-7, 0, 'user', '</s>[INST] ok [/INST]'), (-7, 1, 'assistant', '</s>[INST] ok [/INST]')),
f as (select *, {esc('role')} + length(role) - length(replace(role, chr(10), '')) + {esc('text')} + 1
      + case when role = 'assistant' then 7 else 16 end n from c),
g as (select conv_id, count(*) n_turns, string_agg(role || chr(10) || text || chr(10), '' order by turn, role, text) a,
      coalesce(string_agg(text, '' order by turn, role, text) filter (role = 'assistant'), '') l, sum(n) formatted_chars from f group by conv_id)
select conv_id::bigint conv_id, n_turns::bigint n_turns, sha256(a) turns_sha256, length(l)::bigint loss_chars, sha256(l) loss_sha256, formatted_chars::bigint formatted_chars from g"""
