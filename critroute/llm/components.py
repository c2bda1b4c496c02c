"""Connected components by hooking to the smallest neighbour and pointer doubling."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import common


def components(edges: DataFrame) -> DataFrame:
    """(node, component): the smallest node reachable, for every node of ``edges`` (a, b).

    Each round hooks every node to its smallest neighbour, doubles pointers
    until they rest on roots, and keeps only the edges between different
    roots; at least half of the nodes of each component go. Nothing but
    counts reaches the driver.
    """
    left = common.staged(edges.where("a <> b").select("a", "b").distinct(), "edges")
    found, held = left.select(F.col("a").alias("node"), F.col("b").alias("component")), None
    while not left.isEmpty():
        both = left.unionAll(left.select(F.col("b").alias("a"), F.col("a").alias("b")))
        up = common.staged(both.groupBy(F.col("a").alias("node")).agg(F.min("b").alias("b")).select("node", F.least("node", "b").alias("root")), "hooks")
        last, moved = up, True
        while moved:
            above = up.select(F.col("node").alias("root"), F.col("root").alias("top"))
            jumped = common.staged(up.join(above, "root").select("node", "root", "top"), "jumps")
            common.freed(last)
            last, up = jumped, jumped.select("node", F.col("top").alias("root"))
            moved = not jumped.where("top <> root").isEmpty()
        if held is None:
            found, held = up.toDF("node", "component"), last
        else:
            deeper = up.select(F.col("node").alias("component"), F.col("root").alias("top"))
            now = common.staged(found.join(deeper, "component", "left").select("node", F.coalesce("top", "component").alias("component")), "found")
            common.freed(held)
            found = held = now
        ends = lambda c: up.select(F.col("node").alias(c), F.col("root").alias(f"{c}_root"))  # noqa: E731, B023
        apart = left.join(ends("a"), "a").join(ends("b"), "b").where("a_root <> b_root")
        apart = common.staged(apart.select(F.col("a_root").alias("a"), F.col("b_root").alias("b")).distinct(), "edges")
        common.freed(left, *[t for t in (last,) if t is not held])
        left = apart
    return found
