"""Ranked path enumeration, the skyline contraction hierarchy, and the approximate skyline."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .. import kernels
from ..operators import dominance
from ..operators.labels import Index
from ..operators.space import criteria
from ..plans import query
from ..session import staged
from ..sources.graphs import Graph
from .expand import expand_skyline

BLOCKS = 16


def ranked_route(graph: Graph, queries: DataFrame, most: int = 16) -> DataFrame:
    """(qid, w, c.., status, looked): simple paths of a pair in order of weight until one fits.

    The number of paths grows exponentially; after ``most`` of them a query
    without an answer, or with one that a tie may still beat, is answered by
    the exact skyline search from its start.

    Each block of queries meets the edges in one task: a method for graphs
    that fit a task, as published.
    """
    n, names, ks = graph.n, graph.names, query.limits(graph.n)
    asked = queries.select("qid", "s", "t", "mask", *ks, F.pmod(F.xxhash64("qid"), F.lit(BLOCKS)).cast("int").alias("block"))
    edges = graph.edges.select("u", "v", *names, F.explode(F.sequence(F.lit(0), F.lit(BLOCKS - 1))).alias("block"))
    directed = graph.directed

    def run(key, q: pd.DataFrame, e: pd.DataFrame) -> pd.DataFrame:
        paths = kernels.PathSets.of(e.u, e.v, e[names].to_numpy("int64").reshape(-1, n), directed)
        memo: dict = {}
        rows = []
        for row in q.itertuples(index=False):
            limits = np.array([kernels.FAR, *[kernels.FAR if pd.isna(getattr(row, k)) else int(getattr(row, k)) for k in ks]])
            ask = (row.s, row.t, *limits)
            if ask not in memo:
                memo[ask] = kernels.ranked_paths(paths, int(row.s), int(row.t), limits, most)
            best, looked = memo[ask]
            rows.append((row.qid, *([None] * n if best is None else [int(x) for x in best]), looked))
        out = pd.DataFrame(rows, columns=["qid", *names, "looked"])
        return out.astype(dict.fromkeys(names, "Int64"))

    shape = "qid long, " + ", ".join(f"{c} long" for c in names) + ", looked long"
    got = asked.groupBy("block").cogroup(edges.groupBy("block")).applyInPandas(run, shape)
    joined = staged(queries.select("qid", "mask").join(got, "qid"), "ranked")
    shown = [F.when(F.col("mask").bitwiseAND(F.lit(1 << i)) > 0, F.col(c)).alias(c) for i, c in enumerate(names)]
    closed = joined.where(F.col("looked") < most).select("qid", *shown, F.when(F.col("w").isNull(), "infeasible").otherwise("ok").alias("status"), "looked")
    left = joined.where(F.col("looked") >= most).select("qid", "looked")
    if left.isEmpty():
        return closed
    asked = staged(queries.join(left.select("qid"), "qid", "left_semi"), "ranked-open")
    paths = expand_skyline(graph.arcs(), asked.select(F.col("s").alias("v")).distinct(), n)
    return closed.unionByName(query.route_from_paths(paths, asked, n).join(left, "qid").select(*closed.columns))


def hierarchy_arcs(index: Index) -> DataFrame:
    """Upward arcs (u, v, vector) of a one-tree index: every vertex to the members of its bag."""
    bag = index.tree.select("v", F.explode("bag").alias("anc"))
    return index.labels.where("not zero").join(bag, ["v", "anc"]).select(F.col("v").alias("u"), F.col("anc").alias("v"), *criteria(index.n))


def hierarchy_route(index: Index, queries: DataFrame) -> DataFrame:
    """Answers by upward searches from both ends that meet at a common vertex."""
    n, names = index.n, criteria(index.n)
    ends = queries.select(F.explode(F.array("s", "t")).alias("v")).distinct()
    up = staged(expand_skyline(hierarchy_arcs(index), ends, n), "upward")
    a = up.select(F.col("src").alias("s"), F.col("dst").alias("m"), *[F.col(c).alias(f"a_{c}") for c in names])
    b = up.select(F.col("src").alias("t"), F.col("dst").alias("m"), *[F.col(c).alias(f"b_{c}") for c in names])
    pairs = queries.select("s", "t").distinct().join(a, "s").join(b, ["t", "m"])
    sums = pairs.select(F.col("s").alias("src"), F.col("t").alias("dst"), *[(F.col(f"a_{c}") + F.col(f"b_{c}")).alias(c) for c in names]).distinct()
    return query.route_from_paths(dominance.skyline(sums, ["src", "dst"], (1 << n) - 1, "two_phase"), queries, n)


def covered_within(rows: DataFrame, keys: list[str], n: int, eps_percent: int) -> DataFrame:
    """(kept, full, uncovered): size of the approximate skyline, of the exact one, and exact vectors without a kept one within the factor."""
    names = criteria(n)
    exact = staged(dominance.skyline(rows.distinct(), keys, (1 << n) - 1, "two_phase"), "exact")
    kept = staged(dominance.approx_skyline(exact, keys, n, eps_percent), "kept")
    near = kept.select(*[F.col(k).alias(f"k_{k}") for k in keys], *[F.col(c).alias(f"k_{c}") for c in names])
    ok = F.lit(True)
    for k in keys:
        ok = ok & (F.col(k) == F.col(f"k_{k}"))
    for c in names:
        ok = ok & (F.col(f"k_{c}") * 100 <= F.col(c) * (100 + eps_percent))
    lost = exact.join(near, ok, "left_anti").agg(F.count("*").alias("uncovered"))
    return kept.agg(F.count("*").alias("kept")).join(exact.agg(F.count("*").alias("full"))).join(lost)
