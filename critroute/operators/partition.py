"""Partitions, boundaries, and exact skylines between boundary vertices."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .. import kernels
from ..baselines.expand import SHIPPED, skylines_from
from ..session import staged
from ..sources.graphs import Graph
from . import dominance


def bfs_partition(graph: Graph, parts: int) -> DataFrame:
    """(v, part): vertices by the nearest of ``parts`` seeds, grown by rounds of a join; ties to the smaller seed."""
    seeds = graph.vertices.select("v").orderBy(F.xxhash64("v"), "v").limit(parts)
    have = staged(seeds.select("v", F.col("v").alias("seed")), "grow")
    arcs = graph.edges.select("u", "v").unionByName(graph.edges.select(F.col("v").alias("u"), F.col("u").alias("v"))).distinct()
    while True:
        out = arcs.join(have.withColumnRenamed("v", "u"), "u").groupBy("v").agg(F.min("seed").alias("seed"))
        new = staged(out.join(have.select("v"), "v", "left_anti"), "grown")
        if new.isEmpty():
            break
        have = staged(have.unionByName(new), "grow")
    return graph.vertices.select("v").join(have, "v", "left").select("v", F.coalesce("seed", "v").cast("int").alias("part"))


def placed_edges(graph: Graph, membership: DataFrame) -> DataFrame:
    """Edges with the partitions of their ends, (pu, pv)."""
    m = membership.select("v", "part")
    one = graph.edges.join(m.select(F.col("v").alias("u"), F.col("part").alias("pu")), "u")
    return one.join(m.withColumnRenamed("part", "pv"), "v")


def cut_edges(graph: Graph, membership: DataFrame) -> DataFrame:
    return placed_edges(graph, membership).where("pu <> pv").select("u", "v", *graph.names)


def boundary_vertices(graph: Graph, membership: DataFrame) -> DataFrame:
    """(v, part): ends of edges between partitions."""
    cut = placed_edges(graph, membership).where("pu <> pv")
    return cut.select(F.col("u").alias("v"), F.col("pu").alias("part")).unionByName(cut.select("v", F.col("pv").alias("part"))).distinct()


def partition_graph(graph: Graph, membership: DataFrame) -> DataFrame:
    """(a, b), a < b: partitions that an edge joins."""
    cut = placed_edges(graph, membership).where("pu <> pv")
    return cut.select(F.least("pu", "pv").alias("a"), F.greatest("pu", "pv").alias("b")).distinct()


def inner_pairs(graph: Graph, membership: DataFrame, boundary: DataFrame) -> DataFrame:
    """(u, v, vector): skylines between boundary vertices of one partition, within it."""
    names = graph.names
    inner = placed_edges(graph, membership).where("pu = pv").select(F.col("pu").alias("part"), "u", "v", *names, F.lit(0).alias("mark"))
    marks = boundary.select("part", F.col("v").alias("u"), F.col("v"), *[F.lit(0).cast("long").alias(c) for c in names], F.lit(1).alias("mark"))
    n, directed = graph.n, graph.directed

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        ends = pdf[pdf["mark"] == 1].u.tolist()
        e = pdf[pdf["mark"] == 0]
        paths = kernels.PathSets.of(e.u, e.v, e[names].to_numpy("int64").reshape(-1, n), directed, ends)
        rows = []
        for b in ends:
            for t, vectors in kernels.search(paths, b, set(ends)).items():
                if directed and t != b or b < t:
                    rows += [(b, t, *v) for v in vectors.tolist()]
        return pd.DataFrame(rows, columns=["u", "v", *names])

    return inner.unionByName(marks).groupBy("part").applyInPandas(run, "u long, v long, " + ", ".join(f"{c} long" for c in names))


def overlay(graph: Graph, membership: DataFrame, boundary: DataFrame) -> DataFrame:
    """Cut edges and inner skylines of partitions: every path between boundary vertices is a path here."""
    return cut_edges(graph, membership).unionByName(inner_pairs(graph, membership, boundary).select("u", "v", *graph.names))


def boundary_closure(graph: Graph, membership: DataFrame, boundary: DataFrame, within: bool = False, shipped: int = SHIPPED) -> DataFrame:
    """(src, dst, vector): skylines of the whole graph between boundary vertices, detours outside included.

    ``within``: between boundary vertices of one partition alone (one way round
    if undirected), which is what the boundary graph holds. A partition's
    search then stays where its paths can still gain; an overlay of more than
    ``shipped`` rows doesn't travel to the tasks and is closed in full.
    """
    over = staged(overlay(graph, membership, boundary), "overlay")
    if within:
        table = over.limit(shipped + 1).toArrow()
        if table.num_rows <= shipped:
            return _closed_within(table, graph, boundary)
    arcs = Graph(boundary, over, graph.n, graph.directed).arcs()
    closed = skylines_from(arcs, boundary.select("v").distinct(), graph.n)
    if not within:
        return closed
    part = boundary.select("v", "part")
    same = closed.join(part.toDF("src", "part"), "src").join(part.toDF("dst", "part"), ["dst", "part"]).where("src <> dst" if graph.directed else "src < dst")
    return same.select(closed.columns)


def _closed_within(table: pa.Table, graph: Graph, boundary: DataFrame) -> DataFrame:
    n, directed, names = graph.n, graph.directed, graph.names
    made: list[kernels.PathSets] = []  # once a batch of partitions

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for batch in batches:
            for ends in batch["ends"]:
                if not made:
                    made.append(kernels.PathSets.of(table.column("u").to_pylist(), table.column("v").to_pylist(), kernels.matrix(table, names), directed))
                rows = [np.column_stack([np.full(len(v), s), np.full(len(v), t), v]) for s, t, v in kernels.search_between(made[0], sorted(ends.tolist()))]
                if rows:
                    yield pd.DataFrame(np.concatenate(rows), columns=["src", "dst", *names])

    asked = staged(boundary.groupBy("part").agg(F.collect_set("v").alias("ends")), "ends")
    tasks = max(1, min(asked.count(), 2 * boundary.sparkSession.sparkContext.defaultParallelism))
    return asked.repartition(tasks).mapInPandas(run, "src long, dst long, " + ", ".join(f"{c} long" for c in names))


def boundary_graph(graph: Graph, membership: DataFrame, boundary: DataFrame, closure: DataFrame | None = None) -> DataFrame:
    """(u, v, vector): cut edges, and for each partition the skylines between its boundary vertices."""
    closure = boundary_closure(graph, membership, boundary) if closure is None else closure
    part = boundary.select("v", "part")
    same = closure.join(part.toDF("src", "ps"), "src").join(part.toDF("dst", "pd"), "dst").where("ps = pd and src <> dst")
    if not graph.directed:
        same = same.where("src < dst")
    every = cut_edges(graph, membership).unionByName(same.select(F.col("src").alias("u"), F.col("dst").alias("v"), *graph.names))
    return dominance.skyline(every.distinct(), ["u", "v"], (1 << graph.n) - 1, "arrow")
