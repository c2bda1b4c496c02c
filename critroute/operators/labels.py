"""Elimination trees and labels, one kernel call a partition and the branches of a large tree, and the two-level index.

Labels hold, for each vertex and each of its tree ancestors, the path set of
one of three modes: the full-space skyline (``full``), the skyline of every
subspace on its own (``multi``), or the full-space skyline with the smallest
subspaces of each vector (``cube``).
"""

from __future__ import annotations

import pickle
from collections.abc import Iterator
from dataclasses import dataclass
from functools import cached_property

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .. import kernels
from ..baselines.expand import lightest
from ..llm.components import components
from ..session import staged
from ..sources.graphs import Graph
from . import partition
from .cube import max_bits
from .space import criteria, subspaces

#: Tree number of the tree over all boundary vertices.
TOP_TREE = -1
BLOCK = 32
#: Hops from which a tree's labels are made by branches, and into how many sets of them.
SPLIT, SETS = 50_000, 32


@dataclass(frozen=True)
class Index:
    """tree: (tree_id, mask, v, rank, parent, depth, bag, ancestors); labels: (tree_id, mask, v, anc, dir, vector, cuboids)."""

    tree: DataFrame
    labels: DataFrame
    membership: DataFrame
    boundary: DataFrame | None
    costs: DataFrame
    n: int
    mode: str
    directed: bool

    @cached_property
    def corners(self) -> DataFrame:
        """(tree_id, mask, v, anc, dir, <c>_lo, <c>_hi): the box of every label's vectors."""
        names = criteria(self.n)
        ends = [f(c).alias(f"{c}_{e}") for c in names for f, e in ((F.min, "lo"), (F.max, "hi"))]
        return staged(self.labels.groupBy("tree_id", "mask", "v", "anc", "dir").agg(*ends), "corners")


def _shape(names: list[str]) -> str:
    return "kind string, tree_id int, mask int, v long, rank int, parent long, depth int, bag array<long>, ancestors array<long>, anc long, dir string, " + ", ".join(f"{c} long" for c in names) + ", cuboids long, sums long, after_block long, hops long, hops_kept long, height int, width int, work binary"


def _tree_rows(pdf: pd.DataFrame, n: int, directed: bool, mode: str, block: int, prune: bool, order: str = "min_degree", split: int = SPLIT) -> pd.DataFrame:
    """Tree, label and cost rows of one group of edges (mark 0), vertices (1) and boundary vertices (2) in one subspace.

    A tree of more than ``split`` hops is labelled down to its branches; a work row holds what a set of branches needs.
    """
    names = criteria(n)
    e = pdf[pdf["mark"] == 0]
    vertices = pdf[pdf["mark"] > 0].u.unique().tolist()
    last = pdf[pdf["mark"] == 2].u.unique().tolist()
    vectors = e[names].to_numpy("int64").reshape(-1, n)
    mask = int(pdf["mask"].iloc[0])
    on = np.array([mask >> i & 1 for i in range(n)], np.int64)
    paths = kernels.PathSets.of(e.u, e.v, vectors * on, directed, vertices)
    # The cube's build keeps entropy blocks and prunes hops; the others concatenate plainly.
    t = kernels.eliminate(paths, last, block if mode == "cube" else 0, kernels.spread_order(paths.near) if order == "spread" else None)
    hops = sum(len(t.bag[v]) * (len(t.ancestors[v]) - 1) for v in t.order)
    sets = kernels.branches(t, SETS) if hops > split else []
    left = set().union(*sets)
    labels = kernels.assign_labels(t, directed, block if mode == "cube" else 0, prune and mode == "cube", among=set(t.order) - left if sets else None)
    rank = {v: i for i, v in enumerate(t.order)}
    base = {"tree_id": int(pdf.tree_id.iloc[0]), "mask": mask}
    rows: list[dict] = [base | {"kind": "tree", "v": v, "rank": rank[v], "parent": t.parent[v], "depth": len(t.ancestors[v]) - 1, "bag": t.bag[v], "ancestors": t.ancestors[v]} for v in t.order]
    for v in t.order:
        for way in ("out", "in") if directed else ("both",):
            rows.append(base | {"kind": "zero", "v": v, "anc": v, "dir": way, "cuboids": max_bits(n)} | dict.fromkeys(names, 0))
    for some in sets:
        mine = set(some)
        above = {a for v in some for a in t.ancestors[v]} - mine
        legs = [{k: s for k, s in x.items() if k[0] in mine} for x in (t.out, t.into)]
        known = {k: s for k, s in labels.items() if k[0] in above}
        rows.append(base | {"kind": "work", "work": pickle.dumps((some, {v: t.bag[v] for v in some}, *legs, {v: t.ancestors[v] for v in some}, known))})
    c = t.counts
    rows.append(base | {"kind": "cost", "sums": c.sums, "after_block": c.after_block, "hops": c.hops, "hops_kept": c.hops_kept, "height": t.height, "width": t.width})
    return _shaped([pd.DataFrame(rows), *_label_rows(labels, base, n, directed, mode)], names)


def _label_rows(labels: dict[tuple[int, int, str], np.ndarray], base: dict, n: int, directed: bool, mode: str) -> list[pd.DataFrame]:
    if not labels:
        return []
    masks = subspaces(n)
    many = [len(vs) for vs in labels.values()]
    ends = {x: np.repeat(np.array([k[i] for k in labels], np.int64), many) for i, x in enumerate(("v", "anc"))}
    ways = np.repeat(np.array([way if directed else "both" for *_, way in labels], object), many)
    vectors = np.concatenate(list(labels.values()))
    bits = np.zeros(len(vectors), np.int64)
    if mode == "cube":
        bits = kernels.smallest(np.concatenate([kernels.lost_in(vs, n, masks) for vs in labels.values()]), masks)
    return [pd.DataFrame(base | {"kind": "label"} | ends | {"dir": ways} | dict(zip(criteria(n), vectors.T, strict=True)) | {"cuboids": bits})]


def _shaped(blocks: list[pd.DataFrame], names: list[str]) -> pd.DataFrame:
    out = pd.concat(blocks, ignore_index=True)
    for f in _shape(names).split(", "):
        column, kind = f.split(" ")
        if column not in out:
            out[column] = None
        if kind in ("int", "long"):
            out[column] = out[column].astype("Int64")
        else:  # missing lists and strings are nulls, not numbers
            out[column] = pd.Series([x if isinstance(x, (list, str, bytes)) else None for x in out[column]], dtype=object)
    return out[[f.split(" ")[0] for f in _shape(names).split(", ")]]


def _branch_rows(work: bytes, base: dict, n: int, directed: bool, mode: str, block: int, prune: bool) -> pd.DataFrame:
    """Label and cost rows of a set of branches."""
    some, bags, out, into, ancestors, known = pickle.loads(work)
    t = kernels.Tree(some, bags, out, into, ancestors=ancestors)
    labels = kernels.assign_labels(t, directed, block if mode == "cube" else 0, prune and mode == "cube", known, set(t.order))
    c = t.counts
    cost = base | {"kind": "cost", "sums": c.sums, "after_block": c.after_block, "hops": c.hops, "hops_kept": c.hops_kept, "height": 0, "width": 0}
    return _shaped([pd.DataFrame([cost]), *_label_rows(labels, base, n, directed, mode)], criteria(n))


def _built(edges: DataFrame, marks: DataFrame, graph: Graph, mode: str, block: int, prune: bool, order: str = "min_degree", split: int = SPLIT) -> DataFrame:
    n, directed, names = graph.n, graph.directed, graph.names
    rows = edges.select("tree_id", "u", "v", *names, F.lit(0).alias("mark"))
    zero = [F.lit(0).cast("long").alias(c) for c in names]
    both = rows.unionByName(marks.select("tree_id", F.col("v").alias("u"), "v", *zero, "mark"))
    masks = subspaces(n) if mode == "multi" else [(1 << n) - 1]
    both = both.withColumn("mask", F.explode(F.array(*[F.lit(m) for m in masks])))
    # Few bytes hold much work, so the number of tasks is not left to sizes.
    cores = edges.sparkSession.sparkContext.defaultParallelism
    both = both.repartition(8 * cores, "tree_id", "mask")
    trees = staged(both.groupBy("tree_id", "mask").applyInPandas(lambda pdf: _tree_rows(pdf, n, directed, mode, block, prune, order, split), _shape(names)), "trees")
    work = trees.where("kind = 'work'").select("tree_id", "mask", "work")
    tasks = work.count()
    if not tasks:
        return trees

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for batch in batches:
            for tree_id, mask, part in zip(batch.tree_id, batch["mask"], batch.work, strict=True):
                yield _branch_rows(part, {"tree_id": int(tree_id), "mask": int(mask)}, n, directed, mode, block, prune)

    return trees.where("kind <> 'work'").unionByName(work.repartition(tasks).mapInPandas(run, _shape(names)))


def _index(rows: DataFrame, membership: DataFrame, boundary: DataFrame | None, graph: Graph, mode: str) -> Index:
    rows = staged(rows, "index")
    return Index(
        rows.where("kind = 'tree'").select("tree_id", "mask", "v", "rank", "parent", "depth", "bag", "ancestors"),
        rows.where("kind in ('label', 'zero')").select("tree_id", "mask", "v", "anc", "dir", *graph.names, "cuboids", (F.col("kind") == "zero").alias("zero")),
        membership,
        boundary,
        rows.where("kind = 'cost'").groupBy("tree_id", "mask").agg(*[F.sum(c).alias(c) for c in ("sums", "after_block", "hops", "hops_kept")], *[F.max(c).alias(c) for c in ("height", "width")]),
        graph.n,
        mode,
        graph.directed,
    )


def _shapes(edges: DataFrame, marks: DataFrame) -> DataFrame:
    """(tree_id, v, rank, parent, depth, bag) of the trees over ``edges`` (tree_id, u, v) and ``marks`` (tree_id, v, mark)."""

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        near: dict[int, set[int]] = {v: set() for v in pdf.u[pdf["mark"] > 0].tolist()}
        e = pdf[(pdf["mark"] == 0) & (pdf.u != pdf.v)]
        for u, v in zip(e.u.tolist(), e.v.tolist(), strict=True):
            near.setdefault(u, set()).add(v)
            near.setdefault(v, set()).add(u)
        rows = kernels.shape(near, pdf.u[pdf["mark"] == 2].unique().tolist())
        out = pd.DataFrame(rows, columns=["v", "rank", "parent", "depth", "bag"]).astype({"parent": "Int64"})
        return out.assign(tree_id=int(pdf.tree_id.iloc[0]))[["tree_id", "v", "rank", "parent", "depth", "bag"]]

    both = edges.select("tree_id", "u", "v", F.lit(0).alias("mark")).unionByName(marks.select("tree_id", F.col("v").alias("u"), "v", "mark"))
    return both.groupBy("tree_id").applyInPandas(run, "tree_id int, v long, rank int, parent long, depth int, bag array<long>")


def one_tree_shape(graph: Graph) -> DataFrame:
    """(tree_id, v, rank, parent, depth, bag): the tree of ``build_one_tree`` by least degree, without labels."""
    return _shapes(graph.edges.select(F.lit(0).alias("tree_id"), "u", "v"), graph.vertices.select(F.lit(0).alias("tree_id"), "v", F.lit(1).alias("mark")))


def index_shape(graph: Graph, membership: DataFrame | None = None) -> DataFrame:
    """(tree_id, v, rank, parent, depth, bag): the trees of ``build_index``, without labels.

    Boundary vertices of one partition are joined wherever the graph joins
    them, so which paths do is not asked.
    """
    membership = staged((graph.vertices if membership is None else membership).select("v", "part"), "membership")
    placed = staged(partition.placed_edges(graph, membership).select("u", "v", "pu", "pv"), "placed-edges")
    boundary = staged(partition.boundary_vertices(graph, membership), "boundary")
    if graph.directed:
        joined = lightest(graph.arcs(), boundary.select("v").distinct()).select(F.col("src").alias("u"), F.col("dst").alias("v"))
    else:
        whole = components(graph.edges.select(F.col("u").alias("a"), F.col("v").alias("b")))
        one, two = (whole.toDF(x, "component") for x in "uv")
    part = boundary.select("v", F.col("part").alias("tree_id"))
    ends = part.toDF("u", "tree_id").join(part, "tree_id").where("u <> v" if graph.directed else "u < v")
    cliques = ends.join(joined, ["u", "v"], "left_semi") if graph.directed else ends.join(one, "u").join(two, ["v", "component"])
    cliques = staged(cliques.select("tree_id", "u", "v"), "cliques")
    top = placed.where("pu <> pv").select("u", "v").unionByName(cliques.select("u", "v")).select(F.lit(TOP_TREE).alias("tree_id"), "u", "v")
    edges = placed.where("pu = pv").select(F.col("pu").alias("tree_id"), "u", "v").unionByName(cliques).unionByName(top)
    marks = membership.select(F.col("part").alias("tree_id"), "v", F.lit(1).alias("mark")).unionByName(part.select("tree_id", "v", F.lit(2).alias("mark")))
    return _shapes(edges, marks.unionByName(boundary.select(F.lit(TOP_TREE).alias("tree_id"), "v", F.lit(1).alias("mark"))))


def build_one_tree(graph: Graph, mode: str = "cube", block: int = BLOCK, prune: bool = True, order: str = "min_degree") -> Index:
    """One tree over the whole graph: for graphs that fit a task, and for the directed variant.

    ``order``: vertices go by least degree, or ``spread`` out over the graph.
    """
    edges = graph.edges.withColumn("tree_id", F.lit(0))
    marks = graph.vertices.select(F.lit(0).alias("tree_id"), "v", F.lit(1).alias("mark"))
    membership = staged(graph.vertices.select("v", F.lit(0).alias("part")), "membership")
    return _index(_built(edges, marks, graph, mode, block, prune, order), membership, None, graph, mode)


def build_index(graph: Graph, membership: DataFrame | None = None, mode: str = "cube", block: int = BLOCK, prune: bool = True) -> Index:
    """Two levels: a tree for every partition, boundary vertices on top, and one tree over all boundary vertices."""
    membership = staged((graph.vertices if membership is None else membership).select("v", "part"), "membership")
    boundary = staged(partition.boundary_vertices(graph, membership), "boundary")
    closure = staged(partition.boundary_closure(graph, membership, boundary, within=True), "closure")
    top = staged(partition.boundary_graph(graph, membership, boundary, closure), "boundary-graph")
    part = boundary.select("v", "part")
    cliques = top.join(part.toDF("u", "tree_id"), "u").join(part.toDF("v", "pv"), "v").where("tree_id = pv").select("tree_id", "u", "v", *graph.names)
    inner = partition.placed_edges(graph, membership).where("pu = pv").select(F.col("pu").alias("tree_id"), "u", "v", *graph.names)
    marks = membership.select(F.col("part").alias("tree_id"), "v", F.lit(1).alias("mark")).unionByName(part.select(F.col("part").alias("tree_id"), "v", F.lit(2).alias("mark")))
    every_edge = inner.unionByName(cliques).unionByName(top.select(F.lit(TOP_TREE).alias("tree_id"), "u", "v", *graph.names))
    every_mark = marks.unionByName(boundary.select(F.lit(TOP_TREE).alias("tree_id"), "v", F.lit(1).alias("mark")))
    return _index(_built(every_edge, every_mark, graph, mode, block, prune), membership, boundary, graph, mode)
