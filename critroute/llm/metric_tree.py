"""Exact top-k inner products by best-first search of M-trees.

Components become integers, floor(256 x). With one more component that gives
all vectors the same length, a larger inner product is a smaller Euclidean
distance, so the M-tree's metric bounds hold for inner products. Vectors are
dealt to shards; each shard is one tree of pages. A routing entry keeps its
center, covering radius and distance to the parent's center; a leaf page also
keeps its entries' distances to the page's center. A search opens pages in
order of their least possible distance and stops when that cannot beat the
k-th best; stored distances spare computations by the triangle inequality.

Edge cases: rows without id, null, or with null or non-finite components
take no part; shorter vectors count as padded with zeros; a query never
meets its own id; ties go to the smaller id; repeated rows are candidates
each; an empty table gives an empty result.

Scale: pages are built once and staged. Each query first searches the shard
that holds it, so its row meets one tree, and carries that bound to all
others. Shards are joined into groups of bounded size and queries into blocks
of bounded size; a (group, block) is a task of bounded memory. A query goes to
the groups with a root's ball within its bound, so it travels once a group and
a page once a block, never once a shard and query. A task walks each tree with
all its queries at once and returns at most k rows a query.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from . import common
from .vectors import sharded, stacked, usable

SCALE, TOP = 256, 5
SHARD_ROWS, PAGE, FANOUT = 8192, 128, 8
#: Most queries of a block, shards of a group, and queries that walk a tree at once.
BLOCK, GROUP, WALK = 65_536, 32, 4096
#: Integers that single precision and 16 bits hold exactly.
SINGLE, SHORT = 1 << 24, 1 << 15


def build(ids: np.ndarray, x: np.ndarray) -> list[dict]:
    """Pages of an M-tree, the root first; children come after their parents."""
    nodes: list[dict] = []
    todo: list[tuple[np.ndarray, int, np.ndarray | None]] = [(np.arange(len(ids)), -1, None)]
    while todo:
        rows, parent, above = todo.pop()
        center = x[rows].mean(axis=0)
        far = np.sqrt(((x[rows] - center) ** 2).sum(axis=1))
        to_parent = float(np.sqrt(((center - above) ** 2).sum())) if above is not None else 0.0
        me = len(nodes)
        nodes.append({"node": me, "parent": parent, "center": center, "radius": float(far.max()), "to_parent": to_parent, "ids": [], "dist": [], "flat": []})
        if len(rows) <= PAGE:
            order = np.argsort(far, kind="stable")
            nodes[me] |= {"ids": ids[rows[order]], "dist": far[order], "flat": x[rows[order], :-1].reshape(-1)}
            continue
        seeds = x[rows[np.linspace(0, len(rows) - 1, FANOUT).astype(int)]]
        nearest = ((x[rows][:, None, :] - seeds[None]) ** 2).sum(axis=2).argmin(axis=1)
        parts = [rows[nearest == k] for k in range(FANOUT)]
        parts = [p for p in parts if len(p)]
        if len(parts) == 1:  # equal vectors: any cut is as good
            parts = np.array_split(rows, FANOUT)
        todo += [(p, me, center) for p in reversed(parts)]
    return nodes


class Best:
    """The k best (score, id) of each query so far, and the least score that may still enter."""

    def __init__(self, own: np.ndarray, limit: np.ndarray, k: int):
        self.own, self.k, self.bound = own, k, limit.astype(float)
        self.query, self.score, self.ids = (np.empty(0, np.int64) for _ in range(3))

    def add(self, query: np.ndarray, score: np.ndarray, ids: np.ndarray) -> None:
        other = ids != self.own[query]
        query, score, ids = query[other], score[other].astype(np.int64), ids[other]
        if not len(query):
            return
        query, score, ids = (np.concatenate(p) for p in ((self.query, query), (self.score, score), (self.ids, ids)))
        order = np.lexsort((ids, -score, query))
        query, score, ids = query[order], score[order], ids[order]
        first = np.flatnonzero(np.r_[True, query[1:] != query[:-1]])
        nth = np.arange(len(query)) - np.repeat(first, np.diff(np.r_[first, len(query)]))
        kept, last = nth < self.k, nth == self.k - 1
        self.bound[query[last]] = np.maximum(self.bound[query[last]], score[last])
        self.query, self.score, self.ids = query[kept], score[kept], ids[kept]


class Tree:
    """Pages of one shard, ready to be searched."""

    def __init__(self, pages: pd.DataFrame, dim: int, level: float):
        pages = pages.sort_values("node")
        self.level, self.exact = level, np.float32 if level < SINGLE else np.float64
        self.center = stacked(pages.center, dim + 1)
        self.radius, self.to_parent = pages.radius.to_numpy(), pages.to_parent.to_numpy()
        self.ids = [np.asarray(i, np.int64) for i in pages.ids]
        self.dist = [np.asarray(d) for d in pages.dist]
        self.rows = [np.asarray(f).reshape(len(i), -1).astype(self.exact) if len(i) else None for f, i in zip(pages.flat, pages.ids, strict=True)]
        self.children: list[list[int]] = [[] for _ in self.ids]
        for k, p in enumerate(pages.parent):
            if p >= 0:
                self.children[p].append(k)
        self.children = [np.array(c, dtype=np.int64) for c in self.children]

    def search(self, q: np.ndarray, at: np.ndarray, best: Best) -> None:
        """Adds to ``best`` what this shard holds for the queries ``at``, rows of ``q``; a page is met by all queries that it may serve."""
        long, exact = q[at], q[at].astype(self.exact)
        square = (long**2).sum(axis=1)
        slack = 1e-6 + 1e-6 * np.sqrt(square + self.level)  # of distances made from squares

        def reach(some: np.ndarray) -> np.ndarray:
            return np.sqrt(np.maximum(0.0, square[some] + self.level - 2 * best.bound[at[some]])) + slack[some]

        def away(some: np.ndarray, nodes: np.ndarray) -> np.ndarray:
            c = self.center[nodes]
            return np.sqrt(np.maximum(0.0, square[some, None] + (c**2).sum(axis=1) - 2 * long[some] @ c[:, :-1].T))

        every = np.arange(len(at))
        open_ = [(0, every, away(every, np.zeros(1, np.int64))[:, 0])]
        while open_:
            node, some, d = open_.pop()
            within = reach(some)
            live = d - self.radius[node] <= within
            if not live.any():
                continue
            some, d, within = some[live], d[live], within[live]
            if len(self.ids[node]):
                dist = self.dist[node]
                lo, hi = np.searchsorted(dist, (d - within).min()), np.searchsorted(dist, (d + within).max(), "right")
                score = exact[some] @ self.rows[node][lo:hi].T
                i, j = np.nonzero(score >= best.bound[at[some], None].astype(self.exact))
                best.add(at[some[i]], score[i, j], self.ids[node][lo + j])
            else:
                kids = self.children[node]
                near = np.abs(d[:, None] - self.to_parent[kids]) - self.radius[kids] <= within[:, None]
                kids, near = kids[near.any(axis=0)], near[:, near.any(axis=0)]
                far = away(some, kids)
                # The nearest child is opened first.
                open_ += [(int(kids[k]), some[near[:, k]], far[near[:, k], k]) for k in np.argsort(-far.mean(axis=0)) if near[:, k].any()]


def searched(pages: pd.DataFrame, queries: pd.DataFrame, dim: int, level: float, k: int, home: bool) -> pd.DataFrame:
    """(query_id, vec_id, score, from_shard): what the trees of ``pages`` hold for ``queries``, in their own shard or in all others."""
    out: list[tuple[np.ndarray, ...]] = []
    trees = [(int(shard), Tree(p, dim, level)) for shard, p in pages.groupby("shard")] if len(queries) else []
    for begin in range(0, len(queries) if trees else 0, WALK):
        some = queries.iloc[begin : begin + WALK]
        q, own, shards = stacked(some.v, dim), some.query_id.to_numpy(np.int64), some["shard"].to_numpy()
        limit = some["limit"].to_numpy(float).copy()
        for shard, tree in trees:
            best = Best(own, limit, k)
            at = np.flatnonzero((shards == shard) == home)
            if len(at):
                tree.search(q, at, best)
                limit = best.bound
                out.append((own[best.query], best.ids, best.score, np.full(len(best.ids), shard)))
    merged = [np.concatenate(p) for p in zip(*out, strict=True)] if out else [np.empty(0, np.int64)] * 4
    return pd.DataFrame(dict(zip(["query_id", "vec_id", "score", "from_shard"], merged, strict=True)))


def nearest_by_product(rows: DataFrame, is_query, k: int = TOP, scale: int = SCALE) -> DataFrame:
    """(query_id, rank, vec_id, score) for the rows that satisfy ``is_query``, against all rows."""
    valid = usable(rows, scale)
    length = F.aggregate("v", F.lit(0.0), lambda s, x: s + x * x)
    facts = valid.agg(F.max(F.size("v")).alias("dim"), F.max(length).alias("level")).first()
    dim, level = int(facts["dim"] or 1), float(facts["level"] or 0.0)
    dealt, shards = sharded(valid, dim, SHARD_ROWS, "mtree")

    small = level < SHORT**2
    whole = "array<smallint>" if small else "array<double>"

    def pages(pdf: pd.DataFrame) -> pd.DataFrame:
        x = stacked(pdf.v, dim)
        x = np.hstack([x, np.sqrt(np.maximum(0.0, level - (x**2).sum(axis=1)))[:, None]])
        out = pd.DataFrame(build(pdf.vec_id.to_numpy(), x))
        out["flat"] = [np.asarray(f, np.int16 if small else float) for f in out.flat]
        return out.assign(shard=pdf["shard"].iloc[0])[["shard", "node", "parent", "center", "radius", "to_parent", "ids", "dist", "flat"]]

    shape = f"shard int, node int, parent int, center array<double>, radius double, to_parent double, ids array<long>, dist array<double>, flat {whole}"
    tree = common.staged(dealt.groupBy("shard").applyInPandas(pages, shape), "mtree-pages")
    asked = dealt.where(is_query).select(F.col("vec_id").alias("query_id"), F.col("v").cast(whole).alias("v"), "shard").distinct()
    asked = common.staged(asked, "mtree-queries")
    found_shape = "query_id long, vec_id long, score long, from_shard int"
    least = F.lit(float("-inf"))
    own = lambda p, q: searched(p, q, dim, level, k, True)
    first = tree.groupBy("shard").cogroup(asked.withColumn("limit", least).groupBy("shard"))
    home = common.staged(first.applyInPandas(own, found_shape), "mtree-home")
    bound = home.groupBy("query_id").agg(F.count("*").alias("n"), F.min("score").alias("low"))
    bound = bound.select("query_id", F.when(F.col("n") >= k, F.col("low").cast("double")).otherwise(least).alias("limit"))
    # A group is asked only if the ball of one of its roots reaches within the distance of the bound.
    roots = tree.where("node = 0").select("shard", "center", "radius").toPandas()  # one row a shard
    number, center, radius = roots["shard"].to_numpy(), stacked(roots.center, dim + 1), roots.radius.to_numpy()
    joined = max(1, min(GROUP, shards // (4 * rows.sparkSession.sparkContext.defaultParallelism)))

    @F.pandas_udf("array<int>")
    def groups(v: pd.Series, limit: pd.Series, mine: pd.Series) -> pd.Series:
        out: list[np.ndarray] = []
        for at in range(0, len(v), 512):
            q, some = stacked(v[at : at + 512], dim), slice(at, at + 512)
            square = (q**2).sum(axis=1)
            reach = np.sqrt(np.maximum(0.0, square + level - 2 * limit.to_numpy()[some])) + 1e-6 + 1e-6 * np.sqrt(square + level)
            gap = np.sqrt(np.maximum(0.0, square[:, None] + (center**2).sum(axis=1) - 2 * q @ center[:, :-1].T))
            near = (gap - radius <= reach[:, None]) & (number != mine.to_numpy()[some, None])
            out += [np.unique(number[n] // joined).astype(np.int32) for n in near]
        return pd.Series(out, dtype=object)

    blocks = max(1, -(-asked.count() // BLOCK))
    block = F.pmod(F.xxhash64("query_id"), F.lit(blocks)).cast("int")
    others = asked.join(bound, "query_id", "left").withColumn("limit", F.coalesce("limit", least))
    others = others.select("query_id", "v", "limit", "shard", block.alias("block"), F.explode(groups("v", "limit", "shard")).alias("group"))
    others = common.staged(others, "mtree-asked")
    asking = others.select(F.col("group").alias("_group"), F.col("block").alias("_block")).distinct()
    place = F.expr(f"shard div {joined}").cast("int")
    copies = tree.join(F.broadcast(asking), place == F.col("_group")).select(*tree.columns, F.col("_group").alias("group"), F.col("_block").alias("block"))  # pages go to blocks that ask for them
    rest = lambda p, q: searched(p, q, dim, level, k, False)
    met = copies.groupBy("group", "block").cogroup(others.groupBy("group", "block")).applyInPandas(rest, found_shape)
    order = Window.partitionBy("query_id").orderBy(F.desc("score"), "vec_id", "from_shard")
    ranked = home.unionByName(met).withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= k)
    return ranked.select("query_id", "rank", "vec_id", "score")


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return nearest_by_product(common.load(spark, sf_dir, "embeddings"), F.col("vec_id") % 50 == 0)


def sql() -> str:
    return f"""
with v as (select vec_id, list_transform(embedding, lambda x: floor({SCALE} * x::double)::bigint) v from embeddings
  where embedding is not null and vec_id is not null and len(list_filter(embedding, lambda x: x is null or not isfinite(x))) = 0),
p as (select q.vec_id query_id, c.vec_id vec_id, list_sum(list_transform(list_zip(q.v, c.v), lambda z: z[1] * z[2]))::bigint score
      from v q join v c on q.vec_id <> c.vec_id where q.vec_id % 50 = 0),
r as (select *, row_number() over (partition by query_id order by score desc, vec_id) rank from p)
select query_id, rank::int rank, vec_id, score from r where rank <= {TOP}"""
