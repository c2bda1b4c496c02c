"""Near-duplicate vectors by a dual traversal of cover trees.

Vectors are scaled to length one, where a cosine of at least the threshold is
a distance of at most ``reach``. Equal vectors are one class. Classes are
dealt to shards, each a cover tree: nested levels whose radii halve, a node's
center being again a center below. Two trees (or one with itself) are walked
together: a pair of nodes goes if its centers are farther apart than both
covering radii and the reach allow, counts as linked throughout if even the
farthest descendants are within reach, and is split otherwise. Pairs of
single classes are decided by their cosine in double precision.

A task returns each class's number of links and a spanning forest of them,
never pairs; so groups of any size stay linear.

Edge cases: rows without id, null, zero or with null or non-finite
components link with nothing and are their own component (null without id);
shorter vectors count as padded with zeros; repeated ids are linked as the
copies they are; an empty table gives an empty result.

Scale: trees are built once and staged; pairs of shards whose roots are too
far apart are never formed; every task holds two shards of bounded size.
"""

from __future__ import annotations

import io
import itertools

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import common
from .components import components
from .vectors import sharded, stacked, usable

COSINE = 0.95
SHARD_ROWS = 8192
TRIED = 256  # points tried as centers at once
BLOCK = 1 << 20  # products held at once
GATHERED = 1 << 15  # pairs whose vectors are gathered at once
ROUGH = 1e-5  # above the error of single precision, which only preselects pairs
SLACK = 1e-6  # far above rounding, far below any radius


class CoverTree:
    """Arrays of nodes; node 0 is the root, a node's leaves are order[lo:hi]."""

    def __init__(self, x: np.ndarray):
        self.x = x
        self.point: list[int] = []
        self.radius: list[float] = []
        self.children: list[list[int]] = []
        self.lo: list[int] = []
        self.hi: list[int] = []
        self.order: list[int] = []
        if len(x):
            rows = np.arange(len(x))
            far = np.sqrt(np.maximum(0.0, 2 - 2 * (x @ x[0])))
            self._add(rows, 0, far, float(far.max(initial=0.0)))
        self.order_of = np.array(self.order, dtype=np.int64)

    def _add(self, rows: np.ndarray, point: int, far: np.ndarray, level: float) -> int:
        me = len(self.point)
        self.point.append(point)
        self.radius.append(max(float(far.max(initial=0.0)), SLACK) if len(rows) > 1 else 0.0)
        self.children.append([])
        self.lo.append(len(self.order))
        self.hi.append(0)
        if len(rows) == 1:
            self.order.append(int(rows[0]))
        elif far.max() <= SLACK:
            # Parallel vectors of different lengths: no level tells them apart.
            self.children[me] += [self._add(rows[i : i + 1], int(rows[i]), far[i : i + 1], 0.0) for i in range(len(rows))]
        else:
            half = level / 2
            while half > self.radius[me] / 2 and half > SLACK:
                half /= 2  # levels without a new center are skipped
            near = far <= half
            near |= rows == point
            self.children[me].append(self._add(rows[near], point, far[near], half))
            left = rows[~near]
            while len(left):
                # The next points are tried as centers together; one that an earlier one covers is none.
                tried = left[:TRIED]
                apart = np.sqrt(np.maximum(0.0, 2 - 2 * (self.x[left] @ self.x[tried].T)))
                apart[np.arange(len(tried)), np.arange(len(tried))] = 0.0
                close = apart <= half
                taken, centers = np.zeros(len(tried), bool), []
                for k in range(len(tried)):
                    if not taken[k]:
                        centers.append(k)
                        taken |= close[: len(tried), k]
                owner = close[:, centers].argmax(axis=1)
                owned = close[:, centers].any(axis=1)
                at = np.flatnonzero(owned)
                at = at[np.argsort(owner[at], kind="stable")]
                cuts = np.searchsorted(owner[at], np.arange(len(centers) + 1))
                for c, (lo, hi) in zip(centers, itertools.pairwise(cuts), strict=True):
                    mine = at[lo:hi]
                    self.children[me].append(self._add(left[mine], int(left[c]), apart[mine, c], half))
                left = left[~owned]
        self.hi[me] = len(self.order)
        return me

    def packed(self, ids: np.ndarray, many: np.ndarray) -> bytes:
        """The tree with its classes' ids and sizes as one blob of arrays."""
        out = io.BytesIO()
        kids = np.array([len(c) for c in self.children], dtype=np.int64)
        flat = np.array([k for c in self.children for k in c], dtype=np.int64)
        np.savez(out, x=self.x, ids=ids, many=many, point=self.point, radius=self.radius, lo=self.lo, hi=self.hi, order=self.order_of, kids=kids, flat=flat)
        return out.getvalue()


def unpacked(blob: bytes) -> tuple[CoverTree, np.ndarray, np.ndarray]:
    """Tree, ids and sizes from ``CoverTree.packed``."""
    saved = np.load(io.BytesIO(blob))
    t = CoverTree(np.empty((0, saved["x"].shape[1])))
    t.x, t.order_of = saved["x"], saved["order"]
    t.point, t.radius, t.lo, t.hi = (saved[c].tolist() for c in ("point", "radius", "lo", "hi"))
    t.children = [c.tolist() for c in np.split(saved["flat"], np.cumsum(saved["kids"])[:-1])]
    return t, saved["ids"], saved["many"]


def runs(keys: np.ndarray, values: np.ndarray) -> list[tuple[int, np.ndarray]]:
    """Each key with its values."""
    if not len(keys):
        return []
    order = np.argsort(keys, kind="stable")
    names, first = np.unique(keys[order], return_index=True)
    return list(zip(names.tolist(), np.split(values[order], first[1:]), strict=True))


class Forest:
    """Union of positions, with the smallest as root."""

    def __init__(self, n: int):
        self.up = np.arange(n)

    def root(self, i: int) -> int:
        while self.up[i] != i:
            self.up[i] = self.up[self.up[i]]
            i = self.up[i]
        return i

    def join(self, i: int, j: int) -> None:
        a, b = self.root(i), self.root(j)
        if a != b:
            self.up[max(a, b)] = min(a, b)


class Walk:
    """The dual traversal of two trees, or of one with itself."""

    def __init__(self, a: CoverTree, b: CoverTree, many_a: np.ndarray, many_b: np.ndarray, cosine: float):
        self.a, self.b, self.same, self.cosine = a, b, a is b, cosine
        self.reach = float(np.sqrt(2 - 2 * cosine))
        self.many = (many_a, many_b)
        self.links = (np.zeros(len(many_a), np.int64), np.zeros(len(many_b), np.int64) if not self.same else None)
        self.forest = Forest(len(many_a) + (0 if self.same else len(many_b)))
        self.shift = 0 if self.same else len(many_a)
        for t in (a, b):
            t.points, t.radii, t.short = np.array(t.point), np.array(t.radius), t.x.astype(np.float32)
        if self.same:
            self.within(0)
        else:
            self.between(np.array([0]), np.array([0]))

    def link(self, i: np.ndarray, j: np.ndarray) -> None:
        """Classes i of the first tree with classes j of the second, pair by pair."""
        other = self.links[0] if self.same else self.links[1]
        np.add.at(self.links[0], i, self.many[1][j])
        np.add.at(other, j, self.many[0][i])
        for p, q in zip(i.tolist(), (j + self.shift).tolist(), strict=True):
            self.forest.join(p, q)

    def all_linked(self, i: np.ndarray, j: np.ndarray) -> None:
        """Every class of i with every class of j."""
        other = self.links[0] if self.same else self.links[1]
        self.links[0][i] += self.many[1][j].sum()
        other[j] += self.many[0][i].sum()
        for q in (j + self.shift).tolist():
            self.forest.join(int(i[0]), q)
        for p in i.tolist():
            self.forest.join(p, int(j[0]) + self.shift)

    def within(self, node: int) -> None:
        stack = [node]
        while stack:
            n = stack.pop()
            kids = np.array(self.a.children[n], dtype=np.int64)
            if len(kids):
                self.between(kids, kids, upper=True)
                stack += [int(k) for k in kids if self.a.children[k]]

    def between(self, left: np.ndarray, right: np.ndarray, upper: bool = False) -> None:
        """All pairs of a node of ``left`` and one of ``right``; ``upper``: each pair of one list once."""
        stack = [(left, right, upper)]
        while stack:
            one, two, upper = stack.pop()
            lone, ltwo = self.a.radii[one] == 0, self.b.radii[two] == 0
            if lone.any() and not lone.all() or ltwo.any() and not ltwo.all():
                # Single classes apart from nodes with radii: the bulk is then decided by the reach alone.
                if upper:
                    stack += [(one[~lone], two[lone], False), (one[~lone], two[~lone], True), (one[lone], two[lone], True)]
                else:
                    stack += [(m, n, False) for m in (one[~lone], one[lone]) for n in (two[~ltwo], two[ltwo]) if len(m) and len(n)]
                continue
            step = max(1, BLOCK // max(1, len(two)))
            for at in range(0, len(one), step):
                part = one[at : at + step]
                rest = two[at:] if upper else two
                dots = self.a.short[self.a.points[part]] @ self.b.short[self.b.points[rest]].T
                ra, rb = self.a.radii[part], self.b.radii[rest]
                # d <= bound  <=>  dot >= 1 - bound^2 / 2
                bound = self.reach + SLACK
                if not (lone.any() and ltwo.any()):
                    bound = np.add.outer((ra + bound).astype(np.float32), rb.astype(np.float32))
                i, j = np.nonzero(dots >= (1 - bound * bound / 2 - ROUGH))
                if upper:
                    keep = j > i
                    i, j = i[keep], j[keep]
                if not len(i):
                    continue
                dot = np.empty(len(i))
                for k in range(0, len(i), GATHERED):
                    piece = slice(k, k + GATHERED)
                    dot[piece] = np.einsum("ij,ij->i", self.a.x[self.a.points[part[i[piece]]]], self.b.x[self.b.points[rest[j[piece]]]])
                far = np.sqrt(np.maximum(0.0, 2 - 2 * dot))
                spread = ra[i] + rb[j]
                keep = far <= spread + self.reach + SLACK
                i, j, dot, far, spread = i[keep], j[keep], dot[keep], far[keep], spread[keep]
                single = spread == 0
                hit = single & (dot >= self.cosine)
                if hit.any():
                    self.link(self.a.points[part[i[hit]]], self.b.points[rest[j[hit]]])
                p, q, total = part[i[~single]], rest[j[~single]], (far + spread)[~single]
                whole = total <= self.reach - SLACK
                for m, n in zip(p[whole].tolist(), q[whole].tolist(), strict=True):
                    self.all_linked(self.a.order_of[self.a.lo[m] : self.a.hi[m]], self.b.order_of[self.b.lo[n] : self.b.hi[n]])
                stack += self.split(p[~whole], q[~whole])

    def split(self, p: np.ndarray, q: np.ndarray) -> list[tuple[np.ndarray, np.ndarray, bool]]:
        """The next lists for pairs of nodes that are neither out nor linked throughout, joined where one node recurs."""
        deep_p, deep_q = self.a.radii[p] > 0, self.b.radii[q] > 0
        both = deep_p & deep_q
        out = [(np.array(self.a.children[m]), np.array(self.b.children[n]), False) for m, n in zip(p[both].tolist(), q[both].tolist(), strict=True)]
        only = deep_p & ~deep_q
        out += [(np.array(self.a.children[m]), many, False) for m, many in runs(p[only], q[only])]
        only = deep_q & ~deep_p
        return out + [(many, np.array(self.b.children[n]), False) for n, many in runs(q[only], p[only])]


def near_groups(rows: DataFrame, cosine: float = COSINE) -> DataFrame:
    """(vec_id, n_links, component_id, kept), a row a vector."""
    valid = usable(rows)
    length = F.sqrt(F.aggregate("v", F.lit(0.0), lambda s, x: s + x * x))
    valid = valid.withColumn("norm", length).where("norm > 0 and norm < double('infinity')")
    valid = valid.select("vec_id", F.transform("v", lambda x: x + F.lit(0.0)).alias("v"))  # minus zero is zero
    keyed = valid.select("vec_id", F.xxhash64("v").alias("k1"), F.xxhash64(F.lit(3), "v").alias("k2"), "v")
    grouped = keyed.groupBy("k1", "k2").agg(F.min("vec_id").alias("vec_id"), F.count("*").alias("many"), F.first("v").alias("v")).withColumn("norm", length)
    classes = common.staged(grouped.withColumn("v", F.transform("v", lambda x: x / F.col("norm"))).drop("norm"), "vector-classes")
    dim = int(classes.agg(F.max(F.size("v")).alias("d")).first()["d"] or 1)
    dealt, _ = sharded(classes.select("vec_id", "many", "v"), dim, SHARD_ROWS, "cover")

    def plant(pdf: pd.DataFrame) -> pd.DataFrame:
        t = CoverTree(stacked(pdf.v, dim))
        blob = t.packed(pdf.vec_id.to_numpy(), pdf.many.to_numpy())
        return pd.DataFrame({"shard": [pdf["shard"].iloc[0]], "radius": [t.radius[0]], "center": [t.x[t.point[0]].tolist()], "tree": [blob]})

    trees = common.staged(dealt.groupBy("shard").applyInPandas(plant, "shard int, radius double, center array<double>, tree binary"), "cover-trees")
    reach = float(np.sqrt(2 - 2 * cosine))
    root = lambda p: trees.select(F.col("shard").alias(p), F.col("radius").alias(f"{p}_radius"), F.col("center").alias(f"{p}_center"))
    dot = F.aggregate(F.zip_with("a_center", "b_center", lambda x, y: x * y), F.lit(0.0), lambda s, x: s + x)
    apart = F.sqrt(F.greatest(F.lit(0.0), 2 - 2 * dot))
    pairs = common.staged(root("a").join(root("b"), F.col("a") <= F.col("b")).where(apart <= F.col("a_radius") + F.col("b_radius") + reach + SLACK).select("a", "b"), "shard-pairs")

    def walk(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values("shard")
        a, ids, many_a = unpacked(pdf.tree.iloc[0])
        b, many_b = a, many_a
        if len(pdf) > 1:
            b, ids_b, many_b = unpacked(pdf.tree.iloc[1])
            ids = np.concatenate([ids, ids_b])
        w = Walk(a, b, many_a, many_b, cosine)
        links = w.links[0] if w.same else np.concatenate(w.links)
        some = np.flatnonzero(links)
        return pd.DataFrame({"vec_id": ids[some], "links": links[some], "root": [ids[w.forest.root(i)] for i in some]})

    ends = pairs.select("a", "b", F.explode(F.array_distinct(F.array("a", "b"))).alias("shard"))
    found = ends.join(trees.select("shard", "tree"), "shard").groupBy("a", "b").applyInPandas(walk, "vec_id long, links long, root long")
    found = common.staged(found, "vector-links")
    groups = components(found.select(F.col("vec_id").alias("a"), F.col("root").alias("b")))
    sums = found.groupBy("vec_id").agg(F.sum("links").alias("links"))
    per_class = classes.select("k1", "k2", "vec_id", "many").join(sums, "vec_id", "left").join(groups.withColumnRenamed("node", "vec_id"), "vec_id", "left")
    per_class = common.staged(
        per_class.select("k1", "k2", (F.coalesce("links", F.lit(0)) + F.col("many") - 1).alias("links"), F.coalesce("component", "vec_id").alias("component")), "class-links"
    )
    # Rows that take no part get no class; the others find theirs by the hashes of their vector.
    clean = F.col("vec_id").isNotNull() & F.col("embedding").isNotNull()
    v = F.transform("embedding", lambda x: x.cast("double") + F.lit(0.0))
    every = rows.select(F.col("vec_id").cast("long").alias("vec_id"), F.when(clean, F.xxhash64(v)).alias("k1"), F.when(clean, F.xxhash64(F.lit(3), v)).alias("k2"))
    joined = every.join(per_class, ["k1", "k2"], "left")
    component = F.when(F.col("vec_id").isNotNull(), F.coalesce("component", "vec_id"))
    return joined.select("vec_id", F.coalesce("links", F.lit(0)).cast("long").alias("n_links"), component.alias("component_id"), F.coalesce(F.col("vec_id") == component, F.lit(True)).alias("kept"))


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_groups(common.load(spark, sf_dir, "embeddings"))


def sql() -> str:
    return f"""
with recursive v as (select vec_id, list_transform(embedding, lambda x: x::double) v, sqrt(list_sum(list_transform(embedding, lambda x: x::double * x::double))) n from embeddings
  where embedding is not null and len(list_filter(embedding, lambda x: x is null or not isfinite(x))) = 0),
l as (select a.vec_id a, b.vec_id b from v a join v b on a.vec_id <> b.vec_id where a.n > 0 and b.n > 0
      and list_dot_product(a.v, b.v) / (a.n * b.n) >= {COSINE}),
r(node, seen) as (select vec_id, vec_id from embeddings union select r.node, l.b from r join l on l.a = r.seen),
c as (select node, min(seen) component_id from r group by node),
k as (select a, count(*) n from l group by a)
select vec_id, coalesce(n, 0)::bigint n_links, component_id, vec_id = component_id kept from c join embeddings on node = vec_id left join k on a = vec_id"""
