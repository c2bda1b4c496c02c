"""Constrained route queries on an index, as joins.

A query row is (qid, s, t, mask, k1..): limits on any subset of costs, null
for none; ``mask`` is the weight with the limited costs. The answer is the
lexicographic minimum of (w, limited costs) among feasible paths, which is
undominated in ``mask`` and so the same for every exact method.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..operators import dominance
from ..operators.labels import TOP_TREE, Index
from ..operators.space import criteria, sub_bits
from ..session import staged


def limits(n: int) -> list[str]:
    return [f"k{i}" for i in range(1, n)]


def with_mask(queries: DataFrame, n: int) -> DataFrame:
    """Adds ``mask``: the weight and the costs with a limit."""
    bits = sum((F.when(F.col(f"k{i}").isNotNull(), 1 << i).otherwise(0) for i in range(1, n)), F.lit(1))
    return queries.withColumn("mask", bits.cast("int"))


def _fits(n: int, row: str = "") -> Column:
    """All limited costs are within their limits."""
    ok = F.lit(True)
    for i in range(1, n):
        ok = ok & (F.col(f"k{i}").isNull() | (F.col(f"{row}c{i}") <= F.col(f"k{i}")))
    return ok


def _masked(n: int, prefix: str = "") -> list[Column]:
    """Criteria of the query's space; the others become zero, so skylines of all columns are skylines of the space."""
    return [F.when(F.col("mask").bitwiseAND(F.lit(1 << i)) > 0, F.col(f"{prefix}{c}")).otherwise(F.lit(0)).cast("long").alias(c) for i, c in enumerate(criteria(n))]


def _spaced(index: Index, pairs: DataFrame) -> DataFrame:
    """Adds ``_space``, in which a query reads the index, and ``_tree_mask``, the tree it reads."""
    # Without limits the smallest space that holds the weight answers.
    space = F.when(F.col("mask").bitwiseAND(F.lit(~1)) == 0, F.lit(3)).otherwise(F.col("mask")).cast("int")
    tree = space if index.mode == "multi" else F.lit((1 << index.n) - 1)
    return pairs.withColumn("_space", space).withColumn("_tree_mask", tree)


def _on(side: str, end: str) -> Column:
    return (F.col("tree_id") == F.col(f"{side}_ti")) & (F.col("_tree_mask") == F.col(f"{side}_tm")) & (F.col(end) == F.col(f"{side}_v"))


def hops(index: Index, pairs: DataFrame) -> DataFrame:
    """``pairs`` (tree_id, s, t, _tree_mask, ..) with each ``_hop``: their lowest common ancestor and its bag."""
    node = lambda p, c: index.tree.select(F.col("tree_id").alias(f"{p}_ti"), F.col("mask").alias(f"{p}_tm"), F.col("v").alias(f"{p}_v"), F.col(c).alias(f"_{p}"))
    gone = lambda p: [f"{p}_ti", f"{p}_tm", f"{p}_v"]
    met = pairs.join(node("as", "ancestors"), _on("as", "s")).drop(*gone("as")).join(node("at", "ancestors"), _on("at", "t")).drop(*gone("at"))
    met = met.withColumn("_lca", F.try_element_at(F.array_intersect("_as", "_at"), F.lit(-1))).where("_lca is not null").drop("_as", "_at")
    bags = met.join(node("bag", "bag"), _on("bag", "_lca")).drop(*gone("bag"))
    return bags.withColumn("_hop", F.explode(F.array_union("_bag", F.array("_lca")))).drop("_bag", "_lca")


def _legs(index: Index, rows: DataFrame, table: DataFrame, values: list[str]) -> DataFrame:
    """``rows`` of hops with the ``values`` of s -> hop (a_..) and hop -> t (b_..) from labels or their corners."""
    for side, end, way in (("a", "s", "out"), ("b", "t", "in")):
        own = table.where(F.col("dir") == way) if index.directed else table
        own = own.select(F.col("tree_id").alias(f"{side}_ti"), F.col("mask").alias(f"{side}_tm"), F.col("v").alias(f"{side}_v"), F.col("anc").alias(f"{side}_h"), *[F.col(c).alias(f"{side}_{c}") for c in values])
        rows = rows.join(own, _on(side, end) & (F.col("_hop") == F.col(f"{side}_h"))).drop(f"{side}_ti", f"{side}_tm", f"{side}_v", f"{side}_h")
    return rows


def hop_boxes(index: Index, rows: DataFrame) -> DataFrame:
    """``rows`` of hops with the box of their sums, <c>_lo and <c>_hi."""
    ends = [f"{c}_{e}" for c in criteria(index.n) for e in ("lo", "hi")]
    both = _legs(index, rows, index.corners, ends)
    return both.select(*rows.columns, *[(F.col(f"a_{c}") + F.col(f"b_{c}")).alias(c) for c in ends])


def leg_boxes(index: Index, pairs: DataFrame) -> DataFrame:
    """(tree_id, s, t, mask, <c>_lo, <c>_hi): of each pair the least criteria, and the upper corner of its lightest hop."""
    names, keys = criteria(index.n), ["tree_id", "s", "t", "mask"]
    boxes = hop_boxes(index, hops(index, _spaced(index, pairs.select(*keys).distinct())))
    return boxes.groupBy(*keys).agg(*[F.min(f"{c}_lo").alias(f"{c}_lo") for c in names], *[F.min_by(f"{c}_hi", "w_lo").alias(f"{c}_hi") for c in names])


def pair_paths(index: Index, rows: DataFrame, keep: list[str]) -> DataFrame:
    """All sums over ``rows`` of hops (tree_id, s, t, _hop, mask, limits, keep) that fit the limits.

    Output: keep, mask, limits and the summed criteria. Reading the cube, a
    leg uses only vectors with a cuboid within the query's space; legs are
    clipped by the limits before they are added.
    """
    n, names = index.n, criteria(index.n)
    both = _legs(index, rows, index.labels, [*names, "cuboids"])
    if index.mode == "cube":
        within = F.create_map(*[F.lit(x) for m in range(2, 1 << n) for x in (m, sub_bits(n, m))])
        both = both.withColumn("_bits", within[F.col("_space")]).where((F.col("a_cuboids").bitwiseAND(F.col("_bits")) != 0) & (F.col("b_cuboids").bitwiseAND(F.col("_bits")) != 0))
    both = both.where(_fits(n, "a_") & _fits(n, "b_"))
    sums = both.select(*keep, "mask", *limits(n), *[(F.col(f"a_{c}") + F.col(f"b_{c}")).alias(c) for c in names])
    return sums.where(_fits(n)).select(*keep, "mask", *limits(n), *_masked(n))


def _front(rows: DataFrame, keep: list[str], n: int) -> DataFrame:
    """Distinct undominated sums a key."""
    return dominance.by_key(rows.withColumn("_one", F.lit(1)), keep, criteria(n), first="_one").drop("_one")


def _placed(index: Index, queries: DataFrame) -> DataFrame:
    m = index.membership
    return queries.join(m.select(F.col("v").alias("s"), F.col("part").alias("ps")), "s").join(m.select(F.col("v").alias("t"), F.col("part").alias("pt")), "t")


def inner_hops(index: Index, placed: DataFrame) -> DataFrame:
    """Hops of the queries within a partition, with their boxes."""
    inside = placed.where("ps = pt").select("qid", "s", "t", "mask", *limits(index.n), F.col("ps").alias("tree_id"))
    return hop_boxes(index, hops(index, _spaced(index, inside)))


def chains(index: Index, placed: DataFrame) -> DataFrame:
    """(qid, s, t, mask, limits, ps, pt, b1, b2, boxes): ways of the queries across partitions over a boundary vertex of either side.

    Either end's legs that no path within the limits can take are left before the ends meet.
    """
    n, names, b = index.n, criteria(index.n), index.boundary
    across = placed.where("ps <> pt")
    ends = [f"{c}_{e}" for c in names for e in ("lo", "hi")]

    def side(p: str, start: str, stop: str, part: str) -> DataFrame:
        met = across.join(b.select(F.col("v").alias(p), F.col("part").alias(part)), part)
        asked = met.select(F.col(part).alias("tree_id"), F.col(start).alias("s"), F.col(stop).alias("t"), "mask")
        boxes = leg_boxes(index, asked).select(F.col("tree_id").alias(part), F.col("s").alias(start), F.col("t").alias(stop), "mask", *[F.col(c).alias(f"{p}_{c}") for c in ends])
        fits = F.lit(True)
        for i in range(1, n):
            fits = fits & (F.col(f"k{i}").isNull() | (F.col(f"{p}_c{i}_lo") <= F.col(f"k{i}")))
        return met.join(boxes, [part, start, stop, "mask"]).where(fits)

    first = side("b1", "s", "b1", "ps")
    last = side("b2", "b2", "t", "pt").select("qid", "b2", *[f"b2_{c}" for c in ends])
    both = staged(first.join(last, "qid"), "ends")
    middle = both.select(F.lit(TOP_TREE).alias("tree_id"), F.col("b1").alias("s"), F.col("b2").alias("t"), "mask")
    boxes = leg_boxes(index, middle).drop("tree_id").toDF("b1", "b2", "mask", *[f"m_{c}_lo" for c in names], *[f"m_{c}_hi" for c in names])
    sums = [(F.col(f"b1_{c}") + F.col(f"m_{c}") + F.col(f"b2_{c}")).alias(c) for c in ends]
    return both.join(boxes, ["b1", "b2", "mask"]).select("qid", "s", "t", "mask", *limits(n), "ps", "pt", "b1", "b2", *sums)


def promising(rows: DataFrame, n: int, witness: bool = True) -> DataFrame:
    """Hops or chains that can hold an answer, with ``nth``, their place a query by least weight.

    Left are those whose lower corner is beyond a limit and, with ``witness``,
    those whose least weight is above that of one whose upper corner fits all
    limits: its lightest path is feasible.
    """
    fits = rows.where(_fits_corner(n, "lo"))
    if not witness:
        return fits
    whole = Window.partitionBy("qid")
    bound = F.min(F.when(_fits_corner(n, "hi"), F.col("w_lo"))).over(whole)
    good = fits.withColumn("_bound", bound).where("_bound is null or w_lo <= _bound").drop("_bound")
    return good.withColumn("nth", F.row_number().over(whole.orderBy("w_lo", *[c for c in ("_hop", "b1", "b2") if c in rows.columns])))


def _fits_corner(n: int, end: str) -> Column:
    ok = F.lit(True)
    for i in range(1, n):
        ok = ok & (F.col(f"k{i}").isNull() | (F.col(f"c{i}_{end}") <= F.col(f"k{i}")))
    return ok


def _chain_paths(index: Index, rows: DataFrame) -> DataFrame:
    """(qid, mask, limits, vector): feasible sums over chains; the vertices of either boundary serve as hops."""
    n, ks = index.n, limits(index.n)
    walk = lambda asked, keep: pair_paths(index, hops(index, _spaced(index, asked)), keep)
    first = rows.select("qid", "s", F.col("b1").alias("t"), "b1", "mask", *ks, F.col("ps").alias("tree_id")).distinct()
    middle = rows.select("qid", "b1", "b2", F.col("b1").alias("s"), F.col("b2").alias("t"), "mask", *ks, F.lit(TOP_TREE).alias("tree_id"))
    last = rows.select("qid", "b2", F.col("b2").alias("s"), "t", "mask", *ks, F.col("pt").alias("tree_id")).distinct()

    def add(left: DataFrame, right: DataFrame, on: list[str], keep: list[str]) -> DataFrame:
        named = left.select(*[c for c in left.columns if c not in criteria(n)], *[F.col(c).alias(f"l_{c}") for c in criteria(n)])
        sums = [(F.col(f"l_{c}") + F.col(c)).alias(c) for c in criteria(n)]
        return named.join(right.drop("mask", *ks), on).select(*keep, "mask", *ks, *sums).where(_fits(n))

    one = _front(walk(first, ["qid", "b1"]), ["qid", "b1"], n)
    two = _front(add(one, walk(middle, ["qid", "b1", "b2"]), ["qid", "b1"], ["qid", "b2"]), ["qid", "b2"], n)
    return add(two, _front(walk(last, ["qid", "b2"]), ["qid", "b2"], n), ["qid", "b2"], ["qid"])


def candidate_paths(index: Index, queries: DataFrame) -> DataFrame:
    """(qid, mask, limits, vector): all feasible sums of queries inside and across partitions."""
    n, placed = index.n, staged(_placed(index, queries), "placed")
    inside = pair_paths(index, promising(inner_hops(index, placed), n, False), ["qid"])
    if index.boundary is None:
        return inside
    return inside.unionByName(_chain_paths(index, staged(promising(chains(index, placed), n, False), "chains")))


def best_paths(index: Index, queries: DataFrame) -> DataFrame:
    """(qid, vector): the lightest feasible sum of each query.

    Of every query the most promising hop or chain is summed first; of the
    others only those whose least weight does not exceed what it gave.
    """
    n, names, placed = index.n, criteria(index.n), staged(_placed(index, queries), "placed")
    parts = [(promising(inner_hops(index, placed), n), lambda rows: pair_paths(index, rows, ["qid"]))]
    if index.boundary is not None:
        parts.append((promising(chains(index, placed), n), lambda rows: _chain_paths(index, rows)))
    found = []
    for rows, paths in parts:
        rows = staged(rows, "promising")
        least = lambda df: df.groupBy("qid").agg(F.min(F.struct(*names)).alias("best")).select("qid", "best.*")
        first = staged(least(paths(rows.where("nth = 1"))), "first-answers")
        open_ = rows.where("nth > 1").join(first.select("qid", F.col("w").alias("_w")), "qid", "left").where("_w is null or w_lo <= _w").drop("_w")
        open_ = staged(open_, "open")
        found += [first, *([] if open_.isEmpty() else [least(paths(open_))])]
    out = found[0]
    for more in found[1:]:
        out = out.unionByName(more)
    return out


def pick_best(rows: DataFrame, queries: DataFrame, n: int) -> DataFrame:
    """(qid, w, c.., status): the lexicographic minimum of each query; limited costs only; null if nothing is feasible."""
    names = criteria(n)
    best = rows.groupBy("qid").agg(F.min(F.struct(*names)).alias("best"))
    joined = queries.select("qid", "mask").join(best, "qid", "left")
    shown = [F.when(F.col("mask").bitwiseAND(F.lit(1 << i)) > 0, F.col(f"best.{c}")).alias(c) for i, c in enumerate(names)]
    return joined.select("qid", *shown, F.when(F.col("best").isNull(), "infeasible").otherwise("ok").alias("status"))


def route(index: Index, queries: DataFrame) -> DataFrame:
    """Answers of a batch of flexible queries; one question asked often is answered once."""
    n, ks = index.n, limits(index.n)
    asked = staged(queries.select("s", "t", "mask", *ks).distinct().withColumn("qid", F.monotonically_increasing_id()), "asked")
    answers = pick_best(best_paths(index, asked), asked, n).withColumnRenamed("qid", "_no")
    same = F.lit(True)
    for c in ("s", "t", *ks):
        same = same & F.col(c).eqNullSafe(F.col(f"_{c}"))
    named = asked.select(F.col("qid").alias("_no"), *[F.col(c).alias(f"_{c}") for c in ("s", "t", *ks)]).join(answers, "_no")
    return queries.select("qid", "s", "t", *ks).join(named, same).select("qid", *criteria(n), "status")


def route_fixed(index: Index, queries: DataFrame, group: dict[int, int]) -> DataFrame:
    """All queries under the same limits: cost number -> limit."""
    fixed = queries.select("qid", "s", "t", *[F.lit(group.get(i)).cast("long").alias(f"k{i}") for i in range(1, index.n)])
    return route(index, with_mask(fixed, index.n))


def route_skyline(index: Index, queries: DataFrame) -> DataFrame:
    """(qid, vector): all undominated feasible options in each query's space."""
    return _front(candidate_paths(index, queries), ["qid"], index.n).select("qid", "mask", *criteria(index.n))


def route_from_paths(paths: DataFrame, queries: DataFrame, n: int) -> DataFrame:
    """Answers from a table of skyline paths (src, dst, vector)."""
    joined = queries.join(paths, (F.col("s") == F.col("src")) & (F.col("t") == F.col("dst"))).where(_fits(n)).select("qid", "mask", *limits(n), *_masked(n))
    return pick_best(joined, queries, n)
