"""Concatenation of path sets: sums, cubes of sums, entropy blocks, hop boxes and their pruning."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..session import staged
from . import cube, dominance
from .space import criteria, subspaces


def concat(left: DataFrame, right: DataFrame, n: int, extra: list[str] | None = None) -> DataFrame:
    """Paths src -> hop -> dst with summed criteria: an equi-join on the hop (and on ``extra`` columns)."""
    names, extra = criteria(n), extra or []
    a = left.select(*extra, "src", F.col("dst").alias("hop"), *[F.col(c).alias(f"a_{c}") for c in names])
    b = right.select(*extra, F.col("src").alias("hop"), "dst", *[F.col(c).alias(f"b_{c}") for c in names])
    return a.join(b, [*extra, "hop"]).select(*extra, "src", "dst", "hop", *[(F.col(f"a_{c}") + F.col(f"b_{c}")).alias(c) for c in names])


def concat_cube(left: DataFrame, right: DataFrame, n: int, method: str = "derived") -> DataFrame:
    """(mask, src, dst, hop, vector): subspace skylines of all sums.

    ``per_subspace`` adds up the sides' subspace skylines, one subspace after
    the other; ``derived`` makes all sums of the full-space skylines once and
    reads every subspace from the rivals' bit sets.
    """
    names, keys = criteria(n), ["src", "dst", "hop"]
    if method == "per_subspace":
        parts = None
        for m in subspaces(n):
            cut = [(F.col(c) if m >> i & 1 else F.lit(0).cast("long")).alias(c) for i, c in enumerate(names)]
            one = dominance.skyline(left.select("src", "dst", *cut).distinct(), ["src", "dst"], m, "anti")
            two = dominance.skyline(right.select("src", "dst", *cut).distinct(), ["src", "dst"], m, "anti")
            made = dominance.skyline(concat(one, two, n).distinct(), keys, m, "anti").select(F.lit(m).alias("mask"), *keys, *names)
            parts = made if parts is None else parts.unionByName(made)
        return parts
    sums = concat(left, right, n).distinct()
    full = dominance.skyline(sums, keys, (1 << n) - 1, "two_phase")
    every = dominance.skyline_all(full, keys, n)
    cut = [F.when(F.col("mask").bitwiseAND(F.lit(1 << i)) > 0, F.col(c)).otherwise(F.lit(0)).cast("long").alias(c) for i, c in enumerate(names)]
    return every.select("mask", *keys, *cut).distinct()


def dominator_lists(rows: DataFrame, keys: list[str], n: int) -> DataFrame:
    """(keys, vector, rank_<criterion>, marked): for each vector, rivals at most as large per criterion, and rivals so in two or more."""
    names = criteria(n)
    distinct = dominance.distinct_vectors(rows, keys, names)
    ranks = [(F.count("*").over(Window.partitionBy(*keys).orderBy(c).rangeBetween(Window.unboundedPreceding, 0)) - 1).alias(f"before_{c}") for c in names]
    listed = distinct.select(*keys, *names, *ranks)
    le, lt = dominance.rel_masks("r_", "m_", n)
    mine = distinct.select(*keys, *names, *[F.col(c).alias(f"m_{c}") for c in names])
    rivals = distinct.select(*keys, *[F.col(c).alias(f"r_{c}") for c in names])
    marks = mine.join(rivals, keys).groupBy(*keys, *names).agg(F.count_if((F.bit_count(le) >= 2) & (lt > 0)).alias("marked"))
    return listed.join(marks, [*keys, *names])


def entropy(n: int, log1p: bool = False) -> Column:
    """Sum of the criteria's logarithms."""
    return sum((F.log1p(c) if log1p else F.ln(c) for c in criteria(n)), F.lit(0.0))


def block_filter(rows: DataFrame, keys: list[str], n: int, k: int, seed: DataFrame | None = None) -> DataFrame:
    """Rows that none of the ``k`` vectors of least entropy of their keys dominates.

    With ``seed`` (keys, vector) the block comes from there. The skyline is
    always kept, since only true vectors discard others.
    """
    names = criteria(n)
    product = F.lit(1.0)
    for c in names:
        product = product * F.col(c).cast("double")  # its logarithm is the entropy; exact below 2^53, never too large
    order = Window.partitionBy(*keys).orderBy(product, *names)
    source = (seed if seed is not None else rows).select(*keys, *names).distinct()
    block = source.withColumn("_nth", F.row_number().over(order)).where(F.col("_nth") <= k)
    packed = block.groupBy(*keys).agg(F.collect_list(F.struct(*names)).alias("_block"))

    def beats(other: Column) -> Column:
        le, lt = F.lit(True), F.lit(False)
        for c in names:
            le, lt = le & (other[c] <= F.col(c)), lt | (other[c] < F.col(c))
        return le & lt

    return rows.join(packed, keys, "left").where(~F.exists(F.coalesce("_block", F.array().cast(packed.schema["_block"].dataType)), beats)).select(*rows.columns)


def hop_boxes(left: DataFrame, right: DataFrame, n: int) -> DataFrame:
    """(src, dst, hop, <c>_lo, <c>_hi): boxes of the sums over a hop, from the sides' least and greatest values."""
    names = criteria(n)
    ends = lambda df: df.groupBy("src", "dst").agg(*[F.min(c).alias(f"{c}_lo") for c in names], *[F.max(c).alias(f"{c}_hi") for c in names])
    a, b = ends(left).withColumnRenamed("dst", "hop"), ends(right).withColumnRenamed("src", "hop")
    b = b.toDF(*[c if c in ("hop", "dst") else f"r_{c}" for c in b.columns])
    both = a.join(b, "hop")
    return both.select("src", "dst", "hop", *[(F.col(f"{c}_{e}") + F.col(f"r_{c}_{e}")).alias(f"{c}_{e}") for c in names for e in ("lo", "hi")])


def hop_candidates(boxes: DataFrame, n: int, mask: int, rule: str = "box") -> DataFrame:
    """Hops whose box may hold a skyline sum of the subspace ``mask``.

    ``box``: gone if another hop's upper corner dominates the lower corner in
    the subspace itself. ``union2d``: a candidate only if it is one in some
    pair of criteria; that reading loses hops and is kept for comparison.
    """
    names = [c for i, c in enumerate(criteria(n)) if mask >> i & 1]
    keep = ["src", "dst", "hop"]

    def survivors(cols: list[str]) -> DataFrame:
        rivals = boxes.select(F.col("src").alias("_s"), F.col("dst").alias("_d"), *[F.col(f"{c}_hi").alias(f"_h_{c}") for c in cols])
        le, lt = F.lit(True), F.lit(False)
        for c in cols:
            le, lt = le & (F.col(f"_h_{c}") <= F.col(f"{c}_lo")), lt | (F.col(f"_h_{c}") < F.col(f"{c}_lo"))
        return boxes.join(rivals, (F.col("src") == F.col("_s")) & (F.col("dst") == F.col("_d")) & le & lt, "left_anti").select(*keep)

    if rule == "box":
        return survivors(names)
    parts = None
    for i, a in enumerate(names):
        for b in names[i + 1 :]:
            one = survivors([a, b])
            parts = one if parts is None else parts.unionByName(one)
    return parts.distinct()


def hop_cube(boxes: DataFrame, n: int, rule: str = "box") -> DataFrame:
    """(mask, src, dst, hop): candidate hops of every subspace."""
    parts = None
    for m in subspaces(n):
        one = hop_candidates(boxes, n, m, rule).select(F.lit(m).alias("mask"), "src", "dst", "hop")
        parts = one if parts is None else parts.unionByName(one)
    return parts


def concat_hops(left: DataFrame, right: DataFrame, n: int, order: str = "subspace", rule: str = "box") -> DataFrame:
    """(src, dst, vector): full-space skyline of all sums over all hops.

    ``hop``: sums and skyline of each hop, then of their union. ``subspace``:
    hops are pruned by their boxes first, and only candidates are added up.
    """
    full = (1 << n) - 1
    if order == "hop":
        per_hop = dominance.skyline(concat(left, right, n).distinct(), ["src", "dst", "hop"], full, "arrow")
        return dominance.skyline(per_hop.drop("hop").distinct(), ["src", "dst"], full, "arrow")
    good = hop_candidates(hop_boxes(left, right, n), n, full, rule)
    sums = concat(left, right, n).join(good, ["src", "dst", "hop"], "left_semi")
    return dominance.skyline(sums.drop("hop").distinct(), ["src", "dst"], full, "two_phase")


def clip(rows: DataFrame, limits: dict[str, int]) -> DataFrame:
    """Rows within all limits (criterion -> greatest value); costs add up, so a longer path never comes back within."""
    ok = F.lit(True)
    for c, k in limits.items():
        ok = ok & (F.col(c) <= k)
    return rows.where(ok)


def hop_witness(boxes: DataFrame, limits: dict[str, int], rule: str = "witness") -> DataFrame:
    """Hops (src, dst, hop, w_lo) that can hold the lightest path within the limits.

    ``witness``: gone if the lower corner is beyond a limit, or its weight is
    above the least weight of a hop whose upper corner is within all limits.
    ``box_clip``: boxes are cut at the limits and compared in the whole space;
    a cut corner is no path, so that reading loses answers and is for comparison.
    """
    low = clip(boxes.select("*", *[F.col(f"{c}_lo").alias(c) for c in limits]), limits).drop(*limits)
    if rule == "box_clip":
        names = ["w", *limits]
        cut = low.select(*[c for c in low.columns if c not in [f"{x}_hi" for x in limits]], *[F.least(f"{c}_hi", F.lit(k)).alias(f"{c}_hi") for c, k in limits.items()])
        rivals = cut.select(F.col("src").alias("_s"), F.col("dst").alias("_d"), *[F.col(f"{c}_hi").alias(f"_h_{c}") for c in names])
        le, lt = F.lit(True), F.lit(False)
        for c in names:
            le, lt = le & (F.col(f"_h_{c}") <= F.col(f"{c}_lo")), lt | (F.col(f"_h_{c}") < F.col(f"{c}_lo"))
        return cut.join(rivals, (F.col("src") == F.col("_s")) & (F.col("dst") == F.col("_d")) & le & lt, "left_anti").select("src", "dst", "hop", "w_lo")
    fits = F.lit(True)
    for c, k in limits.items():
        fits = fits & (F.col(f"{c}_hi") <= k)
    bound = F.min(F.when(fits, F.col("w_lo"))).over(Window.partitionBy("src", "dst"))
    return low.withColumn("_bound", bound).where("_bound is null or w_lo <= _bound").select("src", "dst", "hop", "w_lo")


def first_feasible(left: DataFrame, right: DataFrame, n: int, limits: dict[str, int]) -> DataFrame:
    """(src, dst, vector): the lexicographically least sum within the limits.

    The hop of least weight is summed first; of the others only those follow
    whose least weight does not exceed the answer it gave.
    """
    names, keys = criteria(n), ["src", "dst"]
    a, b = clip(left, limits), clip(right, limits)
    hops = hop_witness(hop_boxes(a, b, n), limits)
    nth = F.row_number().over(Window.partitionBy(*keys).orderBy("w_lo", "hop"))
    hops = staged(hops.withColumn("nth", nth), "hops")
    least = lambda df: df.groupBy(*keys).agg(F.min(F.struct(*names)).alias("best")).select(*keys, "best.*")
    summed = lambda some: clip(concat(a, b, n).join(some, ["src", "dst", "hop"], "left_semi"), limits)
    first = staged(least(summed(hops.where("nth = 1"))), "first")
    open_ = hops.where("nth > 1").join(first.select(*keys, F.col("w").alias("_w")), keys, "left").where("_w is null or w_lo <= _w")
    return least(first.unionByName(least(summed(open_))))


def hop_prune_2d(boxes: DataFrame, a: str, b: str) -> DataFrame:
    """Hops kept in two criteria by one sort and a running minimum of upper corners."""
    by = Window.partitionBy("src", "dst")
    ends = boxes.select("src", "dst", F.col(f"{a}_hi").alias("x"), F.col(f"{b}_hi").alias("y"), F.lit(None).cast("long").alias("hop"), F.lit(0).alias("kind"))
    starts = boxes.select("src", "dst", F.col(f"{a}_lo").alias("x"), F.col(f"{b}_lo").alias("y"), "hop", F.lit(1).alias("kind"))
    both = ends.unionByName(starts)
    upper = F.when(F.col("kind") == 0, F.col("y"))
    below = F.min(upper).over(by.orderBy("x").rangeBetween(Window.unboundedPreceding, -1))  # strictly left of the lower corner
    same = F.min(upper).over(by.orderBy("x").rangeBetween(0, 0))
    gone = F.coalesce(F.col("below") <= F.col("y"), F.lit(False)) | F.coalesce(F.col("same") < F.col("y"), F.lit(False))
    return both.withColumn("below", below).withColumn("same", same).where((F.col("kind") == 1) & ~gone).select("src", "dst", "hop")


def subspace_ranges(rows: DataFrame, keys: list[str], n: int) -> DataFrame:
    """(keys, <c>_lo, <c>_hi): ranges of each criterion, by which dominated subspaces are skipped."""
    names = criteria(n)
    return rows.groupBy(*keys).agg(*[F.min(c).alias(f"{c}_lo") for c in names], *[F.max(c).alias(f"{c}_hi") for c in names])


def subsets_pruned(rows: DataFrame, keys: list[str], n: int) -> DataFrame:
    """(keys, vector, pruned): subspaces that the rival dominating in most criteria rules out at once."""
    names = criteria(n)
    distinct = dominance.distinct_vectors(rows, keys, names)
    mine = distinct.select(*keys, *names, *[F.col(c).alias(f"m_{c}") for c in names])
    rivals = distinct.select(*keys, *[F.col(c).alias(f"r_{c}") for c in names])
    le, lt = dominance.rel_masks("r_", "m_", n)
    best = mine.join(rivals, keys).where(lt > 0).groupBy(*keys, *names).agg(F.max(F.struct(F.bit_count(le).alias("b"), le.alias("le"), lt.alias("lt"))).alias("top"))
    ruled = F.lit(0)
    for m in subspaces(n):
        ruled = ruled + F.when((F.col("top.le").bitwiseAND(F.lit(m)) == m) & (F.col("top.lt").bitwiseAND(F.lit(m)) > 0), 1).otherwise(0)
    return best.select(*keys, *names, ruled.cast("long").alias("pruned"))


__all__ = ["block_filter", "clip", "concat", "concat_cube", "concat_hops", "cube", "dominator_lists", "entropy", "first_feasible", "hop_boxes", "hop_candidates", "hop_cube", "hop_prune_2d", "hop_witness", "subsets_pruned", "subspace_ranges"]
