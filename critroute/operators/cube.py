"""Skyline cubes: path types, their cases, the smallest subspaces of a path, and reads of the cube.

A cube is the table of distinct skyline vectors of a pair with ``cuboids``,
the set of smallest subspaces in which a vector is undominated. A vector may
have several such subspaces; storing only the lowest level loses answers, so
that form is offered for comparison alone (``assign="one_level"``).
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .. import kernels
from . import dominance
from .space import criteria, sub_bits, subspaces, super_bits


def _has(bits: Column, i: int) -> Column:
    return F.shiftright(bits, i).bitwiseAND(F.lit(1)) == 1


def two_dim_bits(n: int) -> int:
    return sum(1 << i for i, m in enumerate(subspaces(n)) if m.bit_count() == 2)


def subspace_types(rows: DataFrame, keys: list[str], n: int) -> DataFrame:
    """(keys, vector, mask, type): dominated before indistinct before incomparable."""
    bits = dominance.dominated_bits(dominance.distinct_vectors(rows, keys, criteria(n)), keys, n)
    spread = bits.select(*keys, *criteria(n), "lost", "tied", F.posexplode(F.array(*[F.lit(m) for m in subspaces(n)])).alias("i", "mask"))
    kind = F.when(F.expr("shiftright(lost, i) & 1") == 1, "dominated").when(F.expr("shiftright(tied, i) & 1") == 1, "indistinct").otherwise("incomparable")
    return spread.select(*keys, *criteria(n), "mask", kind.alias("type"))


def path_case(rows: DataFrame, keys: list[str], n: int) -> DataFrame:
    """(keys, vector, path_case): I any incomparable pair of criteria, II all tied, III tied and dominated, IV all dominated; also whether the path is in the skyline."""
    bits = dominance.dominated_bits(dominance.distinct_vectors(rows, keys, criteria(n)), keys, n)
    two = F.lit(two_dim_bits(n))
    lost, tied = F.col("lost").bitwiseAND(two), F.col("tied").bitwiseAND(two)
    open_ = two.bitwiseXOR(lost.bitwiseOR(tied)) != 0
    only_tied = tied.bitwiseAND(F.bitwise_not(lost))
    case = F.when(open_, "I").when(lost == 0, "II").when(only_tied != 0, "III").otherwise("IV")
    whole = len(subspaces(n)) - 1
    return bits.select(*keys, *criteria(n), case.alias("path_case"), (~_has(F.col("lost"), whole)).alias("is_skyline"))


def derive_incomparable(types: DataFrame, keys: list[str], n: int) -> DataFrame:
    """Superspaces in which a path is known to be undominated, from the subspaces where it is incomparable."""
    names = criteria(n)
    known = types.where("type = 'incomparable'")
    masks = F.array(*[F.lit(m) for m in subspaces(n)])
    up = known.select(*keys, *names, "mask", F.explode(masks).alias("wide")).where(F.col("wide").bitwiseAND(F.col("mask")) == F.col("mask"))
    return up.select(*keys, *names, F.col("wide").alias("mask")).distinct()


def case_iv_test(rows: DataFrame, keys: list[str], n: int, strict: bool = False) -> DataFrame:
    """For paths that are dominated in all pairs of criteria: accepted if no single rival is in all their dominator sets.

    Rivals count if they are at most as large in a pair of criteria and differ
    somewhere; ``strict`` takes only dominating rivals, as the unsound reading does.
    """
    names = criteria(n)
    cases = path_case(rows, keys, n).where("path_case = 'IV'")
    distinct = dominance.distinct_vectors(rows, keys, names)
    rivals = distinct.select(*keys, *[F.col(c).alias(f"r_{c}") for c in names])
    mine = cases.select(*keys, *names, "is_skyline", *[F.col(c).alias(f"m_{c}") for c in names])
    le, lt = dominance.rel_masks("r_", "m_", n)
    pairs = mine.join(rivals, keys).withColumn("le", le).withColumn("lt", lt)
    counted = F.lit(0)
    two = [m for m in subspaces(n) if m.bit_count() == 2]
    for m in two:
        inside = F.col("le").bitwiseAND(F.lit(m)) == m
        counted = counted + F.when(inside & (F.col("lt").bitwiseAND(F.lit(m)) > 0) if strict else inside, 1).otherwise(0)
    everywhere = (counted == len(two)) & (F.col("lt") > 0)
    return pairs.groupBy(*keys, *names, "is_skyline").agg((~F.bool_or(everywhere)).alias("accepted"))


def _two_dim_cases(rows: DataFrame, keys: list[str], n: int, case: str) -> tuple[DataFrame, DataFrame]:
    """Distinct vectors, and those of one case, which pairs of criteria alone tell."""
    names = criteria(n)
    distinct = dominance.distinct_vectors(rows, keys, names)
    return distinct, path_case(distinct, keys, n).where(F.col("path_case") == case).select(*keys, *names)


def derive_tied(rows: DataFrame, keys: list[str], n: int) -> DataFrame:
    """(keys, vector, is_skyline) of the paths that are tied, and nowhere dominated, in every pair of criteria.

    Nothing beats such a path in a pair of criteria, so a rival that beat it in
    the whole space would beat it in some pair that holds the better criterion: it is in the skyline.
    """
    return _two_dim_cases(rows, keys, n, "II")[1].withColumn("is_skyline", F.lit(True))


def derive_partly_tied(rows: DataFrame, keys: list[str], n: int) -> DataFrame:
    """(keys, vector, is_skyline) of the paths that are tied in some pairs of criteria and dominated in all others.

    In a pair where the path is tied and undominated, only its partners there,
    equal in both criteria, can dominate it in the whole space; so the path is tested against those alone.
    """
    names = criteria(n)
    distinct, cases = _two_dim_cases(rows, keys, n, "III")
    bits = dominance.dominated_bits(distinct, keys, n).join(cases, [*keys, *names], "left_semi")
    two = [(i, m) for i, m in enumerate(subspaces(n)) if m.bit_count() == 2]
    open_ = F.coalesce(*[F.when(_has(F.col("tied"), i) & ~_has(F.col("lost"), i), F.lit(m)) for i, m in two])
    mine = bits.select(*keys, *names, open_.alias("pair"), *[F.col(c).alias(f"m_{c}") for c in names])
    at = lambda side: F.struct(*[F.when(F.col("pair").bitwiseAND(F.lit(1 << i)) > 0, F.col(f"{side}{c}")).alias(c) for i, c in enumerate(names)])
    rivals = distinct.select(*keys, *[F.col(c).alias(f"r_{c}") for c in names]).withColumn("pair", F.explode(F.array(*[F.lit(m) for _, m in two])))
    partners = rivals.withColumn("at", at("r_")).join(mine.withColumn("at", at("m_")), [*keys, "pair", "at"], "right")
    beaten = F.coalesce(dominance.dominates("r_", "m_", (1 << n) - 1), F.lit(False))
    return partners.groupBy(*keys, *names).agg((~F.bool_or(beaten)).alias("is_skyline"))


def exclusive_level(rows: DataFrame, keys: list[str], n: int) -> DataFrame:
    """(keys, vector, level): the smallest number of criteria in which a path is undominated."""
    return dominance.skyline_all(rows, keys, n).groupBy(*keys, *criteria(n)).agg(F.min(F.bit_count("mask")).cast("int").alias("level"))


def minimal_bits(lost: Column, n: int) -> Column:
    """The set of smallest subspaces outside ``lost``."""
    out = F.lit(0).cast("long")
    for i, m in enumerate(subspaces(n)):
        below = sub_bits(n, m) & ~(1 << i)
        smaller_found = lost.bitwiseAND(F.lit(below)) != F.lit(below) if below else F.lit(False)
        out = out + F.when(~_has(lost, i) & ~smaller_found, F.lit(1 << i)).otherwise(F.lit(0))
    return out.cast("long")


def cuberize(rows: DataFrame, keys: list[str], n: int, assign: str = "antichain", engine: str = "kernel", only_rooted: bool = False) -> DataFrame:
    """(keys, vector, cuboids): the distinct full-space skyline with each vector's smallest subspaces.

    ``kernel`` makes a pair's cube in numpy after one shuffle; ``sql`` from the
    bit sets of all rivals, with no Python.
    """
    names = criteria(n)
    distinct = dominance.distinct_vectors(rows, keys, names)
    keep = sum(1 << i for i, m in enumerate(subspaces(n)) if m & 1) if only_rooted else -1
    if engine == "sql":
        whole = len(subspaces(n)) - 1
        front = dominance.dominated_bits(distinct, keys, n).where(~_has(F.col("lost"), whole))
        bits = minimal_bits(F.col("lost").bitwiseOR(F.lit(~keep & ((1 << len(subspaces(n))) - 1))) if only_rooted else F.col("lost"), n)
        return front.select(*keys, *names, bits.alias("cuboids"))
    masks, one_level = subspaces(n), assign == "one_level"

    def kernel(table: pa.Table) -> pa.Table:
        v = kernels.matrix(table, names)
        good = kernels.undominated(v)
        kept = table.filter(pa.array(good))
        bits = kernels.cuboids(v[good], n, [m if keep >> i & 1 else 0 for i, m in enumerate(masks)] if only_rooted else masks, one_level)
        return kept.append_column("cuboids", pa.array(bits, pa.int64()))

    shape = ", ".join(f"{f.name} {f.dataType.simpleString()}" for f in distinct.schema) + ", cuboids long"
    return distinct.groupBy(*keys).applyInArrow(kernel, shape)


def cuboid(cube: DataFrame, keys: list[str], n: int, mask: int) -> DataFrame:
    """The skyline of a subspace, read from the cuboids within it."""
    held = cube.where(F.col("cuboids").bitwiseAND(F.lit(sub_bits(n, mask))) != 0)
    return dominance.skyline(held, keys, mask, "anti").select(*keys, *criteria(n))


def cube_check(rows: DataFrame, keys: list[str], n: int, assign: str = "antichain") -> DataFrame:
    """(mask, truth, lost): of each subspace's skyline projections, how many the cube does not give back."""
    cube = cuberize(rows, keys, n, assign)
    names = criteria(n)
    masks = F.array(*[F.struct(F.lit(m).alias("mask"), F.lit(sub_bits(n, m)).alias("within")) for m in subspaces(n)])
    cut = [F.when(F.col("mask").bitwiseAND(F.lit(1 << i)) > 0, F.col(c)).otherwise(F.lit(0)).alias(c) for i, c in enumerate(names)]
    held = cube.select(*keys, *names, "cuboids", F.inline(masks)).where(F.col("cuboids").bitwiseAND(F.col("within")) != 0).select("mask", *keys, *cut).distinct()
    truth = dominance.skyline_all(rows, keys, n).select("mask", *keys, *cut).distinct().withColumn("found", F.lit(1))
    both = truth.join(held.withColumn("in_cube", F.lit(1)), ["mask", *keys, *names], "left")
    return both.groupBy("mask").agg(F.count("*").alias("truth"), F.sum(F.when(F.col("in_cube").isNull(), 1).otherwise(0)).cast("long").alias("lost"))


def pair_boundary(rows: DataFrame, keys: list[str], i: str, j: str) -> DataFrame:
    """The box of a pair's skyline in two criteria: each least value with the other's value there."""
    least = lambda a, b: F.min(F.struct(a, b))
    got = rows.groupBy(*keys).agg(least(i, j).alias("by_i"), least(j, i).alias("by_j"))
    return got.select(*keys, F.col(f"by_i.{i}").alias("i_min"), F.col(f"by_j.{i}").alias("i_max"), F.col(f"by_j.{j}").alias("j_min"), F.col(f"by_i.{j}").alias("j_max"))


def cube_bound(rows: DataFrame, keys: list[str], n: int) -> DataFrame:
    """Per pair and criterion, the least and greatest value over the boxes of all pairs of criteria, and how many
    vectors lie above all upper bounds; such a vector may still be in the skyline, so this is a statistic, not a filter."""
    names = criteria(n)
    ends = [F.min(F.struct(F.col(a), F.col(b))).alias(f"_{a}_{b}") for a in names for b in names if a != b]
    got = rows.groupBy(*keys).agg(*ends)
    low = {c: F.col(f"_{c}_{[x for x in names if x != c][0]}.{c}") for c in names}
    high = {c: F.greatest(*[F.col(f"_{b}_{c}.{c}") for b in names if b != c], low[c]) for c in names}
    bound = got.select(*keys, *[low[c].alias(f"{c}_lo") for c in names], *[high[c].alias(f"{c}_hi") for c in names])
    over = F.lit(True)
    for c in names:
        over = over & (F.col(c) > F.col(f"{c}_hi"))
    counted = rows.select(*keys, *names).join(bound, keys).groupBy(*keys).agg(F.count_if(over).alias("above"))
    return bound.join(counted, keys)


def witness_filter(rows: DataFrame, keys: list[str], n: int, k: int = 4) -> DataFrame:
    """Rows that none of a pair's extreme vectors dominates; always keeps the skyline."""
    names = criteria(n)
    ends = rows.groupBy(*keys).agg(*[F.min(F.struct(F.col(c), *[F.col(x) for x in names if x != c])).alias(f"_e{i}") for i, c in enumerate(names[:k])])
    joined = rows.join(ends, keys)
    beaten = F.lit(False)
    for i in range(len(names[:k])):
        le, lt = F.lit(True), F.lit(False)
        for c in names:
            le, lt = le & (F.col(f"_e{i}.{c}") <= F.col(c)), lt | (F.col(f"_e{i}.{c}") < F.col(c))
        beaten = beaten | (le & lt)
    return joined.where(~beaten).select(*rows.columns)


def max_bits(n: int) -> int:
    """All subspaces."""
    return (1 << len(subspaces(n))) - 1


def supersets_pruned(cube: DataFrame, n: int) -> DataFrame:
    """Per vector: subspaces that need no test because a smaller one has been found."""
    pruned = F.lit(0).cast("long")
    for i, m in enumerate(subspaces(n)):
        pruned = pruned.bitwiseOR(F.when(_has(F.col("cuboids"), i), F.lit(super_bits(n, m) & ~(1 << i))).otherwise(F.lit(0)).cast("long"))
    return cube.withColumn("pruned", F.bit_count(pruned).cast("long"))


def brute_cuboids(v: np.ndarray, n: int) -> np.ndarray:
    """Smallest subspaces by definition; for tests."""
    out = []
    for p in v:
        found: list[int] = []
        for m in subspaces(n):
            cols = [k for k in range(n) if m >> k & 1]
            beaten = any((q[cols] <= p[cols]).all() and (q[cols] < p[cols]).any() for q in v)
            if not beaten and not any(f & m == f for f in found):
                found.append(m)
        out.append(sum(1 << subspaces(n).index(m) for m in found))
    return np.array(out)
