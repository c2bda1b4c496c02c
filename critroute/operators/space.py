"""Criteria spaces as bit masks.

The weight ``w`` is bit 0 and the costs ``c1..c4`` are bits 1 to 4. A subspace
is an integer mask with at least two bits unless said otherwise. A set of
subspaces is again an integer: bit i stands for the i-th subspace in the
order of ``subspaces(n)``, from small to large.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

CRITERIA = ("w", "c1", "c2", "c3", "c4")


def criteria(n: int) -> list[str]:
    """Column names of an n-dimensional space."""
    return list(CRITERIA[:n])


def columns_of(mask: int) -> list[str]:
    return [c for i, c in enumerate(CRITERIA) if mask >> i & 1]


def mask_of(names: list[str]) -> int:
    return sum(1 << CRITERIA.index(c) for c in names)


def subspaces(n: int, least: int = 2) -> list[int]:
    """All masks of at least ``least`` bits, by number of bits, then by value."""
    return sorted((m for m in range(1, 1 << n) if m.bit_count() >= least), key=lambda m: (m.bit_count(), m))


def rooted(n: int) -> list[int]:
    """Subspaces that hold the weight; queries never need others."""
    return [m for m in subspaces(n) if m & 1]


def index_of(n: int) -> dict[int, int]:
    """Bit position of each subspace in a set of subspaces."""
    return {m: i for i, m in enumerate(subspaces(n))}


def sub_bits(n: int, mask: int) -> int:
    """The set of all subspaces within ``mask``."""
    return sum(1 << i for m, i in index_of(n).items() if m & mask == m)


def super_bits(n: int, mask: int) -> int:
    """The set of all subspaces that contain ``mask``."""
    return sum(1 << i for m, i in index_of(n).items() if m & mask == mask)


def lattice(spaces: DataFrame, n: int) -> DataFrame:
    """``spaces`` (mask, ..) of at least two dimensions with their level and, a row each, the subspaces one smaller (child)."""
    bits = spaces.withColumn("level", F.bit_count("mask").cast("int")).where("level >= 2").withColumn("bit", F.explode(F.sequence(F.lit(0), F.lit(n - 1))))
    one = F.expr("cast(shiftleft(1, bit) as int)")
    return bits.where(F.col("mask").bitwiseAND(one) > 0).withColumn("child", F.col("mask").bitwiseXOR(one)).drop("bit")


def lattice_sql(spaces: str, n: int) -> str:
    return f"""
select m.*, bit_count(mask)::int as level, xor(mask, (1 << b)::int)::int child
from {spaces} m, (select unnest(range(0, {n}))::int b)
where bit_count(mask) >= 2 and (mask & (1 << b)) > 0"""


def constraint_groups(spaces: DataFrame) -> DataFrame:
    """``spaces`` (mask, ..) that limit a cost, with those costs (costs, n_costs), and as ``mask`` the space that answers them."""
    chosen = spaces.withColumn("costs", F.expr("cast(shiftright(mask, 1) as int)")).where("costs > 0")
    return chosen.withColumn("n_costs", F.bit_count("costs").cast("int")).withColumn("mask", F.expr("cast(shiftleft(costs, 1) | 1 as int)"))


def constraint_groups_sql(spaces: str) -> str:
    return f"select m.* replace (((mask >> 1 << 1) | 1)::int as mask), (mask >> 1)::int costs, bit_count(mask >> 1)::int n_costs from {spaces} m where (mask >> 1) > 0"


def mask_name(mask):
    """Column: the criteria of a mask, as in ``wc1c3``."""
    return F.concat(*[F.when(mask.bitwiseAND(F.lit(1 << i)) > 0, F.lit(c)).otherwise(F.lit("")) for i, c in enumerate(CRITERIA)])


def mask_name_sql(mask: str) -> str:
    return " || ".join(f"case when ({mask} & {1 << i}) > 0 then '{c}' else '' end" for i, c in enumerate(CRITERIA))
