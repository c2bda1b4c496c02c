"""Dominance and skylines as DataFrame expressions and plans.

A row dominates another in a space if it is at most as large in every
criterion of the space and smaller in one. ``le`` and ``lt`` masks of a pair
hold all spaces at once: the pair's dominated spaces are the masks S with
S within ``le`` and S meeting ``lt``.

``skyline`` offers four plans with one result. ``two_phase`` is the one for
large groups: rows of a key are salted, each salt keeps its own skyline, and
the skyline of those unions is exact because dominance is transitive.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .. import kernels
from .space import columns_of, criteria, subspaces

SALTS = 8


def _pick(side: str, name: str) -> Column:
    return F.col(f"{side}{name}")


def dominates(a: str, b: str, mask: int) -> Column:
    """The row with column prefix ``a`` dominates the row with prefix ``b`` in the space ``mask``."""
    names = columns_of(mask)
    no_worse, better = F.lit(True), F.lit(False)
    for c in names:
        no_worse = no_worse & (_pick(a, c) <= _pick(b, c))
        better = better | (_pick(a, c) < _pick(b, c))
    return no_worse & better


def rel_masks(a: str, b: str, n: int) -> tuple[Column, Column]:
    """(le, lt): bits of the criteria in which ``a`` is at most, and below, ``b``."""
    bits = lambda test: sum((F.when(test(c), 1 << i).otherwise(0) for i, c in enumerate(criteria(n))), F.lit(0))
    return bits(lambda c: _pick(a, c) <= _pick(b, c)), bits(lambda c: _pick(a, c) < _pick(b, c))


def rel_masks_sql(a: str, b: str, n: int) -> tuple[str, str]:
    bits = lambda op: " + ".join(f"case when {a}.{c} {op} {b}.{c} then {1 << i} else 0 end" for i, c in enumerate(criteria(n)))
    return bits("<="), bits("<")


def dominates_sql(a: str, b: str, names: list[str]) -> str:
    no_worse = " and ".join(f"{a}.{c} <= {b}.{c}" for c in names)
    better = " or ".join(f"{a}.{c} < {b}.{c}" for c in names)
    return f"({no_worse} and ({better}))"


def pair_type(a: str, b: str, mask: int) -> Column:
    """How ``a`` stands to ``b`` in a space: dominates, dominated, indistinct or incomparable."""
    equal = F.lit(True)
    for c in columns_of(mask):
        equal = equal & (_pick(a, c) == _pick(b, c))
    return F.when(equal, "indistinct").when(dominates(a, b, mask), "dominates").when(dominates(b, a, mask), "dominated").otherwise("incomparable")


def distinct_vectors(df: DataFrame, keys: list[str], names: list[str]) -> DataFrame:
    """One row per key and vector."""
    return df.select(*keys, *names).distinct()


def skyline(df: DataFrame, keys: list[str], mask: int, method: str = "two_phase") -> DataFrame:
    """Rows of ``df`` that no row of the same keys dominates in the space ``mask``; ties stay.

    ``anti``: left anti join on the keys with dominance as its condition.
    ``hof``: rows of a key as an array, filtered against itself.
    ``arrow``: the numpy kernel over rows sorted by key.
    ``two_phase``: the kernel for each salt of a key, then for the key.
    """
    names = columns_of(mask)
    if method == "anti":
        rivals = df.select(*[F.col(k).alias(f"_k_{k}") for k in keys], *[F.col(c).alias(f"_r_{c}") for c in names]).distinct()
        mine = df.select("*", *[F.col(c).alias(f"_m_{c}") for c in names])
        same = F.lit(True)
        for k in keys:
            same = same & F.col(k).eqNullSafe(F.col(f"_k_{k}"))
        return mine.join(rivals, same & dominates("_r_", "_m_", mask), "left_anti").drop(*[f"_m_{c}" for c in names])
    if method == "hof":
        packed = df.groupBy(*keys).agg(F.collect_list(F.struct(*[c for c in df.columns if c not in keys])).alias("rows"))

        def beaten(row: Column) -> Column:
            def beats(other: Column) -> Column:
                no_worse, better = F.lit(True), F.lit(False)
                for c in names:
                    no_worse, better = no_worse & (other[c] <= row[c]), better | (other[c] < row[c])
                return no_worse & better

            return F.exists("rows", beats)

        kept = packed.select(*keys, F.inline(F.filter("rows", lambda r: ~beaten(r))))
        return kept.select(*df.columns)
    if method in ("arrow", "two_phase"):
        if method == "two_phase":
            salted = df.withColumn("_salt", F.pmod(F.xxhash64(*names), F.lit(SALTS)))
            df = by_key(salted, [*keys, "_salt"], names).drop("_salt")
        return by_key(df, keys, names)
    raise ValueError(f"no skyline method {method}")


def by_key(df: DataFrame, keys: list[str], names: list[str], first: str | None = None) -> DataFrame:
    """Undominated rows of each key, in one pass over rows sorted by key.

    Batches hold many keys, so a key costs no call of its own; a key that goes
    on over batches is reduced to its skyline so far. Equal rows stay; with
    ``first`` only the one with the largest value of that column does.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: pa.Table | None = None

        def reduced(table: pa.Table) -> tuple[pa.Table, int]:
            """Kept rows, and the place from which the last key's rows stand."""
            codes = np.column_stack([table.column(k).combine_chunks().dictionary_encode().indices.fill_null(-1).to_numpy() for k in keys]) if keys else np.zeros((table.num_rows, 1))
            cuts = np.flatnonzero(np.concatenate([[True], (codes[1:] != codes[:-1]).any(axis=1), [True]]))
            v = kernels.matrix(table, names)
            keep = kernels.undominated_in_groups(v, cuts)
            if first:
                again = np.concatenate([[False], (v[1:] == v[:-1]).all(axis=1)])
                again[cuts[:-1]] = False
                keep &= ~again
            return table.filter(pa.array(keep)), int(keep[: cuts[-2]].sum())

        for batch in batches:
            table = pa.Table.from_batches([batch])
            table = table if held is None else pa.concat_tables([held, table])
            if table.num_rows:
                kept, at = reduced(table.combine_chunks())
                yield from kept.slice(0, at).to_batches()
                held = kept.slice(at)
        if held is not None:
            yield from held.to_batches()

    order = [*keys, *names, F.col(first).desc()] if first else keys
    placed = df.repartition(*keys) if keys else df.coalesce(1)
    return placed.sortWithinPartitions(*order).mapInArrow(run, df.schema)


def skyline_sql(table: str, keys: list[str], names: list[str], extra: str = "") -> str:
    """Undominated rows of a DuckDB relation."""
    same = " and ".join([f"r.{k} = m.{k}" for k in keys] or ["true"])
    return f"select m.* from {table} m where not exists (select 1 from {table} r where {same} and {dominates_sql('r', 'm', names)}{extra})"


def skyline2(df: DataFrame, keys: list[str], a: str, b: str) -> DataFrame:
    """Two criteria: one sort and a running minimum; ties stay."""
    by = Window.partitionBy(*keys)
    before = by.orderBy(a).rangeBetween(Window.unboundedPreceding, -1)
    same = by.orderBy(a).rangeBetween(0, 0)
    marked = df.withColumn("_before", F.min(b).over(before)).withColumn("_least", F.min(b).over(same))
    return marked.where((F.col(b) == F.col("_least")) & (F.col("_before").isNull() | (F.col(b) < F.col("_before")))).drop("_before", "_least")


def skyline_all(df: DataFrame, keys: list[str], n: int) -> DataFrame:
    """(mask, keys, vector): the skylines of all subspaces, from one pass of the rivals.

    The masks of all rivals of a row are turned into the set of subspaces in
    which the row is dominated, by one bit aggregation a row.
    """
    names = criteria(n)
    rows = distinct_vectors(df, keys, names)
    lost = dominated_bits(rows, keys, n)
    masks = F.array(*[F.lit(m) for m in subspaces(n)])
    spread = lost.select(*keys, *names, "lost", F.posexplode(masks).alias("_i", "mask"))
    return spread.where(F.expr("shiftright(lost, _i) & 1") == 0).select("mask", *keys, *names)


def dominated_bits(rows: DataFrame, keys: list[str], n: int) -> DataFrame:
    """``rows`` of distinct vectors with ``lost`` (subspaces in which a rival dominates) and ``tied`` (in which one is equal)."""
    names = criteria(n)
    mine = rows.select(*keys, *names, *[F.col(c).alias(f"m_{c}") for c in names])
    rivals = rows.select(*keys, *[F.col(c).alias(f"r_{c}") for c in names])
    le, lt = rel_masks("r_", "m_", n)
    pairs = mine.join(rivals, keys).select(*keys, *names, le.alias("le"), lt.alias("lt"), F.expr(" and ".join(f"m_{c} = r_{c}" for c in names)).alias("self"))
    dominated, tied = F.lit(0).cast("long"), F.lit(0).cast("long")
    for i, m in enumerate(subspaces(n)):
        inside = F.col("le").bitwiseAND(F.lit(m)) == m
        strict = F.col("lt").bitwiseAND(F.lit(m)) > 0
        dominated = dominated + F.when(inside & strict, F.lit(1 << i)).otherwise(F.lit(0))
        tied = tied + F.when(inside & ~strict & ~F.col("self"), F.lit(1 << i)).otherwise(F.lit(0))
    return pairs.groupBy(*keys, *names).agg(F.bit_or(dominated.cast("long")).alias("lost"), F.bit_or(tied.cast("long")).alias("tied"))


def dominated_bits_sql(table: str, keys: list[str], n: int) -> str:
    """The same sets in DuckDB, over a relation of distinct vectors."""
    names = criteria(n)
    le, lt = rel_masks_sql("r", "m", n)
    same = " and ".join(f"r.{k} = m.{k}" for k in keys)
    mine = ", ".join(f"m.{c}" for c in [*keys, *names])
    equal = " and ".join(f"r.{c} = m.{c}" for c in names)
    lost = " + ".join(f"case when (le & {m}) = {m} and (lt & {m}) > 0 then {1 << i} else 0 end" for i, m in enumerate(subspaces(n)))
    tied = " + ".join(f"case when (le & {m}) = {m} and (lt & {m}) = 0 and not own then {1 << i} else 0 end" for i, m in enumerate(subspaces(n)))
    return f"""select {', '.join([*keys, *names])}, bit_or(({lost})::bigint) lost, bit_or(({tied})::bigint) tied from
      (select {mine}, {le} le, {lt} lt, ({equal}) own from {table} m join {table} r on {same}) group by {', '.join([*keys, *names])}"""


def approx_skyline(df: DataFrame, keys: list[str], n: int, eps_percent: int) -> DataFrame:
    """A subset that covers every vector within a factor: one row per geometric cell, then the skyline.

    The cover is by cells of ratio 1 + eps, so each vector has a kept one that
    is at most (1 + eps) times as large in every criterion.
    """
    names = criteria(n)
    ratio = 1 + eps_percent / 100
    cell = [F.floor(F.log(ratio, F.col(c).cast("double"))).alias(f"_g_{c}") for c in names]
    one = df.select(*keys, *names, *cell).groupBy(*keys, *[f"_g_{c}" for c in names]).agg(F.min(F.struct(*names)).alias("v"))
    return skyline(one.select(*keys, "v.*"), keys, (1 << n) - 1, "arrow")
