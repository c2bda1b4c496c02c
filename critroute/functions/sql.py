"""SQL functions that Catalyst inlines, a skyline aggregate and table functions, for users of plain SQL."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..operators.space import mask_name_sql
from ..plans import inputs

#: Name, parameters and body of each temporary function.
SCALARS = {
    "dominates": ("a array<bigint>, b array<bigint>", "boolean", "forall(zip_with(a, b, (x, y) -> x <= y), t -> t) and exists(zip_with(a, b, (x, y) -> x < y), t -> t)"),
    "entropy": ("v array<bigint>", "double", "aggregate(v, 0D, (s, x) -> s + ln(1 + x))"),
    "within_limit": ("cost bigint, upper bigint", "boolean", "cost <= coalesce(upper, cost)"),
    "mask_name": ("m int", "string", mask_name_sql("m")),
}


def skyline_rows(rows: np.ndarray) -> np.ndarray:
    """Distinct undominated rows in lexicographic order."""
    rows, kept = np.unique(rows, axis=0), []
    for row in rows:  # in this order no later row dominates an earlier one
        if not any((k <= row).all() for k in kept):
            kept.append(row)
    return np.array(kept).reshape(-1, rows.shape[1])


@F.pandas_udf(T.ArrayType(T.ArrayType(T.LongType())))
def skyline_agg(w: pd.Series, c1: pd.Series, c2: pd.Series) -> list:
    """Skyline of a group as arrays; a skyline of skylines is the skyline of all, so groups may be reduced in steps."""
    return skyline_rows(np.column_stack([w, c1, c2]).astype(np.int64)).tolist()


@F.udtf(returnType=T.StructType([T.StructField("mask", T.IntegerType()), T.StructField("lvl", T.IntegerType())]))
class ExplodeCuboids:
    """The subspaces whose bits are set in a cuboid set, with their levels."""

    def eval(self, bits: int) -> Iterator[tuple[int, int]]:
        mask = 0
        while bits is not None and bits >> mask:
            if bits >> mask & 1:
                yield mask, mask.bit_count()
            mask += 1


def register(spark: SparkSession) -> None:
    """Makes all functions known to the session's SQL."""
    for name, (takes, gives, body) in SCALARS.items():
        spark.sql(f"create or replace temporary function {name}({takes}) returns {gives} return {body}")
    spark.udf.register("skyline_agg", skyline_agg)
    spark.udtf.register("explode_cuboids", ExplodeCuboids)


def _scalars(s: SparkSession, d: str) -> DataFrame:
    register(s)
    rows = inputs.trade_paths(s, d, 3).select("src", "dst", "w", "c1", "c2").distinct()
    return rows.selectExpr("src", "dst", "w", "c1", "c2", "dominates(array(w, c1, c2), array(10L, 5L, 5L)) better", "round(entropy(array(w, c1, c2)), 6) e", "within_limit(c1, nullif(c2, 1)) ok")


def _fronts(s: SparkSession, d: str) -> DataFrame:
    rows = inputs.trade_paths(s, d, 3).select("src", "dst", "w", "c1", "c2").distinct()
    found = rows.groupBy("src", "dst").agg(skyline_agg("w", "c1", "c2").alias("front"))
    return found.select("src", "dst", F.explode("front").alias("v")).select("src", "dst", *[F.col("v")[i].alias(c) for i, c in enumerate(("w", "c1", "c2"))])


def _cuboids(s: SparkSession, d: str) -> DataFrame:
    """Of every supplier the set of subspaces in which its lines fit, taken apart."""
    register(s)
    sets = inputs.line_spaces(s, d).groupBy("src").agg(F.expr("bit_or(shiftleft(1L, mask))").alias("bits"))
    sets.createOrReplaceTempView("cuboid_sets")
    return s.sql("select src, mask, lvl from cuboid_sets, lateral explode_cuboids(bits)")


_P = f"with p as (select distinct src, dst, w, c1, c2 from ({inputs.trade_paths_sql(3)})) "
SQL = {
    "fn_sql_scalars": _P + "select *, w <= 10 and c1 <= 5 and c2 <= 5 and w + c1 + c2 < 20 better, round(ln(1 + w) + ln(1 + c1) + ln(1 + c2), 6) e, c1 <= coalesce(nullif(c2, 1), c1) ok from p",
    "udaf_skyline": _P + "select * from p where not exists (select 1 from p r where r.src = p.src and r.dst = p.dst and r.w <= p.w and r.c1 <= p.c1 and r.c2 <= p.c2 and r.w + r.c1 + r.c2 < p.w + p.c1 + p.c2)",
    "udtf_cuboids": f"with {inputs.line_spaces_sql()} select distinct src, mask, bit_count(mask)::int lvl from fit",
}
QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {"fn_sql_scalars": _scalars, "udaf_skyline": _fronts, "udtf_cuboids": _cuboids}
