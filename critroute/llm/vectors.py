"""Vectors dealt to shards of bounded size around pivots; shared by both vector operators."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import common

#: Most pivots; shards beyond it come from salting a pivot's rows.
PIVOTS = 256


def usable(rows: DataFrame, scale: int | None = None) -> DataFrame:
    """(vec_id, v): rows with an id and finite components, as doubles; ``scale``: floor(scale * x)."""
    ok = F.col("vec_id").isNotNull() & F.col("embedding").isNotNull() & (F.size("embedding") > 0)
    whole = F.forall("embedding", lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < float("inf")))
    value = (lambda x: F.floor(x.cast("double") * scale).cast("double")) if scale else (lambda x: x.cast("double"))
    return rows.where(ok & whole).select(F.col("vec_id").cast("long").alias("vec_id"), F.transform("embedding", value).alias("v"))


def stacked(column: pd.Series, dim: int) -> np.ndarray:
    """Rows of a list column, padded with zeros to ``dim``."""
    out = np.zeros((len(column), dim))
    for i, v in enumerate(column):
        out[i, : len(v)] = v
    return out


def sharded(rows: DataFrame, dim: int, shard_rows: int, label: str) -> tuple[DataFrame, int]:
    """``rows`` (vec_id, v, ...) staged with a column ``shard``; the number of shards.

    Pivots are a bounded sample of distinct ids of small hash. A row goes to
    its nearest pivot, and pivots with many rows are split by a salt.
    """
    n = rows.count()
    wanted = max(1, min(PIVOTS, -(-n // shard_rows)))
    sample = rows.orderBy(F.xxhash64("vec_id"), "vec_id").limit(wanted).select("v").collect()  # at most PIVOTS rows
    pivots = np.zeros((len(sample), dim))
    for i, r in enumerate(sample):
        pivots[i, : len(r["v"])] = r["v"]
    half = (pivots**2).sum(axis=1) / 2

    @F.pandas_udf("int")
    def nearest(v: pd.Series) -> pd.Series:
        return pd.Series((stacked(v, dim) @ pivots.T - half).argmax(axis=1).astype(np.int32))

    dealt = common.staged(rows.withColumn("pivot", nearest("v")), f"{label}-dealt")
    sizes = {r["pivot"]: r["n"] for r in dealt.groupBy("pivot").agg(F.count("*").alias("n")).collect()}  # at most PIVOTS rows
    first, at = {}, 0
    for p, size in sorted(sizes.items()):
        first[p] = (at, max(1, -(-size // shard_rows)))
        at += first[p][1]
    if not first:
        return dealt.withColumn("shard", F.lit(0)), 0
    base = F.create_map(*[F.lit(x) for p, (a, _) in first.items() for x in (p, a)])
    parts = F.create_map(*[F.lit(x) for p, (_, k) in first.items() for x in (p, k)])
    shard = base[F.col("pivot")] + F.pmod(F.xxhash64("vec_id"), parts[F.col("pivot")].cast("long")).cast("int")
    return dealt.withColumn("shard", shard).drop("pivot"), at
