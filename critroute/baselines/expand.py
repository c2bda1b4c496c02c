"""Index-free skyline search: label expansion from many sources at once, and the lightest-path special case."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .. import kernels
from ..operators import dominance
from ..operators.space import criteria
from ..session import freed, staged

#: Arcs that may travel to every task.
SHIPPED = 200_000


def expand_skyline(arcs: DataFrame, sources: DataFrame, n: int, max_rounds: int | None = None, limit: DataFrame | None = None) -> DataFrame:
    """(src, dst, vector): skyline vectors from each of ``sources`` (v) to every vertex it reaches.

    Each round joins the new vectors with the arcs, merges them with the kept
    ones in one skyline a pair and keeps what is new for the next round; a
    pair meets at most its end's degree times a skyline of new rows. A round
    costs the join, one shuffle and one count.
    """
    names = criteria(n)
    zero = sources.select(F.col("v").alias("src"), F.col("v").alias("dst"), *[F.lit(0).cast("long").alias(c) for c in names])
    known = fresh = last = staged(zero, "expand-known")
    steps = staged(arcs.select("u", "v", *[F.col(c).alias(f"s_{c}") for c in names]), "expand-arcs")
    done = 0
    while max_rounds is None or done < max_rounds:
        made = fresh.join(steps, fresh["dst"] == steps["u"]).where(F.col("v") != F.col("src"))
        made = made.select("src", F.col("v").alias("dst"), *[(F.col(c) + F.col(f"s_{c}")).alias(c) for c in names])
        merged = known.withColumn("old", F.lit(1)).unionByName(made.withColumn("old", F.lit(0)))
        now = staged(dominance.by_key(merged, ["src", "dst"], names, first="old"), "expand-known")
        freed(last)
        last = now
        fresh = now.where("old = 0").select("src", "dst", *names)
        known = now.select("src", "dst", *names)
        done += 1
        if fresh.isEmpty():
            break
    return known


def skylines_from(arcs: DataFrame, sources: DataFrame, n: int, shipped: int = SHIPPED) -> DataFrame:
    """The rows of ``expand_skyline``; a graph of at most ``shipped`` arcs travels to tasks that search from their own sources.

    Larger graphs are expanded by rounds of joins.
    """
    names = criteria(n)
    table = arcs.select("u", "v", *names).limit(shipped + 1).toArrow()
    if table.num_rows > shipped:
        return expand_skyline(arcs, sources, n)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        paths = None
        for batch in batches:
            for source in batch.column("src").to_pylist():
                if paths is None:
                    paths = kernels.PathSets.of(table.column("u").to_pylist(), table.column("v").to_pylist(), kernels.matrix(table, names), True)
                found = kernels.search(paths, source)
                ends = np.repeat(list(found), [len(v) for v in found.values()])
                vectors = np.concatenate(list(found.values()))
                yield pa.RecordBatch.from_arrays([pa.array(np.full(len(ends), source)), pa.array(ends), *[pa.array(x) for x in vectors.T]], names=["src", "dst", *names])

    asked = staged(sources.select(F.col("v").alias("src")).distinct(), "sources")
    tasks = max(1, min(asked.count(), arcs.sparkSession.sparkContext.defaultParallelism))
    return asked.repartition(tasks, "src").mapInArrow(run, "src long, dst long, " + ", ".join(f"{c} long" for c in names))


def lightest(arcs: DataFrame, sources: DataFrame) -> DataFrame:
    """(src, dst, w): least weights, by relaxation with a minimum a pair."""
    known = staged(sources.select(F.col("v").alias("src"), F.col("v").alias("dst"), F.lit(0).cast("long").alias("w")), "light-known")
    fresh = known
    steps = staged(arcs.groupBy("u", "v").agg(F.min("w").alias("step")), "light-arcs")
    while True:
        made = fresh.join(steps, fresh["dst"] == steps["u"]).select("src", F.col("v").alias("dst"), (F.col("w") + F.col("step")).alias("w"))
        both = known.withColumn("was", F.col("w")).unionByName(made.withColumn("was", F.lit(None).cast("long")))
        now = staged(both.groupBy("src", "dst").agg(F.min("w").alias("w"), F.min("was").alias("was")), "light-known")
        fresh = now.where("was is null or w < was").select("src", "dst", "w")
        known = now.select("src", "dst", "w")
        if fresh.isEmpty():
            return known
