"""Multi-criteria graphs from the given tables, as stand-ins for road networks.

Edges are (u, v, w, c1, ..) with u < v, or one row an arc if directed; all
criteria are positive 64-bit integers made from integer arithmetic alone.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..operators.space import criteria
from .tables import load


@dataclass(frozen=True)
class Graph:
    """vertices (v, part), edges (u, v, criteria), the number of criteria, and whether edges are arcs."""

    vertices: DataFrame
    edges: DataFrame
    n: int
    directed: bool = False

    @property
    def names(self) -> list[str]:
        return criteria(self.n)

    def arcs(self) -> DataFrame:
        """Every edge in both directions, or the arcs as they are."""
        if self.directed:
            return self.edges
        back = self.edges.select(F.col("v").alias("u"), F.col("u").alias("v"), *self.names)
        return self.edges.unionByName(back)


def _pair_trade(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Sums of the lines between the nations of customer and supplier, either way round."""
    lines = load(spark, sf_dir, "lineitem").select("l_orderkey", "l_suppkey", "l_quantity", "l_tax", "l_discount", "l_returnflag")
    orders = load(spark, sf_dir, "orders").select("o_orderkey", "o_custkey")
    customers = load(spark, sf_dir, "customer").select("c_custkey", F.col("c_nationkey").cast("long").alias("cn"))
    suppliers = load(spark, sf_dir, "supplier").select("s_suppkey", F.col("s_nationkey").cast("long").alias("sn"))
    met = lines.join(suppliers, F.col("l_suppkey") == F.col("s_suppkey")).join(orders, F.col("l_orderkey") == F.col("o_orderkey")).join(customers, F.col("o_custkey") == F.col("c_custkey"))
    cents = lambda c: F.round(F.col(c) * 100).cast("long")
    return met.where("cn <> sn").groupBy(F.least("cn", "sn").alias("u"), F.greatest("cn", "sn").alias("v")).agg(
        F.count("*").alias("lines"),
        F.sum(F.col("l_quantity").cast("long")).alias("qty"),
        F.sum(cents("l_tax")).alias("tax"),
        F.sum(F.when(F.col("l_returnflag") == "R", 1).otherwise(0).cast("long")).alias("ret"),
        F.sum(cents("l_discount")).alias("disc"),
    )


def _octiles(pairs: DataFrame, n: int) -> DataFrame:
    """Criteria 1..8 by rank over a fixed number of edges; (u, v) settles ties."""
    at = lambda e: F.ntile(8).over(Window.orderBy(F.expr(e), "u", "v")).cast("long")
    safe = "greatest(coalesce(lines, 0), 1)"
    rules = ["-coalesce(lines, 0)", f"coalesce(qty, 0) * 1000 div {safe}", f"coalesce(tax, 0) * 1000 div {safe}", f"coalesce(ret, 0) * 1000 div {safe}", f"coalesce(disc, 0) * 1000 div {safe}"]
    return pairs.select("u", "v", *[at(r).alias(c) for c, r in zip(criteria(n), rules, strict=False)])


def nation_grid(spark: SparkSession, sf_dir: str, n: int = 3) -> Graph:
    """25 nations on a 5 x 5 grid (column: region); criteria from the trade between neighbours."""
    nations = load(spark, sf_dir, "nation").select(F.col("n_nationkey").cast("long").alias("v"), F.col("n_regionkey").cast("int").alias("part"))
    cell = nations.select("v", F.col("part").alias("x"), F.expr("cast(v div 5 as int)").alias("y"))
    a, b = (cell.toDF(f"v{i}", f"x{i}", f"y{i}") for i in (1, 2))
    grid = a.join(b, (F.col("v1") < F.col("v2")) & (F.abs(F.col("x1") - F.col("x2")) + F.abs(F.col("y1") - F.col("y2")) == 1))
    pairs = grid.select(F.col("v1").alias("u"), F.col("v2").alias("v")).join(_pair_trade(spark, sf_dir), ["u", "v"], "left")
    return Graph(nations, _octiles(pairs, n), n)


def nation_trade(spark: SparkSession, sf_dir: str, n: int = 3) -> Graph:
    """The complete graph of nations with the same criteria."""
    nations = load(spark, sf_dir, "nation").select(F.col("n_nationkey").cast("long").alias("v"), F.col("n_regionkey").cast("int").alias("part"))
    every = nations.select(F.col("v").alias("u")).join(nations.select("v"), F.col("u") < F.col("v"))
    return Graph(nations, _octiles(every.join(_pair_trade(spark, sf_dir), ["u", "v"], "left"), n), n)


def _key_grid(keys: DataFrame, n: int, spread: int, tile: int) -> Graph:
    """A grid over contiguous keys (v, cents); costs follow the weight, the last one does not."""
    total = keys.count()
    width = max(1, int(-(-(total**0.5) // 1)))
    right = keys.where(((F.col("v") + 1) % width != 0) & (F.col("v") + 1 < total)).select(F.col("v").alias("u"), (F.col("v") + 1).alias("v"), F.col("cents").alias("a"))
    down = keys.where(F.col("v") + width < total).select(F.col("v").alias("u"), (F.col("v") + width).alias("v"), F.col("cents").alias("a"))
    ends = right.unionByName(down).join(keys.select("v", F.col("cents").alias("b")), "v")
    w = F.expr("1 + abs(a - b) div 200000")
    lo, hi = "(u % 10007)", "(v % 10007)"
    mix = lambda k: f"(((31 * {lo} * {lo} + 17 * {hi} * {hi} + 7 * {lo} * {hi} + 7919 * {k} + {101 * k * k} * ({lo} + {hi})) % 10007) * {k + 12}) % 1009"
    costs = [F.expr(f"w + ({mix(k)}) % {spread}").cast("long").alias(f"c{k}") for k in (1, 2, 3)] + [F.expr(f"1 + ({mix(4)}) % {2 * spread}").cast("long").alias("c4")]
    edges = ends.withColumn("w", w.cast("long")).select("u", "v", "w", *costs[: n - 1])
    tiles = -(-width // tile)
    part = F.expr(f"cast((v div {width}) div {tile} * {tiles} + (v % {width}) div {tile} as int)")
    return Graph(keys.select("v", part.alias("part")), edges, n)


def supplier_grid(spark: SparkSession, sf_dir: str, n: int = 3, spread: int = 5, tile: int = 5) -> Graph:
    keys = load(spark, sf_dir, "supplier").select(F.col("s_suppkey").alias("v"), F.round(F.col("s_acctbal") * 100).cast("long").alias("cents"))
    return _key_grid(keys, n, spread, tile)


def customer_grid(spark: SparkSession, sf_dir: str, n: int = 3, spread: int = 2, tile: int = 13) -> Graph:
    keys = load(spark, sf_dir, "customer").select(F.col("c_custkey").alias("v"), F.round(F.col("c_acctbal") * 100).cast("long").alias("cents"))
    return _key_grid(keys, n, spread, tile)


def embed_ladder(spark: SparkSession, sf_dir: str, block: int = 50) -> Graph:
    """Embeddings in order of (label, id); each is joined with the next and the tenth after it."""
    rows = load(spark, sf_dir, "embeddings").where("embedding is not null")
    place = Window.orderBy("label", "vec_id")  # the order of the vertices is the shape of the graph
    placed = rows.select("vec_id", "label", "embedding").withColumn("pos", (F.row_number().over(place) - 1).cast("long"))
    a = placed.select(F.col("pos").alias("u"), F.col("label").alias("la"), F.col("embedding").alias("ea"))
    b = placed.select(F.col("pos").alias("v"), F.col("label").alias("lb"), F.col("embedding").alias("eb"))
    steps = a.withColumn("v", F.explode(F.array(F.col("u") + 1, F.col("u") + 10))).join(b, "v")
    gap = F.zip_with("ea", "eb", lambda x, y: x.cast("double") - y.cast("double"))
    squared = F.aggregate(gap, F.lit(0.0), lambda s, d: s + d * d)
    one = F.aggregate(gap, F.lit(0.0), lambda s, d: s + F.abs(d))
    edges = steps.select("u", "v", (1 + F.floor(F.floor(squared * 100) / 20)).cast("long").alias("w"), (1 + F.floor(F.floor(one * 100) / 100)).cast("long").alias("c1"), F.when(F.col("la") == F.col("lb"), 1).otherwise(10).cast("long").alias("c2"))
    return Graph(placed.select(F.col("pos").alias("v"), F.expr(f"cast(pos div {block} as int)").alias("part")), edges, 3)


def event_flow(spark: SparkSession, sf_dir: str) -> Graph:
    """Directed: states are (event type, quarter of the day); arcs follow users from event to event."""
    events = load(spark, sf_dir, "events").select("event_id", "user_id", "event_type", "value", F.unix_micros(F.col("ts").cast("timestamp")).alias("us"))
    kinds = Window.orderBy("event_type")  # a handful of types
    types = events.select("event_type").distinct().withColumn("k", (F.row_number().over(kinds) - 1).cast("long"))
    state = events.join(F.broadcast(types), "event_type").withColumn("s", (F.col("k") * 4 + F.expr("cast(((us div 3600000000) % 24) div 6 as long)")).cast("long"))
    line = Window.partitionBy("user_id").orderBy("us", "event_id")
    moves = state.withColumn("u", F.lag("s").over(line)).withColumn("before", F.lag("us").over(line)).where("u is not null and u <> s")
    arcs = moves.groupBy("u", F.col("s").alias("v")).agg(F.count("*").alias("n"), F.sum(F.expr("(us - before) div 60000000")).alias("minutes"), F.sum(F.round(F.col("value") * 100).cast("long")).alias("cents"))
    edges = arcs.select("u", "v", F.expr("1 + (minutes div n) div 60").cast("long").alias("w"), F.expr("1 + (cents div n) div 500").cast("long").alias("c1"), F.expr("1 + 100 div n").cast("long").alias("c2"))
    return Graph(state.select(F.col("s").alias("v")).distinct().withColumn("part", F.expr("cast(v % 4 as int)")), edges, 3, True)


def copurchase(spark: SparkSession, sf_dir: str, keep: int = 3) -> Graph:
    """Parts bought one after another in an order; each keeps its ``keep`` nearest in price."""
    lines = load(spark, sf_dir, "lineitem").select("l_orderkey", "l_linenumber", "l_partkey", "l_suppkey")
    line = Window.partitionBy("l_orderkey").orderBy("l_linenumber", "l_partkey", "l_suppkey")
    met = lines.withColumn("next", F.lead("l_partkey").over(line)).where("next is not null and next <> l_partkey")
    pairs = met.select(F.least("l_partkey", "next").alias("u"), F.greatest("l_partkey", "next").alias("v")).distinct()
    parts = load(spark, sf_dir, "part").select("p_partkey", F.round(F.col("p_retailprice") * 100).cast("long").alias("cents"), F.col("p_size").cast("long").alias("size"), "p_brand")
    a, b = (parts.toDF(f"k{i}", f"cents{i}", f"size{i}", f"brand{i}") for i in (1, 2))
    full = pairs.join(a, F.col("u") == F.col("k1")).join(b, F.col("v") == F.col("k2")).select(
        "u", "v", F.expr("1 + abs(cents1 - cents2) div 2000").alias("w"), F.expr("1 + abs(size1 - size2)").alias("c1"), F.when(F.col("brand1") == F.col("brand2"), 1).otherwise(5).cast("long").alias("c2"))
    both = full.select(F.col("u").alias("x"), "*").unionByName(full.select(F.col("v").alias("x"), "*"))
    near = both.withColumn("nth", F.row_number().over(Window.partitionBy("x").orderBy("w", "c1", "u", "v"))).where(F.col("nth") <= keep)
    brand = parts.select(F.col("p_partkey").alias("v"), F.expr("cast(regexp_extract(p_brand, '([0-9]+)', 1) as int)").alias("part"))
    return Graph(brand, near.select("u", "v", "w", "c1", "c2").distinct(), 3)
