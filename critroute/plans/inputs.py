"""Path tables and query sets from the given tables, each with its DuckDB form."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators import dominance
from ..operators.space import criteria
from ..sources.graphs import Graph
from ..sources.tables import load


def trade_paths(spark: SparkSession, sf_dir: str, n: int, to: str = "nation") -> DataFrame:
    """Every line as a path from its supplier to the customer's nation, or from that nation to the supplier's region."""
    lines = load(spark, sf_dir, "lineitem").select("l_orderkey", "l_suppkey", "l_linenumber", "l_quantity", "l_extendedprice", "l_discount", "l_tax")
    orders = load(spark, sf_dir, "orders").select("o_orderkey", "o_custkey")
    customers = load(spark, sf_dir, "customer").select("c_custkey", F.col("c_nationkey").cast("long").alias("cn"))
    met = lines.join(orders, F.col("l_orderkey") == F.col("o_orderkey")).join(customers, F.col("o_custkey") == F.col("c_custkey"))
    if to == "nation":
        ends = [F.col("l_suppkey").alias("src"), F.col("cn").alias("dst")]
    else:
        suppliers = load(spark, sf_dir, "supplier").select("s_suppkey", "s_nationkey")
        nations = load(spark, sf_dir, "nation").select("n_nationkey", F.col("n_regionkey").cast("long").alias("region"))
        met = met.join(suppliers, F.col("l_suppkey") == F.col("s_suppkey")).join(nations, F.col("s_nationkey") == F.col("n_nationkey"))
        ends = [F.col("cn").alias("src"), F.col("region").alias("dst")]
    cents = lambda c: F.round(F.col(c) * 100).cast("long")
    values = [F.col("l_quantity").cast("long"), 1 + F.expr("cast(round(l_extendedprice * 100) as bigint) div 500000"), 1 + cents("l_discount"), 1 + cents("l_tax"), F.col("l_linenumber").cast("long")]
    return met.select(*ends, *[v.alias(c) for v, c in zip(values, criteria(n), strict=False)])


def trade_paths_sql(n: int, to: str = "nation") -> str:
    values = ["l_quantity::bigint", "1 + round(l_extendedprice * 100)::bigint // 500000", "1 + round(l_discount * 100)::bigint", "1 + round(l_tax * 100)::bigint", "l_linenumber::bigint"]
    cols = ", ".join(f"({v})::bigint {c}" for v, c in zip(values, criteria(n), strict=False))
    ends = "l_suppkey src, c_nationkey::bigint dst" if to == "nation" else "c_nationkey::bigint src, n_regionkey::bigint dst"
    more = "" if to == "nation" else " join supplier on l_suppkey = s_suppkey join nation on s_nationkey = n_nationkey"
    return f"select {ends}, {cols} from lineitem join orders on l_orderkey = o_orderkey join customer on o_custkey = c_custkey{more}"


def fronts(spark: SparkSession, sf_dir: str, n: int, to: str) -> DataFrame:
    """Full-space skylines of ``trade_paths``."""
    return dominance.skyline(trade_paths(spark, sf_dir, n, to).distinct(), ["src", "dst"], (1 << n) - 1, "two_phase")


def nation_pairs_sql(n: int, complete: bool = False) -> str:
    """CTEs ending in e(u, v, criteria): the edges of the nation graphs."""
    safe = "greatest(coalesce(k, 0), 1)"
    rules = ["-coalesce(k, 0)", f"coalesce(qty, 0) * 1000 // {safe}", f"coalesce(tax, 0) * 1000 // {safe}", f"coalesce(ret, 0) * 1000 // {safe}", f"coalesce(disc, 0) * 1000 // {safe}"]
    cols = ", ".join(f"ntile(8) over (order by {r}, u, v)::bigint {c}" for r, c in zip(rules, criteria(n), strict=False))
    near = "true" if complete else "abs(a.n_regionkey - b.n_regionkey) + abs(a.n_nationkey // 5 - b.n_nationkey // 5) = 1"
    return f"""trade as (select least(c_nationkey, s_nationkey)::bigint u, greatest(c_nationkey, s_nationkey)::bigint v, count(*) k,
  sum(l_quantity::bigint)::bigint qty, sum(round(l_tax * 100)::bigint)::bigint tax, count(*) filter (l_returnflag = 'R') ret, sum(round(l_discount * 100)::bigint)::bigint disc
  from lineitem join supplier on l_suppkey = s_suppkey join orders on l_orderkey = o_orderkey join customer on o_custkey = c_custkey
  where c_nationkey <> s_nationkey group by 1, 2),
cells as (select a.n_nationkey::bigint u, b.n_nationkey::bigint v from nation a join nation b on a.n_nationkey < b.n_nationkey and {near}),
e as materialized (select u, v, {cols} from cells left join trade using (u, v))"""


def key_grid_sql(table: str, key: str, balance: str, n: int, spread: int) -> str:
    """CTEs ending in e: edges of a key grid."""
    lo, hi = "(u % 10007)", "(v % 10007)"
    mix = lambda k: f"(((31 * {lo} * {lo} + 17 * {hi} * {hi} + 7 * {lo} * {hi} + 7919 * {k} + {101 * k * k} * ({lo} + {hi})) % 10007) * {k + 12}) % 1009"
    costs = [f"(w + ({mix(k)}) % {spread})::bigint c{k}" for k in (1, 2, 3)] + [f"(1 + ({mix(4)}) % {2 * spread})::bigint c4"]
    return f"""keys as (select {key} k, round({balance} * 100)::bigint cents from {table}),
size as (select count(*) n, ceil(sqrt(count(*)))::bigint g from keys),
steps as (select k u, k + 1 v from keys, size where (k + 1) % g <> 0 and k + 1 < n union all select k, k + g from keys, size where k + g < n),
weighted as (select u, v, (1 + abs(a.cents - b.cents) // 200000)::bigint w from steps join keys a on a.k = u join keys b on b.k = v),
e as (select u, v, w{''.join(', ' + c for c in costs[: n - 1])} from weighted)"""


def closure_sql(n: int, rounds: int = 5) -> str:
    """CTEs ending in sky(src, dst, criteria): all-pair skylines of e, by squaring."""
    names = criteria(n)
    head, tail = names[:-1], names[-1]
    cols = ", ".join(names)
    zero = ", ".join(f"0::bigint {c}" for c in names)
    out = [f"q0 as materialized (select u src, v dst, {cols} from e union all select v, u, {cols} from e union all select distinct x, x, {zero} from (select u x from e union select v from e))"]
    for i in range(rounds):
        sums = ", ".join(f"(a.{c} + b.{c})::bigint {c}" for c in head)
        out.append(f"r{i} as materialized (select a.src, b.dst, {sums}, min(a.{tail} + b.{tail})::bigint {tail} from q{i} a join q{i} b on a.dst = b.src group by {', '.join(str(k + 1) for k in range(n + 1))})")
        out.append(f"q{i + 1} as materialized ({dominance.skyline_sql(f'r{i}', ['src', 'dst'], names)})")
    out.append(f"sky as (select src, dst, {cols} from q{rounds})")
    return ",\n".join(out)


def order_queries(spark: SparkSession, sf_dir: str, vertices: int) -> DataFrame:
    """(qid, s, t): one origin and destination an order, different ones."""
    orders = load(spark, sf_dir, "orders").select("o_orderkey", "o_custkey")
    pairs = orders.select(F.col("o_orderkey").alias("qid"), (F.col("o_custkey") % vertices).alias("s"), ((7 * F.col("o_custkey") + 13 * F.col("o_orderkey")) % vertices).alias("t"))
    return pairs.where("s <> t")


def order_queries_sql(vertices: int) -> str:
    return f"od as (select o_orderkey qid, o_custkey % {vertices} s, (7 * o_custkey + 13 * o_orderkey) % {vertices} t from orders where o_custkey % {vertices} <> (7 * o_custkey + 13 * o_orderkey) % {vertices})"


def ranges(paths: DataFrame, n: int) -> DataFrame:
    """(src, dst, lo.., hi..): least cost of any path, and the cost of the lightest one."""
    names = criteria(n)
    got = paths.groupBy("src", "dst").agg(F.min(F.struct(*names)).alias("light"), *[F.min(c).alias(f"{c}_min") for c in names[1:]])
    return got.select("src", "dst", F.col("light.w").alias("w_light"), *[F.col(f"{c}_min") for c in names[1:]], *[F.col(f"light.{c}").alias(f"{c}_max") for c in names[1:]])


def ranges_sql(n: int) -> str:
    names = criteria(n)
    light = ", ".join(f"first({c} order by {', '.join(names)}) {c}_l" for c in names)
    return f"rng as (select src, dst, w_l w_light, {', '.join(f'{c}_min' for c in names[1:])}, {', '.join(f'{c}_l {c}_max' for c in names[1:])} from (select src, dst, {light}, {', '.join(f'min({c}) {c}_min' for c in names[1:])} from sky group by src, dst))"


def limited(od: DataFrame, bounds: DataFrame, n: int, tenths: int = 5, mixed: bool = True) -> DataFrame:
    """Queries (qid, s, t, k..): limits at ``tenths`` of the way from least to lightest, on the costs that the order key picks."""
    joined = od.join(bounds, (F.col("s") == F.col("src")) & (F.col("t") == F.col("dst")))
    chosen = (1 + F.col("qid") % ((1 << (n - 1)) - 1)) if mixed else F.lit((1 << (n - 1)) - 1).cast("long")
    ks = []
    for i in range(1, n):
        value = F.expr(f"({tenths} * c{i}_max + {10 - tenths} * c{i}_min) div 10")
        ks.append(F.when(chosen.bitwiseAND(F.lit(1 << (i - 1)).cast("long")) > 0, value).alias(f"k{i}"))
    return joined.select("qid", "s", "t", *ks)


def limited_sql(n: int, tenths: int = 5, mixed: bool = True) -> str:
    chosen = f"(1 + qid % {(1 << (n - 1)) - 1})" if mixed else str((1 << (n - 1)) - 1)
    ks = ", ".join(f"case when ({chosen} & {1 << (i - 1)}) > 0 then ({tenths} * c{i}_max + {10 - tenths} * c{i}_min) // 10 end k{i}" for i in range(1, n))
    return f"lim as (select qid, s, t, {ks} from od join rng on s = src and t = dst)"


def answers_sql(n: int) -> str:
    """The canonical answers of ``lim`` on ``sky``."""
    names = criteria(n)
    shown = ["w", *[f"case when k{i} is not null then c{i} end c{i}" for i in range(1, n)]]
    masked = ", ".join(["w", *[f"case when k{i} is not null then c{i} else 0 end" for i in range(1, n)]])
    fits = " and ".join(f"(k{i} is null or c{i} <= k{i})" for i in range(1, n))
    best = f"best as (select qid, {', '.join(names)} from (select qid, {', '.join(names)}, row_number() over (partition by qid order by {masked}) nth from lim join sky on s = src and t = dst where {fits}) where nth = 1)"
    return f"{best} select qid, {', '.join(shown)}, case when w is null then 'infeasible' else 'ok' end status from lim left join best using (qid)"


def both_ways(graph: Graph) -> Graph:
    """An undirected graph as a directed one, with both arcs of each edge."""
    return Graph(graph.vertices, graph.arcs(), graph.n, True)


#: Limits of the five criteria of a line's path, about the middle of each.
FITS = (25, 8, 5, 4, 3)


def line_spaces(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(src, qid, mask): of every line its supplier, its order and the criteria in which its path fits ``FITS``."""
    lines = load(spark, sf_dir, "lineitem").select("l_suppkey", "l_orderkey", "l_linenumber", "l_quantity", "l_extendedprice", "l_discount", "l_tax")
    cents = lambda c: F.round(F.col(c) * 100).cast("long")
    values = [F.col("l_quantity").cast("long"), 1 + F.expr("cast(round(l_extendedprice * 100) as bigint) div 500000"), 1 + cents("l_discount"), 1 + cents("l_tax"), F.col("l_linenumber").cast("long")]
    mask = sum((F.when(v <= k, 1 << i).otherwise(0) for i, (v, k) in enumerate(zip(values, FITS, strict=True))), F.lit(0))
    return lines.select(F.col("l_suppkey").alias("src"), F.col("l_orderkey").alias("qid"), mask.cast("int").alias("mask"))


def line_spaces_sql() -> str:
    values = ["l_quantity::bigint", "1 + round(l_extendedprice * 100)::bigint // 500000", "1 + round(l_discount * 100)::bigint", "1 + round(l_tax * 100)::bigint", "l_linenumber::bigint"]
    mask = " + ".join(f"case when {v} <= {k} then {1 << i} else 0 end" for i, (v, k) in enumerate(zip(values, FITS, strict=True)))
    return f"fit as (select l_suppkey src, l_orderkey qid, ({mask})::int mask from lineitem)"
