"""Joins, sets, aggregates, windows and scalar functions around the methods, each with its DuckDB form."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..sources.tables import load
from . import inputs

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
SQL: dict[str, str] = {}

#: Paths of three criteria from suppliers to the nations that they serve.
_P = f"with p as ({inputs.trade_paths_sql(3)}) "
_VECTOR = ["src", "dst", "w", "c1", "c2"]


def _key(name: str, sql: str) -> Callable[[Query], Query]:
    def add(f: Query) -> Query:
        QUERIES[name], SQL[name] = f, sql
        return f

    return add


def _paths(s: SparkSession, d: str) -> DataFrame:
    return inputs.trade_paths(s, d, 3).select(*_VECTOR)


def _n(what: str | Column = "*") -> Column:
    return F.count(what)


# --- projection and filters -------------------------------------------------
_key("proj_criteria", _P + "select distinct src, dst, w + c1 + c2 total from p")(lambda s, d: _paths(s, d).select("src", "dst", F.expr("w + c1 + c2").alias("total")).distinct())
_LIMITS = "w <= 20 and (c1 between 2 and 5 or c2 in (1, 3)) and not src = dst"
_key("filter_limits", _P + f"select src, count(*) n from p where {_LIMITS} group by 1")(lambda s, d: _paths(s, d).where(_LIMITS).groupBy("src").agg(_n().alias("n")))
_key("filter_null_limits", _P + "select dst, count(*) n from p where c1 <= coalesce(nullif(dst % 4, 0), c1) group by 1")(
    lambda s, d: _paths(s, d).where(F.col("c1") <= F.coalesce(F.nullif(F.col("dst") % 4, F.lit(0)), F.col("c1"))).groupBy("dst").agg(_n().alias("n"))
)


# --- joins --------------------------------------------------------------------
def _hinted(hint: str) -> Query:
    def run(s: SparkSession, d: str) -> DataFrame:
        nation = load(s, d, "nation").select(F.col("n_nationkey").cast("long").alias("dst"), "n_name").hint(hint)  # 25 rows
        return _paths(s, d).join(nation, "dst").groupBy("n_name").agg(F.sum("w").alias("w"), _n().alias("n"))

    return run


for _name, _hint in (("join_hash", "shuffle_hash"), ("join_merge", "merge"), ("join_broadcast", "broadcast")):
    _key(_name, _P + "select n_name, sum(w)::bigint w, count(*) n from p join nation on dst = n_nationkey group by 1")(_hinted(_hint))


@_key("join_left_queries", _P + "select o_orderkey, count(p.w) n, min(p.w) w from (select o_orderkey, o_custkey % 25 dst, o_orderkey % 25 src from orders) left join p using (src, dst) group by 1")
def _left(s: SparkSession, d: str) -> DataFrame:
    wanted = load(s, d, "orders").select("o_orderkey", F.expr("o_custkey % 25").alias("dst"), F.expr("o_orderkey % 25").alias("src"))
    best = _paths(s, d).groupBy("src", "dst").agg(_n().alias("n"), F.min("w").alias("w"))
    return wanted.join(best, ["src", "dst"], "left").select("o_orderkey", F.coalesce("n", F.lit(0)).cast("long").alias("n"), "w")


@_key("join_full_edges", "select coalesce(s_nationkey, c_nationkey) nation, coalesce(a, 0) suppliers, coalesce(b, 0) customers from (select s_nationkey, count(*) a from supplier group by 1) full join (select c_nationkey, count(*) b from customer where c_nationkey < 20 group by 1) on s_nationkey = c_nationkey")
def _full(s: SparkSession, d: str) -> DataFrame:
    one = load(s, d, "supplier").groupBy(F.col("s_nationkey").alias("nation")).agg(_n().alias("a"))
    two = load(s, d, "customer").where("c_nationkey < 20").groupBy(F.col("c_nationkey").alias("nation")).agg(_n().alias("b"))
    return one.join(two, "nation", "full").select("nation", F.coalesce("a", F.lit(0)).alias("suppliers"), F.coalesce("b", F.lit(0)).alias("customers"))


_key("join_semi_hops", _P + "select s_suppkey from supplier where s_suppkey in (select src from p where w <= 1)")(
    lambda s, d: load(s, d, "supplier").select("s_suppkey").join(_paths(s, d).where("w <= 1").select(F.col("src").alias("s_suppkey")), "s_suppkey", "left_semi")
)


@_key("join_anti_dominance", _P + "select distinct src, dst, w, c1 from p where not exists (select 1 from p r where r.src = p.src and r.dst = p.dst and r.w <= p.w and r.c1 <= p.c1 and r.w + r.c1 < p.w + p.c1)")
def _anti(s: SparkSession, d: str) -> DataFrame:
    mine = _paths(s, d).select("src", "dst", "w", "c1").distinct()
    rival = mine.select(*[F.col(c).alias(f"r_{c}") for c in mine.columns])
    return mine.join(rival, F.expr("src = r_src and dst = r_dst and r_w <= w and r_c1 <= c1 and r_w + r_c1 < w + c1"), "left_anti")


@_key("join_range_bands", _P + "select band, count(*) n from p join (select unnest(range(1, 6)) band) on w >= 10 * (band - 1) and w < 10 * band + 5 group by 1")
def _bands(s: SparkSession, d: str) -> DataFrame:
    bands = s.range(1, 6).select(F.col("id").alias("band"), F.expr("10 * (id - 1)").alias("lo"), F.expr("10 * id + 5").alias("hi"))
    cells = bands.withColumn("cell", F.explode(F.expr("sequence(lo div 10, (hi - 1) div 10)")))  # an equality on cells of width ten carries the range
    return _paths(s, d).withColumn("cell", F.expr("w div 10")).join(cells, "cell").where("w >= lo and w < hi").groupBy("band").agg(_n().alias("n"))


@_key("join_asof_slot", "select b.event_id, a.event_id slot_id from (select * from events where event_type = 'purchase') b asof left join (select * from events where event_type = 'view') a on a.user_id = b.user_id and a.ts <= b.ts")
def _asof(s: SparkSession, d: str) -> DataFrame:
    both = load(s, d, "events").where("event_type in ('purchase', 'view')").select("event_id", "user_id", "ts", "event_type")
    line = Window.partitionBy("user_id").orderBy("ts", F.col("event_type").desc()).rowsBetween(Window.unboundedPreceding, 0)
    latest = F.last(F.when(F.col("event_type") == "view", F.col("event_id")), ignorenulls=True).over(line)
    return both.withColumn("slot_id", latest).where("event_type = 'purchase'").select("event_id", "slot_id")


@_key("join_fillin_pairs", "select a.l_suppkey u, b.l_suppkey v, count(*) n from (select distinct l_orderkey, l_suppkey from lineitem) a join (select distinct l_orderkey, l_suppkey from lineitem) b using (l_orderkey) where a.l_suppkey < b.l_suppkey group by 1, 2")
def _fillin(s: SparkSession, d: str) -> DataFrame:
    ends = load(s, d, "lineitem").select("l_orderkey", "l_suppkey").distinct()  # an order has a handful of lines
    return ends.withColumnRenamed("l_suppkey", "u").join(ends.withColumnRenamed("l_suppkey", "v"), "l_orderkey").where("u < v").groupBy("u", "v").agg(_n().alias("n"))


@_key("join_lateral_best", _P + "select n_name, b.w, b.n from nation, lateral (select min(w) w, count(*) n from p where dst = n_nationkey) b")
def _lateral(s: SparkSession, d: str) -> DataFrame:
    best = _paths(s, d).where(F.col("dst") == F.col("n_nationkey").outer()).select(F.min("w").alias("w"), _n().alias("n"))
    return load(s, d, "nation").lateralJoin(best).select("n_name", "w", "n")


# --- sets and order -------------------------------------------------------------
def _sides(s: SparkSession, d: str) -> tuple[DataFrame, DataFrame]:
    p = _paths(s, d)
    return p.where("c1 <= 5").select("src", "dst"), p.where("c2 >= 5").select("src", "dst")


for _name, _word, _f in (("set_union", "union", lambda a, b: a.unionByName(b).distinct()), ("set_intersect", "intersect", DataFrame.intersect), ("set_except", "except", DataFrame.subtract), ("set_except_all", "except all", DataFrame.exceptAll), ("set_intersect_all", "intersect all", DataFrame.intersectAll)):
    _key(_name, _P + f"select src, dst from p where c1 <= 5 {_word} select src, dst from p where c2 >= 5")(lambda s, d, f=_f: f(*_sides(s, d)))


@_key("topk_per_pair", _P + "select * from (select distinct src, dst, w, c1, c2 from p) qualify row_number() over (partition by dst order by w, c1, c2, src) <= 3")
def _topk(s: SparkSession, d: str) -> DataFrame:
    order = Window.partitionBy("dst").orderBy("w", "c1", "c2", "src")
    return _paths(s, d).distinct().withColumn("k", F.row_number().over(order)).where("k <= 3").drop("k")  # Spark cuts groups before the shuffle


_key("sort_limit_offset", _P + "select distinct src, dst, w, c1, c2 from p order by w, c1, c2, src, dst limit 20 offset 5")(lambda s, d: _paths(s, d).distinct().orderBy("w", "c1", "c2", "src", "dst").offset(5).limit(20))
_key("pivot_criteria", "select l_returnflag, count(*) filter (l_linestatus = 'F') f, count(*) filter (l_linestatus = 'O') o from lineitem group by 1")(
    lambda s, d: load(s, d, "lineitem").groupBy("l_returnflag").pivot("l_linestatus", ["F", "O"]).count().na.fill(0).withColumnsRenamed({"F": "f", "O": "o"})
)
_key("unpivot_criteria", _P + "select dst, 'w' criterion, min(w) least from p group by 1 union all select dst, 'c1', min(c1) from p group by 1 union all select dst, 'c2', min(c2) from p group by 1")(
    lambda s, d: _paths(s, d).groupBy("dst").agg(*[F.min(c).alias(c) for c in ("w", "c1", "c2")]).unpivot("dst", ["w", "c1", "c2"], "criterion", "least")
)
_ANCESTORS = "recursive r(v, orders, a) as (select id, orders, id from keys union all select v, orders, (a - 1) {div} 2 from r where a > 0) select v, orders, count(*) depth from r group by v, orders"


def _ancestors(s: SparkSession, d: str) -> DataFrame:
    """Depths of 1,000 nodes of a binary tree, to which orders are dealt by customer, with the number of orders."""
    keys = load(s, d, "orders").groupBy((F.col("o_custkey") % 1000).alias("id")).agg(F.count("*").alias("orders"))
    keys.createOrReplaceTempView("tree_keys")
    return s.sql("with " + _ANCESTORS.format(div="div").replace("from keys", "from tree_keys"))


_key("rec_ancestors", "with recursive keys as (select o_custkey % 1000 id, count(*) orders from orders group by 1), " + _ANCESTORS.format(div="//").replace("recursive ", "", 1))(_ancestors)

# --- aggregates -------------------------------------------------------------------
_AGGS = {
    "agg_boxes": ("src, dst", "min(w) w_lo, max(w) w_hi, min(c1) c1_lo, max(c1) c1_hi", "min(w) w_lo, max(w) w_hi, min(c1) c1_lo, max(c1) c1_hi"),
    "agg_distinct_hops": ("dst", "count(distinct src) hops", "count(distinct src) hops"),
    "agg_case_counts": ("dst", "count_if(w <= 10) near, sum(case when c1 > 5 then 1 else 0 end) dear", "count_if(w <= 10)::bigint near, sum(case when c1 > 5 then 1 else 0 end)::bigint dear"),
    "agg_collect_paths": ("dst", "array_join(array_sort(collect_set(w)), ',') ws", "array_to_string(list_sort(list_distinct(list(w))), ',') ws"),
    "agg_best_path": ("dst", "min_by(src, struct(w, c1, c2, src)) src", "arg_min(src, {'a': w, 'b': c1, 'c': c2, 'd': src}) src"),
    "agg_bit_masks": ("dst", "bit_or(w) any_bits, bit_and(w) all_bits, bit_count(bit_or(c1)) n", "bit_or(w) any_bits, bit_and(w) all_bits, bit_count(bit_or(c1))::int n"),
    "agg_percentiles": ("dst", "percentile(w, 0.5) half, percentile(w, 0.9) most", "quantile_cont(w, 0.5)::double half, quantile_cont(w, 0.9)::double most"),
    "agg_corr": ("dst", "round(corr(w, c1), 6) r, round(stddev(w), 6) s", "round(corr(w, c1), 6) r, round(stddev(w), 6) s"),
}
for _name, (_by, _spark, _duck) in _AGGS.items():
    _key(_name, _P + f"select {_by}, {_duck} from p group by {_by}")(lambda s, d, by=_by, e=_spark: _paths(s, d).groupBy(*by.split(", ")).agg(*[F.expr(x) for x in _split(e)]))


def _split(text: str) -> list[str]:
    """A select list cut at the commas outside of brackets."""
    out, depth = [""], 0
    for ch in text:
        depth += (ch == "(") - (ch == ")")
        if ch == "," and not depth:
            out.append("")
        else:
            out[-1] += ch
    return [x.strip() for x in out]


_FLAGS = "l_returnflag, l_linestatus"
for _name, _word, _f in (("agg_cube_sizes", "cube", DataFrame.cube), ("agg_rollup_sizes", "rollup", DataFrame.rollup)):
    _key(_name, f"select {_FLAGS}, grouping({_FLAGS.split(', ')[0]})::int g, count(*) n from lineitem group by {_word}({_FLAGS})")(
        lambda s, d, f=_f: f(load(s, d, "lineitem"), *_FLAGS.split(", ")).agg(F.grouping("l_returnflag").cast("int").alias("g"), _n().alias("n"))
    )
_key("agg_gsets", f"select {_FLAGS}, count(*) n from lineitem group by grouping sets ((l_returnflag), (l_linestatus), ())")(
    lambda s, d: load(s, d, "lineitem").groupingSets([[F.col("l_returnflag")], [F.col("l_linestatus")], []], "l_returnflag", "l_linestatus").agg(_n().alias("n"))
)
_key("agg_having", _P + "select src, dst, count(*) n from p group by 1, 2 having count(*) > 20")(lambda s, d: _paths(s, d).groupBy("src", "dst").agg(_n().alias("n")).where("n > 20"))

# --- windows ---------------------------------------------------------------------
_OVER = "over (partition by src order by w, c1, c2, dst{})"
_WINDOWS = {
    "win_rank_criteria": f"cast(row_number() {_OVER.format('')} as int) k, cast(rank() over (partition by src order by w) as int) r, cast(dense_rank() over (partition by src order by c1) as int) q, cast(ntile(4) {_OVER.format('')} as int) t",
    "win_lag_steps": f"w - lag(w) {_OVER.format('')} step, lead(c1) {_OVER.format('')} later, first_value(c2) {_OVER.format('')} f",
    "win_running_min": f"min(c1) {_OVER.format(' rows between unbounded preceding and current row')} least",
    "win_rows_frame": f"max(c1) {_OVER.format(' rows between 2 preceding and 1 following')} most",
    "win_range_frame": "count(*) over (partition by src order by w range between 3 preceding and 3 following) n",
}
for _name, _list in _WINDOWS.items():
    _key(_name, _P + f"select *, {_list} from (select distinct src, dst, w, c1, c2 from p)")(lambda s, d, e=_list: _paths(s, d).distinct().selectExpr("*", *_split(e)))

# --- scalar functions ----------------------------------------------------------------
_FUNCTIONS = {
    "fn_math": (_P, "src, dst, round(ln(w), 6) l, floor(sqrt(c1))::bigint f, abs(w - c1) a, greatest(w, c1, c2) g, least(w, c1, c2) s, w & 3 b", "p", None),
    "fn_array": (_P, "src, dst, list_sum(list_transform([w, c1, c2], lambda x: x * 2))::bigint total, len(list_filter([w, c1, c2], lambda x: x > 5)) many", "p", "src, dst, aggregate(transform(array(w, c1, c2), x -> x * 2), 0L, (a, x) -> a + x) total, cast(size(filter(array(w, c1, c2), x -> x > 5)) as long) many"),
    "fn_map_limits": (_P, "src, dst, case when c1 > 5 then c1 end k1, (c1 > 5)::int + (c2 > 5)::int n", "p", "src, dst, element_at(map_filter(map('c1', c1, 'c2', c2), (k, v) -> v > 5), 'c1') k1, size(map_filter(map('c1', c1, 'c2', c2), (k, v) -> v > 5)) n"),
    "fn_struct": (_P, "src, dst, {'w': w, 'c1': c1}.c1 c1", "p", "src, dst, named_struct('w', w, 'c1', c1).c1 c1"),
    "fn_null": (_P, "src, dst, coalesce(nullif(c1, 1), -1) a, case when c2 > 5 then null else c2 end b", "p", None),
    "fn_json_props": ("", "event_id, (props->>'$.k')::int k", "events", "event_id, cast(get_json_object(props, '$.k') as int) k"),
    "fn_date_slots": ("", "o_orderkey, year(o_orderdate)::int y, month(o_orderdate)::int m, datediff('day', timestamp '1990-01-01', o_orderdate)::int as days", "orders", "o_orderkey, year(o_orderdate) y, month(o_orderdate) m, datediff(o_orderdate, date'1990-01-01') days"),
    "fn_page_links": ("", "page_id, len(regexp_extract_all(html, 'href=\"([^\"]*)\"', 1))::int links, split_part(split_part(url, '://', 2), '/', 1) host", "pages", "page_id, size(regexp_extract_all(html, 'href=\"([^\"]*)\"', 1)) links, parse_url(url, 'HOST') host"),
}
for _name, (_with, _duck, _from, _spark) in _FUNCTIONS.items():
    _key(_name, f"{_with}select {_duck} from {_from}")(lambda s, d, t=_from, e=_spark or _duck.replace("::bigint", ""): (_paths(s, d) if t == "p" else load(s, d, t)).selectExpr(*_split(e)))
