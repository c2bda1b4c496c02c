"""Workloads on small graphs: answers by number of limits, by distance and ratio, by any set of limits, on directed arcs, and seconds.

Each workload is one batch of queries with its settings folded into the query
number, so an index is built once a method and equal questions are answered once.
"""

from __future__ import annotations

import functools
import time
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..baselines.expand import skylines_from
from ..operators import labels
from ..operators.space import criteria
from ..session import staged
from ..sources import graphs
from . import inputs, query

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
SQL: dict[str, str] = {}
METHODS = {"cube": "cube", "full": "full", "multi": "multi"}
TENTHS = (1, 3, 5, 7, 9)
#: Room for the settings in a query number.
FOLD = 10


def _key(name: str, sql: str | None = None):
    def add(f):
        QUERIES[name] = f
        if sql:
            SQL[name] = sql
        return f

    return add


def _grid(s: SparkSession, d: str, n: int) -> tuple[graphs.Graph, DataFrame]:
    g = graphs.nation_grid(s, d, n)
    g = graphs.Graph(g.vertices, staged(g.edges, "grid"), n)
    return g, staged(skylines_from(g.arcs(), g.vertices.select("v"), n), "all-pairs")


def _folded(queries: DataFrame, setting: int, n: int) -> DataFrame:
    return queries.select((F.col("qid") * FOLD + setting).alias("qid"), "s", "t", *query.limits(n))


def _unfolded(answers: DataFrame, name: str) -> DataFrame:
    return answers.withColumn(name, (F.col("qid") % FOLD).cast("int")).withColumn("qid", F.expr(f"qid div {FOLD}"))


def _union(parts: list[DataFrame]) -> DataFrame:
    return functools.reduce(DataFrame.unionByName, parts)


def by_limits(s: SparkSession, d: str, paths: DataFrame, n: int) -> DataFrame:
    """Queries with limits on the first 1, 2, .. n - 1 costs, half-way between least and lightest."""
    every = inputs.limited(inputs.order_queries(s, d, 25), inputs.ranges(paths, n), n, 5, False)
    none = F.lit(None).cast("long")
    cut = lambda m: every.select("qid", "s", "t", *[(F.col(k) if i < m else none).alias(k) for i, k in enumerate(query.limits(n))])
    return staged(query.with_mask(_union([_folded(cut(m), m, n) for m in range(1, n)]), n), "queries")


def by_ratio(s: SparkSession, d: str, paths: DataFrame, n: int) -> DataFrame:
    """Queries with all costs limited, from tight to loose."""
    od, bounds = inputs.order_queries(s, d, 25), staged(inputs.ranges(paths, n), "ranges")
    return staged(query.with_mask(_union([_folded(inputs.limited(od, bounds, n, r, False), r, n) for r in TENTHS]), n), "queries")


def _totals(answers: DataFrame, *settings: str) -> DataFrame:
    return answers.groupBy(*settings).agg(F.count("*").alias("queries"), F.count("w").alias("feasible"), F.coalesce(F.sum("w"), F.lit(0)).alias("sum_w"))


_TOTAL = "count(*) queries, count(w) feasible, coalesce(sum(w), 0)::bigint sum_w"


def _base(n: int) -> str:
    return f"with {inputs.nation_pairs_sql(n)},\n{inputs.closure_sql(n)},\n{inputs.order_queries_sql(25)},\n{inputs.ranges_sql(n)}"


def _folded_sql(name: str, setting: int) -> str:
    return f"select qid * {FOLD} + {setting} qid, s, t, * exclude (qid, s, t) from {name}"


def _lim_by_limits(n: int) -> str:
    """CTEs ending in ``lim``: the limits of ``by_limits``."""
    ks = lambda m: ", ".join(k if i < m else f"null::bigint {k}" for i, k in enumerate(query.limits(n)))
    every = inputs.limited_sql(n, 5, False).replace("lim as", "every as", 1)
    return f"{every}, lim as materialized (" + " union all ".join(f"select qid * {FOLD} + {m} qid, s, t, {ks(m)} from every" for m in range(1, n)) + ")"


def _lim_by_ratio(n: int) -> str:
    parts = ", ".join(inputs.limited_sql(n, r, False).replace("lim as", f"lim{r} as", 1) for r in TENTHS)
    return f"{parts}, lim as materialized (" + " union all ".join(_folded_sql(f"lim{r}", r) for r in TENTHS) + ")"


def _answered(n: int, lim: str) -> str:
    """CTEs ending in ``ans``: (qid, w, .., status)."""
    best, shown = inputs.answers_sql(n).split(") select qid, ", 1)[0], inputs.answers_sql(n)
    tail = shown[len(best) + 1 :]
    return f"{_base(n)}, {lim}, {best}), ans as ({tail})"


_METHOD_ROWS = ", ".join(f"('{m}')" for m in METHODS)


@_key("w2_limits_grid", f"{_answered(4, _lim_by_limits(4))} select method, (qid % {FOLD})::int limits, {_TOTAL} from ans, (values {_METHOD_ROWS}) m(method) group by 1, 2")
def _w2(s, d):
    """Every label method's answers by the number of limits."""
    g, paths = _grid(s, d, 4)
    q = by_limits(s, d, paths, 4)
    parts = [_totals(_unfolded(query.route(labels.build_one_tree(g, mode=mode), q), "limits"), "limits").select(F.lit(m).alias("method"), "*") for m, mode in METHODS.items()]
    return _union(parts)


_BAND = "case when 4 * w_light >= 2 * m then 3 when 8 * w_light >= 2 * m then 2 when 16 * w_light >= 2 * m then 1 else 0 end"


@_key("w3_distance_ratio_grid", f"""{_answered(3, _lim_by_ratio(3))}, far as (select max(w_light) m from rng),
bands as (select qid, ({_BAND})::int band from od join rng on s = src and t = dst, far)
select band, (ans.qid % {FOLD})::int tenths, {_TOTAL} from ans join bands on bands.qid = ans.qid // {FOLD} group by 1, 2""")
def _w3(s, d):
    """Answers by distance band and ratio: the looser the limits, the more are feasible and the lighter they are."""
    g, paths = _grid(s, d, 3)
    answers = _unfolded(query.route(labels.build_one_tree(g), by_ratio(s, d, paths, 3)), "tenths")
    r = staged(inputs.ranges(paths, 3), "ranges")
    far = r.agg(F.max("w_light").alias("m"))  # one row
    at = (F.col("s") == F.col("src")) & (F.col("t") == F.col("dst"))
    bands = inputs.order_queries(s, d, 25).join(r, at).join(F.broadcast(far)).select("qid", F.expr(_BAND).cast("int").alias("band"))
    return _totals(answers.join(bands, "qid"), "band", "tenths")


@_key("w4_flexible_5d_grid", f"{_answered(5, inputs.limited_sql(5))} select * from ans")
def _w4(s, d):
    """Answers in 5-D, each under one of the 15 sets of limits."""
    g, paths = _grid(s, d, 5)
    q = staged(query.with_mask(inputs.limited(inputs.order_queries(s, d, 25), inputs.ranges(paths, 5), 5), 5), "queries")
    return query.route(labels.build_one_tree(g), q)


#: States of the event flow: five event types by four quarters of the day.
STATES = 20
_FLOW = """t as (select event_type, (row_number() over (order by event_type) - 1)::bigint k from (select distinct event_type from events)),
x as (select user_id, event_id, epoch_us(ts) us, round(value * 100)::bigint cents, k * 4 + ((epoch_us(ts) // 3600000000) % 24) // 6 st from events join t using (event_type)),
mv as (select lag(st) over q u, st v, us - lag(us) over q gap, cents from x window q as (partition by user_id order by us, event_id)),
ar as (select u, v, count(*) n, sum(gap // 60000000)::bigint mi, sum(cents)::bigint ce from mv where u is not null and u <> v group by 1, 2),
e as materialized (select u, v, (1 + (mi // n) // 60)::bigint w, (1 + (ce // n) // 500)::bigint c1, (1 + 100 // n)::bigint c2 from ar)"""
_one_way = inputs.closure_sql(3).replace(" union all select v, u, w, c1, c2 from e", "", 1)
_flow_base = f"with {_FLOW},\n{_one_way},\n{inputs.order_queries_sql(STATES)},\n{inputs.ranges_sql(3)}"


@_key("w5_directed_flow", f"{_flow_base}, {inputs.limited_sql(3)}, {inputs.answers_sql(3)}")
def _w5(s, d):
    """Answers on a graph whose arcs differ by direction, from out- and in-labels."""
    g = graphs.event_flow(s, d)
    g = graphs.Graph(staged(g.vertices, "states"), staged(g.edges, "arcs"), 3, True)
    paths = staged(skylines_from(g.arcs(), g.vertices.select("v"), 3), "all-pairs")
    q = staged(query.with_mask(inputs.limited(inputs.order_queries(s, d, STATES), inputs.ranges(paths, 3), 3), 3), "queries")
    return query.route(labels.build_one_tree(g), q)


@_key("m_query_seconds")
def _seconds(s, d):
    """Seconds of a build and of a batch of queries, by method and number of criteria; the answers are counted, so that none is left out."""
    rows = []
    for n in (2, 3, 4):
        g, paths = _grid(s, d, n)
        q = staged(query.with_mask(inputs.limited(inputs.order_queries(s, d, 25), inputs.ranges(paths, n), n), n), "queries")
        for m, mode in METHODS.items():
            began = time.perf_counter()
            ix = labels.build_one_tree(g, mode=mode)
            built = time.perf_counter()
            answered = query.route(ix, q).count()
            rows.append((n, m, answered, round(built - began, 3), round(time.perf_counter() - built, 3)))
        began = time.perf_counter()
        answered = query.route_from_paths(skylines_from(g.arcs(), g.vertices.select("v"), n), q, n).count()
        rows.append((n, "expansion", answered, 0.0, round(time.perf_counter() - began, 3)))
    return s.createDataFrame(rows, "n int, method string, queries long, build_seconds double, query_seconds double")
