"""Scans, sinks, catalog, recursion and tree checks around the methods, each with its DuckDB form."""

from __future__ import annotations

import uuid
from collections.abc import Callable, Iterator
from dataclasses import replace

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..baselines.expand import expand_skyline
from ..operators import dominance, labels
from ..session import scratch_root, staged
from ..sources import graphs, tables
from ..sources import queries as query_source
from ..sources.tables import load
from . import inputs, query

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
SQL: dict[str, str] = {}
_KEYS = ["src", "dst"]
_P = f"with p as (select distinct src, dst, w, c1, c2 from ({inputs.trade_paths_sql(3)})) "
_E = f"with recursive {inputs.nation_pairs_sql(3)}"
_ASKED = f"with {inputs.nation_pairs_sql(3)},\n{inputs.closure_sql(3)},\n{inputs.order_queries_sql(25)},\n{inputs.ranges_sql(3)}"
_ANSWERS = f"{_ASKED},\n{inputs.limited_sql(3)}, {inputs.answers_sql(3)}"


def _key(name: str, sql: str | None = None) -> Callable[[Query], Query]:
    def add(f: Query) -> Query:
        QUERIES[name] = f
        if sql:
            SQL[name] = sql
        return f

    return add


def _paths(s: SparkSession, d: str) -> DataFrame:
    return inputs.trade_paths(s, d, 3).select(*_KEYS, "w", "c1", "c2").distinct()


# --- scans, formats, catalog, data source -------------------------------------
@_key("scan_counts", " union all ".join(f"select '{t}' as name, count(*) n from {t}" for t in tables.SCHEMAS))
def _scans(s: SparkSession, d: str) -> DataFrame:
    found = None
    for t in tables.SCHEMAS:
        one = tables.check_schema(load(s, d, t), t).agg(F.count("*").alias("n")).select(F.lit(t).alias("name"), "n")
        found = one if found is None else found.unionByName(one)
    return found


def _round_trip(fmt: str) -> Query:
    def run(s: SparkSession, d: str) -> DataFrame:
        path = f"{scratch_root(s)}/arcs-{fmt}-{uuid.uuid4().hex}"
        edges = graphs.nation_grid(s, d, 3).edges
        tables.write_arcs(edges, path, fmt)
        return tables.read_arcs(s, path, fmt, edges.columns)

    return run


for _fmt in ("parquet", "orc", "json", "csv", "text"):
    _key(f"io_roundtrip_{_fmt}", f"with {inputs.nation_pairs_sql(3)} select * from e")(_round_trip(_fmt))


def _asked(s: SparkSession, d: str) -> tuple[graphs.Graph, DataFrame, DataFrame]:
    """The nation grid, its skylines, and one query an order."""
    g = graphs.nation_grid(s, d, 3)
    paths = staged(expand_skyline(g.arcs(), g.vertices.select("v"), 3), "all-pairs")
    limited = inputs.limited(inputs.order_queries(s, d, 25), inputs.ranges(paths, 3), 3, 5, True)
    return g, paths, staged(query.with_mask(limited, 3), "queries")


@_key("io_index", _ANSWERS)
def _stored(s: SparkSession, d: str) -> DataFrame:
    """Answers from an index that was stored and loaded again."""
    g, _, asked = _asked(s, d)
    ix = labels.build_index(g)
    path = f"{scratch_root(s)}/index-{uuid.uuid4().hex}"
    tables.save_index(ix.labels, path)
    return query.route(replace(ix, labels=tables.load_index(s, path).select(*ix.labels.columns)), asked)


@_key("sql_view_route", f"{_ASKED},\n{inputs.limited_sql(3)} select qid, min(w) w, count(*) paths from lim join sky on s = src and t = dst where c1 <= coalesce(k1, c1) and c2 <= coalesce(k2, c2) group by 1")
def _views(s: SparkSession, d: str) -> DataFrame:
    """A user's own SQL on temporary views of queries and skylines."""
    _, paths, asked = _asked(s, d)
    asked.createOrReplaceTempView("route_asked")
    paths.createOrReplaceTempView("route_paths")
    return s.sql("select qid, min(w) w, count(*) paths from route_asked join route_paths on s = src and t = dst where c1 <= coalesce(k1, c1) and c2 <= coalesce(k2, c2) group by qid")


@_key("source_queries", f"with g as (select i::bigint no, (i * {query_source.SOURCE_STEP} % 25)::bigint s, ((i * {query_source.TARGET_STEP} + 1) % 25)::bigint t from range(0, 1000) r(i)) select o_orderkey qid, s, t from orders join g on (o_orderkey + o_custkey) % 1000 = no")
def _generated(s: SparkSession, d: str) -> DataFrame:
    """A thousand generated queries, dealt to the orders."""
    query_source.register(s)
    made = s.read.format("route_queries").option("rows", 1000).option("vertices", 25).load().withColumnRenamed("qid", "no")
    orders = load(s, d, "orders").select(F.col("o_orderkey").alias("qid"), ((F.col("o_orderkey") + F.col("o_custkey")) % 1000).alias("no"))
    return orders.join(F.broadcast(made), "no").select("qid", "s", "t")


# --- same and different partitions ------------------------------------------
def _placed(same: bool) -> Query:
    def run(s: SparkSession, d: str) -> DataFrame:
        g, _, asked = _asked(s, d)
        part = lambda c: g.vertices.select(F.col("v").alias(c), F.col("part").alias(f"{c}_part"))
        both = asked.join(part("s"), "s").join(part("t"), "t")
        return query.route(labels.build_index(g), both.where((F.col("s_part") == F.col("t_part")) == F.lit(same)).select(*asked.columns))

    return run


for _name, _sign in (("query_inner", "="), ("query_external", "<>")):
    _key(_name, f"with {inputs.order_queries_sql(25)} select a.* from ({_ANSWERS}) a join od on a.qid = od.qid join nation x on x.n_nationkey = od.s join nation y on y.n_nationkey = od.t where x.n_regionkey {_sign} y.n_regionkey")(_placed(_sign == "="))


# --- joins, recursion, order, aggregates -----------------------------------------
@_key("join_theta_rect", _P + ", b as (select dst box, min(w) w_lo, max(w) w_hi, min(c1) c1_lo, max(c1) c1_hi from p group by 1) select box, count(*) n from b join p on p.dst <> box and w between w_lo and w_hi and c1 between c1_lo and c1_hi group by 1")
def _rectangles(s: SparkSession, d: str) -> DataFrame:
    """Paths to other nations within a nation's rectangle; cells of the weight carry the range as an equality."""
    p = _paths(s, d)
    boxes = p.groupBy(F.col("dst").alias("box")).agg(F.min("w").alias("w_lo"), F.max("w").alias("w_hi"), F.min("c1").alias("c1_lo"), F.max("c1").alias("c1_hi"))
    cells = boxes.withColumn("cell", F.explode(F.expr("sequence(w_lo div 5, w_hi div 5)")))
    tallied = p.groupBy("dst", "w", "c1").agg(F.count("*").alias("many")).withColumn("cell", F.expr("w div 5"))
    return tallied.join(cells, "cell").where("dst <> box and w between w_lo and w_hi and c1 between c1_lo and c1_hi").groupBy("box").agg(F.sum("many").alias("n"))


_WALK = """, arcs as (select u, v, w from e union all select v, u, w from e),
walk(src, dst, hops, w) as (select u, v, 1, w from arcs union all select src, v, hops + 1, walk.w + arcs.w from walk join arcs on dst = u where hops < 4)
select src, dst, hops, count(*) walks, min(w) w from walk group by src, dst, hops"""


@_key("rec_paths_le4", _E + _WALK)
def _walks(s: SparkSession, d: str) -> DataFrame:
    """Walks of at most four edges on the nation grid, by a recursive query."""
    edges = staged(graphs.nation_grid(s, d, 3).edges.select("u", "v", "w"), "walk-edges")
    edges.createOrReplaceTempView("walk_edges")
    return s.sql("with recursive e as (select * from walk_edges)" + _WALK)


_key("topk_entropy", _P + "select * from p qualify row_number() over (partition by dst order by w * c1 * c2, w, c1, c2, src) <= 5")(
    # The product orders rows as the sum of logarithms does, without rounding.
    lambda s, d: _paths(s, d).selectExpr("*", "row_number() over (partition by dst order by w * c1 * c2, w, c1, c2, src) k").where("k <= 5").drop("k")
)
_key("agg_skyline_size", _P + "select src, dst, count(*) n from p where not exists (select 1 from p r where r.src = p.src and r.dst = p.dst and r.w <= p.w and r.c1 <= p.c1 and r.c2 <= p.c2 and r.w + r.c1 + r.c2 < p.w + p.c1 + p.c2) group by 1, 2")(
    lambda s, d: dominance.skyline(_paths(s, d), _KEYS, 7, "two_phase").groupBy(*_KEYS).agg(F.count("*").alias("n"))
)
_key("agg_approx_hops", _P + "select dst, true as close from p group by 1")(
    lambda s, d: _paths(s, d).groupBy("dst").agg((F.abs(F.approx_count_distinct("src", 0.02) - F.count_distinct("src")) <= 0.1 * F.count_distinct("src")).alias("close"))
)
_key("sample_sources", "select c_custkey v from customer where c_custkey % 97 = 0")(  # the fixed sample of sources for the largest distance
    lambda s, d: graphs.customer_grid(s, d).vertices.where("v % 97 = 0").select("v")
)


# --- trees --------------------------------------------------------------------
@_key("td_props", "select * from (values ('vertex cover', 0::bigint), ('edge cover', 0::bigint), ('connected', 0::bigint), ('parent', 0::bigint)) t(property, violations)")
def _properties(s: SparkSession, d: str) -> DataFrame:
    """Violations of the tree-decomposition properties on the supplier grid, by anti-joins and counts."""
    g = graphs.supplier_grid(s, d, 2)
    tree = labels.one_tree_shape(g).select("v", "rank", "parent", F.array_union(F.array("v"), F.col("bag")).alias("bag"))
    held = staged(tree.select(F.col("v").alias("node"), "parent", F.explode("bag").alias("x")), "bags")
    count = lambda df, name: df.agg(F.count("*").alias("violations")).select(F.lit(name).alias("property"), "violations")
    cover = g.vertices.join(held.select(F.col("x").alias("v")), "v", "left_anti")
    ends = held.select("node", F.col("x").alias("u")).join(held.select("node", F.col("x").alias("v")), "node").select("u", "v")
    edges = g.edges.select("u", "v").join(ends, ["u", "v"], "left_anti")
    above = held.select(F.col("node").alias("parent"), "x")
    # Nodes that hold x are a subtree if all but one have a parent that holds x too.
    linked = held.join(above, ["parent", "x"], "left_semi").groupBy("x").agg(F.count("*").alias("links"))
    apart = held.groupBy("x").agg(F.count("*").alias("nodes")).join(linked, "x", "left").where("nodes - coalesce(links, 0) <> 1")
    ranks = tree.select(F.col("v").alias("x"), "rank")
    lowest = held.where("x <> node").join(ranks, "x").groupBy("node", "parent").agg(F.min_by("x", "rank").alias("low")).where("not low <=> parent")
    return count(cover, "vertex cover").unionByName(count(edges, "edge cover")).unionByName(count(apart, "connected")).unionByName(count(lowest, "parent"))


def lowest_common(tree: DataFrame, pairs: DataFrame) -> DataFrame:
    """``pairs`` (s, t) with the deepest common ancestor of the two in ``tree`` (v, ancestors)."""
    side = lambda c: tree.select(F.col("v").alias(c), F.explode("ancestors").alias("lca"))
    deep = tree.select(F.col("v").alias("lca"), "depth")
    met = pairs.join(side("s"), "s").join(side("t"), ["t", "lca"]).join(deep, "lca")
    return met.groupBy("s", "t").agg(F.max_by("lca", "depth").alias("lca"))


@_key("lca_pairs", "select a.n_nationkey::bigint s, b.n_nationkey::bigint t, b.n_nationkey::bigint lca from nation a join nation b on a.n_nationkey < b.n_nationkey")
def _common(s: SparkSession, d: str) -> DataFrame:
    """All pairs of the complete graph, whose tree is a path in order of the keys."""
    g = graphs.nation_trade(s, d, 2)
    return lowest_common(labels.build_one_tree(g).tree, g.edges.select(F.col("u").alias("s"), F.col("v").alias("t")))


@_key("m_tree_shape")
def _shape(s: SparkSession, d: str) -> DataFrame:
    """Vertices, height and widest bag of every tree of the two-level index."""
    tree = labels.index_shape(graphs.supplier_grid(s, d, 3))
    return tree.groupBy("tree_id").agg(F.count("*").alias("vertices"), (F.max("depth") + 1).alias("height"), F.max(F.size("bag")).alias("width"))


# --- table functions ---------------------------------------------------------------
@F.udtf(returnType=T.StructType([T.StructField("step", T.IntegerType()), T.StructField("u", T.LongType()), T.StructField("v", T.LongType())]))
class UnfoldPath:
    """The arcs of a path given by its vertices."""

    def eval(self, nodes: list[int]) -> Iterator[tuple[int, int, int]]:
        yield from ((i, u, v) for i, (u, v) in enumerate(zip(nodes or [], (nodes or [])[1:], strict=False)))


@F.udtf(returnType=T.StructType([T.StructField("mask", T.IntegerType()), T.StructField("lvl", T.IntegerType())]))
class Lattice:
    """All subspaces of at least two criteria of an n-dimensional space."""

    def eval(self, n: int) -> Iterator[tuple[int, int]]:
        yield from ((m, m.bit_count()) for m in range(3, 1 << (n or 0)) if m.bit_count() > 1)


_STEPS = "select a.u a, a.v b, c.v c from arcs a join arcs c on a.v = c.u"
_ARCS = "arcs as (select u, v from e union all select v, u from e)"


@_key("udtf_unfold_path", f"with {inputs.nation_pairs_sql(3)}, {_ARCS}, y as ({_STEPS}) select a, b, c, 0 as step, a u, b v from y union all select a, b, c, 1, b, c from y")
def _unfold(s: SparkSession, d: str) -> DataFrame:
    staged(graphs.nation_grid(s, d, 3).edges.select("u", "v"), "walk-edges").createOrReplaceTempView("step_edges")
    s.udtf.register("unfold_path", UnfoldPath)
    return s.sql(f"with e as (select * from step_edges), {_ARCS}, y as ({_STEPS}) select a, b, c, step, u, v from y, lateral unfold_path(array(a, b, c))")


@_key("udtf_lattice", f"""with {inputs.line_spaces_sql()}, size as (select qid, bit_count(bit_or(mask))::int n from fit group by 1), many as (select n, count(*) orders from size group by 1)
select n, orders, m::int mask, bit_count(m)::int lvl from many, range(3, 32) b(m) where m < (1 << n) and bit_count(m) > 1""")
def _lattices(s: SparkSession, d: str) -> DataFrame:
    """The lattices of spaces with as many criteria as an order's lines fit, with the number of such orders."""
    s.udtf.register("lattice", Lattice)
    size = inputs.line_spaces(s, d).groupBy("qid").agg(F.bit_count(F.bit_or("mask")).cast("int").alias("n"))
    size.groupBy("n").agg(F.count("*").alias("orders")).createOrReplaceTempView("order_spaces")
    return s.sql("select n, orders, mask, lvl from order_spaces, lateral lattice(n)")
