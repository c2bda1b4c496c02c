"""All queries of the route engine, with their DuckDB forms where SQL can express them."""

from __future__ import annotations

import functools
import time
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..baselines import others
from ..baselines.expand import expand_skyline, lightest, skylines_from
from ..functions import sql as functions_sql
from ..operators import concat, cube, dominance, labels, partition, space
from ..operators.space import criteria, subspaces
from ..session import staged
from ..sources import graphs
from ..streaming import events as event_streams
from . import inputs, query, relational, surface, workloads

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = relational.QUERIES | event_streams.QUERIES | functions_sql.QUERIES | surface.QUERIES | workloads.QUERIES
SQL: dict[str, str] = relational.SQL | event_streams.SQL | functions_sql.SQL | surface.SQL | workloads.SQL
KEYS = ["src", "dst"]


def key(name: str, sql: str | None = None) -> Callable[[Query], Query]:
    def add(f: Query) -> Query:
        QUERIES[name] = f
        if sql:
            SQL[name] = sql
        return f

    return add


def _p(n: int) -> str:
    return f"p as materialized (select distinct * from ({inputs.trade_paths_sql(n)}))"


def _bits(n: int) -> str:
    return f"with {_p(n)}, b as materialized ({dominance.dominated_bits_sql('p', KEYS, n)})"


def _cols(n: int) -> str:
    return ", ".join(criteria(n))


# --- spaces and dominance -------------------------------------------------
_fit = f"with {inputs.line_spaces_sql()}, spaces as (select mask, count(*) lines from fit group by mask)"


def _spaces(s, d):
    """The subspaces in which lines fit fixed limits, with the number of lines."""
    return inputs.line_spaces(s, d).groupBy("mask").agg(F.count("*").alias("lines"))


key("subspace_lattice", f"{_fit} {space.lattice_sql('spaces', 5)}")(lambda s, d: space.lattice(_spaces(s, d), 5))
key("constraint_groups", f"{_fit}, g as ({space.constraint_groups_sql('spaces')}) select costs, n_costs, mask, sum(lines)::bigint lines from g group by all")(
    lambda s, d: space.constraint_groups(_spaces(s, d)).groupBy("costs", "n_costs", "mask").agg(F.sum("lines").alias("lines"))
)
key("mask_names", f"{_fit} select mask, lines, {space.mask_name_sql('mask')} as name from spaces")(lambda s, d: _spaces(s, d).withColumn("name", space.mask_name(F.col("mask"))))


def _rivals(s: SparkSession, d: str, n: int) -> DataFrame:
    rows = inputs.trade_paths(s, d, n).distinct()
    mine = rows.select(*KEYS, *[F.col(c).alias(f"m_{c}") for c in criteria(n)])
    return mine.join(rows.select(*KEYS, *[F.col(c).alias(f"r_{c}") for c in criteria(n)]), KEYS)


@key("dominance_pairs", f"with {_p(4)} select m.src, m.dst, count(*) filter ({dominance.dominates_sql('r', 'm', criteria(4))}) dominated from p m join p r using (src, dst) group by 1, 2")
def _dominance_pairs(s, d):
    return _rivals(s, d, 4).groupBy(*KEYS).agg(F.count_if(dominance.dominates("r_", "m_", 15)).alias("dominated"))


_le, _lt = dominance.rel_masks_sql("r", "m", 4)


@key("relation_masks", f"with {_p(4)} select ({_le})::int le, ({_lt})::int lt, count(*) pairs from p m join p r using (src, dst) group by 1, 2")
def _relation_masks(s, d):
    le, lt = dominance.rel_masks("r_", "m_", 4)
    return _rivals(s, d, 4).groupBy(le.cast("int").alias("le"), lt.cast("int").alias("lt")).agg(F.count("*").alias("pairs"))


_two = criteria(2)


@key("pair_types", f"""with {_p(4)} select case when m.w = r.w and m.c1 = r.c1 then 'indistinct' when {dominance.dominates_sql('r', 'm', _two)} then 'dominates'
  when {dominance.dominates_sql('m', 'r', _two)} then 'dominated' else 'incomparable' end as "type", count(*) pairs from p m join p r using (src, dst) group by 1""")
def _pair_types(s, d):
    return _rivals(s, d, 4).groupBy(dominance.pair_type("r_", "m_", 3).alias("type")).agg(F.count("*").alias("pairs"))


_front4 = f"with {_p(4)} {dominance.skyline_sql('p', KEYS, criteria(4))}"
for _method in ("anti", "hof", "arrow", "two_phase"):
    key(f"skyline_full_{_method}", _front4)(lambda s, d, m=_method: dominance.skyline(inputs.trade_paths(s, d, 4).distinct(), KEYS, 15, m))
key("skyline_2d_window", f"with {_p(2)} {dominance.skyline_sql('p', KEYS, criteria(2))}")(lambda s, d: dominance.skyline2(inputs.trade_paths(s, d, 2).distinct(), KEYS, "w", "c1"))
key("skyline_all_subspaces", f"{_bits(4)} " + " union all ".join(f"select {m} mask, src, dst, {_cols(4)} from b where (lost & {1 << i}) = 0" for i, m in enumerate(subspaces(4))))(
    lambda s, d: dominance.skyline_all(inputs.trade_paths(s, d, 4), KEYS, 4)
)
key("distinct_vectors", f"select distinct * from ({inputs.trade_paths_sql(5)})")(lambda s, d: dominance.distinct_vectors(inputs.trade_paths(s, d, 5), KEYS, criteria(5)))


@key("thm1_complete", f"""with {_p(3)}, f as ({dominance.skyline_sql('p', KEYS, criteria(3))}), k as (select src, dst, (min(c1) + max(c1)) // 2 k1, (min(c2) + max(c2)) // 2 k2 from p group by 1, 2)
select src, dst, min(w) w from p join k using (src, dst) where c1 <= k1 and c2 <= k2 group by 1, 2""")
def _complete(s, d):
    rows = inputs.trade_paths(s, d, 3).distinct()
    half = rows.groupBy(*KEYS).agg(*[F.expr(f"(min({c}) + max({c})) div 2").alias(k) for c, k in (("c1", "k1"), ("c2", "k2"))])
    front = dominance.skyline(rows, KEYS, 7, "two_phase")
    return front.join(half, KEYS).where("c1 <= k1 and c2 <= k2").groupBy(*KEYS).agg(F.min("w").alias("w"))


# --- path types and cubes --------------------------------------------------
_types4 = " union all ".join(
    f"select src, dst, {_cols(4)}, {m} mask, case when (lost & {1 << i}) > 0 then 'dominated' when (tied & {1 << i}) > 0 then 'indistinct' else 'incomparable' end kind from b" for i, m in enumerate(subspaces(4))
)
_T2 = cube.two_dim_bits(4)
_WHOLE = 1 << (len(subspaces(4)) - 1)
_case = f"case when ({_T2} & ~(lost | tied)) <> 0 then 'I' when (lost & {_T2}) = 0 then 'II' when (tied & ~lost & {_T2}) <> 0 then 'III' else 'IV' end"
key("subspace_types", f"{_bits(4)}, y as ({_types4}) select mask, kind as \"type\", count(*) paths from y group by 1, 2")(
    lambda s, d: cube.subspace_types(inputs.trade_paths(s, d, 4), KEYS, 4).groupBy("mask", "type").agg(F.count("*").alias("paths"))
)
key("path_case", f"{_bits(4)} select src, dst, {_cols(4)}, {_case} path_case, (lost & {_WHOLE}) = 0 is_skyline from b")(lambda s, d: cube.path_case(inputs.trade_paths(s, d, 4), KEYS, 4))
_derive = " union all ".join(f"select src, dst, {_cols(4)}, {m} mask from y where kind = 'incomparable' and (mask & {m}) = mask" for m in subspaces(4))
key("derive_case1", f"{_bits(4)}, y as materialized ({_types4}), z as ({_derive}) select distinct * from z")(
    lambda s, d: cube.derive_incomparable(cube.subspace_types(inputs.trade_paths(s, d, 4), KEYS, 4), KEYS, 4)
)
_coarse = f"p as materialized (select distinct src, dst, w // 10 w, c1 // 4 c1, c2 // 3 c2 from ({inputs.trade_paths_sql(3)}))"
_cbits = f"with {_coarse}, b as materialized ({dominance.dominated_bits_sql('p', KEYS, 3)})"
_C2, _CALL = cube.two_dim_bits(3), 1 << (len(subspaces(3)) - 1)
_ccase = f"case when ({_C2} & ~(lost | tied)) <> 0 then 'I' when (lost & {_C2}) = 0 then 'II' when (tied & ~lost & {_C2}) <> 0 then 'III' else 'IV' end"


def _coarse_paths(s, d):
    """Paths with few values a criterion, so that ties in pairs of criteria are frequent."""
    return inputs.trade_paths(s, d, 3).select(*KEYS, F.expr("w div 10 w"), F.expr("c1 div 4 c1"), F.expr("c2 div 3 c2"))


for _name, _kind, _derived in (("derive_case2", "II", cube.derive_tied), ("derive_case3", "III", cube.derive_partly_tied)):
    key(_name, f"{_cbits} select src, dst, {_cols(3)}, (lost & {_CALL}) = 0 is_skyline from b where {_ccase} = '{_kind}'")(lambda s, d, f=_derived: f(_coarse_paths(s, d), KEYS, 3))
key("derive_case4", f"{_bits(4)} select src, dst, {_cols(4)}, (lost & {_WHOLE}) = 0 is_skyline, (lost & {_WHOLE}) = 0 accepted from b where {_case} = 'IV'")(
    lambda s, d: cube.case_iv_test(inputs.trade_paths(s, d, 4), KEYS, 4)
)
_level = "least(" + ", ".join(f"case when (lost & {1 << i}) = 0 then {m.bit_count()} end" for i, m in enumerate(subspaces(4))) + ")"
key("exclusive_level", f"{_bits(4)} select src, dst, {_cols(4)}, ({_level})::int as level from b where {_level} is not null")(lambda s, d: cube.exclusive_level(inputs.trade_paths(s, d, 4), KEYS, 4))


def _minimal(n: int, only: int = -1) -> str:
    parts = []
    for i, m in enumerate(subspaces(n)):
        if only >> i & 1:
            below = [j for j, x in enumerate(subspaces(n)) if x & m == x and j != i and only >> j & 1]
            free = f"((~lost) & {sum(1 << j for j in below)}) = 0" if below else "true"
            parts.append(f"case when (lost & {1 << i}) = 0 and {free} then {1 << i} else 0 end")
    return f"({' + '.join(parts)})::bigint"


_ROOTED = sum(1 << i for i, m in enumerate(subspaces(4)) if m & 1)
_cube_sql = f"{_bits(4)} select src, dst, {_cols(4)}, {_minimal(4)} cuboids from b where (lost & {_WHOLE}) = 0"
key("cube_cuboids", _cube_sql)(lambda s, d: cube.cuberize(inputs.trade_paths(s, d, 4), KEYS, 4))
key("cube_cuboids_native", _cube_sql)(lambda s, d: cube.cuberize(inputs.trade_paths(s, d, 4), KEYS, 4, engine="sql"))
key("cube_rooted", f"{_bits(4)} select src, dst, {_cols(4)}, {_minimal(4, _ROOTED)} cuboids from b where (lost & {_WHOLE}) = 0")(
    lambda s, d: cube.cuberize(inputs.trade_paths(s, d, 4), KEYS, 4, only_rooted=True)
)
_truth = " union all ".join(f"select distinct {m} mask, src, dst, {', '.join(c if m >> i & 1 else f'0 as {c}' for i, c in enumerate(criteria(4)))} from b where (lost & {1 << k}) = 0" for k, m in enumerate(subspaces(4)))
key("cube_complete", f"{_bits(4)}, y as ({_truth}) select mask, count(*) truth, 0::bigint lost from y group by mask")(lambda s, d: cube.cube_check(inputs.trade_paths(s, d, 4), KEYS, 4))
key("m_recall_one_level")(lambda s, d: cube.cube_check(inputs.trade_paths(s, d, 4), KEYS, 4, "one_level"))
key("cuboid_read", f"{_bits(4)}, f as (select * from b where (lost & {_WHOLE}) = 0) {dominance.skyline_sql('f', KEYS, ['w', 'c1', 'c3']).replace('select m.*', f'select m.src, m.dst, m.w, m.c1, m.c2, m.c3')}")(
    lambda s, d: cube.cuboid(staged(cube.cuberize(inputs.trade_paths(s, d, 4), KEYS, 4), "cube"), KEYS, 4, space.mask_of(["w", "c1", "c3"]))
)
key("pair_boundary", f"with {_p(4)} select src, dst, min(c2) i_min, min(c3) j_min, first(c2 order by c3, c2) i_max, first(c3 order by c2, c3) j_max from p group by 1, 2")(
    lambda s, d: cube.pair_boundary(inputs.trade_paths(s, d, 4).distinct(), KEYS, "c2", "c3")
)
_hi = lambda c, n: "greatest(" + ", ".join([f"first({c} order by {b}, {c})" for b in criteria(n) if b != c] + [f"min({c})"]) + ")"
key("cube_bound", f"""with {_p(3)}, k as (select src, dst, {', '.join(f'min({c}) {c}_lo' for c in criteria(3))}, {', '.join(f'{_hi(c, 3)} {c}_hi' for c in criteria(3))} from p group by 1, 2)
select k.*, a.above from k join (select src, dst, count(*) filter ({' and '.join(f'{c} > {c}_hi' for c in criteria(3))}) above from p join k using (src, dst) group by 1, 2) a using (src, dst)""")(
    lambda s, d: cube.cube_bound(inputs.trade_paths(s, d, 3).distinct(), KEYS, 3)
)


# --- concatenation ----------------------------------------------------------
def _sides(s, d):
    return inputs.fronts(s, d, 3, "nation"), inputs.fronts(s, d, 3, "region")


_side_sql = f"""with pl as (select distinct * from ({inputs.trade_paths_sql(3)})), pr as (select distinct * from ({inputs.trade_paths_sql(3, 'region')})),
l as materialized ({dominance.skyline_sql('pl', KEYS, criteria(3))}), r as materialized ({dominance.skyline_sql('pr', KEYS, criteria(3))}),
s as (select l.src, r.dst, l.dst hop, {', '.join(f'l.{c} + r.{c} {c}' for c in criteria(3))} from l join r on l.dst = r.src)"""
_hopkeys = ["src", "dst", "hop"]
key("concat_pairs", f"{_side_sql} select src, dst, count(*) sums, min(w) w, max(c1) c1, sum(c2)::bigint c2 from s group by 1, 2")(
    lambda s, d: concat.concat(*_sides(s, d), 3).groupBy(*KEYS).agg(F.count("*").alias("sums"), F.min("w").alias("w"), F.max("c1").alias("c1"), F.sum("c2").alias("c2"))
)
_cut = lambda m: ", ".join(f"{c}" if m >> i & 1 else f"0::bigint {c}" for i, c in enumerate(criteria(3)))
_per_mask = ", ".join(f"d{m} as materialized (select distinct src, dst, hop, {_cut(m)} from s)" for m in subspaces(3))
_concat_sql = f"{_side_sql}, {_per_mask} " + " union all ".join(
    f"select {m} mask, * from ({dominance.skyline_sql(f'd{m}', _hopkeys, [c for i, c in enumerate(criteria(3)) if m >> i & 1])})" for m in subspaces(3)
)
key("concat_cube_naive", _concat_sql)(lambda s, d: concat.concat_cube(*[staged(x, "side") for x in _sides(s, d)], 3, "per_subspace"))
key("concat_cube_derived", _concat_sql)(lambda s, d: concat.concat_cube(*_sides(s, d), 3, "derived"))
_le3, _lt3 = dominance.rel_masks_sql("r", "m", 3)
key("dominator_lists", f"""with {_p(3)}, k as (select m.src, m.dst, {', '.join(f'm.{c}' for c in criteria(3))}, {', '.join(f'count(*) filter (r.{c} <= m.{c}) - 1 before_{c}' for c in criteria(3))},
  count(*) filter (bit_count(({_le3})::int) >= 2 and ({_lt3}) > 0) marked from p m join p r using (src, dst) group by {', '.join(f'm.{c}' for c in [*KEYS, *criteria(3)])}) select * from k""")(
    lambda s, d: concat.dominator_lists(inputs.trade_paths(s, d, 3), KEYS, 3)
)
_super = " | ".join(f"(case when (cuboids & {1 << i}) > 0 then {space.super_bits(4, m) & ~(1 << i)} else 0 end)" for i, m in enumerate(subspaces(4)))
key("prune_count_super", f"{_bits(4)}, q as (select src, dst, {_cols(4)}, {_minimal(4)} cuboids from b where (lost & {_WHOLE}) = 0) select *, bit_count(({_super})::bigint)::bigint pruned from q")(
    lambda s, d: cube.supersets_pruned(cube.cuberize(inputs.trade_paths(s, d, 4), KEYS, 4, engine="sql"), 4)
)
_ruled = " + ".join(f"case when (le & {m}) = {m} and (lt & {m}) > 0 then 1 else 0 end" for m in subspaces(4))
key("prune_count_sub", f"""with {_p(4)}, x as (select m.src, m.dst, {', '.join(f'm.{c}' for c in criteria(4))}, ({_le})::int le, ({_lt})::int lt from p m join p r using (src, dst)),
y as (select *, row_number() over (partition by src, dst, {_cols(4)} order by bit_count(le) desc, le desc, lt desc) nth from x where lt > 0) select src, dst, {_cols(4)}, ({_ruled})::bigint pruned from y where nth = 1""")(
    lambda s, d: concat.subsets_pruned(inputs.trade_paths(s, d, 4), KEYS, 4)
)
key("entropy_rank", f"with {_p(4)} select src, dst, {_cols(4)}, round(ln(w) + ln(c1) + ln(c2) + ln(c3), 6) entropy, (row_number() over (partition by src, dst order by w * c1 * c2 * c3, {_cols(4)}))::int place from p")(
    lambda s, d: inputs.trade_paths(s, d, 4).distinct().withColumn("entropy", F.round(concat.entropy(4), 6)).withColumn("place", F.expr(f"row_number() over (partition by src, dst order by w * c1 * c2 * c3, {_cols(4)})"))
)


def _block_sql(table: str, k: int) -> str:
    names = criteria(4)
    return f"z as (select * from (select *, row_number() over (partition by src, dst order by w * c1 * c2 * c3, {_cols(4)}) nth from {table}) where nth <= {k}) select m.* from p m where not exists (select 1 from z r where r.src = m.src and r.dst = m.dst and {dominance.dominates_sql('r', 'm', names)})"


key("block_prune", f"with {_p(4)}, {_block_sql('p', 8)}")(lambda s, d: concat.block_filter(inputs.trade_paths(s, d, 4).distinct(), KEYS, 4, 8))
key("block_seeded", f"with {_p(4)}, seed as (select * from p where c3 <= 3), {_block_sql('seed', 4)}")(
    lambda s, d: concat.block_filter(inputs.trade_paths(s, d, 4).distinct(), KEYS, 4, 4, inputs.trade_paths(s, d, 4).where("c3 <= 3"))
)
_hops_sql = f"{_side_sql}, h as materialized (select distinct * from s), f as materialized ({dominance.skyline_sql('h', _hopkeys, criteria(3))}), g as materialized (select distinct src, dst, {_cols(3)} from f) {dominance.skyline_sql('g', KEYS, criteria(3))}"
key("hops_hopfirst", _hops_sql)(lambda s, d: concat.concat_hops(*_sides(s, d), 3, "hop"))
key("hops_subspacefirst", _hops_sql)(lambda s, d: concat.concat_hops(*[staged(x, "side") for x in _sides(s, d)], 3, "subspace"))
_box_sql = f"{_side_sql}, bx as materialized (select src, dst, hop, {', '.join(f'min({c}) {c}_lo, max({c}) {c}_hi' for c in criteria(3))} from s group by 1, 2, 3)"


def _boxes(s, d):
    return concat.hop_boxes(*_sides(s, d), 3)


def _candidate_sql(cols: list[str]) -> str:
    le = " and ".join(f"r.{c}_hi <= m.{c}_lo" for c in cols)
    lt = " or ".join(f"r.{c}_hi < m.{c}_lo" for c in cols)
    return f"select m.src, m.dst, m.hop from bx m where not exists (select 1 from bx r where r.src = m.src and r.dst = m.dst and {le} and ({lt}))"


_of = lambda m: [c for i, c in enumerate(criteria(3)) if m >> i & 1]
key("hop_boxes", f"{_box_sql} select * from bx")(_boxes)
key("hop_prune_2d", f"{_box_sql} {_candidate_sql(['w', 'c1'])}")(lambda s, d: concat.hop_prune_2d(_boxes(s, d), "w", "c1"))
key("hop_cube_box", f"{_box_sql} " + " union all ".join(f"select {m} mask, * from ({_candidate_sql(_of(m))})" for m in subspaces(3)))(lambda s, d: concat.hop_cube(staged(_boxes(s, d), "boxes"), 3))
_u2d = lambda m: " union ".join(_candidate_sql([a, b]) for i, a in enumerate(_of(m)) for b in _of(m)[i + 1 :])
key("hop_cube_union", f"{_box_sql} " + " union all ".join(f"select {m} mask, * from ({_u2d(m)})" for m in subspaces(3)))(lambda s, d: concat.hop_cube(staged(_boxes(s, d), "boxes"), 3, "union2d"))
key("subspace_ranges", f"with {_p(4)} select src, dst, {', '.join(f'min({c}) {c}_lo, max({c}) {c}_hi' for c in criteria(4))} from p group by 1, 2")(lambda s, d: concat.subspace_ranges(inputs.trade_paths(s, d, 4), KEYS, 4))
key("m_hop_prune", f"{_box_sql} select src, dst, count(*) hops, count(*) filter (k.hop is not null) hops_kept from bx left join ({_candidate_sql(criteria(3))}) k using (src, dst, hop) group by 1, 2")(
    lambda s, d: (lambda bx: bx.join(concat.hop_candidates(bx, 3, 7).withColumn("kept", F.lit(1)), _hopkeys, "left").groupBy(*KEYS).agg(F.count("*").alias("hops"), F.count("kept").alias("hops_kept")))(staged(_boxes(s, d), "boxes"))
)
key("approx_skyline", f"{_front4.replace('select m.*', 'select count(*) as full, 0::bigint as uncovered')}")(
    lambda s, d: others.covered_within(inputs.trade_paths(s, d, 4), KEYS, 4, 10).select("full", "uncovered")
)

# --- limits: clipping, witnesses, early stop ------------------------------------
_LIMITS = {"c1": 40, "c2": 12}
_in_limits = " and ".join(f"{c} <= {k}" for c, k in _LIMITS.items())
_low, _high = (" and ".join(f"{c}_{e} <= {k}" for c, k in _LIMITS.items()) for e in ("lo", "hi"))
key("clip_labels", f"{_side_sql} select * from l where {_in_limits}")(lambda s, d: concat.clip(_sides(s, d)[0], _LIMITS))
_witness_sql = f"{_box_sql}, f as (select *, min(case when {_high} then w_lo end) over (partition by src, dst) bound from bx where {_low}) select src, dst, hop, w_lo from f where bound is null or w_lo <= bound"
key("hop_prune_witness", _witness_sql)(lambda s, d: concat.hop_witness(_boxes(s, d), _LIMITS))
_least_sql = f"{_side_sql}, g as (select src, dst, w, c1, c2, row_number() over (partition by src, dst order by w, c1, c2) nth from s where {_in_limits}) select src, dst, w, c1, c2 from g where nth = 1"
key("early_stop", _least_sql)(lambda s, d: concat.first_feasible(*[staged(x, "side") for x in _sides(s, d)], 3, _LIMITS))


@key("m_recall_clip")
def _recall_clip(s, d):
    """Of hops that hold an answer, those that the reading with cut boxes loses."""
    left, right = (concat.clip(staged(x, "side"), _LIMITS) for x in _sides(s, d))
    sums = staged(concat.clip(concat.concat(left, right, 3), _LIMITS), "sums")
    kept = concat.hop_witness(concat.hop_boxes(left, right, 3), _LIMITS, "box_clip").select(*_hopkeys)
    least = lambda df: df.groupBy(*KEYS).agg(F.min("w").alias("w"))
    truth = least(sums).join(least(sums.join(kept, _hopkeys, "left_semi")).withColumnRenamed("w", "got"), KEYS, "left")
    return truth.agg(F.count("*").alias("pairs"), F.count_if(F.expr("got is null or got > w")).alias("lost"))


# --- graphs, partitions, boundaries -----------------------------------------
_g1 = f"with {inputs.nation_pairs_sql(3)}"
key("g1_nation_grid", f"with {inputs.nation_pairs_sql(5)} select * from e")(lambda s, d: graphs.nation_grid(s, d, 5).edges)
key("g2_supplier_grid", f"with {inputs.key_grid_sql('supplier', 's_suppkey', 's_acctbal', 5, 5)} select * from e")(lambda s, d: graphs.supplier_grid(s, d, 5).edges)
key("g3_customer_grid", f"with {inputs.key_grid_sql('customer', 'c_custkey', 'c_acctbal', 3, 2)} select * from e")(lambda s, d: graphs.customer_grid(s, d, 3).edges)
key("g4_nation_trade", f"with {inputs.nation_pairs_sql(5, True)} select * from e")(lambda s, d: graphs.nation_trade(s, d, 5).edges)
key("g5_embed_ladder")(lambda s, d: graphs.embed_ladder(s, d).edges)
key("g6_event_flow", """with t as (select event_type, (row_number() over (order by event_type) - 1)::bigint k from (select distinct event_type from events)),
x as (select user_id, event_id, epoch_us(ts) us, round(value * 100)::bigint cents, k * 4 + ((epoch_us(ts) // 3600000000) % 24) // 6 st from events join t using (event_type)),
m as (select lag(st) over q u, st v, us - lag(us) over q gap, cents from x window q as (partition by user_id order by us, event_id)),
a as (select u, v, count(*) n, sum(gap // 60000000)::bigint mi, sum(cents)::bigint ce from m where u is not null and u <> v group by 1, 2)
select u, v, (1 + (mi // n) // 60)::bigint w, (1 + (ce // n) // 500)::bigint c1, (1 + 100 // n)::bigint c2 from a""")(lambda s, d: graphs.event_flow(s, d).edges)
key("g7_copurchase")(lambda s, d: graphs.copurchase(s, d).edges)
_grid = f"with {inputs.key_grid_sql('customer', 'c_custkey', 'c_acctbal', 3, 2)}"
_tile = lambda v: f"((({v} // g) // 13) * ((g + 12) // 13) + ({v} % g) // 13)::int"
_placed = f"{_grid}, y as (select e.*, {_tile('u')} pu, {_tile('v')} pv from e, size)"
key("membership", f"{_grid} select k v, {_tile('k')} part from keys, size")(lambda s, d: graphs.customer_grid(s, d).vertices.select("v", "part"))
key("cut_edges", f"{_placed} select u, v, w, c1, c2 from y where pu <> pv")(lambda s, d: (lambda g: partition.cut_edges(g, g.vertices))(graphs.customer_grid(s, d)))
key("boundary_vertices", f"{_placed} select u v, pu part from y where pu <> pv union select v, pv from y where pu <> pv")(lambda s, d: (lambda g: partition.boundary_vertices(g, g.vertices))(graphs.customer_grid(s, d)))
key("partition_graph", f"{_placed} select distinct least(pu, pv) a, greatest(pu, pv) b from y where pu <> pv")(lambda s, d: (lambda g: partition.partition_graph(g, g.vertices))(graphs.customer_grid(s, d)))
key("bfs_membership")(lambda s, d: partition.bfs_partition(graphs.supplier_grid(s, d), 4))

_inner = f"""{_g1.replace('e as materialized', 'whole as materialized')}, part as (select n_nationkey::bigint v, n_regionkey p from nation),
cut as (select w.* from whole w join part a on a.v = w.u join part b on b.v = w.v where a.p <> b.p), e as materialized (select * from whole),
{inputs.closure_sql(3)}, clique as (select sky.src u, sky.dst v, {_cols(3)} from sky join part a on a.v = src join part b on b.v = dst where a.p = b.p and src < dst),
every as materialized (select distinct * from (select u, v, {_cols(3)} from cut union all select * from clique)) {dominance.skyline_sql('every', ['u', 'v'], criteria(3))}"""
key("boundary_graph", _inner)(lambda s, d: (lambda g: partition.boundary_graph(g, g.vertices, staged(partition.boundary_vertices(g, g.vertices), "boundary")))(graphs.nation_grid(s, d, 3)))

# --- skylines of all pairs, and queries on every order ------------------------
_sky = f"{_g1},\n{inputs.closure_sql(3)}"
_asked = f"{_sky},\n{inputs.order_queries_sql(25)},\n{inputs.ranges_sql(3)}"


def _all_pairs(s, d, n=3):
    g = graphs.nation_grid(s, d, n)
    return g, staged(skylines_from(g.arcs(), g.vertices.select("v"), n), "all-pairs")


def _queries(s, d, paths, n=3, tenths=5, mixed=True):
    return staged(query.with_mask(inputs.limited(inputs.order_queries(s, d, 25), inputs.ranges(paths, n), n, tenths, mixed), n), "queries")


key("b3_skyline", f"{_sky} select * from sky")(lambda s, d: (lambda g: expand_skyline(g.arcs(), g.vertices.select("v"), 3))(graphs.nation_grid(s, d, 3)))
key("skylines_from", f"{_sky} select * from sky")(lambda s, d: _all_pairs(s, d)[1])
key("boundary_closure", f"{_sky} select * from sky")(
    lambda s, d: (lambda g: partition.boundary_closure(g, g.vertices, staged(partition.boundary_vertices(g, g.vertices), "boundary")))(graphs.nation_grid(s, d, 3))
)
key("sp_weight", f"{_sky} select src, dst, min(w) w from sky group by 1, 2")(lambda s, d: (lambda g: lightest(g.arcs(), g.vertices.select("v")))(graphs.nation_grid(s, d, 3)))
key("m_skyline_counts", f"{_sky} select src, dst, count(*) paths from sky group by 1, 2")(lambda s, d: _all_pairs(s, d)[1].groupBy(*KEYS).agg(F.count("*").alias("paths")))
key("od_pairs", f"with {inputs.order_queries_sql(25)} select * from od")(lambda s, d: inputs.order_queries(s, d, 25))
key("constraint_ranges", f"{_sky}, {inputs.ranges_sql(3)} select * from rng")(lambda s, d: inputs.ranges(_all_pairs(s, d)[1], 3))
_band = "case when 4 * w_light >= 2 * m then 3 when 8 * w_light >= 2 * m then 2 when 16 * w_light >= 2 * m then 1 else 0 end"


@key("od_bands", f"{_asked}, far as (select max(w_light) m from rng) select qid, s, t, w_light w, ({_band})::int band from od join rng on s = src and t = dst, far")
def _bands(s, d):
    r = staged(inputs.ranges(_all_pairs(s, d)[1], 3), "ranges")
    far = r.agg(F.max("w_light").alias("m"))
    return inputs.order_queries(s, d, 25).join(r, (F.col("s") == F.col("src")) & (F.col("t") == F.col("dst"))).join(F.broadcast(far)).select("qid", "s", "t", F.col("w_light").alias("w"), F.expr(_band).cast("int").alias("band"))


_grid_sql = ", ".join(f"{inputs.limited_sql(3, r, False).replace('lim as', f'lim{r} as')}" for r in (1, 3, 5, 7, 9))
key("constraint_grid", f"{_asked}, {_grid_sql} " + " union all ".join(f"select {r} tenths, * from lim{r}" for r in (1, 3, 5, 7, 9)))(
    lambda s, d: (lambda p: functools.reduce(DataFrame.unionByName, [inputs.limited(inputs.order_queries(s, d, 25), inputs.ranges(p, 3), 3, r, False).select(F.lit(r).alias("tenths"), "*") for r in (1, 3, 5, 7, 9)]))(_all_pairs(s, d)[1])
)
_answers = f"{_asked}, {inputs.limited_sql(3)}, {inputs.answers_sql(3)}"


def _route(mode: str, two_level: bool = True, directed: bool = False) -> Query:
    def run(s, d):
        g, paths = _all_pairs(s, d)
        q = _queries(s, d, paths)
        g = inputs.both_ways(g) if directed else g
        ix = labels.build_index(g, mode=mode) if two_level else labels.build_one_tree(g, mode=mode)
        return query.route(ix, q)

    return run


key("query_flexible_cube", _answers)(_route("cube"))
key("query_one_tree", _answers)(_route("cube", False))
key("query_directed", _answers)(_route("cube", False, True))
key("b1_query", _answers)(_route("full"))
key("b2_query", _answers)(_route("multi"))
key("b3_query", _answers)(lambda s, d: (lambda p: query.route_from_paths(p, _queries(s, d, p), 3))(_all_pairs(s, d)[1]))
key("b4_ranked", _answers)(lambda s, d: (lambda gp: others.ranked_route(gp[0], _queries(s, d, gp[1])).drop("looked"))(_all_pairs(s, d)))
key("b5_hierarchy", _answers)(lambda s, d: (lambda gp: others.hierarchy_route(labels.build_one_tree(gp[0], mode="full", block=0), _queries(s, d, gp[1])))(_all_pairs(s, d)))
_fixed_sql = f"{_sky},\n{inputs.order_queries_sql(25)}, lim as (select qid, s, t, 14::bigint k1, 20::bigint k2 from od), {inputs.answers_sql(3)}"
key("query_fixed", _fixed_sql)(lambda s, d: (lambda g: query.route_fixed(labels.build_index(g), inputs.order_queries(s, d, 25), {1: 14, 2: 20}))(graphs.nation_grid(s, d, 3)))
key("query_infeasible", _fixed_sql.replace("14::bigint k1, 20::bigint k2", "1::bigint k1, 1::bigint k2"))(
    lambda s, d: (lambda g: query.route_fixed(labels.build_index(g), inputs.order_queries(s, d, 25), {1: 1, 2: 1}))(graphs.nation_grid(s, d, 3))
)
_csp = f"{_sky},\n{inputs.order_queries_sql(25)}, lim as (select qid, s, t, 12::bigint k1, null::bigint k2 from od), {inputs.answers_sql(3)}"
key("query_csp1", _csp)(lambda s, d: (lambda g: query.route_fixed(labels.build_index(g), inputs.order_queries(s, d, 25), {1: 12}))(graphs.nation_grid(s, d, 3)))
_options = "z as (select distinct qid, 1 + case when k1 is not null then 2 else 0 end + case when k2 is not null then 4 else 0 end mask, w, case when k1 is not null then c1 else 0 end c1, case when k2 is not null then c2 else 0 end c2 from lim join sky on s = src and t = dst where (k1 is null or c1 <= k1) and (k2 is null or c2 <= k2))"
key("query_skyline", f"{_asked}, {inputs.limited_sql(3)}, {_options} {dominance.skyline_sql('z', ['qid'], criteria(3))}")(
    lambda s, d: (lambda gp: query.route_skyline(labels.build_index(gp[0]), _queries(s, d, gp[1])))(_all_pairs(s, d))
)


@key("query_ancestor", f"""with {inputs.nation_pairs_sql(2, True)}, {inputs.closure_sql(2)}
select src s, dst t, min(w) w from sky where src < dst and c1 <= 9 group by 1, 2""")
def _ancestor(s, d):
    """On a complete graph each tree is a stick: of two vertices one is the other's ancestor, and their label is read as it is."""
    ix = labels.build_one_tree(graphs.nation_trade(s, d, 2))
    rows = ix.labels.where("not zero and c1 <= 9")
    return rows.groupBy(F.least("v", "anc").alias("s"), F.greatest("v", "anc").alias("t")).agg(F.min("w").alias("w"))


@key("m_agreement", f"{_asked}, {inputs.limited_sql(3)} select 'cube' as method, count(*) queries, 0::bigint differing from lim union all select 'full', count(*), 0 from lim")
def _agreement(s, d):
    g, paths = _all_pairs(s, d)
    q = _queries(s, d, paths)
    truth = staged(query.route_from_paths(paths, q, 3), "truth").toDF("qid", "tw", "t1", "t2", "ts")
    parts = []
    for mode in ("cube", "full"):
        got = query.route(labels.build_index(g, mode=mode), q).join(truth, "qid")
        same = F.col("w").eqNullSafe(F.col("tw")) & F.col("c1").eqNullSafe(F.col("t1")) & F.col("c2").eqNullSafe(F.col("t2"))
        parts.append(got.agg(F.count("*").alias("queries"), F.count_if(~same).alias("differing")).select(F.lit(mode).alias("method"), "queries", "differing"))
    return parts[0].unionByName(parts[1])


# --- measures of indices -----------------------------------------------------
def index_measures(ix: labels.Index) -> DataFrame:
    """(measure, value): rows, addresses of rows in cuboids, tree height and bag width, concatenations."""
    addresses = F.bit_count("cuboids") if ix.mode == "cube" else F.lit(1)
    size = ix.labels.where("not zero").agg(F.count("*").alias("path_rows"), F.sum(addresses).cast("long").alias("addresses"))
    cost = ix.costs.agg(*[F.sum(c).cast("long").alias(c) for c in ("sums", "after_block", "hops", "hops_kept")], F.max("height").cast("long").alias("height"), F.max("width").cast("long").alias("width"))
    wide = size.join(F.broadcast(cost))
    return wide.unpivot([], wide.columns, "measure", "value")


for _m in ("cube", "full", "multi"):
    key(f"m_index_{_m}")(lambda s, d, m=_m: index_measures(labels.build_index(graphs.supplier_grid(s, d, 3), mode=m)))


def _one_tree(s, d, n: int, **options) -> tuple[labels.Index, float]:
    """An index of the nation grid, and the seconds that it took."""
    g = graphs.nation_grid(s, d, n)
    g = graphs.Graph(g.vertices, staged(g.edges, "grid"), n)
    began = time.perf_counter()
    ix = labels.build_one_tree(g, **options)
    return ix, time.perf_counter() - began


def _compared(parts: list[DataFrame]) -> DataFrame:
    return functools.reduce(DataFrame.unionByName, parts)


key("query_spread", _answers)(lambda s, d: (lambda gp: query.route(labels.build_one_tree(gp[0], order="spread"), _queries(s, d, gp[1])))(_all_pairs(s, d)))


@key("w1_index_grid")
def _w1(s, d):
    """Size, shape and build seconds of the three label indices by the number of criteria."""
    parts = []
    for n in (2, 3, 4):
        for mode in ("cube", "full", "multi"):
            ix, took = _one_tree(s, d, n, mode=mode)
            parts.append(index_measures(ix).withColumn("seconds", F.lit(round(took, 3))).select(F.lit(n).alias("n"), F.lit(mode).alias("method"), "measure", "value", "seconds"))
    return _compared(parts)


@key("w6_orders_grid")
def _w6(s, d):
    """Shape and size of the index by the order of contraction."""
    return _compared([index_measures(_one_tree(s, d, 3, order=o)[0]).select(F.lit(o).alias("order"), "measure", "value") for o in ("min_degree", "spread")])


@key("w7_block_and_pruning_grid")
def _w7(s, d):
    """Sums and hops of a build by the size of the entropy block, with and without pruned hops."""
    return _compared([index_measures(_one_tree(s, d, 4, block=k, prune=p)[0]).select(F.lit(k).alias("block"), F.lit(p).alias("pruned"), "measure", "value") for k in (0, 8, 32) for p in (False, True)])


key("m_index_directed")(lambda s, d: index_measures(labels.build_one_tree(graphs.event_flow(s, d))))
key("elim_tree")(lambda s, d: labels.build_one_tree(graphs.nation_grid(s, d, 3)).tree.select("v", "rank", "parent", "depth", F.concat_ws(",", F.transform("bag", lambda x: x.cast("string"))).alias("bag")))
key("stick_complete", "select 25::bigint as height, 24::bigint as parents")(
    lambda s, d: labels.build_one_tree(graphs.nation_trade(s, d, 2)).tree.agg((F.max("depth") + 1).cast("long").alias("height"), F.count_distinct("parent").alias("parents"))
)
