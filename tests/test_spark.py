"""Plans on small tables: agreement of the skyline plans and of all exact methods."""

import itertools

import numpy as np

from critroute import kernels
from critroute.baselines.expand import expand_skyline
from critroute.baselines.others import ranked_route
from critroute.operators import concat, dominance, labels
from critroute.operators.space import criteria
from critroute.plans import query
from critroute.sources.graphs import Graph


def _rows(spark, vectors, n):
    return spark.createDataFrame([(1, 2, *map(int, v)) for v in vectors], "src long, dst long, " + ", ".join(f"{c} long" for c in criteria(n)))


def test_skyline_plans_agree(spark):
    rng = np.random.default_rng(4)
    v = rng.integers(1, 9, (80, 3))
    rows = _rows(spark, v, 3).distinct()
    want = {tuple(map(int, x)) for x in kernels.sky(v)}
    for method in ("anti", "hof", "arrow", "two_phase"):
        got = {tuple(r)[2:] for r in dominance.skyline(rows, ["src", "dst"], 7, method).collect()}
        assert got == want, method


def test_block_filter_keeps_the_skyline(spark):
    v = np.random.default_rng(5).integers(1, 9, (60, 3))
    rows = _rows(spark, v, 3).distinct()
    left = {tuple(r)[2:] for r in concat.block_filter(rows, ["src", "dst"], 3, 4).collect()}
    assert {tuple(map(int, x)) for x in kernels.sky(v)} <= left


def test_two_levels_answer_like_search(spark):
    rng = np.random.default_rng(6)
    side, edges = 6, []
    for i, j in itertools.product(range(side), repeat=2):
        k = i * side + j
        edges += [(k, x, *map(int, rng.integers(1, 9, 3))) for x, ok in ((k + 1, j + 1 < side), (k + side, i + 1 < side)) if ok]
    vertices = spark.createDataFrame([(k, (k // side) // 3 * 2 + (k % side) // 3) for k in range(side * side)], "v long, part int")
    g = Graph(vertices, spark.createDataFrame(edges, "u long, v long, w long, c1 long, c2 long"), 3)
    paths = expand_skyline(g.arcs(), g.vertices.select("v"), 3)
    asked = [(q, int(s), int(t), *[None if x > 30 else int(x) for x in rng.integers(8, 45, 2)]) for q, (s, t) in enumerate(rng.integers(0, 36, (60, 2)))]
    queries = query.with_mask(spark.createDataFrame(asked, "qid long, s long, t long, k1 long, k2 long"), 3)
    want = sorted(map(tuple, query.route_from_paths(paths, queries, 3).collect()), key=lambda r: r[0])
    for mode in ("cube", "full", "multi"):
        got = sorted(map(tuple, query.route(labels.build_index(g, mode=mode), queries).collect()), key=lambda r: r[0])
        assert got == want, mode


def test_ranked_routes_are_all_settled(spark):
    rng = np.random.default_rng(7)
    edges = [(i, j, *map(int, rng.integers(1, 9, 3))) for i in range(9) for j in range(i + 1, 9)]
    g = Graph(spark.createDataFrame([(k, 0) for k in range(9)], "v long, part int"), spark.createDataFrame(edges, "u long, v long, w long, c1 long, c2 long"), 3)
    asked = [(q, int(s), int(t), int(a), int(b)) for q, (s, t, a, b) in enumerate(rng.integers(0, 9, (30, 4)))]
    queries = query.with_mask(spark.createDataFrame(asked, "qid long, s long, t long, k1 long, k2 long"), 3)
    want = sorted(map(tuple, query.route_from_paths(expand_skyline(g.arcs(), g.vertices.select("v"), 3), queries, 3).collect()), key=lambda r: r[0])
    got = sorted(map(tuple, ranked_route(g, queries, 3).drop("looked").collect()), key=lambda r: r[0])
    assert got == want and {r[-1] for r in got} == {"ok", "infeasible"}


def test_shapes_are_those_of_the_indices(spark):
    rng = np.random.default_rng(8)
    ends = [(k, x) for k in range(36) for x, ok in ((k + 1, k % 6 < 5), (k + 6, k < 30)) if ok and 17 not in (k, x)]
    edges = [(u, v, *map(int, rng.integers(1, 9, 2))) for u, v in [*ends, (40, 41), (41, 42)]]
    vertices = [(k, (k // 6) // 3 * 2 + (k % 6) // 3) for k in range(36)] + [(40, 3), (41, 1), (42, 3)]
    g = Graph(spark.createDataFrame(vertices, "v long, part int"), spark.createDataFrame(edges, "u long, v long, w long, c1 long"), 2)
    names = ["tree_id", "v", "rank", "parent", "depth", "bag"]
    rows = lambda df: sorted(map(str, df.select(*names).collect()))
    assert rows(labels.index_shape(g)) == rows(labels.build_index(g).tree)
    assert rows(labels.one_tree_shape(g)) == rows(labels.build_one_tree(g).tree)


def test_shape_of_a_grid_takes_no_path_sets():
    side = 60
    near = {k: {x for x, ok in ((k + 1, k % side < side - 1), (k - 1, k % side), (k + side, True), (k - side, True)) if ok and 0 <= x < side * side} for k in range(side * side)}
    rows = kernels.shape(near)
    assert len(rows) == side * side and sum(p is None for _, _, p, _, _ in rows) == 1
