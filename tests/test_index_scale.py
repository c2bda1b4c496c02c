"""The index's build: bounded closure, packed path sets, and labels by branches give what the plain forms give."""

import itertools
from collections import Counter

import numpy as np
import pytest

from critroute import kernels
from critroute.operators import labels, partition, space
from critroute.session import staged
from critroute.sources.graphs import Graph


def _grid(rows, columns, seed=0, n=3, high=9):
    ends = [(i * columns + j, x) for i, j in itertools.product(range(rows), range(columns)) for x, ok in ((i * columns + j + 1, j + 1 < columns), ((i + 1) * columns + j, i + 1 < rows)) if ok]
    us, vs = zip(*ends, strict=True)
    return us, vs, np.random.default_rng(seed).integers(1, high, (len(ends), n))


@pytest.mark.parametrize("directed", [False, True])
@pytest.mark.parametrize("seed", range(3))
def test_bounded_search_finds_all_skylines_between_ends(seed, directed):
    us, vs, c = _grid(5, 5, seed)
    if directed:  # some arcs are one way, and vertex 25 is only left
        us, vs, c = us + vs[::2] + (25,), vs + us[::2] + (3,), np.concatenate([c, c[::-2], [[1, 1, 1]]])
    # A part whose ends have direct paths, one of whose has none, and one that can't be left.
    paths = kernels.PathSets.of(us, vs, c, directed, [30])
    for ends in ([0, 1, 5, 6], [0, 12, 24], [2, 25, 30] if directed else [2, 30], [7]):
        got = {(s, t): x for s, t, x in kernels.search_between(paths, ends)}
        want = {(s, t): x for s in ends for t, x in kernels.search(paths, s, set(ends)).items() if (s != t if directed else s < t)}
        assert got.keys() == want.keys()
        assert all(np.array_equal(got[k], want[k]) for k in want)


def test_bounded_search_stays_near_its_ends(monkeypatch):
    calls = Counter()
    sky = kernels.sky

    def counted(v):
        calls[length] += 1
        return sky(v)

    for length in (20, 400):
        us, vs, c = _grid(3, length)
        paths = kernels.PathSets.of([*us, 0, 0], [*vs, length + 1, 2], np.concatenate([c, [[12, 12, 12], [18, 18, 18]]]), False)
        with monkeypatch.context() as m:
            m.setattr(kernels, "sky", counted)
            found = list(kernels.search_between(paths, [0, 1, length]))
        assert len(found) == 3
    assert calls[400] < 2 * calls[20]


@pytest.mark.parametrize(("n", "block"), list(itertools.product((2, 3, 4), (0, 4, 32))))
def test_packed_sets_give_the_sets_and_counts_of_matrices(monkeypatch, n, block):
    def built(high):
        paths = kernels.PathSets.of(*_grid(6, 6, n, n, high)[:2], _grid(6, 6, n, n, high)[2], False)
        t = kernels.eliminate(paths, (), block)
        return t.out, kernels.assign_labels(t, False, block, block > 0), t.counts

    for high in (9, 1 << 40):  # the larger criteria fit no packed vector of 3 or 4
        got = built(high)
        with monkeypatch.context() as m:
            m.setattr(kernels, "_by_size", lambda f, n: f(kernels.Rows(n)))
            want = built(high)
        for a, b in zip(got[:2], want[:2], strict=True):
            assert a.keys() == b.keys() and all(np.array_equal(a[k], b[k]) for k in a)
        assert got[2] == want[2] and got[2].sums


def test_sums_that_leave_their_bits_are_refused():
    code = kernels.Packed(3)
    top = code.pack(np.array([[code.most, 1, 1]]))
    assert code.unpack(top).tolist() == [[code.most, 1, 1]]
    with pytest.raises(OverflowError):
        code.sums(top, top)
    with pytest.raises(OverflowError):
        code.pack(np.array([[1, 1, code.most + 1]]))


@pytest.mark.parametrize("n", [2, 3, 4, 6])
def test_smallest_subspaces_of_few_and_many_vectors(n):
    masks = space.subspaces(n)
    for size in (1, 40, kernels.FEW + 50):
        v = np.unique(np.random.default_rng(n).integers(1, 12, (size, n)), axis=0)
        lost = [sum(1 << i for i, m in enumerate(masks) if any(all(r[k] <= x[k] for k in range(n) if m >> k & 1) and any(r[k] < x[k] for k in range(n) if m >> k & 1) for r in v)) for x in v]
        want = [sum(1 << i for i, m in enumerate(masks) if not a >> i & 1 and all(a >> j & 1 for j, f in enumerate(masks[:i]) if f & m == f)) for a in lost]
        assert kernels.cuboids(v, n, masks).tolist() == want


def test_branches_are_whole_and_disjoint():
    us, vs, c = _grid(12, 12)
    t = kernels.eliminate(kernels.PathSets.of(us, vs, c, False))
    sets = kernels.branches(t, 6)
    assert len(sets) > 2 and len(set().union(*sets)) == sum(map(len, sets)) < 144
    for some in sets:
        mine, rest = set(some), set(t.order) - set(some)
        assert not any(mine & set(t.ancestors[v]) for v in rest)


@pytest.mark.parametrize("directed", [False, True])
def test_labels_by_branches_are_those_made_at_once(spark, directed):
    us, vs, c = _grid(6, 6, 3)
    edges = [(u, v, *map(int, x)) for u, v, x in zip(us, vs, c, strict=True)]
    edges += [(v, u, *x) for u, v, *x in edges[::2]] if directed else []
    g = Graph(spark.createDataFrame([(k, 0) for k in range(36)], "v long, part int"), spark.createDataFrame(edges, "u long, v long, w long, c1 long, c2 long"), 3, directed)
    marks = g.vertices.select(labels.F.lit(0).alias("tree_id"), "v", labels.F.lit(1).alias("mark"))
    for mode in ("cube", "multi"):
        one, many = (labels._index(labels._built(g.edges.withColumn("tree_id", labels.F.lit(0)), marks, g, mode, 4, True, split=k), g.vertices, None, g, mode) for k in (1 << 40, 0))
        for a, b in ((one.labels, many.labels), (one.tree, many.tree), (one.costs, many.costs)):
            rows = sorted(map(str, a.collect()))
            assert rows and rows == sorted(map(str, b.collect()))


@pytest.mark.parametrize("directed", [False, True])
def test_closure_within_partitions_is_that_part_of_the_closure(spark, directed):
    us, vs, c = _grid(6, 6, 4)
    edges = [(u, v, *map(int, x)) for u, v, x in zip(us, vs, c, strict=True)]
    edges += [(v, u, *x) for u, v, *x in edges[::2]] if directed else []
    # Partition 9 is in two pieces, so its ends meet outside alone.
    part = {k: 9 if k in (0, 35) else k // 18 * 2 + k % 6 // 3 for k in range(36)}
    g = Graph(spark.createDataFrame(list(part.items()), "v long, part int"), spark.createDataFrame(edges, "u long, v long, w long, c1 long, c2 long"), 3, directed)
    boundary = staged(partition.boundary_vertices(g, g.vertices), "boundary")
    whole = [tuple(r) for r in partition.boundary_closure(g, g.vertices, boundary).collect()]
    want = sorted(r for r in whole if part[r[0]] == part[r[1]] and (r[0] != r[1] if directed else r[0] < r[1]))
    assert any(r[:2] == (0, 35) for r in want)
    for shipped in (partition.SHIPPED, 0):
        assert sorted(map(tuple, partition.boundary_closure(g, g.vertices, boundary, True, shipped).collect())) == want


def _group(side, mask):
    us, vs, c = _grid(side, side, 5)
    rows = [(0, u, v, *x, 0, mask) for u, v, x in zip(us, vs, c.tolist(), strict=True)] + [(0, k, k, 0, 0, 0, 1, mask) for k in range(side * side)]
    return labels.pd.DataFrame(rows, columns=["tree_id", "u", "v", "w", "c1", "c2", "mark", "mask"])


def test_full_labels_of_branches_are_left_to_their_own_tasks():
    whole = labels._tree_rows(_group(6, 7), 3, False, "full", 0, False)
    upper = labels._tree_rows(_group(6, 7), 3, False, "full", 0, False, split=0)
    work = upper[upper["kind"] == "work"]
    parts = [labels._branch_rows(w, {"tree_id": 0, "mask": 7}, 3, False, "full", 0, False) for w in work.work]
    rows = lambda df: sorted(map(tuple, df[df["kind"] == "label"][["v", "anc", "w", "c1", "c2"]].to_numpy().tolist()))
    cost = lambda df: df[df["kind"] == "cost"][["sums", "after_block", "hops", "hops_kept"]].sum().tolist()
    assert len(parts) > 1 and len(rows(upper)) < len(rows(whole))
    every = labels.pd.concat([upper, *parts])
    assert rows(every) == rows(whole) and cost(every) == cost(whole)


def test_each_subspace_is_a_tree_of_its_own():
    found = {m: labels._tree_rows(_group(4, m), 3, False, "multi", 0, False) for m in (1, 6)}
    for m, rows in found.items():
        assert set(rows["mask"]) == {m} and (rows["kind"] == "tree").sum() == 16
    assert found[1][found[1]["kind"] == "label"][["c1", "c2"]].to_numpy().max() == 0
