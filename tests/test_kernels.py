"""Kernels against brute force, and the worked examples of the fixtures."""

import itertools

import numpy as np
import pytest

from critroute import kernels
from critroute.operators import cube, space

F1 = np.array([(3, 2, 7, 7), (5, 5, 5, 4), (7, 3, 4, 8), (7, 4, 6, 3), (5, 5, 11, 4)])
LEFT = np.array([(2, 4, 10, 2), (3, 7, 7, 10), (5, 3, 9, 3)])
RIGHT = np.array([(6, 6, 8, 3), (2, 4, 10, 3), (3, 5, 9, 4)])
F4 = np.array([(2, 4, 10, 2), (3, 7, 7, 10), (5, 3, 9, 3), (6, 6, 8, 3), (2, 4, 12, 6), (3, 5, 9, 5)])


def test_five_paths():
    assert kernels.undominated(F1).tolist() == [True, True, True, True, False]


def test_nine_sums():
    sums = kernels.concat(LEFT, RIGHT)
    assert len(sums) == 9
    got = {tuple(v) for v in sums[kernels.undominated(sums[:, [1, 3]])].tolist()}
    assert got == {(4, 8, 20, 5), (7, 7, 19, 6)}


def test_smallest_subspaces_of_six_paths():
    names = lambda bits: {"".join(space.columns_of(m)) for i, m in enumerate(space.subspaces(4)) if bits >> i & 1}
    got = [names(int(b)) for b in cube.brute_cuboids(F4, 4)]
    assert got[0] == {"wc1", "wc2", "wc3", "c1c3", "c2c3"}
    assert got[1] == {"wc2", "c1c2", "c2c3"}
    assert got[2] == {"wc1", "c1c2", "c1c3", "wc2c3"}  # in no other pair of criteria; by definition also in wc2c3
    assert got[3] == {"c1c2", "c2c3"}
    assert got[4] == {"wc1"}
    assert got[5] == {"wc1c2", "wc2c3"}


@pytest.mark.parametrize("seed", range(20))
def test_cuboids_match_brute_force(seed):
    rng = np.random.default_rng(seed)
    v = kernels.sky(rng.integers(1, 7, (12, 4)))
    assert kernels.cuboids(v, 4, space.subspaces(4)).tolist() == cube.brute_cuboids(v, 4).tolist()


@pytest.mark.parametrize("seed", range(10))
def test_block_keeps_the_skyline(seed):
    rng = np.random.default_rng(seed)
    a, b = rng.integers(1, 20, (15, 3)), rng.integers(1, 20, (12, 3))
    plain = kernels.concat(a, b)
    assert np.array_equal(plain, kernels.concat(a, b, 8))


def _graph(seed: int, n: int = 3, side: int = 4):
    rng = np.random.default_rng(seed)
    us, vs = [], []
    for i, j in itertools.product(range(side), repeat=2):
        k = i * side + j
        if j + 1 < side:
            us.append(k), vs.append(k + 1)
        if i + 1 < side:
            us.append(k), vs.append(k + side)
    return us, vs, rng.integers(1, 9, (len(us), n))


@pytest.mark.parametrize("directed", [False, True])
@pytest.mark.parametrize("seed", range(3))
def test_labels_match_search(seed, directed):
    us, vs, c = _graph(seed)
    if directed:
        us, vs, c = us + vs, vs + us, np.concatenate([c, c[::-1]])
    paths = kernels.PathSets.of(us, vs, c, directed)
    t = kernels.eliminate(paths, (), 8)
    labels = kernels.assign_labels(t, directed, 8)
    for (v, u, way), got in labels.items():
        a, b = (v, u) if way == "out" else (u, v)
        want = kernels.search(paths, a)[b]
        assert np.array_equal(np.unique(got, axis=0), np.unique(want, axis=0))


@pytest.mark.parametrize("seed", range(3))
def test_ranked_paths_find_the_canonical_answer(seed):
    us, vs, c = _graph(seed, 3, 3)
    paths = kernels.PathSets.of(us, vs, c, False)
    front = kernels.search(paths, 0)[8]
    limits = np.array([1 << 40, int(np.median(front[:, 1])), 1 << 40])
    ok = front[(front <= limits).all(axis=1)]
    best, _ = kernels.ranked_paths(paths, 0, 8, limits, 5000)
    assert best[0] == ok[:, 0].min()


def test_ranked_paths_settle_ties_by_limited_criteria():
    paths = kernels.PathSets.of([0, 0], [1, 1], np.array([(5, 1, 9), (5, 3, 2)]), False)
    best, looked = kernels.ranked_paths(paths, 0, 1, np.array([kernels.FAR, kernels.FAR, 10]), 16)
    assert best.tolist() == [5, 3, 2] and looked == 2
    best, _ = kernels.ranked_paths(paths, 0, 1, np.array([kernels.FAR, 10, 10]), 16)
    assert best.tolist() == [5, 1, 9]


def test_complete_graph_is_a_stick():
    us, vs = zip(*itertools.combinations(range(25), 2), strict=True)
    paths = kernels.PathSets.of(us, vs, np.ones((300, 2), np.int64), False)
    t = kernels.eliminate(paths)
    assert t.height == 25 and t.width == 25


def test_boxes_are_tested_in_their_own_space():
    hops = np.array([(1, 1, 10), (1, 10, 1), (10, 1, 1), (5, 5, 5)])
    assert kernels.box_survivors(hops, hops).all()


@pytest.mark.parametrize("n", [2, 3, 4])
def test_skylines_of_all_sizes_are_the_undominated_rows(n):
    rng = np.random.default_rng(n)
    for size, high in itertools.product((2, 50, 199, 201, 900), (3, 60, 3000)):
        v = rng.integers(-2, high, (size, n))
        distinct = np.unique(v, axis=0)
        assert np.array_equal(kernels.sky(v), distinct[kernels.undominated(distinct)])
