"""Numpy kernels for path sets: skylines, concatenation, elimination trees and labels.

They run inside grouped Arrow functions, one group (a vertex pair, a
partition or a query) a call, and hold nothing beyond their group.
"""

from __future__ import annotations

import functools
import heapq
from collections.abc import Callable, Iterable, Iterator
from dataclasses import dataclass, field, replace

import numpy as np
import pyarrow as pa

STRIPE = 512
#: Rows compared pair by pair, and cells of a table of least values.
FEW, CELLS = 200, 1 << 18
#: Least sums that go before a packed set is compared pair by pair; criteria up to which a table tells the subspaces lost to a rival.
FRONT, CODED = 16, 5
#: The limit of a criterion without one.
FAR = 1 << 60


def matrix(table: pa.Table, names: list[str]) -> np.ndarray:
    """Columns as rows of 64-bit integers."""
    return np.column_stack([table.column(c).to_numpy() for c in names]).astype(np.int64, copy=False) if table.num_rows else np.empty((0, len(names)), np.int64)


def beaten_by(v: np.ndarray, rivals: np.ndarray) -> np.ndarray:
    """For each row of ``v``, whether a row of ``rivals`` dominates it."""
    out = np.zeros(len(v), bool)
    for at in range(0, len(v), STRIPE):
        a = v[at : at + STRIPE]
        le = np.ones((len(a), len(rivals)), bool)
        lt = np.zeros((len(a), len(rivals)), bool)
        for mine, other in zip(a.T, rivals.T, strict=True):  # a column at a time
            le &= other <= mine[:, None]
            lt |= other < mine[:, None]
        out[at : at + STRIPE] = (le & lt).any(axis=1)
    return out


def undominated(v: np.ndarray) -> np.ndarray:
    """Mask of rows that no row dominates; equal rows stay.

    Rows are taken by their sum, so a row is only ever dominated by an
    earlier one, and each stripe is tested against what was kept before.
    """
    n = len(v)
    keep = np.ones(n, bool)
    if n < 2:
        return keep
    order = np.argsort(v.sum(axis=1), kind="stable")
    kept = np.empty((0, v.shape[1]), v.dtype)
    for at in range(0, n, STRIPE):
        rows = order[at : at + STRIPE]
        part = v[rows]
        bad = beaten_by(part, kept) if len(kept) else np.zeros(len(rows), bool)
        alive = np.flatnonzero(~bad)
        bad[alive[beaten_by(part[alive], part[alive])]] = True
        keep[rows[bad]] = False
        kept = np.concatenate([kept, part[~bad]])
    return keep


def undominated_in_groups(v: np.ndarray, cuts: np.ndarray) -> np.ndarray:
    """``undominated`` of each group of rows ``cuts[i]`` to ``cuts[i + 1]``."""
    keep = np.ones(len(v), bool)
    for i in np.flatnonzero(np.diff(cuts) > 1):
        rows = slice(cuts[i], cuts[i + 1])
        keep[rows] = undominated(v[rows])
    return keep


def _lowest(v: np.ndarray) -> np.ndarray | None:
    """``sky`` of three criteria by a table of the least third one for each value of the others; None where that is too large."""
    low = v.min(axis=0)
    rows, columns = (v[:, :2].max(axis=0) - low[:2] + 1).tolist()
    if rows * columns > CELLS:
        return None
    none = np.iinfo(np.int64).max
    table = np.full(rows * columns, none)
    np.minimum.at(table, (v[:, 0] - low[0]) * columns + v[:, 1] - low[1], v[:, 2])
    table = table.reshape(rows, columns)
    best = np.minimum.accumulate(np.minimum.accumulate(table, axis=0), axis=1)
    before = np.full_like(table, none)
    before[1:] = best[:-1]
    before[:, 1:] = np.minimum(before[:, 1:], best[:, :-1])
    x, y = np.nonzero(table < before)
    return np.column_stack([x + low[0], y + low[1], table[x, y]])


def sky(v: np.ndarray) -> np.ndarray:
    """Distinct undominated rows, in order."""
    if len(v) < 2:
        return v
    if len(v) > FEW:
        found = _lowest(v) if v.shape[1] == 3 else None
        if found is not None:
            return found
        v = np.unique(v, axis=0)
        return v[undominated(v)] if len(v) > 1 else v
    v = v[np.lexsort(v.T[::-1])]
    v = v[np.r_[True, (v[1:] != v[:-1]).any(axis=1)]]
    # Of distinct rows in order only an earlier one can be least everywhere; every row is so beside itself.
    le = np.ones((len(v), len(v)), bool)
    for x in v.T:
        le &= x[:, None] <= x
    return v[le.sum(axis=0) == 1]


def entropy(v: np.ndarray) -> np.ndarray:
    """Sum of logarithms; zero criteria count as log(1 + x)."""
    return np.log(v).sum(axis=1) if (v > 0).all() else np.log1p(v).sum(axis=1)


@dataclass
class Counts:
    """What the concatenations of a build cost."""

    sums: int = 0
    after_block: int = 0
    hops: int = 0
    hops_kept: int = 0


def concat(left: np.ndarray, right: np.ndarray, block: int = 0, seed: np.ndarray | None = None, counts: Counts | None = None) -> np.ndarray:
    """Skyline of all sums of a left and a right vector, merged with ``seed``.

    With ``block`` > 0 the vectors of least entropy, of the seed first, discard
    what they dominate before the skyline is made.
    """
    return Rows(left.shape[1]).concat(left, right, block, seed, counts)


def cuboids(v: np.ndarray, n: int, masks: list[int], one_level: bool = False) -> np.ndarray:
    """For distinct vectors, the set of their smallest subspaces in which they are undominated.

    ``one_level`` keeps, of each vector, only subspaces of its lowest level:
    a reading that loses answers and is kept for comparison.
    """
    return smallest(lost_in(v, n, masks), masks, one_level)


def lost_in(v: np.ndarray, n: int, masks: list[int]) -> np.ndarray:
    """For each vector the set of subspaces, by their place in ``masks``, in which another one dominates it."""
    lost = np.zeros(len(v), np.int64)
    if n <= CODED and len(v) <= FEW:
        code = np.zeros((len(v), len(v)), np.int64)  # row: rival; criteria in which it is at most as large, and smaller
        for k, x in enumerate(v.T):
            code += (x[:, None] <= x) * (1 << k)
            code += (x[:, None] < x) * (1 << n + k)
        return np.bitwise_or.reduce(_beats(n, tuple(masks))[code], axis=0) if len(v) else lost
    for i, m in enumerate(masks):
        if m:
            sub = v[:, [k for k in range(n) if m >> k & 1]]
            lost[beaten_by(sub, np.unique(sub, axis=0))] |= 1 << i
    return lost


@functools.cache
def _beats(n: int, masks: tuple[int, ...]) -> np.ndarray:
    """The subspaces in which a rival dominates, by the criteria in which it is at most as large and those in which it is smaller."""
    sets = [sum(1 << i for i, m in enumerate(masks) if m and code & m == m and code >> n & m) for code in range(1 << 2 * n)]
    return np.array(sets, np.int64)


def smallest(lost: np.ndarray, masks: list[int], one_level: bool = False) -> np.ndarray:
    """Of the subspaces not in ``lost`` those that hold no other; ``masks`` go up by level, and 0 is left out."""
    bits = np.zeros(len(lost), np.int64)
    level = np.zeros(len(lost), np.int64)
    for i, m in enumerate(masks):
        if not m:
            continue
        inside = sum(1 << j for j, f in enumerate(masks[:i]) if f and f & m == f)
        good = (lost >> i & 1 == 0) & (bits & inside == 0)
        if one_level:
            good &= (level == 0) | (level == m.bit_count())
        bits[good] |= 1 << i
        level[good] = m.bit_count()
    return bits


class Rows:
    """Path sets as matrices, for criteria of any size."""

    def __init__(self, n: int):
        self.n = n
        self.nothing = np.zeros((1, n), np.int64)

    def pack(self, v: np.ndarray) -> np.ndarray:
        return v

    def unpack(self, p: np.ndarray) -> np.ndarray:
        return p

    def sums(self, a: np.ndarray, b: np.ndarray) -> np.ndarray:
        return (a[:, None, :] + b[None]).reshape(-1, self.n)

    def beaten(self, p: np.ndarray, rivals: np.ndarray) -> np.ndarray:
        return beaten_by(p, rivals)

    def sky(self, p: np.ndarray) -> np.ndarray:
        return sky(p)

    def corner(self, p: np.ndarray):
        """The least and the greatest criteria of a set."""
        return p.min(axis=0), p.max(axis=0)

    def concat(self, left: np.ndarray, right: np.ndarray, block: int, seed: np.ndarray | None, counts: Counts | None) -> np.ndarray:
        """Skyline of all sums of a left and a right vector, merged with ``seed``."""
        sums = self.sums(left, right)
        if counts:
            counts.sums += len(sums)
        if block and len(sums) > block:
            front = seed if seed is not None and len(seed) else sums
            if len(front) > block:
                front = front[np.argpartition(entropy(self.unpack(front)), block)[:block]]
            sums = sums[~self.beaten(sums, front)]
        if counts:
            counts.after_block += len(sums)
        return self.sky(np.concatenate([sums, seed]) if seed is not None and len(seed) else sums)


class Packed(Rows):
    """Path sets as one integer a vector, in the same order as their rows.

    Each criterion has a free bit above it, so one addition adds all criteria
    and one subtraction compares them. Criteria that would need the free bit
    raise OverflowError; ``Rows`` takes those.
    """

    def __init__(self, n: int):
        self.n, width = n, 63 // n
        self.shifts = np.arange(n - 1, -1, -1, dtype=np.int64) * width
        self.most = (1 << width - 1) - 1
        self.free = sum(1 << int(k) + width - 1 for k in self.shifts)
        self.nothing = np.zeros(1, np.int64)

    def pack(self, v: np.ndarray) -> np.ndarray:
        if len(v) and (v.min() < 0 or v.max() > self.most):
            raise OverflowError("criteria beyond the bits of a packed vector")
        return (v << self.shifts).sum(axis=1)

    def unpack(self, p: np.ndarray) -> np.ndarray:
        return p[:, None] >> self.shifts & self.most

    def sums(self, a: np.ndarray, b: np.ndarray) -> np.ndarray:
        out = (a[:, None] + b).ravel()
        if len(out) and int(np.bitwise_or.reduce(out)) & self.free:
            raise OverflowError("criteria beyond the bits of a packed vector")
        return out

    def beaten(self, p: np.ndarray, rivals: np.ndarray) -> np.ndarray:
        if len(p) * len(rivals) > CELLS and len(p) > STRIPE:
            return np.concatenate([self.beaten(p[at : at + STRIPE], rivals) for at in range(0, len(p), STRIPE)])
        le = (((p | self.free) - rivals[:, None]) & self.free) == self.free
        le &= p != rivals[:, None]
        return le.any(axis=0)

    def sky(self, p: np.ndarray) -> np.ndarray:
        if len(p) < 2:
            return p
        p = np.sort(p)
        new = np.empty(len(p), bool)
        new[0] = True
        np.not_equal(p[1:], p[:-1], out=new[1:])
        p = p[new]
        if len(p) > 3 * FRONT:
            p = p[~self.beaten(p, p[np.argpartition(self.unpack(p).sum(axis=1), FRONT)[:FRONT]])]
        if len(p) > STRIPE:
            return p[undominated(self.unpack(p))]
        le = (((p | self.free) - p[:, None]) & self.free) == self.free
        le.ravel()[:: len(p) + 1] = False
        return p[~le.any(axis=0)]

    def corner(self, p: np.ndarray):
        v = self.unpack(p)
        return int((v.min(axis=0) << self.shifts).sum()), int((v.max(axis=0) << self.shifts).sum())


def _by_size(f: Callable, n: int):
    """``f`` on packed path sets, or on matrices where criteria are too large for those."""
    try:
        return f(Packed(n))
    except OverflowError:
        return f(Rows(n))


class PathSets:
    """Skyline sets between vertices; undirected sets are held once."""

    def __init__(self, n: int, directed: bool):
        self.n, self.directed = n, directed
        self.sets: dict[tuple[int, int], np.ndarray] = {}
        self.near: dict[int, set[int]] = {}

    def key(self, a: int, b: int) -> tuple[int, int]:
        return (a, b) if self.directed or a < b else (b, a)

    def get(self, a: int, b: int) -> np.ndarray | None:
        return self.sets.get(self.key(a, b))

    def add(self, a: int, b: int, v: np.ndarray) -> None:
        old = self.get(a, b)
        self.put(a, b, sky(v if old is None else np.concatenate([old, v])))

    def put(self, a: int, b: int, v: np.ndarray) -> None:
        self.sets[self.key(a, b)] = v
        self.near.setdefault(a, set()).add(b)
        self.near.setdefault(b, set()).add(a)

    @staticmethod
    def of(us: Iterable[int], vs: Iterable[int], vectors: np.ndarray, directed: bool, vertices: Iterable[int] = ()) -> PathSets:
        s = PathSets(vectors.shape[1], directed)
        for x in vertices:
            s.near.setdefault(int(x), set())
        groups: dict[tuple[int, int], list[int]] = {}
        for i, (u, v) in enumerate(zip(us, vs, strict=True)):
            if u != v:
                groups.setdefault(s.key(int(u), int(v)), []).append(i)
        for (u, v), rows in groups.items():
            s.put(u, v, sky(vectors[rows]))
        return s


def search(paths: PathSets, source: int, targets: set[int] | None = None, within: set[int] | None = None) -> dict[int, np.ndarray]:
    """Skyline sets from a source to all vertices, by label correction."""
    best = {source: np.zeros((1, paths.n), np.int64)}
    queue, waiting = [(0, source)], {source}
    while queue:
        _, u = heapq.heappop(queue)
        if u not in waiting:
            continue
        waiting.discard(u)
        for x in paths.near.get(u, ()):
            if within is not None and x not in within:
                continue
            step = paths.get(u, x)
            if step is None or x == source:
                continue
            new = (best[u][:, None] + step[None]).reshape(-1, paths.n)
            old = best.get(x)
            merged = sky(new if old is None else np.concatenate([old, new]))
            if old is None or len(merged) != len(old) or not np.array_equal(merged, old):
                best[x] = merged
                waiting.add(x)
                heapq.heappush(queue, (int(merged[:, 0].min()), x))
    return best if targets is None else {t: v for t, v in best.items() if t in targets}


def _ways_to(paths: PathSets, end: int, k: int, radius: int) -> dict[int, int]:
    """Least sums of criterion ``k`` to ``end``, of vertices nearer than ``radius``."""
    near, heap, done = {end: 0}, [(0, end)], {}
    while heap:
        d, u = heapq.heappop(heap)
        if u in done:
            continue
        if d >= radius:
            break
        done[u] = d
        for x in paths.near.get(u, ()):
            if x not in done and (step := paths.get(x, u)) is not None:
                far = d + int(step[:, k].min())
                if far < near.get(x, FAR):
                    near[x] = far
                    heapq.heappush(heap, (far, x))
    return done


def search_between(paths: PathSets, ends: list[int]) -> Iterator[tuple[int, int, np.ndarray]]:
    """(from, to, skyline) between ``ends`` by label correction, both ways round only if directed.

    A vector is left where, with the least sums from there to an end, a known
    path to that end is nowhere larger, for every end. The direct paths between
    two ends bound how far those sums are needed.
    """
    lows: dict[int, dict[int, np.ndarray]] = {}
    for t in ends:
        direct = [paths.get(s, t) for s in ends if s != t]
        radius = [FAR] * paths.n if not direct or any(d is None for d in direct) else np.concatenate(direct).max(axis=0).tolist()
        ways = [_ways_to(paths, t, k, r) for k, r in enumerate(radius)]
        lows[t] = {x: np.array([w.get(x, r) for w, r in zip(ways, radius, strict=True)], np.int64) for x in set().union(*ways)}
    for at, source in enumerate(ends):
        others = [t for t in ends if t != source]
        targets = set(others if paths.directed else ends[at + 1 :])
        if not targets:
            continue
        best = {source: np.zeros((1, paths.n), np.int64)}
        queue, waiting = [(0, source)], {source}
        while queue:
            _, u = heapq.heappop(queue)
            if u not in waiting:
                continue
            waiting.discard(u)
            for x in paths.near.get(u, ()):
                step = paths.get(u, x)
                if step is None or x == source:
                    continue
                new = (best[u][:, None] + step[None]).reshape(-1, paths.n)
                if x not in targets:
                    useful = np.zeros(len(new), bool)
                    for t in targets:
                        if (low := lows[t].get(x)) is not None:
                            have = best.get(t)
                            useful |= True if have is None else ~(have <= (new + low)[:, None]).all(axis=2).any(axis=1)
                            if useful.all():
                                break
                    new = new[useful]
                    if not len(new):
                        continue
                old = best.get(x)
                merged = sky(new if old is None else np.concatenate([old, new]))
                if old is None or len(merged) != len(old) or not np.array_equal(merged, old):
                    best[x] = merged
                    waiting.add(x)
                    heapq.heappush(queue, (int(merged[:, 0].min()), x))
        yield from ((source, t, best[t]) for t in sorted(targets) if t in best)


@dataclass
class Tree:
    """An elimination tree: contraction order, bags with their path sets, parents, ancestors from the root."""

    order: list[int] = field(default_factory=list)
    bag: dict[int, list[int]] = field(default_factory=dict)
    out: dict[tuple[int, int], np.ndarray] = field(default_factory=dict)  # v -> h when v was contracted
    into: dict[tuple[int, int], np.ndarray] = field(default_factory=dict)  # h -> v
    parent: dict[int, int | None] = field(default_factory=dict)
    ancestors: dict[int, list[int]] = field(default_factory=dict)
    counts: Counts = field(default_factory=Counts)

    @property
    def height(self) -> int:
        return max((len(a) for a in self.ancestors.values()), default=0)

    @property
    def width(self) -> int:
        return max((len(b) + 1 for b in self.bag.values()), default=0)


def contract(near: dict[int, set[int]], last: Iterable[int] = (), order: list[int] | None = None) -> Iterator[tuple[int, list[int]]]:
    """Vertices with their neighbours at contraction, of least degree first and ``last`` at the end, or in a given order."""
    late = set(last)
    near = {v: set(x) for v, x in near.items()}
    heap = [(v in late, len(x), v) for v, x in near.items()]
    heapq.heapify(heap)
    given = iter(order) if order else None
    while near:
        if given is not None:
            v = next(given)
        else:
            rank_late, degree, v = heapq.heappop(heap)
            if v not in near:
                continue
            if degree != len(near[v]):
                heapq.heappush(heap, (rank_late, len(near[v]), v))
                continue
        around = near.pop(v)
        yield v, sorted(around)
        for h in around:
            near[h] |= around
            near[h] -= {h, v}
            if given is None:
                heapq.heappush(heap, (h in late, len(near[h]), h))


def shape(near: dict[int, set[int]], last: Iterable[int] = ()) -> list[tuple[int, int, int | None, int, list[int]]]:
    """(vertex, rank, parent, depth, bag) of the elimination tree, which no path set decides."""
    bags = dict(contract(near, last))
    rank = {v: i for i, v in enumerate(bags)}
    depth: dict[int, int] = {}
    rows = []
    for v in reversed(bags):
        p = min(bags[v], key=rank.__getitem__, default=None)
        depth[v] = depth[p] + 1 if p is not None else 0
        rows.append((v, rank[v], p, depth[v], bags[v]))
    return rows[::-1]


def eliminate(paths: PathSets, last: Iterable[int] = (), block: int = 0, order: list[int] | None = None) -> Tree:
    """Contract vertices of least degree first and ``last`` at the end, or in a given order."""
    last = list(last)
    t = _by_size(lambda code: _contracted(paths, last, block, order, code), paths.n)
    rank = {v: i for i, v in enumerate(t.order)}
    for v in reversed(t.order):
        p = min(t.bag[v], key=rank.__getitem__, default=None)
        t.parent[v] = p
        t.ancestors[v] = [*t.ancestors[p], v] if p is not None else [v]
    return t


def _contracted(paths: PathSets, last: list[int], block: int, order: list[int] | None, code: Rows) -> Tree:
    """Contraction order, bags and their path sets."""
    t = Tree()
    work = PathSets(paths.n, paths.directed)
    work.sets = {k: code.pack(v) for k, v in paths.sets.items()}
    for v, around in contract(paths.near, last, order):
        t.order.append(v)
        t.bag[v] = around
        legs = [(work.get(h, v), work.get(v, h)) for h in around]
        for h, (one, two) in zip(around, legs, strict=True):
            if two is not None:
                t.out[v, h] = code.unpack(two)
            if one is not None:
                t.into[v, h] = code.unpack(one)
        for i, a in enumerate(around):
            for j in range(i + 1, len(around)):
                for x, y, one, two in ((a, around[j], legs[i][0], legs[j][1]), (around[j], a, legs[j][0], legs[i][1]))[: 1 + paths.directed]:
                    if one is not None and two is not None:
                        key = work.key(x, y)
                        work.sets[key] = code.concat(one, two, block, work.sets.get(key), t.counts)
    return t


def branches(t: Tree, most: int) -> list[list[int]]:
    """Sets of whole branches of about a ``most``-th of the tree's hops each; their other ancestors are left out."""
    hops = {v: len(t.bag[v]) * (len(t.ancestors[v]) - 1) for v in t.order}
    below = dict(hops)
    for v in t.order:
        if (p := t.parent[v]) is not None:
            below[p] += below[v]
    share = -(-sum(hops.values()) // most)
    root = lambda v: next((a for a in t.ancestors[v] if below[a] <= share), None)
    inside: dict[int, list[int]] = {}
    for v in t.order:
        if (r := root(v)) is not None:
            inside.setdefault(r, []).append(v)
    bins: list[list[int]] = []
    full = share
    for r in sorted(inside, key=lambda r: t.ancestors[r]):  # neighbours in the tree share ancestors
        if full + below[r] > share:
            bins.append([])
            full = 0
        bins[-1] += inside[r]
        full += below[r]
    return bins


def box_survivors(lows: np.ndarray, highs: np.ndarray) -> np.ndarray:
    """Mask of hops whose lower corner no other hop's upper corner dominates."""
    return ~beaten_by(lows, highs)


def assign_labels(t: Tree, directed: bool, block: int = 0, prune: bool = True, known: dict[tuple[int, int, str], np.ndarray] | None = None, among: set[int] | None = None) -> dict[tuple[int, int, str], np.ndarray]:
    """Path sets of every vertex to its ancestors: (vertex, ancestor, direction) -> vectors.

    With ``among`` only those vertices are labelled, with the labels of their other ancestors in ``known``.
    """
    n = next(iter((t.out | t.into).values()), np.empty((0, 1))).shape[1]
    before = t.counts
    t.counts = replace(before)

    def run(code: Rows) -> dict[tuple[int, int, str], np.ndarray]:
        t.counts = replace(before)
        return _labelled(t, directed, block, prune, known or {}, among, code)

    return _by_size(run, n)


def _labelled(t: Tree, directed: bool, block: int, prune: bool, known: dict[tuple[int, int, str], np.ndarray], among: set[int] | None, code: Rows) -> dict[tuple[int, int, str], np.ndarray]:
    labels = {k: code.pack(v) for k, v in known.items()}
    outward = {k: code.pack(v) for k, v in t.out.items()}
    inward = {k: code.pack(v) for k, v in t.into.items()} if directed else outward
    made: list[tuple[int, int, str]] = []
    corners: dict[int, tuple] = {}

    def corner(a: np.ndarray) -> tuple:
        """Least and greatest criteria of a set that outlives this call."""
        if id(a) not in corners:
            corners[id(a)] = code.corner(a)
        return corners[id(a)]

    ways = ("out", "in") if directed else ("out",)
    back = {"out": "in", "in": "out"} if directed else {"out": "out"}
    for v in reversed(t.order):
        if among is not None and v not in among:
            continue
        for way in ways:
            legs = outward if way == "out" else inward
            firsts = [(h, legs[v, h]) for h in t.bag[v] if (v, h) in legs]
            for u in t.ancestors[v][:-1]:
                pairs = []
                for h, first in firsts:
                    if h == u:
                        pairs.append((first, code.nothing))
                        continue
                    rest = labels.get((h, u, way))
                    if rest is None:
                        rest = labels.get((u, h, back[way]))
                    if rest is not None and len(rest):
                        pairs.append((first, rest))
                t.counts.hops += len(pairs)
                if prune and len(pairs) > 1:
                    both = [(*corner(a), *corner(b)) for a, b in pairs]
                    lows, highs = np.array([a + b for a, _, b, _ in both]), np.array([a + b for _, a, _, b in both])
                    if isinstance(code, Packed) and int(np.bitwise_or.reduce(highs)) & code.free:
                        raise OverflowError("criteria beyond the bits of a packed vector")
                    pairs = [pairs[i] for i in np.flatnonzero(~code.beaten(lows, highs))]
                t.counts.hops_kept += len(pairs)
                have: np.ndarray | None = None
                if block:
                    for a, b in pairs:
                        have = code.concat(a, b, block, have, t.counts)
                elif pairs:  # without a block all hops' sums take one skyline
                    sums = np.concatenate([code.sums(a, b) for a, b in pairs])
                    t.counts.sums += len(sums)
                    t.counts.after_block += len(sums)
                    have = code.sky(sums)
                if have is not None and len(have):
                    labels[v, u, way] = have
                    made.append((v, u, way))
    return {k: code.unpack(labels[k]) for k in made}


def spread_order(near: dict[int, set[int]]) -> list[int]:
    """A contraction order that spreads out: lowest degree among vertices that the last one does not touch, ties by how often a vertex has been a neighbour."""
    near = {v: set(x) for v, x in near.items()}
    seen = dict.fromkeys(near, 0)
    order: list[int] = []
    touched: set[int] = set()
    while near:
        free = [v for v in near if v not in touched]
        if free:
            v = min(free, key=lambda x: (len(near[x]), seen[x], x))
        else:
            v = min(near, key=lambda x: (seen[x], len(near[x]), x))
        around = near.pop(v)
        for h in around:
            near[h].discard(v)
            near[h] |= around - {h}
            seen[h] += 1
        touched = around
        order.append(v)
    return order


def best_feasible(groups: list[tuple[np.ndarray, np.ndarray]], limits: np.ndarray) -> np.ndarray | None:
    """Lexicographic minimum of the sums within ``limits`` over several pairs of path sets.

    Pairs are opened by their least weight and left when that exceeds the best
    weight found; within a pair only rows that can still fit are added up.
    """
    best: np.ndarray | None = None
    ordered = sorted(groups, key=lambda g: int(g[0][:, 0].min() + g[1][:, 0].min()))
    for a, b in ordered:
        if best is not None and a[:, 0].min() + b[:, 0].min() > best[0]:
            break
        a = a[(a + b.min(axis=0) <= limits).all(axis=1)]
        if not len(a):
            continue
        b = b[(b + a.min(axis=0) <= limits).all(axis=1)]
        sums = (a[:, None] + b[None]).reshape(-1, a.shape[1])
        sums = sums[(sums <= limits).all(axis=1)]
        if len(sums):
            top = sums[np.lexsort(sums.T[::-1])[0]]
            if best is None or tuple(top) < tuple(best):
                best = top
    return best


def ranked_paths(paths: PathSets, s: int, t: int, limits: np.ndarray, most: int) -> tuple[np.ndarray | None, int]:
    """First feasible simple path in order of weight, by lazily deviating shortest paths; the paths looked at.

    A path's tail is the shortest way by weight that avoids its head and the
    steps already tried there. The answer is the first within the limits,
    with ties of the weight settled by the limited criteria.
    """
    asked = [i for i, k in enumerate(limits) if i == 0 or k < FAR]
    shown = lambda cost: tuple(cost[i] for i in asked)
    arcs: dict[int, list[tuple[int, np.ndarray]]] = {v: [] for v in paths.near}
    for v in paths.near:
        for x in sorted(paths.near[v]):
            step = paths.get(v, x)
            if step is not None:
                arcs[v] += [(x, row) for row in step]

    def route(head: list[int], banned: set[tuple[int, tuple[int, ...]]]) -> list[tuple[int, np.ndarray]] | None:
        """The lightest steps from the end of ``head`` to t, past neither the head nor a banned first step."""
        start_, closed = head[-1], set(head[:-1])
        best: dict[int, tuple[int, ...]] = {start_: (0,) * paths.n}
        came: dict[int, tuple[int, np.ndarray]] = {}
        heap, done = [(best[start_], start_)], set()
        while heap:
            cost, v = heapq.heappop(heap)
            if v in done:
                continue
            done.add(v)
            if v == t:
                steps = []
                while v != start_:
                    back, row = came[v]
                    steps.append((v, row))
                    v = back
                return steps[::-1]
            for x, row in arcs[v]:
                if x in done or x in closed or (v == start_ and (x, tuple(int(i) for i in row)) in banned):
                    continue
                total = tuple(int(i) for i in np.add(cost, row))
                if x not in best or total < best[x]:
                    best[x], came[x] = total, (v, row)
                    heapq.heappush(heap, (total, x))
        return None

    if s == t:
        zero = np.zeros(paths.n, np.int64)
        return (zero if (zero <= limits).all() else None), 1
    first = route([s], set())
    if first is None:
        return None, 0
    total = lambda steps: sum((r for _, r in steps), np.zeros(paths.n, np.int64))
    ident = lambda steps: tuple((v, tuple(int(i) for i in r)) for v, r in steps)
    heap = [(tuple(int(i) for i in total(first)), ident(first))]
    seen, looked, answer = {heap[0][1]}, 0, None
    while heap and looked < most:
        cost, steps = heapq.heappop(heap)
        looked += 1
        if answer is not None and cost[0] > answer[0]:
            break
        if (np.array(cost) <= limits).all() and (answer is None or shown(cost) < shown(answer)):
            answer = np.array(cost)
        for i in range(len(steps)):
            head = [s, *(v for v, _ in steps[:i])]
            banned = {p[i] for p in seen if p[:i] == steps[:i] and len(p) > i}
            tail = route(head, banned)
            if tail is None:
                continue
            new = steps[:i] + ident(tail)
            if new not in seen:
                seen.add(new)
                vec = np.sum([r for _, r in new], axis=0)
                heapq.heappush(heap, (tuple(int(x) for x in vec), new))
    return answer, looked
