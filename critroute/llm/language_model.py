"""Language-model scores: a log-bilinear model trained by noise contrast.

Word counts come from all training texts. The number of classes grows with
the counted vocabulary, as the square root of it: of ``2 * own`` classes the
first half are the most frequent words, one a class, and all other words,
seen or unseen, are dealt over the second half by a hash; within one of these
a word has the probability its count gives it. Classes lie in groups of about
the square root of their number. Given the two tokens before, the groups'
scores and the scores of the classes within a group are inner products of
their vectors with a linear image of the context's vectors, plus a bias.
Every class has a vector as context and one as prediction. Training is by
noise contrast in numpy: every task passes over its own training texts with
noise shared by a batch, and of each vector the tasks' values are averaged by
the tokens that touched it.

Scoring is normalised over all groups and over the classes of the token's
group. A token's log10 probability is that of its group, of its class there
and, in a hashed class, of the word within it. Unseen words count as one
further word of their class.

Edge cases: a null or empty text is its end token alone; a null id hashes as
the empty text; repeated rows are scored each; further columns are ignored;
an empty table gives an empty result; without training texts all classes are
alike and every word is unseen.

Scale: words are counted before they are shuffled. The most frequent words,
``HEAD`` or as many as have a class, travel with the function; rarer words of
a text meet their counts in a shuffled join, where no key is frequent by
construction. A token's score costs the fourth root of the vocabulary.
Texts are cut by Arrow, ``TEXTS`` at a time, and their distinct words looked up
once. Where few classes stand before many tokens, exponentials are made once a
class.
"""

from __future__ import annotations

import functools
import math
import zlib
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import common

DIM = 16
#: Words with a class of their own: so many times the root of the vocabulary, and LEAST at least.
SPREAD, LEAST = 4, 511
HEAD = 20_000
BATCH, NOISE, RATE = 4096, 48, 0.05
#: Noise classes that a batch draws in each group.
INNER = 4
#: Distinct words that a counting task holds before it passes them on.
HOLD = 400_000
#: Texts that are cut into tokens at once, and about how many bytes of them.
TEXTS, BYTES = 1000, 16 << 20
#: The end token: no word is empty.
END = b""


def tokens(text: bytes | None) -> list[bytes]:
    """Words with A-Z lower-cased, split at blanks and the five control blanks."""
    return (text or b"").lower().split()


def coded(texts: pa.Array) -> tuple[np.ndarray, np.ndarray, pa.Array]:
    """Tokens of each text, all tokens as places in the list of distinct ones, and that list; ``texts`` are binary."""
    bare = pc.ascii_trim_whitespace(pc.ascii_lower(pc.fill_null(texts.cast(pa.binary()), b"").view(pa.string())))  # none of these looks beyond a byte
    # A blank behind its last word makes an empty piece there, which is the end; an empty text is such a piece already.
    blank = pc.if_else(pc.equal(pc.binary_length(bare), 0), "", " ")
    pieces = pc.ascii_split_whitespace(pc.binary_join_element_wise(bare, blank, ""))
    found = pieces.flatten().dictionary_encode()
    return np.diff(pieces.offsets.to_numpy()), found.indices.to_numpy(), found.dictionary.view(pa.binary())


def _slices(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        sizes, at = np.cumsum(pc.fill_null(pc.binary_length(batch.column("text")), 0).to_numpy()), 0
        while at < batch.num_rows:
            fit = np.searchsorted(sizes, BYTES + (sizes[at - 1] if at else 0), "right")
            end = min(at + TEXTS, max(at + 1, int(fit)))  # a longer text comes alone
            yield batch.slice(at, end - at)
            at = end


def word_counts(docs: DataFrame) -> DataFrame:
    """(word, c) over all rows of ``docs``, each with one end token."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[pa.RecordBatch] = []

        def merged() -> pa.RecordBatch:
            sums = pa.Table.from_batches(held).group_by("word", use_threads=False).aggregate([("n", "sum")])
            held.clear()
            return sums.select(["word", "n_sum"]).rename_columns(["word", "n"]).combine_chunks().to_batches()[0]

        for batch in _slices(batches):
            _, flat, words = coded(batch.column("text"))
            held.append(pa.RecordBatch.from_arrays([words, pa.array(np.bincount(flat, minlength=len(words)), pa.int64())], names=["word", "n"]))
            if sum(b.num_rows for b in held) > 2 * HOLD:
                both = merged()
                if both.num_rows > HOLD:
                    yield both
                else:
                    held.append(both)
        if held:
            yield merged()

    parts = docs.select(F.col("text").cast("binary").alias("text")).mapInArrow(run, "word binary, n long")
    return parts.groupBy("word").agg(F.sum("n").alias("c"))


@dataclass(frozen=True)
class Classes:
    """How words are dealt over classes, and classes over groups."""

    head: list[bytes]  # the most frequent words: those with a class of their own, and any further
    own: int

    @functools.cached_property
    def known(self) -> pa.Array:
        return pa.array(self.head, pa.binary())

    @functools.cached_property
    def of_place(self) -> np.ndarray:
        """Classes by place: the frequent words', then each class itself."""
        of_head = [i if i < self.own else self.own + zlib.crc32(w) % self.own for i, w in enumerate(self.head)]
        return np.array([*of_head, *range(self.n)], np.int32)

    def __getstate__(self) -> dict:
        return {"head": self.head, "own": self.own}  # tables are made anew where they are used

    @property
    def n(self) -> int:
        return 2 * self.own

    @property
    def width(self) -> int:
        return math.isqrt(self.n - 1) + 1

    @property
    def groups(self) -> int:
        return -(-self.n // self.width)

    def places(self, words: pa.Array) -> np.ndarray:
        """Ranks of frequent words; any other word gets, past them, the place of its hashed class."""
        at = pc.fill_null(pc.index_in(words, value_set=self.known), -1).to_numpy().copy()
        rare = np.flatnonzero(at < 0)
        hashes = map(zlib.crc32, words.take(pa.array(rare)).to_numpy(zero_copy_only=False))
        at[rare] = len(self.head) + self.own + np.fromiter(hashes, np.int64, len(rare)) % self.own
        return at

    def ids(self, words: list[bytes]) -> np.ndarray:
        """Two end classes, then the classes of the words and of the end."""
        got = self.of_place[self.places(pa.array([*words, END], pa.binary()))]
        return np.concatenate([got[-1:], got[-1:], got])

    def ids_of_texts(self, texts: pa.Array) -> list[np.ndarray]:
        """``ids`` of each text's words."""
        n_tokens, flat, words = coded(texts)
        ends = self.ids([])[:2]
        now = self.of_place[self.places(words)].take(flat)
        return [np.concatenate([ends, part]) for part in np.split(now, np.cumsum(n_tokens)[:-1])]

    def by_group(self, x: np.ndarray) -> np.ndarray:
        return np.add.reduceat(x, np.arange(0, self.n, self.width))


def own_words(n_words: int) -> int:
    """Words with a class of their own, by the size of the vocabulary."""
    return max(LEAST, math.ceil(SPREAD * math.sqrt(n_words)))


class Parameters:
    """A matrix with a row a class (predicted vector, context vector, bias), then a row a group, then the maps' rows."""

    def __init__(self, x: np.ndarray, n: int):
        self.x, last = x, len(x) - DIM
        self.q, self.r, self.b = x[:n, :DIM], x[:n, DIM:-1], x[:n, -1]
        self.group, self.group_b = x[n:last, :DIM], x[n:last, -1]
        self.near, self.far = x[last:, :DIM], x[last:, DIM:-1]  # maps of the token before, and of that before it


def start(share: np.ndarray, classes: Classes, seed: int = 3) -> Parameters:
    """Small random vectors; biases at the log shares."""
    n = classes.n
    p = Parameters(np.random.default_rng(seed).normal(0, 0.05, (n + classes.groups + DIM, 2 * DIM + 1)), n)
    p.near[:] += np.eye(DIM)
    p.far[:] += 0.5 * np.eye(DIM)
    of_group = classes.by_group(share)
    p.group_b[:] = np.log(of_group)
    p.b[:] = np.log(share / of_group[np.arange(n) // classes.width])
    return p


def _cuts(ids: np.ndarray) -> np.ndarray:
    """Where runs of equal ids begin."""
    return np.flatnonzero(np.concatenate([[True], ids[1:] != ids[:-1]]))


def _order(ids: np.ndarray, n: int) -> np.ndarray:
    return np.argsort(ids.astype(np.uint16) if n <= 1 << 16 else ids, kind="stable")


def _met(ids: np.ndarray, n: int) -> tuple[np.ndarray, np.ndarray]:
    """The distinct ids below ``n``, and by id its place among them."""
    here, place = np.zeros(n, bool), np.empty(n, np.int64)
    here[ids] = True
    met = np.flatnonzero(here)
    place[met] = np.arange(len(met))
    return met, place


def _up(s: np.ndarray) -> np.ndarray:
    """1 / (1 + exp(s)) in the place of ``s``; an infinite exponential gives 0."""
    with np.errstate(over="ignore"):
        np.exp(s, out=s)
    s += 1
    return np.divide(1, s, out=s)


class Rows:
    """A float table of parameters and, beside each row, its sums of squared steps, so that both are fetched at once."""

    def __init__(self, x: np.ndarray):
        self.table = np.concatenate([x, np.full_like(x, 1e-3)], axis=1).astype(np.float32)

    @property
    def x(self) -> np.ndarray:
        return self.table[:, : self.table.shape[1] // 2]

    def move(self, rows: np.ndarray, here: np.ndarray, g: np.ndarray) -> None:
        """Moves ``rows``, of which ``here`` is a copy, along ``g``; both are overwritten."""
        x, seen = np.split(here, 2, axis=1)
        seen += g * g
        g /= np.sqrt(seen)
        g *= RATE
        x += g
        self.table[rows] = here


class Trainer:
    """Noise-contrastive updates with per-parameter step sizes, in single precision."""

    #: Tokens of one group that are multiplied at once with the vectors of that group; tokens whose scores stay in a core's cache.
    RUN, STEP = 32, 512

    def __init__(self, first: Parameters, share: np.ndarray, classes: Classes, seed: int):
        self.n, self.width, self.groups = classes.n, classes.width, classes.groups
        self.predicted, self.context = Rows(np.column_stack([first.q, first.b])), Rows(first.r)
        self.group, self.maps = Rows(np.column_stack([first.group, first.group_b])), Rows(np.concatenate([first.near, first.far], axis=1))
        self.rng = np.random.default_rng(seed)
        of_group = classes.by_group(share)
        self.group_cumulative, self.cumulative = np.cumsum(of_group), np.concatenate([[0], np.cumsum(share)])
        self.group_offset = np.log(NOISE * of_group).astype(np.float32)
        self.offset = np.log(INNER * share / of_group[np.arange(self.n) // self.width]).astype(np.float32)
        self.touched = np.zeros(len(first.x))
        self.cells = np.arange(max(4, 1 + INNER) * BATCH * DIM).reshape(-1, DIM)

    @property
    def p(self) -> Parameters:
        x = np.zeros((len(self.touched), 2 * DIM + 1), np.float32)
        p, group = Parameters(x, self.n), self.group.x
        x[: self.n] = np.column_stack([self.predicted.x[:, :DIM], self.context.x, self.predicted.x[:, DIM]])
        p.group[:], p.group_b[:] = group[:, :DIM], group[:, DIM]
        p.near[:], p.far[:] = np.split(self.maps.x, 2, axis=1)
        return p

    def _inner_noise(self) -> np.ndarray:
        """(groups, INNER) classes of each group, by their shares."""
        low = np.arange(self.groups) * self.width
        high = np.minimum(low + self.width, self.n)
        at = self.cumulative[low] + self.rng.random((INNER, self.groups)) * (self.cumulative[high] - self.cumulative[low])
        return np.clip(np.searchsorted(self.cumulative, at, "right") - 1, low, high - 1).T

    def _add(self, out: np.ndarray, ids: np.ndarray, x: np.ndarray) -> None:
        """Adds each row of ``x`` to the row of ``out`` that its id names, cell by cell, which is the faster form."""
        np.add.at(out.reshape(-1), self.cells.take(ids, axis=0).ravel(), x.ravel())

    def batch(self, before2: np.ndarray, before1: np.ndarray, target: np.ndarray) -> None:
        k, inner = len(target), self._inner_noise()
        order = _order(target, self.n)  # by class, and so by group
        before2, before1, target = before2.take(order), before1.take(order), target.take(order)
        group = target // self.width
        at_group = _cuts(group)
        met_groups, sizes = group[at_group], np.diff([*at_group, k])
        inner = inner[met_groups]
        # Only the rows of classes that the batch meets are moved.
        met, place = _met(np.concatenate([target, inner.ravel()]), self.n)
        target, inner, offset = place.take(target), place.take(inner), self.offset.take(met)
        met_before, place = _met(np.concatenate([before2, before1]), self.n)
        at_near, at_far = 2 * place.take(before1), 2 * place.take(before2) + 1
        q, r = self.predicted.table.take(met, axis=0), self.context.table.take(met_before, axis=0)
        maps, groups = self.maps.x.copy(), self.group.x.copy()
        groups[:, DIM] -= self.group_offset
        images = (r[:, :DIM] @ maps.reshape(DIM, 2 * DIM)).reshape(-1, DIM)  # near and far by turns
        bare = images.take(at_near, axis=0)
        bare += images.take(at_far, axis=0)
        context = np.zeros((k + 1, DIM + 1), np.float32)  # with a one for the bias; a row of zeros comes last
        context[:k, :DIM], context[:k, DIM] = bare, 1
        g, g_group, pull = np.zeros((len(met), DIM + 1), np.float32), np.zeros_like(groups), np.empty((k, DIM), np.float32)

        noise = np.minimum(np.searchsorted(self.group_cumulative, self.rng.random(NOISE) * self.group_cumulative[-1]), self.groups - 1)
        against = -groups[noise]
        columns, sums = np.ascontiguousarray(against.T), np.zeros_like(against)
        for i in range(0, k, self.STEP):
            part = context[i : min(i + self.STEP, k)]
            false = _up(part @ columns)
            np.matmul(false, against[:, :DIM], out=pull[i : i + self.STEP])
            sums -= false.T @ part
        np.add.at(g_group, noise, sums)

        # Each group's tokens in runs, filled up with zeros, against the group and the noise within it.
        n_runs = -(-sizes // self.RUN)
        first = np.cumsum(n_runs) - n_runs
        slot = np.arange(k) + np.repeat(first * self.RUN - at_group, sizes)
        source = np.full(n_runs.sum() * self.RUN, k)
        source[slot] = np.arange(k)
        runs = context.take(source, axis=0).reshape(-1, self.RUN, DIM + 1)
        wide = np.empty((len(met_groups), 1 + INNER, DIM + 1), np.float32)
        wide[:, 0], wide[:, 1:] = groups[met_groups], -q[:, : DIM + 1].take(inner, axis=0)
        wide[:, 1:, DIM] += offset[inner]
        of_run = wide.take(np.repeat(np.arange(len(met_groups)), n_runs), axis=0)
        weight = _up(runs @ of_run.transpose(0, 2, 1))
        pull += (weight @ of_run[:, :, :DIM]).reshape(-1, DIM).take(slot, axis=0)
        sums = np.add.reduceat(weight.transpose(0, 2, 1) @ runs, first)
        g_group[met_groups] += sums[:, 0]

        own = q[:, : DIM + 1].take(target, axis=0)
        true = _up(np.einsum("ij,ij->i", context[:k], own) - offset.take(target))[:, None]
        pull += true * own[:, :DIM]
        own_sums = np.zeros((len(met), DIM), np.float32)
        self._add(own_sums, target, true * bare)
        g[:, :DIM], g[:, DIM] = own_sums, np.bincount(target, true[:, 0], len(met))
        for i, drawn in enumerate(inner.T, 1):  # a class lies in one group
            g[drawn] -= sums[:, i]

        pulls = np.zeros((len(met_before), 2 * DIM), np.float32)
        self._add(pulls, at_near, pull)
        self._add(pulls, at_far, pull)
        g_maps = (r[:, :DIM].T @ pulls) / k
        self.context.move(met_before, r, pulls @ maps.T)
        self.predicted.move(met, q, g)
        self.group.move(slice(None), self.group.table.copy(), g_group)
        self.maps.move(slice(None), self.maps.table.copy(), g_maps)

    def texts(self, all_ids: list[np.ndarray]) -> None:
        two, one, now = (np.concatenate(x) if x else np.empty(0, np.int32) for x in ([a[:-2] for a in all_ids], [a[1:-1] for a in all_ids], [a[2:] for a in all_ids]))
        order = self.rng.permutation(len(now))
        for i in range(0, len(order), BATCH):
            k = order[i : i + BATCH]
            self.batch(two.take(k), one.take(k), now.take(k))
        for ids in (two, one, now):
            self.touched[: self.n] += np.bincount(ids, minlength=self.n)
        self.touched[self.n : -DIM] += np.bincount(now // self.width, minlength=self.groups)
        self.touched[-DIM:] += len(now)


def train(docs: DataFrame, first: Parameters, share: np.ndarray, classes: Classes) -> Parameters:
    """Each task's pass over its texts; each row of the parameters averaged by the tokens that touched it."""
    names = [f"x{k}" for k in range(first.x.shape[1])]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own = Trainer(first, share, classes, 5)
        for batch in _slices(batches):
            all_ids = classes.ids_of_texts(batch.column("text"))
            for i in range(0, len(all_ids), 200):
                own.texts(all_ids[i : i + 200])
        at = np.flatnonzero(own.touched)
        if len(at):
            n = own.touched[at]
            columns = [pa.array((own.p.x[at, k] * n).astype(np.float32)) for k in range(len(names))]
            yield pa.RecordBatch.from_arrays([pa.array(at, pa.int32()), pa.array(n), *columns], names=["i", "n", *names])

    shape = "i int, n double, " + ", ".join(f"{c} float" for c in names)
    parts = docs.select(F.col("text").cast("binary").alias("text")).mapInArrow(run, shape)
    got = parts.groupBy("i").agg(*[(F.sum(c) / F.sum("n")).alias(c) for c in names]).toArrow()  # one row a class, group or map row
    x = first.x.copy()
    x[got.column("i").to_numpy()] = np.stack([got.column(c).to_numpy() for c in names], axis=1)
    return Parameters(x, classes.n)


class Scorer:
    """Normalised log10 probabilities of classes."""

    #: Tokens of a product: their scores stay in a core's cache. Numbers in a table of exponentials.
    STEP, TABLE = 256, 1 << 21

    def __init__(self, p: Parameters, classes: Classes):
        single = lambda x: np.ascontiguousarray(x, np.float32)
        self.n, self.width, self.groups = classes.n, classes.width, classes.groups
        self.one, self.two = single(p.r @ p.near), single(p.r @ p.far)
        self.q, self.group = single(np.column_stack([p.q, p.b])), single(np.column_stack([p.group, p.group_b]))

    def _context(self, before2: np.ndarray, before1: np.ndarray) -> np.ndarray:
        c = np.ones((len(before1), DIM + 1), np.float32)
        c[:, :-1] = self.one.take(before1, axis=0) + self.two.take(before2, axis=0)
        return c

    def log_norms(self, before2: np.ndarray, before1: np.ndarray, vectors: np.ndarray) -> np.ndarray:
        """Logarithms of the exponentials summed over all ``vectors``, by token.

        A score is the sum of a part from each of the two tokens before, so its exponential is a product of theirs.
        Where few classes stand before many tokens, these are made once a class.
        """
        (met1, at1), (met2, at2) = _met(before1, self.n), _met(before2, self.n)
        one, two, wide, bias = self.one.take(met1, axis=0), self.two.take(met2, axis=0), vectors[:, :-1], vectors[:, -1]
        reach1, reach2, reach = (np.sqrt(np.einsum("ij,ij->i", x, x).max()) for x in (one, two, wide))
        most = max(reach1, reach2) * reach + np.abs(bias).max()
        out = np.zeros(len(before1), np.float32)
        if most > 40 or 3 * (len(met1) + len(met2)) > 2 * len(out):
            safe = most < 30  # else an exponential, or all of a row, might leave single precision
            for i in range(0, len(out), self.STEP):
                k = slice(i, i + self.STEP)
                s = self._context(before2[k], before1[k]) @ vectors.T
                top = 0 if safe else s.max(axis=1)
                if not safe:
                    s -= top[:, None]
                np.exp(s, out=s)
                out[k] = top + np.log(s @ np.ones(len(vectors), np.float32))
            return out
        order = _order(before1, self.n)  # its rows are then met one after the other
        at1, at2 = at1.take(before1.take(order)), at2.take(before2.take(order))
        sums = np.zeros_like(out)
        columns = max(1, self.TABLE // max(len(met1), len(met2)))
        for low in range(0, len(vectors), columns):
            part = slice(low, low + columns)
            e1, e2 = np.exp(one @ wide[part].T), np.exp(two @ wide[part].T + bias[part])
            for i in range(0, len(out), self.STEP):
                k = slice(i, i + self.STEP)
                sums[k] += np.einsum("ij,ij->i", e1.take(at1[k], axis=0), e2.take(at2[k], axis=0))
        out[order] = np.log(sums)
        return out

    def log10(self, before2: np.ndarray, before1: np.ndarray, now: np.ndarray) -> np.ndarray:
        if not len(now):
            return np.empty(0)
        group = now // self.width
        order = _order(group, self.groups)
        before2, before1, now, group = before2.take(order), before1.take(order), now.take(order), group.take(order)
        got = -self.log_norms(before2, before1, self.group).astype(np.float64)
        for i in range(0, len(now), self.STEP):
            k = slice(i, i + self.STEP)
            got[k] += np.einsum("ij,ij->i", self._context(before2[k], before1[k]), self.group.take(group[k], axis=0) + self.q.take(now[k], axis=0))
        cuts = np.searchsorted(group, np.arange(self.groups + 1))
        for g in np.flatnonzero(np.diff(cuts)):
            k, low = slice(cuts[g], cuts[g + 1]), g * self.width
            got[k] -= self.log_norms(before2[k], before1[k], self.q[low : low + self.width])
        out = np.empty(len(now))
        out[order] = got / math.log(10)
        return out


def scores(docs: DataFrame, modulus: int = 7, held: int = 2) -> DataFrame:
    """(doc_id, held_out, n_tokens, n_known, train_tokens, base_score, score), a row a document."""
    out_of = common.crc_mod(F.col("doc_id"), modulus) == held
    learn = docs.where(~out_of)
    counts = common.staged(word_counts(learn), "word-counts")
    totals = counts.agg(F.coalesce(F.sum("c"), F.lit(0)).alias("n"), F.count("*").alias("v")).first()
    n_all, n_words = totals["n"], totals["v"]
    own = own_words(n_words)
    head = counts.orderBy(F.desc("c"), "word").limit(max(HEAD, own)).collect()  # as many rows as words travel
    known = {bytes(r["word"]): r["c"] for r in head}
    single = {w: i for i, w in enumerate(list(known)[:own])}
    classes = Classes(list(known), own)
    hashed = np.zeros(own)  # counts + 1 of the words in each hashed class; one further place is for the unseen
    n_hashed = np.zeros(own)
    for r in counts.groupBy(F.pmod(F.crc32("word"), F.lit(own)).alias("k")).agg(F.sum("c").alias("n"), F.count("*").alias("v")).collect():  # one row a class
        hashed[r["k"]], n_hashed[r["k"]] = r["n"], r["v"]
    for w in single:
        hashed[zlib.crc32(w) % own] -= known[w]
        n_hashed[zlib.crc32(w) % own] -= 1
    share = np.full(classes.n, 1.0)
    share[: len(single)] += [known[w] for w in single]
    share[own:] += hashed
    share /= share.sum()
    log_mass = np.concatenate([np.zeros(own), np.log10(hashed + n_hashed + 1)])
    first = start(share, classes)
    scorer = Scorer(train(learn, first, share, classes) if n_all else first, classes)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        context = TaskContext.get()
        row = (context.partitionId() if context else 0) << 33
        c = np.log10(np.array([*known.values()], np.float64) + 1)
        log_c = np.concatenate([c, np.zeros(classes.n)])  # by place: in the base
        in_class = np.where(np.arange(len(log_c)) < own, 0, log_c)  # within the class
        for batch in _slices(batches):
            n_tokens, codes, words = coded(batch.column("text"))
            flat = classes.places(words).take(codes)
            starts = np.cumsum(n_tokens) - n_tokens
            # Rare words of each text, with how often they stand in it.
            at = np.flatnonzero(flat >= len(known))
            text = np.repeat(np.arange(len(n_tokens)), n_tokens).take(at)
            pairs, n_rare = np.unique(text * len(words) + codes.take(at), return_counts=True)
            ends = np.searchsorted(pairs, np.arange(len(n_tokens) + 1) * len(words))
            rare = pa.StructArray.from_arrays([words.take(pa.array(pairs % max(len(words), 1))), pa.array(n_rare, pa.int64())], names=["w", "n"])
            now = classes.of_place.take(flat)
            end = np.int32(classes.ids([])[-1])
            one = np.concatenate([[end], now[:-1]]).astype(np.int32)
            one[starts] = end
            two = np.concatenate([[end], one[:-1]]).astype(np.int32)
            two[starts] = end
            n_head, log_head, score_head = (np.add.reduceat(x, starts) for x in ((flat < len(known)).astype(np.int64), log_c.take(flat), scorer.log10(two, one, now) - log_mass.take(now) + in_class.take(flat)))
            rows = (np.arange(row, row + len(n_tokens)), n_tokens, n_head, log_head, score_head)
            row += len(n_tokens)
            rare = pa.ListArray.from_arrays(pa.array(ends, pa.int32()), rare)
            yield pa.RecordBatch.from_arrays(
                [pa.array(rows[0], pa.int64()), batch.column("doc_id"), batch.column("held_out"), pa.array(rows[1], pa.int64()), pa.array(rows[2], pa.int64()), pa.array(rows[3], pa.float64()), pa.array(rows[4], pa.float64()), rare],
                names=["row", "doc_id", "held_out", "n_tokens", "n_head", "log_head", "score_head", "rare"],
            )

    kind = docs.schema["doc_id"].dataType.simpleString()
    shape = f"row long, doc_id {kind}, held_out boolean, n_tokens long, n_head long, log_head double, score_head double, rare array<struct<w:binary,n:long>>"
    heads = common.staged(docs.select("doc_id", out_of.alias("held_out"), F.col("text").cast("binary").alias("text")).mapInArrow(run, shape), "scored-heads")
    rare = heads.select("row", F.inline("rare")).join(counts, F.col("w") == F.col("word"), "left")
    log_c = F.col("n") * F.log10(F.coalesce("c", F.lit(0)) + 1)
    tail = rare.groupBy("row").agg(F.sum(F.when(F.col("c") > 0, F.col("n")).otherwise(0)).alias("t_known"), F.sum(log_c).alias("t_log"))
    base = math.log10(n_all + 1 * (n_words + 1))
    zero = lambda c: F.coalesce(c, F.lit(0))
    return heads.drop("rare").join(tail, "row", "left").select(
        "doc_id",
        "held_out",
        "n_tokens",
        (F.col("n_head") + zero("t_known")).alias("n_known"),
        F.lit(n_all).cast("long").alias("train_tokens"),
        (F.col("log_head") + zero("t_log") - F.col("n_tokens") * F.lit(base)).alias("base_score"),
        (F.col("score_head") + zero("t_log")).alias("score"),
    )


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return scores(common.load(spark, sf_dir, "documents"))
