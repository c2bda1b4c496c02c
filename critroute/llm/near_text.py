"""Near-duplicate documents by b-bit MinHash.

A text's set is its distinct five-word shingles. ``PERMS`` minima are taken
over each set; bands of full minima make candidates; of each minimum ``BITS``
bits, taken after a mixing of its own, are packed into longs, and the share of equal lanes, counted by
bits of an exclusive or and corrected for chance agreement, estimates the
similarity of a candidate pair. What stays is confirmed on the full sets.

Texts of one word sequence are one class and are never paired. Each
class is first compared with the heaviest lead of its buckets; classes that then share
a component need no further test, and every pair of different components of
a bucket is compared afterwards, so no candidate is lost and no group of
copies is expanded into pairs. The lead of a bucket is its member with the
most company in all its buckets, which is near the middle of its copies.

Edge cases: texts without words have an empty set and link with nothing;
texts of fewer words than a shingle are one shingle; rows without id link
with nothing and are kept, with a null component; repeated rows share their
result; rows of one id with different texts are documents of their own, and a
component's id is the smallest of its rows; further columns are ignored; an
empty table gives an empty result.

Scale: one pass over the texts, hashed in numpy in pieces of bounded size,
leaves a signature a row. Joins run from staged tables, so hot keys can be
split; sets are made only for candidates; a frequent class and a full bucket
are dealt out by salt.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from . import common
from .components import components

SHINGLE = 5
#: Links have 100 * intersection >= PERCENT * union.
PERCENT = 75
PERMS, BITS = 1024, 2
BANDS, ROWS = 32, 4
LONGS = PERMS * BITS // 64
#: Pairs of a lower estimate go unconfirmed: more than five standard errors below the least similarity of a link.
LEAST_ESTIMATE = 0.66
#: Turns in which each text is compared with the heaviest lead of its buckets, before all pairs that are left.
LEAD_ROUNDS = 2
#: Pairs of one class, and members of one bucket, that a salt is to hold.
SALT_ROWS, SALT_MEMBERS = 64, 512
#: Bytes and texts that are hashed together.
PIECE, TEXTS = 1 << 20, 256
#: The bytes between words.
BLANKS = b" \t\n\x0b\x0c\r"

_rng = np.random.default_rng(20_240_229)
_MULT = (_rng.integers(0, 2**32, PERMS, dtype=np.uint64) | 1).astype(np.uint32)
_ADD = _rng.integers(0, 2**32, PERMS, dtype=np.uint64).astype(np.uint32)
_SALT = _rng.integers(0, 2**32, PERMS, dtype=np.uint64).astype(np.uint32)
_LETTER = _rng.integers(1, 2**64, 256, dtype=np.uint64)
_LETTER[ord("A") : ord("Z") + 1] = _LETTER[ord("a") : ord("z") + 1]
_IN_WORD = ~np.isin(np.arange(256), np.frombuffer(BLANKS, np.uint8))
_BASE = 0x9E3779B97F4A7C15
_POWERS = [np.empty(0, np.uint64), np.empty(0, np.uint64)]


def _mix(x: np.ndarray) -> np.ndarray:
    x = x ^ (x >> np.uint64(33))
    x *= np.uint64(0xFF51AFD7ED558CCD)
    x ^= x >> np.uint64(33)
    x *= np.uint64(0xC4CEB9FE1A85EC53)
    return x ^ (x >> np.uint64(33))


def _powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    """Powers of an odd base and of its inverse modulo 2^64."""
    if len(_POWERS[0]) < n:
        for i, base in enumerate((_BASE, pow(_BASE, -1, 1 << 64))):
            _POWERS[i] = np.concatenate([np.ones(1, np.uint64), np.cumprod(np.full(max(n, PIECE) - 1, base, np.uint64))])
    return _POWERS[0], _POWERS[1]


def word_hashes(data: np.ndarray, starts: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of the words in ``data``, where texts begin at ``starts``, and the place in them where each text's words begin."""
    power, inverse = _powers(len(data))
    word = _IN_WORD[data]
    first = np.zeros(len(data) + 1, bool)
    first[starts] = True
    first[-1] = True
    begins = np.flatnonzero(word & (first[:-1] | ~np.concatenate([[False], word[:-1]])))
    ends = np.flatnonzero(word & (first[1:] | ~np.concatenate([word[1:], [False]]))) + 1
    total = np.concatenate([np.zeros(1, np.uint64), np.cumsum(_LETTER[data] * power[: len(data)])])
    return _mix((total[ends] - total[begins]) * inverse[begins]), np.searchsorted(begins, starts)


def _texts(column: pa.Array) -> Iterator[tuple[int, int, list[np.ndarray]]]:
    """(from, to, word hashes of each text): runs of texts of bounded size; null texts have no words."""
    data = np.frombuffer(column.buffers()[2] or b"", np.uint8)
    at = np.frombuffer(column.buffers()[1], np.int32)[column.offset : column.offset + len(column) + 1]
    i = 0
    while i < len(column):
        j = max(i + 1, min(i + TEXTS, int(np.searchsorted(at, at[i] + PIECE, "right")) - 1))
        if at[j] - at[i] <= PIECE:
            hashes, begins = word_hashes(data[at[i] : at[j]], (at[i:j] - at[i]).astype(np.int64))
            yield i, j, np.split(hashes, begins[1:])
        else:  # one long text, in pieces that end at a blank
            parts, low = [np.empty(0, np.uint64)], int(at[i])
            while low < at[j]:
                high = low + PIECE
                while high < at[j] and not (blank := np.flatnonzero(~_IN_WORD[data[high : min(high + PIECE, at[j])]])).size:
                    high += PIECE
                high = high + int(blank[0]) if high < at[j] else int(at[j])
                parts.append(word_hashes(data[low:high], np.zeros(1, np.int64))[0])
                low = high
            yield i, j, [np.concatenate(parts)]
        i = j


def sequence_keys(words: list[np.ndarray]) -> tuple[np.ndarray, np.ndarray]:
    """Two hashes of each text's word sequence; zero without words."""
    sizes = np.array([len(w) for w in words])
    out = []
    for salt in (np.uint64(0xD6E8FEB86659FD93), np.uint64(0xA0761D6478BD642F)):
        places = [_mix(w + np.arange(1, len(w) + 1, dtype=np.uint64) * salt) for w in words]
        sums = np.zeros(len(words), np.uint64)
        if (sizes > 0).any():
            sums[sizes > 0] = np.add.reduceat(np.concatenate(places), np.concatenate([[0], np.cumsum(sizes[sizes > 0])[:-1]]))
        out.append(sums.view(np.int64))
    return out[0], out[1]


def shingle_sets(words: list[np.ndarray]) -> tuple[np.ndarray, np.ndarray]:
    """Distinct shingle hashes of each text, end to end, and their ends."""
    sets = []
    for w in words:
        if len(w) == 0:
            sets.append(w)
            continue
        k = min(SHINGLE, len(w))
        h = np.full(len(w) - k + 1, k, dtype=np.uint64)
        for i in range(k):
            h = h * np.uint64(_BASE) + w[i : len(w) - k + 1 + i]
        sets.append(np.unique(_mix(h)))
    return (np.concatenate(sets) if sets else np.empty(0, np.uint64)), np.cumsum([len(s) for s in sets], dtype=np.int64)


def minima(flat: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """(PERMS, texts) minima; texts must not be empty."""
    starts = np.concatenate([[0], ends[:-1]]).astype(np.int64)
    low = flat.astype(np.uint32)
    out, moved = np.empty((PERMS, len(ends)), np.uint32), np.empty_like(low)
    for i in range(PERMS):
        np.multiply(low, _MULT[i], out=moved)
        np.add(moved, _ADD[i], out=moved)
        np.minimum.reduceat(moved, starts, out=out[i])
    return out


def packed(mins: np.ndarray) -> np.ndarray:
    """(texts, LONGS) longs with bits of the minima.

    The low bits of ``x * odd + add`` follow from those of x in every
    permutation alike, so they are mixed before, by each permutation otherwise.
    """
    x = mins ^ _SALT[:, None]
    x = (x ^ (x >> np.uint32(16))) * np.uint32(0x85EBCA6B)
    x = (x ^ (x >> np.uint32(13))) * np.uint32(0xC2B2AE35)
    lanes = (x >> np.uint32(32 - BITS)).astype(np.uint64).reshape(LONGS, 64 // BITS, -1)
    shifts = (np.arange(64 // BITS, dtype=np.uint64) * np.uint64(BITS))[None, :, None]
    return (lanes << shifts).sum(axis=1, dtype=np.uint64).T.view(np.int64) if mins.size else np.empty((0, LONGS), np.int64)


def band_keys(mins: np.ndarray) -> np.ndarray:
    """(texts, BANDS) keys of the bands."""
    rows = mins[: BANDS * ROWS].astype(np.uint64).reshape(BANDS, ROWS, -1)
    key = np.arange(1, BANDS + 1, dtype=np.uint64)[:, None] * np.uint64(0x9E3779B97F4A7C15) + np.zeros(mins.shape[1], np.uint64)
    for i in range(ROWS):
        key = _mix(key + rows[:, i])
    return np.ascontiguousarray(key.T).view(np.int64)


def _fixed_lists(a: np.ndarray) -> pa.Array:
    n, k = a.shape
    return pa.ListArray.from_arrays(pa.array(np.arange(0, n * k + 1, k), pa.int32()), pa.array(a.reshape(-1), pa.int64()))


def _bytes(docs: DataFrame, *more: str | Column) -> DataFrame:
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), *more, F.coalesce(F.col("text").cast("binary"), F.lit(b"")).alias("text"))


def signatures(docs: DataFrame) -> DataFrame:
    """(doc_id, text_key, k1, k2, n_shingles, sig, bands): two hashes of the word sequence; sig and bands are null for empty sets."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for i, j, words in _texts(whole.column("text")):
                k1, k2 = sequence_keys(words)
                flat, ends = shingle_sets(words)
                sizes = np.diff(np.concatenate([[0], ends]))
                full = sizes > 0
                mins = minima(flat, ends[full]) if full.any() else np.empty((PERMS, 0), np.uint32)
                where = np.where(full, np.cumsum(full) - 1, -1)
                pick = pa.array(where, pa.int64(), mask=~full)
                yield pa.RecordBatch.from_arrays(
                    [whole.column("doc_id").slice(i, j - i), whole.column("text_key").slice(i, j - i), pa.array(k1), pa.array(k2), pa.array(sizes, pa.int64()), _fixed_lists(packed(mins)).take(pick), _fixed_lists(band_keys(mins)).take(pick)],
                    names=["doc_id", "text_key", "k1", "k2", "n_shingles", "sig", "bands"],
                )

    return _bytes(docs, F.xxhash64("text").alias("text_key")).mapInArrow(run, "doc_id long, text_key long, k1 long, k2 long, n_shingles long, sig array<long>, bands array<long>")


def full_sets(docs: DataFrame, classes: DataFrame) -> DataFrame:
    """(node, items): the distinct shingle hashes of classes (node, id, k1, k2), from the rows that hold their words."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for i, j, words in _texts(whole.column("text")):
                k1, k2 = sequence_keys(words)
                one, two = (whole.column(c).slice(i, j - i).to_numpy() for c in ("k1", "k2"))
                same = np.flatnonzero((one == k1) & (two == k2))
                flat, ends = shingle_sets([words[x] for x in same])
                offsets = pa.array(np.concatenate([[0], ends]), pa.int32())
                yield pa.RecordBatch.from_arrays([whole.column("node").slice(i, j - i).take(pa.array(same)), pa.ListArray.from_arrays(offsets, pa.array(flat.view(np.int64)))], names=["node", "items"])

    texts = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").join(classes.select(F.col("id").alias("doc_id"), "k1", "k2", "node"), "doc_id")
    return _bytes(texts, "k1", "k2", "node").drop("doc_id").mapInArrow(run, "node long, items array<long>").dropDuplicates(["node"])


def estimate(a: str, b: str) -> Column:
    """Similarity of two packed signatures, corrected for lanes that agree by chance."""
    lane = sum(1 << i for i in range(0, 64, BITS))
    lane -= (lane >> 63) << 64  # as a signed long
    unlike = F.lit(0)
    for i in range(LONGS):
        x = F.col(a)[i].bitwiseXOR(F.col(b)[i])
        for step in range(1, BITS):
            x = x.bitwiseOR(F.shiftrightunsigned(F.col(a)[i].bitwiseXOR(F.col(b)[i]), step))
        unlike = unlike + F.bit_count(x.bitwiseAND(F.lit(lane).cast("long")))
    chance = 1.0 / (1 << BITS)
    return ((1 - unlike / PERMS) - chance) / (1 - chance)


def _alike(a: str, b: str) -> Column:
    """Sizes and signatures allow a link."""
    small, large = F.least(f"{a}_n", f"{b}_n"), F.greatest(f"{a}_n", f"{b}_n")
    return (small * 100 >= large * PERCENT) & (estimate(f"{a}_sig", f"{b}_sig") >= LEAST_ESTIMATE)


def confirmed(docs: DataFrame, classes: DataFrame, pairs: DataFrame) -> DataFrame:
    """The staged pairs (a, b) of classes whose full sets are similar enough."""
    busy = pairs.groupBy("a").agg(F.count("*").alias("pairs_of_a"))
    salts = F.greatest(F.ceil(F.col("pairs_of_a") / SALT_ROWS), F.lit(1)).cast("int")
    nodes = pairs.select(F.col("a").alias("node")).unionAll(pairs.select("b")).distinct()
    sets = common.staged(full_sets(docs, classes.join(nodes, "node", "left_semi")), "sets")
    salted = pairs.join(busy, "a").select("a", "b", F.pmod(F.xxhash64("b"), salts).cast("int").alias("salt"))
    ones = sets.join(busy, sets["node"] == busy["a"]).select("a", F.col("items").alias("a_items"), F.explode(F.sequence(F.lit(0), salts - 1)).alias("salt"))
    others = salted.join(sets.select(F.col("node").alias("b"), F.col("items").alias("b_items")), "b")
    both = others.join(ones, ["a", "salt"])
    common_items = F.size(F.array_intersect("a_items", "b_items"))
    union = F.size("a_items") + F.size("b_items") - common_items
    good = common.staged(both.where(common_items * 100 >= union * PERCENT).select("a", "b"), "links")
    common.freed(sets)
    return good


def _groups(rows: DataFrame, docs: DataFrame) -> DataFrame:
    """(k1, k2, component, component_id): the component of every class of staged ``rows``, and its smallest doc_id."""
    full = rows.where("n_shingles > 0 and doc_id is not null")
    classes = full.groupBy("k1", "k2").agg(F.min("doc_id").alias("id"), F.first("n_shingles").alias("n"), F.first("sig").alias("sig"), F.first("bands").alias("bands"))
    classes = common.staged(classes.withColumn("node", F.monotonically_increasing_id()), "classes")
    members = classes.select("node", F.explode("bands").alias("bucket"))
    held = common.staged(members.join(members.groupBy("bucket").agg(F.count("*").alias("many")).where("many > 1"), "bucket"), "bucket-members")
    # A text at the middle of its copies meets more of them in its buckets than any of them does.
    weights = held.groupBy("node").agg(F.sum("many").alias("weight"))
    own = common.staged(held.join(weights, "node").withColumn("comp", F.col("node")), "bucket-weights")
    common.freed(held)
    side = lambda p: classes.select(F.col("node").alias(p), F.col("n").alias(f"{p}_n"), F.col("sig").alias(f"{p}_sig"))
    tested = links = groups = None
    for turn in range(LEAD_ROUNDS):
        top = own.groupBy("bucket").agg(F.max(F.struct("weight", -F.col("node"), "comp")).alias("top"), F.min("comp").alias("lo"), F.max("comp").alias("hi")).where("lo < hi")
        top = common.staged(top.select("bucket", F.col("top.weight").alias("lead_weight"), (-F.col("top.col2")).alias("lead"), F.col("top.comp").alias("lead_comp")), f"leads-{turn}")
        pairs = own.join(top, "bucket").where("comp <> lead_comp").groupBy(F.col("node").alias("b")).agg(F.max(F.struct("lead_weight", -F.col("lead"))).alias("best"))
        pairs = pairs.select((-F.col("best.col2")).alias("a"), "b")
        alike = pairs.join(side("b"), "b").join(side("a"), "a").where(_alike("a", "b")).select("a", "b")
        alike = common.staged(alike if tested is None else alike.join(tested, ["a", "b"], "left_anti"), f"pairs-{turn}")
        common.freed(top)
        if alike.isEmpty():
            break
        good = confirmed(docs, classes, alike)
        tested = alike if tested is None else tested.unionByName(alike)
        links = good if links is None else links.unionByName(good)
        groups = components(links)
        moved = own.drop("comp").join(groups, "node", "left").withColumn("comp", F.coalesce("component", "node")).drop("component")
        moved = common.staged(moved, f"bucket-groups-{turn}")
        common.freed(own)
        own = moved

    # What the leads left apart: all pairs of different components within a bucket, full buckets dealt out by salt.
    split = own.groupBy("bucket").agg(F.min("comp").alias("lo"), F.max("comp").alias("hi"), F.count("*").alias("many")).where("lo < hi")
    salts = F.ceil(F.col("many") / SALT_MEMBERS).cast("int")
    wide = own.drop("many").join(split.select("bucket", salts.alias("salts")), "bucket").join(classes.select("node", "n", "sig", "bands"), "node")
    wide = common.staged(wide, "split-members")
    named = lambda p, salt: wide.select("bucket", salt.alias("salt"), F.col("node").alias(p), *[F.col(c).alias(f"{p}_{c}") for c in ("comp", "n", "sig", "bands")])
    one = named("a", F.pmod(F.xxhash64("node"), F.col("salts")).cast("int"))
    every = named("b", F.explode(F.sequence(F.lit(0), F.col("salts") - 1)))
    once = F.array_min(F.array_intersect("a_bands", "b_bands")) == F.col("bucket")  # of the buckets that two texts share, one
    rest = one.join(every, ["bucket", "salt"]).where((F.col("a_comp") != F.col("b_comp")) & (F.col("a") < F.col("b")) & _alike("a", "b") & once)
    rest = rest.select("a", "b")
    if tested is not None:
        both = tested.select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b"))
        rest = rest.join(both, ["a", "b"], "left_anti")
    rest = common.staged(rest, "rest-pairs")
    common.freed(own, wide)
    if not rest.isEmpty():
        good = confirmed(docs, classes, rest)
        links = good if links is None else links.unionByName(good)
        groups = components(links)
    if groups is None:
        return classes.select("k1", "k2", F.col("node").alias("component"), F.col("id").alias("component_id"))
    linked = classes.select("k1", "k2", "id", "node").join(groups, "node", "left").withColumn("component", F.coalesce("component", "node"))
    least = groups.join(classes.select("node", "id"), "node").groupBy("component").agg(F.min("id").alias("least"))
    return linked.join(least, "component", "left").select("k1", "k2", "component", F.coalesce("least", "id").alias("component_id"))


def near_groups(docs: DataFrame) -> DataFrame:
    """(doc_id, n_shingles, component_id, kept), a row a document, then its text's hash and the number of its group (null without words)."""
    rows = common.staged(signatures(docs), "signatures")
    ends = common.staged(_groups(rows, docs), "class-groups")
    joined = rows.drop("sig", "bands").join(ends, ["k1", "k2"], "left")
    linked = F.col("n_shingles") > 0
    component = F.when(F.col("doc_id").isNotNull(), F.coalesce(F.when(linked, F.col("component_id")), F.col("doc_id")))
    kept = F.coalesce(F.col("doc_id") == component, F.lit(True))
    return joined.select("doc_id", "n_shingles", component.alias("component_id"), kept.alias("kept"), "text_key", F.when(linked, F.col("component")).alias("component"))


def keep_one(docs: DataFrame) -> DataFrame:
    """``docs`` with one document of each group, its smallest id, and all rows without id.

    Where an id comes more than once, one row of each of its groups stays, and of its rows without words one.
    """
    near = common.staged(near_groups(docs).where("kept and doc_id is not null").select("doc_id", "text_key", "component"), "kept")
    ids = near.groupBy("doc_id").agg(F.count("*").alias("rows"))
    singles, many = ids.where("rows = 1"), ids.where("rows > 1")
    key = lambda t: F.col("doc_id") == t["_kept_id"]
    one = singles.select(F.col("doc_id").alias("_kept_id"))
    inner = docs.join(one, key(one), "left_semi").unionByName(docs.where("doc_id is null"))
    if many.isEmpty():
        return inner
    texts = near.join(many, "doc_id").groupBy("doc_id", "component").agg(F.min("text_key").alias("key"))
    texts = texts.select(F.col("doc_id").alias("_kept_id"), F.col("key").alias("_kept_text")).distinct()
    whole = F.struct(*[F.col(f"`{c}`") for c in docs.columns])
    nth = F.row_number().over(Window.partitionBy("_kept_id", "_kept_text").orderBy(F.xxhash64("_row")))
    found = docs.join(texts, key(texts) & (F.xxhash64("text") == texts["_kept_text"])).select(whole.alias("_row"), "_kept_id", "_kept_text")
    return inner.unionByName(found.withColumn("_nth", nth).where("_nth = 1").select("_row.*"))


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_groups(common.load(spark, sf_dir, "documents")).select("doc_id", "n_shingles", "component_id", "kept")


def sql() -> str:
    """All pairs that share a shingle, by brute force, and their closure."""
    return f"""
with recursive d as (select doc_id, list_filter(regexp_split_to_array(translate(coalesce(text, ''), '{common.UPPER}', '{common.LOWER}'), '[\\x20\\x09-\\x0D]+'), lambda x: x <> '') w from documents),
s as (select doc_id, case when len(w) = 0 then [] when len(w) < {SHINGLE} then [array_to_string(w, ' ')]
      else list_distinct(list_transform(range(1, len(w) - {SHINGLE - 2}), lambda i: array_to_string(w[i:i + {SHINGLE - 1}], ' '))) end items from d),
e as (select doc_id, len(items) n, unnest(items) x from s),
p as (select a.doc_id a, b.doc_id b, a.n an, b.n bn, count(*) k from e a join e b on a.x = b.x and a.doc_id < b.doc_id group by all),
l as (select a, b from p where 100 * k >= {PERCENT} * (an + bn - k)),
sym as (select a, b from l union all select b, a from l),
r(node, seen) as (select doc_id, doc_id from s union select r.node, sym.b from r join sym on sym.a = r.seen),
c as (select node, min(seen) component_id from r group by node)
select doc_id, len(items)::bigint n_shingles, component_id, doc_id = component_id kept from s join c on node = doc_id"""
