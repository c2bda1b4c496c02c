"""Best-two-fit packing of token pieces into sequences of a fixed capacity.

Pieces of one length are alike to a packing, so the plan is made on the
histogram of lengths, which never has more rows than the capacity: a bin is
filled greedily with the longest piece that fits; if room is left, its
smallest piece gives way to the two unpacked pieces that fill the widened gap
more tightly. A pattern found so is used as often as its lengths allow, which
uses a length up each time. Pieces then take places by their rank among the
pieces of their length.

Edge cases: a null text is empty and holds its end token only; a null id
passes through; repeated rows are packed each; an empty table gives none;
further columns are ignored.

Scale: texts are tokenised where they are read, and only piece descriptions
are shuffled. Ranks come from (length, bucket) groups with bucket counts
summed before, so one frequent length spreads over many tasks. The driver
sees the histogram and the plan, both bounded by the capacity.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from . import common

CAPACITY = 2048
#: The end token's id, and the one control string of the tokenizer.
END_ID = 0
CONTROL = "<|endoftext|>"
#: Pieces of one length that a bucket is to hold on average.
BUCKET_ROWS = 20_000
LEAST_BUCKETS = 256


def tokenizer_paths() -> tuple[str, str]:
    """The public vocabulary as a tokenizer file and as a rank file."""
    from critroute import _tokenizer_assets

    return _tokenizer_assets.path("byte_bpe_50k.json"), _tokenizer_assets.path("byte_bpe_50k.tiktoken")


class Encoder:
    """Ids of the byte-level vocabulary; the rank file gives the same ids faster where no control string occurs."""

    def __init__(self, paths: tuple[str, str]):
        import base64

        from critroute import _tokenizer_assets
        import tiktoken

        self.slow, self.file = None, paths[0]
        with open(paths[1], "rb") as lines:
            ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, lines)}
        self.fast = tiktoken.Encoding("packing", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens={})

    def __call__(self, text: str) -> list[int]:
        if CONTROL not in text:
            return self.fast.encode_ordinary(text)
        if self.slow is None:
            from tokenizers import Tokenizer

            self.slow = Tokenizer.from_file(self.file)
        return self.slow.encode(text, add_special_tokens=False).ids


def pieces(docs: DataFrame, capacity: int = CAPACITY, paths: tuple[str, str] | None = None) -> DataFrame:
    """(doc_id, piece, start, length, ids_crc32): a document over the capacity is cut, its first piece the short one."""
    paths = paths or tokenizer_paths()

    def cut(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        encode = Encoder(paths)
        for b in batches:
            rows = []
            for doc_id, text in zip(b.doc_id, b.text, strict=True):
                ids = np.array([*encode(text or ""), END_ID], dtype="<u4")
                first = len(ids) % capacity or capacity
                edges = [0, *range(first, len(ids) + 1, capacity)]
                rows += [(doc_id, k, i, j - i, zlib.crc32(ids[i:j].tobytes())) for k, (i, j) in enumerate(zip(edges, edges[1:], strict=False))]
            out = pd.DataFrame(rows, columns=["doc_id", "piece", "start", "length", "ids_crc32"])
            out["doc_id"] = out["doc_id"].astype("Int64")
            yield out

    narrow = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text")
    return narrow.mapInPandas(_whole_ids(cut), "doc_id long, piece int, start long, length long, ids_crc32 long")


def _whole_ids(f):
    """Ids with nulls come as floats; take them as nullable integers."""

    def wrapped(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        def fixed() -> Iterator[pd.DataFrame]:
            for b in batches:
                yield b.assign(doc_id=[None if pd.isna(x) else int(x) for x in b.doc_id]) if b.doc_id.isna().any() else b

        yield from f(fixed())

    return wrapped


def plan(counts: dict[int, int], capacity: int = CAPACITY) -> dict[str, np.ndarray]:
    """Slots (length, first_rank, times, sequence, offset), sorted by length and rank."""
    left = np.zeros(capacity + 1, dtype=np.int64)
    for length, n in counts.items():
        left[length] = n
    used = np.zeros_like(left)
    slots: list[tuple[int, int, int, int, int]] = []
    sequence = 0
    while True:
        present = np.flatnonzero(left)
        if not len(present):
            break
        bin_, gap = [], capacity
        spare = left.copy()
        while True:
            at = np.searchsorted(present, gap, side="right") - 1
            while at >= 0 and not spare[present[at]]:
                at -= 1
            if at < 0:
                break
            bin_.append(int(present[at]))
            spare[present[at]] -= 1
            gap -= bin_[-1]
        if gap and len(bin_) > 1:
            pair = _two_for(spare, gap + bin_[-1], bin_[-1])
            if pair:
                bin_[-1:] = pair
        need: dict[int, int] = {}
        for length in bin_:
            need[length] = need.get(length, 0) + 1
        times = max(1, min(int(left[x]) // c for x, c in need.items()))
        offset = 0
        for length in bin_:
            slots.append((length, int(used[length]), times, sequence, offset))
            used[length] += times
            left[length] -= times
            offset += length
        sequence += times
    a = np.array(slots, dtype=np.int64).reshape(-1, 5)
    a = a[np.lexsort((a[:, 1], a[:, 0]))]
    return dict(zip(("length", "first", "times", "sequence", "offset"), a.T.copy(), strict=True))


def _two_for(spare: np.ndarray, room: int, beat: int) -> tuple[int, int] | None:
    """The two spare lengths of the largest sum that is over ``beat`` and fits ``room``."""
    small = np.flatnonzero(spare[: room + 1])
    best, found = beat, None
    for a in small:
        b = small[np.searchsorted(small, min(room - a, a), side="right") - 1] if small[0] <= min(room - a, a) else 0
        if b == a and spare[a] < 2:
            lower = small[small < a]
            b = lower[-1] if len(lower) else 0
        if b and best < a + b <= room:
            best, found = int(a + b), (int(a), int(b))
            if best == room:
                break
    return found


def pack(parts: DataFrame, capacity: int = CAPACITY) -> DataFrame:
    """``parts`` (staged) with sequence_id and offset."""
    n = parts.count()
    buckets = max(LEAST_BUCKETS, n // BUCKET_ROWS)
    keyed = parts.withColumn("bucket", F.pmod(F.xxhash64("doc_id", "piece", "ids_crc32"), F.lit(buckets)))
    sums = common.staged(keyed.groupBy("length", "bucket").agg(F.count("*").alias("n")), "lengths")
    counts = {r["length"]: r["n"] for r in sums.groupBy("length").agg(F.sum("n").alias("n")).collect()}  # at most `capacity` rows
    slots = plan(counts, capacity)
    before = Window.partitionBy("length").orderBy("bucket").rowsBetween(Window.unboundedPreceding, -1)
    first = sums.select("length", "bucket", F.coalesce(F.sum("n").over(before), F.lit(0)).alias("base"))
    own = Window.partitionBy("length", "bucket").orderBy("doc_id", "piece", "start", "ids_crc32")
    ranked = keyed.withColumn("nth", F.row_number().over(own) - 1).join(first, ["length", "bucket"]).withColumn("rank", F.col("nth") + F.col("base"))

    def place(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        wide = int(max(slots["first"].max(initial=0) + slots["times"].max(initial=0), 1)) + 1
        keys = slots["length"] * wide + slots["first"]
        for b in batches:
            at = np.searchsorted(keys, b.length.to_numpy() * wide + b["rank"].to_numpy(), side="right") - 1
            yield b.assign(sequence_id=slots["sequence"][at] + b["rank"].to_numpy() - slots["first"][at], offset=slots["offset"][at])[
                ["doc_id", "piece", "start", "length", "ids_crc32", "sequence_id", "offset"]
            ]

    columns = ["doc_id", "piece", "start", "length", "ids_crc32", "rank"]
    return ranked.select(*columns).mapInPandas(_whole_ids(place), "doc_id long, piece int, start long, length long, ids_crc32 long, sequence_id long, offset long")


def pack_documents(docs: DataFrame, capacity: int = CAPACITY) -> DataFrame:
    return pack(common.staged(pieces(docs, capacity), "pieces"), capacity)


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pack_documents(common.load(spark, sf_dir, "documents"))
