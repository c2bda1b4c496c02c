"""Quality classifier: supervised subword embeddings trained by numpy SGD.

A text is the average of its words; a word is the average of the hashed
vectors of the word and of its character n-grams; a word that repeats the
one before it also gets the vector of the pair "same again". A softmax over
two classes reads the average. As the readout is linear, training leaves one
number a hashed feature, and scoring adds up one number a word.

Training takes at most ``TRAIN_ROWS`` labelled rows (the bounded sample: the
rows of smallest id hash among those allowed), learnt in one task; the model
is ``BUCKETS`` numbers, which travel with the scoring function.

Edge cases: a null or empty text scores by the bias alone; labels without
value or id are no examples; of repeated labels of one id the largest counts;
without examples every text scores 0.5; rows and further columns stay as
they are; an empty table gives an empty result.
"""

from __future__ import annotations

import operator
from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass
from itertools import chain

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from . import common

#: The bound of the labelled sample.
TRAIN_ROWS = 8_000
BUCKET_BITS, DIM, EPOCHS, BATCH, RATE = 16, 8, 6, 32, 2.0
BUCKETS = 1 << BUCKET_BITS
#: Few examples are passed over more often, up to so many steps or passes.
LEAST_STEPS, MOST_EPOCHS = 600, 60
GRAMS = (3, 4)
THRESHOLD = 0.3
#: Texts whose distinct words are scored at once.
TEXTS = 500


_STEP, _SPREAD = np.uint64(0x100000001B3), np.uint64(0x9E3779B97F4A7C15)


def _bucket(h: np.ndarray) -> np.ndarray:
    h = (h ^ (h >> np.uint64(29))) * _SPREAD
    return (h >> np.uint64(64 - BUCKET_BITS)).astype(np.int64)


def hashed_words(words: list[str]) -> tuple[np.ndarray, list[tuple[np.ndarray, np.ndarray]], np.ndarray]:
    """For marked words end to end: their starts, (ids, valid) of each n-gram length at each character, ids of whole words."""
    sizes = np.fromiter(map(len, words), np.int64, len(words)) + 2
    starts = np.concatenate([[0], np.cumsum(sizes)[:-1]])
    ends = starts + sizes
    c = np.frombuffer(("<" + "><".join(words) + ">").encode("utf-32-le", "surrogatepass"), np.uint32).astype(np.uint64)
    at = np.arange(len(c))
    end_of = np.repeat(ends, sizes)
    grams, h = [], c.copy()
    for n in range(2, max(GRAMS) + 1):
        h[: len(c) - n + 1] = h[: len(c) - n + 1] * _STEP + c[n - 1 :]
        if n in GRAMS:
            grams.append((_bucket(h + np.uint64(n)), at + n <= end_of))
    place = (at - np.repeat(starts, sizes)).astype(np.uint64)
    mixed = (c + place * _SPREAD) * _STEP
    whole = np.add.reduceat((mixed ^ (mixed >> np.uint64(31))) * _SPREAD, starts)
    return starts, grams, _bucket(whole + np.uint64(1))


#: The feature of a word that repeats its predecessor.
AGAIN = 0


def text_features(text: str) -> tuple[np.ndarray, np.ndarray]:
    """Distinct feature ids of a text and their weights in its average."""
    words = text.split()
    if not words:
        return np.empty(0, np.int32), np.empty(0, np.float32)
    counts = Counter(words)
    starts, grams, whole = hashed_words(list(counts))
    n = np.fromiter(counts.values(), np.float64, len(counts))
    features = 1 + sum(np.add.reduceat(valid.astype(np.int64), starts) for _, valid in grams)
    share = n / features
    sums = np.bincount(whole, share, BUCKETS)
    sizes = np.diff(np.append(starts, len(grams[0][0])))
    for ids, valid in grams:
        sums += np.bincount(ids, np.repeat(share, sizes) * valid, BUCKETS)
    sums[AGAIN] += sum(map(operator.eq, words, words[1:]))
    used = np.flatnonzero(sums)
    return used.astype(np.int32), (sums[used] / len(words)).astype(np.float32)


@dataclass(frozen=True)
class Model:
    """One number a feature, and a bias: the log odds of label 1."""

    weights: np.ndarray
    bias: float


def train(examples: list[tuple[int, np.ndarray, np.ndarray]], seed: int = 1) -> Model:
    """Softmax regression on learned feature vectors, by minibatch gradient descent."""
    rng = np.random.default_rng(seed)
    vectors = rng.uniform(-1 / DIM, 1 / DIM, (BUCKETS, DIM))
    readout, bias = np.zeros((DIM, 2)), np.zeros(2)
    batches = -(-len(examples) // BATCH)
    epochs = max(EPOCHS, min(MOST_EPOCHS, -(-LEAST_STEPS // batches))) if examples else 0
    steps, step = epochs * batches, 0
    for _ in range(epochs):
        order = rng.permutation(len(examples))
        for at in range(0, len(order), BATCH):
            chosen = [examples[i] for i in order[at : at + BATCH]]
            rate = RATE * (1 - step / steps)
            step += 1
            ids = np.concatenate([c[1] for c in chosen])
            weight = np.concatenate([c[2] for c in chosen]).astype(np.float64)
            owner = np.repeat(np.arange(len(chosen)), [len(c[1]) for c in chosen])
            rows = vectors[ids] * weight[:, None]
            hidden = np.stack([np.bincount(owner, rows[:, d], len(chosen)) for d in range(DIM)], axis=1)
            logits = hidden @ readout + bias
            p = np.exp(logits - logits.max(axis=1, keepdims=True))
            p /= p.sum(axis=1, keepdims=True)
            p[np.arange(len(chosen)), [c[0] for c in chosen]] -= 1
            pull = p @ readout.T
            readout -= rate * hidden.T @ p / len(chosen)
            bias -= rate * p.mean(axis=0)
            push = pull[owner] * weight[:, None]
            for d in range(DIM):
                # Feature vectors step by the sum over the batch: a feature is in few texts of it.
                vectors[:, d] -= rate * np.bincount(ids, push[:, d], BUCKETS)
    gap = readout[:, 1] - readout[:, 0]
    return Model((vectors @ gap).astype(np.float32), float(bias[1] - bias[0]))


def word_numbers(weights: np.ndarray, words: list[str]) -> dict[str, float]:
    """The average number of each word's features."""
    if not words:
        return {}
    starts, grams, whole = hashed_words(words)
    total, features = weights[whole].astype(np.float64), np.ones(len(words))
    for ids, valid in grams:
        total += np.add.reduceat(weights[ids] * valid, starts)
        features += np.add.reduceat(valid.astype(np.int64), starts)
    return dict(zip(words, (total / features).tolist(), strict=True))


def fit(docs: DataFrame, labels: DataFrame, train_rows: int = TRAIN_ROWS) -> Model:
    """The model learnt from labelled rows whose id hash is not held out."""
    usable = labels.where("quality is not null and doc_id is not null").where(common.crc_mod(F.col("doc_id"), 5) != 0)
    usable = usable.groupBy(F.col("doc_id").alias("_label_id")).agg(F.max("quality").alias("_label"))
    sample = usable.orderBy(F.xxhash64("_label_id"), "_label_id").limit(train_rows)
    texts = docs.join(F.broadcast(sample), docs["doc_id"] == sample["_label_id"]).select(F.col("_label").cast("int").alias("label"), F.coalesce("text", F.lit("")).alias("text"))

    def features(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for b in batches:
            made = [text_features(t) for t in b.text]
            yield pd.DataFrame({"label": b.label, "ids": [i for i, _ in made], "weight": [w for _, w in made]})

    rows = texts.mapInPandas(features, "label int, ids array<int>, weight array<float>").withColumn("one", F.lit(1))

    def learn(pdf: pd.DataFrame) -> pd.DataFrame:
        made = [(int(y > 0), np.asarray(i), np.asarray(w)) for y, i, w in zip(pdf.label, pdf.ids, pdf.weight, strict=True)]
        made.sort(key=lambda e: (e[0], len(e[1]), e[1].tobytes()))  # the same model whatever the order of rows
        model = train(made)
        return pd.DataFrame({"weights": [model.weights.tobytes()], "bias": [model.bias]})

    got = rows.groupBy("one").applyInPandas(learn, "weights binary, bias double").collect()  # one row of fixed size
    return Model(np.frombuffer(bytes(got[0]["weights"]), np.float32), got[0]["bias"]) if got else Model(np.zeros(BUCKETS, np.float32), 0.0)


def score(model: Model, text: Column) -> Column:
    """The probability of label 1 of a text."""

    @F.pandas_udf("double")
    def run(parts: Iterator[pd.Series]) -> Iterator[pd.Series]:
        again = float(model.weights[AGAIN])
        for part in parts:
            out = np.empty(len(part))
            for at in range(0, len(part), TEXTS):
                split = [t.split() for t in part.iloc[at : at + TEXTS]]
                number = word_numbers(model.weights, list(set(chain.from_iterable(split)))).__getitem__
                for k, words in enumerate(split, at):
                    total = sum(map(number, words)) + again * sum(map(operator.eq, words, words[1:]))
                    out[k] = total / max(len(words), 1) + model.bias
            yield pd.Series(1 / (1 + np.exp(-np.clip(out, -30, 30))))

    return run(F.coalesce(text, F.lit("")))


def scored(docs: DataFrame, labels: DataFrame) -> DataFrame:
    """(doc_id, held_out, score, predicted), a row a document."""
    model = fit(docs, labels)
    rows = docs.select("doc_id", (common.crc_mod(F.col("doc_id"), 5) == 0).alias("held_out"), score(model, F.col("text")).alias("score"))
    return rows.withColumn("predicted", F.when(F.col("score") >= THRESHOLD, 1).otherwise(0))


def accepted(docs: DataFrame, labels: DataFrame) -> DataFrame:
    """The documents predicted to be good, with their columns."""
    model = fit(docs, labels)
    return docs.where(score(model, F.col("text")) >= THRESHOLD)


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return scored(common.load(spark, sf_dir, "documents"), common.load(spark, sf_dir, "labels"))
