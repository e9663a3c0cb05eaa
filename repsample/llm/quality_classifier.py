"""Hashed word n-gram logistic regression with follow-the-regularised-leader updates.

Features of a text: its words, word pairs, word shapes and runs of two and three shapes, each
hashed into ``2 ** BITS`` slots; a slot's value is its share of the text's features of that kind.
A shape says how a word is made (length class, capitals, digits, symbols) and whether it repeats
the word before it, so words that no training text has still count.  A score is the logistic of a sparse dot product.

Only the texts of labelled rows that the caller names for training are learnt from, at most about
``SAMPLE`` of them: those whose hashed id is smallest, a documented bound that does not depend on
row order.  Several labels of one id count as their largest; null labels do not count.  Without
any training row every score is the starting probability 0.5.

Null and empty texts have no features; their score is the learnt bias.  Texts are never cut.
Repeated rows get equal scores.  An empty table gives an empty result.  Only the named columns
are read; neither language, source, id nor label enters a score.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from repsample.llm.shared import arrow_map, kind_of
from repsample.llm.words import Texts, mix, pair_hash, slices, windows

BITS = 18
SAMPLE = 12_000
EPOCHS = 4
#: Follow-the-regularised-leader: step, its start, and the weights of the two penalties.
ALPHA, BETA, L1, L2 = 2.0, 1.0, 1e-4, 1e-3
GAIN = 16.0  # a text's features of one kind sum to this
SHORT = 16  # or to less where there are fewer: a few words say little

_CLASS = np.full(256, 3, np.uint8)  # punctuation
_CLASS[list(b"!#$%&*<>|~^")] = 4  # symbols
_CLASS[48:58] = 2
_CLASS[65:91] = 0
_CLASS[97:123] = 1
_CLASS[128:] = 1


def shapes(texts: Texts, begins: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """One number for how each word is made."""
    code = np.minimum(np.log2(np.maximum(ends - begins, 1)).astype(np.int64), 5)
    classes = _CLASS[texts.data]
    for k in range(5):
        total = np.zeros(len(classes) + 1, np.int64)
        np.cumsum(classes == k, out=total[1:])
        n = total[ends] - total[begins]
        code = code * 5 + np.where(n == 0, 0, np.where(n == 1, 1, np.where(n == ends - begins, 4, np.where(n == 2, 2, 3))))
    return mix((code + 1).astype(np.uint64))


def features(texts: Texts) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Slot, text index and value of every feature of a slice."""
    begins, ends, doc = texts.words()
    words = texts.span_hash(texts.prefix_hash(lower=False), begins, ends)
    same = np.zeros(len(words), bool)
    same[1:] = (words[1:] == words[:-1]) & (doc[1:] == doc[:-1])
    shape = pair_hash(shapes(texts, begins, ends), same.astype(np.uint64))
    slots, docs, values = [], [], []
    for k, (hashes, n) in enumerate(((words, 1), (words, 2), (shape, 1), (shape, 2), (shape, 3))):
        grams, at = windows(hashes, doc, n)
        of = doc[at]
        slots.append((pair_hash(grams, np.uint64(k + 1)) >> np.uint64(64 - BITS)).astype(np.int32))
        docs.append(of)
        values.append((GAIN / np.maximum(np.bincount(of, minlength=len(texts)), SHORT))[of])
    return np.concatenate(slots), np.concatenate(docs), np.concatenate(values)


def sparse_rows(texts: Texts) -> list[tuple[np.ndarray, np.ndarray]]:
    """Distinct slots and their values, a pair of arrays for each text."""
    slot, doc, value = features(texts)
    key, inverse = np.unique(doc.astype(np.int64) << BITS | slot, return_inverse=True)
    total = np.bincount(inverse, value, minlength=len(key))
    cuts = np.searchsorted(key, np.arange(len(texts) + 1, dtype=np.int64) << BITS)
    return [((key[a:b] & ((1 << BITS) - 1)).astype(np.int32), total[a:b].astype(np.float32)) for a, b in zip(cuts, cuts[1:], strict=False)]


class Learner:
    """One weight for each slot and a bias, learnt one row at a time."""

    def __init__(self) -> None:
        self.z = np.zeros((1 << BITS) + 1)
        self.n = np.zeros((1 << BITS) + 1)

    def weights(self, at: np.ndarray | slice) -> np.ndarray:
        z, n = self.z[at], self.n[at]
        return np.where(np.abs(z) <= L1, 0.0, (np.sign(z) * L1 - z) / ((BETA + np.sqrt(n)) / ALPHA + L2))

    def update(self, slots: np.ndarray, values: np.ndarray, label: float) -> None:
        at = np.append(slots, 1 << BITS)
        x = np.append(values, 1.0)
        w = self.weights(at)
        g = (1 / (1 + np.exp(-np.clip(w @ x, -35, 35))) - label) * x
        more = np.sqrt(self.n[at] + g * g)
        self.z[at] += g - (more - np.sqrt(self.n[at])) / ALPHA * w
        self.n[at] += g * g

    def fit(self, rows: list[tuple[np.ndarray, np.ndarray, float]]) -> np.ndarray:
        for _ in range(EPOCHS):
            for slots, values, label in rows:
                self.update(slots, values, label)
        return self.weights(slice(None)).astype(np.float32)


def scores(texts: Texts, weights: np.ndarray) -> np.ndarray:
    slot, doc, value = features(texts)
    return 1 / (1 + np.exp(-np.clip(np.bincount(doc, weights[slot] * value, minlength=len(texts)) + weights[-1], -35, 35)))


def sampled_labels(labels: DataFrame, id_col: str, label_col: str, usable: Column) -> DataFrame:
    """(id, label) of at most about ``SAMPLE`` labelled training rows."""
    own = labels.where(F.col(label_col).isNotNull() & F.col(id_col).isNotNull() & usable).groupBy(id_col).agg(F.max(label_col).cast("double").alias("label"))
    n = own.count()
    if n <= SAMPLE:
        return own
    low = int(-(2**63) + (2**64) * (SAMPLE / n))
    return own.where(F.xxhash64(F.col(id_col)) < F.lit(low))


@dataclass(frozen=True)
class Model:
    blob: bytes

    def weights(self) -> np.ndarray:
        return np.frombuffer(self.blob, np.float32)


def fit(df: DataFrame, id_col: str, text_col: str, labels: DataFrame, label_id: str, label_col: str, usable: Column) -> Model:
    """The model learnt from the labelled rows of df for which ``usable`` (over labels) holds."""
    own = sampled_labels(labels, label_id, label_col, usable).select(F.col(label_id).alias("row"), "label")
    # own has at most about SAMPLE rows, whatever the tables' sizes
    rows = df.select(F.col(id_col).alias("row"), F.col(text_col).alias("body")).join(F.broadcast(own), "row").select(F.xxhash64("row").alias("place"), "body", "label")

    def sparse(b):
        made = [r for t in slices(b.column(1)) for r in sparse_rows(t)]
        return pa.record_batch([b.column(0), b.column(2), pa.array([s.tobytes() for s, _ in made], pa.binary()), pa.array([v.tobytes() for _, v in made], pa.binary())], names=["place", "label", "slots", "values"])

    def learn(batches):
        rows = []
        for b in batches:
            for place, label, s, v in zip(*(c.to_pylist() for c in b.columns), strict=True):
                rows.append((place, s, v, label))
        rows.sort()
        model = Learner().fit([(np.frombuffer(s, np.int32), np.frombuffer(v, np.float32), y) for _, s, v, y in rows])
        yield pa.record_batch([pa.array([model.tobytes()], pa.binary())], names=["weights"])

    made = arrow_map(rows, sparse, "place bigint, label double, slots binary, values binary").repartition(1).mapInArrow(learn, "weights binary").collect()
    return Model(bytes(made[0][0]) if made else np.zeros((1 << BITS) + 1, np.float32).tobytes())


def score_array(texts: pa.Array, blob: bytes) -> pa.Array:
    """The score of every text of an Arrow column."""
    weights = np.frombuffer(blob, np.float32)
    found = [scores(t, weights) for t in slices(texts)]
    return pa.array(np.concatenate(found) if found else np.zeros(0))


def score(df: DataFrame, id_col: str, text_col: str, model: Model) -> DataFrame:
    """(id, score) of every text.  The broadcast weights are ``4 * 2 ** BITS`` bytes."""
    shared = df.sparkSession.sparkContext.broadcast(model.blob)

    def run(b):
        return pa.record_batch([b.column(0), score_array(b.column(1), shared.value)], names=[id_col, "score"])

    return arrow_map(df.select(id_col, text_col), run, f"`{id_col}` {kind_of(df, id_col)}, score double")
