"""Toxicity by FTRL-proximal logistic regression over hashed word n-grams and skip-grams.

Features of a text are its distinct words, pairs of neighbouring words, pairs with one word between, and the stems
of words (their first STEMS bytes, so that inflected forms share weight), hashed to 2**BITS slots. Words are runs of
letters, digits and non-ASCII characters, A-Z lower-cased. Scan tasks make the features; training runs FTRL with a
learning rate for each coordinate and L1 sparsity over the features of a bounded sample of labelled rows, in one task.
It returns only the weights that are not zero, so that what every scoring task gets has a proven bound: no more than
the features of `most` training rows, and in practice a few thousand.

Scores need no shuffle. A null text is an empty text, whose score is that of the bias alone. A very long text is one
row of features, read in one pass. Rows without a label are not used for training; where no labelled row exists the
model is empty and every score is the prior 0.5. Repeated rows get equal scores, and a repeated labelled row is learnt
from once. Rows are learnt from in an order that their features and labels decide, so equal rows tie
without effect. Other columns of the input stay as they are, whatever their names; one that has the name of the score
gives way to it.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, functions as F
from pyspark.sql.types import DoubleType, StringType, StructField, StructType

from gramlens.llm.common import mix64, slices, word_hashes
from gramlens.llm.native import bounded_sample, quoted

BITS = 24
STEMS = (4, 5, 6, 7, 8)
#: Bytes of text whose features are made at once: some 100 bytes of arrays for each.
SLICE = 1 << 19
_BREAK = np.array([b < 0x80 and not chr(b).isalnum() for b in range(256)])


def features(data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Row and slot of every feature occurrence in a slice."""
    words, first, stems = word_hashes(data, offsets, _BREAK, STEMS)
    row = np.repeat(np.arange(len(first) - 1), np.diff(first))
    near = mix64(words[:-1] * np.uint64(3) + words[1:] * np.uint64(7)) if len(words) > 1 else words[:0]
    skip = mix64(words[:-2] * np.uint64(5) + words[2:] * np.uint64(11)) if len(words) > 2 else words[:0]
    same1, same2 = row[:-1] == row[1:], row[:-2] == row[2:]
    slot = np.concatenate([words, near[same1[:len(near)]], skip[same2[:len(skip)]], *(h for _, h in stems)]) >> np.uint64(64 - BITS)
    return np.concatenate([row, row[:-1][same1], row[:-2][same2], *(row[w] for w, _ in stems)]), slot.astype(np.int64)


@dataclass(frozen=True)
class Model:
    """The weights that are not zero, by slot, and the bias."""

    slots: np.ndarray
    weights: np.ndarray
    bias: float

    def known(self) -> np.ndarray:
        """Which slots have a weight, in a quarter of the memory of dense()."""
        out = np.zeros(1 << BITS, bool)
        out[self.slots] = True
        return out

    def dense(self) -> np.ndarray:
        out = np.zeros(1 << BITS, np.float32)
        out[self.slots] = self.weights
        return out


def score_slice(data: np.ndarray, offsets: np.ndarray, dense: np.ndarray, bias: float) -> np.ndarray:
    return _score(data, offsets, dense, lambda slot: dense[slot], bias)


def _score(data: np.ndarray, offsets: np.ndarray, known: np.ndarray, weight: Callable[[np.ndarray], np.ndarray], bias: float) -> np.ndarray:
    """Scores of the rows of a slice: `known` tells the slots that matter, `weight` gives theirs."""
    row, slot = features(data, offsets)
    hit = np.flatnonzero(known[slot])
    n = len(offsets) - 1
    pair = np.unique(row[hit].astype(np.int64) << BITS | slot[hit])
    total = np.bincount(pair >> BITS, weights=weight(pair & ((1 << BITS) - 1)), minlength=n)[:n] + bias
    return 1 / (1 + np.exp(-np.clip(total, -30, 30)))


def compact(rows: list[np.ndarray]) -> np.ndarray:
    """Number the slots that occur from 0, in place and in order; returns the slot of each number."""
    place = np.zeros(1 << BITS, np.int32)
    for r in rows:
        place[r] = 1
    slots = np.flatnonzero(place)
    place[slots] = np.arange(len(slots), dtype=np.int32)
    for k, r in enumerate(rows):
        rows[k] = place[r]
    return slots


def fit(rows: list[np.ndarray], labels: np.ndarray, alpha: float, beta: float, l1: float, l2: float, epochs: int, seed: int, width: int = 1 << BITS) -> tuple[np.ndarray, np.ndarray, float]:
    """FTRL-proximal over sparse binary rows (distinct slots each, below `width`). Returns slots, weights, bias."""
    bias = width
    z, n = np.zeros(bias + 1), np.zeros(bias + 1)

    def weight(i, lasso):
        return -(np.sign(z[i]) * np.maximum(np.abs(z[i]) - lasso, 0)) / ((beta + np.sqrt(n[i])) / alpha + l2)

    order = np.random.default_rng(seed)
    for _ in range(epochs):
        for k in order.permutation(len(rows)):
            i = np.append(rows[k], bias)
            w = weight(i, l1)
            w[-1] = weight(bias, 0.0)
            g = 1 / (1 + np.exp(-min(max(w.sum(), -30), 30))) - labels[k]
            before = n[i]
            n[i] = before + g * g
            z[i] += g - (np.sqrt(before + g * g) - np.sqrt(before)) / alpha * w
    keep = np.flatnonzero(np.abs(z[:-1]) > l1)
    return keep, weight(keep, l1).astype(np.float32), float(weight(bias, 0.0))


def train(labelled: DataFrame, most: int = 16_000, alpha: float = 1.0, beta: float = 1.0, l1: float = 4.0, l2: float = 0.2, epochs: int = 5, seed: int = 1, labels: DataFrame | None = None) -> Model:
    """Fit on at most `most` rows of (id, text, label), those with the smallest hashes of their ids.

    The label may be in a table of its own, `labels` (id, label; one row per id): no text is then shuffled to be joined.
    The bound keeps training in one task's memory; it is the only place where rows are left out.
    """
    rows = bounded_sample(labelled, "id", "text", most, labels).select(F.coalesce(F.col("text"), F.lit("")).alias("text"), F.col("label").cast("double").alias("label"))

    def featured(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for lo, hi, data, offsets in slices(batch, "text", SLICE):
                row, slot = features(data, offsets)
                pair = np.unique(row.astype(np.int64) << BITS | slot)
                edges = np.searchsorted(pair >> BITS, np.arange(hi - lo + 1))
                body = (pair & ((1 << BITS) - 1)).astype("<i4")
                yield pa.RecordBatch.from_arrays([pa.array([body[a:b].tobytes() for a, b in zip(edges, edges[1:])], pa.binary()), batch.column("label").slice(lo, hi - lo)], names=["slots", "label"])

    def learn(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sets, labels = [], []
        for batch in batches:
            sets += [np.frombuffer(b, "<i4") for b in batch.column("slots").to_pylist()]
            labels += batch.column("label").to_pylist()
        if sets:
            order = np.lexsort((labels, [int(mix64(s.astype(np.uint64) + np.uint64(1)).sum() & np.uint64(2**63 - 1)) for s in sets]))
            sets, labels = [sets[i] for i in order], np.array(labels)[order]
            slots = compact(sets)
            place, weight, bias = fit(sets, labels, alpha, beta, l1, l2, epochs, seed, len(slots))
            yield pa.RecordBatch.from_arrays([pa.array(np.append(slots[place], -1)), pa.array(np.append(weight, bias).astype(np.float64))], names=["slot", "weight"])

    # A shuffle to one task, not a coalesce: that would pull the scan and the join of all labelled rows into it.
    ready = rows.mapInArrow(featured, "slots binary, label double").repartition(1)
    learnt = ready.mapInArrow(learn, "slot bigint, weight double").toPandas()
    body = learnt[learnt.slot >= 0]
    rest = learnt[learnt.slot < 0].weight
    return Model(body.slot.to_numpy(np.int64), body.weight.to_numpy(np.float32), float(rest.iloc[0]) if len(rest) else 0.0)


def score(docs: DataFrame, model: Model, text: str = "text", name: str = "score") -> DataFrame:
    """The rows with a score from 0 to 1 added; every other column stays as it is."""
    spark = docs.sparkSession
    shared = spark.sparkContext.broadcast((model.slots, model.weights, model.bias))
    kept = [c for c in docs.columns if c != name]
    # Columns go through Python under plain names, as mapInArrow can't take names with dots, and get their own back behind it.
    # A text that stays as it is goes through once.
    plain = docs.select(*[F.col(quoted(c)).alias(f"c{i}") for i, c in enumerate(kept)])
    if text in kept and isinstance(docs.schema[text].dataType, StringType):
        scored = f"c{kept.index(text)}"
    else:
        scored = "scored_text"
        plain = docs.select(*[F.col(quoted(c)).alias(f"c{i}") for i, c in enumerate(kept)], F.col(quoted(text)).cast("string").alias(scored))
    width = len(kept)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        slots, weights, bias = shared.value
        model = Model(slots, weights, bias)
        known, order = model.known(), np.argsort(slots)
        slots, weights = slots[order], weights[order]
        for batch in batches:
            out = np.zeros(batch.num_rows)
            for lo, hi, data, offsets in slices(batch, scored, SLICE):
                out[lo:hi] = _score(data, offsets, known, lambda slot: weights[np.searchsorted(slots, slot)], bias)
            yield pa.RecordBatch.from_arrays([*batch.columns[:width], pa.array(out)], names=[*batch.schema.names[:width], "score"])

    return plain.mapInArrow(run, StructType([*plain.schema[:width], StructField("score", DoubleType())])).toDF(*kept, name)


def training_labels(labels: DataFrame) -> DataFrame:
    """(id, label) of the rows open to training: crc32 of the id as text is not 1 modulo 3.

    An id with several labels counts by its largest.
    """
    return (labels.filter(F.col("toxic").isNotNull() & F.col("doc_id").isNotNull() & (F.crc32(F.col("doc_id").cast("string")) % 3 != 1))
            .groupBy(F.col("doc_id").alias("id")).agg(F.max("toxic").alias("label")))


def training_rows(docs: DataFrame, labels: DataFrame) -> DataFrame:
    """(id, text, label) of the labelled rows open to training."""
    return docs.select(F.col("doc_id").alias("id"), "text").join(training_labels(labels), "id")


def train_from(docs: DataFrame, labels: DataFrame) -> Model:
    """The model that training_rows gives, with the texts read where they are."""
    return train(docs.select(F.col("doc_id").alias("id"), "text"), labels=training_labels(labels))
