"""Toxicity: a linear classifier of character n-grams whose features are scaled by naive Bayes log-count ratios.

A feature is the presence of an n-gram of 3 to 5 bytes of the text, A-Z lowered. Its log-count ratio compares how often
it occurs in toxic and other training documents; a logistic regression is fitted on the presences times the ratios.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from lazylink.llm.common import crc32_text, ensure_checkpoint_dir, slices, utf8
from lazylink.llm.labelled import labelled_sample, sigmoid

SIZES = (3, 4, 5)
BUCKET_BITS, FILTER_BITS = 20, 16
#: Tasks that share the sample; each sends the driver one table of bucket counts.
MOST_TASKS = 64
U64 = np.uint64


@dataclass(frozen=True)
class Training:
    """Bounds and weights of the fit: documents of each class in the sample, n-grams kept, and documents of the sample
    that an n-gram must be in (rarer ones tell the training documents apart and nothing else)."""

    most_of_class: int = 6000
    features: int = 4096
    least_documents: int = 4
    smoothing: float = 1.0
    penalty: float = 1e-3
    rounds: int = 300


def grams(data: np.ndarray) -> Iterator[np.ndarray]:
    """For each size the n-grams of a byte string as numbers, tagged with their size; entry i begins at byte i."""
    value = data.astype(U64)
    for size in range(2, max(SIZES) + 1):
        if len(value) < 2:
            return
        value = (value[:-1] << U64(8)) | data[size - 1 :]
        if size in SIZES:
            yield value | (U64(size) << U64(56))


def hashed(gram: np.ndarray, bits: int) -> np.ndarray:
    return ((gram ^ (gram >> U64(23))) * U64(0x9E3779B97F4A7C15)) >> U64(64 - bits)


def bucket_counts(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """How many documents of each class have an n-gram in each bucket: one row from each task."""
    counts = np.zeros((2, 1 << BUCKET_BITS), np.uint32)
    seen = False
    for batch in slices(batches, 4 << 20):
        for text, label in zip(utf8(batch.column("text")), batch.column("label").to_pylist(), strict=True):
            data, seen = np.frombuffer(text.lower(), np.uint8), True
            if found := [hashed(g, BUCKET_BITS) for g in grams(data)]:
                counts[label, np.unique(np.concatenate(found))] += 1
    if seen:
        yield pa.RecordBatch.from_arrays([pa.array([pa.compress(counts.tobytes(), "zstd", asbytes=True)], pa.binary())], names=["counts"])


class Lookup:
    """Finds which of the chosen n-grams each text has."""

    def __init__(self, chosen: np.ndarray, exact: bool = True):
        self.chosen = np.sort(chosen)
        self.bits = FILTER_BITS if exact else BUCKET_BITS
        self.exact = exact
        self.may = np.zeros(1 << self.bits, bool)
        self.may[hashed(self.chosen, self.bits) if exact else self.chosen] = True

    def found(self, texts: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
        """Pairs of text number and place in `chosen` (the n-gram itself for buckets), each once, by text."""
        data = np.frombuffer(b"".join(texts).lower(), np.uint8)
        ends = np.cumsum([len(x) for x in texts])
        rows, out = [], []
        for size, gram in zip(SIZES, grams(data), strict=False):
            at = np.flatnonzero(self.may[hashed(gram, self.bits)])
            gram = gram[at]
            if self.exact:
                place = np.minimum(np.searchsorted(self.chosen, gram), len(self.chosen) - 1)
                hit = self.chosen[place] == gram
                at, gram = at[hit], place[hit]
            row = np.searchsorted(ends, at, "right")
            inside = at + size <= ends[np.minimum(row, len(ends) - 1)]
            rows.append(row[inside])
            out.append(gram[inside])
        if not rows:
            return np.zeros(0, np.int64), np.zeros(0, np.int64)
        rows, out = np.concatenate(rows), np.concatenate(out)
        order = np.lexsort((out, rows))
        rows, out = rows[order], out[order]
        new = np.ones(len(rows), bool)
        new[1:] = (rows[1:] != rows[:-1]) | (out[1:] != out[:-1])
        return rows[new], out[new]


def contrast(toxic: np.ndarray, other: np.ndarray, totals: tuple[int, int]) -> np.ndarray:
    """How surely the two shares differ, in standard errors."""
    p, q = toxic / max(totals[0], 1), other / max(totals[1], 1)
    share = (toxic + other) / max(sum(totals), 1)
    return np.abs(p - q) / np.sqrt(np.maximum(share * (1 - share), 1e-9) * (1 / max(totals[0], 1) + 1 / max(totals[1], 1)))


@dataclass
class Model:
    chosen: np.ndarray
    weights: np.ndarray
    bias: float

    def scores(self, texts: list[bytes], lookup: Lookup) -> np.ndarray:
        total = np.full(len(texts), self.bias)
        if len(self.chosen):
            rows, places = lookup.found(texts)
            total += np.bincount(rows, self.weights[places], len(texts))
        return sigmoid(total)


def fit(docs: DataFrame, labels: DataFrame, label: str = "toxic", mod: int = 5, held_out: int = 0, training: Training = Training()) -> Model:
    """Fits on at most `most_of_class` documents of each class; without one of the classes the model has only a bias.

    Three passes over the sample: counts by hashed bucket, exact counts of the n-grams in the most telling buckets, and
    the chosen n-grams of each document. What reaches the driver is bounded by the numbers of `Training`.
    """
    ensure_checkpoint_dir(docs.sparkSession)
    sample = labelled_sample(docs, labels, label, mod, held_out, training.most_of_class).repartition(min(MOST_TASKS, docs.sparkSession.sparkContext.defaultParallelism)).checkpoint()
    totals = {r["label"]: r["count"] for r in sample.groupBy("label").count().collect()}
    n = (totals.get(1, 0), totals.get(0, 0))
    if not all(n):
        return Model(np.zeros(0, U64), np.zeros(0), -2.0 if not n[0] else 2.0)
    counts = np.zeros((2, 1 << BUCKET_BITS), np.int64)
    for row in sample.mapInArrow(bucket_counts, "counts binary").toLocalIterator():
        counts += np.frombuffer(pa.decompress(row["counts"], counts.size * 4, "zstd", asbytes=True), np.uint32).reshape(counts.shape)
    sure = contrast(counts[1], counts[0], n)
    sure[counts.sum(axis=0) < training.least_documents] = 0
    buckets = np.argsort(-sure, kind="stable")[: training.features]
    buckets = buckets[sure[buckets] > 0].astype(U64)

    def exact(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        lookup, own = Lookup(buckets, exact=False), ([], [])
        for batch in slices(batches, 4 << 20):
            rows, found = lookup.found(utf8(batch.column("text")))
            label = batch.column("label").to_numpy(zero_copy_only=False)[rows]
            for k in (0, 1):
                own[k].append(found[label == k])
        for k in (0, 1):
            gram, count = np.unique(np.concatenate([np.zeros(0, U64), *own[k]]), return_counts=True)
            yield pa.RecordBatch.from_arrays([pa.array(gram.view(np.int64)), pa.array(count * k), pa.array(count * (1 - k))], names=["gram", "toxic", "other"])

    summed = sample.mapInArrow(exact, "gram long, toxic long, other long").groupBy("gram").agg(F.sum("toxic").alias("toxic"), F.sum("other").alias("other"))
    summed = summed.filter(F.col("toxic") + F.col("other") >= training.least_documents)
    gap = F.abs(F.col("toxic") / n[0] - F.col("other") / n[1])
    share = (F.col("toxic") + F.col("other")) / sum(n)
    best = summed.orderBy((gap / F.sqrt(F.greatest(share * (1 - share), F.lit(1e-9)))).desc(), "gram").limit(training.features).collect()
    chosen = np.array([r["gram"] for r in best], np.int64).view(U64)
    order = np.argsort(chosen)
    chosen = chosen[order]
    toxic, other = (np.array([r[k] for r in best], float)[order] for k in ("toxic", "other"))
    a = training.smoothing
    ratio = np.log((toxic + a) / (toxic + a).sum()) - np.log((other + a) / (other + a).sum())

    def presences(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        lookup = Lookup(chosen)
        for batch in slices(batches, 4 << 20):
            rows, places = lookup.found(utf8(batch.column("text")))
            lists = np.split(places.astype(np.int32), np.searchsorted(rows, np.arange(1, batch.num_rows)))
            yield pa.RecordBatch.from_arrays([batch.column("label"), pa.array(lists, pa.list_(pa.int32()))], names=["label", "places"])

    rows = sample.mapInArrow(presences, "label int, places array<int>").collect()
    weights, bias = regress([np.array(r["places"], np.int64) for r in rows], np.array([r["label"] for r in rows], float), ratio, training)
    return Model(chosen, weights, bias)


def regress(places: list[np.ndarray], label: np.ndarray, ratio: np.ndarray, training: Training) -> tuple[np.ndarray, float]:
    """Logistic regression on presence times ratio, both classes with the same total weight; returns weights of presences."""
    flat = np.concatenate([np.zeros(0, np.int64), *places])
    row = np.repeat(np.arange(len(places)), [len(p) for p in places])
    weight = np.where(label == 1, 0.5 / max(label.sum(), 1), 0.5 / max((1 - label).sum(), 1))
    scale = 1 / np.sqrt(max(1.0, len(flat) / max(1, len(places)))) * ratio
    w, b = np.zeros(len(ratio)), 0.0
    m, v = np.zeros(len(ratio) + 1), np.zeros(len(ratio) + 1)
    for step in range(1, training.rounds + 1):
        margin = np.bincount(row, (w * scale)[flat], len(places)) + b
        gap = (sigmoid(margin) - label) * weight
        g = np.append(np.bincount(flat, gap[row], len(ratio)) * scale + training.penalty * w / len(ratio), gap.sum())
        m, v = 0.9 * m + 0.1 * g, 0.999 * v + 0.001 * g * g
        move = 0.1 * (m / (1 - 0.9**step)) / (np.sqrt(v / (1 - 0.999**step)) + 1e-10)
        w, b = w - move[:-1], b - move[-1]
    return w * scale, float(b)


def score_documents(docs: DataFrame, model: Model, mod: int = 5, held_out: int = 0) -> DataFrame:
    """doc_id, held_out, score and predicted of every row.

    Only the text is looked at. Null text is empty and gets the score of the bias. Repeated rows are scored one by one,
    a null id counts as the empty text for `held_out`. Texts are scored whole; n-grams never cross documents. Other
    columns are not read. An empty table gives no rows.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        lookup = Lookup(model.chosen) if len(model.chosen) else None
        for batch in slices(batches, 2 << 20):
            scores = model.scores(utf8(batch.column("text")), lookup)
            held = [crc32_text(x) % mod == held_out for x in batch.column("doc_id").to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array(held), pa.array(scores), pa.array((scores >= 0.5).astype(np.int32))], names=["doc_id", "held_out", "score", "predicted"])

    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    return rows.mapInArrow(run, "doc_id long, held_out boolean, score double, predicted int")


def classify(docs: DataFrame, labels: DataFrame, training: Training = Training()) -> DataFrame:
    """Fits on the labelled rows that are not held out and scores every document."""
    return score_documents(docs, fit(docs, labels, training=training))
