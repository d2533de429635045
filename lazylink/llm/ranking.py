"""Quality by Bradley-Terry ranking: scores learned from pairs of a better and a worse document.

The chance that document i is preferred to j is the logistic function of s(i) - s(j), with s linear in features of the
text. The loss is taken over all pairs of a better and a worse training document; a quantile of all training scores is
the threshold. Newton's method needs sums over the documents only: pairs are summed between bins of the present score,
each with the mean of its documents, so a pass over the features stands for all pairs.
"""

from __future__ import annotations

import operator
from collections.abc import Callable, Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from lazylink.llm.common import crc32_text, discard, scratch, slices, utf8
from lazylink.llm.labelled import sigmoid, training_labels


@dataclass(frozen=True)
class Training:
    """Penalty on weights, most rounds of the fit, and the gain in loss that no round is made for."""

    penalty: float = 1e-4
    rounds: int = 60
    least_gain: float = 1e-7


#: Bins of scores: so many to a unit, and the score from which on they are one.
BINS_A_UNIT, FARTHEST = 64, 16
#: Training documents a task, tasks at most, and scores that are brought to the driver to end the search for a quantile.
TASK_ROWS, MOST_TASKS, FEW = 50_000, 32, 4096


def of(chars: bytes) -> np.ndarray:
    return np.isin(np.arange(256), list(chars))


LETTERS_LOW, LETTERS_UP = of(bytes(range(97, 123))), of(bytes(range(65, 91)))
CLASSES = np.stack([LETTERS_LOW, LETTERS_UP, of(b"0123456789"), of(b" \t\n\x0b\x0c\r"), of(b".,;:?'\"()-"), of(b"!"), of(b"#*$%&|<>@^~=+_{}[]\\/`"), of(bytes(range(128, 256)))]).astype(np.float64)
NAMES = ["low", "up", "digit", "space", "point", "shout", "symbol", "high", "log_words", "word_bytes", "distinct", "stutter", "dup_lines", "line_words", "cells", "long_word"]


#: Bytes of words: letters, digits and all beyond ASCII.
NO_LETTER = frozenset([*b"0123456789", *range(65, 91), *range(97, 123), *range(128, 256)])


def features(text: bytes) -> list[float]:
    """Numbers about one text; an empty one has zeros."""
    if not text:
        return [0.0] * len(NAMES)
    counts = np.bincount(np.frombuffer(text, np.uint8), minlength=256)
    shares = np.sqrt(CLASSES @ counts / len(text))
    words = text.split()
    n = max(1, len(words))
    stutter = sum(map(operator.eq, words, words[1:]))
    lines = [x for x in text.split(b"\n") if x.strip()]
    dup = 1 - len(set(lines)) / max(1, len(lines))
    marks = sum(map(NO_LETTER.isdisjoint, words))
    rest = np.sqrt([len(set(words)) / n, stutter / n, dup, len(lines) / n, marks / n])
    # words without a letter or digit part the cells of tables and menus; encoded data makes very long words
    return [*shares.tolist(), np.log1p(len(words)), np.log1p(sum(map(len, words)) / n), *rest.tolist(), float(max(map(len, words), default=0) > 40)]


@dataclass
class Model:
    mean: np.ndarray
    scale: np.ndarray
    weights: np.ndarray
    threshold: float

    def margins(self, rows: np.ndarray) -> np.ndarray:
        return expanded((rows - self.mean) / self.scale) @ self.weights - self.threshold


def expanded(x: np.ndarray) -> np.ndarray:
    """Standardised features, clipped, and their squares."""
    x = np.clip(x, -6, 6)
    return np.hstack([x, x * x])


def described(docs: DataFrame) -> DataFrame:
    """doc_id and features of every text; written once, for the fit and for the scores."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches, 4 << 20):
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array([features(x) for x in utf8(batch.column("text"))], pa.list_(pa.float64()))], names=["doc_id", "features"])

    path = scratch(docs.sparkSession, "quality-features")
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    rows.mapInArrow(run, "doc_id long, features array<double>").write.parquet(path)
    return docs.sparkSession.read.schema("doc_id long, features array<double>").parquet(path)


def matrix(column: pa.Array) -> np.ndarray:
    """The features of a batch, one row a document."""
    return column.flatten().to_numpy(zero_copy_only=False).reshape(len(column), len(NAMES))


@dataclass
class Documents:
    """Features and labels of all training documents, kept by the executors; each method is one pass over them."""

    rows: DataFrame
    mean: np.ndarray | None = None
    scale: np.ndarray | None = None

    def summed(self, part: Callable[[np.ndarray, np.ndarray], np.ndarray]) -> np.ndarray:
        """The sum of `part(features, is better)` over the batches; one array from each task, added in their order."""
        mean, scale = self.mean, self.scale

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            total = None
            for batch in batches:
                if batch.num_rows:
                    x = matrix(batch.column("features"))
                    x = x if mean is None else expanded((x - mean) / scale)
                    own = part(x, batch.column("label").to_numpy(zero_copy_only=False) == 1)
                    total = own if total is None else total + own
            if total is not None:
                packed = pa.compress(total.astype(np.float64).tobytes(), "zstd", asbytes=True)
                yield pa.RecordBatch.from_arrays([pa.array([packed], pa.binary()), pa.array([total.size], pa.int64())], names=["sums", "size"])

        total = None
        for r in self.rows.mapInArrow(run, "sums binary, size long").collect():
            own = np.frombuffer(pa.decompress(r["sums"], r["size"] * 8, "zstd", asbytes=True))
            total = own if total is None else total + own
        return np.zeros(0) if total is None else total

    def bins(self, w: np.ndarray) -> np.ndarray:
        """For each class and bin of scores the number of documents and the sum of their features."""
        n = 2 * BINS_A_UNIT * FARTHEST

        def part(x: np.ndarray, good: np.ndarray) -> np.ndarray:
            at = np.clip(((x @ w + FARTHEST) * BINS_A_UNIT).astype(np.int64), 0, n - 1) + n * good
            out = np.zeros((2 * n, 1 + x.shape[1]))
            np.add.at(out, at, np.hstack([np.ones((len(x), 1)), x]))
            return out.reshape(-1)

        return self.summed(part).reshape(2, n, -1)

    def squares(self, w: np.ndarray, levels: list[np.ndarray], weights: list[np.ndarray]) -> np.ndarray:
        """The sum of the outer products of the features, weighed by class and score; weights lie between given levels."""

        def part(x: np.ndarray, good: np.ndarray) -> np.ndarray:
            s = x @ w
            h = np.where(good, np.interp(s, levels[1], weights[1]), np.interp(s, levels[0], weights[0]))
            return ((x * h[:, None]).T @ x).reshape(-1)

        return self.summed(part).reshape(len(w), len(w))

    def ranked(self, w: np.ndarray, place: int, better_only: bool = False) -> float:
        """The score that has `place` scores below it when they are sorted: counts in ever finer bins, then the scores
        of the bin that is left. Copies can share one score; then the bin ends as narrow as numbers go."""
        below = 0

        def counted(low: float, high: float) -> np.ndarray:
            edges = np.linspace(low, high, FEW + 1)

            def part(x: np.ndarray, good: np.ndarray) -> np.ndarray:
                s = (x @ w)[good | (not better_only)]
                s = s[(s >= low) & (s <= high)]
                return np.bincount(np.clip(np.searchsorted(edges, s, "right") - 1, 0, FEW - 1), minlength=FEW)

            return self.summed(part)

        reach = float(np.abs(w).sum() * 36 + 1)  # features are at most 6 and their squares 36
        low, high = -reach, reach
        while high - low > 1e-9 * reach:
            counts = counted(low, high)
            ends = below + np.cumsum(counts)
            at = int(np.searchsorted(ends, place, "right"))
            edges = np.linspace(low, high, FEW + 1)
            below, inside = int(ends[at] - counts[at]), int(counts[at])
            # a score that lies on the edge is counted on its right only
            low, high = float(edges[at]), float(np.nextafter(edges[at + 1], -np.inf)) if at + 1 < FEW else float(edges[at + 1])
            if inside <= FEW:
                return float(np.sort(self.scores_within(w, low, high, better_only))[place - below])
        return (low + high) / 2

    def scores_within(self, w: np.ndarray, low: float, high: float, better_only: bool) -> np.ndarray:
        mean, scale = self.mean, self.scale

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for batch in batches:
                if batch.num_rows:
                    s = expanded((matrix(batch.column("features")) - mean) / scale) @ w
                    good = batch.column("label").to_numpy(zero_copy_only=False) == 1
                    yield pa.RecordBatch.from_arrays([pa.array(s[(good | (not better_only)) & (s >= low) & (s <= high)])], names=["score"])

        return np.array([r["score"] for r in self.rows.mapInArrow(run, "score double").collect()])

    def quantile(self, w: np.ndarray, share: float, number: int, better_only: bool = False) -> float:
        """The quantile of the scores, between two of them by their distance."""
        at = share * (number - 1)
        low = min(int(at), number - 1)
        first = self.ranked(w, low, better_only)
        return first if at == low else first + (at - low) * (self.ranked(w, low + 1, better_only) - first)


def fit(rows: DataFrame, labels: DataFrame, label: str = "quality", mod: int = 3, held_out: int = 1, training: Training = Training()) -> Model:
    """Fits on all labelled documents that are not held out, given their features (`described`).

    Features meet labels by their ids; sums reach the driver, no rows. Without one of the classes every document scores
    alike, on the side of the class that there is.
    """
    own = training_labels(labels, label, mod, held_out)
    tasks = max(1, min(MOST_TASKS, -(-own.count() // TASK_ROWS)))
    path = scratch(rows.sparkSession, "quality-training")
    # every pass reads these rows: few files, however many partitions the join has
    rows.join(own, "doc_id").coalesce(tasks).sortWithinPartitions("doc_id", "features").select("label", "features").write.parquet(path)
    docs = Documents(rows.sparkSession.read.schema("label int, features array<double>").parquet(path))

    def moments(x: np.ndarray, good: np.ndarray) -> np.ndarray:
        return np.concatenate([[len(x), good.sum()], x.sum(axis=0)])

    sums = docs.summed(moments)
    n, better = (int(sums[0]), int(sums[1])) if len(sums) else (0, 0)
    if better in (0, n):
        return Model(np.zeros(len(NAMES)), np.ones(len(NAMES)), np.zeros(2 * len(NAMES)), -1.0 if better == n else 1.0)
    mean = sums[2:] / n
    spread = docs.summed(lambda x, _: ((x - mean) ** 2).sum(axis=0)) / n
    docs.mean, docs.scale = mean, np.maximum(np.sqrt(spread), 1e-3)
    weights = newton(lambda w: binned_pairs(docs, w), 2 * len(NAMES), training)
    threshold = docs.quantile(weights, (n - better) / n, n)
    spread = max(1e-6, docs.quantile(weights, 0.5, better, better_only=True) - threshold)
    discard(rows.sparkSession, path)
    return Model(docs.mean, docs.scale, weights * 4 / spread, threshold * 4 / spread)


#: Loss, gradient, and a function that gives the second derivatives, of the mean over pairs.
Derivatives = tuple[float, np.ndarray, Callable[[], np.ndarray]]


def binned_pairs(docs: Documents, w: np.ndarray) -> Derivatives:
    """Over all pairs of a better and a worse document; those of two bins have the distance of the bins' mean scores."""
    found = docs.bins(w)
    worse, better = (c[c[:, 0] > 0] for c in found)
    n, m = (c[:, 0] for c in (worse, better))
    s, t = (c[:, 1:] @ w / c[:, 0] for c in (worse, better))
    gap = t[:, None] - s
    pairs = n.sum() * m.sum()
    loss = float(m @ np.logaddexp(0, -gap) @ n / pairs)
    chance = sigmoid(-gap)
    g = (n * (m @ chance)) @ (worse[:, 1:] / n[:, None]) - (m * (chance @ n)) @ (better[:, 1:] / m[:, None])
    bend = chance * (1 - chance)

    def second() -> np.ndarray:
        cross = better[:, 1:].T @ bend @ worse[:, 1:]
        return (docs.squares(w, [s, t], [m @ bend, bend @ n]) - cross - cross.T) / pairs

    return loss, g / pairs, second


def newton(at: Callable[[np.ndarray], Derivatives], size: int, training: Training) -> np.ndarray:
    """Weights of least penalised loss, up to `training.least_gain` that a last step still gains. A step that makes it
    worse is halved."""
    w = np.zeros(size)
    cost = lambda loss, w: loss + training.penalty / 2 * w @ w
    loss, g, second = at(w)
    for _ in range(training.rounds):
        slope = g + training.penalty * w
        move = np.linalg.solve(second() + training.penalty * np.eye(size), slope)
        if move @ slope < training.least_gain:
            return w - move
        for _ in range(20):
            there = at(w - move)
            if cost(there[0], w - move) <= cost(loss, w):
                break
            move = move / 2
        w, (loss, g, second) = w - move, there
    return w


def bradley_terry(x: np.ndarray, better: np.ndarray, worse: np.ndarray, training: Training) -> np.ndarray:
    """Weights of least logistic loss over the feature differences of given pairs, one by one."""
    d = x[better] - x[worse]

    def at(w: np.ndarray) -> Derivatives:
        p = sigmoid(-(d @ w))
        return float(np.logaddexp(0, -(d @ w)).mean()), -(p @ d) / len(d), lambda: (d * (p * (1 - p))[:, None]).T @ d / len(d)

    return newton(at, x.shape[1], training)


def score_documents(rows: DataFrame, model: Model, mod: int = 3, held_out: int = 1) -> DataFrame:
    """doc_id, held_out, score (1/2 at the threshold) and predicted of every row, given its features (`described`).

    Only the text is looked at, whole. Null text is empty. Repeated rows are scored one by one; a null id counts as the
    empty text for `held_out`. Other columns are not read. An empty table gives no rows.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            scores = sigmoid(model.margins(matrix(batch.column("features"))))
            held = [crc32_text(x) % mod == held_out for x in batch.column("doc_id").to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array(held, pa.bool_()), pa.array(scores), pa.array((scores >= 0.5).astype(np.int32))], names=["doc_id", "held_out", "score", "predicted"])

    return rows.mapInArrow(run, "doc_id long, held_out boolean, score double, predicted int")


def classify(docs: DataFrame, labels: DataFrame, training: Training = Training()) -> DataFrame:
    """Fits on the labelled rows that are not held out and scores every document. The features stay in the checkpoint
    folder, since the returned table reads them."""
    rows = described(docs)
    return score_documents(rows, fit(rows, labels, training=training))
