"""Quality classifier on random Fourier features (operator 10).

Statistics of the whole text -> standardised -> ``sqrt(2/D) cos(Wx + b)``, which
approximates a Gaussian kernel -> ridge regression -> isotonic calibration.
Each task sums the normal equations of its own rows; partial sums merge in
rounds of bounded fan-in, so that one D x D matrix per group is all that moves.
Calibration works on a histogram of raw scores.  Every labelled row outside the
held-out fold is learned from.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import held_out, materialise, slices, texts_of, tidied

STATISTICS = ("log_chars", "log_words", "word_length", "upper", "symbols", "marks", "digits", "other_ascii", "beyond_ascii", "distinct_words", "same_as_last", "top_word", "line_repeats", "log_line_length")
FEATURES = 192
RIDGE = 1e-3
#: Raw scores are calibrated in so many bins over [-0.5, 1.5].
BINS = 2000
FAN_IN = 32

_CLASSES = {
    "upper": bytes(range(65, 91)),
    "symbols": b"#*$%&|<>@^~=+_\\{}[]`",
    "marks": b"!?",
    "digits": b"0123456789",
    "other_ascii": b".,;:'\"()-/",
}


def statistics(text: str) -> list[float]:
    """Of one whole text, in the order of ``STATISTICS``; empty texts give zeros."""
    data = text.encode("utf-8", "replace")
    words = text.split()
    n, size = len(words), max(1, len(data))
    if not n:
        return [float(np.log1p(len(text))), *[0.0] * (len(STATISTICS) - 1)]
    share = {k: (len(data) - len(data.translate(None, chars))) / size for k, chars in _CLASSES.items()}
    counts: dict[str, int] = {}
    last, same = None, 0
    for w in words:
        counts[w] = counts.get(w, 0) + 1
        same += w == last
        last = w
    lines = [x for x in text.split("\n") if x.strip()]
    return [
        float(np.log1p(len(text))),
        float(np.log1p(n)),
        sum(map(len, words)) / n,
        share["upper"],
        share["symbols"],
        share["marks"],
        share["digits"],
        share["other_ascii"],
        (len(data) - len(text)) / size,
        len(counts) / n,
        same / n,
        max(counts.values()) / n,
        1 - len(set(lines)) / len(lines),
        float(np.log1p(len(text) / len(lines))),
    ]


def document_statistics(docs: DataFrame) -> DataFrame:
    """doc_id and ``stats``, an array as long as ``STATISTICS``; null text: empty."""

    @tidied
    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches):
            yield pa.record_batch([batch.column(0), pa.array([statistics(t) for t in texts_of(batch)], pa.list_(pa.float64()))], names=["doc_id", "stats"])

    return docs.select("doc_id", "text").mapInArrow(work, f"doc_id {docs.schema['doc_id'].dataType.simpleString()}, stats array<double>")


@dataclass
class Fourier:
    """The random feature map, on standardised statistics."""

    mean: np.ndarray
    spread: np.ndarray
    weights: np.ndarray
    phase: np.ndarray

    @classmethod
    def draw(cls, mean: np.ndarray, spread: np.ndarray, features: int, seed: int = 11) -> Fourier:
        random = np.random.default_rng(seed)
        width = np.sqrt(2.0 * len(mean))  # a kernel as wide as two standardised points are apart
        return cls(mean, np.where(spread > 1e-9, spread, 1.0), random.normal(size=(len(mean), features)) / width, random.uniform(0, 2 * np.pi, features))

    def __call__(self, stats: np.ndarray) -> np.ndarray:
        x = np.clip((stats - self.mean) / self.spread, -6, 6)
        z = np.sqrt(2.0 / len(self.phase)) * np.cos(x @ self.weights + self.phase)
        return np.hstack((z, np.ones((len(z), 1))))


def _stack(column: pa.Array) -> np.ndarray:
    return column.flatten().to_numpy(zero_copy_only=False).reshape(len(column), -1)


def normal_equations(rows: DataFrame, fourier: Fourier) -> tuple[np.ndarray, np.ndarray]:
    """Z'Z and Z'y of (stats, quality) rows: a sum per task, merged in rounds of fan-in ``FAN_IN``."""
    width = len(fourier.phase) + 1

    @tidied
    def partial(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        gram, n = np.zeros((width, width + 1)), 0
        for batch in batches:
            if batch.num_rows:
                z, y = fourier(_stack(batch.column(0))), batch.column(1).to_numpy().astype(float)
                gram += z.T @ np.hstack((z, y[:, None]))
                n += len(y)
        if n:
            from pyspark import TaskContext

            yield pa.record_batch([pa.array([TaskContext.get().partitionId()], pa.int64()), pa.array([gram.tobytes()])], names=["part", "gram"])

    def merge(key: tuple, batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = np.zeros(width * (width + 1))
        for batch in batches:
            for x in batch.column(1).to_pylist():
                total += np.frombuffer(x)
        yield pa.record_batch([pa.array([key[0].as_py()], pa.int64()), pa.array([total.tobytes()])], names=["part", "gram"])

    sums = materialise(rows.select("stats", "quality").mapInArrow(partial, "part long, gram binary"))
    most = sums.agg(F.max("part")).first()[0]
    while most is not None and most >= FAN_IN:
        sums = materialise(sums.withColumn("part", F.floor(F.col("part") / FAN_IN)).groupBy("part").applyInArrow(merge, "part long, gram binary"))
        most //= FAN_IN
    total = sum((np.frombuffer(r["gram"]) for r in sums.select("gram").collect()), np.zeros(width * (width + 1))).reshape(width, width + 1)
    return total[:, :-1], total[:, -1]


def isotonic(x: np.ndarray, y: np.ndarray, n: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Pool adjacent violators; the middle (weighted) and level of each block, x ascending."""
    blocks: list[list[float]] = []
    for a, b, c in zip(x, y, n, strict=True):
        blocks.append([a * c, b * c, c])
        while len(blocks) > 1 and blocks[-2][1] * blocks[-1][2] >= blocks[-1][1] * blocks[-2][2]:
            last = blocks.pop()
            blocks[-1] = [p + q for p, q in zip(blocks[-1], last, strict=True)]
    return np.array([b[0] / b[2] for b in blocks]), np.array([b[1] / b[2] for b in blocks])


@dataclass
class Scorer:
    fourier: Fourier
    weights: np.ndarray
    middles: np.ndarray
    levels: np.ndarray

    def raw(self, stats: np.ndarray) -> np.ndarray:
        return self.fourier(stats) @ self.weights

    def __call__(self, stats: np.ndarray) -> np.ndarray:
        raw = self.raw(stats)
        score = np.interp(raw, self.middles, self.levels)
        # beyond the outer blocks scores stay in order: a sliver of a logistic curve of the raw score
        return np.clip(0.999 * score + 0.001 / (1 + np.exp(-8 * (raw - 0.5))), 0.0, 1.0)


def fit(labelled: DataFrame, *, features: int = FEATURES, ridge: float = RIDGE) -> Scorer | None:
    """From (doc_id, stats, quality) rows; None without rows of a known label.

    A fifth of the rows, by a hash of the id, calibrates; the rest fits the ridge.
    """
    rows = labelled.where(F.col("quality").isin(0, 1)).select("doc_id", "stats", F.col("quality").cast("double").alias("quality"))
    k = len(STATISTICS)
    stat = [F.get("stats", F.lit(i)) for i in range(k)]
    moments = rows.agg(F.count("*").alias("n"), *[F.avg(s).alias(f"m{i}") for i, s in enumerate(stat)], *[F.stddev_pop(s).alias(f"s{i}") for i, s in enumerate(stat)]).first()
    if not moments["n"]:
        return None
    fourier = Fourier.draw(np.array([moments[f"m{i}"] for i in range(k)]), np.array([moments[f"s{i}"] for i in range(k)]), features)
    part = F.pmod(F.xxhash64(F.col("doc_id"), F.lit("calibration")), F.lit(5))
    gram, right = normal_equations(rows.where(part != 0), fourier)
    if not gram[-1, -1]:
        gram, right = normal_equations(rows, fourier)
    penalty = ridge * gram[-1, -1] * np.eye(len(right))
    penalty[-1, -1] = 0
    weights = np.linalg.lstsq(gram + penalty, right, rcond=None)[0]

    @tidied
    def raw_bins(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            if batch.num_rows:
                raw = fourier(_stack(batch.column(0))) @ weights
                yield pa.record_batch([pa.array(np.floor((np.clip(raw, -0.5, 1.5) + 0.5) * BINS / 2).astype(np.int64)), batch.column(1)], names=["bin", "quality"])

    binned = rows.where(part == 0).select("stats", "quality").mapInArrow(raw_bins, "bin long, quality double").groupBy("bin").agg(F.count("*").alias("n"), F.avg("quality").alias("y"))
    bins = sorted(binned.collect())  # at most BINS + 1 rows
    if not bins:
        middles, levels = np.array([0.0, 1.0]), np.array([0.0, 1.0])
    else:
        x, n, y = (np.array([b[i] for b in bins], dtype=float) for i in range(3))
        middles, levels = isotonic((x + 0.5) * 2 / BINS - 0.5, y, n)
    return Scorer(fourier, weights, middles, levels)


def score(stats: DataFrame, scorer: Scorer | None) -> DataFrame:
    """doc_id, score (0 to 1), predicted (1 from 0.5); 0.5 and 1 where nothing could be learned."""

    @tidied
    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            s = scorer(_stack(batch.column(1))) if scorer and batch.num_rows else np.full(batch.num_rows, 0.5)
            yield pa.record_batch([batch.column(0), pa.array(s), pa.array((s >= 0.5).astype(np.int32))], names=["doc_id", "score", "predicted"])

    return stats.select("doc_id", "stats").mapInArrow(work, f"doc_id {stats.schema['doc_id'].dataType.simpleString()}, score double, predicted int")


def classify_quality(docs: DataFrame, labels: DataFrame, *, modulus: int = 3, remainder: int = 1, features: int = FEATURES) -> DataFrame:
    """doc_id, held_out, score, predicted for every row of ``docs``.

    Texts are read once for their statistics.  Null and empty texts have
    statistics too.  Labels join by id; null labels and ids are not learned from,
    and repeated labels of an id count as often as they occur.
    """
    stats = materialise(document_statistics(docs))
    learnable = stats.where(~held_out(F.col("doc_id"), modulus, remainder) & F.col("doc_id").isNotNull())
    scorer = fit(learnable.join(labels.select("doc_id", "quality"), "doc_id"), features=features)
    return score(stats, scorer).select("doc_id", held_out(F.col("doc_id"), modulus, remainder).alias("held_out"), "score", "predicted")
