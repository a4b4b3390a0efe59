"""Quality classifier: n-gram indicators scaled by log-count ratios, a linear hinge-loss model by dual coordinate descent."""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .labelled import remainder, training_texts
from .textvec import ALNUM, LOWER, chunks, gram_hashes, mix, span_hashes, tidy

FOLDS, HELD_OUT = 4, 2
#: Rows that training reads at most.
MOST_TRAINING_ROWS = 6_000
BITS = 20
THRESHOLD = 0.7

_KIND = np.full(256, 2, np.uint8)
_KIND[[32, *range(9, 14)]] = 0
_KIND[ALNUM] = 1
_KIND[65:91] = 1
_UPPER = np.zeros(256, np.int64)
_UPPER[65:91] = 1
_DIGIT = np.zeros(256, np.int64)
_DIGIT[48:58] = 1


def _runs(data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """(start, end, text, kind) of runs of letters and digits (kind 1) and of punctuation (kind 2)."""
    kind = _KIND[data]
    edge = np.empty(len(data), bool)
    edge[:1], edge[1:] = True, kind[1:] != kind[:-1]
    heads = offsets[:-1]
    edge[heads[heads < len(data)]] = True
    starts = np.flatnonzero(edge)
    ends = np.append(starts[1:], len(data))
    solid = kind[starts] > 0
    starts, ends = starts[solid], ends[solid]
    return starts, ends, np.searchsorted(offsets, starts, "right") - 1, kind[starts]


def indicators(data: np.ndarray, offsets: np.ndarray, bits: int = BITS) -> tuple[np.ndarray, np.ndarray]:
    """(text, feature), each pair once, sorted: word and punctuation unigrams and bigrams, and 1- to 4-grams of their shapes.

    A shape tells lower case, capitalised, upper case and numbers apart, and keeps punctuation as it is; a word that repeats
    the one before it has a shape of its own.
    """
    starts, ends, text, kind = _runs(data, offsets)
    if not len(starts):
        return np.zeros(0, np.int64), np.zeros(0, np.int64)
    tokens = span_hashes(LOWER[data], starts, ends)
    sums = lambda table: (lambda c: c[ends] - c[starts])(np.concatenate([[0], np.cumsum(table[data])]))
    upper, digit, size = sums(_UPPER), sums(_DIGIT), ends - starts
    shape = np.where(2 * upper > size, 3, np.where(upper > 0, 2, 1))
    shape = np.where(digit == size, 4, shape)
    again = np.zeros(len(tokens), bool)
    word = np.flatnonzero(kind == 1)
    again[word[1:]] = (tokens[word[1:]] == tokens[word[:-1]]) & (text[word[1:]] == text[word[:-1]])
    shape = np.where(again, 5, shape)
    shapes = np.where(kind == 2, tokens, mix(shape.astype(np.uint64)))
    salted = lambda h, k: mix(h + np.uint64(k))
    parts = [(salted(tokens, 101), text)]
    h, t = gram_hashes(tokens, text, 2)
    parts.append((salted(h, 102), t))
    for n in (1, 2, 3, 4):
        h, t = gram_hashes(shapes, text, n)
        parts.append((salted(h, 200 + n), t))
    keys = np.concatenate([(t << bits) | (h >> np.uint64(64 - bits)).astype(np.int64) for h, t in parts])
    keys.sort()
    keys = keys[np.concatenate([[True], keys[1:] != keys[:-1]])]
    return keys >> bits, keys & ((1 << bits) - 1)


def hinge_descent(rows: list[tuple[np.ndarray, np.ndarray]], y: np.ndarray, bits: int, cost: np.ndarray, rounds: int = 20, seed: int = 7) -> np.ndarray:
    """Weights of the L2-regularised hinge loss by dual coordinate descent; the last weight is the bias.

    ``rows`` are (features, values); ``y`` is -1 or 1; ``cost`` bounds each row's dual variable.
    """
    w, alpha, rng = np.zeros((1 << bits) + 1), np.zeros(len(rows)), np.random.default_rng(seed)
    norm = np.array([v @ v + 1.0 for _, v in rows])
    for _ in range(rounds):
        most = 0.0
        for i in rng.permutation(len(rows)):
            f, v = rows[i]
            slope = y[i] * (w[f] @ v + w[-1]) - 1
            new = min(max(alpha[i] - slope / norm[i], 0.0), cost[i])
            if step := new - alpha[i]:
                alpha[i] = new
                w[f] += step * y[i] * v
                w[-1] += step * y[i]
                most = max(most, abs(step) * norm[i])
        if most < 1e-3:
            break
    return w


def sigmoid_fit(margins: np.ndarray, y: np.ndarray, rounds: int = 100) -> tuple[float, float]:
    """(slope, shift) of a logistic curve through the margins, with smoothed targets, by Newton's method."""
    pos, neg = (y > 0).sum(), (y <= 0).sum()
    target = np.where(y > 0, (pos + 1) / (pos + 2), 1 / (neg + 2))
    scale = max(float(np.abs(margins).max()), 1e-12)
    x = np.stack([margins / scale, np.ones(len(margins))], axis=1)

    def loss(v: np.ndarray) -> float:
        z = x @ v
        return float((np.logaddexp(0, z) - target * z).sum()) + 1e-3 * float(v @ v)

    v = np.zeros(2)
    for _ in range(rounds):
        p = 1 / (1 + np.exp(-np.clip(x @ v, -30, 30)))
        step = np.linalg.solve((x * (p * (1 - p))[:, None]).T @ x + 2e-3 * np.eye(2), x.T @ (p - target) + 2e-3 * v)
        part = 1.0
        while part > 1e-4 and loss(v - part * step) > loss(v):
            part /= 2
        v = v - part * step
        if part * np.abs(step).max() < 1e-8:
            break
    return float(max(v[0], 1e-3) / scale), float(v[1])


@dataclass
class QualityModel:
    """Ratios and weights by feature, and the curve from margin to probability."""

    ratio: np.ndarray
    weight: np.ndarray
    bias: float
    slope: float
    shift: float
    prior: float | None = None
    bits: int = BITS

    def margins(self, data: np.ndarray, offsets: np.ndarray) -> np.ndarray:
        text, feature = indicators(data, offsets, self.bits)
        n = len(offsets) - 1
        dot = np.bincount(text, self.weight[feature], n)
        norm = np.sqrt(np.bincount(text, self.ratio[feature].astype(np.float64) ** 2, n))
        return dot / np.maximum(norm, 1e-12) + self.bias

    def scores(self, data: np.ndarray, offsets: np.ndarray) -> np.ndarray:
        if self.prior is not None:
            return np.full(len(offsets) - 1, self.prior)
        return 1 / (1 + np.exp(-np.clip(self.slope * self.margins(data, offsets) + self.shift, -30, 30)))


def _ratios(rows: list[np.ndarray], y: np.ndarray, bits: int, smooth: float = 1.0) -> np.ndarray:
    """Log of the class-conditional shares of documents that have a feature; 0 for features no row has."""
    total = [np.full(1 << bits, smooth), np.full(1 << bits, smooth)]
    seen = np.zeros(1 << bits, bool)
    for f, label in zip(rows, y, strict=True):
        total[int(label > 0)][f] += 1
        seen[f] = True
    both = np.log((total[1] / ((y > 0).sum() + 2 * smooth)) / (total[0] / ((y <= 0).sum() + 2 * smooth)))
    return np.where(seen, both, 0.0)


def fit(rows: list[np.ndarray], labels: np.ndarray, bits: int = BITS, cost: float = 1.0, blend: float = 0.25, folds: int = 3) -> QualityModel:
    """Fit on sorted feature arrays and 0/1 labels; the curve is fitted on margins of rows that their fold's model left out.

    Classes weigh alike.  ``blend`` moves the weights from their mean magnitude (0) to the fitted ones (1).  With no rows the
    model scores 0.5, with rows of one class only their smoothed share.
    """
    y = np.where(np.asarray(labels) > 0, 1.0, -1.0)
    if not len(rows) or abs(y.sum()) == len(y):
        return QualityModel(np.zeros(0), np.zeros(0), 0.0, 1.0, 0.0, float((1 + (y > 0).sum()) / (2 + len(y))), bits)

    def train(keep: np.ndarray) -> tuple[np.ndarray, np.ndarray, float]:
        own, target = [rows[i] for i in keep], y[keep]
        ratio = _ratios(own, target, bits)
        scaled = []
        for f in own:
            v = ratio[f]
            scaled.append((f, v / max(float(np.sqrt(v @ v)), 1e-12)))
        share = np.where(target > 0, (target <= 0).mean(), (target > 0).mean()) * 2
        w = hinge_descent(scaled, target, bits, cost * 10 * share)
        main = w[:-1]
        used = ratio != 0
        mean = np.abs(main[used]).mean() if used.any() else 0.0
        return ratio, ((1 - blend) * mean + blend * main) * ratio, float(w[-1] * blend)

    margins = np.zeros(len(y))
    fold = np.arange(len(y)) % folds
    for k in range(folds):
        keep = np.flatnonzero(fold != k)
        if abs(y[keep].sum()) == len(keep):
            keep = np.arange(len(y))
        ratio, weight, bias = train(keep)
        for i in np.flatnonzero(fold == k):
            f = rows[i]
            margins[i] = weight[f].sum() / max(float(np.sqrt(ratio[f] @ ratio[f])), 1e-12) + bias
    slope, shift = sigmoid_fit(margins, y)
    ratio, weight, bias = train(np.arange(len(y)))
    return QualityModel(ratio.astype(np.float32), weight.astype(np.float32), bias, slope, shift, None, bits)


def fit_quality(docs: DataFrame, labels: DataFrame, most_rows: int = MOST_TRAINING_ROWS) -> QualityModel:
    """Fit on at most ``most_rows`` labelled documents outside the held-out fold; features are made on the executors."""

    @tidy
    def features(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            found: list[np.ndarray] = []
            for first, last, data, offsets in chunks(batch.column(2)):
                text, feature = indicators(data, offsets)
                found += np.split(feature.astype(np.int32), np.searchsorted(text, np.arange(1, last - first)))
            blobs = pa.array([f.tobytes() for f in found], pa.binary())
            yield pa.record_batch([batch.column(0), batch.column(1), blobs], names=["doc_id", "label", "features"])

    sample = training_texts(docs, labels, "quality", FOLDS, HELD_OUT, most_rows)
    got = sample.mapInArrow(features, "doc_id long, label int, features binary").toArrow().sort_by("doc_id")
    return fit([np.frombuffer(x.as_py(), np.int32) for x in got["features"]], got["label"].to_numpy())


def score_texts(docs: DataFrame, model, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, score) of every row; ``model`` has scores(data, offsets).  Null and empty texts are scored as empty ones."""
    shared = docs.sparkSession.sparkContext.broadcast(model)

    @tidy
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            out = np.zeros(batch.num_rows)
            for first, last, data, offsets in chunks(batch.column(1)):
                out[first:last] = shared.value.scores(data, offsets)
            yield pa.record_batch([batch.column(0), pa.array(out)], names=["doc_id", "score"])

    return docs.select(F.col(id_col).alias("doc_id"), F.col(text_col).cast("string").alias("text")).mapInArrow(run, f"doc_id {docs.schema[id_col].dataType.simpleString()}, score double")


def keep_quality(docs: DataFrame, labels: DataFrame, threshold: float = 0.5) -> DataFrame:
    """``docs`` without those whose score is under ``threshold``: all columns and clean rows stay.

    The decision is made where the text is read; nothing is joined.  Where labels of both classes are missing, all scores are
    one share, and it is held against 0.5 at most.
    """
    fitted = fit_quality(docs, labels)
    threshold = threshold if fitted.prior is None else min(threshold, 0.5)
    model = docs.sparkSession.sparkContext.broadcast(fitted)
    schema, at = docs.schema, docs.columns.index("text")

    @tidy
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for first, last, data, offsets in chunks(batch.column(at)):
                yield batch.slice(first, last - first).filter(pa.array(model.value.scores(data, offsets) >= threshold))

    return docs.mapInArrow(run, schema)


def op6_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    """doc_id, held_out, score, predicted of every row; null and empty texts are scored as empty, a null id as held out by its text."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    scored = score_texts(docs, fit_quality(docs, spark.read.parquet(f"{sf_dir}/labels.parquet")))
    held = remainder(F.col("doc_id"), FOLDS) == HELD_OUT
    return scored.select("doc_id", held.alias("held_out"), "score", (F.col("score") >= THRESHOLD).cast("int").alias("predicted"))
