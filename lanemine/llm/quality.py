"""Quality classifier: a linear hinge-loss model over n-gram indicators that are scaled by Naive Bayes log-count ratios.

n-grams are of bytes (1 to 3) and of word shapes (1 to 3): letter case, what ends the word, and whether it repeats the word before it.
Indicators are multiplied by the log ratio of their smoothed document counts in the two classes, a text's vector is scaled to
length 1, and the hinge loss is minimised by dual coordinate descent. A sigmoid fitted on a fifth of the training rows that the descent doesn't see turns
margins into scores from 0 to 1.

The fit uses at most ``TRAIN_ROWS`` labelled rows, the smallest by a hash of the id; that bound is the only sample. Scoring
reads every whole text in a map-only pass. Labels, language, source and id are never features.

Nulls: null and empty texts get the score of a text without n-grams. Without labelled rows, or with one class, every score is the share of that class (0.5 if none).
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from lanemine.llm.common import NO_ID, public_id, table, utf8

TRAIN_ROWS = 5_000
KEEP = 0.7
_TRI = 1 << 17
_SHAPES = 64
_AT2 = 256
_AT3 = _AT2 + (1 << 16)
_S1 = _AT3 + _TRI
_S2 = _S1 + _SHAPES
_S3 = _S2 + _SHAPES**2
WIDTH = _S3 + _SHAPES**3


def shape(word: str) -> int:
    """Letter case (4) times what ends the word (7), even numbers below 56."""
    core = word.rstrip("!\"#$%&'()*+,-./:;<=>?@[\\]^_`{|}~")
    tail = word[len(core) :]
    if not core or not any(map(str.isalpha, core)):
        case = 3
    elif len(core) > 1 and core.isupper():
        case = 2
    else:
        case = 1 if core[:1].isupper() else 0
    end = 0 if not tail else 1 if tail == "." else 2 if tail == "," else 3 if tail == "|" else 4 if len(set(tail)) == 1 and len(tail) > 1 else 5 if len(tail) == 1 else 6
    return 2 * (7 * case + end)


class Shapes(dict):
    def __missing__(self, word: str) -> int:
        if len(self) > 100_000:
            self.clear()
        out = self[word] = shape(word)
        return out


class Features:
    """Marks n-grams in a reused table of flags; returns the sorted indices of those that occur."""

    def __init__(self) -> None:
        self.flags, self.shapes = np.zeros(WIDTH, bool), Shapes()

    def of(self, text: bytes) -> np.ndarray:
        marks = []
        b = np.frombuffer(text, np.uint8).astype(np.uint32)
        if len(b):
            two = b[:-1] << 8 | b[1:]
            three = (two[:-1] << 8 | b[2:]) * np.uint32(0x9E3779B1)
            words = text.decode("utf-8", "replace").split()
            s = np.fromiter(map(self.shapes.__getitem__, words), np.int64, len(words))
            h = np.fromiter(map(hash, words), np.int64, len(words))
            s[1:] += h[1:] == h[:-1]
            marks = [b, two + _AT2, (three >> np.uint32(15)) + _AT3, s + _S1, s[:-1] * 64 + s[1:] + _S2, (s[:-2] * 64 + s[1:-1]) * 64 + s[2:] + _S3]
        for m in marks:
            self.flags[m] = True
        out = np.flatnonzero(self.flags).astype(np.int32)
        self.flags[out] = False
        return out


def log_count_ratios(rows: list[np.ndarray], y: np.ndarray, smooth: float = 1.0) -> np.ndarray:
    """Log of the share of positives that hold a feature over the share of negatives; 0 for features in under three rows."""
    pos, neg = np.zeros(WIDTH), np.zeros(WIDTH)
    for row, label in zip(rows, y, strict=True):
        (pos if label > 0 else neg)[row] += 1
    r = np.log((pos + smooth) / ((y > 0).sum() + 2 * smooth)) - np.log((neg + smooth) / ((y < 0).sum() + 2 * smooth))
    r[pos + neg < 3] = 0
    return r


def hinge_by_dual_descent(rows: list[np.ndarray], values: list[np.ndarray], y: np.ndarray, cost: np.ndarray, rounds: int = 20, seed: int = 1) -> tuple[np.ndarray, float]:
    """Weights and bias that minimise |w|^2 / 2 + sum cost * max(0, 1 - y (wx + b)), one dual variable at a time."""
    w, bias, alpha = np.zeros(WIDTH), 0.0, np.zeros(len(rows))
    square = np.array([v @ v + 1.0 for v in values])
    rng = np.random.default_rng(seed)
    for _ in range(rounds):
        worst = 0.0
        for i in rng.permutation(len(rows)):
            slope = y[i] * (w[rows[i]] @ values[i] + bias) - 1
            new = min(max(alpha[i] - slope / square[i], 0.0), cost[i])
            if step := new - alpha[i]:
                w[rows[i]] += step * y[i] * values[i]
                bias += step * y[i]
                alpha[i] = new
                worst = max(worst, abs(step))
        if worst < 1e-3:
            break
    return w, bias


def sigmoid_fit(margins: np.ndarray, y: np.ndarray) -> tuple[float, float]:
    """Slope and shift of the logistic curve over held-back margins, by Newton steps with smoothed targets."""
    up, down = (y > 0).sum(), (y < 0).sum()
    t = np.where(y > 0, (up + 1) / (up + 2), 1 / (down + 2))
    a, b = 1.0, 0.0
    for _ in range(50):
        p = 1 / (1 + np.exp(-np.clip(a * margins + b, -30, 30)))
        g = np.array([((p - t) * margins).sum() + 1e-3 * a, (p - t).sum()])
        s = np.maximum(p * (1 - p), 1e-6)
        hess = np.array([[(s * margins**2).sum() + 1e-3, (s * margins).sum()], [(s * margins).sum(), s.sum() + 1e-6]])
        step = np.linalg.solve(hess, g)
        a, b = a - step[0], b - step[1]
        if np.abs(step).max() < 1e-6:
            break
    return float(a), float(b)


class Model:
    """Scores whole texts; holds one weight a feature."""

    def __init__(self, ratio: np.ndarray, weight: np.ndarray, bias: float, slope: float, shift: float) -> None:
        self.ratio, self.weight, self.bias, self.slope, self.shift = ratio.astype(np.float32), (ratio * weight).astype(np.float32), bias, slope, shift

    def margin(self, row: np.ndarray) -> float:
        length = float(np.sqrt(np.square(self.ratio[row], dtype=np.float64).sum()))
        return float(self.weight[row].sum(dtype=np.float64)) / length + self.bias if length else self.bias

    def score(self, row: np.ndarray) -> float:
        return float(1 / (1 + np.exp(-np.clip(self.slope * self.margin(row) + self.shift, -30, 30))))


def train(rows: list[np.ndarray], labels: np.ndarray, cost: float = 1.0) -> Model:
    y = np.where(np.asarray(labels) > 0, 1, -1)
    if len(set(y.tolist())) < 2:
        share = float((y > 0).mean()) if len(y) else 0.5
        return Model(np.zeros(WIDTH), np.zeros(WIDTH), 0.0, 0.0, float(np.log((share + 1e-3) / (1 - share + 1e-3))))
    back = np.arange(len(y)) % 5 == 4
    if len(set(y[~back].tolist())) < 2 or len(set(y[back].tolist())) < 2:
        back[:] = False
    fit = np.flatnonzero(~back)
    ratio = log_count_ratios([rows[i] for i in fit], y[fit])
    own = [rows[i][ratio[rows[i]] != 0] for i in fit]
    values = [ratio[r] / max(np.linalg.norm(ratio[r]), 1e-12) for r in own]
    balance = np.where(y[fit] > 0, len(fit) / (2 * (y[fit] > 0).sum()), len(fit) / (2 * (y[fit] < 0).sum()))
    weight, bias = hinge_by_dual_descent(own, values, y[fit], cost * balance)
    raw = Model(ratio, weight, bias, 1.0, 0.0)
    held = np.flatnonzero(back) if back.any() else fit
    return Model(ratio, weight, bias, *sigmoid_fit(np.array([raw.margin(rows[i]) for i in held]), y[held]))


def featured(texts: DataFrame) -> DataFrame:
    """label, row (binary, int32 indices) of (_text, label)."""

    def of(batches: Iterator) -> Iterator:
        features = Features()
        for batch in batches:
            yield pa.RecordBatch.from_arrays([batch.column("label"), pa.array([features.of(t).tobytes() for t in utf8(batch.column("_text"))], pa.binary())], ["label", "row"])

    return texts.mapInArrow(of, "label int, row binary")


def fit(docs: DataFrame, labels: DataFrame, train_rows: int = TRAIN_ROWS, cost: float = 1.0) -> Model:
    """labels: doc_id, label. Fits on the rows of ``docs`` that have a label, at most ``train_rows`` of them."""
    known = labels.where("doc_id is not null and label is not null").groupBy("doc_id").agg(F.max("label").cast("int").alias("label"))
    some = known.orderBy(F.xxhash64("doc_id"), "doc_id").limit(train_rows)  # bounded, so it may be broadcast
    texts = docs.select(F.col("doc_id"), F.coalesce(F.col("text").cast("string"), F.lit("")).alias("_text")).join(F.broadcast(some), "doc_id")
    got = sorted((r.row, r.label) for r in featured(texts.select("_text", "label")).collect())
    return train([np.frombuffer(r, np.int32) for r, _ in got], np.array([label for _, label in got]), cost)


def scored(docs: DataFrame, model: Model, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """_id, score."""
    held = docs.sparkSession.sparkContext.broadcast(model)

    def of(batches: Iterator) -> Iterator:
        features = Features()
        for batch in batches:
            scores = [held.value.score(features.of(t)) for t in utf8(batch.column(1))]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(scores, pa.float64())], ["_id", "score"])

    base = docs.select(F.coalesce(F.col(id_col).cast("long"), F.lit(NO_ID)).alias("_id"), F.coalesce(F.col(text_col).cast("string"), F.lit("")).alias("_text"))
    return base.mapInArrow(of, "_id long, score double")


def kept_documents(docs: DataFrame, model: Model, threshold: float) -> DataFrame:
    """The rows of ``docs``, all their columns, that score at the threshold or above."""
    held, names = docs.sparkSession.sparkContext.broadcast(model), docs.columns

    def of(batches: Iterator) -> Iterator:
        features = Features()
        for batch in batches:
            texts = utf8(batch.column(names.index("text")))
            yield batch.filter(pa.array([held.value.score(features.of(t)) >= threshold for t in texts], pa.bool_()))

    return docs.mapInArrow(of, docs.schema)


def quality_labels(labels: DataFrame) -> DataFrame:
    """Labels that may be learnt from: held-out rows are those whose crc32 of the id's text leaves 2 when divided by 4."""
    return labels.where(~held_out(F.col("doc_id"))).select("doc_id", F.col("quality").alias("label"))


def held_out(doc_id):
    return F.crc32(doc_id.cast("string")) % 4 == 2


def op3_quality_classifier(spark, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    out = scored(docs, fit(docs, quality_labels(table(spark, sf_dir, "labels")))).select(public_id(name="doc_id"), "score")
    return out.select("doc_id", F.coalesce(held_out(F.col("doc_id")), F.lit(False)).alias("held_out"), "score", (F.col("score") >= KEEP).cast("int").alias("predicted"))
