"""Quality scores: random Fourier features, ridge from summed normal equations, isotonic calibration.

Each whole text becomes a short vector of statistics of its form and its words.
Cosines of random projections of that vector approximate a Gaussian kernel; every
partition sums its share of the normal equations, and the driver solves one small
ridge system of the features' size. A second part of the training rows fits an
isotonic curve from ridge value to share of good texts.

Defined results: null and empty texts have the statistics of an empty text and
are scored like any other. Without any training row the score is 0.5; if all
training rows agree it is their label. Repeated rows score alike, ties in the
ridge value share a score, empty tables give no rows, extra columns are ignored.
"""

from __future__ import annotations

import re
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ._common import Shipped, discard, fraction_for, hash_share, held_out, pieces, save, table


@dataclass(frozen=True)
class Settings:
    """``train_rows`` bounds the labelled rows used (a fixed pseudo-random choice by doc_id)."""

    train_rows: int = 24_000
    features: int = 256
    width: float = 3.5
    ridge: float = 1e-3
    calibrate_share: float = 0.35
    seed: int = 17


MARKS = re.compile(r"[^\w\s]")
DIGITS = re.compile(r"[0-9]")
RUNS = re.compile(r"([^\w\s])\1\1")
#: Frequent short words of English, French, German and Spanish. Fixed values.
COMMON_WORDS = frozenset(
    "a an and are as at be by de del der des die du el en es et for from het il in is it la las le les los of on or para pas pour que qui se sich sur that the this to un una une und von was with y zu das dem den ein eine mit ist nicht auf für dans par con no su au lo al".split()
)
NAMES = (
    "log_words", "log_chars", "mean_word", "sd_word", "upper", "marks", "digits", "repeat_marks", "distinct_words", "top_word",
    "same_next", "common_words", "lines_per_word", "short_lines", "repeated_lines", "bars", "non_ascii", "repeat_halves", "spaces", "ends",
)


def statistics(text: str | None) -> list[float]:
    """The vector NAMES of one whole text."""
    t = text or ""
    n = len(t)
    words = t.split()
    m = len(words)
    if not m:
        return [0.0] * len(NAMES)
    sizes = np.fromiter(map(len, words), dtype=np.float64, count=m)
    ids: dict[str, int] = {}
    codes = np.fromiter((ids.setdefault(w, len(ids)) for w in words), dtype=np.int64, count=m)
    uses = np.bincount(codes)
    lines = t.split("\n")
    filled = [x for x in lines if x]
    marks = len(MARKS.findall(t))
    trigrams = codes[:0]
    if m > 2:  # one number for each different run of three words
        pairs = codes[:-2] * len(ids) + codes[1:-1]
        if len(ids) >= 1 << 20:
            pairs = np.unique(pairs, return_inverse=True)[1]
        trigrams = pairs * len(ids) + codes[2:]
    return [
        np.log1p(m), np.log1p(n), sizes.mean(), sizes.std(), sum(map(str.isupper, words)) / m, marks / n * 10, len(DIGITS.findall(t)) / n * 10,
        len(RUNS.findall(t)) / m, len(ids) / m, uses.max() / m, float((codes[1:] == codes[:-1]).mean()) if m > 1 else 0.0,
        sum(uses[i] for w, i in ids.items() if w.strip(".,!*$%&#").lower() in COMMON_WORDS) / m, len(filled) / m,
        sum(len(x) < 40 for x in filled) / max(1, len(filled)), 1 - len(set(filled)) / max(1, len(filled)), t.count("|") / m, 0.0 if t.isascii() else len(t.encode("utf-8", "surrogatepass")) / n - 1,
        1 - len(np.unique(trigrams)) / len(trigrams) if len(trigrams) else 0.0, t.count(" ") / n, float(t.rstrip()[-1:] in ".!?"),
    ]


def measured(docs: DataFrame, keep: list[str]) -> DataFrame:
    """The columns ``keep`` and the statistics x of each row."""
    kinds = dict(docs.dtypes)

    def run(batches):
        for batch in pieces(batches, 0):
            x = pa.array([statistics(t) for t in batch.column(0).to_pylist()], pa.list_(pa.float64()))
            yield pa.RecordBatch.from_arrays([*batch.columns[1:], x], names=[*keep, "x"])

    shape = ", ".join([*(f"`{c}` {kinds[c]}" for c in keep), "x array<double>"])
    return docs.select("text", *keep).mapInArrow(run, shape)


@dataclass
class Model:
    center: np.ndarray
    scale: np.ndarray
    directions: np.ndarray
    phases: np.ndarray
    weights: np.ndarray
    knots: tuple[np.ndarray, np.ndarray] = field(default_factory=lambda: (np.array([0.0]), np.array([0.5])))

    def features(self, x: np.ndarray) -> np.ndarray:
        z = (x - self.center) / self.scale
        return np.column_stack([np.cos(z @ self.directions + self.phases) * np.sqrt(2 / len(self.phases)), np.ones(len(x))])

    def ridge(self, x: np.ndarray) -> np.ndarray:
        return self.features(x) @ self.weights

    def score(self, x: np.ndarray) -> np.ndarray:
        return np.interp(self.ridge(x), *self.knots)


def _matrix(column: pa.Array) -> np.ndarray:
    return column.flatten().to_numpy(zero_copy_only=False).reshape(len(column), len(NAMES))


def _sums(model: Model):
    """One row of each partition: its Gram matrix and right-hand side, flattened."""
    width = len(model.phases) + 1

    def run(batches):
        left, right = np.zeros((width, width)), np.zeros(width)
        for batch in batches:
            if batch.num_rows:
                z = model.features(_matrix(batch.column(0)))
                left += z.T @ z
                right += z.T @ batch.column(1).to_numpy(zero_copy_only=False)
        yield pa.RecordBatch.from_arrays([pa.array([left.tobytes()], pa.binary()), pa.array([right.tobytes()], pa.binary())], names=["left", "right"])

    return run


def isotonic(x: np.ndarray, y: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Knots (x, y) of the rising curve nearest to the points, by pooling neighbours that fall; ties in x are pooled first."""
    at, first, n = np.unique(x, return_inverse=True, return_counts=True)
    mean = np.bincount(first, weights=y) / n
    blocks: list[list[float]] = []  # mean, weight, sum of x
    for xi, yi, wi in zip(at, mean, n.astype(float)):
        blocks.append([yi, wi, xi * wi])
        while len(blocks) > 1 and blocks[-2][0] >= blocks[-1][0]:
            y2, w2, s2 = blocks.pop()
            y1, w1, s1 = blocks.pop()
            blocks.append([(y1 * w1 + y2 * w2) / (w1 + w2), w1 + w2, s1 + s2])
    return np.array([s / w for _, w, s in blocks]), np.array([y for y, _, _ in blocks])


def fit(docs: DataFrame, labels: DataFrame, settings: Settings = Settings()) -> Model:
    """Learn ``quality`` from the labelled rows that are not held out."""
    random = np.random.default_rng(settings.seed)
    model = Model(np.zeros(len(NAMES)), np.ones(len(NAMES)), random.normal(size=(len(NAMES), settings.features)) / settings.width, random.uniform(0, 2 * np.pi, settings.features), np.zeros(settings.features + 1))
    known = labels.where(F.col("quality").isNotNull() & F.col("doc_id").isNotNull() & ~held_out(F.col("doc_id"))).select("doc_id", F.col("quality").cast("double").alias("y"))
    total = known.count()
    if not total:
        return model
    share = fraction_for(total, settings.train_rows)
    chosen = known.where(hash_share(F.col("doc_id"), 23) < share)
    small = total * share <= 2 * settings.train_rows  # holds by construction: a bounded side
    rows = docs.select("doc_id", "text").join(F.broadcast(chosen) if small else chosen, "doc_id")
    part = (hash_share(F.col("doc_id"), 29) < settings.calibrate_share).alias("later")
    sample = save(measured(rows.select("text", "y", part), ["y", "later"]), "quality-sample")
    dim = range(len(NAMES))
    stats = sample.agg(*[f(F.col("x")[i]) for i in dim for f in (F.avg, F.stddev_pop)], F.count(F.lit(1)), F.avg("y")).first()
    if not stats[-2]:
        return model
    model.center = np.array([stats[2 * i] for i in dim])
    model.scale = np.maximum(np.array([stats[2 * i + 1] for i in dim]), 1e-6)
    width = settings.features + 1
    left, right = np.zeros((width, width)), np.zeros(width)
    parts = sample.where("not later").select("x", "y").coalesce(16).mapInArrow(_sums(model), "left binary, right binary")
    for row in parts.collect():  # at most 16 sums of a fixed size
        left += np.frombuffer(row["left"]).reshape(width, width)
        right += np.frombuffer(row["right"])
    n = max(1.0, left[-1, -1])
    model.weights = np.linalg.solve(left + settings.ridge * n * np.diag([1 / n if i == width - 1 else 1.0 / settings.features for i in range(width)]), right)
    held = sample.where("later").select("x", "y").toPandas()  # bounded by train_rows
    if held.empty:
        held = sample.select("x", "y").toPandas()
    model.knots = isotonic(model.ridge(np.vstack(held["x"].to_numpy()).astype(float)), held["y"].to_numpy(float))
    discard(sample)
    return model


def scored(docs: DataFrame, model: Model, keep: list[str]) -> DataFrame:
    """The columns ``keep`` and the score of each whole text."""
    kinds, shipped = dict(docs.dtypes), Shipped(docs.sparkSession, model)

    def run(batches):
        for batch in pieces(batches, 0):
            x = np.array([statistics(t) for t in batch.column(0).to_pylist()], dtype=float).reshape(-1, len(NAMES))
            yield pa.RecordBatch.from_arrays([*batch.columns[1:], pa.array(shipped.get().score(x))], names=[*keep, "score"])

    shape = ", ".join([*(f"`{c}` {kinds[c]}" for c in keep), "score double"])
    return docs.select("text", *keep).mapInArrow(run, shape)


def op4_quality_classifier(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    model = fit(docs, table(spark, sf_dir, "labels"))
    rows = docs.select("doc_id", "text", held_out(F.col("doc_id")).alias("held_out"))
    return scored(rows, model, ["doc_id", "held_out"]).withColumn("predicted", (F.col("score") >= 0.5).cast("int"))
