"""Quality scores: random Fourier features of document statistics, ridge regression, isotonic calibration.

A Gaussian kernel over standardised statistics of the whole text is approximated by ``features`` random
cosines, drawn from a fixed seed. The normal equations are summed by partition, over a fixed number of
partitions, and solved on the driver; their size depends on ``features`` alone. Raw scores of a
calibration fold are made monotone probabilities by pooling adjacent violators.

The fit uses a bounded sample: at most about ``sample_rows`` labelled rows, drawn by the hash of their key. Scores
use the whole text of every row.

Defined results: a null text is scored as an empty one; a label other than 0 and 1, or null, teaches nothing; without
labels, or with labels of one kind only, the score is the labels' mean (0.5 without any); repeated rows are
kept, and a document labelled twice counts twice; further columns of either table are ignored.
"""

from __future__ import annotations

from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .shared import Scratch, kept_rows, tidied

SUMS = 16
_BYTE = np.arange(256)
_LETTER = ((_BYTE | 32) >= 97) & ((_BYTE | 32) <= 122) | (_BYTE >= 128)
_UPPER = (_BYTE >= 65) & (_BYTE <= 90)
_DIGIT = (_BYTE >= 48) & (_BYTE <= 57)
_BLANK = np.isin(_BYTE, [9, 10, 11, 12, 13, 32])
_MARKS = "|", "#%$&*", "!?", ".,;:", "{}<>()[]=/\\", "@_"
_SETS = [_LETTER, _UPPER, _DIGIT, _BLANK, _BYTE >= 128, _BYTE == 10, *(np.isin(_BYTE, list(m.encode())) for m in _MARKS)]
_WEIGHTS = np.array(_SETS, np.float64)
N_STATISTICS = len(_SETS) + 12


def statistics(text: str | None) -> np.ndarray:
    """Shares of byte classes, word and line shape, repetition and byte entropy of a text."""
    raw = (text or "").encode("utf-8", "replace")
    if not raw:
        return np.zeros(N_STATISTICS)
    count = np.bincount(np.frombuffer(raw, np.uint8), minlength=256)
    share = count[count > 0] / len(raw)
    words, lines = raw.lower().split(), [x for x in raw.split(b"\n") if x]
    kinds, n = Counter(words), max(1, len(words))
    top = kinds.most_common(1)[0][1] if kinds else 0
    sizes = np.fromiter(map(len, words), np.int64, len(words)) if words else np.zeros(1)
    folded = Counter(lines)
    return np.r_[
        _WEIGHTS @ count / len(raw),
        np.log1p(len(raw)), np.log1p(len(words)), sizes.mean(), sizes.std(), np.log1p(sizes.max()),
        np.log1p(len(kinds)) - np.log1p(len(words)), top / n, len(lines) / n, np.log1p(len(lines)),
        1 - len(folded) / max(1, len(lines)), max(folded.values(), default=0) / max(1, len(lines)), -(share * np.log(share)).sum(),
    ]


@dataclass(frozen=True)
class Model:
    """Everything that a score needs; ``steps``: calibrated probability at rising raw scores."""

    mean: np.ndarray
    scale: np.ndarray
    waves: np.ndarray
    shift: np.ndarray
    weight: np.ndarray
    steps: tuple[np.ndarray, np.ndarray]

    def features(self, x: np.ndarray) -> np.ndarray:
        z = np.clip((x - self.mean) / self.scale, -8, 8)
        return np.c_[np.cos(z @ self.waves + self.shift) * np.sqrt(2 / len(self.shift)), z, np.ones(len(z))]

    def raw(self, x: np.ndarray) -> np.ndarray:
        return self.features(x) @ self.weight

    def score(self, x: np.ndarray) -> np.ndarray:
        at, value = self.steps
        return np.clip(np.interp(self.raw(x), at, value), 0.0, 1.0)


def isotonic(score: np.ndarray, label: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Rising step values by pooling adjacent violators, as (mean score, mean label) of each pool."""
    order = np.lexsort((label, score))
    pools: list[list[float]] = []
    for s, y in zip(score[order].tolist(), label[order].tolist(), strict=True):
        pools.append([1.0, s, y])
        while len(pools) > 1 and pools[-2][2] / pools[-2][0] >= pools[-1][2] / pools[-1][0]:
            n, a, b = pools.pop()
            pools[-1] = [pools[-1][0] + n, pools[-1][1] + a, pools[-1][2] + b]
    at, value = np.array([p[1] / p[0] for p in pools]), np.array([p[2] / p[0] for p in pools])
    return at, value


def _measured(rows: DataFrame) -> DataFrame:
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            x = [statistics(t.as_py()).tolist() for t in batch.column(0)]
            yield pa.RecordBatch.from_arrays([pa.array(x, pa.list_(pa.float64())), batch.column(1), batch.column(2)], ["x", "y", "fold"])

    return rows.select("text", "y", "fold").mapInArrow(tidied(run), "x array<double>, y double, fold int")


def _summed(rows: DataFrame, part) -> np.ndarray:
    """Sum over all rows of ``part(x, y)``, a flat vector, by partition and then on the driver."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = None
        for batch in batches:
            if batch.num_rows:
                new = part(np.stack(batch.column(0).to_numpy(zero_copy_only=False)), batch.column(1).to_numpy())
                total = new if total is None else total + new
        if total is not None:
            yield pa.RecordBatch.from_arrays([pa.array([np.asarray(total, "<f8").tobytes()], pa.binary())], ["sum"])

    return np.sum([np.frombuffer(r["sum"], "<f8") for r in rows.select("x", "y").mapInArrow(tidied(run), "sum binary").collect()], axis=0)


def fit(docs: DataFrame, labels: DataFrame, learn: Column, scratch: Scratch, *, key: str = "doc_id", text: str = "text", label: str = "quality", features: int = 256, ridge: float = 1.0, sample_rows: int = 20_000, seed: int = 20) -> Model | float:
    """A model learned from the labelled documents whose key ``learn`` marks; a plain mean where there is nothing to learn."""
    known = labels.where(learn & labels[label].isin(0, 1)).select(labels[key].alias("key"), labels[label].cast("double").alias("y"))
    n, mean = known.agg(F.count("*"), F.avg("y")).first()
    if not n:
        return 0.5
    draw = F.pmod(F.xxhash64("key", F.lit(seed)), F.lit(1 << 30))
    taken = known.where(draw < int(min(1.0, sample_rows / n) * (1 << 30))).withColumn("fold", F.pmod(F.xxhash64("key", F.lit(seed + 1)), F.lit(4)).cast("int"))
    rows = docs.select(docs[key].alias("key"), docs[text].alias("text")).join(F.broadcast(taken), "key")
    rows = scratch.table(_measured(rows).repartition(SUMS), "statistics")
    d = N_STATISTICS

    def moments(x: np.ndarray, y: np.ndarray) -> np.ndarray:
        return np.r_[len(y), y.sum(), x.sum(axis=0), (x * x).sum(axis=0)]

    sums = _summed(rows, moments)
    if np.ndim(sums) == 0 or not 0 < sums[1] < sums[0]:
        return float(sums[1] / sums[0]) if np.ndim(sums) else float(mean)
    centre = sums[2 : 2 + d] / sums[0]
    spread = np.sqrt(np.maximum(sums[2 + d :] / sums[0] - centre**2, 1e-12))
    spread[spread < 1e-5] = 1.0
    rng = np.random.default_rng(seed)
    waves, shift = rng.normal(size=(d, features)) / np.sqrt(d), rng.uniform(0, 2 * np.pi, features)
    blank = Model(centre, spread, waves, shift, np.zeros(features + d + 1), (np.zeros(1), np.zeros(1)))
    width = features + d + 1

    def normal(x: np.ndarray, y: np.ndarray) -> np.ndarray:
        f = blank.features(x)
        return np.r_[(f.T @ f).ravel(), f.T @ y]

    taught = rows.where("fold > 0")
    sums = _summed(taught, normal)
    if np.ndim(sums) == 0:
        return float(mean)
    gram = sums[: width * width].reshape(width, width)
    weight = np.linalg.solve(gram + ridge * np.diag(np.r_[np.ones(width - 1), 1e-9]), sums[width * width :])
    fitted = Model(centre, spread, waves, shift, weight, blank.steps)
    held = rows.where("fold = 0").collect() or rows.limit(sample_rows).collect()
    raw = fitted.raw(np.array([r["x"] for r in held]))
    return Model(centre, spread, waves, shift, weight, isotonic(raw, np.array([r["y"] for r in held])))


def scores(texts: list[str | None], model: Model | float) -> np.ndarray:
    if isinstance(model, float) or not texts:
        return np.full(len(texts), model if isinstance(model, float) else 0.0)
    return model.score(np.stack([statistics(t) for t in texts]))


def score(docs: DataFrame, model: Model | float, *, key: str = "doc_id", text: str = "text", cut: float = 0.5) -> DataFrame:
    """``key, score, predicted`` of every document. One scan, no shuffle."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            found = scores(batch.column(1).to_pylist(), model)
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(found), pa.array((found >= cut).astype(np.int32))], ["key", "score", "predicted"])

    schema = f"key {docs.schema[key].dataType.simpleString()}, score double, predicted int"
    return docs.select(docs[key].alias("key"), docs[text].alias("text")).mapInArrow(tidied(run), schema).withColumnRenamed("key", key)


def accepted(docs: DataFrame, model: Model | float, *, text: str = "text", cut: float = 0.5) -> DataFrame:
    """The rows, with all their columns, that score ``cut`` or more."""
    return kept_rows(docs, text, lambda texts: (scores(texts, model) >= cut).tolist())
