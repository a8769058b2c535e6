"""Quality scores: random Fourier features over document statistics, ridge, isotonic calibration.

Random cosines of the standardised statistics approximate a Gaussian kernel; normal
equations of a ridge regression on them are summed per partition and then in a tree, so the
driver gets one matrix. A share of the labelled rows is kept back to calibrate: pool
adjacent violators turns raw scores into probabilities.

Statistics are of the text alone. The fit takes at most `bound` labelled rows, those with
the smallest hash of their id, a documented parameter; every document is scored.

Defined results: null and empty texts have the statistics of an empty text and a score like
any other; a label that is null or not 0 or 1 is not learned from; rows that repeat an id
are scored each; without any label of either kind all scores are the share of label 1, or
0.5; extra columns are ignored; an empty table gives an empty result.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from verigraph.llm.common import cut, utf8_words

STATS = (
    "chars", "words", "word_mean", "word_sd", "long_words", "upper", "digits", "punct", "spaces", "lines",
    "distinct", "top_word", "line_repeats", "exclaims", "pipes", "symbols", "short_words", "stops", "wide", "pair_distinct", "caps_words", "line_mean",
)

_UPPER, _DIGIT, _PUNCT, _SYMBOL = (np.zeros(256, bool) for _ in range(4))
_UPPER[65:91] = True
_DIGIT[48:58] = True
_PUNCT[[33, 34, 39, 40, 41, 44, 45, 46, 58, 59, 63]] = True
_SYMBOL[[35, 36, 37, 38, 42, 43, 47, 60, 61, 62, 64, 91, 92, 93, 94, 95, 96, 123, 125, 126]] = True


def statistics(text: str | None) -> np.ndarray:
    """The statistics of one text, in the order of STATS; shares unless named otherwise."""
    text = text or ""
    joined = utf8_words(text)
    raw = np.frombuffer(text.encode("utf-8", "surrogatepass"), np.uint8)
    n = max(1, len(raw))
    words = joined.split()
    w = max(1, len(words))
    sizes = np.fromiter(map(len, words), np.int64, len(words)) if words else np.zeros(1, np.int64)
    ids: dict[bytes, int] = {}
    codes = np.fromiter((ids.setdefault(x, len(ids)) for x in words), np.int64, len(words))
    top = np.bincount(codes).max(initial=0) if words else 0
    pairs = len(np.unique(codes[:-1] * (len(ids) + 1) + codes[1:])) / max(1, w - 1) if len(words) > 1 else 1.0
    lines = [x for x in text.split("\n") if x.strip()]
    shouted = sum(1 for x in ids if len(x) > 1 and x.isupper()) / max(1, len(ids))
    return np.array([
        np.log1p(len(raw)), np.log1p(len(words)), sizes.mean(), sizes.std(), (sizes > 14).mean(), _UPPER[raw].sum() / n, _DIGIT[raw].sum() / n,
        _PUNCT[raw].sum() / n, (len(raw) - sizes.sum()) / n, np.log1p(len(lines)), len(ids) / w, top / w, 1 - len(set(lines)) / max(1, len(lines)),
        (raw == 33).sum() / n, (raw == 124).sum() / n, _SYMBOL[raw].sum() / n, (sizes <= 3).mean(), sum(x[-1:] in (b".", b"?", b"!") for x in words) / w,
        (raw >= 128).sum() / n, pairs, shouted, len(raw) / max(1, len(lines)) ** 0.5 / 100,
    ])


def _measure(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        rows = [statistics(t) for t in batch.column(1).to_pylist()]
        yield pa.RecordBatch.from_arrays([batch.column(0).cast(pa.int64()), pa.array([x.tolist() for x in rows], pa.list_(pa.float64()))], names=["id", "x"])


@dataclass(frozen=True)
class Model:
    mean: np.ndarray
    scale: np.ndarray
    omega: np.ndarray
    phase: np.ndarray
    weights: np.ndarray
    knots: np.ndarray
    levels: np.ndarray

    def features(self, x: np.ndarray) -> np.ndarray:
        z = np.clip((x - self.mean) / self.scale, -6, 6)
        return np.hstack([np.ones((len(z), 1)), np.sqrt(2 / self.omega.shape[1]) * np.cos(z @ self.omega + self.phase)])

    def score(self, x: np.ndarray) -> np.ndarray:
        if not len(self.knots):
            return np.full(len(x), self.levels[0])
        return np.interp(self.features(x) @ self.weights, self.knots, self.levels)


def isotonic(scores: np.ndarray, labels: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Pool adjacent violators: knots, and levels that do not fall."""
    order = np.argsort(scores, kind="stable")
    pools: list[list[float]] = []  # sum of labels, count, sum of scores
    for s, y in zip(scores[order].tolist(), labels[order].tolist(), strict=True):
        pools.append([y, 1.0, s])
        while len(pools) > 1 and pools[-2][0] * pools[-1][1] >= pools[-1][0] * pools[-2][1]:
            last = pools.pop()
            pools[-1] = [a + b for a, b in zip(pools[-1], last, strict=True)]
    return np.array([p[2] / p[1] for p in pools]), np.array([(p[0] + 0.5 * (len(pools) > 1 and p[0] == 0)) / (p[1] + 0.5 * (len(pools) > 1 and p[0] == 0)) for p in pools])


def _sum_tree(df: DataFrame, arms: int = 16) -> np.ndarray:
    """Element-wise sum of packed float64 rows: within partitions, in `arms` tasks, then one row."""

    def add(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = None
        for batch in batches:
            for raw in batch.column(0).to_pylist():
                part = np.frombuffer(raw)
                total = part if total is None else total + part
        if total is not None:
            yield pa.RecordBatch.from_arrays([pa.array([total.tobytes()], pa.binary())], names=["m"])

    row = df.repartition(arms).mapInArrow(add, "m binary").coalesce(1).mapInArrow(add, "m binary").first()
    return np.frombuffer(row["m"]) if row else np.zeros(0)


def fit(train: DataFrame, width: int = 192, gamma: float = 0.05, ridge: float = 1e-2, seed: int = 5) -> Model:
    """From rows (x array<double>, y double, fold int); fold 0 calibrates, the others fit."""
    dim = len(STATS)

    def moments(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = np.zeros(2 * dim + 2)
        for batch in batches:
            x, y = np.array(batch.column(0).to_pylist()).reshape(-1, dim), np.array(batch.column(1))
            total += np.concatenate((x.sum(0), (x * x).sum(0), [len(x), y.sum()]))
        yield pa.RecordBatch.from_arrays([pa.array([total.tobytes()], pa.binary())], names=["m"])

    sums = _sum_tree(train.select("x", "y").mapInArrow(moments, "m binary"))
    n, ones = (sums[-2], sums[-1]) if len(sums) else (0, 0)
    rng = np.random.default_rng(seed)
    omega, phase = rng.standard_normal((dim, width)) * np.sqrt(2 * gamma), rng.uniform(0, 2 * np.pi, width)
    if n == 0 or ones in (0, n):
        return Model(np.zeros(dim), np.ones(dim), omega, phase, np.zeros(width + 1), np.zeros(0), np.array([ones / n if n else 0.5]))
    mean = sums[:dim] / n
    scale = np.sqrt(np.maximum(sums[dim : 2 * dim] / n - mean**2, 0)) + 1e-9
    half = np.array([0.5 / (n - ones), 0.5 / ones]) * n  # both labels weigh the same
    bare = Model(mean, scale, omega, phase, np.zeros(width + 1), np.zeros(1), np.zeros(1))

    def equations(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        a, b = np.zeros((width + 1, width + 1)), np.zeros(width + 1)
        for batch in batches:
            x, y = np.array(batch.column(0).to_pylist()).reshape(-1, dim), np.array(batch.column(1))
            f = bare.features(x)
            g = f * half[y.astype(int)][:, None]
            a, b = a + f.T @ g, b + g.T @ (2 * y - 1)
        yield pa.RecordBatch.from_arrays([pa.array([np.concatenate((a.ravel(), b)).tobytes()], pa.binary())], names=["m"])

    part = _sum_tree(train.filter("fold <> 0").select("x", "y").mapInArrow(equations, "m binary"))
    a, b = part[: -(width + 1)].reshape(width + 1, width + 1), part[-(width + 1) :]
    weights = np.linalg.solve(a + ridge * np.eye(width + 1) * max(1.0, a[0, 0]) / 100, b)
    held = train.filter("fold = 0").select("x", "y").toPandas()  # at most the documented bound of rows
    raw = Model(mean, scale, omega, phase, weights, np.zeros(1), np.zeros(1)).features(np.array(held["x"].tolist()).reshape(-1, dim)) @ weights
    knots, levels = isotonic(raw, held["y"].to_numpy())
    if not len(knots):
        return Model(mean, scale, omega, phase, weights, np.array([-1.0, 1.0]), np.array([0.0, 1.0]))
    return Model(mean, scale, omega, phase, weights, knots, levels)


def score_quality(docs: DataFrame, labels: DataFrame, doc_id: str = "doc_id", text: str = "text", label: str = "quality", bound: int = 30000, reject_below: float = 0.7) -> DataFrame:
    """doc_id, held_out, score, predicted per row of docs. Learns only from ids whose crc32 mod 4 is not 2."""
    measured = cut(docs.select(F.col(doc_id).alias("id"), F.col(text).alias("t")).mapInArrow(_measure, "id long, x array<double>"), "statistics")
    crc = F.crc32(F.col("id").cast("string").cast("binary"))
    marked = labels.select(F.col(doc_id).cast("long").alias("id"), F.col(label).cast("double").alias("y")).filter("y in (0, 1)").dropDuplicates(["id"])
    marked = marked.filter(F.pmod(crc, F.lit(4)) != 2)
    train = measured.dropDuplicates(["id"]).join(marked, "id").withColumn("o", F.xxhash64("id")).orderBy("o", "id").limit(bound)
    train = cut(train.select("x", "y", F.when(F.pmod(F.shiftrightunsigned("o", 7), F.lit(4)) == 0, 0).otherwise(1).alias("fold")), "labelled")
    model = fit(train.repartition(8))

    def apply(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            x = np.array(batch.column(1).to_pylist()).reshape(-1, len(STATS))
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(np.clip(model.score(x), 0, 1))], names=["id", "score"])

    scored = cut(measured.mapInArrow(apply, "id long, score double"), "scores")
    return scored.select(
        F.col("id").alias("doc_id"), F.coalesce(F.pmod(crc, F.lit(4)) == 2, F.lit(False)).alias("held_out"), "score", (F.col("score") >= reject_below).cast("int").alias("predicted")
    )
