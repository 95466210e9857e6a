"""Text quality: random Fourier features of document statistics, ridge regression, isotonic calibration.

Each text becomes a fixed number of statistics (shares of character classes, of
distinct words and lines, word lengths). Standardized, they are mapped to random
Fourier features, whose inner products approximate a Gaussian kernel. The normal
equations of the ridge regression are summed by partition and added up by Spark,
so fitting takes one pass whatever the number of labelled rows; the pool-adjacent-
violators rule on score bins turns scores into probabilities.

Learning reads at most about ``most_per_class`` labelled rows of each class outside the
held-out fold. Defined results: null and empty texts have all statistics zero and are
scored like any other; a null id is not held out; with no labels every score is 0.5,
with one class only the score is that class.
"""

from __future__ import annotations

import operator
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from rolereach.llm.common import fold, text_batches, written
from rolereach.llm.labelled import label_sample

NAMES = ("upper", "lower", "digit", "mark", "space", "newline", "high", "log_words", "distinct", "repeated", "word_length", "word_spread", "short", "distinct_lines", "line_length", "marked_words")
_UPPER, _LOWER, _DIGIT = np.zeros(256), np.zeros(256), np.zeros(256)
_UPPER[65:91], _LOWER[97:123], _DIGIT[48:58] = 1, 1, 1
_SPACE = np.zeros(256)
_SPACE[[9, 10, 11, 12, 13, 32]] = 1
_HIGH = np.zeros(256)
_HIGH[128:] = 1
_MARK = 1 - _UPPER - _LOWER - _DIGIT - _SPACE - _HIGH
_CLASSES = np.stack([_UPPER, _LOWER, _DIGIT, _MARK, _SPACE], axis=1)
_MARKS = tuple(chr(b) for b in range(33, 127) if _MARK[b] and chr(b) not in ".,;:?'\")")


def statistics(text: str | None) -> list[float]:
    """The statistics of one whole text, in the order of ``NAMES``."""
    if not text:
        return [0.0] * len(NAMES)
    data = text.encode()
    shares = np.bincount(np.frombuffer(data, np.uint8), minlength=256)
    classes = (shares @ _CLASSES / len(data)).tolist()
    high = float(shares[128:].sum()) / len(data)
    words = text.split()
    n = len(words)
    lines = text.split("\n")
    if not n:
        return [*classes, shares[10] / len(data), high, 0.0, 0.0, 0.0, 0.0, 0.0, 0.0, 0.0, 0.0, 0.0]
    lengths = np.fromiter(map(len, words), np.float64, n)
    again = sum(map(operator.eq, words, words[1:]))
    marked = sum(w.endswith(_MARKS) for w in words)
    return [
        *classes,
        float(shares[10]) / len(data),
        high,
        float(np.log1p(n)),
        len(set(words)) / n,
        again / n,
        float(np.log1p(lengths.mean())),
        float(np.log1p(lengths.std())),
        float((lengths <= 3).mean()),
        len(set(lines)) / len(lines),
        float(np.log1p(len(text) / len(lines))),
        marked / n,
    ]


def document_statistics(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Rows (id, ``x`` array<double>); one pass, no shuffle."""
    text_batches(docs.sparkSession)
    kind = docs.schema[id_col].dataType.simpleString()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            made = [statistics(t) for t in b.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(made, pa.list_(pa.float64()))], names=["id", "x"])

    return docs.select(id_col, text_col).mapInArrow(run, f"id {kind}, x array<double>")


class FourierRidge:
    """The fitted model: a few hundred numbers."""

    def __init__(self, mean: np.ndarray, spread: np.ndarray, features: int, width: float, seed: int):
        self.mean, self.spread = mean, np.where(spread > 1e-9, spread, 1.0)
        rng = np.random.default_rng(seed)
        self.turn = rng.standard_normal((len(mean), features)) / width
        self.shift = rng.uniform(0, 2 * np.pi, features)
        self.weights = np.zeros(features + 1)
        self.at, self.to = np.array([0.0, 1.0]), np.array([0.5, 0.5])

    def features(self, x: np.ndarray) -> np.ndarray:
        z = np.clip((x - self.mean) / self.spread, -8, 8)
        return np.hstack([np.cos(z @ self.turn + self.shift) * np.sqrt(2 / len(self.shift)), np.ones((len(x), 1))])

    def raw(self, x: np.ndarray) -> np.ndarray:
        return self.features(x) @ self.weights

    def score(self, x: np.ndarray) -> np.ndarray:
        return np.clip(np.interp(self.raw(x), self.at, self.to), 0, 1)


def isotonic(values: np.ndarray, weights: np.ndarray) -> np.ndarray:
    """The weighted least-squares nondecreasing fit (pool adjacent violators)."""
    blocks: list[list[float]] = []
    for v, w in zip(values, weights, strict=True):
        blocks.append([v, w, 1])
        while len(blocks) > 1 and blocks[-2][0] >= blocks[-1][0]:
            v2, w2, n2 = blocks.pop()
            v1, w1, n1 = blocks.pop()
            blocks.append([(v1 * w1 + v2 * w2) / (w1 + w2), w1 + w2, n1 + n2])
    return np.repeat([b[0] for b in blocks], [int(b[2]) for b in blocks])


def _matrix(column) -> np.ndarray:
    flat = column.flatten().to_numpy(zero_copy_only=False)
    return flat.reshape(len(column), -1) if len(column) else np.zeros((0, len(NAMES)))


def fit(train: DataFrame, features: int = 160, width: float = 3.0, ridge: float = 1e-3, bins: int = 400, seed: int = 3) -> FourierRidge:
    """Fit on rows (x, y). What reaches the driver are sums of fixed size."""
    d = len(NAMES)
    sums = train.agg(F.count("*").alias("n"), F.avg("y").alias("y"), *(f(F.col("x")[k]).alias(f"{n}{k}") for k in range(d) for n, f in (("m", F.avg), ("s", F.stddev_pop)))).first()
    if not sums["n"]:
        return FourierRidge(np.zeros(d), np.ones(d), features, width, seed)
    model = FourierRidge(np.array([sums[f"m{k}"] for k in range(d)]), np.array([sums[f"s{k}"] for k in range(d)]), features, width, seed)
    if sums["y"] in (0.0, 1.0):
        model.to = np.array([sums["y"]] * 2)
        return model
    m = features + 2

    def normal(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = np.zeros((m, m))
        for b in batches:
            z = np.hstack([model.features(_matrix(b.column(0))), b.column(1).to_numpy(zero_copy_only=False)[:, None]])
            total += z.T @ z
        keep = np.triu_indices(m)
        yield pa.RecordBatch.from_arrays([pa.array((keep[0] * m + keep[1]).astype(np.int32)), pa.array(total[keep])], names=["at", "s"])

    rows = train.select("x", "y").mapInArrow(normal, "at int, s double").groupBy("at").agg(F.sum("s").alias("s")).collect()
    a = np.zeros(m * m)
    for r in rows:
        a[r["at"]] = r["s"]
    a = a.reshape(m, m)
    a = a + np.triu(a, 1).T
    n = sums["n"]
    model.weights = np.linalg.solve(a[:-1, :-1] + ridge * n * np.diag([1.0 / (m - 2)] * (m - 2) + [1e-9]), a[:-1, -1])

    def scored(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            k = np.clip(np.floor((model.raw(_matrix(b.column(0))) + 0.5) / 2 * bins), 0, bins - 1).astype(np.int32)
            yield pa.RecordBatch.from_arrays([pa.array(k), b.column(1)], names=["bin", "y"])

    kind = train.schema["y"].dataType.simpleString()
    binned = train.select("x", "y").mapInArrow(scored, f"bin int, y {kind}").groupBy("bin").agg(F.count("*").alias("n"), F.sum("y").alias("y")).orderBy("bin").collect()
    at = np.array([(r["bin"] + 0.5) / bins * 2 - 0.5 for r in binned])
    many = np.array([float(r["n"]) for r in binned])
    model.at, model.to = at, isotonic(np.array([r["y"] for r in binned]) / many, many)
    return model


def learn_quality(docs: DataFrame, labels: DataFrame, modulus: int = 4, held: int = 2, most_per_class: int = 40_000, id_col: str = "doc_id", text_col: str = "text", label_col: str = "quality") -> FourierRidge:
    """The model of the labelled rows of ``docs``; reads only their texts."""
    taught = label_sample(labels, label_col, modulus, held, most_per_class)
    own = docs.select(F.col(id_col).alias("id"), F.col(text_col).alias("text")).join(F.broadcast(taught), "id").select(F.struct("id", "y").alias("key"), "text")
    rows = document_statistics(own, "key", "text")
    return fit(written(rows.select("x", F.col("id.y").alias("y")), "train"))


def drop_low_quality(docs: DataFrame, model: FourierRidge, threshold: float = 0.7, text_col: str = "text") -> DataFrame:
    """The rows of ``docs`` whose text scores at least ``threshold``; one pass, no shuffle."""
    text_batches(docs.sparkSession)
    at = docs.columns.index(text_col)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            if b.num_rows:
                x = np.array([statistics(t) for t in b.column(at).to_pylist()])
                yield b.filter(pa.array(model.score(x) >= threshold))

    return docs.mapInArrow(run, docs.schema)


def score_quality(
    docs: DataFrame, labels: DataFrame, threshold: float = 0.7, modulus: int = 4, held: int = 2, most_per_class: int = 40_000, id_col: str = "doc_id", text_col: str = "text", label_col: str = "quality"
) -> DataFrame:
    """One row per document: id, ``held_out``, ``score`` and ``predicted``."""
    stats = written(document_statistics(docs, id_col, text_col), "statistics")
    taught = label_sample(labels, label_col, modulus, held, most_per_class)
    # At most about two times most_per_class rows of two numbers: a proven bound.
    train = written(stats.join(F.broadcast(taught), "id").select("x", "y"), "train")
    model = fit(train)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(model.score(_matrix(b.column(1))), pa.float64())], names=["id", "score"])

    kind = docs.schema[id_col].dataType.simpleString()
    scores = stats.mapInArrow(run, f"id {kind}, score double")
    out = F.coalesce(fold(F.col("id"), modulus) == held, F.lit(False))
    return scores.select(F.col("id").alias(id_col), out.alias("held_out"), "score", (F.col("score") >= threshold).cast("int").alias("predicted"))
