"""Toxicity as an ordinal severity, by cumulative-link regression on sparse text features.

One weight vector serves all grades; the ordered thresholds alone differ. P(grade >= g) is a logistic function of
the weighted features minus the g-th threshold, and the expected severity is the sum of these probabilities.
Features are the hashed words of a text, lower case, without punctuation at their ends, and their first bytes, as
the forms of one stem share these; each counts once in a text.

The labels say only whether a document is toxic. Severity grades come from the training sample: words that the toxic
documents hold far more often than the others are indicators, and a toxic document's grade rises with how many
different indicators it holds. Where the labels carry a column of grades, that is used as it is.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from linkrules.llm import textkernel as K

BITS = 20
PREFIXES = (4, 6)
TRAIN_ROWS = 8000
GRADES = 3
_STRIP = np.zeros(256, bool)
_STRIP[list(b".,;:!?\"'()[]{}#*$%&|<>-_")] = True


def features(column: pa.Array, bits: int = BITS) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """(features, first) for runs of rows: each row's distinct features, sorted."""
    for i, j in K.slices(column):
        data, offsets = K.utf8(column.slice(i, j - i))
        w = K.words(data, offsets, hashed=False)
        start, end = w.start.copy(), w.end.copy()
        for _ in range(8):
            start += (start < end) & _STRIP[data[np.minimum(start, max(len(data) - 1, 0))]] if len(data) else 0
            end -= (start < end) & _STRIP[data[end - 1]] if len(data) else 0
        keep = start < end
        start, end, row = start[keep], end[keep], K.rows_of(w.first)[keep]
        codes = []
        for size in (0, *PREFIXES):
            longer = slice(None) if not size else np.flatnonzero(end - start > size)
            a, b = start[longer], end[longer]
            h = K._hash_spans(data, a, np.minimum(a + size, b) if size else b, lower=True)
            h = (K.mix(h + np.uint64(size)) >> np.uint64(64 - bits)).astype(np.int64)
            codes.append((row[longer] << bits) | h)
        code = np.unique(np.concatenate(codes))
        yield code & ((1 << bits) - 1), np.searchsorted(code >> bits, np.arange(j - i + 1))


def sample(docs: DataFrame, labels: DataFrame, most: int = TRAIN_ROWS, seed: int = 5) -> DataFrame:
    """doc_id and labels of at most `most` labelled documents, those of least hash."""
    known = labels.where(F.col("doc_id").isNotNull() & F.col("toxic").isNotNull()).dropDuplicates(["doc_id"])
    return known.orderBy(F.xxhash64(F.lit(seed), "doc_id"), "doc_id").limit(most)


def training_rows(docs: DataFrame, chosen: DataFrame, grade: str | None, bits: int = BITS) -> tuple[list[np.ndarray], np.ndarray]:
    """Features and labels of the sample; the driver gets distinct feature numbers, not texts."""

    def read(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            at = 0
            for f, first in features(batch.column(0), bits):
                n = len(first) - 1
                yield pa.RecordBatch.from_arrays(
                    [batch.column(1).slice(at, n), pa.array([f[a:b].astype(np.int32).tobytes() for a, b in zip(first[:-1], first[1:], strict=True)], pa.binary())], names=["label", "f"]
                )
                at += n

    label = F.col(grade or "toxic").cast("int").alias("label")
    small = F.broadcast(chosen.select(F.col("doc_id").alias("d"), label))
    rows = docs.join(small, F.col("doc_id") == F.col("d")).select(F.coalesce("text", F.lit("")).alias("text"), "label")
    got = rows.mapInArrow(read, "label int, f binary").collect()
    got.sort(key=lambda r: (r["label"], r["f"]))
    return [np.frombuffer(r["f"], np.int32) for r in got], np.array([r["label"] for r in got], np.int64)


def graded(rows: list[np.ndarray], toxic: np.ndarray, size: int, grades: int = GRADES) -> np.ndarray:
    """Grades 0 .. grades from binary labels, by the number of indicator words of a toxic document."""
    n1, n0 = max(1, int((toxic > 0).sum())), max(1, int((toxic == 0).sum()))
    one = np.bincount(np.concatenate([r for r, t in zip(rows, toxic, strict=True) if t > 0] or [np.zeros(0, np.int32)]), minlength=size)
    none = np.bincount(np.concatenate([r for r, t in zip(rows, toxic, strict=True) if t == 0] or [np.zeros(0, np.int32)]), minlength=size)
    indicator = (one >= max(3, 0.02 * n1)) & ((one + 0.5) / n1 > 8 * (none + 0.5) / n0)
    count = np.array([indicator[r].sum() if t > 0 else 0 for r, t in zip(rows, toxic, strict=True)])
    held = np.sort(count[toxic > 0])
    cuts = [held[min(len(held) - 1, len(held) * k // grades)] if len(held) else 0 for k in range(1, grades)]
    return np.where(toxic > 0, 1 + sum((count > c).astype(int) for c in cuts), 0)


class CumulativeLink:
    """Shared weights and ordered thresholds of a proportional-odds model."""

    def __init__(self, weights: np.ndarray, thresholds: np.ndarray) -> None:
        self.weights, self.thresholds = weights, thresholds

    @classmethod
    def fit(cls, rows: list[np.ndarray], grade: np.ndarray, size: int, least: int = 4, z: float = 5.0, most: int = 4000, ridge: float = 2e-5, rounds: int = 500) -> CumulativeLink:
        """Ridge-penalised maximum likelihood over the features whose score statistic at zero weights exceeds z.

        Features of fewer than `least` documents get no weight. Adam steps on all rows, so the fit is deterministic.
        """
        top = max(1, int(grade.max())) if len(grade) else 1
        flat = np.concatenate(rows) if rows else np.zeros(0, np.int32)
        owner = np.repeat(np.arange(len(rows)), [len(r) for r in rows])
        df = np.bincount(flat, minlength=size)
        away = grade - grade.mean() if len(grade) else np.zeros(0)
        score = np.bincount(flat, away[owner], minlength=size) / np.sqrt(np.maximum(df, 1)) / max(away.std() if len(away) else 1.0, 1e-9)
        used = np.flatnonzero((df >= least) & (np.abs(score) > z))
        used = used[np.argsort(-np.abs(score[used]), kind="stable")[:most]]
        to = np.full(size, -1)
        to[used] = np.arange(len(used))
        column = to[flat]
        owner, column = owner[column >= 0], column[column >= 0]
        n = max(1, len(rows))
        y = (grade[:, None] >= np.arange(1, top + 1)[None, :]).astype(float)
        rate = np.clip(y.mean(axis=0), 1e-4, 1 - 1e-4) if len(grade) else np.full(top, 1e-4)
        start = np.log((1 - rate) / rate)
        x = np.concatenate([np.zeros(len(used)), start])
        m, v = np.zeros_like(x), np.zeros_like(x)
        for t in range(1, rounds + 1):
            w, theta = x[: len(used)], x[len(used) :]
            s = np.bincount(owner, w[column], minlength=len(rows)) if len(rows) else np.zeros(0)
            off = (1 / (1 + np.exp(-np.clip(s[:, None] - theta[None, :], -30, 30))) - y) / n
            g = np.concatenate([np.bincount(column, off.sum(axis=1)[owner], minlength=len(used)) + ridge * w, -off.sum(axis=0)])
            m, v = 0.9 * m + 0.1 * g, 0.99 * v + 0.01 * g * g
            x = x - 0.05 * (m / (1 - 0.9**t)) / (np.sqrt(v / (1 - 0.99**t)) + 1e-8)
            x[len(used) :] = np.maximum.accumulate(x[len(used) :])
        full = np.zeros(size)
        full[used] = x[: len(used)]
        return cls(full, x[len(used) :])

    def above(self, score: np.ndarray) -> np.ndarray:
        """P(grade >= g) for each score and g = 1, 2, ..."""
        return 1 / (1 + np.exp(-np.clip(score[:, None] - self.thresholds[None, :], -30, 30)))


def fit(docs: DataFrame, labels: DataFrame, most: int = TRAIN_ROWS, grade: str | None = None, bits: int = BITS) -> CumulativeLink:
    """The model from at most `most` labelled documents; without any, one that calls nothing toxic."""
    rows, y = training_rows(docs, sample(docs, labels, most), grade, bits)
    if not len(y):
        return CumulativeLink(np.zeros(1 << bits), np.full(GRADES, 10.0))
    return CumulativeLink.fit(rows, y if grade else graded(rows, y, 1 << bits), 1 << bits)


OUT = "doc_id long, expected_severity double, grade int, p_toxic double, toxic boolean"


def predict(docs: DataFrame, model: CumulativeLink, bits: int = BITS) -> DataFrame:
    """doc_id, expected_severity, grade, p_toxic, toxic for every row of docs; whole texts are read.

    A null or empty text has no features and gets the base rate. The grade is the number of thresholds passed with a
    chance of one half or more. Repeated rows get equal results, null doc_ids stay null, other columns are not read.
    """
    at = np.flatnonzero(model.weights)
    value, thresholds = model.weights[at], model.thresholds

    def read(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        dense = np.zeros(1 << bits)
        dense[at] = value
        link = CumulativeLink(dense, thresholds)
        for batch in batches:
            done = 0
            for f, first in features(batch.column(1), bits):
                n = len(first) - 1
                sums = np.concatenate([[0.0], np.cumsum(dense[f])])
                p = link.above(np.round(sums[first[1:]] - sums[first[:-1]], 9))
                yield pa.RecordBatch.from_arrays(
                    [batch.column(0).slice(done, n), pa.array(p.sum(axis=1)), pa.array((p >= 0.5).sum(axis=1).astype(np.int32)), pa.array(p[:, 0]), pa.array(p[:, 0] >= 0.5)],
                    names=["doc_id", "expected_severity", "grade", "p_toxic", "toxic"],
                )
                done += n

    return docs.select(F.col("doc_id").cast("long"), F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text")).mapInArrow(read, OUT)


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    return predict(docs, fit(docs, spark.read.parquet(f"{sf_dir}/labels.parquet")))
