"""Quality by ordinal cumulative-link regression on graded ratings: one weight for each hashed word, ordered
thresholds between the grades, P(grade <= k) = sigmoid(threshold_k - weights * features)."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import lean, small_batches
from .hashing import HashedWords
from .toxicity import MAX_KINDS, hashed_sample

MAX_TRAIN = 6000
SHAPES = 48  # slots for what a text looks like, after the word slots


class Ordinal:
    """Shared weights and ordered thresholds for K grades."""

    def __init__(self, grades: list[float], slots: int = 1 << 15):
        self.grades, self.slots = grades, slots
        self.w = np.zeros(slots + SHAPES, np.float64)
        k = max(0, len(grades) - 1)
        self.first, self.gaps = -0.5 * max(0, k - 1), np.zeros(max(0, k - 1))

    @property
    def thresholds(self) -> np.ndarray:
        """Ordered: each is the one before plus a positive gap."""
        return self.first + np.concatenate([[0.0], np.cumsum(np.logaddexp(0, self.gaps) + 1e-6)]) if len(self.grades) > 1 else np.zeros(0)

    def features(self, slots: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Places and values: damped counts of words, scaled to length 1, and a few shape slots."""
        n = len(slots)
        if not n:
            return np.array([self.slots + SHAPES - 1]), np.ones(1)
        u, c = np.unique(slots[:, 0], return_counts=True)
        v = np.log1p(c)
        v = v / np.sqrt((v * v).sum())
        distinct = len(u) / n  # repetition
        top = c.max() / n
        again = float((slots[1:, 0] == slots[:-1, 0]).mean()) if n > 1 else 0.0
        shape = [min(11, int(12 * distinct)), 12 + min(11, int(12 * top)), 24 + min(11, int(12 * again)), 36 + min(10, int(np.log2(n + 1)))]
        return np.concatenate([u, self.slots + np.array(shape)]), np.concatenate([v, np.full(4, 0.5)])

    def cumulative(self, z: np.ndarray) -> np.ndarray:
        """P(grade <= k) for all grades, the last 1."""
        c = 1 / (1 + np.exp(-np.clip(self.thresholds[None, :] - z[:, None], -40, 40)))
        return np.concatenate([c, np.ones((len(z), 1))], axis=1)

    def fit(self, rows: list[tuple[np.ndarray, np.ndarray]], grade: np.ndarray, epochs: int = 15, rate: float = 0.3, decay: float = 1e-5, seed: int = 5) -> None:
        """Adagrad on the negative log likelihood of the grades (numbers 0..K-1)."""
        r = np.random.Generator(np.random.PCG64(seed))
        acc, acc_t = np.full(len(self.w), 1e-6), np.full(1 + len(self.gaps), 1e-6)
        k = len(self.grades)
        share = np.bincount(grade, minlength=k) / len(grade)
        weight = 1 / np.maximum(share, 0.02)[grade] / k
        for epoch in range(epochs):
            step = rate / (1 + 0.2 * epoch)
            for i in r.permutation(len(rows)).tolist():
                at, x = rows[i]
                y, th = int(grade[i]), self.thresholds
                z = float(self.w[at] @ x)
                s = 1 / (1 + np.exp(-np.clip(th - z, -40, 40)))
                hi, lo = (s[y] if y < k - 1 else 1.0), (s[y - 1] if y else 0.0)
                p = max(hi - lo, 1e-9)
                d_hi, d_lo = (hi * (1 - hi) if y < k - 1 else 0.0), (lo * (1 - lo) if y else 0.0)
                g = weight[i] * (d_hi - d_lo) / p  # of the loss by z
                gw = g * x + decay * self.w[at]
                acc[at] += gw * gw
                self.w[at] -= step * gw / np.sqrt(acc[at])
                d_th = np.zeros(len(th))
                if y < k - 1:
                    d_th[y] -= weight[i] * d_hi / p
                if y:
                    d_th[y - 1] += weight[i] * d_lo / p
                below = np.cumsum(d_th[::-1])[::-1]  # a gap moves all thresholds from its own on
                gt = np.concatenate([[below[0]], below[1:] / (1 + np.exp(-self.gaps))])
                acc_t += gt * gt
                move = 0.1 * step * gt / np.sqrt(acc_t)
                self.first -= move[0]
                self.gaps -= move[1:]

    def rate(self, slots: np.ndarray) -> float:
        at, x = self.features(slots)
        return float(self.w[at] @ x)


def train(docs: DataFrame, ratings: DataFrame, grade_col: str = "quality", bound: int = MAX_TRAIN) -> Ordinal:
    """Fitted on at most ``bound`` rated rows; the grades are the values that occur, in order; more than 64 are refused.
    Null grades are left out; with fewer than two grades every text gets that one, or 0."""
    small_batches(docs.sparkSession)
    slots = 1 << 15
    kinds = ratings.where(F.col(grade_col).isNotNull()).select(F.col(grade_col).cast("double")).distinct().limit(MAX_KINDS + 1).count()
    rows = hashed_sample(docs, ratings, grade_col, bound, slots, kinds=max(1, kinds))
    grades = sorted({r[1] for r in rows})
    model = Ordinal(grades or [0.0], slots)
    if len(grades) > 1:
        model.fit([model.features(r[0]) for r in rows], np.array([grades.index(r[1]) for r in rows]))
    return model


def grade(docs: DataFrame, model: Ordinal, tail: float | None = None, least: float = 0.5, text_col: str = "text") -> DataFrame:
    """``docs`` with expected_grade, tail_probability (that the grade is at least ``tail``, the highest by
    default) and selected (that probability is at least ``least``) added; columns of these names are
    replaced. Null and empty texts are graded too."""
    spark = docs.sparkSession
    small_batches(spark)
    sent = spark.sparkContext.broadcast(model)
    at_least = model.grades[-1] if tail is None else tail
    keep = [c for c in docs.columns if c not in ("expected_grade", "tail_probability", "selected")]
    rows = docs.select(*keep)
    kind = T.StructType([*rows.schema.fields, T.StructField("expected_grade", T.DoubleType()), T.StructField("tail_probability", T.DoubleType()), T.StructField("selected", T.BooleanType())])

    def of(batches):
        model = sent.value
        words, values = HashedWords(model.slots), np.array(model.grades)
        for b in batches:
            z = np.array([model.rate(words.of(t)) for t in b.column(b.schema.get_field_index(text_col)).to_pylist()])
            p = np.diff(model.cumulative(z), axis=1, prepend=0)
            top = p[:, values >= at_least].sum(axis=1)
            yield pa.RecordBatch.from_arrays([*b.columns, pa.array(p @ values, pa.float64()), pa.array(top, pa.float64()), pa.array(top >= least, pa.bool_())], [*b.schema.names, "expected_grade", "tail_probability", "selected"])

    return rows.mapInArrow(lean(of), kind)
