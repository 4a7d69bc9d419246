"""One-pass Gram matrices, pair scatters, and the generalised eigenproblem of a plane."""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .blocks import block_of


@dataclass
class Gram:
    n: int
    mean: np.ndarray
    matrix: np.ndarray  # sum of outer products of the centred vectors

    def __add__(self, other: Gram) -> Gram:
        """Exact for disjoint sets: an update needs the new rows alone."""
        n = self.n + other.n
        gap = other.mean - self.mean
        return Gram(n, self.mean + gap * other.n / max(n, 1), self.matrix + other.matrix + np.outer(gap, gap) * self.n * other.n / max(n, 1))


def _sum_parts(parts: DataFrame, groups: int) -> dict[int, float]:
    """Sums (at, value) in two levels: within ``groups`` groups of tasks, then over them."""
    first = parts.groupBy(F.pmod(F.spark_partition_id(), F.lit(groups)).alias("g"), "at").agg(F.sum("value").alias("value"))
    return {r["at"]: r["value"] for r in first.groupBy("at").agg(F.sum("value").alias("value")).collect()}


def _rows(values: np.ndarray) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array(np.arange(len(values), dtype=np.int64)), pa.array(values)], ["at", "value"])


def gram(objects: DataFrame, groups: int = 200) -> Gram:
    """Count, mean and centred Gram matrix of (id, vec): each task adds up its rows about one common point (the
    first row, against cancellation) and sends d*d numbers. An empty table gives n = 0."""
    first = objects.select("vec").first()
    if first is None:
        return Gram(0, np.zeros(0), np.zeros((0, 0)))
    about = np.array(first[0], float)
    d = len(about)

    def part(batches):
        n, s, g = 0, np.zeros(d), np.zeros((d, d))
        for b in batches:
            x = block_of(b.column(0))
            if len(x):
                x = x - about
                n, s, g = n + len(x), s + x.sum(0), g + x.T @ x
        if n:
            yield _rows(np.concatenate([[n], s, g.ravel()]))

    got = _sum_parts(objects.select("vec").mapInArrow(part, "at long, value double"), groups)
    v = np.array([got[i] for i in range(1 + d + d * d)])
    n, s = int(v[0]), v[1 : 1 + d]
    return Gram(n, about + s / n, v[1 + d :].reshape(d, d) - np.outer(s, s) / n)


def pair_scatter(pairs: DataFrame, weight: str = "w") -> np.ndarray:
    """Sum over pairs of y * w * delta deltaT, by partial sums in the tasks."""

    def part(batches):
        g = None
        for b in batches:
            x = block_of(b.column(0))
            if len(x):
                c = b.column(1).to_numpy(zero_copy_only=False) * b.column(2).to_numpy(zero_copy_only=False)
                own = (x * c[:, None]).T @ x
                g = own if g is None else g + own
        if g is not None:
            yield _rows(g.ravel())

    got = _sum_parts(pairs.select("delta", F.col("y").cast("double"), F.col(weight).cast("double")).mapInArrow(part, "at long, value double"), 200)
    d = round(len(got) ** 0.5)
    return np.array([got[i] for i in range(d * d)]).reshape(d, d)


def solve_plane(scatter: np.ndarray, matrix: np.ndarray, ridge: float = 1e-6) -> tuple[np.ndarray, float]:
    """(a, value): the vector with the least a'Sa under a'Ga = 1 (G with a ridge relative to its trace), its
    largest coefficient positive."""
    d = len(matrix)
    g = matrix + np.eye(d) * (ridge * max(np.trace(matrix), 1e-300) / d)
    low = np.linalg.cholesky(g)
    half = np.linalg.solve(low, scatter)
    inner = np.linalg.solve(low, half.T)
    values, vectors = np.linalg.eigh((inner + inner.T) / 2)
    a = np.linalg.solve(low.T, vectors[:, 0])
    a = a * (np.sign(a[np.abs(a).argmax()]) or 1.0)
    return a, float(values[0])


def plane_loss(delta_bits: np.ndarray, y: np.ndarray, w: np.ndarray) -> float:
    """Signed weight of separated pairs: near ones count as loss, far ones as gain."""
    return float((y * w * delta_bits).sum())


def relaxed_loss(delta: np.ndarray, y: np.ndarray, w: np.ndarray, a: np.ndarray) -> float:
    return float((y * w * (delta @ a) ** 2).sum())


def best_partition(points: int, pairs: list[tuple[int, int, float]]) -> tuple[float, int]:
    """(loss, mask): the best of all two-way partitions of at most 18 points, by trying them all; the general
    problem is NP-hard, so this serves tests alone. Pairs are (i, j, signed weight)."""
    if points > 18:
        raise ValueError("at most 18 points")
    masks = np.arange(1 << max(0, points - 1))  # the last point's side is fixed
    loss = np.zeros(len(masks))
    for i, j, w in pairs:
        loss += w * (((masks >> i) ^ (masks >> j)) & 1)
    k = int(loss.argmin())
    return float(loss[k]), int(masks[k])
