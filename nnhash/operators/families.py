"""Hash families: learned and random planes, p-stable projections, spectral bits. Each gives integer codes of
blocks, so one layout, index and search serves them all."""

from __future__ import annotations

import json
from dataclasses import dataclass, field

import numpy as np
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F


@dataclass
class PlaneFamily:
    """Planes through a centre; bit = 1 where (x - centre) * a > 0, else 0."""

    centre: np.ndarray
    coef: np.ndarray  # (planes, d)
    meta: dict = field(default_factory=dict)
    trace: list = field(default_factory=list)
    binary = True

    @property
    def size(self) -> int:
        return len(self.coef)

    def margins(self, x: np.ndarray) -> np.ndarray:
        return (x - self.centre) @ self.coef.T

    def codes(self, x: np.ndarray) -> np.ndarray:
        return (self.margins(x) > 0).astype(np.int64)

    def native_bits(self, vec: str = "vec") -> Column:
        """The signature as one BIGINT by column expressions, for at most 63 planes."""
        if self.size > 63:
            raise ValueError("more than 63 planes do not fit a BIGINT")
        v = F.zip_with(vec, F.array(*[F.lit(float(c)) for c in self.centre]), lambda a, b: a - b)
        out = F.lit(0).cast("long")
        for j, a in enumerate(self.coef):
            dot = F.aggregate(F.zip_with(v, F.array(*[F.lit(float(c)) for c in a]), lambda x, y: x * y), F.lit(0.0), lambda s, x: s + x)
            out = out.bitwiseOR(F.shiftleft((dot > 0).cast("long"), j))
        return out

    def without(self, plane: int) -> PlaneFamily:
        return PlaneFamily(self.centre, np.delete(self.coef, plane, 0), dict(self.meta))

    def save(self, spark: SparkSession, path: str) -> None:
        rows = [(i, a.tolist()) for i, a in enumerate(self.coef)]
        spark.createDataFrame(rows, "plane_no int, coef array<double>").coalesce(1).write.mode("overwrite").parquet(f"{path}/planes")
        text = json.dumps({"centre": self.centre.tolist(), "meta": self.meta})
        spark.createDataFrame([(text,)], "value string").coalesce(1).write.mode("overwrite").text(f"{path}/family")

    @staticmethod
    def load(spark: SparkSession, path: str) -> PlaneFamily:
        rows = sorted(tuple(r) for r in spark.read.parquet(f"{path}/planes").collect())
        head = json.loads(spark.read.text(f"{path}/family").first()[0])
        return PlaneFamily(np.array(head["centre"]), np.array([r[1] for r in rows]), head["meta"])


def random_planes(centre: np.ndarray, size: int, seed: int = 1) -> PlaneFamily:
    """Planes of random direction, the control with the table shape of learned ones."""
    r = np.random.Generator(np.random.PCG64(seed))
    return PlaneFamily(np.asarray(centre, float), r.normal(size=(size, len(centre))), {"kind": "random", "seed": seed})


@dataclass
class PStableFamily:
    """floor((a*x + b) / width) with Gaussian a: near points in l2 collide more often."""

    coef: np.ndarray
    offset: np.ndarray
    width: float
    binary = False

    @staticmethod
    def draw(d: int, size: int, width: float, seed: int = 1) -> PStableFamily:
        r = np.random.Generator(np.random.PCG64(seed))
        return PStableFamily(r.normal(size=(size, d)), r.uniform(0, width, size), width)

    @property
    def size(self) -> int:
        return len(self.coef)

    def margins(self, x: np.ndarray) -> np.ndarray:
        """Place of each projection inside its cell, 0 to 1."""
        p = (x @ self.coef.T + self.offset) / self.width
        return p - np.floor(p)

    def codes(self, x: np.ndarray) -> np.ndarray:
        return np.floor((x @ self.coef.T + self.offset) / self.width).astype(np.int64)


@dataclass
class SpectralFamily:
    """Bits of the lowest oscillations over the principal axes' ranges: sign of sin(pi/2 + mode * pi / range * x)."""

    centre: np.ndarray
    axes: np.ndarray
    low: np.ndarray
    span: np.ndarray
    modes: list[tuple[int, int]]  # (axis, mode)
    binary = True

    @staticmethod
    def fit(objects: DataFrame, bits: int, dims: int | None = None, projection=None) -> SpectralFamily:
        """Over the principal axes, or those of a ``projection`` at hand."""
        from ..functions.features import pca

        if projection is None:
            projected, p = pca(objects, min(dims or bits, len(objects.first()["vec"])))
        else:
            projected, p = projection.apply(objects), projection
        axes = len(p.axes)
        row = projected.agg(*[F.min(F.col("vec")[i]).alias(f"a{i}") for i in range(axes)], *[F.max(F.col("vec")[i]).alias(f"b{i}") for i in range(axes)]).first()
        low = np.array([row[f"a{i}"] for i in range(axes)])
        span = np.maximum(np.array([row[f"b{i}"] for i in range(axes)]) - low, 1e-12)
        # the eigenvalue of a mode falls with (mode / range) squared: the lowest frequencies come first
        order = sorted(((m / span[i]) ** 2, i, m) for i in range(axes) for m in range(1, bits + 1))
        return SpectralFamily(p.mean, p.axes, low, span, [(i, m) for _, i, m in order[:bits]])

    @property
    def size(self) -> int:
        return len(self.modes)

    def margins(self, x: np.ndarray) -> np.ndarray:
        p = (x - self.centre) @ self.axes.T - self.low
        at, mode = np.array([i for i, _ in self.modes]), np.array([m for _, m in self.modes])
        return np.sin(np.pi / 2 + mode * np.pi / self.span[at] * p[:, at])

    def codes(self, x: np.ndarray) -> np.ndarray:
        return (self.margins(x) > 0).astype(np.int64)


def draw_layout(pool: int, m: int, tables: int, seed: int = 1) -> list[list[int]]:
    """For each table m planes of the pool, none twice in a table."""
    if m > pool:
        raise ValueError(f"{m} planes from a pool of {pool}")
    r = np.random.Generator(np.random.PCG64(seed))
    return [sorted(r.choice(pool, m, replace=False).tolist()) for _ in range(tables)]
