"""Distances three ways: native column expressions, pandas UDFs, and numpy blocks."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import Column
from pyspark.sql import functions as F

METRICS = ("l2", "sql2", "l1", "cosine", "dot", "kl", "kl_reverse", "kl_symmetric", "js", "hamming")


def _sum(a: Column, b: Column, term) -> Column:
    return F.aggregate(F.zip_with(a, b, term), F.lit(0.0), lambda s, x: s + x)


def _term_kl(x, y):
    return F.when(x > 0, x * F.log(x / y)).otherwise(0.0)


def dist_expr(metric: str, a: Column | str, b: Column | str) -> Column:
    """The distance of two ARRAY<DOUBLE> columns; ``a`` is the query for directed ones. dot is the negated inner
    product, so that less is nearer for every metric. KL terms with a zero query share are 0."""
    a, b = F.col(a) if isinstance(a, str) else a, F.col(b) if isinstance(b, str) else b
    if metric in ("l2", "sql2"):
        s = _sum(a, b, lambda x, y: (x - y) * (x - y))
        return F.sqrt(s) if metric == "l2" else s
    if metric == "l1":
        return _sum(a, b, lambda x, y: F.abs(x - y))
    if metric == "dot":
        return -_sum(a, b, lambda x, y: x * y)
    if metric == "cosine":
        return 1 - _sum(a, b, lambda x, y: x * y) / (F.sqrt(_sum(a, a, lambda x, y: x * y)) * F.sqrt(_sum(b, b, lambda x, y: x * y)))
    if metric == "kl":
        return _sum(a, b, _term_kl)
    if metric == "kl_reverse":
        return _sum(b, a, _term_kl)
    if metric == "kl_symmetric":
        return _sum(a, b, _term_kl) + _sum(b, a, _term_kl)
    if metric == "js":
        return 0.5 * _sum(a, b, lambda x, y: _term_kl(x, (x + y) / 2)) + 0.5 * _sum(b, a, lambda x, y: _term_kl(x, (x + y) / 2))
    if metric == "hamming":
        return _sum(a, b, lambda x, y: F.when(x != y, 1.0).otherwise(0.0))
    raise ValueError(f"unknown metric {metric}")


def _kl(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    with np.errstate(divide="ignore", invalid="ignore"):
        return np.where(a > 0, a * np.log(a / b), 0.0).sum(axis=-1)


def dist_rows(metric: str, a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Distances along the last axis; shapes broadcast. Formulas as in ``dist_expr``."""
    if metric == "l2":
        return np.sqrt(((a - b) ** 2).sum(axis=-1))
    if metric == "sql2":
        return ((a - b) ** 2).sum(axis=-1)
    if metric == "l1":
        return np.abs(a - b).sum(axis=-1)
    if metric == "dot":
        return -(a * b).sum(axis=-1)
    if metric == "cosine":
        return 1 - (a * b).sum(axis=-1) / (np.sqrt((a * a).sum(axis=-1)) * np.sqrt((b * b).sum(axis=-1)))
    if metric == "kl":
        return _kl(a, b)
    if metric == "kl_reverse":
        return _kl(b, a)
    if metric == "kl_symmetric":
        return _kl(a, b) + _kl(b, a)
    if metric == "js":
        m = (a + b) / 2
        return (_kl(a, m) + _kl(b, m)) / 2
    if metric == "hamming":
        return (a != b).sum(axis=-1).astype(float)
    raise ValueError(f"unknown metric {metric}")


def dist_block(metric: str, a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """(len(a), len(b)) approximate distances of queries ``a`` to objects ``b`` by matrix products where the
    metric allows; precise to about 1e-7, so callers verify what they keep with ``dist_rows``."""
    if metric in ("l2", "sql2"):
        s = np.maximum((a * a).sum(1)[:, None] + (b * b).sum(1)[None, :] - 2 * a @ b.T, 0)
        return np.sqrt(s) if metric == "l2" else s
    if metric == "dot":
        return -a @ b.T
    if metric == "cosine":
        return 1 - (a / np.sqrt((a * a).sum(1))[:, None]) @ (b / np.sqrt((b * b).sum(1))[:, None]).T
    if metric == "kl":
        with np.errstate(divide="ignore", invalid="ignore"):
            return np.where(a > 0, a * np.log(a), 0).sum(1)[:, None] - a @ np.log(b).T
    out = np.empty((len(a), len(b)))
    for i in range(0, len(b), 256):
        out[:, i : i + 256] = dist_rows(metric, a[:, None, :], b[None, i : i + 256, :])
    return out


def dist_udf(metric: str):
    """A pandas UDF of two array columns."""

    @F.pandas_udf("double")
    def of(a: pd.Series, b: pd.Series) -> pd.Series:
        return pd.Series(dist_rows(metric, np.stack(a.to_numpy()), np.stack(b.to_numpy())) if len(a) else [], dtype="float64")

    return of
