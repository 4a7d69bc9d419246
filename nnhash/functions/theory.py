"""Closed formulas for table counts, collision chances and code widths."""

from __future__ import annotations

import math


def collision_success(p1: float, m: int, tables: int) -> float:
    """Chance that at least one of the tables of m hashes has a near pair in one bucket."""
    return 1 - (1 - p1**m) ** tables


def expected_far(p2: float, m: int, tables: int, n: int) -> float:
    return tables * p2**m * n


def tables_needed(delta: float, near: float) -> int:
    """Tables for recall delta where one table keeps a near pair with chance ``near``."""
    if delta <= 0:
        return 0
    if near >= 1:
        return 1
    return math.ceil(math.log(1 - delta) / math.log(1 - near) - 1e-12)


def check_bound(delta: float, near: float, far: float, c: float, k: int, n: int) -> float:
    """Objects verified at most: per table the c*k allowed ones and the far colliders."""
    return tables_needed(delta, near) * (c * k + far * n)


def code_bounds(p1: float, p2: float, m: int) -> tuple[float, float]:
    return p1**m, p2**m


def family_targets(near: float, far: float, m: int) -> tuple[float, float]:
    """Hit shares of single planes that give table codes of m planes these bounds."""
    return near ** (1 / m), far ** (1 / m)


def plan_code_width(n: int, bucket_target: float | None = None) -> int:
    """Planes per table so that a bucket has about ``bucket_target`` objects: 500 for large sets, fewer for small."""
    target = bucket_target or min(500.0, max(8.0, n / 64))
    return max(1, round(math.log2(max(2.0, n / target))))


def probe_identity(recall: float, k: int, precision: float) -> float:
    """Candidates per query that a recall and a precision stand for."""
    return recall * k / precision
