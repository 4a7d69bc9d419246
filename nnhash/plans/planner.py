"""Which way a search goes: exact scan or index, how the query side travels, probes and budgets."""

from __future__ import annotations

from dataclasses import asdict, dataclass

from pyspark.sql import DataFrame

from ..functions.theory import check_bound, plan_code_width, tables_needed
from ..operators.exact import exact_knn
from ..operators.index import Index
from ..operators.search import search


@dataclass
class SearchPlan:
    route: str  # "exact" or "index"
    reason: str
    k: int
    metric: str
    probes: int = 1
    max_candidates: int | None = None
    query_side: str = "broadcast"
    expected_checks: float = 0.0


def plan(index: Index | None, n: int, dims: int, queries: int, k: int, metric: str = "l2", budget: int | None = None, recall: float = 0.9, near: float | None = None, far: float | None = None, exact_below: float = 0.0) -> SearchPlan:
    """The index, with a candidate budget where one is given; a scan where no index is at hand, or where the caller
    asks for one below so many multiply-adds (``exact_below``)."""
    side = "broadcast" if queries * dims * 8 <= 128 << 20 else "blocks"
    work = float(n) * dims * queries
    if index is None or work < exact_below:
        return SearchPlan("exact", "no index" if index is None else f"a scan is only {work:.3g} multiply-adds", k, metric, query_side=side, expected_checks=float(n))
    m = len(index.layout[0])
    probes = 1
    if near:
        want = tables_needed(recall, near)
        probes = max(1, -(-want // len(index.layout)))
    checks = check_bound(recall, near, far, 5, k, n) if near and far else len(index.layout) * probes * n / 2**m
    return SearchPlan("index", f"{len(index.layout)} tables of {m} planes, about {checks:.3g} checks a query", k, metric, probes, budget, side, checks)


def run(p: SearchPlan, index: Index | None, objects: DataFrame, queries: DataFrame) -> DataFrame:
    if p.route == "exact":
        return exact_knn(objects, queries, p.k, p.metric)
    return search(index, objects, queries, p.k, p.metric, p.probes, p.max_candidates)


def explain_search(p: SearchPlan) -> str:
    return "\n".join(f"{k}: {v}" for k, v in asdict(p).items())


def plan_index(n: int, bucket_target: float | None = None, near: float | None = None, recall: float = 0.96, probes: int = 1) -> dict:
    """Code width, tables and index rows for n objects: multi-probe divides the tables."""
    m = plan_code_width(n, bucket_target)
    tables = max(1, -(-tables_needed(recall, near) // probes)) if near else 10
    return {"m": m, "tables": tables, "rows": tables * n, "bytes": tables * n * 20}
