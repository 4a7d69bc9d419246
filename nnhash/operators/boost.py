"""Boosting of planes: each new plane is solved for pairs weighted by how the planes so far treat them.

Weights are closed functions of a pair's hit share r, the share of planes with both ends on one side; after t
planes a near pair weighs alpha**(t*(p1-r)) and a far pair of the pairwise family alpha**(t*(r-p2)). In the
budgeted family a query's far pairs share one budget: its mass, the sum of r**m scaled to all objects, gives
the query a weight, and each far pair takes the part of it by which it moves the mass.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .blocks import block_of
from .families import PlaneFamily
from .gram import Gram, _rows, _sum_parts, solve_plane
from .sampling import Pairs


@dataclass
class BoostOptions:
    kind: str = "pairwise"  # or "budgeted"
    size: int = 60
    alpha: float = 1.3
    p1: float = 0.9
    p2: float = 0.62
    m: int = 11
    k: int = 20
    c: float = 5
    sign: str = "restored"  # or "printed": a query with too many collisions loses weight
    form: str = "power"  # or "printed": the exponent on single planes, which does nothing
    slope_scale: str = "raw"  # or "mean1"
    stop: str = "count"  # or "weights", "both"
    max_planes: int = 63
    ridge: float = 1e-6


def hit_share(a_bits: np.ndarray, b_bits: np.ndarray) -> np.ndarray:
    """Share of planes with both ends on one side; 1 before the first plane."""
    return (a_bits == b_bits).mean(axis=1) if a_bits.shape[1] else np.ones(len(a_bits))


def weights_pairwise(r: np.ndarray, t: int, y: np.ndarray, alpha: float, p1: float, p2: float) -> np.ndarray:
    return np.where(y > 0, alpha ** (t * (p1 - r)), alpha ** (t * (r - p2)))


def stepped_weights(misses: np.ndarray, y: np.ndarray, alpha: float, p1: float, p2: float) -> np.ndarray:
    """The same by one update a plane; misses: (pairs, planes), 1 where a plane separates the pair."""
    w = np.ones(len(y))
    for t in range(misses.shape[1]):
        kept = 1 - misses[:, t]
        w = w * alpha ** np.where(y > 0, p1 - kept, kept - p2)
    return w


def collision_mass(r: np.ndarray, q: np.ndarray, far: np.ndarray, m: int, scale: np.ndarray, form: str = "power") -> np.ndarray:
    """Expected colliding far objects of each query: sum of r**m over its far pairs, scaled to all objects."""
    value = r**m if form == "power" else r
    return np.bincount(q[far], value[far], minlength=len(scale)) * scale


def query_weight(mass: np.ndarray, n: int, m: int, t: int, alpha: float, p2: float, sign: str = "restored") -> np.ndarray:
    rate = (mass / n) ** (1 / m)
    return alpha ** (t * ((rate - p2) if sign == "restored" else (p2 - rate)))


def mass_slope(r: np.ndarray, m: int, t: int) -> np.ndarray:
    """By how much one more plane that keeps a pair together moves its query's mass."""
    return m / max(t, 1) * r ** (m - 1)


def weights_budgeted(r: np.ndarray, t: int, y: np.ndarray, q: np.ndarray, n: int, scale: np.ndarray, o: BoostOptions) -> np.ndarray:
    """Weights (all positive; far pairs count with y = -1). Before the first plane all are 1."""
    if t == 0:
        return np.ones(len(y))
    far = y < 0
    mass = collision_mass(r, q, far, o.m, scale, o.form)
    slope = mass_slope(r, o.m, t)
    if o.slope_scale == "mean1" and far.any():
        slope = slope / max(slope[far].mean(), 1e-300)
    return np.where(far, query_weight(mass, n, o.m, t, o.alpha, o.p2, o.sign)[q] * slope, o.alpha ** (t * (o.p1 - r)))


def far_scale(y: np.ndarray, q: np.ndarray, n: int, o: BoostOptions) -> np.ndarray:
    """How many objects outside the c*k nearest each sampled far pair of a query stands for."""
    sampled = np.bincount(q[y < 0], minlength=int(q.max(initial=-1)) + 1)
    return np.maximum(n - o.c * o.k, 1) / np.maximum(sampled, 1)


def weigh(r: np.ndarray, t: int, y: np.ndarray, q: np.ndarray, n: int, o: BoostOptions) -> np.ndarray:
    if o.kind == "pairwise":
        return weights_pairwise(r, t, y, o.alpha, o.p1, o.p2)
    return weights_budgeted(r, t, y, q, n, far_scale(y, q, n, o), o)


def violators(r: np.ndarray, y: np.ndarray, q: np.ndarray, n: int, o: BoostOptions) -> int:
    """Near pairs below p1, and far pairs above p2 or queries above their budget."""
    near = int(((y > 0) & (r < o.p1)).sum())
    if o.kind == "pairwise":
        return near + int(((y < 0) & (r > o.p2)).sum())
    mass = collision_mass(r, q, y < 0, o.m, far_scale(y, q, n, o))
    return near + int((mass > n * o.p2**o.m).sum())


def _goes_on(t: int, bad: int | None, o: BoostOptions) -> bool:
    """Whether another plane is wanted: by count, by violators, or until both are content; capped."""
    if t >= (o.size if o.stop == "count" else o.max_planes):
        return False
    return o.stop == "count" or (bad is None or bad > 0) or (o.stop == "both" and t < o.size)


def learn_family(pairs: Pairs, g: Gram, o: BoostOptions, start: PlaneFamily | None = None) -> PlaneFamily:
    """A pool of planes from collected pairs; ``start`` is continued. The trace has a row for each plane:
    plane_no, loss (relaxed), total_weight after it, violators."""
    coef = list(start.coef) if start is not None else []
    da, db, delta = pairs.a - g.mean, pairs.b - g.mean, pairs.delta
    same = sum((((da @ a > 0) == (db @ a > 0)).astype(float) for a in coef), np.zeros(len(pairs.y)))
    trace, bad = [], None
    while _goes_on(len(coef), bad, o):
        t = len(coef)
        r = same / t if t else np.ones(len(pairs.y))
        w = weigh(r, t, pairs.y, pairs.q, g.n, o)
        s = (delta * (pairs.y * w)[:, None]).T @ delta
        a, value = solve_plane(s, g.matrix, o.ridge)
        coef.append(a)
        same += (da @ a > 0) == (db @ a > 0)
        r = same / len(coef)
        bad = violators(r, pairs.y, pairs.q, g.n, o)
        trace.append((len(coef) - 1, value, float(weigh(r, len(coef), pairs.y, pairs.q, g.n, o).sum()), bad))
    return PlaneFamily(g.mean, np.array(coef).reshape(len(coef), len(g.mean)), {"kind": o.kind, "alpha": o.alpha, "p1": o.p1, "p2": o.p2, "m": o.m, "version": 0, "converged": bad == 0}, trace)


def learn_family_cluster(pairs: DataFrame, g: Gram, o: BoostOptions) -> PlaneFamily:
    """The same for samples beyond the driver: pairs stay in the cluster, dealt by query once; each round sends
    the planes out and brings d*d sums back. Weights are recomputed from the planes, so a lost task repeats
    alone. ``stop`` is by count here."""
    held = pairs.select("qid", "qvec", "vec", F.col("y").cast("double").alias("y")).repartition("qid").persist()
    coef: list[np.ndarray] = []
    trace = []
    try:
        for t in range(o.size):
            now = np.array(coef).reshape(t, len(g.mean))

            def part(batches, now=now, t=t):
                rows = [(b.column(0).to_numpy(), block_of(b.column(1)), block_of(b.column(2)), b.column(3).to_numpy()) for b in batches if b.num_rows]
                if not rows:
                    return
                qid, a, b, y = (np.concatenate([x[i] for x in rows]) for i in range(4))
                _, q = np.unique(qid, return_inverse=True)
                r = hit_share((a - g.mean) @ now.T > 0, (b - g.mean) @ now.T > 0)
                w = weigh(r, t, y, q, g.n, o)
                d = a - b
                yield _rows(np.concatenate([((d * (y * w)[:, None]).T @ d).ravel(), [w.sum(), violators(r, y, q, g.n, o)]]))

            got = _sum_parts(held.mapInArrow(part, "at long, value double"), 200)
            d = len(g.mean)
            a, value = solve_plane(np.array([got[i] for i in range(d * d)]).reshape(d, d), g.matrix, o.ridge)
            if t:
                trace.append((t - 1, trace_value, got[d * d], int(got[d * d + 1])))
            trace_value = value
            coef.append(a)
    finally:
        held.unpersist()
    return PlaneFamily(g.mean, np.array(coef), {"kind": o.kind, "alpha": o.alpha, "p1": o.p1, "p2": o.p2, "m": o.m, "version": 0}, trace)


def conforms_pairwise(r: np.ndarray, y: np.ndarray, p1: float, p2: float) -> tuple[int, int]:
    """Near pairs below p1 and far pairs above p2."""
    return int(((y > 0) & (r < p1)).sum()), int(((y < 0) & (r > p2)).sum())


def conforms_budgeted(r: np.ndarray, y: np.ndarray, q: np.ndarray, n: int, o: BoostOptions) -> tuple[int, int]:
    """Near pairs below p1 and queries whose mass is above p2**m * n."""
    mass = collision_mass(r, q, y < 0, o.m, far_scale(y, q, n, o))
    return int(((y > 0) & (r < o.p1)).sum()), int((mass > n * o.p2**o.m).sum())


def pair_shares(pairs: Pairs, family: PlaneFamily) -> np.ndarray:
    return hit_share(family.codes(pairs.a) > 0, family.codes(pairs.b) > 0)


def plane_effect(pairs: Pairs, family: PlaneFamily, n: int, o: BoostOptions) -> np.ndarray:
    """Total weight with all planes minus the total without each one: above 0, the pool is better without it."""
    same = (family.codes(pairs.a) == family.codes(pairs.b)).astype(float)
    t, total = same.shape[1], same.sum(1)
    whole = weigh(total / t, t, pairs.y, pairs.q, n, o).sum()
    return np.array([whole - weigh((total - same[:, j]) / max(t - 1, 1), t - 1, pairs.y, pairs.q, n, o).sum() for j in range(t)])


def should_refresh(changed: int, n: int, threshold: float = 0.02) -> bool:
    return n > 0 and changed / n >= threshold


def refresh_family(family: PlaneFamily, pairs: Pairs, g: Gram, o: BoostOptions, max_swaps: int = 1) -> tuple[PlaneFamily, list[int]]:
    """(family, swapped planes): drops the plane that raises the total weight most and learns one in its place,
    kept only where the total falls. The new plane takes the dropped one's number, so layouts stay valid."""
    swapped = []
    for _ in range(max_swaps):
        effect = plane_effect(pairs, family, g.n, o)
        j = int(effect.argmax())
        if effect[j] <= 0:
            break
        rest = family.without(j)
        more = learn_family(pairs, Gram(g.n, rest.centre, g.matrix), BoostOptions(**{**vars(o), "size": family.size, "stop": "count"}), start=rest)
        coef = family.coef.copy()
        coef[j] = more.coef[-1]
        new = PlaneFamily(family.centre, coef, family.meta | {"version": family.meta.get("version", 0) + 1})
        before, after = (weigh(pair_shares(pairs, f), f.size, pairs.y, pairs.q, g.n, o).sum() for f in (family, new))
        if after >= before:
            break
        family = new
        swapped.append(j)
    return family, swapped


def trace_frame(spark, family: PlaneFamily) -> DataFrame:
    return spark.createDataFrame([(int(a), float(b), float(c), int(d)) for a, b, c, d in family.trace], "plane_no int, loss double, total_weight double, violators long")


def check_ideal(families: list[PlaneFamily], pairs: Pairs) -> tuple[float, float]:
    """Least share of drawn pools that keep a near pair together, and the largest for a far pair, over the pairs:
    what an ideal family would bound by p1 and p2."""
    shares = np.mean([pair_shares(pairs, f) for f in families], axis=0)
    near, far = shares[pairs.y > 0], shares[pairs.y < 0]
    return float(near.min(initial=1.0)), float(far.max(initial=0.0))


