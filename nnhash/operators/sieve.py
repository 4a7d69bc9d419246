"""Pairs of a query and an object that may be within a limit, found tile by tile with one matrix product in single
precision, whose error is taken off beforehand, so that no pair is lost; callers measure what is left in full."""

from __future__ import annotations

import ctypes
import functools
from collections.abc import Callable, Iterable, Iterator

import numpy as np
import pyarrow as pa

from ..functions.distance import dist_block, dist_rows

#: Queries and objects of a tile, whose numbers fit a core's cache, and bytes of objects that are set in order at once.
SIDE, WIDE, GATHERED = 256, 2048, 32 << 20
#: Relative error of a single step in single precision, with a margin of two.
STEP = 1.2e-7
#: Metrics whose rough distances are matrix products.
ROUGH = ("l2", "sql2", "dot", "cosine", "kl")


@functools.cache
def one_thread() -> None:
    """A task has one core: matrix products in it take no more."""
    try:
        with open("/proc/self/maps") as f:
            paths = {line.split()[-1] for line in f if "openblas" in line}
    except OSError:
        return
    for path in paths:
        lib = ctypes.CDLL(path)
        for name in ("scipy_openblas_set_num_threads64_", "scipy_openblas_set_num_threads", "openblas_set_num_threads64_", "openblas_set_num_threads"):
            if hasattr(lib, name):
                getattr(lib, name)(1)
                break


def gathered(batches: Iterable[pa.RecordBatch], numbers: int) -> Iterator[pa.RecordBatch]:
    """Batches joined up to GATHERED bytes, at so many numbers a row."""
    held, n = [], 0
    for b in batches:
        if b.num_rows:
            held.append(b)
            n += b.num_rows
        if n * 8 * numbers >= GATHERED:
            yield pa.concat_batches(held)
            held, n = [], 0
    if held:
        yield pa.concat_batches(held)


def close_order(x: np.ndarray, size: int) -> np.ndarray:
    """An order in which runs of ``size`` rows lie close together: halves along the widest axis, again and again."""
    order, todo = np.arange(len(x)), [(0, len(x))]
    while todo:
        a, b = todo.pop()
        if b - a <= size:
            continue
        own = x[order[a:b]]
        mid = -(-(b - a) // size) // 2 * size
        axis = int(np.argmax(np.ptp(own, axis=0)))
        order[a:b] = order[a:b][np.argpartition(own[:, axis], mid)]
        todo += [(a, a + mid), (a + mid, b)]
    return order


def boxes(x: np.ndarray, size: int) -> tuple[np.ndarray, np.ndarray]:
    """Least and largest numbers of each run."""
    at = np.arange(0, len(x), size)
    return np.minimum.reduceat(x, at, axis=0), np.maximum.reduceat(x, at, axis=0)


class Sieve:
    """Queries made ready for tiles. A rough value is at most the distance, or at most its square for l2."""

    def __init__(self, metric: str, x: np.ndarray):
        one_thread()
        space = self._space(metric, x)
        self.order = np.arange(len(x)) if space is None else close_order(space, SIDE)
        self.metric, self.x = metric, x[self.order]
        self.boxes = None if space is None or not len(x) else boxes(space[self.order], SIDE)
        x = self.x
        self.step = STEP * (x.shape[1] + 8)
        self.centre = x.mean(axis=0) if metric in ("l2", "sql2") and len(x) else 0.0
        with np.errstate(all="ignore"):
            self.left = self._left(x).astype(np.float32) if metric in ROUGH else x

    @staticmethod
    def _space(metric: str, x: np.ndarray) -> np.ndarray | None:
        """Where squares of l2 are no more than the distance (its square for l2): roots for kl, whose sums are one."""
        if metric not in ("l2", "sql2", "kl") or not np.isfinite(x).all():
            return None
        if metric != "kl":
            return x
        return np.sqrt(x) if (x >= 0).all() and (np.abs(x.sum(axis=1) - 1) < 1e-9).all() else None

    def _apart(self, y: np.ndarray) -> tuple[np.ndarray, np.ndarray | None]:
        """(an order of objects, how far their runs are from the runs of queries at least), if that can be told."""
        space = self._space(self.metric, y) if self.boxes is not None and len(y) else None
        if space is None:
            return np.arange(len(y)), None
        order = close_order(space, WIDE)
        lo, hi = boxes(space[order], WIDE)
        out = np.zeros((len(self.boxes[0]), len(lo)))
        for low, high, a, b in zip(*(z.T for z in (*self.boxes, lo, hi)), strict=True):
            out += np.maximum(0, np.maximum(low[:, None] - b[None], a[None] - high[:, None])) ** 2
        return order, out * (1 - 1e-9) - 4e-9

    def _left(self, x: np.ndarray) -> np.ndarray:
        one = np.ones(len(x))
        if self.metric == "dot":
            return np.column_stack([-x, -self.step * (x * x).sum(1), -self.step * one])
        if self.metric == "cosine":
            return np.column_stack([-x / np.sqrt((x * x).sum(1))[:, None], one * (1 - 4 * self.step)])
        if self.metric == "kl":
            h = np.where(x > 0, x * np.log(x), 0)
            return np.column_stack([-x, h.sum(1) - self.step * np.abs(h).sum(1), -self.step * np.abs(x).sum(1)])
        u = x - self.centre
        return np.column_stack([-2 * u, (u * u).sum(1) * (1 - 4 * self.step), one])

    def right(self, y: np.ndarray) -> np.ndarray:
        """Objects made ready."""
        if self.metric not in ROUGH:
            return y
        one = np.ones(len(y))
        with np.errstate(all="ignore"):
            if self.metric == "dot":
                out = np.column_stack([y, one, (y * y).sum(1)])
            elif self.metric == "cosine":
                out = np.column_stack([y / np.sqrt((y * y).sum(1))[:, None], one])
            elif self.metric == "kl":
                log = np.log(y)
                out = np.column_stack([log, one, np.abs(log).max(axis=1, initial=0)])
            else:
                v = y - self.centre
                out = np.column_stack([v, one, (v * v).sum(1) * (1 - 4 * self.step)])
            return out.astype(np.float32)

    def _bound(self, limit: np.ndarray) -> np.ndarray:
        """Limits as rough values, with room for the nine digits that distances are compared to."""
        with np.errstate(over="ignore"):
            wide = limit + 1e-8 * (1 + np.abs(limit))
            return np.nextafter((wide**2 if self.metric == "l2" else wide).astype(np.float32), np.float32(np.inf))

    def _rough(self, q: slice, b: np.ndarray) -> np.ndarray:
        with np.errstate(all="ignore"):
            if self.metric in ROUGH:
                return self.left[q] @ b.T
            d = dist_block(self.metric, self.x[q], b)
            return d - 1e-7 * (1 + np.abs(d))

    def pairs(self, y: np.ndarray, limit: np.ndarray, k: int, meet: Callable | None = None) -> Iterator[tuple[np.ndarray, np.ndarray]]:
        """(places of queries, rows of objects) by tiles. ``limit`` is read anew for each tile. A query without one takes
        what ``meet(queries, rows)`` names (all, if None); its limit is set where k of them are at hand."""
        order, apart = self._apart(y)
        y = y[order]
        b = self.right(y)
        for i, s in enumerate(range(0, len(self.x), SIDE)):
            own = slice(s, min(s + SIDE, len(self.x)))
            at = self.order[own]
            runs = np.arange(-(-len(y) // WIDE)) if apart is None else np.argsort(apart[i], kind="stable")
            for u in runs * WIDE:
                bound = self._bound(limit[at])
                if apart is not None and apart[i, u // WIDE] > bound.max():
                    break  # the runs that follow are farther still
                rows = slice(u, min(u + WIDE, len(y)))
                rough = self._rough(own, b[rows])
                free = np.flatnonzero(limit[at] == np.inf)
                if len(free):
                    met = np.ones((len(free), rough.shape[1]), bool) if meet is None else meet(at[free], order[rows])
                    if rough.shape[1] > k:
                        r = np.where(met, rough[free], np.float32(np.inf))
                        cut = np.partition(r, k - 1, axis=1)[:, k - 1]
                        p, j = np.nonzero((r <= cut[:, None]) & (cut < np.inf)[:, None])
                        if len(p):
                            far = np.full(len(free), -np.inf)
                            np.maximum.at(far, p, np.round(dist_rows(self.metric, self.x[s + free[p]], y[u + j]), 15))
                            known = np.flatnonzero(far > -np.inf)
                            limit[at[free[known]]] = far[known]
                            bound = self._bound(limit[at])
                hit = ~(rough > bound[:, None])
                if len(free):
                    still = limit[at[free]] == np.inf
                    hit[free[still]] = met[still]
                found = np.flatnonzero(hit)
                if len(found):
                    q, r = np.divmod(found, hit.shape[1])
                    yield at[q], order[r + u]
