"""Query-sensitive embedding: boosted one-dimensional embeddings, each active for an interval of queries, and a
weighted l1 distance among the active ones that ranks candidates for verification."""

from __future__ import annotations

from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.distance import dist_rows
from .blocks import block_of, query_blocks
from .exact import ranked

#: Queries whose candidates are looked for in one pass, sizes that their distances are counted by, and objects at a time.
ASKED, SPREAD, ROWS = 4096, 512, 512


@dataclass
class QuerySensitiveEmbedding:
    """Rounds of (pivots, low, high, weight): a line is the distance to one pivot, or the projection on the line
    through two; it counts where the query's own value lies in [low, high]."""

    pivots: np.ndarray
    lines: list[tuple[int, int]] = field(default_factory=list)  # second -1: distance to the first
    active: list[tuple[float, float]] = field(default_factory=list)
    weight: list[float] = field(default_factory=list)
    errors: list[float] = field(default_factory=list)
    metric: str = "l2"

    def _line(self, line: tuple[int, int], x: np.ndarray) -> np.ndarray:
        a = self.pivots[line[0]]
        if line[1] < 0:
            return dist_rows(self.metric, x, a)
        b = self.pivots[line[1]]
        gap = max(float(((b - a) ** 2).sum()), 1e-12) ** 0.5
        return ((x - a) @ (b - a)) / gap

    def embed(self, x: np.ndarray) -> np.ndarray:
        return np.stack([self._line(line, x) for line in self.lines], axis=1)

    def query_weights(self, e: np.ndarray) -> np.ndarray:
        lo, hi = np.array([a for a, _ in self.active]), np.array([b for _, b in self.active])
        return np.where((e >= lo) & (e <= hi), np.array(self.weight), 0.0)

    @staticmethod
    def fit(sample: np.ndarray, triples: tuple[np.ndarray, np.ndarray, np.ndarray], rounds: int = 20, pivots: int = 24, tries: int = 32, seed: int = 1, metric: str = "l2") -> QuerySensitiveEmbedding:
        """Boosting on (query, nearer, farther) triples: a line with an interval votes for the object whose value
        is closer to the query's, weighed by how much; rounds stop when no line beats chance."""
        r = np.random.Generator(np.random.PCG64(seed))
        out = QuerySensitiveEmbedding(sample[r.choice(len(sample), min(pivots, len(sample)), replace=False)], metric=metric)
        q, near, far = triples
        w = np.full(len(q), 1 / len(q))
        p = len(out.pivots)
        for _ in range(rounds):
            best = None
            for _ in range(tries):
                line = (int(r.integers(p)), -1) if r.random() < 0.5 or p < 2 else tuple(int(i) for i in r.choice(p, 2, replace=False))
                fq, fa, fb = (out._line(line, x) for x in (q, near, far))
                vote = np.abs(fq - fb) - np.abs(fq - fa)
                vote = vote / max(np.abs(vote).max(), 1e-12)
                cuts = np.quantile(fq, [0, 0.25, 0.5, 0.75, 1])
                for i in range(4):
                    for j in range(i + 1, 5):
                        on = (fq >= cuts[i]) & (fq <= cuts[j])
                        z = float((w * vote * on).sum())
                        if best is None or z > best[0]:
                            best = (z, line, (float(cuts[i]), float(cuts[j])), vote * on)
            z, line, span, vote = best
            z = min(z, 1 - 1e-9)
            if z <= 1e-9:
                break
            alpha = 0.5 * np.log((1 + z) / (1 - z))
            out.lines.append(line)
            out.active.append(span)
            out.weight.append(float(alpha))
            out.errors.append((1 - z) / 2)
            w = w * np.exp(-alpha * vote)
            w /= w.sum()
        return out

    def candidates(self, objects: DataFrame, queries: DataFrame, count: int) -> DataFrame:
        """(qid, id, dist, rank): the ``count`` objects nearest in the embedding; dist is the embedded distance.

        A first pass counts each query's distances by size, a second one passes on what can be among the nearest,
        row by row: a task holds neither candidates nor more than SPREAD numbers for each of ASKED queries.
        """
        if not self.lines:
            raise ValueError("no lines")
        sc, out, objects = objects.sparkSession.sparkContext, None, objects.select("id", "vec")
        low, high = self._range(objects)
        for all_, vectors in query_blocks(queries):
            for s in range(0, len(all_), ASKED):
                qids, e = all_[s : s + ASKED], self.embed(vectors[s : s + ASKED])
                w = self.query_weights(e)
                width = (np.maximum(np.abs(low - e), np.abs(high - e)) * w).sum(axis=1) / SPREAD + 1e-300
                sent = sc.broadcast((self, qids, e, w, width))

                def count_up(batches, sent=sent):
                    model, qids, e, w, width = sent.value
                    sizes = np.zeros((len(qids), SPREAD), np.int64)
                    for _, v in model._slices(batches):
                        for i in range(len(qids)):
                            at = np.minimum(np.abs(v - e[i]) @ w[i] / width[i], SPREAD - 1).astype(np.int64)
                            sizes[i] += np.bincount(at, minlength=SPREAD)
                    yield pa.RecordBatch.from_arrays([pa.array(np.repeat(np.arange(len(qids)), (sizes > 0).sum(1))), pa.array(np.nonzero(sizes)[1]), pa.array(sizes[sizes > 0])], ["q", "at", "n"])

                t = objects.mapInArrow(count_up, "q long, at long, n long").groupBy("q", "at").agg(F.sum("n").alias("n")).toArrow()
                sizes = np.zeros((len(qids), SPREAD), np.int64)
                sizes[t["q"].to_numpy(), t["at"].to_numpy()] = t["n"].to_numpy()
                enough = sizes.cumsum(axis=1) >= count
                last = np.where(enough.any(axis=1), enough.argmax(axis=1) + 1, SPREAD)
                reach = np.where(last == SPREAD, np.inf, last * width * (1 + 1e-9))
                sent = sc.broadcast((self, qids, e, w, reach))

                def pass_on(batches, sent=sent):
                    model, qids, e, w, reach = sent.value
                    for ids, v in model._slices(batches):
                        rows = []
                        for i in range(len(qids)):
                            d = np.abs(v - e[i]) @ w[i]
                            at = np.flatnonzero(d <= reach[i])
                            rows.append((ids[at], d[at]))
                        n = [len(x[0]) for x in rows]
                        yield pa.RecordBatch.from_arrays([pa.array(np.repeat(qids, n)), pa.array(np.concatenate([x[0] for x in rows])), pa.array(np.concatenate([x[1] for x in rows]))], ["qid", "id", "dist"])

                part = objects.mapInArrow(pass_on, "qid long, id long, dist double")
                out = part if out is None else out.union(part)
        return ranked(objects.sparkSession.createDataFrame([], "qid long, id long, dist double") if out is None else out, count)

    def _slices(self, batches):
        """(ids, embedded vectors) of ROWS objects at a time."""
        for b in batches:
            for s in range(0, b.num_rows, ROWS):
                some = b.slice(s, ROWS)
                yield some.column(0).to_numpy(), self.embed(block_of(some.column(1)))

    def _range(self, objects: DataFrame) -> tuple[np.ndarray, np.ndarray]:
        """Least and largest value of each line."""

        def of(batches):
            low, high = np.full(len(self.lines), np.inf), np.full(len(self.lines), -np.inf)
            for _, v in self._slices(batches):
                low, high = np.minimum(low, v.min(axis=0)), np.maximum(high, v.max(axis=0))
            yield pa.RecordBatch.from_arrays([pa.array(np.arange(len(low))), pa.array(low), pa.array(high)], ["line", "low", "high"])

        t = objects.mapInArrow(of, "line long, low double, high double").groupBy("line").agg(F.min("low").alias("low"), F.max("high").alias("high")).toArrow().sort_by("line")
        return (t["low"].to_numpy(), t["high"].to_numpy()) if t.num_rows and np.isfinite(t["low"].to_numpy()).all() else (np.zeros(len(self.lines)), np.zeros(len(self.lines)))


def training_triples(pairs) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(query, nearer, farther) from near and far pairs of the same query, matched in order."""
    q, a, b = [], [], []
    for i in np.unique(pairs.q):
        near, far = np.flatnonzero((pairs.q == i) & (pairs.y > 0)), np.flatnonzero((pairs.q == i) & (pairs.y < 0))
        for x, y in zip(near, far, strict=False):
            q.append(pairs.a[x])
            a.append(pairs.b[x])
            b.append(pairs.b[y])
    return np.array(q), np.array(a), np.array(b)
