"""Training queries, near and far pairs, and the signed pair relation."""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .exact import exact_knn


def split_by_residue(df: DataFrame, id_col: str = "id", mod: int = 20, test: int = 3, train: int = 7) -> tuple[DataFrame, DataFrame, DataFrame]:
    """(objects, test queries, training queries); test queries are no objects, training queries are."""
    r = F.pmod(F.col(id_col), F.lit(mod))
    as_query = lambda d: d.select(F.col(id_col).alias("qid"), F.col("vec").alias("qvec"))
    return df.where(r != test), as_query(df.where(r == test)), as_query(df.where(r == train))


def sample_queries(objects: DataFrame, count: int | None = None, rate: float = 0.005, mode: str = "data", weight: Column | None = None, seed: int = 1, order: Column | None = None) -> DataFrame:
    """(qid, qvec) distributed as the data (least hashes of the id), by ``weight`` (exponential keys, so that the
    least ones are a weighted sample without replacement), or uniformly over the data's box. Training needs a
    number of queries that does not grow with the data: give ``count`` for large tables. ``order`` replaces the
    hashes by numbers in (0, 1] of the caller's."""
    if mode == "uniform":
        n = count or max(1, round(rate * objects.count()))
        d = len(objects.first()["vec"])
        box = objects.agg(*[F.min(F.col("vec")[i]).alias(f"a{i}") for i in range(d)], *[F.max(F.col("vec")[i]).alias(f"b{i}") for i in range(d)]).first()
        r = np.random.Generator(np.random.PCG64(seed))
        x = r.uniform([box[f"a{i}"] for i in range(d)], [box[f"b{i}"] for i in range(d)], (n, d))
        return objects.sparkSession.createDataFrame([(-1 - i, v.tolist()) for i, v in enumerate(x)], "qid long, qvec array<double>")
    u = order if order is not None else (F.pmod(F.xxhash64("id", F.lit(seed)), F.lit(1 << 30)) + 1) / float(1 << 30)
    key = -F.log(u) / weight if mode == "weighted" else u
    q = objects.select(F.col("id").alias("qid"), F.col("vec").alias("qvec"), key.alias("__k"))
    q = q.orderBy("__k", "qid").limit(count) if count else q.where(F.col("__k") <= rate) if mode == "data" else q.orderBy("__k", "qid").limit(max(1, round(rate * objects.count())))
    return q.drop("__k")


def pick_order() -> Column:
    """A pseudo-random order of pairs that SQL can compute too."""
    small = lambda c: F.pmod(F.col(c), F.lit(1000003))  # noqa: E731  products of any ids stay in range
    return F.pmod(small("id") * 7919 + small("qid") * 104729, F.lit(1000003))


def near_pairs(objects: DataFrame, queries: DataFrame, k: int, keep: int = 10, search=None, metric: str = "l2") -> DataFrame:
    """``keep`` of each query's k nearest (itself aside), by the pair order. ``search(queries, k)`` may be an
    approximate one: half of the neighbours are enough to learn from."""
    found = search(queries, k) if search else exact_knn(objects, queries, k, metric, exclude_self=True)
    w = Window.partitionBy("qid").orderBy(pick_order(), "id")
    return found.where("qid <> id").withColumn("__n", F.row_number().over(w)).where(F.col("__n") <= keep).select("qid", "id")


def far_pairs(objects: DataFrame, queries: DataFrame, k: int, c: float = 5, keep: int = 10, pool: int = 5000, metric: str = "l2", inner: DataFrame | None = None) -> DataFrame:
    """``keep`` objects outside the c*k nearest of each query, from a pool of ``pool`` objects (least hashes of the
    id), by the pair order. inner: the c*k nearest, if known already."""
    inner = inner if inner is not None else exact_knn(objects, queries, round(c * k), metric)
    some = objects.select("id").orderBy(F.pmod(F.pmod("id", F.lit(1000003)) * 7919, F.lit(1000003)), "id").limit(pool)
    both = queries.select("qid").crossJoin(F.broadcast(some)).where("qid <> id")  # a bounded sample times a bounded pool
    outside = both.join(inner.select("qid", "id"), ["qid", "id"], "left_anti")
    w = Window.partitionBy("qid").orderBy(pick_order(), "id")
    return outside.withColumn("__n", F.row_number().over(w)).where(F.col("__n") <= keep).select("qid", "id")


def training_pairs(objects: DataFrame, queries: DataFrame, k: int = 20, c: float = 5, keep: int = 10, pool: int = 5000, metric: str = "l2", search=None) -> DataFrame:
    """(qid, id, y, w, qvec, vec, delta): near pairs with y = 1, far ones with y = -1, all of weight 1."""
    inner = exact_knn(objects, queries, round(c * k), metric, exclude_self=True)
    near = near_pairs(objects, queries, k, keep, search or (lambda q, kk: inner.where(F.col("rank") <= kk)), metric)
    far = far_pairs(objects, queries, k, c, keep, pool, metric, inner)
    ids = near.withColumn("y", F.lit(1)).unionByName(far.withColumn("y", F.lit(-1)))
    full = objects.join(F.broadcast(ids), "id").join(F.broadcast(queries), "qid")  # both bounded by the training sample
    return full.select("qid", "id", "y", F.lit(1.0).alias("w"), "qvec", "vec", F.zip_with("qvec", "vec", lambda a, b: a - b).alias("delta"))


@dataclass
class Pairs:
    """Collected pairs as arrays, for the boosting loop on the driver."""

    q: np.ndarray  # query number of each pair
    y: np.ndarray
    a: np.ndarray  # query vectors
    b: np.ndarray  # object vectors

    @property
    def delta(self) -> np.ndarray:
        return self.a - self.b

    @staticmethod
    def collect(pairs: DataFrame, limit_bytes: int = 1 << 30) -> Pairs:
        """Sorted by (qid, id, y), so that the same pairs give the same arrays however they were dealt; a sample
        too large for the driver is refused."""
        rows = pairs.select("qid", "id", "y", "qvec", "vec").persist()
        try:
            size = rows.agg(F.sum(24 + 8 * (F.size("qvec") + F.size("vec")))).first()[0] or 0
            if size > limit_bytes:
                raise ValueError("the training sample is too large for the driver; use learn_family_cluster")
            t = rows.toArrow()
        finally:
            rows.unpersist()
        t = t.sort_by([("qid", "ascending"), ("id", "ascending"), ("y", "ascending")])
        _, q = np.unique(t["qid"].to_numpy(), return_inverse=True)
        return Pairs(q, t["y"].to_numpy().astype(float), np.array(t["qvec"].to_pylist(), float), np.array(t["vec"].to_pylist(), float))
