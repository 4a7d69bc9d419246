"""Exact searches: k nearest neighbours, balls, band joins, self graphs, and what is derived from them."""

from __future__ import annotations

import math

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions.distance import dist_block, dist_expr, dist_rows
from .blocks import block_of, query_blocks, small_side
from .collide import SOON, Single, _Best
from .sieve import Sieve, gathered

NEAR = "qid long, id long, dist double"


def ranked(found: DataFrame, k: int | None, by: str = "qid") -> DataFrame:
    """Adds rank 1.. by (dist to 9 digits, id) and keeps the first k."""
    w = Window.partitionBy(by).orderBy(F.round("dist", 9), "id")
    out = found.withColumn("rank", F.row_number().over(w))
    return out if k is None else out.where(F.col("rank") <= k)


def exact_knn(objects: DataFrame, queries: DataFrame, k: int, metric: str = "l2", exclude_self: bool = False, impl: str = "arrow") -> DataFrame:
    """(qid, id, dist, rank): the k nearest objects (id, vec) of each query (qid, qvec), ties by id.

    ``arrow``: each task keeps the best k of its rows for each query, found with matrix products and then
    verified with the plain formula; only those reach the exchange. ``native``: the same by a nested-loop join
    and a window, for small inputs. The objects are read once per block of queries.
    """
    if impl == "native":
        both = objects.crossJoin(small_side(queries, 100_000))
        both = both.where("id <> qid") if exclude_self else both
        return ranked(both.select("qid", "id", dist_expr(metric, "qvec", "vec").alias("dist")), k)
    sc, out = objects.sparkSession.sparkContext, None
    for qids, q in query_blocks(queries):
        sent = sc.broadcast((qids, q))

        def scan(batches, sent=sent):
            qids, q = sent.value
            best, sieve = _Best(len(qids), k, True), Sieve(metric, q)
            for b in gathered(batches, 2 * max(1, q.shape[1])):
                some = Single(b)
                for p, r in sieve.pairs(some.x, best.limit, k + int(exclude_self)):
                    best.measure(metric, q, some, p, r, qids if exclude_self else None)
                    best.settle(SOON * k)
            p, ids, d = best.found()
            if len(p):
                yield pa.RecordBatch.from_arrays([pa.array(qids[p]), pa.array(ids), pa.array(d)], ["qid", "id", "dist"])

        part = objects.select("id", "vec").mapInArrow(scan, NEAR)
        out = part if out is None else out.union(part)
    if out is None:
        out = objects.sparkSession.createDataFrame([], NEAR)
    return ranked(out, k)


def exact_knn_once(distinct: DataFrame, queries: DataFrame, k: int, metric: str = "l2") -> DataFrame:
    """``exact_knn`` over (ids, vec) rows of different vectors (``collide.distinct_vectors`` with at least k ids kept):
    a vector is compared once, whatever the number of its copies. A copy among the best k has its vector's least id
    there too, or is that id."""
    reps = distinct.select(F.element_at("ids", 1).alias("id"), "vec")
    near = exact_knn(reps, queries, k, metric).select("qid", F.col("id").alias("rep"), "dist")
    members = distinct.select(F.element_at("ids", 1).alias("rep"), "ids")
    return ranked(near.join(members, "rep").select("qid", F.explode("ids").alias("id"), "dist"), k)


def knn_with_slack(search, queries: DataFrame, k: int, delta: float) -> DataFrame:
    """Asks ``search(queries, k')`` for k' = ceil(k / delta) and keeps the best k: with recall delta of k' the
    k-th answer is no farther than the true k'-th."""
    return search(queries, math.ceil(k / delta)).where(F.col("rank") <= k)


def range_nn(objects: DataFrame, queries: DataFrame, radius: float, metric: str = "l2") -> DataFrame:
    """All objects within the radius of each query: one scan for each block of queries, whose tasks pass on what is
    within the radius alone."""
    sc, out = objects.sparkSession.sparkContext, objects.sparkSession.createDataFrame([], NEAR)
    for qids, q in query_blocks(queries):
        sent = sc.broadcast((qids, q))

        def scan(batches, sent=sent):
            qids, q = sent.value
            for b in batches:
                ids_all, x_all = b.column(0).to_numpy(), block_of(b.column(1))
                for s in range(0, len(ids_all) if len(qids) else 0, 1024):
                    ids, x = ids_all[s : s + 1024], x_all[s : s + 1024]
                    for t in range(0, len(qids), 512):
                        i, j = np.nonzero(dist_block(metric, q[t : t + 512], x) <= radius + 1e-6 * (1 + abs(radius)))
                        d = np.round(dist_rows(metric, q[t + i], x[j]), 15)
                        keep = d <= radius
                        yield pa.RecordBatch.from_arrays([pa.array(qids[t + i[keep]]), pa.array(ids[j[keep]]), pa.array(d[keep])], ["qid", "id", "dist"])

        out = out.union(objects.select("id", "vec").mapInArrow(scan, NEAR))
    return out


def band_join(objects: DataFrame, queries: DataFrame, radius: float, project: Column, qproject: Column) -> DataFrame:
    """Ball query in l2 through a necessary band on one unit-length projection: cells as wide as the radius are
    equi-joined (each query asks for its own cell and both neighbours), then verified."""
    o = objects.withColumn("__p", project).withColumn("__cell", F.floor(F.col("__p") / radius))
    q = queries.withColumn("__qp", qproject).withColumn("__cell", F.explode(F.transform(F.array(*[F.lit(i) for i in (-1, 0, 1)]), lambda i: F.floor(F.col("__qp") / radius) + i)))
    near = o.join(small_side(q), "__cell").where(F.abs(F.col("__p") - F.col("__qp")) <= radius)
    return near.select("qid", "id", dist_expr("l2", "qvec", "vec").alias("dist")).where(F.col("dist") <= radius)


def self_graph(objects: DataFrame, k: int, metric: str = "l2", impl: str = "arrow") -> DataFrame:
    """(id, nb, dist, rank): the k nearest others of every object."""
    q = objects.select(F.col("id").alias("qid"), F.col("vec").alias("qvec"))
    return exact_knn(objects, q, k, metric, True, impl).select(F.col("qid").alias("id"), F.col("id").alias("nb"), "dist", "rank")


def mutual(graph: DataFrame) -> DataFrame:
    """Pairs a < b that have each other among their neighbours."""
    back = graph.select(F.col("nb").alias("id"), F.col("id").alias("nb"))
    return graph.select("id", "nb").join(back, ["id", "nb"]).where("id < nb").select(F.col("id").alias("a"), F.col("nb").alias("b"))


def collapse_copies(objects: DataFrame) -> tuple[DataFrame, DataFrame]:
    """(representatives with copies, members): equal vectors are kept once, as no hash can part them."""
    key = F.xxhash64("vec")
    reps = objects.groupBy(key.alias("h"), "vec").agg(F.min("id").alias("id"), F.count("*").alias("copies"))
    members = objects.join(reps.select("vec", F.col("id").alias("rep")), "vec").select("id", "rep")
    return reps.select("id", "vec", "copies"), members
