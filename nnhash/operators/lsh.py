"""The locality-sensitive baseline: balls, radius ladder, width tuning, sensitivity, library cross-check."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .exact import exact_knn, ranked
from .families import PStableFamily, draw_layout
from .index import Index, build_index
from .metrics import recall_at_k
from .search import candidates, collisions, search, verify


def lsh_ball(index: Index, objects: DataFrame, queries: DataFrame, radius: float, c: float = 2.0, metric: str = "l2") -> DataFrame:
    """(qid, id, dist): colliding objects within c * radius."""
    found = verify(candidates(collisions(index, queries)), objects, queries, metric)
    return found.where(F.col("dist") <= c * radius)


def fixed_radius_knn(index: Index, objects: DataFrame, queries: DataFrame, k: int, radius: float, c: float = 2.0) -> DataFrame:
    """k-NN with one radius chosen beforehand."""
    return ranked(lsh_ball(index, objects, queries, radius, c), k)


def lsh_radius_ladder(objects: DataFrame, queries: DataFrame, k: int, r0: float, c: float = 1.5, max_rungs: int = 6, m: int = 6, tables: int = 8, width_per_radius: float = 4.0, seed: int = 1, buckets: int = 2000, draw=None) -> DataFrame:
    """(qid, rung, found, id, dist, rank): balls of radius r0, c*r0, ... each with an index of that width, until a
    query has k objects within c times the rung's radius; the last rung's answer stands for what is left. A query
    without any object in the last ball has one row with found = 0 and nulls. ``draw(rung, width)`` gives (family,
    layout, buckets) in place of random ones. Rungs are cached until all are written to the result's own cache.
    """
    d, n, out, open_ = len(objects.first()["vec"]), objects.count(), None, queries
    for rung in range(max_rungs):
        radius = r0 * c**rung
        family, layout, most = _drawn(d, m, tables, width_per_radius * radius, seed + rung, buckets) if draw is None else draw(rung, width_per_radius * radius)
        index = build_index(objects, family, layout, n, most)
        found = ranked(lsh_ball(index, objects, open_, radius, c), k)
        counted = found.join(found.groupBy("qid").agg(F.count("*").alias("found")), "qid")
        if rung == max_rungs - 1:
            done = open_.select("qid").join(counted, "qid", "left").withColumn("found", F.coalesce("found", F.lit(0).cast("long")))
        else:
            done = counted.where(F.col("found") >= k)
        done = done.withColumn("rung", F.lit(rung)).persist()
        out = done if out is None else out.unionByName(done)
        open_ = open_.join(done.select("qid").distinct(), "qid", "left_anti").persist()
        if not open_.limit(1).count():
            break
    return out.select("qid", "rung", "found", "id", "dist", "rank")


def _drawn(d: int, m: int, tables: int, width: float, seed: int, buckets: int) -> tuple:
    family = PStableFamily.draw(d, 4 * m, width, seed)
    return family, draw_layout(family.size, m, tables, seed), buckets


def tune_width(objects: DataFrame, holdout: DataFrame, widths: list[float], k: int = 10, m: int = 6, tables: int = 8, seed: int = 1, metric: str = "l2", draw=None) -> list[dict]:
    """Recall and candidates of each width on held-out queries; the best is the one with most recall per
    candidate among those near the best recall. ``draw(width)`` gives (family, layout, buckets) in place of random
    ones."""
    d, n = len(objects.first()["vec"]), objects.count()
    truth = exact_knn(objects, holdout, k, metric).persist()
    out = []
    for w in widths:
        family, layout, buckets = _drawn(d, m, tables, w, seed, 2000) if draw is None else draw(w)
        index = build_index(objects, family, layout, n, buckets)
        hits = collisions(index, holdout).persist()
        cand = candidates(hits)
        got = cand.join(truth.select("qid", "id"), ["qid", "id"]).count() / max(1, truth.count())
        out.append({"width": w, "recall": got, "check_rate": cand.count() / max(1, n * holdout.count())})
        hits.unpersist()
    truth.unpersist()
    return out


def measure_sensitivity(family, pairs: DataFrame, edges: list[float]) -> DataFrame:
    """(band, pairs, p_collide): chance that one hash of the family agrees, by distance band; pairs have columns
    qvec, vec, dist."""
    import numpy as np
    import pyarrow as pa

    from .blocks import block_of

    def of(batches):
        for b in batches:
            if b.num_rows:
                same = (family.codes(block_of(b.column(0))) == family.codes(block_of(b.column(1)))).mean(1)
                yield pa.RecordBatch.from_arrays([pa.array(np.searchsorted(edges, b.column(2).to_numpy(), side="right").astype(np.int32)), pa.array(same)], ["band", "same"])

    rows = pairs.select("qvec", "vec", "dist").mapInArrow(of, "band int, same double")
    return rows.groupBy("band").agg(F.count("*").alias("pairs"), F.avg("same").alias("p_collide"))


def mllib_lsh(objects: DataFrame, queries: DataFrame, k: int, width: float = 2.0, tables: int = 4) -> DataFrame:
    """(qid, id, dist, rank) by the library's bucketed random projections, for comparison: colliding pairs within the
    largest true distance of a k-th neighbour, so that no answer is lost and other pairs are dropped early."""
    from pyspark.ml.feature import BucketedRandomProjectionLSH
    from pyspark.ml.functions import array_to_vector

    o = objects.select("id", array_to_vector("vec").alias("features"))
    q = queries.select("qid", array_to_vector("qvec").alias("features"))
    model = BucketedRandomProjectionLSH(inputCol="features", outputCol="hashes", bucketLength=width, numHashTables=tables, seed=1).fit(o)
    bound = exact_knn(objects, queries, k).agg(F.max("dist")).first()[0] or 0.0
    found = model.approxSimilarityJoin(q, o, bound * (1 + 1e-9) + 1e-12, "dist").select(F.col("datasetA.qid").alias("qid"), F.col("datasetB.id").alias("id"), "dist")
    return ranked(found, k)


__all__ = ["fixed_radius_knn", "lsh_ball", "lsh_radius_ladder", "measure_sensitivity", "mllib_lsh", "recall_at_k", "search", "tune_width"]
