"""Accuracy and cost measures, all as DataFrames over (qid, id, dist, rank) answers and truths."""

from __future__ import annotations

import statistics
import time

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..sources.tables import measure


def recall_at_k(answer: DataFrame, truth: DataFrame, k: int) -> DataFrame:
    """(qid, recall) for every query of the truth: shared ids of the first k, over k."""
    t = truth.where(F.col("rank") <= k).select("qid", "id")
    a = answer.where(F.col("rank") <= k).select("qid", "id").withColumn("hit", F.lit(1))
    return t.join(a, ["qid", "id"], "left").groupBy("qid").agg((F.count("hit") / F.lit(float(k))).alias("recall"))


def recall_contract(answer: DataFrame, truth: DataFrame, k: int, delta: float) -> DataFrame:
    return recall_at_k(answer, truth, k).withColumn("ok", F.col("recall") >= delta)


def error_ratio(answer: DataFrame, truth: DataFrame, k: int) -> DataFrame:
    """(qid, ratio, undefined, missing): mean of returned over true distance at equal ranks. 0/0 counts as 1, a
    positive distance over 0 is undefined and counted apart, and so are ranks without an answer."""
    t = truth.where(F.col("rank") <= k).select("qid", "rank", F.col("dist").alias("true_dist"))
    a = answer.where(F.col("rank") <= k).select("qid", "rank", "dist")
    both = t.join(a, ["qid", "rank"], "left")
    ratio = F.when((F.col("true_dist") == 0) & (F.col("dist") == 0), 1.0).when(F.col("true_dist") != 0, F.col("dist") / F.col("true_dist"))
    bad = F.col("dist").isNotNull() & (F.col("true_dist") == 0) & (F.col("dist") != 0)
    return both.groupBy("qid").agg(F.avg(ratio).alias("ratio"), F.sum(bad.cast("long")).alias("undefined"), F.sum(F.col("dist").isNull().cast("long")).alias("missing"))


def c_approx_ok(answer: DataFrame, truth: DataFrame, c: float) -> DataFrame:
    """(qid, ratio, ok): the farthest returned distance over the true k-th, and whether it is within c."""
    far = answer.groupBy("qid").agg(F.max("dist").alias("far"))
    kth = truth.groupBy("qid").agg(F.max("dist").alias("kth"))
    return kth.join(far, "qid").select("qid", F.when(F.col("kth") > 0, F.col("far") / F.col("kth")).alias("ratio"), (F.col("far") <= F.col("kth") * c).alias("ok"))


def candidate_counts(hits: DataFrame) -> DataFrame:
    """(qid, raw, distinct, duplicate_factor) of collisions."""
    per = hits.groupBy("qid", "id").agg(F.count("*").alias("n"))
    return per.groupBy("qid").agg(F.sum("n").alias("raw"), F.count("*").alias("distinct_n"), (F.sum("n") / F.count("*")).alias("duplicate_factor"))


def precision_report(hits: DataFrame, truth: DataFrame, k: int, n: int) -> DataFrame:
    """(qid, recall, precision, check_rate, checked): what is verified, what of it is right, and its share of n.
    recall * k / precision is the number checked."""
    cand = hits.select("qid", "id").distinct()
    t = truth.where(F.col("rank") <= k).select("qid", "id").withColumn("hit", F.lit(1))
    per = cand.join(t, ["qid", "id"], "left").groupBy("qid").agg(F.count("*").alias("checked"), F.count("hit").alias("hits"))
    return _shares(truth.select("qid").distinct().join(per, "qid", "left"), k, n)


def _shares(per: DataFrame, k: int, n: int) -> DataFrame:
    return per.select("qid", (F.coalesce("hits", F.lit(0)) / float(k)).alias("recall"), F.when(F.col("checked") > 0, F.coalesce("hits", F.lit(0)) / F.col("checked")).alias("precision"), (F.coalesce("checked", F.lit(0)) / float(n)).alias("check_rate"), F.coalesce("checked", F.lit(0)).alias("checked"))


def table_curve(hits: DataFrame, truth: DataFrame, k: int, n: int, tables: int) -> DataFrame:
    """(tables, recall, checked, raw, check_rate) for every number of tables at once: a candidate is found as soon as
    its first table is used, so one pass over the collisions gives the whole curve."""
    queries = truth.select("qid").distinct().count()
    t = truth.where(F.col("rank") <= k).select("qid", "id").withColumn("hit", F.lit(1))
    first = hits.groupBy("qid", "id").agg(F.min("table_no").alias("table_no")).join(t, ["qid", "id"], "left")
    new = first.groupBy("table_no").agg(F.count("*").alias("new_checked"), F.count("hit").alias("new_hits"))
    raw = hits.groupBy("table_no").agg(F.count("*").alias("new_raw"))
    steps = hits.sparkSession.range(tables).select(F.col("id").cast("int").alias("table_no")).join(new, "table_no", "left").join(raw, "table_no", "left").na.fill(0)
    return _summed_up(steps, queries, k, n)


def _summed_up(steps: DataFrame, queries: int, k: int, n: int) -> DataFrame:
    upto = Window.orderBy("table_no").rowsBetween(Window.unboundedPreceding, Window.currentRow)  # a row a table
    total = lambda c: F.sum(c).over(upto)
    return steps.select((F.col("table_no") + 1).alias("tables"), (total("new_hits") / float(max(1, queries * k))).alias("recall"), (total("new_checked") / float(max(1, queries))).alias("checked"), (total("new_raw") / float(max(1, queries))).alias("raw"), (total("new_checked") / float(max(1, queries * n))).alias("check_rate"))


def tally_curve(facts: DataFrame, queries: int, k: int, n: int, tables: int) -> DataFrame:
    """What ``table_curve`` gives, from the facts of ``collide.tally``."""
    from .collide import FRESH, HIT, RAW

    of = lambda kind, name: F.sum(F.when(F.col("kind") == kind, F.col("value"))).alias(name)
    per = facts.where((F.col("kind") != HIT) | (F.col("rank") <= k)).where(F.col("table_no") >= 0).groupBy("table_no").agg(of(FRESH, "new_checked"), of(HIT, "new_hits"), of(RAW, "new_raw"))
    steps = facts.sparkSession.range(tables).select(F.col("id").cast("int").alias("table_no")).join(per, "table_no", "left").na.fill(0)
    return _summed_up(steps, queries, k, n)


def tally_report(facts: DataFrame, truth: DataFrame, k: int, n: int) -> DataFrame:
    """What ``precision_report`` gives, from the facts of ``collide.tally``."""
    from .collide import CHECKED, HIT

    of = lambda c, name: F.sum(F.when(c, F.col("value"))).alias(name)
    per = facts.where(F.col("kind").isin(CHECKED, HIT)).groupBy("qid").agg(of(F.col("kind") == CHECKED, "checked"), of((F.col("kind") == HIT) & (F.col("rank") <= k), "hits"))
    return _shares(truth.select("qid").distinct().join(per, "qid", "left"), k, n)


def calibrate_tables(curve: DataFrame, delta: float) -> int | None:
    """The least number of tables whose holdout recall reaches delta, or none."""
    row = curve.where(F.col("recall") >= delta - 1e-12).agg(F.min("tables")).first()
    return row[0]


def bucket_report(rows: DataFrame, all_buckets: int) -> DataFrame:
    """(table_no, top1_share, empty_share, gini, largest): of all buckets, empty ones included."""
    sizes = rows.groupBy("table_no", "bucket").agg(F.count("*").alias("n"))
    w = Window.partitionBy("table_no").orderBy(F.desc("n"), "bucket")
    up = Window.partitionBy("table_no").orderBy("n", "bucket")
    placed = sizes.withColumn("place", F.row_number().over(w)).withColumn("upward", F.row_number().over(up) + all_buckets - F.count("*").over(Window.partitionBy("table_no")))
    top = max(1, all_buckets // 100)
    return placed.groupBy("table_no").agg(
        (F.sum(F.when(F.col("place") <= top, F.col("n")).otherwise(0)) / F.sum("n")).alias("top1_share"), (1 - F.count("*") / float(all_buckets)).alias("empty_share"),
        (2 * F.sum(F.col("n") * F.col("upward")) / (all_buckets * F.sum("n")) - (all_buckets + 1.0) / all_buckets).alias("gini"), F.max("n").alias("largest"),
    )


def effective_codes(pair_buckets: DataFrame) -> DataFrame:
    """(table_no, pa, pb): share of near and of far pairs in one bucket; rows (table_no, y, same)."""
    share = lambda y: F.avg(F.when(F.col("y") == y, F.col("same").cast("double")))
    return pair_buckets.groupBy("table_no").agg(share(1).alias("pa"), share(-1).alias("pb"))


def best_near_share(hit_near: list[float], hit_far: list[float], far_limit: float = 0.005) -> tuple[float, int]:
    """(P_a, m): the share of near pairs that codes keep together, at the least width m that holds the far share
    to the limit; hit shares are of single planes, so codes of m planes keep r**m."""
    for m in range(1, 64):
        if sum(r**m for r in hit_far) / max(1, len(hit_far)) <= far_limit:
            return sum(r**m for r in hit_near) / max(1, len(hit_near)), m
    return 0.0, 64


def timed(build, runs: int = 3, cold: bool = True) -> float:
    """Median seconds of running a plan without keeping its rows, after one warm-up where it is cold."""
    seconds = []
    for i in range(runs + int(cold)):
        t = time.perf_counter()
        measure(build())
        if i >= int(cold):
            seconds.append(time.perf_counter() - t)
    return statistics.median(seconds)


def report(answer: DataFrame, truth: DataFrame, hits: DataFrame, k: int, n: int) -> dict:
    r = recall_at_k(answer, truth, k).agg(F.avg("recall")).first()[0]
    e = error_ratio(answer, truth, k).agg(F.avg("ratio")).first()[0]
    p = precision_report(hits, truth, k, n).agg(F.avg("precision"), F.avg("check_rate")).first()
    c = candidate_counts(hits).agg(F.avg("raw"), F.avg("distinct_n")).first()
    return {"recall": r, "error_ratio": e, "precision": p[0], "check_rate": p[1], "raw": c[0], "distinct": c[1]}
