"""The experiments on the given tables: each gives a DataFrame of measures.

Feature sets stand for the three kinds of data: ``skew`` (customer order profiles) and ``corr`` (line items), both
standardised, ``orth`` (embeddings on principal axes) and ``simplex`` (letter shares of documents, under KL).
"""

from __future__ import annotations

import time
from dataclasses import dataclass, field

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions import features as ft
from ..functions.theory import plan_code_width
from ..operators import boost, families, metrics
from ..operators.blocks import collect_vectors
from ..operators.embedding import QuerySensitiveEmbedding, training_triples
from ..operators.collide import distinct_vectors, tally, with_codes
from ..operators.exact import exact_knn_once
from ..operators.gram import Gram, gram
from ..operators.index import Index, build_index
from ..operators.sampling import Pairs, split_by_residue, training_pairs
from ..operators.search import coded_objects, search
from ..sources.tables import drop_folder, folder_bytes, load, measure, scratch_path

SOURCES = {"skew": "orders", "corr": "lineitem", "orth": "embeddings", "simplex": "documents"}
METHODS = ("lsh", "random", "pairwise", "budgeted")
#: Training queries of an experiment: a sample whose size does not grow with the data. Test queries are all held-out rows.
TRAINING = 200
#: Ids kept of the copies of a vector: no experiment asks for more neighbours.
KEEP = 100


@dataclass
class Data:
    name: str
    metric: str
    objects: DataFrame
    test: DataFrame
    train: DataFrame
    n: int
    gram: Gram
    pairs: dict = field(default_factory=dict)  # collected training pairs by (k, c, keep); they go with the data
    held: list = field(default_factory=list)  # what is cached
    distinct: DataFrame | None = None  # (ids, copies, vec) of the objects, each different vector once
    parts: int = 200  # that what is cached is held in

    def once(self) -> DataFrame:
        if self.distinct is None:
            self.distinct = distinct_vectors(self.objects, KEEP).coalesce(self.parts).persist()
            self.held.append(self.distinct)
        return self.distinct

    def truth(self, k: int, queries: DataFrame | None = None) -> DataFrame:
        if k > KEEP:
            raise ValueError(f"more than {KEEP} neighbours")
        return exact_knn_once(self.once(), self.test if queries is None else queries, k, self.metric).coalesce(self.parts)


_cache: dict[tuple[str, str, str], Data] = {}


def data(spark: SparkSession, sf_dir: str, name: str) -> Data:
    """A feature set with its split: test queries are all rows with id % 20 = 3, training queries TRAINING of those
    with id % 20 = 7, by a hash of the id."""
    key = (spark.sparkContext.applicationId, sf_dir, name)
    if key not in _cache:
        if name not in SOURCES:
            raise ValueError(name)
        given = load(spark, sf_dir, SOURCES[name])
        # as many parts as the table has splits: tasks with Python cost more than the few rows of a shuffle's partition
        parts = max(spark.sparkContext.defaultParallelism, given.rdd.getNumPartitions())
        if name == "skew":
            df = ft.customer_vectors(given)
        elif name == "corr":
            df = ft.lineitem_vectors(given)
        elif name == "orth":
            df, _ = ft.pca(ft.embedding_vectors(given), 32)
        else:
            df = ft.letter_shares(given, "text", "doc_id")
        df = df.coalesce(parts).persist()
        df.count()  # held by all tasks at once, where first() would fill one part alone
        objects, test, train = split_by_residue(df)
        train = train.orderBy(F.xxhash64("qid"), "qid").limit(TRAINING).persist()
        g = gram(objects)
        _cache[key] = Data(name, "kl" if name == "simplex" else "l2", objects, test.persist(), train, g.n, g, held=[df, train], parts=parts)
    return _cache[key]


def forget() -> None:
    """Releases what the experiments have cached."""
    for d in _cache.values():
        for x in (d.test, *d.held):
            x.unpersist()
    _cache.clear()


def pairs_of(d: Data, k: int = 10, c: float = 5, keep: int = 10, queries: DataFrame | None = None) -> Pairs:
    learn = lambda q: Pairs.collect(training_pairs(d.objects, q, k, c, keep, metric=d.metric))
    if queries is not None:
        return learn(queries)
    if (k, c, keep) not in d.pairs:
        d.pairs[k, c, keep] = learn(d.train)
    return d.pairs[k, c, keep]


def family(d: Data, method: str, m: int, size: int = 48, seed: int = 1, k: int = 10, c: float = 5, width: float | None = None, **options):
    """A hash family by name. lsh takes a width of four mean deviations along a random line unless one is given."""
    if method == "lsh":
        dev = float(np.sqrt(np.trace(d.gram.matrix) / max(d.n, 1) / len(d.gram.mean)))
        return families.PStableFamily.draw(len(d.gram.mean), size, width or 4 * dev, seed)
    if method == "random":
        return families.random_planes(d.gram.mean, size, seed)
    if method == "spectral":
        return families.SpectralFamily.fit(d.objects, size)
    o = boost.BoostOptions(kind=method, size=size, m=m, k=k, c=c, **options)
    return boost.learn_family(pairs_of(d, k, c), d.gram, o)


def index(d: Data, method: str, m: int | None = None, tables: int = 20, seed: int = 1, **options) -> Index:
    m = m or plan_code_width(d.n)
    f = family(d, method, m, seed=seed, **options)
    i = build_index(d.objects, f, families.draw_layout(f.size, min(m, f.size), tables, seed), d.n, 2**m)
    i.coded = d.once()
    return i


class Stored:
    """An index written to the shared folder, the codes of all tables beside each different vector, so that timed
    searches read it and hash queries alone."""

    def __init__(self, d: Data, idx: Index):
        self.d, self.idx, self.spark = d, idx, idx.rows.sparkSession
        self.path, self.warm = scratch_path(self.spark, "index"), set()
        coded = with_codes(idx.coded, idx.family, idx.layout, idx.buckets)
        coded.write.parquet(self.path)
        self.coded = self.spark.read.schema(coded.schema).parquet(self.path)

    @property
    def bytes(self) -> int:
        """Of the index rows (ids alone), stored by table and sorted by bucket."""
        path = scratch_path(self.spark, "rows")
        self.idx.rows.repartitionByRange("table_no", "bucket").sortWithinPartitions("table_no", "bucket").write.partitionBy("table_no").parquet(path)
        n = folder_bytes(self.spark, path)
        drop_folder(self.spark, path)
        return n

    def first(self, tables: int) -> Index:
        own = self.coded if tables == len(self.idx.layout) else self.coded.select("ids", "copies", "vec", F.slice("tables", 1, tables).alias("tables"), F.slice("buckets", 1, tables).alias("buckets"))
        rows = self.idx.rows.where(F.col("table_no") < tables)
        return Index(rows, self.idx.family, self.idx.layout[:tables], self.d.n, self.idx.buckets, coded=own)

    def seconds(self, tables: int | None, k: int, probes: int = 1, queries: DataFrame | None = None) -> float:
        """Warm seconds of one search for all test queries with the first ``tables`` tables; NaN for none. The first
        search of a stored index and of a number of probes is run before it is timed, which warms later ones too."""
        if not tables:
            return float("nan")
        asked = self.d.test if queries is None else queries
        cold = probes not in self.warm
        self.warm.add(probes)
        return metrics.timed(lambda: search(self.first(tables), self.d.objects, asked, k, self.d.metric, probes), runs=1, cold=cold)

    def __enter__(self) -> Stored:
        return self

    def __exit__(self, *_) -> None:
        drop_folder(self.spark, self.path)


def least_tables(points: DataFrame, level: float) -> tuple[int | None, float]:
    """(tables, check rate) where a curve first reaches a recall."""
    r = points.where(F.col("recall") >= level).orderBy("tables").limit(1).collect()
    return (r[0]["tables"], r[0]["check_rate"]) if r else (None, float("nan"))


def curve(d: Data, idx: Index, truth: DataFrame, k: int, probes: int = 1) -> DataFrame:
    return metrics.tally_curve(facts(d, idx, truth, probes), truth.select("qid").distinct().count(), k, d.n, len(idx.layout))


def facts(d: Data, idx: Index, truth: DataFrame, probes: int = 1) -> DataFrame:
    """What collides with the test queries, counted where the objects are read."""
    return tally(idx, coded_objects(idx, d.objects, KEEP), d.test, truth, probes)


def _frame(spark: SparkSession, rows: list[dict]) -> DataFrame:
    import pandas as pd

    return spark.createDataFrame(pd.DataFrame(rows))


def bucket_balance(spark, sf_dir, sets=("skew", "corr"), methods=METHODS, tables=4) -> DataFrame:
    """W-0: share of the fullest hundredth of all buckets, empties, Gini."""
    out = None
    for s in sets:
        d = data(spark, sf_dir, s)
        for m in methods:
            idx = index(d, m, tables=tables)
            r = metrics.bucket_report(idx.rows, 2 ** len(idx.layout[0])).withColumns({"data": F.lit(s), "method": F.lit(m)})
            out = r if out is None else out.unionByName(r)
    return out


def overall(spark, sf_dir, sets=("skew", "orth", "simplex"), methods=METHODS, levels=None, k=10, tables=40) -> DataFrame:
    """W-1: tables, candidates, error ratio and warm search time from a stored index at three recalls."""
    want = levels or {"skew": (0.94, 0.90, 0.86), "corr": (0.94, 0.90, 0.86), "orth": (0.96, 0.92, 0.88), "simplex": (0.95, 0.91, 0.87)}
    rows, stored = [], {}
    for s in sets:
        d = data(spark, sf_dir, s)
        truth = d.truth(k).persist()
        for m in methods:
            idx = index(d, m, tables=tables)
            points, timed = {r["tables"]: r.asDict() for r in curve(d, idx, truth, k).collect()}, {}
            for level in want[s]:
                need = min((t for t, r in points.items() if r["recall"] >= level), default=None)
                row = {"data": s, "method": m, "level": level, "tables": float(need or "nan"), "check_rate": points[need]["check_rate"] if need else float("nan"), "seconds": float("nan"), "error_ratio": float("nan")}
                if need:
                    if (m, s) not in stored:
                        stored[m, s] = Stored(d, idx)
                    if need not in timed:  # levels may need the same tables
                        answer = search(stored[m, s].first(need), d.objects, d.test, k, d.metric)
                        timed[need] = stored[m, s].seconds(need, k), metrics.error_ratio(answer, truth, k).agg(F.avg("ratio")).first()[0] or float("nan")
                    row["seconds"], row["error_ratio"] = timed[need]
                rows.append(row)
            if (m, s) in stored:
                drop_folder(spark, stored.pop((m, s)).path)
        truth.unpersist()
    return _frame(spark, rows)


def recall_curves(spark, sf_dir, sets=("skew",), methods=METHODS, k=10, tables=40) -> DataFrame:
    """W-2: recall, candidates, duplicates and, at a quarter, half and all of the tables, seconds."""
    rows = []
    for s in sets:
        d = data(spark, sf_dir, s)
        truth = d.truth(k).persist()
        for m in methods:
            with Stored(d, index(d, m, tables=tables)) as stored:
                for r in curve(d, stored.first(tables), truth, k).collect():
                    timed = r["tables"] in (tables // 4, tables // 2, tables)
                    rows.append({"data": s, "method": m, **r.asDict(), "seconds": stored.seconds(r["tables"], k) if timed else float("nan")})
        truth.unpersist()
    return _frame(spark, rows)


def bucket_distribution(spark, sf_dir, sets=("skew", "orth", "simplex"), methods=("lsh", "pairwise", "budgeted"), tables=4) -> DataFrame:
    """W-3: points in the fullest 1, 5, 10, 25 and 50 % of all buckets, and points checked for each query and table."""
    from pyspark.sql import Window

    out = None
    for s in sets:
        d = data(spark, sf_dir, s)
        for m in methods:
            idx = index(d, m, tables=tables)
            all_ = 2 ** len(idx.layout[0])
            sizes = idx.rows.groupBy("table_no", "bucket").agg(F.count("*").alias("n"))
            placed = sizes.withColumn("place", F.row_number().over(Window.partitionBy("table_no").orderBy(F.desc("n"), "bucket")))  # a row a bucket
            shares = [(F.sum(F.when(F.col("place") <= max(1, all_ * p // 100), F.col("n")).otherwise(0)) / F.sum("n")).alias(f"top{p}") for p in (1, 5, 10, 25, 50)]
            checked = (F.sum(F.col("n") * F.col("n")) / F.sum("n")).alias("checked_per_table")
            r = placed.agg(*shares, checked).select(F.lit(s).alias("data"), F.lit(m).alias("method"), "*")
            out = r if out is None else out.union(r)
    return out


def tables_by_recall(spark, sf_dir, sets=("skew", "orth", "simplex"), methods=METHODS, levels=(0.5, 0.7, 0.8, 0.9), k=10, tables=40) -> DataFrame:
    """W-4: the least tables that reach each recall."""
    rows = []
    for s in sets:
        d = data(spark, sf_dir, s)
        truth = d.truth(k).persist()
        for m in methods:
            points = curve(d, index(d, m, tables=tables), truth, k).persist()
            for level in levels:
                need, rate = least_tables(points, level)
                rows.append({"data": s, "method": m, "level": level, "tables": float(need or "nan"), "check_rate": rate})
            points.unpersist()
        truth.unpersist()
    return _frame(spark, rows)


def query_distributions(spark, sf_dir, name="orth", methods=METHODS, k=10, tables=20) -> DataFrame:
    """W-5: recall, candidates and seconds for queries from dense, sparse and all regions."""
    d = data(spark, sf_dir, name)
    truth = d.truth(k).persist()
    bands = density_bands(truth)
    bands = bands.select("qid", "band").union(bands.select("qid", F.lit("original").alias("band")))
    rows = []
    for m in methods:
        with Stored(d, index(d, m, tables=tables)) as stored:
            per = metrics.tally_report(facts(d, stored.first(tables), truth), truth, k, d.n).persist()
            for r in per.join(bands, "qid").groupBy("band").agg(F.count("*").alias("queries"), F.avg("recall").alias("recall"), F.avg("checked").alias("checked")).collect():
                own = d.test.join(bands.where(F.col("band") == r["band"]).select("qid"), "qid").persist()
                seconds = stored.seconds(tables, k, queries=own) if r["band"] != "middle" else float("nan")
                own.unpersist()
                rows.append({"method": m, **r.asDict(), "seconds": seconds, "per_query_ms": 1000 * seconds / r["queries"]})
    return _frame(spark, rows)


def density_bands(truth: DataFrame) -> DataFrame:
    """(qid, avg_dist, band): the tenth of queries with the nearest and with the farthest neighbours."""
    from pyspark.sql import Window

    mean = truth.groupBy("qid").agg(F.avg("dist").alias("avg_dist"))
    tile = F.ntile(10).over(Window.orderBy(F.round("avg_dist", 9), "qid"))  # one row a query
    return mean.withColumn("t", tile).withColumn("band", F.when(F.col("t") == 1, "dense").when(F.col("t") == 10, "sparse").otherwise("middle")).drop("t")


def replicated(objects: DataFrame, copies: int = 10) -> DataFrame:
    """Each object as many new ones with ids of their own."""
    return objects.select(F.explode(F.sequence(F.lit(0), F.lit(copies - 1))).alias("j"), "id", "vec").select((F.col("id") * copies + F.col("j")).alias("id"), "vec")


def indexing_time(spark, sf_dir, name="skew", methods=METHODS, tables=10, copies=10) -> DataFrame:
    """W-6: seconds to get the family and to hash the points, once and with every point repeated."""
    d, rows = data(spark, sf_dir, name), []
    m = plan_code_width(d.n)
    for method in methods:
        t = time.perf_counter()
        f = family(d, method, m)
        learned = time.perf_counter() - t
        layout = families.draw_layout(f.size, min(m, f.size), tables)
        times = []
        for objects in (d.objects, replicated(d.objects, copies)):
            t = time.perf_counter()
            measure(build_index(objects, f, layout, d.n, 2**m).rows)
            times.append(time.perf_counter() - t)
        rows.append({"method": method, "family_s": learned, "hash_s": times[0], "hash_more_s": times[1], "growth": (learned + times[1]) / (learned + times[0])})
    return _frame(spark, rows)


def precision_recall(spark, sf_dir, name="orth", methods=("lsh", "pairwise", "budgeted", "spectral", "embedding"), widths=(4, 6, 8), k=10, tables=20) -> DataFrame:
    """W-7: recall against precision and check rate, code width varied; the embedding by candidate counts."""
    d, rows = data(spark, sf_dir, name), []
    truth = d.truth(k).persist()
    for method in methods:
        if method == "embedding":
            _, sample = collect_vectors(d.train.select(F.col("qid").alias("id"), F.col("qvec").alias("vec")))
            model = QuerySensitiveEmbedding.fit(sample, training_triples(pairs_of(d)))
            found = model.candidates(d.objects, d.test, max(k, d.n // 10)).persist()
            for share in (0.01, 0.03, 0.1):
                r = metrics.precision_report(found.where(F.col("rank") <= max(k, int(d.n * share))), truth, k, d.n).agg(F.avg("recall"), F.avg("precision"), F.avg("check_rate")).first()
                rows.append({"method": method, "m": 0, "recall": r[0], "precision": r[1], "check_rate": r[2]})
            continue
        for m in widths:
            r = metrics.tally_report(facts(d, index(d, method, m, tables), truth), truth, k, d.n).agg(F.avg("recall"), F.avg("precision"), F.avg("check_rate")).first()
            rows.append({"method": method, "m": m, "recall": r[0] or 0.0, "precision": r[1] or 0.0, "check_rate": r[2] or 0.0})
    return _frame(spark, rows)


def sample_rates(spark, sf_dir, name="skew", rates=(0.002, 0.005, 0.01, 0.05), kinds=("pairwise", "budgeted"), k=10, limit=0.005) -> DataFrame:
    """W-8: near share at a bounded far share, on training and test pairs, and seconds, by the share of the objects
    that are training queries (at least five, and TRAINING at most)."""
    d, rows = data(spark, sf_dir, name), []
    test = Pairs.collect(training_pairs(d.objects, d.test, k, metric=d.metric))
    for count in sorted({min(TRAINING, max(5, round(r * d.n))) for r in rates}):
        queries = d.train.orderBy(F.xxhash64("qid"), "qid").limit(count)
        t = time.perf_counter()
        train = pairs_of(d, k, queries=queries)
        for kind in kinds:
            f = boost.learn_family(train, d.gram, boost.BoostOptions(kind=kind, size=48, k=k, m=plan_code_width(d.n)))
            took = time.perf_counter() - t
            for part, p in (("train", train), ("test", test)):
                r = boost.pair_shares(p, f)
                pa_, m = metrics.best_near_share(r[p.y > 0].tolist(), r[p.y < 0].tolist(), limit)
                rows.append({"queries": count, "kind": kind, "part": part, "pa": pa_, "m": m, "seconds": took})
    return _frame(spark, rows)


def indexing_by_rate(spark, sf_dir, **grid) -> DataFrame:
    """W-9: seconds to learn a family by the number of training queries."""
    return sample_rates(spark, sf_dir, **grid).where("part = 'train'").select("queries", "kind", "seconds")


def k_grid(spark, sf_dir, name="orth", ks=(5, 10, 20, 40), tables=40, method="budgeted") -> DataFrame:
    """W-10: recall by k and number of tables."""
    d = data(spark, sf_dir, name)
    idx = index(d, method, tables=tables)
    truth = d.truth(max(ks)).persist()
    got, queries, out = facts(d, idx, truth).persist(), truth.select("qid").distinct().count(), None
    d.held += [truth, got]
    for k in ks:
        r = metrics.tally_curve(got, queries, k, d.n, tables).where(F.col("tables").isin(5, 10, 20, 40)).withColumn("k", F.lit(k))
        out = r if out is None else out.unionByName(r)
    return out


def c_grid(spark, sf_dir, name="skew", cs=(2.0, 5.0, 10.0), ks=(10, 20), tables=40, level=0.9, method="budgeted") -> DataFrame:
    """W-11: candidates and seconds at a fixed recall by c, for each k."""
    d, rows = data(spark, sf_dir, name), []
    for k in ks:
        truth = d.truth(k).persist()
        for c in cs:
            with Stored(d, index(d, method, tables=tables, k=k, c=c)) as stored:
                need, rate = least_tables(curve(d, stored.first(tables), truth, k), level)
                rows.append({"k": k, "c": c, "ck": c * k, "tables": float(need or "nan"), "check_rate": rate, "seconds": stored.seconds(need, k)})
    return _frame(spark, rows)


def learn_query_k(spark, sf_dir, name="skew", learn=(5, 10, 20), serve=(5, 10, 20), tables=20, method="budgeted") -> DataFrame:
    """W-12: recall for each k of learning and of serving."""
    d, rows = data(spark, sf_dir, name), []
    truth = d.truth(max(serve)).persist()
    for kl in learn:
        hits = facts(d, index(d, method, tables=tables, k=kl), truth).persist()
        for ks in serve:
            r = metrics.tally_report(hits, truth, ks, d.n).agg(F.avg("recall"), F.avg("check_rate")).first()
            rows.append({"k_learn": kl, "k_query": ks, "recall": r[0], "check_rate": r[1]})
        hits.unpersist()
    return _frame(spark, rows)


def space_time(spark, sf_dir, name="skew", widths=(4, 6, 8), tables=60, k=10, level=0.96, method="budgeted") -> DataFrame:
    """W-13: for each width the tables that reach the recall, what they check, seconds, and bytes of the stored index
    beside those of the vectors."""
    d, rows = data(spark, sf_dir, name), []
    truth = d.truth(k).persist()
    for m in widths:
        with Stored(d, index(d, method, m, tables)) as stored:
            need, rate = least_tables(curve(d, stored.first(tables), truth, k), level)
            rows.append({"m": m, "tables": float(need or "nan"), "check_rate": rate, "seconds": stored.seconds(need, k), "index_bytes": stored.bytes * (need / tables if need else float("nan")), "vector_bytes": float(d.n * len(d.gram.mean) * 8)})
    return _frame(spark, rows)


def multi_probe(spark, sf_dir, name="skew", methods=METHODS, probes=8, tables=40, k=10, level=0.96) -> DataFrame:
    """W-14: tables, candidates and seconds at a recall, with and without probing of neighbour buckets."""
    d, rows = data(spark, sf_dir, name), []
    truth = d.truth(k).persist()
    for method in methods:
        with Stored(d, index(d, method, tables=tables)) as stored:
            for p in (1, probes):
                need, rate = least_tables(curve(d, stored.first(tables), truth, k, p), level)
                rows.append({"method": method, "probes": p, "tables": float(need or "nan"), "check_rate": rate, "seconds": stored.seconds(need, k, p)})
    return _frame(spark, rows)


def drift(spark, sf_dir, name="orth", share=20, shift=0.3, kind="pairwise") -> DataFrame:
    """W-15: one of ``share`` objects is moved; total weight before and after at most one swap."""
    d = data(spark, sf_dir, name)
    moved = d.objects.withColumn("vec", F.when(F.pmod(F.col("id"), F.lit(share)) == 0, F.transform("vec", lambda x: x + shift)).otherwise(F.col("vec"))).persist()
    f = family(d, kind, plan_code_width(d.n))
    o = boost.BoostOptions(kind=kind, size=f.size, k=10, m=plan_code_width(d.n))
    g = gram(moved)
    p = Pairs.collect(training_pairs(moved, d.train, 10, metric=d.metric))
    new, swapped = boost.refresh_family(f, p, g, o)
    total = lambda x: float(boost.weigh(boost.pair_shares(p, x), x.size, p.y, p.q, g.n, o).sum())
    return _frame(spark, [{"changed": 1 / share, "refresh": boost.should_refresh(d.n // share, d.n), "swaps": len(swapped), "before": total(f), "after": total(new)}])


def check_accounting(spark) -> DataFrame:
    """W-16: 2000 candidates that hold all 20 neighbours of a million points."""
    return spark.sql("SELECT 2000 AS candidates, 20 / 2000.0D AS precision, 2000 / 1000000.0D AS check_rate, 1.0D * 20 / (20 / 2000.0D) AS recall_times_k_over_precision")


def ablations(spark, sf_dir, name="skew", tables=20, k=10) -> DataFrame:
    """W-17: the choices that the formulas leave open, at equal layout."""
    d, rows = data(spark, sf_dir, name), []
    truth = d.truth(k).persist()
    kinds = {
        "budgeted": ("budgeted", {}), "budgeted, printed sign": ("budgeted", {"sign": "printed"}), "budgeted, printed form": ("budgeted", {"form": "printed"}), "budgeted, mean1": ("budgeted", {"slope_scale": "mean1"}),
        "pairwise": ("pairwise", {}), "no boosting": ("pairwise", {"alpha": 1.0}), "random": ("random", {}),
    }
    for label, (method, options) in kinds.items():
        r = metrics.tally_report(facts(d, index(d, method, tables=tables, **options), truth), truth, k, d.n).agg(F.avg("recall"), F.avg("check_rate")).first()
        rows.append({"variant": label, "recall": r[0], "check_rate": r[1]})
    return _frame(spark, rows)


def tune(d: Data, grid: list[dict], target: float = 0.9, k: int = 10, tables: int = 40) -> list[dict]:
    """Candidates at the target recall on half of the test queries, for each setting (method, m, alpha, p1, p2, c,
    ...); settings that miss the target come last. The other half stays for the report."""
    half = d.test.where(F.pmod(F.xxhash64("qid"), F.lit(2)) == 0)
    part = Data(d.name, d.metric, d.objects, half, d.train, d.n, d.gram, d.pairs, parts=d.parts)
    part.distinct = d.once()
    truth = part.truth(k).persist()
    out = []
    for g in grid:
        idx = index(d, g["method"], g.get("m"), tables, **{k: v for k, v in g.items() if k not in ("method", "m")})
        points = curve(part, idx, truth, k).where(F.col("recall") >= target).orderBy("tables").limit(1).collect()
        out.append({**g, "tables": points[0]["tables"] if points else None, "check_rate": points[0]["check_rate"] if points else float("inf")})
    return sorted(out, key=lambda r: r["check_rate"])


WORKLOADS = {
    "W-0": bucket_balance, "W-1": overall, "W-2": recall_curves, "W-3": bucket_distribution, "W-4": tables_by_recall, "W-5": query_distributions, "W-6": indexing_time, "W-7": precision_recall, "W-8": sample_rates, "W-9": indexing_by_rate,
    "W-10": k_grid, "W-11": c_grid, "W-12": learn_query_k, "W-13": space_time, "W-14": multi_probe, "W-15": drift, "W-16": lambda spark, sf_dir: check_accounting(spark), "W-17": ablations,
}


def run(number: str, spark: SparkSession, sf_dir: str, **grid) -> DataFrame:
    return WORKLOADS[number](spark, sf_dir, **grid)
