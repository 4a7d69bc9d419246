"""Feature recipes: given tables to (id, vec ARRAY<DOUBLE>), scaling, projections and checks."""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

LETTERS = "abcdefghijklmnopqrstuvwxyz "


def _flag(col: str, value: str) -> Column:
    return (F.col(col) == value).cast("double")


def embedding_vectors(embeddings: DataFrame) -> DataFrame:
    return embeddings.select(F.col("vec_id").alias("id"), F.col("embedding").cast("array<double>").alias("vec"))


def lineitem_columns(lineitem: DataFrame, key: Column | None = None) -> DataFrame:
    """The pricing vector with its correlated parts: net, gross; the order key stays for splits."""
    net = F.col("l_extendedprice") * (1 - F.col("l_discount"))
    day = F.datediff(F.col("l_shipdate").cast("date"), F.lit("1992-01-01").cast("date")).cast("double")
    vec = F.array("l_quantity", F.col("l_extendedprice") / 1000, net / 1000, net * (1 + F.col("l_tax")) / 1000, F.col("l_discount") * 100, F.col("l_tax") * 100, day / 100, _flag("l_returnflag", "A"), _flag("l_returnflag", "R"), _flag("l_linestatus", "F"), F.col("l_linenumber").cast("double"))
    # rows have no key of their own: a hash of all that tells them apart
    key = key if key is not None else F.xxhash64("l_orderkey", "l_partkey", "l_suppkey", "l_linenumber", "l_extendedprice")
    return lineitem.select(key.alias("id"), vec.alias("vec"), "l_orderkey")


def lineitem_vectors(lineitem: DataFrame, scaled: bool = True) -> DataFrame:
    df = lineitem_columns(lineitem).select("id", "vec")
    return standardise(df)[0] if scaled else df


def customer_columns(orders: DataFrame) -> DataFrame:
    """Order profile of each customer: count, total, mean, extremes and spread of prices, shares, recency."""
    day = F.datediff(F.col("o_orderdate").cast("date"), F.lit("1992-01-01").cast("date"))
    p = orders.groupBy(F.col("o_custkey").alias("id")).agg(
        F.count("*").cast("double").alias("n"), F.sum("o_totalprice").alias("total"), F.avg("o_totalprice").alias("mean"), F.max("o_totalprice").alias("top"), F.min("o_totalprice").alias("low"),
        F.coalesce(F.stddev_pop("o_totalprice"), F.lit(0.0)).alias("spread"), F.avg(_flag("o_orderstatus", "F")).alias("share_f"), F.avg(F.col("o_orderpriority").startswith("1").cast("double")).alias("share_urgent"), F.max(day).cast("double").alias("last_day"),
    )
    return p.select("id", F.array(*[c for c in p.columns if c != "id"]).alias("vec"))


def customer_vectors(orders: DataFrame, scaled: bool = True) -> DataFrame:
    df = customer_columns(orders)
    return standardise(df)[0] if scaled else df


def letter_shares(df: DataFrame, text_col: str, id_col: str, smoothing: float = 1.0) -> DataFrame:
    """Shares of 26 letters and the space of the lower-cased text, smoothed, summing to 1."""
    low = F.lower(F.coalesce(F.col(text_col), F.lit("")))
    counts = F.array(*[(F.length(low) - F.length(F.replace(low, F.lit(c), F.lit("")))).cast("double") + smoothing for c in LETTERS])
    counted = df.select(F.col(id_col).cast("long").alias("id"), counts.alias("c"))
    total = F.aggregate("c", F.lit(0.0), lambda s, x: s + x)
    return counted.withColumn("t", total).select("id", F.transform("c", lambda x: x / F.col("t")).alias("vec"))


def event_columns(events: DataFrame) -> DataFrame:
    """value, the number in the JSON properties, hour of day and type flags of each event."""
    kinds = [_flag("event_type", x) for x in ("click", "view", "purchase")]
    return events.select(F.col("event_id").alias("id"), F.array(F.col("value"), F.coalesce(F.get_json_object("props", "$.k").cast("double"), F.lit(0.0)), F.hour("ts").cast("double"), *kinds).alias("vec"))


def topic_vectors(df: DataFrame, k: int = 10, seed: int = 1, text_col: str = "text", id_col: str = "doc_id", vocabulary: int = 2000) -> DataFrame:
    """Topic shares by the library's LDA, as simplex vectors."""
    from pyspark.ml.clustering import LDA
    from pyspark.ml.feature import CountVectorizer
    from pyspark.ml.functions import vector_to_array

    words = df.select(F.col(id_col).alias("id"), F.split(F.lower(F.coalesce(F.col(text_col), F.lit(""))), r"[^\p{L}]+").alias("words"))
    counts = CountVectorizer(inputCol="words", outputCol="features", vocabSize=vocabulary, minDF=2.0).fit(words).transform(words)
    model = LDA(k=k, maxIter=5, seed=seed, featuresCol="features").fit(counts)
    return to_simplex(model.transform(counts).select("id", vector_to_array("topicDistribution").alias("vec")), 1e-6)


@dataclass
class Scaling:
    mean: list[float]
    dev: list[float]

    def apply(self, df: DataFrame) -> DataFrame:
        m, s = (F.array(*[F.lit(float(x)) for x in v]) for v in (self.mean, self.dev))
        return df.withColumn("vec", F.zip_with(F.zip_with("vec", m, lambda a, b: a - b), s, lambda a, b: a / b))


def fit_scaling(df: DataFrame) -> Scaling:
    """Means and deviations by one aggregation; a constant column keeps deviation 1."""
    d = len(df.first()["vec"])
    row = df.agg(*[F.avg(F.col("vec")[i]).alias(f"m{i}") for i in range(d)], *[F.stddev_pop(F.col("vec")[i]).alias(f"s{i}") for i in range(d)]).first()
    return Scaling([row[f"m{i}"] for i in range(d)], [row[f"s{i}"] or 1.0 for i in range(d)])


def standardise(df: DataFrame) -> tuple[DataFrame, Scaling]:
    s = fit_scaling(df)
    return s.apply(df), s


def to_simplex(df: DataFrame, eps: float = 1e-9) -> DataFrame:
    total = F.aggregate("vec", F.lit(0.0), lambda s, x: s + x + eps)
    return df.withColumn("__t", total).withColumn("vec", F.transform("vec", lambda x: (x + eps) / F.col("__t"))).drop("__t")


@dataclass
class Projection:
    mean: np.ndarray
    axes: np.ndarray  # (dims, d)
    eigenvalues: np.ndarray  # all, descending

    def apply(self, df: DataFrame) -> DataFrame:
        from ..operators.blocks import map_vectors

        mean, axes = self.mean, self.axes
        return map_vectors(df, lambda x: (x - mean) @ axes.T)


def pca(df: DataFrame, dims: int) -> tuple[DataFrame, Projection]:
    """Principal axes from the one-pass Gram matrix; signs made canonical."""
    from ..operators.gram import gram

    g = gram(df)
    values, vectors = np.linalg.eigh(g.matrix / g.n)
    order = np.argsort(-values)
    axes = vectors[:, order[:dims]].T
    axes = axes * np.sign(axes[np.arange(len(axes)), np.abs(axes).argmax(1)])[:, None]
    p = Projection(g.mean, axes, values[order])
    return p.apply(df), p


def validate_vectors(df: DataFrame, metric: str = "l2") -> int:
    """The common dimension; raises on null, ragged or non-finite vectors, and for KL on shares that are negative
    or do not sum to 1."""
    bad = F.col("vec").isNull() | F.exists("vec", lambda x: x.isNull() | F.isnan(x) | (F.abs(x) == float("inf")))
    if metric.startswith("kl") or metric == "js":
        bad = bad | F.exists("vec", lambda x: x < 0) | (F.abs(F.aggregate("vec", F.lit(0.0), lambda s, x: s + x) - 1) > 1e-6)
    row = df.agg(F.min(F.size("vec")).alias("lo"), F.max(F.size("vec")).alias("hi"), F.sum(F.coalesce(bad, F.lit(True)).cast("long")).alias("bad")).first()
    if row["bad"] or row["lo"] != row["hi"]:
        raise ValueError(f"{row['bad']} bad vectors, dimensions {row['lo']} to {row['hi']}")
    return row["lo"] or 0
