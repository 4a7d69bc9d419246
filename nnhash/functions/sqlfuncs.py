"""SQL names for distances, codes and hit shares; grouped aggregates; table functions for codes and probes."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.functions import udtf

from .distance import dist_udf


@F.pandas_udf(T.DoubleType())
def nn_hit_share(a: pd.Series, b: pd.Series, planes: pd.Series) -> pd.Series:
    x = (a.to_numpy(np.int64) ^ b.to_numpy(np.int64)).view(np.uint64)
    return pd.Series(1 - np.bitwise_count(x) / planes.to_numpy(float))


@F.pandas_udf(T.ArrayType(T.DoubleType()))
def nn_gram(v: pd.Series) -> np.ndarray:
    """Flattened sum of outer products of a group's vectors."""
    x = np.stack(v.to_numpy())
    return (x.T @ x).ravel().tolist()


@F.pandas_udf(T.DoubleType())
def nn_recall(hit: pd.Series, k: pd.Series) -> float:
    return float(hit.sum() / k.iloc[0])


@F.pandas_udf(T.LongType())
def nn_code(sig: pd.Series, planes: pd.Series) -> pd.Series:
    """The bucket that the given planes' bits of a signature make."""
    s = sig.to_numpy(np.int64)
    out = np.zeros(len(s), np.int64)
    for i, p in enumerate(planes):
        for j in p:
            out[i] = out[i] * 2 + (int(s[i]) >> int(j) & 1)
    return pd.Series(out)


@udtf(returnType=T.StructType([T.StructField("probe_no", T.IntegerType()), T.StructField("bucket", T.LongType())]))
class NnProbe:
    """Buckets of a query in one table by its margins: its own first, then the ones next likely."""

    def eval(self, margins: list, probes: int):
        from ..operators.search import flip_sets

        m = np.array(margins, float)
        for n, flips in enumerate(flip_sets(m**2, probes)):
            bits = (m > 0).astype(int)
            bits[list(flips)] ^= 1
            yield n, int("".join(map(str, bits)), 2)


@udtf(returnType=T.StructType([T.StructField("table_no", T.IntegerType()), T.StructField("bucket", T.LongType())]))
class NnCodes:
    """All table codes of a signature; layout: the planes of each table."""

    def eval(self, sig: int, layout: list):
        for t, planes in enumerate(layout):
            out = 0
            for p in planes:
                out = out * 2 + (sig >> p & 1)
            yield t, out


def register(spark: SparkSession) -> None:
    for name, metric in (("nn_l2", "l2"), ("nn_cos", "cosine"), ("nn_dot", "dot"), ("nn_kl", "kl"), ("nn_l1", "l1"), ("nn_js", "js")):
        spark.udf.register(name, dist_udf(metric))
    for name, fn in (("nn_hit_share", nn_hit_share), ("nn_code", nn_code), ("nn_gram", nn_gram), ("nn_recall", nn_recall)):
        spark.udf.register(name, fn)
    spark.udtf.register("nn_probe", NnProbe)
    spark.udtf.register("nn_codes", NnCodes)
