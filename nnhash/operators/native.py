"""Hit shares, boosting weights and plane solutions as column expressions, for stored signatures."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def hit_share(a: str, b: str, planes: int) -> Column:
    return 1 - F.bit_count(F.col(a).bitwiseXOR(F.col(b))) / F.lit(float(planes))


def pairwise_weight(r: Column, y: Column, t: int, alpha: float, p1: float, p2: float) -> Column:
    return F.pow(F.lit(alpha), F.when(y > 0, t * (p1 - r)).otherwise(t * (r - p2)))


def query_masses(pairs: DataFrame, n: int, ck: float, m: int, form: str = "power") -> DataFrame:
    """(qid, mass): far pairs' r**m (or r), scaled from the sampled far pairs to all objects outside the ck."""
    value = F.pow("r", F.lit(float(m))) if form == "power" else F.col("r")
    return pairs.where("y < 0").groupBy("qid").agg((F.sum(value) * (n - ck) / F.count("*")).alias("mass"))


def query_weight(mass: Column, n: int, m: int, t: int, alpha: float, p2: float, sign: str = "restored") -> Column:
    rate = F.pow(mass / n, F.lit(1.0 / m))
    return F.pow(F.lit(alpha), t * ((rate - p2) if sign == "restored" else (p2 - rate)))


def mass_slope(r: Column, m: int, t: int) -> Column:
    return F.lit(m / t) * F.pow(r, F.lit(float(m - 1)))


def solve_2d(df: DataFrame, keys: list[str]) -> DataFrame:
    """Adds a0, a1, root: the plane of a 2-by-2 problem with columns s00, s01, s11 and g00, g01, g11, in closed
    form: the smaller root of det(S - lambda G), a'Ga = 1, the larger coefficient positive."""
    a = F.col("g00") * F.col("g11") - F.col("g01") * F.col("g01")
    b = -(F.col("s00") * F.col("g11") + F.col("s11") * F.col("g00") - 2 * F.col("s01") * F.col("g01"))
    c = F.col("s00") * F.col("s11") - F.col("s01") * F.col("s01")
    d = df.withColumn("root", (-b - F.sqrt(b * b - 4 * a * c)) / (2 * a))
    d = d.withColumns({"u0": -(F.col("s01") - F.col("root") * F.col("g01")), "u1": F.col("s00") - F.col("root") * F.col("g00")})
    norm = F.sqrt(F.col("u0") * F.col("u0") * F.col("g00") + 2 * F.col("u0") * F.col("u1") * F.col("g01") + F.col("u1") * F.col("u1") * F.col("g11"))
    sign = F.signum(F.when(F.abs("u0") >= F.abs("u1"), F.col("u0")).otherwise(F.col("u1")))
    return d.select(*keys, (F.col("u0") / norm * sign).alias("a0"), (F.col("u1") / norm * sign).alias("a1"), "root")


def tables_needed(delta: Column, near: Column) -> Column:
    """``theory.tables_needed`` for chances between 0 and 1."""
    return F.ceil(F.log(1 - delta) / F.log(1 - near) - 1e-12).cast("int")


def code_width(n: Column) -> Column:
    """``theory.plan_code_width`` with its usual target."""
    target = F.least(F.lit(500.0), F.greatest(F.lit(8.0), n / 64))
    return F.greatest(F.lit(1), F.round(F.log2(F.greatest(F.lit(2.0), n / target))).cast("int"))
