"""URL filter rules as a sort-merge range join, with DataFrame functions only.

A host is written as a key of its labels in reverse, each followed by a dot: ``example.net`` is
``net.example.``. All hosts under a rule's host then lie in one interval of keys, from ``net.`` to
below ``net/`` (the slash follows the dot in byte order). Intervals of rule hosts are nested or apart,
so one sorted sweep with a stack of the rules that are active serves all urls: an interval's start
pushes its rules, its end restores the stack below. Every event row carries the stack that holds from
it on, and a running ``last`` hands it to the urls that follow.

The sweep runs once per salt: urls are salted by their id and the events repeated per salt, so that a
host with most of the urls is shared out evenly and nothing but the small rule table is replicated.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
RULE_SCHEMA = "host string, path string, verdict string"


def host_of(url: Column) -> Column:
    """After the first ``://`` up to a slash, question mark, hash sign or the end; A-Z in lower case."""
    return F.translate(F.regexp_extract(F.coalesce(url, F.lit("")), r"(?s)^.*?://([^/?#]*)", 1), UPPER, LOWER)


def path_of(url: Column) -> Column:
    return F.regexp_extract(F.coalesce(url, F.lit("")), r"(?s)^.*?://[^/?#]*([^?#]*)", 1)


def host_key(host: Column) -> Column:
    return F.concat(F.array_join(F.reverse(F.split(host, r"\.")), "."), F.lit("."))


def events_of(rules: DataFrame) -> DataFrame:
    """(key, kind, stack): kind 0 ends an interval, 1 starts one; stack: the rules active from there on.

    The least null-free form of the rules is used: a null host or path is empty; equal (host, path)
    keep the least verdict. The rule table must be small: the nesting is found by a join with itself.
    """
    own = rules.select(F.translate(F.coalesce("host", F.lit("")), UPPER, LOWER).alias("host"), F.coalesce("path", F.lit("")).alias("path"), "verdict").groupBy("host", "path").agg(F.min("verdict").alias("verdict"))
    own = own.select(host_key(F.col("host")).alias("k"), F.struct((F.length("host") + F.length("path")).alias("size"), F.length("host").alias("host_size"), F.concat("host", "path").alias("rule"), "path", "verdict").alias("r"))
    nodes = own.groupBy("k").agg(F.collect_list("r").alias("rs"))
    # all prefixes of a key that are keys themselves: an equi-join on the prefixes, one for each label
    parts = F.split(F.expr("substring(k, 1, length(k) - 1)"), r"\.")
    above = nodes.select("k", F.explode(F.transform(F.sequence(F.lit(1), F.size(parts)), lambda n: F.concat(F.array_join(F.slice(parts, F.lit(1), n), "."), F.lit(".")))).alias("up"))
    up = nodes.select(F.col("k").alias("up"), F.col("rs").alias("up_rs"))
    chain = above.join(up, "up").groupBy("k").agg(F.array_sort(F.flatten(F.collect_list("up_rs"))).alias("stack"), F.array_sort(F.flatten(F.collect_list(F.when(F.col("up") != F.col("k"), F.col("up_rs"))))).alias("below"))
    start = chain.select(F.col("k").alias("key"), F.lit(1).alias("kind"), F.length("k").alias("depth"), "stack")
    end = chain.select(F.expr("concat(substring(k, 1, length(k) - 1), '/')").alias("key"), F.lit(0).alias("kind"), (-F.length("k")).alias("depth"), F.col("below").alias("stack"))
    return start.union(end)


def judge(urls: DataFrame, rules: DataFrame, default: str = "allow", url_col: str = "url", salt: Column | None = None, salts: int | None = None) -> DataFrame:
    """``urls`` with columns host, path, rule and verdict added (existing ones of these names are replaced).

    A rule fits its host and all subdomains of it where the url's path starts with the rule's path; the
    longest rule (host and path together) wins, of equals the one with the longer host. No rule: rule is
    null, verdict is ``default``. A null url, or one without ``://``, has an empty host and path. An empty
    host fits no rule but one with an empty host and path; repeated rows are judged one by one.
    """
    spark = urls.sparkSession
    salts = salts or 8 * int(spark.conf.get("spark.sql.shuffle.partitions", "200"))
    keep = [c for c in urls.columns if c not in ("host", "path", "rule", "verdict")]
    url = F.col(f"`{url_col}`")
    # the pseudo-salt depends on the row alone: a recomputed task deals its rows out alike
    salt = F.pmod(F.xxhash64(url) if salt is None else salt, F.lit(salts)).cast("int")
    events = events_of(rules)
    ev = events.select(F.explode(F.sequence(F.lit(0), F.lit(salts - 1))).alias("__salt"), F.col("key").alias("__key"), F.col("kind").alias("__kind"), F.col("depth").alias("__depth"), F.col("stack").alias("__stack"))
    rows = urls.select(F.struct(*[F.col(f"`{c}`") for c in keep]).alias("__row"), host_of(url).alias("__host"), path_of(url).alias("__path"), salt.alias("__salt"))
    rows = rows.withColumns({"__key": host_key(F.col("__host")), "__kind": F.lit(2), "__depth": F.lit(0)})
    both = rows.unionByName(ev, allowMissingColumns=True)
    sweep = Window.partitionBy("__salt").orderBy("__key", "__kind", "__depth").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    active = both.withColumn("__active", F.last("__stack", ignorenulls=True).over(sweep)).where("__kind = 2")
    best = F.array_max(F.filter("__active", lambda r: F.startswith(F.col("__path"), r["path"])))
    judged = active.select("__row", "__host", "__path", best.alias("__best"))
    return judged.select(*[F.col("__row")[c].alias(c) for c in keep], F.col("__host").alias("host"), F.col("__path").alias("path"), F.col("__best")["rule"].alias("rule"), F.coalesce(F.col("__best")["verdict"], F.lit(default)).alias("verdict"))


def rule_table(spark: SparkSession, rules: list[tuple[str, str, str]]) -> DataFrame:
    """A rule table from (host, path, verdict) literals, without a Python task."""
    return spark.sql("SELECT * FROM VALUES " + ", ".join("(" + ", ".join(f"'{x}'" for x in r) + ")" for r in rules) + " AS t(host, path, verdict)")
