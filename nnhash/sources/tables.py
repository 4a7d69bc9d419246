"""Readers and sinks: the given tables, vectors in several formats, families, indexes and results."""

from __future__ import annotations

import json
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

SCHEMAS = {
    "embeddings": "vec_id BIGINT, embedding ARRAY<FLOAT>, label INT",
    "lineitem": "l_orderkey BIGINT, l_partkey BIGINT, l_suppkey BIGINT, l_linenumber INT, l_quantity DOUBLE, l_extendedprice DOUBLE, l_discount DOUBLE, l_tax DOUBLE, l_returnflag STRING, l_linestatus STRING, l_shipdate TIMESTAMP_NTZ",
    "orders": "o_orderkey BIGINT, o_custkey BIGINT, o_orderstatus STRING, o_totalprice DOUBLE, o_orderdate TIMESTAMP_NTZ, o_orderpriority STRING",
    "events": "event_id BIGINT, ts TIMESTAMP_NTZ, user_id BIGINT, event_type STRING, value DOUBLE, props STRING",
    "documents": "doc_id BIGINT, text STRING, lang STRING, source STRING, n_chars BIGINT",
    "pages": "page_id BIGINT, url STRING, html STRING",
    "conversations": "conv_id BIGINT, turn BIGINT, role STRING, text STRING",
    "benchmark": "item_id BIGINT, text STRING",
}


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """One of the given tables; schemas that matter are pinned, so no file is opened to infer them."""
    reader = spark.read.schema(SCHEMAS[name]) if name in SCHEMAS else spark.read
    return reader.parquet(f"{sf_dir}/{name}.parquet")


def load_vectors(spark: SparkSession, path: str, fmt: str = "parquet", id_col: str = "id", vec_col: str = "vec", sep: str = ",") -> DataFrame:
    """(id, vec) from parquet, orc, json (an array or its JSON text) or csv/text (numbers with ``sep`` between)."""
    if fmt in ("parquet", "orc"):
        df = spark.read.format(fmt).load(path)
        return df.select(F.col(id_col).cast("long").alias("id"), F.col(vec_col).cast("array<double>").alias("vec"))
    if fmt == "json":
        df = spark.read.schema(f"`{id_col}` BIGINT, `{vec_col}` STRING").json(path)
        return df.select(F.col(id_col).alias("id"), F.from_json(vec_col, "array<double>").alias("vec"))
    if fmt == "csv":
        df = spark.read.schema(f"`{id_col}` BIGINT, `{vec_col}` STRING").option("sep", ";").csv(path)
        return df.select(F.col(id_col).alias("id"), F.split(vec_col, sep).cast("array<double>").alias("vec"))
    if fmt == "text":
        parts = F.split("value", r"\t")
        return spark.read.text(path).select(parts[0].cast("long").alias("id"), F.split(parts[1], sep).cast("array<double>").alias("vec"))
    raise ValueError(f"unknown format {fmt}")


def vector_stream(spark: SparkSession, path: str, max_files: int = 1) -> DataFrame:
    return spark.readStream.schema("id BIGINT, vec ARRAY<DOUBLE>").option("maxFilesPerTrigger", max_files).parquet(path)


def rate_vectors(spark: SparkSession, dims: int, rows_per_second: int = 100) -> DataFrame:
    """A load-test stream of pseudo-random vectors."""
    s = spark.readStream.format("rate").option("rowsPerSecond", rows_per_second).load()
    return s.select(F.col("value").alias("id"), F.transform(F.sequence(F.lit(0), F.lit(dims - 1)), lambda i: F.pmod(F.xxhash64("value", i), F.lit(2000003)).cast("double") / 1000001.5 - 1).alias("vec"), "timestamp")


def save_clustered(df: DataFrame, path: str, key: str, parts: int | None = None) -> None:
    """Vectors range-clustered by id, so that candidate ids prune row groups by their minima and maxima."""
    (df.repartitionByRange(parts, key) if parts else df.repartitionByRange(key)).sortWithinPartitions(key).write.mode("overwrite").parquet(path)


def save_table_bucketed(df: DataFrame, name: str, key: str, buckets: int) -> None:
    """A catalogued table bucketed by key: joins on it need no exchange."""
    df.write.mode("overwrite").bucketBy(buckets, key).sortBy(key).saveAsTable(name)


def measure(df: DataFrame) -> None:
    """Runs a plan without keeping its rows, for timing."""
    df.write.format("noop").mode("overwrite").save()


def scratch_path(spark: SparkSession, label: str) -> str:
    """A new folder that driver and executors share, in spark.checkpoint.dir; a temporary one only where that is unset
    and all runs in one local process."""
    base = spark.conf.get("spark.checkpoint.dir", None)
    if not base:
        if not (spark.sparkContext.master or "").startswith(("local[", "local")) or "cluster" in spark.sparkContext.master:
            raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
        base = "file://" + tempfile.mkdtemp(prefix="nnhash-")
    return f"{base.rstrip('/')}/{label}-{uuid.uuid4().hex}"


def drop_folder(spark: SparkSession, path: str) -> None:
    p = spark._jvm.org.apache.hadoop.fs.Path(path)
    p.getFileSystem(spark._jsc.hadoopConfiguration()).delete(p, True)


def folder_bytes(spark: SparkSession, path: str) -> int:
    """Bytes under a path of any Hadoop file system."""
    p = spark._jvm.org.apache.hadoop.fs.Path(path)
    return p.getFileSystem(spark._jsc.hadoopConfiguration()).getContentSummary(p).getLength()


def write_text_file(spark: SparkSession, path: str, value: dict) -> None:
    spark.createDataFrame([(json.dumps(value),)], "value string").coalesce(1).write.mode("overwrite").text(path)


def read_text_file(spark: SparkSession, path: str) -> dict:
    return json.loads(spark.read.option("wholetext", True).text(path).first()[0])
