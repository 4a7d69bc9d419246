"""Multi-table hash indexes of ids: signatures, table codes, buckets, storage and partial rebuilds."""

from __future__ import annotations

import json
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .blocks import block_of
from .families import PlaneFamily

ROWS = "table_no int, bucket long, id long"


def _mix(h: np.ndarray) -> np.ndarray:
    h = h ^ (h >> np.uint64(31))
    h = h * np.uint64(0x9E3779B97F4A7C15)
    return h ^ (h >> np.uint64(29))


def table_codes(codes: np.ndarray, layout: list[list[int]], binary: bool, buckets: int | None) -> np.ndarray:
    """(n, tables) buckets: planes of a table as bits of a number, or integers hashed into ``buckets``."""
    out = np.empty((len(codes), len(layout)), np.int64)
    for t, planes in enumerate(layout):
        if binary:
            b = np.zeros(len(codes), np.int64)
            for p in planes:
                b = b * 2 + codes[:, p]
        else:
            h = np.zeros(len(codes), np.uint64)
            for p in planes:
                h = _mix(h * np.uint64(0x100000001B3) + codes[:, p].astype(np.uint64))
            b = (h % np.uint64(buckets or 2000)).astype(np.int64)
        out[:, t] = b
    return out


def signatures(objects: DataFrame, family) -> DataFrame:
    """(id, sig): the pool's bits of each object as one BIGINT (at most 63 planes), or as ARRAY<BIGINT> of 62 each."""
    one = family.size <= 63

    def of(batches):
        for b in batches:
            if not b.num_rows:
                continue
            bits = family.codes(block_of(b.column(1)))
            words = [bits[:, s : s + (63 if one else 62)] for s in range(0, bits.shape[1], 63 if one else 62)]
            packed = np.stack([(w << np.arange(w.shape[1])).sum(1) for w in words], axis=1)
            sig = pa.array(packed[:, 0]) if one else pa.array(packed.tolist(), pa.list_(pa.int64()))
            yield pa.RecordBatch.from_arrays([b.column(0), sig], ["id", "sig"])

    return objects.select("id", "vec").mapInArrow(of, "id long, sig long" if one else "id long, sig array<long>")


def bucket_expr(sig: Column, planes: list[int]) -> Column:
    """A table's bucket from a BIGINT signature, inside code generation."""
    out = F.lit(0).cast("long")
    for p in planes:
        out = out * 2 + F.shiftright(sig, p).bitwiseAND(F.lit(1).cast("long"))
    return out


def rows_from_signatures(sigs: DataFrame, layout: list[list[int]]) -> DataFrame:
    """Index rows from stored signatures alone: any layout is rebuilt without touching vectors."""
    entries = F.array(*[F.struct(F.lit(t).alias("table_no"), bucket_expr(F.col("sig"), p).alias("bucket")) for t, p in enumerate(layout)])
    return sigs.select("id", F.explode(entries).alias("e")).select("e.table_no", "e.bucket", "id")


def index_rows(objects: DataFrame, family, layout: list[list[int]], buckets: int | None = None) -> DataFrame:
    """(table_no, bucket, id) of all objects, one pass with one matrix product a block."""

    def of(batches):
        for b in batches:
            if not b.num_rows:
                continue
            codes = table_codes(family.codes(block_of(b.column(1))), layout, family.binary, buckets)
            n, tables = codes.shape
            yield pa.RecordBatch.from_arrays([pa.array(np.tile(np.arange(tables, dtype=np.int32), n)), pa.array(codes.ravel()), pa.array(np.repeat(b.column(0).to_numpy(), tables))], ["table_no", "bucket", "id"])

    return objects.select("id", "vec").mapInArrow(of, ROWS)


@dataclass
class Index:
    """Rows of ids with all that is needed to code queries alike."""

    rows: DataFrame
    family: object
    layout: list[list[int]]
    n: int
    buckets: int | None = None
    version: int = 0
    source: DataFrame | None = None  # the objects that ``rows`` are computed from, where they are
    coded: DataFrame | None = None  # collide.with_codes of all objects where it is stored, or their collide.distinct_vectors

    def bucket_stats(self) -> DataFrame:
        return self.rows.groupBy("table_no", "bucket").agg(F.count("*").alias("n"))

    def save(self, path: str) -> None:
        """Partitioned by table, ranged and sorted by bucket, ids alone; planes and layout beside it."""
        spark = self.rows.sparkSession
        out = self.rows.withColumn("family_version", F.lit(self.version)).repartitionByRange("table_no", "bucket").sortWithinPartitions("table_no", "bucket")
        out.write.mode("overwrite").partitionBy("table_no").parquet(f"{path}/rows")
        if isinstance(self.family, PlaneFamily):
            self.family.save(spark, f"{path}/family")
        head = json.dumps({"layout": self.layout, "n": self.n, "buckets": self.buckets, "version": self.version})
        spark.createDataFrame([(head,)], "value string").coalesce(1).write.mode("overwrite").text(f"{path}/head")

    @staticmethod
    def load(spark: SparkSession, path: str) -> Index:
        head = json.loads(spark.read.text(f"{path}/head").first()[0])
        rows = spark.read.parquet(f"{path}/rows").where(F.col("family_version") == head["version"]).select("table_no", "bucket", "id")
        return Index(rows, PlaneFamily.load(spark, f"{path}/family"), head["layout"], head["n"], head["buckets"], head["version"])

    def append(self, objects: DataFrame, count: int) -> Index:
        return Index(self.rows.unionByName(index_rows(objects, self.family, self.layout, self.buckets)), self.family, self.layout, self.n + count, self.buckets, self.version)


def build_index(objects: DataFrame, family, layout: list[list[int]], n: int | None = None, buckets: int | None = None) -> Index:
    return Index(index_rows(objects, family, layout, buckets), family, layout, objects.count() if n is None else n, buckets, source=objects)


def reindex_tables(index: Index, objects: DataFrame, family: PlaneFamily, plane: int) -> Index:
    """After a swap of one plane: only tables that use it get new rows; the others keep theirs."""
    touched = [t for t, planes in enumerate(index.layout) if plane in planes]
    if not touched:
        return Index(index.rows, family, index.layout, index.n, index.buckets, index.version + 1)
    fresh = index_rows(objects, family, [index.layout[t] for t in touched], index.buckets)
    number = F.element_at(F.array(*[F.lit(t) for t in touched]), F.col("table_no") + 1)
    fresh = fresh.withColumn("table_no", number)
    return Index(index.rows.where(~F.col("table_no").isin(touched)).unionByName(fresh), family, index.layout, index.n, index.buckets, index.version + 1)


def compact_rows(index: Index) -> DataFrame:
    """(table_no, bucket, ids): sorted id lists, first the least id and then the gaps, for small storage."""
    ids = F.array_sort(F.collect_list("id"))
    lists = index.rows.groupBy("table_no", "bucket").agg(ids.alias("ids"))
    return lists.select("table_no", "bucket", F.transform("ids", lambda x, i: F.when(i == 0, x).otherwise(x - F.get(F.col("ids"), i - 1))).alias("gaps"))
