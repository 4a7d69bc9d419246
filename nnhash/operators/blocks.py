"""Arrow batches of vectors as numpy blocks."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: Bytes of query vectors that one task is sent at most; larger query sets are served block by block.
MAX_SENT = 128 << 20


def block_of(column: pa.Array) -> np.ndarray:
    """A list column of equal lengths as a matrix."""
    if not len(column):
        return np.zeros((0, 0))
    flat = column.flatten().to_numpy(zero_copy_only=False).astype(np.float64, copy=False)
    return flat.reshape(len(column), -1)


def vec_array(x: np.ndarray) -> pa.Array:
    n, d = x.shape
    return pa.ListArray.from_arrays(pa.array(np.arange(0, n * d + 1, max(d, 1), dtype=np.int32)[: n + 1] if d else np.zeros(n + 1, np.int32)), pa.array(np.ascontiguousarray(x).ravel(), pa.float64()))


def map_vectors(df: DataFrame, fn) -> DataFrame:
    """(id, vec) with fn applied to whole blocks of vectors; other columns are dropped."""

    def of(batches):
        for b in batches:
            if b.num_rows:
                yield pa.RecordBatch.from_arrays([b.column(0), vec_array(fn(block_of(b.column(1))))], ["id", "vec"])

    return df.select("id", "vec").mapInArrow(of, "id long, vec array<double>")


def collect_vectors(df: DataFrame, limit_bytes: int = 1 << 30) -> tuple[np.ndarray, np.ndarray]:
    """Ids and matrix of a small vector table, in the order of ids; raises beyond the size limit."""
    row = df.selectExpr("count(*) AS n", "max(size(vec)) AS d").first()
    if row["n"] * (row["d"] or 0) * 8 > limit_bytes:
        raise ValueError(f"{row['n']} vectors of {row['d']} numbers are too many for the driver")
    t = df.select(*df.columns[:1], "vec").toArrow()
    ids = t.column(0).to_numpy()
    x = np.array(t["vec"].to_pylist(), float).reshape(len(ids), row["d"] or 0)
    order = np.argsort(ids, kind="stable")
    return ids[order], x[order]


def block_frames(queries: DataFrame, id_col: str = "qid", vec_col: str = "qvec") -> list[DataFrame]:
    """The queries (as they are) in so many parts, by a hash of the id, that each is about MAX_SENT bytes at most."""
    row = queries.agg(F.count("*"), F.max(F.size(vec_col))).first()
    n = -(-row[0] * max(row[1] or 0, 1) * 8 // MAX_SENT)
    return [queries] if n == 1 else [queries.where(F.pmod(F.xxhash64(id_col), F.lit(2 * n)) == k) for k in range(2 * n if n else 0)]


def query_blocks(queries: DataFrame, id_col: str = "qid", vec_col: str = "qvec") -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """The queries as (ids, matrix) blocks of a bounded size each, brought to the driver one after another."""
    for part in block_frames(queries, id_col, vec_col):
        yield collect_vectors(part.select(F.col(id_col).alias("id"), F.col(vec_col).alias("vec")), 4 * MAX_SENT)


def small_side(df: DataFrame, rows: int = 2_000_000) -> DataFrame:
    """The table marked for broadcasting if it has no more rows than that, else as it is, for a join by exchange."""
    return F.broadcast(df) if df.limit(rows + 1).count() <= rows else df
