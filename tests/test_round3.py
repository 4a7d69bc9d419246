"""Small cases that failed before round 3."""

import tracemalloc

import numpy as np
import pyarrow as pa

from nnhash import queries as core
from nnhash.operators import collide, families
from nnhash.operators.blocks import vec_array
from nnhash.operators.index import Index
from nnhash.operators.search import probe_codes
from nnhash.plans import workloads


def test_full_probe_gathers_no_index_rows(spark, sf):
    """Before, the index rows were grouped by id and joined with the vectors."""
    plan = core.full_probe_equals_exact(spark, sf)._jdf.queryExecution().optimizedPlan().toString()
    assert "Join" not in plan and "table_no" not in plan


def test_a_task_stays_small_where_all_collide():
    """Every object meets every query: before, two workers took 634 MB."""
    r = np.random.Generator(np.random.PCG64(3))
    x, n = r.normal(size=(5000, 64)), 2500
    f = families.random_planes(np.zeros(64), 4)
    layout = [[0, 1, 2, 3]]
    codes = pa.Table.from_batches([probe_codes(f, layout, np.arange(n), x[:n], 16)])
    asked = collide.Asked(np.arange(n), x[:n], codes, Index(None, f, layout, len(x)))
    ids = pa.ListArray.from_arrays(pa.array(np.arange(len(x) + 1, dtype=np.int32)), pa.array(np.arange(len(x))))
    batch = pa.RecordBatch.from_arrays([ids, pa.array(np.ones(len(x), np.int64)), vec_array(x)], ["ids", "copies", "vec"])
    tracemalloc.start()
    q, got, d = collide.best_in_task([batch], asked, 3, "l2", False)
    peak = tracemalloc.get_traced_memory()[1]
    tracemalloc.stop()
    assert peak < 100 << 20
    want = np.sort(((x[:50, None] - x[None]) ** 2).sum(2) ** 0.5, axis=1)[:, :3]
    assert len(q) == 3 * n and np.allclose(d.reshape(n, 3)[:50], want)
    assert (got.reshape(n, 3)[:, 0] == np.arange(n)).all()


def test_experiments_hold_few_parts(spark, sf):
    """Before, a part for each of a shuffle's partitions, and a Python task for each part in every search."""
    spark.conf.set("spark.sql.shuffle.partitions", "40")
    try:
        d = workloads.data(spark, sf, "skew")
        assert max(x.rdd.getNumPartitions() for x in (d.objects, d.test, d.once(), d.truth(3))) <= 4
    finally:
        workloads.forget()
        spark.conf.set("spark.sql.shuffle.partitions", "4")


def test_a_stored_index_is_warmed_once(spark, sf, monkeypatch):
    """Before, each timed search ran twice; and indexes that are not stored carried their codes through two Python tasks."""
    ran = []
    monkeypatch.setattr(workloads, "search", lambda *a: ran.append(a) or spark.range(1))
    try:
        d = workloads.data(spark, sf, "skew")
        idx = workloads.index(d, "random", tables=4)
        assert idx.coded.columns == ["ids", "copies", "vec"]
        with workloads.Stored(d, idx) as stored:
            assert all(stored.seconds(t, 3) > 0 for t in (1, 2, 4))
            assert len(ran) == 4
    finally:
        workloads.forget()
