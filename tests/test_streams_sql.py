"""Streams equal batches; SQL functions equal their formulas; registered queries equal their SQL."""

import sys
from pathlib import Path

import duckdb
import numpy as np
import pytest
from pyspark.sql import functions as F

from nnhash import queries as core
from nnhash.functions import sqlfuncs
from nnhash.sources.tables import load
from nnhash.streaming import streams

sys.path.insert(0, str(Path(__file__).resolve().parents[1] / "tools"))
from verify import TABLES, as_table, plain  # noqa: E402


def test_windowed_stream_equals_batch(spark, sf, tmp_path):
    e = load(spark, sf, "events")
    e.orderBy("ts").repartition(1).write.parquet(str(tmp_path / "in"))
    s = spark.readStream.schema(e.schema).parquet(str(tmp_path / "in"))
    q = streams.drift_monitor(streams.without_repeats(s, "40 days"), None).writeStream.format("memory").queryName("drift").outputMode("complete").trigger(availableNow=True).start()
    q.awaitTermination()
    key = lambda r: (r["start"], r["key"], r["n"], round(r["mean"], 9))
    assert {key(r) for r in spark.table("drift").collect()} == {key(r) for r in streams.drift_monitor(e).collect()}


def test_stateful_segments(spark, sf, tmp_path):
    e = load(spark, sf, "events").select("event_type", "value")
    e.repartition(3).write.parquet(str(tmp_path / "in"))
    s = spark.readStream.schema(e.schema).option("maxFilesPerTrigger", 1).parquet(str(tmp_path / "in"))
    q = streams.segment_drift(s).writeStream.format("memory").queryName("seg").outputMode("update").trigger(availableNow=True).start()
    q.awaitTermination()
    got = {r["event_type"]: r["n"] for r in spark.table("seg").groupBy("event_type").agg(F.max("n").alias("n")).collect()}
    assert got == {r["event_type"]: r["count"] for r in e.groupBy("event_type").count().collect()}


def test_sql_functions(spark):
    sqlfuncs.register(spark)
    row = spark.sql("SELECT nn_l2(array(0D, 3D), array(4D, 0D)) AS d, nn_hit_share(5L, 4L, 4L) AS r, nn_code(6L, array(1, 0)) AS c, nn_cos(array(1D, 0D), array(0D, 1D)) AS o").first()
    assert row["d"] == 5 and row["r"] == 0.75 and row["c"] == 2 and row["o"] == 1
    assert [tuple(r) for r in spark.sql("SELECT * FROM nn_probe(array(0.5D, -0.1D), 3)").collect()] == [(0, 2), (1, 3), (2, 0)]
    assert [tuple(r) for r in spark.sql("SELECT * FROM nn_codes(6L, array(array(1, 0), array(2, 1)))").collect()] == [(0, 2), (1, 3)]
    g = spark.sql("SELECT nn_gram(v) AS g FROM VALUES (array(1D, 2D)), (array(0D, 1D)) AS t(v)").first()["g"]
    assert np.allclose(g, [1, 2, 2, 5])
    assert spark.sql("SELECT nn_recall(h, 4) AS r FROM VALUES (1), (1), (0) AS t(h)").first()["r"] == 0.5


FAST = ["exact_knn_l2", "exact_knn_js_letters", "training_pairs", "gram_matrix", "boost_two_rounds_2d", "plane_signatures", "collision_mass", "query_weight_variants", "boost_weights_budgeted", "bucket_skew", "full_probe_equals_exact", "multiprobe_search", "pstable_search", "lsh_sensitivity_bands", "tables_recall_curve", "metrics_cube", "asof_family_version", "session_drift", "tables_needed_grid", "learned_planes_2d", "learning_trace_2d", "learned_search_budgeted_2d", "refreshed_family_2d", "plane_effect_pinned", "reindexed_tables", "near_pairs_approximate", "pstable_two_probes", "radius_ladder_pinned", "spectral_search_pinned", "embedding_search_pinned", "check_accounting", "late_event_audit", "ball_query"]


@pytest.mark.parametrize("name", FAST)
def test_query_equals_sql(spark, sf, name):
    db = duckdb.connect()
    for t in TABLES:
        db.sql(f"CREATE VIEW {t} AS SELECT * FROM '{sf}/{t}.parquet'")
    got, want = core.QUERIES[name](spark, sf).toArrow(), as_table(db.sql(core.SQL[name]))
    assert sorted(got.column_names) == sorted(want.column_names) and plain(got) == plain(want)


def test_flagship(spark, sf):
    rows = core.flagship(spark, sf).collect()
    assert rows and all(r["dist"] >= 0 for r in rows)
