"""Small cases that failed before round 2: rounding at halves, and whatever else its findings named."""

import duckdb
import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from nnhash import queries as core
from nnhash.operators import collide, families, metrics
from nnhash.operators.exact import exact_knn, exact_knn_once, ranked
from nnhash.operators.index import Index, build_index
from nnhash.operators.search import candidates, coded_objects, collisions, search, verify
from tools.verify import as_table, plain


def test_letter_shares_round_as_sql_does(spark, tmp_path):
    """169 of 2560 is 0.066015625, whose double times 1e8 is below the half: SQL rounds it down."""
    text = "a" * 168 + "b" * 2 + "c" * 5 + "d" * 22 + " " * 434 + "e" * 1902
    docs = pa.table({"doc_id": [7], "text": [text], "lang": ["en"], "source": [""], "n_chars": [len(text)]})
    spark.createDataFrame(docs.to_pandas()).write.parquet(f"{tmp_path}/documents.parquet")
    db = duckdb.connect()
    db.sql(f"CREATE VIEW documents AS SELECT * FROM '{tmp_path}/documents.parquet/*.parquet'")
    assert core.letters_features(spark, str(tmp_path)).collect()[0]["vec"] == db.sql(core.SQL["letters_features"]).fetchall()[0][1]


GRIDS = ["lsh_success_curve", "tables_needed_grid", "check_bound_grid", "code_bounds_grid", "family_targets_grid", "code_width_grid"]


@pytest.mark.parametrize("name", GRIDS)
def test_grids_read_a_table(spark, sf, name):
    got = core.QUERIES[name](spark, sf)
    assert got.inputFiles()
    db = duckdb.connect()
    for t in ("embeddings", "lineitem"):
        db.sql(f"CREATE VIEW {t} AS SELECT * FROM '{sf}/{t}.parquet'")
    assert plain(got.toArrow()) == plain(as_table(db.sql(core.SQL[name])))


def _points(spark, n=900, d=3, seed=5):
    """Points of which a third are copies of others; ids are shuffled."""
    r = np.random.Generator(np.random.PCG64(seed))
    x = np.round(r.normal(size=(n, d)), 1)
    x[2 * n // 3 :] = x[r.integers(0, 50, n - 2 * n // 3)]
    return spark.createDataFrame([(int(i), [float(c) for c in v]) for i, v in zip(r.permutation(n), x, strict=True)], "id long, vec array<double>").repartition(5).cache()


@pytest.mark.parametrize("binary", [True, False])
@pytest.mark.parametrize("probes", [1, 3])
def test_search_in_tasks_equals_candidates_verified(spark, binary, probes, monkeypatch):
    monkeypatch.setattr(collide, "CELLS", 1 << 12)
    o = _points(spark)
    f = families.random_planes(np.zeros(3), 12) if binary else families.PStableFamily.draw(3, 12, 2.0)
    i = build_index(o, f, families.draw_layout(12, 3, 5), None, None if binary else 64)
    q = o.where("id % 7 = 0").select(F.col("id").alias("qid"), F.col("vec").alias("qvec"))
    hits = collisions(i, q, probes)
    want = ranked(verify(candidates(hits), o, q, k=None), 6)
    rows = lambda df: sorted((r["qid"], r["rank"], r["id"], round(r["dist"], 9)) for r in df.collect())
    stored = Index(i.rows.localCheckpoint(), f, i.layout, i.n, i.buckets)
    assert rows(search(i, o, q, 6, probes=probes)) == rows(search(stored, o, q, 6, probes=probes)) == rows(want)
    own = ranked(verify(candidates(hits).where("qid <> id"), o, q, k=None), 6)
    assert rows(search(i, o, q, 6, probes=probes, exclude_self=True)) == rows(own)


def test_search_exchanges_no_candidates(spark):
    """Copies in one bucket with many queries: before, every candidate went through an exchange."""
    o = _points(spark)
    i = build_index(o, families.random_planes(np.zeros(3), 6), [[0, 1], [2, 3]], 900)
    q = o.where("id % 7 = 0").select(F.col("id").alias("qid"), F.col("vec").alias("qvec"))
    plan = search(i, o, q, 6)._jdf.queryExecution().optimizedPlan().toString()
    assert "Join" not in plan and "qids" not in plan


@pytest.mark.parametrize("binary", [True, False])
def test_tally_equals_measures_of_collisions(spark, binary, monkeypatch):
    monkeypatch.setattr(collide, "CELLS", 1 << 12)
    o = _points(spark)
    f = families.random_planes(np.zeros(3), 12) if binary else families.PStableFamily.draw(3, 12, 2.0)
    i = build_index(o, f, families.draw_layout(12, 3, 5), None, None if binary else 64)
    q = o.where("id % 7 = 0").select((F.col("id") + 10000).alias("qid"), F.col("vec").alias("qvec"))
    truth = exact_knn(o, q, 8)
    rows = lambda df: sorted(tuple(r) for r in df.collect())
    assert rows(exact_knn_once(collide.distinct_vectors(o, 8), q, 8)) == rows(truth)
    for probes in (1, 3):
        hits = collisions(i, q, probes)
        for coded in (coded_objects(i, o, 100), collide.with_rows(i.rows, o)):
            facts = collide.tally(i, coded, q, truth, probes)
            for k in (3, 8):
                assert np.allclose(rows(metrics.tally_curve(facts, q.count(), k, i.n, 5)), rows(metrics.table_curve(hits, truth, k, i.n, 5)))
                assert np.allclose(rows(metrics.tally_report(facts, truth, k, i.n)), rows(metrics.precision_report(hits, truth, k, i.n)))


def test_flagship_stores_no_copies(spark, sf, monkeypatch):
    """Before, the vectors and all index rows were written to the shared folder first."""
    monkeypatch.setattr(core, "scratch_path", lambda *_: 1 / 0)
    assert core.flagship(spark, sf).columns == ["qid", "id", "dist", "rank"]
