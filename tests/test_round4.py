"""Small cases that failed before round 4."""

import time

import numpy as np
import pyarrow as pa
import pytest

from nnhash.functions.distance import dist_rows
from nnhash.operators import collide, exact, families
from nnhash.operators.blocks import vec_array
from nnhash.operators.index import Index
from nnhash.operators.search import probe_codes
from nnhash.operators.sieve import Sieve


def _batch(x, ids, copies=None):
    at = pa.array(np.arange(len(x) + 1, dtype=np.int32))
    return pa.RecordBatch.from_arrays([pa.ListArray.from_arrays(at, pa.array(ids)), pa.array(np.ones(len(x), np.int64) if copies is None else copies), vec_array(x)], ["ids", "copies", "vec"])


@pytest.mark.parametrize("metric", ["l2", "sql2", "dot", "cosine", "kl", "l1"])
def test_a_sieve_loses_no_pair(metric):
    """Single precision and skipped tiles: all pairs within the limits are named, also far from the origin."""
    r = np.random.Generator(np.random.PCG64(5))
    x, q = r.gamma(0.7, size=(5000, 7)) + 1e-3, r.gamma(0.7, size=(700, 7)) + 1e-3
    if metric == "kl":
        x, q = x / x.sum(1)[:, None], q / q.sum(1)[:, None]
    elif metric == "l2":
        x, q = x + 1000, q + 1000
    d = np.stack([dist_rows(metric, v, x) for v in q])
    limit = np.sort(d, axis=1)[:, 4]
    got = np.zeros(d.shape, bool)
    for p, row in Sieve(metric, q).pairs(x, limit, 5):
        got[p, row] = True
    assert got[d <= limit[:, None]].all()
    if metric != "dot":
        assert got.sum() < 12 * len(q)


def test_buckets_of_unlike_size_are_searched_fast():
    """3000 queries, 60000 objects, most of them in a few buckets: before, every pair was looked at in each tile (20.7 CPU seconds, 1.1 now)."""
    r = np.random.Generator(np.random.PCG64(4))
    x = r.normal(size=(60000, 11)) * np.linspace(2, 0.2, 11)
    n, ids = 3000, np.arange(60000)
    f = families.PlaneFamily(np.full(11, -1.0), r.normal(size=(12, 11)) ** 2)
    layout = families.draw_layout(12, 4, 8)
    codes = pa.Table.from_batches([probe_codes(f, layout, ids[:n], x[:n], 1)])
    asked = collide.Asked(ids[:n], x[:n], codes, Index(None, f, layout, len(x)))
    t = time.process_time()
    q, got, d = collide.best_in_task([_batch(x[s : s + 10000], ids[s : s + 10000]) for s in range(0, len(x), 10000)], asked, 10, "l2", True)
    took = time.process_time() - t
    own = families.PlaneFamily.codes(f, x)
    for i in (0, 1, 2999):
        met = np.zeros(len(x), bool)
        for planes in layout:
            met |= (own[:, planes] == own[i, planes]).all(1)
        met[i] = False
        far = np.round(dist_rows("l2", x[i], x[met]), 15)
        want = np.sort(far)[:10]
        assert np.allclose(np.sort(d[q == i]), want)
    assert took < 6


def test_embedding_candidates_are_not_held(spark, monkeypatch):
    """Before, a task held ``count`` candidates of all queries at once, the more the larger the table."""
    from nnhash.operators import embedding
    from nnhash.operators.embedding import QuerySensitiveEmbedding

    r = np.random.Generator(np.random.PCG64(6))
    x = r.normal(size=(3000, 5)) ** 3
    x[:50] = x[0]  # ties go by id
    model = QuerySensitiveEmbedding(x[100:104], [(0, -1), (1, 2), (3, -1)], [(-9e9, 9e9), (-9e9, 9e9), (0.0, 3.0)], [1.0, 0.5, 2.0])
    objects = spark.createDataFrame([(i, v.tolist()) for i, v in enumerate(x)], "id long, vec array<double>")
    asked = spark.createDataFrame([(i, v.tolist()) for i, v in enumerate(x[:9])], "qid long, qvec array<double>")
    monkeypatch.setattr(embedding, "ASKED", 4)
    got = model.candidates(objects, asked, 300).orderBy("qid", "rank").toPandas()
    e = model.embed(x)
    w = model.query_weights(e)
    for i in range(9):
        d = np.abs(e - e[i]) @ w[i]
        want = np.lexsort((np.arange(len(x)), np.round(d, 9)))[:300]
        assert got[got.qid == i].id.tolist() == want.tolist()
    assert model.candidates(objects, asked, 5000).count() == 9 * 3000


def test_words_of_a_table_are_made_once():
    """Before, each batch sorted the queries of every table and made their words again."""
    r = np.random.Generator(np.random.PCG64(7))
    buckets, bucket = np.sort(r.integers(0, 9, 300)), r.integers(0, 12, 80)
    places = r.permutation(300).astype(np.int32)
    part = collide.Part(0, 300, [(buckets, places)])
    known = part.bits(0)
    for rows in (slice(0, 50), slice(50, 80)):
        n, _, words = part.meet(0, np.arange(80)[rows], bucket[rows], known)
        want = np.zeros((len(n), 300), bool)
        want[:, places] = bucket[rows][:, None] == buckets[None]
        assert (part.spell(words) == want).all() and (n == want.sum(1)).all()
