"""Invariants of planes, boosting, indexes, searches and measures, mostly against brute force in numpy."""

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

from nnhash.functions import features, theory
from nnhash.functions.distance import METRICS, dist_block, dist_expr, dist_rows, dist_udf
from nnhash.operators import boost, exact, families, lsh, metrics, sampling
from nnhash.operators.embedding import QuerySensitiveEmbedding, training_triples
from nnhash.operators.gram import Gram, best_partition, gram, pair_scatter, relaxed_loss, solve_plane
from nnhash.operators.index import Index, build_index, compact_rows, reindex_tables, rows_from_signatures, signatures
from nnhash.operators.search import collisions, flip_sets, search
from nnhash.plans import planner, workloads
from nnhash.sources import tables


def rng(seed=0):
    return np.random.Generator(np.random.PCG64(seed))


def frame(spark, x, start=0):
    return spark.createDataFrame([(start + i, [float(c) for c in v]) for i, v in enumerate(x)], "id long, vec array<double>")


def ask(df):
    return df.select(F.col("id").alias("qid"), F.col("vec").alias("qvec"))


@pytest.fixture(scope="module")
def points(spark):
    r = rng(3)
    base = r.normal(size=(12, 6)) * 3
    x = base[r.integers(12, size=400)] + r.normal(size=(400, 6))
    df = frame(spark, x).cache()
    return x, df, ask(df.where("id % 20 = 3")).cache(), ask(df.where("id % 20 = 7")).cache()


def brute(x, qids, k, metric="l2", self_too=True):
    out = {}
    for q in qids:
        d = dist_rows(metric, x[q], x)
        order = sorted((i for i in range(len(x)) if self_too or i != q), key=lambda i: (round(d[i], 9), i))[:k]
        out[q] = order
    return out


def answers(df):
    got = {}
    for r in sorted(df.collect(), key=lambda r: (r["qid"], r["rank"])):
        got.setdefault(r["qid"], []).append(r["id"])
    return got


@pytest.mark.parametrize("metric", ["l2", "l1", "cosine", "dot"])
def test_exact_knn_equals_brute_force(points, metric):
    x, df, test, _ = points
    want = brute(x, range(3, 400, 20), 7, metric)
    assert answers(exact.exact_knn(df, test, 7, metric)) == want
    assert answers(exact.exact_knn(df, test, 7, metric, impl="native")) == want


def test_exact_knn_ties_copies_and_small_tables(spark):
    df = frame(spark, [[0, 0], [1, 0], [1, 0], [1, 0], [2, 0]])
    q = ask(df.where("id = 0"))
    assert answers(exact.exact_knn(df, q, 3)) == {0: [0, 1, 2]}
    assert answers(exact.exact_knn(df, q, 9)) == {0: [0, 1, 2, 3, 4]}
    assert answers(exact.exact_knn(df, q, 2, exclude_self=True)) == {0: [1, 2]}
    assert exact.exact_knn(df, q.where("qid < 0"), 3).count() == 0
    reps, members = exact.collapse_copies(df)
    assert reps.count() == 3 and members.count() == 5


def test_ball_and_band_agree(points):
    x, df, test, _ = points
    a = {tuple(r) for r in exact.range_nn(df, test, 2.5).select("qid", "id").collect()}
    b = {tuple(r) for r in exact.band_join(df, test, 2.5, F.col("vec")[0], F.col("qvec")[0]).select("qid", "id").collect()}
    want = {(q, i) for q in range(3, 400, 20) for i in range(400) if dist_rows("l2", x[q], x[i]) <= 2.5}
    assert a == b == want


@pytest.mark.parametrize("metric", METRICS)
def test_distances_agree(spark, metric):
    x = rng(1).dirichlet(np.ones(5), 6)
    df = frame(spark, x).select("vec", F.array(*[F.lit(float(v)) for v in x[0]]).alias("q"))
    native = [r[0] for r in df.select(dist_expr(metric, "q", "vec")).collect()]
    vector = [r[0] for r in df.select(dist_udf(metric)("q", "vec")).collect()]
    assert np.allclose(native, dist_rows(metric, x[0], x)) and np.allclose(vector, native)
    assert np.allclose(dist_block(metric, x[:2], x), np.stack([dist_rows(metric, x[i], x) for i in (0, 1)]), atol=1e-6)


def test_slack_knn_bounds_the_distance(points):
    _, df, test, _ = points
    rough = lambda q, k: exact.exact_knn(df.where("id % 5 <> 1"), q, k)
    got = exact.knn_with_slack(rough, test, 4, 0.5)
    kth = exact.exact_knn(df, test, 8)
    assert metrics.c_approx_ok(got, kth, 1.0).where("not ok").count() <= 1


def test_gram_merges_and_ignores_shifts(spark, points):
    x, df, _, _ = points
    g = gram(df)
    c = x - x.mean(0)
    assert g.n == 400 and np.allclose(g.mean, x.mean(0)) and np.allclose(g.matrix, c.T @ c)
    both = gram(df.where("id < 150")) + gram(df.where("id >= 150"))
    assert np.allclose(both.matrix, g.matrix) and both.n == 400
    far = gram(df.withColumn("vec", F.transform("vec", lambda v: v + 1e6)))
    assert np.allclose(far.matrix, g.matrix, rtol=1e-6)
    assert gram(df.where("id < 0")).n == 0


def test_scatter_equals_the_matrix_form(spark):
    """The q-by-n form with degree diagonals, built densely, is the sum over pairs of weighted differences."""
    r = rng(5)
    x, q, w = r.normal(size=(9, 4)), r.normal(size=(5, 4)), r.normal(size=(5, 9))
    left = np.zeros((4, 4))
    d, dq = np.diag(w.sum(0)), np.diag(w.sum(1))
    left = (x.T @ d - q.T @ w) @ x + (q.T @ dq - x.T @ w.T) @ q
    rows = [(i, j, float(w[i, j]), [float(v) for v in q[i] - x[j]]) for i in range(5) for j in range(9)]
    df = spark.createDataFrame(rows, "qid long, id long, w double, delta array<double>").withColumn("y", F.lit(1.0))
    assert np.allclose(pair_scatter(df), left, rtol=1e-9)


def test_solved_plane_is_feasible_and_best():
    r = rng(2)
    x = r.normal(size=(200, 5))
    g = (x - x.mean(0)).T @ (x - x.mean(0))
    delta, y = r.normal(size=(80, 5)), np.where(r.random(80) < 0.5, 1.0, -1.0)
    s = (delta * y[:, None]).T @ delta
    a, value = solve_plane(s, g, 0)
    assert np.isclose(a @ g @ a, 1) and np.isclose(a @ s @ a, value)
    assert np.allclose(s @ a, value * g @ a, atol=1e-8)
    for _ in range(1000):
        b = r.normal(size=5)
        b /= np.sqrt(b @ g @ b)
        assert relaxed_loss(delta, y, np.ones(80), b) >= value - 1e-9


def test_solve_plane_with_a_constant_column():
    g = np.diag([4.0, 1.0, 0.0])
    a, _ = solve_plane(np.diag([1.0, 2.0, 0.0]), g)
    assert np.isfinite(a).all()


def test_best_partition_is_below_every_plane():
    r = rng(8)
    x = r.normal(size=(10, 2))
    pairs = [(i, j, float(r.normal())) for i in range(10) for j in range(i)]
    loss, _ = best_partition(10, pairs)
    for _ in range(200):
        bits = x @ r.normal(size=2) > 0
        assert loss <= sum(w for i, j, w in pairs if bits[i] != bits[j]) + 1e-12
    with pytest.raises(ValueError):
        best_partition(19, [])


@settings(max_examples=50, deadline=None)
@given(st.lists(st.lists(st.booleans(), min_size=6, max_size=6), min_size=2, max_size=6), st.floats(1.05, 2), st.floats(0.55, 0.95), st.floats(0.3, 0.7))
def test_closed_weights_equal_stepped_ones(miss, alpha, p1, p2):
    miss = np.array(miss, float)
    y = np.where(np.arange(len(miss)) % 2 == 0, 1.0, -1.0)
    r = 1 - miss.mean(1)
    closed = boost.weights_pairwise(r, 6, y, alpha, p1, p2)
    assert np.allclose(closed, boost.stepped_weights(miss, y, alpha, p1, p2))
    ok = np.where(y > 0, r >= p1 - 1e-12, r <= p2 + 1e-12)
    assert (ok == (closed <= 1 + 1e-9)).all()


def test_budgeted_mass_and_sign():
    q, y = np.array([0, 0, 0]), np.array([-1.0, -1.0, 1.0])
    r, m, h = np.array([0.6, 0.3, 0.9]), 5, 1e-6
    mass = lambda r: boost.collision_mass(r, q, y < 0, m, np.ones(1))[0]
    slope = (mass(r + np.array([h, 0, 0])) - mass(r)) / h
    assert np.isclose(slope / 10, boost.mass_slope(r, m, 10)[0], rtol=1e-3)  # one more of ten planes moves r by a tenth
    lo, hi = np.array([10.0]), np.array([40.0])
    w = lambda mass, sign: boost.query_weight(mass, 1000, m, 10, 1.3, 0.6, sign)[0]
    assert w(hi, "restored") > w(lo, "restored") and w(hi, "printed") < w(lo, "printed")


def test_learning_is_repeatable_and_invariant(spark, points):
    x, df, _, train = points
    o = boost.BoostOptions(size=8, m=4, k=5, c=3)
    p = sampling.Pairs.collect(sampling.training_pairs(df, train, 5, 3, keep=5))
    assert (p.y > 0).sum() == (p.y < 0).sum() == 100
    f = boost.learn_family(p, gram(df), o)
    again = boost.learn_family(sampling.Pairs.collect(sampling.training_pairs(df.repartition(7), train, 5, 3, keep=5)), gram(df.repartition(3)), o)
    assert np.allclose(f.coef, again.coef, atol=1e-7)
    moved = sampling.Pairs(p.q, p.y, p.a + 7, p.b + 7)
    g = gram(df)
    shifted = boost.learn_family(moved, Gram(g.n, g.mean + 7, g.matrix), o)
    assert (shifted.codes(x + 7) == f.codes(x)).mean() > 0.999
    for kind in ("pairwise", "budgeted"):
        near, far = (boost.pair_shares(p, boost.learn_family(p, g, boost.BoostOptions(kind=kind, size=12, m=4, k=5, c=3)))[p.y == s].mean() for s in (1, -1))
        assert near > far + 0.2
    capped = boost.learn_family(p, g, boost.BoostOptions(size=4, m=4, k=5, c=3, stop="both", max_planes=9))
    assert capped.size <= 9 and len(boost.trace_frame(spark, capped).collect()) == capped.size


def test_cluster_boosting_equals_driver_boosting(spark, points):
    _, df, _, train = points
    pairs = sampling.training_pairs(df, train, 5, 3, keep=5).cache()
    for kind in ("pairwise", "budgeted"):
        o = boost.BoostOptions(kind=kind, size=5, m=4, k=5, c=3)
        g = gram(df)
        a, b = boost.learn_family(sampling.Pairs.collect(pairs), g, o), boost.learn_family_cluster(pairs, g, o)
        assert np.allclose(a.coef, b.coef, atol=1e-6)


def test_refresh_lowers_the_total_weight(points):
    _, df, _, train = points
    g = gram(df)
    p = sampling.Pairs.collect(sampling.training_pairs(df, train, 5, 3, keep=5))
    o = boost.BoostOptions(size=10, m=4, k=5, c=3)
    f = families.random_planes(g.mean, 10, 4)
    new, swapped = boost.refresh_family(f, p, g, o)
    total = lambda f: boost.weigh(boost.pair_shares(p, f), f.size, p.y, p.q, g.n, o).sum()
    assert len(swapped) <= 1 and total(new) <= total(f)
    assert (new.coef != f.coef).any(axis=1).sum() == len(swapped)
    assert boost.should_refresh(2, 100) and not boost.should_refresh(1, 100)
    near, far = boost.check_ideal([families.random_planes(g.mean, 16, s) for s in range(5)], p)
    assert 0 <= near <= 1 and 0 <= far <= 1


def test_signatures_codes_and_storage(spark, points, tmp_path):
    x, df, test, _ = points
    f = families.random_planes(x.mean(0), 20, 2)
    a = dict(tuple(r) for r in signatures(df, f).collect())
    b = dict(tuple(r) for r in df.select("id", f.native_bits()).collect())
    assert a == b
    layout = families.draw_layout(20, 5, 6)
    assert all(len(set(t)) == 5 for t in layout)
    i = build_index(df, f, layout)
    rows = sorted(tuple(r) for r in i.rows.collect())
    assert rows == sorted(tuple(r) for r in rows_from_signatures(signatures(df, f), layout).collect())
    i.save(str(tmp_path / "index"))
    back = Index.load(spark, str(tmp_path / "index"))
    assert sorted(tuple(r) for r in back.rows.collect()) == rows and np.allclose(back.family.coef, f.coef)
    assert answers(search(back, df, test, 5)) == answers(search(i, df, test, 5))
    wide = families.random_planes(x.mean(0), 70, 2)
    assert len(signatures(df, wide).first()["sig"]) == 2
    ids = {(r[0], r[1]): np.cumsum(r[2]).tolist() for r in compact_rows(i).collect()}
    assert sorted((t, b, v) for (t, b), vs in ids.items() for v in vs) == rows
    g = families.PlaneFamily(f.centre, np.vstack([-f.coef[:1], f.coef[1:]]))
    swapped = reindex_tables(i, df, g, 0)
    assert sorted(tuple(r) for r in swapped.rows.collect()) == sorted(tuple(r) for r in build_index(df, g, layout).rows.collect())


def test_search_invariants(points):
    x, df, test, _ = points
    f = families.random_planes(x.mean(0), 20, 2)
    i = build_index(df, f, families.draw_layout(20, 5, 8))
    truth = exact.exact_knn(df, test, 6).cache()
    c = {r["tables"]: r for r in metrics.table_curve(collisions(i, test), truth, 6, 400, 8).collect()}
    assert all(c[t + 1]["recall"] >= c[t]["recall"] and c[t + 1]["checked"] >= c[t]["checked"] for t in range(1, 8))
    more = {r["tables"]: r for r in metrics.table_curve(collisions(i, test, 4), truth, 6, 400, 8).collect()}
    assert all(more[t]["recall"] >= c[t]["recall"] for t in c)
    full = answers(search(i, df, test, 6, probes=32))
    assert full == brute(x, range(3, 400, 20), 6)
    rec = metrics.recall_at_k(search(i, df, test, 6), truth, 6).agg(F.avg("recall")).first()[0]
    assert abs(rec - c[8]["recall"]) < 1e-9
    e = metrics.error_ratio(search(i, df, test, 6, probes=8), truth, 6).where("missing = 0").agg(F.min("ratio")).first()[0]
    assert e is None or e >= 1 - 1e-9
    p = metrics.precision_report(collisions(i, test), truth, 6, 400).where("precision > 0").collect()
    assert all(abs(r["checked"] - theory.probe_identity(r["recall"], 6, r["precision"])) < 1e-6 for r in p)
    assert search(i, df, test, 6, max_candidates=3).groupBy("qid").count().agg(F.max("count")).first()[0] <= 3
    m = metrics.report(search(i, df, test, 6), truth, collisions(i, test), 6, 400)
    assert 0 <= m["recall"] <= 1 and m["raw"] >= m["distinct"]
    b = metrics.bucket_report(i.rows, 32).collect()
    assert all(0 < r["top1_share"] <= 1 and 0 <= r["gini"] <= 1 for r in b)


def test_flip_sets_come_in_order_of_cost():
    c = np.array([0.5, 0.1, 0.9, 0.3])
    got = flip_sets(c, 16)
    costs = [sum(c[list(s)]) for s in got]
    assert len(set(got)) == 16 and costs == sorted(costs) and got[0] == ()


def test_lsh_baseline(points):
    x, df, test, _ = points
    f = families.PStableFamily.draw(6, 24, 6.0, 1)
    i = build_index(df, f, families.draw_layout(24, 4, 10), buckets=500)
    assert answers(search(i, df, test, 5)).keys() == answers(exact.exact_knn(df, test, 5)).keys()
    more = collisions(i, test, 5).select("qid", "id").distinct().count()
    assert more >= collisions(i, test).select("qid", "id").distinct().count()
    assert lsh.lsh_ball(i, df, test, 1.0, 2.0).where("dist > 2").count() == 0
    ladder = lsh.lsh_radius_ladder(df, test, 4, 0.5, 1.8, 4)
    assert ladder.where("found < 4 and rung < 3").count() == 0
    pairs = df.crossJoin(test).select("qvec", "vec", dist_expr("l2", "qvec", "vec").alias("dist"))
    s = [r["p_collide"] for r in lsh.measure_sensitivity(f, pairs, [2.0, 5.0]).orderBy("band").collect()]
    assert s == sorted(s, reverse=True)
    t = lsh.tune_width(df, test, [2.0, 8.0], k=5)
    assert t[1]["recall"] >= t[0]["recall"]
    assert lsh.fixed_radius_knn(i, df, test, 3, 2.0).where("rank > 3").count() == 0


def test_spectral_and_embedding_baselines(spark, points):
    x, df, test, train = points
    u = frame(spark, rng(4).uniform(size=(600, 4)) * [8, 4, 2, 1])
    f = families.SpectralFamily.fit(u, 8)
    share = f.codes(np.array([r["vec"] for r in u.collect()])).mean(0)
    assert (abs(share - 0.5) < 0.15).all()
    p = sampling.Pairs.collect(sampling.training_pairs(df, train, 5, 3, keep=5))
    model = QuerySensitiveEmbedding.fit(p.a, training_triples(p), rounds=8)
    assert model.lines and all(e < 0.5 for e in model.errors)
    found = model.candidates(df, test, 60)
    truth = exact.exact_knn(df, test, 5)
    assert metrics.recall_at_k(found.withColumn("rank", F.lit(1)), truth, 5).agg(F.avg("recall")).first()[0] > 0.5


def test_theory():
    assert theory.tables_needed(0.96, 0.282) == 10
    assert 0 <= theory.collision_success(0.8, 6, 9) <= 1
    assert np.allclose(theory.family_targets(*theory.code_bounds(0.9, 0.6, 7), 7), (0.9, 0.6))
    assert theory.plan_code_width(1_000_000) == 11
    assert theory.check_bound(0.96, 0.282, 0.005, 5, 20, 1_000_000) == 10 * (100 + 5000)
    assert metrics.best_near_share([0.9, 0.8], [0.5, 0.4])[0] > 0


def test_measures_with_zero_distances(spark):
    t = spark.createDataFrame([(1, 5, 0.0, 1), (1, 6, 0.0, 2), (1, 7, 2.0, 3)], "qid long, id long, dist double, rank int")
    a = spark.createDataFrame([(1, 5, 0.0, 1), (1, 9, 1.0, 2)], "qid long, id long, dist double, rank int")
    r = metrics.error_ratio(a, t, 3).first()
    assert r["ratio"] == 1.0 and r["undefined"] == 1 and r["missing"] == 1
    assert abs(metrics.recall_at_k(a, t, 3).first()["recall"] - 1 / 3) < 1e-9


def test_bad_vectors_are_refused(spark):
    good = frame(spark, [[0.5, 0.5], [0.1, 0.9]])
    assert features.validate_vectors(good, "kl") == 2
    for rows in ([(1, [1.0]), (2, [1.0, 2.0])], [(1, None)], [(1, [float("nan")])], [(1, [None])]):
        with pytest.raises(ValueError):
            features.validate_vectors(spark.createDataFrame(rows, "id long, vec array<double>"))
    with pytest.raises(ValueError):
        features.validate_vectors(frame(spark, [[0.5, 0.6]]), "kl")


def test_sampling_modes(points):
    _, df, _, _ = points
    assert sampling.sample_queries(df, count=10).count() == 10
    assert sampling.sample_queries(df, count=10, mode="uniform").count() == 10
    heavy = sampling.sample_queries(df, count=20, mode="weighted", weight=F.when(F.col("id") < 200, 100.0).otherwise(0.01))
    assert heavy.where("qid < 200").count() >= 18


def test_sources_and_planner(spark, points, tmp_path):
    x, df, test, _ = points
    want = sorted(r["id"] for r in df.collect())
    for fmt in ("parquet", "orc", "json"):
        df.write.mode("overwrite").format(fmt).save(str(tmp_path / fmt))
        assert sorted(r["id"] for r in tables.load_vectors(spark, str(tmp_path / fmt), fmt).collect()) == want
    df.select(F.concat_ws("\t", F.col("id").cast("string"), F.concat_ws(",", F.col("vec").cast("array<string>"))).alias("value")).write.mode("overwrite").text(str(tmp_path / "text"))
    assert len(tables.load_vectors(spark, str(tmp_path / "text"), "text").first()["vec"]) == 6
    tables.save_clustered(df, str(tmp_path / "c"), "id", 3)
    assert spark.read.parquet(str(tmp_path / "c")).count() == 400 and tables.folder_bytes(spark, str(tmp_path / "c")) > 0
    i = build_index(df, families.random_planes(x.mean(0), 20, 2), families.draw_layout(20, 5, 8))
    small, large = planner.plan(i, 400, 6, 20, 5, exact_below=1e7), planner.plan(i, 10**9, 6, 1000, 5, exact_below=1e7)
    assert small.route == "exact" and large.route == "index" and "route" in planner.explain_search(large)
    assert answers(planner.run(small, i, df, test)) == answers(exact.exact_knn(df, test, 5))
    assert planner.plan_index(10**11, near=0.04, probes=8)["m"] == 28


def test_incremental_append_and_replication(spark, points):
    x, df, _, _ = points
    f = families.random_planes(x.mean(0), 20, 2)
    layout = families.draw_layout(20, 5, 3)
    part = build_index(df.where("id < 300"), f, layout).append(df.where("id >= 300"), 100)
    assert part.n == 400 and sorted(map(tuple, part.rows.collect())) == sorted(map(tuple, build_index(df, f, layout).rows.collect()))
    assert workloads.replicated(df, 3).select("id").distinct().count() == 1200


def test_experiments_run(spark, sf):
    try:
        for name, grid in (("W-0", {"sets": ("skew",), "tables": 2}), ("W-4", {"tables": 4, "methods": ("lsh", "budgeted")}), ("W-14", {"name": "orth", "methods": ("pairwise",), "tables": 4, "probes": 3}), ("W-16", {})):
            assert workloads.run(name, spark, sf, **grid).count() > 0
        d = workloads.data(spark, sf, "orth")
        best = workloads.tune(d, [{"method": "random", "m": 3}, {"method": "pairwise", "m": 3}], target=0.3, tables=6)
        assert len(best) == 2 and best[0]["check_rate"] <= best[1]["check_rate"]
    finally:
        workloads.forget()


def test_best_partition_beside_the_learned_plane(spark, sf):
    """Twelve objects, six queries, three dimensions: a fixture, not a registered query."""
    from nnhash import queries

    assert "best_partition_tiny" not in queries.QUERIES
    rows = queries.vectors(spark, sf).where("id < 18").orderBy("id").collect()
    x = np.array([r["vec"][:3] for r in rows])
    pairs = [(12 + q, o, 1.0 if (q + o) % 3 == 0 else -1.0) for q in range(6) for o in range(12)]
    loss, _ = best_partition(18, pairs)
    delta, y = np.array([x[i] - x[j] for i, j, _ in pairs]), np.array([w for *_, w in pairs])
    c = x - x.mean(0)
    a, _ = solve_plane((delta * y[:, None]).T @ delta, c.T @ c)
    bits = c @ a > 0
    assert len(rows) == 18 and loss <= sum(w for i, j, w in pairs if bits[i] != bits[j])


def test_pairs_go_with_their_data(spark, sf):
    """Two feature sets in a row: each learns from its own pairs."""
    try:
        for name, dims in (("simplex", 27), ("skew", 9)):
            d = workloads.data(spark, sf, name)
            assert workloads.pairs_of(d, 3, 2, 3).a.shape[1] == dims
            workloads.forget()
    finally:
        workloads.forget()
