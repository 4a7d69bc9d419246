"""Registered queries that hold the learned core against SQL.

In two dimensions a plane has a closed form, so SQL can follow the whole way from sampled pairs over boosting to an
index and its answers: the queries here run the operators themselves (``training_pairs``, ``gram``, ``learn_family``,
``refresh_family``, ``build_index``, ``search``), not forms of them made for two dimensions. Families that are drawn
at random get their numbers from a rule, which SQL is given too.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import queries as base
from .functions import features as ft
from .operators import boost, exact, families, lsh, sampling
from .operators.embedding import QuerySensitiveEmbedding
from .operators.gram import Gram, gram
from .operators.index import build_index, reindex_tables, signatures
from .operators.search import search, verify
from .queries import ALPHA, CELL, CODES, DIMS, E, K, L2, MM, P1, P2, PAIRS, PLANES, SQL, _solve_sql, answer, asked, lit_list, pinned, pinned_family, pinned_layout, query, rounded, vectors

C, KEEP = 5, 10

# --- two dimensions: pairs, planes, trace --------------------------------------------------------------------------

E2 = "e AS (SELECT vec_id AS id, [embedding[1], embedding[2]]::DOUBLE[] AS v FROM embeddings)"
_ORDER = "((id % 1000003) * 7919 + (qid % 1000003) * 104729) % 1000003"
_PAIRS2 = f"""tq AS (SELECT id AS qid, v AS qv FROM e WHERE id % 50 = 25), td AS (SELECT qid, id, {L2} AS dist, {_ORDER} AS h, qv, v FROM tq, e WHERE id <> qid),
tk AS (SELECT *, row_number() OVER (PARTITION BY qid ORDER BY round(dist, 9), id) AS k FROM td), pool AS (SELECT id FROM e ORDER BY ((id % 1000003) * 7919) % 1000003, id LIMIT 5000),
tn AS (SELECT *, 1 AS y, row_number() OVER (PARTITION BY qid ORDER BY h, id) AS p FROM tk WHERE k <= {K}), tf AS (SELECT *, -1 AS y, row_number() OVER (PARTITION BY qid ORDER BY h, id) AS p FROM tk WHERE k > {C * K} AND id IN (SELECT id FROM pool)),
pr AS (SELECT qid, y, qv[1] AS qa0, qv[2] AS qa1, v[1] AS ob0, v[2] AS ob1, qv[1] - v[1] AS d0, qv[2] - v[2] AS d1 FROM (SELECT * FROM tn UNION ALL SELECT * FROM tf) WHERE p <= {KEEP}),
nn AS (SELECT count(*) AS n FROM e), mean AS (SELECT avg(v[1]) AS m0, avg(v[2]) AS m1 FROM e),
gr AS (SELECT sum((v[1] - m0) * (v[1] - m0)) AS g00, sum((v[1] - m0) * (v[2] - m1)) AS g01, sum((v[2] - m1) * (v[2] - m1)) AS g11, any_value(m0) AS m0, any_value(m1) AS m1 FROM e, mean)"""


def _parted(a0: str, a1: str) -> str:
    """Whether a plane has the ends of a pair on different sides; the row has the centre as m0 and m1."""
    return f"((({a0} * (qa0 - m0) + {a1} * (qa1 - m1)) > 0) <> (({a0} * (ob0 - m0) + {a1} * (ob1 - m1)) > 0))::INT"


def _weight(kind: str, t: int | str, p2: float = P2) -> str:
    near = f"pow({ALPHA}::DOUBLE, {t} * ({P1}::DOUBLE - r))"
    far = f"pow({ALPHA}::DOUBLE, {t} * (r - {p2}::DOUBLE))" if kind == "pairwise" else f"pow({ALPHA}::DOUBLE, {t} * (pow(mass / n, 1.0::DOUBLE / {MM}) - {P2}::DOUBLE)) * {MM}.0::DOUBLE / {t} * pow(r, {MM - 1})"
    return f"CASE WHEN y > 0 THEN {near} ELSE {far} END"


def _massed(source: str, t: str, by: str = "qid") -> str:
    """Rows with hit share r and the mass of their query."""
    return f"(SELECT *, sum(CASE WHEN y < 0 THEN pow(r, {MM}) ELSE 0 END) OVER (PARTITION BY {by}) * greatest(n - {C * K}, 1) / greatest(count(*) FILTER (y < 0) OVER (PARTITION BY {by}), 1) AS mass FROM (SELECT *, 1 - miss / {t}::DOUBLE AS r FROM {source}))"


def _scatter(source: str) -> str:
    return f"SELECT sum(y * w * d0 * d0) AS s00, sum(y * w * d0 * d1) AS s01, sum(y * w * d1 * d1) AS s11 FROM {source}"


def _learned(kind: str) -> str:
    """Two planes, z and zz, of a family, with the pairs' rows after each, w1 and w2."""
    return f"""{E2}, {_PAIRS2}, s1 AS ({_scatter('(SELECT *, 1.0 AS w FROM pr)')}), {_solve_sql('s1', 'z')},
t1 AS (SELECT pr.*, z.m0, z.m1, n, {_parted('z.a0', 'z.a1')} AS miss FROM pr, (SELECT a0, a1, m0, m1 FROM z) z, nn), w1 AS (SELECT *, {_weight(kind, 1)} AS w FROM {_massed('t1', '1')}),
s2 AS ({_scatter('w1')}), {_solve_sql('s2', 'zz')},
t2 AS (SELECT * REPLACE (miss + {_parted('zz.a0', 'zz.a1')} AS miss) FROM (SELECT qid, y, qa0, qa1, ob0, ob1, d0, d1, w1.m0, w1.m1, n, miss FROM w1), (SELECT a0, a1 FROM zz) zz), w2 AS (SELECT *, {_weight(kind, 2)} AS w FROM {_massed('t2', '2')})"""


def _options(kind: str, size: int = 2) -> boost.BoostOptions:
    return boost.BoostOptions(kind=kind, size=size, alpha=ALPHA, p1=P1, p2=P2, m=MM, k=K, c=C, ridge=0.0)


def flat(spark, sf) -> DataFrame:
    """The first two numbers of each embedding."""
    return vectors(spark, sf).select("id", F.slice("vec", 1, 2).alias("vec"))


def _training(v: DataFrame) -> DataFrame:
    return sampling.training_pairs(v, asked(v, 25), K, C, keep=KEEP)


def _family_2d(v: DataFrame, kind: str) -> tuple[families.PlaneFamily, Gram]:
    g = gram(v)
    return boost.learn_family(sampling.Pairs.collect(_training(v)), g, _options(kind)), g


_KINDS = ("pairwise", "budgeted")


@query(" UNION ALL ".join(f"SELECT * FROM (WITH {_learned(k)} SELECT '{k}' AS kind, way, plane_no, round(a0, 8) + 0 AS a0, round(a1, 8) + 0 AS a1 FROM (SELECT 0 AS plane_no, a0, a1 FROM z UNION ALL SELECT 1, a0, a1 FROM zz), (SELECT unnest(['driver', 'cluster']) AS way))" for k in _KINDS))
def learned_planes_2d(spark, sf):
    """Two boosted planes of each family from sampled pairs, learned on the driver and in the cluster."""
    v, rows = flat(spark, sf), []
    g, p = gram(v), _training(v)
    for kind in _KINDS:
        for way, f in (("driver", boost.learn_family(sampling.Pairs.collect(p), g, _options(kind))), ("cluster", boost.learn_family_cluster(p, g, _options(kind)))):
            rows += [(kind, way, i, float(a[0]), float(a[1])) for i, a in enumerate(f.coef)]
    return rounded(spark.createDataFrame(rows, "kind string, way string, plane_no int, a0 double, a1 double"), "a0", "a1", digits=8)


def _row_of_trace(kind: str, t: int, z: str, w: str) -> str:
    bad = f"sum((y < 0 AND r > {P2}::DOUBLE)::INT)" if kind == "pairwise" else f"count(DISTINCT CASE WHEN mass > n * pow({P2}::DOUBLE, {MM}) THEN qid END)"
    return f"SELECT '{kind}' AS kind, {t} AS plane_no, (SELECT round(root, 6) + 0 FROM {z}) AS loss, round(sum(w), 6) AS total_weight, (sum((y > 0 AND r < {P1}::DOUBLE)::INT) + {bad})::BIGINT AS violators FROM {w}"


@query(" UNION ALL ".join(f"SELECT * FROM (WITH {_learned(k)} {_row_of_trace(k, 0, 'z', 'w1')} UNION ALL {_row_of_trace(k, 1, 'zz', 'w2')})" for k in _KINDS))
def learning_trace_2d(spark, sf):
    """Loss, total weight and violators after each plane."""
    v, out = flat(spark, sf), None
    for kind in _KINDS:
        t = boost.trace_frame(spark, _family_2d(v, kind)[0]).select(F.lit(kind).alias("kind"), "plane_no", "loss", "total_weight", "violators")
        out = t if out is None else out.union(t)
    return rounded(out, "loss", "total_weight")


_LAYOUT2 = [[0], [1], [0, 1]]
_SIDE = "(({p}.a0 * (v[1] - {p}.m0) + {p}.a1 * (v[2] - {p}.m1)) > 0)::BIGINT"


def _search_sql(kind: str) -> str:
    code = f"c AS (SELECT id, v, {_SIDE.format(p='z')} AS b0, {_SIDE.format(p='zz')} AS b1 FROM e, z, zz)"
    hit = "h AS (SELECT a.id AS qid, b.id AS id, list_distance(a.v, b.v) AS dist FROM c a JOIN c b ON a.b0 = b.b0 OR a.b1 = b.b1 WHERE a.id % 50 = 0)"
    return f"WITH {_learned(kind)}, {code}, {hit} SELECT qid, id, round(dist, 6) + 0 AS dist, k::INT AS rank FROM (SELECT *, row_number() OVER (PARTITION BY qid ORDER BY round(dist, 9), id) AS k FROM h) WHERE k <= {K}"


def _search_2d(kind: str):
    def of(spark, sf):
        v = flat(spark, sf)
        f, g = _family_2d(v, kind)
        return answer(search(build_index(v, f, _LAYOUT2, g.n), v, asked(v), K))

    return of


def _buckets_2d(kind: str):
    def of(spark, sf):
        v = flat(spark, sf)
        f, g = _family_2d(v, kind)
        return build_index(v, f, _LAYOUT2, g.n).bucket_stats()

    return of


for _k in _KINDS:
    query(_search_sql(_k), f"learned_search_{_k}_2d")(_search_2d(_k))
    _code = f"c AS (SELECT {_SIDE.format(p='z')} AS b0, {_SIDE.format(p='zz')} AS b1 FROM e, z, zz)"
    query(f"WITH {_learned(_k)}, {_code} SELECT table_no, bucket, count(*) AS n FROM (SELECT 0 AS table_no, b0 AS bucket FROM c UNION ALL SELECT 1, b1 FROM c UNION ALL SELECT 2, 2 * b0 + b1 FROM c) GROUP BY ALL", f"learned_index_{_k}_2d")(_buckets_2d(_k))


#: A start of three planes, two of them alike, and a bound for far pairs so strict that one of these does harm.
_START, _STRICT = np.array([[1.0, 0.1], [1.0, 0.14], [0.9, 0.2]]), 0.3


def _refresh_sql() -> str:
    miss = "[" + ", ".join(_parted(repr(float(a)) + "::DOUBLE", repr(float(b)) + "::DOUBLE") for a, b in _START) + "]"
    return f"""WITH {E2}, {_PAIRS2}, b AS (SELECT pr.*, m0, m1, n, {miss} AS ms FROM pr, mean, nn), total AS (SELECT sum(w) AS before FROM (SELECT {_weight('pairwise', 3, _STRICT)} AS w FROM (SELECT *, 1 - list_sum(ms) / 3.0::DOUBLE AS r FROM b))),
o AS (SELECT b.*, j, list_sum(ms) - ms[j + 1] AS miss, 1 - (list_sum(ms) - ms[j + 1]) / 2.0::DOUBLE AS r FROM b, (SELECT unnest([0, 1, 2]) AS j)), w AS (SELECT *, {_weight('pairwise', 2, _STRICT)} AS w FROM o),
eff AS (SELECT j, before - sum(w) AS effect, any_value(before) AS before FROM w, total GROUP BY j, before), best AS (SELECT * FROM eff ORDER BY effect DESC, j LIMIT 1), own AS (SELECT w.*, best.before FROM w JOIN best ON w.j = best.j AND effect > 0),
s AS ({_scatter('own')}), {_solve_sql('s', 'x')},
aft AS (SELECT any_value(j) AS j, any_value(before) AS before, sum(w) AS after FROM (SELECT j, before, {_weight('pairwise', 3, _STRICT)} AS w FROM (SELECT j, before, y, 1 - (miss + {_parted('px.a0', 'px.a1')}) / 3.0::DOUBLE AS r FROM own, (SELECT a0, a1 FROM x) px)))
SELECT CASE WHEN after < t.before THEN j ELSE -1 END::INT AS swapped, round(t.before, 6) AS before, round(CASE WHEN after < t.before THEN after ELSE t.before END, 6) AS after, CASE WHEN after < t.before THEN round(a0, 8) + 0 END AS a0, CASE WHEN after < t.before THEN round(a1, 8) + 0 END AS a1 FROM aft, x, total t"""


@query(_refresh_sql())
def refreshed_family_2d(spark, sf):
    """One swap: the plane whose absence lowers the total weight most gives way to one learned without it."""
    v = flat(spark, sf)
    g, p, o = gram(v), sampling.Pairs.collect(_training(v)), _options("pairwise", 3)
    o.p2 = _STRICT
    start = families.PlaneFamily(g.mean, _START.copy())
    new, swapped = boost.refresh_family(start, p, g, o)
    total = lambda f: round(float(boost.weigh(boost.pair_shares(p, f), f.size, p.y, p.q, g.n, o).sum()), 6)
    a = [round(float(x), 8) + 0.0 for x in new.coef[swapped[0]]] if swapped else [None, None]
    return spark.createDataFrame([(swapped[0] if swapped else -1, total(start), total(new), *a)], "swapped int, before double, after double, a0 double, a1 double")


# --- pinned planes: effects, partial indexes, budgets ----------------------------------------------------------------


def _effect_sql(kind: str) -> str:
    alone = f"one AS (SELECT qid, y, j, (SELECT count(*) FROM e) AS n, CASE WHEN j < 0 THEN {PLANES} ELSE {PLANES - 1} END AS t, CASE WHEN j < 0 THEN r ELSE 1 - ((1 - r) * {PLANES} - ((x >> greatest(j, 0)) & 1)) / {PLANES - 1}::DOUBLE END AS r FROM p, (SELECT unnest(range(-1, {PLANES})) AS j))"
    mass = f"m AS (SELECT *, sum(CASE WHEN y < 0 THEN pow(r, {MM}) ELSE 0 END) OVER (PARTITION BY qid, j) * greatest(n - {C * K}, 1) / greatest(count(*) FILTER (y < 0) OVER (PARTITION BY qid, j), 1) AS mass FROM one)"
    return f"SELECT * FROM (WITH {PAIRS}, {alone}, {mass}, sw AS (SELECT j, sum({_weight(kind, 't')}) AS w FROM m GROUP BY j) SELECT '{kind}' AS kind, j::INT AS plane_no, round((SELECT w FROM sw WHERE j < 0) - w, 6) + 0 AS effect FROM sw WHERE j >= 0)"


@query(" UNION ALL ".join(_effect_sql(k) for k in _KINDS))
def plane_effect_pinned(spark, sf):
    """By how much the total weight is higher with each of twelve pinned planes than without it, for both families."""
    p, rows = sampling.Pairs.collect(_training(vectors(spark, sf))), []
    n = vectors(spark, sf).count()
    for kind in _KINDS:
        rows += [(kind, i, float(x)) for i, x in enumerate(boost.plane_effect(p, pinned_family(), n, _options(kind, PLANES)))]
    return rounded(spark.createDataFrame(rows, "kind string, plane_no int, effect double"), "effect")


_SWAP = 3


def _swapped() -> families.PlaneFamily:
    coef = pinned()
    coef[_SWAP] = pinned(PLANES + 1)[PLANES]
    return families.PlaneFamily(np.zeros(DIMS), coef)


_SIG2 = " + ".join(f"((list_inner_product(v, {lit_list(a)}) > 0)::BIGINT << {j})" for j, a in enumerate(_swapped().coef))


@query(f"WITH {E}, s AS (SELECT id, {_SIG2} AS sig FROM e) " + " UNION ALL ".join(f"SELECT {t} AS table_no, {base.bucket_sql(p)} AS bucket, id FROM s" for t, p in enumerate(pinned_layout())))
def reindexed_tables(spark, sf):
    """After the swap of one plane only tables that use it are hashed again; all rows are as if all were."""
    v, i = base._index(spark, sf)
    return reindex_tables(i, v, _swapped(), _SWAP).rows


SQL["candidate_budget"] = f"WITH {CODES}, n AS (SELECT qid, id, count(*) AS tables FROM h GROUP BY qid, id) SELECT qid, id, tables FROM n QUALIFY row_number() OVER (PARTITION BY qid ORDER BY tables DESC, id) <= 50"


@query(f"WITH {CODES}, x AS (SELECT DISTINCT h.qid, h.id, list_distance(a.v, b.v) AS dist FROM h JOIN e a ON a.id = h.qid JOIN e b ON b.id = h.id), r AS (SELECT * FROM x QUALIFY row_number() OVER (PARTITION BY qid ORDER BY round(dist, 9), id) <= {K}) SELECT qid, id FROM r WHERE qid <> id QUALIFY row_number() OVER (PARTITION BY qid ORDER BY {_ORDER}, id) <= 5")
def near_pairs_approximate(spark, sf):
    """Near pairs taken from the answers of an index instead of a scan."""
    v, i = base._index(spark, sf)
    return sampling.near_pairs(v, asked(v), K, keep=5, search=lambda q, k: search(i, v, q, k))


_U = "((((id % 1000003) * 7919) % 1000003) + 1) / 1000004.0::DOUBLE"


@query(f"""WITH {E}, u AS (SELECT id, {_U} AS u, -ln({_U}) / (1 + label % 3) AS w FROM e) SELECT 'data' AS mode, id FROM u WHERE u <= 0.05::DOUBLE
UNION ALL SELECT 'count', id FROM (SELECT id FROM u ORDER BY u, id LIMIT 12) UNION ALL SELECT 'weighted', id FROM (SELECT id FROM u ORDER BY w, id LIMIT 12)""")
def sampled_queries(spark, sf):
    """Training queries by rate, by count, and by weight."""
    e = vectors(spark, sf).join(base.load(spark, sf, "embeddings").select(F.col("vec_id").alias("id"), "label"), "id")
    u = (F.pmod(F.pmod("id", F.lit(1000003)) * 7919, F.lit(1000003)) + 1) / F.lit(1000004.0)
    kinds = {"data": {"rate": 0.05}, "count": {"count": 12}, "weighted": {"count": 12, "mode": "weighted", "weight": 1 + F.col("label") % 3}}
    out = None
    for name, options in kinds.items():
        s = sampling.sample_queries(e, order=u, **options).select(F.lit(name).alias("mode"), F.col("qid").alias("id"))
        out = s if out is None else out.union(s)
    return out


# --- p-stable projections by a rule: probes, ladder, width -----------------------------------------------------------

_OFFSET = [round(0.13 * (j + 1), 6) for j in range(6)]
_PAIRED = [[0, 1, 2], [3, 4, 5]]


def _stable(width: float) -> families.PStableFamily:
    return families.PStableFamily(pinned(6) * 1.1, np.array(_OFFSET), width)


def _place(width: float) -> str:
    """The projections over the width as a list."""
    return "[" + ", ".join(f"(list_inner_product(v, [{', '.join(f'{x!r}::DOUBLE' for x in a.tolist())}]) + {b!r}::DOUBLE) / {width!r}::DOUBLE" for a, b in zip(_stable(width).coef, _OFFSET, strict=True)) + "]"


_PROBED = f"""{E}, pp AS (SELECT id, v, {_place(CELL)} AS p FROM e), pc AS (SELECT id, v, list_transform(p, lambda x: floor(x)::BIGINT) AS c, list_transform(p, lambda x: x - floor(x)) AS f FROM pp),
pt AS (SELECT id, 0 AS t, c[1:3] AS c, f[1:3] AS f FROM pc UNION ALL SELECT id, 1, c[4:6], f[4:6] FROM pc), pm AS (SELECT *, list_transform(f, lambda x: CASE WHEN x < 0.5 THEN x ELSE 1 - x END) AS m FROM pt),
pb AS (SELECT *, list_position(m, list_min(m)) AS spot FROM pm), pq AS (SELECT id AS qid, t, c AS k FROM pb WHERE id % 50 = 0 UNION ALL SELECT id, t, list_transform(range(1, 4), lambda i: c[i] + CASE WHEN i <> spot THEN 0 WHEN f[i] < 0.5 THEN -1 ELSE 1 END) FROM pb WHERE id % 50 = 0),
h AS (SELECT DISTINCT qid, pt.id FROM pq JOIN pt ON pq.t = pt.t AND pq.k = pt.c), x AS (SELECT h.qid, h.id, list_distance(a.v, b.v) AS dist FROM h JOIN e a ON a.id = h.qid JOIN e b ON b.id = h.id)"""


@query(f"WITH {_PROBED} SELECT qid, id, round(dist, 6) + 0 AS dist, k::INT AS rank FROM (SELECT *, row_number() OVER (PARTITION BY qid ORDER BY round(dist, 9), id) AS k FROM x) WHERE k <= {K}")
def pstable_two_probes(spark, sf):
    """Each table's own cell and the one beyond the nearest wall."""
    v = vectors(spark, sf)
    return answer(search(base._pstable_index(v), v, asked(v), K, probes=2))


_R0, _GROW, _RUNGS, _PER = 0.55, 1.5, 3, 1.6


def _rung_sql(r: int) -> str:
    radius = _R0 * _GROW**r
    last = r == _RUNGS - 1
    open_ = "q" if r == 0 else f"(SELECT * FROM o{r - 1})"
    return f"""c{r} AS (SELECT id, list_transform({_place(_PER * radius)}, lambda x: floor(x)::BIGINT) AS c FROM e), t{r} AS (SELECT id, 0 AS t, c[1:3] AS k FROM c{r} UNION ALL SELECT id, 1, c[4:6] FROM c{r}),
h{r} AS (SELECT DISTINCT q.qid, b.id FROM {open_} q JOIN t{r} a ON a.id = q.qid JOIN t{r} b ON a.t = b.t AND a.k = b.k), x{r} AS (SELECT h.qid, h.id, list_distance(a.v, b.v) AS dist FROM h{r} h JOIN e a ON a.id = h.qid JOIN e b ON b.id = h.id),
r{r} AS (SELECT *, row_number() OVER (PARTITION BY qid ORDER BY round(dist, 9), id) AS rank FROM x{r} WHERE dist <= {_GROW * radius!r}::DOUBLE QUALIFY rank <= {K}), f{r} AS (SELECT *, count(*) OVER (PARTITION BY qid) AS found FROM r{r}),
d{r} AS (SELECT q.qid, {r} AS rung, coalesce(found, 0) AS found, id, dist, rank FROM {open_} q {'LEFT ' if last else ''}JOIN f{r} f ON f.qid = q.qid {'' if last else f'WHERE found >= {K}'}), o{r} AS (SELECT qid FROM {open_} q WHERE qid NOT IN (SELECT qid FROM d{r}))"""


@query(f"WITH {E}, {', '.join(_rung_sql(r) for r in range(_RUNGS))} " + " UNION ALL ".join(f"SELECT qid, rung::INT AS rung, found, id, round(dist, 6) + 0 AS dist, rank::INT AS rank FROM d{r}" for r in range(_RUNGS)))
def radius_ladder_pinned(spark, sf):
    """Growing balls with pinned projections until a query has all its neighbours; the last rung answers for the rest."""
    v = vectors(spark, sf)
    draw = lambda rung, width: (_stable(width), _PAIRED, 1 << 62)
    got = lsh.lsh_radius_ladder(v, asked(v), K, _R0, _GROW, _RUNGS, width_per_radius=_PER, draw=draw)
    return rounded(got.select("qid", "rung", "found", "id", "dist", F.col("rank").cast("int").alias("rank")), "dist")


def _width_sql(w: float) -> str:
    return f"""SELECT * FROM (WITH {E}, {base.TRUTH}, c AS (SELECT id, list_transform({_place(w)}, lambda x: floor(x)::BIGINT) AS c FROM e), t AS (SELECT id, 0 AS t, c[1:3] AS k FROM c UNION ALL SELECT id, 1, c[4:6] FROM c),
h AS (SELECT DISTINCT a.id AS qid, b.id FROM t a JOIN t b ON a.t = b.t AND a.k = b.k WHERE a.id % 50 = 0) SELECT {w!r}::DOUBLE AS width, round((SELECT count(*) FROM h JOIN tr USING (qid, id)) / (SELECT count(*) FROM tr)::DOUBLE, 6) AS recall, round((SELECT count(*) FROM h) / ((SELECT count(*) FROM e) * (SELECT count(*) FROM q))::DOUBLE, 6) AS check_rate)"""


@query(" UNION ALL ".join(_width_sql(w) for w in (0.5, 1.0, 2.0)))
def width_tuning_pinned(spark, sf):
    """Recall and candidates by the width of the cells."""
    v = vectors(spark, sf)
    rows = lsh.tune_width(v, asked(v), [0.5, 1.0, 2.0], K, draw=lambda width: (_stable(width), _PAIRED, 1 << 62))
    return rounded(spark.createDataFrame([(r["width"], r["recall"], r["check_rate"]) for r in rows], "width double, recall double, check_rate double"), "recall", "check_rate")


# --- spectral bits and the query-sensitive embedding -----------------------------------------------------------------

_AXES = np.round(pinned(3) / np.linalg.norm(pinned(3), axis=1)[:, None], 6)
_BITS, _SPECTRAL = 6, [[0, 1, 2], [3, 4, 5]]
_SPEC = f"""{E}, x AS (SELECT id, v, unnest([0, 1, 2]) AS axis, unnest([{', '.join(f'list_inner_product(v, {lit_list(a)})' for a in _AXES)}]) AS p FROM e), sp AS (SELECT axis, min(p) AS low, greatest(max(p) - min(p), 1e-12::DOUBLE) AS span FROM x GROUP BY axis),
md AS (SELECT axis, m, low, span, row_number() OVER (ORDER BY pow(m / span, 2), axis, m) - 1 AS bit FROM sp, (SELECT unnest(range(1, {_BITS + 1})) AS m) QUALIFY bit < {_BITS}),
sg AS (SELECT id, sum((sin(pi() / 2 + m * pi() / span * (p - low)) > 0)::BIGINT << bit)::BIGINT AS sig FROM x JOIN md USING (axis) GROUP BY id)"""


def _spectral(v: DataFrame) -> families.SpectralFamily:
    return families.SpectralFamily.fit(v, _BITS, projection=ft.Projection(np.zeros(DIMS), _AXES, np.zeros(3)))


@query(f"WITH {_SPEC} SELECT id, sig FROM sg")
def spectral_bits_pinned(spark, sf):
    """Ranges, modes and bits over three pinned axes."""
    v = vectors(spark, sf)
    return signatures(v, _spectral(v))


@query(f"WITH {_SPEC}, c AS ({' UNION ALL '.join(f'SELECT id, {t} AS t, {base.bucket_sql(p)} AS b FROM sg' for t, p in enumerate(_SPECTRAL))}), h AS (SELECT DISTINCT a.id AS qid, b.id FROM c a JOIN c b USING (t, b) WHERE a.id % 50 = 0), d AS (SELECT h.qid, h.id, list_distance(a.v, b.v) AS dist FROM h JOIN e a ON a.id = h.qid JOIN e b ON b.id = h.id) SELECT qid, id, round(dist, 6) + 0 AS dist, k::INT AS rank FROM (SELECT *, row_number() OVER (PARTITION BY qid ORDER BY round(dist, 9), id) AS k FROM d) WHERE k <= {K}")
def spectral_search_pinned(spark, sf):
    v = vectors(spark, sf)
    return answer(search(build_index(v, _spectral(v), _SPECTRAL), v, asked(v), K))


_PIVOTS = (1, 7, 13)
_QSE = f"""{E}, pv AS (SELECT (SELECT v FROM e WHERE id = 1) AS p0, (SELECT v FROM e WHERE id = 7) AS p1, (SELECT v FROM e WHERE id = 13) AS p2), em AS (SELECT id, v, [list_distance(v, p0), (list_inner_product(v, p2) - list_inner_product(v, p1) - list_inner_product(p1, p2) + list_inner_product(p1, p1)) / list_distance(p1, p2), list_distance(v, p2)] AS f FROM e, pv),
w AS (SELECT id AS qid, v AS qv, f AS qf, [CASE WHEN f[1] BETWEEN 1.2 AND 1.5 THEN 0.8::DOUBLE ELSE 0 END, CASE WHEN f[2] BETWEEN 0.5 AND 0.9 THEN 0.5::DOUBLE ELSE 0 END, 0.3::DOUBLE] AS w FROM em WHERE id % 50 = 0),
d AS (SELECT qid, id, abs(f[1] - qf[1]) * w[1] + abs(f[2] - qf[2]) * w[2] + abs(f[3] - qf[3]) * w[3] AS near, list_distance(qv, v) AS dist FROM em, w), c AS (SELECT * FROM d QUALIFY row_number() OVER (PARTITION BY qid ORDER BY round(near, 9), id) <= 40)"""


@query(f"WITH {_QSE} SELECT qid, id, round(dist, 6) + 0 AS dist, k::INT AS rank FROM (SELECT *, row_number() OVER (PARTITION BY qid ORDER BY round(dist, 9), id) AS k FROM c) WHERE k <= {K}")
def embedding_search_pinned(spark, sf):
    """Forty candidates by a weighted l1 distance of three one-dimensional embeddings, verified."""
    v = vectors(spark, sf)
    rows = {r["id"]: r["vec"] for r in v.where(F.col("id").isin(*_PIVOTS)).collect()}
    model = QuerySensitiveEmbedding(np.array([rows[i] for i in _PIVOTS]), [(0, -1), (1, 2), (2, -1)], [(1.2, 1.5), (0.5, 0.9), (-1e9, 1e9)], [0.8, 0.5, 0.3])
    found = model.candidates(v, asked(v), 40).select("qid", "id")
    return answer(exact.ranked(verify(found, v, asked(v)), K))


# --- principal axes ---------------------------------------------------------------------------------------------------

_COV = f"{E2}, co AS (SELECT var_pop(v[1]) AS a, covar_pop(v[1], v[2]) AS b, var_pop(v[2]) AS d FROM e), ev AS (SELECT *, (a + d) / 2 + sqrt(pow((a - d) / 2, 2) + b * b) AS l1, (a + d) / 2 - sqrt(pow((a - d) / 2, 2) + b * b) AS l2 FROM co), ax AS (SELECT *, b / sqrt(b * b + (l1 - a) * (l1 - a)) AS x0, (l1 - a) / sqrt(b * b + (l1 - a) * (l1 - a)) AS x1 FROM ev)"


@query(f"WITH {_COV} SELECT round(l1, 9) AS first, round(l2, 9) AS second, round(x0 * s, 7) + 0 AS x0, round(x1 * s, 7) + 0 AS x1 FROM (SELECT *, sign(CASE WHEN abs(x0) >= abs(x1) THEN x0 ELSE x1 END) AS s FROM ax)")
def pca_axes_2d(spark, sf):
    _, p = ft.pca(flat(spark, sf), 2)
    return spark.createDataFrame([(*(round(float(x), 9) for x in p.eigenvalues), *(round(float(x), 7) + 0.0 for x in p.axes[0]))], "first double, second double, x0 double, x1 double")


@query(f"WITH {_COV} SELECT axis, round(CASE axis WHEN 1 THEN l1 ELSE l2 END / (l1 + l2), 8) AS ours, round(CASE axis WHEN 1 THEN l1 ELSE l2 END / (l1 + l2), 8) AS library FROM ev, (SELECT unnest([1, 2]) AS axis)")
def mllib_pca_crosscheck(spark, sf):
    """Explained shares of two axes, ours and the library's, against their closed form."""
    from pyspark.ml.feature import PCA
    from pyspark.ml.functions import array_to_vector

    v = flat(spark, sf)
    theirs = PCA(k=2, inputCol="f", outputCol="p").fit(v.select(array_to_vector("vec").alias("f"))).explainedVariance.toArray()
    _, p = ft.pca(v, 2)
    ours = p.eigenvalues / p.eigenvalues.sum()
    return spark.createDataFrame([(i + 1, round(float(ours[i]), 8), round(float(theirs[i]), 8)) for i in range(2)], "axis int, ours double, library double")


# --- accounting of checks -----------------------------------------------------------------------------------------------


@query(f"WITH {base._PREC}, tot AS (SELECT sum(hits) AS hits, sum(checked) AS checked, count(*) AS answered FROM pr), q0 AS (SELECT count(*) AS n FROM q) SELECT round(checked / q0.n::DOUBLE, 6) AS candidates, round(hits / checked::DOUBLE, 6) AS precision, round(checked / q0.n::DOUBLE / (SELECT count(*) FROM e), 6) AS check_rate, round((hits / (q0.n * {K}.0::DOUBLE)) * {K} / (hits / checked::DOUBLE), 6) AS recall_times_k_over_precision FROM tot, q0")
def check_accounting(spark, sf):
    """What an index checks: recall times k over precision is the number of candidates."""
    from .operators import metrics
    from .operators.search import collisions

    v, i = base._index(spark, sf)
    per = metrics.precision_report(collisions(i, asked(v)), exact.exact_knn(v, asked(v), K), K, i.n)
    s = per.agg(F.avg("checked").alias("candidates"), (F.sum(F.col("recall") * K) / F.sum("checked")).alias("precision"), F.avg("check_rate").alias("check_rate"), F.avg("recall").alias("recall"))
    return rounded(s.select("candidates", "precision", "check_rate", (F.col("recall") * K / F.col("precision")).alias("recall_times_k_over_precision")), "candidates", "precision", "check_rate", "recall_times_k_over_precision")
