"""Registered queries of the search engine. Searches take every row whose id is divisible by 50 as a query, against
all rows; whole tables are read."""

from __future__ import annotations

import math

import numpy as np
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .functions import features as ft
from .functions import theory
from .functions.distance import dist_expr
from .operators import boost, exact, families, lsh, metrics, native, sampling
from .operators.embedding import QuerySensitiveEmbedding, training_triples
from .operators.blocks import small_side
from .operators.gram import gram, pair_scatter, plane_loss, relaxed_loss
from .operators.index import Index, build_index, signatures
from .operators.search import candidates, collisions, indexed_graph, query_codes, search
from .plans import planner, workloads
from .sources.tables import load, scratch_path
from .streaming import streams

K = 10
#: Pinned planes for checks against SQL: a rule gives coefficients, SQL gets the same numbers.
PLANES, DIMS, TABLES, WIDTH = 12, 64, 6, 4
ALPHA, P1, P2, MM = 1.3, 0.9, 0.62, 11


def pinned(planes: int = PLANES, dims: int = DIMS) -> np.ndarray:
    return np.round([[math.sin(0.7 + 1.3 * j + 0.9 * i * (j + 1)) for i in range(dims)] for j in range(planes)], 6)


def pinned_family() -> families.PlaneFamily:
    return families.PlaneFamily(np.zeros(DIMS), pinned())


def pinned_layout(tables: int = TABLES, m: int = WIDTH) -> list[list[int]]:
    return [[(5 * t + 7 * j) % PLANES for j in range(m)] for t in range(tables)]


def vectors(spark: SparkSession, sf: str) -> DataFrame:
    return ft.embedding_vectors(load(spark, sf, "embeddings"))


def asked(objects: DataFrame, residue: int = 0) -> DataFrame:
    return objects.where(F.pmod("id", F.lit(50)) == residue).select(F.col("id").alias("qid"), F.col("vec").alias("qvec"))


def rounded(df: DataFrame, *cols: str, digits: int = 6) -> DataFrame:
    return df.withColumns({c: F.round(c, digits) + F.lit(0.0) for c in cols})  # no negative zeros


def answer(df: DataFrame) -> DataFrame:
    return rounded(df.select("qid", "id", "dist", F.col("rank").cast("int").alias("rank")), "dist")


QUERIES: dict = {}
SQL: dict[str, str] = {}


def query(sql: str | None = None, name: str | None = None):
    def add(fn):
        QUERIES[name or fn.__name__] = fn
        if sql:
            SQL[name or fn.__name__] = sql
        return fn

    return add


# --- SQL pieces -------------------------------------------------------------------------------------------------

E = "e AS (SELECT vec_id AS id, embedding::DOUBLE[] AS v, label FROM embeddings), q AS (SELECT id AS qid, v AS qv, label AS qlabel FROM e WHERE id % 50 = 0)"
L2 = "list_distance(qv, v)"
DISTS = {
    "l2": L2, "cosine": "1 - list_inner_product(qv, v) / (sqrt(list_inner_product(qv, qv)) * sqrt(list_inner_product(v, v)))", "dot": "-list_inner_product(qv, v)",
    "l1": "list_sum(list_transform(range(1, len(v) + 1), lambda i: abs(qv[i] - v[i])))", "sql2": "list_sum(list_transform(range(1, len(v) + 1), lambda i: (qv[i] - v[i]) * (qv[i] - v[i])))",
    "kl": "list_sum(list_transform(range(1, len(v) + 1), lambda i: qv[i] * ln(qv[i] / v[i])))", "kl_reverse": "list_sum(list_transform(range(1, len(v) + 1), lambda i: v[i] * ln(v[i] / qv[i])))",
    "js": "0.5::DOUBLE * list_sum(list_transform(range(1, len(v) + 1), lambda i: qv[i] * ln(2 * qv[i] / (qv[i] + v[i])) + v[i] * ln(2 * v[i] / (qv[i] + v[i]))))",
}


def knn_sql(dist: str, source: str = E, k: int = K, where: str = "true") -> str:
    return f"""WITH {source}, d AS (SELECT qid, id, {dist} AS dist FROM q, e WHERE {where}),
r AS (SELECT *, row_number() OVER (PARTITION BY qid ORDER BY round(dist, 9), id) AS k FROM d)
SELECT qid, id, round(dist, 6) + 0 AS dist, k::INT AS rank FROM r WHERE k <= {k}"""


def letters_sql(table: str, id_col: str, text_col: str) -> str:
    counts = ", ".join(f"(length(t) - length(replace(t, '{c}', '')) + 1)::DOUBLE" for c in ft.LETTERS)
    return f"""t AS (SELECT {id_col}::BIGINT AS id, lower(coalesce({text_col}, '')) AS t FROM {table}), c AS (SELECT id, [{counts}] AS c FROM t),
e AS (SELECT id, list_transform(c, lambda x: x / list_sum(c)) AS v FROM c), q AS (SELECT id AS qid, v AS qv FROM e WHERE id % 50 = 0)"""


def lit_list(row) -> str:
    return "[" + ", ".join(f"{x:.6f}::DOUBLE" for x in row) + "]"


SIG = " + ".join(f"((list_inner_product(v, {lit_list(a)}) > 0)::BIGINT << {j})" for j, a in enumerate(pinned()))
SIGS = f"{E}, s AS (SELECT id, v, {SIG} AS sig FROM e)"
#: The sampled training pairs as the operators take them: near and far ones of the queries with residue 25.
_ORDER = "((id % 1000003) * 7919 + (qid % 1000003) * 104729) % 1000003"
_SAMPLED = f"""tq AS (SELECT id AS qid, v AS qv FROM e WHERE id % 50 = 25), td AS (SELECT qid, id, {L2} AS dist, {_ORDER} AS h FROM tq, e WHERE id <> qid),
tk AS (SELECT *, row_number() OVER (PARTITION BY qid ORDER BY round(dist, 9), id) AS k FROM td), pool AS (SELECT id FROM e ORDER BY ((id % 1000003) * 7919) % 1000003, id LIMIT 5000),
tn AS (SELECT qid, id, 1 AS y, row_number() OVER (PARTITION BY qid ORDER BY h, id) AS p FROM tk WHERE k <= {K}), tf AS (SELECT qid, id, -1 AS y, row_number() OVER (PARTITION BY qid ORDER BY h, id) AS p FROM tk WHERE k > {5 * K} AND id IN (SELECT id FROM pool)),
sampled AS (SELECT qid, id, y FROM (SELECT * FROM tn UNION ALL SELECT * FROM tf) WHERE p <= 10)"""
PAIRS = f"{SIGS}, {_SAMPLED}, p AS (SELECT qid, s.id, y, xor(a.sig, s.sig) AS x, 1 - bit_count(xor(a.sig, s.sig)) / {PLANES}::DOUBLE AS r, a.v AS qv, s.v AS v FROM sampled JOIN s a ON a.id = qid JOIN s ON s.id = sampled.id)"


def bucket_sql(planes: list[int]) -> str:
    return " + ".join(f"(((sig >> {p}) & 1) << {len(planes) - 1 - j})" for j, p in enumerate(planes))


CODES = f"{SIGS}, c AS ({' UNION ALL '.join(f'SELECT id, {t} AS table_no, {bucket_sql(p)} AS bucket FROM s' for t, p in enumerate(pinned_layout()))}), h AS (SELECT a.id AS qid, b.id AS id, a.table_no FROM c a JOIN c b USING (table_no, bucket) WHERE a.id % 50 = 0)"
TRUTH = f"d AS (SELECT qid, id, {L2} AS dist FROM q, e), tr AS (SELECT *, row_number() OVER (PARTITION BY qid ORDER BY round(dist, 9), id) AS rank FROM d QUALIFY rank <= {K})"


# --- exact searches ---------------------------------------------------------------------------------------------


def _exact(metric: str, impl: str = "arrow"):
    return lambda spark, sf: answer(exact.exact_knn(vectors(spark, sf), asked(vectors(spark, sf)), K, metric, impl=impl))


for _m in ("l2", "cosine", "dot", "l1", "sql2"):
    query(knn_sql(DISTS[_m]), f"exact_knn_{_m}")(_exact(_m))
query(knn_sql(DISTS["l2"]), "exact_knn_native")(_exact("l2", "native"))

CUST = """e AS (SELECT o_custkey AS id, [count(*)::DOUBLE, sum(o_totalprice) / 1000, avg(o_totalprice) / 1000, max(o_totalprice) / 1000, min(o_totalprice) / 1000, avg((o_orderstatus = 'F')::INT::DOUBLE)] AS v FROM orders GROUP BY o_custkey),
q AS (SELECT id AS qid, v AS qv FROM e WHERE id % 50 = 0)"""


def customers(spark: SparkSession, sf: str) -> DataFrame:
    p = F.col("o_totalprice")
    g = load(spark, sf, "orders").groupBy(F.col("o_custkey").alias("id")).agg(F.array(F.count("*").cast("double"), F.sum(p) / 1000, F.avg(p) / 1000, F.max(p) / 1000, F.min(p) / 1000, F.avg((F.col("o_orderstatus") == "F").cast("double"))).alias("vec"))
    return g


@query(knn_sql(L2, CUST))
def exact_knn_customers(spark, sf):
    c = customers(spark, sf)
    return answer(exact.exact_knn(c, asked(c), K))


def _letters(spark, sf, table="documents", id_col="doc_id", text_col="text"):
    return ft.letter_shares(load(spark, sf, table), text_col, id_col)


for _m in ("kl", "kl_reverse", "js"):
    query(knn_sql(DISTS[_m], letters_sql("documents", "doc_id", "text")), f"exact_knn_{_m}_letters")(lambda spark, sf, m=_m: answer(exact.exact_knn(_letters(spark, sf), asked(_letters(spark, sf)), K, m)))
for _t, _i, _c in (("pages", "page_id", "html"), ("benchmark", "item_id", "text"), ("conversations", "conv_id * 1000 + turn", "text")):
    query(knn_sql(DISTS["kl"], letters_sql(_t, f"({_i})", _c)), {"pages": "page_text_knn", "benchmark": "benchmark_passage_knn", "conversations": "conversation_turn_knn"}[_t])(
        lambda spark, sf, t=_t, i=_i, c=_c: (lambda x: answer(exact.exact_knn(x, asked(x), K, "kl")))(ft.letter_shares(load(spark, sf, t).withColumn("__id", F.expr(i)), c, "__id"))
    )


@query(knn_sql(L2, where="label = qlabel"))
def exact_knn_filtered(spark, sf):
    """The predicate holds before the search: neighbours with the query's own label."""
    e = load(spark, sf, "embeddings").select(F.col("vec_id").alias("id"), F.col("embedding").cast("array<double>").alias("vec"), "label")
    q = e.where(F.pmod("id", F.lit(50)) == 0).select(F.col("id").alias("qid"), F.col("vec").alias("qvec"), "label")
    found = e.join(small_side(q), "label").select("qid", "id", dist_expr("l2", "qvec", "vec").alias("dist"))
    return answer(exact.ranked(found, K))


@query(f"WITH {E} SELECT qid, id, round({L2}, 6) AS dist FROM q, e WHERE {L2} <= 1.25")
def ball_query(spark, sf):
    return rounded(exact.range_nn(vectors(spark, sf), asked(vectors(spark, sf)), 1.25), "dist")


@query(f"WITH {E} SELECT qid, id, round({L2}, 6) AS dist FROM q, e WHERE {L2} <= 1.22")
def band_range_join(spark, sf):
    v = vectors(spark, sf)
    return rounded(exact.band_join(v, asked(v), 1.22, F.col("vec")[0], F.col("qvec")[0]), "dist")


GRAPH = f"{E}, d AS (SELECT a.id AS id, b.id AS nb, list_distance(a.v, b.v) AS dist FROM e a, e b WHERE a.id <> b.id), g AS (SELECT *, row_number() OVER (PARTITION BY id ORDER BY round(dist, 9), nb) AS k FROM d QUALIFY k <= 5)"


@query(f"WITH {GRAPH} SELECT id, nb, k::INT AS rank FROM g")
def knn_self_graph(spark, sf):
    return exact.self_graph(vectors(spark, sf), 5).select("id", "nb", F.col("rank").cast("int").alias("rank"))


@query(f"WITH {GRAPH} SELECT a.id AS a, a.nb AS b FROM g a JOIN g b ON a.id = b.nb AND a.nb = b.id WHERE a.id < a.nb")
def mutual_knn(spark, sf):
    return exact.mutual(exact.self_graph(vectors(spark, sf), 5))


@query(f"WITH {E}, {TRUTH}, d2 AS (SELECT qid, id, {L2} AS dist FROM q, e QUALIFY row_number() OVER (PARTITION BY qid ORDER BY round({L2}, 9), id) <= 13), m AS (SELECT qid, max(dist) AS kth FROM d2 GROUP BY qid) SELECT tr.qid, tr.id, round(tr.dist, 6) AS dist, tr.dist <= kth AS within FROM tr JOIN m USING (qid)")
def slack_knn(spark, sf):
    """k' = 13 for k = 10 and delta = 0.8; every answer lies within the true k'-th distance."""
    v = vectors(spark, sf)
    kth = exact.exact_knn(v, asked(v), math.ceil(K / 0.8)).groupBy("qid").agg(F.max("dist").alias("kth"))
    got = exact.knn_with_slack(lambda q, k: exact.exact_knn(v, q, k), asked(v), K, 0.8)
    return rounded(got.join(kth, "qid").select("qid", "id", "dist", (F.col("dist") <= F.col("kth")).alias("within")), "dist")


HALF = f"{E}, {TRUTH}, dh AS (SELECT qid, id, {L2} AS dist, row_number() OVER (PARTITION BY qid ORDER BY round({L2}, 9), id) AS rank FROM q, e WHERE id % 2 = 0 QUALIFY rank <= {K})"


@query(f"WITH {HALF}, r AS (SELECT tr.qid, count(dh.id) / {K}::DOUBLE AS recall FROM tr LEFT JOIN dh ON dh.qid = tr.qid AND dh.id = tr.id GROUP BY tr.qid) SELECT qid, recall, recall >= 0.5::DOUBLE AS ok FROM r")
def recall_contract(spark, sf):
    """How an answer from half of the table meets a recall of one half."""
    v = vectors(spark, sf)
    truth, half = exact.exact_knn(v, asked(v), K), exact.exact_knn(v.where("id % 2 = 0"), asked(v), K)
    return metrics.recall_contract(half, truth, K, 0.5)


@query(f"WITH {HALF}, f AS (SELECT qid, max(dist) AS far FROM dh GROUP BY qid), k AS (SELECT qid, max(dist) AS kth FROM tr GROUP BY qid) SELECT qid, round(far / kth, 6) AS ratio, far <= kth * 1.05::DOUBLE AS ok FROM k JOIN f USING (qid)")
def c_approx_contract(spark, sf):
    v = vectors(spark, sf)
    truth, half = exact.exact_knn(v, asked(v), K), exact.exact_knn(v.where("id % 2 = 0"), asked(v), K)
    return rounded(metrics.c_approx_ok(half, truth, 1.05), "ratio")


@query(f"WITH {HALF}, b AS (SELECT tr.qid, tr.dist AS t, dh.dist AS a FROM tr LEFT JOIN dh ON dh.qid = tr.qid AND dh.rank = tr.rank) SELECT qid, round(avg(CASE WHEN t = 0 AND a = 0 THEN 1 WHEN t <> 0 THEN a / t END), 6) AS ratio, sum((a IS NOT NULL AND t = 0 AND a <> 0)::INT)::BIGINT AS undefined, sum((a IS NULL)::INT)::BIGINT AS missing FROM b GROUP BY qid")
def error_ratio_report(spark, sf):
    v = vectors(spark, sf)
    truth, half = exact.exact_knn(v, asked(v), K), exact.exact_knn(v.where("id % 2 = 0"), asked(v), K)
    return rounded(metrics.error_ratio(half, truth, K), "ratio")


# --- pairs, Gram, planes ----------------------------------------------------------------------------------------


@query(f"WITH {E}, {_SAMPLED} SELECT qid, id, y FROM sampled")
def training_pairs(spark, sf):
    v = vectors(spark, sf)
    return sampling.training_pairs(v, asked(v, 25), K, 5).select("qid", "id", "y")


def _matrix(spark, m: np.ndarray) -> DataFrame:
    n = len(m)
    return rounded(spark.createDataFrame([(i + 1, j + 1, float(m[i, j])) for i in range(n) for j in range(n)], "i int, j int, value double"), "value")


_GRAM_SQL = "WITH x AS ({}), m AS (SELECT i, avg(x) AS m FROM x GROUP BY i), c AS (SELECT id, x.i, x - m AS x FROM x JOIN m USING (i)) SELECT a.i::INT AS i, b.i::INT AS j, round(sum(a.x * b.x), 6) AS value FROM c a JOIN c b USING (id) GROUP BY a.i, b.i"


@query(_GRAM_SQL.format("SELECT vec_id AS id, unnest(range(1, 65)) AS i, unnest(embedding)::DOUBLE AS x FROM embeddings"))
def gram_matrix(spark, sf):
    return _matrix(spark, gram(vectors(spark, sf)).matrix)


@query(_GRAM_SQL.format("SELECT id, unnest([1, 2, 3]) AS i, unnest(v) AS x FROM (SELECT row_number() OVER () AS id, [l_quantity / 50, l_extendedprice / 100000, l_discount]::DOUBLE[] AS v FROM lineitem)"))
def gram_lineitem(spark, sf):
    li = load(spark, sf, "lineitem").select(F.lit(0).alias("id"), F.array(F.col("l_quantity") / 50, F.col("l_extendedprice") / 100000, F.col("l_discount")).alias("vec"))
    return _matrix(spark, gram(li).matrix)


def _pairs(spark, sf) -> DataFrame:
    """The sampled training pairs, with signatures' hit share."""
    v = vectors(spark, sf)
    sigs, asks = signatures(v, pinned_family()), signatures(asked(v, 25).toDF("id", "vec"), pinned_family()).toDF("qid", "qsig")
    p = sampling.training_pairs(v, asked(v, 25), K, 5).join(sigs, "id").join(asks, "qid")
    return p.select("qid", "id", "y", native.hit_share("qsig", "sig", PLANES).alias("r"), "qvec", "vec", "delta")


@query(f"WITH {PAIRS}, x AS (SELECT y, unnest(range(1, 65)) AS i, unnest(list_transform(range(1, 65), lambda i: qv[i] - v[i])) AS d, qid, id FROM p) SELECT a.i::INT AS i, b.i::INT AS j, round(sum(a.y * a.d * b.d), 6) AS value FROM x a JOIN x b USING (qid, id) GROUP BY a.i, b.i")
def pair_scatter_matrix(spark, sf):
    return _matrix(spark, pair_scatter(_pairs(spark, sf).withColumn("w", F.lit(1.0))))


_LOSS = " UNION ALL ".join(f"SELECT {j} AS plane_no, round(sum(y * ((list_inner_product(qv, {lit_list(a)}) > 0) <> (list_inner_product(v, {lit_list(a)}) > 0))::INT), 6)::DOUBLE AS loss_bin, round(sum(y * pow(list_inner_product(qv, {lit_list(a)}) - list_inner_product(v, {lit_list(a)}), 2)), 6) AS loss_real FROM p" for j, a in enumerate(pinned()[:4]))


@query(f"WITH {PAIRS} {_LOSS}")
def plane_losses(spark, sf):
    p = sampling.Pairs.collect(_pairs(spark, sf))
    f, one = pinned_family(), np.ones(len(p.y))
    miss = f.codes(p.a) != f.codes(p.b)
    return rounded(spark.createDataFrame([(j, plane_loss(miss[:, j], p.y, one), relaxed_loss(p.delta, p.y, one, f.coef[j])) for j in range(4)], "plane_no int, loss_bin double, loss_real double"), "loss_real")


_LI = "li AS (SELECT l_orderkey AS o, l_partkey AS p, l_linenumber AS ln, l_quantity AS x0, l_extendedprice / 1000 AS x1 FROM lineitem)"
_LP = "pr AS (SELECT 1 AS y, a.x0 - b.x0 AS d0, a.x1 - b.x1 AS d1, a.x0 AS a0, a.x1 AS a1, b.x0 AS b0, b.x1 AS b1 FROM li a JOIN li b ON a.o = b.o AND b.ln = a.ln + 1 UNION ALL SELECT -1, a.x0 - b.x0, a.x1 - b.x1, a.x0, a.x1, b.x0, b.x1 FROM li a JOIN li b ON a.p = b.p AND a.ln = b.ln AND a.o < b.o)"
_LG = "mean AS (SELECT avg(x0) AS m0, avg(x1) AS m1 FROM li), gr AS (SELECT sum((x0 - m0) * (x0 - m0)) AS g00, sum((x0 - m0) * (x1 - m1)) AS g01, sum((x1 - m1) * (x1 - m1)) AS g11, any_value(m0) AS m0, any_value(m1) AS m1 FROM li, mean)"


def _solve_sql(s: str, name: str) -> str:
    return f"""{name}l AS (SELECT *, (s00 * g11 + s11 * g00 - 2 * s01 * g01 - sqrt(pow(s00 * g11 + s11 * g00 - 2 * s01 * g01, 2) - 4 * (g00 * g11 - g01 * g01) * (s00 * s11 - s01 * s01))) / (2 * (g00 * g11 - g01 * g01)) AS l FROM {s}, gr),
{name}u AS (SELECT *, -(s01 - l * g01) AS u0, s00 - l * g00 AS u1 FROM {name}l),
{name} AS (SELECT u0 / n * sg AS a0, u1 / n * sg AS a1, l AS root, m0, m1 FROM (SELECT *, sqrt(u0 * u0 * g00 + 2 * u0 * u1 * g01 + u1 * u1 * g11) AS n, sign(CASE WHEN abs(u0) >= abs(u1) THEN u0 ELSE u1 END) AS sg FROM {name}u))"""


_S1 = "s1 AS (SELECT sum(y * d0 * d0) AS s00, sum(y * d0 * d1) AS s01, sum(y * d1 * d1) AS s11 FROM pr)"


def _points_2d(spark, sf):
    return load(spark, sf, "lineitem").select(F.col("l_orderkey").alias("o"), F.col("l_partkey").alias("p"), F.col("l_linenumber").alias("ln"), F.col("l_quantity").alias("x0"), (F.col("l_extendedprice") / 1000).alias("x1"))


def _pairs_2d(li: DataFrame) -> DataFrame:
    a, b = li.alias("a"), li.alias("b")
    cols = lambda y: [F.lit(y).alias("y"), (F.col("a.x0") - F.col("b.x0")).alias("d0"), (F.col("a.x1") - F.col("b.x1")).alias("d1"), *[F.col(f"{s}.x{i}").alias(f"{s}{i}") for s in "ab" for i in (0, 1)]]
    near = a.join(b, (F.col("a.o") == F.col("b.o")) & (F.col("b.ln") == F.col("a.ln") + 1)).select(cols(1))
    far = a.join(b, (F.col("a.p") == F.col("b.p")) & (F.col("a.ln") == F.col("b.ln")) & (F.col("a.o") < F.col("b.o"))).select(cols(-1))
    return near.union(far)


def _gram_2d(li: DataFrame) -> DataFrame:
    mean = li.agg(F.avg("x0").alias("m0"), F.avg("x1").alias("m1"))
    c0, c1 = F.col("x0") - F.col("m0"), F.col("x1") - F.col("m1")
    return li.crossJoin(F.broadcast(mean)).agg(F.sum(c0 * c0).alias("g00"), F.sum(c0 * c1).alias("g01"), F.sum(c1 * c1).alias("g11"), F.any_value("m0").alias("m0"), F.any_value("m1").alias("m1"))


def _scatter_2d(pr: DataFrame, w=None) -> DataFrame:
    y = F.col("y") * (w if w is not None else F.lit(1.0))
    return pr.agg(F.sum(y * F.col("d0") * F.col("d0")).alias("s00"), F.sum(y * F.col("d0") * F.col("d1")).alias("s01"), F.sum(y * F.col("d1") * F.col("d1")).alias("s11"))


@query(f"WITH {_LI}, {_LP}, {_LG}, {_S1}, {_solve_sql('s1', 'z')} SELECT round(a0, 8) AS a0, round(a1, 8) AS a1, round(root, 6) AS root FROM z")
def plane_2d_closed_form(spark, sf):
    li = _points_2d(spark, sf)
    z = native.solve_2d(_scatter_2d(_pairs_2d(li)).crossJoin(_gram_2d(li)), [])
    return rounded(rounded(z, "a0", "a1", digits=8), "root")


_W = f"pow({ALPHA}::DOUBLE, CASE WHEN y > 0 THEN t * ({P1}::DOUBLE - 1) + miss ELSE -(t * ({P2}::DOUBLE - 1) + miss) END)"


@query(f"""WITH {_LI}, {_LP}, {_LG}, {_S1}, {_solve_sql('s1', 'z')},
w1 AS (SELECT p.y, p.d0, p.d1, p.a0 AS a0_, p.a1 AS a1_, p.b0 AS b0_, p.b1 AS b1_, m0, m1, 1 AS t, (((z.a0 * (p.a0 - m0) + z.a1 * (p.a1 - m1)) > 0) <> ((z.a0 * (p.b0 - m0) + z.a1 * (p.b1 - m1)) > 0))::INT AS miss FROM pr p, z),
w1w AS (SELECT *, {_W} AS w FROM w1), s2 AS (SELECT sum(y * w * d0 * d0) AS s00, sum(y * w * d0 * d1) AS s01, sum(y * w * d1 * d1) AS s11 FROM w1w), {_solve_sql('s2', 'zz')},
w2 AS (SELECT y, 2 AS t, miss + (((zz.a0 * (a0_ - zz.m0) + zz.a1 * (a1_ - zz.m1)) > 0) <> ((zz.a0 * (b0_ - zz.m0) + zz.a1 * (b1_ - zz.m1)) > 0))::INT AS miss FROM w1w, zz)
SELECT 1 AS round, round(sum(w), 4) AS total_weight, sum((CASE WHEN y > 0 THEN 1 - miss < {P1}::DOUBLE ELSE 1 - miss > {P2}::DOUBLE END)::INT)::BIGINT AS violators FROM w1w
UNION ALL SELECT 2, round(sum({_W}), 4), sum((CASE WHEN y > 0 THEN 1 - miss / 2.0::DOUBLE < {P1}::DOUBLE ELSE 1 - miss / 2.0::DOUBLE > {P2}::DOUBLE END)::INT)::BIGINT FROM w2""")
def boost_two_rounds_2d(spark, sf):
    """Two chained rounds of the pairwise family in two dimensions, all in SQL functions."""
    li = _points_2d(spark, sf)
    pr, g = _pairs_2d(li), _gram_2d(li)
    miss, out = F.lit(0), None
    for t in (1, 2):
        r = 1 - F.col("miss") / F.lit(float(t - 1)) if t > 1 else None
        w = native.pairwise_weight(r, F.col("y"), t - 1, ALPHA, P1, P2) if t > 1 else None
        z = native.solve_2d(_scatter_2d(pr, w).crossJoin(g), ["m0", "m1"]).select(F.col("a0").alias("z0"), F.col("a1").alias("z1"), "m0", "m1")
        side = lambda e: F.col("z0") * (F.col(f"{e}0") - F.col("m0")) + F.col("z1") * (F.col(f"{e}1") - F.col("m1")) > 0
        pr = pr.withColumn("before", F.col("miss") if t > 1 else miss).crossJoin(F.broadcast(z)).withColumn("miss", F.col("before") + (side("a") != side("b")).cast("int")).select("y", "d0", "d1", "a0", "a1", "b0", "b1", "miss")
        share = 1 - F.col("miss") / float(t)
        bad = F.when(F.col("y") > 0, share < P1).otherwise(share > P2)
        row = pr.agg(F.round(F.sum(native.pairwise_weight(share, F.col("y"), t, ALPHA, P1, P2)), 4).alias("total_weight"), F.sum(bad.cast("long")).alias("violators")).select(F.lit(t).alias("round"), "total_weight", "violators")
        out = row if out is None else out.union(row)
    return out


@query(f"WITH {SIGS} SELECT id, sig FROM s")
def plane_signatures(spark, sf):
    return signatures(vectors(spark, sf), pinned_family())


@query(f"WITH {SIGS} SELECT id, sig FROM s")
def plane_signatures_native(spark, sf):
    return vectors(spark, sf).select("id", pinned_family().native_bits().alias("sig"))


@query(f"WITH {PAIRS} SELECT qid, id, round(r, 6) AS r FROM p")
def hit_share_pairs(spark, sf):
    return rounded(_pairs(spark, sf).select("qid", "id", "r"), "r")


_PW = f"pow({ALPHA}::DOUBLE, CASE WHEN y > 0 THEN {PLANES} * ({P1}::DOUBLE - r) ELSE {PLANES} * (r - {P2}::DOUBLE) END)"


@query(f"WITH {PAIRS} SELECT qid, id, round({_PW}, 6) AS w FROM p")
def boost_weights_pairwise(spark, sf):
    return _pairs(spark, sf).select("qid", "id", F.round(native.pairwise_weight(F.col("r"), F.col("y"), PLANES, ALPHA, P1, P2), 6).alias("w"))


@query(f"WITH {PAIRS} SELECT sum((y > 0 AND r < {P1}::DOUBLE)::INT)::BIGINT AS near_below, sum((y < 0 AND r > {P2}::DOUBLE)::INT)::BIGINT AS far_above, sum((y > 0 AND {_PW} > 1.0000000001::DOUBLE)::INT)::BIGINT AS near_heavier, sum((y < 0 AND {_PW} > 1.0000000001::DOUBLE)::INT)::BIGINT AS far_heavier FROM p")
def conforms_pairwise(spark, sf):
    """Violations by hit share, and by weights above their start: the same pairs."""
    w = native.pairwise_weight(F.col("r"), F.col("y"), PLANES, ALPHA, P1, P2) > 1.0000000001
    s = lambda c: F.sum(c.cast("long"))
    return _pairs(spark, sf).agg(s((F.col("y") > 0) & (F.col("r") < P1)).alias("near_below"), s((F.col("y") < 0) & (F.col("r") > P2)).alias("far_above"), s((F.col("y") > 0) & w).alias("near_heavier"), s((F.col("y") < 0) & w).alias("far_heavier"))


_CK = 50
_MASS = f"n AS (SELECT count(*) AS n FROM e), m AS (SELECT qid, sum(pow(r, {MM})) * ((SELECT n FROM n) - {_CK}) / count(*) AS mass, sum(r) * ((SELECT n FROM n) - {_CK}) / count(*) AS printed FROM p WHERE y < 0 GROUP BY qid)"


def _masses(spark, sf):
    p = _pairs(spark, sf)
    n = load(spark, sf, "embeddings").count()
    m = native.query_masses(p, n, _CK, MM).join(native.query_masses(p, n, _CK, MM, "printed").withColumnRenamed("mass", "printed"), "qid")
    return p, n, m


@query(f"WITH {PAIRS}, {_MASS} SELECT qid, round(mass, 6) AS mass, round(printed, 6) AS printed FROM m")
def collision_mass(spark, sf):
    return rounded(_masses(spark, sf)[2], "mass", "printed")


_QW = "pow({a}::DOUBLE, {t} * ({s} * (pow(mass / (SELECT n FROM n), 1.0::DOUBLE / {m}) - {p2}::DOUBLE)))"


@query(f"WITH {PAIRS}, {_MASS} SELECT qid, round(pow(mass / (SELECT n FROM n), 1.0::DOUBLE / {MM}), 6) AS rate, round({_QW.format(a=ALPHA, t=PLANES, s=1, m=MM, p2=P2)}, 6) AS w_restored, round({_QW.format(a=ALPHA, t=PLANES, s=-1, m=MM, p2=P2)}, 6) AS w_printed FROM m")
def query_weight_variants(spark, sf):
    _, n, m = _masses(spark, sf)
    w = lambda s: F.round(native.query_weight(F.col("mass"), n, MM, PLANES, ALPHA, P2, s), 6)
    return m.select("qid", F.round(F.pow(F.col("mass") / n, F.lit(1.0 / MM)), 6).alias("rate"), w("restored").alias("w_restored"), w("printed").alias("w_printed"))


@query(f"WITH {PAIRS} SELECT qid, id, round({MM / PLANES}::DOUBLE * pow(r, {MM - 1}), 6) AS slope FROM p WHERE y < 0")
def mass_slope(spark, sf):
    return _pairs(spark, sf).where("y < 0").select("qid", "id", F.round(native.mass_slope(F.col("r"), MM, PLANES), 6).alias("slope"))


@query(f"WITH {PAIRS}, {_MASS} SELECT qid, id, round(CASE WHEN y > 0 THEN pow({ALPHA}::DOUBLE, {PLANES} * ({P1}::DOUBLE - r)) ELSE -{_QW.format(a=ALPHA, t=PLANES, s=1, m=MM, p2=P2)} * {MM / PLANES}::DOUBLE * pow(r, {MM - 1}) END, 6) + 0 AS w FROM p JOIN m USING (qid)")
def boost_weights_budgeted(spark, sf):
    p, n, m = _masses(spark, sf)
    far = -native.query_weight(F.col("mass"), n, MM, PLANES, ALPHA, P2) * native.mass_slope(F.col("r"), MM, PLANES)
    near = F.pow(F.lit(ALPHA), PLANES * (P1 - F.col("r")))
    return p.join(F.broadcast(m), "qid").select("qid", "id", (F.round(F.when(F.col("y") > 0, near).otherwise(far), 6) + F.lit(0.0)).alias("w"))


@query(f"WITH {PAIRS}, {_MASS} SELECT qid, round(mass, 6) AS mass, mass <= pow({P2}::DOUBLE, {MM}) * (SELECT n FROM n) AS within FROM m")
def conforms_budgeted(spark, sf):
    _, n, m = _masses(spark, sf)
    return m.select("qid", F.round("mass", 6).alias("mass"), (F.col("mass") <= P2**MM * n).alias("within"))


# --- index and search with pinned planes -------------------------------------------------------------------------


def _index(spark, sf) -> tuple[DataFrame, Index]:
    v = vectors(spark, sf)
    return v, build_index(v, pinned_family(), pinned_layout())


@query(f"WITH {CODES}, {_SAMPLED}, pb AS (SELECT a.table_no, y, a.bucket = b.bucket AS same FROM sampled JOIN c a ON a.id = qid JOIN c b ON b.id = sampled.id AND a.table_no = b.table_no) SELECT table_no, round(avg(CASE WHEN y > 0 THEN same::INT END), 6) AS pa, round(avg(CASE WHEN y < 0 THEN same::INT END), 6) AS pb FROM pb GROUP BY table_no")
def effective_codes(spark, sf):
    """How often codes keep sampled near pairs together, and far ones."""
    v, i = _index(spark, sf)
    pairs = sampling.training_pairs(v, asked(v, 25), K, 5).select("qid", "id", "y")
    a = i.rows.select("table_no", F.col("bucket").alias("qb"), F.col("id").alias("qid"))
    both = pairs.join(a, "qid").join(i.rows, ["id", "table_no"])
    return rounded(metrics.effective_codes(both.select("table_no", "y", (F.col("bucket") == F.col("qb")).alias("same"))), "pa", "pb")


@query(f"WITH {CODES} SELECT table_no, bucket, count(*) AS n FROM c GROUP BY table_no, bucket")
def index_buckets(spark, sf):
    return _index(spark, sf)[1].bucket_stats()


_B = 2**WIDTH


@query(f"""WITH {CODES}, z AS (SELECT table_no, bucket, count(*) AS n FROM c GROUP BY table_no, bucket), o AS (SELECT *, row_number() OVER (PARTITION BY table_no ORDER BY n DESC, bucket) AS place, row_number() OVER (PARTITION BY table_no ORDER BY n, bucket) + {_B} - count(*) OVER (PARTITION BY table_no) AS up FROM z)
SELECT table_no, round(sum(CASE WHEN place <= 1 THEN n ELSE 0 END) / sum(n), 6) AS top1_share, round(1 - count(*) / {_B}.0::DOUBLE, 6) AS empty_share, round(2 * sum(n * up) / ({_B} * sum(n)) - {_B + 1}.0::DOUBLE / {_B}, 6) AS gini, max(n) AS largest FROM o GROUP BY table_no""")
def bucket_skew(spark, sf):
    return rounded(metrics.bucket_report(_index(spark, sf)[1].rows, _B), "top1_share", "empty_share", "gini")


@query(f"WITH {CODES}, d AS (SELECT DISTINCT qid, id FROM h), x AS (SELECT d.qid, d.id, list_distance(a.v, b.v) AS dist FROM d JOIN e a ON a.id = d.qid JOIN e b ON b.id = d.id), r AS (SELECT *, row_number() OVER (PARTITION BY qid ORDER BY round(dist, 9), id) AS k FROM x) SELECT qid, id, round(dist, 6) AS dist, k::INT AS rank FROM r WHERE k <= {K}")
def pinned_search(spark, sf):
    v, i = _index(spark, sf)
    return answer(search(i, v, asked(v), K))


@query(f"WITH {CODES}, g AS (SELECT DISTINCT a.id AS id, b.id AS nb FROM c a JOIN c b USING (table_no, bucket) WHERE a.id <> b.id), x AS (SELECT g.id, g.nb, list_distance(a.v, b.v) AS dist FROM g JOIN e a ON a.id = g.id JOIN e b ON b.id = g.nb) SELECT id, nb, k::INT AS rank FROM (SELECT *, row_number() OVER (PARTITION BY id ORDER BY round(dist, 9), nb) AS k FROM x) WHERE k <= 5")
def knn_graph_indexed(spark, sf):
    """Every object asks, in three blocks, against the index of all."""
    v, i = _index(spark, sf)
    return indexed_graph(i, v, 5, blocks=3).select("id", "nb", F.col("rank").cast("int").alias("rank"))


@query(f"SELECT count(*) * {TABLES} AS index_rows, count(*) AS objects, count(*) * {TABLES} * 20 AS row_bytes, count(*) * {DIMS} * 8 AS vector_bytes FROM embeddings")
def index_size(spark, sf):
    """Space of the index rows (table, bucket and id, 20 bytes) beside the vectors."""
    v, i = _index(spark, sf)
    n = v.agg(F.count("*").alias("objects"))
    r = i.rows.agg(F.count("*").alias("index_rows"))
    return r.crossJoin(n).select("index_rows", "objects", (F.col("index_rows") * 20).alias("row_bytes"), (F.col("objects") * DIMS * 8).alias("vector_bytes"))


@query(knn_sql(L2))
def full_probe_equals_exact(spark, sf):
    """With all 2**m probes a table holds every object."""
    v, i = _index(spark, sf)
    one = Index(i.rows.where("table_no = 0"), i.family, i.layout[:1], i.n, source=v)
    return answer(search(one, v, asked(v), K, probes=_B))


_MARGINS = " UNION ALL ".join(f"SELECT id AS qid, {t} AS table_no, {bucket_sql(p)} AS own, unnest([{', '.join(str(1 << (WIDTH - 1 - j)) for j in range(WIDTH))}]) AS bit, unnest([{', '.join(f'pow(list_inner_product(v, {lit_list(pinned()[x])}), 2)' for x in p)}]) AS cost FROM s WHERE id % 50 = 0" for t, p in enumerate(pinned_layout(2)))


@query(f"WITH {SIGS}, g AS ({_MARGINS}), o AS (SELECT *, row_number() OVER (PARTITION BY qid, table_no ORDER BY cost) AS k FROM g) SELECT DISTINCT qid, table_no, 0 AS probe_no, own AS bucket FROM g UNION ALL SELECT qid, table_no, k::INT, xor(own, bit::BIGINT) FROM o WHERE k <= 2")
def multiprobe_codes(spark, sf):
    v = vectors(spark, sf)
    return query_codes(build_index(v, pinned_family(), pinned_layout(2)), asked(v), 3).select("qid", "table_no", "probe_no", "bucket")


@query(f"""WITH {SIGS}, g AS ({_MARGINS}), o AS (SELECT *, row_number() OVER (PARTITION BY qid, table_no ORDER BY cost) AS k FROM g), pc AS (SELECT DISTINCT qid, table_no, own AS bucket FROM g UNION ALL SELECT qid, table_no, xor(own, bit::BIGINT) FROM o WHERE k <= 2),
c AS ({' UNION ALL '.join(f'SELECT id, {t} AS table_no, {bucket_sql(p)} AS bucket FROM s' for t, p in enumerate(pinned_layout(2)))}), d AS (SELECT DISTINCT qid, c.id FROM pc JOIN c USING (table_no, bucket)), x AS (SELECT d.qid, d.id, list_distance(a.v, b.v) AS dist FROM d JOIN e a ON a.id = d.qid JOIN e b ON b.id = d.id), r AS (SELECT *, row_number() OVER (PARTITION BY qid ORDER BY round(dist, 9), id) AS k FROM x)
SELECT qid, id, round(dist, 6) AS dist, k::INT AS rank FROM r WHERE k <= {K}""")
def multiprobe_search(spark, sf):
    v = vectors(spark, sf)
    return answer(search(build_index(v, pinned_family(), pinned_layout(2)), v, asked(v), K, probes=3))


@query(f"WITH {CODES}, d AS (SELECT qid, id, count(*) AS n FROM h GROUP BY qid, id) SELECT qid, sum(n)::BIGINT AS raw, count(*) AS distinct_n, round(sum(n) / count(*), 6) AS duplicate_factor FROM d GROUP BY qid")
def candidate_counts(spark, sf):
    v, i = _index(spark, sf)
    return rounded(metrics.candidate_counts(collisions(i, asked(v))), "duplicate_factor")


_PREC = f"{CODES}, {TRUTH}, cd AS (SELECT DISTINCT qid, id FROM h), pr AS (SELECT cd.qid, count(*) AS checked, count(tr.id) AS hits FROM cd LEFT JOIN tr ON tr.qid = cd.qid AND tr.id = cd.id GROUP BY cd.qid)"


@query(f"WITH {_PREC} SELECT qid, round(hits / {K}.0::DOUBLE, 6) AS recall, round(hits / checked, 6) AS precision, round(checked / (SELECT count(*) FROM e)::DOUBLE, 6) AS check_rate, checked FROM pr")
def precision_checkrate_report(spark, sf):
    v, i = _index(spark, sf)
    return rounded(metrics.precision_report(collisions(i, asked(v)), exact.exact_knn(v, asked(v), K), K, i.n), "recall", "precision", "check_rate")


_CURVE = f"{CODES}, {TRUTH}, ft AS (SELECT qid, id, min(table_no) AS t FROM h GROUP BY qid, id), nq AS (SELECT count(*) AS n FROM q)"


@query(f"WITH {_CURVE} SELECT (l + 1)::INT AS tables, round((SELECT count(*) FROM ft JOIN tr USING (qid, id) WHERE t <= l) / ({K}.0::DOUBLE * (SELECT n FROM nq)), 6) AS recall, round((SELECT count(*) FROM ft WHERE t <= l) / (SELECT n FROM nq)::DOUBLE, 6) AS checked, round((SELECT count(*) FROM h WHERE table_no <= l) / (SELECT n FROM nq)::DOUBLE, 6) AS raw FROM range({TABLES}) AS x(l)")
def tables_recall_curve(spark, sf):
    v, i = _index(spark, sf)
    return rounded(metrics.table_curve(collisions(i, asked(v)), exact.exact_knn(v, asked(v), K), K, i.n, TABLES).select("tables", "recall", "checked", "raw"), "recall", "checked", "raw")


_FACTS = f"{CODES}, {TRUTH}, f AS (SELECT h.qid % 100 AS half, h.table_no, avg((tr.id IS NOT NULL)::INT) AS hit, count(*) AS n FROM h LEFT JOIN tr ON tr.qid = h.qid AND tr.id = h.id GROUP BY ALL)"


def _facts(spark, sf):
    v, i = _index(spark, sf)
    t = exact.exact_knn(v, asked(v), K).select("qid", "id", F.lit(1).alias("hit"))
    h = collisions(i, asked(v)).join(t, ["qid", "id"], "left")
    return h.groupBy((F.col("qid") % 100).alias("half"), "table_no").agg(F.avg(F.coalesce("hit", F.lit(0))).alias("hit"), F.count("*").alias("n"))


for _n, _g in (("cube", "CUBE (half, table_no)"), ("rollup", "ROLLUP (half, table_no)"), ("grouping_sets", "GROUPING SETS ((half, table_no), (half), ())")):

    def _grouped(spark, sf, g=_g, n=_n):
        f = _facts(spark, sf)
        if n == "cube":
            return f.cube("half", "table_no").agg(F.round(F.avg("hit"), 6).alias("hit"), F.sum("n").alias("n"))
        if n == "rollup":
            return f.rollup("half", "table_no").agg(F.round(F.avg("hit"), 6).alias("hit"), F.sum("n").alias("n"))
        return f.groupingSets([["half", "table_no"], ["half"], []], "half", "table_no").agg(F.round(F.avg("hit"), 6).alias("hit"), F.sum("n").alias("n"))

    query(f"WITH {_FACTS} SELECT half, table_no, round(avg(hit), 6) AS hit, sum(n)::BIGINT AS n FROM f GROUP BY {_g}", f"metrics_{_n}")(_grouped)


@query(f"WITH {CODES}, a AS (SELECT DISTINCT qid, id FROM h WHERE table_no = 0), b AS (SELECT DISTINCT qid, id FROM h WHERE table_no = 1) SELECT 'union' AS op, (SELECT count(*) FROM (SELECT * FROM a UNION SELECT * FROM b)) AS n UNION ALL SELECT 'intersect', (SELECT count(*) FROM (SELECT * FROM a INTERSECT SELECT * FROM b)) UNION ALL SELECT 'except', (SELECT count(*) FROM (SELECT * FROM a EXCEPT SELECT * FROM b))")
def set_ops_candidates(spark, sf):
    v, i = _index(spark, sf)
    h = collisions(i, asked(v))
    a, b = (h.where(F.col("table_no") == t).select("qid", "id").distinct() for t in (0, 1))
    parts = {"union": a.union(b).distinct(), "intersect": a.intersect(b), "except": a.exceptAll(b)}
    out = None
    for name, df in parts.items():
        r = df.agg(F.count("*").alias("n")).select(F.lit(name).alias("op"), "n")
        out = r if out is None else out.union(r)
    return out


# --- p-stable baseline --------------------------------------------------------------------------------------------

CELL = 0.9


def pstable() -> families.PStableFamily:
    return families.PStableFamily(pinned(6) * 1.1, np.round([0.13 * (j + 1) for j in range(6)], 6), CELL)


_PCODE = [f"floor((list_inner_product(v, [{', '.join(f'{x!r}::DOUBLE' for x in a.tolist())}]) + {b!r}::DOUBLE) / {CELL}::DOUBLE)::BIGINT" for a, b in zip(pstable().coef, pstable().offset.tolist())]
PCODES = f"{E}, pc AS (SELECT id, v, [{', '.join(_PCODE)}] AS c FROM e)"


def _pcodes(df: DataFrame) -> DataFrame:
    f = pstable()
    dots = [F.aggregate(F.zip_with("vec", F.array(*[F.lit(float(x)) for x in a]), lambda x, y: x * y), F.lit(0.0), lambda s, x: s + x) for a in f.coef]
    return df.withColumn("c", F.array(*[F.floor((d + float(b)) / CELL).cast("long") for d, b in zip(dots, f.offset)]))


@query(f"WITH {PCODES} SELECT id, unnest(range(6))::INT AS proj_no, unnest(c) AS code FROM pc")
def pstable_codes(spark, sf):
    return _pcodes(vectors(spark, sf)).select("id", F.posexplode("c").alias("proj_no", "code"))


@query(f"WITH {PCODES} SELECT c[1] AS c0, c[2] AS c1, c[3] AS c2, count(*) AS n FROM pc GROUP BY ALL")
def pstable_bucket_hist(spark, sf):
    return _pcodes(vectors(spark, sf)).groupBy(*[F.col("c")[i].alias(f"c{i}") for i in range(3)]).agg(F.count("*").alias("n"))


_PHITS = f"{PCODES}, t AS (SELECT id, 0 AS t, c[1:3] AS k FROM pc UNION ALL SELECT id, 1, c[4:6] FROM pc), h AS (SELECT DISTINCT a.id AS qid, b.id AS id FROM t a JOIN t b ON a.t = b.t AND a.k = b.k WHERE a.id % 50 = 0), x AS (SELECT h.qid, h.id, list_distance(a.v, b.v) AS dist FROM h JOIN e a ON a.id = h.qid JOIN e b ON b.id = h.id)"


def _pstable_index(v: DataFrame) -> Index:
    """A bucket count so large that different codes share none."""
    return build_index(v, pstable(), [[0, 1, 2], [3, 4, 5]], buckets=1 << 62)


@query(f"WITH {_PHITS} SELECT qid, id, round(dist, 6) AS dist, k::INT AS rank FROM (SELECT *, row_number() OVER (PARTITION BY qid ORDER BY round(dist, 9), id) AS k FROM x) WHERE k <= {K}")
def pstable_search(spark, sf):
    v = vectors(spark, sf)
    return answer(search(_pstable_index(v), v, asked(v), K))


@query(f"WITH {_PHITS} SELECT qid, id, round(dist, 6) AS dist FROM x WHERE dist <= 1.3::DOUBLE")
def lsh_ball(spark, sf):
    v = vectors(spark, sf)
    return rounded(lsh.lsh_ball(_pstable_index(v), v, asked(v), 1.0, 1.3), "dist")


@query(f"WITH {PCODES}, {_SAMPLED}, d AS (SELECT list_distance(a.v, b.v) AS dist, list_sum(list_transform(range(1, 7), lambda i: (a.c[i] = b.c[i])::INT)) / 6.0::DOUBLE AS same FROM sampled JOIN pc a ON a.id = qid JOIN pc b ON b.id = sampled.id) SELECT (CASE WHEN dist < 1.2 THEN 0 WHEN dist < 1.35 THEN 1 WHEN dist < 1.5 THEN 2 ELSE 3 END)::INT AS band, count(*) AS pairs, round(avg(same), 6) AS p_collide FROM d GROUP BY ALL")
def lsh_sensitivity_bands(spark, sf):
    v = vectors(spark, sf)
    pairs = sampling.training_pairs(v, asked(v, 25), K, 5).select("qvec", "vec", dist_expr("l2", "qvec", "vec").alias("dist"))
    return rounded(lsh.measure_sensitivity(pstable(), pairs, [1.2, 1.35, 1.5]), "p_collide")


@query()
def pstable_multiprobe(spark, sf):
    v = vectors(spark, sf)
    return answer(search(_pstable_index(v), v, asked(v), K, probes=4))


@query()
def lsh_radius_ladder(spark, sf):
    v = vectors(spark, sf)
    got = lsh.lsh_radius_ladder(v, asked(v), K, 0.6, 1.4, 4)
    return rounded(got.select("qid", "rung", "found", "id", "dist", F.col("rank").cast("int").alias("rank")), "dist")


@query()
def mllib_lsh_crosscheck(spark, sf):
    v = vectors(spark, sf)
    return answer(lsh.mllib_lsh(v, asked(v), K))


@query()
def width_tuning(spark, sf):
    import pandas as pd

    v = vectors(spark, sf)
    return rounded(spark.createDataFrame(pd.DataFrame(lsh.tune_width(v, asked(v, 25), [0.5, 1.0, 2.0, 4.0]))), "recall", "check_rate")


# --- formulas -----------------------------------------------------------------------------------------------------


#: The chance that a random plane has a row and a pinned direction on one side, 1 - angle / pi, for two directions.
def _chance_sql(j: int) -> str:
    a = pinned()[j]
    return f"round(1 - acos(greatest(-1, least(1, list_inner_product(v, {lit_list(a)}) / (sqrt(list_inner_product(v, v)) * {float(np.linalg.norm(a))!r}::DOUBLE)))) / pi(), 8)"


_CHANCES = f"{E}, pq AS (SELECT id, {_chance_sql(0)} AS a, {_chance_sql(1)} AS b FROM e), ch AS (SELECT id, greatest(a, b) AS near, least(a, b) AS far FROM pq), n AS (SELECT count(*) AS n FROM e)"


def _chances(spark, sf) -> DataFrame:
    """(id, near, far): the chances of the nearer and of the farther of two pinned directions, for each embedding."""
    one = F.lit(1.0)

    def chance(j: int):
        a = pinned()[j]
        dot = F.aggregate(F.zip_with("vec", F.array(*[F.lit(float(x)) for x in a]), lambda x, y: x * y), F.lit(0.0), lambda s, x: s + x)
        norm = F.sqrt(F.aggregate("vec", F.lit(0.0), lambda s, x: s + x * x))
        return F.round(1 - F.acos(F.greatest(-one, F.least(one, dot / (norm * float(np.linalg.norm(a)))))) / F.pi(), 8)

    two = vectors(spark, sf).select("id", chance(0).alias("a"), chance(1).alias("b"))
    return two.select("id", F.greatest("a", "b").alias("near"), F.least("a", "b").alias("far"))


def _each(df: DataFrame, **values) -> DataFrame:
    """Every row with every combination of the values."""
    for name, v in values.items():
        df = df.withColumn(name, F.explode(F.array(*[F.lit(x) for x in v])))
    return df


def _counted(df: DataFrame, spark, sf) -> DataFrame:
    return df.crossJoin(F.broadcast(vectors(spark, sf).agg(F.count("*").alias("n"))))


@query(f"WITH {_CHANCES} SELECT id, near AS p1, far AS p2, m::INT AS m, l::INT AS l, round(1 - pow(1 - pow(near, m), l), 8) AS success, round(l * pow(far, m) * n, 6) AS far FROM ch, n, (SELECT unnest([4, 8, 11]) AS m), (SELECT unnest([1, 10, 40]) AS l)")
def lsh_success_curve(spark, sf):
    """Success for the nearer direction and expected far colliders for the farther one, by code width and tables."""
    c = _each(_counted(_chances(spark, sf), spark, sf), m=(4, 8, 11), l=(1, 10, 40))
    m, t = F.col("m"), F.col("l")
    return c.select("id", F.col("near").alias("p1"), F.col("far").alias("p2"), "m", "l", F.round(theory.collision_success(F.col("near"), m, t), 8).alias("success"), F.round(theory.expected_far(F.col("far"), m, t, F.col("n")), 6).alias("far"))


_CODE = 4  # planes of a table code in the grids by rows


@query(f"WITH {_CHANCES}, x AS (SELECT id, pow(near, {_CODE}) AS pa FROM ch WHERE near > 0 AND near < 1) SELECT id, d::DOUBLE AS delta, round(pa, 8) AS pa, ceil(ln(1 - d) / ln(1 - pa) - 1e-12)::INT AS tables FROM x, (SELECT unnest([0.5, 0.8, 0.9, 0.96])::DOUBLE AS d)")
def tables_needed_grid(spark, sf):
    """Tables of codes of four planes that keep the nearer direction with chance delta."""
    c = _each(_chances(spark, sf).where("near > 0 AND near < 1").withColumn("pa", F.pow("near", F.lit(_CODE))), delta=(0.5, 0.8, 0.9, 0.96))
    return c.select("id", "delta", F.round("pa", 8).alias("pa"), native.tables_needed(F.col("delta"), F.col("pa")).alias("tables"))


@query(f"WITH {_CHANCES}, x AS (SELECT id, pow(near, {_CODE}) AS pa, pow(far, {_CODE}) AS pb FROM ch WHERE near > 0 AND near < 1) SELECT id, d::DOUBLE AS delta, round(pb, 8) AS pb, round(ceil(ln(1 - d) / ln(1 - pa) - 1e-12) * (5 * 20 + pb * n), 4) AS checks FROM x, n, (SELECT unnest([0.8, 0.96])::DOUBLE AS d)")
def check_bound_grid(spark, sf):
    """Objects checked at most where the nearer direction is to be found and the farther one is a far object."""
    c = _counted(_chances(spark, sf).where("near > 0 AND near < 1").select("id", F.pow("near", F.lit(_CODE)).alias("pa"), F.pow("far", F.lit(_CODE)).alias("pb")), spark, sf)
    return _each(c, delta=(0.8, 0.96)).select("id", "delta", F.round("pb", 8).alias("pb"), F.round(native.tables_needed(F.col("delta"), F.col("pa")) * (5 * 20 + F.col("pb") * F.col("n")), 4).alias("checks"))


@query(f"WITH {_CHANCES} SELECT id, near AS p1, far AS p2, m::INT AS m, round(pow(near, m), 12) AS pa, round(pow(far, m), 12) AS pb FROM ch, (SELECT unnest([8, 11]) AS m)")
def code_bounds_grid(spark, sf):
    """What codes of several planes make of the chances of single ones."""
    c = _each(_chances(spark, sf), m=(8, 11))
    pa, pb = theory.code_bounds(F.col("near"), F.col("far"), F.col("m"))
    return c.select("id", F.col("near").alias("p1"), F.col("far").alias("p2"), "m", F.round(pa, 12).alias("pa"), F.round(pb, 12).alias("pb"))


@query(f"WITH {_CHANCES} SELECT id, m::INT AS m, round(pow(near, 1.0::DOUBLE / m), 8) AS p1, round(pow(far, 1.0::DOUBLE / m), 8) AS p2 FROM ch, (SELECT unnest([4, 8, 11, 16]) AS m)")
def family_targets_grid(spark, sf):
    """What single planes must reach for codes to have the chances of the rows."""
    c = _each(_chances(spark, sf), m=(4, 8, 11, 16))
    p1, p2 = theory.family_targets(F.col("near"), F.col("far"), F.col("m"))
    return c.select("id", "m", F.round(p1, 8).alias("p1"), F.round(p2, 8).alias("p2"))


@query("SELECT s AS supplier, f AS flag, n, greatest(1, round(log2(n / least(500, greatest(8, n / 64.0::DOUBLE)))))::INT AS m FROM (SELECT l_suppkey AS s, l_returnflag AS f, count(*) AS n FROM lineitem GROUP BY GROUPING SETS ((l_suppkey), (l_returnflag), ()))")
def code_width_grid(spark, sf):
    """Planes of a table code for indexes of each supplier's line items, of each return flag's, and of all."""
    li = load(spark, sf, "lineitem").select(F.col("l_suppkey").alias("supplier"), F.col("l_returnflag").alias("flag"))
    n = li.groupingSets([[F.col("supplier")], [F.col("flag")], []], F.col("supplier"), F.col("flag")).agg(F.count("*").alias("n"))
    return n.select("supplier", "flag", "n", native.code_width(F.col("n")).alias("m"))


# --- features -----------------------------------------------------------------------------------------------------


@query(f"WITH {letters_sql('documents', 'doc_id', 'text')} SELECT id, list_transform(v, lambda x: round(x, 8)) AS vec FROM e")
def letters_features(spark, sf):
    """Rounded as SQL does it, on the double times 1e8: Spark's own round goes by the decimal text, which parts at halves."""
    return _letters(spark, sf).select("id", F.transform("vec", lambda x: F.floor(x * 1e8 + 0.5) / F.lit(1e8)).alias("vec"))


@query("SELECT o_custkey AS id, round(sum(o_totalprice), 4) AS total, round(stddev_pop(o_totalprice), 4) AS spread, round(avg((o_orderpriority LIKE '1%')::INT), 6) AS share_urgent, max(date_diff('day', DATE '1992-01-01', o_orderdate::DATE))::DOUBLE AS last_day FROM orders GROUP BY o_custkey")
def customer_profile_features(spark, sf):
    c = ft.customer_columns(load(spark, sf, "orders"))
    return c.select("id", F.round(F.col("vec")[1], 4).alias("total"), F.round(F.col("vec")[5], 4).alias("spread"), F.round(F.col("vec")[7], 6).alias("share_urgent"), F.col("vec")[8].alias("last_day"))


@query("SELECT l_orderkey, l_linenumber, l_partkey, l_suppkey, round(l_extendedprice * (1 - l_discount) / 1000, 8) AS net, round(l_extendedprice * (1 - l_discount) * (1 + l_tax) / 1000, 10) AS gross, (date_diff('day', DATE '1992-01-01', l_shipdate::DATE) / 100.0::DOUBLE) AS day, (l_returnflag = 'A')::INT::DOUBLE AS flag_a FROM lineitem")
def lineitem_features(spark, sf):
    key = F.struct("l_orderkey", "l_linenumber", "l_partkey", "l_suppkey")
    vec = ft.lineitem_columns(load(spark, sf, "lineitem"), key).select("id", "vec")
    return vec.select("id.*", F.round(F.col("vec")[2], 8).alias("net"), F.round(F.col("vec")[3], 10).alias("gross"), F.col("vec")[6].alias("day"), F.col("vec")[7].alias("flag_a"))


@query("SELECT event_id AS id, round(value, 6) AS value, coalesce((props->>'$.k')::DOUBLE, 0) AS k, hour(ts)::DOUBLE AS hour FROM events")
def event_json_features(spark, sf):
    return ft.event_columns(load(spark, sf, "events")).select("id", F.round(F.col("vec")[0], 6).alias("value"), F.col("vec")[1].alias("k"), F.col("vec")[2].alias("hour"))


@query("WITH x AS (SELECT unnest(range(1, 65)) AS i, unnest(embedding)::DOUBLE AS x FROM embeddings) SELECT round(sum(v), 8) AS total_variance FROM (SELECT var_pop(x) AS v FROM x GROUP BY i)")
def pca_total_variance(spark, sf):
    _, p = ft.pca(vectors(spark, sf), 8)
    return spark.createDataFrame([(round(float(p.eigenvalues.sum()), 8),)], "total_variance double")


@query()
def pca_project(spark, sf):
    return ft.pca(vectors(spark, sf), 8)[0].select("id", F.transform("vec", lambda x: F.round(x, 5)).alias("vec"))


@query()
def lda_topics(spark, sf):
    return ft.topic_vectors(load(spark, sf, "documents"), 8)


# --- searches around the tables -----------------------------------------------------------------------------------


@query(f"WITH {letters_sql('documents', 'doc_id', 'text')}, n AS (SELECT v, count(*) AS copies, min(id) AS id FROM e GROUP BY v) SELECT id, copies FROM n WHERE copies > 1")
def near_duplicate_docs(spark, sf):
    """Documents with equal letter shares, collapsed to one representative before indexing."""
    return exact.collapse_copies(_letters(spark, sf))[0].where("copies > 1").select("id", "copies")


@query(f"WITH {E}, d AS (SELECT qid, qlabel, label, id, {L2} AS dist FROM q, e WHERE id <> qid), r AS (SELECT * FROM d QUALIFY row_number() OVER (PARTITION BY qid ORDER BY round(dist, 9), id) <= {K}), v AS (SELECT qid, label, count(*) AS n FROM r GROUP BY qid, label) SELECT qid AS id, label AS pred FROM v QUALIFY row_number() OVER (PARTITION BY qid ORDER BY n DESC, label) = 1")
def knn_label_vote(spark, sf):
    v = vectors(spark, sf)
    labels = load(spark, sf, "embeddings").select(F.col("vec_id").alias("id"), "label")
    votes = exact.exact_knn(v, asked(v), K, exclude_self=True).join(labels, "id").groupBy("qid", "label").agg(F.count("*").alias("n"))
    best = votes.withColumn("k", F.row_number().over(Window.partitionBy("qid").orderBy(F.desc("n"), "label"))).where("k = 1")
    return best.select(F.col("qid").alias("id"), F.col("label").alias("pred"))


@query(f"WITH {E}, {TRUTH}, m AS (SELECT qid, avg(dist) AS a FROM tr GROUP BY qid), t AS (SELECT *, ntile(10) OVER (ORDER BY round(a, 9), qid) AS t FROM m) SELECT qid, round(a, 6) AS avg_dist, CASE t WHEN 1 THEN 'dense' WHEN 10 THEN 'sparse' ELSE 'middle' END AS band FROM t")
def dense_sparse_queries(spark, sf):
    v = vectors(spark, sf)
    return rounded(workloads.density_bands(exact.exact_knn(v, asked(v), K)), "avg_dist")


@query("WITH r AS (SELECT vec_id * 10 + j AS id, embedding FROM embeddings, range(10) t(j)) SELECT count(*) AS n, count(DISTINCT id) AS ids, count(DISTINCT embedding) AS vectors FROM r")
def tenfold_replication(spark, sf):
    r = workloads.replicated(vectors(spark, sf))
    return r.agg(F.count("*").alias("n"), F.countDistinct("id").alias("ids"), F.countDistinct("vec").alias("vectors"))


@query("SELECT c_mktsegment AS segment, n_name AS nation, count(*) AS customers, round(sum(total), 2) AS total FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN (SELECT o_custkey, sum(o_totalprice) AS total FROM orders GROUP BY o_custkey) o ON o_custkey = c_custkey GROUP BY ALL")
def customer_segment_join(spark, sf):
    o = load(spark, sf, "orders").groupBy(F.col("o_custkey").alias("c_custkey")).agg(F.sum("o_totalprice").alias("total"))
    c = load(spark, sf, "customer").join(o, "c_custkey").join(load(spark, sf, "nation"), F.col("c_nationkey") == F.col("n_nationkey"))
    return c.groupBy(F.col("c_mktsegment").alias("segment"), F.col("n_name").alias("nation")).agg(F.count("*").alias("customers"), F.round(F.sum("total"), 2).alias("total"))


@query("SELECT r_name AS region, n_name AS nation, round(sum(c_acctbal), 2) AS balance FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY ROLLUP (r_name, n_name)")
def nation_region_rollup(spark, sf):
    c = load(spark, sf, "customer").join(load(spark, sf, "nation"), F.col("c_nationkey") == F.col("n_nationkey")).join(load(spark, sf, "region"), F.col("n_regionkey") == F.col("r_regionkey"))
    return c.rollup(F.col("r_name").alias("region"), F.col("n_name").alias("nation")).agg(F.round(F.sum("c_acctbal"), 2).alias("balance"))


@query("SELECT p_brand AS brand, p_partkey AS part, p_retailprice AS price FROM part QUALIFY row_number() OVER (PARTITION BY p_brand ORDER BY p_retailprice DESC, p_partkey) <= 3")
def part_price_topk(spark, sf):
    w = Window.partitionBy("p_brand").orderBy(F.desc("p_retailprice"), "p_partkey")
    p = load(spark, sf, "part").withColumn("k", F.row_number().over(w)).where("k <= 3")
    return p.select(F.col("p_brand").alias("brand"), F.col("p_partkey").alias("part"), F.col("p_retailprice").alias("price"))


_SUPP = "e AS (SELECT l_suppkey AS id, [count(*)::DOUBLE / 100, avg(l_quantity), avg(l_extendedprice) / 1000, avg(l_discount) * 100] AS v FROM lineitem GROUP BY l_suppkey), q AS (SELECT id AS qid, v AS qv FROM e WHERE id % 50 = 0)"


@query(knn_sql(L2, _SUPP))
def supplier_knn(spark, sf):
    s = load(spark, sf, "lineitem").groupBy(F.col("l_suppkey").alias("id")).agg(F.array(F.count("*").cast("double") / 100, F.avg("l_quantity"), F.avg("l_extendedprice") / 1000, F.avg("l_discount") * 100).alias("vec"))
    return answer(exact.exact_knn(s, asked(s), K))


# --- time ---------------------------------------------------------------------------------------------------------


@query("SELECT date_trunc('day', ts)::TIMESTAMP AS start, event_type AS key, count(*) AS n, round(avg(value), 6) AS mean, round(stddev_pop(value), 6) AS dev FROM events GROUP BY ALL")
def drift_windows(spark, sf):
    d = rounded(streams.drift_monitor(load(spark, sf, "events")), "mean", "dev")
    return d.withColumn("start", F.col("start").cast("timestamp_ntz"))


@query("WITH s AS (SELECT *, sum((coalesce(ts >= p + INTERVAL 6 HOUR, true))::INT) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS g FROM (SELECT *, lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS p FROM events)) SELECT user_id AS key, min(ts)::TIMESTAMP AS start, count(*) AS n, round(avg(value), 6) AS mean FROM s GROUP BY user_id, g")
def session_drift(spark, sf):
    d = streams.drift_monitor(load(spark, sf, "events"), gap="6 hours", key="user_id")
    return rounded(d.select("key", F.col("start").cast("timestamp_ntz").alias("start"), "n", "mean"), "mean")


@query("WITH x AS (SELECT ts, max(ts) OVER (ORDER BY event_id ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS b FROM events) SELECT count(*) AS n, sum(coalesce(ts < b - INTERVAL 1 HOUR, false)::INT)::BIGINT AS late FROM x")
def late_event_audit(spark, sf):
    return streams.late_events(load(spark, sf, "events"), 3600).select("n", F.coalesce("late", F.lit(0)).alias("late"))


@query("WITH n AS (SELECT count(DISTINCT user_id) AS n FROM events), w AS (SELECT date_trunc('day', ts)::TIMESTAMP AS start, count(DISTINCT user_id) AS changed FROM events GROUP BY ALL) SELECT start, changed, changed / n::DOUBLE >= 0.2::DOUBLE AS refresh FROM w, n")
def refresh_decision(spark, sf):
    e = load(spark, sf, "events")
    n = e.select(F.countDistinct("user_id")).first()[0]
    return streams.change_counts(e, n, 0.2).withColumn("start", F.col("start").cast("timestamp_ntz"))


@query("WITH v AS (SELECT DISTINCT date_trunc('week', ts)::TIMESTAMP AS since FROM events), n AS (SELECT since, row_number() OVER (ORDER BY since) AS version FROM v) SELECT event_id, max(version) AS version FROM events JOIN n ON since <= ts GROUP BY event_id")
def asof_family_version(spark, sf):
    """The family version in force at each event: versions begin with each week. A version is spread over the days it
    covers, so that events meet it by an equality of days and a comparison within the day."""
    e = load(spark, sf, "events").select("event_id", "ts")
    since = e.select(F.date_trunc("week", F.col("ts")).cast("timestamp_ntz").alias("since")).distinct()
    in_order = Window.orderBy("since")  # a row a version
    versions = since.select("since", F.row_number().over(in_order).cast("long").alias("version"), F.lead("since").over(in_order).alias("until"))
    last = e.agg(F.max("ts").cast("date").alias("last"))
    days = F.sequence(F.col("since").cast("date"), F.coalesce(F.col("until").cast("date"), "last"))
    spread = versions.crossJoin(F.broadcast(last)).select("since", "until", "version", F.explode(days).alias("day"))  # one row of the latest day
    both = e.withColumn("day", F.col("ts").cast("date")).join(spread, "day").where((F.col("since") <= F.col("ts")) & (F.col("until").isNull() | (F.col("ts") < F.col("until"))))
    return both.select("event_id", "version")


def _stream_parts(spark, sf) -> tuple[DataFrame, str]:
    """Embeddings as files of a stream: one in twenty at the end is shifted."""
    folder = scratch_path(spark, "stream")
    v = vectors(spark, sf)
    v.repartition(4).write.mode("overwrite").parquet(f"{folder}/in")
    return v, folder


@query("SELECT table_no, count(*) AS n FROM embeddings, range(6) t(table_no) GROUP BY table_no")
def streaming_index_append(spark, sf):
    from .sources.tables import vector_stream

    v, folder = _stream_parts(spark, sf)
    empty = Index(spark.createDataFrame([], "table_no int, bucket long, id long"), pinned_family(), pinned_layout(), 0)
    streams.append_index(vector_stream(spark, f"{folder}/in"), empty, f"{folder}/out", f"{folder}/check").awaitTermination()
    return spark.read.parquet(f"{folder}/out").groupBy(F.col("table_no").cast("long").alias("table_no")).agg(F.count("*").alias("n"))


@query(SQL["pinned_search"])
def streaming_online_knn(spark, sf):
    """The answers of a stream of queries against the static index equal the batch search."""
    v, folder = _stream_parts(spark, sf)
    asked(v).repartition(2).write.mode("overwrite").parquet(f"{folder}/queries")
    s = spark.readStream.schema("qid long, qvec array<double>").option("maxFilesPerTrigger", 1).parquet(f"{folder}/queries")
    streams.online_search(build_index(v, pinned_family(), pinned_layout()), v, K, f"{folder}/answers", f"{folder}/check2", s).awaitTermination()
    return answer(spark.read.parquet(f"{folder}/answers"))


# --- learned families and experiments -----------------------------------------------------------------------------


def _learned(spark, sf, kind: str, tables: int = 12) -> DataFrame:
    v = vectors(spark, sf)
    g = gram(v)
    p = sampling.Pairs.collect(sampling.training_pairs(v, asked(v, 25), K, 3, keep=10))
    m = theory.plan_code_width(g.n)
    f = boost.learn_family(p, g, boost.BoostOptions(kind=kind, size=40, m=m, k=K, c=3))
    i = build_index(v, f, families.draw_layout(f.size, m, tables), g.n)
    plan = planner.plan(i, g.n, DIMS, asked(v).count(), K)
    return answer(planner.run(plan, i, v, asked(v)))


@query()
def learned_search_pairwise(spark, sf):
    return _learned(spark, sf, "pairwise")


@query()
def learned_search_budgeted(spark, sf):
    return _learned(spark, sf, "budgeted")


def _lineitem_index(spark, sf, kind: str = "pairwise"):
    li = ft.lineitem_vectors(load(spark, sf, "lineitem"))
    g = gram(li)
    ask = li.where(F.pmod("id", F.lit(50)) == 25).select(F.col("id").alias("qid"), F.col("vec").alias("qvec"))
    train = ask.orderBy("qid").limit(500)  # the training sample has a fixed size at every scale
    p = sampling.Pairs.collect(sampling.training_pairs(li, train, K, 5, keep=10))
    m = theory.plan_code_width(g.n)
    f = boost.learn_family(p, g, boost.BoostOptions(kind=kind, size=48, m=m, k=K))
    return li, build_index(li, f, families.draw_layout(f.size, m, 8), g.n), f


@query()
def flagship(spark, sf):
    """Learns planes on line items, indexes all of them and searches for every row whose id is divisible by 50."""
    li, i, _ = _lineitem_index(spark, sf)
    return answer(search(i, li, asked(li), K))


@query()
def learned_index_lineitem(spark, sf):
    _, i, _ = _lineitem_index(spark, sf, "budgeted")
    return rounded(metrics.bucket_report(i.rows, 2 ** len(i.layout[0])), "top1_share", "empty_share", "gini")


@query()
def learning_trace(spark, sf):
    v = vectors(spark, sf)
    p = sampling.Pairs.collect(sampling.training_pairs(v, asked(v, 25), K, 3))
    out = None
    for kind in ("pairwise", "budgeted"):
        t = boost.trace_frame(spark, boost.learn_family(p, gram(v), boost.BoostOptions(kind=kind, size=20, m=6, k=K, c=3))).withColumn("kind", F.lit(kind))
        out = t if out is None else out.unionByName(t)
    return rounded(out, "loss", "total_weight")


@query()
def learning_in_cluster(spark, sf):
    """The same boosting with the pairs left in the cluster."""
    v = vectors(spark, sf)
    f = boost.learn_family_cluster(sampling.training_pairs(v, asked(v, 25), K, 3), gram(v), boost.BoostOptions(kind="budgeted", size=6, m=6, k=K, c=3))
    return spark.createDataFrame([(i, [round(float(x), 5) for x in a]) for i, a in enumerate(f.coef)], "plane_no int, coef array<double>")


@query()
def plane_effect(spark, sf):
    v = vectors(spark, sf)
    g = gram(v)
    p = sampling.Pairs.collect(sampling.training_pairs(v, asked(v, 25), K, 3))
    o = boost.BoostOptions(size=16, m=6, k=K, c=3)
    e = boost.plane_effect(p, boost.learn_family(p, g, o), g.n, o)
    return spark.createDataFrame([(i, round(float(x), 6)) for i, x in enumerate(e)], "plane_no int, delta_w double")


@query()
def spectral_search(spark, sf):
    v = vectors(spark, sf)
    f = families.SpectralFamily.fit(v, 16)
    return answer(search(build_index(v, f, families.draw_layout(16, 4, 8)), v, asked(v), K))


@query()
def spectral_bits(spark, sf):
    v = vectors(spark, sf)
    return signatures(v, families.SpectralFamily.fit(v, 16))


@query()
def embedding_search(spark, sf):
    from .operators.blocks import collect_vectors
    from .operators.search import verify

    v = vectors(spark, sf)
    p = sampling.Pairs.collect(sampling.training_pairs(v, asked(v, 25), K, 3))
    _, sample = collect_vectors(asked(v, 25).select(F.col("qid").alias("id"), F.col("qvec").alias("vec")))
    model = QuerySensitiveEmbedding.fit(sample, training_triples(p))
    found = model.candidates(v, asked(v), 100).select("qid", "id", F.lit(1).alias("tables"))
    return answer(exact.ranked(verify(found, v, asked(v)), K))


@query()
def candidate_budget(spark, sf):
    """At most 50 candidates a query, those that most tables bring first."""
    v, i = _index(spark, sf)
    return candidates(collisions(i, asked(v)), 50).select("qid", "id", "tables")


def _workload(number: str, **grid):
    def of(spark, sf):
        try:
            return workloads.run(number, spark, sf, **grid)
        finally:
            workloads.forget()

    return of


for _name, _fn in {
    "w0_bucket_balance": _workload("W-0"), "w1_overall": _workload("W-1", methods=("lsh", "pairwise", "budgeted"), tables=30), "w2_recall_curves": _workload("W-2", tables=20), "w3_bucket_distribution": _workload("W-3"), "w4_tables_by_recall": _workload("W-4", tables=40),
    "w5_query_distributions": _workload("W-5", name="skew", tables=40), "w6_indexing_time": _workload("W-6", methods=("lsh", "pairwise", "budgeted")), "w7_precision_recall": _workload("W-7", widths=(4, 6, 8)), "w8_sample_rates": _workload("W-8"), "w9_indexing_by_rate": _workload("W-9"),
    "w10_k_grid": _workload("W-10", name="skew", ks=(5, 10, 20, 40, 80)), "w11_c_grid": _workload("W-11", cs=(2.0, 5.0, 10.0), ks=(10, 20), tables=20), "w12_learn_query_k": _workload("W-12", learn=(5, 20, 80), serve=(5, 20, 80), tables=40), "w13_space_time": _workload("W-13", widths=(4, 6), tables=30),
    "w14_multi_probe": _workload("W-14", methods=("lsh", "pairwise", "budgeted"), tables=20), "w15_drift": _workload("W-15"), "w17_ablations": _workload("W-17", tables=10),
}.items():
    query(None, _name)(_fn)


# --- further methods one by one -----------------------------------------------------------------------------------


@query(f"WITH {_PHITS} SELECT qid, id, round(dist, 6) AS dist, k::INT AS rank FROM (SELECT *, row_number() OVER (PARTITION BY qid ORDER BY round(dist, 9), id) AS k FROM x WHERE dist <= 1.3::DOUBLE) WHERE k <= {K}")
def fixed_radius_knn(spark, sf):
    """k-NN among what collides within one radius chosen beforehand."""
    v = vectors(spark, sf)
    return answer(lsh.fixed_radius_knn(_pstable_index(v), v, asked(v), K, 1.0, 1.3))


@query(f"WITH {_CURVE}, lc AS (SELECT l + 1 AS tables, (SELECT count(*) FROM ft JOIN tr USING (qid, id) WHERE t <= l) / ({K}.0::DOUBLE * (SELECT n FROM nq)) AS recall FROM range({TABLES}) AS x(l)) SELECT d::DOUBLE AS delta, (SELECT min(tables) FROM lc WHERE recall >= d)::INT AS tables FROM (SELECT unnest([0.1, 0.2, 0.99])::DOUBLE AS d)")
def calibrated_tables(spark, sf):
    """The least number of tables whose recall reaches delta, null where none does."""
    v, i = _index(spark, sf)
    curve = metrics.table_curve(collisions(i, asked(v)), exact.exact_knn(v, asked(v), K), K, i.n, TABLES).persist()
    rows = [(d, metrics.calibrate_tables(curve, d)) for d in (0.1, 0.2, 0.99)]
    curve.unpersist()
    return spark.createDataFrame(rows, "delta double, tables int")


@query("SELECT round(corr(l_quantity, l_extendedprice), 8) AS quantity_price, round(corr(l_extendedprice, l_extendedprice * (1 - l_discount)), 8) AS price_net, round(corr(l_extendedprice * (1 - l_discount), l_extendedprice * (1 - l_discount) * (1 + l_tax)), 8) AS net_gross FROM lineitem")
def feature_correlation(spark, sf):
    """How far the line item features are correlated."""
    net = F.col("l_extendedprice") * (1 - F.col("l_discount"))
    c = lambda a, b, name: F.round(F.corr(a, b), 8).alias(name)
    return load(spark, sf, "lineitem").agg(c(F.col("l_quantity"), F.col("l_extendedprice"), "quantity_price"), c(F.col("l_extendedprice"), net, "price_net"), c(net, net * (1 + F.col("l_tax")), "net_gross"))


@query()
def ideal_family_check(spark, sf):
    """Over pools of random planes: the least near and the largest far hit share that the pairs have on average."""
    v = vectors(spark, sf)
    p = sampling.Pairs.collect(sampling.training_pairs(v, asked(v, 25), K, 3))
    g = gram(v)
    near, far = boost.check_ideal([families.random_planes(g.mean, 32, s) for s in range(8)], p)
    return spark.createDataFrame([(near, far)], "near double, far double")


@query()
def tuning_grid(spark, sf):
    """Settings ordered by what they check at a recall of one half on the tuning half of the queries."""
    import pandas as pd

    try:
        d = workloads.data(spark, sf, "skew")
        grid = [{"method": "random", "m": 5}, {"method": "lsh", "m": 5}, {"method": "pairwise", "m": 5, "alpha": 1.3}, {"method": "pairwise", "m": 5, "alpha": 1.1}]
        got = workloads.tune(d, grid, target=0.5, tables=10)
        return spark.createDataFrame(pd.DataFrame([{"method": r["method"], "alpha": float(r.get("alpha", 0)), "check_rate": float(r["check_rate"])} for r in got]))
    finally:
        workloads.forget()


from . import queries_learned as _learned_core  # noqa: E402,F401  registers its queries
