"""The registered queries of the factorization engine and their SQL."""

from __future__ import annotations

import math
from collections.abc import Callable

import numpy as np
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..config import SvdOptions
from ..functions.rng import rademacher_block, uniform_sql
from ..functions.vectors import sq_norm, stable_round
from ..matrix import MatrixHandle, tidy
from ..operators import baselines, cx, joins, leverage, measures, products, regions, select, svd
from ..operators.layout import balance_report
from ..operators.transforms import transform_values
from ..sources.tables import html_tags, json_property, load_table
from ..storage import written
from ..streaming.gram import EVENT_TYPES, batch_gram
from . import sqlgen, surface, workloads
from .telemetry import box_stats

Query = Callable[[SparkSession, str], DataFrame]
W, Q = 5, 2
_R = sqlgen.rounded


_keyed = workloads.keyed
_KEY = {"bigram": "k1 || '|' || k2", "conv": "k1 || '|' || k2", "bench": "k1 || '|' || k2", "events": "k1 || '|' || k2", "brandtype": "k1 || '|' || k2", "orderpart": "k1::VARCHAR", "partsupp": "k1::VARCHAR", "daytime": "k1 || '|' || k2"}


# data and products


def _stats(name: str) -> tuple[Query, str]:
    def run(spark, d):
        s = workloads.MATRICES[name](spark, d).stats()
        return spark.createDataFrame([(s.m, s.n, s.nnz, s.sum_sq, s.max_row_nnz)], "m long, n long, nnz long, sum_sq double, max_row_nnz long").withColumn("sum_sq", stable_round("sum_sq", 2))

    sql = sqlgen.with_(sqlgen.matrix(name), f"SELECT ({workloads.ROWS[name]})::BIGINT m, count(DISTINCT j)::BIGINT n, count(*)::BIGINT nnz, {_R('sum(v * v)', 2)} sum_sq, (SELECT max(c) FROM (SELECT count(*) c FROM a GROUP BY i))::BIGINT max_row_nnz FROM a")
    return run, sql


def _coords(name: str) -> tuple[Query, str]:
    def run(spark, d):
        a = workloads.MATRICES[name](spark, d)
        return a.coords.join(_keyed(a), "col_id").select("row_id", "col", "value")

    return run, sqlgen.with_(sqlgen.matrix(name), f"SELECT i row_id, {_KEY[name]} col, v \"value\" FROM cells")


def _gram_product(name: str, strategy: str, width: int = 3) -> tuple[Query, str]:
    def run(spark, d):
        a = workloads.MATRICES[name](spark, d)
        b = rademacher_block(a.n, width)
        if strategy == "relational":
            from ..matrix import factor_frame

            out = products.relational_product(a, factor_frame(spark, b)).unpivot("col_id", [f"f{t}" for t in range(width)], "f", "x").withColumn("t", F.substring("f", 2, 9).cast("long"))
        elif strategy == "chunked":
            out = products.chunked_frame(a, b, 1 << 16).withColumn("t", F.col("t").cast("long"))
        else:
            out = tidy(spark, products.gram_product(a, b, strategy)).withColumn("t", F.col("t").cast("long"))
        return out.join(_keyed(a), "col_id").select("col", "t", (F.col("x") + 0.0).alias("x"))

    return run, sqlgen.with_([*sqlgen.matrix(name), sqlgen.signs(width), sqlgen.product("b", "g")], f"SELECT {_KEY[name]} col, t::BIGINT t, x + 0::DOUBLE x FROM g JOIN d USING (j)")


def _gram_matrix(spark, d):
    a = workloads.document_bigram(spark, d)
    k = _keyed(a)
    g = products.gram_frame(a.coords)
    return g.join(k.select(F.col("col_id").alias("col_a"), F.col("col").alias("a")), "col_a").join(k.select(F.col("col_id").alias("col_b"), F.col("col").alias("b")), "col_b").select("a", "b", "g")


_GRAM_SQL = sqlgen.with_(sqlgen.matrix("bigram"), "SELECT da.k1 || '|' || da.k2 a, db.k1 || '|' || db.k2 b, g FROM (SELECT x.j ja, y.j jb, sum(x.v * y.v) g FROM a x JOIN a y USING (i) WHERE x.j <= y.j GROUP BY 1, 2) JOIN d da ON da.j = ja JOIN d db ON db.j = jb")


def _right_product(spark, d):
    a = workloads.customer_brandtype(spark, d)
    c = products.right_product(a, rademacher_block(a.n, 2))
    return c.unpivot("row_id", ["g0", "g1"], "g", "y").select("row_id", F.substring("g", 2, 9).cast("long").alias("t"), (F.col("y") + 0.0).alias("y"))


_RIGHT_SQL = sqlgen.with_([*sqlgen.matrix("brandtype"), sqlgen.signs(2)], "SELECT i row_id, t::BIGINT t, sum(v * x) + 0::DOUBLE y FROM a JOIN b USING (j) GROUP BY 1, 2")


def _strategies(spark, d):
    """Largest difference of each strategy from the block one, on whole numbers: 0."""
    a = workloads.part_supplier(spark, d)
    a._rows = written(a.rows(), "rows")  # six products read them
    b = rademacher_block(a.n, 4)
    base = products.gram_product(a, b, "block")
    rows = [(s, float(np.abs(products.gram_product(a, b, s, cache_bytes=1 << 12) - base).max())) for s in ("gram", "chunked", "tree", "rowwise_mapreduce", "relational")]
    return spark.createDataFrame(rows, "strategy string, largest double")


_STRATEGIES_SQL = "SELECT unnest(['gram', 'chunked', 'tree', 'rowwise_mapreduce', 'relational']) strategy, 0::DOUBLE largest"


def _column_norms(spark, d):
    a = workloads.embedding(spark, d)
    return a.coords.groupBy(F.col("col_id").alias("dim")).agg(stable_round(F.sqrt(F.sum(F.col("value") * F.col("value")))).alias("norm"))


def _row_norms(spark, d):
    return load_table(spark, d, "embeddings").select("vec_id", stable_round(sq_norm("embedding"), 4).alias("sq_norm"))


def _means(spark, d):
    mu = svd.column_means(workloads.lineitem_numeric(spark, d))
    return spark.createDataFrame([(c, float(x)) for c, x in zip(workloads.LINE_COLUMNS, mu)], "col string, mean double").select("col", stable_round("mean").alias("mean"))


_MEANS_SQL = " UNION ALL ".join(f"SELECT '{c}' col, {_R(f'avg({c})')} mean FROM lineitem" for c in workloads.LINE_COLUMNS)


def _covariance(spark, d):
    a = workloads.lineitem_numeric(spark, d)
    mu, m = svd.column_means(a), a.stats().m
    g = (products.gram_matrix(a) - m * np.outer(mu, mu)) / m
    names = workloads.LINE_COLUMNS
    return spark.createDataFrame([(names[i], names[j], float(g[i, j])) for i in range(4) for j in range(4)], "a string, b string, cov double").select("a", "b", stable_round("cov", 2).alias("cov"))


_COV_SQL = " UNION ALL ".join(f"SELECT '{x}' a, '{y}' b, {_R(f'covar_pop({x}, {y})', 2)} cov FROM lineitem" for x in workloads.LINE_COLUMNS for y in workloads.LINE_COLUMNS)


def _moments(spark, d):
    """Mean and variance of each column, over all documents: what centring takes from the matrix."""
    a = workloads.document_bigram(spark, d)
    mu, m = svd.column_means(a), a.stats().m
    var = leverage.norm_scores(a) / m - mu * mu
    rows = [(j, float(mu[j]), float(var[j])) for j in range(a.n)]
    return spark.createDataFrame(rows, "col_id long, mean double, var double").join(_keyed(a), "col_id").select("col", stable_round("mean").alias("mean"), stable_round("var", 4).alias("var"))


_MOMENTS_SQL = sqlgen.with_([*sqlgen.matrix("bigram"), f"m AS (SELECT ({workloads.ROWS['bigram']})::DOUBLE m)"], f"SELECT k1 || '|' || k2 col, {_R('sum(v) / any_value(m)')} mean, {_R('sum(v * v) / any_value(m) - (sum(v) / any_value(m)) * (sum(v) / any_value(m))', 4)} var FROM a JOIN d USING (j), m GROUP BY 1")


# decompositions and scores


def _basis(spark, d, name: str = "bigram", width: int = W, q: int = Q):
    a = workloads.MATRICES[name](spark, d)
    a.rows().persist()
    return a, svd.randomized_svd(a, SvdOptions(width, 0, q, strategy="block"), want_sigma=False)


def _scored(spark, d, name: str = "bigram", width: int = W, q: int = Q) -> DataFrame:
    a, r = _basis(spark, d, name, width, q)
    return leverage.score_frame(spark, leverage.leverage(r.Q), a.columns)


def _leverage(name: str, width: int, q: int) -> tuple[Query, str]:
    def run(spark, d):
        s = _scored(spark, d, name, width, q)
        keys = [c for c in s.columns if c.startswith("key") or c in ("event_type", "hour", "p_brand", "p_type")]
        return s.select(F.concat_ws("|", *(F.col(k).cast("string") for k in keys)).alias("col"), stable_round("leverage").alias("leverage"), stable_round("probability").alias("probability"))

    return run, sqlgen.with_(sqlgen.scores(name, width, q), f"SELECT {_KEY[name]} col, {_R('l')} leverage, {_R('p')} probability FROM lev JOIN d USING (j)")


_TRACE_SQL = sqlgen.with_(sqlgen.scores("bigram", W, Q), f"SELECT {_R('sum(y * y) / (SELECT sum(v * v) FROM a)')} energy FROM (SELECT i, t, sum(v * x) y FROM a JOIN basis USING (j) GROUP BY 1, 2)")


def _energy(spark, d):
    """Share of the sum of squares that the basis captures."""
    a, _ = _basis(spark, d)
    r = svd.randomized_svd(a, SvdOptions(W, 0, Q, strategy="block"))
    return spark.createDataFrame([(measures.energy(a, r.sigma),)], "energy double").select(stable_round("energy").alias("energy"))


def _sigma(spark, d):
    """Singular values: exact, randomized and by the bundled library, for each matrix with a gap or without."""
    rows = []
    for name in ("bigram", "events", "brandtype"):
        a = workloads.MATRICES[name](spark, d)
        a.rows().persist()
        exact = svd.exact_svd(a, 5).sigma
        approx = svd.randomized_svd(a, SvdOptions(5, 8, 5)).sigma
        library = baselines.library_svd(a, 5)
        rows += [(name, t, float(exact[t]), float(approx[t]), float(library[t])) for t in range(5)]
    return spark.createDataFrame(rows, "matrix string, t int, exact double, randomized double, library double")


def _accuracy(spark, d):
    """Residual over the optimum and score error, by matrix, rank, iterations and when the slack is cut."""
    rows = []
    for name in ("bigram", "events", "brandtype"):
        a = workloads.MATRICES[name](spark, d)
        g = products.gram_matrix(a)
        a.rows().persist()
        for k in (1, 5, 16):
            _, v = svd.small_svd(g)
            exact = leverage.leverage(v[:, :k])
            best = math.sqrt(max(0.0, a.stats().sum_sq - float(np.trace(v[:, :k].T @ g @ v[:, :k]))))
            for q in (1, 2, 5):
                for cut in ("before", "after"):
                    r = _on_gram(a, g, SvdOptions(k, 8, q, truncate=cut))
                    res = math.sqrt(max(0.0, a.stats().sum_sq - float(np.trace(r.T @ g @ r))))
                    e = measures.leverage_error(leverage.leverage(r), exact)
                    rows.append((name, k, q, cut, res / best, e["l1_per_rank"], e["overlap"]))
    return spark.createDataFrame(rows, "matrix string, k int, q int, truncate string, residual_ratio double, score_error double, top_overlap double")


def _on_gram(a: MatrixHandle, g: np.ndarray, o: SvdOptions) -> np.ndarray:
    """The randomized basis where A'A is at hand: sweeps of options cost one pass in all."""
    from ..functions.rng import gaussian_block
    from ..operators.orthonormal import thin_qr

    o.check(a.stats().m, a.n)
    b = gaussian_block(a.n, o.width, o.seed)
    for _ in range(o.q):
        b = thin_qr(g @ b)[0]
    if o.truncate == "before":
        return b[:, : o.rank]
    _, v = svd.small_svd(b.T @ g @ b)
    return (b @ v)[:, : o.rank]


def _sensitivity(spark, d):
    """Residual over the optimum by slack columns and iterations, and over the columns drawn."""
    rows = []
    for name in ("bigram", "events"):
        a = workloads.MATRICES[name](spark, d)
        g = products.gram_matrix(a)
        k, total = 5, float(np.trace(g))
        _, v = svd.small_svd(g)
        best = math.sqrt(max(0.0, total - float(np.trace(v[:, :k].T @ g @ v[:, :k]))))
        for slack in (0, 2, 8, 16):
            for q in (1, 2, 5, 10):
                r = _on_gram(a, g, SvdOptions(k, slack, q, truncate="after"))
                rows.append((name, "oversample", slack, q, math.sqrt(max(0.0, total - float(np.trace(r.T @ g @ r)))) / best))
        p = leverage.leverage(v[:, :k])
        for c in (5, 10, 20, 40):
            cols = list(select.distinct_columns(select.sample_columns(p, c)))
            x = cx.coefficients_from(g[cols], cols)
            rows.append((name, "columns", c, 0, measures.residual_from(total, g[cols], g[np.ix_(cols, cols)], x) / best))
    return spark.createDataFrame(rows, "matrix string, parameter string, value int, q int, ratio double")


def _frame_basis(spark, d):
    """Scores by the variant whose block stays a table, with the same SQL as the driver's."""
    a = workloads.document_bigram(spark, d)
    s = leverage.factor_scores(svd.randomized_basis_frame(a, SvdOptions(W, 0, Q)))
    return s.join(_keyed(a), "col_id").select("col", stable_round("leverage").alias("leverage"), stable_round("probability").alias("probability"))


def _reconstructed(spark, d):
    """Cells of the rank-5 approximation beside the matrix's own, of all rows and the 5 columns of largest scores."""
    a = workloads.document_bigram(spark, d)
    r = svd.exact_svd(a, 5)
    cells = svd.reconstruct(r, None, select.top_columns(leverage.leverage(r.V), 5))
    return cells.join(a.coords.select("row_id", "col_id", F.col("value").alias("own")), ["row_id", "col_id"], "left").select("row_id", "col_id", "value", F.coalesce("own", F.lit(0.0)).alias("own"))


def _library_pca(spark, d):
    """Explained shares by the bundled estimator and by ours."""
    from pyspark.ml.feature import PCA
    from pyspark.ml.functions import array_to_vector

    e = load_table(spark, d, "embeddings").select(array_to_vector(F.col("embedding").cast("array<double>")).alias("v"))
    theirs = PCA(k=4, inputCol="v", outputCol="o").fit(e).explainedVariance.toArray()
    a = workloads.embedding(spark, d)
    ours = svd.explained_variance(a, svd.pca(a, 4, "exact"))
    return spark.createDataFrame([(t, float(x), float(y)) for t, (x, y) in enumerate(zip(theirs, ours))], "t int, library double, ours double")


def _explained(spark, d):
    rows = []
    for name, a in (("lineitem_numeric", workloads.lineitem_numeric(spark, d)), ("embedding", workloads.embedding(spark, d))):
        k = 3
        for method, r in (("exact", svd.pca(a, k, "exact")), ("randomized", svd.pca(a, k, oversample=min(8, a.n - k), q=8))):
            rows += [(name, method, t, float(x)) for t, x in enumerate(svd.explained_variance(a, r))]
    return spark.createDataFrame(rows, "matrix string, method string, t int, share double")


def _marginal(name: str, key: str, sql_key: str, width: int, q: int) -> tuple[Query, str]:
    def run(spark, d):
        return leverage.marginal_scores(_scored(spark, d, name, width, q), [key]).select(F.col(key).cast("string").alias("coord"), stable_round("mass").alias("mass"))

    return run, sqlgen.with_(sqlgen.scores(name, width, q), f"SELECT {sql_key}::VARCHAR coord, {_R('sum(p)')} mass FROM lev JOIN d USING (j) GROUP BY 1")


def _margins(spark, d):
    return leverage.all_margins(_scored(spark, d), ["key1", "key2"]).select("key1", "key2", stable_round("mass").alias("mass"), "grouping")


_MARGINS_SQL = sqlgen.with_(sqlgen.scores("bigram", W, Q), f"SELECT k1 key1, k2 key2, {_R('sum(p)')} mass, grouping(k1, k2)::BIGINT \"grouping\" FROM lev JOIN d USING (j) GROUP BY CUBE (k1, k2)")


def _bands(spark, d):
    m = leverage.marginal_scores(_scored(spark, d), ["key1"]).select(F.ascii("key1").cast("double").alias("coord"), "mass")
    return regions.heavy_bands(m, 1.0, 0.02).select("lo", "hi", stable_round("mass").alias("mass"), F.col("place").cast("long").alias("place"))


_BANDS_SQL = sqlgen.with_(
    [*sqlgen.scores("bigram", W, Q), "m AS (SELECT ascii(k1)::DOUBLE c, sum(p) mass FROM lev JOIN d USING (j) GROUP BY 1 HAVING sum(p) >= 0.02::DOUBLE)", "s AS (SELECT *, coalesce((c - lag(c) OVER (ORDER BY c) > 1)::INT, 1) n FROM m)", "g AS (SELECT *, sum(n) OVER (ORDER BY c) island FROM s)"],
    f"SELECT min(c) lo, max(c) hi, {_R('sum(mass)')} mass, row_number() OVER (ORDER BY sum(mass) DESC, min(c))::BIGINT place FROM g GROUP BY island ORDER BY place LIMIT 3",
)


def _ranks(spark, d):
    r = leverage.rank_scores(_scored(spark, d).withColumn("probability", stable_round("probability")))
    return r.select(F.concat_ws("|", "key1", "key2").alias("col"), F.col("probability").alias("p"), *(F.col(c).cast("long").alias(c) for c in ("rank", "dense_rank", "tile")))


_RANKS_SQL = sqlgen.with_([*sqlgen.scores("bigram", W, Q), f"r AS MATERIALIZED (SELECT j, {_R('p')} p FROM lev)"], "SELECT k1 || '|' || k2 col, p, rank() OVER (ORDER BY p DESC)::BIGINT rank, dense_rank() OVER (ORDER BY p DESC)::BIGINT dense_rank, ntile(4) OVER (ORDER BY p DESC, j)::BIGINT tile FROM r JOIN d USING (j)")


# columns and rows


def _draws(spark, d):
    a, r = _basis(spark, d)
    draws = select.sample_columns(leverage.leverage(r.Q), 10)
    return spark.createDataFrame([(i, j) for i, _, j in draws], "trial long, col_id long").join(_keyed(a), "col_id").select("trial", "col")


def _draw_ctes(name: str, width: int, q: int, c: int = 10) -> list[str]:
    cum = "cum AS MATERIALIZED (SELECT j, sum(p) OVER (ORDER BY j) hi, sum(p) OVER (ORDER BY j) - p lo FROM lev)"
    u = f"u AS MATERIALIZED (SELECT t trial, {uniform_sql(42, 't', '0', 'd')} * (SELECT max(hi) FROM cum) x FROM range({c}) r(t))"
    return [*sqlgen.scores(name, width, q), cum, u, "drawn AS MATERIALIZED (SELECT trial, j FROM u JOIN cum ON x >= lo AND x < hi)"]


_DRAW_CTES = _draw_ctes("bigram", W, Q)
_DRAWS_SQL = sqlgen.with_(_DRAW_CTES, "SELECT trial::BIGINT trial, k1 || '|' || k2 col FROM drawn JOIN d USING (j)")


def _cx_columns(name: str, rank: int, q: int) -> tuple[Query, str]:
    def run(spark, d):
        a = workloads.MATRICES[name](spark, d)
        r = cx.cx_decompose(a, rank, 10, oversample=0, q=q, strategy="block")
        return r.C.join(_keyed(a), "col_id").select("row_id", "col", "value")

    return run, sqlgen.with_(_draw_ctes(name, rank, q), f"SELECT i row_id, {_KEY[name]} col, v \"value\" FROM a JOIN d USING (j) WHERE j IN (SELECT j FROM drawn)")


def _cx_rows(name: str, c: int = 10) -> tuple[Query, str]:
    """Actual rows, drawn by their leverage: the columns that a factorization of the transpose takes."""

    def run(spark, d):
        a, r = _basis(spark, d, name, 1, 5)
        rows, _ = cx.cx_rows(a, r.Q, c)
        return rows.join(_keyed(a), "col_id").select("row_id", "col", "value")

    scores = [*sqlgen.scores(name, 1, 5), "y AS MATERIALIZED (SELECT i, sum(v * x) y FROM a JOIN basis USING (j) GROUP BY i)", "p AS MATERIALIZED (SELECT i, y * y / (SELECT sum(y * y) FROM y) p FROM y)", "cum AS MATERIALIZED (SELECT i, sum(p) OVER (ORDER BY i) hi, sum(p) OVER (ORDER BY i) - p lo FROM p)"]
    drawn = [f"u AS MATERIALIZED (SELECT {uniform_sql(42, 't', '0', 'd')} * (SELECT max(hi) FROM cum) x FROM range({c}) r(t))", "drawn AS MATERIALIZED (SELECT DISTINCT i FROM u JOIN cum ON x >= lo AND x < hi)"]
    return run, sqlgen.with_([*scores, *drawn], f"SELECT i row_id, {_KEY[name]} col, v \"value\" FROM a JOIN d USING (j) WHERE i IN (SELECT i FROM drawn)")


def _cx_variants(spark, d):
    """Residual over the best rank-k one, by choice of columns and of coefficients."""
    rows = []
    k = 5
    for name in ("bigram", "brandtype"):
        a = workloads.MATRICES[name](spark, d)
        a.rows().persist()
        best = measures.optimal_residual(a, svd.exact_svd(a, k))
        for c in (10, 20):
            for scores, draw in (("approx", "iid"), ("exact", "iid"), ("uniform", "iid"), ("norm", "iid"), ("approx", "distinct"), ("approx", "top")):
                for x in ("optimal", "rank_k") if scores == "approx" and draw == "iid" else ("optimal",):
                    r = cx.cx_decompose(a, k, c, scores=scores, draw=draw, coefficients=x)
                    rows.append((name, c, scores, draw, x, len(r.columns), r.residual, r.residual / best))
            rows.append((name, c, "pivoted", "top", "optimal", c, *(lambda y: (y, y / best))(baselines.residual_of_columns(a, baselines.pivoted_columns(a, c)))))
        cur = cx.cur_decompose(a, k, 20, 20)
        rows.append((name, 20, "approx", "cur", "cur", len(cur.columns), cur.residual, cur.residual / best))
        y, _, res = baselines.nmf(a, k, 10)
        rows.append((name, k, "nmf", "none", "nonnegative", k, res, res / best))
    return spark.createDataFrame(rows, "matrix string, c int, scores string, draw string, coefficients string, columns int, residual double, ratio double")


def _row_leverage(name: str) -> tuple[Query, str]:
    def run(spark, d):
        a, r = _basis(spark, d, name, 1, 5)
        return leverage.basis_row_leverage(a, r.Q).select("row_id", stable_round("leverage").alias("leverage"))

    return run, sqlgen.with_([*sqlgen.scores(name, 1, 5), "y AS MATERIALIZED (SELECT i, sum(v * x) y FROM a JOIN basis USING (j) GROUP BY i)"], f"SELECT i row_id, {_R('y * y / (SELECT sum(y * y) FROM y)')} leverage FROM y")


def _docs_by_quality(spark, d):
    """Mean row leverage of documents by their label."""
    a, r = _basis(spark, d, "bigram", 1, 5)
    labels = load_table(spark, d, "labels").select("doc_id", "quality")
    return leverage.basis_row_leverage(a, r.Q).join(labels, F.col("row_id") == F.col("doc_id")).groupBy("quality").agg(F.count("*").alias("docs"), stable_round(F.avg("leverage") * 1000).alias("mean_leverage"))


_QUALITY_SQL = sqlgen.with_([*sqlgen.scores("bigram", 1, 5), "y AS MATERIALIZED (SELECT i, sum(v * x) y FROM a JOIN basis USING (j) GROUP BY i)"], f"SELECT quality, count(*)::BIGINT docs, {_R('avg(y * y / (SELECT sum(y * y) FROM y)) * 1000')} mean_leverage FROM y JOIN labels ON i = doc_id GROUP BY quality")


def _overlap(spark, d):
    """Columns among the top 20 of both the wide and the narrow basis."""
    top = lambda width: _scored(spark, d, "bigram", width, Q).orderBy(F.desc(stable_round("probability")), "col_id").limit(20).select(F.concat_ws("|", "key1", "key2").alias("col"))
    return top(W).intersect(top(1))


_OVERLAP_SQL = " INTERSECT ".join("SELECT col FROM (" + sqlgen.with_(sqlgen.scores("bigram", w, Q), f"SELECT k1 || '|' || k2 col FROM lev JOIN d USING (j) ORDER BY {_R('p')} DESC, j LIMIT 20") + ")" for w in (W, 1))


def _offset_pairs(spark, d):
    """Pairs of one event type's heavy hours 6 or 12 apart, by share of cents."""
    e = load_table(spark, d, "events").groupBy(F.hour("ts").alias("hour")).agg(F.sum(F.round(F.col("value") * 100)).alias("cents"))
    total = e.agg(F.sum("cents").alias("all"))
    p = e.crossJoin(F.broadcast(total)).select(F.col("hour").cast("double").alias("coord"), (F.col("cents") / F.col("all")).alias("probability"))
    return regions.offset_pairs(p, [6.0, 12.0], 0.5, 0.03)


_OFFSET_SQL = "WITH p AS (SELECT hour(ts)::DOUBLE c, sum(round(value * 100)) / (SELECT sum(round(value * 100)) FROM events) p FROM events GROUP BY 1), l AS (SELECT c FROM p WHERE p >= 0.03::DOUBLE), s AS (SELECT unnest([6::DOUBLE, 12::DOUBLE]) shift) SELECT x.c coord_a, y.c coord_b, shift, y.c - x.c delta FROM l x, l y, s WHERE abs(y.c - x.c - shift) <= 0.5::DOUBLE"


def _balance(name: str) -> tuple[Query, str]:
    def run(spark, d):
        return balance_report(workloads.MATRICES[name](spark, d).rows(), 8).select("part", "rows", "nnz")

    return run, sqlgen.with_([*sqlgen.matrix(name), "r AS (SELECT i, count(*) n FROM a GROUP BY i)", "s AS (SELECT i, n, sum(n) OVER (ORDER BY i) - n b, sum(n) OVER () t FROM r)"], "SELECT (b * 8 // t)::BIGINT part, count(*)::BIGINT \"rows\", sum(n)::BIGINT nnz FROM s GROUP BY 1")


def _box(spark, d):
    b = box_stats(load_table(spark, d, "events"), "event_type", "value")
    return b.select("event_type", *(stable_round(c, 4).alias(c) for c in ("q1", "med", "q3", "lo_fence", "hi_fence")), "outliers")


_BOX_SQL = f"WITH q AS (SELECT event_type, quantile_cont(value, 0.25) q1, quantile_cont(value, 0.5) med, quantile_cont(value, 0.75) q3 FROM events GROUP BY 1), f AS (SELECT *, q1 - 1.5::DOUBLE * (q3 - q1) lo, q3 + 1.5::DOUBLE * (q3 - q1) hi FROM q) SELECT event_type, {_R('any_value(q1)', 4)} q1, {_R('any_value(med)', 4)} med, {_R('any_value(q3)', 4)} q3, {_R('any_value(lo)', 4)} lo_fence, {_R('any_value(hi)', 4)} hi_fence, count(*) FILTER (value < lo OR value > hi)::BIGINT outliers FROM events JOIN f USING (event_type) GROUP BY 1"


# operators on the given tables


def _uncovered(spark, d):
    return load_table(spark, d, "orders").join(load_table(spark, d, "lineitem"), F.col("o_orderkey") == F.col("l_orderkey"), "left_anti").select(F.col("o_orderkey").alias("row_id"))


def _by_region(spark, d):
    sales = workloads.line_sales(spark, d).join(load_table(spark, d, "customer"), F.col("o_custkey") == F.col("c_custkey")).join(F.broadcast(load_table(spark, d, "nation")), F.col("c_nationkey") == F.col("n_nationkey")).join(F.broadcast(load_table(spark, d, "region")), F.col("n_regionkey") == F.col("r_regionkey"))
    return sales.groupBy("r_name", "o_custkey", "p_brand", "p_type").agg(F.sum("l_quantity").alias("value")).groupBy(F.col("r_name").alias("region")).agg(F.count("*").alias("nnz"), F.sum("value").alias("total"))


_REGION_SQL = "SELECT r_name region, count(*)::BIGINT nnz, sum(v)::DOUBLE total FROM (SELECT r_name, o_custkey, p_brand, p_type, sum(l_quantity) v FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN part ON l_partkey = p_partkey JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY 1, 2, 3, 4) GROUP BY 1"


def _unpivot(spark, d):
    line = load_table(spark, d, "lineitem").select("l_orderkey", *workloads.LINE_COLUMNS)
    return line.unpivot("l_orderkey", workloads.LINE_COLUMNS, "col", "value").groupBy("l_orderkey", "col").agg(stable_round(F.sum("value"), 2).alias("total"))


_UNPIVOT_SQL = f"SELECT l_orderkey, col, {_R('sum(v)', 2)} total FROM (UNPIVOT (SELECT l_orderkey, l_quantity, l_extendedprice, l_discount, l_tax FROM lineitem) ON l_quantity, l_extendedprice, l_discount, l_tax INTO NAME col VALUE v) GROUP BY 1, 2"


def _pivot(spark, d):
    return load_table(spark, d, "events").groupBy("user_id").pivot("event_type", EVENT_TYPES).agg(F.count("event_id")).select("user_id", *(F.coalesce(t, F.lit(0)).cast("long").alias(t) for t in EVENT_TYPES))


_PIVOT_SQL = "SELECT user_id, " + ", ".join(f"count(*) FILTER (event_type = '{t}')::BIGINT \"{t}\"" for t in EVENT_TYPES) + " FROM events GROUP BY user_id"


def _json_counts(spark, d):
    return json_property(load_table(spark, d, "events"), "props", "$.k").groupBy(F.col("prop").alias("k")).agg(F.count("*").alias("n"), F.sum(F.round(F.col("value") * 100).cast("long")).alias("cents"))


def _page_tags(spark, d):
    return html_tags(load_table(spark, d, "pages"), "page_id", "html").groupBy("row_id", F.col("key1").alias("tag")).agg(F.count("*").alias("n"))


def _bigram_counts(table: str, row: str, name: str) -> tuple[Query, str]:
    def run(spark, d):
        return workloads.bigram_cells(spark, d, table, row).select("row_id", F.concat("key1", "key2").alias("col"), F.col("value").cast("long").alias("n"))

    return run, f"SELECT i row_id, k1 || k2 col, v::BIGINT n FROM ({workloads.CELLS[name]})"


def _transformed(spark, d):
    """Columns' total weight after tf-idf."""
    a = workloads.document_bigram(spark, d)
    return transform_values(a.coords, "tfidf").groupBy("col_id").agg(F.sum("value").alias("w")).join(_keyed(a), "col_id").select("col", stable_round("w", 4).alias("weight"))


_TFIDF_SQL = sqlgen.with_([*sqlgen.matrix("bigram"), "f AS (SELECT j, ln((SELECT count(DISTINCT i) FROM a)::DOUBLE / count(*)) idf FROM a GROUP BY j)"], f"SELECT k1 || '|' || k2 col, {_R('sum(v * idf)', 4)} weight FROM a JOIN f USING (j) JOIN d USING (j) WHERE idf <> 0 GROUP BY 1")


def _stream_gram(spark, d):
    """The matrix that the stream accumulates, of the finished table: (user, day) rows by event type."""
    names = F.array(*map(F.lit, EVENT_TYPES))
    return batch_gram(load_table(spark, d, "events")).select(F.element_at(names, F.col("col_a").cast("int") + 1).alias("a"), F.element_at(names, F.col("col_b").cast("int") + 1).alias("b"), "g")


_STREAM_SQL = "WITH r AS (SELECT user_id, date_trunc('day', ts) dd, event_type t, sum(round(value * 100)) v FROM events GROUP BY 1, 2, 3 HAVING sum(round(value * 100)) <> 0) SELECT x.t a, y.t b, sum(x.v * y.v)::DOUBLE g FROM r x JOIN r y USING (user_id, dd) WHERE x.t <= y.t GROUP BY 1, 2"


def _norm_probabilities(spark, d):
    a = workloads.customer_brandtype(spark, d)
    return leverage.score_frame(spark, leverage.norm_scores(a)).join(_keyed(a), "col_id").select("col", stable_round("probability").alias("probability"))


_NORMS_SQL = sqlgen.with_(sqlgen.matrix("brandtype"), f"SELECT k1 || '|' || k2 col, {_R('sum(v * v) / (SELECT sum(v * v) FROM a)')} probability FROM a JOIN d USING (j) GROUP BY 1")


def _as_of(spark, d):
    """Each purchase with the user's last view before it."""
    e = load_table(spark, d, "events")
    buys, views = e.where("event_type = 'purchase'").select("user_id", "ts", "event_id"), e.where("event_type = 'view'").select("user_id", "ts", F.col("event_id").alias("view"))
    return joins.as_of(buys, views, "user_id", "ts", ["view"]).select("event_id", F.coalesce("last_view", F.lit(-1).cast("long")).alias("last_view"))


_AS_OF_SQL = "SELECT b.event_id, coalesce(max(v.event_id), -1)::BIGINT last_view FROM (SELECT * FROM events WHERE event_type = 'purchase') b LEFT JOIN (SELECT user_id, ts t, event_id FROM events WHERE event_type = 'view') v ON v.user_id = b.user_id AND v.t <= b.ts AND v.t = (SELECT max(w.ts) FROM events w WHERE w.event_type = 'view' AND w.user_id = b.user_id AND w.ts <= b.ts) GROUP BY b.event_id"


def _price_bands(spark, d):
    """Parts by price band, a join of points with ranges."""
    bands = spark.createDataFrame([(0.0, 950.0, "low"), (950.0, 1200.0, "middle"), (1200.0, 1e6, "high")], "lo double, hi double, band string")
    parts = load_table(spark, d, "part").select("p_partkey", "p_retailprice")
    return joins.interval_join(parts, F.broadcast(bands), "p_retailprice", "lo", "hi", 10000.0).groupBy("band").agg(F.count("*").alias("parts"))


_BANDS_OF_PRICE_SQL = "SELECT CASE WHEN p_retailprice < 950 THEN 'low' WHEN p_retailprice < 1200 THEN 'middle' ELSE 'high' END band, count(*)::BIGINT parts FROM part GROUP BY 1"


def _top_per_letter(spark, d):
    """The two columns of most weight for each first letter."""
    a = workloads.document_bigram(spark, d)
    w = a.coords.groupBy("col_id").agg(F.sum("value").alias("weight")).join(a.columns, "col_id")
    return joins.top_per_group(w, "key1", [F.desc("weight"), "key2"], 2).select("key1", "key2", "weight", F.col("place").cast("long").alias("place"))


_TOP_SQL = "SELECT k1 key1, k2 key2, weight, place FROM (SELECT k1, k2, sum(v) weight, row_number() OVER (PARTITION BY k1 ORDER BY sum(v) DESC, k2)::BIGINT place FROM (" + workloads.CELLS["bigram"] + ") GROUP BY 1, 2) WHERE place <= 2"


def _smoothed(spark, d):
    """Cents by hour, and their mean over the hours around."""
    h = load_table(spark, d, "events").groupBy(F.hour("ts").cast("long").alias("hour")).agg(F.sum(F.round(F.col("value") * 100)).alias("cents"))
    return h.select("hour", "cents", stable_round(F.avg("cents").over(Window.orderBy("hour").rowsBetween(-1, 1)), 2).alias("smooth"))


_SMOOTH_SQL = f"WITH h AS (SELECT hour(ts)::BIGINT AS hh, sum(round(value * 100))::DOUBLE cents FROM events GROUP BY 1) SELECT hh AS hour, cents, {_R('avg(cents) OVER (ORDER BY hh ROWS BETWEEN 1 PRECEDING AND 1 FOLLOWING)', 2)} smooth FROM h"


def _score_shift(spark, d):
    """Column scores of the wide and the narrow basis side by side."""
    a = workloads.document_bigram(spark, d)
    both = joins.scores_beside(_scored(spark, d, "bigram", W, Q), _scored(spark, d, "bigram", 1, Q))
    return both.join(_keyed(a), "col_id").select("col", stable_round("x").alias("wide"), stable_round("y").alias("narrow"))


_SHIFT_SQL = "SELECT col, wide, narrow FROM (" + sqlgen.with_(sqlgen.scores("bigram", W, Q), f"SELECT k1 || '|' || k2 col, {_R('l')} wide FROM lev JOIN d USING (j)") + ") FULL JOIN (" + sqlgen.with_(sqlgen.scores("bigram", 1, Q), f"SELECT k1 || '|' || k2 col, {_R('l')} narrow FROM lev JOIN d USING (j)") + ") USING (col)"


def _dropped(spark, d):
    """Columns among the narrow basis's top 20 and not the wide one's."""
    top = lambda width: _scored(spark, d, "bigram", width, Q).orderBy(F.desc(stable_round("probability")), "col_id").limit(20).select(F.concat_ws("|", "key1", "key2").alias("col"))
    return top(1).exceptAll(top(W))


_DROPPED_SQL = _OVERLAP_SQL.split(" INTERSECT ")[1] + " EXCEPT ALL " + _OVERLAP_SQL.split(" INTERSECT ")[0]


def _sessions(spark, d):
    """Users' sessions, closed by half an hour without events."""
    from ..streaming.gram import sessions

    e = load_table(spark, d, "events").withColumn("ts", F.col("ts").cast("timestamp")).withColumn("cents", F.round(F.col("value") * 100))
    return sessions(e).groupBy("user_id").agg(F.count("*").alias("sessions"), F.max("events").alias("longest"), F.sum("cents").alias("cents"))


_SESSIONS_SQL = "WITH e AS (SELECT user_id, round(value * 100) c, coalesce((ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts) >= INTERVAL 30 MINUTE)::INT, 1) n, ts FROM events), s AS (SELECT *, sum(n) OVER (PARTITION BY user_id ORDER BY ts) k FROM e), g AS (SELECT user_id, k, count(*) c, sum(c) cents FROM s GROUP BY 1, 2) SELECT user_id, count(*)::BIGINT sessions, max(c)::BIGINT longest, sum(cents)::DOUBLE cents FROM g GROUP BY 1"


_CORES = (240, 480, 960)


def _scaling(spark, d):
    """Step, speedup and efficiency of the order matrix's product at the published numbers of cores: rows are dealt by a residue of their key, and a run lasts as long as its busiest core has nonzeros."""
    from .telemetry import scaling_table

    line = load_table(spark, d, "lineitem").where("l_orderkey is not null and l_partkey is not null")
    rows = line.groupBy("l_orderkey").agg(F.count_distinct("l_partkey").alias("nnz"))
    dealt = rows.select("l_orderkey", "nnz", F.explode(F.array(*(F.lit(c) for c in _CORES))).alias("cores"))
    each = dealt.groupBy("cores", F.pmod("l_orderkey", F.col("cores").cast("long")).alias("core"))
    runs = each.agg(F.sum("nnz").alias("nnz")).groupBy("cores").agg(F.max("nnz").cast("double").alias("seconds"))
    return scaling_table(runs).select("cores", *(stable_round(c, 4).alias(c) for c in ("step", "speedup", "efficiency")))


_SCALING_SQL = f"WITH m AS (SELECT l_orderkey i, count(DISTINCT l_partkey) c FROM lineitem WHERE l_orderkey IS NOT NULL AND l_partkey IS NOT NULL GROUP BY 1), b AS (SELECT cores, ((i % cores) + cores) % cores core, sum(c) s FROM m, (SELECT unnest([240, 480, 960]) cores) GROUP BY 1, 2), r AS (SELECT cores, max(s)::DOUBLE s FROM b GROUP BY 1) SELECT cores, {_R('lag(s) OVER (ORDER BY cores) / s', 4)} step, {_R('first(s) OVER (ORDER BY cores) / s', 4)} speedup, {_R('first(s) OVER (ORDER BY cores) * 240 / s / cores', 4)} efficiency FROM r"


def _profile(spark, d):
    """Seconds and share of each phase of a run, and its passes."""
    a = workloads.customer_brandtype(spark, d)
    a.rows().persist()
    r = svd.randomized_svd(a, SvdOptions(16, 8, 3, strategy="block"))
    shares = r.log.shares()
    return spark.createDataFrame([(p, r.log.seconds(p), s, r.passes) for p, s in shares.items()], "phase string, seconds double, share double, passes int")


def flagship(spark: SparkSession, d: str) -> DataFrame:
    """Columns of the customer matrix drawn by leverage: key, probability, how often drawn."""
    a = workloads.customer_brandtype(spark, d)
    r = cx.cx_decompose(a, 5, 10)
    rows = [(j, float(r.probability[j]), k) for j, k in r.columns.items()]
    return spark.createDataFrame(rows, "col_id long, probability double, times int").join(_keyed(a), "col_id").select("col", "probability", "times")


_BOTH: dict[str, tuple[Query, str | None]] = {
    **{f"matrix_stats_{n}": _stats(n) for n in ("brandtype", "bigram", "orderpart", "events")},
    "coords_brandtype": _coords("brandtype"),
    **{f"gram_product_{n}": _gram_product(n, "block") for n in ("brandtype", "bigram", "orderpart", "partsupp")},
    "gram_product_tree": _gram_product("partsupp", "tree"),
    "gram_product_rowwise": _gram_product("partsupp", "rowwise_mapreduce"),
    "gram_product_relational": _gram_product("bigram", "relational"),
    "gram_product_explicit": _gram_product("bigram", "gram"),
    "gram_chunked_orderpart": _gram_product("orderpart", "chunked"),
    "gram_matrix_bigram": (_gram_matrix, _GRAM_SQL),
    "right_product_brandtype": (_right_product, _RIGHT_SQL),
    "tree_vs_block_check": (_strategies, _STRATEGIES_SQL),
    "column_norms_embedding": (_column_norms, f"SELECT dim::BIGINT dim, {_R('sqrt(sum(x * x))')} norm FROM (SELECT unnest(range(64)) dim, unnest(embedding)::DOUBLE x FROM embeddings) GROUP BY dim"),
    "row_norms_embedding": (_row_norms, f"SELECT vec_id, {_R('list_sum(list_transform(embedding, lambda x: x::DOUBLE * x::DOUBLE))', 4)} sq_norm FROM embeddings"),
    "pca_means_lineitem": (_means, _MEANS_SQL),
    "pca_cov_lineitem": (_covariance, _COV_SQL),
    "pca_moments_bigram": (_moments, _MOMENTS_SQL),
    "pca_explained": (_explained, None),
    "pca_library_check": (_library_pca, None),
    "leverage_frame_bigram": (_frame_basis, _leverage("bigram", W, Q)[1]),
    "reconstruct_cells": (_reconstructed, None),
    "sensitivity_sweep": (_sensitivity, None),
    "power_rank1_events": _leverage("events", 1, 5),
    "leverage_bigram": _leverage("bigram", W, Q),
    "leverage_brandtype": _leverage("brandtype", 1, 5),
    "svd_energy_bigram": (_energy, _TRACE_SQL),
    "svd_sigma": (_sigma, None),
    "leverage_approx_vs_exact": (_accuracy, None),
    "leverage_marginal_letter": _marginal("bigram", "key1", "k1", W, Q),
    "leverage_marginal_hour": _marginal("events", "hour", "k2", 1, 5),
    "leverage_rollup": (_margins, _MARGINS_SQL),
    "heavy_bands_letter": (_bands, _BANDS_SQL),
    "row_column_rank": (_ranks, _RANKS_SQL),
    "sample_columns_bigram": (_draws, _DRAWS_SQL),
    "cx_columns_bigram": _cx_columns("bigram", W, Q),
    "cx_columns_brandtype": _cx_columns("brandtype", 1, 5),
    "cx_rows_events": _cx_rows("events"),
    "cx_rows_customers": _cx_rows("brandtype"),
    "cx_residual_variants": (_cx_variants, None),
    "row_leverage_events": _row_leverage("events"),
    "row_leverage_customers": _row_leverage("brandtype"),
    "docs_by_quality_leverage": (_docs_by_quality, _QUALITY_SQL),
    "set_overlap_selection": (_overlap, _OVERLAP_SQL),
    "norm_probabilities_brandtype": (_norm_probabilities, _NORMS_SQL),
    "offset_pairs_events": (_offset_pairs, _OFFSET_SQL),
    "nnz_balance_bigram": _balance("bigram"),
    "nnz_balance_brandtype": _balance("brandtype"),
    "box_stats_events": (_box, _BOX_SQL),
    "uncovered_rows": (_uncovered, "SELECT o_orderkey row_id FROM orders WHERE o_orderkey NOT IN (SELECT l_orderkey FROM lineitem)"),
    "region_filtered_matrix": (_by_region, _REGION_SQL),
    "unpivot_lineitem": (_unpivot, _UNPIVOT_SQL),
    "pivot_events": (_pivot, _PIVOT_SQL),
    "json_prop_counts": (_json_counts, "SELECT json_extract_string(props, '$.k') k, count(*)::BIGINT n, sum(round(value * 100))::BIGINT cents FROM events GROUP BY 1"),
    "page_tag_counts": (_page_tags, "SELECT page_id row_id, t tag, count(*)::BIGINT n FROM (SELECT page_id, unnest(regexp_extract_all(coalesce(html, ''), '<([a-z][a-z0-9]*)', 1)) t FROM pages) GROUP BY 1, 2"),
    "conv_bigram_counts": _bigram_counts("conversations", "conv_id", "conv"),
    "bench_bigram_counts": _bigram_counts("benchmark", "item_id", "bench"),
    "tfidf_bigram": (_transformed, _TFIDF_SQL),
    "stream_gram_events": (_stream_gram, _STREAM_SQL),
    "as_of_views": (_as_of, _AS_OF_SQL),
    "interval_price_bands": (_price_bands, _BANDS_OF_PRICE_SQL),
    "top_columns_per_letter": (_top_per_letter, _TOP_SQL),
    "smoothed_hours": (_smoothed, _SMOOTH_SQL),
    "score_shift_bigram": (_score_shift, _SHIFT_SQL),
    "set_difference_selection": (_dropped, _DROPPED_SQL),
    "session_rows": (_sessions, _SESSIONS_SQL),
    "scaling_published": (_scaling, _SCALING_SQL),
    "profile_steps": (_profile, None),
    "leverage_daytime_band": _leverage("daytime", 1, 5),
    **surface.BOTH,
}


def queries() -> dict[str, Query]:
    return {k: f for k, (f, _) in _BOTH.items()}


def oracle_sql() -> dict[str, str]:
    return {k: s for k, (_, s) in _BOTH.items() if s}
