"""Registered queries of reports, row and column subsets, row expressions, transforms and the SQL surface, with their SQL."""

from __future__ import annotations

from itertools import combinations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..config import SvdOptions
from ..functions.register import register
from ..functions.rng import rademacher_block
from ..functions.vectors import axpy, dot, sparse_dot, stable_round
from ..matrix import tidy
from ..operators import cx, leverage, measures, products, reports, svd
from ..operators.transforms import transform_values
from ..sources.tables import load_table
from ..streaming.gram import sliding
from . import sqlgen, workloads

_R = sqlgen.rounded
_COL = "k1 || '|' || k2"


def _columns(spark, d):
    a = workloads.document_bigram(spark, d)
    r = reports.column_report(a.coords).join(workloads.keyed(a), "col_id")
    return r.select("col", "rows", "heaviest", "ones", stable_round("spread", 4).alias("spread"), "positive")


_COLUMNS_SQL = sqlgen.with_(sqlgen.matrix("bigram"), f"SELECT {_COL} col, count(*)::BIGINT \"rows\", first(i ORDER BY v DESC, i)::BIGINT heaviest, count(*) FILTER (v = 1)::BIGINT ones, {_R('stddev_pop(v)', 4)} spread, bool_and(v > 0) positive FROM a JOIN d USING (j) GROUP BY 1")


def _sketches(spark, d):
    """Whether each column's sketches are within 8 % of its rows and 4 % of the ranks around its median."""
    a = workloads.document_bigram(spark, d)
    s = reports.column_sketches(a.coords).select("col_id", F.col("rows").alias("about"), "median")
    both = a.coords.join(s, "col_id").groupBy("col_id").agg(F.count("*").alias("rows"), F.any_value("about").alias("about"), F.avg((F.col("value") < F.col("median")).cast("double")).alias("below"), F.avg((F.col("value") <= F.col("median")).cast("double")).alias("upto"))
    near = F.abs(F.col("about") - F.col("rows")) <= 1 + 0.08 * F.col("rows")
    return both.join(workloads.keyed(a), "col_id").select("col", "rows", near.alias("rows_near"), ((F.col("below") <= 0.54) & (F.col("upto") >= 0.46)).alias("median_near"))


_SKETCHES_SQL = sqlgen.with_(sqlgen.matrix("bigram"), f"SELECT {_COL} col, count(*)::BIGINT \"rows\", true rows_near, true median_near FROM a JOIN d USING (j) GROUP BY 1")


def _correlations(spark, d):
    c = reports.correlations(load_table(spark, d, "lineitem"), workloads.LINE_COLUMNS)
    return c.select("a", "b", stable_round("corr").alias("corr"), stable_round("covar", 2).alias("covar"))


_CORRELATIONS_SQL = " UNION ALL ".join(f"SELECT '{x}' a, '{y}' b, {_R(f'corr({x}, {y})')} corr, {_R(f'covar_samp({x}, {y})', 2)} covar FROM lineitem" for x, y in combinations(workloads.LINE_COLUMNS, 2))


def _neighbours(spark, d):
    """The three columns most alike each column, by inner product."""
    a = workloads.document_bigram(spark, d)
    k = workloads.keyed(a)
    pairs = reports.neighbours(products.gram_frame(a.coords), 3)
    return pairs.join(k, "col_id").join(k.select(F.col("col_id").alias("other"), F.col("col").alias("like")), "other").select("col", "like", "g")


_NEIGHBOURS_SQL = sqlgen.with_(
    [*sqlgen.matrix("bigram"), "g AS (SELECT x.j ja, y.j jb, sum(x.v * y.v) g FROM a x JOIN a y USING (i) WHERE x.j <> y.j GROUP BY 1, 2)", "r AS (SELECT *, row_number() OVER (PARTITION BY ja ORDER BY g DESC, jb) place FROM g)"],
    "SELECT da.k1 || '|' || da.k2 col, db.k1 || '|' || db.k2 \"like\", g FROM r JOIN d da ON da.j = ja JOIN d db ON db.j = jb WHERE place <= 3",
)


def _page(spark, d):
    """The third page of ten columns, by weight."""
    a = workloads.document_bigram(spark, d)
    w = a.coords.groupBy("col_id").agg(F.sum("value").alias("weight")).join(workloads.keyed(a), "col_id")
    return reports.page(w.select("col", "weight"), [F.desc("weight"), "col"], 2, 10)


_PAGE_SQL = sqlgen.with_(sqlgen.matrix("bigram"), f"SELECT {_COL} col, sum(v) weight FROM a JOIN d USING (j) GROUP BY 1 ORDER BY weight DESC, col LIMIT 10 OFFSET 20")


def _region_product(spark, d):
    """A'A B of the rows of one region's customers."""
    a = workloads.customer_brandtype(spark, d)
    part = a.only_rows(workloads.region_customers(spark, d, "ASIA"))
    out = tidy(spark, products.gram_product(part, rademacher_block(a.n, 2), "block"))
    return out.join(workloads.keyed(a), "col_id").select("col", F.col("t").cast("long").alias("t"), (F.col("x") + 0.0).alias("x"))


_REGION_CTES = [
    *sqlgen.matrix("brandtype")[:2],
    "a AS MATERIALIZED (SELECT i, j, v FROM cells JOIN d USING (k1, k2) WHERE i IN (SELECT c_custkey FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey WHERE r_name = 'ASIA'))",
    sqlgen.signs(2),
    sqlgen.product("b", "g"),
]
_REGION_SQL = sqlgen.with_(_REGION_CTES, f"SELECT {_COL} col, t::BIGINT t, coalesce(g.x, 0::DOUBLE) + 0::DOUBLE x FROM (SELECT * FROM d, range(2) r(t)) LEFT JOIN g USING (j, t)")


def _transforms(spark, d):
    """Columns' sums after each transform that keeps zeros zero."""
    a = workloads.document_bigram(spark, d)
    out: DataFrame | None = None
    for kind in ("log1p", "binary", "row_unit", "col_unit", "standard"):
        one = transform_values(a.coords, kind).groupBy("col_id").agg(F.sum("value").alias("s")).withColumn("kind", F.lit(kind))
        out = one if out is None else out.unionByName(one)
    return out.join(workloads.keyed(a), "col_id").select("kind", "col", stable_round("s", 4).alias("total"))


_SPREAD = "SELECT j, sqrt(sum(v * v) / any_value(m) - (sum(v) / any_value(m)) * (sum(v) / any_value(m))) s FROM a, (SELECT count(DISTINCT i)::DOUBLE m FROM a) GROUP BY j"
_TRANSFORMED = {
    "log1p": "SELECT j, ln(1 + v) x FROM a",
    "binary": "SELECT j, 1::DOUBLE x FROM a",
    "row_unit": "SELECT j, v / s x FROM a JOIN (SELECT i, sqrt(sum(v * v)) s FROM a GROUP BY i) USING (i)",
    "col_unit": "SELECT j, v / s x FROM a JOIN (SELECT j, sqrt(sum(v * v)) s FROM a GROUP BY j) USING (j)",
    "standard": f"SELECT j, CASE WHEN s > 0 THEN v / s ELSE v END x FROM a JOIN ({_SPREAD}) USING (j)",
}
_TRANSFORMS_SQL = sqlgen.with_(sqlgen.matrix("bigram"), " UNION ALL ".join(f"SELECT '{kind}' kind, {_COL} col, {_R('sum(x)', 4)} total FROM ({q}) JOIN d USING (j) GROUP BY 2" for kind, q in _TRANSFORMED.items()))


def _variant(spark, d):
    """Events and cents by the number within their properties, read as a variant; a property that is none is null."""
    k = F.try_variant_get(F.try_parse_json("props"), "$.k", "long")
    return load_table(spark, d, "events").groupBy(k.alias("k")).agg(F.count("*").alias("n"), F.sum(F.round(F.col("value") * 100).cast("long")).alias("cents"))


def _maps(spark, d):
    """Sparse rows as maps, and their cells back: each column's sum."""
    a = workloads.events_hour(spark, d)
    as_map = a.rows().select("row_id", F.map_from_arrays("idx", "val").alias("cells"))
    back = as_map.select("row_id", F.explode(F.map_entries("cells")).alias("c")).select(F.col("c.key").cast("long").alias("col_id"), F.col("c.value").alias("value"))
    return back.groupBy("col_id").agg(F.sum("value").alias("cents")).join(workloads.keyed(a), "col_id").select("col", "cents")


_MAPS_SQL = sqlgen.with_(sqlgen.matrix("events"), f"SELECT {_COL} col, sum(v)::DOUBLE cents FROM a JOIN d USING (j) GROUP BY 1")


def _vector_rows(spark, d):
    """Expressions on dense rows: the inner product with itself, and with twice itself less its reverse."""
    e = load_table(spark, d, "embeddings").select("vec_id", F.col("embedding").alias("v"), F.expr("transform(reverse(embedding), x -> -double(x))").alias("r"))
    return e.withColumn("w", axpy(2.0, "v", "r")).select("vec_id", stable_round(dot("v", "v"), 4).alias("own"), stable_round(dot("v", "w"), 4).alias("other"))


_X = "embedding[k]::DOUBLE"
_VECTOR_SQL = f"SELECT vec_id, {_R(f'list_sum(list_transform(range(1, len(embedding) + 1), lambda k: {_X} * {_X}))', 4)} own, {_R(f'list_sum(list_transform(range(1, len(embedding) + 1), lambda k: {_X} * (2 * {_X} - embedding[len(embedding) + 1 - k]::DOUBLE)))', 4)} other FROM embeddings"


def _sparse_rows(spark, d):
    """Packed rows times a vector of signs."""
    a = workloads.customer_brandtype(spark, d)
    signs = [float(x) for x in rademacher_block(a.n, 1)[:, 0]]
    rows = a.rows().withColumn("w", F.array(*(F.lit(x) for x in signs)))
    return rows.select("row_id", (sparse_dot("idx", "val", "w") + 0.0).alias("y"))


_SPARSE_SQL = sqlgen.with_([*sqlgen.matrix("brandtype"), sqlgen.signs(1)], "SELECT i row_id, sum(v * x) + 0::DOUBLE y FROM a JOIN b USING (j) GROUP BY 1")


def _sliding(spark, d):
    """Windows of a day that start every six hours."""
    e = load_table(spark, d, "events").withColumn("ts", F.col("ts").cast("timestamp")).withColumn("cents", F.round(F.col("value") * 100))
    return sliding(e).select(F.unix_timestamp("start").alias("start"), "event_type", "events", "cents")


_SLIDING_SQL = "SELECT (floor(epoch(ts) / 21600) * 21600 - 21600 * s)::BIGINT AS \"start\", event_type, count(*)::BIGINT events, sum(round(value * 100))::DOUBLE cents FROM events, range(4) r(s) GROUP BY 1, 2"


def _views(spark, d):
    """Leverage of columns by first letter, in SQL over the views of a decomposition."""
    a = workloads.document_bigram(spark, d)
    leverage.register_views(svd.randomized_svd(a, SvdOptions(5, 0, 2, strategy="block"), want_sigma=False), "bigram_")
    both = spark.sql("SELECT l.key1, max(s.probability) p, sum(l.x * l.x) leverage FROM bigram_loadings l JOIN (SELECT col_id, probability FROM bigram_scores) s USING (col_id) GROUP BY l.key1")
    return both.select(F.col("key1").alias("letter"), stable_round("p").alias("largest"), stable_round("leverage").alias("leverage"))


_VIEWS_SQL = sqlgen.with_(sqlgen.scores("bigram", 5, 2), f"SELECT k1 letter, {_R('max(p)')} largest, {_R('sum(l)')} leverage FROM lev JOIN d USING (j) GROUP BY 1")


def _topk(spark, d):
    """The ten columns of largest leverage by the table function."""
    register(spark)
    a = workloads.events_hour(spark, d)
    products.gram_frame(a.coords).createOrReplaceTempView("events_gram")
    top = spark.sql("SELECT col_id, leverage FROM leverage_topk(TABLE(SELECT col_a, col_b, g FROM events_gram) WITH SINGLE PARTITION, 1, 10)")
    return top.join(workloads.keyed(a), "col_id").select("col", stable_round("leverage").alias("leverage"))


# thirty iterations, so that the power iteration is the exact vector to the digits compared
_TOPK_SQL = sqlgen.with_(sqlgen.scores("events", 1, 30), f"SELECT {_COL} col, {_R('l')} leverage FROM lev JOIN d USING (j) ORDER BY l DESC, j LIMIT 10")

def _rank_one(spark, d):
    """The first singular value, exact and randomized, the residual of the best rank-one approximation, and the energy."""
    a = workloads.events_hour(spark, d)
    a.rows().persist()
    exact, approx = svd.exact_svd(a, 1), svd.randomized_svd(a, SvdOptions(1, 0, 30, strategy="gram"))
    row = (float(exact.sigma[0]), float(approx.sigma[0]), measures.optimal_residual(a, exact), measures.energy(a, approx.sigma))
    out = spark.createDataFrame([row], "exact double, randomized double, residual double, energy double")
    return out.select(stable_round("exact", 1).alias("exact"), stable_round("randomized", 1).alias("randomized"), stable_round("residual", 1).alias("residual"), stable_round("energy").alias("energy"))


_RANK_ONE_SQL = sqlgen.with_(
    [*sqlgen.scores("events", 1, 30), "y AS (SELECT sum(y * y) s FROM (SELECT i, sum(v * x) y FROM a JOIN basis USING (j) GROUP BY i))", "q AS (SELECT sum(v * v) q FROM a)"],
    f"SELECT {_R('sqrt(s)', 1)} exact, {_R('sqrt(s)', 1)} randomized, {_R('sqrt(q - s)', 1)} residual, {_R('s / q')} energy FROM y, q",
)


def _two_columns(spark, d):
    """Share of the matrix's norm that the two columns of largest leverage leave, by their optimal coefficients."""
    a = workloads.document_bigram(spark, d)
    a.rows().persist()
    r = cx.cx_decompose(a, 5, 2, oversample=0, q=2, draw="top", coefficients="optimal", strategy="block")
    left = r.residual / a.stats().sum_sq ** 0.5
    return spark.createDataFrame([(j, left) for j in r.columns], "col_id long, left double").join(workloads.keyed(a), "col_id").select("col", stable_round("left").alias("left"))


# the squares that a pair of columns explains, by the inverse of their 2 x 2 Gram matrix
_TWO_CTES = [
    *sqlgen.scores("bigram", 5, 2),
    "s AS MATERIALIZED (SELECT j, row_number() OVER (ORDER BY l DESC, j) r FROM lev QUALIFY r <= 2)",
    "g AS MATERIALIZED (SELECT s.r, y.j, sum(x.v * y.v) g FROM a x JOIN s ON s.j = x.j JOIN a y ON y.i = x.i GROUP BY 1, 2)",
    "w AS MATERIALIZED (SELECT j, coalesce(max(g) FILTER (r = 1), 0) p, coalesce(max(g) FILTER (r = 2), 0) q FROM g GROUP BY j)",
    "k AS (SELECT max(p) FILTER (r = 1) pp, coalesce(max(q) FILTER (r = 1), 0) pq, max(q) FILTER (r = 2) qq FROM w JOIN s USING (j))",
    "e AS (SELECT sum((qq * p * p - 2 * pq * p * q + pp * q * q) / (pp * qq - pq * pq)) x FROM w, k)",
]
_TWO_SQL = sqlgen.with_(_TWO_CTES, f"SELECT {_COL} col, {_R('sqrt(1 - x / (SELECT sum(v * v) FROM a))')} \"left\" FROM s JOIN d USING (j), e")


BOTH = {
    "svd_rank_one_events": (_rank_one, _RANK_ONE_SQL),
    "cx_residual_two_columns": (_two_columns, _TWO_SQL),
    "column_report_bigram": (_columns, _COLUMNS_SQL),
    "column_sketches_bigram": (_sketches, _SKETCHES_SQL),
    "correlations_lineitem": (_correlations, _CORRELATIONS_SQL),
    "column_neighbours_bigram": (_neighbours, _NEIGHBOURS_SQL),
    "page_of_columns": (_page, _PAGE_SQL),
    "region_product_asia": (_region_product, _REGION_SQL),
    "transforms_bigram": (_transforms, _TRANSFORMS_SQL),
    "variant_prop_sums": (_variant, "SELECT json_extract_string(props, '$.k')::BIGINT k, count(*)::BIGINT n, sum(round(value * 100))::BIGINT cents FROM events GROUP BY 1"),
    "map_rows_events": (_maps, _MAPS_SQL),
    "vector_rows_embedding": (_vector_rows, _VECTOR_SQL),
    "sparse_rows_brandtype": (_sparse_rows, _SPARSE_SQL),
    "sliding_windows_events": (_sliding, _SLIDING_SQL),
    "sql_views_bigram": (_views, _VIEWS_SQL),
    "leverage_topk_events": (_topk, _TOPK_SQL),
}
