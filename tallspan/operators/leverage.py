"""Leverage scores of columns and rows, sampling probabilities, marginals and ranks."""

from __future__ import annotations

import numpy as np
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..matrix import MatrixHandle, tidy
from .products import right_product
from .svd import SvdResult


def leverage(basis: np.ndarray) -> np.ndarray:
    """Squared row norms of an orthonormal basis: between 0 and 1, summing to its width."""
    return (basis * basis).sum(axis=1)


def score_frame(spark: SparkSession, scores: np.ndarray, columns: DataFrame | None = None) -> DataFrame:
    """(col_id, leverage, probability) and the columns' keys."""
    total = float(scores.sum())
    df = spark.createDataFrame([(j, float(x), float(x / total) if total else 0.0) for j, x in enumerate(scores)], "col_id long, leverage double, probability double")
    return df if columns is None else columns.join(F.broadcast(df), "col_id")


def factor_scores(factor: DataFrame) -> DataFrame:
    """Scores of a basis that stays distributed."""
    names = [c for c in factor.columns if c != "col_id"]
    lev = factor.select("col_id", sum((F.col(f) * F.col(f) for f in names), F.lit(0.0)).alias("leverage"))
    total = lev.agg(F.sum("leverage").alias("_t"))
    return lev.crossJoin(F.broadcast(total)).select("col_id", "leverage", (F.col("leverage") / F.col("_t")).alias("probability"))


def norm_scores(a: MatrixHandle) -> np.ndarray:
    """Squared column norms: the control that samples by size."""
    out = np.zeros(a.n)
    for r in a.coords.groupBy("col_id").agg(F.sum(F.col("value") * F.col("value")).alias("s")).collect():
        out[r.col_id] = r.s
    return out


def row_leverage(result: SvdResult) -> DataFrame:
    """(row_id, leverage): squared norms of rows of A V over sigma, one map-only pass."""
    left = result.left()
    return left.select("row_id", sum((F.col(c) * F.col(c) for c in left.columns if c != "row_id"), F.lit(0.0)).alias("leverage"))


def basis_row_leverage(a: MatrixHandle, q: np.ndarray) -> DataFrame:
    """Row scores of A Q, by its Gram matrix: for a basis without its decomposition."""
    from .products import right_product_gram

    inverse = np.linalg.pinv(right_product_gram(a, q))
    c = right_product(a, q)
    r = q.shape[1]
    quad: Column = sum((F.col(f"g{s}") * F.col(f"g{t}") * float(inverse[s, t]) for s in range(r) for t in range(r)), F.lit(0.0))
    return c.select("row_id", quad.alias("leverage"))


def marginal_scores(scores: DataFrame, keep: list[str]) -> DataFrame:
    """Probability mass over some coordinates of the columns' keys."""
    return scores.groupBy(*keep).agg(F.sum("probability").alias("mass"))


def all_margins(scores: DataFrame, keys: list[str]) -> DataFrame:
    """All margins at once, with grouping_id."""
    return scores.cube(*keys).agg(F.sum("probability").alias("mass"), F.grouping_id().cast("long").alias("grouping"))


def rank_scores(scores: DataFrame, tiles: int = 4) -> DataFrame:
    w = Window.orderBy(F.desc("probability"), "col_id")
    v = Window.orderBy(F.desc("probability"))
    return scores.withColumns({"place": F.row_number().over(w), "rank": F.rank().over(v), "dense_rank": F.dense_rank().over(v), "tile": F.ntile(tiles).over(w), "percent_rank": F.percent_rank().over(v)})


def register_views(result: SvdResult, prefix: str = "") -> None:
    """Temporary views for SQL: loadings (col_id, t, x, keys), scores (col_id, leverage, probability, keys), phases; sigma (t, sigma) where known."""
    spark, keys = result.matrix.spark, result.matrix.columns
    views = {"loadings": tidy(spark, result.basis), "scores": score_frame(spark, leverage(result.basis)), "phases": result.log.frame(spark)}
    if result.sigma is not None:
        views["sigma"] = spark.createDataFrame([(t, float(s)) for t, s in enumerate(result.sigma)], "t int, sigma double")
    for name, frame in views.items():
        keyed = frame.join(keys, "col_id") if keys is not None and "col_id" in frame.columns else frame
        keyed.createOrReplaceTempView(prefix + name)
