"""Norms, residuals and errors of factorizations and scores."""

from __future__ import annotations

import math

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..matrix import MatrixHandle
from .products import gram_product, right_product_gram
from .svd import SvdResult


def fro_norm(a: MatrixHandle) -> float:
    return math.sqrt(a.stats().sum_sq)


def cx_residual(a: MatrixHandle, cols: list[int], x: np.ndarray) -> float:
    """||A - C X|| from one pass: with D = C'A and G = C'C its square is ||A||^2 - 2<D, X> + <X, G X>."""
    d = gram_product(a, selector(a.n, cols)).T
    return residual_from(a.stats().sum_sq, d, d[:, cols], x)


def residual_from(sum_sq: float, d: np.ndarray, g: np.ndarray, x: np.ndarray) -> float:
    return math.sqrt(max(0.0, sum_sq - 2 * float((d * x).sum()) + float((x * (g @ x)).sum())))


def selector(n: int, cols: list[int]) -> np.ndarray:
    s = np.zeros((n, len(cols)))
    s[cols, np.arange(len(cols))] = 1.0
    return s


def svd_residual(a: MatrixHandle, basis: np.ndarray) -> float:
    """||A - A V V'|| for an orthonormal V."""
    return math.sqrt(max(0.0, a.stats().sum_sq - float(np.trace(right_product_gram(a, basis)))))


def optimal_residual(a: MatrixHandle, exact: SvdResult) -> float:
    return math.sqrt(max(0.0, a.stats().sum_sq - float((exact.sigma**2).sum())))


def relative_error(residual: float, optimum: float) -> float:
    return residual / optimum if optimum > 0 else (1.0 if residual == 0 else math.inf)


def energy(a: MatrixHandle, sigma: np.ndarray) -> float:
    return float((sigma**2).sum()) / a.stats().sum_sq


def leverage_error(approx: np.ndarray, exact: np.ndarray, c: int = 10) -> dict[str, float]:
    """Sum of differences over the rank, largest difference, overlap of the top c, total variation of the probabilities."""
    from .select import top_columns

    k = float(exact.sum())
    p, q = approx / approx.sum(), exact / exact.sum()
    return {"l1_per_rank": float(np.abs(approx - exact).sum()) / k, "largest": float(np.abs(approx - exact).max()), "overlap": len({*top_columns(approx, c)} & {*top_columns(exact, c)}) / c, "variation": float(np.abs(p - q).sum()) / 2}


def score_differences(a: DataFrame, b: DataFrame) -> DataFrame:
    """The same on tables: a full join of two score frames."""
    x, y = a.select("col_id", F.col("leverage").alias("x")), b.select("col_id", F.col("leverage").alias("y"))
    d = F.abs(F.coalesce("x", F.lit(0.0)) - F.coalesce("y", F.lit(0.0)))
    return x.join(y, "col_id", "full").agg(F.sum(d).alias("l1"), F.max(d).alias("largest"))


def subspace_gap(v: np.ndarray, w: np.ndarray) -> float:
    """Sine of the largest principal angle."""
    s = np.linalg.svd(v.T @ w, compute_uv=False)
    return math.sqrt(max(0.0, 1.0 - float(s.min()) ** 2))


def orthogonality(v: np.ndarray) -> float:
    return float(np.abs(v.T @ v - np.eye(v.shape[1])).max())
