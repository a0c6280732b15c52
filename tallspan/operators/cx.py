"""Factorizations by actual columns (CX) and actual columns and rows (CUR)."""

from __future__ import annotations

import math
from dataclasses import dataclass, field

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..config import SvdOptions
from ..matrix import MatrixHandle
from .leverage import basis_row_leverage, leverage, norm_scores, row_leverage
from .measures import residual_from, selector
from .products import gram_product
from .select import distinct_columns, draw_distinct, sample_columns, sample_frame, take_columns, top_columns
from .svd import SvdResult, exact_svd, randomized_svd

#: Relative size under which directions of C'C count as absent (repeated or dependent columns).
RCOND = 1e-10


@dataclass
class CxResult:
    scores: np.ndarray
    probability: np.ndarray
    draws: list[tuple[int, float, int]]
    columns: dict[int, int]
    C: DataFrame
    X: np.ndarray | None = None
    residual: float | None = None
    optimum: float | None = None
    svd: SvdResult | None = field(default=None, repr=False)

    @property
    def ratio(self) -> float | None:
        return self.residual / self.optimum if self.residual is not None and self.optimum else None


def cx_decompose(a: MatrixHandle, rank: int, c: int, oversample: int = 8, q: int = 5, seed: int = 42, scores: str = "approx", draw: str = "iid", coefficients: str | None = None, strategy: str = "auto") -> CxResult:
    """Columns of A drawn by leverage, and their coefficients ('optimal', 'rank_k' or none).

    scores: approx (randomized basis; no pass beyond the iterations), exact, uniform or norm.
    draw: iid (with replacement), distinct, or top.
    """
    if c < 1:
        raise ValueError("c must be at least 1")
    svd = None
    if scores == "approx":
        svd = randomized_svd(a, SvdOptions(rank, oversample, q, seed, strategy=strategy), want_sigma=False)
        lev = leverage(svd.Q)
    elif scores == "exact":
        svd = exact_svd(a, rank)
        lev = leverage(svd.V)
    elif scores == "uniform":
        lev = np.ones(a.n)
    elif scores == "norm":
        lev = norm_scores(a)
    else:
        raise ValueError(f"unknown scores {scores}")
    p = lev / lev.sum()
    if draw == "iid":
        draws = sample_columns(p, c, seed)
    elif draw in ("distinct", "top"):
        if c > a.n:
            raise ValueError(f"c is over the {a.n} columns")
        draws = [(i, math.nan, j) for i, j in enumerate(draw_distinct(p, c, seed) if draw == "distinct" else top_columns(p, c))]
    else:
        raise ValueError(f"unknown draw {draw}")
    chosen = distinct_columns(draws)
    out = CxResult(lev, p, draws, chosen, take_columns(a, list(chosen)), svd=svd)
    if coefficients:
        cols = list(chosen)
        d = gram_product(a, selector(a.n, cols)).T
        out.X = coefficients_from(d, cols, rank if coefficients == "rank_k" else None)
        out.residual = residual_from(a.stats().sum_sq, d, d[:, cols], out.X)
        if svd is not None and svd.sigma is not None:
            out.optimum = math.sqrt(max(0.0, a.stats().sum_sq - float((svd.sigma[:rank] ** 2).sum())))
    return out


def coefficients_from(d: np.ndarray, cols: list[int], rank: int | None = None) -> np.ndarray:
    """Best X, or best of rank at most `rank`, from D = C'A alone.

    With C = Q S (from C'C), Q'A = S^-1' D; its truncated decomposition is the best limited one.
    """
    g = d[:, cols]
    values, v = np.linalg.eigh((g + g.T) / 2)
    live = values > RCOND * max(values.max(initial=0.0), 1e-300)
    root = np.sqrt(values[live])
    whitened = (v[:, live] / root).T @ d
    if rank is not None:
        u, s, wt = np.linalg.svd(whitened, full_matrices=False)
        whitened = (u[:, :rank] * s[:rank]) @ wt[:rank]
    return (v[:, live] / root) @ whitened


def cx_coefficients(a: MatrixHandle, cols: list[int], rank: int | None = None) -> np.ndarray:
    """X for given columns, by one product with a selector."""
    return coefficients_from(gram_product(a, selector(a.n, cols)).T, cols, rank)


@dataclass
class CurResult:
    C: DataFrame
    U: np.ndarray
    R: DataFrame
    columns: list[int]
    rows: list[int]
    residual: float


def cur_decompose(a: MatrixHandle, rank: int, c: int, r: int, oversample: int = 8, q: int = 5, seed: int = 42) -> CurResult:
    """Columns by their leverage, rows by theirs, and U = C+ A R+, from c x r and smaller blocks."""
    svd = randomized_svd(a, SvdOptions(rank, oversample, q, seed))
    p = leverage(svd.V)
    cols = list(distinct_columns(sample_columns(p, c, seed)))
    rows_p = row_leverage(svd)
    # exponential keys pick rows by score where they are; only r ids reach the driver
    from ..functions.rng import uniform_column

    key = -F.log(uniform_column(seed, "row_id", F.lit(0), "r")) / F.col("leverage")
    rows = [x.row_id for x in rows_p.where("leverage > 0").orderBy(key, "row_id").limit(r).collect()]
    picked = a.coords.where(F.col("row_id").isin(rows))
    place = {i: k for k, i in enumerate(rows)}
    rmat = np.zeros((len(rows), a.n))
    for x in picked.collect():
        rmat[place[x.row_id], x.col_id] = x.value
    d = gram_product(a, selector(a.n, cols)).T
    x = coefficients_from(d, cols)
    u = x @ np.linalg.pinv(rmat, rcond=RCOND)
    return CurResult(take_columns(a, cols), u, picked, cols, rows, residual_from(a.stats().sum_sq, d, d[:, cols], u @ rmat))


def cx_rows(a: MatrixHandle, q: np.ndarray, c: int, seed: int = 42) -> tuple[DataFrame, DataFrame]:
    """Rows of A drawn by leverage against a basis, and the draws (trial, u, row_id): columns that a
    factorization of the transpose takes. Row scores stay on tables; c draws reach the driver."""
    if c < 1:
        raise ValueError("c must be at least 1")
    scores = basis_row_leverage(a, q).select(F.col("row_id").alias("col_id"), F.col("leverage").alias("probability"))
    draws = sample_frame(scores, c, seed).withColumnRenamed("col_id", "row_id")
    return a.coords.join(F.broadcast(draws.select("row_id").distinct()), "row_id", "left_semi"), draws
