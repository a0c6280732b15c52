"""Low-rank factorizations: exact on the Gram matrix, randomized by block power iteration, principal components."""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .. import config
from ..config import SvdOptions
from ..functions.rng import gaussian_block, gaussian_column
from ..matrix import MatrixHandle
from ..plans.cost import plan_gram
from ..plans.telemetry import PhaseLog
from ..storage import discard, written
from .orthonormal import orthonormal_frame, thin_qr
from .products import gram_matrix, gram_product, relational_product, right_product, right_product_gram, right_product_r

#: Ratio of singular values under which the Gram form loses them.
GRAM_LOSS = 1e-5


@dataclass
class SvdResult:
    """sigma and V are None where only scores were wanted; Q is an orthonormal basis of the same space."""

    sigma: np.ndarray | None
    V: np.ndarray | None
    Q: np.ndarray
    options: SvdOptions | None
    passes: int
    log: PhaseLog
    matrix: MatrixHandle
    center: np.ndarray | None = None

    @property
    def basis(self) -> np.ndarray:
        return self.Q if self.V is None else self.V

    def left(self) -> DataFrame:
        """(row_id, u0 ..), lazily: rows of A V over sigma; with a centre, of the rows without a nonzero too."""
        v = self.V / np.where(self.sigma > 0, self.sigma, 1.0)
        frame = right_product(self.matrix, v)
        if self.center is not None and self.matrix.row_keys is not None:
            frame = self.matrix.row_keys.distinct().join(frame, "row_id", "left").fillna(0.0)
        shift = self.center @ v if self.center is not None else np.zeros(v.shape[1])
        return frame.select("row_id", *((F.col(f"g{t}") - float(shift[t])).alias(f"u{t}") for t in range(v.shape[1])))


def randomized_svd(a: MatrixHandle, options: SvdOptions, want_sigma: bool = True, start: np.ndarray | None = None, center: np.ndarray | None = None) -> SvdResult:
    """Repeats B <- orthonormal(A'A B) q times from a Gaussian block, then rotates.

    With truncate 'before' the slack columns go before the small decomposition, and the
    scores of the basis are final then: without want_sigma the last pass is skipped.
    """
    log, before = PhaseLog(), a.passes
    with log.phase("metadata"):
        stats = a.stats()
    options.check(stats.m, a.n)
    block = gaussian_block(a.n, options.width, options.seed) if start is None else np.asarray(start, dtype=float)
    if block.shape != (a.n, options.width):
        raise ValueError(f"the start block is {block.shape}, not {(a.n, options.width)}")
    strategy = plan_gram(stats, options.width, options.q).strategy if options.strategy == "auto" else options.strategy
    gram = None
    if strategy == "gram":
        with log.phase("load"):
            gram = gram_matrix(a)
            if center is not None:
                gram = gram - stats.m * np.outer(center, center)
    q = None
    for t in range(options.q):
        with log.phase("product", t):
            block = gram @ block if gram is not None else gram_product(a, block, strategy, center)
        if (t + 1) % options.orth_every == 0 or t == options.q - 1:
            with log.phase("qr", t):
                last, (q, _, _) = q, thin_qr(block)
                block = q
            if options.tol is not None and last is not None and 1 - np.linalg.svd(last.T @ q, compute_uv=False)[: options.rank].min() < options.tol:
                break
    if options.truncate == "before":
        q = q[:, : options.rank]
        if not want_sigma:
            return SvdResult(None, None, q, options, a.passes - before, log, a, center)
    with log.phase("finalize"):
        small = q.T @ gram @ q if gram is not None else right_product_gram(a, q) - (0 if center is None else stats.m * np.outer(center @ q, center @ q))
        sigma, v = small_svd(small)
        if center is None and sigma[-1] < GRAM_LOSS * sigma[0]:
            _, sigma, vt = np.linalg.svd(right_product_r(a, q))
            v = vt.T
    keep = options.rank
    return SvdResult(sigma[:keep], (q @ v)[:, :keep], q, options, a.passes - before, log, a, center)


def randomized_basis_frame(a: MatrixHandle, options: SvdOptions) -> DataFrame:
    """The basis (col_id, f0 ..) of the same iterations for so many columns that no node holds the block.

    The start block, both joins of the product and the orthonormalisation stay on tables; only
    w x w numbers reach the driver, and each iteration's block is a written table to resume from.
    """
    options.check(a.stats().m, a.n)
    ids = a.columns.select("col_id") if a.columns is not None else a.spark.range(a.n).select(F.col("id").alias("col_id"))
    block = ids.select("col_id", *(gaussian_column(options.seed, "col_id", F.lit(t)).alias(f"f{t}") for t in range(options.width)))
    for _ in range(options.q):
        product = written(relational_product(a, block), "product")
        block = written(orthonormal_frame(product)[0], "basis")
        discard(product)
    return block.select("col_id", *(f"f{t}" for t in range(options.rank if options.truncate == "before" else options.width)))


def small_svd(gram: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Singular values, falling, and right vectors of a block given by its Gram matrix."""
    values, v = np.linalg.eigh((gram + gram.T) / 2)
    order = np.argsort(-values)
    return np.sqrt(np.maximum(values[order], 0.0)), v[:, order]


def exact_svd(a: MatrixHandle, rank: int, center: np.ndarray | None = None) -> SvdResult:
    """The best rank-k approximation, from A'A formed once; small values carry the error of its squares."""
    if rank < 1 or rank > min(a.stats().m, a.n):
        raise ValueError(f"rank {rank} is not in 1..{min(a.stats().m, a.n)}")
    log, before = PhaseLog(), a.passes
    with log.phase("load"):
        g = gram_matrix(a)
    if center is not None:
        g = g - a.stats().m * np.outer(center, center)
    with log.phase("finalize"):
        sigma, v = small_svd(g)
    return SvdResult(sigma[:rank], v[:, :rank], v[:, :rank], None, a.passes - before, log, a, center)


def thin_svd_local(block: np.ndarray, rank: int | None = None) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    u, s, vt = np.linalg.svd(block, full_matrices=False)
    k = len(s) if rank is None else rank
    return u[:, :k], s[:k], vt[:k].T


def column_means(a: MatrixHandle) -> np.ndarray:
    out = np.zeros(a.n)
    for r in a.coords.groupBy("col_id").agg(F.sum("value").alias("s")).collect():
        out[r.col_id] = r.s / a.stats().m
    return out


def pca(a: MatrixHandle, rank: int, method: str = "randomized", **options) -> SvdResult:
    """Decomposition of the centred matrix; centring is a rank-one correction, so sparsity stays."""
    mu = column_means(a)
    return exact_svd(a, rank, mu) if method == "exact" else randomized_svd(a, SvdOptions(rank, **options), center=mu)


def explained_variance(a: MatrixHandle, result: SvdResult) -> np.ndarray:
    """Share of the (centred) sum of squares that each component holds."""
    total = a.stats().sum_sq - (0.0 if result.center is None else a.stats().m * float(result.center @ result.center))
    return result.sigma**2 / total


def rank_for_energy(shares: np.ndarray, target: float) -> int:
    """Least number of components that hold the target share, or all."""
    return min(len(shares), int(np.searchsorted(np.cumsum(shares), target - 1e-12)) + 1)


def low_rank_pair(result: SvdResult) -> tuple[DataFrame, np.ndarray]:
    """Y and Z of A = Y Z: rows of A V, and the transposed V."""
    return right_product(result.matrix, result.V), result.V.T


def reconstruct(result: SvdResult, rows: list[int] | None = None, cols: list[int] | None = None) -> DataFrame:
    """Cells (row_id, col_id, value) of the approximation: of the given rows and columns, of all where none are given."""
    if cols is None:
        cols = list(range(result.matrix.n))
    if rows is None:
        picked = result.matrix
    elif len(rows) * 8 > config.BROADCAST_BYTES:
        raise ValueError("too many rows to select by a list")
    else:
        picked = MatrixHandle(result.matrix.coords.where(F.col("row_id").isin(rows)), None, result.matrix.n)
    left = right_product(picked, result.V)
    value = lambda j: sum((F.col(f"g{t}") * float(result.V[j, t]) for t in range(result.V.shape[1])), F.lit(0.0))
    return left.select("row_id", F.explode(F.array(*(F.struct(F.lit(j).cast("long").alias("col_id"), value(j).alias("value")) for j in cols))).alias("c")).select("row_id", "c.*")
