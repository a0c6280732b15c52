"""Cost model of the products and the choice between their strategies."""

from __future__ import annotations

import math
from dataclasses import dataclass

from .. import config
from ..matrix import MatrixStats


#: Rounds of column chunks that are worth their jobs.
MOST_ROUNDS = 64


@dataclass(frozen=True)
class GramPlan:
    strategy: str
    reason: str
    flops: float
    partial_bytes: int
    passes: int


def flops(stats: MatrixStats, width: int, q: int, rank: int | None = None) -> float:
    """Two halves, each a multiplication and an addition a nonzero and column, q times; and the last product."""
    return stats.nnz * (4.0 * q * width + 2.0 * (rank or width))


def vector_operations(nnz: int, k: int, simd: int) -> int:
    return math.ceil(2 * nnz * k / simd)


def working_set_bytes(n: int, k: int, workers: int = 1, shared: bool = True, chunk: int | None = None) -> int:
    """Of the dense sides: 8kn shared, 8kn (workers + 1) with an output each, 16k n' for chunks."""
    if chunk is not None:
        return 16 * k * chunk
    return 8 * k * n * (1 if shared else workers + 1)


def rounds(n: int, chunk: int) -> int:
    return -(-n // chunk)


def chunk_for(cache_bytes: int, k: int) -> int:
    return max(1, cache_bytes // (16 * k))


def intensity(n: int, k: int, chunk: int, simd: int = 1) -> float:
    """Operations a nonzero loaded, over the rounds that load it."""
    return math.ceil(4 * k / simd) / rounds(n, chunk)


def collision_estimate(density: float, workers: int) -> float:
    """Chance that another of so many workers is at the same output row."""
    return 1 - (1 - density) ** max(0, workers - 1)


def tree_fan_in(partitions: int, depth: int = 2) -> list[int]:
    """Tasks of each level of a tree aggregation of so many partitions."""
    scale = max(math.ceil(partitions ** (1 / depth)), 2)
    out, now = [], partitions
    while now > scale + math.ceil(now / scale):
        now //= scale
        out.append(now)
    return out


def plan_gram(stats: MatrixStats, width: int, q: int = 1, worker_bytes: int = config.WORKER_BYTES, cache_bytes: int = config.CACHE_BYTES) -> GramPlan:
    """First that fits: the explicit Gram matrix, a broadcast block, column chunks, tables.

    A task of the Gram matrix sends 8 n n bytes: within GRAM_TASK_BYTES that is less than the
    128 MB of rows it reads. A worker of the block strategy holds the block and as large an output.
    """
    n, work = stats.n, flops(stats, width, q)
    if 8 * n * n <= config.GRAM_TASK_BYTES and stats.max_row_nnz <= config.GRAM_ROW_NNZ and q >= 2:
        return GramPlan("gram", "n is small and the matrix is used more than once", float(stats.nnz) * stats.max_row_nnz, 8 * n * n, 1)
    if 16 * n * width <= worker_bytes:
        return GramPlan("block", "block and output fit every worker", work, 8 * n * width, q)
    # a round reads its own chunk only, once for A B and once for the output
    if rounds(n, chunk_for(cache_bytes, width)) <= MOST_ROUNDS:
        return GramPlan("chunked", "few column chunks", work, 16 * width * chunk_for(cache_bytes, width), 2 * q)
    return GramPlan("relational", "the block stays a table", work, 0, 2 * q)


def explain_plan(stats: MatrixStats, width: int, q: int) -> str:
    p = plan_gram(stats, width, q)
    return f"{stats}\nstrategy {p.strategy}: {p.reason}; {p.flops:.3g} operations, {p.partial_bytes} bytes a partial result, {p.passes} passes"
