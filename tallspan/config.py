"""Options, budgets and the session profile."""

from __future__ import annotations

from dataclasses import dataclass

#: Bytes of dense operand and output that one Python worker may hold: each has its own copy.
WORKER_BYTES = 256 << 20
#: Bytes of a table of keys or ids that may be sent to every executor.
BROADCAST_BYTES = 64 << 20
#: Bytes of an explicit n x n Gram matrix that the driver may hold, and that a task may hold at once.
GRAM_BYTES, GRAM_TASK_BYTES = 512 << 20, 64 << 20
#: Longest row for which the explicit Gram matrix is formed.
GRAM_ROW_NNZ = 4096
#: Bytes of a column chunk's two operands, as a share of a core's cache.
CACHE_BYTES = 16 << 20
#: Bytes of gathered operand rows that a kernel holds at once.
GATHER_BYTES = 64 << 20
#: Columns of a chunk of a product's output.
CHUNK_COLUMNS = 4096


@dataclass(frozen=True)
class SvdOptions:
    """Block power iteration: target rank, slack columns, iterations, and when to cut the slack."""

    rank: int
    oversample: int = 8
    q: int = 5
    seed: int = 42
    truncate: str = "before"
    tol: float | None = None
    orth_every: int = 1
    strategy: str = "auto"

    @property
    def width(self) -> int:
        return self.rank + self.oversample

    def check(self, m: int, n: int) -> None:
        """Raises ValueError before any job starts."""
        if self.q < 1:
            raise ValueError("q must be at least 1: the start block is not orthonormal")
        if self.rank < 1 or self.rank > min(m, n):
            raise ValueError(f"rank {self.rank} is not in 1..{min(m, n)}")
        if self.oversample < 0 or self.width > n:
            raise ValueError(f"width {self.width} is over the {n} columns")
        if self.truncate not in ("before", "after"):
            raise ValueError("truncate is 'before' or 'after'")
        if self.orth_every < 1:
            raise ValueError("orth_every must be at least 1")


def session_profile(cores: int, speculation: bool = False) -> dict[str, str]:
    """Settings for a session of so many cores: two to three long tasks a core, Arrow batches that hold a slab of rows, stragglers run again."""
    return {
        "spark.sql.shuffle.partitions": str(2 * cores),
        "spark.sql.adaptive.enabled": "true",
        "spark.sql.session.timeZone": "UTC",
        "spark.sql.execution.arrow.maxRecordsPerBatch": "65536",
        "spark.sql.files.maxPartitionBytes": "2g" if cores > 256 else "128m",
        "spark.speculation": str(speculation).lower(),
        "spark.cleaner.referenceTracking": "true",
    }
