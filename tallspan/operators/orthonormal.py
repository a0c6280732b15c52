"""Orthonormal bases of tall blocks, on the driver or distributed, with positive diagonals."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..storage import written


def signed(q: np.ndarray, r: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    s = np.where(np.diag(r) < 0, -1.0, 1.0)
    return q * s, r * s[:, None]


def thin_qr(block: np.ndarray, rcond: float = 1e-12) -> tuple[np.ndarray, np.ndarray, int]:
    """Q, R and the rank found; directions that the block lacks are zero columns of Q."""
    q, r = signed(*np.linalg.qr(block))
    d = np.abs(np.diag(r))
    weak = d <= rcond * max(d.max(initial=0.0), 1e-300)
    q[:, weak] = 0.0
    return q, r, int((~weak).sum())


def _names(frame: DataFrame) -> list[str]:
    return [c for c in frame.columns if c != "col_id"]


def _times(frame: DataFrame, m: np.ndarray) -> DataFrame:
    """Rows times a small matrix, in generated code."""
    names = _names(frame)
    return frame.select("col_id", *(sum((F.col(f) * float(m[i, t]) for i, f in enumerate(names)), F.lit(0.0)).alias(names[t]) for t in range(m.shape[1])))


def frame_gram(frame: DataFrame) -> np.ndarray:
    names = _names(frame)
    w = len(names)
    r = frame.agg(*(F.sum(F.col(names[i]) * F.col(names[j])).alias(f"g{i}_{j}") for i in range(w) for j in range(i, w))).first()
    g = np.zeros((w, w))
    for i in range(w):
        for j in range(i, w):
            g[i, j] = g[j, i] = r[f"g{i}_{j}"] or 0.0
    return g


def cholesky_qr(frame: DataFrame, times: int = 2) -> tuple[DataFrame, np.ndarray]:
    """Q as a frame and R, from the w x w Gram matrix, repeated for accuracy; nothing but w x w numbers reach the driver."""
    total = np.eye(len(_names(frame)))
    for _ in range(times):
        r = np.linalg.cholesky(frame_gram(frame)).T
        frame = _times(frame, np.linalg.inv(r))
        total = r @ total
    return frame, total


def tall_skinny_qr(frame: DataFrame, rcond: float = 1e-12) -> tuple[DataFrame, np.ndarray, int]:
    """R from the triangular factors of the partitions, Q by solving with it, and the rank found; directions that the block lacks are zero columns of Q."""
    names = _names(frame)
    w = len(names)

    def local(batches):
        top = np.zeros((0, w))
        for b in batches:
            top = np.linalg.qr(np.vstack((top, np.stack([b.column(f).to_numpy() for f in names], axis=1))), mode="r")
        yield pa.record_batch([pa.array([top.tobytes()], pa.binary())], names=["r"])

    parts = [np.frombuffer(x.r, float).reshape(-1, w) for x in frame.select(*names).mapInArrow(local, "r binary").collect()]
    r = np.linalg.qr(np.vstack([np.zeros((0, w)), *parts]), mode="r")
    r *= np.where(np.diag(r) < 0, -1.0, 1.0)[:, None]
    d = np.abs(np.diag(r))
    weak = d <= rcond * max(d.max(initial=0.0), 1e-300)
    solve = r.copy()
    solve[weak] = 0.0
    solve[weak, weak] = 1.0
    solve = np.linalg.inv(solve)
    solve[:, weak] = 0.0
    return _times(frame, solve), r, int((~weak).sum())


def orthonormal_frame(frame: DataFrame) -> tuple[DataFrame, np.ndarray, int]:
    """Q, R and the rank found of a block on tables, however its directions are graded: solving with R once loses
    orthogonality as the block is ill-conditioned, a second time restores it. The first Q is a written table."""
    q, first, _ = tall_skinny_qr(frame)
    q, second, rank = tall_skinny_qr(written(q, "basis"))
    return q, second @ first, rank
