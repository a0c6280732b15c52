"""What the methods are compared with: references in NumPy, library decompositions, other reducers."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import StructField, StructType

from .. import config
from ..matrix import MatrixHandle, dense
from ..storage import written
from .measures import selector
from .products import gram_matrix, gram_product, right_product


def numpy_product(idx: list[np.ndarray], val: list[np.ndarray], block: np.ndarray, level: str, chunk: int = 4096) -> np.ndarray:
    """A'A B on one core at four levels: rowloop (a loop over nonzeros, an output for each row that is then added), shared (one output), chunked (rounds over its columns), vectorised (whole slabs)."""
    n, w = block.shape
    total = np.zeros((n, w))
    if level == "rowloop":
        for i, v in zip(idx, val):
            own, left = np.zeros((len(i), w)), np.zeros(w)
            for j, x in zip(i, v):
                left += x * block[j]
            for k, x in enumerate(v):
                own[k] += x * left
            for k, j in enumerate(i):
                total[j] += own[k]
    elif level == "shared":
        for i, v in zip(idx, val):
            left = np.zeros(w)
            for j, x in zip(i, v):
                left += x * block[j]
            for j, x in zip(i, v):
                total[j] += x * left
    elif level == "chunked":
        lefts = [v @ block[i] for i, v in zip(idx, val)]
        for at in range(0, n, chunk):
            for i, v, left in zip(idx, val, lefts):
                here = (i >= at) & (i < at + chunk)
                total[i[here]] += v[here, None] * left
    elif level == "vectorised":
        from .products import rows_times, scatter_add

        row = np.repeat(np.arange(len(idx)), [len(i) for i in idx])
        cols, vals = np.concatenate(idx), np.concatenate(val)
        scatter_add(total, row, cols, vals, rows_times(row, cols, vals, block, len(idx)))
    else:
        raise ValueError(f"unknown level {level}")
    return total


def library_svd(a: MatrixHandle, rank: int) -> np.ndarray:
    """Singular values by the bundled distributed matrix library, over vectors that are made once.

    Asked for more than half of the values it forms A'A in one job, otherwise it runs a job for each Gram product of
    its iteration; so where A'A is small, that many are asked for and the first are taken.
    """
    from pyspark.mllib.linalg import Vectors, VectorUDT
    from pyspark.mllib.linalg.distributed import RowMatrix

    n = a.n
    asked = max(rank, n // 2 + 1) if 8 * n * n <= config.GRAM_TASK_BYTES else rank
    rows = a.rows().rdd.map(lambda r: (Vectors.sparse(n, r.idx, r.val),))
    # kept in the JVM: a step does not go through Python again
    vectors = a.spark.createDataFrame(rows, StructType([StructField("v", VectorUDT(), False)])).persist()
    try:
        return np.array(RowMatrix(vectors, numCols=n).computeSVD(asked).s.toArray()[:rank])
    finally:
        vectors.unpersist()


def nmf(a: MatrixHandle, rank: int, iterations: int = 20, seed: int = 42) -> tuple[DataFrame, np.ndarray, float]:
    """Nonnegative Y (a table over rows), Z and the residual, by multiplicative updates."""
    z = np.random.default_rng(seed).random((rank, a.n)) + 0.1
    ids = range(rank)
    y = a.rows().select("row_id", *(F.lit(1.0).alias(f"y{t}") for t in ids))
    for _ in range(iterations):
        zz = z @ z.T
        below = lambda t: sum((F.col(f"y{s}") * float(zz[s, t]) for s in ids), F.lit(1e-12))
        joined = y.join(right_product(a, z.T), "row_id")
        # each round rests on the last one: its lineage is cut
        y = written(joined.select("row_id", *((F.col(f"y{t}") * F.greatest(F.col(f"g{t}"), F.lit(0.0)) / below(t)).alias(f"y{t}") for t in ids)), "nmf")
        ya = np.zeros((rank, a.n))
        for r in a.coords.join(y, "row_id").groupBy("col_id").agg(*(F.sum(F.col("value") * F.col(f"y{t}")).alias(f"y{t}") for t in ids)).toLocalIterator():
            ya[:, r.col_id] = [r[f"y{t}"] for t in ids]
        g = y.agg(*(F.sum(F.col(f"y{s}") * F.col(f"y{t}")).alias(f"c{s}_{t}") for s in ids for t in ids)).first()
        yy = np.array([[g[f"c{s}_{t}"] for t in ids] for s in ids])
        z = z * ya / (yy @ z + 1e-12)
    square = a.stats().sum_sq - 2 * float((ya * z).sum()) + float((z * (yy @ z)).sum())
    return y, z, max(0.0, square) ** 0.5


def pivoted_columns(a: MatrixHandle, c: int) -> list[int]:
    """Columns by pivoted elimination of A'A: what a rank-revealing QR of A picks."""
    g = gram_matrix(a).copy()
    chosen: list[int] = []
    for _ in range(c):
        j = int(np.argmax(np.diag(g)))
        if g[j, j] <= 0:
            break
        chosen.append(j)
        v = g[:, j] / np.sqrt(g[j, j])
        g -= np.outer(v, v)
    return chosen


def residual_of_columns(a: MatrixHandle, cols: list[int]) -> float:
    """Residual of the best fit on given columns: the common measure for column choices."""
    from .cx import coefficients_from
    from .measures import residual_from

    d = gram_product(a, selector(a.n, cols)).T
    return residual_from(a.stats().sum_sq, d, d[:, cols], coefficients_from(d, cols))


def dense_reference(a: MatrixHandle, rank: int) -> tuple[np.ndarray, np.ndarray]:
    """Singular values and right vectors of the whole matrix on one node: small inputs only."""
    _, m = dense(a)
    _, s, vt = np.linalg.svd(m, full_matrices=False)
    return s[:rank], vt[:rank].T
