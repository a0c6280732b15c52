"""The SQL surface: scalar functions, an aggregate and a table function by name."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import Row, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.functions import udtf

#: Columns whose Gram matrix one task of leverage_topk holds (32 MB).
LOCAL_COLUMNS = 2048


def register(spark: SparkSession) -> None:
    """stable_round, uniform48, gauss (expressions), gram_agg (aggregate of vectors),
    sketch_block and leverage_topk (table functions)."""
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION stable_round(x DOUBLE, d INT) RETURNS DOUBLE RETURN floor(x * pow(10D, d) + 0.5D) / pow(10D, d) + 0D")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION uniform48(seed BIGINT, i BIGINT, t BIGINT, lane STRING) RETURNS DOUBLE RETURN (double(conv(substring(md5(concat_ws('|', seed, i, t, lane)), 1, 12), 16, 10)) + 0.5D) / 281474976710656D")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION gauss(seed BIGINT, i BIGINT, t BIGINT) RETURNS DOUBLE RETURN sqrt(-2D * ln(uniform48(seed, i, t, 'a'))) * cos(2D * pi() * uniform48(seed, i, t, 'b'))")

    @F.pandas_udf("array<double>")
    def gram_agg(v: pd.Series) -> list:
        """The Gram matrix of short vectors, row by row in one array."""
        m = np.stack(v.to_numpy()).astype(float)
        return (m.T @ m).ravel().tolist()

    @udtf(returnType="col_id long, t int, x double")
    class SketchBlock:
        """Rows of the Gaussian start block."""

        def eval(self, n: int, width: int, seed: int):
            from tallspan.functions.rng import gaussian_block

            for j, row in enumerate(gaussian_block(n, width, seed)):
                for t, x in enumerate(row):
                    yield j, t, float(x)

    @udtf(returnType="col_id long, leverage double")
    class LeverageTopk:
        """The columns of largest leverage, from a table of Gram cells (col_a, col_b, g) of the upper triangle.

        All cells go to one task, so columns beyond LOCAL_COLUMNS raise: factor_scores has no such bound.
        """

        def __init__(self):
            self.cells = []

        def eval(self, cell: Row, rank: int, count: int):
            if max(cell.col_a, cell.col_b) >= LOCAL_COLUMNS:
                raise ValueError(f"more than {LOCAL_COLUMNS} columns")
            self.cells.append((cell.col_a, cell.col_b, cell.g))
            self.rank, self.count = rank, count

        def terminate(self):
            if not self.cells:
                return
            n = 1 + max(b for _, b, _ in self.cells)
            g = np.zeros((n, n))
            for a, b, x in self.cells:
                g[a, b] = g[b, a] = x
            _, v = np.linalg.eigh(g)
            scores = (v[:, -self.rank :] ** 2).sum(axis=1)
            for j in sorted(range(n), key=lambda j: (-scores[j], j))[: self.count]:
                yield j, float(scores[j])

    spark.udf.register("gram_agg", gram_agg)
    spark.udtf.register("leverage_topk", LeverageTopk)
    spark.udtf.register("sketch_block", SketchBlock)
