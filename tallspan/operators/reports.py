"""Reports that read a matrix or its Gram cells once: extremes, sketches, correlations, neighbours, pages."""

from __future__ import annotations

from itertools import combinations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.rng import uniform_column


def column_report(coords: DataFrame) -> DataFrame:
    """By column: rows, the row of the largest value (the least id of ties), values of one, spread, all positive."""
    heaviest = F.max_by("row_id", F.struct("value", -F.col("row_id")))
    return coords.groupBy("col_id").agg(F.count("*").alias("rows"), heaviest.alias("heaviest"), F.count_if(F.col("value") == 1).alias("ones"), F.stddev_pop("value").alias("spread"), F.bool_and(F.col("value") > 0).alias("positive"))


def column_sketches(coords: DataFrame, log_registers: int = 12) -> DataFrame:
    """By column, in bounded memory: about how many rows it has (HLL) and about its median (KLL)."""
    rows = F.hll_sketch_estimate(F.hll_sketch_agg("row_id", F.lit(log_registers))).alias("rows")
    return coords.groupBy("col_id").agg(rows, F.expr("kll_sketch_get_quantile_double(kll_sketch_agg_double(value), 0.5D)").alias("median"))


def correlations(df: DataFrame, columns: list[str]) -> DataFrame:
    """(a, b, corr, covar) of each pair of columns, all from one aggregate."""
    pairs = [F.struct(F.lit(x).alias("a"), F.lit(y).alias("b"), F.corr(x, y).alias("corr"), F.covar_samp(x, y).alias("covar")) for x, y in combinations(columns, 2)]
    return df.agg(F.array(*pairs).alias("p")).select(F.inline("p"))


def neighbours(gram: DataFrame, count: int) -> DataFrame:
    """(col_id, other, g): each column's `count` others of largest inner product, ties to the least id.

    A lateral query of the upper triangle (col_a <= col_b) read from both sides; it is planned as
    a join and a ranking within each column.
    """
    both = gram.unionByName(gram.select(F.col("col_b").alias("col_a"), F.col("col_a").alias("col_b"), "g")).where("col_a <> col_b")
    of = both.select(F.col("col_a").alias("col_id")).distinct().alias("c")
    nearest = both.where(F.col("col_a") == F.col("c.col_id").outer()).orderBy(F.desc("g"), "col_b").limit(count).select(F.col("col_b").alias("other"), "g")
    return of.lateralJoin(nearest)


def page(df: DataFrame, order: list[Column | str], number: int, size: int) -> DataFrame:
    """Page `number` (from 0) of an ordered result; the order must end in a key for pages not to overlap."""
    return df.orderBy(*order).offset(number * size).limit(size)


def preview(df: DataFrame, share: float, seed: int = 42, key: str = "row_id") -> DataFrame:
    """About a share of the rows of a matrix, each with all its cells, the same in every run; for looking only."""
    return df.where(uniform_column(seed, F.col(key), F.lit(0), "p") < share)
