"""Joins that the engine needs and Spark has no single operator for."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def as_of(left: DataFrame, right: DataFrame, by: str, at: str, values: list[str]) -> DataFrame:
    """Each left row with the values of the last right row of its key at or before it (null if none).

    Both sides go through one sort by key and time: a right row stands before a left row of the
    same time, and the last right value is carried on. Ties among right rows take the largest values.
    """
    keep = [c for c in left.columns if c not in (by, at)]
    a = left.select(by, at, F.lit(1).alias("_side"), F.struct(*keep).alias("_left"), F.lit(None).alias("_right"))
    b = right.select(by, at, F.lit(0).alias("_side"), F.lit(None).alias("_left"), F.struct(*values).alias("_right"))
    w = Window.partitionBy(by).orderBy(at, "_side", "_right").rowsBetween(Window.unboundedPreceding, 0)
    both = a.unionByName(b).withColumn("_last", F.last("_right", ignorenulls=True).over(w))
    return both.where("_side = 1").select(by, at, *(F.col(f"_left.{c}").alias(c) for c in keep), *(F.col(f"_last.{v}").alias(f"last_{v}") for v in values))


def interval_join(points: DataFrame, ranges: DataFrame, at: str, lo: str, hi: str, width: float) -> DataFrame:
    """Points within [lo, hi) of ranges: both are dealt by buckets of a width, a range to every bucket that it touches."""
    p = points.withColumn("_b", F.floor(F.col(at) / width))
    r = ranges.withColumn("_b", F.explode(F.sequence(F.floor(F.col(lo) / width), F.floor(F.col(hi) / width))))
    return p.join(r, "_b").where((F.col(at) >= F.col(lo)) & (F.col(at) < F.col(hi))).drop("_b")


def top_per_group(df: DataFrame, by: str, order: list, count: int) -> DataFrame:
    """The first rows of each group, with their place."""
    return df.withColumn("place", F.row_number().over(Window.partitionBy(by).orderBy(*order))).where(F.col("place") <= count)


def store_buckets(df: DataFrame, table: str, by: str, buckets: int, path: str | None = None) -> None:
    """A table whose files are dealt by hash of a key and sorted by it: joins and sums by the key read it without a shuffle."""
    writer = df.write.mode("overwrite").format("parquet").bucketBy(buckets, by).sortBy(by)
    (writer.option("path", path) if path else writer).saveAsTable(table)


def scores_beside(a: DataFrame, b: DataFrame) -> DataFrame:
    """Two score tables in one, either side 0 where it lacks a column."""
    x, y = a.select("col_id", F.col("leverage").alias("x")), b.select("col_id", F.col("leverage").alias("y"))
    return x.join(y, "col_id", "full").select("col_id", F.coalesce("x", F.lit(0.0)).alias("x"), F.coalesce("y", F.lit(0.0)).alias("y"))
