"""Reading scores: contiguous heavy bands of a coordinate, and pairs of columns at given offsets."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def heavy_bands(margins: DataFrame, max_gap: float, floor: float, top: int = 3) -> DataFrame:
    """Islands of (coord, mass): coordinates over the floor no further apart than max_gap; the heaviest `top`."""
    w = Window.orderBy("coord")
    marked = margins.where(F.col("mass") >= floor).withColumn("_new", F.coalesce((F.col("coord") - F.lag("coord").over(w) > max_gap).cast("int"), F.lit(1)))
    islands = marked.withColumn("island", F.sum("_new").over(w)).groupBy("island").agg(F.min("coord").alias("lo"), F.max("coord").alias("hi"), F.sum("mass").alias("mass"))
    return islands.withColumn("place", F.row_number().over(Window.orderBy(F.desc("mass"), "lo"))).where(F.col("place") <= top).select("lo", "hi", "mass", "place")


def offset_pairs(scores: DataFrame, shifts: list[float], tol: float, floor: float = 0.0) -> DataFrame:
    """(coord_a, coord_b, shift, delta) of columns over the floor whose offset is a shift within tol.

    A band join by buckets as wide as twice tol: each column looks into the buckets around its target.
    """
    spark = scores.sparkSession
    wide = 2 * tol if tol > 0 else 1.0
    live = scores.where(F.col("probability") >= floor).select("coord", "probability")
    table = spark.createDataFrame([(float(s),) for s in shifts], "shift double")
    left = live.select(F.col("coord").alias("coord_a")).crossJoin(F.broadcast(table)).withColumn("_b", F.explode(F.expr(f"array(floor((coord_a + shift) / {wide}D) - 1, floor((coord_a + shift) / {wide}D), floor((coord_a + shift) / {wide}D) + 1)")))
    right = live.select(F.col("coord").alias("coord_b"), F.floor(F.col("coord") / wide).alias("_b"))
    delta = F.col("coord_b") - F.col("coord_a")
    return left.join(right, "_b").where(F.abs(delta - F.col("shift")) <= tol).select("coord_a", "coord_b", "shift", delta.alias("delta"))
