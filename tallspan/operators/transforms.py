"""Value transforms of coordinate matrices."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def transform_values(coords: DataFrame, kind: str) -> DataFrame:
    """log1p, binary, row_unit (rows of norm 1), col_unit, tfidf (value times ln(rows / rows with the column)),
    standard (over the column's standard deviation among all rows that have a value anywhere; a column without spread stays).

    None of these fills in a cell: centring does, so `pca` takes it as a correction of rank one instead.
    """
    if kind == "log1p":
        out = coords.withColumn("value", F.signum("value") * F.log1p(F.abs("value")))
    elif kind == "binary":
        out = coords.withColumn("value", F.lit(1.0))
    elif kind in ("row_unit", "col_unit"):
        by = "row_id" if kind == "row_unit" else "col_id"
        norms = coords.groupBy(by).agg(F.sqrt(F.sum(F.col("value") * F.col("value"))).alias("_n"))
        out = coords.join(norms, by).withColumn("value", F.col("value") / F.col("_n"))
    elif kind == "tfidf":
        rows = coords.agg(F.count_distinct("row_id").alias("_m"))
        per = coords.groupBy("col_id").agg(F.count("*").alias("_df"))
        out = coords.join(per, "col_id").crossJoin(F.broadcast(rows)).withColumn("value", F.col("value") * F.log(F.col("_m") / F.col("_df")))
    elif kind == "standard":
        rows = coords.agg(F.count_distinct("row_id").alias("_m"))
        per = coords.groupBy("col_id").agg(F.sum("value").alias("_s"), F.sum(F.col("value") * F.col("value")).alias("_q")).crossJoin(F.broadcast(rows))
        spread = F.sqrt(F.greatest(F.col("_q") / F.col("_m") - (F.col("_s") / F.col("_m")) ** 2, F.lit(0.0)))
        out = coords.join(per.select("col_id", spread.alias("_d")), "col_id").withColumn("value", F.when(F.col("_d") > 0, F.col("value") / F.col("_d")).otherwise(F.col("value")))
    else:
        raise ValueError(f"unknown transform {kind}")
    return out.select("row_id", "col_id", "value").where("value <> 0")
