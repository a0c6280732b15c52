"""Building matrices from tables and files; writing stores and results."""

from __future__ import annotations

import json

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..matrix import MatrixHandle, MatrixStats, coordinates, finite, numbered
from ..storage import written

#: Dictionary rows up to which it is broadcast to number a matrix's columns.
BROADCAST_KEYS = 1_000_000


def load_table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def cells(df: DataFrame, row: str, keys: list[str], value: str | None = None) -> DataFrame:
    """(row_id, key1 .., value) summed over repeats; value None counts rows."""
    v = F.count("*").cast("double") if value is None else F.sum(F.col(value).cast("double"))
    return df.select(F.col(row).cast("long").alias("row_id"), *keys, *([value] if value and value not in keys else [])).dropna().groupBy("row_id", *keys).agg(v.alias("value")).where("value <> 0")


def from_table(df: DataFrame, row: str, keys: list[str], value: str | None = None) -> MatrixHandle:
    """A matrix whose columns are the distinct keys, in their order; every row_id of df is a row.

    The cells are written once: the dictionary, the measures and all passes read that table.
    """
    v = F.count("*").cast("double") if value is None else finite(F.sum(F.col(value).cast("double")))
    picked = df.select(F.col(row).cast("long").alias("row_id"), *keys, *([value] if value and value not in keys else [])).where("row_id is not null")
    every = written(picked.groupBy("row_id", *keys).agg(v.alias("value")), "cells")
    summed = every.dropna(subset=keys).where("value <> 0")
    dictionary, n = numbered(summed, *keys)
    side = F.broadcast(dictionary) if n <= BROADCAST_KEYS else dictionary.hint("merge")  # by its file's size Spark would still send it
    coords = summed.join(side, keys).select("row_id", F.col("col_id").cast("long").alias("col_id"), "value")
    return MatrixHandle(coords, dictionary, n, row_keys=every.select("row_id"))


def from_ids(df: DataFrame, row: str, col: str, value: str, n: int) -> MatrixHandle:
    """A matrix whose columns are numbered 0..n-1 already."""
    return MatrixHandle(coordinates(df.select(F.col(row).alias("row_id"), F.col(col).alias("col_id"), F.col(value).alias("value"))), None, n)


def from_vectors(df: DataFrame, row: str, vector: str, n: int) -> MatrixHandle:
    """Dense vectors as rows; no shuffle, for the source holds one record a row."""
    rows = df.select(F.col(row).cast("long").alias("row_id"), F.expr(f"transform({vector}, (x, i) -> i)").alias("idx"), F.expr(f"transform({vector}, x -> double(x))").alias("val"))
    coords = df.select(F.col(row).cast("long").alias("row_id"), F.posexplode(vector).alias("col_id", "value")).select("row_id", F.col("col_id").cast("long").alias("col_id"), F.col("value").cast("double").alias("value"))
    out = MatrixHandle(coords, None, n)
    out._rows = rows
    return out


def from_columns(df: DataFrame, row: str, cols: list[str]) -> MatrixHandle:
    """Numeric columns of a wide table; positions follow the list."""
    rows = df.select(F.col(row).cast("long").alias("row_id"), F.array(*(F.lit(j) for j in range(len(cols)))).alias("idx"), F.array(*(F.col(c).cast("double") for c in cols)).alias("val"))
    coords = rows.select("row_id", F.explode(F.arrays_zip("idx", "val")).alias("c")).select("row_id", F.col("c.idx").cast("long").alias("col_id"), F.col("c.val").alias("value"))
    out = MatrixHandle(coords, None, len(cols))
    out._rows = rows
    return out


def bigrams(df: DataFrame, row: str, text: str) -> DataFrame:
    """(row, key1, key2): the first two letters of each run of two letters a-z or more."""
    runs = df.select(F.col(row).cast("long").alias("row_id"), F.explode(F.regexp_extract_all(F.lower(F.coalesce(text, F.lit(""))), F.lit("[a-z]{2,}"), F.lit(0))).alias("w"))
    return runs.select("row_id", F.substring("w", 1, 1).alias("key1"), F.substring("w", 2, 1).alias("key2"))


def from_text(df: DataFrame, row: str, text: str) -> MatrixHandle:
    out = from_table(bigrams(df, row, text), "row_id", ["key1", "key2"])
    out.row_keys = df.select(F.col(row).cast("long").alias("row_id"))  # a text without letters is a row
    return out


def html_tags(df: DataFrame, row: str, html: str) -> DataFrame:
    return df.select(F.col(row).cast("long").alias("row_id"), F.explode(F.regexp_extract_all(F.coalesce(html, F.lit("")), F.lit("<([a-z][a-z0-9]*)"), F.lit(1))).alias("key1"))


def from_html(df: DataFrame, row: str, html: str) -> MatrixHandle:
    out = from_table(html_tags(df, row, html), "row_id", ["key1"])
    out.row_keys = df.select(F.col(row).cast("long").alias("row_id"))
    return out


def json_property(df: DataFrame, column: str, path: str) -> DataFrame:
    return df.withColumn("prop", F.get_json_object(column, path))


def read_coordinate_text(spark: SparkSession, path: str) -> MatrixHandle:
    """Coordinate text: comment lines start with %, then `m n nnz`, then lines `row col value` from 1."""
    body = spark.read.text(path).withColumn("at", F.monotonically_increasing_id()).where("not startswith(value, '%') and trim(value) <> ''").withColumn("f", F.split(F.trim("value"), "\\s+"))
    head = body.orderBy("at").limit(1).first()
    entry = lambda j: F.try_element_at("f", F.lit(j + 1))
    rows = body.where(F.col("at") != head["at"]).select((entry(0).cast("long") - 1).alias("row_id"), (entry(1).cast("long") - 1).alias("col_id"), F.coalesce(entry(2).cast("double"), F.lit(1.0)).alias("value"))
    return MatrixHandle(coordinates(rows), None, int(head.f[1]), row_keys=spark.range(int(head.f[0])).select(F.col("id").alias("row_id")))


def read_coordinates(spark: SparkSession, path: str, kind: str, n: int) -> MatrixHandle:
    """(row_id, col_id, value) from csv (with a header), json, orc or parquet."""
    reader = spark.read.schema("row_id long, col_id long, value double")
    df = reader.option("header", True).csv(path) if kind == "csv" else getattr(reader, kind)(path)
    return MatrixHandle(coordinates(df), None, n)


def store_blocks(a: MatrixHandle, path: str) -> None:
    """Packed rows as Parquet, ordered by row within files so row-group statistics prune; repeated passes read this."""
    a.rows().sortWithinPartitions("row_id").write.mode("overwrite").parquet(path)
    write_stats(a.spark, a.stats(), path + "_stats")


def read_blocks(spark: SparkSession, path: str) -> MatrixHandle:
    rows = spark.read.parquet(path)
    stats = read_stats(spark, path + "_stats")  # these count rows without a nonzero too
    coords = rows.select("row_id", F.explode(F.arrays_zip("idx", "val")).alias("c")).select("row_id", F.col("c.idx").cast("long").alias("col_id"), F.col("c.val").alias("value"))
    out = MatrixHandle(coords, None, stats.n)
    out._rows, out._stats = rows, stats
    return out


def write_stats(spark: SparkSession, stats: MatrixStats, path: str) -> None:
    spark.createDataFrame([(json.dumps(stats.row()),)], "value string").coalesce(1).write.mode("overwrite").text(path)


def read_stats(spark: SparkSession, path: str) -> MatrixStats:
    return MatrixStats(**json.loads(spark.read.text(path).first().value))


def save_result(frames: dict[str, DataFrame], path: str, run_id: str) -> None:
    """Each frame under path/name/run_id=..; a run written again replaces itself."""
    for name, df in frames.items():
        df.write.mode("overwrite").parquet(f"{path}/{name}/run_id={run_id}")


def checkpoint_block(spark: SparkSession, block: np.ndarray, path: str, iteration: int) -> None:
    """A power iteration's block, so a run can resume from it."""
    spark.createDataFrame([(iteration, j, [float(x) for x in r]) for j, r in enumerate(block)], "iteration int, col_id long, f array<double>").write.mode("overwrite").parquet(f"{path}/iteration={iteration:04d}")


def resume_block(spark: SparkSession, path: str, iteration: int) -> np.ndarray:
    rows = sorted((r.col_id, r.f) for r in spark.read.parquet(f"{path}/iteration={iteration:04d}").collect())
    return np.array([f for _, f in rows])
