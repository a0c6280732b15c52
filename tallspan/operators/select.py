"""Choosing columns: independent draws, draws until distinct, the top scores, and taking them from the matrix."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .. import config
from ..functions.rng import uniform
from ..matrix import MatrixHandle


def sample_columns(p: np.ndarray, c: int, seed: int = 42) -> list[tuple[int, float, int]]:
    """(trial, u, col_id) of c independent draws with replacement; columns of probability 0 are never drawn."""
    if c < 1:
        raise ValueError("c must be at least 1")
    p = np.asarray(p, dtype=float)
    if (p < 0).any() or not p.sum() > 0:
        raise ValueError("probabilities must be at least 0 and not all 0")
    above = np.cumsum(p)
    draws = []
    for i in range(c):
        u = uniform(seed, i, 0, "d")
        j = int(np.searchsorted(above, u * above[-1], side="right"))
        draws.append((i, u, min(j, int(np.flatnonzero(p)[-1]))))
    return draws


def sample_frame(scores: DataFrame, c: int, seed: int = 42) -> DataFrame:
    """The same draws on tables, for score tables that stay distributed: a draw is found in the sums of blocks of columns, then within its block."""
    from pyspark.sql import Window

    block = scores.withColumn("_b", (F.col("col_id") / config.CHUNK_COLUMNS).cast("long"))
    sums = sorted((r["_b"], r["_s"]) for r in block.groupBy("_b").agg(F.sum("probability").alias("_s")).collect())  # a number for each CHUNK_COLUMNS columns
    above = np.cumsum([s for _, s in sums])
    draws = []
    for i in range(c):
        u = uniform(seed, i, 0, "d")
        k = min(int(np.searchsorted(above, u * above[-1], side="right")), len(sums) - 1)
        draws.append((i, u, sums[k][0], float(u * above[-1] - (above[k - 1] if k else 0.0))))
    within = F.sum("probability").over(Window.partitionBy("_b").orderBy("col_id"))
    cum = block.join(F.broadcast(scores.sparkSession.createDataFrame(sorted({(b,) for _, _, b, _ in draws}), "_b long")), "_b", "left_semi").withColumn("hi", within).withColumn("lo", F.col("hi") - F.col("probability"))
    last = F.max("hi").over(Window.partitionBy("_b"))  # rounding may leave a draw just above its block's sum
    found = F.broadcast(scores.sparkSession.createDataFrame(draws, "trial long, u double, _b long, _x double"))
    return found.join(cum.withColumn("_last", last).where("probability > 0"), "_b").where("(_x >= lo and _x < hi) or (hi = _last and _x >= hi)").select("trial", "u", "col_id").groupBy("trial").agg(F.first("u").alias("u"), F.min("col_id").alias("col_id"))


def distinct_columns(draws: list[tuple[int, float, int]]) -> dict[int, int]:
    """Columns drawn and how often."""
    out: dict[int, int] = {}
    for _, _, j in draws:
        out[j] = out.get(j, 0) + 1
    return dict(sorted(out.items()))


def draw_distinct(p: np.ndarray, c: int, seed: int = 42) -> list[int]:
    """c different columns: least exponential keys -ln(u)/p."""
    p = np.asarray(p, dtype=float)
    live = np.flatnonzero(p > 0)
    if c > len(live):
        raise ValueError(f"only {len(live)} columns can be drawn")
    keys = {int(j): -np.log(uniform(seed, int(j), 0, "e")) / p[j] for j in live}
    return sorted(sorted(keys, key=lambda j: (keys[j], j))[:c])


def top_columns(p: np.ndarray, c: int) -> list[int]:
    return [int(j) for j in np.lexsort((np.arange(len(p)), -np.asarray(p)))[:c]]


def take_columns(a: MatrixHandle, cols: list[int], rescale: np.ndarray | None = None) -> DataFrame:
    """Actual columns of A, by a semi-join; with rescale (probabilities) each is divided by sqrt(c p)."""
    if 8 * len(cols) > config.BROADCAST_BYTES:
        raise ValueError("too many columns to broadcast")
    spark: SparkSession = a.spark
    scale = {j: 1.0 if rescale is None else 1.0 / np.sqrt(len(cols) * rescale[j]) for j in cols}
    chosen = spark.createDataFrame([(int(j), float(s)) for j, s in scale.items()], "col_id long, _s double")
    if rescale is None:
        return a.coords.join(F.broadcast(chosen), "col_id", "left_semi").select("row_id", "col_id", "value")
    return a.coords.join(F.broadcast(chosen), "col_id").select("row_id", "col_id", (F.col("value") * F.col("_s")).alias("value"))
