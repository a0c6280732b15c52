"""Counter-based random numbers: equal in Spark, NumPy and SQL, whatever the partitioning.

A uniform is ((first 12 hex digits of md5('seed|i|t|lane')) + 0.5) / 2^48; a normal is made of
the lanes a and b by the cosine form of the polar transform; a sign is the parity of a digit.
"""

from __future__ import annotations

import hashlib
import math

import numpy as np
from pyspark.sql import Column
from pyspark.sql import functions as F


def _digits(seed: int, i, t, lane: str) -> str:
    return hashlib.md5(f"{seed}|{i}|{t}|{lane}".encode()).hexdigest()


def uniform(seed: int, i, t, lane: str = "a") -> float:
    return (int(_digits(seed, i, t, lane)[:12], 16) + 0.5) / 2**48


def gaussian_block(n: int, width: int, seed: int = 42) -> np.ndarray:
    """n x width of independent standard normals."""
    out = np.empty((n, width))
    for j in range(n):
        for t in range(width):
            out[j, t] = math.sqrt(-2 * math.log(uniform(seed, j, t, "a"))) * math.cos(2 * math.pi * uniform(seed, j, t, "b"))
    return out


def rademacher_block(n: int, width: int, seed: int = 42) -> np.ndarray:
    """n x width of signs, so products with whole numbers are whole."""
    signs = (1.0 if int(_digits(seed, j, t, "s")[0], 16) % 2 == 0 else -1.0 for j in range(n) for t in range(width))
    return np.fromiter(signs, float, n * width).reshape(n, width)


def _spark_digits(seed: int, i: Column | str, t: Column | str, lane: str) -> Column:
    col = lambda x: F.col(x) if isinstance(x, str) else x
    return F.md5(F.concat_ws("|", F.lit(str(seed)), col(i).cast("string"), col(t).cast("string"), F.lit(lane)))


def uniform_column(seed: int, i: Column | str, t: Column | str, lane: str = "a") -> Column:
    return (F.conv(F.substring(_spark_digits(seed, i, t, lane), 1, 12), 16, 10).cast("double") + 0.5) / float(2**48)


def gaussian_column(seed: int, i: Column | str, t: Column | str) -> Column:
    return F.sqrt(-2.0 * F.log(uniform_column(seed, i, t, "a"))) * F.cos(2 * math.pi * uniform_column(seed, i, t, "b"))


def rademacher_column(seed: int, i: Column | str, t: Column | str) -> Column:
    digit = F.conv(F.substring(_spark_digits(seed, i, t, "s"), 1, 1), 16, 10).cast("int")
    return F.when(digit % 2 == 0, 1.0).otherwise(-1.0)


def uniform_sql(seed: int, i: str, t: str, lane: str = "a") -> str:
    """The same uniform in DuckDB."""
    return f"((('0x' || substr(md5('{seed}|' || {i}::BIGINT || '|' || {t}::BIGINT || '|{lane}'), 1, 12))::BIGINT)::DOUBLE + 0.5::DOUBLE) / 281474976710656::DOUBLE"


def gaussian_sql(seed: int, i: str, t: str) -> str:
    return f"sqrt(-2::DOUBLE * ln({uniform_sql(seed, i, t, 'a')})) * cos(2::DOUBLE * pi() * ({uniform_sql(seed, i, t, 'b')}))"


def rademacher_sql(seed: int, i: str, t: str) -> str:
    return f"(CASE WHEN (('0x' || substr(md5('{seed}|' || {i}::BIGINT || '|' || {t}::BIGINT || '|s'), 1, 1))::BIGINT) % 2 = 0 THEN 1::DOUBLE ELSE -1::DOUBLE END)"
