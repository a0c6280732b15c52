"""Small-vector expressions on arrays, and rounding for comparisons."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def dot(a: str, b: str) -> Column:
    return F.expr(f"aggregate(zip_with({a}, {b}, (x, y) -> double(x) * double(y)), 0D, (s, x) -> s + x)")


def sq_norm(a: str) -> Column:
    return F.expr(f"aggregate({a}, 0D, (s, x) -> s + double(x) * double(x))")


def axpy(alpha: float, x: str, y: str) -> Column:
    """alpha * x + y, element by element."""
    return F.expr(f"zip_with({x}, {y}, (p, q) -> double({alpha!r}) * p + q)")


def sparse_dot(idx: str, val: str, dense: str) -> Column:
    """A sparse row (places from 0, values) times a dense vector."""
    return F.expr(f"aggregate(zip_with({idx}, {val}, (i, v) -> v * coalesce(get({dense}, i), 0D)), 0D, (s, x) -> s + x)")


def stable_round(x: Column | str, digits: int = 6) -> Column:
    """floor(x * 10^d + 0.5) / 10^d without a negative zero: the same in both engines."""
    c = F.col(x) if isinstance(x, str) else x
    return F.floor(c * float(10**digits) + 0.5).cast("double") / float(10**digits) + F.lit(0.0)


def stable_round_sql(x: str, digits: int = 6) -> str:
    return f"floor(({x}) * {10**digits}::DOUBLE + 0.5::DOUBLE) / {10**digits}::DOUBLE + 0::DOUBLE"
