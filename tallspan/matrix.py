"""Matrices as tables: coordinates, packed rows, column dictionary, and their measures."""

from __future__ import annotations

from dataclasses import asdict, dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from . import config
from .storage import written

COORDS = T.StructType([T.StructField("row_id", T.LongType()), T.StructField("col_id", T.LongType()), T.StructField("value", T.DoubleType())])
ROWS = T.StructType([T.StructField("row_id", T.LongType()), T.StructField("idx", T.ArrayType(T.IntegerType())), T.StructField("val", T.ArrayType(T.DoubleType()))])
#: Keys up to which a dictionary is numbered on the driver; more are numbered by ranges.
DRIVER_KEYS = 1_000_000


@dataclass(frozen=True)
class MatrixStats:
    m: int
    n: int
    nnz: int
    sum_sq: float
    max_row_nnz: int

    @property
    def density(self) -> float:
        return self.nnz / (self.m * self.n) if self.m and self.n else 0.0

    @property
    def bytes(self) -> int:
        """Of the packed rows: a position and a value for each nonzero, an id for each row."""
        return 12 * self.nnz + 8 * self.m

    def row(self) -> dict:
        return asdict(self)


@dataclass
class MatrixHandle:
    """A matrix with its packed rows, column dictionary and number of columns; passes counts full reads of it.

    row_keys (row_id, repeats allowed) are all rows of the source; those without a nonzero are rows too.
    """

    coords: DataFrame
    columns: DataFrame | None
    n: int
    passes: int = 0
    row_keys: DataFrame | None = field(default=None, repr=False)
    _rows: DataFrame | None = field(default=None, repr=False)
    _stats: MatrixStats | None = field(default=None, repr=False)
    _chunks: tuple[int, DataFrame] | None = field(default=None, repr=False)

    @property
    def spark(self) -> SparkSession:
        return self.coords.sparkSession

    def rows(self) -> DataFrame:
        """One record a row, positions ascending: an Arrow batch of it is a block in compressed row form."""
        if self._rows is None:
            self._rows = pack_rows(self.coords)
        return self._rows

    def stats(self) -> MatrixStats:
        if self._stats is None:
            per_row = self.coords.groupBy("row_id").agg(F.count("*").alias("k"), F.sum(F.col("value") * F.col("value")).alias("s"))
            r = per_row.agg(F.count("*").alias("m"), F.sum("k").alias("nnz"), F.sum("s").alias("s"), F.max("k").alias("x")).first()
            m = r.m if self.row_keys is None else self.row_keys.select(F.count_distinct("row_id")).first()[0]
            self._stats = MatrixStats(int(m), self.n, int(r.nnz or 0), float(r.s or 0.0), int(r.x or 0))
        return self._stats

    def persist(self) -> MatrixHandle:
        """Keeps the packed rows; for inputs beyond the cluster's memory write them with sources.store_blocks and read that."""
        self.rows().persist()
        return self

    def read(self) -> DataFrame:
        self.passes += 1
        return self.rows()

    def only_rows(self, ids: DataFrame) -> MatrixHandle:
        """The rows whose row_id a table holds; the columns and their numbers stay."""
        keep = ids.select(F.col("row_id").cast("long").alias("row_id")).distinct()
        keys = None if self.row_keys is None else self.row_keys.join(keep, "row_id", "left_semi")
        return MatrixHandle(self.coords.join(keep, "row_id", "left_semi"), self.columns, self.n, row_keys=keys)

    def only_columns(self, condition: str) -> MatrixHandle:
        """The columns whose keys meet a condition, numbered anew in their order; every row stays a row."""
        if self.columns is None:
            raise ValueError("the matrix has no dictionary of columns")
        picked = self.columns.where(condition).withColumnRenamed("col_id", "was")
        renumbered, n = numbered(picked, "was")
        side = F.broadcast(renumbered) if n <= DRIVER_KEYS else renumbered
        coords = self.coords.withColumnRenamed("col_id", "was").join(side, "was").select("row_id", F.col("col_id").cast("long").alias("col_id"), "value")
        keys = self.coords.select("row_id") if self.row_keys is None else self.row_keys
        return MatrixHandle(coords, picked.join(renumbered, "was").drop("was"), n, row_keys=keys)


def coordinates(df: DataFrame) -> DataFrame:
    """(row_id, col_id, value): repeats are summed, nulls and zeros dropped; a value that is not finite fails the job."""
    typed = df.select(F.col("row_id").cast("long").alias("row_id"), F.col("col_id").cast("long").alias("col_id"), F.col("value").cast("double").alias("value"))
    known = typed.where("row_id is not null and col_id is not null and value is not null")
    return known.groupBy("row_id", "col_id").agg(finite(F.sum("value")).alias("value")).where("value <> 0")


def finite(value: Column) -> Column:
    """The value; NaN and infinities raise."""
    return F.when(F.isnan(value) | (F.abs(value) == float("inf")), F.raise_error(F.lit("a value of the matrix is not finite")).cast("double")).otherwise(value)


def assert_finite(coords: DataFrame) -> None:
    bad = coords.where(F.isnan("value") | F.abs("value").eqNullSafe(float("inf"))).count()
    if bad:
        raise ValueError(f"{bad} values are not finite")


def pack_rows(coords: DataFrame) -> DataFrame:
    """The only shuffle of a matrix, and none if the source is grouped by rows."""
    cells = F.array_sort(F.collect_list(F.struct(F.col("col_id").cast("int").alias("i"), "value")))
    return coords.groupBy("row_id").agg(cells.alias("c")).select("row_id", F.col("c.i").alias("idx"), F.col("c.value").alias("val"))


def numbered(keys: DataFrame, *by: str) -> tuple[DataFrame, int]:
    """Distinct keys with col_id from 0 in their order, and how many: few on the driver, many by written range partitions and offsets."""
    distinct = written(keys.select(*by).distinct(), "keys", compact=True)
    n = distinct.count()
    if n <= DRIVER_KEYS:
        table = distinct.toArrow().sort_by([(c, "ascending") for c in by])
        return keys.sparkSession.createDataFrame(table.append_column("col_id", pa.array(np.arange(n)))), n
    # partition numbers are part of the written table: a task that runs again cannot change them
    parts = written(distinct.repartitionByRange(*by).withColumn("_p", F.spark_partition_id()), "ranges")
    sizes = sorted((r["_p"], r["count"]) for r in parts.groupBy("_p").count().collect())
    offsets, at = [], 0
    for p, k in sizes:
        offsets.append((p, at))
        at += k
    known = keys.sparkSession.createDataFrame(offsets, "_p int, _at long")
    local = F.row_number().over(Window.partitionBy("_p").orderBy(*by)).cast("long") - 1
    return parts.withColumn("_k", local).join(F.broadcast(known), "_p").withColumn("col_id", F.col("_k") + F.col("_at")).drop("_p", "_k", "_at"), n


def transpose(a: MatrixHandle, m: int) -> MatrixHandle:
    """Rows as columns; only for so few rows that a block over them fits."""
    if m > config.WORKER_BYTES // 16:
        raise ValueError(f"a block over {m} rows does not fit")
    columns = a.spark.range(a.n).select(F.col("id").alias("row_id"))
    return MatrixHandle(a.coords.select(F.col("col_id").alias("row_id"), F.col("row_id").alias("col_id"), "value"), None, m, row_keys=columns)


def dense(a: MatrixHandle) -> tuple[np.ndarray, np.ndarray]:
    """Row ids and the matrix itself, for references on small inputs."""
    rows = sorted((r.row_id, r.idx, r.val) for r in a.rows().collect())
    out = np.zeros((len(rows), a.n))
    for k, (_, idx, val) in enumerate(rows):
        out[k, idx] = val
    return np.array([r[0] for r in rows]), out


def factor_frame(spark: SparkSession, block: np.ndarray) -> DataFrame:
    """An n x w block as (col_id, f0 .. f{w-1})."""
    w = block.shape[1]
    return spark.createDataFrame([(j, *map(float, r)) for j, r in enumerate(block)], "col_id long" + "".join(f", f{t} double" for t in range(w)))


def tidy(spark: SparkSession, block: np.ndarray, value: str = "x") -> DataFrame:
    """An n x w block as (col_id, t, value)."""
    n, w = block.shape
    rows = [(j, t, float(block[j, t])) for j in range(n) for t in range(w)]
    return spark.createDataFrame(rows, f"col_id long, t int, {value} double")
