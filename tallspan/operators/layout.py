"""Partitioning by nonzeros and storage in column chunks."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..matrix import MatrixHandle


def placed(rows: DataFrame, parts: int) -> DataFrame:
    """Rows with nnz and part, an equal split by nonzeros in row order: part = floor(nonzeros before * parts / all).

    Prefix sums are taken over blocks of row ids first, so no window sees all rows.
    """
    sized = rows.withColumn("nnz", F.size("idx").cast("long")).withColumn("_b", (F.col("row_id") / 4096).cast("long"))
    blocks = sized.groupBy("_b").agg(F.sum("nnz").alias("_s"))
    before = blocks.withColumn("_before", F.sum("_s").over(Window.orderBy("_b")) - F.col("_s")).select("_b", "_before")
    total = blocks.agg(F.sum("_s").alias("_all"))
    inside = F.sum("nnz").over(Window.partitionBy("_b").orderBy("row_id")) - F.col("nnz")
    part = F.floor((F.col("_before") + F.col("_in")) * parts / F.col("_all"))
    return sized.withColumn("_in", inside).join(before, "_b").crossJoin(F.broadcast(total)).withColumn("part", part).drop("_b", "_in", "_before", "_all")


def balance_report(rows: DataFrame, parts: int) -> DataFrame:
    """(part, rows, nnz) of that split."""
    return placed(rows.select("row_id", "idx"), parts).groupBy("part").agg(F.count("*").alias("rows"), F.sum("nnz").alias("nnz"))


def moved_share(a: MatrixHandle, parts: int) -> float:
    """Share of the nonzeros that an equal split by rows would put in another part than the split by nonzeros."""
    # rows before each, over blocks of row ids as in placed()
    rows = a.rows().select("row_id", "idx", (F.col("row_id") / 4096).cast("long").alias("_k"))
    blocks = rows.groupBy("_k").agg(F.count("*").alias("_s"))
    before = blocks.select("_k", (F.sum("_s").over(Window.orderBy("_k")) - F.col("_s")).alias("_rows"), F.sum("_s").over(Window.partitionBy()).alias("_all"))
    inside = F.row_number().over(Window.partitionBy("_k").orderBy("row_id")) - 1
    equal = rows.withColumn("_at", inside).join(before, "_k").withColumn("equal", F.floor((F.col("_rows") + F.col("_at")) * parts / F.col("_all"))).select("row_id", "idx", "equal")
    both = placed(equal, parts)
    r = both.agg(F.sum(F.when(F.col("equal") != F.col("part"), F.col("nnz")).otherwise(0)).alias("moved"), F.sum("nnz").alias("all")).first()
    return float(r.moved) / float(r["all"])


def balance_by_nnz(a: MatrixHandle, parts: int, limit: float = 1.5) -> MatrixHandle:
    """Moves rows only if the source's partitions are uneven: largest over mean nonzeros above the limit."""
    if skew_of(a.rows()) <= limit:
        return a
    out = MatrixHandle(a.coords, a.columns, a.n, a.passes)
    out._rows = placed(a.rows(), parts).repartitionById(parts, F.col("part").cast("int")).select("row_id", "idx", "val")
    out._stats = a._stats
    return out


def skew_of(rows: DataFrame) -> float:
    per = rows.groupBy(F.spark_partition_id().alias("p")).agg(F.sum(F.size("idx")).alias("nnz"))
    r = per.agg(F.max("nnz").alias("x"), F.avg("nnz").alias("a")).first()
    return float(r.x / r.a) if r.a else 1.0


def store_column_chunks(a: MatrixHandle, path: str, chunk_columns: int) -> None:
    """Packed rows by column chunk (idx counts from the chunk's first column), so a round over one chunk reads only its folder."""
    chunk, at = (F.col("col_id") / chunk_columns).cast("int"), (F.col("col_id") % chunk_columns).cast("int")
    cells = F.array_sort(F.collect_list(F.struct(at.alias("i"), "value")))
    # dealt by ranges before packing: one shuffle, and what is sampled for the ranges are cells
    dealt = a.coords.withColumn("chunk_id", chunk).repartitionByRange("chunk_id", "row_id")
    packed = dealt.groupBy("chunk_id", "row_id").agg(cells.alias("c")).select("chunk_id", "row_id", F.col("c.i").alias("idx"), F.col("c.value").alias("val"))
    packed.sortWithinPartitions("chunk_id", "row_id").write.mode("overwrite").partitionBy("chunk_id").parquet(path)


def read_column_chunk(spark, path: str, chunk: int, chunk_columns: int) -> DataFrame:
    """The cells of one chunk."""
    rows = spark.read.parquet(path).where(F.col("chunk_id") == chunk)
    return rows.select("row_id", F.explode(F.arrays_zip("idx", "val")).alias("c")).select("row_id", (F.col("c.idx").cast("long") + chunk * chunk_columns).alias("col_id"), F.col("c.val").alias("value"))
