"""Order MinHash fingerprints in DataFrame expressions only.

A text is its words; k-mers of words are numbered by occurrence, so the second "of the"
differs from the first. Each numbered k-mer has one hash; its leading bits choose a bin.
In every bin the two k-mers of least hash are kept, put back in text order and hashed as
a tuple, so a signature changes with the order of its k-mers as well as with the k-mers.
A bin with one k-mer hashes that alone. The likeness of two fingerprints is the share of
bins, of those that either fills, whose signatures agree.

All work stays in arrays of one row: no word becomes a row and nothing is shuffled but
the documents, once, to give each its successor by id. Successors are taken in ranges of
ids; the head of each range is joined to the end of the one before.

Defined results: a null text is empty; an empty text has the fingerprint of one empty
word; rows without an id stand first; rows that repeat an id follow one another by text;
a table of one row is its own successor; an empty table gives no rows; other columns are
ignored.
"""

from __future__ import annotations

import json

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

#: Words of a k-mer, and bits of a hash that choose its bin.
K, BIN_BITS = 2, 6
#: Rows of a range of ids, about; and ranges at most.
RANGE_ROWS, MOST_RANGES = 2_000, 10_000
_ENTRY = "struct<x:bigint,i:int,h:bigint>"


def with_fingerprint(df: DataFrame, text: str, to: str, k: int = K, bits: int = BIN_BITS) -> DataFrame:
    """Adds the signatures of a text column, as an array of structs of bin and tuple hash."""
    drop: list[str] = []

    def step(name: str, sql: str) -> None:
        nonlocal df
        df = df.withColumn(f"_{to}_{name}", F.expr(sql.replace("$", f"_{to}_")))
        drop.append(f"_{to}_{name}")

    step("w", f"split({text}, '[ \\\\t\\\\n\\\\x0B\\\\f\\\\r]+')")
    # hash of each k-mer with its place, ordered by hash
    mers = ", ".join(f"get($w, i + {j})" for j in range(k))
    step("m", f"sort_array(transform(sequence(0, greatest(size($w) - {k}, 0)), i -> struct(xxhash64({mers}) as h, i as i)))")
    # how often the same k-mer stands before: lengths of runs of equal hashes, by doubling
    step("e", "transform($m, (y, j) -> if(j > 0 and get($m, j - 1).h = y.h, 1, 0))")
    step("c", "if(array_max($e) = 0, $e, aggregate(sequence(0, int(ceil(log2(size($m) + 1)))), $e, (c, e) -> if(array_max(c) >= shiftleft(1, e), transform(c, (x, j) -> if(x = shiftleft(1, e), x + get(c, j - shiftleft(1, e)), x)), c)))")
    # occurrence-numbered hashes; first occurrences are in order already
    step(
        "t",
        f"cast(if(array_max($c) = 0, transform($m, y -> struct(y.h as x, y.i as i, y.h as h)), sort_array(concat(filter(transform($m, (y, j) -> if(get($c, j) = 0, struct(y.h as x, y.i as i, y.h as h), null)), y -> y is not null), sort_array(filter(transform($m, (y, j) -> if(get($c, j) > 0, struct(xxhash64(y.h, get($c, j)) as x, y.i as i, y.h as h), null)), y -> y is not null))))) as array<{_ENTRY}>)",
    )
    # the two least of each bin
    step("s", f"filter($t, (y, j) -> j < 2 or shiftright(get($t, j - 2).x, {64 - bits}) <> shiftright(y.x, {64 - bits}))")
    bin_of = f"shiftright(%s.x, {64 - bits})"
    here, after, before = bin_of % "y", bin_of % "get($s, j + 1)", bin_of % "get($s, j - 1)"
    pair = "if(y.i < get($s, j + 1).i, xxhash64(y.h, get($s, j + 1).h), xxhash64(get($s, j + 1).h, y.h))"
    df = df.withColumn(
        to,
        F.expr(
            f"filter(transform($s, (y, j) -> case when {after} = {here} then struct(int({here}) as bin, {pair} as sig) when j = 0 or {before} <> {here} then struct(int({here}) as bin, xxhash64(y.h) as sig) end), z -> z is not null)".replace("$", f"_{to}_")
        ),
    )
    return df.drop(*drop)


def text_of(fingerprint: str) -> str:
    """A fingerprint as text: the signature of each filled bin, in hex."""
    return f"array_join(transform({fingerprint}, z -> concat(lower(lpad(hex(z.bin & 255), 2, '0')), lower(lpad(hex(z.sig & 4294967295L), 8, '0')))), ' ')"


def likeness(a: str, b: str) -> str:
    """Share of filled bins whose signatures agree."""
    return f"size(array_intersect({a}, {b})) / double(greatest(1, size(array_union(transform({a}, z -> z.bin), transform({b}, z -> z.bin)))))"


def _ranges(docs: DataFrame, range_rows: int) -> tuple[str, dict[int, tuple[int, int | None]]]:
    """An expression for the range of an id, and for each range the one that follows and its least id.

    Range 0 holds rows without an id. At most MOST_RANGES numbers reach the driver.
    """
    n = docs.count()
    parts = max(1, min(MOST_RANGES, n // range_rows))
    cut = docs.agg(F.percentile_approx("doc_id", [k / parts for k in range(1, parts)] or [0.5], 100 * parts).alias("q")).first().q or []
    bounds = sorted({int(x) for x in cut})
    wide = max(1, int(len(bounds) ** 0.5))
    coarse = bounds[::wide]
    listed = lambda xs: "array(" + ", ".join(f"{x}L" for x in xs) + ")" if xs else "cast(array() as array<bigint>)"
    top = f"size(filter({listed(coarse)}, b -> b <= doc_id))"
    sql = f"case when doc_id is null then 0 when {top} = 0 then 1 else 1 + ({top} - 1) * {wide} + size(filter(slice({listed(bounds)}, ({top} - 1) * {wide} + 1, {wide}), b -> b <= doc_id)) end"
    heads = sorted((r.r, r.head) for r in docs.groupBy(F.expr(sql).alias("r")).agg(F.min("doc_id").alias("head")).collect())
    return sql, {r: heads[(j + 1) % len(heads)] for j, (r, _) in enumerate(heads)}


def with_successor(docs: DataFrame, columns: list[str], range_rows: int = RANGE_ROWS) -> DataFrame:
    """Adds next_<column> of the row with the next larger id (after the last: of the first). Needs doc_id and text."""
    spark = docs.sparkSession
    ids = docs.select("doc_id")
    sql, follows = _ranges(ids, range_rows)
    if not follows:
        return docs.select("*", *(F.col(c).alias(f"next_{c}") for c in columns))
    w = Window.partitionBy("_range").orderBy(F.col("doc_id").asc_nulls_first(), "text")
    rows = docs.withColumn("_range", F.expr(sql)).select("*", F.lead(F.struct(*columns)).over(w).alias("_next"))
    told = json.dumps([{"_range": r, "_head": head} for r, (_, head) in follows.items()])
    table = spark.range(1).select(F.inline(F.from_json(F.lit(told), "array<struct<_range:int,_head:bigint>>")))
    known = [h for _, h in follows.values() if h is not None]
    first = docs.where(F.col("doc_id").isin(known) | (F.col("doc_id").isNull() if len(known) < len(follows) else F.lit(False)))
    first = first.groupBy(F.col("doc_id").alias("_id")).agg(F.min_by(F.struct(*columns), "text").alias("_first"))
    heads = table.join(first, table._head.eqNullSafe(first._id)).select("_range", "_first")
    joined = rows.join(heads.hint("merge"), "_range", "left").withColumn("_next", F.coalesce("_next", "_first"))
    return joined.select(*docs.columns, *(F.col(f"_next.{c}").alias(f"next_{c}") for c in columns))


def fingerprints(docs: DataFrame) -> DataFrame:
    """Fingerprints of every text and of its edited text, and their likeness."""
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text"))
    rows = with_successor(with_fingerprint(rows, "text", "own"), ["text", "own"])
    half = "cast(floor(length(text) / 2) as int)"
    rows = rows.withColumn("edited", F.expr(f"concat(substring(text, 1, length(text) - {half}), substring(next_text, 1, {half}))"))
    rows = with_fingerprint(rows, "edited", "changed")
    return rows.select(
        "doc_id", F.length("text").cast("long").alias("n_chars"), F.sha2("edited", 256).alias("edited_sha256"), F.expr(text_of("own")).alias("fingerprint"), F.expr(text_of("changed")).alias("edited_fingerprint"), F.expr(likeness("own", "changed")).alias("near_edited"), F.expr(likeness("own", "next_own")).alias("near_next")
    )


def op5_fingerprint(spark: SparkSession, sf_dir: str) -> DataFrame:
    return fingerprints(spark.read.parquet(f"{sf_dir}/documents.parquet"))
