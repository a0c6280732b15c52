"""A'A and A'A B of a stream of rows: both are sums over rows, so each micro-batch adds its own.

A row of the matrix is a (user, day) window of events, closed by the watermark: its outer
product is taken only when all its cells are in.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StreamingQuery
from pyspark.sql.streaming.state import GroupStateTimeout

from ..matrix import MatrixHandle, factor_frame
from ..operators.products import gram_frame, relational_product

EVENTS = "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string"


def read_events(spark: SparkSession, path: str, files_per_trigger: int = 4) -> DataFrame:
    """Events with a timestamp (watermarks need one with a zone; the session's is UTC), replays dropped."""
    stream = spark.readStream.schema(EVENTS).option("maxFilesPerTrigger", files_per_trigger).parquet(path)
    typed = stream.withColumn("ts", F.col("ts").cast("timestamp")).withColumn("cents", F.round(F.col("value") * 100))
    return typed.withWatermark("ts", "1 day").dropDuplicatesWithinWatermark(["event_id"])


def day_rows(events: DataFrame) -> DataFrame:
    """(day, user_id, cells): one closed row a user and day, its cells the sums by event type."""
    per = events.groupBy(F.window("ts", "1 day"), "user_id").agg(*(F.sum(F.when(F.col("event_type") == t, F.col("cents"))).alias(t) for t in EVENT_TYPES))
    cells = F.array(*(F.struct(F.lit(t).alias("col"), F.col(t).alias("value")) for t in EVENT_TYPES))
    return per.select(F.col("window.start").alias("day"), "user_id", F.filter(cells, lambda c: c["value"].isNotNull() & (c["value"] != 0)).alias("cells"))


#: The event types, the columns of the stream's matrix.
EVENT_TYPES = ["click", "error", "purchase", "signup", "view"]


def row_coordinates(rows: DataFrame) -> DataFrame:
    flat = rows.select(F.concat_ws("|", F.col("day").cast("string"), "user_id").alias("row_id"), F.explode("cells").alias("c"))
    return flat.select("row_id", F.array_position(F.array(*map(F.lit, EVENT_TYPES)), F.col("c.col")).alias("p"), F.col("c.value").alias("value")).select("row_id", (F.col("p") - 1).alias("col_id"), "value")


def start_gram(events: DataFrame, out: str, checkpoint: str) -> StreamingQuery:
    """Writes each micro-batch's Gram matrix under its number: a batch run again replaces itself."""

    def add(batch: DataFrame, number: int) -> None:
        gram_frame(row_coordinates(batch)).write.mode("overwrite").parquet(f"{out}/batch={number}")

    return day_rows(events).writeStream.foreachBatch(add).outputMode("append").option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def gram_so_far(spark: SparkSession, out: str) -> DataFrame:
    return spark.read.parquet(out).groupBy("col_a", "col_b").agg(F.sum("g").alias("g"))


def batch_gram(events: DataFrame) -> DataFrame:
    """The same of a finished table, all rows closed."""
    typed = events.withColumn("ts", F.col("ts").cast("timestamp")).withColumn("cents", F.round(F.col("value") * 100))
    return gram_frame(row_coordinates(day_rows(typed)))


def scored_rows(rows: DataFrame, v: np.ndarray, sigma: np.ndarray) -> DataFrame:
    """Arriving rows with their leverage against a known decomposition, in expressions alone."""
    weights = v / np.where(sigma > 0, sigma, 1.0)
    cell = lambda t: F.aggregate("cells", F.lit(0.0), lambda s, c: s + c["value"] * F.element_at(F.create_map(*(x for j, name in enumerate(EVENT_TYPES) for x in (F.lit(name), F.lit(float(weights[j, t]))))), c["col"]))
    return rows.withColumn("leverage", sum((cell(t) * cell(t) for t in range(weights.shape[1])), F.lit(0.0)))


def start_sketch(events: DataFrame, block: np.ndarray, out: str, checkpoint: str) -> StreamingQuery:
    """Writes each micro-batch's part of A'A B for a fixed block B (event types x width), under the batch's number."""
    factor = factor_frame(events.sparkSession, block)

    def add(batch: DataFrame, number: int) -> None:
        a = MatrixHandle(row_coordinates(batch), None, len(EVENT_TYPES))
        relational_product(a, factor).write.mode("overwrite").parquet(f"{out}/batch={number}")

    return day_rows(events).writeStream.foreachBatch(add).outputMode("append").option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def sketch_so_far(spark: SparkSession, out: str) -> DataFrame:
    parts = spark.read.parquet(out)
    return parts.groupBy("col_id").agg(*(F.sum(f).alias(f) for f in parts.columns if f.startswith("f")))


def margins(events: DataFrame) -> DataFrame:
    """Events and cents by event type."""
    return events.groupBy("event_type").agg(F.count("*").alias("events"), F.sum("cents").alias("cents"))


def start_margins(events: DataFrame, out: str, checkpoint: str, mode: str) -> StreamingQuery:
    """Margins in mode 'update' (a batch holds the groups it changed) or 'complete' (a batch holds all)."""

    def add(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(f"{out}/batch={number}")

    return margins(events).writeStream.foreachBatch(add).outputMode(mode).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def margins_so_far(spark: SparkSession, out: str) -> DataFrame:
    """Each group as its last batch has it, in either mode."""
    last = F.max_by(F.struct("events", "cents"), "batch").alias("m")
    return spark.read.parquet(out).groupBy("event_type").agg(last).select("event_type", "m.*")


def sliding(events: DataFrame, size: str = "1 day", step: str = "6 hours") -> DataFrame:
    """Events and cents of overlapping windows: an event counts in each window that holds it."""
    return events.groupBy(F.window("ts", size, step), "event_type").agg(F.count("*").alias("events"), F.sum("cents").alias("cents")).select(F.col("window.start").alias("start"), "event_type", "events", "cents")


def running_rows(events: DataFrame, idle: str = "1 day") -> DataFrame:
    """(user_id, events, totals): a user's row of cents by event type, given out once no event came for `idle` of event time.

    The state of a user is one vector. A user who comes back starts a new row.
    """
    wait = int(pd.Timedelta(idle).total_seconds() * 1000)

    def step(key, frames, state):
        if state.hasTimedOut:
            count, totals = state.get
            state.remove()
            yield pd.DataFrame({"user_id": [key[0]], "events": [count], "totals": [list(totals)]})
            return
        count, totals, last = (*state.get, 0) if state.exists else (0, [0.0] * len(EVENT_TYPES), 0)
        totals = list(totals)
        for f in frames:
            count += len(f)
            last = max(last, int(f.ts.max().timestamp() * 1000))
            for t, cents in f.groupby("event_type").cents.sum().items():
                if t in EVENT_TYPES:
                    totals[EVENT_TYPES.index(t)] += float(cents)
        state.update((count, totals))
        state.setTimeoutTimestamp(max(last, state.getCurrentWatermarkMs()) + wait)

    picked = events.select("user_id", "ts", "event_type", "cents")
    return picked.groupBy("user_id").applyInPandasWithState(step, "user_id long, events long, totals array<double>", "events long, totals array<double>", "append", GroupStateTimeout.EventTimeTimeout)


def late_rows(query: StreamingQuery) -> int:
    """Rows that came after the watermark had passed them, over the batches whose progress the session keeps."""
    return sum(s["numRowsDroppedByWatermark"] for p in query.recentProgress for s in p["stateOperators"])


def sessions(events: DataFrame, gap: str = "30 minutes") -> DataFrame:
    """Activity sessions as rows."""
    return events.groupBy(F.session_window("ts", gap), "user_id").agg(F.count("*").alias("events"), F.sum("cents").alias("cents")).select(F.col("session_window.start").alias("start"), "user_id", "events", "cents")
