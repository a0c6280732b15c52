"""Where a run's time goes: phases on the driver, tasks from the event log, scaling and ladder tables."""

from __future__ import annotations

import time
import uuid
from contextlib import contextmanager

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F


class PhaseLog:
    """Rows (run_id, phase, iteration, started, seconds).

    Phases: metadata (measures of the matrix), load (rows or their Gram matrix), and in each iteration
    product (A'A B) and qr (orthonormal columns); finalize (A Q and the small decomposition).
    """

    def __init__(self):
        self.run_id, self.rows = uuid.uuid4().hex[:8], []

    @contextmanager
    def phase(self, name: str, iteration: int = 0):
        began = time.time()
        try:
            yield
        finally:
            self.rows.append((self.run_id, name, iteration, began, time.time() - began))

    def seconds(self, name: str) -> float:
        return sum(r[4] for r in self.rows if r[1] == name)

    def summary(self) -> dict[str, float]:
        turns = len({r[2] for r in self.rows if r[1] == "product"})
        each = (self.seconds("product") + self.seconds("qr")) / turns if turns else 0.0
        return {"total": sum(r[4] for r in self.rows), "metadata": self.seconds("metadata"), "load": self.seconds("load"), "per_iteration": each, "finalize": self.seconds("finalize")}

    def shares(self) -> dict[str, float]:
        total = sum(r[4] for r in self.rows) or 1.0
        return {p: self.seconds(p) / total for p in dict.fromkeys(r[1] for r in self.rows)}

    def frame(self, spark: SparkSession) -> DataFrame:
        return spark.createDataFrame(self.rows, "run_id string, phase string, iteration int, started double, seconds double")


def read_event_log(spark: SparkSession, path: str) -> DataFrame:
    """One row a finished task: local (it wrote shuffle data) or aggregation (it read some), run time, wait, bytes, speculation."""
    lines = spark.read.text(path).where("value like '%SparkListenerTaskEnd%'")
    get = lambda p, t="long": F.coalesce(F.get_json_object("value", p).cast(t), F.lit(0).cast(t))
    read = "$['Task Metrics']['Shuffle Read Metrics']"
    tasks = lines.select(
        get("$['Stage ID']").alias("stage_id"), get("$['Task Info']['Task ID']").alias("task_id"), get("$['Task Metrics']['Executor Run Time']").alias("run_ms"), get(f"{read}['Fetch Wait Time']").alias("wait_ms"),
        (get(f"{read}['Remote Blocks Fetched']") + get(f"{read}['Local Blocks Fetched']")).alias("blocks"), get("$['Task Metrics']['Shuffle Write Metrics']['Shuffle Bytes Written']").alias("written"), get("$['Task Info']['Speculative']", "boolean").alias("speculative"),
    )
    return tasks.withColumn("kind", F.when(F.col("blocks") > 0, "aggregation").when(F.col("written") > 0, "local").otherwise("other"))


def task_summary(tasks: DataFrame) -> DataFrame:
    return tasks.groupBy("kind").agg(F.count("*").alias("tasks"), F.avg("run_ms").alias("mean_run_ms"), F.avg("wait_ms").alias("mean_wait_ms"), F.sum("written").alias("bytes"), F.count_if("speculative").alias("speculated"))


def box_stats(df: DataFrame, by: str, value: str) -> DataFrame:
    """Quartiles, fences one and a half boxes beyond them, and values outside."""
    q = df.groupBy(by).agg(F.percentile(value, F.array(F.lit(0.25), F.lit(0.5), F.lit(0.75))).alias("_q"))
    q = q.select(by, F.col("_q")[0].alias("q1"), F.col("_q")[1].alias("med"), F.col("_q")[2].alias("q3"))
    q = q.withColumn("lo_fence", F.col("q1") - 1.5 * (F.col("q3") - F.col("q1"))).withColumn("hi_fence", F.col("q3") + 1.5 * (F.col("q3") - F.col("q1")))
    outside = df.join(F.broadcast(q), by).groupBy(by).agg(F.count_if((F.col(value) < F.col("lo_fence")) | (F.col(value) > F.col("hi_fence"))).alias("outliers"))
    return q.join(outside, by)


def straggler_report(tasks: DataFrame) -> DataFrame:
    """By kind: longest over median run time, and speculated copies."""
    return tasks.groupBy("kind").agg((F.max("run_ms") / F.greatest(F.percentile("run_ms", 0.5), F.lit(1.0))).alias("tail"), F.count_if("speculative").alias("speculated"))


def scaling_table(runs: DataFrame) -> DataFrame:
    """(cores, seconds) with speedup over the step before and over the first, and parallel efficiency."""
    w = Window.orderBy("cores")
    first_s, first_c = F.first("seconds").over(w), F.first("cores").over(w)
    return runs.select("cores", "seconds", (F.lag("seconds").over(w) / F.col("seconds")).alias("step"), (first_s / F.col("seconds")).alias("speedup"), (first_s * first_c / F.col("seconds") / F.col("cores")).alias("efficiency"))


def ladder_table(runs: list[tuple[str, float]]) -> list[tuple[str, float, float]]:
    """(name, seconds, speedup over the first)."""
    return [(n, s, runs[0][1] / s) for n, s in runs]


def gap(seconds: float, reference: float) -> float:
    """How far from a reference run on the same input."""
    return seconds / reference
