"""Tables in the folder that all executors share: lineage is cut there, never on local disks."""

from __future__ import annotations

import atexit
import shutil
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession

#: The folders of applications: made for tests, or under the shared one.
_OWN: dict[str, str] = {}
#: Where tables were written, by the frame that reads them.
_AT = "_tallspan_at"


def shared_folder(spark: SparkSession) -> str:
    """A fresh folder under spark.checkpoint.dir; where that is unset, under a local one if all runs on this machine, else an error.

    What an application wrote is deleted when its driver's Python ends.
    """
    app = spark.sparkContext.applicationId
    if app not in _OWN:
        root = spark.conf.get("spark.checkpoint.dir", None)
        if root:
            _OWN[app] = f"{root.rstrip('/')}/tables-{app}-{uuid.uuid4().hex[:8]}"
            atexit.register(_delete, spark, _OWN[app])
        elif spark.sparkContext.master.startswith("local"):
            _OWN[app] = "file://" + tempfile.mkdtemp(prefix="shared-")
            atexit.register(shutil.rmtree, _OWN[app][7:], ignore_errors=True)
        else:
            raise RuntimeError("set spark.checkpoint.dir to a folder that all executors share: tables are written there")
    return f"{_OWN[app]}/{uuid.uuid4().hex}"


def _delete(spark: SparkSession, at: str) -> None:
    try:
        path = spark._jvm.org.apache.hadoop.fs.Path(at)
        path.getFileSystem(spark._jsc.hadoopConfiguration()).delete(path, True)
    except Exception:  # noqa: BLE001  the session may be gone; what stays is left to whoever keeps the folder
        pass


def written(df: DataFrame, name: str = "step", compact: bool = False) -> DataFrame:
    """The rows as a Parquet table in the shared folder, read again.

    compact: the rows are few beside the work that makes them, and are gathered into few files first.
    """
    if compact:
        df = df.hint("rebalance")
    at = f"{shared_folder(df.sparkSession)}/{name}"
    df.write.parquet(at)
    out = df.sparkSession.read.schema(df.schema).parquet(at)
    setattr(out, _AT, at)
    return out


def discard(*tables: DataFrame) -> None:
    """Deletes written tables that no frame in use reads."""
    for table in tables:
        if at := getattr(table, _AT, None):
            _delete(table.sparkSession, at)
